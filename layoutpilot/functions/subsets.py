"""A table function: the sets of up to m names."""

from __future__ import annotations


def subsets_udtf():
    """Made on demand, as its type is parsed by a session."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="key_id: string")
    class Subsets:
        def eval(self, names, m: int):
            from itertools import combinations

            for size in range(1, m + 1):
                for key in combinations(sorted(names), size):
                    yield (",".join(key),)

    return Subsets
