"""``format("layoutpilot")``: a data source that prunes files by the conjuncts that Spark pushes down.

Filters come only with spark.sql.python.filterPushdown.enabled; every one is handed back, so Spark checks rows again. OR
predicates are not offered to Python sources: they take ``ClusteredTable.read``.
"""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, In, InputPartition, IsNotNull, LessThan, LessThanOrEqual, StringStartsWith

from layoutpilot.plans.predicates import And, Atom, normalise


def _place(where: str):
    """The file system and path of a URI; a bare path is a local one."""
    import pyarrow.fs as pafs

    if where.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + where.removeprefix("file:").lstrip("/")
    return pafs.FileSystem.from_uri(where) if "://" in where else (pafs.LocalFileSystem(), where)


def _dataset(where: str):
    import pyarrow.dataset as ds

    fs, path = _place(where)
    return ds.dataset(path, filesystem=fs, format="parquet")


class FilePart(InputPartition):
    def __init__(self, paths: list[str]):
        self.paths = paths


def atom_of(f) -> Atom | None:
    path = f.attribute[0] if len(f.attribute) == 1 else ".".join(f.attribute)
    if isinstance(f, EqualTo):
        return Atom(path, "range", f.value, f.value)
    if isinstance(f, GreaterThan):
        return Atom(path, "range", lo=f.value, lo_incl=False)
    if isinstance(f, GreaterThanOrEqual):
        return Atom(path, "range", lo=f.value)
    if isinstance(f, LessThan):
        return Atom(path, "range", hi=f.value, hi_incl=False)
    if isinstance(f, LessThanOrEqual):
        return Atom(path, "range", hi=f.value)
    if isinstance(f, In):
        return Atom(path, "in_set", values=tuple(f.value))
    if isinstance(f, StringStartsWith):
        return Atom(path, "prefix", f.value)
    if isinstance(f, IsNotNull):
        return Atom(path, "not_null")
    return None


class PrunedReader(DataSourceReader):
    """Plans on the files and statistics given as options: a JSON list of rows for small tables, or their parquet path."""

    def __init__(self, schema, options):
        self.fields, self.options, self.atoms = schema.names, dict(options), []

    def pushFilters(self, filters):
        for f in filters:
            a = atom_of(f)
            if a is not None:
                self.atoms.append(a)
            yield f

    def partitions(self):
        import pandas as pd

        # two columns of bounds for each filtered column: rows of other columns are left in the files
        paths = sorted({a.path for a in self.atoms})
        names = _dataset(self.options["stats"]).to_table(columns=["file_id"]).to_pandas()["file_id"].astype(str)
        wanted = None
        if paths:
            import pyarrow.dataset as ds

            wanted = _dataset(self.options["stats"]).to_table(filter=ds.field("path").isin(paths)).to_pandas()
        stats = wanted if wanted is not None else pd.DataFrame({"file_id": [], "path": []})
        stats["file_id"] = stats["file_id"].astype(str)
        alive = set(names)
        for (a,) in [c for c in normalise(And(tuple(self.atoms))).clauses if len(c) == 1] if self.atoms else []:
            own = stats[stats["path"] == a.path]
            if len(own):
                alive -= {r.file_id for r in own.itertuples() if not _may(a, r)}
        # small files share a partition, so that a table of many files does not become as many tasks
        names, size = sorted(alive), int(self.options.get("files_per_task", "4"))
        return [FilePart(names[i : i + size]) for i in range(0, len(names), size)] or [FilePart([])]

    def read(self, partition):
        import pyarrow.parquet as pq

        for where in partition.paths:
            fs, path = _place(where)
            with fs.open_input_file(path) as f:
                yield from pq.ParquetFile(f).iter_batches(columns=self.fields)


def _may(a: Atom, r) -> bool:
    """The verdict in Python, on one row of statistics."""
    from layoutpilot.plans.predicates import prefix_bounds
    from layoutpilot.sources.manifest import _value

    some = r.row_count > r.null_count
    if a.op == "is_null":
        return r.null_count > 0
    if a.op == "not_null":
        return some
    if a.op == "in_set":
        return any(_may(Atom(a.path, "range", v, v), r) for v in a.values)
    if a.op == "prefix":
        lo, hi = prefix_bounds(a.lo)
        a = Atom(a.path, "range", lo, hi, True, False)
    if a.op != "range":
        return True
    lo, hi = _value(a.lo), _value(a.hi)
    low = next((x for x in (r.lo_l, r.lo_d, r.lo_s) if x is not None and x == x), None)
    high = next((x for x in (r.hi_l, r.hi_d, r.hi_s) if x is not None and x == x), None)
    if not some:
        return False
    if lo is not None and high is not None and not r.has_nan and (high < lo or (high == lo and not a.lo_incl)):
        return False
    return not (hi is not None and low is not None and (low > hi or (low == hi and not a.hi_incl)))


class LayoutPilotSource(DataSource):
    @classmethod
    def name(cls):
        return "layoutpilot"

    def schema(self):
        import pyarrow.dataset as ds
        from pyspark.sql.pandas.types import from_arrow_schema

        return from_arrow_schema(_dataset(self.options["data"]).schema, prefer_timestamp_ntz=True)

    def reader(self, schema):
        return PrunedReader(schema, self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LayoutPilotSource)
