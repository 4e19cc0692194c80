"""Many small files on a mounted folder: each task writes its leaves one after the other with Arrow's writer.

Spark's own writer starts two processes (``chmod``) for every file there and renames it twice, which for tens of thousands of
files takes longer than their rows. What is written is the same: one parquet file for each leaf.
"""

from __future__ import annotations

import os
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Types that Arrow's writer and Spark's reader agree on.
PLAIN = {"boolean", "byte", "short", "integer", "long", "float", "double", "string", "binary", "date", "timestamp", "timestamp_ntz", "decimal"}
#: Rows of a row group.
GROUP = 100_000


def writable(rows: DataFrame) -> bool:
    return all(f.dataType.typeName() in PLAIN for f in rows.schema) and rows.schema["file_id"].dataType.typeName() == "long"


def write_leaves(rows: DataFrame, folder: str) -> int:
    """One file for each ``file_id`` of rows that are sorted by it within their tasks; the number of files.

    A file is named after its leaf and gets that name when it is complete, so a task that runs again replaces what it wrote."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.parquet as pq

        os.makedirs(folder, exist_ok=True)
        held: list[pa.RecordBatch] = []
        leaf = writer = temp = None
        files = 0

        def flush():
            if held:
                writer.write_table(pa.Table.from_batches(held), row_group_size=GROUP)
                held.clear()

        def close():
            nonlocal files, writer
            if writer is not None:
                flush()
                writer.close()
                os.replace(temp, f"{folder}/leaf-{leaf}.parquet")
                files, writer = files + 1, None

        for batch in batches:
            ids = batch.column("file_id").to_numpy(zero_copy_only=False)
            data = batch.drop_columns(["file_id"])
            edges = [0, *(np.flatnonzero(ids[1:] != ids[:-1]) + 1).tolist(), len(ids)]
            for lo, hi in zip(edges, edges[1:]):
                if lo == hi:
                    continue
                if writer is None or ids[lo] != leaf:
                    close()
                    leaf, temp = ids[lo], f"{folder}/.{ids[lo]}-{uuid.uuid4().hex}"
                    writer = pq.ParquetWriter(temp, data.schema, compression="snappy")
                held.append(data.slice(lo, hi - lo))
                if sum(b.num_rows for b in held) >= GROUP:
                    flush()
        close()
        yield pa.RecordBatch.from_pydict({"files": pa.array([files], pa.int64())})

    return sum(r.files for r in rows.mapInArrow(write, "files long").collect())


@contextmanager
def packed(spark: SparkSession, open_cost: int = 64 * 1024):
    """Scans planned meanwhile put many small files into a task: opening one counts as few bytes. A setting of the session, set for
    that time only."""
    name = "spark.sql.files.openCostInBytes"
    was = spark.conf.get(name)
    spark.conf.set(name, str(open_cost))
    try:
        yield
    finally:
        spark.conf.set(name, was)
