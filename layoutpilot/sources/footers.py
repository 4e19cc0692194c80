"""Statistics from parquet footers: no data pages are read; the twin of an aggregation over ``_metadata.file_path``."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession

SCHEMA = "file_path string, path string, low string, high string, null_count long, row_count long"


def _read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    import pyarrow.fs as pafs
    import pyarrow.parquet as pq

    for batch in batches:
        rows = []
        for where in batch["file_path"]:
            fs, path = pafs.FileSystem.from_uri(where) if "://" in where or where.startswith("file:") else (pafs.LocalFileSystem(), where)
            with fs.open_input_file(path) as f:
                meta = pq.ParquetFile(f).metadata
                for c in range(meta.num_columns):
                    lows, highs, nulls, name = [], [], 0, meta.schema.column(c).path
                    for g in range(meta.num_row_groups):
                        s = meta.row_group(g).column(c).statistics
                        if s is not None and s.has_min_max:
                            lows.append(s.min)
                            highs.append(s.max)
                        nulls += s.null_count if s is not None and s.has_null_count else 0
                    if lows:
                        rows.append((where, name, str(min(lows)), str(max(highs)), nulls, meta.num_rows))
        yield pd.DataFrame(rows, columns=["file_path", "path", "low", "high", "null_count", "row_count"])


def footer_stats(spark: SparkSession, files: DataFrame) -> DataFrame:
    """One row per file and column, from tasks over the list of files (file_path)."""
    return files.select("file_path").mapInPandas(_read, SCHEMA)
