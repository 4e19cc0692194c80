"""Samples of a table for verification: whole files by hash order under a byte cap, and the variants it is held against."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT


def spot(seed: str, *cols: str) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.concat_ws("-", *cols)))


def _below(h: Column, share: float) -> Column:
    return F.conv(F.substring(h, 1, 8), 16, 10).cast("double") < share * 4294967296


def sample_share(manifest: DataFrame, share: float, seed: str = "s1") -> DataFrame:
    """A share of the files; no order needed."""
    return manifest.where(_below(spot(seed, "file_path"), share))


def sample_files(manifest: DataFrame, cap_bytes: int = DEFAULT.sample_cap_bytes, seed: str = "s1", strata: str | None = None, n_strata: int = 8) -> DataFrame:
    """Files in hash order while their bytes fit under the cap; with ``strata``, each slice of that column gets its part of it.

    One row per file: hundreds of thousands of them at 100 TB, not rows of the table."""
    if strata:
        manifest = manifest.withColumn("stratum", F.ntile(n_strata).over(Window.orderBy(strata)))
        order, cap = Window.partitionBy("stratum"), cap_bytes / n_strata
    else:
        order, cap = Window.partitionBy(), cap_bytes
    upto = F.sum("bytes").over(order.orderBy(spot(seed, "file_path"), "file_path").rowsBetween(Window.unboundedPreceding, 0))
    return manifest.withColumn("__upto", upto).where(F.col("__upto") <= cap).drop("__upto")


def sample_rows(table: DataFrame, key: list[str], share: float) -> DataFrame:
    """Rows by hash: every file is opened for it."""
    return table.where(_below(F.md5(F.concat_ws("-", *key)), share))


def bottom_k(manifest: DataFrame, k: int, seed: str = "s1") -> DataFrame:
    """The k files with the least hashes: uniform, and mergeable."""
    return manifest.withColumn("h", spot(seed, "file_path")).orderBy("h", "file_path").limit(k)


def maintain(old: DataFrame, new_files: DataFrame, k: int, seed: str = "s1") -> DataFrame:
    """The sample after new files arrived, from the old sample and the new files alone."""
    return old.unionByName(new_files.withColumn("h", spot(seed, "file_path"))).orderBy("h", "file_path").limit(k)
