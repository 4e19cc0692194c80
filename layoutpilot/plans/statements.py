"""A thin front for statements: a delegated key is noted as managed; everything else goes to Spark."""

from __future__ import annotations

import re

from pyspark.sql import SparkSession

MODE = "layoutpilot.mode"
_DELEGATED = re.compile(r"\s+CLUSTER\s+BY\s+DELEGATED\s*;?\s*$", re.I)
_TABLE = re.compile(r"^\s*(?:CREATE\s+(?:OR\s+REPLACE\s+)?TABLE(?:\s+IF\s+NOT\s+EXISTS)?|ALTER\s+TABLE)\s+([\w.`]+)", re.I)


def run_sql(spark: SparkSession, text: str):
    """``CREATE TABLE ... CLUSTER BY DELEGATED`` and ``ALTER TABLE t CLUSTER BY DELEGATED`` put a table into managed mode; a key of one's own puts it
    into manual mode, which the loop leaves alone."""
    table = _TABLE.match(text)
    if _DELEGATED.search(text) and table:
        bare = _DELEGATED.sub("", text)
        if not re.match(r"^\s*ALTER\s+TABLE\s+[\w.`]+\s*$", bare, re.I):
            spark.sql(bare)
        return spark.sql(f"ALTER TABLE {table[1]} SET TBLPROPERTIES ('{MODE}' = 'managed')")
    out = spark.sql(text)
    if table and re.search(r"\bCLUSTER\s+BY\b", text, re.I):
        spark.sql(f"ALTER TABLE {table[1]} SET TBLPROPERTIES ('{MODE}' = 'manual')")
    return out


def mode_of(spark: SparkSession, table: str) -> str:
    props = {r.key: r.value for r in spark.sql(f"SHOW TBLPROPERTIES {table}").collect()}
    return props.get(MODE, "none")


def apply_key(spark: SparkSession, table: str, cols: list[str]) -> None:
    spark.sql(f"ALTER TABLE {table} CLUSTER BY ({', '.join(cols)})")


def unset_key(spark: SparkSession, table: str) -> None:
    spark.sql(f"ALTER TABLE {table} CLUSTER BY NONE")
