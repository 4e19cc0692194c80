"""Schemas of the engine's tables."""

from __future__ import annotations

from pyspark.sql import types as T

_NAMES = {
    "int": T.IntegerType(), "long": T.LongType(), "double": T.DoubleType(), "string": T.StringType(), "boolean": T.BooleanType(), "timestamp_ntz": T.TimestampNTZType(),
    "array<string>": T.ArrayType(T.StringType()), "map<string,string>": T.MapType(T.StringType(), T.StringType()),
}


def _schema(text: str) -> T.StructType:
    """From "name type, name type": needs no session, so modules can be imported before there is one."""
    return T.StructType([T.StructField(n, _NAMES[k]) for n, k in (x.split() for x in text.split(", "))])


ATOM = _schema(
    "clause_no int, atom_no int, path string, type_class string, op string, lo_l long, hi_l long, lo_d double, hi_d double, "
    "lo_s string, hi_s string, lo_incl boolean, hi_incl boolean, origin string"
)
SCAN_RECORD = _schema(
    "table_id long, scan_id long, scan_ts timestamp_ntz, query_id string, signature string, projected array<string>, col_proj double, "
    "row_bytes double, files_read long, files_pruned long, rows_out long"
).add("atoms", T.ArrayType(ATOM))
WRITE_RECORD = _schema("table_id long, commit_ts timestamp_ntz, bytes_written long, rows_written long, kind string")
SCHEMA_EVENT = _schema("table_id long, event_ts timestamp_ntz, kind string, path string")
COLUMN_STATS = _schema(
    "table_id long, path string, type_class string, row_count long, null_count long, ndv long, lo_l long, hi_l long, lo_d double, hi_d double, lo_s string, hi_s string, avg_bytes double"
)
FILE_STATS = _schema(
    "layout_id string, file_id long, path string, type_class string, lo_l long, hi_l long, lo_d double, hi_d double, lo_s string, hi_s string, null_count long, row_count long, has_nan boolean"
)
CANDIDATE = _schema("table_id long, key_id string, est double, n_scans long, est_adj double, base double, passes_growth boolean, passes_margin boolean, rank int")
VERIFY_RESULT = _schema("run_id string, table_id long, key_id string, verified double, base double")
FEEDBACK_ENTRY = _schema(
    "table_id long, run_id string, run_ts timestamp_ntz, baseline_key string, key_id string, est double, verified double, n_scans long, delta double, chosen boolean"
)
CHANGE_ENTRY = _schema("table_id long, change_ts timestamp_ntz, old_key string, new_key string, cause string")
MANIFEST = _schema("table_id long, snapshot long, file_path string, epoch long, rows long, bytes long")
DECISION = _schema("table_id long, tick_ts timestamp_ntz, stage string, verdict string, reason string, payload map<string,string>")
