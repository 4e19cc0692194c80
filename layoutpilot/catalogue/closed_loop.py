"""The closed loop end to end on tables of files: one pass now, two phases of a workload, and what applied layouts really prune."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.config import DEFAULT, Config
from layoutpilot.evaluate.measures import r2_identity
from layoutpilot.operators import layouts, replay
from layoutpilot.plans import closed_loop as L
from layoutpilot.registry import load, query
from layoutpilot.sources.scratch import scratch
from layoutpilot.workloads import trace as T

#: The end of the window: the day after the last event.
NOW = "2024-01-31 00:00:00"
ROWS = list(dict.fromkeys([*base.TIE, *T.FILTER_COLUMNS]))


def _loop(spark, sf, config: Config = DEFAULT) -> L.TableLoop:
    """lineitem in stored order, one thousand rows a file, under the loop."""
    rows = layouts.arrival(load(spark, sf, "lineitem")).select(*ROWS, "file_id")
    return L.managed(spark, scratch(spark, "managed"), rows, base.columns(), T.FILTER_COLUMNS, base.TIE, config=config)


_KEYS = [c for n in (1, 2) for c in combinations(sorted(T.FILTER_COLUMNS), n)]


def _sql_value_tree(key: tuple[str, ...]) -> str:
    """The tree by values, level by level: at most 64 leaves, nodes of 128 rows or more are split, equal values stay together."""
    text = "SELECT *, CAST(1 AS BIGINT) AS node FROM lineitem"
    for level in range(6):
        dims = [key[(level + k) % len(key)] for k in range(len(key))]
        ranks = ", ".join(f"row_number() OVER (PARTITION BY node ORDER BY {c}) AS r{k}" for k, c in enumerate(dims))
        mids = ", ".join(f"max({c}) FILTER (r{k} <= greatest(1, cnt // 2)) OVER (PARTITION BY node) AS a{k}, max({c}) OVER (PARTITION BY node) AS m{k}" for k, c in enumerate(dims))
        cuts = ", ".join(f"CASE WHEN a{k} < m{k} THEN a{k} ELSE max(CASE WHEN {c} < a{k} THEN {c} END) OVER (PARTITION BY node) END AS c{k}" for k, c in enumerate(dims))
        side = " ".join(f"WHEN c{k} IS NOT NULL THEN CAST({c} > c{k} AS BIGINT)" for k, c in enumerate(dims))
        drop = ", ".join(["cnt", *(f"{x}{k}" for k in range(len(dims)) for x in "ramc"), "node"])
        text = f"SELECT * EXCLUDE ({drop}), node * 2 + CASE WHEN cnt < 128 THEN 0 {side} ELSE 0 END AS node FROM (SELECT *, {cuts} FROM (SELECT *, {mids} FROM (SELECT *, count(*) OVER (PARTITION BY node) AS cnt, {ranks} FROM ({text}))))"
    return f"SELECT '{','.join(key)}' AS layout_id, node AS file_id, l_shipdate, l_partkey, l_quantity, l_discount, l_returnflag FROM ({text})"


_STORED = base.SQL_LAYOUTS.split("\n UNION ALL ")[0]
_VALUES = ", ".join(f"('{','.join(k)}', '{k[0]}', {repr(k[1]) if len(k) > 1 else 'NULL'})" for k in _KEYS)
PASS = base.sql(
    T.SQL_VALUES,
    _STORED + "".join(f"\n UNION ALL {_sql_value_tree(k)}" for k in _KEYS) + ")",
    base.SQL_STATS,
    base.SQL_REPLAY,
    f"keys(key_id, a, b) AS (VALUES {_VALUES})",
    base.SQL_COMBINED,
    """v AS (SELECT layout_id AS key_id, sum(w * p) AS verified FROM preds JOIN replayed USING (pred) GROUP BY layout_id),
e AS (SELECT key_id, sum(w * (1 - s)) AS est FROM preds JOIN combined USING (pred) GROUP BY key_id),
top AS (SELECT e.key_id, est, v.verified, b.verified AS base FROM e JOIN v USING (key_id) JOIN v b ON b.key_id = 'stored' WHERE est >= b.verified + 1 AND est >= 1.1 * b.verified
  QUALIFY row_number() OVER (ORDER BY est DESC, len(string_split(e.key_id, ',')), e.key_id) <= 6)
SELECT key_id, round(est, 6) AS est, round(verified, 6) AS verified, round(base, 6) AS base, row_number() OVER (ORDER BY verified DESC, len(string_split(key_id, ',')), key_id DESC) = 1 AS chosen FROM top""",
)


@query("closed_loop_now", PASS)
def _optimize_now(spark, sf):
    """One pass over a table of files: all fifteen keys are scored, the best six that clear both bars are verified on sampled
    files, the winner is applied. The verified keys are returned."""
    out, _ = L.optimize_now(spark, scratch(spark, "managed"), layouts.arrival(load(spark, sf, "lineitem")).select(*ROWS, "file_id"), T.trace(spark, sf), NOW, base.columns(), T.FILTER_COLUMNS, base.TIE)
    rows = [(r["key_id"], round(r["est"], 6), round(r["verified"], 6), round(r["base"], 6), r["chosen"]) for r in out["keys"]]
    return spark.createDataFrame(rows, "key_id string, est double, verified double, base double, chosen boolean")


@query("two_phase")
def _two_phase(spark, sf):
    """Reports by date first; then others join who ask for items. Two commits, the second over the higher bar. Rows-only."""
    scans, loop = T.trace(spark, sf), _loop(spark, sf)
    first = scans.where("template = 'view' AND scan_ts < TIMESTAMP_NTZ '2024-01-16 00:00:00'")
    then = scans.where("template IN ('view', 'click', 'purchase')")
    rows = []
    for phase, own, now in ((1, first, "2024-01-16 00:00:00"), (2, then, NOW), (3, then, NOW)):
        got = loop.run(own, now)
        best = next((k for k in got["keys"] if k["chosen"]), {"verified": None, "base": None})
        rows.append((phase, got["before"] or "", got["after"] or "", got["changed"], got["reason"], best["verified"], best["base"]))
    return spark.createDataFrame(rows, "phase int, before string, after string, changed boolean, reason string, verified double, base double")


@query("applied_accuracy")
def _applied_accuracy(spark, sf):
    """R squared between the pruning that the verifier predicted on sampled files (40 % of the bytes) and what the statistics of the
    files prune that were then written. Rows-only."""
    loop = _loop(spark, sf)
    total = loop.table.manifest().agg(F.sum("bytes")).first()[0]
    loop.config = Config(sample_cap_bytes=int(total * 0.4), min_leaf_rows=16)
    got = loop.run(T.trace(spark, sf), NOW)
    seen = replay.replay(base.preds(spark, sf), loop.table.stats().withColumn("layout_id", F.lit("files"))).select("pred", F.col("p").alias("observed"))
    both = got["predicted"].join(seen, "pred")
    return both.agg(F.lit(loop.key).alias("key_id"), r2_identity(F.col("observed"), F.col("predicted")).alias("r2"), F.count("*").alias("n"), F.lit(loop.table.files().count()).alias("files"))


@query("loop_stage_costs")
def _loop_costs(spark, sf):
    """Seconds of each stage of one measured pass. Rows-only."""
    loop = _loop(spark, sf)
    loop.run(T.trace(spark, sf), NOW)
    return spark.createDataFrame([(s, float(t)) for s, t in loop.stage_seconds.items()], "stage string, seconds double")
