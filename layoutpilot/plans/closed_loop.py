"""The closed loop on one table of files: window, candidates, corrections, gates, file sample, verification, commit and record.

``TableLoop.run`` is one pass of it. Everything that grows with the table stays distributed: the selectivities are one scan, the
file sample is replayed in one pass for all keys, and only counts of values and of leaves are shuffled. To the driver come the scores
of a few keys and the cuts of their trees. The state between passes (changes, corrections, log) is a few rows.
"""

from __future__ import annotations

import time

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT, Config
from layoutpilot.functions.vectorised import walked_leaf
from layoutpilot.operators import benefit, feedback, gates, layouts, replay, sampling, selectivity, telemetry
from layoutpilot.plans.statements import mode_of
from layoutpilot.sources.leaf_files import packed
from layoutpilot.sources.manifest import ClusteredTable
from layoutpilot.workloads import trace as T

CURRENT = "__current__"
_FEEDBACK = "table_id long, key_id string, run_ts string, est double, verified double, n_scans long, delta double, chosen boolean"


class TableLoop:
    """State of one managed table between passes."""

    def __init__(self, spark: SparkSession, table: ClusteredTable, columns: dict[str, Column], kinds: dict[str, str], tie: list[str], config: Config = DEFAULT, leaves: int = 64, mode: str = "managed"):
        self.spark, self.table, self.columns, self.kinds, self.tie = spark, table, columns, kinds, tie
        self.config, self.leaves, self.mode = config, leaves, mode
        self.key: str | None = None
        self.changes = 0
        self.feedback: list[tuple] = []
        self.log: list[dict] = []
        self.stage_seconds: dict[str, float] = {}
        self._seen: tuple[int, DataFrame] | None = None

    def _timed(self, stage: str, work):
        began = time.perf_counter()
        out = work()
        self.stage_seconds[stage] = self.stage_seconds.get(stage, 0.0) + time.perf_counter() - began
        return out

    def _kept(self, rows: DataFrame) -> DataFrame:
        """Rows with what the statistics and keys need, kept: tens of thousands of files are opened once for all that follows."""
        some = rows.select(*[c for c in rows.columns if c in self.columns])
        try:
            some.select(*self.columns.values())
        except AnalysisException:  # an expression names further columns
            some = rows
        kept = some.persist()
        with packed(self.spark):
            kept.count()
        return kept

    def rows(self) -> DataFrame:
        """The snapshot's rows, read once a snapshot."""
        version = self.table.snapshot()["version"]
        if self._seen is None or self._seen[0] != version:
            self.forget()
            self._seen = (version, self._timed("selectivity", lambda: self._kept(self.table.read())))
        return self._seen[1]

    def forget(self) -> None:
        if self._seen is not None:
            self._seen[1].unpersist()
            self._seen = None

    def propose(self, scans: DataFrame, now: str) -> tuple[DataFrame, DataFrame]:
        """(folded predicates, candidates): est, n_scans, base, delta, est_adj of every enumerated key."""
        preds = T.folded(telemetry.window_scans(scans, now, self.config.window_days)).persist()
        rows = self.rows()
        sigmas = self._timed("selectivity", lambda: selectivity.sigma_once(preds, rows, self.columns, self.kinds).persist())
        often = benefit.frequent_columns(preds, min_share=self.config.min_share, min_scans=self.config.min_scans_per_column).select("path")
        single = benefit.benefit_single(preds, sigmas.join(often, "path", "left_semi"))
        keys = benefit.enumerate_keys(single, max_cols=self.config.max_cols, pool=self.config.pool)
        est = benefit.benefit_keys(preds, sigmas, keys).withColumn("table_id", F.lit(0).cast("long"))
        known = self.spark.createDataFrame(self.feedback, _FEEDBACK)
        return preds, feedback.rerank(est, feedback.active_corrections(known))

    def observed(self, preds: DataFrame) -> DataFrame:
        """What the files in place prune, from their own statistics."""
        return replay.replay(preds, self.table.stats().withColumn("layout_id", F.lit(CURRENT)))

    def verify(self, preds: DataFrame, keys: list[str], now: str) -> tuple[DataFrame, dict[str, list]]:
        """Replay of the window against shadow layouts of all keys on one sample of files; and the trees."""
        with packed(self.spark):
            chosen = sampling.sample_files(self.table.manifest(), self.config.sample_cap_bytes, now)
            paths = [r.file_path for r in chosen.select("file_path").collect()]  # names of at most the capped bytes
        whole = len(paths) == self.table.files().count()
        rows = self.rows() if whole else self._kept(self.spark.read.schema(self.table.read().schema).parquet(*paths))
        leaves = layouts.target_leaves(self.leaves, 1, rows.count(), self.config.min_leaf_rows)
        trees = layouts.exact_value_trees(rows, [k.split(",") for k in keys], leaves, self.config.min_leaf_rows)
        trees = dict(zip(keys, trees))
        routes = {k: walked_leaf(t, k.split(",")) for k, t in trees.items()}
        replayed = replay.replay(preds, layouts.stats_of_trees(rows, routes, self.columns, self.kinds)).persist()
        replayed.count()
        if not whole:
            rows.unpersist()
        return replayed, trees

    def run(self, scans: DataFrame, now: str) -> dict:
        """One pass; what was decided, with the verified keys under "keys"."""
        out: dict = {"now": now, "before": self.key, "changed": False, "keys": [], "reason": "", "predicted": None}
        if self.mode != "managed":
            return self._logged(out, "the key is set by hand")
        preds, cands = self.propose(scans, now)
        n = preds.agg(F.sum("n")).first()[0] or 0
        if n < self.config.min_scans:
            return self._logged(out, "too few scans")
        in_place = self._timed("baseline", lambda: replay.verified_benefit(preds, self.observed(preds)).first()["verified"])
        cands = cands.withColumn("base", F.lit(in_place)).where(F.col("key_id") != F.lit(self.key or ""))
        # one most recent check for each key decides its correction; the best of what passes both bars is verified
        batch = self._timed("candidates", lambda: gates.select_batch(gates.passing(cands, F.lit(self.changes)), self.config.top_k).collect())
        reason = "gates"
        if not batch and not self.feedback:
            batch, reason = gates.select_batch(cands, 1).collect(), "first look"
        if not batch:
            return self._logged(out, "nothing passed")
        replayed, trees = self._timed("verification", lambda: self.verify(preds, [r.key_id for r in batch], now))
        verified = {r.layout_id: r.verified for r in self._timed("verification", lambda: replay.verified_benefit(preds, replayed).collect())}
        best = max(batch, key=lambda r: (verified[r.key_id], -r.key_id.count(","), r.key_id))
        for r in batch:
            delta = max(-self.config.delta_bound, min(self.config.delta_bound, (verified[r.key_id] - r.est) / r.n_scans)) if r.n_scans else 0.0
            self.feedback.append((0, r.key_id, now, r.est, verified[r.key_id], r.n_scans, delta, r.key_id == best.key_id))
            out["keys"].append({"key_id": r.key_id, "est": r.est, "verified": verified[r.key_id], "base": in_place, "chosen": r.key_id == best.key_id})
        gain, bar = verified[best.key_id] - in_place, max(1.0, self.config.alpha**self.changes - 1)
        if gain < bar or verified[best.key_id] < self.config.theta * in_place:
            return self._logged(out, f"{reason}; refuted")
        out["predicted"] = replayed.where(F.col("layout_id") == best.key_id).select("pred", F.col("p").alias("predicted"))
        self._timed("commit", lambda: self.apply(best.key_id, trees[best.key_id]))
        out["changed"] = True
        return self._logged(out, reason)

    def apply(self, key_id: str, tree: list) -> None:
        """All rows under the new key, as a new snapshot that replaces the old one."""
        key = key_id.split(",")
        files = self.table.stats().groupBy("file_id").agg(F.max("row_count").alias("n"))
        size = (sum(d < 0 for _, d, _ in tree), files.agg(F.sum("n")).first()[0])
        with packed(self.spark):
            self.table.append(self.table.read().withColumn("file_id", layouts.route(tree, key)), key, self.columns, self.kinds, replace=True, size=size)
        self.forget()
        self.key, self.changes = key_id, self.changes + 1

    def close_gap(self, budget_bytes: int) -> list[int]:
        """One step towards one layout: the oldest epochs under earlier keys, as far as the budget goes, are arranged under the newest
        key as an epoch of their own. Returns what was rewritten; nothing if all is under the newest key."""
        old = self.table.stale(budget_bytes)
        if old:
            key = self.table.snapshot()["epochs"][-1]["key"]
            rows = self.table.read_epochs(old)
            self.table.append(layouts.kd_value(rows, key, self.tie, self.leaves, self.config.min_leaf_rows), key, self.columns, self.kinds, replace=old)
        return old

    def _logged(self, out: dict, reason: str) -> dict:
        out |= {"reason": reason, "after": self.key}
        self.log.append({k: v for k, v in out.items() if k != "predicted"})
        return out

    def explain(self) -> list[str]:
        return [f"{r['now']}: {'changed to ' + r['after'] if r['changed'] else 'kept ' + (r['after'] or 'no key')} ({r['reason']})" for r in self.log]


def managed(spark: SparkSession, path: str, rows: DataFrame, columns: dict, kinds: dict, tie: list[str], name: str | None = None, **how) -> TableLoop:
    """A loop over ``rows`` (with ``file_id``), written as the first snapshot of a table of files. A catalogue table's own
    property says whether the key is the loop's to choose."""
    table = ClusteredTable(spark, path)
    table.append(rows, None, columns, kinds)
    return TableLoop(spark, table, columns, kinds, tie, mode=mode_of(spark, name) if name else "managed", **how)


def optimize_now(spark: SparkSession, path: str, rows: DataFrame, scans: DataFrame, now: str, columns: dict, kinds: dict, tie: list[str], **how) -> tuple[dict, TableLoop]:
    """One synchronous pass, for trials that end before the next tick."""
    loop = managed(spark, path, rows, columns, kinds, tie, **how)
    return loop.run(scans, now), loop
