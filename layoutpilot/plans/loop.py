"""The closed loop over days: propose, correct, gate, verify, commit, record."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT, Config
from layoutpilot.operators import benefit, layouts, replay, selectivity
from layoutpilot.registry import load
from layoutpilot.workloads import trace as T


class Advisor:
    """State of one managed table between ticks: key, changes, corrections and the log. A few rows, kept by the caller."""

    def __init__(self, config: Config = DEFAULT, feedback: bool = True, verify: bool = True, growth_mode: str = "floored"):
        self.config, self.feedback, self.verify, self.growth_mode = config, feedback, verify, growth_mode
        self.key: str | None = None
        self.changes = 0
        self.delta: dict[str, float] = {}
        self.looked = False
        self.log: list[dict] = []

    def bar(self) -> float:
        raw = self.config.alpha**self.changes - 1
        return max(1.0, raw) if self.growth_mode == "floored" else raw

    def passes(self, est: float, base: float) -> bool:
        return est >= base + self.bar() and est >= self.config.theta * base

    def tick(self, day: str, estimates: dict[str, tuple[float, int]], base_est: float, verified) -> dict:
        """One pass. ``estimates``: key -> (est, scans served); ``verified``: keys -> {key: benefit} with None for the layout in place."""
        adjusted = {k: e + (self.delta.get(k, 0.0) * n if self.feedback else 0.0) for k, (e, n) in estimates.items()}
        order = sorted((k for k in adjusted if k != self.key), key=lambda k: (-adjusted[k], k.count(","), k))
        batch = [k for k in order if self.passes(adjusted[k], base_est)][: self.config.top_k]
        reason = "gates" if batch else "nothing passed"
        if not batch and not self.looked and order:
            batch, reason = order[:1], "first look"
        row = {"day": day, "proposed": ";".join(batch), "reason": reason, "verified": None, "base": base_est, "changed": False}
        if batch:
            self.looked = True
            got = verified([*batch, None]) if self.verify else {**{k: adjusted[k] for k in batch}, None: base_est}
            for k in batch:
                e, n = estimates[k]
                if self.verify and n:
                    self.delta[k] = max(-self.config.delta_bound, min(self.config.delta_bound, (got[k] - e) / n))
            best = max(batch, key=lambda k: (got[k], -k.count(","), k))
            row |= {"verified": got[best], "base": got[None]}
            if got[best] > got[None] and (not self.verify or self.passes(got[best], got[None])):
                self.key, self.changes = best, self.changes + 1
                row["changed"] = True
        row["key"] = self.key or ""
        self.log.append(row)
        return row

    def explain(self) -> list[str]:
        return [f"{r['day']}: {'changed to ' + r['key'] if r['changed'] else 'kept ' + (r['key'] or 'no key')} ({r['reason']}; looked at {r['proposed'] or 'nothing'})" for r in self.log]


#: Keys whose layouts the simulation may build, with the columns in tree order.
KEYS = {"l_shipdate": ["l_shipdate"], "l_partkey": ["l_partkey"], "l_quantity": ["l_quantity"], "l_partkey,l_shipdate": ["l_shipdate", "l_partkey"], "l_partkey,l_quantity": ["l_partkey", "l_quantity"], "l_quantity,l_shipdate": ["l_quantity", "l_shipdate"]}


def daily_benefits(spark: SparkSession, sf_dir: str, drift: bool = True) -> list:
    """Per day and key: estimate, scans served and replayed benefit of that day's scans. One distributed pass for all days and keys; tens of rows a day come back."""
    tie = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice"]
    table = load(spark, sf_dir, "lineitem")
    cols = {c: T.days(F.col(c)) if c == "l_shipdate" else F.col(c) for c in T.FILTER_COLUMNS}
    scans = T.trace(spark, sf_dir, drift).withColumn("day", F.to_date("scan_ts").cast("string"))
    preds, daily = T.folded(scans), T.folded(scans, "day")
    sigmas = selectivity.sigma_exact(preds, selectivity.value_counts(table, cols, T.FILTER_COLUMNS))
    stats = layouts.file_stats(layouts.arrival(table), cols, T.FILTER_COLUMNS, "")
    for key_id, key in KEYS.items():
        tree = layouts.build_tree(layouts.bounded_sample(table, key, tie, 50_000), key, 64)
        stats = stats.unionByName(layouts.file_stats(table.withColumn("file_id", layouts.route(tree, key)), cols, T.FILTER_COLUMNS, key_id))
    keys = spark.createDataFrame([(k, k.split(",")) for k in KEYS], "key_id string, key array<string>")
    est = benefit.benefit_keys(daily, sigmas, daily.select("day").distinct().crossJoin(F.broadcast(keys)), "day")
    got = replay.verified_benefit(daily, replay.replay(preds, stats), "day").withColumnRenamed("layout_id", "key_id")
    return got.join(est, ["day", "key_id"], "left").orderBy("day", "key_id").collect()


def run_days(rows: list, advisor: Advisor) -> list[dict]:
    """Ticks over days with a trailing window; the layout in place is replayed on the same scans."""
    days = sorted({r["day"] for r in rows})
    by = {(r["day"], r["key_id"]): (r["est"] or 0.0, r["n_scans"] or 0, r["verified"]) for r in rows}
    for i, day in enumerate(days):
        window = days[max(0, i - advisor.config.window_days + 1) : i + 1]
        total = lambda k, j: math.fsum(by.get((d, k), (0.0, 0, 0.0))[j] for d in window)  # noqa: E731, B023
        keys = sorted({k for _, k in by if k})
        estimates = {k: (total(k, 0), int(total(k, 1))) for k in keys}
        base = estimates[advisor.key][0] if advisor.key else total("", 2)
        advisor.tick(day, estimates, base, lambda ks: {k: total(advisor.key or "" if k is None else k, 2) for k in ks})
    return advisor.log


def simulate(spark: SparkSession, sf_dir: str, drift: bool = True, **how) -> DataFrame:
    log = run_days(daily_benefits(spark, sf_dir, drift), Advisor(**how))
    fields = "day string, key string, proposed string, reason string, verified double, base double, changed boolean"
    return spark.createDataFrame([{f.split()[0]: r[f.split()[0]] for f in fields.split(", ")} for r in log], fields)
