"""Tables as parquet files under a manifest with snapshots, and reads that open only files the statistics cannot rule out."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from layoutpilot.operators.layouts import file_stats
from layoutpilot.plans.predicates import Atom, NormalForm, normalise, prefix_bounds, row_filter
from layoutpilot.sources.leaf_files import packed, writable, write_leaves

_STATS = "_stats"
_LOG = "_log"
#: Leaves from which files on a mounted folder are written by ``write_leaves``, and rows of a writing task.
MANY = 200
TASK_ROWS = 250_000


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p


def _write_text(spark: SparkSession, path: str, text: str) -> None:
    """Write beside, then rename: the rename is the commit, and fails if the snapshot exists. On stores whose rename is not
    atomic (object stores), writers need a lock of their own around ``append``."""
    fs, p = _fs(spark, path)
    temp = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}.{uuid.uuid4().hex}")
    out = fs.create(temp)
    out.write(bytearray(text.encode()))
    out.close()
    if fs.exists(p) or not fs.rename(temp, p):
        fs.delete(temp, False)
        raise FileExistsError(f"another writer committed {path}")


def _read_text(spark: SparkSession, path: str) -> str:
    return "\n".join(r.value for r in spark.read.option("wholetext", "true").text(path).collect())


class ClusteredTable:
    """A folder of parquet files, one per leaf; ``_log`` has a snapshot per commit, ``_stats`` the statistics of each epoch."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def snapshot(self) -> dict:
        fs, p = _fs(self.spark, f"{self.path}/{_LOG}")
        if not fs.exists(p):
            return {"version": -1, "epochs": []}
        names = [s.getPath().getName() for s in fs.listStatus(p)]
        last = max((n for n in names if n.endswith(".json")), default=None)
        return json.loads(_read_text(self.spark, f"{self.path}/{_LOG}/{last}")) if last else {"version": -1, "epochs": []}

    def _commit(self, epochs: list[dict], seen: int) -> None:
        _write_text(self.spark, f"{self.path}/{_LOG}/{seen + 1:012d}.json", json.dumps({"version": seen + 1, "epochs": epochs}))

    def append(self, rows: DataFrame, key: list[str] | None, columns: dict, kinds: dict, replace: bool | list[int] = False, size: tuple[int, int] | None = None) -> int:
        """Write rows that carry ``file_id`` as a new epoch (one leaf, one task; files of a leaf stay together); older epochs
        stay unless ``replace`` (all of them, or those listed). Only the statistics of the new epoch are computed.

        Folders have names of their own, so what a writer that died left behind is never seen and never in the way. ``size``, the
        number of leaves and of rows, spares a pass where the caller knows it; it only decides the number of tasks."""
        now = self.snapshot()
        epoch = max((e["epoch"] for e in now["epochs"]), default=-1) + 1
        name = f"epoch={epoch}-{uuid.uuid4().hex}"
        leaves, n = size or rows.groupBy("file_id").agg(F.count("*").alias("n")).agg(F.count("*"), F.coalesce(F.sum("n"), F.lit(0))).first()
        tasks = max(1, min(leaves, 10_000, max(2 * self.spark.sparkContext.defaultParallelism, n // TASK_ROWS)))
        whole = rows.schema["file_id"].dataType.typeName() in ("byte", "short", "integer", "long")  # neighbours go to tasks in turn
        dealt = rows.repartitionById(tasks, F.expr(f"coalesce(cast(pmod(file_id, {tasks}) AS INT), 0)")) if whole else rows.repartition(tasks, "file_id")
        dealt = dealt.sortWithinPartitions("file_id")
        fs, p = _fs(self.spark, f"{self.path}/{name}")
        if leaves >= MANY and fs.getScheme() == "file" and writable(rows):
            write_leaves(dealt, p.toUri().getPath())
        else:
            dealt.write.partitionBy("file_id").mode("error").parquet(f"{self.path}/{name}")
        named = self._rows_of([name]).withColumn("file_id", F.col("_metadata.file_path"))
        with packed(self.spark):
            file_stats(named, columns, kinds, str(epoch)).write.parquet(f"{self.path}/{_STATS}/{name}")
        gone = replace if isinstance(replace, list) else [e["epoch"] for e in now["epochs"]] if replace else []
        kept = [e for e in now["epochs"] if e["epoch"] not in gone]
        self._commit([*kept, {"epoch": epoch, "key": key or [], "name": name}], now["version"])
        return epoch

    def _rows_of(self, names: list[str]) -> DataFrame:
        """All rows of some epochs' folders; a folder is listed once, whatever the number of its files."""
        first, *more = [f"{self.path}/{n}" for n in names]
        reader = self.spark.read.option("recursiveFileLookup", "true")
        rows = reader.parquet(first)
        return reader.schema(rows.schema).parquet(first, *more) if more else rows

    def read_epochs(self, epochs: list[int]) -> DataFrame:
        """All rows of some epochs."""
        return self._rows_of([e["name"] for e in self.snapshot()["epochs"] if e["epoch"] in epochs])

    def stale(self, budget_bytes: int) -> list[int]:
        """Epochs that are not under the newest key, oldest first, while their bytes fit the budget; one at least."""
        epochs = self.snapshot()["epochs"]
        old = [e for e in epochs if e["key"] != epochs[-1]["key"]] if epochs else []
        sizes = {r.e: r.b for r in self.manifest().groupBy(F.regexp_extract("file_path", r"/epoch=(\d+)-", 1).cast("int").alias("e")).agg(F.sum("bytes").alias("b")).collect()}
        out, total = [], 0
        for e in sorted(old, key=lambda e: e["epoch"]):
            total += sizes.get(e["epoch"], 0)
            if out and total > budget_bytes:
                break
            out.append(e["epoch"])
        return out

    def data_paths(self) -> list[str]:
        return [f"{self.path}/{e['name']}" for e in self.snapshot()["epochs"]]

    def stats_paths(self) -> list[str]:
        return [f"{self.path}/{_STATS}/{e['name']}" for e in self.snapshot()["epochs"]]

    def stats(self) -> DataFrame:
        return self.spark.read.parquet(*self.stats_paths())

    def files(self) -> DataFrame:
        return self.stats().select("file_id").distinct()

    def manifest(self) -> DataFrame:
        """file_path, rows and bytes of every file; sizes come from listing the folders, no content is read."""
        sizes = None
        for p in self.data_paths():
            one = self.spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").load(p).select(F.col("path").alias("file_path"), F.col("length").alias("bytes"))
            sizes = one if sizes is None else sizes.unionByName(one)
        rows = self.stats().groupBy(F.col("file_id").alias("file_path")).agg(F.max("row_count").alias("rows"))
        plain = lambda c: F.regexp_replace(c, "^file:/+", "file:/")
        sizes = sizes.select(plain(F.col("file_path")).alias("__at"), "bytes")
        return rows.withColumn("__at", plain(F.col("file_path"))).join(sizes, "__at").drop("__at")

    def surviving(self, form: NormalForm) -> DataFrame:
        """Files that may hold a match, decided on the statistics alone, as a query over the manifest."""
        return prune(self.stats(), form)

    def read(self, predicate=None, schema=None) -> DataFrame:
        """Rows that satisfy the predicate; only surviving files are listed and opened (the list is names, not data)."""
        whole = self._rows_of([e["name"] for e in self.snapshot()["epochs"]])
        if predicate is None and schema is None:
            return whole
        schema = schema or whole.schema
        if predicate is None:
            return self.spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(*self.data_paths())
        paths = [r.file_id for r in self.surviving(normalise(predicate)).collect()]
        if not paths:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*paths).where(row_filter(predicate))


def _value(x):
    import datetime

    if isinstance(x, datetime.datetime):
        x = x.date()
    return (x - datetime.date(1970, 1, 1)).days if isinstance(x, datetime.date) else x


def _may(a: Atom):
    """Verdict of an atom on the row of statistics of its column."""
    some = F.col("row_count") > F.col("null_count")
    if a.op == "is_null":
        return F.col("null_count") > 0
    if a.op == "not_null":
        return some
    if a.op == "prefix":
        lo, hi = prefix_bounds(a.lo)
        a = Atom(a.path, "range", lo, hi, True, False)
    if a.op == "in_set":
        if not a.values:
            return F.lit(False)
        if len(a.values) > 1000:
            a = Atom(a.path, "range", min(a.values), max(a.values))
        else:
            out = F.lit(False)
            for v in a.values:
                out = out | _may(Atom(a.path, "range", v, v))
            return out
    if a.op not in ("range", "not_equal"):
        return F.lit(True)
    lo, hi = _value(a.lo), _value(a.hi)
    probe = lo if lo is not None else hi
    kind = "s" if isinstance(probe, str) else "d" if isinstance(probe, float) else "l"
    low, high = (F.coalesce(F.col(f"lo_{kind}"), F.col("lo_l" if kind == "d" else "lo_d")), F.coalesce(F.col(f"hi_{kind}"), F.col("hi_l" if kind == "d" else "hi_d"))) if kind != "s" else (F.col("lo_s"), F.col("hi_s"))
    if a.op == "not_equal":
        return some & ~F.coalesce((low == F.lit(lo)) & (high == F.lit(lo)) & ~F.col("has_nan"), F.lit(False))
    ok = some
    if lo is not None:
        ok = ok & F.coalesce(F.col("has_nan") | ((high >= F.lit(lo)) if a.lo_incl else (high > F.lit(lo))), F.lit(True))
    if hi is not None:
        ok = ok & F.coalesce((low <= F.lit(hi)) if a.hi_incl else (low < F.lit(hi)), F.lit(True))
    return ok


def prune(stats: DataFrame, form: NormalForm) -> DataFrame:
    """Files (file_id) where every clause has an atom that may match; columns without statistics match."""
    known = {r.path for r in stats.select("path").distinct().collect()}
    checks = [F.lit(True)]
    for clause in form.clauses:
        if any(a.path not in known or a.op == "opaque" for a in clause):
            continue
        one = F.lit(False)
        for a in clause:
            one = one | F.bool_or(F.when(F.col("path") == a.path, F.coalesce(_may(a), F.lit(True))).otherwise(F.lit(False)))
        checks.append(one)
    whole = checks[0]
    for c in checks[1:]:
        whole = whole & c
    return stats.groupBy("file_id").agg(F.count("*").alias("__n"), whole.alias("ok") if len(checks) > 1 else F.lit(True).alias("ok")).where("ok").select("file_id")
