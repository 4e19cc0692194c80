"""Quality rules as one threshold table compiled into a Spark projection.

Every feature is an expression over built-in functions, every rule a row (name, expression, low, high); the
verdict is the conjunction of all of them. Nothing is shuffled and no user function runs.

Defined results: null text counts as an empty one (no words, ``base_failed``, not kept); repeated rows are judged
one by one; an empty table gives an empty table; columns of the input that clash with a feature name are not read.
Three-word windows are compared by their 64-bit hash.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from layoutpilot.llm.common import GAP, words

#: Frequent function words of English, German, French and Spanish.
STOP_WORDS = (
    "the of and to in is that for it with as was on be by this are from at or an have not which "
    "der die das und ist nicht ein eine zu den von mit sich des auf dem auch im es "
    "le la les des et est une du que dans un pour qui sur au par pas avec "
    "el los las de y en que un una por con para se del lo su al como"
).split()
SYMBOLS = "#*$%&|<>"


@dataclass(frozen=True)
class Rule:
    """A document passes if low <= feature <= high; a None bound is open."""

    name: str
    feature: str
    low: float | None = None
    high: float | None = None

    def passes(self) -> Column:
        x, out = F.expr(self.feature), F.lit(True)
        if self.low is not None:
            out = out & (x >= F.lit(self.low))
        if self.high is not None:
            out = out & (x <= F.lit(self.high))
        return F.coalesce(out, F.lit(False))


#: The threshold table; ratios are against words, characters or lines, guarded against zero.
RULES = (
    Rule("mean_word_length", "word_chars / greatest(n_words, 1)", 2.0, 14.0),
    Rule("symbols_per_word", "n_symbols / greatest(n_words, 1)", None, 0.2),
    Rule("bangs_per_word", "n_bangs / greatest(n_words, 1)", None, 0.5),
    Rule("upper_share", "n_upper / greatest(word_chars, 1)", None, 0.4),
    Rule("digit_share", "n_digits / greatest(word_chars, 1)", None, 0.4),
    Rule("duplicate_lines", "n_dup_lines / greatest(n_lines, 1)", None, 0.5),
    Rule("stop_words", "n_stop_words", 2.0, None),
)
BASE_COLUMNS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def _without(text: Column, chars: str) -> Column:
    return F.length(text) - F.length(F.translate(text, chars, ""))


def _window_hashes(w: Column, n: Column) -> Column:
    """(hash, start) of every three-word window, sorted; null for fewer than three words."""
    gram = lambda i: F.struct(F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)).alias("h"), i.alias("i"))
    return F.when(n >= 3, F.sort_array(F.transform(F.sequence(F.lit(0), n - 3), gram)))


def features(docs: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """The columns ``keep`` of ``docs`` and every feature, as long columns."""
    t = F.coalesce(F.col(text_col), F.lit(""))
    df = docs.select(*[F.col(c).alias(f"__keep_{c}") for c in keep], t.alias("__t"))
    df = df.withColumn("__w", words(F.col("__t")))
    df = df.withColumn("__n", F.size("__w")).withColumn("__lines", F.split("__t", "\n"))
    df = df.withColumn("__full", F.filter("__lines", lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    df = df.withColumn("__g", _window_hashes(F.col("__w"), F.col("__n")))
    # equal neighbours are windows found twice; each adds the words that it covers beyond the one before it
    g = F.col("__g")
    same = lambda j, k: F.coalesce(F.get(g, j)["h"] == F.get(g, k)["h"], F.lit(False))
    at = F.sort_array(
        F.transform(
            F.filter(F.sequence(F.lit(0), F.size(g) - 1), lambda j: same(j, j + 1) | same(j, j - 1)),
            lambda j: F.get(g, j)["i"],
        )
    )
    df = df.withColumn("__at", F.when(F.size(g) > 1, at))
    zero = F.struct(F.lit(0).alias("c"), F.lit(-1).alias("e"))
    covered = F.aggregate("__at", zero, lambda a, p: F.struct((a["c"] + p + 2 - F.greatest(a["e"], p - 1)).alias("c"), (p + 2).alias("e")), lambda a: a["c"])
    text, low = F.col("__t"), F.split(F.lower(F.col("__t")), GAP)
    return df.select(
        *[F.col(f"__keep_{c}").alias(c) for c in keep],
        F.col("__n").cast("long").alias("n_words"),
        F.length(F.array_join("__w", "")).cast("long").alias("word_chars"),
        _without(text, SYMBOLS).cast("long").alias("n_symbols"),
        (F.size("__full") - F.size(F.array_distinct("__full"))).cast("long").alias("n_dup_lines"),
        F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
        F.size("__full").cast("long").alias("n_lines"),
        _without(text, "!").cast("long").alias("n_bangs"),
        _without(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ").cast("long").alias("n_upper"),
        _without(text, "0123456789").cast("long").alias("n_digits"),
        F.size(F.array_intersect(low, F.array(*[F.lit(x) for x in sorted(set(STOP_WORDS))]))).cast("long").alias("n_stop_words"),
    )


def judge(df: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Add ``base_failed``, ``kept`` and the names of the rules that failed."""
    base = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    df = df.withColumn("base_failed", base)
    failed = F.filter(F.array(*[F.when(~r.passes(), F.lit(r.name)) for r in rules]), lambda x: x.isNotNull())
    df = df.withColumn("failed_rules", failed)
    # the partition id is always >= 0; as it is not deterministic, a later filter on ``kept`` stays above the
    # projections and their expressions are not copied into it
    return df.withColumn("kept", ~F.col("base_failed") & (F.size("failed_rules") == 0) & (F.spark_partition_id() >= 0))


def quality_report(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    return judge(features(docs, text_col, (id_col,)))


def keep_good(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The documents that pass, with their own columns only."""
    packed = docs.select(F.struct(*docs.columns).alias("row"), F.col(text_col).alias("body"))
    return judge(features(packed, "body", ("row",))).where("kept").select("row.*")


def op8(spark, sf_dir):
    from layoutpilot.llm.common import table

    out = quality_report(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", *BASE_COLUMNS, "base_failed", "kept")


_STOPS = ", ".join(f"'{x}'" for x in sorted(set(STOP_WORDS)))
ORACLE = rf"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t FROM documents),
s AS (SELECT rid, doc_id, t, list_filter(regexp_split_to_array(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w,
             list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d),
e AS (SELECT rid, unnest(w) AS x, generate_subscripts(w, 1) AS i FROM s),
g AS (SELECT rid, i, x, lead(x, 1) OVER o AS y, lead(x, 2) OVER o AS z FROM e WINDOW o AS (PARTITION BY rid ORDER BY i)),
h AS (SELECT rid, i, CASE WHEN z IS NOT NULL AND count(*) OVER (PARTITION BY rid, x, y, z) > 1 THEN 1 ELSE 0 END AS f FROM g),
c AS (SELECT rid, max(f) OVER (PARTITION BY rid ORDER BY i ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS c FROM h),
r AS (SELECT rid, sum(c) AS n_repeat_words FROM c GROUP BY rid),
f AS (SELECT s.doc_id, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars,
   length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols,
   len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words, len(ls) AS n_lines,
   length(t) - length(replace(t, '!', '')) AS n_bangs, length(t) - length(regexp_replace(t, '[A-Z]', '', 'g')) AS n_upper,
   length(t) - length(regexp_replace(t, '[0-9]', '', 'g')) AS n_digits,
   len(list_intersect(list_distinct(regexp_split_to_array(lower(t), '[\x20\x09-\x0D]+')), [{_STOPS}])) AS n_stop_words
   FROM s LEFT JOIN r USING (rid)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, greatest(n_words, 1) AS n1, greatest(word_chars, 1) AS c1 FROM f)
SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols,
  CAST(n_dup_lines AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed,
  NOT base_failed AND word_chars / n1 BETWEEN 2.0 AND 14.0 AND n_symbols / n1 <= 0.2 AND n_bangs / n1 <= 0.5
  AND n_upper / c1 <= 0.4 AND n_digits / c1 <= 0.4 AND n_dup_lines / greatest(n_lines, 1) <= 0.5 AND n_stop_words >= 2 AS kept
FROM b
"""
