"""Operator 1: host-level quality rules, with DataFrame functions only.

``document_rules`` measures each text inside its row (no shuffle): arrays of words are sorted in place to find
repeated windows, so that a text of n words costs n log n.  ``host_verdicts`` adds up rule failures by host, fits
a beta prior to the hosts' failure rates by moments and shrinks each rate with it.  ``apply_rules`` joins the
verdicts back.

Nulls and odd rows: a null text has no words and fails the base rules; a null host is a host of its own; repeated
rows are judged one by one and counted as often as they come; an empty table gives an empty result; other columns
are kept as they are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD, boxed, durable, lookup, table, unboxed

#: Characters counted as symbols (fixed values).
SYMBOLS = r"[#*$%&|<>]"
#: A text fails with fewer words than this, or with over this percentage of words in repeated windows (fixed values).
LEAST_WORDS, MOST_REPEATED_PCT, WINDOW = 50, 50, 3
#: A host is refused if its shrunk failure rate is above this.
MOST_FAILING = 0.5
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def _repeat_words(words: Column) -> Column:
    """How many words lie in a window of three that the text has twice or more."""
    windows = F.transform(F.sequence(F.lit(1), F.size(words) - 2), lambda i: F.struct(
        F.xxhash64(F.get(words, i - 1), F.get(words, i), F.get(words, i + 1)).alias("h"),
        F.get(words, i - 1).alias("a"), F.get(words, i).alias("b"), F.get(words, i + 1).alias("c"), i.alias("i"),
    ))

    def same(x: Column, y: Column) -> Column:
        return F.coalesce((x["h"] == y["h"]) & (x["a"] == y["a"]) & (x["b"] == y["b"]) & (x["c"] == y["c"]), F.lit(False))

    ordered = F.sort_array(windows)
    repeated = F.transform(
        F.transform(F.array(ordered), lambda s: F.filter(s, lambda x, k: same(x, F.get(s, k - 1)) | same(x, F.get(s, k + 1))))[0],
        lambda x: x["i"],
    )
    return F.transform(F.array(F.sort_array(repeated)), lambda s: F.aggregate(
        s, F.struct(F.lit(0).alias("n"), F.lit(-WINDOW).alias("last")),
        lambda acc, i: F.struct((acc["n"] + F.least(F.lit(WINDOW), i - acc["last"])).alias("n"), i.alias("last")),
        lambda acc: acc["n"].cast("long"),
    ))[0]


def document_rules(docs: DataFrame, keep: list[str]) -> DataFrame:
    """The columns ``keep`` of ``docs`` with the measures of each text and ``base_failed``."""
    text = F.coalesce(F.col("text"), F.lit(""))
    split = docs.select(*keep, text.alias("_t")).withColumn("_w", F.regexp_extract_all("_t", F.lit(f"({WORD})"), F.lit(1)))
    lines = F.filter(F.split("_t", "\n"), lambda x: F.length(F.translate(x, " \t\n\x0b\x0c\r", "")) > 0)
    out = split.select(
        *keep,
        F.size("_w").cast("long").alias("n_words"),
        F.aggregate("_w", F.lit(0).cast("long"), lambda n, x: n + F.length(x)).alias("word_chars"),
        F.regexp_count("_t", F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        F.transform(F.array(lines), lambda x: F.size(x) - F.size(F.array_distinct(x)))[0].cast("long").alias("n_dup_lines"),
        F.when(F.size("_w") >= WINDOW, _repeat_words(F.col("_w"))).otherwise(F.lit(0).cast("long")).alias("n_repeat_words"),
    )
    return out.withColumn("base_failed", (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED_PCT * F.col("n_words")))


def beta_prior(rates: DataFrame, n: str = "n", bad: str = "bad") -> DataFrame:
    """One row (alpha, beta): the beta prior whose mean and variance the groups' rates have, weighted by group size.

    The variance that sampling alone gives is taken off.  Without groups it is Beta(1, 1); without variance between
    groups the prior is as strong as a thousand rows.
    """
    p = F.col(bad) / F.col(n)
    s = rates.where(F.col(n) > 0).agg(
        F.sum(n).alias("_n"), F.sum(bad).alias("_b"), F.count(F.lit(1)).alias("_g"), F.sum(F.col(n) * p * p).alias("_q"),
    )
    mean = (F.col("_b") + 0.5) / (F.col("_n") + 1)
    noise = mean * (1 - mean) * F.col("_g") / F.col("_n")
    var = F.greatest(F.col("_q") / F.col("_n") - (F.col("_b") / F.col("_n")) ** 2 - noise, mean * (1 - mean) / 1001)
    strength = F.least(F.greatest(mean * (1 - mean) / var - 1, F.lit(1.0)), F.lit(1000.0))
    return s.select(F.coalesce(mean * strength, F.lit(1.0)).alias("alpha"), F.coalesce((1 - mean) * strength, F.lit(1.0)).alias("beta"))


def host_verdicts(measured: DataFrame, host: str = "source") -> DataFrame:
    """One row a host: its rows, failures, shrunk failure rate and whether it is refused."""
    hosts = durable(measured.groupBy(F.coalesce(F.col(host), F.lit("")).alias("_host"), F.col(host).isNull().alias("_none")).agg(
        F.count(F.lit(1)).alias("host_docs"), F.sum(F.col("base_failed").cast("long")).alias("host_failed")))
    prior = beta_prior(hosts, "host_docs", "host_failed").first()
    rate = (F.col("host_failed") + prior["alpha"]) / (F.col("host_docs") + prior["alpha"] + prior["beta"])
    return hosts.withColumn("host_rate", rate).withColumn("host_refused", F.col("host_rate") > MOST_FAILING)


def apply_rules(docs: DataFrame, keep: list[str], host: str = "source") -> DataFrame:
    """Measures, the host's shrunk failure rate and ``kept`` for each row of ``docs``."""
    rows = docs.select(boxed(keep), F.col(f"`{host}`").cast("string").alias("_name"), "text")
    measured = durable(document_rules(rows, ["_kept", "_name"]))
    keyed = measured.withColumns({"_host": F.coalesce("_name", F.lit("")), "_none": F.col("_name").isNull()})
    joined = lookup(keyed, host_verdicts(measured, "_name"), ["_host", "_none"])
    out = joined.withColumn("kept", ~F.col("base_failed") & ~F.col("host_refused"))
    return unboxed(out, [*MEASURES, "base_failed", "host_docs", "host_failed", "host_rate", "host_refused", "kept"])


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = apply_rules(table(spark, sf_dir, "documents"), ["doc_id"])
    return out.select("doc_id", *MEASURES, "base_failed", "kept", F.round("host_rate", 6).alias("host_rate"))


SQL = r"""
WITH w AS (SELECT doc_id, source, coalesce(text, '') t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') ws FROM documents),
tri AS (SELECT doc_id, source, t, ws, CASE WHEN len(ws) >= 3 THEN list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i+1] || ' ' || ws[i+2]) ELSE [] END g FROM w),
pos AS (SELECT doc_id, unnest(g) g, unnest(range(1, len(g) + 1)) i FROM tri),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) c FROM pos) WHERE c > 1),
cov AS (SELECT doc_id, count(DISTINCT p) n FROM (SELECT doc_id, unnest([i, i+1, i+2]) p FROM rep) GROUP BY doc_id),
lin AS (SELECT doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) l FROM w),
m AS (SELECT w.doc_id, w.source, len(ws)::BIGINT n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT word_chars,
  len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT n_symbols, (len(l) - len(list_distinct(l)))::BIGINT n_dup_lines, coalesce(cov.n, 0)::BIGINT n_repeat_words
  FROM w JOIN lin USING (doc_id) LEFT JOIN cov USING (doc_id)),
f AS (SELECT *, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) base_failed FROM m),
h AS (SELECT source, count(*)::DOUBLE n, sum(base_failed::INT)::DOUBLE b FROM f GROUP BY source),
s AS (SELECT sum(n) n, sum(b) b, count(*) g, sum(n * (b / n) * (b / n)) q, (sum(b) + 0.5) / (sum(n) + 1) mean FROM h),
v AS (SELECT mean, greatest(q / n - (b / n) * (b / n) - mean * (1 - mean) * g / n, mean * (1 - mean) / 1001) var FROM s),
p AS (SELECT mean, least(greatest(mean * (1 - mean) / var - 1, 1.0), 1000.0) k FROM v),
r AS (SELECT source, (b + mean * k) / (n + k) rate FROM h, p)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, (NOT base_failed AND NOT rate > 0.5) kept, round(rate, 6) host_rate
FROM f JOIN r USING (source)
"""
