"""Operator 5: url filter lists, and empirical-Bayes host reputation for the rest; DataFrame functions only.

A url's host and path are cut out, then matched against a fixed list of (host, path) rules.  Urls without a rule get
the verdict of their host: labelled outcomes of its pages are shrunk through beta-binomial priors from the public
suffix (last label of the host) to the registered domain (last two labels) to the host.  A host is blocked if the
lower bound of its posterior rate of bad pages is above ``MOST_BAD``.

Nulls and odd rows: a null url, or one without ``://``, has empty host and path, no rule, and is judged as the
host ''; hosts without labelled pages have their domain's rate, and so on upwards; repeated rows each get a
verdict; repeated labels of a page count as so many outcomes; labels with a null id or null outcome count nowhere.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import boxed, durable, lookup, table, unboxed
from .quality_rules import beta_prior

#: (verdict, host, path prefix) (fixed values).
RULES = (
    ("block", "net", "/"),
    ("allow", "example.net", "/en/"),
    ("block", "example.com", "/de/"),
    ("allow", "org", "/fr/"),
)
#: Standard deviations below the posterior mean, and the rate of bad pages that this bound must pass.
BOUND_SD, MOST_BAD = 1.0, 0.2
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    """What stands after the first ``://``: host up to / ? or #, then path up to ? or #."""
    url = F.coalesce(url, F.lit(""))
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    head = F.regexp_extract(rest, r"^([^?#]*)", 1)
    host = F.regexp_extract(head, r"^([^/]*)", 1)
    return F.translate(host, UPPER, LOWER), F.substr(head, F.length(host) + 1)


def rule_of(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest fitting rule's name and verdict, or nulls."""
    longest_first = sorted(rules, key=lambda r: -len(r[1] + r[2]))
    fits = [(((host == h) | host.endswith("." + h)) & path.startswith(p), v, h + p) for v, h, p in longest_first]
    pick = lambda k: reduce(lambda rest, r: F.when(r[0], F.lit(r[k])).otherwise(rest), reversed(fits), F.lit(None).cast("string"))
    return pick(2), pick(1)


def reputation(pages: DataFrame, outcomes: DataFrame) -> DataFrame:
    """One stored row for each host of ``pages`` (page_id, host): posterior mean, bound and verdict.

    ``outcomes`` has page_id and bad (0 or 1) for labelled pages.
    """
    told = outcomes.where(F.col("bad").isNotNull() & F.col("page_id").isNotNull()).groupBy("page_id").agg(
        F.count(F.lit(1)).alias("_n"), F.sum("bad").alias("_bad"))
    hosts = durable(pages.join(told, "page_id", "left").groupBy("host").agg(
        F.coalesce(F.sum("_n"), F.lit(0)).cast("double").alias("n"), F.coalesce(F.sum("_bad"), F.lit(0)).cast("double").alias("bad"),
    ).withColumn("domain", F.regexp_extract("host", r"([^.]*\.[^.]*)$|^([^.]*)$", 0)).withColumn("suffix", F.substring_index("host", ".", -1)))
    domains = hosts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    suffixes = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    top = beta_prior(suffixes).first()
    strength = {}
    for level, rows in (("domain", domains), ("host", hosts)):
        fit = beta_prior(rows).first()
        strength[level] = fit["alpha"] + fit["beta"]
    suffixes = suffixes.select("suffix", ((F.col("bad") + top["alpha"]) / (F.col("n") + top["alpha"] + top["beta"])).alias("_up"))
    shrunk = lambda k: (F.col("bad") + F.col("_up") * k) / (F.col("n") + k)
    domains = domains.join(suffixes, "suffix").select("domain", shrunk(strength["domain"]).alias("_up"))
    k = strength["host"]
    mean = F.col("mean")
    sd = F.sqrt(mean * (1 - mean) / (F.col("n") + k + 1))
    return durable(hosts.join(domains, "domain").select("host", F.col("n").cast("long").alias("host_labelled"), shrunk(k).alias("mean"), "n")
                   .select("host", "host_labelled", "mean", (mean - BOUND_SD * sd).alias("bound"))
                   .withColumn("refused", F.col("bound") > MOST_BAD))


def judge_urls(pages: DataFrame, outcomes: DataFrame, keep: list[str]) -> DataFrame:
    """host, path, rule, verdict and the host's posterior for every row of ``pages`` (page_id, url)."""
    host, path = host_and_path(F.col("url"))
    cut = pages.select(boxed(keep), F.col("page_id"), host.alias("host"), path.alias("path"))
    rule, verdict = rule_of(F.col("host"), F.col("path"))
    joined = lookup(cut, reputation(cut.select("page_id", "host"), outcomes), ["host"])
    out = joined.withColumn("rule", rule).withColumn(
        "verdict", F.coalesce(verdict, F.when(F.col("refused"), F.lit("block")).otherwise(F.lit("allow"))))
    return unboxed(out, ["host", "path", "rule", "verdict", "host_labelled", "mean", "bound"])


def op5_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    outcomes = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("page_id"), (F.col("quality") == 0).cast("int").alias("bad"))
    out = judge_urls(table(spark, sf_dir, "pages"), outcomes, ["page_id"])
    return out.select("page_id", "host", "path", "rule", "verdict", F.round("mean", 6).alias("host_mean"))


def _prior_sql(name: str, rows: str) -> str:
    return f"""{name}_s AS (SELECT sum(n) n, sum(bad) b, count(*) g, sum(n * (bad / n) * (bad / n)) q, (sum(bad) + 0.5) / (sum(n) + 1) mean FROM {rows} WHERE n > 0),
{name}_v AS (SELECT mean, greatest(q / n - (b / n) * (b / n) - mean * (1 - mean) * g / n, mean * (1 - mean) / 1001) var FROM {name}_s),
{name} AS (SELECT coalesce(mean, 0.5) mean, coalesce(least(greatest(mean * (1 - mean) / var - 1, 1.0), 1000.0), 2.0) k FROM {name}_v)"""


SQL = rf"""
WITH r AS (SELECT page_id, CASE WHEN instr(coalesce(url, ''), '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END rest FROM pages),
c AS (SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), '{UPPER}', '{LOWER}') host,
  substr(regexp_extract(rest, '^([^?#]*)', 1), length(regexp_extract(rest, '^([^/?#]*)', 1)) + 1) path FROM r),
told AS (SELECT doc_id page_id, count(*) n, sum((quality = 0)::INT) bad FROM labels GROUP BY doc_id),
hosts AS (SELECT host, regexp_extract(host, '([^.]*\.[^.]*)$|^([^.]*)$') domain, regexp_extract(host, '[^.]*$') suffix,
  coalesce(sum(n), 0)::DOUBLE n, coalesce(sum(bad), 0)::DOUBLE bad FROM c LEFT JOIN told USING (page_id) GROUP BY host),
domains AS (SELECT domain, suffix, sum(n) n, sum(bad) bad FROM hosts GROUP BY domain, suffix),
suffixes AS (SELECT suffix, sum(n) n, sum(bad) bad FROM domains GROUP BY suffix),
{_prior_sql("ps", "suffixes")}, {_prior_sql("pd", "domains")}, {_prior_sql("ph", "hosts")},
us AS (SELECT suffix, (bad + ps.mean * ps.k) / (n + ps.k) up FROM suffixes, ps),
ud AS (SELECT domain, (bad + up * pd.k) / (n + pd.k) up FROM domains JOIN us USING (suffix), pd),
uh AS (SELECT host, n, (bad + up * ph.k) / (n + ph.k) mean, ph.k FROM hosts JOIN ud USING (domain), ph),
v AS (SELECT host, mean, mean - {BOUND_SD} * sqrt(mean * (1 - mean) / (n + k + 1)) > {MOST_BAD} refused FROM uh),
j AS (SELECT page_id, host, path, CASE
  WHEN (host = 'example.net' OR suffix(host, '.example.net')) AND prefix(path, '/en/') THEN 'example.net/en/'
  WHEN (host = 'example.com' OR suffix(host, '.example.com')) AND prefix(path, '/de/') THEN 'example.com/de/'
  WHEN (host = 'org' OR suffix(host, '.org')) AND prefix(path, '/fr/') THEN 'org/fr/'
  WHEN (host = 'net' OR suffix(host, '.net')) AND prefix(path, '/') THEN 'net/' END AS rule, mean, refused FROM c JOIN v USING (host))
SELECT page_id, host, path, rule, CASE WHEN rule IN ('example.net/en/', 'org/fr/') THEN 'allow' WHEN rule IS NOT NULL OR refused THEN 'block' ELSE 'allow' END verdict,
  round(mean, 6) host_mean FROM j
"""
