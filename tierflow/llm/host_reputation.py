"""URL verdicts from rules and, where no rule fits, from an empirical-Bayes host reputation.

Pages that a rule judges are the labelled outcomes. A host's rate of blocked
outcomes is shrunk towards its registered domain's, that towards its suffix's,
and that towards the whole table's: each level is beta-binomial around its
parent's posterior mean, with a strength that the spread of the level's groups
gives by moments. A page is blocked if the lower posterior bound of its host's rate
reaches the limit. Everything is DataFrame expressions: one aggregation by host,
smaller ones above it, and a join back that Spark may broadcast or split by size.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Verdict, host and path of the given rules
RULES = (("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/"))
Z = 1.645  # one-sided 95 %
LIMIT = 0.5
DOMAIN_LABELS = 2  # labels of a registered domain
WEAKEST, STRONGEST = 1e-4, 0.999  # correlation within a group is kept between these
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host (ASCII lower case) and path; null or no ``://``: both empty."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + F.lit(3), F.length(url)))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)
    return F.coalesce(host, F.lit("")), F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def fitting_rule(host: Column, path: Column, rules=RULES) -> Column:
    """(length, rule, verdict) of the longest rule that fits, or null. Rules are a short list; of equal length the later in order of text."""
    each = F.array(*[F.struct(F.lit(len(h + p)).alias("length"), F.lit(h + p).alias("rule"), F.lit(v).alias("verdict"), F.lit(h).alias("h"), F.lit(p).alias("p")) for v, h, p in rules])
    fits = F.filter(each, lambda r: ((host == r["h"]) | host.endswith(F.concat(F.lit("."), r["h"]))) & path.startswith(r["p"]))
    return F.array_max(fits)


def judged(pages: DataFrame, rules=RULES) -> DataFrame:
    host, path = host_and_path(F.col("url"))
    cut = pages.select(F.col("page_id").cast("long").alias("page_id"), host.alias("host"), path.alias("path"))
    return cut.withColumn("_r", fitting_rule(F.col("host"), F.col("path"), rules)).select("page_id", "host", "path", F.col("_r.rule").alias("rule"), F.col("_r.verdict").alias("verdict"))


def _level(groups: DataFrame, parent: Column) -> tuple[DataFrame, float]:
    """Groups (key, n, y, and what ``parent`` needs) with their posterior: a, b, mean."""
    p = groups.withColumn("_p", parent)
    told = p.filter(F.col("n") > 0)
    v = F.col("_p") * (1 - F.col("_p"))
    raw = F.sum(F.col("n") * F.pow(F.col("y") / F.col("n") - F.col("_p"), 2)) - F.sum(v)
    rho = told.agg(F.greatest(F.lit(WEAKEST), F.least(F.lit(STRONGEST), F.coalesce(raw / F.nullif(F.sum(v * (F.col("n") - 1)), F.lit(0.0)), F.lit(WEAKEST)))).alias("rho")).first()["rho"]
    kappa = 1 / rho - 1
    out = p.withColumn("a", F.lit(kappa) * F.col("_p") + F.col("y")).withColumn("b", F.lit(kappa) * (1 - F.col("_p")) + F.col("n") - F.col("y"))
    return out.withColumn("mean", F.col("a") / (F.col("a") + F.col("b"))).drop("_p"), kappa


def reputations(outcomes: DataFrame) -> tuple[DataFrame, dict]:
    """Posterior (host, a, b) per host of ``outcomes`` (host, bad 0/1 or null for unlabelled), and strengths; hosts without labels lean on their parents."""
    labels = F.split("host", r"\.")
    hosts = outcomes.groupBy("host").agg(F.count("bad").alias("n"), F.coalesce(F.sum("bad"), F.lit(0)).alias("y"))
    hosts = hosts.withColumn("domain", F.array_join(F.slice(labels, -F.least(F.size(labels), F.lit(DOMAIN_LABELS)), DOMAIN_LABELS), ".")).withColumn("suffix", F.element_at(labels, -1))
    domains = hosts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("y").alias("y"))
    suffixes = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("y").alias("y"))
    total = suffixes.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("y"), F.lit(0)).alias("y")).first()
    root = (total["y"] + 1) / (total["n"] + 2)
    suffixes, ks = _level(suffixes, F.lit(root))
    domains, kd = _level(domains.join(suffixes.select("suffix", F.col("mean").alias("up")), "suffix"), F.col("up"))
    hosts, kh = _level(hosts.join(domains.select("domain", "suffix", F.col("mean").alias("up_d")), ["domain", "suffix"]), F.col("up_d"))
    return hosts.select("host", "n", "y", "a", "b"), {"root": root, "suffix": ks, "domain": kd, "host": kh}


def lower_bound(a: Column, b: Column, z: float = Z) -> Column:
    """Mean of the posterior less z of its standard deviations."""
    s = a + b
    return a / s - F.lit(z) * F.sqrt(a * b / (s * s * (s + 1)))


def filter_urls(pages: DataFrame, rules=RULES, limit: float = LIMIT, z: float = Z) -> DataFrame:
    """page_id, host, path, rule, verdict per row of ``pages`` (page_id, url; other columns are ignored).

    A null url, or one without ``://``, has the empty host and path and is judged
    like any unlabelled host. Repeated rows count as often as they are there. An
    empty table gives no rows.
    """
    rows = judged(pages, rules)
    outcomes = rows.select("host", F.when(F.col("verdict").isNotNull(), (F.col("verdict") == "block").cast("long")).alias("bad"))
    found, _ = reputations(outcomes)
    method = found.select("host", F.when(lower_bound(F.col("a"), F.col("b"), z) >= limit, "block").otherwise("allow").alias("_by_host"), F.round(F.col("a") / (F.col("a") + F.col("b")), 6).alias("block_rate"))
    both = rows.join(method, "host", "left")
    return both.select("page_id", "host", "path", "rule", F.coalesce("verdict", "_by_host").alias("verdict"), "block_rate")


ORACLE = f"""
WITH parts AS (
  SELECT page_id, CASE WHEN url LIKE '%://%' THEN substr(url, strpos(url, '://') + 3) END AS rest FROM pages
), cut AS (
  SELECT page_id, coalesce(translate(regexp_extract(rest, '^([^/?#]*)', 1), '{UPPER}', '{LOWER}'), '') AS host,
         coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path
  FROM parts
), rules(verdict, h, p) AS (VALUES {", ".join(str(r) for r in RULES)}),
ruled AS (
  SELECT c.page_id, c.host, c.path, arg_max(r.h || r.p, length(r.h || r.p)) AS rule, arg_max(r.verdict, length(r.h || r.p)) AS verdict
  FROM cut c LEFT JOIN rules r ON (c.host = r.h OR ends_with(c.host, '.' || r.h)) AND starts_with(c.path, r.p)
  GROUP BY c.page_id, c.host, c.path
), hosts AS (
  SELECT host, count(verdict) AS n, count(*) FILTER (WHERE verdict = 'block') AS y,
         array_to_string(string_split(host, '.')[-{DOMAIN_LABELS}:], '.') AS domain, string_split(host, '.')[-1] AS suffix
  FROM ruled GROUP BY host
), domains AS (SELECT domain, suffix, sum(n) AS n, sum(y) AS y FROM hosts GROUP BY ALL),
suffixes AS (SELECT suffix, sum(n) AS n, sum(y) AS y FROM domains GROUP BY ALL),
root AS (SELECT (coalesce(sum(y), 0) + 1) / (coalesce(sum(n), 0) + 2) AS p FROM suffixes),
s0 AS (SELECT s.*, p FROM suffixes s, root),
sk AS (SELECT 1 / greatest({WEAKEST}, least({STRONGEST}, coalesce((sum(n * (y / n - p) ** 2) - sum(p * (1 - p))) / nullif(sum(p * (1 - p) * (n - 1)), 0), {WEAKEST}))) - 1 AS k FROM (SELECT suffix, p, CAST(n AS DOUBLE) AS n, CAST(y AS DOUBLE) AS y FROM s0) WHERE n > 0),
s1 AS (SELECT suffix, (k * p + y) / (k + n) AS mean FROM s0, sk),
d0 AS (SELECT d.domain, d.suffix, CAST(d.n AS DOUBLE) AS n, CAST(d.y AS DOUBLE) AS y, s1.mean AS p FROM domains d JOIN s1 USING (suffix)),
dk AS (SELECT 1 / greatest({WEAKEST}, least({STRONGEST}, coalesce((sum(n * (y / nullif(n, 0) - p) ** 2) - sum(p * (1 - p))) / nullif(sum(p * (1 - p) * (n - 1)), 0), {WEAKEST}))) - 1 AS k FROM d0 WHERE n > 0),
d1 AS (SELECT domain, suffix, (k * p + y) / (k + n) AS mean FROM d0, dk),
h0 AS (SELECT h.host, CAST(h.n AS DOUBLE) AS n, CAST(h.y AS DOUBLE) AS y, d1.mean AS p FROM hosts h JOIN d1 USING (domain, suffix)),
hk AS (SELECT 1 / greatest({WEAKEST}, least({STRONGEST}, coalesce((sum(n * (y / nullif(n, 0) - p) ** 2) - sum(p * (1 - p))) / nullif(sum(p * (1 - p) * (n - 1)), 0), {WEAKEST}))) - 1 AS k FROM h0 WHERE n > 0),
h1 AS (SELECT host, k * p + y AS a, k * (1 - p) + n - y AS b FROM h0, hk)
SELECT page_id, r.host, r.path, r.rule,
       coalesce(r.verdict, CASE WHEN a / (a + b) - {Z} * sqrt(a * b / ((a + b) * (a + b) * (a + b + 1))) >= {LIMIT} THEN 'block' ELSE 'allow' END) AS verdict,
       round(a / (a + b), 6) AS block_rate
FROM ruled r LEFT JOIN h1 ON h1.host = r.host
"""
