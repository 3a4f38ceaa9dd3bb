"""URL filters by empirical-Bayes host reputation.

Labelled page outcomes (bad or not) are counted by site, by registered domain and by suffix. A site is a host without user name,
port and closing dots; addresses of the internet protocol are their own domains under one common suffix. Each level shrinks to
the one above through a beta prior: its mean is the upper level's posterior mean, its strength comes from the spread of the rates
between groups by moments, from one row of sums. A host is blocked when the TAIL quantile of its site's beta posterior, the lower
bound of its bad rate, exceeds the limit; sites without labelled pages inherit their domain's or suffix's rate. Explicit rules
come first, the longest that fits.

Counts are combined before they are shuffled; reputations return to pages by a plain join on site, which adaptive execution
splits for a hot site.

Defined cases: a null url or one without "://" has empty host and path and belongs to the empty site's reputation; repeated
labels of a page count once, bad if any is; pages without label only inherit; equal rows are judged alike; without any label
nothing is blocked by reputation; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, read_table

# The rules (action, host, path).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
# Names below a country's label that make a public suffix of two labels; every other suffix is the last label.
SECOND_LEVEL = "ac co com edu go gob gov gouv mil ne net nom or org".split()
LIMIT = 0.5
TAIL = 0.05
MIN_STRENGTH, MAX_STRENGTH = 2.0, 1_000.0
#: rules are tried one after another in an expression; more of them belong in a table
MAX_RULES = 1_000


@dataclass(frozen=True)
class Level:
    rate: float
    strength: float


def host_of(url: str = "url") -> Column:
    return ascii_lower(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")))


def path_of(url: str = "url") -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def site_of(host: str = "host") -> Column:
    """The host without user name, port and closing dots."""
    bare = F.regexp_replace(host, r"^.*@", "")
    bare = F.when(bare.startswith("["), F.regexp_extract(bare, r"^\[[^\]]*\]?", 0)).otherwise(F.regexp_replace(bare, r":[0-9]*$", ""))
    return F.regexp_replace(bare, r"\.+$", "")


def _is_address(site: str) -> Column:
    return F.col(site).rlike(r"^(?:[0-9]+(?:\.[0-9]+){3}|\[.*)$")


def _has_two(site: str) -> Column:
    return F.col(site).rlike(rf"(?:^|\.)(?:{'|'.join(SECOND_LEVEL)})\.[a-z][a-z]$")


def suffix_of(site: str = "site") -> Column:
    return F.when(_is_address(site), "").otherwise(F.when(_has_two(site), F.substring_index(site, ".", -2)).otherwise(F.substring_index(site, ".", -1)))


def domain_of(site: str = "site") -> Column:
    return F.when(_is_address(site), F.col(site)).otherwise(F.when(_has_two(site), F.substring_index(site, ".", -3)).otherwise(F.substring_index(site, ".", -2)))


def matching_rule(rules=RULES, host: str = "host", path: str = "path") -> Column:
    """Struct of the longest fitting rule's text and action; null where none fits."""
    if len(rules) > MAX_RULES:
        raise ValueError(f"more than {MAX_RULES} rules")
    found = F.lit(None).cast("struct<rule:string,action:string>")
    for action, h, p in sorted(rules, key=lambda r: (len(r[1]) + len(r[2]), r[1], r[2])):
        fits = ((F.col(host) == h) | F.col(host).endswith("." + h)) & F.col(path).startswith(p)
        found = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(action).alias("action"))).otherwise(found)
    return found


def _moments(groups: DataFrame) -> Level:
    """Overall bad rate and prior strength between groups(n, bad), from one row of sums."""
    s = groups.where("n > 0").agg(
        F.sum("n").alias("n"), F.sum("bad").alias("bad"), F.sum(F.col("n") * F.col("n")).alias("nn"), F.sum(F.col("bad") * F.col("bad") / F.col("n")).alias("b2"), F.count(F.lit(1)).alias("k")
    ).first()
    n, bad, nn, b2, k = (float(v or 0) for v in s)
    if not n:
        return Level(0.0, MIN_STRENGTH)
    rate = bad / n
    within = rate * (1 - rate)
    spread = b2 - n * rate * rate
    scale = n - nn / n
    between = (spread - (k - 1) * within) / scale if scale > 0 else 0.0
    strength = within / between - 1 if between > 0 else MAX_STRENGTH
    return Level(rate, min(MAX_STRENGTH, max(MIN_STRENGTH, strength)))


def beta_cdf(x: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The regularised incomplete beta function for a, b > 0, by its continued fraction on the side where that converges fast."""
    log_gamma = np.frompyfunc(math.lgamma, 1, 1)
    swap = x > (a + 1) / (a + b + 2)
    x, a, b = np.where(swap, 1 - x, x), np.where(swap, b, a), np.where(swap, a, b)
    tiny = 1e-300
    inside = (x > 0) & (x < 1)
    y = np.where(inside, x, 0.5)
    front = np.exp((log_gamma(a + b) - log_gamma(a) - log_gamma(b)).astype(float) + a * np.log(y) + b * np.log1p(-y)) / a
    # numerators of the fraction's terms; its value is found from front to back by the ratios c and d of neighbouring terms
    c, d = np.ones_like(y), 1 / np.maximum(np.abs(1 - (a + b) * y / (a + 1)), tiny) * np.sign(1 - (a + b) * y / (a + 1) + tiny)
    value = d.copy()
    for m in range(1, 500):
        moved = np.zeros_like(y)
        for top in (m * (b - m) * y / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * y / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + top * d
            d = 1 / np.where(np.abs(d) < tiny, tiny, d)
            c = 1 + top / c
            c = np.where(np.abs(c) < tiny, tiny, c)
            value = value * c * d
            moved = np.maximum(moved, np.abs(c * d - 1))
        if (moved < 1e-14).all():
            break
    out = np.where(inside, front * value, np.where(x <= 0, 0.0, 1.0))
    return np.clip(np.where(swap, 1 - out, out), 0.0, 1.0)


def beta_quantile(p: float, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Where the beta distribution has p of its mass below, by halving; 0 or 1 where all mass lies there."""
    a, b = np.asarray(a, float), np.asarray(b, float)
    low, high = np.zeros_like(a), np.ones_like(a)
    safe_a, safe_b = np.where(a > 0, a, 1.0), np.where(b > 0, b, 1.0)
    for _ in range(48):
        middle = (low + high) / 2
        below = beta_cdf(middle, safe_a, safe_b) < p
        low, high = np.where(below, middle, low), np.where(below, high, middle)
    return np.where(a <= 0, 0.0, np.where(b <= 0, 1.0, low))


def host_reputation(pages: DataFrame, outcomes: DataFrame) -> DataFrame:
    """site, n, bad, rate, lower, upper from pages(page_id, site) and outcomes(page_id, bad)."""
    once = outcomes.where(F.col("bad").isNotNull()).groupBy("page_id").agg(F.max(F.col("bad").cast("int")).alias("bad"))
    counted = pages.join(once, "page_id", "left")
    sites = counted.groupBy("site").agg(F.count("bad").alias("n"), F.sum(F.coalesce("bad", F.lit(0))).alias("bad"))
    sites = sites.withColumn("domain", domain_of()).withColumn("suffix", suffix_of())
    domains = sites.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    suffixes = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    top, mid, low = _moments(suffixes), _moments(domains), _moments(sites)
    mean = lambda prior, strength: (F.col("bad") + strength * prior) / (F.col("n") + strength)
    suffixes = suffixes.select("suffix", mean(F.lit(top.rate), F.lit(top.strength)).alias("suffix_rate"))
    domains = domains.join(suffixes, "suffix").select("domain", mean(F.col("suffix_rate"), F.lit(mid.strength)).alias("domain_rate"))
    a = F.col("bad") + low.strength * F.col("domain_rate")
    out = sites.join(domains, "domain").select("site", "n", "bad", a.alias("a"), (F.col("n") + F.lit(low.strength)).alias("weight"))

    @F.pandas_udf("struct<lower:double,upper:double>")
    def bounds(a: pd.Series, weight: pd.Series) -> pd.DataFrame:
        a, b = a.to_numpy(), (weight - a).to_numpy()
        return pd.DataFrame({"lower": beta_quantile(TAIL, a, b), "upper": beta_quantile(1 - TAIL, a, b)})

    out = out.select("site", "n", "bad", (F.col("a") / F.col("weight")).alias("rate"), bounds("a", "weight").alias("bounds"))
    return out.select("site", "n", "bad", "rate", "bounds.lower", "bounds.upper")


def judge_urls(pages: DataFrame, outcomes: DataFrame, rules=RULES, limit: float = LIMIT) -> DataFrame:
    """page_id, host, path, rule, verdict, and the rate and bounds of the host's site, for every row of pages(page_id, url)."""
    rows = pages.select("page_id", host_of().alias("host"), path_of().alias("path")).withColumn("site", site_of())
    known = host_reputation(rows.select("page_id", "site"), outcomes).select("site", "rate", "lower", "upper")
    judged = rows.withColumn("found", matching_rule(rules)).join(known, "site", "left")
    by_rate = F.when(F.col("lower") > limit, "block").otherwise("allow")
    return judged.select(
        "page_id", "host", "path", F.col("found.rule").alias("rule"), F.coalesce(F.col("found.action"), by_rate).alias("verdict"), "rate", "lower", "upper"
    )


def labelled_outcomes(labels: DataFrame) -> DataFrame:
    """Outcomes of pages: the labels that carry a page's id; toxic or poor quality is bad."""
    bad = (F.coalesce("toxic", F.lit(0)) == 1) | (F.coalesce("quality", F.lit(1)) == 0)
    return labels.select(F.col("doc_id").alias("page_id"), bad.alias("bad"))


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = judge_urls(read_table(spark, sf_dir, "pages"), labelled_outcomes(read_table(spark, sf_dir, "labels")))
    return judged.select("page_id", "host", "path", "rule", "verdict")


_RULE_SQL = " ".join(
    f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{a}:{h}{p}'"
    for a, h, p in sorted(RULES, key=lambda r: -len(r[1]) - len(r[2]))
)
_TWO = f"regexp_matches(site, '(^|\\.)({'|'.join(SECOND_LEVEL)})\\.[a-z][a-z]$')"
_ADDRESS = r"regexp_matches(site, '^([0-9]+(\.[0-9]+){3}|\[.*)$')"
_SITE = r"regexp_replace(host, '^.*@', '')"
_SITE = rf"regexp_replace(CASE WHEN starts_with({_SITE}, '[') THEN regexp_extract({_SITE}, '^\[[^\]]*\]?') ELSE regexp_replace({_SITE}, ':[0-9]*$', '') END, '\.+$', '')"
#: the posterior's mass above the limit by summing its density over angles, whose squared sine is the rate
_ANGLES = 4_000
_AT = f"((k + 0.5) * pi() / {2 * _ANGLES})"
_MOMENT_SQL = f"""SELECT CASE WHEN n > 0 THEN bad / n ELSE 0 END AS rate,
  CASE WHEN n > 0 THEN least({MAX_STRENGTH}, greatest({MIN_STRENGTH}, CASE WHEN n - nn / n > 0 AND b2 - bad * bad / n - (k - 1) * bad / n * (1 - bad / n) > 0
    THEN bad / n * (1 - bad / n) / ((b2 - bad * bad / n - (k - 1) * bad / n * (1 - bad / n)) / (n - nn / n)) - 1 ELSE {MAX_STRENGTH} END)) ELSE {MIN_STRENGTH} END AS strength
  FROM (SELECT CAST(sum(n) AS DOUBLE) AS n, CAST(sum(bad) AS DOUBLE) AS bad, CAST(sum(n * n) AS DOUBLE) AS nn, sum(bad * bad / n) AS b2, count(*) AS k FROM {{}} WHERE n > 0)"""
OP6_SQL = f"""
WITH p0 AS (SELECT page_id,
    translate(coalesce(regexp_extract(url, '^.*?://([^/?#]*)', 1, 's'), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    coalesce(regexp_extract(url, '^.*?://[^/?#]*([^?#]*)', 1, 's'), '') AS path FROM pages),
p AS (SELECT *, {_SITE} AS site FROM p0),
o AS (SELECT doc_id AS page_id, max(CASE WHEN toxic = 1 OR quality = 0 THEN 1 ELSE 0 END) AS bad FROM labels GROUP BY 1),
h0 AS (SELECT site, count(o.bad) AS n, coalesce(sum(o.bad), 0) AS bad, string_split(site, '.') AS w FROM p LEFT JOIN o ON o.page_id = p.page_id GROUP BY site),
h AS (SELECT site, n, bad, CASE WHEN {_ADDRESS} THEN site WHEN {_TWO} THEN array_to_string(w[-3:], '.') ELSE array_to_string(w[-2:], '.') END AS domain,
    CASE WHEN {_ADDRESS} THEN '' WHEN {_TWO} THEN array_to_string(w[-2:], '.') ELSE w[-1] END AS suffix FROM h0),
d AS (SELECT domain, suffix, sum(n) AS n, sum(bad) AS bad FROM h GROUP BY 1, 2),
s AS (SELECT suffix, sum(n) AS n, sum(bad) AS bad FROM d GROUP BY 1),
ms AS ({_MOMENT_SQL.format("s")}), md AS ({_MOMENT_SQL.format("d")}), mh AS ({_MOMENT_SQL.format("h")}),
sr AS (SELECT suffix, (bad + strength * rate) / (n + strength) AS r FROM s, ms),
dr AS (SELECT domain, (bad + strength * r) / (n + strength) AS r FROM d JOIN sr USING (suffix), md),
ab AS (SELECT site, bad + strength * r AS a, n - bad + strength * (1 - r) AS b FROM h JOIN dr USING (domain), mh),
dense AS (SELECT site, list_transform(range(0, {_ANGLES}), lambda k: (2 * a - 1) * ln(sin({_AT})) + (2 * b - 1) * ln(cos({_AT}))) AS f FROM ab WHERE a > 0 AND b > 0),
mass AS (SELECT site, list_transform(f, lambda v: exp(v - list_max(f))) AS f FROM dense),
hr AS (SELECT ab.site AS site, CASE WHEN a <= 0 THEN 0 WHEN b <= 0 THEN 1 ELSE list_sum(list_filter(f, lambda v, k: sin((k - 0.5) * pi() / {2 * _ANGLES}) ** 2 > {LIMIT})) / list_sum(f) END AS above
    FROM ab LEFT JOIN mass ON mass.site = ab.site),
j AS (SELECT page_id, host, path, CASE {_RULE_SQL} END AS found, above FROM p JOIN hr USING (site))
SELECT page_id, host, path, split_part(found, ':', 2) AS rule, CASE WHEN found IS NOT NULL THEN split_part(found, ':', 1) WHEN above > {1 - TAIL} THEN 'block' ELSE 'allow' END AS verdict FROM j
"""
