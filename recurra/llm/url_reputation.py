"""URL filter by empirical-Bayes host reputation, under explicit rules.

Labelled outcomes of pages are counted by host, registered domain and suffix. Each level's bad rate is shrunk to that of the
level above by a beta-binomial prior whose strength comes from how much the level's own rates spread (moments of all its
members). A page is blocked when the lower bound of its host's posterior bad rate is well above the rate of all labelled pages. A
rule, where one fits, decides instead. All in DataFrame expressions; only one row of sums for each of the three levels is wide.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import cut

#: (verdict, host, path) of the query's rules; fixed values.
RULES = [("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")]
#: Suffixes of two labels under which domains are registered; fixed values.
SUFFIXES = ("co.uk", "org.uk", "ac.uk", "gov.uk", "com.au", "net.au", "org.au", "co.nz", "co.jp", "ne.jp", "or.jp", "com.br", "com.cn", "com.mx", "com.tr", "co.in", "co.kr", "co.za", "com.ar", "com.tw")
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for null or without ``://``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + F.lit(3), F.length(url))).otherwise(F.lit(""))
    return F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), _UPPER, _LOWER), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def suffix_of(host: Column, suffixes: tuple[str, ...] = ()) -> Column:
    """The last label, or the longest of the given suffixes of several labels that the host has."""
    out = F.substring_index(host, ".", -1)
    for s in sorted(suffixes, key=len):
        out = F.when((host == s) | F.endswith(host, F.lit("." + s)), F.lit(s)).otherwise(out)
    return out


def domain_of(host: Column, suffix: Column) -> Column:
    """One label more than the suffix (the host itself where there is none)."""
    before = F.substring(host, F.lit(1), F.length(host) - F.length(suffix) - F.lit(1))
    return F.when(F.length(host) <= F.length(suffix) + 1, host).otherwise(F.concat(F.substring_index(before, ".", -1), F.lit("."), suffix))


def rule_for(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """Text and verdict of the longest rule that fits."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for what, at, start in sorted(rules, key=lambda r: (len(r[1]) + len(r[2]), r[1], r[2])):
        fits = ((host == at) | F.endswith(host, F.lit("." + at))) & F.startswith(path, F.lit(start))
        name, verdict = F.when(fits, F.lit(at + start)).otherwise(name), F.when(fits, F.lit(what)).otherwise(verdict)
    return name, verdict


def _strength(level: DataFrame, cap: float) -> DataFrame:
    """One row: pseudo-counts of the prior at this level, from the spread of its members around their parents."""
    p = F.greatest(F.lit(1e-6), F.least(F.lit(1 - 1e-6), F.col("up")))
    sums = level.agg(F.sum((F.col("bad") - F.col("n") * p) ** 2 / (p * (1 - p))).alias("spread"), F.sum("n").cast("double").alias("ones"), F.sum(F.col("n").cast("double") * (F.col("n") - 1)).alias("twos"))
    rho = F.when(F.col("twos") > 0, (F.col("spread") - F.col("ones")) / F.col("twos")).otherwise(F.lit(0.0))
    return sums.select(F.least(F.lit(cap), F.greatest(F.lit(1.0), 1 / F.greatest(rho, F.lit(1e-9)) - 1)).alias("strength"))


def host_reputation(outcomes: DataFrame, *, cap: float = 1000.0, z: float = 1.645, suffixes: tuple[str, ...] = SUFFIXES) -> DataFrame:
    """Posterior bad rate of each host: ``host, n, bad, rate, low, high``, and ``overall``, that of all labelled pages.

    ``outcomes``: ``host`` (string) and ``bad`` (0, 1, or null for unlabelled). Bounds are ``z`` posterior standard
    deviations off. A host without labelled pages has its domain's posterior.
    """
    suffix = suffix_of(F.col("host"), suffixes)
    # Written out: all three levels are sums of these rows, and the pages are read once for them.
    hosts = cut(outcomes.groupBy("host").agg(F.count("bad").alias("n"), F.coalesce(F.sum("bad"), F.lit(0)).cast("long").alias("bad")))
    hosts = hosts.withColumn("suffix", suffix).withColumn("domain", domain_of(F.col("host"), F.col("suffix")))
    domains = hosts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    tops = domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    overall = tops.agg(((F.sum("bad") + 1) / (F.sum("n") + 2)).alias("up"))

    def shrunk(level: DataFrame) -> DataFrame:
        """``level`` has ``up``, the parent's rate; adds its own posterior."""
        one = level.crossJoin(F.broadcast(_strength(level, cap)))  # one row
        a = F.col("bad") + F.col("strength") * F.col("up")
        size = F.col("n") + F.col("strength")
        rate = a / size
        return one.withColumn("rate", rate).withColumn("sd", F.sqrt(rate * (1 - rate) / (size + 1)))

    top = shrunk(tops.crossJoin(F.broadcast(overall))).select("suffix", F.col("rate").alias("up"))
    domain = shrunk(domains.join(top, "suffix")).select("domain", F.col("rate").alias("up"))
    host = shrunk(hosts.join(domain, "domain")).crossJoin(F.broadcast(overall.withColumnRenamed("up", "overall")))  # one row
    return host.select("host", "overall", "n", "bad", "rate", (F.col("rate") - z * F.col("sd")).alias("low"), (F.col("rate") + z * F.col("sd")).alias("high"))


def filter_urls(pages: DataFrame, outcome: Column, *, rules: list[tuple[str, str, str]] = RULES, times: float = 1.5, suffixes: tuple[str, ...] = SUFFIXES) -> DataFrame:
    """``page_id, host, path, rule, verdict, rate`` of every page.

    ``pages``: ``page_id, url`` and what ``outcome`` reads (1 bad, 0 good, null unlabelled). The longest fitting rule decides; else
    a page is blocked when its host's lower posterior bound is above ``times`` the rate of all labelled pages. Null urls have an
    empty host, which is a host as any other. One row per input row, repeated rows as well; an empty table gives none.
    """
    host, path = split_url(F.col("url"))
    judged = pages.select("page_id", host.alias("host"), path.alias("path"), outcome.cast("int").alias("bad"))
    rated = judged.join(host_reputation(judged.select("host", "bad"), suffixes=suffixes).select("host", "rate", "low", "overall"), "host")
    name, verdict = rule_for(F.col("host"), F.col("path"), rules)
    own = F.when(F.col("low") > times * F.col("overall"), F.lit("block")).otherwise(F.lit("allow"))
    return rated.select("page_id", "host", "path", name.alias("rule"), F.coalesce(verdict, own).alias("verdict"), F.round("rate", 6).alias("bad_rate"))


#: Runs of marks that only damaged pages have; a page with ten or more is labelled bad, one without html not at all.
_MARKS = r"%%%|&&&|\*\*\*|\$\$\$|###|!!"


def junk_outcome(html: Column) -> Column:
    """1 if the page's html holds ten or more runs of junk marks or table bars, else 0; null without html."""
    return F.when(html.isNull(), F.lit(None)).otherwise((F.size(F.split(html, _MARKS + r"| \| ", -1)) > 10).cast("int"))


#: Words of a url, between other characters than A-Z, that name what nobody wants to learn from; fixed values.
_SPAM = r"(^|[^a-z])(adult|ads|bets|casino|loans|pills|spam|xxx)([^a-z]|$)"


def page_outcome(url: Column, html: Column) -> Column:
    """1 if the url holds a spam word, else as ``junk_outcome``."""
    return F.when(F.translate(url, _UPPER, _LOWER).rlike(_SPAM), 1).otherwise(junk_outcome(html))


SQL = r"""
WITH cut AS (
  SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest,
    CASE WHEN regexp_matches(translate(coalesce(url, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '(^|[^a-z])(adult|ads|bets|casino|loans|pills|spam|xxx)([^a-z]|$)') THEN 1
      WHEN html IS NULL THEN NULL WHEN len(regexp_extract_all(html, '%%%|&&&|\*\*\*|\$\$\$|###|!!| \| ')) >= 10 THEN 1 ELSE 0 END AS bad
  FROM pages
), judged AS (
  SELECT page_id, bad, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut
), hosts AS (
  SELECT host, count(bad) AS n, coalesce(sum(bad), 0) AS bad, split_part(host, '.', -1) AS suffix FROM judged GROUP BY host
), named AS (
  SELECT *, CASE WHEN length(host) <= length(suffix) + 1 THEN host
    ELSE split_part(substr(host, 1, length(host) - length(suffix) - 1), '.', -1) || '.' || suffix END AS domain FROM hosts
), domains AS (SELECT domain, suffix, sum(n) AS n, sum(bad) AS bad FROM named GROUP BY domain, suffix),
tops AS (SELECT suffix, sum(n) AS n, sum(bad) AS bad FROM domains GROUP BY suffix),
t1 AS (SELECT tops.*, (SELECT (sum(bad) + 1) / (sum(n) + 2)::DOUBLE FROM tops) AS up FROM tops),
s1 AS (SELECT sum((bad - n * q) ** 2 / (q * (1 - q))) AS spread, sum(n)::DOUBLE AS ones, sum(n::DOUBLE * (n - 1)) AS twos
  FROM (SELECT *, greatest(1e-6, least(1 - 1e-6, up)) AS q FROM t1)),
m1 AS (SELECT least(1000.0::DOUBLE, greatest(1.0::DOUBLE, 1 / greatest(CASE WHEN twos > 0 THEN (spread - ones) / twos ELSE 0 END, 1e-9::DOUBLE) - 1)) AS strength FROM s1),
r1 AS (SELECT suffix, (bad + strength * up) / (n + strength) AS up FROM t1, m1),
t2 AS (SELECT domains.*, r1.up FROM domains JOIN r1 USING (suffix)),
s2 AS (SELECT sum((bad - n * q) ** 2 / (q * (1 - q))) AS spread, sum(n)::DOUBLE AS ones, sum(n::DOUBLE * (n - 1)) AS twos
  FROM (SELECT *, greatest(1e-6, least(1 - 1e-6, up)) AS q FROM t2)),
m2 AS (SELECT least(1000.0::DOUBLE, greatest(1.0::DOUBLE, 1 / greatest(CASE WHEN twos > 0 THEN (spread - ones) / twos ELSE 0 END, 1e-9::DOUBLE) - 1)) AS strength FROM s2),
r2 AS (SELECT domain, (bad + strength * up) / (n + strength) AS up FROM t2, m2),
t3 AS (SELECT named.*, r2.up FROM named JOIN r2 USING (domain)),
s3 AS (SELECT sum((bad - n * q) ** 2 / (q * (1 - q))) AS spread, sum(n)::DOUBLE AS ones, sum(n::DOUBLE * (n - 1)) AS twos
  FROM (SELECT *, greatest(1e-6, least(1 - 1e-6, up)) AS q FROM t3)),
m3 AS (SELECT least(1000.0::DOUBLE, greatest(1.0::DOUBLE, 1 / greatest(CASE WHEN twos > 0 THEN (spread - ones) / twos ELSE 0 END, 1e-9::DOUBLE) - 1)) AS strength FROM s3),
r3 AS (SELECT host, (bad + strength * up) / (n + strength) AS rate, n + strength + 1 AS size FROM t3, m3),
ruled AS (
  SELECT page_id, host, path, rate, rate - 1.645 * sqrt(rate * (1 - rate) / size) AS low, CASE
    WHEN (host = 'example.com' OR host LIKE '%.example.com') AND starts_with(path, '/en/7') THEN 'example.com/en/7'
    WHEN (host = 'example.net' OR host LIKE '%.example.net') AND starts_with(path, '/de/8') THEN 'example.net/de/8'
    WHEN (host = 'com' OR host LIKE '%.com') AND starts_with(path, '/en/') THEN 'com/en/'
    WHEN (host = 'net' OR host LIKE '%.net') AND starts_with(path, '/de/') THEN 'net/de/'
    WHEN (host = 'org' OR host LIKE '%.org') AND starts_with(path, '/es/') THEN 'org/es/' END AS rule
  FROM judged JOIN r3 USING (host)
)
SELECT page_id, host, path, rule, CASE WHEN rule IN ('com/en/', 'example.net/de/8', 'org/es/') THEN 'block' WHEN rule IS NOT NULL THEN 'allow'
  WHEN low > 1.5 * (SELECT any_value(up) FROM t1) THEN 'block' ELSE 'allow' END AS verdict, round(rate, 6) AS bad_rate FROM ruled
"""
