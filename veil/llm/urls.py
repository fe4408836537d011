"""URL filters: listed rules first, an empirical-Bayes reputation for the rest. DataFrame functions only.

Page outcomes that are known (in the query: the pages that a rule decides; bad = block) are counted by host. The counts
are rolled up host -> registered domain -> suffix -> all. Each level's rate is a beta-binomial posterior mean whose prior
is its parent's mean; the prior's strength is fitted at each level by the method of moments over that level's
children. A page that no rule decides is blocked if the lower bound (mean - Z standard deviations of the host's beta
posterior) exceeds ``THRESHOLD``; hosts that were never seen fall back to their domain, then their suffix, then all.

Null urls and urls without ``://``: empty host and path, no rule, verdict from the overall posterior. Repeated rows count
as often as they come. Empty tables give empty results. Only page_id and url are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil.llm.common import Scratch

#: fixed values: verdict, host, path
RULES = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)
#: fixed values: suffixes of two labels under which names are registered
TWO_LABEL_SUFFIXES = ("co.uk", "org.uk", "ac.uk", "gov.uk", "com.au", "net.au", "org.au", "co.jp", "co.nz", "com.br", "co.in", "co.za")
THRESHOLD = 0.5
Z = 1.0
#: bounds of a prior's strength, in pages
STRENGTH = (1.0, 1000.0)

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def parts(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    path = F.regexp_extract(F.substr(rest, F.length(host) + 1), r"^[^?#]*", 0)
    return F.coalesce(F.translate(host, UPPER, LOWER), F.lit("")), F.coalesce(path, F.lit(""))


def rule_for(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits; null if none does."""
    name = verdict = F.lit(None).cast("string")
    for v, h, p in sorted(rules, key=lambda r: len(r[1]) + len(r[2])):
        fits = ((host == h) | host.endswith(f".{h}")) & path.startswith(p)
        name, verdict = F.when(fits, h + p).otherwise(name), F.when(fits, v).otherwise(verdict)
    return name, verdict


def levels(host: Column) -> tuple[Column, Column]:
    """(registered domain, suffix) of a host; a port doesn't count."""
    bare = F.regexp_replace(host, r":\d*$", "")
    two = F.substring_index(bare, ".", -2)
    suffix = F.when(two.isin(*TWO_LABEL_SUFFIXES), two).otherwise(F.substring_index(bare, ".", -1))
    domain = F.when(two.isin(*TWO_LABEL_SUFFIXES), F.substring_index(bare, ".", -3)).otherwise(two)
    return domain, suffix


def strength(children: DataFrame) -> DataFrame:
    """One row: the prior's strength s from children with n pages, k of them bad, under a parent's mean m.

    Moments: var of k/n around m is m(1-m)(1/n)(1 + (n-1)/(s+1)), summed with weights n.
    """
    spread = F.sum((F.col("k") - F.col("n") * F.col("m")) * (F.col("k") - F.col("n") * F.col("m")) / F.col("n"))
    pure = F.sum(F.col("m") * (1 - F.col("m")))
    more = F.sum(F.col("m") * (1 - F.col("m")) * (F.col("n") - 1))
    rho = (F.col("spread") - F.col("pure")) / F.col("more")
    s = children.agg(spread.alias("spread"), pure.alias("pure"), more.alias("more"))
    lo, hi = STRENGTH
    return s.select(
        F.when((F.col("more") > 0) & (rho > 0), F.least(F.lit(hi), F.greatest(F.lit(lo), 1 / rho - 1))).otherwise(F.lit(hi)).alias("s")
    )


def reputation(outcomes: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """From (host, domain, suffix, bad 0/1): posteriors (key, a, b) of hosts, domains, suffixes, and of all in one row.

    Counts by host and each level's posteriors are written, as the levels below read them more than once.
    """
    hosts = outcomes.groupBy("host", "domain", "suffix").agg(F.count("*").cast("double").alias("n"), F.sum("bad").cast("double").alias("k"))
    hosts = scratch.keep(hosts, "hosts")
    total = hosts.agg(F.coalesce(F.sum("n"), F.lit(0.0)).alias("n"), F.coalesce(F.sum("k"), F.lit(0.0)).alias("k"))
    total = total.select((F.col("k") + 0.5).alias("a"), (F.col("n") - F.col("k") + 0.5).alias("b"))

    def level(children: DataFrame, parent: DataFrame, on: list[str]) -> DataFrame:
        m = F.col("a") / (F.col("a") + F.col("b"))
        c = (children.join(parent, on) if on else children.join(F.broadcast(parent))).withColumn("m", m).drop("a", "b")
        c = c.join(F.broadcast(strength(c)))  # one row
        return c.select(*children.columns, (F.col("k") + F.col("s") * F.col("m")).alias("a"), (F.col("n") - F.col("k") + F.col("s") * (1 - F.col("m"))).alias("b"))

    add = lambda *by: hosts.groupBy(*by).agg(F.sum("n").alias("n"), F.sum("k").alias("k"))
    suffixes = scratch.keep(level(add("suffix"), total, []), "suffixes")
    domains = scratch.keep(level(add("domain", "suffix"), suffixes.select("suffix", "a", "b"), ["suffix"]), "domains")
    own = scratch.keep(level(hosts, domains.select("domain", "a", "b"), ["domain"]), "own")
    return own.select("host", "a", "b"), domains.select("domain", "a", "b"), suffixes.select("suffix", "a", "b"), total


def lower_bound(a: Column, b: Column) -> Column:
    return a / (a + b) - Z * F.sqrt(a * b / ((a + b) * (a + b) * (a + b + 1)))


def url_filter(pages: DataFrame, scratch: Scratch, rules=RULES) -> DataFrame:
    """page_id, host, path, rule, verdict, and bad_bound: the posterior bound of the page's host (or what stands for it)."""
    p = pages.select("page_id", *(c.alias(n) for c, n in zip(parts(F.col("url")), ("host", "path"), strict=True)))
    rule, ruled = rule_for(F.col("host"), F.col("path"), rules)
    domain, suffix = levels(F.col("host"))
    p = p.withColumns({"rule": rule, "ruled": ruled, "domain": domain, "suffix": suffix})
    known = p.where(F.col("ruled").isNotNull()).withColumn("bad", (F.col("ruled") == "block").cast("int"))
    hosts, domains, suffixes, total = reputation(known, scratch)
    bound = lambda t: t.withColumn("bound", lower_bound(F.col("a"), F.col("b"))).drop("a", "b")
    # The bound of each distinct host that asks for one, so that the large side is joined only once, by host.
    asked = p.where(F.col("ruled").isNull()).groupBy("host", "domain", "suffix").agg(F.lit(1).alias("one")).drop("one")
    for t, key, name in ((hosts, "host", "b1"), (domains, "domain", "b2"), (suffixes, "suffix", "b3")):
        asked = asked.join(bound(t).withColumnRenamed("bound", name), key, "left")
    asked = asked.join(F.broadcast(bound(total).withColumnRenamed("bound", "b4")))  # one row
    asked = asked.select("host", F.coalesce("b1", "b2", "b3", "b4").alias("bad_bound"))
    p = p.join(asked, "host", "left")
    verdict = F.coalesce("ruled", F.when(F.col("bad_bound") > THRESHOLD, "block").otherwise("allow"))
    return p.select("page_id", "host", "path", "rule", verdict.alias("verdict"), "bad_bound")


def url_query(pages: DataFrame, scratch: Scratch) -> DataFrame:
    return url_filter(pages, scratch).drop("bad_bound")


def _sql() -> str:
    rules = sorted(RULES, key=lambda r: -len(r[1]) - len(r[2]))
    fits = [f"(host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}')" for _, h, p in rules]
    case = lambda values: "CASE " + " ".join(f"WHEN {f} THEN '{v}'" for f, v in zip(fits, values, strict=True)) + " END"
    two = ", ".join(f"'{x}'" for x in TWO_LABEL_SUFFIXES)
    s = lambda t: f"(SELECT CASE WHEN sum(m*(1-m)*(n-1)) > 0 AND (sum((k-n*m)*(k-n*m)/n) - sum(m*(1-m))) > 0 THEN least({STRENGTH[1]}, greatest({STRENGTH[0]}, sum(m*(1-m)*(n-1)) / (sum((k-n*m)*(k-n*m)/n) - sum(m*(1-m))) - 1)) ELSE {STRENGTH[1]} END FROM {t})"
    bound = f"a/(a+b) - {Z} * sqrt(a*b/((a+b)*(a+b)*(a+b+1)))"
    return rf"""
WITH r AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (SELECT page_id, rest, regexp_extract(coalesce(rest, ''), '^[^/?#]*') AS raw FROM r),
q AS (SELECT page_id, translate(raw, '{UPPER}', '{LOWER}') AS host, regexp_extract(substr(coalesce(rest, ''), length(raw) + 1), '^[^?#]*') AS path FROM h),
l AS (SELECT *, string_split(regexp_replace(host, ':\d*$', ''), '.') AS s FROM q),
d AS (SELECT *, array_to_string(s[-2:], '.') IN ({two}) AS two FROM l),
p AS (SELECT page_id, host, path, {case([h + p for _, h, p in rules])} AS rule, {case([v for v, _, _ in rules])} AS ruled,
  CASE WHEN two THEN array_to_string(s[-3:], '.') ELSE array_to_string(s[-2:], '.') END AS domain,
  CASE WHEN two THEN array_to_string(s[-2:], '.') ELSE s[-1] END AS suffix FROM d),
hn AS (SELECT host, domain, suffix, count(*)::DOUBLE AS n, sum((ruled = 'block')::INT)::DOUBLE AS k FROM p WHERE ruled IS NOT NULL GROUP BY ALL),
t AS (SELECT coalesce(sum(k), 0) + 0.5 AS a, coalesce(sum(n) - sum(k), 0) + 0.5 AS b FROM hn),
s0 AS (SELECT suffix, n, k, (SELECT a/(a+b) FROM t) AS m FROM (SELECT suffix, sum(n) AS n, sum(k) AS k FROM hn GROUP BY 1)),
s1 AS (SELECT suffix, k + v*m AS a, n - k + v*(1-m) AS b FROM s0, (SELECT {s("s0")} AS v)),
d0 AS (SELECT domain, x.n, x.k, a/(a+b) AS m FROM (SELECT domain, suffix, sum(n) AS n, sum(k) AS k FROM hn GROUP BY 1, 2) x JOIN s1 USING (suffix)),
d1 AS (SELECT domain, k + v*m AS a, n - k + v*(1-m) AS b FROM d0, (SELECT {s("d0")} AS v)),
h0 AS (SELECT host, n, k, a/(a+b) AS m FROM hn JOIN d1 USING (domain)),
h1 AS (SELECT host, k + v*m AS a, n - k + v*(1-m) AS b FROM h0, (SELECT {s("h0")} AS v))
SELECT page_id, host, path, rule, coalesce(ruled, CASE WHEN coalesce(
  (SELECT {bound} FROM h1 WHERE h1.host = p.host), (SELECT {bound} FROM d1 WHERE d1.domain = p.domain),
  (SELECT {bound} FROM s1 WHERE s1.suffix = p.suffix), (SELECT {bound} FROM t)) > {THRESHOLD} THEN 'block' ELSE 'allow' END) AS verdict FROM p
"""


SQL = _sql()
