"""Operator 8 (native): URL filters by rules and by empirical-Bayes host reputation.

Labelled page outcomes are counted by host, registered domain and suffix. Each level's bad rate is
shrunk to the level above through a beta-binomial prior whose strength is estimated from the data
by moments: suffixes to the overall rate, domains to their suffix, hosts to their domain. A host
is blocked if its bad rate exceeds ``limit`` with probability ``sure`` or more under its posterior:
the ``1 - sure`` quantile of that beta distribution lies above the limit. Rules go before: the
longest rule that fits a url gives its verdict.

For the levels, a host loses its user and port. Its suffix is the longest one of the table
``suffixes`` (of two or three labels) that it ends with, else its last label; its registered domain
is the suffix and the label before. An address (IPv4 or in brackets) is a domain of its own, under
a common suffix.

A page is labelled by the label of the same id: pages and documents share their id space here.

Defined cases: a null url, or one without ``://``, has an empty host and path, and reputation judges
the empty host like any other; pages without a label count for no host; a page with several labels
counts each; repeated rows are judged alike; without any label all hosts are allowed.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import beside, stage_table

#: The production rules: (verdict, host and path).
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
# Common public suffixes of two labels; production passes a whole suffix list.
SUFFIXES = (
    "ac.uk", "co.uk", "gov.uk", "org.uk", "com.au", "net.au", "org.au", "ac.jp", "co.jp", "ne.jp", "or.jp", "com.br", "co.in", "co.kr", "co.nz", "co.za",
)
#: A host is blocked if its bad rate exceeds the limit this surely.
LIMIT = 0.5
SURE = 0.95
#: Intervals, on either side of the limit, of the integral of a posterior; and how many of its
#: deviations (of the logit) the integral reaches out.
NODES = 200
REACH = 12.0


def url_parts(pages: DataFrame, url: str = "url") -> DataFrame:
    rest = F.when(F.instr(url, "://") > 0, F.substring(F.col(url), F.instr(url, "://") + 3, F.length(url)))
    raw = F.regexp_extract(rest, r"^[^/?#]*", 0)
    after = F.substring(rest, F.length(raw) + 1, F.length(url))
    return pages.withColumns({
        "host": F.coalesce(F.translate(raw, string.ascii_uppercase, string.ascii_lowercase), F.lit("")),
        "path": F.coalesce(F.regexp_extract(after, r"^[^?#]*", 0), F.lit("")),
    })


def rule_verdict(rules: tuple[tuple[str, str], ...]) -> tuple[Column, Column]:
    """The longest rule that fits host and path, and its verdict; null where none does."""
    rule = verdict = F.lit(None).cast("string")
    for what, text in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        host, slash, path = text.partition("/")
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(slash + path)
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(what)).otherwise(verdict)
    return rule, verdict


def domain_and_suffix(suffixes: tuple[str, ...]) -> tuple[Column, Column]:
    """The registered domain and suffix of ``host``."""
    name = F.regexp_replace(F.regexp_replace("host", r"^.*@", ""), r":[0-9]*$", "")
    address = name.rlike(r"^[0-9.]+$|^\[")
    last = {k: F.substring_index(name, ".", -k) for k in (1, 2, 3, 4)}
    suffix = F.when(last[3].isin(*suffixes), last[3]).when(last[2].isin(*suffixes), last[2]).otherwise(last[1])
    domain = F.when(last[3].isin(*suffixes), last[4]).when(last[2].isin(*suffixes), last[3]).otherwise(last[2])
    return F.when(address, name).otherwise(domain), F.when(address, F.lit("(address)")).otherwise(suffix)


def _shrunk(level: DataFrame) -> DataFrame:
    """Adds the prior's strength k and the posterior mean p to a level (n, bad, prior mean m). The
    strength is one number, worked out from sums over the level's values."""
    spare = F.col("m") * (1 - F.col("m"))
    over = F.sum((F.col("bad") - F.col("n") * F.col("m")) * (F.col("bad") - F.col("n") * F.col("m")) - F.col("n") * spare)
    most = F.sum(F.col("n") * (F.col("n") - 1) * spare)
    rho = F.greatest(F.lit(0.001), F.least(F.lit(0.999), F.coalesce(over / F.when(most > 0, most), F.lit(0.001))))
    k = level.agg(((1 - rho) / rho).alias("k")).first()[0]  # one row
    return level.withColumn("k", F.lit(k)).withColumn("p", (F.col("bad") + F.col("k") * F.col("m")) / (F.col("n") + F.col("k")))


def chance_below(a: Column, b: Column, limit: float) -> Column:
    """The beta distribution's share below ``limit``: Simpson's rule for the density of the logit on
    either side of the limit; the constant of the density cancels."""
    t0 = F.lit(float(_logit(limit)))
    mode, wide = F.log(a / b), REACH * F.sqrt(1 / a + 1 / b)

    def log_density(t: Column) -> Column:
        return a * t - (a + b) * (F.greatest(t, F.lit(0.0)) + F.log1p(F.exp(-F.abs(t))))

    def integral(low: Column, high: Column) -> Column:
        step = (high - low) / NODES

        def term(total: Column, i: Column) -> Column:
            weight = F.when((i == 0) | (i == NODES), 1.0).when(i % 2 == 1, 4.0).otherwise(2.0)
            return total + weight * F.exp(log_density(low + i * step) - log_density(mode))

        return F.aggregate(F.sequence(F.lit(0), F.lit(NODES)), F.lit(0.0), term) * step

    below, above = integral(F.least(t0, mode) - wide, t0), integral(t0, F.greatest(t0, mode) + wide)
    return below / (below + above)


def _logit(x: float) -> float:
    import math

    return math.log(x / (1 - x))


def host_reputation(outcomes: DataFrame, suffixes: tuple[str, ...] = SUFFIXES, limit: float = LIMIT) -> DataFrame:
    """(host, bad 0/1 or null if unlabelled) to (host, n, bad, m, k, p, below): counts, prior mean and
    strength, posterior mean, and the posterior chance that the bad rate is below ``limit``."""
    domain, suffix = domain_and_suffix(suffixes)
    hosts = outcomes.groupBy("host").agg(F.count("bad").alias("n"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bad"))
    hosts = stage_table(hosts.withColumn("domain", domain).withColumn("suffix", suffix), "hosts")
    domains = stage_table(hosts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad")), "domains")
    tops = stage_table(domains.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad")), "suffixes")
    bad, n = tops.agg(F.sum("bad"), F.sum("n")).first()  # one row
    top = stage_table(_shrunk(tops.withColumn("m", F.lit(((bad or 0) + 0.5) / ((n or 0) + 1.0)))).select("suffix", F.col("p").alias("m")), "suffixes")
    mid = stage_table(_shrunk(beside(domains, top, "suffix")).select("domain", F.col("p").alias("m")), "domains")
    low = _shrunk(beside(hosts, mid, "domain"))
    a, b = F.col("bad") + F.col("k") * F.col("m"), F.col("n") - F.col("bad") + F.col("k") * (1 - F.col("m"))
    low = low.withColumns({"a": a, "b": b})
    return low.select("host", "n", "bad", "m", "k", "p", chance_below(F.col("a"), F.col("b"), limit).alias("below"))


def judge_urls(
    pages: DataFrame,
    labels: DataFrame,
    rules: tuple[tuple[str, str], ...] = RULES,
    limit: float = LIMIT,
    sure: float = SURE,
    suffixes: tuple[str, ...] = SUFFIXES,
    page_id: str = "page_id",
    url: str = "url",
    label_id: str = "doc_id",
) -> DataFrame:
    """page_id, host, path, rule, verdict of every page.

    ``labels`` marks pages by ``label_id``: bad where quality is 0 or toxic is 1.
    """
    own = url_parts(pages.select(F.col(page_id).alias("page_id"), F.col(url).cast("string").alias("url")))
    bad = ((F.coalesce(F.col("quality"), F.lit(1)) == 0) | (F.coalesce(F.col("toxic"), F.lit(0)) == 1)).cast("long")
    marks = labels.select(F.col(label_id).alias("page_id"), bad.alias("bad"))
    reputation = host_reputation(own.join(marks, "page_id", "left").select("host", "bad"), suffixes, limit)
    blocked = stage_table(reputation.where(F.col("below") <= 1 - sure).select("host", F.lit("block").alias("method")), "blocked")
    rule, ruled = rule_verdict(rules)
    judged = beside(own, blocked, "host", "left")
    return judged.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(ruled, F.col("method"), F.lit("allow")).alias("verdict"))


def _level_sql(name: str, source: str, prior: str) -> str:
    return f"""
{name}_m AS (SELECT l.*, {prior}),
{name}_k AS (SELECT (1 - rho) / rho AS k FROM (SELECT greatest(0.001, least(0.999, coalesce(
    sum((bad - n * m) * (bad - n * m) - n * (m * (1 - m))) / nullif(sum(n * (n - 1) * (m * (1 - m))), 0), 0.001)))::DOUBLE AS rho FROM {name}_m)),
{name}_p AS (SELECT {name}_m.*, k, (bad + k * m) / (n + k) AS p FROM {name}_m, {name}_k)"""


ORACLE = f"""
WITH parts AS (
  SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
split AS (SELECT page_id, rest, regexp_extract(coalesce(rest, ''), '^[^/?#]*') AS raw FROM parts),
own AS (
  SELECT page_id, translate(raw, '{string.ascii_uppercase}', '{string.ascii_lowercase}') AS host,
         regexp_extract(coalesce(substr(rest, length(raw) + 1), ''), '^[^?#]*') AS path FROM split),
marks AS (SELECT doc_id, (coalesce(quality, 1) = 0 OR coalesce(toxic, 0) = 1)::BIGINT AS bad FROM labels),
h AS (
  SELECT host, n, bad, name, list_reverse(string_split(name, '.')) AS parts FROM (
    SELECT host, count(bad) AS n, coalesce(sum(bad), 0)::BIGINT AS bad, regexp_replace(regexp_replace(host, '^.*@', ''), ':[0-9]*$', '') AS name
    FROM own LEFT JOIN marks ON page_id = doc_id GROUP BY host)),
h2 AS (SELECT *, regexp_matches(name, '^[0-9.]+$|^\\[') AS address, array_to_string(list_reverse(parts[1:2]), '.') AS two, array_to_string(list_reverse(parts[1:3]), '.') AS three FROM h),
hosts AS (
  SELECT host, n, bad,
         CASE WHEN address THEN name WHEN three IN {SUFFIXES} THEN array_to_string(list_reverse(parts[1:4]), '.') WHEN two IN {SUFFIXES} THEN three ELSE two END AS domain,
         CASE WHEN address THEN '(address)' WHEN three IN {SUFFIXES} THEN three WHEN two IN {SUFFIXES} THEN two ELSE parts[1] END AS suffix FROM h2),
domains AS (SELECT domain, suffix, sum(n)::BIGINT AS n, sum(bad)::BIGINT AS bad FROM hosts GROUP BY ALL),
suffixes AS (SELECT suffix, sum(n)::BIGINT AS n, sum(bad)::BIGINT AS bad FROM domains GROUP BY suffix),
overall AS (SELECT ((sum(bad) + 0.5) / (sum(n) + 1.0))::DOUBLE AS m FROM suffixes),
{_level_sql("s", "suffixes", "o.m FROM suffixes l, overall o")},
{_level_sql("d", "domains", "s_p.p AS m FROM domains l JOIN s_p USING (suffix)")},
{_level_sql("t", "hosts", "d_p.p AS m FROM hosts l JOIN d_p USING (domain)")},
beta AS (SELECT host, (bad + k * m)::DOUBLE AS a, (n - bad + k * (1 - m))::DOUBLE AS b FROM t_p),
span AS (SELECT *, ln(a / b) AS mode, {REACH}::DOUBLE * sqrt(1 / a + 1 / b) AS wide, {_logit(LIMIT)}::DOUBLE AS t0 FROM beta),
sides AS (
  SELECT *, least(t0, mode) - wide AS low, t0 AS high, true AS is_below FROM span UNION ALL
  SELECT *, t0, greatest(t0, mode) + wide, false FROM span),
steps AS (SELECT *, low + i * ((high - low) / {NODES}) AS t, CASE WHEN i IN (0, {NODES}) THEN 1 WHEN i % 2 = 1 THEN 4 ELSE 2 END AS w FROM sides, range(0, {NODES + 1}) r(i)),
sums AS (
  SELECT host, is_below, sum(w * exp(a * t - (a + b) * (greatest(t, 0) + ln(1 + exp(-abs(t)))) - a * mode + (a + b) * (greatest(mode, 0) + ln(1 + exp(-abs(mode)))))) * max((high - low) / {NODES}) AS s
  FROM steps GROUP BY host, is_below),
blocked AS (SELECT host FROM sums GROUP BY host HAVING sum(CASE WHEN is_below THEN s ELSE 0 END) / sum(s) <= 1 - {SURE}::DOUBLE),
rules(verdict, rule) AS (VALUES {", ".join(map(str, RULES))}),
fits AS (
  SELECT page_id, host, path, rule, r.verdict, row_number() OVER (PARTITION BY page_id, host, path ORDER BY length(rule) DESC, rule DESC) AS place
  FROM own LEFT JOIN rules r ON (host = split_part(rule, '/', 1) OR ends_with(host, '.' || split_part(rule, '/', 1)))
    AND starts_with(path, substr(rule, instr(rule, '/'))))
SELECT page_id, f.host, path, rule, coalesce(verdict, CASE WHEN b.host IS NOT NULL THEN 'block' ELSE 'allow' END) AS verdict
FROM fits f LEFT JOIN blocked b ON f.host = b.host WHERE place = 1
"""
