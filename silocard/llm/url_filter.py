"""URL filtering: explicit rules first, then empirical-Bayes host reputation.

Labelled page outcomes (bad or not) are counted by host. The share of bad pages
is shrunk down a chain of beta-binomial priors, from all pages to the public suffix
(the last label of a host, or two where these are a suffix, as in ``co.uk``), the
registered domain (a label more) and the host itself: each level's posterior mean is
the prior mean of the level below, and each level's prior strength is estimated by
the method of moments from how much its groups differ. A page that no rule fits is
blocked when the lower posterior bound of its host's bad share reaches the threshold.

The threshold is fitted on the labels unless given: of the bounds that labelled hosts
have, in steps of 1 / ``STEPS``, the one from which on blocking gains most, a bad page
blocked counting 1 and a good one -1. Where no bound gains, nothing is blocked.

Defined cases: a null url or one without ``://`` has an empty host and path and
is judged by the root prior; a host without labelled pages takes its domain's
posterior, and so on up; a port is part of the host but of no level above; repeated
rows are judged alike, rows without an id too, but these have no outcome; outcomes
with a null label are ignored, and each repeated one counts; without any outcome nothing is blocked but by rule.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from silocard.plans.materialize import stored
from silocard.plans.skew import heavy_from, met

#: The rules of the query, as verdict and host/path.
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Normal quantile of the bound; range of prior strengths; steps of the threshold.
Z, STRENGTHS, STEPS = 1.645, (2.0, 1000.0), 10_000
#: Public suffixes of two labels.
SUFFIXES = (
    "ac.jp", "ac.nz", "ac.uk", "ac.za", "co.at", "co.id", "co.il", "co.in", "co.jp", "co.ke", "co.kr", "co.nz", "co.th", "co.uk", "co.za", "com.ar", "com.au", "com.br",
    "com.cn", "com.co", "com.eg", "com.hk", "com.mx", "com.my", "com.ng", "com.pe", "com.ph", "com.pk", "com.pl", "com.sg", "com.tr", "com.tw", "com.ua", "com.vn", "edu.au",
    "edu.cn", "go.jp", "gov.au", "gov.br", "gov.cn", "gov.in", "gov.uk", "ltd.uk", "me.uk", "ne.jp", "net.au", "net.br", "net.cn", "net.nz", "net.uk", "nhs.uk", "or.at",
    "or.jp", "or.kr", "org.au", "org.br", "org.cn", "org.il", "org.in", "org.mx", "org.nz", "org.tr", "org.tw", "org.uk", "org.za", "plc.uk", "sch.uk",
)


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> Column:
    """The longest rule that fits, or null. Rules are a short list of the caller's, compiled into the plan."""
    found = F.lit(None).cast("string")
    for _, rule in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        own, slash, rest = rule.partition("/")
        fits = ((host == own) | host.endswith("." + own)) & path.startswith(slash + rest)
        found = F.when(fits, F.lit(rule)).otherwise(found)
    return found


def _levels(hosts: DataFrame, suffixes=SUFFIXES) -> DataFrame:
    name = F.regexp_replace("host", ":[0-9]*$", "")
    two = F.substring_index(name, ".", -2).isin(list(suffixes))
    domain = F.when(two, F.substring_index(name, ".", -3)).otherwise(F.substring_index(name, ".", -2))
    return hosts.withColumn("domain", domain).withColumn("suffix", F.when(two, F.substring_index(name, ".", -2)).otherwise(F.substring_index(name, ".", -1)))


def _strength(groups: DataFrame) -> Column:
    """Method-of-moments strength of the beta prior over ``groups(n, bad)``, as one aggregate."""
    n, bad = F.sum("n"), F.sum("bad")
    p = bad / n
    spread = F.sum(F.col("bad") * F.col("bad") / F.col("n")) / n - p * p
    noise = p * (1 - p) * F.count(F.lit(1)) / n
    raw = F.when(spread > noise, (p * (1 - p) - spread) / (spread - noise)).otherwise(F.lit(STRENGTHS[1]))
    return F.least(F.greatest(raw, F.lit(STRENGTHS[0])), F.lit(STRENGTHS[1]))


def reputation(pages: DataFrame, outcomes: DataFrame, z: float = Z) -> tuple[DataFrame, float]:
    """Posterior of the bad share by host, and the root's share.

    ``pages(page_id, host)``, ``outcomes(page_id, bad int)``. Returns
    ``(host, pages, mean, bound, n, bad)`` for every host of ``pages``.
    """
    labelled = pages.join(outcomes, "page_id").groupBy("host").agg(F.count(F.lit(1)).alias("n"), F.sum("bad").alias("bad"))
    hosts = stored(_levels(labelled), "labelled-hosts")
    domains = hosts.groupBy("domain", "suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    suffixes = hosts.groupBy("suffix").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad"))
    strengths = [t.agg(_strength(t).alias("m")).first().m for t in (suffixes, domains, hosts)]
    total = hosts.agg(F.sum("bad").alias("bad"), F.sum("n").alias("n")).first()
    root = total.bad / total.n if total.n else 0.0
    by_suffix, by_domain, by_host = (F.lit(m if m is not None else STRENGTHS[1]) for m in strengths)
    n, bad = F.coalesce("n", F.lit(0)), F.coalesce("bad", F.lit(0))
    every = _levels(pages.groupBy("host").agg(F.count(F.lit(1)).alias("pages")))
    level1 = every.select("suffix").distinct().join(suffixes, "suffix", "left").select(
        "suffix", ((by_suffix * root + bad) / (by_suffix + n)).alias("suffix_mean")
    )
    level2 = every.select("domain", "suffix").distinct().join(domains, ["domain", "suffix"], "left").join(level1, "suffix").select(
        "domain", "suffix", ((by_domain * F.col("suffix_mean") + bad) / (by_domain + n)).alias("domain_mean")
    )
    mean = (by_host * F.col("domain_mean") + bad) / (by_host + n)
    level3 = every.join(hosts.select("host", "n", "bad"), "host", "left").join(level2, ["domain", "suffix"]).select(
        "host", "pages", mean.alias("mean"), (by_host + n).alias("weight"), n.alias("n"), bad.alias("bad")
    )
    bound = F.greatest(F.lit(0.0), F.col("mean") - z * F.sqrt(F.col("mean") * (1 - F.col("mean")) / (F.col("weight") + 1)))
    return level3.select("host", "pages", "mean", bound.alias("bound"), "n", "bad"), root


def fitted_threshold(posterior: DataFrame) -> float | None:
    """The bound from which on blocking gains most on the labels, the highest of equals; None where none gains."""
    steps = posterior.filter("n > 0").groupBy(F.floor(F.col("bound") * STEPS).alias("step")).agg(F.sum(2 * F.col("bad") - F.col("n")).alias("gain"))
    upto = steps.select("step", F.sum("gain").over(Window.orderBy(F.desc("step"))).alias("total"))  # at most STEPS + 1 rows
    best = upto.orderBy(F.desc("total"), F.desc("step")).first()
    return best.step / STEPS if best is not None and best.total > 0 else None


def url_filter(pages: DataFrame, outcomes: DataFrame, rules=RULES, threshold: float | None = None, z: float = Z) -> DataFrame:
    """page_id, host, path, rule, verdict, bad_bound for every row of ``pages(page_id, url)``."""
    cut = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    posterior, _ = reputation(cut.select("page_id", "host"), outcomes, z)
    posterior = stored(posterior, "host-bounds")
    threshold = fitted_threshold(posterior) if threshold is None else threshold
    many = heavy_from(posterior.agg(F.coalesce(F.sum("pages"), F.lit(0))).first()[0])
    verdicts = {rule: verdict for verdict, rule in rules}
    rule = F.col("rule")
    by_rule = F.lit(None).cast("string")
    for r, verdict in verdicts.items():
        by_rule = F.when(rule == r, F.lit(verdict)).otherwise(by_rule)
    by_method = F.lit("allow") if threshold is None else F.when(F.floor(F.col("bound") * STEPS) >= F.lit(round(threshold * STEPS)), F.lit("block")).otherwise(F.lit("allow"))
    return (
        met(cut, posterior, ["host"], posterior.filter(F.col("pages") > many).select("host"))
        .withColumn("rule", rule_of(F.col("host"), F.col("path"), rules))
        .select("page_id", "host", "path", "rule", F.coalesce(by_rule, by_method).alias("verdict"), F.round("bound", 6).alias("bad_bound"))
    )


def outcomes_of(labels: DataFrame) -> DataFrame:
    """Page outcomes from labels that share their ids: bad means toxic or of low quality."""
    bad = F.when((F.col("toxic") == 1) | (F.col("quality") == 0), 1).when(F.col("toxic").isNull() & F.col("quality").isNull(), None).otherwise(0)
    return labels.select(F.col("doc_id").alias("page_id"), bad.alias("bad")).filter("bad IS NOT NULL")


ORACLE = f"""
WITH cut AS (SELECT page_id, coalesce(translate(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), '{UPPER}', '{LOWER}'), '') AS host,
                    coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') AS path FROM pages),
o AS (SELECT doc_id AS page_id, CASE WHEN toxic = 1 OR quality = 0 THEN 1 ELSE 0 END AS bad FROM labels WHERE toxic IS NOT NULL OR quality IS NOT NULL),
h AS (SELECT host, count(*) AS n, sum(bad) AS bad FROM cut JOIN o USING (page_id) GROUP BY host),
ls AS (SELECT *, string_split(regexp_replace(host, ':[0-9]*$', ''), '.') AS labels FROM (SELECT DISTINCT host FROM cut) LEFT JOIN h USING (host)),
lz AS (SELECT *, array_to_string(labels[-2:], '.') IN {SUFFIXES} AS two FROM ls),
lv AS (SELECT *, array_to_string(CASE WHEN two THEN labels[-3:] ELSE labels[-2:] END, '.') AS domain,
              CASE WHEN two THEN array_to_string(labels[-2:], '.') ELSE labels[-1] END AS suffix FROM lz),
d AS (SELECT domain, suffix, sum(n) AS n, sum(bad) AS bad FROM lv GROUP BY ALL),
s AS (SELECT suffix, sum(n) AS n, sum(bad) AS bad FROM lv GROUP BY ALL),
mom AS (SELECT lvl, least(greatest(CASE WHEN spread > noise THEN (p * (1 - p) - spread) / (spread - noise) ELSE {STRENGTHS[1]} END, {STRENGTHS[0]}), {STRENGTHS[1]}) AS m
        FROM (SELECT lvl, sum(bad) / sum(n) AS p, sum(bad * bad / n) / sum(n) - (sum(bad) / sum(n)) * (sum(bad) / sum(n)) AS spread,
                     (sum(bad) / sum(n)) * (1 - sum(bad) / sum(n)) * count(*) / sum(n) AS noise
              FROM (SELECT 'h' AS lvl, n::DOUBLE AS n, bad::DOUBLE AS bad FROM lv UNION ALL SELECT 'd', n, bad FROM d UNION ALL SELECT 's', n, bad FROM s)
              WHERE n > 0 GROUP BY lvl)),
k AS (SELECT (SELECT m FROM mom WHERE lvl = 's') AS ms, (SELECT m FROM mom WHERE lvl = 'd') AS md, (SELECT m FROM mom WHERE lvl = 'h') AS mh,
             (SELECT sum(bad)::DOUBLE / sum(n) FROM lv) AS root),
p1 AS (SELECT suffix, (ms * root + coalesce(bad, 0)) / (ms + coalesce(n, 0)) AS sm FROM s, k),
p2 AS (SELECT d.domain, d.suffix, (md * sm + coalesce(bad, 0)) / (md + coalesce(n, 0)) AS dm FROM d JOIN p1 USING (suffix), k),
p3 AS (SELECT host, (mh * dm + coalesce(bad, 0)) / (mh + coalesce(n, 0)) AS mean, mh + coalesce(n, 0) AS w, n, bad FROM lv JOIN p2 USING (domain, suffix), k),
b AS (SELECT host, greatest(0.0, mean - {Z} * sqrt(mean * (1 - mean) / (w + 1))) AS bound, n, bad FROM p3),
g AS (SELECT step, sum(gain) OVER (ORDER BY step DESC) AS total FROM (SELECT floor(bound * {STEPS}) AS step, sum(2 * bad - n) AS gain FROM b WHERE n > 0 GROUP BY 1)),
th AS (SELECT CASE WHEN max(total) > 0 THEN arg_max(step, (total, step)) END AS step FROM g),
r AS (SELECT page_id, host, path,
        CASE WHEN (host = 'example.net' OR suffix(host, '.example.net')) AND starts_with(path, '/en/') THEN 'example.net/en/'
             WHEN (host = 'example.com' OR suffix(host, '.example.com')) AND starts_with(path, '/de/') THEN 'example.com/de/'
             WHEN (host = 'org' OR suffix(host, '.org')) AND starts_with(path, '/fr/') THEN 'org/fr/'
             WHEN (host = 'net' OR suffix(host, '.net')) AND starts_with(path, '/') THEN 'net/' END AS rule FROM cut)
SELECT page_id, host, path, rule, round(bound, 6) AS bad_bound,
       CASE WHEN rule IN ('net/', 'example.com/de/') THEN 'block' WHEN rule IS NOT NULL THEN 'allow' WHEN floor(bound * {STEPS}) >= th.step THEN 'block' ELSE 'allow' END AS verdict
FROM r JOIN b USING (host), th
"""
