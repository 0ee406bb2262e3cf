"""URL filter: explicit rules, then an empirical-Bayes reputation of the host (native).

Labelled outcomes of pages (1 good, 0 bad) are counted per host, registered domain (last two labels) and suffix (last
label). Each level's rate is shrunk towards its parent's: a beta prior with the parent's posterior mean and a strength
estimated per level by the method of moments. A host is blocked when the upper bound of its posterior, mean plus ``z``
standard deviations, is under ``least``; hosts without labels inherit their domain's mean with the prior's strength.

Nulls: a null url, or one without ://, has empty host and path; an empty host is judged like any host. Pages without a
label count in no outcome. Repeated rows are judged alike. Empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, broadcast_if_small

#: Verdict, host, path of each rule.
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
Z, LEAST, STRENGTH = 1.645, 0.5, (1.0, 1000.0)
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def parsed(pages: DataFrame) -> DataFrame:
    """page_id, host, path, domain, suffix."""
    url = F.coalesce(F.col("url"), F.lit(""))
    host = F.translate(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), UPPER, LOWER)
    return (
        pages.select("page_id", host.alias("host"), F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1).alias("path"))
        .withColumn("domain", F.substring_index("host", ".", -2))
        .withColumn("suffix", F.substring_index("host", ".", -1))
    )


def rule_of(rules=RULES):
    """The longest rule that fits, as struct(rule, verdict). rules is a short list; the longest comes first."""
    ordered = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2], r[0]))
    fits = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, host, path in reversed(ordered):
        one = F.struct(F.lit(host + path).alias("rule"), F.lit(verdict).alias("verdict"))
        on = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(path)
        fits = F.when(on, one).otherwise(fits)
    return fits


def page_outcomes(pages: DataFrame, labels: DataFrame) -> DataFrame:
    """A page is labelled through the document that its url names by number: host, domain, suffix, good."""
    named = parsed(pages).withColumn("doc_id", F.expr(r"try_cast(regexp_extract(path, '/(\\d+)[^/]*/?$', 1) AS bigint)"))
    known = labels.where("quality is not null").groupBy("doc_id").agg(F.min("quality").cast("long").alias("good"))
    return named.join(known, "doc_id").select("host", "domain", "suffix", "good")


def _strength(level: DataFrame) -> DataFrame:
    """One row: the prior's strength k between the groups of a level (n, good, parent mean m), by moments."""
    q = level.where("n > 0").agg(
        F.sum("n").alias("t"), F.count("*").alias("groups"), F.sum(F.expr("m * (1 - m) * n")).alias("within"),
        F.sum(F.expr("(good / n - m) * (good / n - m) * n")).alias("between"),
    )
    lo, hi = STRENGTH
    # expected between = sum of m(1-m) (1 + (n - 1) rho); k = 1 / rho - 1
    rho = f"(between - within * groups / t) / nullif(within * (1 - groups / t), 0)"
    return q.select(
        F.expr(f"CASE WHEN {rho} > 0 THEN least({hi}D, greatest({lo}D, 1 / ({rho}) - 1)) ELSE {hi}D END").alias("k")
    )


def reputations(hosts: DataFrame, outcomes: DataFrame, scratch: Scratch) -> DataFrame:
    """host -> mean, deviation of the posterior, for every host of hosts (host, domain, suffix)."""
    hosts = hosts.select("host", "domain", "suffix").distinct()
    counted = outcomes.groupBy("host").agg(F.count("*").alias("n"), F.sum("good").alias("good"))
    base = scratch.keep(hosts.join(counted, "host", "left").fillna(0, ["n", "good"]), "hosts")
    whole = base.agg(F.expr("(sum(good) + 1) / (sum(n) + 2)").alias("m"))
    parent, on = F.broadcast(whole), F.lit(True)  # one row
    for name, keys in (("suffix", ["suffix"]), ("domain", ["suffix", "domain"]), ("host", ["suffix", "domain", "host"])):
        level = base.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("good").alias("good")).join(parent, on)
        level = scratch.keep(level, f"level-{name}")
        level = level.join(F.broadcast(_strength(level)), F.lit(True), "left")  # one row
        level = level.withColumn("a", F.expr("good + k * m")).withColumn("b", F.expr("n - good + k * (1 - m)"))
        parent, on = level.select(*keys, F.expr("a / (a + b)").alias("m")), keys
    return level.select(
        "host", F.expr("a / (a + b)").alias("mean"), F.expr("sqrt(a * b / ((a + b) * (a + b) * (a + b + 1)))").alias("deviation")
    )


def judge(pages: DataFrame, labels: DataFrame, scratch: Scratch, rules=RULES, z: float = Z, least: float = LEAST) -> DataFrame:
    """page_id, host, path, rule, verdict."""
    found = parsed(pages)
    known = reputations(found, page_outcomes(pages, labels), scratch)
    known = known.select("host", F.when(F.col("mean") + z * F.col("deviation") < least, "block").otherwise("allow").alias("method"))
    joined = found.join(broadcast_if_small(scratch.keep(known, "known")), "host", "left").withColumn("r", rule_of(rules))
    return joined.select(
        "page_id", "host", "path", F.col("r.rule").alias("rule"), F.coalesce("r.verdict", "method").alias("verdict")
    )
