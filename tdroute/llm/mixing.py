"""Mixing sources to target weights by weighted sampling without replacement (native).

Every document gets an exponential key -ln(u) / w, with u from the MD5 of its id and w its quality weight, so that the
order of the keys is a weighted random order. Within a source, documents are taken in that order: first whole epochs as
often as the target asks, then a prefix of the order up to the rest of the budget. Running sums over a source of any size
are made in three steps: the key's range is cut into buckets of some thousand rows, their sums are accumulated over shelves
of some thousand buckets and then within each shelf, and each bucket is ordered on its own.

Nulls: a null text has size 0; a null source is a source, the last one; a null doc_id is keyed as an empty string. Ties of
the key (repeated ids) fall to size, then to the text's hash, so repeated rows get equal or exchangeable shares; rows of one
id share a bucket. A very long text is taken whole or not at all in an epoch, so a source may miss its target by half of its
size. An empty table gives an empty result. Columns but doc_id, source, text and those asked for are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Scratch, broadcast_if_small, n_words, text_or_empty
from .quality_rules import SYMBOLS

WEIGHTS = (5, 2, 1)
SHARE_PERCENT = 150
MOST_EPOCHS = 2
ROWS_PER_BUCKET, BUCKETS_PER_SHELF = 2000, 4096


def keyed(docs: DataFrame, extra: list[str] | None = None) -> DataFrame:
    """doc_id, src (never null, ordered as the sources are), size, key, tie and extra columns."""
    t = text_or_empty()
    row = docs.select(
        "doc_id",
        F.when(F.col("source").isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), F.col("source").cast("string"))).alias("src"),
        n_words(t).alias("size"),
        (F.size(F.split(t, SYMBOLS, -1)) - 1).cast("long").alias("symbols"),
        F.char_length(t).cast("long").alias("chars"),
        F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))).alias("digest"),
        F.xxhash64(t).alias("tie"),
        *[F.col(c) for c in extra or []],
    )
    # weight: 1 for clean text, less by the share of symbols, never under a tenth
    weight = F.expr("(1000 - least(900, 10000 * symbols div greatest(chars, 1))) / 1000D")
    u = F.expr("(cast(conv(substr(digest, 1, 13), 16, 10) AS bigint) + 0.5D) / 4503599627370496D")
    return row.withColumn("key", -F.log(u) / weight).drop("symbols", "chars", "digest")


def targets(per_source: DataFrame, weights=WEIGHTS, share_percent: int = SHARE_PERCENT, most: int = MOST_EPOCHS) -> DataFrame:
    """src, source_size, rows -> target: shares by weight, filled like communicating vessels up to the cap most * size.

    A source is full when the water level at which it would fill, cap / weight, is not above the level that is reached with
    all sources that fill earlier. The level is the largest of those candidates. One row per source, so one window over
    all of them is small.
    """
    everything = Window.partitionBy()
    w = F.array(*[F.lit(x) for x in weights])
    s = per_source.withColumn("weight", F.get(w, (F.row_number().over(Window.orderBy("src")) - 1) % len(weights)).cast("long"))
    s = s.withColumn("cap", most * F.col("source_size"))
    before = Window.orderBy(F.col("cap") / F.col("weight"), "src").rowsBetween(Window.unboundedPreceding, -1)
    s = (
        s.withColumn("budget", F.sum("source_size").over(everything) * F.lit(float(share_percent)) / 100)
        .withColumn("full_before", F.coalesce(F.sum("cap").over(before), F.lit(0)))
        .withColumn("left", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
    )
    s = s.withColumn("level", F.max((F.col("budget") - F.col("full_before")) / F.col("left")).over(everything))
    return s.select(
        "src", "source_size", "rows", F.least(F.col("cap").cast("double"), F.col("weight") * F.col("level")).alias("target")
    )


def mix(docs: DataFrame, scratch: Scratch, extra: list[str] | None = None, rows_per_bucket: int = ROWS_PER_BUCKET,
        buckets_per_shelf: int = BUCKETS_PER_SHELF, **how) -> DataFrame:
    """doc_id, src, size, source_size, target, taken and extra columns; taken counts words, repeats included."""
    rows = scratch.keep(keyed(docs, extra), "keyed")
    per = rows.groupBy("src").agg(F.sum("size").alias("source_size"), F.count("*").alias("rows"))
    per = scratch.keep(targets(per, **how), "targets")
    plan = per.withColumn("epochs", F.coalesce(F.floor(F.col("target") / F.col("source_size")), F.lit(0)).cast("long"))
    plan = plan.withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size")).withColumn(
        "buckets", F.ceil(F.col("rows") / rows_per_bucket)
    )
    rows = rows.join(broadcast_if_small(plan), "src")
    # key / (1 + key) grows with the key and spreads exponential keys over [0, 1)
    rows = rows.withColumn("bucket", F.floor(F.col("key") / (1 + F.col("key")) * F.col("buckets")))
    sums = rows.groupBy("src", "bucket").agg(F.sum("size").alias("sum"))
    sums = scratch.keep(sums.withColumn("shelf", F.floor(F.col("bucket") / buckets_per_shelf)), "sums")
    ahead = lambda key, at: F.coalesce(F.sum("sum").over(Window.partitionBy(*key).orderBy(at).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    shelves = sums.groupBy("src", "shelf").agg(F.sum("sum").alias("sum")).select("src", "shelf", ahead(["src"], "shelf").alias("base"))
    sums = sums.withColumn("within", ahead(["src", "shelf"], "bucket")).join(broadcast_if_small(shelves), ["src", "shelf"])
    sums = sums.select("src", "bucket", (F.col("base") + F.col("within")).alias("before"))
    order = Window.partitionBy("src", "bucket").orderBy("key", "size", "tie").rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.withColumn("upto", F.sum("size").over(order)).join(sums, ["src", "bucket"])
    last = F.when(F.col("before") + F.col("upto") - F.col("size") / 2 <= F.col("rest"), F.col("size")).otherwise(0)
    return rows.select(
        "doc_id", "src", "size", "source_size", "target",
        (F.col("epochs") * F.col("size") + last).cast("long").alias("taken"), *(extra or []),
    )
