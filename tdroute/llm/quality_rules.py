"""Quality rules whose thresholds follow the data (native).

Each document gets integer measures. For every (lang, source) the measures of the documents that pass the base rule are
summarised in quantile sketches with a bounded relative error: a value keeps its PRECISION leading bits, and the sketch counts
the values of each bucket. So a sketch has some 2000 buckets at most, whatever the values, its quantiles are right to one part
in 32, and two sketches merge by adding counts: a group below ``min_group`` documents takes the merged sketch of its language,
then that of the whole table. The fence of a measure is the far-out fence q75 + 3 (q75 - q25) plus a margin (below, for word
length, also the mirror image), so thresholds move with the group and ordinary documents stay.

Nulls: a null text has no words and fails the base rule; null lang or source form groups of their own. Repeated rows are
judged alike. Very long texts are measured whole. An empty table gives an empty result. Columns of the input other than doc_id,
text, lang, source are not read; one that is named like a measure gives way to it, inside a struct it stays.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import SPACE, WORD, Scratch, broadcast_if_small, text_or_empty

#: measure -> (margin above, margin below or None), in the measure's own integer unit
FENCES = {"m_symbols": (50, None), "m_dup_lines": (300, None), "m_word_len": (30, 30)}
MIN_GROUP, PRECISION = 50, 6
#: The characters that count as symbols.
SYMBOLS = r"[#*$%&|<>]"
MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]



def measure(docs: DataFrame) -> DataFrame:
    """docs and, per row: the measures, the per-mille forms m_* and base_failed.

    Two windows of five words count as equal when their 64-bit hashes are; only windows of one document are compared.
    """
    inner = {*MEASURES, *FENCES, "base_failed", "_w", "_l", "_h", "_g", "_p"}
    kept = [F.col(c) for c in docs.columns if c not in inner]
    t = text_or_empty()
    step = docs.select(
        *kept,
        F.filter(F.split(t, f"{SPACE}+", -1), lambda x: x != "").alias("_w"),
        F.filter(F.split(t, "\n", -1), lambda x: x.rlike(WORD)).alias("_l"),
        (F.size(F.split(t, SYMBOLS, -1)) - 1).cast("long").alias("n_symbols"),
    ).select(
        *kept,
        "n_symbols",
        F.size("_w").cast("long").alias("n_words"),
        F.char_length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        F.size("_l").cast("long").alias("_l"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        F.transform("_w", lambda x: F.xxhash64(x)).alias("_h"),
    )
    step = step.withColumn(
        "_g",
        F.expr(
            "CASE WHEN size(_h) >= 5 THEN transform(sequence(0, size(_h) - 5),"
            " i -> xxhash64(_h[i], _h[i + 1], _h[i + 2], _h[i + 3], _h[i + 4])) ELSE array() END"
        ),
    ).drop("_h")
    # only a document with a repeated window is sorted
    step = step.withColumn(
        "_g",
        F.expr(
            "CASE WHEN size(array_distinct(_g)) < size(_g)"
            " THEN array_sort(transform(_g, (x, i) -> named_struct('h', x, 'i', i))) END"
        ),
    )
    step = step.withColumn(
        "_p",
        F.expr(
            "array_sort(transform(filter(_g, (x, i) -> coalesce(x.h = get(_g, i - 1).h, false)"
            " OR coalesce(x.h = get(_g, i + 1).h, false)), x -> x.i))"
        ),
    ).drop("_g")
    covered = "aggregate(transform(_p, (p, i) -> cast(least(5, coalesce(get(_p, i + 1) - p, 5)) AS bigint)), 0L, (a, x) -> a + x)"
    step = step.withColumn("n_repeat_words", F.expr(f"coalesce({covered}, 0L)"))
    return step.select(
        *kept,
        *MEASURES,
        F.expr("1000 * n_symbols div greatest(word_chars, 1)").alias("m_symbols"),
        F.expr("1000 * n_dup_lines div greatest(_l, 1)").alias("m_dup_lines"),
        F.expr("10 * word_chars div greatest(n_words, 1)").alias("m_word_len"),
        F.expr("n_words < 10 OR 100 * n_repeat_words > 20 * n_words").alias("base_failed"),
    )


def _cut(m: str) -> str:
    """SQL for the number of bits of measure m beyond the leading ones."""
    return f"greatest(0, length(bin({m})) - {PRECISION})"


def sketches(measured: DataFrame) -> DataFrame:
    """(level, lang, source, measure, bucket, n): sketches per group, merged upwards to languages and to all."""
    least = lambda m: F.expr(f"shiftleft(shiftright({m}, {_cut(m)}), {_cut(m)})")  # noqa: E731  the bucket's least value
    pairs = F.explode(F.array(*[F.struct(F.lit(m).alias("measure"), least(m).alias("bucket")) for m in FENCES]))
    cells = (
        measured.where("not base_failed")
        .select("lang", "source", pairs.alias("p"))
        .groupBy("lang", "source", "p.measure", "p.bucket")
        .agg(F.count("*").alias("n"))
    )
    return cells.selectExpr("0 AS level", "*").unionByName(
        cells.groupBy("lang", "measure", "bucket").agg(F.sum("n").alias("n")).selectExpr("1 AS level", "*", "cast(null as string) AS source")
    ).unionByName(
        cells.groupBy("measure", "bucket").agg(F.sum("n").alias("n")).selectExpr("2 AS level", "*", "cast(null as string) AS lang", "cast(null as string) AS source")
    )


def thresholds(sketch: DataFrame, groups: DataFrame, min_group: int = MIN_GROUP) -> DataFrame:
    """One row per (lang, source) of groups: the bounds hi_* and lo_* of each measure."""
    key = ["level", "lang", "source", "measure"]
    w = Window.partitionBy(*key)
    quartiles = (
        sketch.withColumn("total", F.sum("n").over(w))
        .withColumn("upto", F.sum("n").over(w.orderBy("bucket")))
        .groupBy(*key)
        .agg(
            F.max("total").alias("total"),
            F.min(F.when(4 * F.col("upto") >= F.col("total"), F.col("bucket"))).alias("q1"),
            F.min(F.when(4 * F.col("upto") >= 3 * F.col("total"), F.col("bucket"))).alias("q3"),
        )
    )
    bounds = [
        x
        for m, (above, below) in FENCES.items()
        for x in (
            F.max(F.when(F.col("measure") == m, 4 * F.col("q3") - 3 * F.col("q1") + above)).alias(f"hi_{m}"),
            F.max(F.when(F.col("measure") == m, F.lit(-1) if below is None else 4 * F.col("q1") - 3 * F.col("q3") - below)).alias(f"lo_{m}"),
        )
    ]
    per = quartiles.groupBy("level", "lang", "source").agg(F.max("total").alias("total"), *bounds)
    names = [f"{side}_{m}" for m in FENCES for side in ("hi", "lo")]
    of = lambda k: per.where(F.col("level") == k).select(
        *[F.col(c).alias(f"{c}_{k}") for c in ("lang", "source", "total", *names)]
    )
    g = groups.select("lang", "source").distinct()
    g = (
        g.join(of(0), g.lang.eqNullSafe(F.col("lang_0")) & g.source.eqNullSafe(F.col("source_0")), "left")
        .join(of(1), F.col("lang").eqNullSafe(F.col("lang_1")), "left")
        .join(F.broadcast(of(2)), F.lit(True), "left")  # one row
    )
    return g.select(
        "lang",
        "source",
        *[
            F.expr(
                f"CASE WHEN total_0 >= {min_group} THEN {c}_0 WHEN total_1 >= {min_group} THEN {c}_1 ELSE {c}_2 END"
            ).alias(c)
            for c in names
        ],
    )


def judge(measured: DataFrame, bounds: DataFrame) -> DataFrame:
    """measured and kept: the base rule, then every fence of the row's group."""
    b = broadcast_if_small(bounds).select(
        F.col("lang").alias("_lang"), F.col("source").alias("_source"), *[c for c in bounds.columns if c[:3] in ("hi_", "lo_")]
    )
    within = F.lit(True)
    for m in FENCES:
        within = within & (F.col(m) <= F.col(f"hi_{m}")) & (F.col(m) >= F.col(f"lo_{m}"))
    joined = measured.join(b, F.col("lang").eqNullSafe(F.col("_lang")) & F.col("source").eqNullSafe(F.col("_source")), "left")
    return joined.withColumn("kept", ~F.col("base_failed") & F.coalesce(within, F.lit(True))).drop(*b.columns)


def assess(docs: DataFrame, scratch: Scratch, columns: list[str] | None = None, min_group: int = MIN_GROUP) -> DataFrame:
    """The measures are written once with the columns asked for; sketches and verdicts both read them."""
    need = ["doc_id", "text", "lang", "source"]
    columns = columns or docs.columns
    measured = measure(docs.select(*dict.fromkeys([*need, *columns]))).select(
        *dict.fromkeys(["doc_id", "lang", "source", *columns, *MEASURES, *FENCES, "base_failed"])
    )
    measured = scratch.keep(measured, "measured")
    bounds = scratch.keep(thresholds(sketches(measured), measured, min_group), "bounds")
    return judge(measured, bounds)
