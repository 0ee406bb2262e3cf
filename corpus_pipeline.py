"""A corpus from raw documents to token ids, in five stages; each reads what its predecessor has written.

1. quality_rules drops the documents that the rules reject.
2. near_duplicates keeps the least doc_id of each group that shingles of five words link at a similarity of 0.8; rows of
   one id and one text are one document, rows of one id with different texts are different documents.
3. repeated_passages cuts out of each text the strings of 100 bytes that also start earlier, moved in to whole characters.
4. mixture repeats or leaves out documents by source weights; a document is taken whole, so it comes 0, 1 or 2 times.
5. token_ids encodes the texts and checks that the ids decode to them.

Documents with a null doc_id are told apart by nothing: stages 2 and 3 leave them as they are, the others take each of them.
A null text fails the base rule, so stage 1 drops it; a null language or source is a group of its own. Ties and repeated rows
are as each operator states. Very long texts are documents like others in every stage. Columns with names of the operators'
results keep their own values; names that begin with an underscore are the stages' own. An empty table goes through all
stages. All stages but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tdroute.llm import byte_bpe, minhash, mixing, quality_rules, suffix_dedup
from tdroute.llm.common import Scratch, broadcast_if_small, table

_open: list[Scratch] = []


def _scratch(spark: SparkSession, name: str) -> Scratch:
    """Working tables for a stage; those of earlier stages go, since their results are written by now."""
    while _open:
        _open.pop().drop()
    _open.append(Scratch(spark, name))
    return _open[0]


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    rows = docs.select("doc_id", "text", "lang", "source", F.struct(*docs.columns).alias("_doc"))
    return quality_rules.assess(rows, _scratch(spark, "quality"), ["_doc"]).where("kept").select("_doc.*")


def _keyed(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """docs and _key: the doc_id or, once rows of one id have different texts, a number for each id and text in the order of ids."""
    rows = docs.withColumn("_hash", F.xxhash64("text"))
    known = rows.where("doc_id is not null")
    if known.groupBy("doc_id").agg(F.min("_hash").alias("a"), F.max("_hash").alias("b")).where("a <> b").isEmpty():
        return docs.withColumn("_key", F.col("doc_id"))
    pairs = known.select("doc_id", "_hash").distinct().orderBy("doc_id", "_hash")
    keys = scratch.keep(pairs.withColumn("_key", F.monotonically_increasing_id()), "keys")
    return scratch.keep(rows.join(keys, ["doc_id", "_hash"], "left").select(*docs.columns, "_key"), "keyed")


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    scratch = _scratch(spark, "near")
    rows = _keyed(docs, scratch)
    found = minhash.near_duplicates(rows.select(F.col("_key").alias("doc_id"), "text"), scratch, words=5, percent=80)
    dropped = scratch.keep(found.where("not kept").select(F.col("doc_id").alias("_key")).distinct(), "dropped")
    rest = rows.join(broadcast_if_small(dropped, 500_000), "_key", "left_anti")
    repeated = rows.groupBy("_key").agg(F.count("*").alias("n")).where("n > 1 and _key is not null")
    if not repeated.isEmpty():
        rest = rest.where("_key is null").unionByName(rest.where("_key is not null").dropDuplicates(["_key"]))
    return rest.select(*docs.columns)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    scratch = _scratch(spark, "passages")
    rows = _keyed(docs, scratch).withColumnsRenamed({"doc_id": "_own", "_key": "doc_id"})
    cut = suffix_dedup.strip(rows, suffix_dedup.repeats(rows, scratch)).drop("doc_id").withColumnRenamed("_own", "doc_id")
    if "n_chars" in docs.columns:
        cut = cut.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.char_length("text")).cast(docs.schema["n_chars"].dataType))
    return cut.select(*docs.columns)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    rows = docs.withColumn("_doc", F.struct(*docs.columns))  # carried through, since ids may be null or repeated
    taken = mixing.mix(rows, _scratch(spark, "mixture"), ["_doc"]).where("taken > 0")
    return taken.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.expr("cast(taken div size AS int)")))).select("_doc.*")


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from tdroute import _tokenizer_assets

    _scratch(spark, "tokens")
    return byte_bpe.encode_checked(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))


STAGES = [
    ("quality_rules", quality),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("mixture", mixture),
    ("token_ids", token_ids),
]

#: SQL expresses neither the near-duplicate stage nor byte-pair merges; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    written = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = written.keep(stage(spark, docs, sf_dir), f"{k}-{name}")
        if k:
            written.drop(f"{k - 1}-{STAGES[k - 1][0]}")
    return docs
