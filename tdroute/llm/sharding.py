"""Sharding on a consistent-hash ring with virtual nodes and bounded loads (native).

A document's place on the ring comes from its text, so equal texts share a place. The ring's slots belong to virtual nodes
of the shards. No shard may hold more than ``cap`` = (1 + slack) * total / shards bytes: what does not fit into the owner
continues clockwise to the next shard with room. That walk is decided for cells, i.e. pieces of a slot of bounded row count
(their number is bounded by a parameter, whatever the input), with a cell cut where a shard becomes full; each document then
looks up the piece that holds its running offset in its cell. A document belongs to the piece in which it starts, so a shard
exceeds ``cap`` by less than one document per cut, and rows outside the cut cells stay with their owner.

Nulls: a null text has 1 byte (0 and the 1 of every row) and the checksum of the empty text. Rows of one id and text, null
ids included, are dealt over the cells of their slot one by one, by numbers that are written down before they are used; all
other rows find their cell by id and text, so reruns agree on them. A very long text is one row: it is placed where it
starts, and may exceed a cap on its own. Columns but doc_id and text are not read. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Scratch, broadcast_if_small, text_or_empty

SHARDS, VIRTUAL_NODES, SLOTS, MAX_CELLS, MIN_CELL_ROWS, SLACK = 8, 64, 1024, 65_536, 64, 0.005


def ring(spark, shards: int = SHARDS, virtual_nodes: int = VIRTUAL_NODES, slots: int = SLOTS) -> DataFrame:
    """slot -> choices: the shards in the order in which a walk from the slot clockwise meets them. slots rows."""
    nodes = spark.range(shards * virtual_nodes).select(
        (F.col("id") % shards).cast("int").alias("shard"),
        F.pmod(F.xxhash64(F.lit("node"), "id"), F.lit(slots)).cast("int").alias("at"),
    )
    met = (
        spark.range(slots).select(F.col("id").cast("int").alias("slot")).crossJoin(F.broadcast(nodes.groupBy("shard", "at").agg(F.count("*"))))
        .groupBy("slot", "shard").agg(F.min(F.pmod(F.col("at") - F.col("slot"), F.lit(slots))).alias("steps"))
    )  # slots x nodes: constants of the ring
    return met.groupBy("slot").agg(
        F.transform(F.array_sort(F.collect_list(F.struct("steps", "shard"))), lambda x: x["shard"]).alias("choices")
    )


def placed(docs: DataFrame, slots: int = SLOTS) -> DataFrame:
    """doc_id, size, text_crc32, slot, tie, row (a number): all that the placement needs of a document."""
    t = text_or_empty()
    return docs.select(
        "doc_id",
        (F.octet_length(t) + 1).cast("long").alias("size"),
        F.crc32(t.cast("binary")).alias("text_crc32"),
        F.pmod(F.xxhash64(F.lit("key"), t), F.lit(slots)).cast("int").alias("slot"),
        F.xxhash64(F.col("doc_id"), t).alias("tie"),
        F.monotonically_increasing_id().alias("row"),
    )


def pieces(cells: DataFrame, choices: DataFrame, shards: int, slack: float, scratch: Scratch) -> DataFrame:
    """cells (slot, cell, load) -> (slot, cell, lo, hi, shard): which bytes of a cell go to which shard.

    Round r offers to each shard what its r-th suitors have left, in ring order; a shard takes a prefix up to its room.
    After as many rounds as shards everything is placed, since the caps add up to more than all loads.
    """
    cap = F.broadcast(cells.agg(F.ceil(F.sum("load") * (1 + slack) / shards).alias("cap")))  # one row
    waiting = cells.join(F.broadcast(choices), "slot").join(cap, F.lit(True)).withColumn("lo", F.lit(0).cast("long"))
    used = cells.sparkSession.range(shards).select(F.col("id").cast("int").alias("shard"), F.lit(0).cast("long").alias("used"))
    out = None
    for r in range(shards):
        offered = waiting.withColumn("shard", F.get("choices", F.lit(r))).join(F.broadcast(used), "shard")  # shards rows
        before = Window.partitionBy("shard").orderBy("slot", "cell").rowsBetween(Window.unboundedPreceding, -1)
        need = F.col("load") - F.col("lo")
        offered = offered.withColumn("ahead", F.coalesce(F.sum(need).over(before), F.lit(0)) + F.col("used"))
        offered = offered.withColumn("take", F.greatest(F.lit(0), F.least(need, F.col("cap") - F.col("ahead"))))
        offered = scratch.keep(offered, f"round-{r}")
        got = offered.where("take > 0").selectExpr("slot", "cell", "lo", "lo + take AS hi", "shard")
        out = got if out is None else out.unionByName(got)
        used = used.join(offered.groupBy("shard").agg(F.sum("take").alias("t")), "shard", "left").selectExpr(
            "shard", "used + coalesce(t, 0) AS used"
        )
        used = scratch.keep(used, f"used-{r}")
        waiting = offered.withColumn("lo", F.col("lo") + F.col("take")).where("lo < load").drop("shard", "used", "ahead", "take")
        if waiting.isEmpty():
            break
    return out


def shard(docs: DataFrame, scratch: Scratch, shards: int = SHARDS, slack: float = SLACK, virtual_nodes: int = VIRTUAL_NODES,
          slots: int = SLOTS, max_cells: int = MAX_CELLS, min_cell_rows: int = MIN_CELL_ROWS) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot (the number in the shard), grown_shard."""
    rows = scratch.keep(placed(docs, slots), "placed")
    again = scratch.keep(rows.groupBy("tie").agg(F.count("*").alias("n")).where("n > 1").select("tie", F.lit(True).alias("repeated")), "repeated")
    rows = rows.join(broadcast_if_small(again), "tie", "left").withColumn("row", F.when(F.col("repeated"), F.col("row")).otherwise(0)).drop("repeated")
    per = rows.groupBy("slot").agg(F.count("*").alias("rows"))
    target = F.greatest(F.lit(min_cell_rows), F.ceil(F.sum("rows").over(Window.partitionBy()) / max_cells))
    per = per.select("slot", F.ceil(F.col("rows") / target).cast("int").alias("n_cells"))  # slots rows
    rows = rows.join(F.broadcast(per), "slot").withColumn("cell", F.pmod(F.xxhash64("tie", "row"), F.col("n_cells")).cast("int"))
    cells = scratch.keep(rows.groupBy("slot", "cell").agg(F.sum("size").alias("load")), "cells")
    cut = scratch.keep(pieces(cells, ring(docs.sparkSession, shards, virtual_nodes, slots), shards, slack, scratch), "pieces")
    order = Window.partitionBy("slot", "cell").orderBy("tie", "doc_id", "row")
    offset = F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    rank = F.row_number().over(order)
    # at most max_cells + slots cells and shards cuts per shard, so the pieces are few
    rows = rows.withColumn("offset", offset).withColumn("rank", rank)
    rows = rows.join(F.broadcast(cut), ["slot", "cell"]).where("offset >= lo AND offset < hi")
    within = Window.partitionBy("slot", "cell", "shard", "lo").orderBy("rank")
    rows = scratch.keep(
        rows.select("doc_id", "size", "text_crc32", "shard", "slot", "cell", "lo", F.row_number().over(within).alias("nth")), "rows"
    )
    counts = rows.groupBy("shard", "slot", "cell", "lo").agg(F.count("*").alias("n"))
    first = F.coalesce(F.sum("n").over(Window.partitionBy("shard").orderBy("slot", "cell", "lo").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    counts = counts.select("slot", "cell", "lo", first.alias("first"))
    return rows.join(F.broadcast(scratch.keep(counts, "counts")), ["slot", "cell", "lo"]).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard",
        (F.col("first") + F.col("nth") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
