"""Near-duplicate vectors through NN-descent: a neighbour graph is refined by joining neighbours of neighbours.

Equal vectors of a label form one class. A first graph links neighbours in the order of a random projection within buckets
of random hyperplanes. Then, round by round, the vectors in each other's lists (both directions, ``k`` each) are compared
around every vector, and lists keep their ``k`` best; only pairs with an entry of the last round count. A link stays in the
components once it is seen, whether or not a list has room for it, and a list that holds links only keeps the ``k`` best of
other components as well, so that groups of near copies still find each other. After each round the recall of links is
audited for a sample of vectors against all rows, which grows until it has seen SEEN links, up to MOST_AUDITED vectors;
refinement ends once the audit holds. Where it does not hold by ``rounds``, tables are added to the graph, and at MOST_TABLES
all vectors of a label are compared block by block, which is quadratic but exact.

Links are the pairs at or above the threshold. A list in which every entry is above it is saturated: its vector can have
more links than it holds. Such lists are enlarged to all members of the vector's component in the graph of links, compared
in blocks, which counts the links of every vector without writing the pairs down.

Vectors that are null, empty, zero, or hold null or non-finite components link with nothing, nor do those with a null label
or id; vectors of different lengths do not meet. Repeated rows are vectors of their own that link with each other. An empty
table gives an empty result. Only vec_id, embedding and label are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Scratch
from .components import components

K, TABLES, REACH, LEAF, ROUNDS, AUDITED, RECALL, BLOCK = 12, 8, 6, 16, 6, 200, 0.995, 1024
#: links that an audit has to see, vectors that it may ask for, tables of a graph before all pairs are compared, rows of their blocks
SEEN, MOST_AUDITED, MOST_TABLES, ALL_BLOCK = 100, 5000, 32, 2048


def _matrix(column) -> np.ndarray:
    """Unit rows in double precision from a list column whose rows have equal lengths."""
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    x = flat.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(flat), -1)
    return x / np.sqrt((x * x).sum(1))[:, None]


def _by_length(column):
    """(lo, hi) -> unit rows of rows lo to hi - 1, which are of one length; other rows may have others."""
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    offsets = np.concatenate([[0], np.cumsum(flat.value_lengths().to_numpy())])
    values = flat.flatten().to_numpy(zero_copy_only=False).astype(np.float64)

    def rows(lo: int, hi: int) -> np.ndarray:
        x = values[offsets[lo] : offsets[hi]].reshape(hi - lo, -1)
        return x / np.sqrt((x * x).sum(1))[:, None]

    return rows


def vectors(table: DataFrame) -> DataFrame:
    """vec_id, embedding, label, dim of the rows that can link."""
    e = F.col("embedding")
    fine = F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    some = F.exists(e, lambda x: x != 0)
    return table.where(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & e.isNotNull() & fine & some).select(
        F.col("vec_id").cast("long").alias("vec_id"), "embedding", "label", F.size(e).alias("dim")
    )


def _planes(dim: int, table: int, bits: int) -> np.ndarray:
    return np.random.default_rng([dim, table]).standard_normal((dim, bits + 1))


def first_graph(classes: DataFrame, tables: int = TABLES, reach: int = REACH, leaf: int = LEAF, start: int = 0) -> DataFrame:
    """u, v, sim: for each table from number start on, the ``reach`` next in the order of a projection within a bucket."""
    sizes = classes.groupBy("label", "dim").agg(F.count("*").alias("c"))
    sized = classes.join(F.broadcast(sizes) if sizes.limit(10_001).count() <= 10_000 else sizes, ["label", "dim"])
    sized = sized.select("id", "label", "dim", F.greatest(F.lit(0), F.ceil(F.log2(F.col("c") / leaf))).cast("int").alias("bits"), "embedding")

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            dims, bits = b.column("dim").to_numpy(), b.column("bits").to_numpy()
            for d, w in {*zip(dims.tolist(), bits.tolist())}:
                part = b.filter(pa.array((dims == d) & (bits == w)))
                x = _matrix(part.column("embedding"))
                for t in range(start, start + tables):
                    y = x @ _planes(d, t, 62)[:, [*range(w), 62]]
                    code = ((y[:, :w] > 0) @ (1 << np.arange(w, dtype=np.int64))).astype(np.int64)
                    n = part.num_rows
                    yield pa.RecordBatch.from_arrays(
                        [part.column("id"), part.column("label").cast(pa.string()), pa.array(np.full(n, d, np.int32)), pa.array(np.full(n, t, np.int32)), pa.array(code), pa.array(y[:, w]), part.column("embedding")],
                        ["id", "label", "dim", "t", "code", "at", "embedding"],
                    )

    kind = classes.schema["embedding"].dataType.simpleString()
    dealt = sized.mapInArrow(hashed, f"id long, label string, dim int, t int, code long, at double, embedding {kind}")
    key = ["label", "dim", "t", "code"]

    def linked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tail = None  # the last rows of the batch before, so that neighbours over its border meet
        for b in batches:
            if not b.num_rows:
                continue
            t = pa.Table.from_batches([b]) if tail is None else pa.concat_tables([tail, pa.Table.from_batches([b])])
            old = 0 if tail is None else tail.num_rows
            tail = t.slice(max(0, t.num_rows - reach))
            ids = t.column("id").to_numpy()
            group = np.unique([str(r) for r in zip(*(t.column(c).to_pylist() for c in key))], return_inverse=True)[1]
            dims = t.column("dim").to_numpy()
            out: list[list[np.ndarray]] = [[], [], []]
            for d in np.unique(dims):
                at = np.flatnonzero(dims == d)
                x = _matrix(t.column("embedding").take(pa.array(at)))
                for step in range(1, reach + 1):
                    i, j = np.arange(len(at) - step), np.arange(step, len(at))
                    ok = (group[at[i]] == group[at[j]]) & (at[j] >= old)
                    i, j = i[ok], j[ok]
                    sim = (x[i] * x[j]).sum(1)
                    for c, v in zip(out, (ids[at[i]], ids[at[j]], sim)):
                        c.append(v)
            if out[0]:
                u, v, s = (np.concatenate(c) for c in out)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([u, v])), pa.array(np.concatenate([v, u])), pa.array(np.concatenate([s, s]))], ["u", "v", "sim"])

    parts = max(1, int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return dealt.repartition(parts, *key).sortWithinPartitions(*key, "at", "id").mapInArrow(linked, "u long, v long, sim double")


def best(graph: DataFrame, labels: DataFrame, k: int, threshold: float) -> DataFrame:
    """The k best of each list and, where all of them are links, the k best of other components too; fresh tells entries that came in last.

    r is the rank in the list, rf that among the entries of other components (null for the vector's own).
    """
    once = graph.groupBy("u", "v").agg(F.max("sim").alias("sim"), F.min("fresh").alias("fresh"))
    of = lambda x: labels.select(F.col("id").alias(x), F.col("component").alias(f"c_{x}"))
    told = once.join(of("u"), "u", "left").join(of("v"), "v", "left").withColumn("foreign", F.coalesce("c_u", "u") != F.coalesce("c_v", "v"))
    order = Window.partitionBy("u").orderBy(F.desc("sim"), "v").rowsBetween(Window.unboundedPreceding, 0)
    ranked = told.withColumn("r", F.count("*").over(order)).withColumn("rf", F.when(F.col("foreign"), F.count_if("foreign").over(order)))
    ranked = ranked.withColumn("kth", F.max(F.when(F.col("r") == k, F.col("sim"))).over(Window.partitionBy("u")))
    return ranked.where((F.col("r") <= k) | ((F.col("rf") <= k) & (F.col("kth") >= threshold))).select("u", "v", "sim", "fresh", "r", "rf")


def refine(graph: DataFrame, classes: DataFrame, labels: DataFrame, k: int, threshold: float) -> DataFrame:
    """Proposals (u, v, sim) from comparing, around every vector, the members of its two lists: all links between components, and what is better than a list's worst."""
    back = graph.withColumn("r", F.row_number().over(Window.partitionBy("v").orderBy(F.desc("sim"), "u"))).where(F.col("r") <= k)
    around = graph.select("u", "v", "fresh").unionByName(back.select(F.col("v").alias("u"), F.col("u").alias("v"), "fresh"))
    around = around.groupBy("u", "v").agg(F.max("fresh").alias("fresh"))
    at_k = lambda r: F.coalesce(F.max(F.when(F.col(r) == k, F.col("sim"))), F.lit(-2.0))
    worst = graph.groupBy("u").agg(at_k("r").alias("worst"), at_k("rf").alias("far"))
    worst = worst.withColumn("far", F.when(F.col("worst") >= threshold, F.col("far")).otherwise(F.col("worst")))
    member = classes.join(worst.withColumnRenamed("u", "id"), "id", "left").join(labels, "id", "left").select(
        F.col("id").alias("v"), "embedding", F.coalesce("worst", F.lit(-2.0)).alias("worst"), F.coalesce("far", F.lit(-2.0)).alias("far"),
        F.coalesce("component", "id").alias("component"),
    )
    met = around.join(member, "v")

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in batches:
            t = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            u = t.column("u").to_numpy()
            if not len(u):
                continue
            cut = np.flatnonzero(np.diff(u)) + 1
            last = cut[-1] if len(cut) else 0
            yield from _around(t.slice(0, last), threshold)
            held = t.slice(last)  # 3 k rows at most are of one vector
        if held is not None:
            yield from _around(held, threshold)

    parts = max(1, int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return met.repartition(parts, "u").sortWithinPartitions("u", "v").mapInArrow(compare, "u long, v long, sim double")


def _around(t: pa.Table, threshold: float) -> Iterator[pa.RecordBatch]:
    if not t.num_rows:
        return
    u, v, fresh, worst, far, of = (t.column(c).to_numpy() for c in ("u", "v", "fresh", "worst", "far", "component"))
    unit = _by_length(t.column("embedding"))
    out: list[list[np.ndarray]] = [[], [], []]
    for lo, hi in zip(*(lambda c: (np.concatenate([[0], c]), np.concatenate([c, [len(u)]])))(np.flatnonzero(np.diff(u)) + 1)):
        x = unit(lo, hi)
        s = x @ x.T
        other = of[lo:hi, None] != of[None, lo:hi]
        wanted = (s > np.where(other, far[lo:hi, None], worst[lo:hi, None])) | (other & (s >= threshold))
        i, j = np.nonzero(((fresh[lo:hi, None] > 0) | (fresh[None, lo:hi] > 0)) & wanted)
        ok = i != j
        for c, z in zip(out, (v[lo:hi][i[ok]], v[lo:hi][j[ok]], s[i[ok], j[ok]])):
            c.append(z)
    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], ["u", "v", "sim"])


def audit(classes: DataFrame, labels: DataFrame, threshold: float, audited: int) -> tuple[int, int]:
    """The number of true links of ``audited`` vectors (by order of a hash), and of those whose ends are in one component."""
    q = classes.orderBy(F.xxhash64("id"), "id").limit(audited).select("id", "label", "embedding").toPandas()
    asked = classes.sparkSession.sparkContext.broadcast([(r.id, r.label, np.asarray(r.embedding, np.float64)) for r in q.itertuples()])

    def against(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[list[np.ndarray]] = [[], []]
            dims, labels_here, ids = b.column("dim").to_numpy(), b.column("label").to_pylist(), b.column("id").to_numpy()
            for d in np.unique(dims):
                at = np.flatnonzero(dims == d)
                x, here = _matrix(b.column("embedding").take(pa.array(at))), np.array([labels_here[k] for k in at])
                for i, label, e in asked.value:
                    if len(e) == d:
                        hit = at[(here == label) & (x @ (e / np.sqrt((e * e).sum())) >= threshold) & (ids[at] != i)]
                        out[0].append(np.full(len(hit), i))
                        out[1].append(ids[hit])
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(np.int64)) for c in out], ["a", "b"])

    true = classes.select("id", "label", "dim", "embedding").mapInArrow(against, "a long, b long")
    one = lambda x: labels.select(F.col("id").alias(x), F.col("component").alias(f"c_{x}"))
    told = true.join(one("a"), "a", "left").join(one("b"), "b", "left")
    row = told.agg(F.count("*").alias("n"), F.count_if(F.col("c_a") == F.col("c_b")).alias("found")).first()
    return row["n"], row["found"]


def all_links(classes: DataFrame, labels: DataFrame, threshold: float, block: int = ALL_BLOCK) -> DataFrame:
    """a, b: links that join all components which any link joins, from comparing all vectors of a label block by block."""
    member = classes.join(labels, "id", "left").select("label", "dim", "id", F.coalesce("component", "id").alias("component"), "embedding")
    sizes = member.groupBy("label", "dim").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    member = member.join(sizes, ["label", "dim"]).withColumn("mine", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    rows = member.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    # a pair of blocks x <= y is met once
    rows = rows.select(
        F.xxhash64("label", "dim").alias("key"), F.col("label").cast("string").alias("label"), "dim",
        F.least("mine", "other").alias("x"), F.greatest("mine", "other").alias("y"), "id", "component", "embedding",
    )

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in batches:
            t = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            if not t.num_rows:
                continue
            change = [np.diff(t.column(c).to_numpy()) != 0 for c in ("key", "dim", "x", "y")]
            bounds = [0, *(np.flatnonzero(np.any(change, axis=0)) + 1).tolist()]
            for lo, hi in zip(bounds, bounds[1:]):
                yield _joining(t.slice(lo, hi - lo), threshold)
            held = t.slice(bounds[-1])  # about two blocks
        if held is not None:
            yield _joining(held, threshold)

    parts = max(1, int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return rows.repartition(parts, "key", "x", "y").sortWithinPartitions("key", "dim", "x", "y").mapInArrow(joined, "a long, b long")


def _joining(t: pa.Table, threshold: float) -> pa.RecordBatch:
    """Links between different components and labels equal, at most one fewer than there are components."""
    of, x, label = t.column("component").to_numpy(), _matrix(t.column("embedding")), np.array(t.column("label").to_pylist())
    root: dict[int, int] = {}

    def find(c: int) -> int:
        while root.setdefault(c, c) != c:
            root[c] = c = root[root[c]]
        return c

    out: list[list[int]] = [[], []]
    for lo in range(0, len(of), 512):
        i, j = np.nonzero((x[lo : lo + 512] @ x.T >= threshold) & (of[lo : lo + 512, None] != of[None, :]) & (label[lo : lo + 512, None] == label[None, :]))
        if len(i):
            for a, b in np.unique(np.stack([of[lo + i], of[j]], 1), axis=0).tolist():
                if find(a) != find(b):
                    root[find(a)] = find(b)
                    out[0].append(a)
                    out[1].append(b)
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], ["a", "b"])


def count_links(classes: DataFrame, labels: DataFrame, threshold: float, block: int = BLOCK) -> DataFrame:
    """id, links: within a component, each block of vectors meets each other block once; copies count as often as they occur."""
    member = classes.join(labels, "id").select("component", "id", "n", "embedding")
    sizes = member.groupBy("component").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    member = member.join(sizes, "component").withColumn("mine", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    rows = member.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select(
        "component", F.least("mine", "other").alias("x"), F.greatest("mine", "other").alias("y"), "mine", "id", "n", "embedding"
    )

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in batches:
            t = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            if not t.num_rows:
                continue
            key = [t.column(c).to_numpy() for c in ("component", "x", "y")]
            cut = np.flatnonzero(np.any([np.diff(c) != 0 for c in key], axis=0)) + 1
            bounds = [0, *cut.tolist()]
            for lo, hi in zip(bounds, bounds[1:]):
                yield _counted(t.slice(lo, hi - lo), threshold)
            held = t.slice(bounds[-1])  # about two blocks
        if held is not None:
            yield _counted(held, threshold)

    parts = max(1, int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    counts = rows.repartition(parts, "component", "x", "y").sortWithinPartitions("component", "x", "y").mapInArrow(count, "id long, links long")
    return counts.groupBy("id").agg(F.sum("links").alias("links"))


def _counted(t: pa.Table, threshold: float) -> pa.RecordBatch:
    """id, links of the vectors of one block with each other, or of two blocks with the other one."""
    ids, n, x = t.column("id").to_numpy(), t.column("n").to_numpy(), _matrix(t.column("embedding"))
    mine, single = t.column("mine").to_numpy(), t.column("x")[0].as_py() == t.column("y")[0].as_py()
    links = np.zeros(len(ids), np.int64)
    for lo in range(0, len(ids), 512):
        near = (x[lo : lo + 512] @ x.T >= threshold) & (ids[lo : lo + 512, None] != ids[None, :])
        if not single:
            near &= mine[lo : lo + 512, None] != mine[None, :]
        links[lo : lo + 512] = (near * n[None, :]).sum(1)
    return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(links)], ["id", "links"])


def near_duplicates(table: DataFrame, scratch: Scratch, threshold: float = 0.93, k: int = K, rounds: int = ROUNDS,
                    recall: float = RECALL, audited: int = AUDITED) -> DataFrame:
    """vec_id, n_links, component_id, kept, one row per row of table."""
    good = vectors(table)
    classes = good.groupBy("label", "dim", "embedding").agg(F.min("vec_id").alias("id"), F.count("*").alias("n"))
    classes = scratch.keep(classes, "classes")
    labels = good.sparkSession.createDataFrame([], "id long, component long")
    graph, r, tables, total = None, 0, TABLES, classes.count()
    proposed = scratch.keep(first_graph(classes).withColumn("fresh", F.lit(1)), "proposed-0")
    while True:
        r += 1
        # a link stays once it is seen, whether or not a list has room for it
        links = proposed.where(F.col("sim") >= threshold).select(F.col("u").alias("a"), F.col("v").alias("b"))
        links = links.unionByName(labels.select(F.col("id").alias("a"), F.col("component").alias("b")))
        labels = scratch.keep(components(links, scratch, f"cc-{r}"), f"labels-{r}")
        seen, found = audit(classes, labels, threshold, audited)
        while seen < SEEN and audited < min(total, MOST_AUDITED):  # too few links say nothing
            audited = min(8 * audited, MOST_AUDITED)
            seen, found = audit(classes, labels, threshold, audited)
        holds = found >= recall * seen and (seen >= SEEN or audited >= total)
        if holds and r > 2:
            break
        after = proposed if graph is None else graph.withColumn("fresh", F.lit(0)).drop("r", "rf").unionByName(proposed)
        graph = scratch.keep(best(after, labels, k, threshold), f"graph-{r}")
        still = graph.where("fresh = 1").isEmpty()
        if holds and (still or r >= rounds):
            break
        if not still and r < rounds:
            after = refine(graph, classes, labels, k, threshold)
        elif tables < MOST_TABLES:
            after, tables = first_graph(classes, tables, start=tables), 2 * tables
            rounds = max(rounds, r + 2)  # one refinement of what they bring
        else:
            links = all_links(classes, labels, threshold).unionByName(labels.select(F.col("id").alias("a"), F.col("component").alias("b")))
            labels = scratch.keep(components(links, scratch, "cc-all"), "labels-all")
            break
        proposed = scratch.keep(after.withColumn("fresh", F.lit(1)), f"proposed-{r}")
        scratch.drop(f"proposed-{r - 1}")
    counts = count_links(classes, labels, threshold)
    told = classes.join(labels, "id", "left").join(counts, "id", "left")
    told = told.select("id", "label", "dim", "embedding", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "id").alias("component_id"))
    linked = good.join(told, ["label", "dim", "embedding"]).select("vec_id", "n_links", "component_id")
    rest = table.join(vectors(table).select("vec_id").distinct(), "vec_id", "left_anti").select(
        F.col("vec_id").cast("long").alias("vec_id"), F.lit(0).cast("long").alias("n_links"), F.col("vec_id").cast("long").alias("component_id")
    )
    return linked.unionByName(rest).select("vec_id", "n_links", "component_id", (F.col("vec_id") == F.col("component_id")).alias("kept"))
