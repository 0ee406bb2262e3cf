"""MinHash near-duplicates through a multi-index join of signatures.

A document's set holds its distinct shingles of ``words`` words (lower-cased A-Z; a shorter text is one shingle). Its
signature has CHUNKS x CHUNK symbols of 16 bits, each the tail of one minimum. Two signatures that differ in fewer than
CHUNKS * (ERRORS + 1) symbols have, by the pigeonhole principle, a chunk with ERRORS differences or fewer; so every chunk is
entered once for each choice of ERRORS symbols left out, and equal entries meet. At a similarity of 0.8 a pair is over that
threshold with a probability of about 2e-4. Links are confirmed on whole sets.

Equal sets are one class from the start; of an entry's classes each is compared with the least one first, if their signatures
are alike; and classes already in one component need no further link. What is left are entries with classes of several
components. Their classes outside the entry's largest component meet the entry's others block by block, with their sets cut
to 32 bits a shingle: what two of these have in common is never less than what the sets have, so no link is lost there, and
of the links found in a block only those that join components leave it. They are confirmed on whole sets too; the entries of
one that fails are looked at again, without leaving out any. Sets of more than LONG shingles go as sketches, which tell the
pairs worth a comparison. A pair is looked at in the first entry that it shares only. No pair is dropped for the number of
its partners.

Nulls: a null text has an empty set, which links with nothing (as have texts without words). Rows with a null doc_id link with
nothing; they come back with the size of their set, no component, and kept. Repeated rows are copies of each other. Rows of
one doc_id with different texts are one document: each tells the size of its own set, and the links of all of them are the
document's. Sets of very long texts are hashed whole, signatures in slices of a bounded number of shingles. An empty table gives an empty result.
Only doc_id and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, broadcast_if_small, sliced
from .components import components

CHUNKS, CHUNK, ERRORS = 12, 5, 1
SYMBOLS = CHUNKS * CHUNK
#: a pair with more differing symbols is not compared at first, but with the leftover ones
MOST_DIFFERENCES = 28
#: shingles of the largest set that goes to the blocks whole
LONG = 4096
#: minima in a sketch of a longer one, of a byte each, and the standard deviations allowed below the expected agreement
SKETCH, DEVIATIONS = 1152, 6.0
#: classes of one entry that meet in one task
BLOCK = 512
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
_rng = np.random.default_rng(20240229)
_MULTIPLY = _rng.integers(1, 2**63, SYMBOLS + SKETCH, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ADD = _rng.integers(0, 2**63, SYMBOLS + SKETCH, dtype=np.uint64)
_PLACE = _rng.integers(1, 2**63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_MIX = np.uint64(0x9E3779B97F4A7C15)


#: word hashes that a worker remembers; documents that it unpacks at a time
REMEMBERED, UNPACKED = 200_000, 500


class _Words(dict):
    """Word -> 64-bit hash; forgets all beyond REMEMBERED words."""

    def __missing__(self, w: bytes) -> int:
        import xxhash

        if len(self) > REMEMBERED:
            self.clear()
        self[w] = h = xxhash.xxh64_intdigest(w)
        return h


_words = _Words()


def shingles(text: str | None, words: int) -> np.ndarray:
    """The sorted distinct shingle hashes of a text."""
    tokens = (text or "").encode().translate(_LOWER).split()
    if not tokens:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(_words.__getitem__, tokens), np.uint64, len(tokens))
    k = min(words, len(h))
    s = np.full(len(h) - k + 1, np.uint64(k))
    for j in range(k):
        s = s * _MIX + h[j : j + len(s)] * _PLACE[j]
        s ^= s >> np.uint64(29)
    return np.unique(s)


def signatures(sets: list[np.ndarray], functions: range = range(SYMBOLS)) -> np.ndarray:
    """One row of symbols for each non-empty set, one symbol for each of the hash functions."""
    out = np.empty((len(sets), len(functions)), np.uint16)
    at, step = 0, 0
    while at < len(sets):
        to, total = at, 0
        while to < len(sets) and (to == at or total + len(sets[to]) <= 500_000):
            total += len(sets[to])
            to += 1
        flat = np.concatenate(sets[at:to])
        starts = np.cumsum([0, *map(len, sets[at : to - 1])])
        for column, k in enumerate(functions):
            least = np.minimum.reduceat(flat * _MULTIPLY[k] + _ADD[k], starts)
            out[at:to, column] = (least * _MIX) >> np.uint64(48)
        at = to
    return out


def sign(docs: DataFrame, words: int) -> DataFrame:
    """doc_id, n, h1, h2 (hash of the set), sig (binary)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for b in sliced(batches, UNPACKED):
            ids = b.column("doc_id")
            sets = [shingles(t, words) for t in b.column("text").to_pylist()]
            full = [k for k, s in enumerate(sets) if len(s)]
            sigs: list[bytes | None] = [None] * len(sets)
            for k, row in zip(full, signatures([sets[k] for k in full])):
                sigs[k] = row.tobytes()
            whole = [xxhash.xxh3_128_digest(s.tobytes()) for s in sets]
            h = np.frombuffer(b"".join(whole), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays(
                [ids, pa.array([len(s) for s in sets], pa.int64()), pa.array(h[:, 0]), pa.array(h[:, 1]), pa.array(sigs, pa.binary())],
                ["doc_id", "n", "h1", "h2", "sig"],
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(
        run, "doc_id long, n long, h1 long, h2 long, sig binary"
    )


def entries(classes: DataFrame) -> DataFrame:
    """key, slot, id: each class under each chunk with ERRORS = 1 of its symbols left out; slot tells which."""
    left = [(c, d, [c * CHUNK + j for j in range(CHUNK) if j != d]) for c in range(CHUNKS) for d in range(CHUNK)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            ids = b.column("id").to_numpy()
            sig = np.frombuffer(b"".join(b.column("sig").to_pylist()), np.uint16).reshape(len(ids), SYMBOLS).astype(np.uint64)
            for c, d, cols in left:
                key = np.full(len(ids), np.uint64(c * CHUNK + d))
                for j in cols:
                    key = (key ^ sig[:, j]) * _MIX
                    key ^= key >> np.uint64(31)
                slot = np.full(len(ids), c * CHUNK + d, np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(slot), pa.array(ids)], ["key", "slot", "id"])

    return classes.select("id", "sig").mapInArrow(run, "key long, slot int, id long")


def near(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """Of pairs (a, b), those whose sizes and signatures admit a link: a, b, differ."""
    one = lambda x: classes.select(F.col("id").alias(x), F.col("n").alias(f"n_{x}"), F.col("sig").alias(f"sig_{x}"))
    sized = pairs.join(one("a"), "a").join(one("b"), "b")
    sized = sized.where(f"100 * least(n_a, n_b) >= {percent} * greatest(n_a, n_b)").select("a", "b", "sig_a", "sig_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in batches:
            if not t.num_rows:
                continue
            x, y = (np.frombuffer(b"".join(t.column(c).to_pylist()), np.uint16).reshape(-1, SYMBOLS) for c in ("sig_a", "sig_b"))
            differ = (x != y).sum(1)
            ok = pa.array(differ <= MOST_DIFFERENCES)
            kept = pa.RecordBatch.from_arrays([t.column("a"), t.column("b"), pa.array(differ.astype(np.int32))], ["a", "b", "differ"])
            yield kept.filter(ok)

    return sized.mapInArrow(run, "a long, b long, differ int")


class Linker:
    """Confirms links on whole sets, a few pairs of each class at a time, and keeps the components up to date."""

    def __init__(self, docs: DataFrame, words: int, percent: int, scratch: Scratch):
        self.docs, self.words, self.percent, self.scratch = docs, words, percent, scratch
        self.links, self.labels, self.step = None, None, 0

    def sets(self, ids: DataFrame, name: str) -> DataFrame:
        """id, shingles of the wanted classes, from their least documents' texts."""
        words = self.words

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in sliced(batches, UNPACKED):
                found = [shingles(t, words).view(np.int64) for t in b.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([b.column("id"), pa.array(found, pa.list_(pa.int64()))], ["id", "s"])

        texts = self.docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(broadcast_if_small(ids, 500_000), "id")
        return self.scratch.keep(texts.mapInArrow(run, "id long, s array<long>"), name)

    def carried(self, ids: DataFrame) -> DataFrame:
        """id, s (the set, 32 bits a shingle; null for long ones), sketch (null for short ones) of the wanted classes.

        Sets of a size that a link to a long one allows have both.
        """
        words, percent = self.words, self.percent

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in sliced(batches, UNPACKED):
                sets = [shingles(t, words) for t in b.column("text").to_pylist()]
                short = [(s >> np.uint64(32)).astype(np.uint32).tobytes() if len(s) <= LONG else None for s in sets]
                long = [k for k, s in enumerate(sets) if 100 * len(s) >= percent * LONG]
                sketch: list[bytes | None] = [None] * len(sets)
                if long:
                    found = signatures([sets[k] for k in long], range(SYMBOLS, SYMBOLS + SKETCH)).astype(np.uint8)
                    for k, row in zip(long, found):
                        sketch[k] = row.tobytes()
                yield pa.RecordBatch.from_arrays([b.column("id"), pa.array(short, pa.binary()), pa.array(sketch, pa.binary())], ["id", "s", "sketch"])

        texts = self.docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(broadcast_if_small(ids, 500_000), "id")
        return texts.mapInArrow(run, "id long, s binary, sketch binary").dropDuplicates(["id"])

    def across(self, pairs: DataFrame) -> DataFrame:
        """The pairs whose ends are not yet in one component."""
        if self.labels is None:
            return pairs
        one = lambda x: self.labels.select(F.col("id").alias(x), F.col("component").alias(f"c_{x}"))
        told = pairs.join(one("a"), "a", "left").join(one("b"), "b", "left")
        return told.where("coalesce(c_a, a) <> coalesce(c_b, b)").select(*pairs.columns)

    def confirm(self, pairs: DataFrame, at_once: bool = False) -> DataFrame | None:
        """Decides all pairs (a, b, differ): first the most alike partner of each class, then what is still across.

        at_once: all in one go, for pairs that are across. Returns the links found last.
        """
        k = self.step = self.step + 1
        pairs = self.scratch.keep(pairs, f"pairs-{k}")
        sure = None
        if pairs.isEmpty():
            return sure
        ends = [pairs.select(F.col(x).alias("id")).distinct() for x in ("a", "b")]
        ids = self.scratch.keep(ends[0].unionByName(ends[1]).distinct(), f"ids-{k}")
        sets = self.sets(ids, f"sets-{k}")
        turns = 1 if at_once else 3
        for turn in range(turns):
            todo = self.scratch.keep(self.across(pairs), f"todo-{k}-{turn}") if turn else pairs
            if turn == turns - 1:
                chosen = todo.select("a", "b")
            else:
                best = todo.groupBy("b").agg(F.min_by("a", F.struct("differ", "a")).alias("a"))
                chosen = self.scratch.keep(best.select("a", "b"), f"chosen-{k}-{turn}")
            if chosen.isEmpty():
                break
            one = lambda x: sets.select(F.col("id").alias(x), F.col("s").alias(f"s_{x}"))
            both = chosen.join(one("a"), "a").join(one("b"), "b")
            common = F.size(F.array_intersect("s_a", "s_b"))
            sure = both.select("a", "b", common.alias("i"), (F.size("s_a") + F.size("s_b") - common).alias("u"))
            sure = self.scratch.keep(sure.where(f"100 * i >= {self.percent} * u").select("a", "b"), f"sure-{k}-{turn}")
            if turn < turns - 1:
                pairs = self.scratch.keep(todo.join(chosen, ["a", "b"], "left_anti"), f"rest-{k}-{turn}")
            edges = sure
            if self.labels is not None:
                edges = edges.unionByName(self.labels.select(F.col("id").alias("a"), F.col("component").alias("b")))
            self.labels = self.scratch.keep(components(edges, self.scratch, f"cc-{k}-{turn}"), f"labels-{k}-{turn}")
        self.scratch.drop(f"sets-{k}")
        return sure


def near_duplicates(docs: DataFrame, scratch: Scratch, words: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept, one row per row of docs."""
    signed = scratch.keep(sign(docs, words), "signed")
    per_id = signed.where("doc_id is not null").groupBy("doc_id").agg(*[f(c).alias(f"{f.__name__}_{c}") for f in (F.min, F.max) for c in ("h1", "h2")])
    if per_id.where("min_h1 <> max_h1 or min_h2 <> max_h2").isEmpty():
        found = _linked(docs, signed, scratch, words, percent)
    else:
        found = _linked_texts(docs, scratch, words, percent)
    return found.select(
        "doc_id", F.col("n").alias("n_shingles"), "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept")
    )


def _linked_texts(docs: DataFrame, scratch: Scratch, words: int, percent: int) -> DataFrame:
    """doc_id, n, component_id where one doc_id has different texts: each text is numbered and linked as a document of its
    own, in the order of doc_id, then the components that share a doc_id are joined."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("hash"))
    texts = rows.where("doc_id is not null").select("doc_id", "hash").distinct().orderBy("doc_id", "hash")
    keys = scratch.keep(texts.withColumn("key", F.monotonically_increasing_id()), "keys")
    keyed = scratch.keep(rows.join(keys, ["doc_id", "hash"], "left").select(F.col("key").alias("doc_id"), "text"), "keyed")
    found = _linked(keyed, scratch.keep(sign(keyed, words), "signed-texts"), scratch, words, percent)
    found = scratch.keep(found.withColumnsRenamed({"doc_id": "key", "component_id": "group"}), "found-texts")
    own = found.join(keys.select("key", "doc_id"), "key", "left")
    groups = own.where("key is not null").groupBy("group").agg(F.min("doc_id").alias("least"))
    told = scratch.keep(own.join(groups, "group", "left").select("doc_id", "n", "least"), "told")
    labels = components(told.where("doc_id is not null").select(F.col("doc_id").alias("a"), F.col("least").alias("b")), scratch, "texts")
    return told.join(labels, told["doc_id"] == labels["id"], "left").select(
        "doc_id", "n", F.coalesce("component", "doc_id").alias("component_id")
    )


def _linked(docs: DataFrame, signed: DataFrame, scratch: Scratch, words: int, percent: int) -> DataFrame:
    """doc_id, n, component_id of documents whose rows of one doc_id have one set."""
    full = signed.where("n > 0 and doc_id is not null")
    classes = full.groupBy("h1", "h2", "n").agg(F.min("doc_id").alias("id"))
    classes = scratch.keep(classes, "classes")
    reps = full.join(classes.select("id", F.col("h1").alias("_1"), F.col("h2").alias("_2")), (F.col("doc_id") == F.col("id")) & (F.col("h1") == F.col("_1")) & (F.col("h2") == F.col("_2")))
    reps = scratch.keep(reps.select("id", "n", "sig").dropDuplicates(["id"]), "reps")
    keys = entries(reps)
    least = keys.groupBy("key").agg(F.min("id").alias("a"), F.count("*").alias("c")).where("c > 1").select("key", "a")
    proposed = keys.withColumnRenamed("id", "b").join(least, "key").where("a <> b").select("a", "b").distinct()
    linker = Linker(docs, words, percent, scratch)
    linker.confirm(near(scratch.keep(proposed, "stars"), reps, percent))
    left = scratch.keep(leftover(reps, linker, percent), "left")
    sure = linker.confirm(left.select("a", "b", "differ"), at_once=True)
    failed = left.where("whole") if sure is None else left.where("whole").join(sure, ["a", "b"], "left_anti")
    again = scratch.keep(failed.select("key").distinct(), "again")
    if not again.isEmpty():
        linker.confirm(leftover(reps, linker, percent, again).select("a", "b", "differ"), at_once=True)
    found = full.select("doc_id", "n", "h1", "h2").join(classes.select("h1", "h2", "id"), ["h1", "h2"])
    if linker.labels is not None:
        found = found.join(linker.labels, "id", "left").withColumn("component_id", F.coalesce("component", "id"))
    else:
        found = found.withColumn("component_id", F.col("id"))
    rest = signed.where("n = 0 or doc_id is null").select("doc_id", "n", F.col("doc_id").alias("component_id"))
    return found.select("doc_id", "n", "component_id").unionByName(rest)


def _first_shared(equal: np.ndarray) -> np.ndarray:
    """For rows of equal symbols: the slot of the first entry that both signatures share."""
    by_chunk = equal.reshape(len(equal), CHUNKS, CHUNK)
    count = by_chunk.sum(2)
    chunk = (count >= CHUNK - ERRORS).argmax(1)
    at = np.arange(len(equal))
    left_out = np.where(count[at, chunk] == CHUNK, 0, (~by_chunk[at, chunk]).argmax(1))
    return chunk * CHUNK + left_out


class _Sets:
    """The cut sets of a block's rows, for counting what one has in common with others."""

    def __init__(self, raw: list[bytes | None]):
        held = [np.frombuffer(s or b"", np.uint32) for s in raw]
        self.ends = np.cumsum([len(s) for s in held])
        self.starts = self.ends - [len(s) for s in held]
        values, self.place = np.unique(np.concatenate(held), return_inverse=True)
        self.mark = np.zeros(len(values), bool)

    def common(self, i: int, others: np.ndarray) -> np.ndarray:
        """Shingles of each of the others that i has, too; never too few."""
        own = self.place[self.starts[i] : self.ends[i]]
        self.mark[own] = True
        if 4 * len(others) > len(self.ends):
            upto = np.concatenate([[0], np.cumsum(self.mark[self.place])])
            found = upto[self.ends[others]] - upto[self.starts[others]]
        else:
            found = np.array([np.count_nonzero(self.mark[self.place[lo:hi]]) for lo, hi in zip(self.starts[others], self.ends[others])], np.int64)
        self.mark[own] = False
        return found


PAIRS = "key long, a long, b long, differ int, whole boolean"


def _links(group: pa.Table, percent: int, every: bool) -> pa.RecordBatch:
    """key, a, b, differ, whole of the pairs of one entry, or of two of its blocks, that join components.

    whole tells pairs decided on their cut sets; with every, links of what is joined by now come as well.
    """
    key, ids, comp, most, n, x, y, slot = (group.column(c).to_numpy() for c in ("key", "id", "c", "most", "n", "x", "y", "slot"))
    mine = group.column("mine").to_numpy()
    sig = np.frombuffer(b"".join(group.column("sig").to_pylist()), np.uint16).reshape(-1, SYMBOLS)
    raw = group.column("sketch").to_pylist()
    j = percent / 100
    expected = j + (1 - j) / 256
    fewest = SKETCH * (expected - DEVIATIONS * (expected * (1 - expected) / SKETCH) ** 0.5)
    root, sets = comp.copy(), None
    out: list[tuple[int, int, int, bool]] = []
    for i in np.flatnonzero(comp != most):
        ok = (root != root[i]) & (100 * np.minimum(n, n[i]) >= percent * np.maximum(n, n[i]))
        ok &= (comp == most) | (ids > ids[i])  # a pair of two outsiders once
        ok &= (mine != mine[i]) | (x == y)  # pairs of one block belong to the block's own task
        k = np.flatnonzero(ok)
        k = k[_first_shared(sig[k] == sig[i]) == slot[i]] if len(k) else k
        long = (n[k] > LONG) | (n[i] > LONG)
        for m in k[long]:
            agree = np.count_nonzero(np.frombuffer(raw[m], np.uint8) == np.frombuffer(raw[i], np.uint8))
            if agree >= fewest:
                out.append((i, m, SKETCH - agree, False))
        k = k[~long]
        if not len(k):
            continue
        sets = sets or _Sets(group.column("s").to_pylist())
        common = sets.common(i, k)
        union = n[i] + n[k] - common
        link = 100 * common >= percent * union
        k, differ = k[link], (union - common)[link]
        if not every:
            joined, first = np.unique(root[k], return_index=True)
            k, differ = k[first], differ[first]
            root[np.isin(root, joined)] = root[i]
        out.extend((i, m, d, True) for m, d in zip(k, differ))
    one, two, differ, whole = (np.array(c) for c in zip(*out)) if out else (np.empty(0, np.int64),) * 4
    one, two = ids[one.astype(np.int64)], ids[two.astype(np.int64)]
    cols = [np.full(len(one), key[0]), np.minimum(one, two), np.maximum(one, two), differ.astype(np.int32), whole.astype(bool)]
    return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["key", "a", "b", "differ", "whole"])


def leftover(reps: DataFrame, linker: Linker, percent: int, only: DataFrame | None = None) -> DataFrame:
    """PAIRS still worth a comparison of sets, of classes that share an entry but no component; with only, every such pair
    of the entries of these keys."""
    every, step = only is not None, "again" if only is not None else "left"
    scratch, labels, keys = linker.scratch, linker.labels, entries(reps)
    if labels is not None:
        keys = keys.join(labels, "id", "left").select("key", "slot", "id", F.coalesce("component", "id").alias("c"))
    else:
        keys = keys.select("key", "slot", "id", F.col("id").alias("c"))
    if every:
        keys = keys.join(broadcast_if_small(only), "key", "left_semi")
    per = keys.groupBy("key", "c").agg(F.count("*").alias("n"))
    mixed = per.groupBy("key").agg(F.count("*").alias("k"), F.max_by("c", F.struct("n", "c")).alias("most"), F.sum("n").alias("s")).where("k > 1")
    mixed = mixed.select("key", "most", F.ceil(F.col("s") / BLOCK).cast("int").alias("blocks"))
    rows = scratch.keep(keys.join(mixed, "key"), f"mixed-{step}")
    ids = scratch.keep(rows.select("id").distinct(), f"mixed-ids-{step}")
    known = scratch.keep(linker.carried(ids).join(reps, "id"), f"carried-{step}")
    rows = rows.withColumn("mine", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = rows.withColumn("x", F.least("mine", "other")).withColumn("y", F.greatest("mine", "other"))
    rows = rows.select("key", "slot", "x", "y", "mine", "id", "c", "most").join(known, "id")
    names = ["key", "x", "y"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in batches:
            t = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            if not t.num_rows:
                continue
            cols = [t.column(c).to_numpy() for c in names]
            cut = [0, *(np.flatnonzero(np.any([np.diff(c) != 0 for c in cols], axis=0)) + 1).tolist()]
            for lo, hi in zip(cut, cut[1:]):
                if hi - lo > 1:
                    yield _links(t.slice(lo, hi - lo), percent, every)
            held = t.slice(cut[-1])  # about two blocks
        if held is not None:
            yield _links(held, percent, every)

    parts = max(1, int(reps.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return rows.repartition(parts, *names).sortWithinPartitions(*names).mapInArrow(run, PAIRS)
