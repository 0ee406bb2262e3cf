"""Exact substring removal with a logarithmic family of suffix-array indexes.

A byte goes if a string of LENGTH bytes covers it that also starts earlier (smaller doc_id, or the same document further
left). The suffix arrays are sparse. In every window of LENGTH bytes the start of the least-hashed gram of GRAM bytes is the
window's anchor; equal windows have their anchors at equal places, so only suffixes that start at anchors, about one byte in
35, are indexed. An entry stands for the run of consecutive windows that share its anchor. It holds the suffix's first GRAM
bytes, by which an array is sorted, a hash of the whole run's text, by which suffixes with equal beginnings are sorted
further, and its place; the text itself stays in the documents. Arrays are cut into parts by a hash of those first bytes, so
suffixes with a common prefix of GRAM bytes are neighbours in one part.

Batches arrive in the order of doc_id. A batch's array is merged with the levels of the family in one sorted scan that
compares neighbours: an entry whose run occurs earlier is a match as a whole; entries with a common prefix of GRAM bytes or
more, but other texts, are rivals, whose matches depend on how far their texts agree to both sides. The scan also yields the
merged array, so levels of equal size merge as they are read, and there are at most logarithmically many.

Rivals are settled in rounds on their texts, byte by byte. In a round, rows that share a core (at first the GRAM bytes) are
each compared with the earliest of them: the common prefix to the right of the anchor and the common suffix to its left give
one span of matching windows. What a row has left goes to the next round under longer cores: windows that begin 0 to 17, 18
to 35, ... bytes before the anchor have 17 bytes less freedom, and so on down to single windows, whose core is the window
itself. So a row takes part in a bounded number of comparisons, however many rows share its core, and no group is gathered.
Texts that a task has met before leave it as spans, not as rows of the next round.

Nulls: a null text is empty. Texts under LENGTH bytes lose nothing and take nothing. Rows with a null doc_id are reported
unchanged. Rows of one doc_id count as one document: they do not shadow each other at equal positions. Very long texts are
hashed in pieces of PIECE windows; a run that a piece cuts counts as two. An empty table gives an empty result. Only doc_id
and text are read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, broadcast_if_small, release_shuffles, sliced

LENGTH, GRAM, BATCHES, REMEMBERED = 100, 32, 3, 100_000
#: windows per piece of a very long text; documents that a worker unpacks at a time; parts of a core's windows in the next round
PIECE, UNPACKED, FANOUT = 1 << 20, 200, 4
_ODD, _MIX, _LOW = np.uint64(0x5851F42D4C957F2D), np.uint64(0x9E3779B97F4A7C15), np.uint64(0xFFFFFF)
SETTLED, ENTRY, RIVAL = 0, 1, 2
#: place: first window, then 12 bits each for the anchor's distance from it and the number of further windows;
#: SETTLED rows have no s, their first window in place and their last in f
ROW = "kind int, s binary, f long, doc long, place long"
_ROW = pa.schema([("kind", pa.int32()), ("s", pa.binary()), ("f", pa.int64()), ("doc", pa.int64()), ("place", pa.int64())])
_FIELDS = _ROW.names


def _powers(width: int) -> list[tuple[int, np.uint64]]:
    """(length, multiplier) of the doubling steps of a polynomial hash over width bytes, width a power of two."""
    out, w, b = [], 1, int(_ODD)
    while w < width:
        out.append((w, np.uint64(b)))
        w, b = 2 * w, b * b % 2**64
    return out


def runs(text: bytes, length: int = LENGTH, gram: int = GRAM):
    """Arrays (anchor, first window, last window) of the runs of windows that share an anchor."""
    n = len(text) - length + 1
    found = []
    for at in range(0, max(n, 0), PIECE):
        part = np.frombuffer(text, np.uint8)[at : min(at + PIECE, n) + length - 1]
        h = part.astype(np.uint64) + np.uint64(1)
        for w, b in _powers(gram):
            h = h[:-w] * b + h[w:]
        h = h * _MIX
        h ^= h >> np.uint64(29)
        h *= _ODD
        h ^= h >> np.uint64(32)
        m = (h & ~_LOW) | np.arange(len(h), dtype=np.uint64)  # hash, then place: the leftmost of equals
        w, width = 1, length - gram + 1
        while 2 * w <= width:
            m = np.minimum(m[:-w], m[w:])
            w *= 2
        if width > w:
            m = np.minimum(m[: w - width], m[width - w :])
        a = (m & _LOW).astype(np.int64)
        cut = np.flatnonzero(np.diff(a)) + 1
        lo = np.concatenate([[0], cut])
        hi = np.concatenate([cut, [len(a)]]) - 1
        found.append((a[lo] + at, lo + at, hi + at))
    return [np.concatenate(x) for x in zip(*found)] if found else None


def _rows(columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, _ROW)], schema=_ROW)


def index_entries(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """One ENTRY for each text of a run in the task, and the runs that repeat within the task as SETTLED."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        digest, first = xxhash.xxh3_64_intdigest, {}
        out: list[list] = [[] for _ in _FIELDS]

        def add(*row) -> None:
            for c, v in zip(out, row):
                c.append(v)

        for b in sliced(batches, UNPACKED):
            for doc, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist()):
                data = (text or "").encode()
                found = runs(data, length, gram)
                if found is None:
                    continue
                if len(first) > REMEMBERED:
                    first.clear()
                open_lo = open_hi = -2
                for a, lo, hi in zip(*(x.tolist() for x in found)):
                    f = digest(data[lo : hi + length], a - lo)
                    was = first.get(f)
                    if was == (doc, lo):  # a repeated row
                        continue
                    if was is not None and was < (doc, lo):
                        if lo == open_hi + 1:
                            open_hi = hi
                            continue
                        if open_hi >= 0:
                            add(SETTLED, None, open_hi, doc, open_lo)
                        open_lo, open_hi = lo, hi
                        continue
                    first[f] = (doc, lo)
                    add(ENTRY, data[a : a + gram], f - 2**63, doc, lo << 24 | (a - lo) << 12 | (hi - lo))
                if open_hi >= 0:
                    add(SETTLED, None, open_hi, doc, open_lo)
                if len(out[0]) > 20_000:
                    yield _rows(out)
                    for c in out:
                        c.clear()
        yield _rows(out)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id is not null")
    return rows.mapInArrow(run, ROW)


def merge_scan(arrays: DataFrame, gram: int = GRAM) -> DataFrame:
    """Scans arrays merged in the order of (s, f, doc, place): SETTLED runs, RIVALs (runs with the prefix of another text), the merged array's ENTRYs."""

    def marked(rows: pa.RecordBatch, kind: int) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.full(rows.num_rows, kind, np.int32)), *rows.columns[1:]], schema=_ROW)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, twin = None, False  # the last row that is the first of its text, and whether its prefix had another text before
        for b in batches:
            b = pa.RecordBatch.from_arrays(b.columns, schema=_ROW)
            done = b.column("kind").to_numpy() == SETTLED
            if done.any():
                yield b.filter(pa.array(done))
                b = b.filter(pa.array(~done))
            if not b.num_rows:
                continue
            t = b if held is None else pa.concat_batches([held, b])
            f, doc, place = (t.column(c).to_numpy() for c in _FIELDS[2:])
            s = np.frombuffer(b"".join(t.column("s").to_pylist()), np.uint8).reshape(-1, gram)
            # the common prefix of neighbours; whether it covers the run is told by the hash of the run's text
            shared = (s[1:] == s[:-1]).all(1)
            new = np.concatenate([[True], ~shared | (f[1:] != f[:-1])])
            at = np.maximum.accumulate(np.where(new, np.arange(len(f)), 0))
            again = ~new & ((doc != doc[at]) | (place != place[at]))  # repeated rows do not start later
            if again.any():
                lo = place[again] >> 24
                yield _rows([np.full(len(lo), SETTLED), pa.nulls(len(lo), pa.binary()), lo + (place[again] & 0xFFF), doc[again], lo])
            first = np.flatnonzero(new)
            beside = np.concatenate([[twin], shared[first[1:] - 1]])  # a prefix is shared through all rows between
            rival = beside[:-1] | beside[1:]
            yield marked(t.take(pa.array(first[:-1])), ENTRY)
            yield marked(t.take(pa.array(first[:-1][rival])), RIVAL)
            held, twin = t.slice(int(first[-1]), 1), bool(beside[-1])
        if held is not None:
            yield marked(held, ENTRY)
            if twin:
                yield marked(held, RIVAL)

    parts = max(1, int(arrays.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = arrays.repartition(parts, F.when(F.col("s").isNull(), F.xxhash64("doc", "place")).otherwise(F.xxhash64("s")))
    return dealt.sortWithinPartitions("s", "f", "doc", "place").mapInArrow(scan, ROW)


class IndexFamily:
    """Levels of sizes 1, 2, 4, ... batches; ingest() matches a batch and updates them."""

    def __init__(self, scratch: Scratch, length: int = LENGTH, gram: int = GRAM):
        if length - gram >= 1 << 12:
            raise ValueError(f"windows of {length} bytes have more places for a gram of {gram} than an entry can name")
        self.scratch, self.length, self.gram = scratch, length, gram
        self.levels: list[tuple[int, str, DataFrame]] = []
        self.results: list[DataFrame] = []

    def ingest(self, docs: DataFrame, last: bool = False) -> None:
        """docs: the next batch; every doc_id is above those seen. last: no batch follows, so nothing need be indexed."""
        size, merged = 1, []
        for level in reversed(self.levels):
            if level[0] != size:
                break
            merged.append(level)
            size *= 2
        all_merge = len(merged) == len(self.levels)
        entries = index_entries(docs, self.length, self.gram)
        name = f"batch-{len(self.results)}"
        if not last and not all_merge:  # the scan sees levels that stay as they are, so the batch gets an array of its own
            entries = self.scratch.keep(entries, f"{name}-entries")
        arrays = entries
        for _, _, level in self.levels:
            arrays = arrays.unionByName(level)
        scanned = merge_scan(arrays, self.gram)
        path = self.scratch.path(name)
        wanted = scanned if not last and all_merge else scanned.where(F.col("kind") != ENTRY)
        wanted.write.partitionBy("kind").option("compression", "zstd").parquet(path)
        read = lambda kind: self.scratch.spark.read.schema(ROW).parquet(path).where(F.col("kind") == kind).select(*_FIELDS)
        self.results.append(read(SETTLED).unionByName(read(RIVAL)))
        if last:
            return
        if all_merge:
            level = read(ENTRY)
        else:
            level = entries.where(F.col("kind") == ENTRY)
            for _, _, older in merged:
                level = level.unionByName(older)
            level = self.scratch.keep(merge_scan(level, self.gram).where(F.col("kind") == ENTRY), f"{name}-level")
            self.scratch.drop(f"{name}-entries")
        self.levels = self.levels[: len(self.levels) - len(merged)] + [(size, name, level)]
        for _, old, _ in merged:
            self.scratch.drop(f"{old}/kind={ENTRY}")
            self.scratch.drop(f"{old}-level")

    def close(self) -> None:
        """Drops the levels of a family that takes no further batch."""
        for _, name, _ in self.levels:
            for part in (f"{name}/kind={ENTRY}", f"{name}-level"):
                self.scratch.drop(part)
        self.levels = []


#: rows of a round: windows lo, lo + 1, ... of text t, whose anchor is left bytes in; a span (key null) has its last window in left
CORED = "key binary, doc long, lo long, left long, t binary"
_CORED = pa.schema([("key", pa.binary()), ("doc", pa.int64()), ("lo", pa.int64()), ("left", pa.int64()), ("t", pa.binary())])


def _cored(out: list[list]) -> pa.RecordBatch:
    b = pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(out, _CORED)], schema=_CORED)
    for c in out:
        c.clear()
    return b


def _contexts(docs: DataFrame, rivals: DataFrame, length: int, gram: int) -> DataFrame:
    """CORED rows of rival runs, under their first gram bytes."""
    wanted = rivals.groupBy("doc").agg(F.collect_list("place").alias("r"))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc"), F.col("text").cast("binary").alias("text")).join(wanted, "doc")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        out: list[list] = [[] for _ in _CORED]
        for b in sliced(batches, UNPACKED):
            for d, text, places in zip(b.column("doc").to_pylist(), b.column("text").to_pylist(), b.column("r").to_pylist()):
                for p in places:
                    lo, left = p >> 24, p >> 12 & 0xFFF
                    t = text[lo : lo + (p & 0xFFF) + length]
                    if len(t) == (p & 0xFFF) + length:
                        for c, v in zip(out, (xxhash.xxh3_128_digest(t[left : left + gram]), d, lo, left, t)):
                            c.append(v)
            yield _cored(out)

    return texts.mapInArrow(cut, CORED)


def _alike(a: bytes, b: bytes, order: str) -> int:
    """The length of the common prefix (order big) or suffix (order little) of two strings of one length."""
    return len(a) - ((int.from_bytes(a, order) ^ int.from_bytes(b, order)).bit_length() + 7) // 8


def compare_rivals(rows: DataFrame, width: int | None, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """One round over CORED rows: spans of windows that match the earliest row with the same core, and rows for the next round.

    width: how many windows of a run share a core in the next round; None after the last.
    """
    first = rows.groupBy("key").agg(F.min(F.struct("doc", "lo", "left", "t")).alias("r"), F.max(F.struct("doc", "lo")).alias("last"))
    first = first.where("r.doc <> last.doc OR r.lo <> last.lo").select("key", *[F.col(f"r.{c}").alias(f"r_{c}") for c in ("doc", "lo", "left", "t")])
    met = rows.join(broadcast_if_small(first), "key").where("doc <> r_doc OR lo <> r_lo")
    most = length - gram

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        out: list[list] = [[] for _ in _CORED]
        seen: dict[bytes, tuple[int, int]] = {}

        def add(*row) -> None:
            for c, v in zip(out, row):
                c.append(v)

        for b in batches:
            if len(seen) > REMEMBERED:
                seen.clear()
            for doc, lo, left, t, r_left, r_t in zip(*(b.column(c).to_pylist() for c in ("doc", "lo", "left", "t", "r_left", "r_t"))):
                n = min(left, r_left)
                before = _alike(t[left - n : left], r_t[r_left - n : r_left], "little")
                n = min(len(t) - left, len(r_t) - r_left)
                after = _alike(t[left : left + n], r_t[r_left : r_left + n], "big")
                # windows start x bytes before the anchor; those with x from after's reach up to before match
                x_hi, x_lo = left, left - (len(t) - length)
                lo_match, hi_match = max(x_lo, length - after), min(x_hi, before)
                if lo_match <= hi_match:
                    add(None, doc, lo + left - hi_match, lo + left - lo_match, None)
                    rest = ((hi_match + 1, x_hi), (x_lo, lo_match - 1))
                else:
                    rest = ((x_lo, x_hi),)
                if width is None:
                    continue
                for low, high in rest:
                    for part in range(low // width, high // width + 1) if low <= high else ():
                        p, q = max(low, part * width), min(high, part * width + width - 1)
                        here = t[left - q : left - p + length]
                        x = xxhash.xxh3_128_digest(here, q)
                        was = seen.setdefault(x, (doc, lo + left - q))
                        if was < (doc, lo + left - q):
                            add(None, doc, lo + left - q, lo + left - p, None)
                            continue
                        seen[x] = (doc, lo + left - q)
                        core = t[left - part * width : left + length - min(part * width + width - 1, most)]
                        add(xxhash.xxh3_128_digest(core, part + 1), doc, lo + left - q, q, here)
            yield _cored(out)

    return met.select("doc", "lo", "left", "t", "r_left", "r_t").mapInArrow(compare, CORED)


def settle_rivals(rows: DataFrame, scratch: Scratch, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """doc, lo, hi: windows of CORED rows that occur earlier in another."""
    width, k, spans = length - gram + 1, 0, None
    while width and not rows.isEmpty():
        width = None if width == 1 else -(-width // FANOUT)
        k += 1
        out = scratch.keep(compare_rivals(rows, width, length, gram), f"round-{k}")
        found = out.where("key is null").select("doc", "lo", F.col("left").alias("hi"))
        spans = found if spans is None else spans.unionByName(found)
        rows = out.where("key is not null")
        release_shuffles(rows.sparkSession)
    return spans if spans is not None else rows.select("doc", "lo", F.col("left").alias("hi"))


def repeats(docs: DataFrame, scratch: Scratch, batches: int = BATCHES, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """doc, lo, hi: runs of windows (first and last start) that also start earlier."""
    family = IndexFamily(scratch, length, gram)
    edges = docs.select(F.percentile_approx("doc_id", [k / batches for k in range(1, batches)], 10_000)).first()[0] if batches > 1 else []
    edges = sorted(set(edges or []))
    for k in range(len(edges) + 1):
        part = docs
        if k:
            part = part.where(F.col("doc_id") > edges[k - 1])
        if k < len(edges):
            part = part.where(F.col("doc_id") <= edges[k])
        family.ingest(part, last=k == len(edges))
        release_shuffles(docs.sparkSession)
    family.close()
    found = family.results[0]
    for r in family.results[1:]:
        found = found.unionByName(r)
    rivals = found.where(F.col("kind") == RIVAL).select("doc", "place").distinct()
    contexts = scratch.keep(_contexts(docs, rivals, length, gram), "contexts")
    release_shuffles(docs.sparkSession)
    compared = settle_rivals(contexts, scratch, length, gram)
    return found.where(F.col("kind") == SETTLED).select("doc", F.col("place").alias("lo"), F.col("f").alias("hi")).unionByName(compared)


def _merged(spans: list | None, length: int, size: int) -> list[tuple[int, int]]:
    """Byte ranges of the windows, joined where they touch."""
    out: list[list[int]] = []
    for lo, hi in sorted((s["lo"], s["hi"] + length) for s in spans or []):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        elif lo < size:
            out.append([lo, hi])
    return [(lo, min(hi, size)) for lo, hi in out]


def _with_spans(docs: DataFrame, found: DataFrame, columns: list[str]) -> DataFrame:
    spans = found.groupBy("doc").agg(F.collect_list(F.struct("lo", "hi")).alias("_spans"))
    return docs.select(*columns).join(spans, F.col("doc_id").cast("long") == F.col("doc"), "left").drop("doc")


def digest(docs: DataFrame, found: DataFrame, length: int = LENGTH) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, UNPACKED):
            rows: list[list] = [[], [], [], []]
            for text, spans in zip(b.column("text").to_pylist(), b.column("_spans").to_pylist()):
                data = (text or "").encode()
                cut = _merged(spans, length, len(data))
                sha, at = hashlib.sha256(), 0
                for lo, hi in cut:
                    sha.update(data[at:lo])
                    at = hi
                sha.update(data[at:])
                for c, v in zip(rows, (len(data), sum(hi - lo for lo, hi in cut), len(cut), sha.hexdigest())):
                    c.append(v)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array(c, pa.string() if k == 3 else pa.int64()) for k, c in enumerate(rows))], names)

    rows = _with_spans(docs, found, ["doc_id", "text"])
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def strip(docs: DataFrame, found: DataFrame, length: int = LENGTH) -> DataFrame:
    """docs with the repeats cut out of text; a cut gives way to the characters that it would split."""
    from pyspark.sql.types import StringType

    def run(texts, spans):
        out = []
        for k in range(len(texts)):
            text, s = texts[k].as_py(), spans[k].as_py()
            data = (text or "").encode()
            parts, at = [], 0
            for lo, hi in _merged(s, length, len(data)):
                while lo < hi and data[lo] & 0xC0 == 0x80:
                    lo += 1
                while hi > lo and hi < len(data) and data[hi] & 0xC0 == 0x80:
                    hi -= 1
                parts.append(data[at:lo])
                at = hi
            out.append(b"".join([*parts, data[at:]]).decode() if parts else text)
        return pa.array(out, pa.string())

    cut = F.arrow_udf(run, StringType())
    rows = _with_spans(docs, found, docs.columns)
    return rows.withColumn("text", F.when(F.col("_spans").isNull(), F.col("text")).otherwise(cut("text", "_spans"))).select(*docs.columns)
