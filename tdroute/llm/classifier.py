"""Quality classifier by compression: how much better does good text's dictionary compress a document than bad text's?

Two zstandard dictionaries are trained, one on good and one on bad labelled text. A document is cut into blocks; each block is
compressed with either dictionary. The score rests on normalised size differences only, (bad - good) / (bad + good): that of
the whole document, and the least and the greatest of its short blocks, since a document may be bad in one place. A logistic
curve, fitted on labelled documents that the dictionaries have not seen, turns them into a probability.

The fit uses a bounded sample of the labelled rows: ``per_class`` documents of each class, by order of a hash of the id, of
``max_bytes`` or fewer each. Scores cover every whole text.

Nulls: a null text is an empty one; empty texts have features 0. Rows without a label, or with a null one, are not learned
from; an id labelled twice counts as its lower label, one with several texts as the least of them. Without rows of both
classes every score is 0.5. Very long texts are compressed block by block, whole. Extra columns are not read: only doc_id and
text, and doc_id never enters a score. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PER_CLASS, MAX_BYTES, DICT_BYTES, BLOCK, SHORT, LEVEL, CUT = 3000, 65_536, 112_640, 4096, 512, 3, 0.3


def held_out(column: str = "doc_id"):
    return F.crc32(F.col(column).cast("string").cast("binary")) % 5 == 0


def sample(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, max_bytes: int = MAX_BYTES) -> list[tuple[int, bytes]]:
    """(label, text) of the bounded sample, in order of the hash."""
    known = labels.where("quality in (0, 1)").groupBy("doc_id").agg(F.min("quality").cast("int").alias("y")).where(~held_out())
    pick = [known.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class) for y in (0, 1)]
    ids = F.broadcast(pick[0].unionByName(pick[1]))  # 2 * per_class rows at most
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.join(ids, "doc_id").where(F.octet_length(text) <= max_bytes)
    rows = rows.groupBy("y", "doc_id").agg(F.min(text).alias("t"))
    rows = rows.select("y", F.col("t").cast("binary").alias("t"), F.xxhash64("doc_id").alias("h")).toArrow().to_pylist()
    return [(r["y"], bytes(r["t"])) for r in sorted(rows, key=lambda r: (r["h"], r["t"]))]


class Scorer:
    """Both dictionaries and the curve; travels to the workers as bytes."""

    def __init__(self, good: bytes, bad: bytes, curve: list[float], raw: bool = False):
        self.good, self.bad, self.curve, self.raw = good, bad, curve, raw
        self.pair = None

    def __getstate__(self):
        return self.__dict__ | {"pair": None}

    def features(self, text: bytes) -> list[float]:
        if not text:
            return [0.0] * 3
        if self.pair is None:
            kind = zstandard.DICT_TYPE_RAWCONTENT if self.raw else zstandard.DICT_TYPE_AUTO
            dicts = [zstandard.ZstdCompressionDict(d, dict_type=kind) for d in (self.good, self.bad)]
            for d in dicts:
                d.precompute_compress(level=LEVEL)
            self.pair = [zstandard.ZstdCompressor(dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False) for d in dicts]
        by_good, by_bad = self.pair
        sizes = lambda parts: [(len(by_good.compress(part)), len(by_bad.compress(part))) for part in parts]
        good, bad = map(sum, zip(*sizes(blocks(text))))
        short = [(b - g) / (b + g) for g, b in sizes(blocks(text, SHORT))]
        return [(bad - good) / (bad + good), min(short), max(short)]

    def score(self, text: bytes) -> float:
        z = self.curve[0] + sum(w * x for w, x in zip(self.curve[1:], self.features(text)))
        return 1 / (1 + math.exp(-max(-40.0, min(40.0, z))))


def blocks(text: bytes, size: int = BLOCK) -> list[bytes]:
    """Equal parts of ``size`` bytes or fewer."""
    n = -(-len(text) // size)
    step = -(-len(text) // n) if n else 1
    return [text[k : k + step] for k in range(0, len(text), step)]


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> list[float]:
    """Intercept and slopes by Newton's method, slightly shrunk so that separable classes have a solution."""
    mean, scale = x.mean(0), x.std(0)
    scale[scale == 0] = 1.0
    a = np.column_stack([np.ones(len(x)), (x - mean) / scale])
    w = np.zeros(a.shape[1])
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -40, 40)))
        step = np.linalg.solve(a.T @ (a * (p * (1 - p))[:, None]) + ridge * np.eye(len(w)), a.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-9:
            break
    return [float(w[0] - (w[1:] * mean / scale).sum()), *map(float, w[1:] / scale)]


def _dictionary(texts: list[bytes], size: int) -> tuple[bytes, bool]:
    """A trained dictionary; where there is too little text to train one, the text itself."""
    parts = [part for t in texts for part in blocks(t)]
    try:
        return zstandard.train_dictionary(size, parts, level=LEVEL).as_bytes(), False
    except zstandard.ZstdError:
        return b"".join(parts)[-size:], True


def fit(rows: list[tuple[int, bytes]], dict_bytes: int = DICT_BYTES) -> Scorer | None:
    """Every other document of a class trains its dictionary, the rest the curve."""
    by = [[t for y, t in rows if y == k and t] for k in (0, 1)]
    if min(map(len, by)) < 2:
        return None
    (bad, raw_bad), (good, raw_good) = (_dictionary(b[::2], dict_bytes) for b in by)
    if raw_bad or raw_good:
        bad, good = (b"".join(b[::2])[-dict_bytes:] for b in by)
    s = Scorer(good, bad, [], raw_bad or raw_good)
    x = [(s.features(t), float(y)) for y in (0, 1) for t in by[y][1::2]]
    s.curve = logistic(np.array([a for a, _ in x]), np.array([b for _, b in x]))
    return s


def score(docs: DataFrame, scorer: Scorer | None) -> DataFrame:
    """doc_id, score of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(scorer)  # two dictionaries of bounded size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = shared.value
        for b in batches:
            out = [s.score((t or "").encode()) if s else 0.5 for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(out, pa.float64())], ["doc_id", "score"])

    rows = docs.select("doc_id", "text")
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double")


def classify(docs: DataFrame, labels: DataFrame, cut: float = CUT, **bounds) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    scored = score(docs, fit(sample(docs, labels, **bounds)))
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"))
