"""Byte-level BPE through sentencepiece: a model is serialised directly from a rank file, nothing is trained.

Every byte becomes a printable character, every token of the vocabulary a piece of such characters with the score -rank, and
normalisation is the identity. sentencepiece then merges, of all neighbouring pieces, the pair of the lowest rank first,
which is the merge order of the rank file. Texts are cut by the vocabulary's pattern before; each cut is encoded on its own,
and a cut that is itself a token is that token. Decoding maps ids to pieces and pieces to bytes.

Nulls: a null text is an empty one, with no ids. Ids decode to exactly the text's bytes. Very long cuts take n log n steps.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: cuts whose ids a worker remembers; the memory starts anew beyond
REMEMBERED = 400_000


def byte_characters() -> list[str]:
    """A printable character for each byte: the byte's own where it is printable, others from 256 on."""
    own = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(256, 512))
    return [chr(b if b in own else next(spare)) for b in range(256)]


def read_ranks(path: str) -> list[bytes]:
    """The tokens of a rank file, by rank."""
    with open(path, "rb") as f:
        pairs = sorted((int(rank), base64.b64decode(token)) for token, rank in (line.split() for line in f if line.strip()))
    if [r for r, _ in pairs] != list(range(len(pairs))):
        raise ValueError("ranks must be 0, 1, 2, ...")
    return [t for _, t in pairs]


def serialise(tokens: list[bytes]) -> bytes:
    """A sentencepiece BPE model with the token of rank r as piece r; <unk> comes last and is never produced."""
    from sentencepiece import sentencepiece_model_pb2 as pb

    if missing := {bytes([b]) for b in range(256)} - set(tokens):
        raise ValueError(f"{len(missing)} bytes are no tokens")
    chars, model = byte_characters(), pb.ModelProto()
    for rank, token in enumerate(tokens):
        model.pieces.add(piece="".join(chars[b] for b in token), score=-float(rank))
    model.pieces.add(piece="<unk>", score=0.0, type=pb.ModelProto.SentencePiece.UNKNOWN)
    t, n = model.trainer_spec, model.normalizer_spec
    t.model_type, t.vocab_size, t.unk_id, t.bos_id, t.eos_id, t.pad_id = pb.TrainerSpec.BPE, len(tokens) + 1, len(tokens), -1, -1, -1
    n.name, n.precompiled_charsmap, n.add_dummy_prefix, n.remove_extra_whitespaces, n.escape_whitespaces = "identity", b"", False, False, False
    return model.SerializeToString()


class Codec:
    """Encoder and decoder of one worker."""

    def __init__(self, model: bytes, pattern: str):
        import regex
        import sentencepiece

        self.sp = sentencepiece.SentencePieceProcessor(model_proto=model)
        self.chars = byte_characters()
        self.byte = {c: b for b, c in enumerate(self.chars)}
        self.table = str.maketrans({chr(b): c for b, c in enumerate(self.chars)})
        self.whole = {self.sp.id_to_piece(i): i for i in range(self.sp.get_piece_size() - 1)}
        # \s of the pattern's own library is the property White_Space
        self.cut = regex.compile(pattern.replace(r"\s", r"\p{White_Space}").replace(r"\S", r"\P{White_Space}")).findall
        self.known: dict[str, tuple[int, str, bytes]] = {}

    def piece_bytes(self, ids: list[int]) -> bytes:
        return bytes(self.byte[c] for i in ids for c in self.sp.id_to_piece(i))

    def _learn(self, cuts: set[str]) -> None:
        if len(self.known) + len(cuts) > REMEMBERED:
            self.known.clear()
        cuts = [c for c in cuts if c not in self.known]
        mapped = [c.encode().decode("latin-1").translate(self.table) for c in cuts]
        found = [[self.whole[m]] if m in self.whole else None for m in mapped]
        todo = [k for k, f in enumerate(found) if f is None]
        for k, ids in zip(todo, self.sp.encode([mapped[k] for k in todo], num_threads=1) if todo else []):
            found[k] = ids
        for c, ids in zip(cuts, found):
            self.known[c] = (len(ids), ",".join(map(str, ids)), self.piece_bytes(ids))

    def parts(self, text: str) -> list[tuple[int, str, bytes]]:
        """Per cut: number of ids, the ids in decimal, the bytes they decode to."""
        cuts = self.cut(text)
        known = self.known
        if missing := set(cuts).difference(known):
            self._learn(missing | set(cuts) if len(known) + len(missing) > REMEMBERED else missing)
        return [known[c] for c in cuts]

    def encode(self, text: str) -> list[int]:
        return [int(i) for p in self.parts(text) for i in p[1].split(",")]

    def decode(self, ids: list[int]) -> bytes:
        return self.piece_bytes(ids)


_codecs: dict[str, Codec] = {}


def codec(model: bytes, pattern: str) -> Codec:
    """Python workers are reused, and so is their codec."""
    key = hashlib.md5(model + pattern.encode()).hexdigest()
    if key not in _codecs:
        _codecs[key] = Codec(model, pattern)
    return _codecs[key]


def _texts(batch: pa.RecordBatch) -> list[str]:
    return [t or "" for t in batch.column("text").to_pylist()]


def _model(spark: SparkSession, path: str, pattern: str | None):
    if pattern is None:
        from tdroute._tokenizer_assets import PATTERN as pattern
    return spark.sparkContext.broadcast((serialise(read_ranks(path)), pattern))  # about 1 MB, whatever the input


def encode(docs: DataFrame, path: str, pattern: str | None = None) -> DataFrame:
    """doc_id, ids (array of int) of every whole text."""
    shared = _model(docs.sparkSession, path, pattern)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(*shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([c.encode(t) for t in _texts(b)], pa.list_(pa.int32()))], ["doc_id", "ids"])

    rows = docs.select("doc_id", "text")
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def decode(encoded: DataFrame, path: str, pattern: str | None = None) -> DataFrame:
    """doc_id, data (binary) from ids."""
    shared = _model(encoded.sparkSession, path, pattern)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(*shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([c.decode(i or []) for i in b.column("ids").to_pylist()], pa.binary())], ["doc_id", "data"])

    rows = encoded.select("doc_id", "ids")
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, data binary")


def encode_checked(docs: DataFrame, path: str, pattern: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids, exact (the ids decode to the text's bytes)."""
    shared = _model(docs.sparkSession, path, pattern)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(*shared.value)
        for big in batches:
            for at in range(0, big.num_rows, 1000):  # ids of a few megabytes of text at a time
                b = big.slice(at, 1000)
                lines, exact = [], []
                for t in _texts(b):
                    parts = c.parts(t)
                    lines.append(",".join(p[1] for p in parts))
                    exact.append(b"".join(p[2] for p in parts) == t.encode())
                counts = np.array([x.count(",") + 1 if x else 0 for x in lines], np.int64)
                flat = np.fromstring(",".join(x for x in lines if x), np.int32, sep=",")
                ids = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)), pa.array(flat))
                yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(counts), ids, pa.array(exact)], ["doc_id", "n_tokens", "ids", "exact"])

    rows = docs.select("doc_id", "text")
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"doc_id {kind}, n_tokens long, ids array<int>, exact boolean")


def round_trip(docs: DataFrame, path: str, pattern: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: each text is encoded, its ids decoded, and both are digested."""
    shared = _model(docs.sparkSession, path, pattern)
    names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(*shared.value)
        sha = lambda x: hashlib.sha256(x).hexdigest()
        for b in batches:
            counts, ids, data = [], [], []
            for t in _texts(b):
                parts = c.parts(t)
                n, i, d = zip(*parts) if parts else ((), (), ())
                counts.append(sum(n))
                ids.append(sha(",".join(i).encode()))
                data.append(sha(b"".join(d)))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(counts, pa.int64()), pa.array(ids, pa.string()), pa.array(data, pa.string())], names)

    rows = docs.select("doc_id", "text")
    kind = rows.schema["doc_id"].dataType.simpleString()
    return rows.mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
