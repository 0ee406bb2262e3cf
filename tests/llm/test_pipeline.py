"""The pipeline's stages on real rows: what each drops, keeps or repeats, against the operators' own brute force."""

import re
from collections import Counter

import corpus_pipeline
import pytest

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = [docs]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        path = str(tmp_path_factory.mktemp("stage") / str(k))
        stage(spark, out[-1], SF).write.parquet(path)
        out.append(spark.read.parquet(path))
    return out


def test_stages(stages):
    docs, good, single, cut, mixed, ids = stages
    assert all(d.columns == docs.columns for d in stages[:-1])
    texts = [{r.doc_id: r.text for r in d.collect()} for d in (docs, good, single, cut)]
    assert set(texts[0]) > set(texts[1]) > set(texts[2]) and set(texts[2]) == set(texts[3])
    low = {k: k + 32 for k in range(65, 91)}
    sets = {k: set(zip(*[WORD.findall(t.translate(low))[j:] for j in range(5)])) for k, t in texts[1].items()}
    root = {k: k for k in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            i = len(sets[a] & sets[b])
            if a < b and i and 100 * i >= 80 * (len(sets[a]) + len(sets[b]) - i):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    assert set(texts[2]) == {k for k in sets if find(k) == k}
    assert all(len(texts[3][k]) <= len(texts[2][k]) for k in texts[3])
    for r in cut.collect():
        assert r.n_chars == len(r.text)
    copies = Counter(r.doc_id for r in mixed.collect())
    assert set(copies.values()) <= {1, 2} and all(r.text == texts[3][r.doc_id] for r in mixed.collect())
    rows = ids.collect()
    assert Counter(r.doc_id for r in rows) == copies and all(r.exact and r.n_tokens == len(r.ids) for r in rows)


def test_empty(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, SF).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
    assert docs.count() == 0


@pytest.fixture(scope="module")
def odd(spark):
    """Rows with null ids and with one id for equal and for different texts; every text is unlike the others."""
    some = [r for r in spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").collect() if len(r.text or "") > 300][:3]
    word = lambda k, j: "".join(chr(97 + (k * 7919 + j * 104729 + i * i * 31) // (i + 1) % 26) for i in range(6))
    ids = [None, None, None, 5, 5, 5, 6, 7]
    kinds = [0, 1, 2, 3, 3, 4, 5, 6]
    rows = [some[0].asDict() | {"doc_id": i, "text": " ".join(f"{word(k, j)}{k}x{j}" for j in range(80))} for i, k in zip(ids, kinds)]
    return spark.createDataFrame([tuple(r[c] for c in spark.read.parquet(f"{SF}/documents.parquet").columns) for r in rows], spark.read.parquet(f"{SF}/documents.parquet").schema)


def _texts(df):
    return Counter((r.doc_id, r.text) for r in df.collect())


def test_odd_ids_through_near_copies_and_passages(spark, odd, tmp_path):
    single = corpus_pipeline.near_duplicates(spark, odd, SF)
    assert single.columns == odd.columns
    single.write.parquet(str(tmp_path / "single"))
    single = spark.read.parquet(str(tmp_path / "single"))
    assert _texts(single) == Counter(set(_texts(odd)))
    cut = corpus_pipeline.repeated_passages(spark, single, SF)
    assert cut.columns == odd.columns and _texts(cut) == _texts(single)


def test_clashing_columns_keep_their_values(spark, odd):
    """Columns of the input that are named like a measure or a verdict come through every stage unchanged."""
    from pyspark.sql import functions as F

    docs = odd.withColumns({"n_words": F.lit(777), "kept": F.lit("keepme"), "component": F.lit(-1), "taken": F.lit("t"), "size": F.lit(0.5)})
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns, name
        rows = out.collect()
        assert rows and all((r.n_words, r.kept, r.component, r.taken, r["size"]) == (777, "keepme", -1, "t", 0.5) for r in rows), name


def test_odd_ids_through_mixture(spark, odd):
    from tdroute.llm import mixing
    from tdroute.llm.common import Scratch

    want = sum(r.taken // r.size for r in mixing.mix(odd, Scratch(spark, "odd")).collect())
    got = _texts(corpus_pipeline.mixture(spark, odd, SF))
    rows = _texts(odd)
    assert sum(got.values()) == want and all(got[k] <= 2 * n for k, n in rows.items())
    assert any(k[0] is None for k in got) and set(got) <= set(rows)
