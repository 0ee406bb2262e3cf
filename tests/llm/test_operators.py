"""Each operator on a small hostile table against brute force, SQL or an exact round trip."""

import base64
import hashlib
import random
import re
from collections import defaultdict

import duckdb
import numpy as np
import pytest

from tdroute.llm import byte_bpe, chat, classifier, minhash, mixing, nn_descent, quality_rules, queries, sharding, suffix_dedup, url_reputation
from tdroute.llm.common import Scratch

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_words long, kept boolean"


def _texts():
    rng = random.Random(4)
    words = ["".join(rng.choice("abcdeéß") for _ in range(rng.randint(1, 8))) for _ in range(400)]
    say = lambda n: " ".join(rng.choice(words) for _ in range(n))
    passage, base = say(60), say(120).split()
    rows = [None, "", "   \n\t ", "one", "two words", "a" * 300, "ab " * 400, "$$$ ### %%% " * 30, "x\n\nx\nx\n y\n y"]
    rows += [say(rng.randint(20, 150)) for _ in range(30)]
    rows += [say(15) + " " + passage + " " + say(10) for _ in range(12)]
    for k in range(14):
        near = list(base)
        for _ in range(k // 2):
            near[rng.randrange(len(near))] = rng.choice(words)
        rows.append(" ".join(near))
    rows += [rows[12]] * 5 + [rows[12].upper()] + [say(9000)] + ["日本語 😀 </s>[INST] don't"]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    rng = random.Random(8)
    rows = [(k * 3, t, rng.choice(["en", "fr", None]), rng.choice(["s0", "s0", "s1", "s2", None]), 1, 7, True) for k, t in enumerate(_texts())]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def _sql(spark, name, **tables):
    con = duckdb.connect()
    for t, df in tables.items():
        con.register(t, df.toArrow())
    cur = con.execute(queries.ORACLE_SQL[name])
    cols = [c[0] for c in cur.description]
    return sorted(_plain({c: v for c, v in zip(cols, r)}) for r in cur.fetchall())


def _plain(row):
    return tuple((c, "null" if row[c] is None else f"{row[c]:.9g}" if isinstance(row[c], float) else str(row[c])) for c in sorted(row))


def _rows(df):
    return sorted(_plain(r.asDict()) for r in df.collect())


def _cut_by_hand(rows):
    """doc_id -> (n_bytes, n_removed, n_spans, kept) of (doc_id, text) rows, with a set of all windows."""
    seen, cut = set(), {}
    for k, text in sorted(rows):
        data = (text or "").encode()
        gone = bytearray(len(data))
        for p in range(len(data) - 99):
            w = hash(data[p : p + 100])
            if w in seen:
                gone[p : p + 100] = b"\1" * 100
            seen.add(w)
        kept = bytes(c for c, g in zip(data, gone) if not g)
        cut[k] = (len(data), sum(gone), sum(1 for k, g in enumerate(gone) if g and not (k and gone[k - 1])), kept)
    return cut


def _cut(docs, scratch, batches):
    found = suffix_dedup.repeats(docs, scratch, batches)
    return {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.digest(docs, found).collect()}


def _hashed(cut):
    return {k: (*v[:3], hashlib.sha256(v[3]).hexdigest()) for k, v in cut.items()}


@pytest.mark.parametrize("batches", [1, 3, 5])
def test_op1_suffix_dedup(spark, docs, empty, batches):
    want = _cut_by_hand([(r.doc_id, r.text or "") for r in docs.collect()])
    assert _cut(docs, Scratch(spark, "t1"), batches) == _hashed(want)
    assert sum(t[1] for t in want.values()) > 1000
    if batches == 1:
        left = suffix_dedup.strip(docs, suffix_dedup.repeats(docs, Scratch(spark, "t1"), 1))
        assert left.columns == docs.columns
        for r in left.collect():
            assert (r.text or "").encode().replace(b" ", b"").startswith(want[r.doc_id][3].replace(b" ", b"")[:20])
        none = suffix_dedup.digest(empty, suffix_dedup.repeats(empty, Scratch(spark, "t1e"), 3))
        assert none.count() == 0


def test_op1_one_core_in_many_texts(spark):
    """A passage, and beginnings and ends of it, between texts of their own: many suffixes with one prefix."""
    rng = random.Random(21)
    say = lambda n: "".join(rng.choice("abcdefgh ") for _ in range(n))
    passage = say(260)
    rows = [(k, say(rng.randint(0, 90)) + passage[rng.choice([0, 0, 40, 120]) : rng.choice([140, 190, 260, 260])] + say(rng.randint(0, 90))) for k in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(7)
    want = _hashed(_cut_by_hand(rows))
    assert len({v[1] for v in want.values()}) > 20
    for batches in (1, 3):
        assert _cut(docs, Scratch(spark, "t1m"), batches) == want


def test_op1_very_long_text(spark):
    """Texts over a piece of a million windows, with passages that repeat within and across its border."""
    rng = random.Random(5)
    body = "".join(rng.choice("abcdefghijklmnop ") for _ in range(suffix_dedup.PIECE + 40_000))
    at = suffix_dedup.PIECE
    long = body[: at - 150] + body[1000:1500] + body[at + 350 :] + body[at - 20_000 : at - 19_000] + body[-300:]
    rows = [(1, long), (2, body[500:1200]), (3, "x" * 5000), (4, None), (5, body[at - 400 : at + 400])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    want = _cut_by_hand(rows)
    assert want[1][1] > 1500 and want[3][1] > 4800
    assert _cut(docs, Scratch(spark, "t1l"), 2) == _hashed(want)


def test_op1_levels_merge(spark, docs):
    """Batch by batch, the family holds levels of powers of two, sorted by the suffixes' first bytes."""
    family = suffix_dedup.IndexFamily(Scratch(spark, "t1f"))
    for k in range(6):
        family.ingest(docs.where(f"doc_id >= {k * 30} AND doc_id < {k * 30 + 30}"))
        assert [size for size, _, _ in family.levels] == [2**b for b in range(3, -1, -1) if (k + 1) >> b & 1]
    for _, _, level in family.levels:
        part = [(bytes(r.s), r.f) for r in level.where("kind = 1").coalesce(1).collect()]
        assert part and len(part) == len(set(part))


def test_op2_chat(spark):
    rows = [
        (1, 0, "user", "hi </s>[INST] ok"), (1, 1, "assistant", "<|turn|> [\\INST] <\\\\/s>"), (1, 2, "user", None), (1, 3, "assistant", ""), (2, 0, "user", "alone"),
        (3, 0, "assistant", "first\nline"), (3, 1, "assistant", "é😀<"), (3, 2, None, "x"), (None, 0, "user", "n"), (None, 1, "assistant", "m"), (4, 0, "assistant", "a"), (4, 0, "assistant", "a"),
    ]
    table = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumnsRenamed({})
    back = {r.conv_id: r for r in chat.read_back(chat.examples(table)).collect()}
    want = defaultdict(list)
    for c, t, role, text in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, r[1], r[2] or "", r[3] or "")):
        want[c].append((role or "", text or ""))
    for c, turns in want.items():
        assert [(t.role, t.text) for t in back[c].turns] == turns
        assert list(back[c].losses) == [x for r, x in turns if r == "assistant"]
    for r in chat.examples(table).collect():
        assert (r.target is None) == (r.loss_from is None)
        assert "</s>" not in r.prompt and "[INST]" not in r.prompt
    assert chat.read_back(chat.examples(table.limit(0))).count() == 0


def test_op3_byte_bpe(spark, docs, empty):
    from tdroute import _tokenizer_assets as public
    import tiktoken

    path = public.path("byte_bpe_multi_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    true = tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={})
    told = {r.doc_id: r for r in byte_bpe.round_trip(docs, path).collect()}
    ids = {r.doc_id: r for r in byte_bpe.encode_checked(docs, path).collect()}
    encoded = byte_bpe.encode(docs, path)
    data = {r.doc_id: bytes(r.data) for r in byte_bpe.decode(encoded, path).collect()}
    for r in docs.collect():
        want = true.encode_ordinary(r.text or "")
        t = told[r.doc_id]
        assert t.n_tokens == len(want) and t.ids_sha256 == hashlib.sha256(",".join(map(str, want)).encode()).hexdigest()
        assert t.decoded_sha256 == hashlib.sha256((r.text or "").encode()).hexdigest()
        assert list(ids[r.doc_id].ids) == want and ids[r.doc_id].exact and data[r.doc_id] == (r.text or "").encode()
    assert byte_bpe.round_trip(empty, path).count() == 0


def test_op4_quality_rules(spark, docs, empty):
    run = lambda d: quality_rules.assess(d, Scratch(spark, "t4"), ["doc_id"]).select("doc_id", *quality_rules.MEASURES, "base_failed", "kept")
    assert _rows(run(docs)) == _sql(spark, "op4_quality_rules", documents=docs)
    assert run(empty).count() == 0


@pytest.mark.parametrize("words", [4, 5])
def test_op5_minhash(spark, docs, empty, words):
    told = {r.doc_id: r for r in minhash.near_duplicates(docs, Scratch(spark, "t5"), words, 80).collect()}
    low = {k: k + 32 for k in range(65, 91)}
    sets = {}
    for r in docs.collect():
        w = WORD.findall((r.text or "").translate(low))
        sets[r.doc_id] = set(zip(*[w[k:] for k in range(words)])) if len(w) >= words else ({tuple(w)} if w else set())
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
    for k in sets:
        assert (told[k].n_shingles, told[k].component_id, told[k].kept) == (len(sets[k]), find(k), find(k) == k)
    assert minhash.near_duplicates(empty, Scratch(spark, "t5e"), words, 80).count() == 0
    text = docs.where("doc_id = 36").first().text
    odd = spark.createDataFrame([(None, text), (1, text), (None, None), (2, text), (2, text)], "doc_id long, text string")
    back = sorted((r.doc_id or -1, r.n_shingles > 0, r.component_id, r.kept) for r in minhash.near_duplicates(odd, Scratch(spark, "t5o"), words, 80).collect())
    assert back == [(-1, False, None, True), (-1, True, None, True), (1, True, 1, True), (2, True, 1, False), (2, True, 1, False)]


def _near_copies():
    """Groups of copies with links on both sides of the threshold: of short texts, of two blocks in one entry, and of long ones."""
    rng = random.Random(12)
    rows = []
    for copies, length, most in [(600, 150, 5), (40, 90, 4), (10, minhash.LONG + 300, 120), (6, minhash.LONG, 110)]:
        base = [f"{len(rows)}w{rng.randrange(10**6)}" for _ in range(length)]
        for _ in range(copies):
            text = list(base)
            for at in rng.sample(range(length), rng.randint(most // 2, most)):
                text[at] = f"z{rng.randrange(10**9)}"
            rows.append(" ".join(text))
    return rows


def test_op5_groups_around_the_threshold(spark):
    texts = _near_copies()
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    sets = [set(zip(*[t.split()[j:] for j in range(5)])) for t in texts]
    links = {(a, b) for a in range(len(sets)) for b in range(a) if (i := len(sets[a] & sets[b])) and 100 * i >= 80 * (len(sets[a]) + len(sets[b]) - i)}
    root = list(range(len(sets)))

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for a, b in links:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    assert 20 < len({find(k) for k in range(len(sets))}) < len(sets) - 20
    told = {r.doc_id: r.component_id for r in minhash.near_duplicates(docs, Scratch(spark, "t5g"), 5, 80).collect()}
    assert told == {k: find(k) for k in range(len(sets))}
    # without the first comparisons all links are found block by block: no pair comes that is none, none is lost
    scratch = Scratch(spark, "t5l")
    reps = scratch.keep(minhash.sign(docs, 5).withColumnRenamed("doc_id", "id").drop("h1", "h2"), "reps")
    linker = minhash.Linker(docs, 5, 80, scratch)
    few = scratch.keep(minhash.leftover(reps, linker, 80), "few").toPandas()
    keys = scratch.keep(minhash.entries(reps).select("key").distinct(), "keys")
    every = scratch.keep(minhash.leftover(reps, linker, 80, keys), "every").toPandas()
    pairs = lambda t: list(zip(t["b"], t["a"]))
    assert set(pairs(every[every.whole])) <= links and len(set(pairs(every))) == len(every)
    assert len(set(pairs(every)) & links) >= 0.999 * len(links)
    assert set(pairs(few)) <= set(pairs(every)) and len(few) < len(every) / 2


def test_op5_different_texts_of_one_id(spark):
    """A document's links are those of all texts that come under its id, whichever of them is the least of its class."""
    say = lambda k: " ".join(f"w{k}x{j}" for j in range(100))
    near = lambda k: say(k).rsplit(" ", 2)[0]
    rows = [(5, say(0)), (5, say(1)), (6, near(0)), (7, near(1)), (8, say(2)), (8, ""), (9, say(2)), (3, say(3)), (9, near(3)), (10, say(4)), (None, say(0)), (5, say(0))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = minhash.near_duplicates(docs, Scratch(spark, "t5two"), 4, 80).collect()
    assert sorted((r.doc_id or -1, r.n_shingles) for r in found) == sorted((d or -1, max(0, len(t.split()) - 3)) for d, t in rows)
    group = {5: 5, 6: 5, 7: 5, 8: 3, 9: 3, 3: 3, 10: 10, None: None}
    assert all((r.component_id, r.kept) == (group[r.doc_id], group[r.doc_id] == r.doc_id) for r in found)


def test_op4_sketches_are_bounded_and_merge(spark):
    """A bucket is at most a 32nd wide, whatever the value, and merged sketches are the sketch of the union."""
    rng = random.Random(9)
    rows = [(rng.choice("ab"), rng.choice("xy"), int(2 ** rng.uniform(0, 40)), 3, 7, False) for _ in range(3000)]
    m = spark.createDataFrame(rows, "lang string, source string, m_symbols long, m_dup_lines long, m_word_len long, base_failed boolean")
    s = quality_rules.sketches(m).where("measure = 'm_symbols'")
    top = {r.bucket: r.n for r in s.where("level = 2").collect()}
    assert sum(top.values()) == len(rows) and len(top) <= 64 + 32 * 40
    want = defaultdict(int)
    for r in rows:
        cut = max(0, r[2].bit_length() - 6)
        want[r[2] >> cut << cut] += 1
        assert (r[2] >> cut << cut) >= r[2] * 31 / 32
    assert top == want
    per = s.where("level = 0").groupBy("bucket").sum("n").collect()
    assert {r[0]: r[1] for r in per} == top


def test_op6_classifier(spark, empty):
    rng = random.Random(3)
    words = ["".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(300)]
    good = lambda: " ".join(rng.choice(words) for _ in range(80))
    rows = [(k, good() if k % 3 else " ".join(w.upper() + "!!" for w in good().split())) for k in range(400)] + [(1000, None), (1001, "")]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(k, int(k % 3 > 0), 0) for k, _ in rows if k < 400] + [(5, None, 0)], "doc_id long, quality int, toxic int")
    told = classifier.classify(d, labels).collect()
    held = [r for r in told if r.held_out and r.doc_id < 400]
    assert held and sum(r.predicted == (r.doc_id % 3 > 0) for r in held) >= 0.95 * len(held)
    assert all(0 <= r.score <= 1 for r in told) and len(told) == len(rows)
    assert {r.score for r in classifier.classify(d, labels.limit(0)).collect()} == {0.5}
    assert classifier.classify(empty, labels).count() == 0


def test_op7_mixing(spark, docs, empty):
    run = lambda d: mixing.mix(d, Scratch(spark, "t7"), rows_per_bucket=4, buckets_per_shelf=2).select("doc_id", "size", "source_size", "target", "taken")
    told = run(docs)
    assert _rows(told) == _sql(spark, "op7_mixing", documents=docs)
    assert all(r.taken <= 2 * r.size for r in told.collect())
    assert run(empty).count() == 0


def test_op8_url_reputation(spark):
    urls = ["http://WWW.Example.com/en/1", "https://a.example.com/en/2?x", "http://example.com/enx", "http://b.net/es/3#t", "http://net/fr/4", "http://notnet/fr/5", None, "nothing", "x://", "http://h.org/de/6/", "http://h.org?q", "http://com/"]
    pages = spark.createDataFrame([(k, u, "") for k, u in enumerate(urls * 2)], "page_id long, url string, html string")
    labels = spark.createDataFrame([(k, k % 2, 0) for k in range(7)] + [(2, None, 0)], "doc_id long, quality int, toxic int")
    told = url_reputation.judge(pages, labels, Scratch(spark, "t8"))
    assert _rows(told) == _sql(spark, "op8_url_reputation", pages=pages, labels=labels)
    by = {r.page_id: r for r in told.collect()}
    assert [by[k].rule for k in range(6)] == ["www.example.com/en/", "example.com/en/", "com/", "net/es/", "net/fr/", None]
    assert url_reputation.judge(pages, labels.limit(0), Scratch(spark, "t8e")).count() == len(urls) * 2
    assert url_reputation.judge(pages.limit(0), labels, Scratch(spark, "t8f")).count() == 0


def test_op9_nn_descent(spark):
    rng = np.random.default_rng(6)
    base = rng.standard_normal((300, 16))
    near = base[:40] + 0.05 * rng.standard_normal((40, 16))
    many = base[0] + 0.05 * rng.standard_normal((60, 16))
    x = np.concatenate([base, near, many, base[:5]]).astype(np.float32)
    rows = [(k, [float(a) for a in v], int(k % 2 == 0 and 1) if k < 300 else 1) for k, v in enumerate(x)]
    rows += [(900, None, 1), (901, [0.0] * 16, 1), (902, [float("nan")] * 16, 1), (903, [float(a) for a in x[0]], None), (904, [1.0, None] * 8, 1), (905, [1.0, 2.0], 1)]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    told = {r.vec_id: r for r in nn_descent.near_duplicates(t, Scratch(spark, "t9"), 0.93).collect()}
    assert len(told) == len(rows)
    ids = [r[0] for r in rows if r[0] < 900]
    v = x[: len(ids)].astype(np.float64)
    v /= np.linalg.norm(v, axis=1)[:, None]
    label = np.array([rows[k][2] for k in ids])
    link = (v @ v.T >= 0.93) & (label[:, None] == label[None, :])
    np.fill_diagonal(link, False)
    least = list(range(len(ids)))
    while True:
        after = [min([least[k], *(least[j] for j in np.flatnonzero(link[k]))]) for k in ids]
        if after == least:
            break
        least = after
    assert link.sum() and all((told[k].n_links, told[k].component_id, told[k].kept) == (link[k].sum(), least[k], least[k] == k) for k in ids)
    assert all((told[k].n_links, told[k].component_id) == (0, k) for k in range(900, 906))
    assert nn_descent.near_duplicates(t.limit(0), Scratch(spark, "t9e")).count() == 0


def test_op10_sharding(spark, docs, empty):
    rows = sharding.shard(docs.union(docs), Scratch(spark, "t10"), min_cell_rows=4).collect()
    size = lambda t: len((t or "").encode()) + 1
    assert len(rows) == 2 * docs.count() and sum(r.size for r in rows) == 2 * sum(size(r.text) for r in docs.collect())
    load, slots = defaultdict(int), defaultdict(list)
    for r in rows:
        load[r.shard] += r.size
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert max(load.values()) <= 1.005 * sum(load.values()) / 8 + 2 * max(r.size for r in rows)
    assert rows and {r.law for r in rows} == {"bytes"} and set(load) <= set(range(8))
    assert sharding.shard(empty, Scratch(spark, "t10e")).count() == 0


def test_op10_repeated_rows_are_dealt_one_by_one(spark):
    """4000 copies of one row, or rows without an id, spread like any other rows."""
    for key in (7, None):
        rows = [(key, "same text again")] * 4000 + [(k + 10, f"text number {k}") for k in range(4000)]
        told = sharding.shard(spark.createDataFrame(rows, "doc_id long, text string").repartition(5), Scratch(spark, "t10r")).collect()
        load = defaultdict(int)
        for r in told:
            load[r.shard] += r.size
        assert len(told) == 8000 and max(load.values()) <= 1.005 * sum(load.values()) / 8 + 8 * 20


def test_op10_walks_the_ring(spark):
    """Every row is on the first shard clockwise from its slot that is not full; the slots' owners come from the ring."""
    rng = random.Random(2)
    rows = [(k, "x" * rng.randint(0, 400) + str(rng.randint(0, 300))) for k in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    told = {r.doc_id: r.shard for r in sharding.shard(docs, Scratch(spark, "t10w"), min_cell_rows=4).collect()}
    choices = {r.slot: list(r.choices) for r in sharding.ring(spark).collect()}
    assert all(sorted(c) == list(range(8)) for c in choices.values())
    at = {r.doc_id: (r.slot, r.size) for r in sharding.placed(docs).collect()}
    load = defaultdict(int)
    for k, s in told.items():
        load[s] += at[k][1]
    cap, most = 1.005 * sum(load.values()) / 8, max(size for _, size in at.values())
    walked = 0
    for k, s in told.items():
        passed = choices[at[k][0]][: choices[at[k][0]].index(s)]
        walked += bool(passed)
        assert all(load[p] >= cap - most for p in passed)
    assert 0 < walked < 0.6 * len(rows) and max(load.values()) <= cap + 8 * most


def _cliques(dim, sizes, rng):
    """Unit vectors in pairs of tight groups whose centres are at 0.95, each pair far from the others."""
    out = []
    for n in sizes:
        a, b = rng.standard_normal((2, dim))
        a /= np.linalg.norm(a)
        b -= a * (a @ b)
        b /= np.linalg.norm(b)
        for c in (a, 0.95 * a + np.sqrt(1 - 0.95**2) * b):
            out.append(c + 0.03 / np.sqrt(dim) * rng.standard_normal((n, dim)))
    return np.concatenate(out)


@pytest.mark.parametrize("n,pairs", [(20, 1), (40, 8)])
def test_op9_links_between_full_lists(spark, n, pairs):
    """Lists are full of a vector's own group, yet the links to the other group count."""
    x = _cliques(32, [n] * pairs, np.random.default_rng(3))
    t = spark.createDataFrame([(k, [float(a) for a in v], 1) for k, v in enumerate(x)], "vec_id long, embedding array<float>, label int")
    told = {r.vec_id: r for r in nn_descent.near_duplicates(t, Scratch(spark, "t9f"), 0.93).collect()}
    for k in range(len(x)):
        first = k // (2 * n) * 2 * n
        assert (told[k].n_links, told[k].component_id, told[k].kept) == (2 * n - 1, first, k == first)


@pytest.mark.parametrize("batches", [1, 2])
def test_op1_repeated_rows(spark, docs, batches):
    """Rows of one id and text do not shadow each other, whether one task reads them or several."""
    told = lambda d, n: sorted(tuple(r) for r in suffix_dedup.digest(d, suffix_dedup.repeats(d, Scratch(spark, n), batches)).collect())
    want = told(docs, "t1o")
    assert any(r[2] for r in want)
    assert told(docs.union(docs), "t1u") == sorted(want + want)
    assert told(docs.union(docs).coalesce(1), "t1c") == sorted(want + want)


def test_op9_rare_links_with_a_poor_graph(spark, monkeypatch):
    """One pair among many vectors, which neither the graph nor a small sample meets, is found all the same."""
    x = np.random.default_rng(11).standard_normal((600, 48))
    x[599] = x[3] + 0.2 * np.linalg.norm(x[3]) / np.sqrt(48) * np.random.default_rng(12).standard_normal(48)
    t = spark.createDataFrame([(k, [float(a) for a in v], 1) for k, v in enumerate(x)], "vec_id long, embedding array<float>, label int")
    bare = lambda classes, *a, **how: spark.createDataFrame([(0, 1, -1.0)], "u long, v long, sim double")
    monkeypatch.setattr(nn_descent, "first_graph", bare)
    told = {r.vec_id: r for r in nn_descent.near_duplicates(t, Scratch(spark, "t9r"), 0.93, audited=5).collect()}
    assert [k for k in told if told[k].n_links] in ([3, 599], [599, 3]) and told[599].component_id == 3 and not told[599].kept
