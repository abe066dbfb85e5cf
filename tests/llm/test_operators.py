"""Every operator against brute force on small tables with nulls, empty texts, ties and clashing columns."""

from __future__ import annotations

import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pandas as pd
import pytest
import xxhash
from pyspark.sql import functions as F

from leafbias.llm import embedding_join, exact_dedup, lm_scoring, mixing, packing, pii, queries, simhash, substring_dedup, toxicity, training_order
from leafbias.llm.components import connected_components
from leafbias.llm.ngram_trie import EliasFano, NgramTrie, fine, fine_restored, quantised, restored
from leafbias.llm.suffix_array import common_prefixes, suffix_array

TEXTS = ["", None, " \t\n", "a", "A  b\tc d e", "a b c d e", "a b  c d e", "é😀 x" * 40, "word " * 3000, "the quick brown fox jumps over the lazy dog again and again", "same same", "same same"]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en" if i % 2 else None, f"src{i % 3}" if i % 5 else None, len(t or ""), "clash", 1) for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, kept string, length int")


@pytest.fixture(scope="module")
def none(docs):
    return docs.where("false")


def test_components(spark):
    rng = random.Random(5)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(180)] + [(0, k) for k in range(500, 560)] + [(7, 7)]
    lead = {}

    def find(x):
        while lead.get(x, x) != x:
            x = lead[x]
        return x

    for a, b in links:
        a, b = sorted((find(a), find(b)))
        lead[b] = a
    want = {x: find(x) for ab in links for x in ab if ab[0] != ab[1]}
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == want
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_embeddings(spark):
    rng = np.random.default_rng(1)
    base = rng.normal(size=(40, 16))
    v = np.concatenate([base, base[:20] + 0.05 * rng.normal(size=(20, 16)), base[:5], base[:3] * 1e150, base[3:6] * 1e-200])
    rows = [(i, x.tolist(), 0, True) for i, x in enumerate(v)]
    bad = [(1000, None), (1001, []), (1002, [0.0] * 16), (1003, [1.0, None] * 8), (1004, [float("nan")] * 16), (1005, [float("inf")] * 16), (1006, [1.0, 2.0]), (None, [1.0] * 16)]
    df = spark.createDataFrame(rows + [(i, x, 0, True) for i, x in bad], "vec_id long, embedding array<double>, label int, kept boolean")
    unit = v / np.abs(v).max(axis=1, keepdims=True)
    unit /= np.linalg.norm(unit, axis=1, keepdims=True)
    near = unit @ unit.T >= 0.95
    np.fill_diagonal(near, True)
    label = np.arange(len(v))
    while not np.array_equal(new := np.where(near, label, 10**6).min(axis=1), label):
        label = new
    for cell, block in ((4096, 4096), (8, 5)):
        got = {r.vec_id: r for r in embedding_join.near_vectors(df, cell=cell, block=block).collect()}
        for i in range(len(v)):
            assert (got[i].n_links, got[i].component_id, got[i].kept) == (near[i].sum() - 1, label[i], label[i] == i)
        for i, _ in bad:
            assert (got[i].n_links, got[i].component_id, got[i].kept) == (0, i, True)
    assert embedding_join.near_vectors(df.where("false")).count() == 0


def _luhn(s):
    return sum((x := int(c) * (1 + i % 2)) - 9 * (x > 9) for i, c in enumerate(reversed(s))) % 10 == 0


BASE = [
    ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda v: True),
    ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda v: all(int(x) <= 255 for x in v.split("."))),
    ("card", r"[0-9]([\x20-]?[0-9])+", lambda v: 13 <= len(re.sub("[^0-9]", "", v)) <= 19 and _luhn(re.sub("[^0-9]", "", v))),
    ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda v: 9 <= len(re.sub("[^0-9]", "", v)) <= 15),
]


def test_embeddings_of_clusters_replicate_little():
    """Pivots amid clusters: a vector of clustered data enters few other cells, of any number of clusters."""
    rng = np.random.default_rng(7)
    for clusters in (8, 40):
        centres = rng.normal(size=(clusters, 48))
        v = embedding_join.unit(np.repeat(centres, 2000 // clusters, axis=0) + 0.15 * rng.normal(size=(2000 // clusters * clusters, 48)))
        v = v[rng.permutation(len(v))]
        own = embedding_join.Pivots([x.tobytes() for x in embedding_join.spread_pivots(v[: 16 * clusters], clusters)], 0.95)
        home, enter = own.enter(v)
        assert enter.sum() < 0.5 * len(v) and np.bincount(home).max() < len(v) // 2
        taken = embedding_join.Pivots([x.tobytes() for x in v[:clusters]], 0.95).enter(v)[1]
        assert enter.sum() < 0.5 * taken.sum()


def test_pii_base(spark, docs, none):
    rng = random.Random(3)
    texts = ["".join(rng.choice("aB1.@-+ ()52%_é😀x,\n") for _ in range(rng.randrange(80))) for _ in range(300)]
    texts += ["4111 1111 1111 1111", "4111-1111-1111-1111 4111111111111111", "1.2.3.4.5.6.7.8", "0001.2.3.255 256.1.1.1", "a@b.c_d@e.f", "xx@y@z.com", "1" * 20000, "a" * 20000, "a@b" + ".c" * 9000, "+1" * 300, "😀+49 301234567é"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in pii.digest(df).collect():
        spans = [(k, m.start(), m.end()) for k, p, ok in BASE for m in re.finditer(p, texts[r.doc_id]) if ok(m.group())]
        text = ",".join(f"{k}:{s}:{e}" for k, s, e in spans)
        assert r.base_sha256 == hashlib.sha256(text.encode()).hexdigest() and r.spans.startswith(text)
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(x[0] == k for x in spans) for k, _, _ in BASE]
    assert pii.digest(docs).count() == len(TEXTS) and pii.digest(none).count() == 0


def test_pii_terms(spark):
    rows = [(i, f"note {i} the agent Blackbird wrote from bird@mail.example.com with common words {i}") for i in range(6)]
    rows += [(100 + i, f"many words with common things and the note number {i}") for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r for r in pii.digest(df).collect()}
    s = rows[2][1].index("Blackbird")
    assert f"term_removed:{s}:{s + 9}" in got[2].spans and got[2].n_terms >= 1
    assert f":{rows[2][1].index('common')}:" not in got[2].spans and got[150].n_terms == 0
    clean = {r.doc_id: r.text for r in pii.sanitise(df).collect()}
    assert "Blackbird" not in clean[2] and "<EMAIL>" in clean[2] and clean[150] == rows[6 + 50][1]


def test_pii_terms_whole_documents(spark):
    """Against brute force: rare entities, copies, far, short and numeric terms, every occurrence."""
    far = "common words " * 20
    once = f"Zorro met 77x at noon {far}write to solo@mail.example.org or x {far}and zorro again"
    copied = f"the qq file {far} call +49 30 1234567 now"
    texts = [once, copied, copied, "é1.2.3.4 rare 1.2.3.4 éa@b.cd é"] + [f"the common words and a file or x to write at noon {i % 7}" for i in range(60)] + ["", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    base, terms = [], []
    for t in texts:
        t = t or ""
        spans = [(k, m.start(), m.end(), m.group()) for k, p, ok in BASE for m in re.finditer(p, t) if ok(m.group())]
        for _, s, e, _ in spans:
            t = t[:s] + " " * (e - s) + t[e:]
        base.append({f"{k}:{v.lower()}" for k, _, _, v in spans})
        terms.append([(m.group().lower(), m.start(), m.end()) for m in re.finditer(r"[^\W_]+", t)])
    n_t, n_e, n_te = (collections.Counter(x for b, t in zip(base, terms) for x in of(b, {w for w, _, _ in t})) for of in (lambda b, t: t, lambda b, t: b, lambda b, t: [(w, e) for w in t for e in b]))
    share = {(w, e): math.log2(k * len(texts) / (n_t[w] * n_e[e])) / math.log2(len(texts) / n_e[e]) for (w, e), k in n_te.items()}
    for r in pii.digest(df).collect():
        best = [(s, e, max(share[w, x] for x in base[r.doc_id])) for w, s, e in terms[r.doc_id] if base[r.doc_id]]
        want = [f"term_{'removed' if b >= pii.REMOVE else 'generalised'}:{s}:{e}" for s, e, b in best if b >= pii.GENERALISE]
        assert [x for x in r.spans.split(",") if x.startswith("term_")] == want and r.n_terms == len(want)
    clean = {r.doc_id: r.text for r in pii.sanitise(df).collect()}
    assert "orro" not in clean[0] and "77x" not in clean[0] and "qq" not in clean[1] and "qq" not in clean[2] and clean[10] == texts[10]


def test_pii_secrets(spark):
    texts = ['set token = "04dbebab91ab85687d33" now', "API_KEY:abcdefgh12345678/+==", "the token of love is = sweet", "a secret = short1", None, "mytoken = 04dbebab91ab85687d33", "pwd='Aa0-_Aa0-_Aa0-_Aa0' token=x"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r for r in pii.digest(df).collect()}
    assert [got[i].n_secret for i in range(7)] == [1, 1, 0, 0, 0, 0, 1] and all(r.n_found == r.n_secret for r in got.values())
    assert got[0].spans == "secret:4:33" and got[1].spans == f"secret:0:{len(texts[1])}"
    assert {r.doc_id: r.text for r in pii.sanitise(df).collect()}[0] == 'set <SECRET>" now'


def test_pii_sanitise_after_shuffles(spark):
    """Spans meet their own text whatever the partitions; what is generalised keeps its kind."""
    texts = [f"person Bird{'abcd'[i % 40 // 10]}{'abcdefghij'[i % 10]} of code A{i % 40} no {i % 40} sees mail{i % 40}@x.example.org and goes" for i in range(200)] + [None, "", "plain words only"]
    df = spark.createDataFrame([(i, t, "c") for i, t in enumerate(texts)], "doc_id long, text string, base string")
    options = {"generalise": 0.9, "remove": 2.0}
    want = sorted((r.doc_id, r.text) for r in pii.sanitise(df, **options).collect())
    assert want[5][1] == "person <NAME> of code <CODE> no <NUMBER> sees <EMAIL> and goes" and want[202][1] == "plain words only"
    for parts in (1, 7):
        again = pii.sanitise(df.repartition(parts, F.rand(parts)), **options)
        assert sorted((r.doc_id, r.text) for r in again.collect()) == want
    assert pii.sanitise(df.where("false")).count() == 0


def _lm(texts: list[tuple[int, str]], order: int) -> dict[int, tuple]:
    """(held out, tokens, known, N, base, score) of each text by plain counting."""
    lines = {i: [None, *re.findall(r"[^\x20\x09-\x0D]+", t.translate({k: k + 32 for k in range(65, 91)})), None] for i, t in texts}
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in lines}
    c, pairs, after = collections.Counter(), collections.Counter(), collections.defaultdict(collections.Counter)
    for i, t in lines.items():
        if not held[i]:
            c.update(t[1:])
            pairs.update(zip(t, t[1:]))
            for k in range(2, len(t)):
                after[t[k - 2], t[k - 1]][t[k]] += 1
    n, v = sum(c.values()), len(c)

    def p(t, k):
        single = (c[t[k]] + 1) / (n + v + 1)
        two = (pairs[t[k - 1], t[k]] + lm_scoring.PRIOR * single) / (c[t[k - 1]] + lm_scoring.PRIOR)
        seen = after[t[k - 2], t[k - 1]] if order == 3 and k > 1 else None
        if not seen:
            return two
        total = sum(seen.values())
        share = {w: float(restored(quantised(np.log10((m - 0.75) / total)))) for w, m in seen.items()}
        left = float(fine_restored(fine(np.log10(max(1 - sum(share.values()), 1e-7)))))
        return share.get(t[k], 0.0) + left * two

    return {
        i: (held[i], len(t) - 1, sum(c[w] > 0 for w in t[1:]), n, sum(math.log10((c[w] + 1) / (n + v + 1)) for w in t[1:]), sum(math.log10(p(t, k)) for k in range(1, len(t))))
        for i, t in lines.items()
    }


def test_lm(spark, docs, none):
    texts = [(r.doc_id, r.text or "") for r in docs.collect()] + [(100 + i, " ".join(random.Random(i).choices("a b c d e f G h".split(), [9, 5, 3, 3, 2, 2, 1, 1], k=i % 31))) for i in range(60)]
    texts += [(200, "once only here"), (201, "once only here too")]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    for order in (2, 3):
        want = _lm(texts, order)
        for size in (1 << 20, 300):
            got = {r.doc_id: tuple(r)[1:] for r in lm_scoring.lm_scores(df, block_bytes=size, order=order).collect()}
            assert got.keys() == want.keys()
            for i, w in want.items():
                assert got[i][:4] == w[:4]
                assert math.isclose(got[i][4], w[4], rel_tol=1e-9) and math.isclose(got[i][5], w[5], rel_tol=1e-9)
    assert lm_scoring.lm_scores(none).count() == 0
    assert lm_scoring.lm_scores(docs.withColumn("doc_id", F.lit(None).cast("long"))).count() == len(TEXTS)


def test_lm_long_words(spark):
    """Long words that a polynomial modulo 2^64 can't tell apart are two words."""
    bits = [bin(i).count("1") % 2 for i in range(2048)]
    one, two = "".join("ab"[b] for b in bits), "".join("ba"[b] for b in bits)
    df = spark.createDataFrame([(0, one), (1, one), (3, two)], "doc_id long, text string")
    got = {r.doc_id: r for r in lm_scoring.lm_scores(df).collect()}
    want = _lm([(0, one), (1, one), (3, two)], 3)
    assert {i: (r.n_known, round(r.base_score, 9)) for i, r in got.items()} == {i: (w[2], round(w[4], 9)) for i, w in want.items()}


def test_lm_adds_up():
    """Over a vocabulary, the quantised shares of a context and what they leave over make one."""
    rng = np.random.default_rng(3)
    triples = np.unique(rng.integers(0, 50, 900).astype(np.uint64) << np.uint64(32) | rng.integers(0, 99, 900).astype(np.uint64))
    trie = lm_scoring.build_trie(np.arange(50, dtype=np.uint64), np.ones(50), triples, rng.integers(1, 9, len(triples)))
    parent = (triples >> np.uint64(32)).astype(int)
    assert np.allclose(np.bincount(parent, restored(trie.values[2]), 50) + fine_restored(trie.values[1]), 1, atol=3e-4)


def test_trie(tmp_path):
    rng = np.random.default_rng(2)
    for values in ([0], [5, 5, 5], np.sort(rng.integers(0, 2**63, 999)), np.sort(rng.integers(0, 2**64, 99, np.uint64)), np.arange(1000) // 7, []):
        v = np.array(values, np.uint64)
        held = EliasFano.encode(v)
        assert np.array_equal(held.decode(), v)
        ask = np.concatenate([v, v + np.uint64(1), rng.integers(0, 2**64, 50, np.uint64)])
        first = {x: i for i, x in reversed(list(enumerate(v.tolist())))}
        assert held.find(ask).tolist() == [first.get(x, -1) for x in ask.tolist()]
    grams = np.unique(rng.integers(0, 12, (400, 3)), axis=0)
    two = np.unique(grams[:, :2], axis=0)
    one = np.unique(grams[:, 0])
    parent = np.array([np.flatnonzero((two == g[:2]).all(axis=1))[0] for g in grams])
    codes = rng.integers(1, 255, len(grams)).astype(np.uint8)
    trie = NgramTrie.build(one.astype(np.uint64) * 7 + 2**60, (np.searchsorted(one, two[:, 0]), two[:, 1] * 7), (parent, grams[:, 2] * 7), values=[codes])
    (tmp_path / "trie").write_bytes(trie.to_bytes())
    trie = NgramTrie.from_bytes(np.memmap(tmp_path / "trie", np.uint8, "r"))
    every = np.stack(np.meshgrid(*[np.arange(13)] * 3, indexing="ij"), -1).reshape(-1, 3)
    found = trie.find(every[:, 0].astype(np.uint64) * 7 + 2**60, every[:, 1] * 7, every[:, 2] * 7)
    at = {tuple(g): i for i, g in enumerate(grams.tolist())}
    assert found.tolist() == [at.get(tuple(g), -1) for g in every.tolist()]
    assert np.array_equal(trie.values[0], codes)


def test_exact_dedup(spark, docs, none):
    for part in (None, F.lit(True), F.lit(False), F.col("doc_id") > 4):
        got = {r.doc_id: r for r in exact_dedup.exact_dedup(docs, part).collect()}
        groups = collections.defaultdict(list)
        for i, t in enumerate(TEXTS):
            groups[re.sub(r"[\x20\x09-\x0D]+", " ", t or "")].append(i)
        for t, ids in groups.items():
            for i in ids:
                r = got[i]
                assert (r.keep_id, r.group_size, r.kept, r.text_sha256) == (ids[0], len(ids), i == ids[0], hashlib.sha256(t.encode()).hexdigest())
    assert exact_dedup.exact_dedup(none).count() == 0
    kept = exact_dedup.keep_first(docs)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {ids[0] for ids in groups.values()}


def test_exact_dedup_checks_bytes_of_null_ids(spark):
    """Representatives without an id are compared byte by byte as others are."""
    df = spark.createDataFrame([(None, "same  text"), (None, "same text"), (3, "same text"), (None, "other"), (5, "last"), (9, "last")], "doc_id long, text string")
    rows = exact_dedup.digests(df).withColumn("old", F.coalesce(F.col("doc_id") > 4, F.lit(True)))
    came = exact_dedup.admit(exact_dedup.build_snapshot(rows.where("old")), rows.where("not old"), df).collect()
    assert [(r.new_id, r.new_n, r.old_id, r.old_n, r.same) for r in came] == [(3, 1, None, 2, True)]
    got = sorted(((r.doc_id, r.keep_id, r.group_size, r.kept) for r in exact_dedup.exact_dedup(df).collect()), key=str)
    assert got == sorted([(None, 3, 3, False), (None, 3, 3, False), (3, 3, 3, True), (None, None, 1, True), (5, 5, 2, True), (9, 5, 2, False)], key=str)


def test_fuse_filter():
    rng = np.random.default_rng(4)
    for n in (0, 1, 2, 10, 1000, 50_000):
        keys = rng.integers(0, 2**63, n).astype(np.uint64)
        f = exact_dedup.FuseFilter.from_bytes(exact_dedup.FuseFilter.build(keys).to_bytes())
        assert f.has(keys).all()
        if n:
            assert f.has(rng.integers(0, 2**63, 20_000).astype(np.uint64)).mean() < 0.02


def test_simhash(spark, docs, none):
    rng = random.Random(8)
    base = [" ".join(rng.choices([f"w{k}" for k in range(300)], k=150)) for _ in range(12)]
    texts = [r.text for r in docs.collect()] + base + [" ".join(w if rng.random() > 0.004 else "edit" for w in rng.choice(base).split()) for _ in range(120)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")

    def fp(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({i: i + 32 for i in range(65, 91)}))
        if not w:
            return 0
        h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]), 42) for i in range(max(1, len(w) - 2))]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    prints = np.array([fp(t) for t in texts], np.uint64)
    near = np.bitwise_count(prints[:, None] ^ prints[None]) <= 2
    label = np.arange(len(texts))
    while not np.array_equal(new := np.where(near, label, 10**6).min(axis=1), label):
        label = new
    got = {r.doc_id: r for r in simhash.simhash_groups(df).collect()}
    assert [got[i].fingerprint for i in range(len(texts))] == [f"{x:016x}" for x in prints.tolist()]
    assert [got[i].component_id for i in range(len(texts))] == label.tolist()
    assert simhash.simhash_groups(none).count() == 0
    assert {r.doc_id for r in simhash.keep_one(df).collect()} == set(label.tolist())


def test_simhash_large_cell(monkeypatch):
    monkeypatch.setattr(simhash, "BLOCK", 64)
    rng = np.random.default_rng(6)
    f = np.unique(np.concatenate([np.uint64(1) << rng.integers(0, 64, 200).astype(np.uint64), rng.integers(0, 2**63, 400).astype(np.uint64)]))
    near = np.bitwise_count(f[:, None] ^ f[None]) <= 2
    label = np.arange(len(f))
    while not np.array_equal(new := np.where(near, label, 10**6).min(axis=1), label):
        label = new
    a, b = simhash.spanning(f)
    lead = {int(x): int(x) for x in f}

    def find(x):
        while lead[x] != x:
            x = lead[x]
        return x

    for x, y in zip(a.tolist(), b.tolist()):
        lead[find(x)] = find(y)
    assert len({find(int(x)) for x in f}) == len(set(label.tolist()))


def test_toxicity(spark, docs, none):
    rng = random.Random(2)
    clean = [" ".join(rng.choices([f"w{k}" for k in range(400)], k=12)) for _ in range(4000)]

    def text(toxic):
        s = [rng.choice(clean) for _ in range(rng.randrange(2, 15))]
        if toxic:
            s.insert(rng.randrange(len(s)), "you " + rng.choice(["grawl", "grawlix", "snarf"]) + " of a " + rng.choice(clean))
        return ". ".join(s)

    marks = [int(rng.random() < 0.3) for _ in range(500)]
    rows = [(i, text(y)) for i, y in enumerate(marks)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1, y) for i, y in enumerate(marks)] + [(9999, 0, 1)], "doc_id long, quality int, toxic int")
    model = toxicity.train(df, labels)
    got = {r.doc_id: r for r in toxicity.toxicity(df, model).collect()}
    assert all(got[i].held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i in got)
    test = [i for i in got if got[i].held_out]
    assert np.mean([got[i].predicted == marks[i] for i in test]) > 0.97
    found = [r.sentence for r in toxicity.offending(df, model).collect()]
    assert found and all(re.search("grawl|snarf", s) for s in found)
    kept = toxicity.keep_clean(df, labels)
    assert kept.columns == df.columns
    for d in (docs, none):
        scores = toxicity.toxicity(d, model).collect()
        assert len(scores) == d.count() and all(0 <= r.score <= 1 for r in scores)
    assert toxicity.train(none, labels).score("any text") < 0.5


def test_toxicity_of_long_texts():
    """Length alone makes no text toxic: clean sentences, cue-free or as in training, in any number."""
    rng = random.Random(9)
    clean = [". ".join(" ".join(rng.choices("the sea was calm and we had bread with tea".split(), k=7)) for _ in range(12)) for _ in range(120)]
    toxic = [t + f". you vile{rng.randrange(9)} scum, {rng.choice(['get lost', 'go away'])}" for t in clean[:60]]
    model = toxicity.fit(toxic + clean[60:], [1] * 60 + [0] * 60)
    assert min(model.score(t) for t in toxic) > 0.5 > max(model.score(t) for t in clean)
    assert model.score("We had bread by the sea. " * 100_000) < 0.01
    assert model.score(". ".join(clean) * 20) < 0.01
    assert model.score("We had bread by the sea. " * 300 + toxic[0]) > 0.5


def test_mixing(spark, docs, none):
    rng = random.Random(1)
    rows = [(i, "t " * rng.randrange(1, 40), rng.choice(["en", "fr"]), rng.choice(["src1", "src1", "src1", "src2", "src31"])) for i in range(3000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    n = {i: len(t.split()) for i, t, _, _ in rows}
    total = sum(n.values())
    got = mixing.mixed(df, share=0.5).collect()
    assert abs(sum(r.take for r in got) - 0.5 * total) < 8  # a token at most for each leaf
    assert sum(r.take < r.n_tokens for r in got) <= 6
    weights = {("domain1",): 1.0, ("domain2",): 1.0, ("domain3",): 0.0}
    got = mixing.mixed(df, share=0.6, weights=weights, max_epochs=1).collect()
    supply = collections.Counter()
    for i, _, _, s in rows:
        supply["domain" + s[3]] += n[i]
    have = collections.Counter()
    for r in got:
        have[r.domain] += r.take
    assert have["domain3"] == 0 and abs(have["domain2"] - min(supply["domain2"], 0.3 * total)) < 3
    assert abs(have["domain1"] - (0.6 * total - have["domain2"])) < 6
    got = mixing.mixed(df, share=1.5, max_epochs=2).collect()
    assert abs(sum(r.take for r in got) - 1.5 * total) < 8
    assert max(collections.Counter((r.doc_id, r.epoch) for r in got).values()) == 1
    assert mixing.mixed(none).count() == 0
    assert mixing.mixed(docs, share=2.0, max_epochs=2).where("n_tokens > 0").count() == 2 * sum(bool((t or "").split()) for t in TEXTS)


def test_mixing_against_sql(spark, docs):
    """The selection, with nulls, ties, empty texts and a leaf that is short, equals its SQL."""
    import duckdb
    import pandas as pd

    rng = random.Random(4)
    rows = [(i, " w" * rng.randrange(0, 30) if i % 50 else None, rng.choice(["en", "en", "fr", None]), rng.choice(["src1", "src1", "src1", "src10", "src2", "src31", "web", None])) for i in range(1500)]
    rows += [(7, "one two", "en", "src1"), (7, "one two", "en", "src1")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    con = duckdb.connect()
    con.register("documents", pd.DataFrame(rows, columns=["doc_id", "text", "lang", "source"]))
    for share in (0.2, 0.6, 1.3):
        want = con.execute(f"SELECT doc_id, domain, lang, source, epoch, n_tokens, take FROM ({mixing.mixed_sql(share)}) q").fetchall()
        got = [tuple(r) for r in mixing.mixed(df, share=share, weights=mixing.TARGETS).collect()]
        assert collections.Counter(got) == collections.Counter(want) and len(got) > 100


def test_budgets_against_filling(spark):
    leaves = [("d1", "en", "a", 100), ("d1", "en", "b", 10), ("d1", "fr", "c", 50), ("d2", "en", "d", 500), ("d2", None, None, 5)]
    df = spark.createDataFrame(leaves, "domain string, lang string, source string, tokens long")
    weights = {("d1",): 3.0, ("d2",): 1.0, ("d1", "en"): 1.0, ("d1", "fr"): 1.0, ("d2", "en"): 1.0, ("d2", None): 1.0}
    weights |= {(d, la, s): 1.0 for d, la, s, _ in leaves}
    got = {r.source: r.budget for r in mixing.budgets(df, F.lit(0.3), weights, max_epochs=1).collect()}
    # 199.5: d1 149.625 of 160, d2 49.875; d1: 74.8 each, fr only 50, the rest 99.625 to en; en: b 10, a 89.625
    want = {"a": 89.625, "b": 10.0, "c": 50.0, "d": 44.875, None: 5.0}
    assert all(math.isclose(got[k], v, abs_tol=1e-6) for k, v in want.items())


def _repeats(texts, length):
    data = [(t or "").encode() for t in texts]
    seen = collections.Counter(b[i : i + length] for b in data for i in range(len(b) - length + 1))
    out = []
    for b in data:
        m = np.zeros(len(b), bool)
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] > 1:
                m[i : i + length] = True
        out.append((len(b), int(m.sum()), int((np.diff(np.concatenate([[0], m.astype(int)])) == 1).sum()), hashlib.sha256(np.frombuffer(b, np.uint8)[~m].tobytes()).hexdigest()))
    return out


def test_substring_dedup(spark, none):
    rng = random.Random(1)
    base = ["".join(rng.choice("abcdé ") for _ in range(rng.randrange(1, 300))) for _ in range(12)]
    texts = ["".join(rng.choice([rng.choice(base), "x" * rng.randrange(60), "ab" * rng.randrange(40), "".join(rng.choice("abcd") for _ in range(20))]) for _ in range(rng.randrange(6))) for _ in range(100)]
    texts += ["z" * 500, "", None, "q" * 39, "pq" * 300, texts[0], texts[1]]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = _repeats(texts, 40)
    for options in ({}, {"large": 2, "shard_bytes": 500}):
        got = {r.doc_id: tuple(r)[1:5] for r in substring_dedup.substring_dedup(df, length=40, gram=16, **options).collect()}
        assert [got[i] for i in range(len(texts))] == want
    assert substring_dedup.substring_dedup(none).count() == 0
    assert {r.doc_id: len(r.data) for r in substring_dedup.without_repeats(df, length=40, gram=16).collect()} == {i: w[0] - w[1] for i, w in enumerate(want)}


def test_suffix_array():
    rng = np.random.default_rng(0)
    for text in (b"", b"a", b"banana", b"\0\0\0", bytes(rng.integers(0, 3, 500, dtype=np.uint8)), b"ab" * 300):
        t = np.frombuffer(text, np.uint8)
        order = suffix_array(t, 1 << 12)
        assert order.tolist() == sorted(range(len(text)), key=lambda i: text[i:])
        if len(text):
            lcp = common_prefixes(t, order, [(0, len(text))], 50)
            for a, b in zip(order[:-1], order[1:]):
                n = 0
                while n < 50 and max(a, b) + n < len(text) and text[a + n] == text[b + n]:
                    n += 1
                assert lcp[b] == n


def test_training_order(spark, docs, none):
    for n in (1, 2, 3, 10, 1000, 4097):
        f = training_order.Feistel(n)
        s = f.slot(np.arange(n))
        assert sorted(s.tolist()) == list(range(n)) and np.array_equal(f.number(s), np.arange(n))
    made = training_order.shards(docs, length=64, shard=10).cache()
    listed = training_order.listing(made).orderBy("slot").collect()
    assert [r.slot for r in listed] == list(range(len(listed)))
    rows = list(training_order.read_from(made, 7, shard=10))
    assert [r[0] for r in rows] == list(range(7, len(listed)))
    whole = collections.defaultdict(dict)
    for _, d, p, ids in training_order.read_from(made, 0, shard=10):
        whole[d][p] = ids
    for i, t in enumerate(TEXTS):
        want = packing.encoder().tokenizer.encode(t or "", add_special_tokens=False).ids + [packing.END]
        assert [x for p in sorted(whole[i]) for x in whole[i][p]] == want
    assert training_order.listing(training_order.shards(none)).count() == 0


def test_training_order_saved(spark, docs, tmp_path, monkeypatch):
    """The query saves whole shards and lists what it reads again."""
    paths = []
    save = training_order.save
    monkeypatch.setattr(training_order, "save", lambda made, path: (paths.append(path), save(made, path)))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    listed = queries.op9_training_order(spark, str(tmp_path)).orderBy("slot").collect()
    stored = spark.read.parquet(paths[0])
    assert [r[1:3] for r in training_order.read_from(stored)] == [(r.doc_id, r.piece) for r in listed] and len(listed) >= len(TEXTS)
    assert all(zlib.crc32(np.array(ids, "<u4").tobytes()) == r.ids_crc32 for (_, _, _, ids), r in zip(training_order.read_from(stored), listed))


def test_training_order_is_of_the_documents(spark, docs, monkeypatch):
    """Slots don't depend on partitions or on the order of rows, and ids don't move to be numbered."""
    monkeypatch.setattr(training_order, "BUCKET_ROWS", 20)
    more = docs.select("doc_id", "text").union(spark.range(300).selectExpr("id + 1000 AS doc_id", "repeat(concat('w', id % 7, ' '), id % 90) AS text")).union(docs.select("doc_id", "text").limit(3))
    want = None
    for parts in (1, 4, 13):
        made = training_order.shards(more.repartition(parts, F.rand(parts)), length=64, shard=16)
        got = sorted(map(tuple, training_order.listing(made).collect()))
        want = want or got
        assert got == want and [r[0] for r in got] == list(range(len(got)))
    made = training_order.staged_by_task(training_order.pieces(more, 64, id_bytes=2))
    rows, _ = training_order.in_order(made)
    lines = rows.hint("merge")._jdf.queryExecution().executedPlan().toString().splitlines()
    scan = next(i for i, line in enumerate(lines) if "FileScan" in line and ",ids#" in line)
    depth = lines[scan].index("FileScan")
    assert "Exchange" not in "".join(line for line in lines[:scan] if line.find("Exchange") in range(depth))


def test_training_order_files(spark, docs, none, tmp_path):
    """Fixed-stride files: any slot is one seek away, and a second run leaves whole files."""
    made = training_order.shards(docs, length=64, shard=10).cache()
    want = list(training_order.read_from(made, 0, shard=10))
    for _ in range(2):
        index = training_order.save_files(made, str(tmp_path / "order"))
    assert index.agg(F.sum("n")).first()[0] == len(want)
    for slot in (0, 1, 9, 10, 13, len(want) - 1):
        assert list(training_order.read_files(str(tmp_path / "order"), slot)) == want[slot:]
    row = index.where("shard = 1").first()
    raw = (tmp_path / "order" / row["name"]).read_bytes()
    assert len(raw) == row["n"] * row.stride and training_order.record(raw, 3 * row.stride, row.id_bytes) == want[13][1:]
    assert not [p for p in (tmp_path / "order").iterdir() if p.name.startswith(".shard")]


def test_packing(spark, docs, none):
    tokenizer = packing.encoder().tokenizer
    texts = [r.text or "" for r in docs.collect()] + ["́x \x1c\x1d y z İSTANBUL ΣΑΣ é", "don't WE'LL 12345 --- ß ﬁ"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = packing.pack(df, capacity=256).collect()
    for i, t in enumerate(texts):
        ids = tokenizer.encode(t, add_special_tokens=False).ids + [1]
        mine = sorted((r.piece, r.start, r.length, r.ids_crc32) for r in got if r.doc_id == i)
        assert mine == [(k, k * 256, len(c), zlib.crc32(np.array(c, "<u4").tobytes())) for k, c in enumerate(ids[j : j + 256] for j in range(0, len(ids), 256))]
    _placed(got, 256)
    full = packing.sequences(df, packing.pack(df, capacity=256), capacity=256).collect()
    assert sum(len(r.ids) for r in full) == sum(r.length for r in got) and max(len(r.ids) for r in full) <= 256
    assert packing.pack(none).count() == 0


def _placed(rows, capacity):
    held = collections.defaultdict(list)
    for r in rows:
        held[r.sequence_id].append((r.offset, r.length))
    for parts in held.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    return len(held)


def test_minimum_slack():
    rng = random.Random(0)
    for _ in range(20):
        counts = collections.Counter(rng.randrange(1, 101) for _ in range(rng.randrange(1, 400)))
        made = packing.minimum_slack(dict(counts), 100)
        used = collections.Counter()
        for combination, times in made:
            assert sum(n * k for n, k in combination) <= 100
            for n, k in combination:
                used[n] += k * times
        assert used == counts
        rooms: list[int] = []  # best fit decreasing
        for n in sorted(counts.elements(), reverse=True):
            if fit := [r for r in rooms if r >= n]:
                rooms[rooms.index(min(fit))] -= n
            else:
                rooms.append(100 - n)
        assert sum(t for _, t in made) <= len(rooms) + max(1, len(rooms) // 50)


def _passages(texts: list[str | None], words: int) -> list[tuple[int, int]]:
    """Of each text, the runs of words covered by strings of ``words`` words that another text holds too."""
    held = collections.defaultdict(set)
    split = [(t or "").encode().split() for t in texts]
    for i, w in enumerate(split):
        for k in range(len(w) - words + 1):
            held[tuple(w[k : k + words])].add(i)
    out = []
    for w in split:
        m = np.zeros(len(w) + 1, bool)
        for k in range(len(w) - words + 1):
            if len(held[tuple(w[k : k + words])]) > 1:
                m[k : k + words] = True
        out.append((int((np.diff(np.concatenate([[0], m.astype(int)])) == 1).sum()), int(m.sum())))
    return out


def test_passages(spark):
    rng = random.Random(5)
    bits = [" ".join(rng.choice("abcdefgh") for _ in range(rng.randrange(1, 40))) for _ in range(10)]
    texts = ["  ".join(rng.choice([rng.choice(bits), " ".join(rng.choice("abcdefgh") for _ in range(9))]) for _ in range(rng.randrange(5))) for _ in range(80)]
    texts += ["q " * 70, "q " * 12, "r " * 40, None, "", texts[3], texts[4]]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = _passages(texts, 12)
    assert sum(n for n, _ in want) > 20
    for options in ({}, {"large": 2, "shard_bytes": 800}):
        got = {r.doc_id: (r.n_passages, r.passage_words) for r in substring_dedup.substring_dedup(df, passage=12, phrase=4, **options).collect()}
        assert [got[i] for i in range(len(texts))] == want


def test_ranked_to_a_depth():
    from leafbias.llm.suffix_array import ranked

    rng = np.random.default_rng(3)
    for text in (rng.integers(97, 99, 400).astype(np.uint8), rng.integers(0, 2, 400).astype(np.uint8), np.frombuffer(b"ab" * 150, np.uint8), rng.integers(0, 3, 300).astype(np.uint64)):
        inside = np.zeros(len(text), bool)
        inside[20:120] = inside[130:250] = True
        for depth in (8, 13, 40):
            order, fresh = ranked(text, depth, inside)
            heads = [text[i : i + depth].tolist() for i in order]
            assert sorted(order.tolist()) == np.flatnonzero(inside).tolist() and heads == sorted(heads)
            assert fresh.tolist() == [i == 0 or heads[i] != heads[i - 1] for i in range(len(heads))]


def test_a_shard_hands_out_one_run_for_each_range():
    """A large group's runs don't grow with its segments, and merging them finds what its shards share."""
    rng, length, n, buckets = random.Random(8), 40, 120, 4
    bits = ["".join(rng.choice("abc") for _ in range(30)) for _ in range(6)]
    for words in (False, True):
        texts = ["".join(rng.choice(bits) for _ in range(2)) + str(i) for i in range(n)]
        data = [(np.frombuffer(t.encode(), np.uint8).astype(np.uint64) if words else np.frombuffer(t.encode(), np.uint8)).tobytes() for t in texts]
        rows = [(5, i, words, d, i, i, buckets) for i, d in enumerate(data)]
        shards = [pd.DataFrame(rows[k::3], columns=["anchor", "content", "words", "data", "low", "high", "buckets"]) for k in range(3)]
        marked = pd.concat([substring_dedup._shard(s, {words: length}) for s in shards])
        runs = marked[marked["bucket"] >= 0]
        assert 0 < len(runs) <= 3 * buckets
        ranges = pd.concat([marked[marked["bucket"] < 0], *[substring_dedup._merged(r, {words: length}) for _, r in runs.groupby("bucket")]])
        got = [set() for _ in texts]
        for c, lo, hi in zip(ranges["content"], ranges["lo"], ranges["hi"]):
            got[c] |= set(range(lo, hi))
        seen = collections.Counter(w for t in texts for w in ({t[i : i + length] for i in range(len(t) - length + 1)} if words else [t[i : i + length] for i in range(len(t) - length + 1)]))
        assert got == [{i + j for i in range(len(t) - length + 1) if seen[t[i : i + length]] > 1 for j in range(length)} for t in texts]
