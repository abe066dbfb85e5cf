"""The stages of the pipeline, each against what brute force keeps of its own input."""

from __future__ import annotations

import collections
import random
import re
import zlib

import duckdb
import numpy as np
import pandas as pd
import pytest
import xxhash

import corpus_pipeline
from leafbias.llm import mixing, packing, queries, toxicity
from leafbias.llm.common import documents

STAGES = dict(corpus_pipeline.STAGES)
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept boolean, key string"


def _texts() -> list[str | None]:
    rng = random.Random(12)
    words = [f"w{k}" for k in range(200)]
    base = [" ".join(rng.choices(words, k=120)) + "." for _ in range(40)]
    near = [b + (" more" if rng.random() < 0.5 else "") for b in base for _ in range(2)]
    vile = [f"{b} You utter vermin{rng.randrange(9)} filth." for b in base[:30]]
    return [*base, *near, *vile, *base[:9], "  " + base[0].replace(" ", "\t ", 3), None, "", "   ", "x", "x", "é" * 9000]


@pytest.fixture(scope="module")
def table(spark, tmp_path_factory):
    """Documents with nulls, ties, empty texts and columns whose names clash with those of the operators; labels beside them."""
    path = tmp_path_factory.mktemp("sf")
    rows = [(i, t, "en" if i % 3 else None, f"src{i % 4}" if i % 7 else None, len(t or ""), True, "k") for i, t in enumerate(_texts())]
    spark.createDataFrame(rows, SCHEMA).write.parquet(f"{path}/documents.parquet")
    labels = [(i, 1, int("vermin" in (t or ""))) for i, t in enumerate(_texts())]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return str(path)


def _rows(df):
    return sorted(map(tuple, df.collect()), key=lambda r: (r[0] is None, r[0], str(r)))


def test_toxicity_stage(spark, table):
    docs = documents(spark, table)
    kept = STAGES["toxicity"](spark, docs, table)
    assert kept.columns == docs.columns
    rows, toxic = _rows(docs), {i for i, t in enumerate(_texts()) if "vermin" in (t or "")}
    train = [(r[1], int(r[0] in toxic)) for r in rows if r[1] is not None and zlib.crc32(str(r[0]).encode()) % 5]
    train += [("", 0) for r in rows if r[1] is None and zlib.crc32(str(r[0]).encode()) % 5]
    model = toxicity.fit(*map(list, zip(*train)))
    assert _rows(kept) == [r for r in rows if model.score(r[1] or "") < 0.5]
    assert {r[0] for r in rows} - {r[0] for r in _rows(kept)} == toxic


def test_exact_stage(spark, table):
    docs = documents(spark, table)
    kept = STAGES["exact_dedup"](spark, docs, table)
    first = {}
    for r in _rows(docs):
        first.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", r[1] or ""), r)
    assert kept.columns == docs.columns and _rows(kept) == sorted(first.values())


def test_near_stage(spark, table):
    docs = documents(spark, table)
    kept = STAGES["simhash_near_dedup"](spark, docs, table)

    def fp(t):
        w = (t or "").lower().split()
        h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]), 42) for i in range(max(1, len(w) - 2))] if w else []
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0

    rows = _rows(docs)
    prints = np.array([fp(r[1]) for r in rows], np.uint64)
    near = np.bitwise_count(prints[:, None] ^ prints[None]) <= 2
    label = np.arange(len(rows))
    while not np.array_equal(new := np.where(near, label, 10**6).min(axis=1), label):
        label = new
    assert kept.columns == docs.columns and _rows(kept) == [rows[k] for k in sorted(set(label.tolist()))]


def test_mixing_stage(spark, table):
    docs = documents(spark, table)
    kept = STAGES["mixing"](spark, docs, table)
    con = duckdb.connect()
    con.register("documents", docs.toPandas())
    chosen = con.execute(f"SELECT DISTINCT doc_id FROM ({mixing.mixed_sql(0.8, {}, max_epochs=1).replace('CASE domain  ELSE', 'CASE WHEN true THEN')}) q WHERE 2 * take >= n_tokens").fetchall()
    assert kept.columns == docs.columns and {r[0] for r in _rows(kept)} == {c for (c,) in chosen}


def test_packing_stage(spark, table):
    docs = documents(spark, table)
    got = STAGES["packing"](spark, docs, table).toPandas()
    tokenizer, want = packing.encoder().tokenizer, {}
    for i, t in enumerate(_texts()):
        ids = np.array([*tokenizer.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        for k, s in enumerate(range(0, len(ids), 4096)):
            want[i, k] = (s, len(ids[s : s + 4096]), zlib.crc32(ids[s : s + 4096].tobytes()))
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in got.itertuples()} == want
    for _, g in got.sort_values("offset").groupby("sequence_id"):
        assert (g.offset.to_numpy() == np.concatenate([[0], np.cumsum(g.length)[:-1]])).all() and g.length.sum() <= 4096
    assert got.sequence_id.nunique() <= -(-got.length.sum() // 4096) + 1


@pytest.mark.parametrize("name", list(STAGES))
def test_stages_of_an_empty_table(spark, table, name):
    docs = documents(spark, table).where("false")
    out = STAGES[name](spark, docs, table)
    assert out.count() == 0 and (name == "packing" or out.columns == docs.columns)


def test_stages_with_null_ids(spark, table):
    """Rows without an id don't crash a stage, and no stage makes rows up."""
    docs = documents(spark, table).selectExpr("nullif(doc_id % 9, 4) AS doc_id", "text", "lang", "source", "n_chars", "kept", "key")
    held = collections.Counter(map(tuple, docs.collect()))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert not collections.Counter(map(tuple, stage(spark, docs, table).collect())) - held, name
    assert corpus_pipeline.STAGES[-1][1](spark, docs, table).count() >= sum(held.values())


def test_run_is_the_stages(spark, table):
    docs = documents(spark, table)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, table)
    columns = ["doc_id", "piece", "start", "length", "ids_crc32"]
    assert _rows(corpus_pipeline.run(spark, table).select(columns)) == _rows(docs.select(columns))
    assert corpus_pipeline.ORACLE_SQL is None and isinstance(docs.toPandas(), pd.DataFrame)


def test_every_operator_has_a_query():
    assert sorted(int(k[2:].split("_")[0]) for k in queries.QUERIES) == list(range(1, 11))
