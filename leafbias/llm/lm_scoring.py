"""LM scoring (operator 3): a sharded Elias-Fano n-gram trie that every text is scored by.

Counts cover all training documents and the model is never gathered in one place. Texts are
put into blocks, compressed, in the shared folder. A block sends each shard of the model
its distinct words, or its distinct pairs with their successors, with their counts, once; a
shard merges what all blocks send, builds its trie, searches it for the n-grams, and answers
every block; the block then scores its texts with the answers alone. What moves are the
distinct n-grams of blocks, there, as Elias-Fano codes, and a few bytes for each, back.

Probabilities: words p(w) = (c + 1) / (N + V + 1). Pairs with a prior of ``PRIOR`` tokens of
it, p(w | v) = (c(vw) + PRIOR p(w)) / (c(v) + PRIOR). At order three, triples by absolute
discounting, p(w | uv) = max(c(uvw) - D, 0) / c(uv) + g(uv) p(w | v), with the discounted share
quantised to one byte, and g(uv), the mass that the quantised shares of the context leave
over, to two: probabilities add up to one within 0.02 per cent. Every n-gram seen counts. A
text starts with one end token, so its first word has a context of one.

Words are dealt and known by XXH64, so that no word's successors meet in one place: pairs
are dealt by a hash of both words, of which a shard keeps ``IDENTITY`` bits beside its number,
and successors of a pair are known by 32 bits.

Null and empty texts are the end token alone. Rows that repeat count as often as they
stand. Without training documents N and V are zero and every word is unseen. An empty table
gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

import secrets
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, doc_table, give_back, mix64, staged, word_hashes
from .ngram_trie import SUCCESSOR, EliasFano, NgramTrie, fine, fine_restored, quantised, restored

FOLDS, HELD_OUT = 7, 2
#: Bytes of text in a block, and compressed bytes of blocks that a shard of pairs is meant for.
BLOCK_BYTES, SHARD_BYTES = 8 << 20, 6 << 20
DISCOUNT, PRIOR = 0.75, 4.0
#: Bits that tell pairs of one shard apart.
IDENTITY = 42
END = np.uint64(0x1D8AF066B2C3E4F5)
BASE = np.uint64(0x9E3779B97F4A7C15)


def trains(doc_id: int | None) -> bool:
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % FOLDS != HELD_OUT


def _pack(*arrays: np.ndarray, level: int = 1) -> bytes:
    return zstandard.ZstdCompressor(level=level).compress(struct.pack(f"<{len(arrays)}q", *(a.nbytes for a in arrays)) + b"".join(a.tobytes() for a in arrays))


def _unpack(data: bytes, *kinds: str) -> list[np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(data)
    sizes, at, out = struct.unpack_from(f"<{len(kinds)}q", raw), 8 * len(kinds), []
    for n, kind in zip(sizes, kinds):
        out.append(np.frombuffer(raw, np.uint8, n, at).view(kind))
        at += n
    return out


def blocks(docs: DataFrame, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """(block, payload): the texts with their ids, compressed; staged, so that block numbers hold."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        ids, texts, size = [], [], 0

        def close() -> dict:
            known = np.array([i is not None for i in ids], np.uint8)
            lengths = np.array([len(t) for t in texts], np.int64)
            payload = _pack(np.array([i or 0 for i in ids], np.int64), known, lengths, np.frombuffer(b"".join(texts), np.uint8), level=5)
            return {"block": [secrets.randbits(62)], "payload": [payload]}

        for batch in batches:
            for i, t in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()):
                ids.append(i)
                texts.append(t.encode().lower())
                size += len(texts[-1])
                if size >= block_bytes:
                    yield close()
                    ids, texts, size = [], [], 0
        if ids:
            yield close()

    return staged(arrow_map(doc_table(docs), work, "block long, payload binary"), "blocks")


def _count(at: np.ndarray, train: np.ndarray, n: int) -> np.ndarray:
    return np.bincount(at[train], minlength=n).astype(np.uint32)


class Block:
    """Tokens of a block: sorted distinct ``words`` and ``pairs`` by their hashes, ``triples`` as (pair, successor)."""

    def __init__(self, payload: bytes, order: int = 3):
        ids, known, lengths, raw = _unpack(payload, "<i8", "u1", "<i8", "u1")
        self.ids = [int(i) if k else None for i, k in zip(ids, known)]
        ends = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int64)
        hashes, many = word_hashes(pa.LargeStringArray.from_buffers(len(lengths), pa.py_buffer(ends), pa.py_buffer(raw)))
        self.sizes = many + 1
        stops = np.cumsum(self.sizes) - 1
        token = np.full(int(self.sizes.sum()), END, np.uint64)
        place = np.ones(len(token), bool)
        place[stops] = False
        token[place] = hashes
        self.begin = np.concatenate([[0], stops[:-1] + 1])
        train = np.repeat([trains(i) for i in self.ids], self.sizes)
        self.words, self.word = np.unique(token, return_inverse=True)
        self.word_counts = _count(self.word, train, len(self.words))
        before = np.concatenate([[END], token[:-1]])
        self.context = np.concatenate([[np.searchsorted(self.words, END)], self.word[:-1]])
        self.pairs, self.pair = np.unique(mix64(mix64(before) * BASE + token), return_inverse=True)
        self.pair_counts = _count(self.pair, train, len(self.pairs))
        #: Whether a token ends a triple: every one but a text's first.
        self.third = np.ones(len(token), bool)
        self.third[self.begin] = False
        self.third &= order == 3
        key = np.concatenate([[0], self.pair[:-1]]).astype(np.uint64) << np.uint64(8 * SUCCESSOR) | token >> np.uint64(32)
        self.triples, self.triple = np.unique(key[self.third], return_inverse=True)
        self.triple_counts = _count(self.triple, train[self.third], len(self.triples))

    def ranges(self, shards: int) -> Iterator[tuple[int, int, int, int, int]]:
        """(shard, first and last word or pair, first and last triple): shards of words come before those of pairs."""
        w = np.searchsorted(shard_of(self.words, shards), np.arange(shards + 1)).tolist()
        p = np.searchsorted(shard_of(self.pairs, shards), np.arange(shards + 1))
        t = np.searchsorted(self.triples, p.astype(np.uint64) << np.uint64(8 * SUCCESSOR)).tolist()
        p = p.tolist()
        for s in range(shards):
            if w[s + 1] > w[s]:
                yield s, w[s], w[s + 1], 0, 0
        for s in range(shards):
            if p[s + 1] > p[s]:
                yield shards + s, p[s], p[s + 1], t[s], t[s + 1]


def shard_of(hashes: np.ndarray, shards: int) -> np.ndarray:
    return ((hashes >> np.uint64(32)) * np.uint64(shards) >> np.uint64(32)).astype(np.int64)


def identities(hashes: np.ndarray, shard: int, shards: int) -> np.ndarray:
    """What a shard knows pairs by: their hashes from its first one on, as far as ``IDENTITY`` bits tell them apart."""
    wide = (1 << 64) // shards
    first = -(-(shard << 32) // shards) << 32
    return (hashes - np.uint64(first)) >> np.uint64(max(0, wide.bit_length() - IDENTITY))


def requests(made: DataFrame, shards: int, order: int = 3) -> DataFrame:
    """(shard, block, body): distinct words, pairs and triples of each block with training counts."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            for block, payload in zip(batch.column("block").to_pylist(), batch.column("payload").to_pylist()):
                b, rows = Block(payload, order), []
                for s, a, z, t0, t1 in b.ranges(shards):
                    if s < shards:
                        body = _pack(*EliasFano.encode(b.words[a:z]).arrays(), b.word_counts[a:z])
                    else:
                        own = EliasFano.encode(identities(b.pairs[a:z], s - shards, shards))
                        after = EliasFano.encode(b.triples[t0:t1] - (np.uint64(a) << np.uint64(8 * SUCCESSOR)), SUCCESSOR, 0)
                        body = _pack(*own.arrays(), b.pair_counts[a:z], *after.arrays(), b.triple_counts[t0:t1])
                    rows.append((s, block, body))
                    if len(rows) >= 64:
                        yield dict(zip(("shard", "block", "body"), map(list, zip(*rows))))
                        rows = []
                if rows:
                    yield dict(zip(("shard", "block", "body"), map(list, zip(*rows))))
                b = rows = None

    return arrow_map(made, work, "shard int, block long, body binary")


_CODE = ("<u8", "u1", "u1")


def _merge(parts: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct values of all parts, with the sums of their counts."""
    every, at = np.unique(np.concatenate(parts), return_inverse=True)
    return every, np.bincount(at, np.concatenate(counts), len(every)).astype(np.int64)


def _words_answered(pdf: pd.DataFrame) -> list[tuple]:
    got = [_unpack(x, *_CODE, "<u4") for x in pdf["body"]]
    asked = [EliasFano.of(g[:3]).decode() for g in got]
    words, counts = _merge(asked, [g[3] for g in got])
    trie = NgramTrie.from_bytes(NgramTrie.build(words, values=[counts.astype(np.uint32)]).to_bytes())
    total, known = int(counts.sum()), int((counts > 0).sum())
    return [(block, total, known, _pack(trie.values[0][trie.find(x)])) for block, x in zip(pdf["block"], asked)]


def build_trie(pairs: np.ndarray, counts: np.ndarray, triples: np.ndarray, triple_counts: np.ndarray, discount: float = DISCOUNT) -> NgramTrie:
    """The trie of a shard of pairs: counts and left-over mass of pairs, discounted shares of the triples seen.

    ``triples`` are sorted (index of the pair << 32 | successor).
    """
    seen = triple_counts > 0
    triples, c = triples[seen], triple_counts[seen]
    parent = (triples >> np.uint64(8 * SUCCESSOR)).astype(np.int64)
    total = np.bincount(parent, c, len(pairs))
    codes = quantised(np.log10((c - discount) / total[parent])) if len(c) else np.zeros(0, np.uint8)
    left = 1 - np.bincount(parent, restored(codes), len(pairs))
    mass = np.where(total > 0, fine(np.log10(np.maximum(left, 1e-7))), 0).astype(np.uint16)
    return NgramTrie.build(pairs, (parent, triples & np.uint64((1 << 8 * SUCCESSOR) - 1)), values=[counts.astype(np.uint32), mass, codes])


def _pairs_answered(pdf: pd.DataFrame) -> list[tuple]:
    got = [_unpack(x, *_CODE, "<u4", *_CODE, "<u4") for x in pdf["body"]]
    asked = [EliasFano.of(g[:3]).decode() for g in got]
    pairs, counts = _merge(asked, [g[3] for g in got])
    grams = []
    for g, own in zip(got, asked):
        local = EliasFano.of(g[4:7]).decode()
        parent = np.searchsorted(pairs, own).astype(np.uint64)[(local >> np.uint64(8 * SUCCESSOR)).astype(np.int64)]
        grams.append(parent << np.uint64(8 * SUCCESSOR) | local & np.uint64((1 << 8 * SUCCESSOR) - 1))
    trie = build_trie(pairs, counts, *_merge(grams, [g[7] for g in got]))
    trie, rows = NgramTrie.from_bytes(trie.to_bytes()), []
    for block, own, mine in zip(pdf["block"], asked, grams):
        at, found = trie.find(own), trie.levels[1].find(mine)
        code = np.where(found >= 0, trie.values[2][np.maximum(found, 0)] if len(trie.values[2]) else 0, 0).astype(np.uint8)
        rows.append((block, 0, 0, _pack(trie.values[0][at], trie.values[1][at], code)))
    return rows


def _scored(asked: pd.DataFrame, answers: pd.DataFrame, shards: int, tokens: int, kinds: int, order: int = 3) -> pd.DataFrame:
    """Scores the texts of one block from the answers of the shards."""
    out = []
    for payload in asked["payload"]:
        b = Block(payload, order)
        count, both = np.zeros(len(b.words)), np.zeros(len(b.pairs))
        mass, code = np.zeros(len(b.pairs), np.uint16), np.zeros(len(b.triples), np.uint8)
        body = dict(zip(answers["shard"], answers["body"]))
        for s, a, z, t0, t1 in b.ranges(shards):
            if s < shards:
                (count[a:z],) = _unpack(body[s], "<u4")
            else:
                both[a:z], mass[a:z], code[t0:t1] = _unpack(body[s], "<u4", "<u2", "u1")
        single = ((count + 1) / (tokens + kinds + 1))[b.word]
        p = (both[b.pair] + PRIOR * single) / (count[b.context] + PRIOR)
        before = np.concatenate([[0], b.pair[:-1]])[b.third]
        rest = np.where(mass[before] > 0, fine_restored(mass[before]), 1.0)
        p[b.third] = restored(code)[b.triple] + rest * p[b.third]
        out.append(
            pd.DataFrame(
                {
                    "doc_id": pd.array(b.ids, "Int64"),
                    "held_out": [not trains(i) for i in b.ids],
                    "n_tokens": b.sizes,
                    "n_known": np.add.reduceat((count > 0)[b.word].astype(np.int64), b.begin),
                    "train_tokens": tokens,
                    "base_score": np.add.reduceat(np.log10(single), b.begin),
                    "score": np.add.reduceat(np.log10(p), b.begin),
                }
            )
        )
    give_back()
    return pd.concat(out) if out else pd.DataFrame({c: [] for c in ("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")})


def answers_of(made: DataFrame, shards: int, order: int = 3) -> DataFrame:
    """(block, shard, tokens, kinds, body): what each shard of the model answers each block."""

    def answer(pdf: pd.DataFrame) -> pd.DataFrame:
        shard = int(pdf["shard"].iloc[0])
        rows = _words_answered(pdf) if shard < shards else _pairs_answered(pdf)
        give_back()
        return pd.DataFrame([(b, shard, n, v, body) for b, n, v, body in rows], columns=["block", "shard", "tokens", "kinds", "body"])

    asked = requests(made, shards, order)
    return staged(asked.groupBy("shard").applyInPandas(answer, "block long, shard int, tokens long, kinds long, body binary"), "answers")


def lm_scores(docs: DataFrame, block_bytes: int = BLOCK_BYTES, shard_bytes: int = SHARD_BYTES, order: int = 3) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) for every row of ``docs``; ``order`` is two or three."""
    if order not in (2, 3):
        raise ValueError("order must be 2 or 3")
    made = blocks(docs, block_bytes)
    volume = made.agg(F.sum(F.length("payload"))).first()[0] or 0
    shards = max(16, -(-volume // shard_bytes))
    answers = answers_of(made, shards, order)
    held = answers.groupBy("shard").agg(F.max("tokens").alias("n"), F.max("kinds").alias("v")).agg(F.sum("n"), F.sum("v")).first()
    tokens, kinds = held[0] or 0, held[1] or 0
    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    asked = answers.select("block", "shard", "body")
    return made.groupBy("block").cogroup(asked.groupBy("block")).applyInPandas(lambda a, b: _scored(a, b, shards, tokens, kinds, order), schema)
