"""Best-fit packing (operator 10) by minimum bin slack over the length histogram.

Which pieces share a sequence depends on their lengths alone, so the packing is found over
the histogram of lengths, which never has more than ``CAPACITY`` rows. For each new
sequence the longest open length is fixed and a bitset subset-sum over the lengths that are
left finds the fullest feasible filling; the combination is repeated for as long as all its
lengths last. The rows then take their places: pieces of one length are ranked through
salted counts, so that a length that a third of all rows share is never one task's, and a
rank finds its sequence by binary search in a table of runs whose size depends on the
capacity and not on the number of rows.

Null and empty texts give the single end token. Only documents over the capacity are cut.
Rows that repeat give pieces of their own. An empty table gives no pieces. Other columns
are ignored.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import arrow_map, doc_table, slices, staged

CAPACITY, END, TOKENIZER = 4096, 1, "word_bpe_49k.json"
#: Words whose ids a worker remembers, bytes of text encoded at once, and salts of a length.
REMEMBERED, SLICE, SALTS = 150_000, 4 << 20, 256


def _byte_letters() -> list[str]:
    """The letter that a byte-level vocabulary writes for each byte: printable ones stand for themselves."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    other = iter(range(256, 512))
    return [chr(b) if b in set(plain) else chr(next(other)) for b in range(256)]


def gathered(flat: np.ndarray, start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """The runs of ``flat`` that begin at ``start``, one after the other."""
    stop = np.cumsum(length)
    return flat[np.repeat(start - (stop - length), length) + np.arange(stop[-1] if len(stop) else 0)]


class ChunkEncoder:
    """Token ids of whole texts, encoded by their distinct chunks between ASCII white space.

    The tokenizer drops white space and never merges over it, so the ids of a text are those
    of its chunks in turn, and each distinct chunk of some texts is encoded once. A chunk of
    Latin letters, with one plain mark after it or none, is one word for the tokenizer's own
    merges, which are asked directly; its lower case may be shared by several chunks, and a
    bounded number of words is remembered. All other chunks take the tokenizer's whole way.
    """

    #: Letters below U+0250 whose lower case is one letter.
    MARKS, LATIN = ".,;:!?", "^[A-Za-z\u00aa\u00b5\u00ba\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u024f]+$"

    def __init__(self, name: str = TOKENIZER, folder: str | None = None):
        from tokenizers import Tokenizer

        if folder is None:
            from leafbias import _tokenizer_assets

            path = _tokenizer_assets.path(name)
        else:
            path = f"{folder}/{name}"
        self.tokenizer = Tokenizer.from_file(path)
        self.letters = dict(enumerate(_byte_letters()))
        model = json.loads(self.tokenizer.to_str())
        lower = any(x.get("type") == "Lowercase" for x in (model.get("normalizer") or {}).get("normalizers", []))
        self.words = lower and model["model"].get("end_of_word_suffix") == "</w>"
        marks = [self.tokenizer.encode(c, add_special_tokens=False).ids for c in self.MARKS]
        self.words &= all(len(ids) == 1 for ids in marks)
        self.marks = np.zeros(256, np.uint32)
        self.marks[[ord(c) for c in self.MARKS]] = [ids[0] for ids in marks]
        #: Words that are remembered, their ids, and where these begin and end.
        self.known, self.ids, self.cuts = pa.array([], pa.large_string()), np.zeros(0, np.uint32), np.zeros(1, np.int64)

    def _whole(self, chunks: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of each chunk by itself, and their numbers."""
        ids = [e.ids for i in range(0, len(chunks), 4096) for e in self.tokenizer.encode_batch_fast(chunks[i : i + 4096].to_pylist(), add_special_tokens=False)]
        return np.fromiter(chain.from_iterable(ids), np.uint32), np.fromiter(map(len, ids), np.int64, len(ids))

    def _merged(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of each lower-case word of letters, and their numbers."""
        merges, texts = self.tokenizer.model.tokenize, words.to_pylist()
        ids = [[t.id for t in merges(w if w.isascii() else w.encode().decode("latin-1").translate(self.letters))] for w in texts]
        return np.fromiter(chain.from_iterable(ids), np.uint32), np.fromiter(map(len, ids), np.int64, len(ids))

    def _words(self, words: pa.Array, often: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ids of distinct lower-case words, with start and number of each; ``often``: worth remembering."""
        held = pc.index_in(words, value_set=self.known)
        new = pc.is_null(held).to_numpy(zero_copy_only=False)
        flat, count = self._merged(words.filter(pa.array(new)))
        length, start = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
        length[new] = count
        start[new] = len(self.ids) + np.cumsum(count) - count
        old = held.drop_null().to_numpy()
        start[~new], length[~new] = self.cuts[old], self.cuts[old + 1] - self.cuts[old]
        every = np.concatenate([self.ids, flat])
        more = np.flatnonzero(new & often)[: REMEMBERED - len(self.known)]
        if len(more):
            self.known = pa.concat_arrays([self.known, words.take(pa.array(more))])
            self.ids = np.concatenate([self.ids, gathered(every, start[more], length[more])])
            self.cuts = np.concatenate([self.cuts, self.cuts[-1] + np.cumsum(length[more])])
        return every, start, length

    def _chunks(self, kinds: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct chunks, and the number of each."""
        if not self.words:
            return self._whole(kinds)
        core = pc.utf8_rtrim(kinds, characters=self.MARKS)
        tail = pc.subtract(pc.binary_length(kinds), pc.binary_length(core)).to_numpy()
        plain = pc.match_substring_regex(core, pattern=self.LATIN).to_numpy(zero_copy_only=False) & (tail <= 1)
        cores = pc.utf8_lower(core.filter(pa.array(plain))).dictionary_encode()
        of = cores.indices.to_numpy()
        every, start, length = self._words(cores.dictionary, np.bincount(of, minlength=len(cores.dictionary)) > 1)
        other, count = self._whole(kinds.filter(pa.array(~plain)))
        where, many = np.zeros(len(kinds), np.int64), np.zeros(len(kinds), np.int64)
        marked = plain & (tail == 1)
        where[plain], many[plain] = start[of], length[of]
        where[~plain], many[~plain] = len(every) + np.cumsum(count) - count, count
        many += marked  # room for the mark, which is set afterwards
        every = np.concatenate([every, other, np.zeros(1, np.uint32)])
        flat = gathered(every, where, many)
        _, ends, data = kinds.buffers()
        last = np.frombuffer(ends, np.int64)[kinds.offset + 1 : kinds.offset + len(kinds) + 1][marked] - 1
        flat[np.cumsum(many)[marked] - 1] = self.marks[np.frombuffer(data, np.uint8)[last]] if data else 0
        return flat, many

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of texts, one text after the other, and the number of each text."""
        split = pc.ascii_split_whitespace(texts.cast(pa.large_string()))
        cuts = split.offsets.to_numpy().astype(np.int64)
        coded = split.flatten().dictionary_encode()
        flat, many = self._chunks(coded.dictionary)
        at = coded.indices.to_numpy()
        upto = np.concatenate([[0], np.cumsum(many[at])])
        return gathered(flat, (np.cumsum(many) - many)[at], many[at]), np.diff(upto[cuts])


_encoders: dict[tuple, ChunkEncoder] = {}


def encoder(name: str = TOKENIZER, folder: str | None = None) -> ChunkEncoder:
    """One encoder for each worker process."""
    if (name, folder) not in _encoders:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        _encoders[name, folder] = ChunkEncoder(name, folder)
    return _encoders[name, folder]


def pieces(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER, folder: str | None = None, id_bytes: int = 0) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]): the pieces of every document; ids are little-endian, of 2 or 4 bytes if any."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        encode, end = encoder(tokenizer, folder).encode, np.array([END], "<u4").tobytes()
        for batch in batches:
            ids, texts = batch.column("doc_id"), batch.column("text")
            for first, last in slices(texts, SLICE):
                flat, many = encode(texts[first:last])
                raw, rows, stop = memoryview(flat).cast("B"), [], 4 * np.cumsum(many)
                for d, a, b in zip(ids[first:last].to_pylist(), (stop - 4 * many).tolist(), stop.tolist()):
                    data = bytes(raw[a:b]) + end
                    n = len(data) // 4
                    for k, start in enumerate(range(0, n, capacity)):
                        cut = data[4 * start : 4 * (start + capacity)]
                        rows.append((d, k, start, len(cut) // 4, zlib.crc32(cut), np.frombuffer(cut, "<u4").astype("<u2").tobytes() if id_bytes == 2 else cut if id_bytes else None))
                yield dict(zip(("doc_id", "piece", "start", "length", "ids_crc32", "ids"), map(list, zip(*rows))))

    made = arrow_map(doc_table(docs), work, "doc_id long, piece int, start long, length long, ids_crc32 long, ids binary")
    return made if id_bytes else made.drop("ids")


def minimum_slack(counts: dict[int, int], capacity: int) -> list[tuple[list[tuple[int, int]], int]]:
    """Combinations [(length, how many)] with how often each is used, until no length is left."""
    left = {n: c for n, c in counts.items() if c}
    full = (1 << (capacity + 1)) - 1
    out = []
    while left:
        lengths = sorted(left, reverse=True)
        first = lengths[0]
        room = capacity - first
        chosen = {first: 1}
        if room:
            goal = None
            reach, steps = 1, []
            limit = (1 << (room + 1)) - 1
            for n in lengths:
                have = left[n] - (n == first)
                if n > room or have <= 0:
                    continue
                k = 1
                have = min(have, room // n)
                while have > 0:  # binary split of the multiplicity
                    take = min(k, have)
                    steps.append((n, take, reach))
                    reach |= (reach << (n * take)) & limit
                    have -= take
                    k *= 2
                if reach >> room & 1:
                    break
            goal = reach.bit_length() - 1
            for n, take, before in reversed(steps):
                if not before >> goal & 1:
                    goal -= n * take
                    chosen[n] = chosen.get(n, 0) + take
            assert goal == 0 and reach & full
        times = min(left[n] // k for n, k in chosen.items())
        for n, k in chosen.items():
            left[n] -= k * times
            if not left[n]:
                del left[n]
        out.append((sorted(chosen.items(), reverse=True), times))
    return out


def runs(packing: list[tuple[list[tuple[int, int]], int]]) -> np.ndarray:
    """Rows (length, first rank, how many, first sequence, offset), sorted by length and rank."""
    used: dict[int, int] = {}
    rows, sequence = [], 0
    for combination, times in packing:
        offset = 0
        for n, k in combination:
            for _ in range(k):
                rank = used.get(n, 0)
                rows.append((n, rank, times, sequence, offset))
                used[n] = rank + times
                offset += n
        sequence += times
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def best_fit(made: DataFrame, capacity: int = CAPACITY, salts: int = SALTS) -> DataFrame:
    """The pieces with ``sequence_id`` and ``offset``.

    The histogram that the driver sees has at most ``capacity`` rows.
    """
    spark = made.sparkSession
    made = made.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(salts)).cast("int"))
    salted = staged(made.groupBy("length", "_salt").agg(F.count(F.lit(1)).alias("n")), "lengths")
    counts = {r["length"]: r["n"] for r in salted.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    table = spark.sparkContext.broadcast(runs(minimum_slack(counts, capacity)))
    by = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    ahead = salted.select("length", "_salt", F.coalesce(F.sum("n").over(by), F.lit(0)).alias("ahead"))
    within = F.row_number().over(Window.partitionBy("length", "_salt").orderBy("doc_id", "piece"))
    ranked = made.withColumn("_at", within).join(ahead, ["length", "_salt"]).withColumn("_rank", F.col("_at") + F.col("ahead") - 1)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        t = table.value
        key = t[:, 0] << 44 | t[:, 1]
        for batch in batches:
            if not batch.num_rows:
                continue
            length, rank = batch.column("length").to_numpy(), batch.column("_rank").to_numpy()
            row = t[np.searchsorted(key, length << 44 | rank, side="right") - 1]
            yield {c: batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")} | {"sequence_id": row[:, 3] + rank - row[:, 1], "offset": row[:, 4]}

    return arrow_map(ranked.select("doc_id", "piece", "start", "length", "ids_crc32", F.col("_rank").cast("long").alias("_rank")), place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def pack(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER, folder: str | None = None) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) for every piece of ``docs``."""
    return best_fit(staged(pieces(docs, capacity, tokenizer, folder), "pieces"), capacity)


def sequences(docs: DataFrame, placed: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER, folder: str | None = None) -> DataFrame:
    """(sequence_id, ids, lengths): the packed sequences themselves; each has at most ``capacity`` ids."""
    full = pieces(docs, capacity, tokenizer, folder, id_bytes=4).select("doc_id", "piece", "ids")
    joined = placed.join(full, ["doc_id", "piece"])
    held = joined.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("parts"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            parts = [[np.frombuffer(p["ids"], "<u4").astype(np.int64) for p in x] for x in batch.column("parts").to_pylist()]
            yield {"sequence_id": batch.column("sequence_id"), "ids": [np.concatenate(x) for x in parts], "lengths": [[len(y) for y in x] for x in parts]}

    return arrow_map(held, work, "sequence_id long, ids array<long>, lengths array<int>")
