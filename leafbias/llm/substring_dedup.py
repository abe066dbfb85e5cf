"""Suffix-array dedup (operator 8): removal of byte strings that repeat anywhere.

Every window of ``LENGTH`` bytes is keyed by the smallest hash of the ``GRAM``-byte grams in
it, so that equal windows have equal keys. Consecutive windows of a document with one key
make a segment; segments with one key are a group. A group of one segment without inner
repeats has no repeated window. Segments with equal bytes repeat as a whole and go on as
one. What is left, groups with different segments, goes to shards: each builds a suffix
array of its segments by Larsson-Sadakane refinement, to a depth of ``LENGTH`` bytes, and
marks the windows that are tied there. All segments of a group share a shard, unless the
group is larger than a shard: then it is dealt over several, each hands out the digests of
its distinct windows as one sorted run for each range, and the runs of different shards
are merged by binary search.

Marked windows are judged on the input; their bytes are united for each document and cut.

The same way, with words as symbols, finds the passages of over fifty words that stand in
another document too, however few bytes they have: a passage is a maximal run of words that
such strings of ``PASSAGE`` words cover. They are counted and not removed.
Null counts as empty. Texts shorter than ``LENGTH`` lose nothing. Rows that repeat are
occurrences of their own, so that each loses what the other repeats. An empty table gives an
empty result. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, doc_table, give_back, mix64, slices, staged, word_hashes
from .suffix_array import repeated, repeated_across

LENGTH, GRAM = 400, 64
#: Bytes of text that are cut into segments at once.
SLICE, MASK = 2 << 20, (1 << 64) - 1
#: Words of a passage at least, and of a gram of words.
PASSAGE, PHRASE = 51, 8
#: Windows that a segment holds at most, bytes that a shard is meant for, and segments of a
#: group from which on it is dealt over several shards.
LONGEST, SHARD_BYTES, LARGE = 4096, 3 << 20, 4096


def _key() -> Column:
    """Half of a row's identity; its id is the other half."""
    return F.xxhash64("doc_id", "text")


_BASE = 0x9E3779B97F4A7C15
_back = np.ones(1, np.uint64)


def gram_hashes(symbols: np.ndarray, gram: int) -> np.ndarray:
    """A 64-bit hash of the ``gram`` symbols at each place, from sums of powers; too short to be confused by them."""
    global _back
    n = len(symbols) + 1
    if len(_back) < n:  # powers of the inverse, kept for a bounded length of text
        _back = np.full(n, pow(_BASE, -1, 1 << 64), np.uint64)
        _back[0] = 1
        np.cumprod(_back, out=_back)
    power = np.full(n, _BASE, np.uint64)
    power[0] = 1
    np.cumprod(power, out=power)
    sums = np.zeros(n, np.uint64)
    np.cumsum((symbols.astype(np.uint64) + np.uint64(1)) * power[:-1], out=sums[1:])
    return mix64((sums[gram:] - sums[: n - gram]) * _back[: n - gram])


def window_keys(h: np.ndarray, span: int, low: bool = True) -> np.ndarray:
    """The smallest (or greatest) of each ``span`` numbers, by running minima from both ends of blocks."""
    op, rest = (np.minimum, np.iinfo(np.uint64).max) if low else (np.maximum, 0)
    count = len(h) - span + 1
    full = np.full(-(-len(h) // span) * span, rest, np.uint64)
    full[: len(h)] = h
    block = full.reshape(-1, span)
    ahead = op.accumulate(block, axis=1).ravel()
    behind = op.accumulate(block[:, ::-1], axis=1)[:, ::-1].ravel()
    return op(behind[:count], ahead[span - 1 : span - 1 + count])


def cut_segments(symbols: np.ndarray, ends: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """(text, key, start, windows, inner) of the segments of some texts, which lie one after the other up to ``ends``.

    Starts count from the first text's. ``inner``: the smallest gram stands in the segment
    more than once, so that it may repeat itself.
    """
    begin = np.concatenate([[0], ends[:-1]]).astype(np.int64)
    count = np.maximum(ends - begin - length + 1, 0)
    full = np.flatnonzero(count)
    if not len(full):
        return tuple(np.zeros(0, np.int64) for _ in range(5))
    span = length - gram + 1
    h = gram_hashes(symbols, gram)
    keys = window_keys(h, span)
    # where windows of one key begin, within what lies inside of a text
    change = np.flatnonzero(keys[1:] != keys[:-1]) + 1
    owner = np.searchsorted(begin, change, side="right") - 1
    change = change[change < begin[owner] + count[owner]]
    start = np.unique(np.concatenate([begin[full], change]))
    text = np.searchsorted(begin, start, side="right") - 1
    stop = np.minimum(np.append(start[1:], len(keys)), begin[text] + count[text])
    if (stop - start > LONGEST).any():
        pieces = -(-(stop - start) // LONGEST)
        first = np.repeat(start, pieces)
        at = first + LONGEST * (np.arange(len(first)) - np.repeat(np.cumsum(pieces) - pieces, pieces))
        start, stop, text = at, np.minimum(at + LONGEST, np.repeat(stop, pieces)), np.repeat(text, pieces)
    key = keys[start]
    # places that hold the smallest gram of a window, in the order of grams
    inside = np.zeros(len(keys) + 2 * (span - 1), np.uint64)
    inside[span - 1 : span - 1 + len(keys)] = keys
    for t in range(len(begin)):  # windows over an end are none
        inside[span - 1 + begin[t] + count[t] : span - 1 + min(ends[t], len(keys))] = 0
    least = np.flatnonzero(h == window_keys(inside, span, low=False))
    by = np.lexsort((least, h[least]))
    held = np.stack([h[least][by], least[by].astype(np.uint64)], axis=1).astype(">u8").view("S16").ravel()
    ask = lambda at: np.searchsorted(held, np.stack([key, at.astype(np.uint64)], axis=1).astype(">u8").view("S16").ravel())
    return text, key, start, stop - start, ask(stop + span - 1) - ask(start) > 1


#: A place in one number: start, windows (up to ``LONGEST``) and whether symbols are words.
def _place(start: np.ndarray, windows: np.ndarray, words: bool) -> np.ndarray:
    return start.astype(np.int64) << 14 | windows.astype(np.int64) << 1 | int(words)


def _unplaced(place: Column) -> dict[str, Column]:
    return {"start": F.shiftright(place, 14), "windows": F.shiftright(place, 1).bitwiseAND(F.lit((1 << 13) - 1)), "words": place.bitwiseAND(F.lit(1)) == 1}


def segments(docs: DataFrame, length: int, gram: int, passage: int, phrase: int) -> DataFrame:
    """(doc, key, anchor, content, place, inner) of every row; ``content`` digests the symbols.

    Segments of words and of bytes never share a content.
    """

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            ids, keys, texts = batch.column("doc").to_numpy(), batch.column("key").to_numpy(), batch.column("text").cast(pa.large_string())
            for first, last in slices(texts, SLICE):
                some = texts[first:last]
                _, offsets, data = some.buffers()
                at = np.frombuffer(offsets, np.int64)[some.offset : some.offset + len(some) + 1]
                raw = memoryview(data)[at[0] : at[-1]] if data is not None else memoryview(b"")
                hashes, many = word_hashes(some)
                for words, symbols, ends, n, g in ((False, np.frombuffer(raw, np.uint8), at[1:] - at[0], length, gram), (True, hashes, np.cumsum(many), passage, phrase)):
                    text, anchor, start, windows, inner = cut_segments(symbols, ends, n, g)
                    wide, held = symbols.itemsize, symbols.tobytes()
                    content = np.fromiter((digest(held[a:z], words) for a, z in zip((wide * start).tolist(), (wide * (start + windows - 1 + n)).tolist())), np.uint64, len(start))
                    begin = np.concatenate([[0], ends[:-1]])[text]
                    yield {"doc": ids[first + text], "key": keys[first + text], "anchor": anchor.view(np.int64), "content": content.view(np.int64), "place": _place(start - begin, windows, words), "inner": inner & (not words)}

    rows = docs.select(F.coalesce("doc_id", F.lit(0)).alias("doc"), _key().alias("key"), "text")
    return arrow_map(rows, work, "doc long, key long, anchor long, content long, place long, inner boolean")


def digest(data: bytes, words: bool) -> int:
    return xxhash.xxh3_64_intdigest(data, int(words))


def covered(owner: np.ndarray, at: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(owner, start, end) of the ranges that marked windows cover, united; the windows ``at`` ascend within each owner."""
    new = (owner[1:] != owner[:-1]) | (np.diff(at) > length)
    first = np.flatnonzero(np.concatenate([[True], new])[: len(at)])
    last = np.append(first[1:], len(at))[: len(first)] - 1
    return owner[first], at[first], at[last] + length


def _digests(data: np.ndarray, starts: np.ndarray, length: int) -> bytes:
    """128-bit digests of the windows of a segment that begin at ``starts``, one after the other."""
    raw, wide = data.tobytes(), data.itemsize
    return b"".join([xxhash.xxh3_128_digest(raw[at : at + wide * length]) for at in (wide * starts).tolist()])


RANGES = "anchor long, content long, words boolean, lo int, hi int"
RUNS = "bucket int, digests binary, contents binary, place binary, low binary, high binary"


def _runs(parts: list[np.ndarray], some: pd.DataFrame, flag: np.ndarray, sent: np.ndarray, at: np.ndarray, length: int) -> Iterator[tuple]:
    """(bucket, digests, contents, places, lowest and highest owners): a shard's windows to be ``sent``, as a sorted run for each range of digests.

    A place carries in its last bit whether the shard has marked it.
    """
    mine = [np.flatnonzero(sent[at[k] : at[k] + len(p) - length + 1]) for k, p in enumerate(parts)]
    digests = np.frombuffer(b"".join(_digests(p, m, length) for p, m in zip(parts, mine)), "S16")
    owner = np.repeat(np.arange(len(parts)), [len(m) for m in mine])
    start = np.concatenate(mine)
    place = (start << 1 | flag[at[owner] + start]).astype(np.int32)
    bucket = (digests.view("<u8")[::2] % np.uint64(some["buckets"].iloc[0])).astype(np.int64)
    by = np.lexsort((digests, bucket))
    held = [digests, some["content"].to_numpy()[owner], place, some["low"].to_numpy()[owner], some["high"].to_numpy()[owner]]
    cuts = np.flatnonzero(np.diff(bucket[by])) + 1
    for i in np.split(by, cuts) if len(by) else ():
        yield int(bucket[i[0]]), *(x[i].tobytes() for x in held)


def _shard(pdf: pd.DataFrame, sizes: dict[bool, int]) -> pd.DataFrame:
    """Marks the repeated windows of a shard; of large groups, adds the runs for other shards."""
    rows = []
    for words, some in pdf.groupby("words"):
        length, parts = sizes[words], [np.frombuffer(b, np.uint64 if words else np.uint8) for b in some["data"]]
        at = np.concatenate([[0], np.cumsum([len(p) for p in parts])])
        text, lanes = np.concatenate(parts), [(int(s), int(s) + len(p) - length + 1) for s, p in zip(at, parts)]
        if words:  # any place may be the only one that its owner marks
            flag, sent = repeated_across(text, lanes, length, some["low"].to_numpy(), some["high"].to_numpy()), np.ones(len(text), bool)
        else:  # of equal windows all are marked, and other shards need one
            flag, sent = repeated(text, lanes, length)
        marked = np.flatnonzero(flag)
        owner = np.searchsorted(at, marked, side="right") - 1
        k, lo, hi = covered(owner, marked - at[owner], length)
        rows += [(*x, -1, None, None, None, None, None) for x in zip(some["anchor"].to_numpy()[k].tolist(), some["content"].to_numpy()[k].tolist(), [words] * len(k), lo.tolist(), hi.tolist())]
        dealt = some["buckets"].to_numpy() > 0
        for a in np.unique(some["anchor"].to_numpy()[dealt]):
            own = np.flatnonzero(dealt & (some["anchor"] == a).to_numpy())
            rows += [(a, 0, words, 0, 0, *run) for run in _runs([parts[k] for k in own], some.iloc[own], flag, sent, at[own], length)]
    return pd.DataFrame(rows, columns=["anchor", "content", "words", "lo", "hi", "bucket", "digests", "contents", "place", "low", "high"])


def _merged(pdf: pd.DataFrame, sizes: dict[bool, int]) -> pd.DataFrame:
    """Merges the shards' sorted runs of window digests by binary search and marks what several hold, as united ranges."""
    anchor, words = pdf["anchor"].iloc[0], bool(pdf["words"].iloc[0])
    read = lambda name, kind: [np.frombuffer(x, kind) for x in pdf[name]]
    digests, order, begin = np.zeros(0, "S16"), np.zeros(0, np.int64), 0
    for run in read("digests", "S16"):
        to = np.searchsorted(digests, run)
        digests, order = np.insert(digests, to, run), np.insert(order, to, np.arange(begin, begin + len(run)))
        begin += len(run)
    start = np.flatnonzero(np.concatenate([[True], digests[1:] != digests[:-1]]))
    size = np.diff(np.append(start, begin))
    if words:  # more than one row owns what is equal
        several = np.minimum.reduceat(np.concatenate(read("low", np.int64))[order], start) < np.maximum.reduceat(np.concatenate(read("high", np.int64))[order], start)
    else:
        several = size > 1
    place = np.concatenate(read("place", np.int32))
    hit = order[np.repeat(several, size)]
    hit = hit[place[hit] & 1 == 0]
    content, at = np.concatenate(read("contents", np.int64))[hit], place[hit] >> 1
    by = np.lexsort((at, content))
    content, lo, hi = covered(content[by], at[by].astype(np.int64), sizes[words])
    return pd.DataFrame({"anchor": anchor, "content": content, "words": words, "lo": lo, "hi": hi})


def repeated_ranges(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, shard_bytes: int = SHARD_BYTES, large: int = LARGE, passage: int = PASSAGE, phrase: int = PHRASE) -> DataFrame:
    """(doc, key, words, s, e): ranges of bytes, or of words, of rows that repeated windows cover."""
    sizes = {False: length, True: passage}
    found = staged(segments(docs, length, gram, passage, phrase), "segments")
    more = F.when(F.col("words"), F.lit(passage - 1)).otherwise(F.lit(length - 1))
    # of equal contents, any row's place will do; all that is aggregated are numbers
    contents = found.groupBy("anchor", "content").agg(F.count(F.lit(1)).alias("n"), F.max("inner").alias("inner"), F.min("key").alias("low"), F.max("key").alias("high"), F.min_by("place", "key").alias("place"))
    contents = staged(contents, "contents").withColumns(_unplaced(F.col("place"))).drop("place")
    groups = contents.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds"), F.max("inner").alias("any_inner")).where("kinds > 1 or any_inner")
    several = F.when(F.col("words"), F.col("low") != F.col("high")).otherwise(F.col("n") > 1)
    whole = contents.where(several).select("anchor", "content", "words", F.lit(0).alias("lo"), (F.col("windows") + more).cast("int").alias("hi"))
    # a lone content that repeats as a whole needs no further look
    open_ = contents.join(groups.select("anchor", "kinds"), "anchor").where("kinds > 1 or (n = 1 and not words)")
    open_ = staged(open_.select("anchor", "content", "words", "low", "high", "kinds", "start", "windows"), "open")
    size = (F.col("windows") + more) * F.when(F.col("words"), 8).otherwise(1)
    volume = open_.agg(F.sum(size.cast("long"))).first()[0] or 0
    shards = max(16, -(-volume // shard_bytes))
    cuts = F.ceil(F.col("kinds") / large)
    home = F.when(F.col("kinds") > large, F.xxhash64("anchor", F.pmod(F.xxhash64("content"), cuts))).otherwise(F.pmod(F.xxhash64("anchor"), F.lit(shards)))
    buckets = F.when(F.col("kinds") > large, F.ceil(F.col("kinds") / 64)).otherwise(0).cast("int")

    wanted = open_.groupBy(F.col("low").alias("key")).agg(F.collect_list(F.struct("anchor", "content", "words", "low", "high", "start", "windows", home.alias("shard"), buckets.alias("buckets"))).alias("w"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        names = ("shard", "anchor", "content", "words", "low", "high", "buckets", "data")
        for batch in batches:
            rows, (hashes, count) = [], word_hashes(batch.column("text"))
            for text, some, own in zip(batch.column("text").to_pylist(), batch.column("w").to_pylist(), np.split(hashes, np.cumsum(count)[:-1])):
                data, raw = text.encode(), own.tobytes()
                for x in some:
                    s, n = x["start"], x["windows"] - 1
                    part = raw[8 * s : 8 * (s + n + passage)] if x["words"] else data[s : s + n + length]
                    if digest(part, x["words"]) == x["content"] & MASK:  # else another row with this key
                        rows.append((x["shard"], x["anchor"], x["content"], x["words"], x["low"], x["high"], x["buckets"], part))
                if len(rows) > 5000:
                    yield dict(zip(names, map(list, zip(*rows))))
                    rows = []
            if rows:
                yield dict(zip(names, map(list, zip(*rows))))

    texts = docs.select(_key().alias("key"), "text").join(wanted, "key")
    parts = arrow_map(texts.select("text", "w"), cut, "shard long, anchor long, content long, words boolean, low long, high long, buckets int, data binary")
    # rows that repeat have one key: each of their contents once
    parts = parts.groupBy("shard", "anchor", "content").agg(*[F.first(c).alias(c) for c in ("words", "low", "high", "buckets", "data")])

    def mark(pdf: pd.DataFrame) -> pd.DataFrame:
        out = _shard(pdf, sizes)
        give_back()
        return out

    marked = parts.groupBy("shard").applyInPandas(mark, f"{RANGES}, {RUNS}")
    marked = staged(marked, "marked")
    runs = marked.where("bucket >= 0").select("anchor", "words", "bucket", "digests", "contents", "place", "low", "high")
    across = runs.groupBy("anchor", "words", "bucket").applyInPandas(lambda pdf: _merged(pdf, sizes), RANGES)
    names = ("anchor", "content", "words", "lo", "hi")
    ranges = whole.select(*names).union(marked.where("bucket < 0").select(*names)).union(across.select(*names))
    start = F.shiftright("place", 14).cast("int")
    return found.select("doc", "key", "anchor", "content", "place").join(ranges, ["anchor", "content"]).select("doc", "key", "words", (start + F.col("lo")).alias("s"), (start + F.col("hi")).alias("e"))


def _cleaned(docs: DataFrame, length: int, gram: int, options: dict) -> DataFrame:
    texts = doc_table(docs)
    cuts = repeated_ranges(texts, length, gram, **options).groupBy("doc", "key").agg(F.collect_set(F.struct("words", "s", "e")).alias("cuts"))
    return texts.withColumns({"doc": F.coalesce("doc_id", F.lit(0)), "key": _key()}).join(cuts, ["doc", "key"], "left").select("doc_id", "text", "cuts")


def _kept(data: bytes, cuts: list[dict] | None) -> tuple[bytes, int]:
    """Bytes that stay, and the number of maximal removed runs."""
    if not cuts:
        return data, 0
    kept, at, spans, end = [], 0, 0, -1
    for s, e in sorted((c["s"], c["e"]) for c in cuts if not c["words"]):
        if s > end:
            kept.append(data[at:s] if s > at else b"")
            spans += 1
        at = max(at, e)
        end = max(end, e)
    kept.append(data[at:])
    return b"".join(kept), spans


def passages(cuts: list[dict] | None) -> list[tuple[int, int]]:
    """The maximal runs of words that repeated passages cover."""
    out: list[tuple[int, int]] = []
    for s, e in sorted((c["s"], c["e"]) for c in cuts or () if c["words"]):
        if out and s <= out[-1][1]:
            out[-1] = (out[-1][0], max(e, out[-1][1]))
        else:
            out.append((s, e))
    return out


def substring_dedup(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, **options) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_passages, passage_words) for every row of ``docs``."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        names = ("n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passages", "passage_words")
        for batch in batches:
            rows = []
            for text, cuts in zip(batch.column("text").to_pylist(), batch.column("cuts").to_pylist()):
                data = text.encode()
                kept, spans = _kept(data, cuts)
                found = passages(cuts)
                rows.append((len(data), len(data) - len(kept), spans, hashlib.sha256(kept).hexdigest(), len(found), sum(e - s for s, e in found)))
            if rows:
                yield {"doc_id": batch.column("doc_id")} | dict(zip(names, map(list, zip(*rows))))

    return arrow_map(_cleaned(docs, length, gram, options), work, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passages long, passage_words long")


def without_repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, **options) -> DataFrame:
    """(doc_id, data): the bytes that stay of every row; a cut may fall inside a character."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            yield {"doc_id": batch.column("doc_id"), "data": [_kept(t.encode(), c)[0] for t, c in zip(batch.column("text").to_pylist(), batch.column("cuts").to_pylist())]}

    return arrow_map(_cleaned(docs, length, gram, options), work, "doc_id long, data binary")
