"""Suffix arrays by Larsson-Sadakane refinement to a depth, and common prefixes by Kasai, in numpy.

A text is an array of bytes (uint8) or of any other symbols (uint64), such as hashes of words.
"""

from __future__ import annotations

import numpy as np


def _words(text: np.ndarray) -> np.ndarray:
    """The eight bytes at each place as a big-endian number; zeros follow the end."""
    padded = np.concatenate([text, np.zeros(8, np.uint8)])
    return np.lib.stride_tricks.sliding_window_view(padded, 8)[: len(text)].copy().view(">u8").ravel().astype(np.uint64)


def _by_group(group: np.ndarray, follow: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order of the pairs (group, follow), and which of them differ from the one before; ``group`` ascends."""
    low, at = int(follow.max()).bit_length(), (len(group) - 1).bit_length()
    pairs = group << low
    pairs |= follow
    if int(group[-1]).bit_length() + low + at < 64:  # a pair and its place in one number: sorting numbers is several times faster
        pairs <<= at
        pairs |= np.arange(len(group))
        pairs.sort()
        by = pairs & ((1 << at) - 1)
        pairs >>= at
    else:
        by = np.argsort(pairs, kind="stable")
        pairs = pairs[by]
    return by, np.concatenate([[True], pairs[1:] != pairs[:-1]])


def _steps(depth: int, h: int) -> list[int]:
    """What is added to the depth in each round: it doubles, and ends at ``depth``."""
    out = []
    while h < depth:
        out.append(min(h, depth - h))
        h += out[-1]
    return out


def ranked(text: np.ndarray, depth: int, inside: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Places of ``text`` (those ``inside``) in the order of their suffixes' first ``depth`` symbols, and whether these differ from the ones before.

    The first order is by eight bytes, or by one symbol of another kind. Each round doubles
    the depth, the last one ends at ``depth``, and sorts only groups that are still tied, by the
    rank of the suffix that follows; what lies after the end sorts first. Places whose rank
    no later round asks for are left out.
    """
    n = len(text)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, bool)
    if text.dtype == np.uint8:
        h, key = 8, _words(text)
        if (text == 0).any():  # a suffix that ends within eight bytes comes before one that goes on with zeros
            left = np.minimum(n - np.arange(n), 8).astype(np.uint8)
            order = np.lexsort((left, key))
            left, key = left[order], key[order]
            fresh = np.concatenate([[True], (key[1:] != key[:-1]) | (left[1:] != left[:-1])])
        else:
            order = np.argsort(key)
            key = key[order]
            fresh = np.concatenate([[True], key[1:] != key[:-1]])
    else:
        h, order = 1, np.argsort(text)
        key = text[order]
        fresh = np.concatenate([[True], key[1:] != key[:-1]])
    steps = _steps(depth, h)
    rank = np.zeros(n + max(steps, default=0), np.int32 if n < 1 << 31 else np.int64)  # from one; what lies after the end has zero
    asked = [inside]  # after each round, from the last one back
    for s in reversed(steps) if inside is not None else ():
        more = asked[-1].copy()
        more[s:] |= asked[-1][: max(n - s, 0)]
        asked.append(more)
    asked = asked[::-1] if inside is not None else [None] * (len(steps) + 1)
    for s, now in zip([0, *steps], asked):
        if s:
            size = np.diff(np.append(np.flatnonzero(fresh), len(order)))
            several = size > 1
            tied = np.flatnonzero(np.repeat(several, size))
            at = order[tied]
            by, fresh[tied] = _by_group(np.repeat(np.arange(several.sum()), size[several]), rank[at + s])
            order[tied] = at[by]
        if now is not None:
            held = now[order]
            if not held.all():
                group = np.cumsum(fresh)[held]
                order, fresh = order[held], np.concatenate([[True], group[1:] != group[:-1]])[: len(group)]
        if fresh.all():
            break
        rank[order] = np.cumsum(fresh)
    if inside is not None and not inside[order].all():  # all are told apart before the last round
        held = inside[order]
        order, fresh = order[held], fresh[held]
    return order, fresh


def suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """Places of ``text`` in the order of their suffixes' first ``depth`` symbols."""
    return ranked(text, depth)[0]


def common_prefixes(text: np.ndarray, order: np.ndarray, lanes: list[tuple[int, int]], cap: int) -> np.ndarray:
    """Kasai's common prefixes, at most ``cap``, of each place in ``order`` with the one before it.

    ``order`` holds the places of interest, which are the runs ``lanes`` (start, end); all
    lanes advance in step. A lane carries its count on only while the neighbour's next place
    is of interest and still comes first, which a tie at the sorted depth may undo.
    """
    n = len(text)
    before = np.full(n + 1, -1, np.int64)
    before[order[1:]] = order[:-1]
    where = np.full(n + 1, n, np.int64)
    where[order] = np.arange(len(order))
    padded, words = np.concatenate([text, np.zeros(8, text.dtype)]), None
    if text.dtype == np.uint8:
        words = np.lib.stride_tricks.sliding_window_view(padded, 8)[:n].copy().view(np.uint64).ravel()
    out = np.zeros(n, np.int32)
    start = np.array([s for s, _ in lanes], np.int64)
    end = np.array([e for _, e in lanes], np.int64)
    longest = np.argsort(start - end, kind="stable")
    start, end = start[longest], end[longest]
    carried = np.zeros(len(start), np.int64)
    for step in range(int((end - start).max(initial=0))):
        live = int(np.searchsorted(start - end, -step, side="left"))
        i = start[:live] + step
        j = before[i]
        h = np.where(j >= 0, carried[:live], 0)
        at = np.flatnonzero((j >= 0) & (h < cap)) if words is not None else ()
        while len(at):  # eight bytes at a time
            x, y = i[at] + h[at], j[at] + h[at]
            ok = (x + 8 <= n) & (y + 8 <= n)
            ok &= words[np.minimum(x, n - 1)] == words[np.minimum(y, n - 1)]
            at = at[ok]
            h[at] += 8
            at = at[h[at] < cap]
        at = np.flatnonzero((j >= 0) & (h < cap))
        while len(at):
            x, y = i[at] + h[at], j[at] + h[at]
            ok = (x < n) & (y < n)
            ok &= padded[np.minimum(x, n)] == padded[np.minimum(y, n)]
            at = at[ok]
            h[at] += 1
            at = at[h[at] < cap]
        h = np.minimum(h, cap)
        out[i] = h
        carried[:live] = np.where((j >= 0) & (where[np.minimum(j + 1, n)] < where[i + 1]) & (where[i + 1] < n), np.maximum(h - 1, 0), 0)
    return out


def _matches(text: np.ndarray, lanes: list[tuple[int, int]], length: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of ``lanes`` in order, and whether each shares ``length`` symbols with the one before it."""
    inside = np.zeros(len(text), bool)
    for s, e in lanes:
        inside[s:e] = True
    order, fresh = ranked(text, length, inside)
    return order, ~fresh


def repeated(text: np.ndarray, lanes: list[tuple[int, int]], length: int) -> tuple[np.ndarray, np.ndarray]:
    """Which places of ``lanes`` start a string of ``length`` symbols that starts at another place of theirs too, and one place for each string."""
    flag, one = np.zeros(len(text), bool), np.zeros(len(text), bool)
    order, same = _matches(text, lanes, length)
    flag[order[same]] = True
    flag[order[:-1][same[1:]]] = True
    one[order[~same]] = True
    return flag, one


def repeated_across(text: np.ndarray, lanes: list[tuple[int, int]], length: int, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Which places start a string of ``length`` symbols that more than one owner has; lanes have owners from ``low`` to ``high``."""
    flag = np.zeros(len(text), bool)
    order, same = _matches(text, lanes, length)
    if len(order):
        lane = np.zeros(len(text), np.int64)
        for k, (s, e) in enumerate(lanes):
            lane[s:e] = k
        start = np.flatnonzero(~same)
        several = np.minimum.reduceat(low[lane[order]], start) < np.maximum.reduceat(high[lane[order]], start)
        flag[order] = np.repeat(several, np.diff(np.append(start, len(order))))
    return flag
