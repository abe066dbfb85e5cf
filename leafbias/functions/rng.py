"""Random numbers that are functions of a seed, a stream and keys, never of partitions or retries.

One stream belongs to each kind of decision, so that a new decision never shifts another's
numbers. The SQL twins hold the same text and give the same doubles.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Streams of decisions.
COUNT, SLOT, CHILD, ABORT, ACCEPT, LEAF_SLOT, NODE, SPLIT, THIN, ORDER, PLANT = range(1, 12)
_TWO52 = 4503599627370496.0


def uniform01(seed: int, stream: int, *keys: Column | str) -> Column:
    """A double in [0, 1) from the first 52 bits of an md5 of seed, stream and keys."""
    cols = [F.col(k) if isinstance(k, str) else k for k in keys]
    text = F.concat_ws("|", F.lit(str(seed)), F.lit(str(stream)), *[c.cast("string") for c in cols])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") / F.lit(_TWO52)


def uniform01_sql(seed: int, stream: int, *keys: str) -> str:
    text = " || '|' || ".join([f"'{seed}|{stream}'", *[f"CAST({k} AS VARCHAR)" for k in keys]])
    return f"(CAST(('0x' || substr(md5({text}), 1, 13)) AS BIGINT) / {_TWO52})"


def normal01(seed: int, stream: int, *keys: Column | str) -> Column:
    """A standard normal from two uniforms."""
    u = uniform01(seed, stream, *keys, F.lit("a"))
    v = uniform01(seed, stream, *keys, F.lit("b"))
    return F.sqrt(-2 * F.log(1 - u)) * F.cos(2 * F.lit(3.141592653589793) * v)


def normal01_sql(seed: int, stream: int, *keys: str) -> str:
    u, v = uniform01_sql(seed, stream, *keys, "'a'"), uniform01_sql(seed, stream, *keys, "'b'")
    return f"(sqrt(-2 * ln(1 - {u})) * cos(2 * 3.141592653589793 * {v}))"


#: Expected successes up to which one inversion runs; more are split into independent parts.
PART = 30.0


def _invert(u: Column, n: Column, p: Column) -> Column:
    """The smallest k whose cumulative probability exceeds u, by the recurrence of the probabilities."""
    mean = n * p
    top = F.least(n, F.ceil(mean + 12 * F.sqrt(mean) + 30)).cast("int")
    start = F.struct(F.exp(n * F.log1p(-p)).alias("pmf"), F.lit(0.0).alias("sum"), F.lit(0).alias("k"))

    def step(acc: Column, k: Column) -> Column:
        total = acc["sum"] + acc["pmf"]
        return F.struct(
            (acc["pmf"] * (n - k) / (k + 1) * p / (1 - p)).alias("pmf"),
            total.alias("sum"),
            (acc["k"] + F.when(total <= u, 1).otherwise(0)).alias("k"),
        )

    return F.aggregate(F.sequence(F.lit(0), top), start, step, lambda acc: acc["k"])


def binomial_inv(n: Column, p: Column, seed: int, stream: int, *keys: Column | str) -> Column:
    """A Binomial(n, p) count by inversion.

    p <= 0 gives 0 and p >= 1 gives n. Where n p is over ``PART`` the trials are split into
    parts with uniforms of their own, so that probabilities never underflow.
    """
    parts = F.greatest(F.lit(1), F.ceil(n * p / PART)).cast("int")
    small, extra = F.floor(n / parts), n % parts

    def one(acc: Column, c: Column) -> Column:
        share = small + F.when(c < extra, 1).otherwise(0)
        return acc + _invert(uniform01(seed, stream, *keys, c), share, p).cast("long")

    drawn = F.aggregate(F.sequence(F.lit(0), parts - 1), F.lit(0).cast("long"), one)
    return F.when((n <= 0) | (p <= 0), F.lit(0).cast("long")).when(p >= 1, n.cast("long")).otherwise(drawn)


def uniform01_np(seed: int, stream: int, *keys: np.ndarray) -> np.ndarray:
    """The same doubles for arrays of keys."""
    head, out = f"{seed}|{stream}|", np.empty(len(keys[0]))
    for i, row in enumerate(zip(*(k.tolist() for k in keys))):
        out[i] = int(hashlib.md5((head + "|".join(map(str, row))).encode()).hexdigest()[:13], 16)
    return out / _TWO52


#: Expected successes from which a count comes from a generator seeded by its keys, without parts.
MANY = 30_000.0


def binomial_np(n: np.ndarray, p: np.ndarray, seed: int, stream: int, *keys: np.ndarray) -> np.ndarray:
    """``binomial_inv`` for arrays, all rows in step; counts beyond ``MANY`` take the same time as others."""
    n, p = np.asarray(n, np.int64), np.asarray(p, float)
    out = np.where(p >= 1, np.maximum(n, 0), 0)
    live = (n > 0) & (p > 0) & (p < 1)
    for i in np.flatnonzero(live & (n * p > MANY)):
        word = f"{seed}|{stream}|" + "|".join(str(k[i]) for k in keys)
        out[i] = np.random.default_rng(int(hashlib.md5(word.encode()).hexdigest(), 16)).binomial(n[i], p[i])
    at = np.flatnonzero(live & (n * p <= MANY))
    if not len(at):
        return out
    parts = np.maximum(1, np.ceil(n[at] * p[at] / PART)).astype(np.int64)
    row = np.repeat(at, parts)
    c = np.arange(len(row)) - np.repeat(np.cumsum(parts) - parts, parts)
    many = np.repeat(parts, parts)
    m = n[row] // many + (c < n[row] % many)
    u, q = uniform01_np(seed, stream, *(k[row] for k in keys), c), p[row]
    mean = m * q
    top = np.minimum(m, np.ceil(mean + 12 * np.sqrt(mean) + 30)).astype(np.int64)
    pmf, total, k = np.exp(m * np.log1p(-q)), np.zeros(len(row)), np.zeros(len(row), np.int64)
    todo, step = np.arange(len(row)), 0
    while len(todo):
        total[todo] += pmf[todo]
        under = total[todo] <= u[todo]
        k[todo] += under
        pmf[todo] *= (m[todo] - step) / (step + 1) * q[todo] / (1 - q[todo])
        todo = todo[under & (step < top[todo])]
        step += 1
    np.add.at(out, row, k)
    return out


def distinct_hit(k: float, m: float) -> float:
    """Expected distinct cells hit by k draws over m equally likely ones."""
    return m * (1 - (1 - 1 / m) ** k) if m > 1 else float(min(m, k))
