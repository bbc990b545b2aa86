"""Helpers of the corpus operators: lineage cuts, and numpy views of Arrow text columns.

Texts reach Python as Arrow batches. They are handled as flat byte buffers, a block of a quarter of a
megabyte at a time, so that a worker's memory doesn't depend on how many rows a batch has. A single text that is
longer than a block is a block of its own: texts are never cut.
"""

from __future__ import annotations

import ctypes
import functools
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphagg import lineage
from graphagg.lineage import shared_dir  # noqa: F401

#: The word pattern of all contracts: everything but these bytes, which are never part of a longer UTF-8 sequence.
WORD = r"[^\x20\x09-\x0D]+"
SPACES = r"[\x20\x09-\x0D]+"
IS_WORD = np.ones(256, bool)
IS_WORD[[0x20, *range(0x09, 0x0E)]] = False
BLOCK = 1 << 18
#: Bytes with A-Z in lower case.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def materialise(df: DataFrame, old: DataFrame | None = None, path: str | None = None) -> DataFrame:
    """lineage.materialise; what the driver broadcasts for it was measured or is marked, as a corpus outgrows it."""
    return lineage.materialise(df, old, measured=True, path=path)


def lean(run):
    """run (batches to batches), after which the worker gives back the memory that it no longer uses: it stays alive for
    the next task, beside a JVM that may need the room."""

    @functools.wraps(run)
    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            getattr(ctypes.CDLL(None), "malloc_trim", lambda _: 0)(0)  # of the C library that is loaded already, where it has it

    return wrapped


def binary(col: pa.Array) -> pa.Array:
    """A text column as binary with long offsets; null becomes empty."""
    return pc.fill_null(col.cast(pa.large_binary()), b"")


def blocks(col: pa.Array, limit: int = BLOCK):
    """Yields (first row, row after the last, bytes, offsets of the rows in them), whole texts, about limit bytes a block."""
    arr = binary(col)
    n = len(arr)
    if not n:
        return
    _, offs, data = arr.buffers()
    offs = np.frombuffer(offs, np.int64)[arr.offset : arr.offset + n + 1]
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, "right")) - 1)
        yield lo, hi, data[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi


def words(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and for each row the index of its first word (one entry more than rows)."""
    is_word = IS_WORD[data]
    if not is_word.any():
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offs), np.int64)
    start, end = is_word.copy(), is_word.copy()
    start[1:] &= ~is_word[:-1]
    end[:-1] &= ~is_word[1:]
    cut = offs[1:-1]
    cut = cut[(cut > 0) & (cut < len(data))]
    start[cut] = is_word[cut]
    end[cut - 1] = is_word[cut - 1]
    start, end = np.flatnonzero(start), np.flatnonzero(end) + 1
    return start, end, np.searchsorted(start, offs)


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A bijection of 64-bit words in which every input bit reaches every output bit."""
    x = x + np.uint64((0x9E3779B97F4A7C15 * (seed + 1)) % 2**64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


#: Prime moduli of the rolling hashes: products of two residues stay below 2 ** 62.
PRIMES = (2**31 - 1, 2**31 - 19)
_POWERS: dict = {}


def powers(base: int, n: int, prime: int) -> tuple[np.ndarray, np.ndarray]:
    """base ** i and its inverse modulo a prime, for i below n."""
    size = 1 << int(n - 1).bit_length()
    if (base, prime) not in _POWERS or len(_POWERS[base, prime][0]) < size:
        if len(_POWERS) > 16:
            _POWERS.clear()
        both = []
        for b in (base, pow(base, -1, prime)):
            p = np.ones(size, np.uint64)
            have = 1
            while have < size:
                p[have : 2 * have] = p[:have] * np.uint64(pow(b, have, prime)) % np.uint64(prime)
                have *= 2
            both.append(p)
        _POWERS[base, prime] = tuple(both)
    up, down = _POWERS[base, prime]
    return up[:n], down[:n]


def span_hashes(values: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int) -> np.ndarray:
    """Hashes of values[start:end]: polynomials over two prime fields at points that the seed tells, from prefix sums, mixed."""
    out = np.zeros(len(start), np.uint64)
    for k, p in enumerate(PRIMES):
        prime, base = np.uint64(p), int(mix(np.array([2 * seed + k], np.uint64))[0]) % (p - 2) + 2
        up, down = powers(base, len(values) + 1, p)
        sums = np.zeros(len(values) + 1, np.uint64)
        np.cumsum(values % prime * up[:-1] % prime, out=sums[1:])
        out = (out << np.uint64(31)) | ((sums[end] - sums[start]) % prime * down[start] % prime)
    return mix(out ^ mix((end - start).astype(np.uint64), 1))


def _rotl(x: np.ndarray, r: int) -> np.ndarray:
    return (x << np.uint64(r)) | (x >> np.uint64(64 - r))


#: Fixed values of the published XXH64 algorithm.
P1, P2, P3, P4, P5 = (np.uint64(x) for x in (11400714785074694791, 14029467366897019727, 1609587929392839161, 9650029242287828579, 2870177450012600261))


def xxh64(data: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int = 42) -> np.ndarray:
    """XXH64 of data[start:end] for all spans at once."""
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    n = len(padded) - 7
    by8, by4 = np.ndarray((n,), "<u8", padded, strides=(1,)), np.ndarray((n,), "<u4", padded, strides=(1,))
    length, at = end - start, start.copy()
    h = np.full(len(start), np.uint64(seed) + P5)
    if len(long := np.flatnonzero(length >= 32)):
        with np.errstate(over="ignore"):
            acc = [np.full(len(long), np.uint64((seed + x) % 2**64)) for x in (int(P1) + int(P2), int(P2), 0, -int(P1))]
        live, left = np.arange(len(long)), length[long] // 32
        stripe = 0
        while len(live):
            for k in range(4):
                lane = by8[start[long[live]] + 32 * stripe + 8 * k]
                acc[k][live] = _rotl(acc[k][live] + lane * P2, 31) * P1
            stripe += 1
            live = live[left[live] > stripe]
        v = _rotl(acc[0], 1) + _rotl(acc[1], 7) + _rotl(acc[2], 12) + _rotl(acc[3], 18)
        for x in acc:
            v = (v ^ (_rotl(x * P2, 31) * P1)) * P1 + P4
        h[long] = v
        at[long] += 32 * left
    h += length.astype(np.uint64)
    live = np.flatnonzero(end - at >= 8)
    while len(live):
        lane = _rotl(by8[at[live]] * P2, 31) * P1
        h[live] = _rotl(h[live] ^ lane, 27) * P1 + P4
        at[live] += 8
        live = live[end[live] - at[live] >= 8]
    if len(live := np.flatnonzero(end - at >= 4)):
        h[live] = _rotl(h[live] ^ (by4[at[live]].astype(np.uint64) * P1), 23) * P2 + P3
        at[live] += 4
    live = np.flatnonzero(end > at)
    while len(live):
        h[live] = _rotl(h[live] ^ (padded[at[live]].astype(np.uint64) * P5), 11) * P1
        at[live] += 1
        live = live[end[live] > at[live]]
    h = (h ^ (h >> np.uint64(33))) * P2
    h = (h ^ (h >> np.uint64(29))) * P3
    return h ^ (h >> np.uint64(32))


def spaced(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The given words with one space after each, and where each begins there (one entry more than words)."""
    size = end - start
    own = np.arange(len(start))
    to = np.zeros(len(start) + 1, np.int64)
    np.cumsum(size + 1, out=to[1:])
    line = np.full(int(to[-1]), 0x20, np.uint8)
    shift = np.repeat(to[:-1] - own, size)  # where the word's bytes begin among all words' bytes
    at = np.arange(len(shift))
    line[at + np.repeat(own, size)] = data[at - shift + np.repeat(start, size)]
    return line, to


def small(df: DataFrame, most: int = 100_000) -> DataFrame:
    """df, written and counted, and marked for broadcast if it has at most `most` (short) rows."""
    written = materialise(df)
    return F.broadcast(written) if written.count() <= most else written


#: Keys of more rows than this may be hot; at most HOT_KEYS of them are told apart, and split over SALTS tasks each.
HOT_ROWS, HOT_KEYS, SALTS = 100_000, 1000, 64


def hot_join(left: DataFrame, right: DataFrame, on: list[str], n: str, salt: list[str], how: str = "inner") -> DataFrame:
    """left joined with right (how: inner or left) on columns `on`, nulls equal. right is a written frame with one row for
    each value of `on`; its column n, which goes, is the number of left's rows with that value (or a bound of it). Rows of
    values that have over a thousandth of all rows are dealt out by a hash of the columns `salt`; right's rows are repeated for them."""
    total, most = right.agg(F.coalesce(F.sum(n), F.lit(0)), F.coalesce(F.max(n), F.lit(0))).first()
    least = max(HOT_ROWS, int(total) // HOT_KEYS)
    marks = [f"__r{i}" for i in range(len(on))]
    right = right.withColumnsRenamed(dict(zip(on, marks, strict=True)))
    same = reduce(lambda a, b: a & b, (F.col(a).eqNullSafe(F.col(b)) for a, b in zip(on, marks, strict=True)))
    if most <= least:
        return left.join(right, same, how).drop(n, *marks)
    hot = right.filter(F.col(n) > least).select(*(F.col(m).alias(f"{m}h") for m in marks), F.lit(True).alias("__hot"))  # HOT_KEYS rows at most
    is_hot = reduce(lambda a, b: a & b, (F.col(a).eqNullSafe(F.col(f"{b}h")) for a, b in zip(on, marks, strict=True)))
    left = left.join(F.broadcast(hot), is_hot, "left").withColumn("__salt", F.when(F.col("__hot"), F.pmod(F.xxhash64(*salt), F.lit(SALTS))).otherwise(F.lit(0).cast("long")))
    salts = F.when(F.col(n) > least, F.sequence(F.lit(0).cast("long"), F.lit(SALTS - 1).cast("long"))).otherwise(F.array(F.lit(0).cast("long")))
    right = right.withColumn("__s", F.explode(salts))
    return left.join(right, same & (F.col("__salt") == F.col("__s")), how).drop(n, "__salt", "__s", "__hot", *marks, *(f"{m}h" for m in marks))
