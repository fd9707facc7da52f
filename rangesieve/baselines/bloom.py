"""Hashed bits and words as tables, looked up by a broadcast below a checked size and by joins beyond.

Positions come from integer arithmetic that any engine repeats: two draws under different
multipliers, the second one added once more for each further hash. Beyond 2^31 places, where
31-bit draws would leave gaps, they are 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import P, hash_constants, mix, once
from ..functions.settle import keep, send, settle
from ..operators.axis import IN_ROW, opened

PACKED_BITS = 1 << 28  # of a bit set that the driver and a task hold at once, 32 MB
CHUNK = 1 << 16  # bits in a row of a bit set, 8 KB
SCATTERED = 1 << 21  # positions that a task sorts at a time
WORDS_HELD = 1 << 22  # of a table of words, 32 MB


def hashes(bits: int, n: int) -> int:
    """Look-ups of a Bloom filter with so many bits for n entries."""
    return max(1, min(16, round(0.693 * bits / max(n, 1))))


def _two(x: Column, size: int, salt: int) -> tuple[Column, Column]:
    if size > P:
        return F.pmod(F.xxhash64(x, F.lit(salt)), F.lit(1 << 61)), F.pmod(F.xxhash64(x, F.lit(salt), F.lit(1)), F.lit(1 << 56)) * 2 + 1
    return mix(x, 50 + 2 * salt), mix(x, 51 + 2 * salt)


def places(x: Column, h: int, size: int, salt: int) -> Column:
    """The distinct positions of an entry, an array."""
    a, b = _two(x, size, salt)
    return F.array_distinct(F.array(*[F.pmod(a + b * i, F.lit(max(1, size)).cast("long")) for i in range(h)]))


def np_mix(x: np.ndarray, salt: int) -> np.ndarray:
    low, high, second, add, more = hash_constants(salt)
    t = _mod_p((x & P) * low + ((x >> 31) & P) * high + add)
    return _mod_p((t ^ (t >> 15)) * second + more)


def _mod_p(t: np.ndarray) -> np.ndarray:
    """Remainders of non-negative numbers by P = 2^31 - 1, with no division."""
    t = (t & P) + (t >> 31)
    t = (t & P) + (t >> 31)
    return np.where(t >= P, t - P, t)


def np_places(x: np.ndarray, h: int, size: int, salt: int) -> list[np.ndarray]:
    a, b = np_mix(x, 50 + 2 * salt), np_mix(x, 51 + 2 * salt)
    return [(a + b * i) % max(1, size) for i in range(h)]


@dataclass(frozen=True)
class Look:
    """Look-ups of a bit set within a task: slices of PACKED_BITS bits, of which one is open at a time."""

    sent: list
    h: int
    size: int
    salt: int
    step: int = PACKED_BITS

    def __call__(self, x: np.ndarray) -> np.ndarray:
        a, b = np_mix(x, 50 + 2 * self.salt), None
        live = np.arange(len(x))
        for k in range(len(self.sent)):
            flat = opened(self.sent, k)
            for i in range(self.h):
                if i and b is None:  # few entries reach a second look-up
                    b = np.zeros_like(a)
                    b[live] = np_mix(x[live], 51 + 2 * self.salt)
                at = (a[live] + b[live] * i if i else a[live]) % max(1, self.size) - k * self.step
                if len(self.sent) == 1:
                    ok = (flat[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1
                else:
                    ok = np.ones(len(at), bool)
                    here = np.flatnonzero((at >= 0) & (at < self.step))
                    ok[here] = (flat[at[here] >> 3] >> (at[here] & 7).astype(np.uint8)) & 1 == 1
                live = live[ok]
        out = np.zeros(len(x), bool)
        out[live] = True
        return out


@dataclass(frozen=True)
class BitSet:
    """A Bloom filter: chunk, packed (its CHUNK bits; none where all are 0)."""

    bits: DataFrame
    h: int
    size: int
    salt: int = 0
    held: dict = field(default_factory=dict, compare=False, repr=False)

    @property
    def sendable(self) -> bool:
        """Whether tasks can repeat the positions: beyond P they are 64-bit hashes."""
        return self.size <= P

    def passes(self, rows: DataFrame, path: str = "auto") -> DataFrame:
        """The rows whose column ``x`` has all its bits set."""
        if path == "broadcast" or path in IN_ROW and self.sendable:
            return rows.where(self._test()(F.col("x")))
        keyed = rows.distinct().withColumn("slots", once(places(F.col("x"), self.h, self.size, self.salt))).withColumn("want", F.size("slots")).withColumn("slot", F.explode("slots")).drop("slots")
        met = keyed.join(self.slots(), "slot", "left_semi").groupBy(*rows.columns, "want").agg(F.count("*").alias("met"))
        return met.where("met = want").select(*rows.columns)

    def slots(self) -> DataFrame:
        """slot: a row for each set bit."""

        def unpack(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for f in frames:
                for chunk, packed in zip(f["chunk"], f["packed"], strict=True):
                    yield pd.DataFrame({"slot": chunk * CHUNK + np.flatnonzero(np.unpackbits(np.frombuffer(packed, np.uint8), bitorder="little"))})

        return self.bits.mapInPandas(unpack, "slot long")

    def look(self) -> Look:
        """The bits for tasks, collected and sent slice by slice."""
        return keep(self.held, "sent", self._look)

    def _look(self) -> Look:
        sent = []
        for low in range(0, self.size, PACKED_BITS):
            first, last = low // CHUNK, -(-min(self.size, low + PACKED_BITS) // CHUNK)
            flat = np.zeros((last - first, CHUNK // 8), np.uint8)
            got = self.bits.where(F.col("chunk").between(first, last - 1)).toArrow()
            for chunk, packed in zip(got["chunk"].to_pylist(), got["packed"], strict=True):
                flat[chunk - first] = np.frombuffer(packed.as_buffer(), np.uint8)
            sent.append(send(self.bits.sparkSession, flat.reshape(-1)))
        return Look(sent, self.h, self.size, self.salt, PACKED_BITS)

    def _test(self):
        look = self.look()

        @F.pandas_udf("boolean")
        def test(x: pd.Series) -> pd.Series:
            return pd.Series(look(x.to_numpy(np.int64)))

        return test

    def insert(self, entries: DataFrame) -> BitSet:
        more = _scattered(entries, self.h, self.size, self.salt).unionByName(self.bits.select("chunk", F.lit(None).cast("binary").alias("at"), "packed"))
        return BitSet(settle(_gathered(more)), self.h, self.size, self.salt)


def _scattered(entries: DataFrame, h: int, size: int, salt: int) -> DataFrame:
    """chunk, at (positions within it, 2 bytes each), packed (null): the bits of column ``x``, sorted SCATTERED positions at a time."""
    own = size <= P
    rows = entries.select("x") if own else entries.select(F.explode(places(F.col("x"), h, size, salt)).alias("x"))

    def cut(held: list[np.ndarray]) -> pd.DataFrame:
        x = np.concatenate(held)
        at = np.unique(np.concatenate(np_places(x, h, size, salt)) if own else x)
        chunk = at // CHUNK
        ends = np.flatnonzero(np.diff(chunk)) + 1
        low = (at % CHUNK).astype("<u2")
        return pd.DataFrame({"chunk": chunk[np.r_[0, ends]], "at": [p.tobytes() for p in np.split(low, ends)], "packed": None})

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, n = [], 0
        for f in frames:
            if len(f):
                held.append(f["x"].to_numpy(np.int64))
                n += len(f) * (h if own else 1)
            if n >= SCATTERED:
                yield cut(held)
                held, n = [], 0
        if held:
            yield cut(held)

    return rows.mapInPandas(run, "chunk long, at binary, packed binary")


def _gathered(parts: DataFrame) -> DataFrame:
    """chunk, packed: all bits of each chunk."""

    def one(f: pd.DataFrame) -> pd.DataFrame:
        bits = np.zeros(CHUNK, np.uint8)
        for at, packed in zip(f["at"], f["packed"], strict=True):
            if packed is None:
                bits[np.frombuffer(at, "<u2")] = 1
            else:
                bits |= np.unpackbits(np.frombuffer(packed, np.uint8), bitorder="little")
        return pd.DataFrame({"chunk": [int(f["chunk"].iat[0])], "packed": [np.packbits(bits, bitorder="little").tobytes()]})

    return parts.groupBy("chunk").applyInPandas(one, "chunk long, packed binary")


def bit_set(entries: DataFrame, h: int, size: int, salt: int = 0) -> BitSet:
    """A Bloom filter over column ``x``, settled; entries may come more than once."""
    size = max(1, size)
    return BitSet(settle(_gathered(_scattered(entries, h, size, salt))), h, size, salt)


@dataclass(frozen=True)
class LookWords:
    """Look-ups of a table of words within a task: the AND of all words of each entry."""

    sent: object
    h: int
    slots: int

    def __call__(self, x: np.ndarray, salt: int) -> np.ndarray:
        flat, word = self.sent.value, np.full(len(x), -1, np.int64)
        for at in np_places(x, self.h, self.slots, salt):
            word &= flat[at]
        return word


@dataclass(frozen=True)
class Words:
    """slot, word: small bit strings OR-ed at h hashed places of an entry."""

    words: DataFrame
    h: int
    slots: int
    held: dict = field(default_factory=dict, compare=False, repr=False)

    def lookup(self, rows: DataFrame, salt: int, path: str = "auto") -> DataFrame:
        """rows with ``word``, the AND of all words of column ``x``; 0 where one is missing."""
        if path == "broadcast" or path in IN_ROW and self.sendable:
            return rows.withColumn("word", self._find(salt)(F.col("x")))
        keyed = rows.distinct().withColumn("slots", once(places(F.col("x"), self.h, self.slots, salt))).withColumn("want", F.size("slots")).withColumn("slot", F.explode("slots")).drop("slots")
        met = keyed.join(self.words, "slot").groupBy(*rows.columns, "want").agg(F.bit_and("word").alias("word"), F.count("*").alias("met"))
        return met.where("met = want").select(*rows.columns, "word")

    @property
    def sendable(self) -> bool:
        return self.slots <= WORDS_HELD

    def look(self) -> LookWords:
        """The words for tasks, sent once."""
        return keep(self.held, "sent", self._look)

    def _look(self) -> LookWords:
        flat, got = np.zeros(self.slots, np.int64), self.words.toArrow()
        flat[got["slot"].to_numpy()] = got["word"].to_numpy()
        return LookWords(send(self.words.sparkSession, flat), self.h, self.slots)

    def _find(self, salt: int):
        look = self.look()

        @F.pandas_udf("long")
        def find(x: pd.Series) -> pd.Series:
            return pd.Series(look(x.to_numpy(np.int64), salt))

        return find


def words_of(parts: list[tuple[DataFrame, int]], h: int, slots: int) -> Words:
    """One table of words from entries (x, word) and the salt of each part."""
    slots, out = max(1, slots), None
    for rows, salt in parts:
        part = rows.withColumn("slots", once(places(F.col("x"), h, slots, salt))).select(F.explode("slots").alias("slot"), "word")
        out = part if out is None else out.unionByName(part)
    return Words(settle(out.groupBy("slot").agg(F.bit_or("word").alias("word"))), h, slots)
