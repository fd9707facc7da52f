"""Baselines over bit prefixes of keys.

Keys are codes c = k - low of ``width`` bits; a prefix of t bits is c >> (width - t). Every
filter is built within a budget of bits and reports what it takes (``space``). Ranges that spell out
more than ``most`` prefixes are answered maybe, and reported as ``capped``.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import lcp
from ..operators.axis import BROADCAST_ROWS, IN_ROW, Axis, asof, axis, enough
from ..operators.estimate import counts_of, prefix_choice, sample_powers, trie_bits
from ..operators.keys import Keys
from .bloom import BitSet, Words, bit_set, hashes, words_of

MOST = 4_096
SPELLED = 1  # prefixes of a range that a task looks up before it spells out more
BLOCK = 1 << 18  # prefixes that a task spells out at a time
SUBTREES = 1 << 14  # whose sixteen leaves a task spells out at a time
SLICES = 32  # of a trie's prefixes that tasks may receive, one at a time


def prefix(c: Column | str, drop: int) -> Column:
    return F.call_function("shiftright", F.col(c) if isinstance(c, str) else c, F.lit(drop))


def grown(c: Column, bits: int) -> Column:
    return F.call_function("shiftleft", c, F.lit(bits))


@dataclass(frozen=True)
class Domain:
    """Where codes begin and how many bits they have."""

    low: int
    width: int

    @property
    def high(self) -> int:
        return self.low + (1 << self.width) - 1

    def coded(self, keys: DataFrame) -> DataFrame:
        return keys.select((F.col("k") - self.low).alias("c"))

    def clipped(self, queries: DataFrame) -> DataFrame:
        """Ranges that meet the domain, as codes."""
        rows = queries.where((F.col("r") >= self.low) & (F.col("l") <= self.high))
        return rows.select("qid", (F.greatest("l", F.lit(self.low)) - self.low).alias("cl"), (F.least("r", F.lit(self.high)) - self.low).alias("cr"))


def domain_of(keys: Keys) -> Domain:
    return Domain(keys.low, keys.width)


def _answer(queries: DataFrame, maybe: DataFrame, capped: DataFrame | None = None) -> DataFrame:
    hit = maybe.select("qid").distinct().withColumn("__why", F.lit("bit"))
    if capped is not None:
        hit = hit.unionByName(capped.select("qid", F.lit("capped").alias("__why")))
    one = hit.groupBy("qid").agg(F.min("__why").alias("__why"))
    return queries.join(one, "qid", "left").select(*queries.columns, F.col("__why").isNotNull().alias("maybe"), F.coalesce("__why", F.lit("clear")).alias("reason"))


def _spelled(rows: DataFrame, drop: int, most: int) -> tuple[DataFrame, DataFrame]:
    """(capped, few): ranges over ``most`` prefixes without ``drop`` bits, and the prefixes ``x`` of the others."""
    both = rows.withColumn("a", prefix("cl", drop)).withColumn("z", prefix("cr", drop))
    few = both.where(F.col("z") - F.col("a") < most).select("qid", "cl", "cr", F.explode(F.sequence("a", "z")).alias("x"))
    return both.where(F.col("z") - F.col("a") >= most), few


def spread(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(number of its range, value) of every value in some ranges; none where high < low."""
    n = np.maximum(high - low + 1, 0)
    at = np.repeat(np.arange(len(low)), n)
    return at, low[at] + np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)


def _in_row(queries: DataFrame, domain: Domain, drop: int, most: int, hit: Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray], np.ndarray]) -> DataFrame:
    """Answers that stay in the row of their query: tasks spell the prefixes out and look them up, with no exchange.

    SPELLED prefixes of each range first, then four times as many each time of those where none has passed.

    ``hit``: for ends cl and cr, numbers of ranges and their prefixes without ``drop`` bits, the numbers of the ranges that pass.
    """
    @F.pandas_udf("int")
    def ask(lows: pd.Series, highs: pd.Series) -> pd.Series:
        lo, hi = lows.to_numpy(np.int64), highs.to_numpy(np.int64)
        a, z = lo >> drop, hi >> drop
        capped = (z - a >= most) & (hi >= lo)
        out = np.where(capped, 2, 0)
        rest = np.flatnonzero(~capped & (hi >= lo))
        first, step = a[rest], SPELLED
        while len(rest):
            until = np.minimum(first + step - 1, z[rest])
            for block in _blocks(np.arange(len(rest)), until - first + 1):
                mine, (at, x) = rest[block], spread(first[block], until[block])
                out[mine[hit(lo[mine], hi[mine], at, x)]] = 1
            on = (out[rest] == 0) & (until < z[rest])
            rest, first, step = rest[on], until[on] + 1, step * 4
        return pd.Series(out)

    return _with_why(queries, domain, ask)


def _blocks(rows: np.ndarray, n: np.ndarray) -> list[np.ndarray]:
    """``rows`` in parts that spell out about BLOCK values each."""
    return np.split(rows, np.flatnonzero(np.diff(np.cumsum(n) // BLOCK)) + 1) if len(rows) else []


def _with_why(queries: DataFrame, domain: Domain, ask: Callable[[Column, Column], Column]) -> DataFrame:
    """``ask``: from the ends of a range as codes, 1 (bit), 2 (capped) or 0."""
    met = F.coalesce((F.col("r") >= domain.low) & (F.col("l") <= domain.high), F.lit(False))
    cl, cr = F.greatest("l", F.lit(domain.low)) - domain.low, F.least("r", F.lit(domain.high)) - domain.low
    # codes of the whole domain are below 2^62; a range outside it is none
    why = ask(F.when(met, cl).otherwise(1).cast("long"), F.when(met, cr).otherwise(0).cast("long"))
    rows = queries.withColumn("__why", why)
    return rows.select(*queries.columns, (F.col("__why") > 0).alias("maybe"), F.when(F.col("__why") == 1, "bit").when(F.col("__why") == 2, "capped").otherwise("clear").alias("reason"))


# ---------------------------------------------------------------- points


@dataclass(frozen=True)
class PointBloom:
    """A plain Bloom filter: points only, any longer range is maybe."""

    bits: BitSet
    domain: Domain

    def answer(self, queries: DataFrame, path: str = "auto") -> DataFrame:
        if path in IN_ROW and self.bits.sendable:
            test, low = self.bits._test(), self.domain.low
            inside = F.coalesce(F.col("l").between(low, self.domain.high), F.lit(False))
            rows = queries.withColumn("__hit", test(F.when(inside, F.col("l") - low).otherwise(0).cast("long")))
            why = F.when(F.col("l") < F.col("r"), "capped").when(F.col("__hit") & inside & (F.col("l") == F.col("r")), "bit").otherwise("clear")
            return rows.select(*queries.columns, (why != "clear").alias("maybe"), why.alias("reason"))
        one = queries.where((F.col("l") == F.col("r")) & F.col("l").between(self.domain.low, self.domain.high)).select("qid", (F.col("l") - self.domain.low).alias("x"))
        return _answer(queries, self.bits.passes(one, path), queries.where("l < r"))

    def space(self) -> int:
        return self.bits.size


def point_bloom(keys: Keys, bpk: int) -> PointBloom:
    size, d = max(1, keys.n * bpk), domain_of(keys)
    return PointBloom(bit_set(d.coded(keys.df).select(F.col("c").alias("x")), hashes(size, keys.n), size), d)


# ---------------------------------------------------------------- trie


@dataclass(frozen=True)
class Trie:
    """Keys cut to their shortest distinguishing prefix, at most ``cap`` bits, and ``suffix`` further bits: leaves are disjoint ranges."""

    leaves: Axis
    suffix: int
    cap: int
    bits: int
    domain: Domain

    def answer(self, queries: DataFrame, path: str = "auto") -> DataFrame:
        if path in IN_ROW and self.leaves.sendable(path):
            leaves = self.leaves.sliced(["end"])

            @F.pandas_udf("int")
            def ask(lows: pd.Series, highs: pd.Series) -> pd.Series:
                lo, hi = lows.to_numpy(np.int64), highs.to_numpy(np.int64)
                got, none = leaves.find(hi, False, ["end"])
                return pd.Series((~none & (lo <= hi) & (got["end"] >= lo)).astype(np.int32) if got else np.zeros(len(lo), np.int32))

            return _with_why(queries, self.domain, ask)
        met = asof(self.domain.clipped(queries), self.leaves, "cr", ["end"], "leaf", path=path)
        return _answer(queries, met.where(F.col("leaf.end") >= F.col("cl")))

    def space(self) -> int:
        return self.bits


def depths(keys: Keys) -> DataFrame:
    """c, lcp (bits shared with the key before), depth (bits that tell the key from both neighbours)."""
    w, low = keys.width, keys.low
    before, behind = (F.coalesce(lcp(F.col("k") - low, F.col(c) - low, w), F.lit(0)) for c in ("prv", "nxt"))
    return keys.rows().select((F.col("k") - low).alias("c"), before.alias("lcp"), F.least(F.greatest(before, behind) + 1, F.lit(w)).alias("depth"))


def trie_fit(shape: list[tuple[int, int, int]], n: int, bits: int, width: int) -> tuple[int, int, int]:
    """(cap, suffix, bits): from how many keys share so many bits with the one before and have such a depth.

    A key adds the nodes of its path that the one before has not; two bits each. While those are too many,
    the trie is cut off at fewer levels; what is left over goes to real suffix bits, the same number for each key.
    """
    nodes = lambda cap: sum(k * max(0, min(depth, cap) - common) for common, depth, k in shape)
    cap = width
    while cap > 1 and 2 * nodes(cap) > bits:
        cap -= 1
    suffix = max(0, min(width, (bits - 2 * nodes(cap)) // max(1, n))) if cap == width else 0
    return cap, suffix, 2 * nodes(cap) + suffix * n


def trie(keys: Keys, bpk: int, suffix: int | None = None) -> Trie:
    """``suffix``: by default as many bits as the budget leaves."""
    w, rows = keys.width, depths(keys)
    shape = [(r["lcp"], r["depth"], r["n"]) for r in rows.groupBy("lcp", "depth").agg(F.count("*").alias("n")).collect()]  # 65 x 65 rows at the most
    cap, s, bits = trie_fit(shape, keys.n, keys.n * bpk, w)
    if suffix is not None:
        cap, s, bits = w, suffix, trie_fit(shape, keys.n, 1 << 62, w)[2] - keys.n * w + suffix * keys.n
    drop = F.lit(w) - F.least(F.least(F.col("depth"), F.lit(cap)) + s, F.lit(w))
    beg = F.call_function("shiftleft", F.call_function("shiftright", F.col("c"), drop.cast("int")), drop.cast("int"))
    leaves = rows.select(beg.alias("beg"), (beg + F.call_function("shiftleft", F.lit(1).cast("long"), drop.cast("int")) - 1).alias("end"), (F.lit(w) - drop).cast("int").alias("depth")).distinct()
    return Trie(axis(leaves, "beg", enough(keys.shards, keys.n)), s, cap, bits, domain_of(keys))


# ---------------------------------------------------------------- trie and one prefix Bloom filter


@dataclass(frozen=True)
class TrieBloom:
    """Prefixes of t bits stored exactly, then a Bloom filter over prefixes of d bits."""

    trie: Axis
    bits: BitSet | None
    t: int
    d: int
    n_leaves: int
    domain: Domain

    @property
    def in_row(self) -> bool:
        """Whether tasks can hold what they look up, so that a query keeps its row."""
        return self.n_leaves <= SLICES * BROADCAST_ROWS and (self.bits is None or self.bits.sendable)

    def answer(self, queries: DataFrame, most: int = MOST, path: str = "auto") -> DataFrame:
        w = self.domain.width
        if path in IN_ROW and self.in_row:
            leaves, look, up = self.trie.sliced([]) if self.t else None, self.bits.look() if self.bits else None, self.d - self.t

            def hit(lo: np.ndarray, hi: np.ndarray, at: np.ndarray, x: np.ndarray) -> np.ndarray:
                if leaves is not None:
                    got, none = leaves.find(x >> up, False, ["p"])
                    ok = ~none & (got.get("p", x) == x >> up)
                    at, x = at[ok], x[ok]
                return at[look(x)] if look else at

            return _in_row(queries, self.domain, w - self.d, most, hit)
        capped, few = _spelled(self.domain.clipped(queries), w - self.d, most)
        if self.t:
            at = prefix("x", self.d - self.t)
            few = asof(few.withColumn("p", at), self.trie, "p", ["p"], "s", path=path).where("s.p = p").drop("p", "s")
        return _answer(queries, self.bits.passes(few.select("qid", "x"), path) if self.bits else few, capped)

    def space(self) -> int:
        return trie_bits(self.n_leaves, self.t) + (self.bits.size if self.bits else 0)

    def insert(self, keys: DataFrame) -> TrieBloom:
        """With further keys taken in; a key outside the domain is not held, and its segment's ends answer for it."""
        w = self.domain.width
        c = self.domain.coded(keys).where((F.col("c") >= 0) & (F.col("c") < F.lit(1 << w)))
        more = axis(self.trie.df.select("p").unionByName(c.select(prefix("c", w - self.t).alias("p"))), "p", self.trie.shards, distinct=True)
        return replace(self, trie=more, bits=self.bits.insert(c.select(prefix("c", w - self.d).alias("x"))) if self.bits else None)


def trie_bloom(keys: Keys, bits: int, t: int | None = None, d: int | None = None, longest: int = 32, sample: DataFrame | None = None, domain: tuple[int, int] | None = None) -> TrieBloom:
    """Within ``bits``. Without t and d they come from the estimate: over a sample if given, else from gaps alone."""
    dom = Domain(*domain) if domain else domain_of(keys)
    w = dom.width
    if t is None or d is None:
        t, d, _ = prefix_choice(keys, bits, longest, sample)
    t, d = min(t, w), min(max(d, t, 1), w)
    c = dom.coded(keys.df)
    leaves = axis(c.select(prefix("c", w - t).alias("p")), "p", enough(keys.shards, keys.n), distinct=True)
    # a trie beyond the budget leaves the Bloom filter alone
    if trie_bits(leaves.n, t) >= bits and d > t:
        t, leaves = 0, axis(c.select(F.lit(0).cast("long").alias("p")).limit(1), "p", 1)
    size = bits - trie_bits(leaves.n, t)
    # keys are sorted, so a prefix begins where it differs from the one before
    at = lambda c: prefix(F.col(c) - dom.low, w - d)
    n = keys.rows().where(F.col("prv").isNull() | (at("prv") != at("k"))).count() if d > t else 0
    made = bit_set(c.select(prefix("c", w - d).alias("x")), hashes(size, n), size) if d > t else None
    return TrieBloom(leaves, made, t, d, leaves.n, dom)


# ---------------------------------------------------------------- stacked prefix Bloom filters


WEIGHTS = ("long_first", "equal", "bottom_only", "sampled")


@dataclass(frozen=True)
class StackBloom:
    """A Bloom filter for each prefix length from the first to all bits; a key must pass them all."""

    levels: list[tuple[int, BitSet]]  # (bits, set), short prefixes first
    domain: Domain

    def answer(self, queries: DataFrame, most: int = MOST, path: str = "auto") -> DataFrame:
        """Level by level: prefixes of the range at the first level, those that pass spell out their
        children within the range at the next; a range dies with its last prefix."""
        w, before = self.domain.width, self.levels[0][0]
        if path in IN_ROW and all(bits.sendable for _, bits in self.levels):
            steps = [(d, bits.look()) for d, bits in self.levels]

            def hit(lo: np.ndarray, hi: np.ndarray, at: np.ndarray, x: np.ndarray) -> np.ndarray:
                up = steps[0][0]
                for d, look in steps:
                    if d > up:
                        first = x << (d - up)
                        k, x = spread(np.maximum(first, lo[at] >> (w - d)), np.minimum(first + (1 << (d - up)) - 1, hi[at] >> (w - d)))
                        at, up = at[k], d
                    ok = look(x)
                    at, x = at[ok], x[ok]
                return at

            return _in_row(queries, self.domain, w - before, most, hit)
        rows = self.domain.clipped(queries)
        capped, live = _spelled(rows, w - before, most)
        for d, bits in self.levels:
            if d > before:
                first = grown(F.col("x"), d - before)
                low, high = F.greatest(first, prefix("cl", w - d)), F.least(first + ((1 << (d - before)) - 1), prefix("cr", w - d))
                live = live.select("qid", "cl", "cr", F.explode(F.sequence(low, high)).alias("x"))
                before = d
            live = bits.passes(live, path)
        return _answer(queries, live, capped)

    def space(self) -> int:
        return sum(bits.size for _, bits in self.levels)


def stack_bloom(keys: Keys, bpk: int, weights: str = "long_first", longest: int = 32, sample: DataFrame | None = None) -> StackBloom:
    """Every length from the one whose prefixes are as wide as the longest range down to the whole key.

    ``weights``: bits grow with the length, are equal, all at the whole key, or in proportion to the prefixes
    that a sample's ranges spell out at each length (the sample also gives the longest range).
    """
    dom = domain_of(keys)
    w, counts = dom.width, counts_of(keys)
    if sample is not None:
        longest = max(1, sample.agg(F.max(F.col("r") - F.col("l") + 1)).first()[0] or 1)
        weights = "sampled"
    top = max(1, w - max(0, int(longest - 1).bit_length()))
    lengths = [w] if weights == "bottom_only" else list(range(top, w + 1))
    if weights == "sampled":
        spelled = dom.clipped(sample).agg(*[F.avg(prefix("cr", w - d) - prefix("cl", w - d) + 1).alias(f"n{d}") for d in lengths]).first()
        share = [max(1, round((spelled[f"n{d}"] or 1) * 16)) for d in lengths]
    else:
        share = [2**i if weights == "long_first" else 1 for i in range(len(lengths))]
    total, made = keys.n * bpk, []
    coded = dom.coded(keys.df)
    for d, s in zip(lengths, share, strict=True):
        size = max(8, total * s // sum(share))
        made.append((d, bit_set(coded.select(prefix("c", w - d).alias("x")), hashes(size, counts[d]), size, w - d)))
    return StackBloom(made, dom)


# ---------------------------------------------------------------- local-tree prefix Bloom filter


TREE_BITS = 30  # nodes of a subtree of four levels below its root
_FIRST = (0, 2, 6, 14)  # where each level's nodes begin in the code


@dataclass(frozen=True)
class TreeBloom:
    """Subtrees of four levels as codes of 30 bits, OR-ed over all keys at hashed words of one table.

    A look-up ANDs the words of a subtree's root, so all sixteen neighbours of a leaf, and the
    nodes above them, come from one read.
    """

    roots: list[int]  # lengths of the subtrees' roots, short ones first
    words: Words
    bottom: int  # bits of the leaves of the lowest subtrees
    domain: Domain

    def answer(self, queries: DataFrame, most: int = MOST, path: str = "auto") -> DataFrame:
        w = self.domain.width
        if path in IN_ROW and self.words.sendable:
            return _in_row(queries, self.domain, w - self.roots[0], most, self._hit())
        capped, live = _spelled(self.domain.clipped(queries), w - self.roots[0], most)
        for root in self.roots:
            kids = self.words.lookup(live, root, path).withColumn("leaf", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(15).cast("long"))))
            path_set = [F.call_function("shiftright", F.col("word"), (F.call_function("shiftright", F.col("leaf"), F.lit(3 - i)) + first).cast("int")).bitwiseAND(F.lit(1)) == 1 for i, first in enumerate(_FIRST)]
            child = grown(F.col("x"), 4) + F.col("leaf")
            inside = (child >= prefix("cl", w - root - 4)) & (child <= prefix("cr", w - root - 4))
            live = kids.where(path_set[0] & path_set[1] & path_set[2] & path_set[3] & inside).select("qid", "cl", "cr", child.alias("x"))
        return _answer(queries, live, capped)

    def _hit(self) -> Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray], np.ndarray]:
        """Depth first, SUBTREES at a time: a range that has met a leaf of the lowest subtrees spells out no more."""
        look, roots, w = self.words.look(), self.roots, self.domain.width

        def hit(lo: np.ndarray, hi: np.ndarray, at: np.ndarray, x: np.ndarray) -> np.ndarray:
            done, todo = np.zeros(len(lo), bool), [(0, at, x)]
            while todo:
                i, at, x = todo.pop()
                live = ~done[at]
                at, x = at[live], x[live]
                if i == len(roots):
                    done[at] = True
                    continue
                if len(at) > SUBTREES:
                    todo += [(i, at[k:k + SUBTREES], x[k:k + SUBTREES]) for k in range(0, len(at), SUBTREES)]
                    continue
                word, first, drop = look(x, roots[i]), x << 4, w - roots[i] - 4
                k, child = spread(np.where(word == 0, first + 16, np.maximum(first, lo[at] >> drop)), np.minimum(first + 15, hi[at] >> drop))
                ok = np.ones(len(k), bool)
                for j, begins in enumerate(_FIRST):
                    ok &= (word[k] >> (((child & 15) >> (3 - j)) + begins)) & 1 == 1
                if ok.any():
                    todo.append((i + 1, at[k[ok]], child[ok]))
            return np.flatnonzero(done)

        return hit

    def space(self) -> int:
        return self.words.slots * 32


def tree_bloom(keys: Keys, bpk: int, sample: DataFrame | None = None, h: int = 2) -> TreeBloom:
    """Subtrees from the whole key upwards until half of the bits are set.

    With a sample, the lowest leaves are as wide as the distance that nine in ten of its empty ranges
    keep from the next key, so that no bits go to levels that tell nothing apart.
    """
    dom, counts = Domain(keys.low, max(4, keys.width)), counts_of(keys)
    w, bottom = dom.width, dom.width
    if sample is not None:
        powers, _ = sample_powers(sample, keys)
        bottom = max(4, w - max((j for j in range(w) if powers[j] <= 0.1), default=0))
    slots = max(1, keys.n * bpk // 32)
    roots, put = [], 0
    at = lambda t: counts[max(0, min(t - (w - keys.width), keys.width))]
    for root in range(bottom - 4, -1, -4):
        more = h * sum(at(root + i) for i in range(1, 5))
        if roots and 1 - 2.718281828 ** (-(put + more) / (slots * TREE_BITS)) > 0.5:
            break
        roots.append(root)
        put += more
    coded, parts = dom.coded(keys.df), []
    for root in roots:
        leaf = prefix("c", w - root - 4)
        low = F.pmod(leaf, F.lit(16))
        code = None
        for i, first in enumerate(_FIRST):
            bit = F.call_function("shiftleft", F.lit(1).cast("long"), (F.call_function("shiftright", low, F.lit(3 - i)) + first).cast("int"))
            code = bit if code is None else code.bitwiseOR(bit)
        parts.append((coded.select(F.call_function("shiftright", leaf, F.lit(4)).alias("x"), code.alias("word")).groupBy("x").agg(F.bit_or("word").alias("word")), root))
    return TreeBloom(sorted(roots), words_of(parts, h, slots), bottom, dom)


# ---------------------------------------------------------------- dyadic piecewise-monotone Bloom filter


@dataclass(frozen=True)
class DyadicBloom:
    """Levels of ``delta`` bits: a prefix's high part picks words by hash, its low bits keep their order in them.

    A range is cut, level by level, into what its left and its right path leave over in their
    words; each of these pieces is tested with a mask in one word, and needs its path set on all levels above.
    """

    levels: list[Words]  # whole keys first
    delta: int
    domain: Domain

    def pieces(self, queries: DataFrame, most: int) -> tuple[DataFrame, DataFrame]:
        """(capped, rows of qid, level, y, lo, hi): units lo..hi of the word y at a level."""
        last = (1 << self.delta) - 1
        top = len(self.levels) - 1
        rows = self.domain.clipped(queries).select("qid", F.col("cl").alias("a"), F.col("cr").alias("z"))
        out, capped = None, None
        piece = lambda level, y, lo, hi: F.struct(F.lit(level).alias("level"), y.alias("y"), lo.cast("long").alias("lo"), hi.cast("long").alias("hi"))
        for level in range(top + 1):
            ya, yz, in_a, in_z = prefix("a", self.delta), prefix("z", self.delta), F.pmod("a", F.lit(last + 1)), F.pmod("z", F.lit(last + 1))
            one = F.array(piece(level, ya, in_a, in_z))
            if level < top:
                two = F.array(piece(level, ya, in_a, F.lit(last)), piece(level, yz, F.lit(0), in_z))
            else:
                capped = rows.where(yz - ya >= most)
                rows = rows.where(yz - ya < most)
                two = F.transform(F.sequence(ya, yz), lambda y: piece(level, y, F.when(y == ya, in_a).otherwise(0), F.when(y == yz, in_z).otherwise(last)))
            part = rows.select("qid", F.explode(F.when(ya == yz, one).otherwise(two)).alias("p")).select("qid", "p.*")
            out = part if out is None else out.unionByName(part)
            if level < top:
                rows = rows.where(ya < yz).select("qid", (ya + 1).alias("a"), (yz - 1).alias("z")).where("a <= z")
        return capped, out

    def answer(self, queries: DataFrame, most: int = MOST, path: str = "auto") -> DataFrame:
        if path in IN_ROW and all(words.sendable for words in self.levels):
            return _with_why(queries, self.domain, self._ask(most))
        capped, live = self.pieces(queries, most)
        for level in range(len(self.levels) - 1, -1, -1):
            # units of this level on the path of a lower piece; the piece's own word at its level
            up = F.call_function("shiftright", F.col("y"), (F.lit(self.delta) * F.greatest(F.lit(level - 1) - F.col("level"), F.lit(0))).cast("int"))
            mine = F.col("level") == level
            asked = live.where(F.col("level") <= level).withColumn("x", F.when(mine, F.col("y")).otherwise(F.call_function("shiftright", up, F.lit(self.delta))))
            mask = F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("hi") + 1).cast("int")) - F.call_function("shiftleft", F.lit(1).cast("long"), F.col("lo").cast("int"))
            unit = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(up, F.lit(1 << self.delta)).cast("int"))
            met = self.levels[level].lookup(asked, level, path).where(F.col("word").bitwiseAND(F.when(mine, mask).otherwise(unit)) != 0)
            live = met.select("qid", "level", "y", "lo", "hi").unionByName(live.where(F.col("level") > level))
        return _answer(queries, live, capped)

    def _ask(self, most: int) -> Callable[[Column, Column], Column]:
        """The same pieces within a task, from the lowest level on; a range ends with its first piece that passes."""
        looks, delta, top, last = [words.look() for words in self.levels], self.delta, len(self.levels) - 1, (1 << self.delta) - 1

        def passes(level: int, y: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
            one = np.ones(len(y), np.int64)
            ok = looks[level](y, level) & ((one << (hi + 1)) - (one << lo)) != 0
            for above in range(level + 1, top + 1):
                up = y >> (delta * (above - 1 - level))
                ok &= (looks[above](up >> delta, above) >> (up & last)) & 1 == 1
            return ok

        @F.pandas_udf("int")
        def ask(lows: pd.Series, highs: pd.Series) -> pd.Series:
            a, z = lows.to_numpy(np.int64), highs.to_numpy(np.int64)
            out, rows = np.zeros(len(a), np.int64), np.flatnonzero(z >= a)
            a, z = a[rows], z[rows]
            for level in range(top + 1):
                ya, yz, in_a, in_z = a >> delta, z >> delta, a & last, z & last
                if level == top:
                    out[rows[yz - ya >= most]] = 2
                    few = np.flatnonzero(yz - ya < most)
                    for block in _blocks(few, yz[few] - ya[few] + 1):
                        k, y = spread(ya[block], yz[block])
                        k = block[k]
                        ok = passes(level, y, np.where(y == ya[k], in_a[k], 0), np.where(y == yz[k], in_z[k], last))
                        out[rows[k[ok]]] = 1
                    break
                two = yz > ya
                out[rows[passes(level, ya, in_a, np.where(two, last, in_z))]] = 1
                right = np.flatnonzero(two)
                out[rows[right[passes(level, yz[right], np.zeros(len(right), np.int64), in_z[right])]]] = 1
                on = (yz - ya > 1) & (out[rows] == 0)
                rows, a, z = rows[on], ya[on] + 1, yz[on] - 1
            return pd.Series(out)

        return ask

    def space(self) -> int:
        return sum(words.slots for words in self.levels) << self.delta


def dyadic_bloom(keys: Keys, bpk: int, delta: int = 5, levels: int = 3) -> DyadicBloom:
    """Words of 2^delta bits; the budget is shared evenly over the levels."""
    dom, counts = domain_of(keys), counts_of(keys)
    coded, made = dom.coded(keys.df), []
    for level in range(levels):
        drop, bits = delta * level, keys.n * bpk // levels
        high, low = prefix("c", drop + delta), F.pmod(prefix("c", drop), F.lit(1 << delta))
        rows = coded.select(high.alias("x"), F.call_function("shiftleft", F.lit(1).cast("long"), low.cast("int")).alias("word")).groupBy("x").agg(F.bit_or("word").alias("word"))
        h = min(4, hashes(bits, counts[max(0, dom.width - drop)]))
        made.append(words_of([(rows, level)], h, bits >> delta))
    return DyadicBloom(made, delta, dom)
