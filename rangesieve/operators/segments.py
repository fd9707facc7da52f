"""Segments: which gaps to cut, where segments lie, and how bits are shared over them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import div, ef_universe, ef_universe_of
from ..schema import BETA, HEAD, KCOST
from .axis import NEVER, Axis, axis, enough, following, running, small
from .keys import Keys

def heads(n: Column | int) -> Column | int:
    """Bits for the first positions of batches."""
    return -(-n // BETA) * HEAD if isinstance(n, int) else div(n + (BETA - 1), BETA) * HEAD


def universe(n: int, segments: Column, n_inner: Column, span: Column, bpk: int, kcost: int, tau: str | float) -> Column:
    """Bits that the uncompressed bitmap may have within the budget: at most the span."""
    left = F.lit(n * bpk).cast("long") - segments * kcost - heads(n_inner)
    if tau == "ef":
        return F.least(ef_universe(left, n_inner), span)
    return F.least(F.greatest((left / F.lit(float(tau))).cast("long"), F.lit(0)), span)


def candidates(keys: Keys, bpk: int, kcost: int = KCOST, tau: str | float = "ef") -> DataFrame:
    """cuts, threshold, cost, universe and length left, for no cut and for each tie group of gaps.

    The cost is the squared length of what is not cut over the universe; every candidate is
    charged for exactly the segments that it makes. Infeasible ones have no cost.
    """
    rows = keys.histogram().select("cuts", F.col("gap").alias("threshold"), "cut_len")
    both = rows.unionByName(small([(0, None, 0)], "cuts long, threshold long, cut_len long", keys.df))
    length = F.lit(keys.span).cast("long") - F.col("cut_len")
    n_inner = F.greatest(F.lit(keys.n).cast("long") - 2 * (F.col("cuts") + 1), F.lit(0))
    u = universe(keys.n, F.col("cuts") + 1, n_inner, length, bpk, kcost, tau)
    fits = F.lit(keys.n * bpk).cast("long") >= (F.col("cuts") + 1) * kcost
    cost = F.when(fits & (length == 0), 0.0).when(u > 0, length.cast("double") * length.cast("double") / u.cast("double"))
    return both.select("cuts", "threshold", cost.alias("cost"), u.alias("universe"), length.alias("length"))


@dataclass(frozen=True)
class Choice:
    """What the driver keeps of a search: cut every gap of at least ``threshold`` (None: no cut)."""

    threshold: int | None = None
    cuts: int = 0
    cost: float | None = None


def choose(cands: DataFrame) -> Choice:
    """The least cost, ties to fewer cuts; no cut if none is feasible. One row reaches the driver."""
    rank = F.struct(F.col("cost").isNull().alias("bad"), "cost", "cuts")
    r = cands.agg(F.min_by(F.struct("cuts", "threshold", "cost"), rank).alias("c")).first().c
    return Choice(r.threshold, r.cuts, r.cost)


def fixed_cuts(keys: Keys, m: int) -> Choice:
    """The widest gaps, at most m of them; whole tie groups."""
    r = keys.histogram().where(F.col("cuts") <= m).agg(F.min("gap").alias("t"), F.max("cuts").alias("c")).first()
    return Choice(r.t, r.c or 0)


def build(keys: Keys, choice: Choice) -> Axis:
    """seg_id, beg, end, n_keys, n_inner, gap (before the segment; null for the first), nxt (beg of the next), an axis over beg.

    Only keys at cut gaps are looked at: a filter over the settled keys. Each gives a segment's
    end and the next one's beginning, and ranks give the numbers of keys.
    """
    if not keys.n:
        empty = small([], "beg long, rank long, gap long", keys.df)
        return _numbered(axis(empty, "beg", 1), keys)
    return _numbered(axis(starts(keys, choice.threshold), "beg", 1 if choice.threshold is None else enough(keys.shards, 1 + choice.cuts)), keys)


def starts(keys: Keys, threshold: int | None) -> DataFrame:
    """beg, rank (of the key there), gap (before it; null for the first) of every segment."""
    first = small([(keys.low, 0, None)], "beg long, rank long, gap long", keys.df)
    if threshold is None:
        return first
    gap = F.col("nxt") - F.col("k")
    return keys.rows().where(gap >= threshold).select(F.col("nxt").alias("beg"), (F.col("rank") + 1).alias("rank"), gap.alias("gap")).unionByName(first)


def _numbered(starts: Axis, keys: Keys) -> Axis:
    n = F.coalesce("next_rank", F.lit(keys.n)) - F.col("rank")
    rows = following(starts, ["beg", "rank", "gap"]).select("shard", "beg", F.coalesce(F.col("next_beg") - F.col("next_gap"), F.lit(keys.high)).cast("long").alias("end"), n.cast("long").alias("n_keys"), "gap", F.coalesce("next_beg", F.lit(NEVER)).alias("nxt"))
    rows = running(rows, "beg", {"seg_id": F.lit(1)}, parts=starts.shards).withColumn("seg_id", F.col("seg_id").cast("long") - 1)
    rows = rows.withColumn("n_inner", F.greatest(F.col("n_keys") - 2, F.lit(0)).cast("long"))
    return Axis(rows, "beg", starts.ids, starts.lows, starts.highs, starts.counts)


@dataclass(frozen=True)
class Totals:
    """Sums over all segments, on the driver."""

    m: int
    n_inner: int
    length: int
    used: int  # segments with keys inside
    used_length: int


def totals(segs: DataFrame) -> Totals:
    length = F.col("end") - F.col("beg")
    inside = F.col("n_inner") > 0
    r = segs.agg(F.count("*"), F.sum("n_inner"), F.sum(length), F.sum(inside.cast("int")), F.sum(F.when(inside, length).otherwise(0))).first()
    return Totals(*(x or 0 for x in r))


def total_universe(keys: Keys, t: Totals, bpk: int, kcost: int = KCOST, tau: str | float = "ef") -> int:
    """Bits that all segments share; the same arithmetic as :func:`universe`, for one cut set."""
    left = keys.n * bpk - t.m * kcost - heads(t.n_inner)
    return min(ef_universe_of(left, t.n_inner) if tau == "ef" else max(int(left / float(tau)), 0), t.length)


def with_offsets(segs: Axis, u: int, share: Column, used: Column | None = None) -> Axis:
    """alpha from a share of the universe: at least 1 where keys are inside, at most the length; offset, the bits of all segments before."""
    length = F.col("end") - F.col("beg")
    inside = ((F.col("n_inner") > 0) if used is None else used) & F.lit(u > 0)
    alpha = F.when(inside, F.least(F.greatest(share, F.lit(1)), length)).otherwise(0).cast("long")
    rows = running(segs.df.withColumn("alpha", alpha), "beg", {"offset": F.col("alpha")}, parts=segs.shards)
    return axis(rows.withColumn("offset", F.col("offset") - F.col("alpha")).drop("shard"), "beg", segs.shards)


def by_length(segs: Axis, u: int, t: Totals) -> Axis:
    """Bits in proportion to length: the optimum where queries are uniform."""
    length = (F.col("end") - F.col("beg")).cast("decimal(19,0)")
    return with_offsets(segs, u, div(F.lit(u).cast("decimal(19,0)") * length, F.lit(max(t.used_length, 1)).cast("decimal(19,0)")))


def equal(segs: Axis, u: int, t: Totals) -> Axis:
    """The same bits for every segment with keys inside: pruning without sharing."""
    return with_offsets(segs, u, F.lit(u // max(t.used, 1)).cast("long"))


def by_workload(segs: Axis, u: int, mass: DataFrame) -> Axis:
    """Bits in proportion to the root of probability times length; mass: seg_id, n (ranges inside it)."""
    rows = segs.df.join(mass, "seg_id", "left").withColumn("n", F.coalesce("n", F.lit(0)).cast("long"))
    weight = F.when(F.col("n_inner") > 0, F.sqrt((F.col("n") * (F.col("end") - F.col("beg"))).cast("double"))).otherwise(0.0)
    # whole numbers, so that sums do not depend on their order
    rows = rows.withColumn("weight", F.floor(weight * 1024).cast("long"))
    total = rows.agg(F.sum("weight")).first()[0] or 0
    share = div(F.lit(u).cast("decimal(19,0)") * F.col("weight").cast("decimal(19,0)"), F.lit(max(total, 1)).cast("decimal(19,0)"))
    return with_offsets(Axis(rows, "beg", segs.ids, segs.lows, segs.highs, segs.counts), u, share)


ASSIGN: dict[str, Callable[[Axis, int, Totals], Axis]] = {"by_length": by_length, "equal": equal}


def mass(queries: DataFrame, segs: Axis) -> DataFrame:
    """seg_id, n: ranges strictly inside each segment."""
    from .probe import locate

    bare = segs.df.withColumn("alpha", F.lit(1).cast("long")).withColumn("offset", F.lit(0).cast("long"))
    inside = locate(queries, Axis(bare, "beg", segs.ids, segs.lows, segs.highs, segs.counts)).where("reason in ('open', 'bare')")
    return inside.groupBy("seg_id").agg(F.count("*").alias("n"))


def choose_workload(keys: Keys, queries: DataFrame, bpk: int, most: int = 16, kcost: int = KCOST) -> Choice:
    """The cut set with the least (sum of roots of p times length)^2 over the budget left, p being the
    share of a query sample in each segment, among the ``most`` cut sets that cost least for uniform
    ranges (the search over all segmentations is exponential; this one is a heuristic)."""
    few = candidates(keys, bpk, kcost).where("cost is not null").orderBy("cost", "cuts").limit(most).collect()
    best = Choice()
    for r in sorted(few, key=lambda r: r.cuts):
        segs = build(keys, Choice(r.threshold, r.cuts))
        root = segs.df.join(mass(queries, segs), "seg_id").agg(F.sum(F.floor(F.sqrt((F.col("n") * (F.col("end") - F.col("beg"))).cast("double")) * 1024)).alias("s")).first().s or 0
        cost = float(root) ** 2 / r.universe if r.universe else 0.0
        if best.cost is None or cost < best.cost:
            best = Choice(r.threshold, r.cuts, cost)
    return best


def exhaustive(keys: list[int], m: int, p: str = "length") -> tuple[float, tuple[int, ...]]:
    """Least squared sum of roots over every segmentation with m cuts; for tests on few keys."""
    keys, best = sorted(set(keys)), (float("inf"), ())
    for cuts in combinations(range(1, len(keys)), m):
        edges = [0, *cuts, len(keys)]
        lengths = [keys[b - 1] - keys[a] for a, b in zip(edges[:-1], edges[1:], strict=True)]
        cost = sum((x * x) ** 0.5 if p == "length" else x**0.5 for x in lengths) ** 2
        best = min(best, (cost, cuts))
    return best


def lower_bound(segs: DataFrame) -> DataFrame:
    """objective, bound: weighted mean of length over bits, and its Cauchy-Schwarz bound (uniform queries)."""
    used = segs.where("alpha > 0").withColumn("len", (F.col("end") - F.col("beg")).cast("double"))
    one = used.agg(F.sum(F.col("len") * F.col("len") / F.col("alpha")).alias("s"), F.sum("len").alias("span"), F.sum("alpha").alias("bits"))
    return one.select((F.col("s") / F.col("span")).alias("objective"), (F.col("span") / F.col("bits")).alias("bound"))
