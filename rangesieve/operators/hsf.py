"""The hybrid filter: each segment is held by the learned bitmap or by trie and prefix Bloom filter.

Candidate cut sets are nested, so a beginning of a segment is given to the candidates that cut there:
the segments of all candidates pass through one plan, keys only once.
Each candidate is charged for its segments first; what is left, its *net* budget, is shared by
both sides in proportion to their keys, and both estimates are taken at it. For each candidate,
segments go over to the prefix side from the sparsest on; running sums give the estimate after
each step, and the first step that does not lower it ends the flipping.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..baselines.prefix import TrieBloom, trie_bloom
from ..functions.columns import div, ef_universe, ef_universe_of
from ..functions.settle import settle
from ..schema import KCOST, KCOST_HYBRID, KMETA
from . import bitmap, probe, segments
from .axis import IN_ROW, NEVER, Axis, asof, axis, enough, following, running, small
from .dsf import with_bitmap
from .estimate import at_distance, prefix_choice
from .keys import Keys, of_rows

CLASSES = 64  # candidate cut sets at the most, one for each power of two of cuts


def thresholds(keys: Keys, bpk: int, every: bool = False) -> list[int | None]:
    """Gaps to try: no cut, the main filter's own choice, and the narrowest gap of each power-of-two
    class of cut counts that the budget can record. ``every``: all gaps, for small key sets."""
    most = max(0, keys.n * bpk // KCOST_HYBRID - 1)
    rows = keys.histogram().where(F.col("cuts") <= most)
    if every:
        few = rows.select("gap").limit(10_001).collect()
        if len(few) > 10_000:
            raise ValueError("too many gaps to try every one of them")
    else:
        few = rows.groupBy(F.length(F.bin("cuts")).alias("c")).agg(F.min("gap").alias("gap")).collect()
    own = segments.choose(segments.candidates(keys, bpk)).threshold
    real = {r.gap for r in few} | ({own} if own is not None and own > 0 else set())
    return [None, *sorted(real, reverse=True)]


def candidates(keys: Keys, gaps_: list[int | None]) -> DataFrame:
    """cand, seg, beg, end, n_keys of every candidate's segments (cand: its threshold, -1 for none)."""
    real = [g for g in gaps_ if g is not None]
    most = {r.gap: r.cuts for r in keys.histogram().where(F.col("gap").isin(real)).select("gap", "cuts").collect()} if real else {}
    tries = F.array(*[F.lit(-1 if g is None else g).cast("long") for g in gaps_])
    # a segment's beginning only for the candidates that cut there
    tagged = segments.starts(keys, min(real) if real else None).withColumn("cand", F.explode(F.filter(tries, lambda g: F.col("gap").isNull() | (g >= 0) & (F.col("gap") >= g))))
    ids = running(tagged, "beg", {"seg": F.lit(1)}, by=("cand",), parts=enough(keys.shards, len(gaps_) + sum(most.values())))
    none = F.lit(None).cast("long")
    own = F.struct((F.col("seg") - 1).alias("seg"), F.col("beg"), none.alias("end"), F.col("rank"), none.alias("upto"))
    before = F.struct((F.col("seg") - 2).alias("seg"), none.alias("beg"), (F.col("beg") - F.col("gap")).alias("end"), none.alias("rank"), F.col("rank").alias("upto"))
    ends = ids.select("cand", F.explode(F.array(own, before)).alias("s")).select("cand", "s.*").where("seg >= 0")
    segs = ends.groupBy("cand", "seg").agg(*[F.max(c).alias(c) for c in ("beg", "end", "rank", "upto")])
    return settle(segs.select("cand", "seg", "beg", F.coalesce("end", F.lit(keys.high).cast("long")).alias("end"), (F.coalesce("upto", F.lit(keys.n).cast("long")) - F.col("rank")).alias("n_keys")))


def side_rates(cands: DataFrame, keys: Keys, bpk: int, longest: int, sample: DataFrame | None) -> tuple[DataFrame, int]:
    """The number of segments of all candidates, and a row for each: cand, m, total (length of all segments), net (bits left), t, d, rate_p: the prefix side at each candidate's net budget."""
    rows = cands.groupBy("cand").agg(F.count("*").alias("m"), F.sum(F.col("end") - F.col("beg")).alias("total")).collect()
    out = []
    for r in sorted(rows, key=lambda r: r.cand):
        net = keys.n * bpk - r.m * KCOST_HYBRID
        t, d, rate = prefix_choice(keys, net, longest, sample) if net > 0 else (0, 1, 1.0)
        out.append((r.cand, r.m, r.total, net, t, d, float(rate)))
    return small(out, "cand long, m long, total long, net long, t int, d int, rate_p double", keys.df), sum(r.m for r in rows)


def density(n_keys: str = "n_keys"):
    """Orders segments from the sparsest on: length for a key."""
    return (F.col("end") - F.col("beg")).cast("double") / F.col(n_keys)


def steps(cands: DataFrame, keys: Keys, bpk: int, longest: int = 32, form: str = "ratio", sample: DataFrame | None = None) -> DataFrame:
    """A row for each candidate and segment, sparsest first: cand, seg, rank, before and after
    (the overall estimate without and with the segment on the prefix side), rate_l, and t, d, rate_p."""
    sides, n = side_rates(cands, keys, bpk, longest, sample)
    length = F.col("end") - F.col("beg")
    # one order column without ties: sparsest first, then by place
    rows = cands.withColumn("len", length).withColumn("sparse", F.struct((-density()).alias("a"), F.col("beg").alias("b")))
    rows = running(rows, "sparse", {"rank": F.lit(1), "len_p": F.col("len"), "n_p": F.col("n_keys")}, by=("cand",), parts=enough(keys.shards, n))
    rows = rows.join(F.broadcast(sides), "cand")  # a row for each candidate

    def state(rank, len_p, n_p, tag: str, rows: DataFrame) -> DataFrame:
        n_l, m_l, len_l = F.lit(keys.n) - n_p, F.col("m") - rank, F.col("total") - len_p
        bits = div(F.col("net").cast("decimal(19,0)") * n_l.cast("decimal(19,0)"), F.lit(max(1, keys.n)).cast("decimal(19,0)")).cast("long") - m_l * KMETA
        inner = F.greatest(n_l - 2 * m_l, F.lit(0))
        u = F.least(ef_universe(bits - segments.heads(inner), inner), len_l)
        x = F.when((len_l <= 0) | (inner == 0), 0.0).when(u > 0, len_l / u * (m_l if form == "sum" else 1)).otherwise(F.lit(float(max(keys.span, 1))))
        rated = at_distance(rows, keys, x, f"__r{tag}")
        # an exact bitmap (as many bits as the length) has no false positive
        rate = F.when(x <= 1, 0.0).otherwise(F.col(f"__r{tag}"))
        # scales of learned segments that the learned share does not pay for
        short = (bits < 0) & (n_l > 0)
        est = F.when((F.col("net") <= 0) | short, 1.0).otherwise((len_l * rate + len_p * F.col("rate_p")) / float(max(keys.span, 1)))
        return rated.withColumn(tag, est).withColumn(f"rate_{tag}", rate).drop(f"__r{tag}")

    rows = state(F.col("rank"), F.col("len_p"), F.col("n_p"), "after", rows)
    rows = state(F.col("rank") - 1, F.col("len_p") - F.col("len"), F.col("n_p") - F.col("n_keys"), "before", rows)
    return rows.select("cand", "seg", "rank", "before", "after", "rate_before", "rate_after", "t", "d", "rate_p")


def stop(rows: DataFrame, greedy: bool = True) -> DataFrame:
    """cand, flips, est, rate_l, t, d, rate_p: where each candidate's flipping ends.

    Greedy: before the first step that does not lower the estimate; else the best step of all.
    """
    last = F.struct(F.col("rank").alias("flips"), F.col("after").alias("est"), F.col("rate_after").alias("rate_l"))
    halt = F.struct((F.col("rank") - 1).alias("flips"), F.col("before").alias("est"), F.col("rate_before").alias("rate_l"))
    side = [F.first(c).alias(c) for c in ("t", "d", "rate_p")]
    if greedy:
        end = F.coalesce(F.min_by(F.when(F.col("after") >= F.col("before"), halt), F.when(F.col("after") >= F.col("before"), F.col("rank"))), F.max_by(last, "rank"))
    else:
        at = F.least(F.struct(F.col("before").alias("e"), (F.col("rank") - 1).alias("r"), F.col("rate_before").alias("l")), F.struct(F.col("after").alias("e"), F.col("rank").alias("r"), F.col("rate_after").alias("l")))
        best = F.min(at)
        end = F.struct(best["r"].alias("flips"), best["e"].alias("est"), best["l"].alias("rate_l"))
    return rows.groupBy("cand").agg(end.alias("s"), *side).select("cand", "s.*", "t", "d", "rate_p")


@dataclass(frozen=True)
class Hybrid:
    """segments: an axis over beg with ``prefix`` (1 or 0) for the side that holds each."""

    segments: Axis
    positions: Axis
    keys: Axis
    prefix: TrieBloom | None
    choice: dict
    bpk: int
    held: dict = field(default_factory=dict, compare=False, repr=False)

    def answer(self, queries: DataFrame, path: str = "auto") -> DataFrame:
        """Early exits first; then each open range goes to the encoding of its segment."""
        q = probe.prepare(queries)
        if path == "ordered" and self.segments.sendable(path) and self.positions.sendable(path):
            out = q.withColumn("reason", probe.in_row(q, self.segments, self.positions)).select(*queries.columns, "reason")
        else:
            located = probe.project_ends(probe.locate(q, self.segments, path))
            met = asof(located, self.positions, F.coalesce("pos_l", F.lit(NEVER)), ["pos"], "at", forward=True, path=path)
            asked = (F.col("reason") == "open") & (F.col("prefix") == 1)
            found = F.when(F.coalesce(F.col("at.pos") <= F.col("pos_r"), F.lit(False)), "bit").otherwise("clear")
            reason = F.when(asked, F.lit("prefix")).when(F.col("reason") == "open", found).otherwise(F.col("reason"))
            out = met.withColumn("reason", reason).select(*queries.columns, "reason")
        if self.prefix is None:
            return out.withColumn("maybe", probe.decided(F.col("reason"))).select(*queries.columns, "maybe", "reason")
        if path in IN_ROW and self.prefix.in_row:
            # one pass: a range without a left end is none to the prefix side
            mine = F.col("__reason") == "prefix"
            rows = out.withColumn("__reason", F.col("reason")).withColumn("__l", F.col("l")).withColumn("l", F.when(mine, F.col("l"))).drop("reason")
            met = self.prefix.answer(rows)
            reason = F.when(mine, F.col("reason")).otherwise(F.col("__reason"))
            maybe = F.when(mine, F.col("maybe")).otherwise(probe.decided(F.col("__reason")))
            return met.select(*[F.col("__l").alias("l") if c == "l" else F.col(c) for c in queries.columns], maybe.alias("maybe"), reason.alias("reason"))
        side = self.prefix.answer(out.where("reason = 'prefix'").drop("reason"))
        rest = out.where("reason <> 'prefix' or reason is null").withColumn("maybe", probe.decided(F.col("reason")))
        return rest.select(*queries.columns, "maybe", "reason").unionByName(side.select(*queries.columns, "maybe", "reason"))

    def space(self) -> DataFrame:
        """n_keys, seg_bits (boundaries and type of all, scale of learned ones), bitmap_bits, head_bits, prefix_bits, bpk of them all."""
        cost = F.lit(KCOST_HYBRID) + F.when(F.col("prefix") == 0, KMETA).otherwise(0)
        segs = self.segments.df.agg(F.sum("n_keys").alias("n_keys"), F.sum(cost).alias("seg_bits"))
        rows = with_bitmap(segs, self.positions).withColumn("prefix_bits", F.lit(self.prefix.space() if self.prefix else 0).cast("long"))
        return rows.withColumn("bpk", F.col("bpk") + F.col("prefix_bits") / F.col("n_keys"))


def build(keys: Keys, bpk: int, longest: int = 32, every: bool = False, greedy: bool = True, form: str = "ratio", sample: DataFrame | None = None) -> Hybrid:
    cands = candidates(keys, thresholds(keys, bpk, every))
    tried = settle(steps(cands, keys, bpk, longest, form, sample))
    best = stop(tried, greedy).orderBy("est", "cand").first()  # a row for each candidate
    rank = tried.where(F.col("cand") == best.cand).select("seg", "rank")
    picked = cands.where(F.col("cand") == best.cand).join(rank, "seg")
    is_prefix = (F.col("rank") <= best.flips).cast("int")
    inner = F.greatest(F.col("n_keys") - 2, F.lit(0)).cast("long")
    cols = [F.col("seg").cast("long").alias("seg_id"), "beg", "end", "n_keys", inner.alias("n_inner"), is_prefix.alias("prefix")]
    segs = axis(picked.select(*cols), "beg", enough(keys.shards, picked.count()))
    rows = following(segs, ["beg"]).withColumn("nxt", F.coalesce("next_beg", F.lit(NEVER))).drop("next_beg")
    learned, length = F.col("prefix") == 0, F.col("end") - F.col("beg")
    used = learned & (F.col("n_inner") > 0)
    mine = lambda v, of=learned: F.coalesce(F.sum(F.when(of, v)), F.lit(0))
    t = rows.agg(F.count("*").alias("all"), mine(F.lit(1)).alias("m"), mine(F.col("n_keys")).alias("n"), mine(F.col("n_inner")).alias("inner"), mine(length).alias("length"), mine(length, used).alias("used")).first()
    net = keys.n * bpk - t["all"] * KCOST_HYBRID
    bits_l = max(0, net) * t["n"] // max(1, keys.n) - t["m"] * KMETA - segments.heads(t["inner"])
    u = min(ef_universe_of(bits_l, t["inner"]), t["length"])
    # the prefix side takes part in the running offsets with no bits at all
    wide = div(F.lit(u).cast("decimal(19,0)") * length.cast("decimal(19,0)"), F.lit(max(t["used"], 1)).cast("decimal(19,0)"))
    segs = segments.with_offsets(replace(segs, df=rows, held={}), u, F.when(used, wide).otherwise(0), used)
    pos = bitmap.positions(keys, segs)
    side = asof(keys.df.select("k"), segs, "k", ["prefix"], "s").where("s.prefix = 1").select("k")
    prefix = None
    if best.flips:
        few = of_rows(side, keys.shards)
        prefix = trie_bloom(few, max(0, net) * few.n // max(1, keys.n), best.t, best.d, domain=(keys.low, keys.width))
    return Hybrid(segs, pos, keys, prefix, best.asDict(), bpk, {"steps": tried})


def robustness(keys: Keys, bpk: int, longest: int = 32, rows: DataFrame | None = None) -> DataFrame:
    """hybrid, learned, prefix: the estimate of the choice, and the least of each encoding alone over all candidates.

    ``rows``: the steps that a filter was chosen by, if one has been built for the same budget and ranges.
    """
    rows = settle(steps(candidates(keys, thresholds(keys, bpk)), keys, bpk, longest)) if rows is None else rows
    last = rows.groupBy("cand").agg(F.max_by("after", "rank").alias("prefix"), F.min_by("before", "rank").alias("learned"))
    ends = stop(rows, greedy=False).agg(F.min("est").alias("hybrid"))
    alone = last.agg(F.min("learned").alias("learned"), F.min("prefix").alias("prefix"))
    return ends.crossJoin(F.broadcast(alone)).select("hybrid", "learned", "prefix")  # one row each


assert KCOST == KCOST_HYBRID + KMETA - 1
