"""Answering ranges: which segment, can it be decided there, which bits, is one of them set."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import np_project, project
from .axis import NEVER, Axis, Sliced, asof, axis

REASONS = ("outside", "boundary", "gap", "bare", "prefix", "full", "clear", "bit")
OUTSIDE, BOUNDARY, GAP, BARE, PREFIX, FULL, CLEAR, BIT = range(8)
SEGMENT = ["seg_id", "beg", "end", "n_inner", "alpha", "offset", "nxt"]


def prepare(queries: DataFrame, strict: bool = True) -> DataFrame:
    """Checks ranges: a null bound or l > r raises, or with strict off has a null answer later."""
    bad = F.col("l").isNull() | F.col("r").isNull() | (F.col("l") > F.col("r"))
    if strict:
        fault = F.raise_error(F.concat(F.lit("no range: "), F.coalesce(F.col("qid").cast("string"), F.lit("?")))).cast("bigint")
        return queries.withColumn("l", F.when(bad, fault).otherwise(F.col("l")))
    return queries.withColumn("l", F.when(~bad, F.col("l"))).withColumn("r", F.when(~bad, F.col("r")))


def locate(queries: DataFrame, segs: Axis, path: str = "auto") -> DataFrame:
    """queries with their segment and ``reason``: outside, gap, boundary (a key is in), or open.

    A range that touches a boundary holds a key; one strictly inside a segment is open, unless
    the segment holds nothing else (``bare``) or has no bits (``full``).
    """
    take = [*SEGMENT, *[c for c in ("prefix", "abeg", "aend") if c in segs.df.columns]]
    met = asof(queries, segs, F.coalesce("l", F.lit(0)), take, "s", path=path)
    s, lone = F.col("s"), F.lit(segs.low if segs.ids else NEVER)
    reason = (
        F.when(F.col("l").isNull(), F.lit(None))
        .when(s["beg"].isNull(), F.when(F.col("r") < lone, "outside").otherwise("boundary"))
        .when((F.col("l") > s["end"]) & (s["nxt"] == NEVER), "outside")
        .when((F.col("l") > s["end"]) & (F.col("r") < s["nxt"]), "gap")
        .when(~((F.col("l") > s["beg"]) & (F.col("r") < s["end"])), "boundary")
        .when(s["n_inner"] == 0, "bare")
        .when(s["prefix"] == 1 if "prefix" in take else F.lit(False), "open")
        .when(s["alpha"] == 0, "full")
        .otherwise("open")
    )
    return met.select(*queries.columns, reason.alias("reason"), *[s[c].alias(c) for c in take if c != "nxt"])


def project_ends(located: DataFrame) -> DataFrame:
    """pos_l and pos_r of open ranges, else null; lines go through anchors where boundaries have moved."""
    line = ("abeg", "aend") if "abeg" in located.columns else ("beg", "end")
    open_ = (F.col("reason") == "open") & (F.col("alpha") > 0)
    ends = [F.when(open_, project(c, *line, "alpha", "offset")).alias(f"pos_{c}") for c in ("l", "r")]
    return located.select("*", *ends)


def decided(reason) -> F.Column:
    return F.when(reason.isNull(), F.lit(None)).otherwise(reason.isin("boundary", "full", "bit", "batch"))


def answer(queries: DataFrame, segs: Axis, pos: Axis, path: str = "auto") -> DataFrame:
    """queries with maybe and reason: two look-ups, of the segment and of the least set bit not below pos_l.

    Whatever comes with the queries stays with them, so truth and answers need no join.
    """
    ends = project_ends(locate(queries, segs, path))
    met = asof(ends, pos, F.coalesce("pos_l", F.lit(NEVER)), ["pos"], "at", forward=True, path=path)
    found = F.when(F.coalesce(F.col("at.pos") <= F.col("pos_r"), F.lit(False)), "bit").otherwise("clear")
    reason = F.when(F.col("reason") == "open", found).otherwise(F.col("reason"))
    return met.withColumn("reason", reason).select(*queries.columns, decided(F.col("reason")).alias("maybe"), "reason")


def in_row(queries: DataFrame, segs: Axis, pos: Axis) -> Column:
    """The reason of each range (null for none) in one pass through the tasks, which search both tables."""
    take = ["beg", "end", "n_inner", "alpha", "offset", *[c for c in ("prefix", "abeg", "aend") if c in segs.df.columns]]
    s, p = segs.sliced(take), pos.sliced([])

    @F.pandas_udf("int")
    def ask(lo: pd.Series, hi: pd.Series) -> pd.Series:
        return pd.Series(coded_in_slices(s, p, lo.to_numpy(np.int64), hi.to_numpy(np.int64)))

    none = F.col("l").isNull()
    return F.when(~none, F.element_at(F.array(*[F.lit(r) for r in REASONS]), ask(F.coalesce("l", F.lit(0)).cast("long"), F.coalesce("r", F.lit(0)).cast("long")) + 1))


def batch_axis(batches: DataFrame, shards: int) -> Axis:
    """Batches with the first position of the next one, an axis over their first positions."""
    from .axis import following

    a = axis(batches.select("first_pos", "last_pos", "pos"), "first_pos", shards)
    rows = following(a, ["first_pos"]).withColumnRenamed("next_first_pos", "nxt")
    return Axis(rows, a.col, a.ids, a.lows, a.highs, a.counts)


def answer_batches(queries: DataFrame, segs: Axis, batches: Axis) -> DataFrame:
    """The same over batches: a range over several batches is positive at once, else one batch decides."""
    ends = project_ends(locate(queries, segs, "shuffle"))
    met = asof(ends, batches, F.coalesce("pos_l", F.lit(NEVER)), ["first_pos", "last_pos", "pos", "nxt"], "b", path="shuffle")
    b = F.col("b")
    later = F.when(b["first_pos"].isNull(), F.lit(batches.low if batches.ids else NEVER)).otherwise(b["nxt"]) <= F.col("pos_r")
    within = F.exists(b["pos"], lambda p: (p >= F.col("pos_l")) & (p <= F.col("pos_r")))
    found = F.when(F.coalesce(later, F.lit(False)), "batch").when(F.coalesce(within, F.lit(False)), "bit").otherwise("clear")
    reason = F.when(F.col("reason") == "open", found).otherwise(F.col("reason"))
    return met.withColumn("reason", reason).select(*queries.columns, decided(F.col("reason")).alias("maybe"), "reason")


def decide(segs: dict[str, np.ndarray], pos: np.ndarray | Callable[[np.ndarray], np.ndarray], lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Answers of a whole filter in memory: maybe and reason."""
    return _named(coded(segs, pos, lo, hi))


def decided_in_slices(segs: Sliced, pos: Sliced, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """:func:`decide`, slice by slice."""
    return _named(coded_in_slices(segs, pos, lo, hi))


def _named(code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return np.isin(code, [BOUNDARY, FULL, BIT]), np.array(REASONS, object)[code]


def coded_in_slices(segs: Sliced, pos: Sliced, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """:func:`coded`, slice by slice of the segments; the first segment of the next slice comes along as what lies behind."""
    code = np.zeros(len(lo), np.int8)

    def least(v: np.ndarray) -> np.ndarray:
        got, none = pos.find(v, True, ["pos"])
        return np.where(none, NEVER, got.get("pos", np.zeros(len(v), np.int64)))

    slot = np.maximum(segs.place(lo, False), 0)
    for k in np.unique(slot):
        at, mine = np.flatnonzero(slot == k), segs.open(int(k))
        if k + 1 < len(segs.firsts):
            behind = {c: (segs.firsts[k + 1] if c in ("beg", "end", "abeg", "aend") else 0) for c in mine}
            mine = {c: np.append(x, np.array([behind[c]], x.dtype)) for c, x in mine.items()}
        code[at] = coded(mine, least, lo[at], hi[at])
    return code


def coded(segs: dict[str, np.ndarray], pos: np.ndarray | Callable[[np.ndarray], np.ndarray], lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Places in REASONS by binary search: two positions a query, whatever its length.

    ``segs``: beg, end, n_inner, alpha, offset in order of beg, and abeg, aend where boundaries have moved, prefix in a hybrid.
    ``pos``: sorted positions, or a function that gives the least position not below each value, else NEVER.
    """
    if not callable(pos):
        held = np.append(pos, NEVER)
        pos = lambda v: held[np.searchsorted(held[:-1], v)]
    beg, end, n_inner, alpha, offset = (segs[c] for c in ("beg", "end", "n_inner", "alpha", "offset"))
    abeg, aend = segs.get("abeg", beg), segs.get("aend", end)
    if not len(beg):
        return np.full(len(lo), OUTSIDE, np.int8)
    i = np.searchsorted(beg, lo, "right") - 1
    j = np.maximum(i, 0)
    nxt = np.append(beg[1:], NEVER)[j]
    last = j == len(beg) - 1
    before, past = i < 0, (i >= 0) & (lo > end[j])
    inside = (i >= 0) & (lo > beg[j]) & (hi < end[j])
    mine = segs["prefix"][j] == 1 if "prefix" in segs else np.zeros(len(lo), bool)
    code = np.select(
        [before & (hi < beg[0]), before, past & last, past & (hi < nxt), ~inside, n_inner[j] == 0, mine, alpha[j] == 0],
        [np.int8(c) for c in (OUTSIDE, BOUNDARY, OUTSIDE, GAP, BOUNDARY, BARE, PREFIX, FULL)], np.int8(CLEAR))
    open_ = np.flatnonzero(code == CLEAR)
    if len(open_):
        k = j[open_]
        left, right = (np_project(u[open_], abeg[k], aend[k], alpha[k], offset[k]) for u in (lo, hi))
        first = pos(left)
        code[open_[(first < NEVER) & (first <= right)]] = BIT
    return code
