"""Inserts and deletes without a rebuild, for plain and hybrid filters.

Lines of segments keep their *anchors* (the ends they were built with) when boundaries move;
projections are kept inside the segment, so they stay monotone and no key is lost. Only
touched segments get new boundaries and bits, from their live keys. Where no segment is left, inserted
keys open a new one without bits, which answers maybe inside until the next rebuild.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import project
from ..functions.settle import settle
from .axis import NEVER, Axis, asof, axis, following
from .dsf import Filter
from .keys import Keys, of_rows

MOVED = ["seg_id", "beg", "end", "n_keys", "n_inner", "alpha", "offset", "abeg", "aend"]


def net(changes: DataFrame) -> DataFrame:
    """k, op: the last change of each key; rows without a key do nothing."""
    return changes.where("k is not null").groupBy("k").agg(F.max_by("op", "seq").alias("op"))


def anchored(segs: Axis) -> DataFrame:
    """Segments with their anchors, which are the ends until a boundary moves."""
    return segs.df if "abeg" in segs.df.columns else segs.df.withColumn("abeg", F.col("beg")).withColumn("aend", F.col("end"))


def target(inserts: DataFrame, segs: Axis) -> DataFrame:
    """k, seg_id: the segment of each new key: its own, else the closest (ties to the left); 0 if there is none."""
    take = ["seg_id", "beg", "end"]
    both = asof(asof(inserts, segs, "k", take, "a"), segs, "k", take, "b", forward=True)
    left = F.col("a.beg").isNotNull() & ((F.col("k") <= F.col("a.end")) | F.col("b.beg").isNull() | (F.col("k") - F.col("a.end") <= F.col("b.beg") - F.col("k")))
    return both.select("k", F.coalesce(F.when(left, F.col("a.seg_id")).otherwise(F.col("b.seg_id")), F.lit(0)).cast("long").alias("seg_id"))


def changed(segs: Axis, keys: Axis, positions: Axis, changes: DataFrame) -> tuple[Axis, Keys, Axis, DataFrame]:
    """Segments, live keys and positions after the changes, and the new keys with their segments."""
    last = settle(net(changes))
    live = keys.df.select("k")
    gone = live.join(last.where("op = 'delete'").select("k"), "k", "left_semi")
    new = last.where("op = 'insert'").select("k").join(live, "k", "left_anti")
    new = settle(target(new, segs))
    gone = settle(asof(gone, segs, "k", ["seg_id"], "s").select("k", F.col("s.seg_id").alias("seg_id")))
    touched = new.select("seg_id").unionByName(gone.select("seg_id")).distinct()
    old, more = anchored(segs), [c for c in ("prefix",) if c in segs.df.columns]
    # live keys of touched segments only
    spans = old.join(touched, "seg_id", "left_semi")
    inside = asof(live, segs, "k", ["seg_id"], "s").select("k", F.col("s.seg_id").alias("seg_id")).join(touched, "seg_id", "left_semi")
    kept = settle(inside.join(gone.select("k"), "k", "left_anti").unionByName(new.select("k", "seg_id")))
    now = kept.groupBy("seg_id").agg(F.min("k").alias("beg"), F.max("k").alias("end"), F.count("*").alias("n_keys"))
    lines = old.select("seg_id", "alpha", "offset", "abeg", "aend", *more)
    zero = F.lit(0).cast("long")
    moved = now.join(lines, "seg_id", "left").select("seg_id", "beg", "end", "n_keys", F.greatest(F.col("n_keys") - 2, F.lit(0)).cast("long").alias("n_inner"), F.coalesce("alpha", zero).alias("alpha"), F.coalesce("offset", zero).alias("offset"), F.coalesce("abeg", "beg").alias("abeg"), F.coalesce("aend", "end").alias("aend"), *[F.coalesce(c, F.lit(0)).alias(c) for c in more])
    same = old.join(touched, "seg_id", "left_anti").select(*MOVED, *more)
    made = axis(same.unionByName(moved), "beg", segs.shards)
    rows = following(made, ["beg"]).withColumn("nxt", F.coalesce("next_beg", F.lit(NEVER))).drop("next_beg")
    made = replace(made, df=rows, held={})
    inner = kept.join(moved.where("alpha > 0"), "seg_id").where("k > beg and k < end")
    fresh = inner.select(project("k", "abeg", "aend", "alpha", "offset").alias("pos")).groupBy("pos").agg(F.count("*").alias("cnt"))
    cleared = axis(spans.where("alpha > 0").select("offset", (F.col("offset") + F.col("alpha")).alias("stop")), "offset", 1)
    met = asof(positions.df, cleared, "pos", ["stop"], "s")
    rest = met.where("s.stop is null or pos >= s.stop").select("pos", "cnt")
    bits = axis(rest.unionByName(fresh), "pos", positions.shards)
    alive = of_rows(live.join(gone.select("k"), "k", "left_anti").unionByName(new.select("k")), keys.shards)
    return made, alive, bits, new


def apply(filter_, changes: DataFrame):
    """The filter after a change feed (seq, op in insert/delete, k). A hybrid's prefix side takes
    the inserted keys of its segments in; it keeps deleted ones, since its bits are shared."""
    segs, alive, bits, new = changed(filter_.segments, filter_.keys, filter_.positions, changes)
    if isinstance(filter_, Filter):
        return Filter(segs, bits, alive, filter_.bpk, filter_.kcost)
    prefix = filter_.prefix
    if prefix is not None:
        side = filter_.segments.df.where("prefix = 1").select("seg_id")
        prefix = prefix.insert(new.join(side, "seg_id", "left_semi").select("k"))
    return replace(filter_, segments=segs, positions=bits, keys=alive, prefix=prefix)


def insert(filter_, keys: DataFrame):
    return apply(filter_, keys.select(F.lit(0).cast("long").alias("seq"), F.lit("insert").alias("op"), "k"))


def delete(filter_, keys: DataFrame):
    return apply(filter_, keys.select(F.lit(0).cast("long").alias("seq"), F.lit("delete").alias("op"), "k"))


def drift(filter_) -> DataFrame:
    """n_keys, clamped, undivided: keys beyond their segment's anchors, and inner keys without a bit."""
    old = anchored(filter_.segments)
    lines = replace(filter_.segments, df=old, held={})
    rows = asof(filter_.keys.df.select("k"), lines, "k", ["beg", "end", "abeg", "aend", "alpha"], "s").select("k", "s.*")
    inner = (F.col("k") > F.col("beg")) & (F.col("k") < F.col("end"))
    return rows.agg(
        F.count("*").alias("n_keys"),
        F.count(F.when(inner & ((F.col("k") < F.col("abeg")) | (F.col("k") > F.col("aend"))), 1)).alias("clamped"),
        F.count(F.when(inner & (F.col("alpha") == 0), 1)).alias("undivided"),
    )


def needs_rebuild(filter_, most: float = 0.1) -> DataFrame:
    """One row, rebuild: whether more than ``most`` of the keys lost their place."""
    return drift(filter_).select(((F.col("clamped") + F.col("undivided")) > F.col("n_keys") * most).alias("rebuild"))
