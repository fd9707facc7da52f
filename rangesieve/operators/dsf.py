"""The disjoint-segment filter, and what a filter is: a few tables with their parameters."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.settle import keep
from ..schema import HEAD, KCOST
from . import bitmap, probe, segments
from .axis import Axis, of_settled
from .keys import Keys


@dataclass(frozen=True)
class Filter:
    """A built filter: segments (an axis over beg), positions (an axis over pos), and the live keys it was made of."""

    segments: Axis
    positions: Axis
    keys: Axis
    bpk: int
    kcost: int
    held: dict = field(default_factory=dict, compare=False, repr=False)

    def answer(self, queries: DataFrame, path: str = "auto", strict: bool = True) -> DataFrame:
        """queries (qid, l, r and whatever comes along) with maybe and reason.

        ``path``: "broadcast", "shuffle", "auto" (by the size of each table), "ordered" (for queries in order of l), or "batches" over the compressed form.
        """
        q = probe.prepare(queries, strict)
        if path == "batches":
            batches = keep(self.held, "batches", lambda: probe.batch_axis(bitmap.decode_batches(bitmap.encode_batches(bitmap.batch(self.positions))), self.positions.shards))
            return probe.answer_batches(q, self.segments, batches)
        if path == "ordered" and self.segments.sendable(path) and self.positions.sendable(path):
            rows = q.withColumn("__reason", probe.in_row(q, self.segments, self.positions))
            return rows.select(*queries.columns, probe.decided(F.col("__reason")).alias("maybe"), F.col("__reason").alias("reason"))
        return probe.answer(q, self.segments, self.positions, path)

    def answer_points(self, points: DataFrame, path: str = "auto") -> DataFrame:
        """points: qid, k; a point is a range of one key."""
        return self.answer(points.select("qid", F.col("k").alias("l"), F.col("k").alias("r")), path)

    def space(self) -> DataFrame:
        """n_keys, seg_bits, bitmap_bits, head_bits, bpk: what the filter takes."""
        segs = self.segments.df.agg(F.coalesce(F.sum("n_keys"), F.lit(0)).alias("n_keys"), (F.count("*") * self.kcost).alias("seg_bits"))
        return with_bitmap(segs, self.positions)

    def save(self, path: str) -> Filter:
        """Write the tables as Parquet, a folder for each shard, and return the filter over them."""
        for name in ("segments", "positions", "keys"):
            getattr(self, name).df.write.mode("overwrite").partitionBy("shard").parquet(f"{path}/{name}")
        return load(self.segments.df.sparkSession, path, self.bpk, self.kcost)


def load(spark, path: str, bpk: int, kcost: int = KCOST) -> Filter:
    """A saved filter."""
    at = lambda name, col: of_settled(spark.read.parquet(f"{path}/{name}"), col)
    return Filter(at("segments", "beg"), at("positions", "pos"), at("keys", "k"), bpk, kcost)


def with_bitmap(segs: DataFrame, positions: Axis) -> DataFrame:
    """One row of n_keys and seg_bits with the bits of the compressed bitmap and of its batches' heads."""
    batches = bitmap.batch_bits(bitmap.batch(positions)).agg(F.coalesce(F.sum("bits"), F.lit(0)).alias("bitmap_bits"), (F.count("*") * HEAD).alias("head_bits"))
    rows = segs.crossJoin(F.broadcast(batches))  # one row each
    return rows.withColumn("bpk", (F.col("seg_bits") + F.col("bitmap_bits") + F.col("head_bits")) / F.greatest(F.col("n_keys"), F.lit(1)))


def build(keys: Keys, bpk: int, assign: str = "by_length", tau: str | float = "ef", threshold: int | None = None, cuts: int | None = None, kcost: int = KCOST, mass: DataFrame | None = None, queries: DataFrame | None = None) -> Filter:
    """Cut the widest gaps, share the bits, set those of inner keys.

    ``threshold`` or ``cuts`` replace the search; ``queries`` (a sample) with ``assign`` =
    "by_workload" uses its mass in the segments.
    """
    if threshold is not None:
        choice = segments.Choice(threshold, cuts or 0)
    else:
        choice = segments.fixed_cuts(keys, cuts) if cuts is not None else segments.choose(segments.candidates(keys, bpk, kcost, tau))
    segs = segments.build(keys, choice)
    t = segments.totals(segs.df)
    u = segments.total_universe(keys, t, bpk, kcost, tau)
    if assign == "by_workload":
        made = segments.by_workload(segs, u, mass if mass is not None else segments.mass(queries, segs))
    else:
        made = segments.ASSIGN[assign](segs, u, t)
    return Filter(made, bitmap.positions(keys, made), replace(keys), bpk, kcost)
