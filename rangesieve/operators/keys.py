"""Sorted, distinct, non-null keys in range shards, each with its neighbours and its rank."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.settle import keep, settle
from .axis import Axis, enough, of_settled, running


@dataclass(frozen=True)
class Keys(Axis):
    """An axis over ``k`` whose rows also hold prv and nxt (null at the edges of the shard) and rk, the rank in it."""

    @property
    def width(self) -> int:
        """Bits that tell the keys apart."""
        return max(1, self.span.bit_length())

    def select(self, *columns: str) -> DataFrame:
        return self.df.select(*columns)

    def rows(self) -> DataFrame:
        """shard, k, prv, nxt, rank: neighbours over shard edges, ranks from 0 over all keys."""
        edge = self.per_shard(e_prv=[None, *self.highs[:-1]], e_nxt=[*self.lows[1:], None], base=np.cumsum([0, *self.counts[:-1]]).tolist())
        met = self.df.join(F.broadcast(edge), "shard")  # a row for each shard
        return met.select("shard", "k", F.coalesce("prv", "e_prv").alias("prv"), F.coalesce("nxt", "e_nxt").alias("nxt"), (F.col("rk") + F.col("base")).alias("rank"))

    def histogram(self) -> DataFrame:
        """The gap histogram, settled once for a key set."""
        return keep(self.held, "__histogram", lambda: settle(gap_histogram(adjacent(self), enough(self.shards, self.n))))


def _neighbours(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """One shard in order of its keys: each with the key before, the key behind, and its rank."""

    def rows(k: np.ndarray, before: int | None, behind: int | None, at: int) -> pd.DataFrame:
        prv, nxt = np.roll(k, 1), np.roll(k, -1)
        no_prv, no_nxt = np.zeros(len(k), bool), np.zeros(len(k), bool)
        prv[0], no_prv[0] = before or 0, before is None
        nxt[-1], no_nxt[-1] = behind or 0, behind is None
        return pd.DataFrame({"k": k, "prv": pd.arrays.IntegerArray(prv, no_prv), "nxt": pd.arrays.IntegerArray(nxt, no_nxt), "rk": np.arange(at, at + len(k))})

    held, before, at = None, None, 0
    for f in frames:
        if len(f):
            k = f["k"].to_numpy(np.int64)
            if held is not None:
                yield rows(held, before, int(k[0]), at)
                before, at = int(held[-1]), at + len(held)
            held = k
    if held is not None:
        yield rows(held, before, None, at)


def extract(df: DataFrame, key: Column, shards: int | None = None) -> Keys:
    """Keys of a column: one range exchange, which serves to sort, to drop repeated keys and to shard.

    Neighbours come from one pass over each sorted shard, so that no window has to deal the keys
    again; nothing after this exchanges them. ``shards``: by default as many as the session shuffles to.
    """
    keys = df.select(key.cast("bigint").alias("k")).where("k is not null")
    shards = shards or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = (keys.repartitionByRange(shards, "k") if shards > 1 else keys.repartition(1)).distinct().sortWithinPartitions("k")
    rows = settle(ranged.mapInPandas(_neighbours, "k long, prv long, nxt long, rk long").withColumn("shard", F.spark_partition_id()))
    a = of_settled(rows, "k")
    return Keys(a.df, a.col, a.ids, a.lows, a.highs, a.counts)


def of_rows(df: DataFrame, shards: int | None = None) -> Keys:
    return extract(df, F.col("k"), shards)


def adjacent(keys: Keys) -> DataFrame:
    """shard, k, nxt, gap: each key with the next one, over shard edges; null behind the last."""
    return keys.rows().select("shard", "k", "nxt", (F.col("nxt") - F.col("k")).alias("gap"))


def top_gaps(gaps: DataFrame, most: int) -> DataFrame:
    """k, gap, rank of the ``most`` widest gaps, ties by key: a top-k, sorted only after it is small."""
    few = gaps.where("gap is not null").select("k", "gap").orderBy(F.col("gap").desc(), "k").limit(most)
    return few.withColumn("rank", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(F.col("gap").desc(), "k")))


def gap_histogram(gaps: DataFrame, parts: int = 1) -> DataFrame:
    """gap, cnt, cuts, cut_len: how many gaps are at least so wide, and their sum.

    Ties stay together, which a heap of the widest gaps would split.
    """
    cnt = gaps.where("gap is not null").groupBy("gap").agg(F.count("*").alias("cnt"))
    return running(cnt, "gap", {"cuts": F.col("cnt"), "cut_len": F.col("gap") * F.col("cnt")}, parts=parts, desc=True)
