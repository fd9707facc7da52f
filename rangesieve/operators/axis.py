"""Tables in range shards of one column, and what runs along that column: as-of joins and running sums.

An axis is a settled table with a column ``shard``: the partitions of one range exchange,
written down, so that shard ids are the same whenever the table is read. The driver keeps the
first and last value and the number of rows of each shard, which is all that is needed to send
any value to its shard, to carry sums and neighbours over shard edges, and to know whether the
table is small enough for a broadcast. Filters built on axes are the same for any number of shards.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType
from pyspark.sql.window import Window

from ..functions.settle import keep, send, settle

BROADCAST_ROWS = 1_000_000  # rows of an axis that the driver and a task hold at once: 8 bytes a column each
ROWS_A_SHARD = 500_000  # fewer rows than this are not cut into further shards
SLICES = 32  # of an axis, BROADCAST_ROWS rows each, that tasks may receive, one at a time, where rows come in order
IN_ROW = ("auto", "ordered")  # paths on which an answer stays in the row of its query if tasks can hold what it takes
NEVER = (1 << 63) - 1  # stands for "no next value"


@dataclass(frozen=True)
class Axis:
    df: DataFrame
    col: str
    ids: tuple[int, ...]  # of shards with rows, in order of their ranges
    lows: tuple[int, ...]
    highs: tuple[int, ...]
    counts: tuple[int, ...]
    held: dict = field(default_factory=dict, compare=False, repr=False)

    @property
    def n(self) -> int:
        return sum(self.counts)

    @property
    def low(self) -> int:
        return self.lows[0] if self.lows else 0

    @property
    def high(self) -> int:
        return self.highs[-1] if self.highs else 0

    @property
    def span(self) -> int:
        return self.high - self.low

    @property
    def shards(self) -> int:
        return max(1, len(self.ids))

    def route(self, x: Column, forward: bool = False) -> Column:
        """The shard with the greatest value not above x (forward: the least not below it); some shard if there is none."""
        if len(self.ids) <= 1:
            return F.lit(self.ids[0] if self.ids else 0)
        edges, ids = np.array(self.highs if forward else self.lows, np.int64), np.array(self.ids, np.int32)
        if len(ids) <= 64:
            before = sum((F.when(x > F.lit(int(e)) if forward else x >= F.lit(int(e)), 1).otherwise(0) for e in edges[(0 if forward else 1):][: len(ids) - 1]), F.lit(0))
            return F.element_at(F.array(*[F.lit(int(i)) for i in ids]), before + 1)
        sent = send(self.df.sparkSession, (edges, ids))

        @F.pandas_udf("int")
        def find(values: pd.Series) -> pd.Series:
            edges_, ids_ = sent.value
            v = values.to_numpy(np.int64)
            at = np.searchsorted(edges_, v, "left") if forward else np.searchsorted(edges_, v, "right") - 1
            return pd.Series(ids_[np.clip(at, 0, len(ids_) - 1)])

        return find(x)

    def per_shard(self, **values: list) -> DataFrame:
        """A row for each shard: shard and the given lists of longs, for a broadcast join."""
        names = list(values)
        rows = [(int(i), *(None if values[c][k] is None else int(values[c][k]) for c in names)) for k, i in enumerate(self.ids)]
        return self.df.sparkSession.createDataFrame(rows, ", ".join(["shard int", *(f"{c} long" for c in names)]))

    def slices(self, take: list[str]) -> Iterator[dict[str, np.ndarray]]:
        """Columns in order of the axis, BROADCAST_ROWS rows at a time at the most: consecutive shards, or parts of a larger one."""
        names, within = sorted({self.col, *take}), []
        if self.n <= BROADCAST_ROWS:
            yield self._ordered(self.df, names)
            return
        for k, (i, n) in enumerate(zip(self.ids, self.counts, strict=True)):
            if within and (n > BROADCAST_ROWS or sum(self.counts[j] for j in within) + n > BROADCAST_ROWS):
                yield self._ordered(self.df.where(F.col("shard").isin([self.ids[j] for j in within])), names)
                within = []
            if n > BROADCAST_ROWS:
                for low, high in self._parts(i, self.lows[k], self.highs[k], n):
                    yield self._ordered(self.df.where((F.col("shard") == i) & F.col(self.col).between(low, high)), names)
            else:
                within.append(k)
        if within:
            yield self._ordered(self.df.where(F.col("shard").isin([self.ids[j] for j in within])), names)

    def _ordered(self, rows: DataFrame, names: list[str]) -> dict[str, np.ndarray]:
        got = rows.select(*names).toArrow()
        by = np.argsort(got[self.col].to_numpy(), kind="stable")
        return {c: got[c].to_numpy()[by] for c in names}

    def _parts(self, i: int, low: int, high: int, n: int) -> list[tuple[int, int]]:
        """Bounds of a shard's values, halved until few enough rows lie between them."""
        if n <= BROADCAST_ROWS or low == high:
            return [(low, high)] if n else []
        mid = low + (high - low) // 2
        less = self.df.where((F.col("shard") == i) & F.col(self.col).between(low, mid)).count()
        return self._parts(i, low, mid, less) + self._parts(i, mid + 1, high, n - less)

    def sendable(self, path: str) -> bool:
        """Whether tasks may search the columns on a path: BROADCAST_ROWS rows, or SLICES times as many where rows come in order."""
        return path == "broadcast" or path in IN_ROW and self.n <= BROADCAST_ROWS * (SLICES if path == "ordered" else 1)

    def sliced(self, take: list[str]) -> Sliced:
        """The columns for tasks, which open one slice at a time: sent once, and no array of them stays on the driver."""
        return keep(self.held, ("__sent", BROADCAST_ROWS, *sorted({self.col, *take})), lambda: self._send(take))

    def _send(self, take: list[str]) -> Sliced:
        sent, ends = [], []
        for got in self.slices(take):
            if len(got[self.col]):
                ends.append((int(got[self.col][0]), int(got[self.col][-1])))
            sent.append(send(self.df.sparkSession, got))
        return Sliced(self.col, sent, np.array([e[0] for e in ends], np.int64), np.array([e[1] for e in ends], np.int64))


@dataclass(frozen=True)
class Sliced:
    """Sorted arrays of an axis as broadcasts, with the first and the last value of each."""

    col: str
    sent: list
    firsts: np.ndarray
    lasts: np.ndarray

    def open(self, k: int) -> dict[str, np.ndarray]:
        return opened(self.sent, k)

    def place(self, v: np.ndarray, forward: bool) -> np.ndarray:
        """The slice with the greatest value not above v (forward: the least not below); -1 if there is none."""
        if not forward:
            return np.searchsorted(self.firsts, v, "right") - 1
        at = np.searchsorted(self.lasts, v, "left")
        return np.where(at < len(self.lasts), at, -1)

    def find(self, v: np.ndarray, forward: bool, take: list[str]) -> tuple[dict[str, np.ndarray], np.ndarray]:
        """Columns of the rows found, and where there are none."""
        slot, out = self.place(v, forward), {}
        for k in np.unique(slot[slot >= 0]):
            got, rows = self.open(int(k)), np.flatnonzero(slot == k)
            at = np.searchsorted(got[self.col], v[rows], "left") if forward else np.searchsorted(got[self.col], v[rows], "right") - 1
            for c in take:
                if c not in out:
                    out[c] = np.zeros(len(v), got[c].dtype) if got[c].dtype.kind in "iufb" else np.full(len(v), None, object)
                out[c][rows] = got[c][at]
        return out, slot < 0


def opened(sent: list, k: int):
    """The value of one of several broadcasts; a task that reads many keeps none but the last in memory."""
    for j, other in enumerate(sent):
        if j != k:
            other.__dict__.pop("_value", None)  # read again from the worker's file when asked for
    return sent[k].value


def enough(shards: int, rows: int) -> int:
    """So many shards that each has ROWS_A_SHARD rows, at most ``shards``."""
    return max(1, min(shards, -(-rows // ROWS_A_SHARD)))


def axis(df: DataFrame, column: str, shards: int, distinct: bool = False) -> Axis:
    """``df`` in range shards of a bigint column: one range exchange, written once.

    ``distinct`` drops repeated rows, for which the range exchange on the one column serves too.
    """
    ranged = df.repartitionByRange(shards, column) if shards > 1 else df.repartition(1)
    ranged = ranged.distinct() if distinct else ranged
    return of_settled(settle(ranged.withColumn("shard", F.spark_partition_id()).sortWithinPartitions(column)), column)


def of_settled(rows: DataFrame, column: str) -> Axis:
    """An axis over a table that is written down with its shards."""
    stats = sorted((r.a, r.z, r.shard, r.n) for r in rows.groupBy("shard").agg(F.min(column).alias("a"), F.max(column).alias("z"), F.count("*").alias("n")).collect())
    return Axis(rows, column, tuple(s[2] for s in stats), tuple(s[0] for s in stats), tuple(s[1] for s in stats), tuple(s[3] for s in stats))


def small(rows: list[tuple], schema: str, like: DataFrame) -> DataFrame:
    return like.sparkSession.createDataFrame(rows, schema)


def following(a: Axis, columns: list[str]) -> DataFrame:
    """Rows of the axis with ``next_<c>`` of the next row, over shard edges; null after the last."""
    order = Window.partitionBy("shard").orderBy(a.col)
    rows = a.df.select("*", *[F.lead(c).over(order).alias(f"next_{c}") for c in columns])
    if len(a.ids) <= 1:
        return rows
    first = {r.shard: r for r in a.df.groupBy("shard").agg(*[F.min_by(c, a.col).alias(c) for c in columns]).collect()}
    edge = a.per_shard(**{f"edge_{c}": [first[i][c] for i in a.ids[1:]] + [None] for c in columns})
    met = rows.join(F.broadcast(edge), "shard")  # a row for each shard
    return met.select(*a.df.columns, *[F.coalesce(f"next_{c}", f"edge_{c}").alias(f"next_{c}") for c in columns])


def running(df: DataFrame, order: str, sums: dict[str, Column], by: tuple[str, ...] = (), parts: int = 1, desc: bool = False) -> DataFrame:
    """``df`` with running sums along ``order`` (rows of equal order together), for each group of ``by``.

    Beyond one part: sums within the parts of a range exchange that is written down, and the totals
    of earlier parts (a row for each part and group) added to them. No task sees more than a part.
    """
    along = F.col(order).desc() if desc else F.col(order)
    if parts == 1:
        w = Window.partitionBy(*(by or [F.lit(0)])).orderBy(along)
        return df.select("*", *[F.sum(v).over(w).alias(k) for k, v in sums.items()])
    ranged = settle(df.repartitionByRange(parts, *by, along).withColumn("__part", F.spark_partition_id()))
    totals = ranged.groupBy("__part", *by).agg(*[F.sum(v).alias(k) for k, v in sums.items()])
    earlier = Window.partitionBy(*(by or [F.lit(0)])).orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    base = totals.select("__part", *by, *[F.coalesce(F.sum(k).over(earlier), F.lit(0)).alias(f"__{k}") for k in sums])
    w = Window.partitionBy("__part", *by).orderBy(along)
    met = ranged.join(F.broadcast(base), ["__part", *by])
    return met.select(*df.columns, *[(F.sum(v).over(w) + F.col(f"__{k}")).alias(k) for k, v in sums.items()])


def asof(left: DataFrame, right: Axis, on: str | Column, take: list[str], name: str, forward: bool = False, path: str = "auto", salts: int = 1) -> DataFrame:
    """``left`` with struct ``name`` of ``take``: the row of ``right`` with the greatest value not above
    ``on`` (forward: the least not below); null if there is none.

    ``path``: "broadcast" sends the columns of an axis to tasks, which search them, BROADCAST_ROWS rows at a time;
    "shuffle" sends left's rows to right's shards, where one sorted pass over both meets them;
    "auto" chooses by the number of rows (at most BROADCAST_ROWS: broadcast); "ordered" is for rows of left that come in order
    of ``on``, at least in long runs: each slice is opened a few times, so that up to SLICES of them are sent. ``salts`` spreads rows of left that crowd into one shard: right's shards are repeated so often.
    """
    on = F.col(on) if isinstance(on, str) else on
    if right.sendable(path):
        return left.withColumn(name, _searched(right, take, forward)(on.cast("long")))
    kind = _fields(right, take)
    salt = F.lit(0) if salts == 1 else F.pmod(F.xxhash64(on), F.lit(salts)).cast("int")
    a = left.select(right.route(on, forward).cast("int").alias("__shard"), salt.alias("__salt"), on.cast("long").alias("__key"), F.lit(1).alias("__side"), F.struct(*[F.col(c) for c in left.columns]).alias("__left"), F.lit(None).cast(kind).alias("__right"))
    salted = F.lit(0) if salts == 1 else F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))
    b = right.df.select(F.col("shard").alias("__shard"), salted.alias("__salt"), F.col(right.col).alias("__key"), F.lit(0).alias("__side"), F.lit(None).cast(StructType(left.schema.fields)).alias("__left"), F.struct(*take).alias("__right"))
    both = a.unionByName(b).repartition("__shard", "__salt")
    order = [F.col("__key").desc() if forward else F.col("__key"), F.col("__side")]
    past = Window.partitionBy("__shard", "__salt").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    met = both.withColumn(name, F.last("__right", ignorenulls=True).over(past)).where("__side = 1")
    return met.select("__left.*", name)


def _fields(right: Axis, take: list[str]) -> StructType:
    """Types of the columns taken; each may be null, where nothing is found."""
    return StructType([StructField(c, right.df.schema[c].dataType, True) for c in take])


def _searched(right: Axis, take: list[str], forward: bool):
    sent = right.sliced(take)

    @F.pandas_udf(_fields(right, take))
    def find(values: pd.Series) -> pd.DataFrame:
        got, none = sent.find(values.to_numpy(np.int64), forward, take)
        if not got:
            return pd.DataFrame({c: pd.array([None] * len(values), "Int64") for c in take})
        return pd.DataFrame({c: pd.arrays.IntegerArray(x.astype(np.int64), none) if x.dtype.kind == "i" else pd.Series(x).mask(none) for c, x in got.items()})

    return find
