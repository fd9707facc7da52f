"""A store of sorted runs in levels, a filter for each level, and seeks that skip runs.

The runs of a level are range shards of its keys, so they do not overlap and a range meets one run,
seldom two, in each level: work grows with ranges times levels, not times runs. A seek first meets the zone
map of a level, then its filter; only runs that a surviving range falls into are read.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import mix
from ..functions.settle import folder, settle
from ..operators import exact
from ..operators.keys import Keys, of_rows

PAYLOAD = 512


def payload(k: str = "k"):
    """A value for a key: half digest, half zeros."""
    half = PAYLOAD // 64
    return F.concat(F.repeat(F.md5(F.col(k).cast("string").cast("binary")), half), F.repeat(F.lit("0"), PAYLOAD // 2)).cast("binary")


def level_of(k: str = "k"):
    """Levels as flushes and compactions leave them: each ten times the one before."""
    at = F.pmod(mix(k, 60), F.lit(111).cast("long"))
    return F.when(at < 1, 0).when(at < 11, 1).otherwise(2)


@dataclass(frozen=True)
class Level:
    """keys: an axis whose shards are the runs; path: their rows, a folder for each run."""

    keys: Keys
    path: str
    filter: object | None = None

    def rows(self) -> DataFrame:
        return self.keys.df.sparkSession.read.schema("k long, payload binary, shard int").parquet(self.path)


def flush(rows: DataFrame, n_runs: int, path: str) -> Level:
    """Sorted, disjoint runs of rows (k): keys with neighbours, and rows with payloads, a folder for each run."""
    keys = of_rows(rows, n_runs)
    keys.df.select("k", payload().alias("payload"), "shard").write.mode("overwrite").partitionBy("shard").parquet(path)
    return Level(keys, path)


@dataclass(frozen=True)
class Store:
    levels: dict[int, Level]
    root: str
    make: Callable | None = None
    bpk: int = 12
    held: dict = field(default_factory=dict, compare=False, repr=False)

    @staticmethod
    def of(keys: Keys, runs: tuple[int, ...] = (1, 4, 16), name: str = "store") -> Store:
        import uuid

        root = f"{folder(keys.df.sparkSession)}/{name}-{uuid.uuid4().hex}"
        return Store({i: flush(keys.df.where(level_of() == i).select("k"), n, f"{root}/level{i}") for i, n in enumerate(runs)}, root)

    def filtered(self, make: Callable, bpk: int) -> Store:
        """With a filter for each level, built from its keys as they are written."""
        levels = {i: replace(v, filter=make(v.keys, bpk, None) if v.keys.n else None) for i, v in self.levels.items()}
        return replace(self, levels=levels, make=make, bpk=bpk)

    def compact(self, i: int) -> Store:
        """Level ``i`` merged into the next one: repeated keys stay once, the filter of the next one is built anew."""
        import uuid

        low, high = self.levels[i], self.levels[i + 1]
        merged = flush(low.keys.df.select("k").unionByName(high.keys.df.select("k")), max(1, high.keys.shards), f"{self.root}/level{i + 1}-{uuid.uuid4().hex}")
        empty = flush(low.keys.df.select("k").limit(0), 1, f"{self.root}/level{i}-{uuid.uuid4().hex}")
        out = replace(self, levels={**self.levels, i: empty, i + 1: merged})
        return out.filtered(self.make, self.bpk) if self.make else out


def _passing(level: Level, queries: DataFrame) -> DataFrame:
    """Ranges that meet the level by its zone map, with ``maybe`` by its filter."""
    met = queries.where((F.col("r") >= level.keys.low) & (F.col("l") <= level.keys.high)) if level.keys.n else queries.limit(0)
    return level.filter.answer(met) if level.filter is not None else met.withColumn("maybe", F.lit(True))


def reads(store: Store, queries: DataFrame) -> DataFrame:
    """level, asked, read, useful: how many ranges reach a level, pass its filter, and find a key."""
    out = []
    for i, level in store.levels.items():
        got = _passing(level, exact.nonempty(queries.select("qid", "l", "r"), level.keys))
        out.append(got.agg(F.count("*").alias("asked"), F.count(F.when(F.col("maybe"), 1)).alias("read"), F.count(F.when(F.col("nonempty"), 1)).alias("useful")).select(F.lit(i).alias("level"), "*"))
    return reduce(DataFrame.unionByName, out)


def seek(store: Store, queries: DataFrame) -> DataFrame:
    """qid, level, k, payload of the rows in each range, reading only runs that may hold some.

    The numbers of the runs that are left reach the driver, for partition pruning. Ranges and
    rows meet by slices of the domain, so that a pair of run and slice is an equality.
    """
    out = []
    for i, level in store.levels.items():
        keys = level.keys
        left = _passing(level, queries.select("qid", "l", "r")).where("maybe").select("qid", "l", "r")
        left = settle(left) if level.filter is not None else left  # else every use below would ask the filter again
        both = left.withColumn("run", F.array_distinct(F.array(keys.route(F.col("l")), keys.route(F.col("r")))))
        touched = [r.run for r in both.select(F.explode("run").alias("run")).distinct().collect()] if len(keys.ids) > 2 else list(keys.ids)
        lows = [k for k, s in enumerate(keys.ids) if s in touched]
        runs = keys.ids[min(lows): max(lows) + 1] if lows and _long(left, keys) else touched
        rows = level.rows().where(F.col("shard").isin(*[int(x) for x in runs])) if len(runs) else level.rows().limit(0)
        width = max(1, keys.span // 100_000)
        at = lambda c, keys=keys, width=width: F.call_function("div", F.col(c) - keys.low, F.lit(width).cast("long"))
        low, high = F.greatest(at("l"), F.lit(0)), F.least(at("r"), F.lit(keys.span // width))
        sliced = left.where(low <= high).select("qid", "l", "r", F.explode(F.sequence(low, high)).alias("slice"))
        met = rows.withColumn("slice", at("k")).join(sliced, "slice").where(F.col("k").between(F.col("l"), F.col("r")))
        out.append(met.select("qid", F.lit(i).alias("level"), "k", "payload"))
    return reduce(DataFrame.unionByName, out)


def _long(left: DataFrame, keys: Keys) -> bool:
    """Whether some range may span over a run that holds neither of its ends."""
    if len(keys.ids) < 3:
        return False
    least = min(h - low for low, h in zip(keys.lows, keys.highs, strict=True))
    return (left.agg(F.max(F.col("r") - F.col("l"))).first()[0] or 0) > least
