"""Workloads: ranges drawn from the keys themselves by integer arithmetic, so that any engine repeats them.

Each key gives one query whose qid is the key, so a workload is a projection of the keys. Queries
have no shard: filters send each to where it belongs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import draw, mix
from ..operators.axis import Axis
from ..operators.keys import Keys, extract

# Longest range of each class; a short one follows the paper's 2..32.
LENGTHS = {"point": 0, "tiny": 16, "short": 32, "long": 1_024, "very_long": 16_384}


def _length(longest: int, salt: int):
    return F.lit(0).cast("long") if longest == 0 else 1 + F.pmod(mix("k", salt), F.lit(longest).cast("long"))


def uniform(keys: Axis, longest: int, seed: int = 1) -> DataFrame:
    """Left ends evenly over the domain."""
    room = max(1, keys.span - longest)
    low = F.lit(keys.low).cast("long") + F.pmod(draw("k", seed), F.lit(room).cast("long"))
    return keys.df.select(F.col("k").alias("qid"), low.alias("l"), (low + _length(longest, 40 + seed)).alias("r"))


def correlated(keys: Axis, distance: int, longest: int, seed: int = 2, every: int = 1) -> DataFrame:
    """Left ends at most ``distance`` behind a key."""
    low = F.col("k") + 1 + F.pmod(mix("k", 20 + seed), F.lit(distance).cast("long"))
    rows = keys.df if every == 1 else keys.df.where(F.pmod(mix("k", 30), F.lit(every).cast("long")) == 0)
    return rows.select(F.col("k").alias("qid"), low.alias("l"), (low + _length(longest, 40 + seed)).alias("r"))


def real(keys: Keys, longest: int, every: int = 11) -> tuple[Keys, DataFrame]:
    """(keys, queries): one key in ``every`` becomes a left end and is no key any more."""
    chosen = F.pmod(mix("k", 31), F.lit(every).cast("long")) == 0
    queries = keys.df.where(chosen).select(F.col("k").alias("qid"), F.col("k").alias("l"), (F.col("k") + _length(longest, 43)).alias("r"))
    return extract(keys.df.where(~chosen), F.col("k"), keys.shards), queries


def points(queries: DataFrame) -> DataFrame:
    return queries.withColumn("r", F.col("l"))


def mixed(a: DataFrame, b: DataFrame) -> DataFrame:
    """Both workloads, qid renumbered so that they stay apart."""
    return a.withColumn("qid", F.col("qid") * 2).unionByName(b.withColumn("qid", F.col("qid") * 2 + 1))


def hits(keys: Axis) -> DataFrame:
    """Ranges that hold a key: each key alone, and each with a little to both sides."""
    one = keys.df.select((F.col("k") * 2).alias("qid"), F.col("k").alias("l"), F.col("k").alias("r"))
    return one.unionByName(keys.df.select((F.col("k") * 2 + 1).alias("qid"), (F.col("k") - 1).alias("l"), (F.col("k") + 1).alias("r")))


def empty_only(queries: DataFrame) -> DataFrame:
    """Queries with their truth: the empty ones."""
    return queries.where(~F.col("nonempty"))


def sample(queries: DataFrame, every: int = 50) -> DataFrame:
    """Two queries in a hundred, the same ones each time."""
    return queries.where(F.pmod(mix("qid", 33), F.lit(every).cast("long")) == 0)


def changes(events: DataFrame) -> DataFrame:
    """seq, op, k from the events table: one row in five deletes the key of the event half as old, the others insert their own."""
    k = F.unix_micros(F.col("ts").cast("timestamp"))
    ins = events.where("event_id % 5 <> 0").select(F.col("event_id").alias("seq"), F.lit("insert").alias("op"), k.alias("k"))
    old = events.select((F.col("event_id") * 2).alias("seq"), k.alias("k"))
    dels = events.where("event_id % 5 = 0").select(F.col("event_id").alias("seq")).join(old, "seq").select("seq", F.lit("delete").alias("op"), "k")
    return ins.unionByName(dels)
