"""Exact emptiness, for truth: by as-of, and by a theta join on small tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .axis import NEVER, Axis, asof


def nonempty(queries: DataFrame, keys: Axis, path: str = "auto") -> DataFrame:
    """queries with nonempty: is the least key not below l at most r?"""
    met = asof(queries, keys, F.coalesce("l", F.lit(NEVER)), ["k"], "at", forward=True, path=path)
    return met.select(*queries.columns, F.coalesce(F.col("at.k") <= F.col("r"), F.lit(False)).alias("nonempty"))


def theta(queries: DataFrame, keys: DataFrame) -> DataFrame:
    """qid, nonempty by comparing every pair; only for tables of a few thousand rows."""
    hit = queries.join(keys.select("k"), F.col("k").between(F.col("l"), F.col("r")), "left_semi").select("qid", F.lit(True).alias("nonempty"))
    return queries.select("qid").join(hit, "qid", "left").fillna(False, ["nonempty"])


class NoFilter:
    """No filter at all: every range may hold a key."""

    def answer(self, queries: DataFrame) -> DataFrame:
        return queries.withColumn("maybe", F.lit(True)).withColumn("reason", F.lit("none"))
