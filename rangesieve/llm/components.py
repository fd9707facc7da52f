"""Connected components over a table of links, by alternating star steps.

Each round is two aggregates and two joins; a round's links are written down with
``checkpoint`` so that a lost executor costs one round at the most. Links are never
collected. The number of rounds grows with the logarithm of the longest path.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import shared_dir


def _star(links: DataFrame, large: bool) -> DataFrame:
    """Link the neighbours of each node with the least of them.

    ``large``: of neighbours on both sides, those above the node; else of those below.
    """
    if large:
        sides = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        sides = links
    least = sides.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("at"), F.least("a", "m").alias("m"))
    met = sides.join(least, F.col("a") == F.col("at"))
    if large:
        out = met.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        # the node itself keeps its link with the least
        own = least.where("at > m").select(F.col("at").alias("a"), F.col("m").alias("b"))
        return out.unionByName(own).where("a > b").distinct()
    out = met.where("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    own = least.where("at > m").select(F.col("at").alias("a"), F.col("m").alias("b"))
    return out.unionByName(own).distinct()


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """links (a, b) of nodes that can be compared -> (node, component), the least node reachable.

    Nodes without a link to another one do not appear. Loops and repeated links count once.
    """
    shared_dir(links.sparkSession)  # checkpoint() needs a folder
    now = links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct().checkpoint()
    seen = None
    for _ in range(rounds):
        mark = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if mark == seen or mark.n == 0:
            break
        seen = mark
        now = _star(_star(now, True), False).checkpoint()
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("component"))).distinct()
