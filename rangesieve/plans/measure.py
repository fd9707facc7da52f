"""Measures of accuracy and space."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.settle import lent, settle, settle_parts
from ..operators import axis as axes
from ..operators.axis import Axis, asof, running
from ..operators.exact import nonempty

PASS_ROWS = 1 << 25  # keys and ranges that are exchanged at a time


def fpr(answers: DataFrame, **names: object) -> DataFrame:
    """n_neg, fp, fn, fpr_ppm of answers that carry their truth: false positives over truly empty queries only; false negatives must be 0."""
    out = answers.agg(
        F.count(F.when(~F.col("nonempty"), 1)).alias("n_neg"),
        F.count(F.when(~F.col("nonempty") & F.col("maybe"), 1)).alias("fp"),
        F.count(F.when(F.col("nonempty") & ~F.col("maybe"), 1)).alias("fn"),
    ).withColumn("fpr_ppm", F.call_function("div", F.col("fp") * 1_000_000, F.greatest(F.col("n_neg"), F.lit(1))))
    return out.select(*[F.lit(v).alias(k) for k, v in names.items()], "*")


def reasons(answers: DataFrame) -> DataFrame:
    """reason, n: how many ranges each exit decides; a null reason has them all."""
    return answers.rollup("reason").agg(F.count("*").alias("n"))


def resolution(segs: DataFrame) -> DataFrame:
    """seg_id, rho (keys of the domain to a bit), p (share of the length)."""
    length = (F.col("end") - F.col("beg")).cast("double")
    used = segs.where("alpha > 0")
    total = used.agg(F.sum(F.col("end") - F.col("beg")).alias("t"))
    return used.crossJoin(F.broadcast(total)).select("seg_id", (length / F.col("alpha")).alias("rho"), (length / F.col("t")).alias("p"))  # one row


def resolution_total(res: DataFrame) -> DataFrame:
    return res.agg(F.sum(F.col("p") * F.col("rho")).alias("rho"))


def correlation_distance(queries: DataFrame, keys: Axis) -> DataFrame:
    """qid, x of empty ranges between two keys: the lesser distance of an end to the next key."""
    both = asof(asof(queries, keys, "l", ["k"], "lo"), keys, "l", ["k"], "hi", forward=True)
    x = F.least(F.col("l") - F.col("lo.k"), F.col("hi.k") - F.col("r"))
    return both.where("lo.k is not null and hi.k is not null and hi.k > r and lo.k < l").select("qid", x.alias("x"))


def distance_cdf(distances: DataFrame, parts: int = 1) -> DataFrame:
    """x, cum: how many distances are at most x."""
    cnt = distances.groupBy("x").agg(F.count("*").alias("n"))
    return running(cnt, "x", {"cum": F.col("n")}, parts=parts).select("x", "cum")


def kind_share(segs: DataFrame) -> DataFrame:
    """kind, segments, keys: what each encoding holds of a hybrid."""
    return segs.groupBy(F.when(F.col("prefix") == 1, "prefix").otherwise("learned").alias("kind")).agg(F.count("*").alias("n_segments"), F.sum("n_keys").alias("n_keys"))


def improvement(metrics: DataFrame, ours: str, base: str, by: list[str]) -> DataFrame:
    """by, ours_ppm, base_ppm, gain_pct: (base - ours) / base, null where the base has none."""
    a = metrics.where(F.col("filter") == ours).select(*by, F.col("fpr_ppm").alias("ours_ppm"))
    b = metrics.where(F.col("filter") == base).select(*by, F.col("fpr_ppm").alias("base_ppm"))
    return a.join(b, by).withColumn("gain_pct", F.when(F.col("base_ppm") > 0, F.round((F.col("base_ppm") - F.col("ours_ppm")) * 100.0 / F.col("base_ppm"), 4)))


def best_case(metrics: DataFrame, by: list[str], not_: list[str]) -> DataFrame:
    """by, best, best_ppm: the least of all other filters."""
    rest = metrics.where(~F.col("filter").isin(not_))
    return rest.groupBy(*by).agg(F.min(F.struct("fpr_ppm", "filter")).alias("m")).select(*by, F.col("m.filter").alias("best"), F.col("m.fpr_ppm").alias("best_ppm"))


def summary(metrics: DataFrame, by: list[str]) -> DataFrame:
    """Sums over every subset of ``by``: rates follow from fp and n_neg."""
    return metrics.cube(*by).agg(F.sum("fp").alias("fp"), F.sum("n_neg").alias("n_neg"), F.grouping_id().alias("level"))


def seconds(job: Callable[[], DataFrame], runs: int = 3) -> float:
    """Median wall-clock seconds of writing a result nowhere."""
    took = []
    for _ in range(runs):
        began = time.perf_counter()
        job().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return sorted(took)[len(took) // 2]


def truth(queries: DataFrame, keys: Axis) -> DataFrame:
    """Queries with their truth, settled: computed once for all filters that are held against it.

    Keys beyond a broadcast meet them in passes over consecutive shards, each with the queries that
    look for their next key there, so that no more than a pass is exchanged at a time. The queries of a
    pass are written in order of ``l``, for the keys and for filters that answer "ordered" ones.
    """
    if keys.n <= axes.BROADCAST_ROWS:
        return settle(nonempty(queries, keys))

    def parts() -> Iterator[DataFrame]:
        for part, few in _passes(queries, keys):
            ranged = part.repartitionByRange(keys.shards, "l") if keys.shards > 1 else part.repartition(1)
            with lent(part.sparkSession):  # what is sent of the keys goes with the pass
                yield nonempty(ranged.sortWithinPartitions("l"), few, "ordered")

    return settle_parts(parts())


def _passes(queries: DataFrame, keys: Axis) -> Iterator[tuple[DataFrame, Axis]]:
    """Every query once, with the shards that hold the least key not below its ``l`` (the last ones if there is none)."""
    asked = {r.s: r.n for r in queries.groupBy(keys.route(F.col("l"), forward=True).alias("s")).agg(F.count("*").alias("n")).collect()}
    groups, rows = [[]], 0
    for at, (i, n) in enumerate(zip(keys.ids, keys.counts, strict=True)):
        more = n + asked.get(i, 0)
        if groups[-1] and rows + more > PASS_ROWS:
            groups.append([])
            rows = 0
        groups[-1].append(at)
        rows += more
    for k, group in enumerate(groups):
        a, z = group[0], group[-1]
        # ranges without a left end go with the first pass
        above = F.col("l") > keys.highs[a - 1] if k else F.lit(True)
        below = F.col("l").isNull() | (F.col("l") <= keys.highs[z]) if k < len(groups) - 1 else F.lit(True)
        few = Axis(keys.df.where(F.col("shard").isin([keys.ids[j] for j in group])), keys.col, *(tuple(v[a:z + 1]) for v in (keys.ids, keys.lows, keys.highs, keys.counts)))
        yield queries.where(above & below), few
