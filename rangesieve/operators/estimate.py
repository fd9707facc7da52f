"""Estimates of the false-positive rate without a query sample (and with one)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.columns import lcp
from ..functions.settle import keep
from .axis import Axis, asof, axis, enough, running
from .keys import Keys, adjacent


def distance_cdf(keys: Keys) -> Axis:
    """gap, cum: how many gaps are at most so wide, an axis over gap. A distance x stands for gaps up to 4x."""

    def make() -> Axis:
        parts = enough(keys.shards, keys.n)
        rows = running(keys.histogram().select("gap", "cnt"), "gap", {"cum": F.col("cnt")}, parts=parts)
        return axis(rows.select("gap", "cum"), "gap", parts)

    return keep(keys.held, "__cdf", make)


def at_distance(rows: DataFrame, keys: Keys, x: Column, name: str) -> DataFrame:
    """rows with ``name``, the share of gaps at most 4 times x."""
    met = asof(rows, distance_cdf(keys), F.least(F.floor(x * 4), F.lit(float(1 << 62))).cast("long"), ["cum"], "__c")
    return met.withColumn(name, F.coalesce(F.col("__c.cum") / F.lit(max(1, keys.n - 1)), F.lit(0.0))).drop("__c")


def gap_powers(keys: Keys) -> dict[int, float]:
    """Share of gaps at most 4 x 2^j, for every j: 64 rows at the most reach the driver."""
    # gap <= 2^i iff gap - 1 has at most i bits
    bits = F.when(F.col("gap") <= 1, 0).otherwise(F.length(F.bin(F.col("gap") - 1)))
    rows = keys.histogram().groupBy(bits.alias("i")).agg(F.sum("cnt").alias("n")).collect()
    total = sum(r.n for r in rows)
    return {j: sum(r.n for r in rows if r.i <= j + 2) / total if total else 0.0 for j in range(64)}


def sample_powers(sample: DataFrame, keys: Keys) -> tuple[dict[int, float], float]:
    """Share of a sample's empty ranges with distance at most 2^j, and their mean length; taken once for a sample of a key set."""
    return keep(keys.held, ("__sampled", sample), lambda: _sample_powers(sample, keys))


def _sample_powers(sample: DataFrame, keys: Keys) -> tuple[dict[int, float], float]:
    from ..plans.measure import correlation_distance

    far = correlation_distance(sample, keys)
    bits = F.when(F.col("x") <= 1, 0).otherwise(F.length(F.bin(F.col("x") - 1)))
    rows = far.groupBy(bits.alias("i")).agg(F.count("*").alias("n")).collect()
    total = sum(r.n for r in rows)
    mean = sample.agg(F.avg(F.col("r") - F.col("l") + 1)).first()[0] or 1.0
    return {j: sum(r.n for r in rows if r.i <= j) / total if total else 1.0 for j in range(64)}, float(mean)


def prefix_counts(keys: Keys) -> DataFrame:
    """t, n: distinct prefixes of each length, from how many bits neighbours share."""
    w, low = keys.width, keys.low
    shared = adjacent(keys).where("nxt is not null").select(lcp(F.col("k") - low, F.col("nxt") - low, w).alias("lcp")).groupBy("lcp").agg(F.count("*").alias("n"))
    lengths = keys.df.sparkSession.range(w + 1).select(F.col("id").cast("int").alias("t"))
    # 65 rows at the most on either side
    return lengths.join(F.broadcast(shared), F.col("lcp") < F.col("t"), "left").groupBy("t").agg((1 + F.coalesce(F.sum("n"), F.lit(0))).alias("n"))


def counts_of(keys: Keys) -> dict[int, int]:
    if "__counts" not in keys.held:
        keys.held["__counts"] = {r.t: r.n for r in prefix_counts(keys).collect()}
    return keys.held["__counts"]


def trie_bits(n: int, t: int) -> int:
    """Bits of a succinct trie with n leaves at depth t: at most two a node."""
    return 2 * n * max(1, t - max(0, (n - 1).bit_length() - 1)) if t else 0


def prefix_rate(t: int, d: int, counts: dict[int, int], powers: dict[int, float], bits: int, width: int, mean: float) -> float:
    """Expected rate of a t-bit trie before a Bloom filter over d-bit prefixes.

    A range closer to a key than a d-bit prefix is wide cannot be told from it; one farther
    than a t-bit prefix is wide is always told; between, each prefix looked up may be set by chance.
    """
    left = bits - trie_bits(counts[t], t)
    if left < 0 or d > t and left == 0:
        return 1.0
    near, far = powers[width - d], powers[width - t] if t else 1.0
    if d == t:
        return far
    f = 0.6185 ** (left / max(1, counts[d]))
    probes = 1 + mean / 2 ** (width - d)
    return near + max(0.0, far - near) * (1 - (1 - f) ** probes)


def prefix_choice(keys: Keys, bits: int, longest: int = 32, sample: DataFrame | None = None) -> tuple[int, int, float]:
    """(t, d, estimated rate) within ``bits``: the best of all pairs of lengths; ties to shorter ones.

    Without a sample, lengths of ranges are taken as even up to ``longest``.
    """
    w, counts = keys.width, counts_of(keys)
    if sample is None:
        if "__powers" not in keys.held:
            keys.held["__powers"] = gap_powers(keys)
        powers, mean = keys.held["__powers"], (longest + 1) / 2
    else:
        powers, mean = sample_powers(sample, keys)
    rate, t, d = min((prefix_rate(t, d, counts, powers, bits, w, mean), t, d) for t in range(w + 1) for d in range(max(t, 1), w + 1))
    return t, d, rate
