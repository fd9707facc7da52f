"""The bitmap as rows: set positions, batches of them, and their compressed form."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import div, ef_bits, project
from ..schema import BETA
from .axis import Axis, asof, axis, enough

LINE = ["beg", "end", "alpha", "offset"]


def positions(keys: Axis, segs: Axis, path: str = "auto") -> Axis:
    """pos, cnt: the bits of inner keys; boundaries are recorded, not mapped. An axis over pos."""
    line = [*LINE, *[c for c in ("abeg", "aend") if c in segs.df.columns]]
    met = asof(keys.df.select("k"), segs, "k", line, "s", path=path).select("k", "s.*")
    inner = met.where((F.col("alpha") > 0) & (F.col("k") > F.col("beg")) & (F.col("k") < F.col("end")))
    ends = ("abeg", "aend") if "abeg" in line else ("beg", "end")
    return axis(inner.select(project("k", *ends, "alpha", "offset").alias("pos")).groupBy("pos").agg(F.count("*").alias("cnt")), "pos", enough(keys.shards, keys.n))


def batch(pos: Axis, beta: int = BETA) -> DataFrame:
    """shard, batch_id, first_pos, last_pos, n, pos: runs of ``beta`` set positions, counted over all shards."""
    order = Window.partitionBy("shard").orderBy("pos")
    edge = pos.per_shard(base=np.cumsum([0, *pos.counts[:-1]]).tolist())
    at = F.row_number().over(order).cast("long") - 1
    rows = pos.df.select("shard", "pos", at.alias("rn")).join(F.broadcast(edge), "shard").select("shard", "pos", div(F.col("rn") + F.col("base"), beta).alias("batch_id"))  # a row for each shard
    return rows.groupBy("batch_id").agg(F.min("shard").alias("shard"), F.min("pos").alias("first_pos"), F.max("pos").alias("last_pos"), F.count("*").cast("int").alias("n"), F.sort_array(F.collect_list("pos")).alias("pos")).select("shard", "batch_id", "first_pos", "last_pos", "n", "pos")


def raw(pos: DataFrame) -> DataFrame:
    """bucket, bits: the uncompressed bitmap, 4 KB for each bucket."""
    at = F.col("pos") + 1  # buckets count from one
    return pos.groupBy(F.bitmap_bucket_number(at).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(at)).alias("bits"))


def encode_positions(pos: np.ndarray) -> tuple[int, bytes, bytes]:
    """Elias-Fano code of sorted positions, relative to the first: width, low parts, high part."""
    rel = np.asarray(pos, np.int64) - pos[0]
    low = max(0, int((int(rel[-1]) + 1) // len(rel)).bit_length() - 1)
    bits = ((rel[:, None] >> np.arange(low)) & 1).astype(np.uint8).reshape(-1)
    high = np.zeros(len(rel) + (int(rel[-1]) >> low) + 1, np.uint8)
    high[(rel >> low) + np.arange(len(rel))] = 1
    return low, np.packbits(bits).tobytes(), np.packbits(high).tobytes()


def decode_positions(first: int, n: int, low: int, lows: bytes, highs: bytes) -> np.ndarray:
    ones = np.flatnonzero(np.unpackbits(np.frombuffer(highs, np.uint8)))[:n] - np.arange(n)
    bits = np.unpackbits(np.frombuffer(lows, np.uint8), count=n * low).reshape(n, low).astype(np.int64)
    return first + (ones << low) + (bits << np.arange(low)).sum(axis=1)


ENCODED = "shard int, batch_id bigint, first_pos bigint, last_pos bigint, n int, low_bits int, lows binary, highs binary"


def encode_batches(batches: DataFrame) -> DataFrame:
    """Batches in their compressed form."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            codes = [encode_positions(p) for p in f["pos"]]
            out = f[["shard", "batch_id", "first_pos", "last_pos", "n"]].copy()
            out["low_bits"], out["lows"], out["highs"] = ([c[i] for c in codes] for i in range(3))
            yield out

    return batches.mapInPandas(run, ENCODED)


def decode_batches(encoded: DataFrame) -> DataFrame:
    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            out = f[["shard", "batch_id", "first_pos", "last_pos", "n"]].copy()
            out["pos"] = [decode_positions(a, n, w, lo, hi) for a, n, w, lo, hi in zip(f["first_pos"], f["n"], f["low_bits"], f["lows"], f["highs"], strict=True)]
            yield out

    return encoded.mapInPandas(run, "shard int, batch_id bigint, first_pos bigint, last_pos bigint, n int, pos array<bigint>")


def batch_bits(batches: DataFrame) -> DataFrame:
    """batches with ``bits``, the size of each one's code, computed without encoding it."""
    return batches.withColumn("bits", ef_bits(F.col("n").cast("long"), F.col("last_pos") - F.col("first_pos") + 1))
