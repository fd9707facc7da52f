"""The adjoined-interval learned filter: intervals of equally many keys that share their ends.

Each interval gets the same bits; all keys are mapped; nothing is pruned, so every range
within the domain is looked up at two positions of the one bitmap.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import div, ef_universe_of, np_project, project
from ..operators import probe
from ..operators.axis import NEVER, Axis, asof, axis, enough, following
from ..operators.dsf import with_bitmap
from ..operators.keys import Keys
from ..operators.segments import heads
from ..schema import KCOST_ADJOINED

KEYS_PER_INTERVAL = 100
LINE = ["beg", "end", "alpha", "offset"]


@dataclass(frozen=True)
class Adjoined:
    intervals: Axis
    positions: Axis
    kcost: int
    low: int
    high: int

    def answer(self, queries: DataFrame, path: str = "auto") -> DataFrame:
        """Outside the domain: empty. Else both ends are projected, each in its own interval."""
        q = probe.prepare(queries)
        outside = (F.col("r") < self.low) | (F.col("l") > self.high)
        if path == "ordered" and self.intervals.sendable(path) and self.positions.sendable(path):
            hit = F.when(outside, False).otherwise(self._ask()(F.greatest("l", F.lit(self.low)).cast("long"), F.least("r", F.lit(self.high)).cast("long")))
            rows = q.withColumn("__out", outside).withColumn("__hit", hit)
            return rows.select(*queries.columns, F.col("__hit").alias("maybe"), F.when(F.col("__out"), "outside").when(F.col("__hit"), "bit").otherwise("clear").alias("reason"))
        met = q.withColumn("__out", outside)
        for side, end in (("l", F.greatest("l", F.lit(self.low))), ("r", F.least("r", F.lit(self.high)))):
            met = asof(met.withColumn("__u", end), self.intervals, "__u", LINE, "i", path=path)
            met = met.withColumn(f"pos_{side}", project(F.col("__u"), *[F.col(f"i.{c}") for c in LINE])).drop("i", "__u")
        met = asof(met, self.positions, F.when(F.col("__out"), NEVER).otherwise(F.coalesce("pos_l", F.lit(NEVER))), ["pos"], "at", forward=True, path=path)
        hit = F.coalesce(F.col("at.pos") <= F.col("pos_r"), F.lit(False)) & ~F.col("__out")
        return met.select(*queries.columns, hit.alias("maybe"), F.when(F.col("__out"), "outside").when(hit, "bit").otherwise("clear").alias("reason"))

    def _ask(self):
        """Both look-ups within a task."""
        lines, pos = self.intervals.sliced(LINE), self.positions.sliced([])

        @F.pandas_udf("boolean")
        def ask(lows: pd.Series, highs: pd.Series) -> pd.Series:
            ends = []
            for side in (lows, highs):
                u = side.to_numpy(np.int64)
                got, none = lines.find(u, False, LINE)
                ends.append(np.where(none, 0, np_project(u, *[got[c] for c in LINE])) if got else np.zeros(len(u), np.int64))
            got, none = pos.find(ends[0], True, ["pos"])
            return pd.Series(~none & (got["pos"] <= ends[1]) if got else np.zeros(len(lows), bool))

        return ask

    def space(self) -> DataFrame:
        """n_keys, seg_bits, bitmap_bits, head_bits, bpk: what the filter takes."""
        return with_bitmap(self.intervals.df.agg(F.sum("n_keys").alias("n_keys"), (F.count("*") * self.kcost).alias("seg_bits")), self.positions)


def build(keys: Keys, bpk: int, per: int = KEYS_PER_INTERVAL, kcost: int = KCOST_ADJOINED) -> Adjoined:
    starts = keys.rows().where(F.pmod("rank", F.lit(per)) == 0).select(F.col("k").alias("beg"), "rank")
    firsts = axis(starts, "beg", enough(keys.shards, keys.n // per))
    m, n = firsts.n, keys.n
    u = ef_universe_of(n * bpk - m * kcost - heads(n), n)
    alpha = max(1, min(u, keys.span) // max(m, 1))
    # a last interval of one key has no length; its key takes the first bit
    rows = following(firsts, ["beg", "rank"]).select(
        div(F.col("rank"), per).alias("seg_id"), "beg", F.coalesce("next_beg", F.greatest(F.lit(keys.high), F.col("beg") + 1)).alias("end"),
        (F.coalesce("next_rank", F.lit(n)) - F.col("rank")).cast("long").alias("n_keys"), F.lit(alpha).cast("long").alias("alpha"), (div(F.col("rank"), per) * alpha).cast("long").alias("offset"))
    intervals = axis(rows, "beg", firsts.shards)
    at = asof(keys.df.select("k"), intervals, "k", LINE, "i").select("k", "i.*")
    pos = axis(at.select(project("k", *LINE).alias("pos")).groupBy("pos").agg(F.count("*").alias("cnt")), "pos", enough(keys.shards, n))
    return Adjoined(intervals, pos, kcost, keys.low, keys.high)
