"""Filters over streams: change feeds applied batch by batch, and one filter over all windows of time."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators import dsf, update
from ..operators.keys import Keys, extract
from ..schema import KCOST


class Maintained:
    """A filter on disk that follows a change feed.

    Each micro-batch writes a new version of the tables beside the old one and then moves the
    pointer, so a repeated batch finds its version written and does nothing. When more than ``most``
    of the keys lost their place, the batch ends with a rebuild from the live keys.
    """

    def __init__(self, spark: SparkSession, path: str, bpk: int, kcost: int = KCOST, most: float = 0.1) -> None:
        self.spark, self.path, self.bpk, self.kcost, self.most, self.version, self.rebuilds = spark, path, bpk, kcost, most, -1, 0

    def start(self, keys: Keys) -> None:
        self._write(dsf.build(keys, self.bpk, kcost=self.kcost), -1)

    def _write(self, f: dsf.Filter, version: int) -> None:
        f.save(f"{self.path}/v{version}")
        self.version = version

    def filter(self) -> dsf.Filter:
        return dsf.load(self.spark, f"{self.path}/v{self.version}", self.bpk, self.kcost)

    def apply(self, changes: DataFrame, batch: int) -> None:
        if batch > self.version and not changes.isEmpty():
            # Written first: a micro-batch has a session of its own, whose plans don't mix with ours.
            at = f"{self.path}/changes{batch}"
            changes.select("seq", "op", "k").write.mode("overwrite").parquet(at)
            f = update.apply(self.filter(), self.spark.read.parquet(at))
            if update.needs_rebuild(f, self.most).first().rebuild:
                f, self.rebuilds = dsf.build(f.keys, self.bpk, kcost=self.kcost), self.rebuilds + 1
            self._write(f, batch)


def follow(changes: DataFrame, target: Maintained, checkpoint: str, late: str = "1 hour") -> StreamingQuery:
    """Apply a stream of (seq, ts, op, k); changes later than the watermark are left to the next rebuild."""
    rows = changes.withWatermark("ts", late).dropDuplicatesWithinWatermark(["seq"])
    return rows.writeStream.foreachBatch(target.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


@dataclass(frozen=True)
class Windows:
    """One filter over the keys of all windows: a key is the window's number above the time within it,
    so that the gaps between windows are cut, and a range asks one window."""

    filter: dsf.Filter
    step: int  # microseconds from one window's start to the next
    bits: int  # of the time within a window

    def ask(self, queries: DataFrame) -> DataFrame:
        """queries: qid, start (of the window, a timestamp), l, r (microseconds since the epoch, within it)."""
        start = F.unix_micros("start")
        base = F.call_function("shiftleft", F.call_function("div", start, F.lit(self.step).cast("long")), F.lit(self.bits)) - start
        return self.filter.answer(queries.select("qid", (F.col("l") + base).alias("l"), (F.col("r") + base).alias("r")))


def window_filters(events: DataFrame, bpk: int, size: str = "1 day", slide: str | None = None) -> Windows:
    """A filter for each tumbling or sliding window of ``ts``, in one build."""
    spark = events.sparkSession
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    micros = lambda s: spark.range(1).select(F.unix_micros(F.timestamp_micros(F.lit(0)) + F.expr(f"INTERVAL {s}"))).first()[0]
    step, bits = micros(slide or size), int(micros(size)).bit_length()
    rows = events.select(w.alias("w"), F.unix_micros("ts").alias("t"))
    number = F.call_function("div", F.unix_micros("w.start"), F.lit(step).cast("long"))
    key = F.call_function("shiftleft", number, F.lit(bits)) + F.col("t") - F.unix_micros("w.start")
    return Windows(dsf.build(extract(rows.select(key.alias("k")), F.col("k")), bpk), step, bits)
