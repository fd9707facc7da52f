"""Cutting lineage: tables that a filter is made of are computed once, and survive lost executors."""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator
from contextlib import contextmanager

from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import BooleanType, DoubleType, IntegerType, LongType

CLEANED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
NUMBERS = (BooleanType, DoubleType, IntegerType, LongType)
PACKED = {"parquet.writer.version": "v2", "parquet.enable.dictionary": "false", "compression": "zstd"}  # differences of numbers: keys, neighbours and ranks rise
_LENT: list[list[Callable[[], object]]] = []  # what ends tables, broadcasts and kept values of each open ``lent``


def folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where the session names none."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if base:
        return base.rstrip("/")
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="rangesieve-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def settle(df: DataFrame) -> DataFrame:
    """``df`` written as Parquet to the shared folder and read back: one computation, column by column."""
    return settle_parts([df])


def settle_parts(parts: Iterable[DataFrame]) -> DataFrame:
    """Tables of the same columns written one after another to one folder: what a part shuffles has gone before the next one."""
    path, first = "", None
    for df in parts:
        if first is None:
            path, first = f"{folder(df.sparkSession)}/settled-{uuid.uuid4().hex}", df
        with no_shuffles_left(df.sparkSession):
            df.write.options(**(PACKED if all(isinstance(f.dataType, NUMBERS) for f in df.schema.fields) else {})).mode("append").parquet(path)
    spark = first.sparkSession
    _until_lent_ends(lambda: _delete(spark, path))
    return first.sparkSession.read.schema(first.schema).parquet(path)


@contextmanager
def no_shuffles_left(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of a query that ends within go with it, not when the driver happens to collect its garbage."""
    before = spark.conf.get(CLEANED, None)
    spark.conf.set(CLEANED, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANED, before) if before is not None else spark.conf.unset(CLEANED)


@contextmanager
def lent(spark: SparkSession) -> Iterator[None]:
    """What is settled, sent and kept within goes at the end: for filters from which only a few rows are taken.

    Broadcasts stay in the driver's heap until it is full, and generated classes and plans until it collects its
    garbage, which is done here: a query over many filters needs no more of the driver than its largest filter.
    """
    _LENT.append([])
    try:
        yield
    finally:
        for end in reversed(_LENT.pop()):
            end()
        gc.collect()
        spark._jvm.System.gc()


def _until_lent_ends(end: Callable[[], object]) -> None:
    if _LENT:
        _LENT[-1].append(end)


def _delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def send(spark: SparkSession, value: object) -> Broadcast:
    """A broadcast for tasks."""
    sent = spark.sparkContext.broadcast(value)
    _until_lent_ends(sent.destroy)
    return sent


def keep(held: dict, key: object, make: Callable[[], object]):
    """The value of ``key``, made once; made anew where the tables and broadcasts that it is made of have gone."""
    if key not in held:
        held[key] = make()
        _until_lent_ends(lambda: held.pop(key, None))
    return held[key]
