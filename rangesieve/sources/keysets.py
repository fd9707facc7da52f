"""Key sets of the experiments, each a projection of one given table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import div, encode, mix
from ..operators.keys import Keys, extract

# Fixed value: an odd multiplier that spreads row numbers over 64 bits (golden ratio).
SPREAD = 11_400_714_819_323_198_485


def _normal(x: DataFrame) -> DataFrame:
    """Sums of twelve draws, stretched to a spread of about a hundredth of the domain around its middle."""
    total = sum((mix("o_orderkey", 100 + j) for j in range(12)), F.lit(0).cast("long"))
    return x.select((total * 20_000_000).alias("key"))


def _offsets(x: DataFrame) -> DataFrame:
    """Running lengths of the corpus: sums of groups of 4,096 ids first, then within each group."""
    rows = x.select("doc_id", F.col("n_chars").alias("n"), div(F.col("doc_id"), 4_096).alias("g"))
    before = Window.orderBy("g").rowsBetween(Window.unboundedPreceding, -1)
    groups = rows.groupBy("g").agg(F.sum("n").alias("t")).select("g", F.coalesce(F.sum("t").over(before), F.lit(0)).alias("base"))
    within = Window.partitionBy("g").orderBy("doc_id")
    return rows.join(groups, "g").select((F.col("base") + F.sum("n").over(within)).alias("key"))


KEYSETS: dict[str, tuple[str, Callable[[DataFrame], DataFrame]]] = {
    "U_PRICE": ("lineitem", lambda x: x.select(encode(F.col("l_extendedprice"), "cents").alias("key"))),
    "U64": ("orders", lambda x: x.select(encode(F.pmod(F.col("o_orderkey").cast("decimal(15,0)") * F.lit(str(SPREAD)).cast("decimal(20,0)"), F.lit(str(1 << 64)).cast("decimal(20,0)")), "unsigned").alias("key"))),
    "N_CLT": ("orders", _normal),
    "T_EVENT": ("events", lambda x: x.select(encode(F.col("ts"), "timestamp").alias("key"))),
    "C_SUPP": ("lineitem", lambda x: x.select((F.col("l_suppkey") * 1_000_000_000 + encode(F.col("l_extendedprice"), "cents")).alias("key"))),
    "C_NATION": ("customer", lambda x: x.select((F.col("c_nationkey").cast("long") * 1_000_000_000 + F.col("c_custkey")).alias("key"))),
    "H_OFFSET": ("documents", _offsets),
    "S_LEN": ("documents", lambda x: x.select(F.col("n_chars").alias("key"))),
    "V_EVENT": ("events", lambda x: x.select(encode(F.col("value"), "cents").alias("key"))),
    "D_ORDER": ("lineitem", lambda x: x.select(F.col("l_orderkey").alias("key"))),
    "J_PROP": ("events", lambda x: x.select((F.get_json_object("props", "$.k").cast("long") * 1_000_000_000 + F.col("event_id")).alias("key"))),
}


def load(spark: SparkSession, sf_dir: str, name: str, shards: int | None = None) -> Keys:
    """A key set, settled in range shards (by default as many as the session shuffles to)."""
    table, make = KEYSETS[name]
    return extract(make(spark.read.parquet(f"{sf_dir}/{table}.parquet")), F.col("key"), shards)
