"""Line deduplication with DataFrame functions only.

Lines are exploded, their keys hashed to 128 bits, documents counted for each hash (once a
document), and lines of frequent keys dropped; the rest is put together again by position.
The count is aggregated before its exchange, so a line that every document holds costs one
row for each task. Frequent keys are written down and counted: up to ``broadcast_rows`` of
them are broadcast, more are joined by exchange with salted keys.

Defined results: null or empty text is one empty line; a key shorter than ``least_chars`` is
never dropped; repeated rows each count as a document; a document that loses all lines
keeps its row with an empty text; other columns pass through unchanged, but for columns
named n_lines or n_dropped, which the operator's own replace.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ASCII_SPACE, materialize

DOCUMENTS, CHARS, BROADCAST_ROWS, SALTS = 10, 1, 500_000, 32


def ascii_lower(text: Column) -> Column:
    """A-Z to a-z and nothing else; ASCII strings take the faster function."""
    return F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(F.translate(text, string.ascii_uppercase, string.ascii_lowercase))


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(ASCII_SPACE)))


def _lines(text: str) -> Column:
    return F.split(F.coalesce(F.col(text), F.lit("")), "\n", -1)


def _hash(key: Column, least: int) -> Column:
    return F.when(F.length(key) >= least, F.md5(key.cast("binary")))


def frequent_keys(docs: DataFrame, documents: int, least_chars: int, text: str = "text") -> DataFrame:
    """Hashes of the keys that stand in at least so many documents."""
    keys = F.array_distinct(F.transform(_lines(text), lambda x: _hash(line_key(x), least_chars)))
    rows = docs.select(F.explode_outer(keys).alias("key")).where("key is not null")
    return rows.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") >= documents).select("key")


def dedup_lines(docs: DataFrame, documents: int = DOCUMENTS, least_chars: int = CHARS, text: str = "text", broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """All columns of ``docs`` with the kept text, and n_lines, n_dropped."""
    frequent = materialize(frequent_keys(docs, documents, least_chars, text), "frequent-lines")
    rest = [c for c in docs.columns if c != text]
    rows = docs.select(F.monotonically_increasing_id().alias("__row"), F.struct(*[F.col(f"`{c}`") for c in rest], F.lit(1).alias("__one")).alias("__rest"), _lines(text).alias("__lines"))
    rows = rows.select("__row", "__rest", F.posexplode_outer("__lines").alias("__pos", "__line"))
    rows = rows.select("__row", "__pos", "__line", F.when(F.col("__pos") == 0, F.col("__rest")).alias("__rest"), _hash(line_key(F.col("__line")), least_chars).alias("__key"))
    drop = frequent.select(F.col("key").alias("__key"), F.lit(True).alias("__drop"))
    if frequent.count() <= broadcast_rows:
        met = rows.join(F.broadcast(drop), "__key", "left")
    else:
        salted = drop.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        # Keyless lines are dealt by row so that they don't meet in one task.
        rows = rows.withColumn("__salt", F.pmod(F.xxhash64("__row", "__pos"), F.lit(SALTS)).cast("int")).withColumn("__key", F.coalesce("__key", F.concat(F.lit("-"), F.pmod("__row", F.lit(4096)))))
        met = rows.join(salted, ["__key", "__salt"], "left")
    gone = F.col("__drop").isNotNull()
    kept = met.groupBy("__row").agg(
        F.first("__rest", ignorenulls=True).alias("__rest"),
        F.count("*").alias("n_lines"),
        F.count(F.when(gone, 1)).alias("n_dropped"),
        F.sort_array(F.collect_list(F.when(~gone, F.struct("__pos", "__line")))).alias("__kept"),
    )
    joined = F.array_join(F.transform("__kept", lambda x: x["__line"]), "\n")
    columns = [joined.alias(text) if c == text else F.col("__rest")[c].alias(c) for c in docs.columns if c not in ("n_lines", "n_dropped")]
    return kept.select(*columns, "n_lines", "n_dropped")


def digest(docs: DataFrame) -> DataFrame:
    return dedup_lines(docs.select("doc_id", "text")).select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


ORACLE = f"""
WITH d AS (SELECT doc_id, row_number() OVER () AS row_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, row_id, unnest(range(len(ls))) AS pos, unnest(ls) AS line FROM d),
k AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '{string.ascii_uppercase}', '{string.ascii_lowercase}') AS line_key FROM l),
f AS (SELECT line_key FROM k WHERE length(line_key) >= {CHARS} GROUP BY line_key HAVING count(DISTINCT row_id) >= {DOCUMENTS})
SELECT any_value(k.doc_id) AS doc_id, count(*) AS n_lines, count(f.line_key) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE f.line_key IS NULL), '')) AS kept_sha256
FROM k LEFT JOIN f ON k.line_key = f.line_key GROUP BY k.row_id
"""
