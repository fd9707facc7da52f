"""Benchmark decontamination with DataFrame functions only.

A document is compared with an item over windows of as many words as the item has. The
similarity is weighted Jaccard over shingles of five words, weights being how often each
occurs. Every step is a projection of the document's row:

1. *Anchors.* A window as similar as the threshold shares all but a known number of the
   item's shingles, so the item's rarest shingles, one more than that number, cannot all be
   missing. They are filed in a table of buckets; a document's shingles look themselves up
   and give window starts, widened by as many words as insertions could shift them.
2. *Fingerprints.* Windows and items get 64-bit SimHashes. Twenty-one blocks of three bits
   index the items of each size; by the pigeonhole principle every item within ``RADIUS`` =
   20 bits shares a block with the window, so none is missed. Two shingle sets at similarity
   0.8 differ in 9.7 bits on average with deviation 2.9; 20 bits is 3.7 deviations above.
3. *Proof.* The exact similarity, on strings, decides.

The tables are constants of the plan with at most ``MOST`` anchors; a larger benchmark is
taken in several blocks of items, each of which reads the documents once.

Defined results: null texts and items, and items under five words, match nothing; items of
equal words count as one, named by the smallest item_id; repeated rows are judged each;
an empty benchmark finds nothing; other columns pass through unchanged.
"""

from __future__ import annotations

import json
from math import ceil

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import once

SHINGLE, SIMILARITY, RADIUS, MOST = 5, 0.8, 20, 100_000
BLOCK_BITS = 3


def words(text: Column) -> Column:
    """Runs of letters and digits, lower-cased."""
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", -1), "")


def shingle_hashes(w: Column) -> Column:
    last = F.size(w) - SHINGLE
    return F.when(last >= 0, F.transform(F.sequence(F.lit(0), last), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(SHINGLE)]))).otherwise(F.array().cast("array<bigint>"))


def shingles(w: Column) -> Column:
    last = F.size(w) - SHINGLE
    return F.when(last >= 0, F.transform(F.sequence(F.lit(1), last + 1), lambda i: F.array_join(F.slice(w, i, SHINGLE), " "))).otherwise(F.array().cast("array<string>"))


def simhash(hashes: Column) -> Column:
    """Bits set in over half of the hashes: counters of 32 bits, two in a long, summed side by side."""
    fp, half = F.lit(0).cast("long"), F.size(hashes)

    def counts(k: int) -> Column:
        return F.aggregate(hashes, F.lit(0).cast("long"), lambda a, h: a + F.shiftrightunsigned(h, k).bitwiseAND(F.lit(0x0000000100000001)))

    for k in range(32):
        pair = counts(k)
        low, high = pair.bitwiseAND(F.lit(0xFFFFFFFF)), F.shiftrightunsigned(pair, 32)
        fp = fp.bitwiseOR(F.when(2 * low > half, F.lit(1 << k)).otherwise(F.lit(0)).cast("long"))
        fp = fp.bitwiseOR(F.when(2 * high > half, F.lit((1 << (k + 32)) - (1 << 64) * (k == 31))).otherwise(F.lit(0)).cast("long"))
    return fp


def weighted_jaccard(a: Column, b: Column) -> Column:
    """Sum of lesser over sum of greater multiplicities of two arrays of strings."""
    alike = lambda x, y: F.size(F.filter(x, lambda v: v == y))
    plain = (F.size(F.array_distinct(a)) == F.size(a)) & (F.size(F.array_distinct(b)) == F.size(b))
    shared = F.when(plain, F.size(F.array_intersect(a, b))).otherwise(F.aggregate(F.array_intersect(a, b), F.lit(0), lambda s, v: s + F.least(alike(a, v), alike(b, v))))
    return shared / F.nullif(F.size(a) + F.size(b) - shared, F.lit(0))


def least_shared(n: int, similarity: float) -> int:
    """Of n shingles on each side, how many a pair at the threshold shares."""
    return ceil(2 * n * similarity / (1 + similarity) - 1e-9)


def items_of(benchmark: DataFrame) -> DataFrame:
    """item_id, words, h: distinct items with a shingle."""
    rows = benchmark.select(F.col("item_id").cast("long"), words(F.col("text")).alias("words")).where(F.size("words") >= SHINGLE)
    one = rows.groupBy("words").agg(F.min("item_id").alias("item_id"))
    return one.select("item_id", "words", shingle_hashes(F.col("words")).alias("h"))


def _tables(items: list, common: dict[int, int], similarity: float) -> tuple[list, list, list, list]:
    """Rows of items, the anchors by bucket, the sizes, and the items by (size, block, value)."""
    sizes = sorted({len(r.words) for r in items})
    rank = {w: k for k, w in enumerate(sizes)}
    anchors = []
    for r in items:
        n = len(r.h)
        need = least_shared(n, similarity)
        shift = max(0, n - need - SHINGLE + 1)
        for q in sorted(range(n), key=lambda q: (common[r.h[q]], r.h[q], q))[: n - need + 1]:
            anchors.append({"h": r.h[q], "q": q, "w": len(r.words), "shift": shift})
    buckets: list = [None] * (16 * len(anchors) + 1)
    for a in anchors:
        buckets[a["h"] % len(buckets)] = [*(buckets[a["h"] % len(buckets)] or []), a]
    values, blocks = 1 << BLOCK_BITS, RADIUS + 1
    index: list = [[] for _ in range(len(sizes) * blocks * values)]
    for k, r in enumerate(items):
        for b in range(blocks):
            index[(rank[len(r.words)] * blocks + b) * values + ((r.fp >> (BLOCK_BITS * b)) & (values - 1))].append(k)
    return [{"item_id": r.item_id, "fp": r.fp, "words": r.words} for r in items], buckets, sizes, index


def _constant(value: list, kind: str) -> Column:
    return F.from_json(F.lit(json.dumps(value)), kind)


def _found(rows: DataFrame, tables: tuple[list, list, list, list], similarity: float) -> DataFrame:
    """Adds ``__found``: of each item the best window at or over the threshold."""
    item_rows, buckets, sizes, index = tables
    bucket_col = _constant(buckets, "array<array<struct<h:bigint,q:int,w:int,shift:int>>>")
    item_col = _constant(item_rows, "array<struct<item_id:bigint,fp:bigint,words:array<string>>>")
    index_col, size_col = _constant(index, "array<array<int>>"), _constant(sizes, "array<int>")
    filed = lambda h: F.get(bucket_col, F.pmod(h, F.lit(len(buckets))).cast("int"))
    rows = rows.withColumn("__words", once(words(F.col("text")))).withColumn("__h", shingle_hashes(F.col("__words"))).withColumn("__n", F.size("__words"))
    hits = F.filter(F.transform("__h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))), lambda x: filed(x["h"]).isNotNull())
    rows = rows.withColumn("__hits", hits).drop("__h")

    def starts(x: Column) -> Column:
        """Windows of a hit as longs: start * 2^24 + words."""
        at = lambda r, d: F.greatest(F.lit(0), F.least(x["i"] - r["q"] + d, F.col("__n") - r["w"]))
        return F.flatten(F.transform(F.filter(filed(x["h"]), lambda r: r["h"] == x["h"]), lambda r: F.transform(F.sequence(-r["shift"], r["shift"]), lambda d: at(r, d).cast("long") * (1 << 24) + r["w"])))

    rows = rows.withColumn("__starts", F.array_distinct(F.flatten(F.transform("__hits", starts))))
    cut = F.transform("__starts", lambda s: F.struct((s / (1 << 24)).cast("int").alias("start"), (s % (1 << 24)).cast("int").alias("w"), F.slice("__words", (s / (1 << 24)).cast("int") + 1, (s % (1 << 24)).cast("int")).alias("words")))
    rows = rows.withColumn("__windows", F.when(F.size("__words") > 0, cut)).drop("__words", "__n", "__hits", "__starts")

    blocks, values = RADIUS + 1, 1 << BLOCK_BITS

    def matches(x: Column) -> Column:
        h = x["h"]
        fp = simhash(h)
        return F.transform(F.array(fp), lambda f: F.filter(
            F.array_distinct(F.flatten(F.transform(F.sequence(F.lit(0), F.lit(blocks - 1)), lambda b: F.get(index_col, ((F.array_position(size_col, x["w"]).cast("int") - 1) * blocks + b) * values + (F.call_function("shiftrightunsigned", f, b * BLOCK_BITS).bitwiseAND(F.lit(values - 1))).cast("int"))))),
            lambda k: F.bit_count(F.get(item_col, k)["fp"].bitwiseXOR(f)) <= RADIUS))

    with_h = F.transform("__windows", lambda x: F.struct(x["start"].alias("start"), x["w"].alias("w"), x["words"].alias("words"), shingle_hashes(x["words"]).alias("h")))
    rows = rows.withColumn("__hashed", with_h).drop("__windows")
    near = F.flatten(F.transform("__hashed", lambda x: F.transform(F.flatten(matches(x)), lambda k: F.struct(x["start"].alias("start_word"), F.get(item_col, k)["item_id"].alias("item_id"), shingles(x["words"]).alias("a"), shingles(F.get(item_col, k)["words"]).alias("b")))))
    rows = rows.withColumn("__near", near).drop("__hashed")
    proved = F.transform("__near", lambda x: F.struct(x["item_id"].alias("item_id"), weighted_jaccard(x["a"], x["b"]).alias("similarity"), (-x["start_word"]).alias("before")))
    return rows.withColumn("__found", once(F.coalesce(F.filter(proved, lambda x: x["similarity"] >= similarity), F.array()))).drop("__near")


def find(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY, most: int = MOST) -> DataFrame:
    """All columns of ``docs`` and ``found``: item_id, similarity and start word of each item met."""
    items = items_of(benchmark)
    total = items.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.size("h")), F.lit(0)).alias("h")).first()
    blocks = max(1, ceil(total.h * (1 - similarity) / (1 + similarity) * 2 / most))
    out = docs.withColumn("__all", F.array().cast("array<struct<item_id:bigint,similarity:double,before:int>>"))
    for k in range(blocks):
        part = items.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k)
        once = part.select(F.explode(F.array_distinct("h")).alias("x"))
        common = {r.x: r.n for r in once.groupBy("x").agg(F.count("*").alias("n")).collect()}
        rows = part.withColumn("fp", simhash(F.col("h"))).orderBy("item_id").collect()
        if rows:
            out = _found(out, _tables(rows, common, similarity), similarity).withColumn("__all", F.concat("__all", "__found")).drop("__found")
    return out.withColumn("found", F.col("__all")).drop("__all")


def leaks(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """doc_id, item_id, start_word, similarity: the best window of each document and item."""
    rows = find(docs.select("doc_id", "text"), benchmark, similarity).select("doc_id", F.explode_outer("found").alias("x")).where("x is not null")
    flat = rows.select("doc_id", "x.item_id", "x.similarity", "x.before")
    order = Window.partitionBy("doc_id", "item_id").orderBy(F.col("similarity").desc(), F.col("before").desc())
    best = flat.withColumn("at", F.row_number().over(order)).where("at = 1")
    return best.select("doc_id", "item_id", (-F.col("before")).cast("long").alias("start_word"), "similarity")


def clean(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The rows of ``docs`` in which no item is found, with their own columns."""
    names = docs.columns
    packed = docs.select("text", F.struct(*[F.col(f"`{c}`") for c in names]).alias("__row"))
    return find(packed, benchmark, similarity).where(F.size("found") == 0).select(*[F.col("__row")[c].alias(c) for c in names])
