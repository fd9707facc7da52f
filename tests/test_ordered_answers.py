"""Ranges in order of their left ends: answers with no exchange over tables beyond a broadcast, and how much work they take."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangesieve.baselines import prefix
from rangesieve.operators import axis as axes
from rangesieve.operators import hsf, segments
from rangesieve.operators.keys import of_rows
from rangesieve.plans import measure, queries


def key_set(spark, shards=3):
    rnd = np.random.default_rng(7)
    values = sorted({int(c * 1_000_000 + x) for c in range(8) for x in rnd.integers(0, 5_000, 60)})
    return of_rows(spark.createDataFrame([(v,) for v in values], "k bigint"), shards)


def ranges(spark, keys):
    drawn = spark.range(2_000).select((F.col("id") * 2 + 1).alias("qid"), (F.col("id") * 4_003 - 90_000).alias("l"))
    drawn = drawn.withColumn("r", F.col("l") + F.when(F.col("qid") % 5 == 1, 0).when(F.col("qid") % 5 == 2, 9_000).when(F.col("qid") % 5 == 3, 1_200_000).otherwise(30))
    near = spark.range(0, 5_000, 7).select((F.col("id") * 2 + 100_001).alias("qid"), (F.col("id") + 3_000_000).alias("l"), (F.col("id") + 3_000_000 + F.col("id") % 4).alias("r"))
    return drawn.unionByName(near).unionByName(keys.df.select((F.col("k") * 2).alias("qid"), F.col("k").alias("l"), (F.col("k") + F.col("k") % 2 * 40).alias("r")))


@pytest.mark.parametrize("label", list(queries.FILTERS))
def test_ordered_ranges_are_answered_with_no_exchange_as_joins_do(spark, monkeypatch, label):
    keys = key_set(spark)
    q = measure.truth(ranges(spark, keys), keys)
    f = queries.FILTERS[label](keys, 12, q)
    want = {r.qid: (r.maybe, r.reason) for r in f.answer(q, path="shuffle").collect()}
    monkeypatch.setattr(axes, "BROADCAST_ROWS", 20)
    for name in ("segments", "positions", "intervals", "leaves", "trie"):
        if isinstance(a := getattr(f, name, None), axes.Axis):
            a.held.clear()
    answered = f.answer(q, path="ordered")
    assert "Exchange" not in answered._jdf.queryExecution().executedPlan().toString()
    got = answered.collect()
    assert {r.qid: (r.maybe, r.reason) for r in got} == want and len(got) == len(want) == q.count()
    assert all(r.maybe for r in got if r.nonempty)
    monkeypatch.setattr(axes, "SLICES", 0)  # beyond the slices: joins again
    assert {r.qid: (r.maybe, r.reason) for r in f.answer(q, path="ordered").collect()} == want


def test_truth_beyond_a_broadcast_is_written_in_order_of_its_ranges(spark, monkeypatch):
    keys = key_set(spark, 5)
    monkeypatch.setattr(axes, "BROADCAST_ROWS", 50)
    q = measure.truth(ranges(spark, keys), keys)
    parts = q.select(F.input_file_name().alias("f"), "l").collect()
    by = {}
    for r in parts:
        by.setdefault(r.f, []).append(r.l)
    assert len(by) == 5 and all(v == sorted(v) for v in by.values())
    edges = sorted((v[0], v[-1]) for v in by.values())
    assert all(a[1] <= b[0] for a, b in zip(edges, edges[1:]))


def test_a_beginning_goes_only_to_the_candidates_that_cut_there(spark, monkeypatch):
    keys, passed = key_set(spark), []
    monkeypatch.setattr(hsf, "running", lambda df, *a, real=hsf.running, **b: (passed.append(df.count()), real(df, *a, **b))[1])
    gaps = [None, 900_000, 300, 100, 40]
    got = sorted((r.cand, r.seg, r.beg, r.end, r.n_keys) for r in hsf.candidates(keys, gaps).collect())
    want = []
    for g in gaps:
        rows = segments.build(keys, segments.Choice(g, 0 if g is None else 1)).df.collect()
        want += [(-1 if g is None else g, r.seg_id, r.beg, r.end, r.n_keys) for r in rows]
    assert got == sorted(want) and passed == [len(want)]


def test_a_range_spells_out_no_more_once_a_prefix_has_passed(spark):
    looked = spark.sparkContext.accumulator(0)

    def first(lo, hi, at, x):
        looked.add(len(x))
        return at[x % 1_000 == 0]

    q = spark.createDataFrame([(1, 5_000, 6_999), (2, 6_900, 8_000), (3, 5_001, 5_900), (4, 0, 9_000)], "qid long, l long, r long")
    got = {r.qid: r.reason for r in prefix._in_row(q, prefix.Domain(0, 20), 0, 4_096, first).collect()}
    assert got == {1: "bit", 2: "bit", 3: "clear", 4: "capped"}
    assert looked.value == 1 + (1 + 4 + 16 + 64 + 256) + 900
