"""Tables beyond what one task may hold, and what a query leaves on disk."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangesieve.baselines import bloom, prefix
from rangesieve.operators import axis as axes
from rangesieve.operators import dsf, update
from rangesieve.operators.axis import asof, axis
from rangesieve.operators.keys import of_rows
from rangesieve.plans import measure


def frame(spark, values):
    return spark.createDataFrame([(int(v),) for v in values], "k bigint")


def clustered():
    rnd = np.random.default_rng(5)
    return sorted({int(c * 1_000_000 + x) for c in range(8) for x in rnd.integers(0, 5_000, 60)})


@pytest.mark.parametrize("shards", [1, 3])
def test_axes_beyond_the_broadcast_limit_are_sent_in_slices(spark, monkeypatch, shards):
    values = [1, 2, 5, 9, 14, 20, 27, 35, 44, 54]
    monkeypatch.setattr(axes, "BROADCAST_ROWS", 3)
    a = axis(spark.createDataFrame([(v, 2 * v) for v in values], "k bigint, w bigint"), "k", shards)
    assert max(len(s["k"]) for s in a.slices(["w"])) <= 3
    x = spark.range(-3, 60).select(F.col("id").alias("x"))
    for forward in (False, True):
        got = {r.x: r.w for r in asof(x, a, "x", ["w"], "s", forward, "broadcast").select("x", F.col("s.w").alias("w")).collect()}
        near = {v: min((k for k in values if k >= v), default=None) if forward else max((k for k in values if k <= v), default=None) for v in got}
        assert len(got) == 63 and got == {v: None if k is None else 2 * k for v, k in near.items()}


def test_sql_function_over_a_filter_beyond_the_broadcast_limit(spark, monkeypatch):
    from rangesieve.sources.surface import register

    values = clustered()
    f = update.delete(update.insert(dsf.build(of_rows(frame(spark, values[::2]), 3), 12), frame(spark, values[1::2])), frame(spark, values[:40]))
    q = spark.range(-50, 8_000).select(F.col("id").alias("qid"), (F.col("id") * 997 % 8_100_000).alias("l")).withColumn("r", F.col("l") + F.col("qid") % 300 + 50)
    q = q.unionByName(f.keys.df.select((F.col("k") + 100_000).alias("qid"), F.col("k").alias("l"), F.col("k").alias("r")))
    want = {r.qid: (r.maybe, r.reason) for r in f.answer(q, "shuffle").collect()}
    monkeypatch.setattr(axes, "BROADCAST_ROWS", 7)
    register(spark, {"sliced": f})
    q.createOrReplaceTempView("rangesieve_asked")
    got = {r.qid: (r.a.maybe, r.a.reason) for r in spark.sql("SELECT qid, range_maybe('sliced', l, r) AS a FROM rangesieve_asked").collect()}
    assert f.positions.n > 7 and f.segments.n > 7 and got == want


@pytest.mark.parametrize("name", ["stack", "bottom", "trie_bloom", "point"])
def test_answers_in_the_row_agree_with_joins_over_slices_of_bits(spark, monkeypatch, name):
    make = {"stack": lambda k: prefix.stack_bloom(k, 8), "bottom": lambda k: prefix.stack_bloom(k, 8, "bottom_only"), "trie_bloom": lambda k: prefix.trie_bloom(k, k.n * 8, 6, k.width - 3), "point": lambda k: prefix.point_bloom(k, 8)}[name]
    keys = of_rows(frame(spark, clustered()), 3)
    monkeypatch.setattr(bloom, "CHUNK", 256)
    monkeypatch.setattr(bloom, "PACKED_BITS", 1_024)
    monkeypatch.setattr(bloom, "SCATTERED", 500)
    f = make(keys)
    q = keys.df.select((F.col("k") * 2).alias("qid"), F.col("k").alias("l"), (F.col("k") + F.col("k") % 2 * 40).alias("r"))
    q = q.unionByName(spark.range(3_000).select((F.col("id") * 2 + 1).alias("qid"), (F.col("id") * 2_931 - 90_000).alias("l")).withColumn("r", F.col("l") + F.when(F.col("qid") % 5 == 1, 0).when(F.col("qid") % 5 == 2, 9_000).otherwise(30)))
    rows = {p: {r.qid: (r.maybe, r.reason) for r in f.answer(q, path=p).collect()} for p in ("auto", "shuffle")}
    assert "Exchange" not in f.answer(q)._jdf.queryExecution().executedPlan().toString()
    assert rows["auto"] == rows["shuffle"] and len(rows["auto"]) == keys.n + 3_000
    assert {w for _, w in rows["auto"].values()} >= {"bit", "clear"} and all(rows["auto"][2 * r.k][0] for r in keys.df.collect())


def test_a_bit_set_reaches_the_driver_packed(spark):
    bits = bloom.bit_set(spark.range(20_000).select(F.col("id").alias("x")), 7, 200_000)
    assert bits.bits.count() == -(-200_000 // bloom.CHUNK)
    assert bits.slots().count() == bits.slots().distinct().count() > 90_000
    more = bits.insert(spark.range(50_000, 50_100).select(F.col("id").alias("x")))
    x = spark.range(50_100).where("id < 20000 or id >= 50000").select(F.col("id").alias("x"))
    assert more.passes(x).count() == 20_100 == more.passes(x, "shuffle").count()


def test_tables_lent_to_a_block_go_with_it(spark):
    from pathlib import Path

    from rangesieve.functions.settle import CLEANED, folder, lent, settle

    at = Path(folder(spark).removeprefix("file:"))
    kept, before = settle(spark.range(5)), spark.conf.get(CLEANED, None)
    here = set(at.iterdir())
    with lent(spark):
        assert settle(spark.range(9).repartition(2)).count() == 9 and len(set(at.iterdir()) - here) == 1
    assert set(at.iterdir()) == here and kept.count() == 5 and spark.conf.get(CLEANED, None) == before


@pytest.mark.parametrize("rows", [1, 400, 1 << 25])
def test_truth_in_passes_over_shards_agrees_with_brute_force(spark, monkeypatch, rows):
    values = clustered()
    keys = of_rows(frame(spark, values), 5)
    q = spark.range(2_000).select(F.col("id").alias("qid"), (F.col("id") * 4_003 - 300_000).alias("l")).withColumn("r", F.col("l") + F.col("qid") % 400)
    q = q.unionByName(keys.df.select((F.col("k") + 10_000).alias("qid"), F.col("k").alias("l"), F.col("k").alias("r"))).unionByName(spark.createDataFrame([(-1, None, 5)], "qid long, l long, r long"))
    monkeypatch.setattr(axes, "BROADCAST_ROWS", 50)
    monkeypatch.setattr(measure, "PASS_ROWS", rows)
    got = measure.truth(q, keys).collect()
    at = np.array(values)
    assert len(got) == len({r.qid for r in got}) == 2_001 + len(values)
    assert [r.qid for r in got if r.l is not None and r.nonempty != bool(((at >= r.l) & (at <= r.r)).any())] == []
    n = len(list(measure._passes(q, keys)))
    assert n == 1 if rows > 400 else n > 1


def test_settled_numbers_are_written_as_differences(spark):
    from pathlib import Path

    from rangesieve.functions.settle import settle

    df = spark.range(0, 1_000_000, 1, 2).select((F.col("id") * 1_000).alias("k"), (F.col("id") % 2 == 0).alias("b"), F.when(F.col("id") % 3 > 0, F.col("id")).alias("n"))
    out = settle(df)
    assert sum(Path(f.removeprefix("file:")).stat().st_size for f in out.inputFiles()) < 1_500_000
    assert out.exceptAll(df).isEmpty() and df.exceptAll(out).isEmpty()


def test_an_axis_is_sent_once_and_leaves_no_arrays_on_the_driver(spark):
    a = axis(spark.range(500).select(F.col("id").alias("k"), (F.col("id") * 2).alias("w")), "k", 2)
    assert a.sliced(["w"]) is a.sliced(["w", "k"])
    assert asof(spark.range(9).select(F.col("id").alias("x")), a, "x", ["w"], "s").where("s.w = 2 * x").count() == 9
    assert not any(isinstance(v, np.ndarray) for v in a.held.values())


@pytest.mark.parametrize("bpk", [2, 12])
@pytest.mark.parametrize("name", ["tree", "dyadic"])
def test_words_answer_in_the_row_of_their_query_as_joins_do(spark, monkeypatch, name, bpk):
    monkeypatch.setattr(prefix, "SUBTREES", 64)
    monkeypatch.setattr(prefix, "BLOCK", 500)
    keys = of_rows(frame(spark, clustered()), 3)
    f = prefix.tree_bloom(keys, bpk) if name == "tree" else prefix.dyadic_bloom(keys, bpk)
    q = keys.df.select((F.col("k") * 2).alias("qid"), F.col("k").alias("l"), (F.col("k") + F.col("k") % 2 * 40).alias("r"))
    q = q.unionByName(spark.range(500).select((F.col("id") * 2 + 1).alias("qid"), (F.col("id") * 17_586 - 90_000).alias("l")).withColumn("r", F.col("l") + F.when(F.col("qid") % 5 == 1, 0).when(F.col("qid") % 5 == 2, 9_000).when(F.col("qid") % 5 == 3, 1_200_000).otherwise(30)))
    q = spark.createDataFrame(q.collect(), q.schema)
    rows = {p: {r.qid: (r.maybe, r.reason) for r in f.answer(q, most=20, path=p).collect()} for p in ("auto", "shuffle")}
    assert "Exchange" not in f.answer(q)._jdf.queryExecution().executedPlan().toString()
    assert rows["auto"] == rows["shuffle"] and len(rows["auto"]) == keys.n + 500
    assert {w for _, w in rows["auto"].values()} >= {"bit", "capped"} and all(rows["auto"][2 * r.k][0] for r in keys.df.collect())


def test_a_lent_filter_leaves_neither_broadcasts_nor_dangling_tables(spark, monkeypatch):
    from rangesieve.functions import settle as s

    sent, ended = [], []
    monkeypatch.setattr(s.Broadcast, "destroy", lambda b, blocking=False, real=s.Broadcast.destroy: (ended.append(b), real(b, blocking))[1])
    real = type(spark.sparkContext).broadcast
    monkeypatch.setattr(type(spark.sparkContext), "broadcast", lambda sc, value: (sent.append(b := real(sc, value)), b)[1])
    keys = of_rows(frame(spark, clustered()), 3)
    q = keys.df.select(F.col("k").alias("qid"), F.col("k").alias("l"), (F.col("k") + 30).alias("r"))
    want, held = sorted(tuple(r) for r in dsf.build(keys, 8).answer(q).collect()), set(keys.held)
    sent.clear()
    keys.held.clear()
    for make in (lambda: dsf.build(keys, 8), lambda: prefix.trie_bloom(keys, keys.n * 8, 6, keys.width - 3), lambda: prefix.tree_bloom(keys, 8)):
        with s.lent(spark):
            assert make().answer(measure.nonempty(q, keys)).where("not maybe").count() == 0
    assert len(sent) >= 5 and {id(b) for b in sent} == {id(b) for b in ended}
    assert not held & set(keys.held)  # what was kept of lent tables is made anew
    assert sorted(tuple(r) for r in dsf.build(keys, 8).answer(q).collect()) == want


def test_a_hybrid_answers_in_one_pass_as_in_two(spark, monkeypatch):
    from rangesieve.operators import hsf

    keys = of_rows(frame(spark, clustered()), 3)
    f = next(f for f in (hsf.build(keys, b) for b in (10, 8, 12)) if f.prefix is not None and f.segments.df.where("prefix = 1").count())
    q = keys.df.select((F.col("k") * 2).alias("qid"), F.col("k").alias("l"), (F.col("k") + F.col("k") % 2 * 40).alias("r"))
    q = q.unionByName(spark.range(600).select((F.col("id") * 2 + 1).alias("qid"), (F.col("id") * 14_655 - 90_000).alias("l")).withColumn("r", F.col("l") + F.when(F.col("qid") % 5 == 2, 9_000).otherwise(30)))
    one = f.answer(q)
    assert "Union" not in one.drop("x")._jdf.queryExecution().optimizedPlan().toString().replace("Union", "", 1)  # the one of q itself
    got = sorted(tuple(r) for r in one.collect())
    monkeypatch.setattr(prefix, "SLICES", -1)
    assert not f.prefix.in_row and got == sorted(tuple(r) for r in f.answer(q).collect()) and len(got) == keys.n + 600
    assert hsf.robustness(keys, f.bpk, rows=f.held["steps"]).first() == hsf.robustness(keys, f.bpk).first()


def test_a_seek_asks_the_filter_of_a_level_once(spark):
    from rangesieve.sources import runs

    asked = spark.sparkContext.accumulator(0)

    @F.pandas_udf("boolean")
    def count(x):
        asked.add(len(x))
        return x == x

    class Counted:
        def answer(self, queries):
            return queries.withColumn("maybe", count(F.col("l")))

    keys = of_rows(frame(spark, clustered()), 3)
    store = runs.Store.of(keys, (1, 1, 4)).filtered(lambda k, b, _: Counted(), 8)
    q = spark.createDataFrame([(i, 1_000_000 * i, 1_000_000 * i + 5_000) for i in range(1, 7)], "qid long, l long, r long")
    assert runs.seek(store, q).count() == keys.df.where("k between 1000000 and 6005000").count()
    assert asked.value == 3 * 6
