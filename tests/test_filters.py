"""One-sidedness, worked examples, optimality on small inputs, codec, shards, updates, store, stream."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangesieve.baselines import adjoined, prefix
from rangesieve.baselines.bloom import bit_set, hashes, words_of
from rangesieve.functions.columns import ef_bits, ef_universe, ef_universe_of, encode, lcp, project
from rangesieve.operators import bitmap, dsf, exact, hsf, segments, update
from rangesieve.operators.axis import asof, axis, following, running
from rangesieve.operators.keys import extract, of_rows
from rangesieve.operators.probe import decide
from rangesieve.plans import measure, workload
from rangesieve.sources import runs


def keys_of(spark, values, shards=3):
    return of_rows(frame(spark, values), shards)


def frame(spark, values):
    return spark.createDataFrame([(int(v),) for v in values], "k bigint")


def clustered(seed=1, clusters=8, each=60):
    rnd = random.Random(seed)
    return sorted({c * 1_000_000 + rnd.randrange(5_000) for c in range(clusters) for _ in range(each)})


def ranges(spark, rows):
    return spark.createDataFrame([(i, int(a), int(b)) for i, (a, b) in enumerate(rows)], "qid bigint, l bigint, r bigint")


def misses(filter_, queries, keys):
    return measure.fpr(filter_.answer(exact.nonempty(queries, keys))).first()


def test_projection_follows_the_worked_example(spark):
    row = spark.range(1).select(*[project(F.lit(u), F.lit(10), F.lit(30), F.lit(10), F.lit(0)).alias(f"p{u}") for u in (14, 23)]).first()
    assert (row.p14, row.p23) == (2, 6)


def test_wide_gap_wastes_bits_of_adjoined_intervals(spark):
    row = spark.range(1).select(*[project(F.lit(u), F.lit(0), F.lit(1100), F.lit(40), F.lit(0)).alias(f"p{u}") for u in (20, 1000)]).first()
    assert (row.p20, row.p1000) == (0, 36)


FILTERS = {
    "dsf": lambda k, b: dsf.build(k, b), "equal": lambda k, b: dsf.build(k, b, assign="equal"), "linear": lambda k, b: dsf.build(k, b, tau=1.0), "hybrid": lambda k, b: hsf.build(k, b),
    "adjoined": lambda k, b: adjoined.build(k, b), "trie": lambda k, b: prefix.trie(k, b), "trie_bloom": lambda k, b: prefix.trie_bloom(k, k.n * b), "stack": lambda k, b: prefix.stack_bloom(k, b),
    "tree": lambda k, b: prefix.tree_bloom(k, b), "dyadic": lambda k, b: prefix.dyadic_bloom(k, b), "point": lambda k, b: prefix.point_bloom(k, b),
}


@pytest.mark.parametrize("name", FILTERS)
def test_no_filter_denies_a_key_or_exceeds_its_budget(spark, name):
    keys = keys_of(spark, clustered())
    for bpk in (6, 12):
        f = FILTERS[name](keys, bpk)
        assert misses(f, workload.hits(keys), keys).fn == 0
        space = f.space()
        assert (space if isinstance(space, int) else space.first().bpk * keys.n) <= bpk * keys.n + 0.5 * keys.n


@pytest.mark.parametrize("name", ["trie_bloom", "stack", "tree", "dyadic", "point"])
def test_broadcast_and_joins_agree(spark, name):
    keys = keys_of(spark, clustered(13, 4, 40))
    f = FILTERS[name](keys, 8)
    q = workload.uniform(keys, 0 if name == "point" else 32).unionByName(workload.correlated(keys, 64, 8).withColumn("qid", -F.col("qid") - 1))
    a, b = ({r.qid: r.maybe for r in f.answer(q, path=path).collect()} for path in ("broadcast", "shuffle"))
    assert a == b and len(set(a.values())) == 2


@pytest.mark.parametrize("bits", [4, 8, 12, 16])
def test_bloom_rates_follow_theory(spark, bits):
    n = 20_000
    entries, others = spark.range(n).select((F.col("id") * 977).alias("x")), spark.range(100_000).select((F.col("id") * 977 + 13).alias("x"))
    got = bit_set(entries, hashes(bits * n, n), bits * n).passes(others).count() / 100_000
    want = 0.6185**bits
    assert abs(got - want) <= 0.2 * want + 3 * (want / 100_000) ** 0.5


def test_words_and_all_their_places(spark):
    rows = spark.range(500).select(F.col("id").alias("x"), F.lit(5).cast("long").alias("word"))
    w = words_of([(rows, 3)], 2, 4_000)
    for path in ("broadcast", "shuffle"):
        assert w.lookup(rows.select("x"), 3, path).where("word & 5 = 5").count() == 500


@pytest.mark.parametrize("values", [[5], [5, 9], list(range(1, 11)), [0, 2**60, 2**61 - 1], [7, 7, 7]])
def test_edge_key_sets(spark, values):
    keys = extract(spark.createDataFrame([(v,) for v in values] + [(None,)], "k bigint"), F.col("k"))
    f = dsf.build(keys, 12)
    asked = ranges(spark, [(min(values) - 2, min(values) - 1), (max(values) + 1, max(values) + 5), (min(values), max(values)), *[(v, v) for v in values]])
    got = {r.qid: r.maybe for r in f.answer(asked).collect()}
    assert got[0] is False and got[1] is False and all(got[i] for i in range(2, len(got)))


def test_empty_key_set_denies_all(spark):
    f = dsf.build(keys_of(spark, []), 12)
    assert [r.maybe for r in f.answer(ranges(spark, [(1, 2)]), "shuffle").collect()] == [False]
    assert [r.maybe for r in f.answer(ranges(spark, [(1, 2)])).collect()] == [False]


def test_bad_ranges_raise(spark):
    f = dsf.build(keys_of(spark, [1, 5, 9]), 12)
    with pytest.raises(Exception, match="no range"):
        f.answer(ranges(spark, [(5, 4)])).collect()
    assert [r.maybe for r in f.answer(ranges(spark, [(5, 4), (5, 5)]), strict=False).orderBy("qid").collect()] == [None, True]


def test_paths_agree_and_decide_matches(spark):
    values = clustered(3)
    keys = keys_of(spark, values)
    rnd = random.Random(5)
    rows = [(a := rnd.randrange(-10, 8_100_000), a + rnd.randrange(300)) for _ in range(400)] + [(v + 1, v + 4) for v in values[:200]]
    f, q = dsf.build(keys, 8), ranges(spark, rows)
    by = [{r.qid: r.maybe for r in f.answer(q, path).collect()} for path in ("shuffle", "broadcast", "batches")]
    assert by[0] == by[1] == by[2]
    truth = {i: any(a <= v <= b for v in values) for i, (a, b) in enumerate(rows)}
    assert all(by[0][i] for i, hit in truth.items() if hit)


def test_choice_is_the_least_of_all_thresholds(spark):
    values = clustered(2, 5, 40)
    keys = keys_of(spark, values)
    cands = segments.candidates(keys, 12)
    best = segments.choose(cands)
    rows = [r for r in cands.collect() if r.cost is not None]
    assert best.cost == min(r.cost for r in rows) and best.cuts == 4


def test_widest_gaps_are_optimal_for_a_fixed_number(spark):
    for seed in range(5):
        values = sorted(random.Random(seed).sample(range(500), 9))
        for m in (1, 2, 3):
            cost, _ = segments.exhaustive(values, m)
            gaps = sorted((b - a for a, b in zip(values[:-1], values[1:], strict=True)), reverse=True)
            assert cost == pytest.approx((values[-1] - values[0] - sum(gaps[:m])) ** 2)


def test_workload_bits_beat_random_shares():
    rng = np.random.default_rng(0)
    p, length, total = rng.dirichlet(np.ones(6)), rng.integers(10, 1000, 6), 5000
    share = np.sqrt(p * length)
    best = (p * length / (total * share / share.sum())).sum()
    assert all(best <= (p * length / (total * s)).sum() + 1e-9 for s in rng.dirichlet(np.ones(6), 1000))


def test_bits_fit_the_budget(spark):
    keys = keys_of(spark, clustered(4))
    for bpk in (6, 12, 18, 30):
        assert dsf.build(keys, bpk).space().first().bpk <= bpk + 0.5


def test_codec_round_trip():
    rng = np.random.default_rng(1)
    for n, top in ((1, 10), (64, 64), (64, 10**6), (50, 2**50)):
        pos = np.sort(rng.choice(top, n, replace=False)) if top < 10**7 else np.sort(rng.integers(0, top, n))
        low, lows, highs = bitmap.encode_positions(pos)
        assert (bitmap.decode_positions(int(pos[0]), n, low, lows, highs) == pos).all()


def test_universe_fits_its_bits(spark):
    rows = [(bits, n) for bits in range(2, 3000, 37) for n in (1, 7, 64, 301)]
    df = spark.createDataFrame(rows, "bits bigint, n bigint").withColumn("u", ef_universe(F.col("bits"), F.col("n")))
    assert all(r.u == ef_universe_of(r.bits, r.n) for r in df.collect())
    assert df.where((F.col("u") > 0) & (ef_bits(F.col("n"), F.col("u")) > F.col("bits") + 1)).count() == 0


def test_codes_keep_order(spark):
    words = ["", "a", "ab", "b", "zebra", "é"]
    df = spark.createDataFrame([(w,) for w in words], "w string").select("w", encode(F.col("w"), "string").alias("k"))
    got = [r.k for r in df.collect()]
    assert got == sorted(got)
    row = spark.range(1).select(lcp(F.lit(12), F.lit(13), 4).alias("a"), lcp(F.lit(3), F.lit(3), 4).alias("b")).first()
    assert (row.a, row.b) == (3, 4)


@pytest.mark.parametrize("kind", ["dsf", "hybrid"])
def test_updates_keep_live_keys(spark, kind):
    values = clustered(6)
    base, new, old = values[::2], [v for v in values[1::2]] + [-50, 9_000_000, 500_000], values[::6]
    f = FILTERS[kind](keys_of(spark, base), 10)
    f = update.delete(update.insert(f, frame(spark, new)), frame(spark, old))
    live = sorted((set(base) | set(new)) - set(old))
    assert sorted(r.k for r in f.keys.df.collect()) == live
    asked = ranges(spark, [(v, v) for v in live])
    for path in ("broadcast", "shuffle") + (("batches",) if kind == "dsf" else ()):
        assert all(r.maybe for r in f.answer(asked, path).collect())
    segs = f.segments.df.orderBy("beg").collect()
    assert all(r.beg <= r.end for r in segs) and all(x.end < y.beg == x.nxt for x, y in zip(segs[:-1], segs[1:], strict=True))
    assert update.needs_rebuild(f).count() == 1


def test_changes_of_boundaries_and_repeated_changes(spark):
    values = clustered(16, 3, 30)
    f = dsf.build(keys_of(spark, values), 16)
    ends = [x for r in f.segments.df.collect() for x in (r.beg, r.end)]
    feed = [(i, "delete", v) for i, v in enumerate(ends)] + [(100 + i, "insert", v + 1) for i, v in enumerate(ends)] + [(300, "insert", ends[0]), (301, "delete", ends[0]), (302, "insert", None)]
    got = update.apply(f, spark.createDataFrame(feed, "seq bigint, op string, k bigint"))
    live = (set(values) - set(ends)) | {v + 1 for v in ends}
    assert {r.k for r in got.keys.df.collect()} == live
    assert all(r.maybe for r in got.answer(ranges(spark, [(v, v) for v in live])).collect())


def test_deleting_a_segment_drops_it_and_an_emptied_filter_takes_keys(spark):
    values = clustered(7, 3, 20)
    f = dsf.build(keys_of(spark, values), 24)
    got = update.delete(f, frame(spark, [v for v in values if v < 1_000_000]))
    assert got.segments.low >= 1_000_000
    none = update.delete(got, frame(spark, values))
    assert none.segments.n == 0 and not any(r.maybe for r in none.answer(ranges(spark, [(v, v) for v in values])).collect())
    back = update.insert(none, frame(spark, [5, 100, 700]))
    assert all(r.maybe for r in back.answer(ranges(spark, [(5, 5), (100, 100), (700, 700), (50, 120)])).collect())


def test_shards_do_not_change_a_filter(spark):
    values = clustered(14, 5, 80)
    q = ranges(spark, [(a := i * 9_973 % 5_100_000, a + i % 400) for i in range(600)] + [(v, v) for v in values[::7]])
    seen = []
    for shards in (1, 4, 16):
        keys = keys_of(spark, values, shards)
        assert [r.k for r in keys.rows().orderBy("rank").collect()] == values and keys.n == len(values)
        f = dsf.build(keys, 9)
        for path in ("shuffle", "broadcast"):
            seen.append({r.qid: (r.maybe, r.reason) for r in f.answer(q, path).collect()})
    assert all(x == seen[0] for x in seen)


def test_axes_carry_over_shard_edges(spark):
    values = [1, 2, 5, 9, 14, 20, 27, 35, 44, 54]
    a = axis(spark.createDataFrame([(v, 2 * v) for v in values], "k bigint, w bigint"), "k", 4)
    assert len(a.ids) > 1
    assert {r.k: r.next_k for r in following(a, ["k"]).collect()} == dict(zip(values, [*values[1:], None], strict=True))
    total = {r.k: r.s for r in running(a.df.select("k", "w"), "k", {"s": F.col("w")}, parts=4).collect()}
    assert [total[v] for v in values] == np.cumsum([2 * v for v in values]).tolist()
    down = {r.k: r.s for r in running(a.df.select("k", "w"), "k", {"s": F.lit(1)}, parts=3, desc=True).collect()}
    assert [down[v] for v in values] == list(range(10, 0, -1))
    x = spark.range(-3, 60).select(F.col("id").alias("x"))
    for forward in (False, True):
        want = {v: (min((k for k in values if k >= v), default=None) if forward else max((k for k in values if k <= v), default=None)) for v in range(-3, 60)}
        for path, salts in (("broadcast", 1), ("shuffle", 1), ("shuffle", 3)):
            got = {r.x: r.w for r in asof(x, a, "x", ["w"], "s", forward, path, salts).select("x", F.col("s.w").alias("w")).collect()}
            assert got == {v: None if k is None else 2 * k for v, k in want.items()}


def test_hybrid_estimate_is_no_worse_than_its_parts(spark):
    row = hsf.robustness(keys_of(spark, clustered(8)), 8).first()
    assert row.hybrid <= min(row.learned, row.prefix) + 1e-12


def test_hybrid_tries_cut_sets_of_every_size(spark):
    values = [0]
    for i in range(6_000):
        values.append(values[-1] + 1_000_000 - i)
    keys = keys_of(spark, values)
    tried = hsf.thresholds(keys, 160)
    assert min(g for g in tried if g is not None) == 1_000_000 - 5_999 and 14 <= len(tried) <= 15
    sizes = {r.cand: r["count"] for r in hsf.candidates(keys, [None, 999_000, 1_000_000 - 5_999]).groupBy("cand").count().collect()}
    assert sizes[-1] == 1 and sizes[999_000] == 1_002 and sizes[1_000_000 - 5_999] == 6_001


def test_hybrid_shares_its_net_budget(spark):
    rnd = random.Random(21)
    values = sorted({rnd.randrange(10**9) for _ in range(400)} | {10**12 + rnd.randrange(3_000) for _ in range(1_500)} | {10**13 + rnd.randrange(10**11) for _ in range(300)})
    keys = keys_of(spark, values)
    q = workload.uniform(keys, 32).unionByName(workload.correlated(keys, 1_024, 32).withColumn("qid", -F.col("qid") - 1))
    for bpk in (8,):
        f = hsf.build(keys, bpk)
        assert f.space().first().bpk <= bpk
        rates = [misses(g, q, keys).fp for g in (f, dsf.build(keys, bpk), prefix.trie_bloom(keys, keys.n * bpk))]
        assert rates[0] <= 1.5 * min(rates[1:]) + 30


def test_store_seeks_find_what_is_there(spark):
    values = clustered(9)
    keys = keys_of(spark, values)
    store = runs.Store.of(keys, (1, 2, 5))
    q = ranges(spark, [(v - 2, v + 2) for v in values[::20]] + [(700_000, 700_100), (0, 3_000_000)])
    want = sorted((i, v) for i, (a, b) in enumerate([(v - 2, v + 2) for v in values[::20]] + [(700_000, 700_100), (0, 3_000_000)]) for v in values if a <= v <= b)
    for s in (store, store.filtered(lambda k, b, _: dsf.build(k, b), 12), store.filtered(lambda k, b, _: dsf.build(k, b), 12).compact(1)):
        assert sorted((r.qid, r.k) for r in runs.seek(s, q).collect()) == want
        assert runs.reads(s, q).where("read < useful or asked < read").count() == 0
    assert len(store.levels[2].rows().first().payload) == runs.PAYLOAD


def test_stream_gives_the_batch_answer(spark, tmp_path):
    from rangesieve.streaming.filters import Maintained, follow

    values = clustered(10, 4, 30)
    feed = [(i, "insert", v + 1) for i, v in enumerate(values[:40])] + [(100 + i, "delete", v) for i, v in enumerate(values[:10])]
    df = spark.createDataFrame(feed, "seq bigint, op string, k bigint").withColumn("ts", F.timestamp_seconds(F.col("seq") + 86_400))  # at the epoch itself a row counts as late
    df.write.parquet(str(tmp_path / "feed"))
    m = Maintained(spark, str(tmp_path / "filter"), 12, most=0.0)
    m.start(keys_of(spark, values))
    follow(spark.readStream.schema(df.schema).parquet(str(tmp_path / "feed")), m, str(tmp_path / "cp")).awaitTermination()
    want = update.apply(dsf.build(keys_of(spark, values), 12), df.select("seq", "op", "k")).keys.df.select("k")
    got = m.filter().keys.df.select("k")
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0
    assert all(r.maybe for r in m.filter().answer(got.select(F.col("k").alias("qid"), F.col("k").alias("l"), F.col("k").alias("r"))).collect())


def test_one_filter_over_windows(spark):
    from rangesieve.streaming.filters import window_filters

    rows = [(f"2024-01-0{1 + i % 5} 0{i % 9}:{i % 60:02d}:07",) for i in range(120)]
    events = spark.createDataFrame(rows, "s string").select(F.to_timestamp("s").alias("ts"))
    for slide in (None, "12 hours"):
        f = window_filters(events, 16, "1 day", slide)
        w = events.select(F.window("ts", "1 day", slide) if slide else F.window("ts", "1 day"), F.unix_micros("ts").alias("t"))
        hit = w.select(F.monotonically_increasing_id().alias("qid"), F.col("window.start").alias("start"), F.col("t").alias("l"), F.col("t").alias("r"))
        assert f.ask(hit).where("not maybe").count() == 0
        miss = w.select(F.monotonically_increasing_id().alias("qid"), F.col("window.start").alias("start"), (F.col("t") + 36_000_000_000).alias("l"), (F.col("t") + 36_001_000_000).alias("r"))
        assert f.ask(miss).where("maybe").count() < w.count() / 2  # ten hours later no window has a key


def test_sql_surface_and_source(spark, tmp_path):
    from rangesieve.sources.surface import register

    values = clustered(11, 3, 30)
    keys = keys_of(spark, values)
    f = dsf.build(keys, 12).save(str(tmp_path / "f"))
    register(spark, {"f": f, "g": update.delete(f, frame(spark, values[:20]))})
    row = spark.sql(f"SELECT range_maybe('f', {values[3]}L, {values[3]}L).maybe AS f, range_maybe('g', {values[0]}L, {values[5]}L).reason AS g").first()
    assert row.f is True and row.g in ("outside", "gap")
    level = runs.flush(frame(spark, values), 3, str(tmp_path / "r"))
    got = spark.read.format("sorted_runs").option("path", level.path).load()
    assert sorted(r.k for r in got.collect()) == values
    assert sorted(r.k for r in got.where(f"k >= {values[-5]}").collect()) == values[-5:]


def test_decide_without_segments():
    none = np.zeros(0, np.int64)
    maybe, reason = decide({c: none for c in ("beg", "end", "n_inner", "alpha", "offset")}, none, np.array([1]), np.array([2]))
    assert not maybe[0] and reason[0] == "outside"


def test_pruned_filter_beats_adjoined_on_clusters(spark):
    keys = keys_of(spark, clustered(12, 10, 200))
    q = workload.uniform(keys, 32).unionByName(workload.correlated(keys, 16, 4).withColumn("qid", -F.col("qid") - 1))
    assert misses(dsf.build(keys, 8), q, keys).fp <= misses(adjoined.build(keys, 8), q, keys).fp


def test_session_windows_cut_like_a_threshold(spark):
    stamps = sorted({random.Random(3).randrange(0, 10**11) for _ in range(300)} | {5 * 10**8, 11 * 10**8})
    keys = keys_of(spark, stamps)
    e = frame(spark, stamps).select(F.timestamp_micros("k").alias("ts"))
    want = {(r.a, r.z) for r in e.groupBy(F.session_window("ts", "10 minutes")).agg(F.unix_micros(F.min("ts")).alias("a"), F.unix_micros(F.max("ts")).alias("z")).collect()}
    assert {(r.beg, r.end) for r in segments.build(keys, segments.Choice(600_000_001)).df.collect()} == want
