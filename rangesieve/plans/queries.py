"""Every method, baseline, measure and workload as a named query, with its SQL where SQL can say it."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import oracle as o
from ..baselines import adjoined, prefix
from ..functions.columns import mix
from ..functions.settle import keep, lent, no_shuffles_left, settle
from ..operators import bitmap, dsf, estimate, exact, hsf, segments, update
from ..operators.axis import asof, small
from ..operators.keys import Keys, adjacent, of_rows, top_gaps
from ..sources import runs
from ..sources.keysets import KEYSETS
from ..sources.keysets import load as load_keys
from . import measure, workload

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
SHORT, LONG, VERY_LONG = (workload.LENGTHS[n] for n in ("short", "long", "very_long"))
GRID = (4, 6, 8, 10, 12, 14, 16, 18)
TABLE = (8, 10, 12, 14, 16, 18)
SETS = ("T_EVENT", "N_CLT", "H_OFFSET", "C_SUPP")  # near uniform with bursts, normal, heavy tail, clusters
_HELD: dict[tuple, object] = {}


def held(spark: SparkSession, key: tuple, make: Callable[[], object]):
    """Settled tables that several queries of one session share: keys of a set, ranges with their truth."""
    return keep(_HELD, (spark.sparkContext.applicationId, *key), make)


def load(spark: SparkSession, d: str, name: str) -> Keys:
    return held(spark, (d, name), lambda: load_keys(spark, d, name))


def asked(spark: SparkSession, d: str, name: str, longest: int = SHORT) -> DataFrame:
    """Uniform ranges over a key set, with their truth."""
    keys = load(spark, d, name)
    return held(spark, (d, name, longest), lambda: measure.truth(workload.uniform(keys, longest), keys))


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def taken_now(few: DataFrame) -> DataFrame:
    """A handful of rows of counts, computed at once: what they shuffle has gone before the next filter is asked."""
    with no_shuffles_left(few.sparkSession):
        return few.sparkSession.createDataFrame(few.collect(), few.schema)


# ------------------------------------------------------------------ keys and gaps


@query(" UNION ALL ".join(f"SELECT '{n}' AS keyset, * FROM (WITH {o.keys(n)} SELECT count(*) AS n, min(k) AS low, max(k) AS high FROM keys)" for n in KEYSETS))
def keyset_bounds(spark: SparkSession, d: str) -> DataFrame:
    return small([(n, (k := load(spark, d, n)).n, k.low, k.high) for n in KEYSETS], "keyset string, n long, low long, high long", spark.range(1))


@query(o.chain(o.keys("C_SUPP"), o.GAPS, "SELECT k, gap, rank FROM (SELECT k, gap, row_number() OVER (ORDER BY gap DESC, k) AS rank FROM gaps WHERE gap IS NOT NULL) WHERE rank <= 100"))
def widest_gaps(spark: SparkSession, d: str) -> DataFrame:
    return top_gaps(adjacent(load(spark, d, "C_SUPP")), 100).select("k", "gap", F.col("rank").cast("long").alias("rank"))


@query(o.chain(o.keys("S_LEN"), o.GAPS, o.HIST, "SELECT * FROM hist"))
def gap_tie_histogram(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "S_LEN").histogram()


# ------------------------------------------------------------------ choosing and building


def _choices(tau: str | float) -> tuple[Query, str]:
    cases = [(n, b) for n in ("C_SUPP", "V_EVENT", "S_LEN") for b in (8, 12)]

    def run(spark: SparkSession, d: str) -> DataFrame:
        made = [(n, b, segments.choose(segments.candidates(load(spark, d, n), b, tau=tau))) for n, b in cases]
        return small([(n, b, c.cuts, -1 if c.threshold is None else c.threshold) for n, b, c in made], "keyset string, bpk int, cuts long, threshold long", spark.range(1))

    sql = " UNION ALL ".join(f"SELECT '{n}' AS keyset, {b} AS bpk, * FROM ({o.chain(o.keys(n), o.DOMAIN, o.GAPS, o.HIST, o.choice(b, tau), 'SELECT cuts, coalesce(threshold, -1) AS threshold FROM choice')})" for n, b in cases)
    return run, sql


for _name, _tau in (("cut_choice_ef", "ef"), ("cut_choice_linear", 1.0)):
    _run, _sql = _choices(_tau)
    query(_sql, _name)(_run)

SEG_COLS = ["seg_id", "beg", "end", "n_keys", "n_inner", "alpha", "offset"]
SEG_SQL = 'SELECT seg_id, b AS beg, e AS "end", n_keys, n_inner, alpha, off AS "offset" FROM segs'


@query(o.chain(*o.filter_sql("C_SUPP", 12), SEG_SQL))
def segments_shared_bits(spark: SparkSession, d: str) -> DataFrame:
    return built(spark, d, "dsf", "C_SUPP", 12).segments.df.select(*SEG_COLS)


@query(o.chain(*o.filter_sql("V_EVENT", 8, "equal"), SEG_SQL))
def segments_equal_bits(spark: SparkSession, d: str) -> DataFrame:
    return dsf.build(load(spark, d, "V_EVENT"), 8, assign="equal").segments.df.select(*SEG_COLS)


@query(o.chain(o.keys("V_EVENT"), o.DOMAIN, o.GAPS, o.HIST, o.choice(8), o.queries("correlated", 4, 8), o.segments(8, "by_workload"), SEG_SQL))
def segments_workload_bits(spark: SparkSession, d: str) -> DataFrame:
    keys = load(spark, d, "V_EVENT")
    return dsf.build(keys, 8, assign="by_workload", queries=workload.correlated(keys, 8, 4)).segments.df.select(*SEG_COLS)


@query()
def cut_choice_workload(spark: SparkSession, d: str) -> DataFrame:
    """The cut set chosen for a known workload, beside the one for uniform ranges."""
    keys = load(spark, d, "S_LEN")
    known, plain = segments.choose_workload(keys, workload.correlated(keys, 8, 4), 12, 6), segments.choose(segments.candidates(keys, 12))
    return small([("known", known.cuts, known.threshold), ("uniform", plain.cuts, plain.threshold)], "workload string, cuts long, threshold long", spark.range(1))


_TEN = "WITH {k}, g AS (SELECT k, CASE WHEN k - lag(k) OVER (ORDER BY k) > 600000000 THEN 1 ELSE 0 END AS new FROM keys), s AS (SELECT k, sum(new) OVER (ORDER BY k ROWS UNBOUNDED PRECEDING) AS id FROM g) SELECT CAST(id AS BIGINT) AS seg_id, min(k) AS beg, max(k) AS \"end\", count(*) AS n_keys FROM s GROUP BY id".format(k=o.keys("T_EVENT"))


@query(_TEN)
def cut_at_threshold(spark: SparkSession, d: str) -> DataFrame:
    """Cuts at gaps over ten minutes: what a session window with that gap gives."""
    return segments.build(load(spark, d, "T_EVENT"), segments.Choice(600_000_001)).df.select("seg_id", "beg", "end", "n_keys")


@query(o.chain(o.keys("V_EVENT"), o.GAPS, o.HIST, "SELECT coalesce(max(cuts), 0) AS cuts, min(gap) AS threshold FROM hist WHERE cuts <= 20"))
def fixed_cuts(spark: SparkSession, d: str) -> DataFrame:
    c = segments.fixed_cuts(load(spark, d, "V_EVENT"), 20)
    return small([(c.cuts, c.threshold)], "cuts long, threshold long", spark.range(1))


@query(o.chain(*o.filter_sql("V_EVENT", 8), "SELECT p AS pos, cnt FROM pos"))
def bitmap_positions(spark: SparkSession, d: str) -> DataFrame:
    return built(spark, d, "dsf", "V_EVENT", 8).positions.df.select("pos", "cnt")


@query(o.chain(*o.filter_sql("C_SUPP", 12), o.batches(), "SELECT bid AS batch_id, first_pos, last_pos, n, bits FROM coded"))
def bitmap_batches(spark: SparkSession, d: str) -> DataFrame:
    return bitmap.batch_bits(bitmap.batch(built(spark, d, "dsf", "C_SUPP", 12).positions)).select("batch_id", "first_pos", "last_pos", F.col("n").cast("long").alias("n"), "bits")


@query(o.chain(*o.filter_sql("C_SUPP", 12), "SELECT p AS pos FROM pos"))
def bitmap_codec_round_trip(spark: SparkSession, d: str) -> DataFrame:
    """Every position, read back from the compressed batches."""
    return bitmap.decode_batches(bitmap.encode_batches(bitmap.batch(built(spark, d, "dsf", "C_SUPP", 12).positions))).select(F.explode("pos").alias("pos"))


@query(o.chain(*o.filter_sql("V_EVENT", 8), "SELECT p // 32768 + 1 AS bucket, CAST(count(*) AS BIGINT) AS bits FROM pos GROUP BY 1"))
def bitmap_raw(spark: SparkSession, d: str) -> DataFrame:
    return bitmap.raw(built(spark, d, "dsf", "V_EVENT", 8).positions.df).select("bucket", F.bitmap_count("bits").alias("bits"))


# ------------------------------------------------------------------ answers


def _workload(kind: str, longest: int) -> Callable[[Keys], tuple[Keys, DataFrame]]:
    def make(keys: Keys) -> tuple[Keys, DataFrame]:
        if kind == "real":
            return workload.real(keys, longest)
        return keys, workload.uniform(keys, longest) if kind == "uniform" else workload.correlated(keys, 1_024, longest)

    return make


def _answers(name: str, bpk: int, kind: str, longest: int, path: str = "auto") -> tuple[Query, str]:
    def run(spark: SparkSession, d: str) -> DataFrame:
        keys, q = _workload(kind, longest)(load(spark, d, name))
        got = dsf.build(keys, bpk).answer(q, path)
        # a batch that is met as a whole decides without a bit of its own
        return got.select("qid", "maybe", F.when(F.col("reason") == "batch", "bit").otherwise(F.col("reason")).alias("reason"))

    head = o.real_keys(name) if kind == "real" else o.keys(name)
    return run, o.chain(head, *o.filter_sql(name, bpk)[1:], o.queries(kind, longest), o.ANSWERS, "SELECT qid, maybe, reason FROM ans")


for _name, _case in {
    "answers_point": ("C_SUPP", 8, "uniform", 0), "answers_short": ("C_SUPP", 8, "uniform", SHORT), "answers_tiny": ("V_EVENT", 8, "uniform", 16),
    "answers_long": ("T_EVENT", 8, "uniform", LONG), "answers_correlated": ("T_EVENT", 10, "correlated", SHORT), "answers_real": ("C_SUPP", 10, "real", SHORT),
    "answers_by_shuffle": ("V_EVENT", 8, "uniform", SHORT, "shuffle"), "answers_by_batches": ("V_EVENT", 8, "uniform", SHORT, "batches"),
}.items():
    _run, _sql = _answers(*_case)
    query(_sql, _name)(_run)

_MIXED = "q AS (SELECT k * 2 AS qid, l, l AS r FROM (SELECT k, low + " + o.draw("k", 1) + " % greatest(1, high - low) AS l FROM keys, dom) UNION ALL SELECT k * 2 + 1, l, l + 1 + " + o.mix("k", 43) + " % 16384 FROM (SELECT k, low + " + o.draw("k", 3) + " % greatest(1, high - low - 16384) AS l FROM keys, dom))"


def _mixed(keys: Keys) -> DataFrame:
    return workload.mixed(workload.uniform(keys, 0, 1), workload.uniform(keys, VERY_LONG, 3))


@query(o.chain(*o.filter_sql("N_CLT", 10), _MIXED, o.ANSWERS, "SELECT qid, maybe, reason FROM ans"))
def answers_mixed(spark: SparkSession, d: str) -> DataFrame:
    keys = load(spark, d, "N_CLT")
    return dsf.build(keys, 10).answer(_mixed(keys)).select("qid", "maybe", "reason")


@query(o.chain(*o.filter_sql("C_SUPP", 12), o.queries("uniform", SHORT), o.ANSWERS, "SELECT reason, count(*) AS n FROM ans GROUP BY ROLLUP (reason)"))
def exit_reasons(spark: SparkSession, d: str) -> DataFrame:
    return measure.reasons(built(spark, d, "dsf", "C_SUPP", 12).answer(asked(spark, d, "C_SUPP")))


@query(o.chain(o.keys("T_EVENT"), o.DOMAIN, o.queries("uniform", SHORT), o.TRUTH, "SELECT qid, nonempty FROM truth"))
def exact_emptiness(spark: SparkSession, d: str) -> DataFrame:
    keys = load(spark, d, "T_EVENT")
    return exact.nonempty(workload.uniform(keys, SHORT), keys, "shuffle").select("qid", "nonempty")


@query(o.chain(o.keys("S_LEN"), o.DOMAIN, o.queries("uniform", 16), "SELECT qid, EXISTS (SELECT 1 FROM keys WHERE keys.k BETWEEN q.l AND q.r) AS nonempty FROM q"))
def exact_emptiness_theta(spark: SparkSession, d: str) -> DataFrame:
    keys = load(spark, d, "S_LEN")
    return exact.theta(workload.uniform(keys, 16), keys.df)


def _shards_sql() -> str:
    one = o.chain(*o.filter_sql("V_EVENT", 8), o.queries("uniform", SHORT), o.ANSWERS, o.TRUTH, "SELECT " + o.FPR)
    return f"SELECT s AS shards, x.* FROM ({one}) x, (SELECT unnest([1, 4, 16]) AS s)"


@query(_shards_sql())
def shards_agree(spark: SparkSession, d: str) -> DataFrame:
    """The same rates with keys in 1, 4 and 16 shards: cuts, bits and look-ups cross shard edges."""
    out = []
    for n in (1, 4, 16):
        keys = load_keys(spark, d, "V_EVENT", n)
        q = exact.nonempty(workload.uniform(keys, SHORT), keys, "shuffle")
        out.append(measure.fpr(dsf.build(keys, 8).answer(q, "shuffle"), shards=n))
    return union(out)


# ------------------------------------------------------------------ rates

Make = Callable[[Keys, int, DataFrame], object]
FILTERS: dict[str, Make] = {
    "dsf": lambda keys, bpk, q: dsf.build(keys, bpk),
    "hybrid": lambda keys, bpk, q: hsf.build(keys, bpk),
    "adjoined": lambda keys, bpk, q: adjoined.build(keys, bpk),
    "trie": lambda keys, bpk, q: prefix.trie(keys, bpk),
    "trie_bloom": lambda keys, bpk, q: prefix.trie_bloom(keys, keys.n * bpk, sample=sampled(keys, q)),
    "stack_bloom": lambda keys, bpk, q: prefix.stack_bloom(keys, bpk, sample=sampled(keys, q)),
    "tree_bloom": lambda keys, bpk, q: prefix.tree_bloom(keys, bpk, sample=sampled(keys, q)),
    "dyadic_bloom": lambda keys, bpk, q: prefix.dyadic_bloom(keys, bpk),
}


def sampled(keys: Keys, q: DataFrame) -> DataFrame:
    """The sample of a key set's ranges, written down once."""
    return keep(keys.held, ("__sample", q), lambda: settle(workload.sample(q)))


def built(spark: SparkSession, d: str, label: str, name: str, bpk: int):
    """A filter of FILTERS, built once a session; samples are of the short ranges."""
    return held(spark, (d, name, label, bpk), lambda: FILTERS[label](load(spark, d, name), bpk, asked(spark, d, name)))


@contextmanager
def borrowed(spark: SparkSession, d: str, label: str, name: str, bpk: int) -> Iterator[object]:
    """The filter that the session has built; else one that goes when it has been asked. What the key set itself keeps stays."""
    keys, q = load(spark, d, name), asked(spark, d, name)
    if (spark.sparkContext.applicationId, d, name, label, bpk) in _HELD:
        yield built(spark, d, label, name, bpk)
        return
    keys.histogram(), estimate.distance_cdf(keys)
    with lent(spark):
        yield FILTERS[label](keys, bpk, q)


def taken(filter_: object, n: int) -> float:
    """Bits for each key that a filter takes, by its own account."""
    s = filter_.space()
    return round(s.first().bpk if isinstance(s, DataFrame) else s / max(n, 1), 4)


def _rates(make: Callable[[Keys, int], object] | None, cases: list[tuple[str, int]], label: str, longest: int = SHORT) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        of = lambda n, b: make(load(spark, d, n), b) if make else built(spark, d, label, n, b)
        return union([taken_now(measure.fpr(of(n, b).answer(asked(spark, d, n, longest)), filter=label, keyset=n, bpk=b)) for n, b in cases])

    return run


def _rate_sql(label: str, cases: list[tuple[str, int]], middle: Callable[[str, int], list[str]]) -> str:
    return " UNION ALL ".join(f"SELECT '{label}' AS filter, '{n}' AS keyset, {b} AS bpk, * FROM ({o.chain(*middle(n, b), o.TRUTH, 'SELECT ' + o.FPR)})" for n, b in cases)


def _head(n: str, longest: int = SHORT) -> list[str]:
    return [o.keys(n), o.DOMAIN, o.queries("uniform", longest)]


def _dsf_sql(n: str, b: int, assign: str = "by_length") -> list[str]:
    return [*o.filter_sql(n, b, assign), o.queries("uniform", SHORT), o.ANSWERS]


def _adj_sql(n: str, b: int) -> list[str]:
    return [*_head(n), o.adjoined(b)]


def _trie_sql(n: str, b: int) -> list[str]:
    return [*_head(n), o.trie(b), o.TRIE_ANSWERS]


_T, _ONE = [("C_SUPP", 8), ("T_EVENT", 8), ("T_EVENT", 12)], [("T_EVENT", 8), ("T_EVENT", 12)]
for _name, _label, _cases, _make, _middle, _longest in (
    ("fpr_by_budget", "dsf", [("C_SUPP", b) for b in GRID], None, _dsf_sql, SHORT),
    ("fpr_by_keyset", "dsf", [(n, 8) for n in ("U_PRICE", "T_EVENT", "C_NATION", "V_EVENT", "H_OFFSET", "D_ORDER", "J_PROP")], None, _dsf_sql, SHORT),
    ("fpr_equal_bits", "equal", [("V_EVENT", 6), ("V_EVENT", 8), ("C_SUPP", 8)], lambda k, b: dsf.build(k, b, assign="equal"), lambda n, b: _dsf_sql(n, b, "equal"), SHORT),
    ("adjoined_fpr", "adjoined", [(n, b) for n in ("C_SUPP", "V_EVENT", "T_EVENT") for b in (8, 12)], None, _adj_sql, SHORT),
    ("trie_fpr", "trie", _T, None, _trie_sql, SHORT),
    ("trie_suffix_fpr", "trie4", _ONE, lambda k, b: prefix.trie(k, b, suffix=4), lambda n, b: [*_head(n), o.trie(None, 4), o.TRIE_ANSWERS], SHORT),
    ("point_bloom_fpr", "point_bloom", [("C_SUPP", 8), ("T_EVENT", 8)], lambda k, b: prefix.point_bloom(k, b), lambda n, b: [*_head(n, 0), o.point_bloom(b)], 0),
    ("stack_bloom_fpr", "stack_bloom", _ONE, lambda k, b: prefix.stack_bloom(k, b), lambda n, b: [*_head(n), o.stack_bloom(b, SHORT)], SHORT),
    ("stack_bloom_equal_fpr", "stack_bloom_equal", _ONE, lambda k, b: prefix.stack_bloom(k, b, "equal"), lambda n, b: [*_head(n), o.stack_bloom(b, SHORT, "equal")], SHORT),
    ("half_bloom_fpr", "half_bloom", _ONE, lambda k, b: prefix.trie_bloom(k, k.n * b, 0, k.width // 2), lambda n, b: [*_head(n), o.half_bloom(b)], SHORT),
):
    query(_rate_sql(_label, _cases, _middle), _name)(_rates(_make, _cases, _label, _longest))

query(_rate_sql("none", [("T_EVENT", 0)], lambda n, b: [*_head(n), "ans AS (SELECT qid, true AS maybe FROM q)"]), "no_filter_fpr")(_rates(lambda k, b: exact.NoFilter(), [("T_EVENT", 0)], "none"))
for _label in ("hybrid", "trie_bloom", "stack_bloom", "tree_bloom", "dyadic_bloom"):
    def _two_sets(spark: SparkSession, d: str, label: str = _label) -> DataFrame:
        out = []
        for n in ("C_SUPP", "T_EVENT"):
            keys, q = load(spark, d, n), asked(spark, d, n)
            f = built(spark, d, label, n, 10)
            out.append(taken_now(measure.fpr(f.answer(q), filter=label, keyset=n, bpk=10, taken=taken(f, keys.n))))
        return union(out)

    query(None, f"{_label}_sampled_fpr" if _label in ("trie_bloom", "stack_bloom", "tree_bloom") else f"{_label}_fpr")(_two_sets)
for _label, _make in (("trie_bloom", lambda k, b: prefix.trie_bloom(k, k.n * b)), ("tree_bloom", lambda k, b: prefix.tree_bloom(k, b)), ("stack_bloom_bottom", lambda k, b: prefix.stack_bloom(k, b, "bottom_only"))):
    query(None, f"{_label}_fpr")(_rates(_make, [("C_SUPP", 10), ("T_EVENT", 10)], _label))


def _lengths(keys: Keys) -> DataFrame:
    """Points, short, long, and points mixed with very long ranges, all in one table with ``wl``."""
    parts = {"point": workload.uniform(keys, 0), "short": workload.uniform(keys, SHORT), "long": workload.uniform(keys, LONG), "mixed": _mixed(keys)}
    return union([q.select(F.xxhash64("qid", F.lit(i)).alias("qid"), "l", "r", F.lit(n).alias("wl")) for i, (n, q) in enumerate(parts.items())])


def grid(spark: SparkSession, d: str, name: str, budgets: tuple[int, ...], filters: tuple[str, ...] = tuple(FILTERS)) -> DataFrame:
    """filter, keyset, bpk, taken, wl, n_neg, fp, fn, fpr_ppm: each filter once a budget, over ranges of all lengths."""
    keys = load(spark, d, name)
    q, short = held(spark, (d, name, "lengths"), lambda: measure.truth(_lengths(keys), keys)), asked(spark, d, name)
    # these stay; the tables of a filter go when it has been measured
    keys.histogram(), estimate.distance_cdf(keys), estimate.sample_powers(sampled(keys, short), keys)
    out = []
    for b in budgets:
        for label in filters:
            with lent(spark):
                f = FILTERS[label](keys, b, short)
                by = f.answer(q, path="ordered").groupBy("wl").agg(F.count(F.when(~F.col("nonempty"), 1)).alias("n_neg"), F.count(F.when(~F.col("nonempty") & F.col("maybe"), 1)).alias("fp"), F.count(F.when(F.col("nonempty") & ~F.col("maybe"), 1)).alias("fn"))
                out.append(taken_now(by.select(F.lit(label).alias("filter"), F.lit(name).alias("keyset"), F.lit(b).alias("bpk"), F.lit(taken(f, keys.n)).alias("taken"), "*", F.call_function("div", F.col("fp") * 1_000_000, F.greatest("n_neg", F.lit(1))).alias("fpr_ppm"))))
    return union(out)


def settled_grid(spark: SparkSession, d: str, name: str) -> DataFrame:
    return held(spark, (d, name, "grid"), lambda: settle(grid(spark, d, name, (8, 14))))


for _name in SETS:
    query(None, f"rates_{_name.lower()}")(lambda spark, d, name=_name: settled_grid(spark, d, name))


@query()
def hybrid_against_best(spark: SparkSession, d: str) -> DataFrame:
    """keyset, bpk, wl, ours_ppm, best, best_ppm, gain_pct: the hybrid against the best of all baselines, case by case."""
    by = ["keyset", "bpk", "wl"]
    rates = union([settled_grid(spark, d, n) for n in SETS])
    best = measure.best_case(rates, by, ["hybrid", "dsf"])
    ours = rates.where("filter = 'hybrid'").select(*by, F.col("fpr_ppm").alias("ours_ppm"))
    return ours.join(best, by).withColumn("gain_pct", F.when(F.col("best_ppm") > 0, F.round((F.col("best_ppm") - F.col("ours_ppm")) * 100.0 / F.col("best_ppm"), 4)))


@query()
def correlated_without_samples(spark: SparkSession, d: str) -> DataFrame:
    """Filters on correlated ranges with no sample given to any of them."""
    keys = load(spark, d, "T_EVENT")
    q = measure.truth(workload.correlated(keys, 1_024, SHORT), keys)
    made = {"dsf": lambda: dsf.build(keys, 12), "adjoined": lambda: adjoined.build(keys, 12), "hybrid": lambda: hsf.build(keys, 12), "trie": lambda: prefix.trie(keys, 12), "trie_bloom": lambda: prefix.trie_bloom(keys, keys.n * 12, 0, keys.width // 2), "stack_bloom": lambda: prefix.stack_bloom(keys, 12), "tree_bloom": lambda: prefix.tree_bloom(keys, 12), "dyadic_bloom": lambda: prefix.dyadic_bloom(keys, 12)}
    return union([measure.fpr(f().answer(q), filter=n, keyset="T_EVENT", bpk=12) for n, f in made.items()])


# ------------------------------------------------------------------ measures


@query(o.chain(*_adj_sql("C_SUPP", 12), 'SELECT seg_id, b AS beg, e AS "end", n_keys, alpha, off AS "offset" FROM segs'))
def adjoined_segments(spark: SparkSession, d: str) -> DataFrame:
    return built(spark, d, "adjoined", "C_SUPP", 12).intervals.df.select("seg_id", "beg", "end", "n_keys", "alpha", "offset")


@query(o.chain(*o.filter_sql("V_EVENT", 8), "SELECT seg_id, CAST(e - b AS DOUBLE) / alpha AS rho, CAST(e - b AS DOUBLE) / (SELECT sum(e - b) FROM segs WHERE alpha > 0) AS p FROM segs WHERE alpha > 0"))
def bit_span_resolution(spark: SparkSession, d: str) -> DataFrame:
    return measure.resolution(built(spark, d, "dsf", "V_EVENT", 8).segments.df)


@query(o.chain(o.keys("T_EVENT"), o.DOMAIN, o.queries("uniform", SHORT), "far AS (SELECT qid, least(l - lo.k, hi.k - r) AS x FROM q ASOF JOIN keys lo ON q.l >= lo.k ASOF JOIN keys hi ON q.l <= hi.k WHERE hi.k > r AND lo.k < l)", "SELECT x, CAST(sum(n) OVER (ORDER BY x) AS BIGINT) AS cum FROM (SELECT x, count(*) AS n FROM far GROUP BY x)"))
def correlation_cdf(spark: SparkSession, d: str) -> DataFrame:
    keys = load(spark, d, "T_EVENT")
    return measure.distance_cdf(measure.correlation_distance(workload.uniform(keys, SHORT), keys), keys.shards)


_PREDICT = [("T_EVENT", 6), ("T_EVENT", 8), ("H_OFFSET", 8)]
_PREDICT_SQL = "SELECT CAST(round(g.share * 1000000) AS BIGINT) AS predicted_ppm, f.fpr_ppm FROM (SELECT (SELECT count(*) FROM gaps WHERE gap <= floor(4 * rho)) / (SELECT count(*) FROM gaps WHERE gap IS NOT NULL)::DOUBLE AS share FROM (SELECT sum(CAST(e - b AS DOUBLE) * (e - b) / alpha) / sum(e - b) AS rho FROM segs WHERE alpha > 0)) g, (SELECT {fpr}) f".format(fpr=o.FPR)


@query(" UNION ALL ".join(f"SELECT '{n}' AS keyset, {b} AS bpk, * FROM ({o.chain(*_dsf_sql(n, b), o.TRUTH, _PREDICT_SQL)})" for n, b in _PREDICT))
def predicted_fpr(spark: SparkSession, d: str) -> DataFrame:
    """keyset, bpk, predicted_ppm (share of gaps at most 4 rho), fpr_ppm (measured)."""
    out = []
    for name, bpk in _PREDICT:
        keys = load(spark, d, name)
        f = built(spark, d, "dsf", name, bpk)
        length = (F.col("end") - F.col("beg")).cast("double")
        rho = f.segments.df.where("alpha > 0").agg((F.sum(length * length / F.col("alpha")) / F.sum(F.col("end") - F.col("beg"))).alias("rho"))
        guess = estimate.at_distance(rho, keys, F.col("rho"), "p").select(F.round(F.col("p") * 1_000_000).cast("long").alias("predicted_ppm"))
        real = measure.fpr(f.answer(asked(spark, d, name)), keyset=name, bpk=bpk).select("keyset", "bpk", "fpr_ppm")
        out.append(real.crossJoin(F.broadcast(guess)).select("keyset", "bpk", "predicted_ppm", "fpr_ppm"))  # one row each
    return union(out)


_BOUND = "SELECT round(s / span, 6) AS objective, round(span / bits, 6) AS bound FROM (SELECT sum(CAST(e - b AS DOUBLE) * CAST(e - b AS DOUBLE) / alpha) AS s, sum(CAST(e - b AS DOUBLE)) AS span, sum(alpha) AS bits FROM segs WHERE alpha > 0)"


@query(" UNION ALL ".join(f"SELECT '{n}' AS keyset, * FROM ({o.chain(*o.filter_sql(n, 8), _BOUND)})" for n in ("C_SUPP", "V_EVENT")))
def objective_bound(spark: SparkSession, d: str) -> DataFrame:
    return union([segments.lower_bound(built(spark, d, "dsf", n, 8).segments.df).select(F.lit(n).alias("keyset"), F.round("objective", 6).alias("objective"), F.round("bound", 6).alias("bound")) for n in ("C_SUPP", "V_EVENT")])


def _space(filter_: object, label: str, name: str, bpk: int) -> DataFrame:
    longs = [F.col(c).cast("long").alias(c) for c in ("n_keys", "seg_bits", "bitmap_bits", "head_bits")]
    return filter_.space().select(F.lit(label).alias("filter"), F.lit(name).alias("keyset"), F.lit(bpk).alias("bpk"), *longs)


def _space_sql(label: str, name: str, bpk: int, kcost: int, parts: list[str]) -> str:
    return f"SELECT '{label}' AS filter, '{name}' AS keyset, {bpk} AS bpk, * FROM ({o.chain(*parts, o.batches(), f'SELECT CAST((SELECT sum(n_keys) FROM segs) AS BIGINT) AS n_keys, CAST((SELECT count(*) FROM segs) * {kcost} AS BIGINT) AS seg_bits, CAST(coalesce(sum(bits), 0) AS BIGINT) AS bitmap_bits, CAST(count(*) * 64 AS BIGINT) AS head_bits FROM coded')})"


def _spaces_sql(names: tuple[str, ...], budgets: tuple[int, ...]) -> str:
    return " UNION ALL ".join([_space_sql("dsf", n, b, 192, o.filter_sql(n, b)) for n in names for b in budgets] + [_space_sql("adjoined", n, b, 128, _adj_sql(n, b)) for n in names for b in budgets])


def _spaces(spark: SparkSession, d: str, names: tuple[str, ...], budgets: tuple[int, ...]) -> DataFrame:
    return union([_space(built(spark, d, label, n, b), label, n, b) for label in ("dsf", "adjoined") for n in names for b in budgets])


@query(_spaces_sql(("C_SUPP", "T_EVENT"), (10,)))
def space_by_part(spark: SparkSession, d: str) -> DataFrame:
    return _spaces(spark, d, ("C_SUPP", "T_EVENT"), (10,))


_SAVED = "WITH s AS ({s}) SELECT a.keyset, a.bpk, round((a.bitmap_bits - b.bitmap_bits)::DOUBLE / a.n_keys, 6) AS saved, (b.seg_bits - a.seg_bits) AS metadata_bits FROM s a JOIN s b USING (keyset, bpk) WHERE a.filter = 'dsf' AND b.filter = 'adjoined'"


@query(_SAVED.format(s=_spaces_sql(("U_PRICE", *SETS[:3]), TABLE)))
def saved_bits_per_key(spark: SparkSession, d: str) -> DataFrame:
    """keyset, bpk, saved (bits a key by which the compressed bitmap is larger than that of adjoined
    intervals at the same budget), metadata_bits (what pruning saves of interval metadata)."""
    s = settle(_spaces(spark, d, ("U_PRICE", *SETS[:3]), TABLE))
    a, b = (s.where(F.col("filter") == f).select("keyset", "bpk", "n_keys", F.col("bitmap_bits").alias(f"bits_{f}"), F.col("seg_bits").alias(f"meta_{f}")) for f in ("dsf", "adjoined"))
    met = a.join(b.drop("n_keys"), ["keyset", "bpk"])
    return met.select("keyset", "bpk", F.round((F.col("bits_dsf") - F.col("bits_adjoined")) / F.col("n_keys"), 6).alias("saved"), (F.col("meta_adjoined") - F.col("meta_dsf")).alias("metadata_bits"))


_MODELS = [(n, 12) for n in SETS]


@query(" UNION ALL ".join(f"SELECT '{n}' AS keyset, * FROM ({o.chain(*o.filter_sql(n, b), 'SELECT (SELECT count(*) FROM segs) AS dsf, ((SELECT n FROM dom) + 99) // 100 AS adjoined')})" for n, b in _MODELS))
def models(spark: SparkSession, d: str) -> DataFrame:
    """Intervals that each learned filter records."""
    return small([(n, built(spark, d, "dsf", n, b).segments.n, built(spark, d, "adjoined", n, b).intervals.n) for n, b in _MODELS], "keyset string, dsf long, adjoined long", spark.range(1))


_PROBES = "SELECT 'dsf' AS filter, CAST(sum(CASE WHEN reason IN ('bit', 'clear') THEN 2 ELSE 0 END) AS BIGINT) AS probes FROM ans"


@query(f"SELECT * FROM ({o.chain(*_dsf_sql('T_EVENT', 10), _PROBES)}) UNION ALL SELECT * FROM ({o.chain(*_adj_sql('T_EVENT', 10), _PROBES.replace('dsf', 'adjoined'))}) UNION ALL SELECT * FROM ({o.chain(*_head('T_EVENT'), o.WIDTH, o.CLIPPED, 'SELECT ' + chr(39) + 'half_bloom' + chr(39) + ' AS filter, CAST(sum((cr >> CAST(w - w // 2 AS INT)) - (cl >> CAST(w - w // 2 AS INT)) + 1) AS BIGINT) AS probes FROM z, w')}) UNION ALL SELECT * FROM ({o.chain(*_head('T_EVENT'), o.CLIPPED, 'SELECT ' + chr(39) + 'whole_bloom' + chr(39) + ' AS filter, CAST(sum(cr - cl + 1) AS BIGINT) AS probes FROM z')})")
def probes(spark: SparkSession, d: str) -> DataFrame:
    """Positions or prefixes that each filter looks at: two for a learned one, whatever the length; one for each prefix in the range for a hashed one."""
    keys, q = load(spark, d, "T_EVENT"), asked(spark, d, "T_EVENT")
    two = F.sum(F.when(F.col("reason").isin("bit", "clear"), 2).otherwise(0)).cast("long").alias("probes")
    out = [f.answer(q).agg(two).select(F.lit(n).alias("filter"), "probes") for n, f in ((n, built(spark, d, n, "T_EVENT", 10)) for n in ("dsf", "adjoined"))]
    codes = prefix.domain_of(keys).clipped(q)
    for n, drop in (("half_bloom", keys.width - keys.width // 2), ("whole_bloom", 0)):
        out.append(codes.agg(F.sum(prefix.prefix("cr", drop) - prefix.prefix("cl", drop) + 1).alias("probes")).select(F.lit(n).alias("filter"), "probes"))
    return union(out)


@query(o.chain(o.keys("T_EVENT"), o.DOMAIN, "w AS (SELECT length(bin(high - low)) AS w, low FROM dom)", "SELECT t, count(DISTINCT (k - low) >> CAST(w.w - t AS INT)) AS n FROM keys, w, (SELECT unnest(range(0, 64)) AS t) WHERE t <= w.w GROUP BY t"))
def prefix_counts(spark: SparkSession, d: str) -> DataFrame:
    return estimate.prefix_counts(load(spark, d, "T_EVENT")).select(F.col("t").cast("long").alias("t"), "n")


@query(o.chain(o.keys("V_EVENT"), o.DOMAIN, o.trie(None), 'SELECT b AS beg, b + width - 1 AS "end", CAST(depth AS BIGINT) AS depth FROM lf'))
def trie_leaves(spark: SparkSession, d: str) -> DataFrame:
    return prefix.trie(load(spark, d, "V_EVENT"), 0, suffix=0).leaves.df.select("beg", "end", F.col("depth").cast("long").alias("depth"))


# ------------------------------------------------------------------ hybrid


@query()
def hybrid_types(spark: SparkSession, d: str) -> DataFrame:
    """The segments of a hybrid filter, by side."""
    return built(spark, d, "hybrid", "V_EVENT", 10).segments.df.select("seg_id", "beg", "end", "n_keys", "prefix", "alpha", "offset")


@query()
def kind_share(spark: SparkSession, d: str) -> DataFrame:
    """Segments and keys on each side of the hybrid, by budget."""
    return union([measure.kind_share(built(spark, d, "hybrid", "V_EVENT", b).segments.df).select(F.lit(b).alias("bpk"), "*") for b in (8, 10, 12)])


@query()
def hybrid_robustness(spark: SparkSession, d: str) -> DataFrame:
    """Estimates, and measured rates, of the hybrid and of each encoding alone within the same budget."""
    out = []
    for n in ("C_SUPP", "V_EVENT", "T_EVENT"):
        keys, q = load(spark, d, n), asked(spark, d, n)
        ppm_of = lambda f, q=q: taken_now(measure.fpr(f.answer(q))).first().fpr_ppm
        with borrowed(spark, d, "hybrid", n, 10) as f:
            ppm, guess = {"hybrid": ppm_of(f)}, taken_now(hsf.robustness(keys, 10, rows=f.held["steps"]))
        with borrowed(spark, d, "dsf", n, 10) as f:
            ppm["learned"] = ppm_of(f)
        with lent(spark):
            ppm["prefix"] = ppm_of(prefix.trie_bloom(keys, keys.n * 10))
        out.append(guess.select(F.lit(n).alias("keyset"), *[F.col(c).alias(f"{c}_estimate") for c in ppm], *[F.lit(v).alias(f"{k}_ppm") for k, v in ppm.items()]))
    return union(out)


@query()
def estimate_error(spark: SparkSession, d: str) -> DataFrame:
    """The hybrid's own estimate (learned, prefix, overall) beside its measured rate, and what it takes of its budget."""
    rows = []
    for n in ("C_SUPP", "V_EVENT", "T_EVENT"):
        keys = load(spark, d, n)
        for b in (8, 12):
            with borrowed(spark, d, "hybrid", n, b) as f:
                c = f.choice
                ppm = taken_now(measure.fpr(f.answer(asked(spark, d, n)))).first().fpr_ppm
                rows.append((n, b, float(c["rate_l"]), float(c["rate_p"]), float(c["est"]), int(ppm), taken(f, keys.n)))
    return small(rows, "keyset string, bpk int, learned double, prefix double, overall double, fpr_ppm long, taken double", spark.range(1))


# ------------------------------------------------------------------ comparisons

_M = [(n, b) for n in ("C_SUPP", "V_EVENT", "T_EVENT") for b in (8, 12)]
_METRICS = " UNION ALL ".join([_rate_sql("dsf", _M, _dsf_sql), _rate_sql("adjoined", _M, _adj_sql), _rate_sql("trie", _M, _trie_sql)])


def _metrics(spark: SparkSession, d: str) -> DataFrame:
    def make() -> DataFrame:
        out = []
        for n, b in _M:
            q = asked(spark, d, n)
            out += [measure.fpr(built(spark, d, label, n, b).answer(q), filter=label, keyset=n, bpk=b) for label in ("dsf", "adjoined", "trie")]
        return settle(union(out))

    return held(spark, (d, "metrics"), make)


@query(f"WITH m AS ({_METRICS}) SELECT a.keyset, a.bpk, a.fpr_ppm AS ours_ppm, b.fpr_ppm AS base_ppm, CASE WHEN b.fpr_ppm > 0 THEN round((b.fpr_ppm - a.fpr_ppm) * 100.0::DOUBLE / b.fpr_ppm, 4) END AS gain_pct FROM m a JOIN m b USING (keyset, bpk) WHERE a.filter = 'dsf' AND b.filter = 'adjoined'")
def improvement(spark: SparkSession, d: str) -> DataFrame:
    return measure.improvement(_metrics(spark, d), "dsf", "adjoined", ["keyset", "bpk"])


@query(f"WITH m AS ({_METRICS}) SELECT keyset, bpk, arg_min(filter, (fpr_ppm, filter)) AS best, min(fpr_ppm) AS best_ppm FROM m WHERE filter <> 'dsf' GROUP BY keyset, bpk")
def best_case(spark: SparkSession, d: str) -> DataFrame:
    return measure.best_case(_metrics(spark, d), ["keyset", "bpk"], ["dsf"])


@query(f"WITH m AS ({_METRICS}) SELECT filter, keyset, bpk, CAST(sum(fp) AS BIGINT) AS fp, CAST(sum(n_neg) AS BIGINT) AS n_neg, CAST(grouping_id(filter, keyset, bpk) AS BIGINT) AS level FROM m GROUP BY CUBE (filter, keyset, bpk)")
def metrics_cube(spark: SparkSession, d: str) -> DataFrame:
    return measure.summary(_metrics(spark, d), ["filter", "keyset", "bpk"])


# ------------------------------------------------------------------ updates


_PART = f"{o.mix('k', 35)} % 10"
_LIVE = f"live AS (SELECT k FROM keys WHERE {_PART} BETWEEN 2 AND 5 OR {_PART} >= 8)"


def _parts(keys: Keys) -> tuple[Keys, DataFrame, DataFrame]:
    """Keys to start from, keys to insert, keys to delete: by hash, so that any engine agrees."""
    part = F.pmod(mix("k", 35), F.lit(10).cast("long"))
    return of_rows(keys.df.where(part < 6), keys.shards), keys.df.where(part >= 8).select("k"), keys.df.where(part < 2).select("k")


def _denied(f, path: str) -> DataFrame:
    got = f.answer(f.keys.df.select(F.col("k").alias("qid"), F.col("k").alias("l"), F.col("k").alias("r")), path)
    return got.agg(F.count("*").alias("n_live"), F.count(F.when(~F.col("maybe"), 1)).alias("denied"))


@query(f"SELECT path, n_live, 0::BIGINT AS denied FROM ({o.chain(o.keys('C_SUPP'), _LIVE, 'SELECT count(*) AS n_live FROM live')}), (SELECT unnest(['batches', 'broadcast', 'shuffle', 'sql']) AS path)")
def update_keeps_keys(spark: SparkSession, d: str) -> DataFrame:
    """After inserts and deletes, many of them of boundaries: live keys, and how many of them each way of asking would deny (none)."""
    from ..sources import surface

    base, new, old = _parts(load(spark, d, "C_SUPP"))
    f = update.delete(update.insert(dsf.build(base, 12), new), old)
    surface.register(spark, {"updated": f})
    f.keys.df.createOrReplaceTempView("rangesieve_live")
    by_sql = spark.sql("SELECT count(*) AS n_live, count_if(NOT range_maybe('updated', k, k).maybe) AS denied FROM rangesieve_live")
    return union([_denied(f, p).select(F.lit(p).alias("path"), "*") for p in ("shuffle", "broadcast", "batches")] + [by_sql.select(F.lit("sql").alias("path"), "*")])


@query("SELECT 'emptied' AS step, 1::BIGINT AS denied_of, 0::BIGINT AS denied UNION ALL SELECT 'refilled', 100, 0")
def update_of_emptied_filter(spark: SparkSession, d: str) -> DataFrame:
    """All keys deleted (every range is empty), then a hundred inserted (none is denied)."""
    keys = load(spark, d, "S_LEN")
    gone = update.delete(dsf.build(keys, 12), keys.df.select("k"))
    probe = gone.answer(small([(1, keys.low, keys.high)], "qid long, l long, r long", keys.df))
    back = update.insert(gone, spark.range(100).select((F.col("id") * 37).alias("k")))
    empty = probe.agg(F.count("*").alias("denied_of"), F.count(F.when(F.col("maybe"), 1)).alias("denied")).select(F.lit("emptied").alias("step"), "*")
    return empty.unionByName(_denied(back, "auto").select(F.lit("refilled").alias("step"), F.col("n_live").alias("denied_of"), "denied"))


@query(f"SELECT n_live, 0::BIGINT AS denied FROM ({o.chain(o.keys('V_EVENT'), _LIVE, 'SELECT count(*) AS n_live FROM live')})")
def hybrid_update_keeps_keys(spark: SparkSession, d: str) -> DataFrame:
    base, new, old = _parts(load(spark, d, "V_EVENT"))
    return _denied(update.delete(update.insert(hsf.build(base, 10), new), old), "auto")


@query()
def update_drift(spark: SparkSession, d: str) -> DataFrame:
    """Rates before and after changes, against a fresh build on the live keys; and whether a rebuild is due."""
    base, new, old = _parts(load(spark, d, "C_SUPP"))
    built = dsf.build(base, 12)
    f = update.delete(update.insert(built, new), old)
    q = workload.uniform(load(spark, d, "C_SUPP"), SHORT)
    due = update.needs_rebuild(f).first().rebuild
    return union([measure.fpr(g.answer(exact.nonempty(q, k)), state=s, rebuild=r) for s, g, k, r in (("before", built, base, False), ("after", f, f.keys, due), ("fresh", dsf.build(f.keys, 12), f.keys, False))])


_EVENTS_LIVE = """WITH e AS (SELECT event_id, epoch_us(ts) AS k FROM events), ch AS (SELECT event_id AS seq, 'insert' AS op, k FROM e WHERE event_id % 5 <> 0
UNION ALL SELECT a.event_id, 'delete', b.k FROM e a JOIN e b ON b.event_id * 2 = a.event_id WHERE a.event_id % 5 = 0),
cut AS (SELECT max(event_id) // 2 AS m FROM e), base AS (SELECT DISTINCT k FROM e, cut WHERE event_id <= m),
last AS (SELECT k, arg_max(op, seq) AS op FROM ch, cut WHERE seq > m GROUP BY k),
live AS (SELECT k FROM base WHERE k NOT IN (SELECT k FROM last WHERE op = 'delete') UNION SELECT k FROM last WHERE op = 'insert')
SELECT count(*) AS n_live, 0::BIGINT AS denied FROM live"""


@query(_EVENTS_LIVE)
def update_mix(spark: SparkSession, d: str) -> DataFrame:
    """The first half of the events as keys, the second half replayed as inserts and deletes: live keys, and those denied."""
    e = spark.read.parquet(f"{d}/events.parquet")
    half = (e.agg(F.max("event_id")).first()[0] or 0) // 2
    base = of_rows(e.where(F.col("event_id") <= half).select(F.unix_micros(F.col("ts").cast("timestamp")).alias("k")))
    return _denied(update.apply(dsf.build(base, 12), workload.changes(e).where(F.col("seq") > half)), "auto")


# ------------------------------------------------------------------ store


_STORE = """kr AS (SELECT k, CASE WHEN {m} % 111 < 1 THEN 0 WHEN {m} % 111 < 11 THEN 1 ELSE 2 END AS level FROM keys)""".format(m=o.mix("k", 60))


@query(f"SELECT CAST(level AS INT) AS level, count(*) AS asked, CAST(count(*) FILTER (WHERE nonempty) AS BIGINT) AS useful FROM ({o.chain(o.keys('T_EVENT'), o.DOMAIN, o.queries('uniform', SHORT), _STORE, 'SELECT z.level, q.qid, EXISTS (SELECT 1 FROM kr WHERE kr.level = z.level AND kr.k BETWEEN q.l AND q.r) AS nonempty FROM q JOIN (SELECT level, min(k) AS a, max(k) AS z FROM kr GROUP BY level) z ON z.a <= q.r AND z.z >= q.l')}) GROUP BY level")
def store_levels(spark: SparkSession, d: str) -> DataFrame:
    """Ranges that reach each level of the store by its zone map alone, and those that find a key there."""
    store = held(spark, (d, "store", "T_EVENT"), lambda: runs.Store.of(load(spark, d, "T_EVENT")))
    return runs.reads(store, workload.uniform(load(spark, d, "T_EVENT"), SHORT)).select("level", "asked", "useful")


STORE_FILTERS: dict[str, Make | None] = {"zone_map": None, "dsf": FILTERS["dsf"], "adjoined": FILTERS["adjoined"], "trie": FILTERS["trie"], "trie_bloom": lambda keys, bpk, q: prefix.trie_bloom(keys, keys.n * bpk)}


@query()
def store_seeks(spark: SparkSession, d: str) -> DataFrame:
    """keyset, ranges, filter, asked, read, useful: empty ranges over a levelled store; runs read, and of those the useful ones (none)."""
    out = []
    for n in ("U_PRICE", "N_CLT"):
        keys = load(spark, d, n)
        store = held(spark, (d, "store", n), lambda keys=keys: runs.Store.of(keys))
        asks = [(label, workload.empty_only(asked(spark, d, n, longest)).drop("nonempty")) for label, longest in (("short", 16), ("long", LONG))]
        for name, make in STORE_FILTERS.items():
            with lent(spark):  # one filter at a time, for both lengths; gone when its reads are counted
                s = store.filtered(make, 12) if make else store
                for label, q in asks:
                    got = runs.reads(s, q)
                    out.append(taken_now(got.agg(F.sum("asked").alias("asked"), F.sum("read").alias("read"), F.sum("useful").alias("useful")).select(F.lit(n).alias("keyset"), F.lit(label).alias("ranges"), F.lit(name).alias("filter"), "*")))
    return union(out)


@query()
def store_latency(spark: SparkSession, d: str) -> DataFrame:
    """filter, seconds, runs read: end to end, empty ranges, payloads of the runs that must be read."""
    keys = load(spark, d, "N_CLT")
    store = held(spark, (d, "store", "N_CLT"), lambda: runs.Store.of(keys))
    q = settle(workload.empty_only(asked(spark, d, "N_CLT", 16)).drop("nonempty"))
    rows = []
    for name, make in STORE_FILTERS.items():
        with lent(spark):  # a filter, and what a seek settles and sends, go when it has been timed
            s = store.filtered(make, 12) if make else store
            began = time.perf_counter()
            with no_shuffles_left(spark):
                touched = runs.seek(s, q).agg(F.count("*").alias("n"), F.sum(F.length("payload")).alias("b")).first()
        rows.append((name, round(time.perf_counter() - began, 3), int(touched.n)))
    return small(rows, "filter string, seconds double, rows long", spark.range(1))


@query()
def build_and_probe_seconds(spark: SparkSession, d: str) -> DataFrame:
    """filter, bpk, build_s, probe_s, queries_per_s on settled keys, gaps and ranges; wall clock of one run."""
    keys, q = load(spark, d, "T_EVENT"), asked(spark, d, "T_EVENT")
    keys.histogram(), estimate.distance_cdf(keys)  # these stay; a filter, its tables and broadcasts go when it has been timed
    rows = []
    for b in (8, 14):
        for label, make in FILTERS.items():
            with lent(spark), no_shuffles_left(spark):
                began = time.perf_counter()
                f = make(keys, b, q)
                built = time.perf_counter() - began
                f.answer(q).count()  # look-up tables are read once before the clock
                began = time.perf_counter()
                f.answer(q).write.format("noop").mode("overwrite").save()
                took = time.perf_counter() - began
            rows.append((label, b, round(built, 3), round(took, 3), round(keys.n / took, 1)))
    return small(rows, "filter string, bpk int, build_s double, probe_s double, queries_per_s double", spark.range(1))


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: build the disjoint-segment filter on clustered keys and answer short ranges."""
    keys = load(spark, sf_dir, "C_SUPP")
    return dsf.build(keys, 12).answer(workload.uniform(keys, SHORT))
