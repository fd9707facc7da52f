"""Empty tables, clashing columns, ties and very long texts; brute force for packing and decontamination."""

import random
import re
from collections import Counter
from functools import lru_cache

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangesieve.llm import ann, chat_format, decontaminate, lang_id, line_dedup, packing, simhash_dedup, token_planes, toxicity, url_filter

CLASH = ["__row", "words", "shard", "fp", "c", "h", "langid", "found", "score", "rank", "n_lines", "n_dropped", "key", "lines", "pos", "component"]
SCHEMA = "doc_id long, text string, lang string, " + ", ".join(f"{c} string" for c in CLASH)


def odd_docs(spark, texts, langs=None):
    return spark.createDataFrame([(i, t, (langs or {}).get(i, "aa"), *["x"] * len(CLASH)) for i, t in enumerate(texts)], SCHEMA)


LONG = "Lorem ipsum dolor sit amet. " * 40_000  # over a million characters
TEXTS = [None, "", "a b c", "same line\nown", "same line\nother", LONG, LONG, "one two three four five six seven"]


def test_operators_take_odd_texts_and_clashing_columns(spark):
    docs, n = odd_docs(spark, TEXTS), len(TEXTS)
    bench = spark.createDataFrame([(1, "lorem ipsum dolor sit amet lorem ipsum"), (2, None), (2, "one two three four five six seven")], "item_id long, text string")
    kept = lang_id.keep_known(docs)
    assert kept.columns == docs.columns and kept.count() <= n - 2
    clean = decontaminate.clean(docs, bench)
    assert clean.columns == docs.columns and sorted(r.doc_id for r in clean.collect()) == [0, 1, 2, 3, 4]
    assert simhash_dedup.keep_one(docs).columns == docs.columns
    assert sorted(r.doc_id for r in simhash_dedup.keep_one(docs).collect()) == [0, 2, 3, 4, 5, 7]
    lines = line_dedup.dedup_lines(docs).orderBy("doc_id").collect()
    assert [r.doc_id for r in lines] == list(range(n)) and lines[5].text == LONG
    assert token_planes.token_planes(docs).count() == n
    assert packing.pack(docs).agg(F.countDistinct("doc_id")).first()[0] == n
    labels = spark.createDataFrame([(i, i % 2, "x") for i in range(n)], "doc_id long, toxic int, score string")
    assert toxicity.digest(docs, labels).count() == n


def test_empty_tables_give_empty_results(spark, tmp_path):
    docs = odd_docs(spark, TEXTS).limit(0)
    bench = spark.createDataFrame([], "item_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    talk = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    assert lang_id.digest(docs).count() == 0 and decontaminate.leaks(docs, bench).count() == 0 and line_dedup.digest(docs).count() == 0
    assert toxicity.digest(docs, labels).count() == 0 and url_filter.judge(pages).count() == 0
    assert [r.conv_id for r in chat_format.digest(talk).collect()] == [-1]
    import corpus_pipeline

    docs.select("doc_id", "text", "lang").withColumn("source", F.lit("s")).withColumn("n_chars", F.lit(0).cast("long")).write.parquet(str(tmp_path / "documents.parquet"))
    bench.write.parquet(str(tmp_path / "benchmark.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_lines_at_the_threshold(spark):
    texts = [f"in ten\nown {i}" for i in range(10)] + [f"in nine\nfree {i}" for i in range(9)] + ["IN TEN \n\tin nine\nin nine"]
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(odd_docs(spark, texts[:-1])).collect()}
    assert got[0] == "own 0" and got[10] == "in nine\nfree 0"  # in ten documents, and in nine
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(odd_docs(spark, texts)).collect()}
    assert got[19] == "" and got[10] == "free 0"  # repeated in one document counts once; the last makes ten of nine


def test_neighbours_break_ties_by_id(spark):
    rows = [(i, [1.0, 0.0] if i % 2 else [0.0, 1.0]) for i in range(0, 60)]
    got = ann.neighbours(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).orderBy("query_id", "rank").collect()
    by = {}
    for r in got:
        by.setdefault(r.query_id, []).append(r.vec_id)
    assert all(ids == [i for i in range(0, 60, 2) if i != q][:20] for q, ids in by.items()) and set(by) == {0, 20, 40}
    few = ann.neighbours(spark.createDataFrame(rows[:5], "vec_id long, embedding array<float>"))
    assert few.count() == 4


@lru_cache(maxsize=None)
def optimum(pieces: tuple[int, ...], capacity: int) -> int:
    """Least number of sequences, by trying every subset beside the longest piece."""
    if not pieces:
        return 0
    big, rest = pieces[0], pieces[1:]
    best = len(pieces)
    for mask in range(1 << len(rest)):
        if big + sum(x for k, x in enumerate(rest) if mask >> k & 1) <= capacity:
            best = min(best, 1 + optimum(tuple(x for k, x in enumerate(rest) if not mask >> k & 1), capacity))
    return best


@pytest.mark.parametrize("seed", range(60))
def test_reduction_keeps_the_optimum(seed):
    rnd = random.Random(seed)
    capacity = rnd.choice([10, 17, 24])
    pieces = sorted((rnd.randint(1, capacity) for _ in range(rnd.randint(1, 9))), reverse=True)
    hist = dict(Counter(pieces))
    fixed, left = packing.reduce_dominated(hist, capacity)
    rest = tuple(sorted((x for x, n in left.items() for _ in range(n)), reverse=True))
    best = optimum(tuple(pieces), capacity)
    assert sum(n for _, n in fixed) + optimum(rest, capacity) == best
    assert best <= sum(n for _, n in packing.solve(hist, capacity)) <= best + 1
    assert sum(n for _, n in packing.solve(hist, capacity)) >= -(-sum(pieces) // capacity)


def test_decontamination_matches_brute_force(spark):
    rnd = random.Random(14)
    say = lambda n: [f"w{rnd.randrange(400)}" for _ in range(n)]
    items = [say(rnd.choice([12, 60, 80])) for _ in range(12)]
    docs = []
    for t in items:
        for edits in (0, 1, 2, 4):
            u = list(t)
            for _ in range(edits):
                at, what = rnd.randrange(len(u)), rnd.randrange(3)
                u[at : at + (what != 1)] = [] if what == 2 else ["edit"]
            docs.append(say(rnd.randrange(30)) + u + say(rnd.randrange(30)))
    docs += [say(100) for _ in range(10)] + [items[0] * 2, items[1][:30]]
    split = lambda t: [x for x in re.split(r"[^\w]+|_", t.lower()) if x]
    grams = lambda w: Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))

    def similar(a, b):
        a, b = grams(a), grams(b)
        return sum((a & b).values()) / max(1, sum((a | b).values()))

    want = {}
    for d, t in enumerate(docs):
        w = split(" ".join(t))
        for i, item in enumerate(items):
            best = max((similar(w[s : s + len(item)], item), -s) for s in range(max(1, len(w) - len(item) + 1)))
            if best[0] >= 0.8:
                want[d, i] = (round(best[0], 6), -best[1])
    bench = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(items)], "item_id long, text string")
    got = {(r.doc_id, r.item_id): (round(r.similarity, 6), r.start_word) for r in decontaminate.leaks(odd_docs(spark, [" ".join(t) for t in docs]), bench).collect()}
    assert len(want) > 20 and any(s < 1 for s, _ in want.values())
    assert got == want


def test_features_are_the_ngrams_of_words():
    def gram_places(word):
        text, out = f" {word} ", []
        for n in toxicity.SIZES:
            for i in range(len(text) - n + 1):
                out.append(text[i : i + n])
        return out

    for word in ("a", "idiot", "é́x", "longerword"):
        places, sizes = toxicity.ngrams([word])
        assert sizes.tolist() == [len(gram_places(word))]
    both, sizes = toxicity.ngrams(["one", "two"])
    alone = [toxicity.ngrams([w])[0] for w in ("one", "two")]
    assert both.tolist() == np.concatenate(alone).tolist() and sizes.tolist() == [len(x) for x in alone]
