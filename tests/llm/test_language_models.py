"""Language models: nothing is cut, and both ways to look n-grams up agree."""

import random
from collections import Counter

import numpy as np
import pytest

from rangesieve.llm import lang_id

SCHEMA = "doc_id long, text string, lang string"


def rows_of(spark):
    rnd = random.Random(8)
    letters = {"aa": "abcdefgh", "bb": "ghijklmn", "cc": "aeioustr"}
    say = lambda lang: " ".join("".join(rnd.choice(letters[lang]) for _ in range(rnd.randint(1, 9))) for _ in range(40))
    rows = [(i, say(lang), lang) for i, lang in enumerate(["aa", "bb", "cc"] * 30)]
    return spark.createDataFrame(rows + [(900, None, "aa"), (901, "", "bb"), (902, "12 ß žž", None), (903, rows[0][1], None), (None, rows[1][1], None)], SCHEMA)


def brute_force(counts, order):
    """log2 of interpolated Kneser-Ney by gram."""
    levels = {n: Counter() for n in range(1, order + 1)}
    for g, n in counts.items():
        levels[len(g)][g] += n
    for n in range(order, 1, -1):
        for g in levels[n]:
            levels[n - 1][g[1:]] += 1
    p = {}
    for n in range(1, order + 1):
        ones, twos = (sum(v == k for v in levels[n].values()) for k in (1, 2))
        d = min(0.95, max(0.1, ones / (ones + 2 * twos))) if ones else 0.5
        total, kinds = Counter(), Counter()
        for g, c in levels[n].items():
            total[g[:-1]] += c
            kinds[g[:-1]] += 1
        for g, c in levels[n].items():
            p[g] = max(c - d, 0) / total[g[:-1]] + d * kinds[g[:-1]] / total[g[:-1]] * p.get(g[1:], 1 / lang_id.ALPHABET)
    return {g: float(np.log2(x)) for g, x in p.items()}


def test_large_models_score_as_small_ones(spark):
    docs = rows_of(spark)
    get = lambda most: sorted((tuple(r[:2]), *r.langid) for r in lang_id.identify(docs, most=most).na.fill(-1, ["doc_id"]).na.fill("").collect())
    small, large = get(lang_id.HELD), get(0)
    assert len(small) == len(large) == docs.count()
    for x, y in zip(small, large, strict=True):
        assert (x[0], x[1], x[4], x[5]) == (y[0], y[1], y[4], y[5])
        assert (x[2], x[3] or 0) == pytest.approx((y[2], y[3] or 0), abs=1e-4)


def test_every_ngram_stays(spark):
    rnd = random.Random(9)
    rows = [(i, " ".join("".join(rnd.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6)) for _ in range(500)), "aa") for i in range(100)]
    docs = spark.createDataFrame(rows, SCHEMA)
    counted, model = lang_id.count_ngrams(docs).count(), lang_id.fit(docs)
    assert counted > 200_000 and model.grams.where("length(gram) = 5").count() == lang_id.count_ngrams(docs).where("length(gram) = 5").count()
    assert model.grams.count() >= counted


def test_statistics_cover_all_ngrams(spark):
    counts = lang_id.count_ngrams(rows_of(spark).where("lang is not null and text is not null"))
    model = lang_id.smooth(counts)
    got = {lang: {} for lang in model.langs}
    for r in model.grams.collect():
        got[r.lang][r.gram] = r.bits
    for lang in ("aa", "bb", "cc"):
        want = brute_force({r.gram: r.n for r in counts.where(f"lang = '{lang}'").collect()}, lang_id.ORDER)
        assert got[lang] == pytest.approx(want)


def test_held_out_texts_are_known_and_noise_is_rejected(spark):
    rnd = random.Random(10)
    words = {lang: ["".join(rnd.choice(abc) for _ in range(rnd.randint(2, 8))) for _ in range(300)] for lang, abc in {"aa": "aeioklmnprst", "bb": "ouyghbdvznrt", "cc": "aeiouszcfjlq"}.items()}
    rows = [(i, " ".join(rnd.choices(words[lang], k=60)), lang) for i, lang in enumerate(["aa", "bb", "cc"] * 100)]
    noise = [(1000 + i, "".join(rnd.choice("abcdefghijklmnopqrstuvwxyz      ") for _ in range(400)), "aa") for i in range(20)]
    learned = spark.createDataFrame(rows, SCHEMA)
    got = {r.doc_id: r.langid for r in lang_id.identify(spark.createDataFrame(rows + noise, SCHEMA), learn=learned.where("doc_id % 3 <> 0 or doc_id % 7 <> 0")).collect()}
    assert all(got[i].lang_pred == lang and not got[i].rejected for i, _, lang in rows)
    assert sum(got[i].rejected for i, _, _ in noise) >= 19
    assert lang_id.identify(spark.createDataFrame([], SCHEMA)).count() == 0
