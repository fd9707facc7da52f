"""Language identification by interpolated Kneser-Ney character models.

Each language has a model of the letters of its words: a character given up to ``ORDER`` - 1
before it, the word's start being the first of them. Orders below the highest use Kneser-Ney
continuation counts (in how many characters' company an n-gram appears), except n-grams
that begin with a word's start, which nothing precedes. Absolute discounts are estimated
from counts of one and two. All models share sorted arrays of n-gram hashes: one with
log-probabilities for each language, one with the weights for backing off.

Counts cover every learnable row: tasks count words, whose counts meet in an aggregate, and
n-grams come from the distinct words. Totals, kinds, continuation counts, discounts and probabilities are aggregates and
joins over all n-grams, and every n-gram stays in the model, which is a table. A model of at
most ``HELD`` cells (n-grams and contexts, by language) is sent to tasks as sorted arrays; a
larger one stays a table, and the distinct words of the texts are looked up in it by joins.
Both ways give the same probabilities. A document goes to the language of the lowest
cross-entropy for each character. Rejection is calibrated for each language on all of its own
learnable rows.

Defined results: null texts and texts without a letter are ``und``, rejected, score 0; ties
go to the language first in order; with nothing to learn from all are ``und``; letters that
no model has met cost a fixed floor; repeated rows are judged each.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _batches, _Index, held_out, materialize, trim

ORDER, HELD, WORDS_HELD = 5, 2_000_000, 100_000
SLACK_BITS, SHORT_BITS, SURE_CHARS, ALPHABET = 1.0, 12.0, 60, 65_536
EDGE = " "
_LETTERS = re.compile(r"[^\W\d_]+")
_P = np.uint64(0x9E3779B97F4A7C15)


def letters(text: str | None) -> list[str]:
    """Runs of letters, lower-cased."""
    return _LETTERS.findall(text.lower()) if text else []


def count_ngrams(rows: DataFrame, order: int = ORDER) -> DataFrame:
    """lang, gram, n: n-grams of ``order`` characters, and shorter ones from a word's start.

    Tasks count words; n-grams are made of each language's distinct words, each with its word's count.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        trim()
        by: dict[str, Counter] = {}

        def words() -> Iterator[pd.DataFrame]:
            for lang, found in by.items():
                if found:  # an empty column of strings has no Arrow type
                    yield pd.DataFrame({"lang": lang, "word": list(found), "n": list(found.values())})
            by.clear()

        for b in batches:
            for k, (lang, text) in enumerate(zip(b["lang"], b["text"], strict=True)):
                by.setdefault(lang, Counter()).update(letters(text))
                if k % 100 == 99 and sum(map(len, by.values())) > WORDS_HELD:
                    yield from words()
        yield from words()
        trim()

    words = rows.select("lang", "text").mapInPandas(run, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    w = F.concat(F.lit(EDGE), F.col("word"), F.lit(EDGE))
    ends = F.sequence(F.lit(2), F.length("word") + 2)
    grams = F.transform(ends, lambda i: F.substring(w, F.greatest(F.lit(1), i - order + 1), F.least(i, F.lit(order))))
    return words.select("lang", F.explode(grams).alias("gram"), "n").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


@dataclass(frozen=True)
class Tables:
    """All languages' models: grams (lang, gram, bits) and contexts (lang, context, bits), bits being log2."""

    langs: list[str]
    grams: DataFrame
    contexts: DataFrame
    order: int = ORDER

    def cells(self) -> int:
        """Cells of the arrays that ``Models`` would hold."""
        return (self.grams.select("gram").distinct().count() + self.contexts.select("context").distinct().count()) * len(self.langs)

    def wide(self, table: DataFrame, key: str) -> DataFrame:
        """key, bits: an array over the languages, null where one lacks the key."""
        by = table.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("lang", "bits"))).alias("m"))
        return by.select(key, F.array(*[F.col("m")[F.lit(lang)] for lang in self.langs]).alias("bits"))


def smooth(counts: DataFrame, order: int = ORDER) -> Tables:
    """Interpolated Kneser-Ney over all of ``counts`` (lang, gram, n)."""
    # Continuation counts; grams from a word's start are met once for each use already,
    # and no longer gram ends in one of them.
    ends = counts.select("lang", F.explode(F.transform(F.sequence(F.lit(2), F.length("gram")), lambda k: F.right("gram", k))).alias("gram")).distinct()
    more = ends.select("lang", F.expr("substring(gram, 2)").alias("gram"), F.lit(1).cast("long").alias("n"))
    levels = counts.select("lang", "gram", "n").unionByName(more).groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    levels = materialize(levels.withColumn("size", F.length("gram")).withColumn("context", F.expr("substring(gram, 1, size - 1)")), "levels")
    ones, twos = F.count_if(F.col("n") == 1), F.count_if(F.col("n") == 2)
    discount = F.when(ones > 0, F.greatest(F.lit(0.1), F.least(F.lit(0.95), ones / (ones + 2 * twos)))).otherwise(0.5)
    discounts = levels.groupBy("lang", "size").agg(discount.alias("d"))
    contexts = levels.groupBy("lang", "size", "context").agg(F.sum("n").alias("total"), F.count("*").alias("kinds")).join(discounts, ["lang", "size"])
    contexts = materialize(contexts.withColumn("weight", F.col("d") * F.col("kinds") / F.col("total")), "contexts")
    own = F.greatest(F.col("n") - F.col("d"), F.lit(0.0)) / F.col("total")
    terms = materialize(levels.join(contexts, ["lang", "size", "context"]).select("lang", "gram", "size", own.alias("own"), "weight"), "terms")
    # p(gram) = own + weight * p(gram without its first character): terms of all suffixes, short ones first
    parts = terms.select("lang", "gram", F.explode(F.transform(F.sequence(F.lit(1), F.col("size")), lambda k: F.right("gram", k))).alias("part"))
    met = parts.join(terms.select("lang", F.col("gram").alias("part"), "size", "own", "weight"), ["lang", "part"])
    chain_ = F.sort_array(F.collect_list(F.struct("size", "own", "weight")))
    p = F.aggregate(chain_, F.lit(1 / ALPHABET), lambda low, t: t["own"] + t["weight"] * low)
    grams = materialize(met.groupBy("lang", "gram").agg(F.log2(p).alias("bits")), "grams")
    langs = sorted(r.lang for r in discounts.select("lang").distinct().collect())
    return Tables(langs, grams, contexts.select("lang", "context", F.log2("weight").alias("bits")), order)


def hashes_of(texts: list[str], most: int) -> np.ndarray:
    """The hash of each text of at most ``most`` letters, as ``Models.bits`` computes it."""
    codes = np.array(texts, f"U{most}").view(np.uint32).reshape(len(texts), most).astype(np.uint64)
    h = np.zeros(len(texts), np.uint64)
    for k in range(most):
        h = np.where(codes[:, k] > 0, h * _P + codes[:, k] + np.uint64(1), h)
    return h


class Models:
    """All languages' models in sorted hash arrays."""

    def __init__(self, tables: Tables) -> None:
        self.langs, self.order = tables.langs, tables.order
        grams = self._hashed(tables, tables.grams, "gram", whole="gram", short="substring(gram, 2)", context="substring(gram, 1, length(gram) - 1)")
        contexts = self._hashed(tables, tables.contexts, "context", whole="context")
        self.gram_hash, self.context_hash = grams["whole"], contexts["whole"]
        back, prob = np.nan_to_num(contexts["bits"]), grams["bits"]
        floor = np.log2(1 / ALPHABET)
        # A gram that one language lacks gets that language's backed-off probability; short grams come first.
        for n in range(1, self.order + 1):
            at = np.flatnonzero(grams["size"] == n)
            if not len(at):
                continue
            lower = prob[self._at(self.gram_hash, grams["short"][at])] if n > 1 else floor
            row = self._at(self.context_hash, grams["context"][at])
            weight = np.where((row >= 0)[:, None], back[row], 0.0)
            prob[at] = np.where(np.isnan(prob[at]), lower + weight, prob[at])
        self.prob, self.back, self.floor = prob.astype(np.float32), back.astype(np.float32), np.float32(floor)

    def _hashed(self, tables: Tables, table: DataFrame, key: str, **parts: str) -> dict[str, np.ndarray]:
        """Columns in order of the hash of ``whole``: hashes of the parts, size, bits (rows, languages).

        Tasks hash, so that only numbers reach the driver.
        """
        order = self.order

        @F.pandas_udf("long")
        def hashed(texts: pd.Series) -> pd.Series:
            return pd.Series(hashes_of(texts.tolist(), order).view(np.int64))

        bits = [F.col("bits")[k].alias(f"bits{k}") for k in range(len(self.langs))]
        got = tables.wide(table, key).select(F.length(key).alias("size"), *[hashed(F.expr(e)).alias(name) for name, e in parts.items()], *bits).toArrow()
        columns = {name: got[name].to_numpy() for name in got.column_names}
        by = np.argsort(columns["whole"].view(np.uint64), kind="stable")
        out = {name: columns[name].view(np.uint64)[by] for name in parts}
        return out | {"size": columns["size"][by], "bits": np.column_stack([columns[f"bits{k}"][by] for k in range(len(self.langs))]).astype(np.float64)}

    @staticmethod
    def _at(table: np.ndarray, h: np.ndarray) -> np.ndarray:
        """Row of each hash, -1 where it is missing."""
        if not len(table):
            return np.full(len(h), -1)
        k = np.minimum(np.searchsorted(table, h), len(table) - 1)
        return np.where(table[k] == h, k, -1)

    def bits(self, words: list[str]) -> np.ndarray:
        """log2-probability of each word under each language, and the number of characters."""
        text = "".join(EDGE + w + EDGE for w in words)
        code = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64) + np.uint64(1)
        sizes = np.fromiter((len(w) + 2 for w in words), np.int64, len(words))
        stops = np.cumsum(sizes)
        offset = np.arange(len(code)) - np.repeat(stops - sizes, sizes)
        out = np.zeros((len(code), len(self.langs)), np.float32)
        # hashes[n][i]: of the n characters that end at i
        hashes = [np.zeros(len(code), np.uint64)]
        for n in range(1, self.order + 1):
            prior = np.concatenate([[np.uint64(0)], hashes[-1][:-1]])
            hashes.append(prior * _P + code)
        open_ = np.flatnonzero(offset > 0)
        for n in range(self.order, 0, -1):
            here = open_[offset[open_] >= n - 1]
            row = self._at(self.gram_hash, hashes[n][here])
            met = row >= 0
            out[here[met]] += self.prob[row[met]]
            missed = here[~met]
            if n > 1:
                row = self._at(self.context_hash, hashes[n - 1][missed - 1])
                out[missed[row >= 0]] += self.back[row[row >= 0]]
            else:
                out[missed] += self.floor
            open_ = np.concatenate([open_[offset[open_] < n - 1], missed])
        return np.column_stack([np.add.reduceat(out, stops - sizes, axis=0), sizes - 1]) if len(words) else np.zeros((0, len(self.langs) + 1))


class Scorer:
    """Bits of whole texts; each distinct word once while it stays in the table."""

    def __init__(self, models: Models, most: int = 200_000) -> None:
        self.models, self.most = models, most
        self._clear()

    def _clear(self) -> None:
        self.index, self.rows, self.filled = _Index(), np.zeros((4096, len(self.models.langs) + 1), np.float32), 0

    def sums(self, texts: list[str | None]) -> np.ndarray:
        """By text: log2-probability under each language, then the number of characters."""
        parts = [self._part(p) for p in _batches([t or "" for t in texts], 1_000_000)]
        return np.concatenate(parts) if parts else np.zeros((0, len(self.models.langs) + 1))

    def _part(self, texts: list[str]) -> np.ndarray:
        if len(self.index) > self.most:
            self._clear()
        words = [letters(t) for t in texts]
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        at = np.fromiter(map(self.index.__getitem__, chain.from_iterable(words)), np.int64, int(sizes.sum()))
        new, self.index.new = self.index.new, []
        for j in range(0, len(new), 10_000):
            fresh = self.models.bits(new[j : j + 10_000])
            if self.filled + len(fresh) > len(self.rows):
                self.rows = np.concatenate([self.rows, np.zeros((max(len(self.rows), len(fresh)), self.rows.shape[1]), np.float32)])
            self.rows[self.filled : self.filled + len(fresh)] = fresh
            self.filled += len(fresh)
        out = np.zeros((len(texts), self.rows.shape[1]))
        some = sizes > 0
        if some.any():
            out[some] = np.add.reduceat(self.rows[at].astype(np.float64), (np.cumsum(sizes) - sizes)[some], axis=0)
        return out


def fit(rows: DataFrame, order: int = ORDER) -> Tables:
    """Models from every n-gram of every row with a language."""
    return smooth(materialize(count_ngrams(rows.where("lang is not null and text is not null"), order), "ngrams"), order)


_SCORED = "lang_pred string, score double, bits double, n_chars_scored long"


def _choose(sums: np.ndarray, langs: list[str]) -> pd.DataFrame:
    n = sums[:, -1]
    cost = -sums[:, :-1] / np.maximum(n, 1)[:, None]
    best = cost.argmin(axis=1)
    odds = -(cost - cost.min(axis=1, keepdims=True)) * np.minimum(n, SURE_CHARS)[:, None]
    share = 1 / np.exp2(odds).sum(axis=1)
    empty = n == 0
    names = np.array(langs, object)[best]
    names[empty] = "und"
    return pd.DataFrame({"lang_pred": pd.Series(names, dtype=object), "score": np.where(empty, 0.0, share), "bits": np.where(empty, np.nan, cost[np.arange(len(cost)), best]), "n_chars_scored": n.astype(np.int64)})


def held_models(tables: Tables, most: int = HELD) -> Models | Tables:
    """Arrays for tasks if the models have at most ``most`` cells, else the tables themselves."""
    if not tables.langs or tables.cells() > most:
        return tables
    models = Models(tables)
    trim()
    return models


def _key() -> list:
    return [F.xxhash64("text").alias("k1"), F.xxhash64(F.lit(1), "text").alias("k2")]


def count_words(docs: DataFrame) -> DataFrame:
    """k1, k2, word, n: words of each distinct text."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for at in range(0, len(b), 200):
                part = b[at : at + 200]
                found = [Counter(letters(t)) for t in part["text"]]
                sizes = [len(c) for c in found]
                if any(sizes):
                    yield pd.DataFrame({"k1": np.repeat(part["k1"].to_numpy(), sizes), "k2": np.repeat(part["k2"].to_numpy(), sizes), "word": list(chain.from_iterable(found)), "n": list(chain.from_iterable(c.values() for c in found))})

    rows = docs.where("text is not null").select(*_key(), "text").mapInPandas(run, "k1 long, k2 long, word string, n long")
    return rows.groupBy("k1", "k2", "word").agg(F.max("n").alias("n"))


def word_bits(words: DataFrame, tables: Tables) -> DataFrame:
    """word, bits (array over the languages), chars of the distinct ``words``, looked up by joins."""
    w, order, langs = F.concat(F.lit(EDGE), F.col("word"), F.lit(EDGE)), tables.order, range(len(tables.langs))
    at = F.sequence(F.lit(2), F.length("word") + 2)
    windows = words.select("word", F.explode(F.transform(at, lambda i: F.substring(w, F.greatest(F.lit(1), i - order + 1), F.least(i, F.lit(order))))).alias("gram"))
    parts = windows.select("gram").distinct().select("gram", F.explode(F.transform(F.sequence(F.lit(1), F.length("gram")), lambda k: F.right("gram", k))).alias("part"))
    parts = parts.withColumn("size", F.length("part")).withColumn("context", F.expr("substring(part, 1, size - 1)"))
    grams = tables.wide(tables.grams, "gram").select(F.col("gram").alias("part"), F.col("bits").alias("p"))
    contexts = tables.wide(tables.contexts, "context").withColumnRenamed("bits", "w")
    met = parts.join(grams, "part", "left").join(contexts, "context", "left")
    chain_ = F.sort_array(F.collect_list(F.struct("size", "p", "w")))
    # what no model has met at all costs the floor; else the back-off weight of its context, then the shorter gram
    weight = lambda t, k: F.when((t["size"] == 1) & t["p"].isNull(), 0.0).otherwise(F.coalesce(t["w"][k], F.lit(0.0)))
    step = lambda low, t: F.array(*[F.coalesce(t["p"][k], low[k] + weight(t, k)) for k in langs])
    bits = F.aggregate(chain_, F.array(*[F.lit(float(np.log2(1 / ALPHABET)))] * len(tables.langs)), step)
    looked_up = met.groupBy("gram").agg(bits.alias("bits"))
    return windows.join(looked_up, "gram").groupBy("word").agg(F.array(*[F.sum(F.col("bits")[k]) for k in langs]).alias("bits"), F.count("*").alias("chars"))


def _score_by_joins(docs: DataFrame, tables: Tables) -> DataFrame:
    found = materialize(count_words(docs), "words")
    known = word_bits(found.select("word").distinct(), tables)
    sums = [F.sum(F.col("n") * F.col("bits")[k]) for k in range(len(tables.langs))] + [F.sum(F.col("n") * F.col("chars")).cast("double")]
    langs = tables.langs

    @F.pandas_udf(_SCORED)
    def judge(rows: pd.Series) -> pd.DataFrame:
        return _choose(np.stack(rows.tolist()) if len(rows) else np.zeros((0, len(langs) + 1)), langs)

    judged = found.join(known, "word").groupBy("k1", "k2").agg(F.array(*sums).alias("sums")).select("k1", "k2", judge("sums").alias("langid"))
    names = [F.col(f"`{c}`") for c in docs.columns if c != "langid"]
    keyed = docs.select("*", *_key()).drop("langid") if "langid" in docs.columns else docs.select("*", *_key())
    return keyed.join(judged, ["k1", "k2"], "left").select(*names, F.coalesce("langid", _nothing()).alias("langid"))


def _nothing():
    return F.struct(F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(None).cast("double").alias("bits"), F.lit(0).cast("long").alias("n_chars_scored"))


def score(docs: DataFrame, models: Models | Tables) -> DataFrame:
    """All columns of ``docs`` and the struct ``langid``: lang_pred, score, bits (for each character), n_chars_scored."""
    if not models.langs:
        return docs.withColumn("langid", _nothing())
    if isinstance(models, Tables):
        return _score_by_joins(docs, models)
    sent = docs.sparkSession.sparkContext.broadcast(models)

    @F.pandas_udf(_SCORED)
    def judge(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        trim()
        scorer = Scorer(sent.value)
        for texts in batches:
            yield _choose(scorer.sums(texts.tolist()), sent.value.langs)
        del scorer
        trim()

    return docs.withColumn("langid", judge("text"))


def calibrate(scored: DataFrame) -> dict[str, float]:
    """By language, bits for each character that its own rows stay under (all but one in a thousand), plus slack.

    ``scored``: lang and langid of all rows learned from; a row for each language reaches the driver.
    """
    own = scored.where("lang = langid.lang_pred and langid.n_chars_scored > 0")
    adjusted = F.col("langid.bits") - SHORT_BITS / F.sqrt("langid.n_chars_scored")
    return {r.lang: r.q + SLACK_BITS for r in own.groupBy("lang").agg(F.percentile_approx(adjusted, 0.999, 10_000).alias("q")).collect()}


def identify(docs: DataFrame, learn: DataFrame | None = None, most: int = HELD, texts: bool = True) -> DataFrame:
    """All columns of ``docs``, and ``langid``: lang_pred, score, bits, n_chars_scored, rejected.

    ``learn``: rows with doc_id, text, lang; by default those of ``docs`` that are not held
    out. A column langid in ``docs`` is replaced. Models over ``most`` cells are looked up by joins.
    Every row is scored once, and the result is written down, without the texts if ``texts`` is off.
    """
    own = learn is None
    models = held_models(fit(docs.where(~held_out()) if own else learn), most)
    judged = score(docs, models)
    judged = materialize(judged if texts else judged.drop("text"), "scored")
    limits = calibrate(judged.where(~held_out()).select("lang", "langid") if own else score(learn, models).select("lang", "langid"))
    limit = F.create_map(*[x for lang, v in limits.items() for x in (F.lit(lang), F.lit(v))])[F.col("langid.lang_pred")] if limits else F.lit(None).cast("double")
    over = F.col("langid.bits") - SHORT_BITS / F.sqrt("langid.n_chars_scored") > limit
    return judged.withColumn("langid", F.col("langid").withField("rejected", (F.col("langid.lang_pred") == "und") | F.coalesce(over, F.lit(False))))


def keep_known(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that are not rejected, with their own columns."""
    names = docs.columns
    packed = docs.select("doc_id", "text", "lang", F.struct(*[F.col(f"`{c}`") for c in names if c != "text"]).alias("__row"))
    return identify(packed).where(~F.col("langid.rejected")).select(*[F.col("text") if c == "text" else F.col("__row")[c].alias(c) for c in names])


def digest(docs: DataFrame) -> DataFrame:
    found = identify(docs.select("doc_id", "text", "lang"), texts=False)
    return found.select("doc_id", held_out().alias("held_out"), "langid.lang_pred", "langid.score", "langid.rejected", "langid.bits")
