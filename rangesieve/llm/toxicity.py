"""Toxicity by a linear classifier on character n-grams scaled by naive Bayes log-count ratios.

Features are which character n-grams (``SIZES`` characters of a word and its edges) a text
holds, hashed to ``2^BITS`` places. For each, the log ratio of its smoothed share in toxic
and other rows scales the feature; logistic regression with an L2 penalty learns one weight
for each scaled feature. The fit takes at most ``MOST`` labelled rows of each class, those
with the lowest hash of doc_id; their sets of places, at most ``2^BITS`` in a set, are what
reaches the driver. Weights under a thousandth of the largest count as none. The
intercept is then moved from the sample's share of toxic rows to the share over all
learnable labels.

Defined results: null and empty texts hold no feature and get the score of the intercept
alone; null labels are not learned from; a text with repeated labels is learned once for
each; with no row of one class, or no n-gram that tells the classes apart, all scores are the share of
toxic rows (0.5 with no labels);
repeated documents are scored each.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import PieceTable, held, held_out

SIZES, BITS, MOST, LEAST_ROWS, ALPHA, SURE, PENALTY, STEPS = (3, 4, 5, 6), 20, 3_000, 3, 1.0, 3.0, 1.0, 60
_WORD = re.compile(r"[^\W_]+")


def ngrams(words: list[str], only: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Places of the n-grams of words with their edges, end to end, and how many each word has.

    ``only``: a mask of the places that are wanted.
    """
    text = "".join(f" {w} " for w in words)
    code = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64) + np.uint64(1)
    sizes = np.fromiter((len(w) + 2 for w in words), np.int64, len(words))
    word = np.repeat(np.arange(len(words)), sizes)
    offset = np.arange(len(code)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    owners, places, h = [], [], np.zeros(len(code), np.uint64)
    for n in range(1, max(SIZES) + 1):
        h = np.concatenate([[np.uint64(0)], h[:-1]]) * np.uint64(0x9E3779B97F4A7C15) + code
        if n in SIZES:
            at = np.flatnonzero(offset >= n - 1)
            mixed = h[at] * np.uint64(n)
            mixed ^= mixed >> np.uint64(29)
            place = ((mixed * np.uint64(0xBF58476D1CE4E5B9)) >> np.uint64(64 - BITS)).astype(np.uint32)
            if only is not None:
                wanted = only[place]
                at, place = at[wanted], place[wanted]
            owners.append(word[at])
            places.append(place)
    owner, place = np.concatenate(owners), np.concatenate(places)
    order = np.argsort(owner, kind="stable")
    return place[order], np.bincount(owner, minlength=len(words))


class Features:
    """Distinct places of each text; those of a word are kept while the table has room."""

    def __init__(self, only: np.ndarray | None = None, most: int = 200_000) -> None:
        self.table = PieceTable(lambda t: _WORD.findall(t.lower()), lambda words: ngrams(words, only), most)

    def of(self, texts: list[str | None]) -> Iterator[np.ndarray]:
        for found in self.table.gather([t or "" for t in texts]):
            yield np.unique(found)


def _minimize(loss, w: np.ndarray, steps: int, memory: int = 10) -> np.ndarray:
    """Limited-memory quasi-Newton descent with step halving."""
    value, g = loss(w)
    past: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(steps):
        q, alphas = g.copy(), []
        for s, t in reversed(past):
            alphas.append((s @ q) / (s @ t))
            q -= alphas[-1] * t
        q *= (past[-1][0] @ past[-1][1]) / (past[-1][1] @ past[-1][1]) if past else 1 / max(1.0, np.linalg.norm(g))
        for (s, t), a in zip(past, reversed(alphas), strict=True):
            q += (a - (t @ q) / (s @ t)) * s
        size, slope = 1.0, g @ q
        while True:
            new_value, new_g = loss(w - size * q)
            if new_value <= value - 1e-4 * size * slope or size < 1e-8:
                break
            size /= 2
        s, t = -size * q, new_g - g
        w, done = w + s, value - new_value < 1e-7 * max(1.0, abs(value))
        value, g = new_value, new_g
        if done:
            break
        if s @ t > 1e-12:
            past = [*past, (s, t)][-memory:]
    return w


class Classifier:
    def __init__(self, rows: list[np.ndarray], toxic: np.ndarray, share: float) -> None:
        size = 1 << BITS
        self.weights, self.bias = np.zeros(size, np.float32), float(np.log(share / (1 - share)))
        if not toxic.any() or toxic.all():
            return
        pos, neg = np.zeros(size), np.zeros(size)
        for f, t in zip(rows, toxic, strict=True):
            (pos if t else neg)[f] += 1
        ratio = np.log((pos + ALPHA) / (pos + ALPHA).sum()) - np.log((neg + ALPHA) / (neg + ALPHA).sum())
        # Only ratios that their counts bear out: so many standard errors from zero.
        sure = np.abs(ratio) / np.sqrt(1 / (pos + ALPHA) + 1 / (neg + ALPHA))
        use = (pos + neg >= LEAST_ROWS) & (sure >= SURE)
        if not use.any():
            return
        place = (np.cumsum(use) - 1).astype(np.int32)
        few = [place[f[use[f]]] for f in rows]
        col, at = np.concatenate(few), np.repeat(np.arange(len(few)), [len(f) for f in few])
        value = ratio[use][col]
        n, d, y = len(rows), int(use.sum()), toxic.astype(float)

        def loss(w: np.ndarray) -> tuple[float, np.ndarray]:
            z = np.bincount(at, value * w[col], n) + w[d]
            p = 1 / (1 + np.exp(-np.clip(z, -500, 500)))
            value_ = np.logaddexp(0, z).sum() - (y * z).sum() + PENALTY / 2 * (w[:d] ** 2).sum()
            return value_, np.append(np.bincount(col, value * (p - y)[at], d) + PENALTY * w[:d], (p - y).sum())

        w = _minimize(loss, np.zeros(d + 1), STEPS)
        w, b = w[:d], w[d]
        full = np.zeros(d, np.float32)
        full[:] = w * ratio[use]
        full[np.abs(full) < 1e-3 * np.abs(full).max()] = 0
        self.weights[np.flatnonzero(use)] = full
        here = toxic.mean()
        self.bias += b - float(np.log(here / (1 - here)))

    def score(self, features: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.weights[features].sum(dtype=np.float64) + self.bias, -500, 500))))


def fit(docs: DataFrame, labels: DataFrame, most: int = MOST) -> Classifier:
    """Learn from labelled rows that are not held out."""
    known = labels.where(~held_out() & F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("__id"), "toxic")
    n = {r.toxic: r.n for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    by_hash = [F.xxhash64("__id", F.lit(9)), F.col("__id")]
    picked = known.where("toxic = 1").orderBy(*by_hash).limit(most).unionByName(known.where("toxic = 0").orderBy(*by_hash).limit(most))
    # At most 2 x most ids: small enough for a broadcast at any size of the corpus.
    rows = docs.select(F.col("doc_id").alias("__doc"), "text").join(F.broadcast(picked), F.col("__doc") == F.col("__id")).select("__doc", "toxic", "text")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        make = Features()
        for b in batches:
            yield pd.DataFrame({"doc": b["__doc"], "toxic": b["toxic"], "f": [f.astype("<u4").tobytes() for f in make.of(b["text"].tolist())]})

    got = rows.mapInPandas(run, "doc long, toxic int, f binary").toPandas().sort_values(["doc", "toxic"], kind="stable")
    share = (n.get(1, 0) + 0.5) / (sum(n.values()) + 1)
    return Classifier([np.frombuffer(f, "<u4") for f in got["f"]], got["toxic"].to_numpy() == 1, share)


def score(docs: DataFrame, model: Classifier) -> DataFrame:
    """doc_id, score of every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    key = uuid.uuid4().hex

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        make, model_ = held(("toxic", key), lambda: Features(sent.value.weights != 0)), sent.value
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "score": [model_.score(f) for f in make.of(b["text"].tolist())]})

    return docs.select(F.col("doc_id").cast("long"), "text").mapInPandas(run, "doc_id long, score double")


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    found = score(docs, fit(docs, labels))
    return found.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
