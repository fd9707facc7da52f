"""Approximate nearest neighbours by a hierarchical k-means tree with best-bin-first search.

The tree is fitted on at most ``SAMPLE`` vectors on the driver; every vector is then sent
to its leaf, and the leaves (radius, number of rows) are measured over all rows. A query
walks the tree through a priority queue: the node with the greatest possible inner product
(centre's product plus query norm times the node's radius, shrunk by ``TIGHT``) is opened
first, and leaves are visited in that order until their number reaches the width. The width
is calibrated: for a bounded set of queries the true neighbours are found among *all* rows,
and the width grows until their recall reaches ``RECALL``. Past the width a query goes on to
further leaves until those it has met hold ``k`` rows beside its own.

Leaves are dealt in chunks of at most ``CHUNK`` rows and queries in chunks too, so a leaf
that holds a third of all rows is spread over many tasks; each task keeps the best ``k`` of
its chunk for each query, and those meet in one ranking for each query. Scores are inner
products of the original vectors in double precision.

Defined results: vectors that are null, zero, of another dimension than most, or that hold
null or non-finite components take no part; ties go to the smaller vec_id; a query with
fewer than k candidates gets all of them; rows of one vec_id are one candidate each; an empty
table gives no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import materialize

K, SAMPLE, BRANCH, MOST_LEAVES, CHUNK = 20, 20_000, 8, 4_096, 4_096
CALIBRATION, RECALL, TIGHT = 200, 0.96, 0.35


def usable(rows: DataFrame) -> DataFrame:
    """vec_id, v (array<float>) of the vectors that take part."""
    v = F.col("embedding")
    ok = v.isNotNull() & (F.size(v) > 0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = rows.where(ok & F.col("vec_id").isNotNull()).select(F.col("vec_id").cast("long"), v.cast("array<float>").alias("v"))
    sizes = rows.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "d").limit(1).collect()
    return rows.where(F.size("v") == sizes[0].d) if sizes else rows


@dataclass
class Node:
    centre: np.ndarray
    radius: float = 0.0
    children: list[Node] = field(default_factory=list)
    leaf: int = -1


class Tree:
    def __init__(self, points: np.ndarray, leaf_rows: int, seed: int = 3) -> None:
        self.rng = np.random.default_rng(seed)
        self.leaves: list[Node] = []
        self.root = self._grow(points.astype(np.float64), leaf_rows)

    def _grow(self, points: np.ndarray, leaf_rows: int) -> Node:
        centre = points.mean(axis=0)
        node = Node(centre, float(np.sqrt(((points - centre) ** 2).sum(axis=1).max())))
        if len(points) > leaf_rows:
            centres = points[self.rng.choice(len(points), min(BRANCH, max(2, -(-len(points) // leaf_rows))), replace=False)]
            for _ in range(12):
                at = self._nearest(points, centres)
                centres = np.stack([points[at == k].mean(axis=0) if (at == k).any() else centres[k] for k in range(len(centres))])
            at = self._nearest(points, centres)
            if len(np.unique(at)) > 1:
                node.children = [self._grow(points[at == k], leaf_rows) for k in np.unique(at)]
                return node
        node.leaf = len(self.leaves)
        self.leaves.append(node)
        return node

    @staticmethod
    def _nearest(points: np.ndarray, centres: np.ndarray) -> np.ndarray:
        return (0.5 * (centres**2).sum(axis=1) - points @ centres.T).argmin(axis=1)

    def assign(self, points: np.ndarray) -> np.ndarray:
        """The leaf of each point, by the nearest centre at every level."""
        out = np.zeros(len(points), np.int32)

        def walk(node: Node, rows: np.ndarray) -> None:
            if node.leaf >= 0 or not len(rows):
                out[rows] = node.leaf
                return
            at = self._nearest(points[rows], np.stack([c.centre for c in node.children]))
            for k, child in enumerate(node.children):
                walk(child, rows[at == k])

        walk(self.root, np.arange(len(points)))
        return out

    def visits(self, query: np.ndarray, width: int, sizes: dict[int, int] | None = None, least: int = 0) -> list[int]:
        """The first ``width`` leaves in best-bin-first order, and more until they hold ``least`` rows by ``sizes``."""
        norm, out, n, rows = float(np.linalg.norm(query)), [], 0, 0
        queue: list[tuple[float, int, Node]] = [(0.0, 0, self.root)]
        while queue and (len(out) < width or rows < least):
            _, _, node = heapq.heappop(queue)
            if node.leaf >= 0:
                out.append(node.leaf)
                rows += (sizes or {}).get(node.leaf, 0)
                continue
            bounds = np.stack([c.centre for c in node.children]) @ query
            for child, b in zip(node.children, bounds.tolist(), strict=True):
                n += 1
                heapq.heappush(queue, (-(b + TIGHT * norm * child.radius), n, child))
        return out


def _matrix(v: pd.Series) -> np.ndarray:
    return np.stack(v.to_list()).astype(np.float64) if len(v) else np.zeros((0, 1))


def _best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Rows of the k greatest scores, ties to smaller ids."""
    if len(scores) > 4 * k:
        edge = np.partition(scores, len(scores) - k)[len(scores) - k]
        near = np.flatnonzero(scores >= edge)
    else:
        near = np.arange(len(scores))
    return near[np.lexsort((ids[near], -scores[near]))[:k]]


def _top(frames: Iterator[pd.DataFrame], queries: tuple[np.ndarray, np.ndarray], k: int) -> Iterator[pd.DataFrame]:
    """Best k of each batch for a bounded set of queries."""
    q_ids, q = queries
    for f in frames:
        ids, scores = f["vec_id"].to_numpy(np.int64), q @ _matrix(f["v"]).T
        for j in range(len(q_ids)):
            s = np.where(ids == q_ids[j], -np.inf, scores[j])
            at = _best(s, ids, k)
            at = at[np.isfinite(s[at])]
            yield pd.DataFrame({"query_id": q_ids[j], "vec_id": ids[at], "score": s[at], "leaf": f["leaf"].to_numpy()[at]})


def _ranked(rows: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


class Index:
    """The fitted tree and the table of all vectors with their leaves."""

    def __init__(self, vectors: DataFrame) -> None:
        spark = vectors.sparkSession
        self.n = vectors.count()
        step = max(1, -(-self.n // SAMPLE))
        sample = vectors.where(F.pmod(F.xxhash64("vec_id", F.lit(3)), F.lit(step)) == 0).orderBy("vec_id").limit(2 * SAMPLE).toPandas()
        # Three times the cube root of the rows: leaves grow slower than rows, so that what
        # queries meet does too; never more than MOST_LEAVES.
        rows = max(len(sample) / max(1, min(MOST_LEAVES, 3 * self.n ** (1 / 3))), 8)
        self.tree = Tree(_matrix(sample["v"]) if len(sample) else np.zeros((1, 1)), int(rows))
        sent = spark.sparkContext.broadcast(self.tree)

        def assign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for b in batches:
                if len(b):
                    yield b.assign(leaf=sent.value.assign(_matrix(b["v"])))

        self.rows = materialize(vectors.mapInPandas(assign, "vec_id long, v array<float>, leaf int"), "leaves")
        stats = {r.leaf: r.n for r in self.rows.groupBy("leaf").agg(F.count("*").alias("n")).collect()}  # at most MOST_LEAVES x BRANCH
        self.sizes = stats
        self.sent = sent

    def calibrate(self, queries: DataFrame, k: int, recall: float = RECALL) -> int:
        """The least width at which a bounded set of queries has the recall, against all rows."""
        some = queries.orderBy(F.xxhash64("vec_id", F.lit(4)), "vec_id").limit(CALIBRATION).toPandas()
        if not len(some):
            return 1
        sent = self.rows.sparkSession.sparkContext.broadcast((some["vec_id"].to_numpy(np.int64), _matrix(some["v"])))
        truth = _ranked(self.rows.mapInPandas(lambda it: _top(it, sent.value, k), "query_id long, vec_id long, score double, leaf int"), k).toPandas()
        order = {i: {leaf: n for n, leaf in enumerate(self.tree.visits(q, len(self.tree.leaves)))} for i, q in zip(*sent.value, strict=True)}
        need = np.sort([order[q][leaf] + 1 for q, leaf in zip(truth["query_id"], truth["leaf"], strict=True)])
        return int(need[min(len(need) - 1, int(np.ceil(recall * len(need))) - 1)]) if len(need) else 1

    def search(self, queries: DataFrame, k: int, width: int) -> DataFrame:
        sent, sizes, chunks = self.sent, self.sizes, {leaf: -(-n // CHUNK) for leaf, n in self.sizes.items()}
        many = self.rows.sparkSession.sparkContext.broadcast(chunks)

        def visit(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for b in batches:
                out: list[tuple] = []
                for i, v in zip(b["vec_id"], b["v"], strict=True):
                    for leaf in sent.value.visits(np.asarray(v, np.float64), width, sizes, k + 1):
                        out += [(i, v, leaf, c) for c in range(many.value.get(leaf, 0))]
                yield pd.DataFrame(out, columns=["vec_id", "v", "leaf", "chunk"])

        def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            size = np.array([many.value.get(n, 1) for n in range(len(sent.value.leaves))])
            for b in batches:
                ids = b["vec_id"].to_numpy(np.int64).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
                yield b.assign(chunk=((ids >> np.uint64(33)).astype(np.int64) % size[b["leaf"].to_numpy()]))

        asked = queries.select("vec_id", "v").mapInPandas(visit, "vec_id long, v array<float>, leaf int, chunk int")
        # Queries of one leaf are cut as well; each cut meets the leaf's chunk in a group of its own.
        cuts = asked.groupBy("leaf", "chunk").agg(F.ceil(F.count("*") / CHUNK).cast("int").alias("cuts"))
        asked = asked.join(cuts, ["leaf", "chunk"]).withColumn("cut", F.pmod(F.xxhash64("vec_id", F.lit(6)), "cuts").cast("int")).drop("cuts")
        dealt = self.rows.mapInPandas(deal, "vec_id long, v array<float>, leaf int, chunk int").join(cuts, ["leaf", "chunk"]).withColumn("cut", F.explode(F.sequence(F.lit(0), F.col("cuts") - 1))).drop("cuts")

        def meet(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
            if not len(left) or not len(right):
                return pd.DataFrame({"query_id": [], "vec_id": [], "score": []})
            left, right = left.sort_values("vec_id", kind="stable"), right.sort_values("vec_id", kind="stable")
            q_ids, q = left["vec_id"].to_numpy(np.int64), _matrix(left["v"])
            ids, m = right["vec_id"].to_numpy(np.int64), _matrix(right["v"]).T
            out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
            for j in range(0, len(q), 256):
                for i, row in zip(q_ids[j : j + 256], q[j : j + 256] @ m, strict=True):
                    row[ids == i] = -np.inf
                    at = _best(row, ids, k)
                    at = at[row[at] > -np.inf]
                    out.append((np.full(len(at), i), ids[at], row[at]))
            a, b, c = map(np.concatenate, zip(*out, strict=True))
            return pd.DataFrame({"query_id": a, "vec_id": b, "score": c})

        key = ["leaf", "chunk", "cut"]
        met = asked.groupBy(*key).cogroup(dealt.groupBy(*key)).applyInPandas(meet, "query_id long, vec_id long, score double")
        return _ranked(met, k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def neighbours(rows: DataFrame, every: int = 20, k: int = K) -> DataFrame:
    """query_id, rank, vec_id, score for the rows whose vec_id is divisible by ``every``."""
    vectors = usable(rows)
    index = Index(vectors)
    queries = vectors.where(F.pmod("vec_id", F.lit(every)) == 0)
    return index.search(queries, k, index.calibrate(queries, k))
