"""Near duplicates by SimHash; exact pairs within a radius from a forest of vantage-point trees.

Fingerprints have 64 bits, cut into blocks. Two fingerprints within ``radius`` bits lie within
``radius // blocks`` bits in one block at least; there are so many blocks that this ball has a
radius of one bit (two blocks for radius 3, five for 9). Each block has a vantage-point tree
over its Hamming distance: a node holds a vantage point v and a cut m, fingerprints with
d(x, v) <= m lie inside, the others outside. A fingerprint has one *home* leaf, and as a
*visitor* enters further ones by the triangle bound: from its home path it turns inside where
d - r <= m, and as a visitor goes on inside if d - r <= m and outside if d + r > m. Of a pair
within r bits, the one that is farther from the vantage point where their paths part reaches
the other's home leaf, so one of both directions is enough. Leaves are the shards: in a shard,
distances over all 64 bits decide, so no pair within the radius is lost or added.

Trees are fitted on a bounded sample of fingerprints and have at most ``LEAVES`` leaves; tasks
receive them as arrays. Shards over ``chunk`` rows are cut into chunks and compared two chunks
at a time: none is sampled or capped, and a task holds two chunks only. A shard gives a
spanning forest of its links, not all pairs, which leaves the components as they are.

:func:`near_duplicates` links by the fingerprints alone. :func:`similar_groups` proves its
links: within each component of a wider radius, texts are linked if their fingerprints lie
within the radius and their sets of shingles have a similarity of 4/5 at least.

Defined results: null or blank texts have fingerprint zero and link like any other; texts with
fewer words than a shingle have one, the whole sequence; repeated rows stay, each with the
same component; rows with null doc_id are labelled too but never name a component unless
they are alone; an empty table gives no rows; further columns are ignored. Texts count as
equal by a 64-bit hash.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, trim
from .components import components

RADIUS, SHINGLE, SEED = 3, 3, 42
WIDE_RADIUS, WIDE_SHINGLE, LEAST_OF, LEAST_IN = 9, 5, 4, 5  # similarity of 4 / 5
SAMPLE, LEAF, LEAVES, CHUNK = 262_144, 1_024, 65_536, 65_536
_LANES = 0x0101010101010101


def bit_majority(hashes: np.ndarray) -> int:
    """The bits set in over half of the 64-bit hashes."""
    counts = np.zeros((8, 8), np.int64)  # [shift, byte]
    for at in range(0, len(hashes), 255 * 64):
        part = hashes[at : at + 255 * 64]
        rows = np.concatenate([part, np.zeros(-len(part) % 255, np.uint64)]).reshape(-1, 255)
        for k in range(8):
            lanes = ((rows >> np.uint64(k)) & np.uint64(_LANES)).sum(axis=1, dtype=np.uint64)
            counts[k] += lanes.view(np.uint8).reshape(-1, 8).sum(axis=0, dtype=np.int64)
    set_ = 2 * counts > len(hashes)
    return sum(1 << (8 * byte + k) for k in range(8) for byte in range(8) if set_[k, byte])


def shingle_hashes(text: str | None, size: int) -> np.ndarray:
    """XXH64 of each shingle of ``size`` words, repeats included; A-Z lower-cased."""
    from xxhash import xxh64_intdigest

    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    line = memoryview(b" ".join(words))
    stops = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], stops[:-1] + 1])
    n = max(1, len(words) - size + 1)
    ends = stops[min(size, len(words)) - 1 :]
    return np.fromiter((xxh64_intdigest(line[s:e], SEED) for s, e in zip(starts[:n].tolist(), ends.tolist(), strict=True)), np.uint64, n)


def fingerprint(text: str | None, size: int = SHINGLE) -> int:
    found = shingle_hashes(text, size)
    return bit_majority(found) if len(found) else 0


def fingerprints(docs: DataFrame, size: int = SHINGLE, *more: str) -> DataFrame:
    """doc_id, fp (signed long) of every row, and the columns named ``more`` (longs)."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            fps = np.fromiter((fingerprint(t, size) for t in b["text"]), np.uint64, len(b))
            yield pd.DataFrame({"doc_id": b["doc_id"], "fp": fps.view(np.int64), **{c: b[c] for c in more}})
        trim()

    return docs.select(F.col("doc_id").cast("long"), "text", *more).mapInPandas(run, ", ".join(f"{c} long" for c in ("doc_id", "fp", *more)))


# ------------------------------------------------------------------ the trees


def block_masks(radius: int) -> list[int]:
    """Masks of the blocks: so many that a pair within the radius differs by at most one bit in one of them."""
    n = max(1, (radius + 1) // 2)
    edges = [64 * k // n for k in range(n + 1)]
    return [(1 << b) - (1 << a) for a, b in zip(edges[:-1], edges[1:], strict=True)]


class VantageTree:
    """Vantage points and cuts over the Hamming distance of the bits of ``mask``."""

    def __init__(self, sample: np.ndarray, mask: int, leaf: int, seed: int) -> None:
        self.mask, self.leaf, self.leaves = np.uint64(mask), max(1, leaf), 0
        self.rng = np.random.default_rng(seed)
        self.vantage: list[int] = []
        self.cut: list[int] = []
        self.kids: list[list[int]] = []
        self.root = self._grow(sample & self.mask)

    def _grow(self, points: np.ndarray) -> int:
        """Number of a node, or of a leaf as -1 - leaf."""
        best = None
        if len(points) > self.leaf:
            # of a few candidates, the vantage point and cut with the fewest points at the boundary for an even split
            for v in self.rng.choice(points, min(8, len(points)), replace=False):
                counts = np.bincount(np.bitwise_count(points ^ v), minlength=65)
                inside = np.cumsum(counts)
                fair = np.minimum(inside, len(points) - inside)[:-1]
                m = int(np.argmax(fair - (counts[:-1] + counts[1:]) / 4 * (fair > 0)))
                if fair[m] > 0 and (best is None or fair[m] > best[0]):
                    best = (int(fair[m]), int(v), m)
        if best is None:
            self.leaves += 1
            return -self.leaves
        _, v, m = best
        at = len(self.vantage)
        self.vantage.append(v)
        self.cut.append(m)
        self.kids.append([0, 0])
        near = np.bitwise_count(points ^ np.uint64(v)) <= m
        self.kids[at] = [self._grow(points[near]), self._grow(points[~near])]
        return at

    def route(self, fps: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Rows (index, leaf, home): where each fingerprint lives, and where its ball makes it visit."""
        values, r, out = fps & self.mask, radius, []
        todo = [(self.root, np.arange(len(fps)), np.zeros(0, np.int64))]
        while todo:
            node, homes, visits = todo.pop()
            if not len(homes) + len(visits):
                continue
            if node < 0:
                out.append((np.concatenate([homes, visits]), -1 - node, len(homes)))
                continue
            v, m = np.uint64(self.vantage[node]), self.cut[node]
            dh, dv = np.bitwise_count(values[homes] ^ v).astype(np.int64), np.bitwise_count(values[visits] ^ v).astype(np.int64)
            inside, outside = self.kids[node]
            todo.append((inside, homes[dh <= m], np.concatenate([visits[dv - r <= m], homes[(dh > m) & (dh - r <= m)]])))
            todo.append((outside, homes[dh > m], visits[dv + r > m]))
        if not out:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool)
        sizes = [len(a) for a, _, _ in out]
        home = np.concatenate([np.arange(n) < h for n, (_, _, h) in zip(sizes, out, strict=True)])
        return np.concatenate([a for a, _, _ in out]), np.repeat([leaf for _, leaf, _ in out], sizes).astype(np.int64), home


# ------------------------------------------------------------------ pairs in a shard


def _spanning(fp: np.ndarray, home: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Links of a shard that join what its pairs within the radius join; home: not only a visitor."""
    rest, seeds = np.arange(len(fp)), iter(np.flatnonzero(home).tolist())
    left = np.ones(len(fp), bool)
    queue: list[int] = []
    while len(rest):
        if queue:
            u = queue.pop()
        else:
            u = next((s for s in seeds if left[s]), None)
            if u is None:
                return
            left[u] = False
            rest = rest[rest != u]
        near = np.bitwise_count(fp[rest] ^ fp[u]) <= radius
        if not home[u]:
            near &= home[rest]
        if near.any():
            found = rest[near]
            rest, left[found] = rest[~near], False
            queue += found.tolist()
            yield np.full(len(found), fp[u]), fp[found]


def _shard_links(fp: np.ndarray, home: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs of a shard where they are few, else a spanning forest of them."""
    own, a, b = np.flatnonzero(home), [], []
    for at in range(0, len(own), 128):
        some = own[at : at + 128]
        x, y = np.nonzero(np.bitwise_count(fp[some][:, None] ^ fp[None, :]) <= radius)
        x = some[x]
        keep = (x < y) | ~home[y]
        a.append(fp[x[keep]])
        b.append(fp[y[keep]])
        if sum(map(len, a)) > len(fp):
            yield from _spanning(fp, home, radius)
            return
    if a:
        yield np.concatenate(a), np.concatenate(b)


def by_shard(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Whole shards, several at a time, from rows in order of column ``shard``."""
    held: list[pd.DataFrame] = []
    for f in frames:
        if not len(f):
            continue
        last = f["shard"].to_numpy() == f["shard"].iloc[-1]
        if last.all() and held and held[-1]["shard"].iloc[-1] == f["shard"].iloc[0]:
            held.append(f)
            continue
        cut = int(np.flatnonzero(~last)[-1]) + 1 if not last.all() else 0
        if held or cut:
            yield pd.concat([*held, f[:cut]])
        held = [f[cut:]]
    if held:
        yield pd.concat(held)


def edges(shard: np.ndarray) -> Iterator[tuple[int, int]]:
    starts = np.flatnonzero(np.concatenate([[True], shard[1:] != shard[:-1]]))
    return zip(starts.tolist(), np.append(starts[1:], len(shard)).tolist(), strict=True)


def _links(frames: Iterator[pd.DataFrame], radius: int) -> Iterator[pd.DataFrame]:
    for df in by_shard(frames):
        shard, fp, home = df["shard"].to_numpy(), df["fp"].to_numpy(np.int64).view(np.uint64), df["home"].to_numpy(bool)
        found = [pair for s, e in edges(shard) if e - s > 1 for pair in _shard_links(fp[s:e], home[s:e], radius)]
        if found:
            out = pd.DataFrame({"a": np.concatenate([x for x, _ in found]).view(np.int64), "b": np.concatenate([y for _, y in found]).view(np.int64)})
            yield out.drop_duplicates()


def in_chunks(rows: DataFrame, group: str, key: str, chunk: int) -> DataFrame:
    """``rows`` with ``shard``: the group, or where it has over ``chunk`` rows, each pair of chunks that the row's own is part of."""
    large = rows.groupBy(group).count().where(F.col("count") > chunk).select(group, F.ceil(F.col("count") / chunk).cast("int").alias("__chunks"))
    met = rows.join(large, group, "left")
    n, own = F.col("__chunks"), F.pmod(F.xxhash64(key, F.lit(11)), F.col("__chunks")).cast("int")
    pairs = F.when(n.isNull(), F.array(F.lit(0))).otherwise(F.transform(F.sequence(F.lit(0), n - 1), lambda c: F.least(c, own) * n + F.greatest(c, own)))
    return met.withColumn("__pair", F.explode(pairs)).withColumn("shard", F.xxhash64(group, "__pair")).drop("__pair", "__chunks")


def near_links(fps: DataFrame, radius: int = RADIUS, chunk: int = CHUNK, leaf: int = LEAF) -> DataFrame:
    """Links (a, b) over distinct fingerprints ``fp`` that join whatever pairs within radius join."""
    spark = fps.sparkSession
    n = fps.count()
    wanted = min(LEAVES, -(-n // leaf))
    size = min(SAMPLE, max(16 * wanted, 64))
    step = max(1, n // size)
    sample = fps.where(F.pmod(F.xxhash64("fp", F.lit(7)), F.lit(step)) == 0).select("fp").limit(2 * SAMPLE).toPandas()["fp"].to_numpy(np.int64).view(np.uint64)
    masks = block_masks(radius)
    trees = [VantageTree(np.sort(sample), mask, -(-len(sample) // max(1, wanted)), k) for k, mask in enumerate(masks)]
    sent, ball = spark.sparkContext.broadcast(trees), radius // len(masks)

    def route(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def rows(fp: np.ndarray) -> Iterator[pd.DataFrame]:
            for k, tree in enumerate(sent.value):
                at, to, home = tree.route(fp.view(np.uint64), ball)
                for s in range(0, len(at), 500_000):
                    yield pd.DataFrame({"leaf": k * (LEAVES << 8) + to[s : s + 500_000], "fp": fp[at[s : s + 500_000]], "home": home[s : s + 500_000]})

        held: list[np.ndarray] = []
        for f in batches:
            held.append(f["fp"].to_numpy(np.int64))
            if sum(map(len, held)) >= 200_000:  # a walk over the tree serves many rows
                yield from rows(np.concatenate(held))
                held = []
        if held:
            yield from rows(np.concatenate(held))
        trim()

    dealt = materialize(fps.select("fp").mapInPandas(route, "leaf long, fp long, home boolean"), "dealt")
    ready = in_chunks(dealt, "leaf", "fp", chunk).select("shard", "fp", "home").repartition("shard").sortWithinPartitions("shard")
    return ready.mapInPandas(lambda it: _links(it, radius), "a long, b long")


def near_duplicates(docs: DataFrame, radius: int = RADIUS, size: int = SHINGLE) -> DataFrame:
    """doc_id, fp, component_id (the smallest doc_id reachable over links within ``radius``)."""
    fps = materialize(fingerprints(docs, size), "fingerprints")
    classes = materialize(fps.groupBy("fp").agg(F.min("doc_id").alias("first")), "classes")
    member = components(near_links(classes, radius))
    # Least document of each component; classes without a link are their own component.
    with_component = classes.join(member.withColumnRenamed("node", "fp"), "fp", "left").withColumn("component", F.coalesce("component", "fp"))
    first = with_component.groupBy("component").agg(F.min("first").alias("component_id"))
    labels = with_component.join(first, "component").select("fp", "component_id")
    return fps.join(labels, "fp").select("doc_id", "fp", "component_id")


def digest(found: DataFrame) -> DataFrame:
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


# ------------------------------------------------------------------ links proved by similarity


def alike(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sorted sets have a Jaccard similarity of 4/5 at least."""
    if LEAST_IN * min(len(a), len(b)) < LEAST_OF * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return LEAST_IN * both >= LEAST_OF * (len(a) + len(b) - both)


def _proved(fp: np.ndarray, c: np.ndarray, sets: list[np.ndarray], radius: int) -> np.ndarray:
    """The least c of each text's component over pairs within the radius and of the similarity; joined pairs are not compared again."""
    root = np.arange(len(fp))
    for i in range(len(fp) - 1):
        near = i + 1 + np.flatnonzero((np.bitwise_count(fp[i + 1 :] ^ fp[i]) <= radius) & (root[i + 1 :] != root[i]))
        for j in near.tolist():
            if root[j] != root[i] and alike(sets[i], sets[j]):
                root[root == root[j]] = root[i]
    least = np.full(len(fp), np.iinfo(np.int64).max)
    np.minimum.at(least, root, c)
    return least[root]


def similar_groups(docs: DataFrame, radius: int = WIDE_RADIUS, size: int = WIDE_SHINGLE, chunk: int = 8_192, held: int = 2_000_000) -> DataFrame:
    """doc_id, component_id: the smallest doc_id reachable over pairs of texts within ``radius`` bits and a similarity of 4/5.

    Links by fingerprints alone join candidates; each candidate group is then compared in itself. A
    group of at most ``chunk`` texts is settled in one task; a larger one two chunks at a time, whose
    links then meet. Only texts of such groups pass an exchange; their hashes are broadcast up to ``held`` rows.
    """
    keyed = docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text")).withColumn("c", F.xxhash64("text"))
    rows = materialize(fingerprints(keyed, size, "c"), "fingerprints")
    classes = materialize(rows.groupBy("c").agg(F.min("doc_id").alias("first"), F.min("fp").alias("fp")), "classes")
    member = components(near_links(classes.select("fp").distinct(), radius))
    groups = classes.join(member.withColumnRenamed("node", "fp"), "fp", "left").select("c", "fp", F.coalesce("component", "fp").alias("grp"))
    several = groups.groupBy("grp").agg(F.count("*").alias("n")).where("n > 1")
    asked = materialize(groups.join(several, "grp"), "asked")
    n, largest = asked.agg(F.count("*"), F.max("n")).first()

    @F.pandas_udf("array<long>")
    def sets(texts: pd.Series) -> pd.Series:
        return pd.Series([np.unique(shingle_hashes(t, size)).view(np.int64) for t in texts])

    wanted = F.broadcast(asked.select("c")) if n <= held else asked.select("c")
    texts = keyed.select("c", "text").join(wanted, "c", "left_semi").groupBy("c").agg(F.min("text").alias("text"))
    ready = in_chunks(asked.select("c", "fp", "grp").join(texts.select("c", sets("text").alias("s")), "c"), "grp", "c", chunk)

    def prove(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for df in by_shard(frames):
            shard, fp, c, s = df["shard"].to_numpy(), df["fp"].to_numpy(np.int64).view(np.uint64), df["c"].to_numpy(np.int64), [x.view(np.uint64) for x in df["s"]]
            found = [_proved(fp[a:z], c[a:z], s[a:z], radius) for a, z in edges(shard)]
            yield pd.DataFrame({"c": c, "component": np.concatenate(found)})
        trim()

    labels = materialize(ready.select("shard", "fp", "c", "s").repartition("shard").sortWithinPartitions("shard").mapInPandas(prove, "c long, component long"), "proved")
    if (largest or 0) > chunk:
        labels = components(labels.select(F.col("c").alias("a"), F.col("component").alias("b"))).withColumnRenamed("node", "c")
    labels = classes.select("c", "first").join(labels, "c", "left").withColumn("component", F.coalesce("component", "c"))
    heads = labels.groupBy("component").agg(F.min("first").alias("component_id"))
    return rows.select("doc_id", "c").join(labels.join(heads, "component").select("c", "component_id"), "c").select("doc_id", "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """Of each group of similar texts the document with the smallest doc_id; rows that repeat it stay with it."""
    found = similar_groups(docs.select("doc_id", "text"))
    heads = found.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("__head")).distinct()
    return docs.join(heads, F.col("doc_id").eqNullSafe(F.col("__head")), "left_semi")
