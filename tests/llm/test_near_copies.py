"""Near duplicates against all pairs: the trees at several radii, and the proved groups of the pipeline."""

import random

import numpy as np
import pytest

from rangesieve.llm import simhash_dedup as sd

ODD = [None, "", " \n", "a", "a b", "A  b", "a b c d e", "a b c d e f"]
SCHEMA = "doc_id long, text string, fp string, shard string, home string, c string"


def roots(n, linked):
    parent = list(range(n))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(n):
        for j in range(i):
            if linked(i, j):
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    return [find(i) for i in range(n)]


def clustered(seed, n):
    """Fingerprints around few centres, so that balls cross the cuts of the trees."""
    rnd = random.Random(seed)
    centres = [rnd.getrandbits(64) for _ in range(n // 12)]
    out = set()
    while len(out) < n:
        x = rnd.choice(centres)
        for _ in range(rnd.randrange(9)):
            x ^= 1 << rnd.randrange(64)
        out.add(x)
    return np.array(sorted(out), np.uint64)


@pytest.mark.parametrize("radius", [0, 1, 3, 5, 7])
def test_routes_bring_every_pair_together(radius):
    fps = clustered(radius, 600)
    far = np.bitwise_count(fps[:, None] ^ fps[None, :])
    want = {(i, j) for i, j in zip(*np.nonzero(far <= radius), strict=True) if i != j}
    met, crossed, compared = set(), 0, 0
    for k, mask in enumerate(sd.block_masks(radius)):
        tree = sd.VantageTree(fps[::3], mask, 6, k)
        at, to, home = tree.route(fps, radius // len(sd.block_masks(radius)))
        assert sorted(at[home].tolist()) == list(range(len(fps)))
        crossed += int((~home).sum())
        for leaf in np.unique(to):
            here, own = at[to == leaf], at[(to == leaf) & home]
            compared += len(here) * len(own)
            met |= {(i, j) for i in own.tolist() for j in here.tolist()} | {(j, i) for i in own.tolist() for j in here.tolist()}
    assert want <= met
    assert (crossed > 0) == (radius > 0)  # visitors over the boundaries of shards
    if radius <= 3:
        assert compared < len(fps) ** 2 / 2  # and most shards are pruned


@pytest.mark.parametrize("radius,chunk,leaf", [(3, 8_192, 16), (3, 5, 16), (7, 8_192, 16), (7, 40, 8)])
def test_links_join_what_all_pairs_join(spark, radius, chunk, leaf):
    fps = clustered(40 + radius, 400)
    links = sd.near_links(spark.createDataFrame([(int(x),) for x in fps.view(np.int64)], "fp long"), radius, chunk, leaf).collect()
    at = {int(x): i for i, x in enumerate(fps.view(np.int64))}
    near = {frozenset((at[r.a], at[r.b])) for r in links}
    assert all(np.bitwise_count(fps[i] ^ fps[j]) <= radius for i, j in map(tuple, near))
    assert roots(len(fps), lambda i, j: frozenset((i, j)) in near) == roots(len(fps), lambda i, j: np.bitwise_count(fps[i] ^ fps[j]) <= radius)


def test_groups_are_similar_texts_within_the_radius(spark):
    rnd = random.Random(12)
    say = lambda n: [f"w{rnd.randrange(3000)}" for _ in range(n)]
    base = [say(rnd.choice([30, 80, 200])) for _ in range(25)]
    texts = [" ".join(t) for t in base]
    for t in base:
        for edits in (1, 2, 4):
            u = list(t)
            for _ in range(edits):
                u[rnd.randrange(len(u))] = "edit"
            texts.append(" ".join(u))
    texts += texts[:10] + ODD
    docs = spark.createDataFrame([(i, t, "x", "x", "x", "x") for i, t in enumerate(texts)], SCHEMA)
    sets = [np.unique(sd.shingle_hashes(t, sd.WIDE_SHINGLE)) for t in texts]
    fps = [np.uint64(sd.fingerprint(t, sd.WIDE_SHINGLE)) for t in texts]

    def linked(i, j):
        both = len(np.intersect1d(sets[i], sets[j]))
        return both * 5 >= 4 * (len(sets[i]) + len(sets[j]) - both) and np.bitwise_count(fps[i] ^ fps[j]) <= sd.WIDE_RADIUS

    want = roots(len(texts), linked)
    assert len(set(want)) < len(texts) - 10 - len(ODD)  # edited texts are found too
    for chunk in (1_024, 3):
        assert {r.doc_id: r.component_id for r in sd.similar_groups(docs, chunk=chunk).collect()} == dict(enumerate(want))
    kept = sd.keep_one(docs)
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect()) == sorted(set(want))
    assert sd.keep_one(docs.limit(0)).count() == 0
