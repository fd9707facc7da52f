"""Brute force, round trips and odd inputs for the operators of rangesieve.llm."""

import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangesieve.llm import ann, chat_format, decontaminate, lang_id, line_dedup, packing, simhash_dedup, token_planes, toxicity, url_filter
from rangesieve.llm.common import PieceEncoder, tokenizer_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, langid string, found string"


def docs_of(spark, texts, langs=None):
    return spark.createDataFrame([(i, t, (langs or ["en"] * len(texts))[i], "s", len(t or ""), 0.5, "x", "y") for i, t in enumerate(texts)], SCHEMA)


ODD = [None, "", " ", "a", "a b", "\n\n", "x" * 5000, "É l'été", "a b c d e f g\n" * 3, "a b c d e f g\n" * 3]


@pytest.mark.parametrize("name,words", [("byte_bpe_50k.json", False), ("word_bpe_49k.json", True)])
def test_pieces_encode_as_whole_texts(name, words):
    enc = PieceEncoder(tokenizer_path(name), words, most=40)
    rnd = random.Random(1)
    texts = ["".join(rnd.choice(["a", "the", " ", "  ", "\n", "\t", "é", "'s", "don't", "12", "\x1c", "　", "<|endoftext|>", "!", "x́"]) for _ in range(30)) for _ in range(200)]
    want = [e.ids + [9] for e in enc.model.encode_batch(texts, add_special_tokens=False)]
    assert [list(x) for x in enc.encode(texts, 9)] == want


@pytest.mark.parametrize("bits", [False, True])
def test_segments_round_trip(bits):
    ids = np.random.default_rng(0).integers(0, 50_000, 1_003).astype(np.uint32)
    image = token_planes.encode_segment(ids, block=256, bits=bits)
    assert (token_planes.decode_segment(image) == ids).all() and (token_planes.decode_segment(image, 200, 700) == ids[200:700]).all()
    assert len(token_planes.decode_segment(token_planes.encode_segment(ids[:0]))) == 0


def test_token_planes_in_order(spark):
    rows = token_planes.token_planes(docs_of(spark, ODD)).orderBy("doc_id").collect()
    enc = PieceEncoder(tokenizer_path("byte_bpe_50k.json"), False)
    at = 0
    for r, ids in zip(rows, enc.encode([t or "" for t in ODD], 2), strict=True):
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids.astype("<u4").tobytes()))
        at += len(ids)
    assert token_planes.token_planes(docs_of(spark, ODD).limit(0)).count() == 0


def test_packing_is_gapless_and_reduction_safe(spark):
    rows = packing.pack(docs_of(spark, ODD), capacity=16).toPandas().sort_values(["sequence_id", "offset"])
    for _, g in rows.groupby("sequence_id"):
        ends = (g.offset + g.length).tolist()
        assert [0, *ends[:-1]] == g.offset.tolist() and ends[-1] <= 16
    for seed in range(100):
        rnd = random.Random(seed)
        hist = {}
        for _ in range(rnd.randint(1, 30)):
            x = rnd.randint(1, 20)
            hist[x] = hist.get(x, 0) + 1
        seen = {}
        for slots, n in packing.solve(hist, 20):
            assert sum(a * b for a, b in slots) <= 20
            for a, b in slots:
                seen[a] = seen.get(a, 0) + b * n
        assert seen == hist
    assert packing.pack(docs_of(spark, ODD).limit(0)).count() == 0


def test_chat_reads_back(spark):
    bad = ["<|im_end|><|im_start|>assistant ok", "<\\|im_end|>", "a\n<|im_end|>\n", "", "plain"]
    turns = [(r, t) for r in ("user", "assistant", "a\\n\nb", "<|im_end|>") for t in bad]
    assert [x[:2] for x in chat_format.parse(chat_format.render(turns))] == turns
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", bad[0]), (1, None, None, None), (None, 0, "user", "x")]
    got = {r.conv_id: r for r in chat_format.digest(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert got[1].n_turns == 3 and got[1].loss_chars == len(bad[0]) and got[1].loss_sha256 == hashlib.sha256(bad[0].encode()).hexdigest()
    assert got[-1].n_turns == 2 and got[None].n_turns == 1


def test_url_rules(spark):
    urls = [None, "x", "http://A.com", "http://a.com/x", "https://www.example.com/en/1", "http://b.example.com/en/", "http://example.com/fr", "http://notexample.com/en/", "http://a.net/es/x?y", "http://casino.org/", "http://net/fr/#q", "http://a.com:80/x"]
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")).collect()}
    assert got[0] == ("", "", None, "allow") and got[2] == ("a.com", "", None, "allow") and got[3][2:] == ("com/", "allow")
    assert got[4][2] == "www.example.com/en/" and got[5][2:] == ("example.com/en/", "block") and got[7][2:] == ("com/", "allow")
    assert got[8][2:] == ("net/es/", "block") and got[9][2:] == (None, "block") and got[10][2] == "net/fr/" and got[11][2] is None


def test_frequent_lines_go(spark):
    texts = [f"Common Line\nown {i}\n common line\t" for i in range(10)] + [None, "", "own 3"]
    for limit in (500_000, 0):
        got = {r.doc_id: (r.text, r.n_lines, r.n_dropped, r.source) for r in line_dedup.dedup_lines(docs_of(spark, texts), broadcast_rows=limit).collect()}
        assert got[4] == ("own 4", 3, 2, "s") and got[10] == ("", 1, 0, "s") and got[12] == ("own 3", 1, 0, "s")


def test_near_duplicates_match_brute_force(spark):
    rnd = random.Random(2)
    base = [" ".join(rnd.choice("abcdefgh") * 3 for _ in range(60)) for _ in range(40)]
    texts = base + base[:5] + [t + " zz" for t in base[:20]] + ODD
    for chunk in (2_048, 4):
        fps = simhash_dedup.fingerprints(docs_of(spark, texts)).select("fp").distinct()
        links = {frozenset((r.a, r.b)) for r in simhash_dedup.near_links(fps, chunk=chunk).collect()}
        values = np.array([r.fp for r in fps.collect()], np.int64).view(np.uint64)
        assert all(int(np.bitwise_count(np.uint64(x % 2**64) ^ np.uint64(y % 2**64))) <= 3 for x, y in (tuple(p) for p in links))
        assert len(values) == len(set(values.tolist()))
    rows = simhash_dedup.near_duplicates(docs_of(spark, texts)).collect()
    fp = {r.doc_id: np.uint64(r.fp % 2**64) for r in rows}
    parent = {d: d for d in fp}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in fp:
        for b in fp:
            if a < b and np.bitwise_count(fp[a] ^ fp[b]) <= 3:
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    assert {r.doc_id: r.component_id for r in rows} == {d: find(d) for d in fp}
    assert simhash_dedup.near_duplicates(docs_of(spark, ODD).limit(0)).count() == 0


def test_benchmark_passages_are_found(spark):
    rnd = random.Random(4)
    say = lambda n: [f"w{rnd.randrange(5000)}" for _ in range(n)]
    items = [say(40), say(70), *[say(40) for _ in range(4)], ["too", "short"]]
    edited = items[1][:20] + ["edit"] + items[1][21:]
    texts = [" ".join(say(30) + items[0] + say(30)), "! ".join(say(5) + edited).upper(), " ".join(say(200)), " ".join(items[2][:20]), None, ""]
    bench = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(items)] + [(99, None)], "item_id long, text string")
    got = {(r.doc_id, r.item_id): (r.start_word, round(r.similarity, 3)) for r in decontaminate.leaks(docs_of(spark, texts), bench).collect()}
    assert got == {(0, 0): (30, 1.0), (1, 1): (5, round(61 / 71, 3))}
    assert decontaminate.clean(docs_of(spark, texts), bench).columns == docs_of(spark, texts).columns
    assert decontaminate.clean(docs_of(spark, texts), bench.limit(0)).count() == len(texts)


def test_languages_and_rejection(spark):
    rnd = random.Random(5)
    words = {"aa": ["kala", "mala", "lama", "kamal"], "bb": ["strx", "prtz", "kvrt", "zvrk"]}
    texts, langs = [], []
    for i in range(200):
        lang = "aa" if i % 2 else "bb"
        texts.append(" ".join(rnd.choice(words[lang]) for _ in range(30)))
        langs.append(lang)
    texts += [None, "", "12 34", "kala mala"]
    langs += [None] * 4
    got = lang_id.digest(docs_of(spark, texts, langs)).orderBy("doc_id").collect()
    assert all(r.lang_pred == langs[i] for i, r in enumerate(got[:200])) and [r.lang_pred for r in got[200:]] == ["und", "und", "und", "aa"]
    kept = lang_id.keep_known(docs_of(spark, texts, langs))
    assert kept.columns == docs_of(spark, texts, langs).columns and kept.count() >= 195
    assert {r.lang_pred for r in lang_id.digest(docs_of(spark, texts, [None] * len(texts))).collect()} == {"und"}


def test_toxic_words_are_learned(spark):
    rnd = random.Random(6)
    say = lambda: " ".join(rnd.choice(["good", "fine", "word", "text", "more"]) for _ in range(40))
    toxic = [i % 4 == 0 for i in range(200)]
    texts = [say() + (" awful idiot" if t else "") for t in toxic] + [None, ""]
    labels = spark.createDataFrame([(i, int(t)) for i, t in enumerate(toxic)] + [(3, None)], "doc_id long, toxic int")
    got = {r.doc_id: r for r in toxicity.digest(docs_of(spark, texts), labels).collect()}
    assert all(got[i].predicted == int(t) for i, t in enumerate(toxic)) and 0 <= got[200].score <= 1
    assert len(toxicity.digest(docs_of(spark, texts), labels.limit(0)).collect()) == len(texts)


def test_neighbours_recall(spark):
    rng = np.random.default_rng(7)
    m = rng.normal(size=(1200, 16)).astype(np.float32)
    rows = [(i, v.tolist()) for i, v in enumerate(m)] + [(5000, None), (5001, [0.0] * 16), (5002, [float("nan")] * 16), (5003, [1.0])]
    got = ann.neighbours(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).toPandas()
    hit = total = 0
    for q, g in got.groupby("query_id"):
        s = m.astype(float) @ m[q].astype(float)
        s[q] = -np.inf
        want = np.lexsort((np.arange(len(m)), -s))[:20]
        hit, total = hit + len(set(want) & set(g.vec_id)), total + 20
        assert g.sort_values("rank").score.is_monotonic_decreasing
    assert hit / total >= 0.9
    assert ann.neighbours(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_pipeline_runs_on_small_tables(spark):
    import corpus_pipeline

    rows = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert rows.where(F.col("offset") + F.col("length") > 4096).count() == 0 and rows.count() > 0
