"""The pipeline's near-duplicate stage against all pairs of texts."""

import random

import numpy as np
import pyarrow.parquet as pq
from pyspark.sql import functions as F

from meetpoint.llm import similarity, simhash

DOCS = "doc_id long, text string, mark string, fp int"


def grams(text):
    words = (text or "").encode().lower().split()
    return {b" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def components(texts):
    sets = [grams(t) for t in texts]
    root = list(range(len(sets)))
    posted = {}
    near = set()
    for i, s in enumerate(sets):  # pairs without a common shingle have similarity zero
        for g in s:
            for j in posted.get(g, ()):
                near.add((j, i))
            posted.setdefault(g, []).append(i)
    for i, j in near:
        if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
            a, b = root[i], root[j]
            if a != b:
                root = [a if r == b else r for r in root]
    return root


def stay(spark, texts, ids=None):
    rows = [(i if ids is None else ids[i], t, "x", 1) for i, t in enumerate(texts)]
    return sorted(r.doc_id for r in simhash.drop_near_duplicates(spark.createDataFrame(rows, DOCS)).collect())


def first_of(root):
    return sorted({r: i for i, r in reversed(list(enumerate(root)))}.values())


def test_near_stage_on_given_documents(spark):
    texts = pq.read_table("/root/testdata/sf0.01/documents.parquet", columns=["text"])["text"].to_pylist()
    root = components(texts)
    got, want = set(stay(spark, texts)), set(first_of(root))
    assert len(want) < len(texts)
    assert want <= got and len(got - want) <= 0.02 * (len(texts) - len(want))


def test_near_stage_recall_by_similarity(spark):
    rng = random.Random(3)
    texts = []
    for k in range(300):
        words = [f"w{rng.randrange(5000)}" for _ in range(rng.randint(60, 400))]
        texts.append(" ".join(words))
        for at in rng.sample(range(len(words)), max(1, len(words) // rng.choice((35, 50, 80, 200)))):
            words[at] = "other"
        texts.append(" ".join(words))
    pairs = [(2 * k, 2 * k + 1) for k in range(300) if len(grams(texts[2 * k]) & grams(texts[2 * k + 1])) >= 0.8 * len(grams(texts[2 * k]) | grams(texts[2 * k + 1]))]
    assert 100 < len(pairs) < 290
    got = set(stay(spark, texts))
    assert got >= set(range(600)) - {j for _, j in pairs}
    assert len([j for _, j in pairs if j in got]) <= 0.02 * len(pairs)


def test_near_stage_edges(spark):
    assert stay(spark, []) == []
    assert stay(spark, [None, "", " \n", "a b", "A b", "a c"]) == [0, 3, 5]
    assert stay(spark, ["a b c d e f g"] * 3, [7, 5, 5]) == [5]
    out = simhash.drop_near_duplicates(spark.createDataFrame([(None, "a b", "x", 1), (4, "a b", "y", 2), (9, "long " * 30000, None, None)], DOCS))
    assert out.columns == ["doc_id", "text", "mark", "fp"] and sorted((r.doc_id, r.mark) for r in out.collect()) == [(4, "y"), (9, None)]


def test_large_buckets_lose_no_link(spark, monkeypatch):
    """Groups that share a template, by blocks and by fresh bands, against all pairs."""
    rng = random.Random(8)
    frame = [f"t{k}" for k in range(50)]
    texts = []
    for k in range(120):
        own = [f"o{k}_{i}" for i in range(25)]
        near = list(own)
        near[rng.randrange(25)] = f"n{k}"
        texts += [" ".join(frame + own), " ".join(frame + near)]
    root = components(texts)
    for block in (1024, 50):
        monkeypatch.setattr(similarity, "BLOCK", block)
        bodies = spark.createDataFrame(list(enumerate(texts)), "mark long, body string")
        links = [(r.a, r.b) for r in similarity.similar(bodies).collect()]
        assert all(root[a] == root[b] for a, b in links)
        found = {frozenset(x) for x in links}
        pairs = [(i, i + 1) for i in range(0, 240, 2) if root[i] == root[i + 1]]
        assert len(pairs) > 100 and sum(frozenset(p) in found for p in pairs) >= 0.98 * len(pairs)


def test_ring_proposes_pairs_of_the_near_stage(spark, monkeypatch):
    """Without any band, what differs in few fingerprint bits is still found, and the texts still decide."""
    rng = random.Random(5)
    texts = []
    for k in range(40):
        words = [f"r{rng.randrange(5000)}" for _ in range(400)]
        texts.append(" ".join(words))
        words[200] = "other"
        texts.append(" ".join(words))
    fps = [simhash.simhash(np.unique(simhash.shingle_hashes(t, 5))) for t in texts]
    close = [2 * k + 1 for k in range(40) if (fps[2 * k] ^ fps[2 * k + 1]).bit_count() <= simhash.NEAR]
    assert 10 < len(close) < 40
    signature = simhash.signature
    monkeypatch.setattr(simhash, "signature", lambda *a: signature(*a).withField("keys", F.array().cast("array<long>")))
    assert stay(spark, texts) == sorted(set(range(80)) - set(close))
    # equal or close fingerprints of texts that are not similar: the ring pairs them, the texts do not
    rows = [(0, "a b c d e f", 7), (1, "g h i j k l", 7), (2, "a b c d e f", 6)]
    pairs = simhash.ring_pairs(spark.createDataFrame(rows, "mark long, body string, fp long"))
    assert sorted(map(tuple, pairs.collect())) == [(0, 1), (0, 2)]
    parts = spark.createDataFrame(rows, "mark long, body string, fp long").withColumn("keys", F.array().cast("array<long>"))
    assert [tuple(r) for r in similarity.similar(parts, proposed=pairs).collect()] == [(0, 2)]
