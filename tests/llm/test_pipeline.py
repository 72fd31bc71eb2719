"""The pipeline against the same stages in plain Python on a small folder of tables."""

import random
import zlib

import numpy as np
from meetpoint import _tokenizer_assets

import corpus_pipeline
from meetpoint.llm import packing, secrets, simhash, toxicity


def test_pipeline(spark, tmp_path):
    rng = random.Random(6)
    words = [f"word{k}" for k in range(300)]
    body = lambda: " ".join(rng.choices(words, k=80))
    texts = [body() + (" dreadfulword" if i % 4 == 0 else "") for i in range(120)]
    texts += [texts[1], texts[1].replace(" ", "\n"), texts[2] + " ", None, "", body() + ' token = "0123456789abcdef0123456789abcdef" end']
    docs = [(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    labels = [(i, 1, int(i % 4 == 0)) for i in range(120)]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")

    train = sorted((texts[i], x) for i, _, x in labels if zlib.crc32(str(i).encode()) % 5)
    model = toxicity.fit(train)
    kept = {i: t for i, t in enumerate(texts) if model.score(t) < 0.5}
    assert sum(i % 4 == 0 and i < 120 for i in kept) <= 3 and len(kept) > 85
    groups = {}
    for i, t in kept.items():
        groups.setdefault("".join((t or "").split()), []).append((-len(t or ""), i))
    kept = {i: kept[i] for i in sorted(min(g)[1] for g in groups.values())}
    fps = {i: simhash.simhash(simhash.shingle_hashes(t, 5)) for i, t in kept.items()}
    root = {i: i for i in fps}
    for a in fps:
        for b in fps:
            if a < b and bin(fps[a] ^ fps[b]).count("1") <= 7:
                x, y = a, b
                while root[x] != x:
                    x = root[x]
                while root[y] != y:
                    y = root[y]
                root[max(x, y)] = min(x, y)
    kept = {i: t for i, t in kept.items() if root[i] == i}
    field = secrets.fit([t or "" for t in kept.values()])
    encoder = packing.WordEncoder(_tokenizer_assets.path("word_bpe_49k.json"))
    want = set()
    for (i, t), (_, spans) in zip(kept.items(), secrets.scan_texts(list(kept.values()), field)):
        data = next(encoder.encode([(secrets.redact(t, spans) or "").encode()])) + np.array([2], "<u4").tobytes()
        want |= {(i, s, n, zlib.crc32(data[4 * s : 4 * (s + n)])) for s, n in packing.power_pieces(len(data) // 4)}
    got = {(r.doc_id, r.start, r.length, r.ids_crc32) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert got == want
