"""The dealt operators against plain Python on small tables, with nulls, ties, repeats, empty tables, clashing names."""

import hashlib
import random
import zlib

import numpy as np
from meetpoint import _tokenizer_assets
import pytest
import xxhash

from meetpoint.llm import ann, bpe, exact, lines, packing, passages, quality, secrets, simhash, toxicity

DOCS = "doc_id long, text string, kept string, fp string, length int"


def table(spark, texts, ids=None):
    """Documents with columns whose names clash with results."""
    return spark.createDataFrame([(i if ids is None else ids[i], t, "x", "y", 3) for i, t in enumerate(texts)], DOCS)


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(5)
    words = ["alpha", "Beta", "gamma,", "delta.", "eps", "zêta", "eta'll", "θ", "日本", "1234", "x_y", "!!"]
    out = [" ".join(rng.choices(words, k=rng.randint(1, 60))) for _ in range(40)]
    out += [None, "", " \t\n", out[0], out[0] + " ", out[0].replace(" ", "\n"), "a b", "A  b", "tail \n\n x", "é" * 5000 + " long", "\x1c odd\x85space　end  "]
    near = "one two three four five six seven eight nine ten ".split() * 30
    return out + [" ".join(near), " ".join(near + ["more"])]


def test_exact_dedup(spark, texts):
    rows = exact.mark_duplicates(table(spark, texts), carry=["doc_id"]).collect()
    norm = lambda t: "".join(c for c in (t or "") if c not in " \t\n\x0b\f\r")
    groups = {}
    for i, t in enumerate(texts):
        groups.setdefault(norm(t), []).append((-len(t or ""), i))
    assert len(rows) == len(texts)
    for r in rows:
        g = groups[norm(texts[r.doc_id])]
        assert (r.keep_id, r.group_size, r.kept) == (min(g)[1], len(g), min(g)[1] == r.doc_id)
        assert r.text_sha256 == hashlib.sha256(norm(texts[r.doc_id]).encode()).hexdigest()
    same = table(spark, ["q", "q", "q"], [None, None, 7])
    assert exact.drop_duplicates(same).columns == same.columns and [r.doc_id for r in exact.drop_duplicates(same).collect()] == [7]
    assert exact.drop_duplicates(table(spark, ["q", "q"], [1, 1])).count() == 1
    assert exact.mark_duplicates(table(spark, []), carry=["doc_id"]).count() == 0


def test_bloom_never_misses():
    h = np.random.default_rng(1).integers(0, 2**63, 5000).astype(np.uint64)
    bits = np.zeros(5000 * 2, np.uint8)
    exact.bloom_add(bits, h)
    assert exact.bloom_has(bits, h).all()
    other = np.random.default_rng(2).integers(0, 2**63, 5000).astype(np.uint64)
    assert exact.bloom_has(bits, other).mean() < 0.02


def brute_components(fps, t):
    ids = sorted(fps)
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            if bin(fps[a] ^ fps[b]).count("1") <= t:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_simhash(spark, texts):
    def plain(t):
        w = (t or "").encode().lower().split()
        s = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([b" ".join(w)] if w else [])
        h = [xxhash.xxh64_intdigest(x, 42) for x in s]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    got = {r.doc_id: (r.fp % 2**64, r.component_id) for r in simhash.near_duplicates(table(spark, texts)).collect()}
    fps = {i: plain(t) for i, t in enumerate(texts)}
    parts = brute_components(fps, 2)
    assert got == {i: (fps[i], parts[i]) for i in fps}
    assert simhash.drop_near_duplicates(table(spark, ["a b", "a b", "c"], [None, 4, 4])).count() == 2
    assert simhash.near_duplicates(table(spark, [])).count() == 0


@pytest.mark.parametrize("hot", [2, 1000])
def test_pigeonring_links_connect_what_distances_do(spark, hot):
    rng = random.Random(3)
    base = [rng.getrandbits(64) for _ in range(30)]
    fps = sorted({b ^ sum(1 << k for k in rng.sample(range(64), rng.randint(0, 4))) for b in base for _ in range(12)})
    frame = spark.createDataFrame([(f - 2**64 if f >> 63 else f,) for f in fps], "fp long")
    root = {f: f for f in fps}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for r in simhash.linked(frame, 2, hot).collect():
        x, y = find(r.a % 2**64), find(r.b % 2**64)
        root[max(x, y)] = min(x, y)
    want = brute_components(dict(zip(fps, fps)), 2)
    assert {f: find(f) for f in fps} == want


def test_ann(spark):
    rng = np.random.default_rng(0)
    v = rng.normal(size=(300, 16)).astype(np.float32)
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(300, None), (301, [0.0] * 16), (302, [float("nan")] * 16), (303, v[3].tolist()), (304, [None] * 16)]
    frame = spark.createDataFrame(rows, "id long, vec array<float>")
    got = {}
    for r in ann.search(frame, frame.where("id % 50 = 0"), "id", "vec").orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    x = v.astype(float) / np.linalg.norm(v.astype(float), axis=1, keepdims=True)
    x = np.concatenate([x, x[3:4]])
    ids = np.array([*range(300), 303])
    hits = 0
    for q, found in got.items():
        s = x @ x[q]
        s[q] = -9
        want = ids[np.lexsort((ids, -s.round(12)))[:5]].tolist()
        hits += len(set(want) & {i for i, _ in found})
        assert [b for _, b in found] == sorted((b for _, b in found), reverse=True) and q not in {i for i, _ in found}
    assert set(got) == {0, 50, 100, 150, 200, 250} and hits >= 0.9 * 30
    assert ann.search(frame.where("id < 0"), frame.where("id < 0"), "id", "vec").count() == 0
    assert ann.search(frame.where("id < 3"), frame.where("id = 1"), "id", "vec").count() == 2


def test_bpe(spark, texts):
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    whole = bpe.WordBpe(path, _tokenizer_assets.PATTERN).encoding
    out = bpe.encode_and_decode(table(spark, texts), path, _tokenizer_assets.PATTERN, block_chars=900).cache()
    rows = {r.doc_id: r for r in out.collect()}
    for i, t in enumerate(texts):
        ids = whole.encode_ordinary(t or "")
        assert rows[i].ids == ids and rows[i].n_tokens == len(ids)
        assert rows[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert rows[i].decoded_sha256 == hashlib.sha256((t or "").encode()).hexdigest()
    back = {r.doc_id: bytes(r.decoded) for r in bpe.decode(out.select("doc_id", "ids"), path).collect()}
    assert back == {i: (t or "").encode() for i, t in enumerate(texts)}
    assert bpe.encode_and_decode(table(spark, []), path, _tokenizer_assets.PATTERN).count() == 0


def test_packing(spark, texts):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    plain = Tokenizer.from_file(path)
    odd = texts + ["H̱A. J̌, İ. A <|endoftext|>. <|ENDOFTEXT|>", "word " * 9000]
    rows = packing.pack(table(spark, odd), path).collect()
    pieces = {}
    for r in rows:
        assert r.length & (r.length - 1) == 0 and r.length <= 4096 and r.offset == 0 and len(r.ids) == r.length
        assert r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes())
        pieces.setdefault(r.doc_id, []).append((r.start, r.ids))
    assert len({r.sequence_id for r in rows}) == len(rows)
    for i, t in enumerate(odd):
        ids = [x for _, p in sorted(pieces[i]) for x in p]
        assert ids == plain.encode(t or "", add_special_tokens=False).ids + [2]
    assert packing.pack(table(spark, []), path).count() == 0


def test_lines(spark):
    a = "l1\nl2\nl3\nl4"
    texts = [a, "x\n" + a + "\ny", None, "", "z\n" * 9 + "z", "l2\nl3\nl4", a]
    got = {r.doc_id: r for r in lines.dedup_lines(table(spark, texts)).collect()}
    assert got[0].text == a and got[1].text == "x\ny" and got[2].text is None and got[3].text == ""
    assert got[4].text == "z\nz\nz" and got[5].text == "" and got[6].n_removed == 4
    assert got[0].kept == "x" and lines.dedup_lines(table(spark, [])).count() == 0


def test_secrets(spark):
    rng = random.Random(1)
    key = "".join(rng.choices("0123456789abcdef", k=40))
    texts = [f'see token = "{key}" here'] * 3 + ["plain words only"] * 5 + [None, "", f"é PASSWORD:hunter2222 and AKIA{'A1' * 6} x", "token=abc", "paſsword=12345678"]
    rows = {r.doc_id: r for r in secrets.scan(table(spark, texts)).collect()}
    assert (rows[0].n_assign, rows[0].n_access, rows[0].n_hex) == (1, 0, 1) and rows[0].spans.startswith("assign:4:")
    assert rows[10].spans.startswith("assign:2:21,access:26:42") and rows[11].n_assign == 0 and rows[12].n_assign == 0
    assert key not in rows[0].redacted and rows[3].redacted == texts[3] and rows[8].redacted is None and rows[9].spans == ""
    assert secrets.scan(table(spark, [])).count() == 0


def labelled(rng, n):
    good = ["the river", "of stone", "and then", "a house", "was built"]
    out = []
    for i in range(n):
        bad, toxic = i % 3 == 0, i % 4 == 0
        body = "\n".join(" ".join(rng.choices(good, k=8)) + ("" if not toxic else " dreadfulword") for _ in range(3))
        if bad:
            body = "\n".join("###$$$ " * 12 for _ in range(3))
            body += "\ndreadfulword" if toxic else ""
        out.append((i, body, int(not bad), int(toxic)))
    return out


def test_classifiers(spark):
    data = labelled(random.Random(2), 400)
    docs = spark.createDataFrame([(i, t) for i, t, _, _ in data] + [(None, None), (401, ""), (401, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, q, x) for i, _, q, x in data], "doc_id long, quality int, toxic int")
    held = [d for d in data if zlib.crc32(str(d[0]).encode()) % 5 == 0]
    q = {r.doc_id: r.score for r in quality.score_documents(docs, labels).collect()}
    x = {r.doc_id: r.score for r in toxicity.score_documents(docs, labels).collect()}
    assert sum((q[i] >= 0.3) == bool(good) for i, _, good, _ in held) >= 0.97 * len(held)
    assert sum((x[i] >= 0.5) == bool(bad) for i, _, _, bad in held) >= 0.97 * len(held)
    assert 0 <= q[401] <= 1 and 0 <= x[None] <= 1
    assert quality.score_documents(docs.limit(0), labels).count() == 0
    assert toxicity.score_documents(docs, labels.limit(0)).count() == len(data) + 3


def test_passages(spark):
    rng = random.Random(9)
    words = [f"w{k}" for k in range(4000)]
    para = [" ".join(rng.choices(words, k=60)) + "." for _ in range(30)]
    changed = para[0].replace(para[0].split()[30], "other", 1)
    texts = [para[0] + "\n" + para[1], para[2] + "\n" + changed, para[3] + "\n" + para[1], None, "", para[4], para[1]]
    rows = {(r.doc_id, r.paragraph): r for r in passages.repeated_passages(table(spark, texts)).collect()}
    assert set(rows) == {(0, 0), (1, 1), (0, 1), (2, 1), (6, 0)}
    assert {k for k, r in rows.items() if r.kept} == {(0, 0), (0, 1)}
    assert rows[0, 1].places == 3 and texts[2][rows[2, 1].start : rows[2, 1].end] == para[1]
    left = passages.remove_passages(table(spark, texts), passages.repeated_passages(table(spark, texts)))
    assert {r.doc_id: r.text for r in left.collect()}[2] == para[3] + "\n"
    assert passages.repeated_passages(table(spark, [])).count() == 0
    b, r = passages.choose_bands()
    assert 1 - (1 - 0.8**r) ** b >= 0.99
