"""Passages set into the middle of lines, and templates filled in many ways."""

import random

import numpy as np

from meetpoint.llm import passages

DOCS = "doc_id long, text string"


def spread(rng, n):
    return rng.choices([f"v{k}" for k in range(3000)], k=n)


def test_passages_inside_lines(spark):
    rng = random.Random(4)
    rows, spans = [], []
    for k in range(40):
        span = spread(rng, rng.randint(52, 60))
        spans.append(" ".join(span))
        for side in (0, 1):
            before, after = spread(rng, rng.randint(30, 90)), spread(rng, rng.randint(30, 90))
            rows.append((2 * k + side, " ".join(before + span + after) + "."))
    docs = spark.createDataFrame(rows, DOCS)
    out = passages.repeated_passages(docs)
    found = out.collect()
    texts = dict(rows)
    assert {r.doc_id // 2 for r in found} == set(range(40))
    assert all(texts[r.doc_id][r.start : r.end] in spans[r.doc_id // 2] for r in found)
    assert all(r.kept == (r.doc_id % 2 == 0) and r.places == 2 for r in found)
    left = {r.doc_id: r.text for r in passages.remove_passages(docs, out).collect()}
    assert all(left[i] == texts[i] if i % 2 == 0 else len(left[i]) < len(texts[i]) for i in texts)


def test_links_of_a_large_template_bucket(spark):
    rng = random.Random(6)
    frame = spread(rng, 60)
    rows = []
    for k in range(300):
        own = spread(rng, 40)
        near = list(own)
        near[20] = "other"
        rows += [(2 * k, " ".join(frame + own)), (2 * k + 1, " ".join(frame + near))]
    rng.shuffle(rows)
    bodies = spark.createDataFrame(rows, "mark long, body string")
    linked = {tuple(sorted((r.a, r.b))) for r in passages.similar(bodies).collect()}
    wanted = {(2 * k, 2 * k + 1) for k in range(300)}
    assert linked <= wanted and len(linked) >= 0.99 * len(wanted)


def test_spanning_links_connect_what_all_pairs_do():
    rng = np.random.default_rng(2)
    base = [rng.integers(0, 10**6, 60) for _ in range(8)]
    sets = []
    for k in range(150):
        s = base[k % 8].copy()
        s[rng.choice(60, rng.integers(0, 9), replace=False)] = rng.integers(0, 10**6, 1)
        sets.append(np.unique(s[: rng.integers(45, 61)]))

    def parts(links):
        root = list(range(len(sets)))
        for i, j in links:
            a, b = root[i], root[j]
            root = [a if x == b else x for x in root]
        return {frozenset(k for k, x in enumerate(root) if x == r) for r in root}

    every = [(i, j) for i in range(150) for j in range(i) if len(np.intersect1d(sets[i], sets[j])) / len(np.union1d(sets[i], sets[j])) >= 0.8]
    assert parts(passages.spanning_links(sets, 0.8)) == parts(every)


def test_passages_in_short_lines_and_without_spaces(spark):
    rng = random.Random(8)
    verse = "\n".join(" ".join(spread(rng, 5)) for _ in range(12))
    han = "".join(chr(0x4E00 + rng.randrange(3000)) for _ in range(120))
    code = "".join(rng.choices("0123456789abcdefghijklmnop", k=400))
    rows = []
    for k, (passage, part) in enumerate([(verse, "\n"), (han, ""), (code, "")]):
        for side in (0, 1):
            if passage == verse:
                around = ["\n".join(" ".join(spread(rng, 4)) for _ in range(8)) for _ in range(2)]
            elif passage == han:
                around = ["".join(chr(0x4E00 + rng.randrange(3000)) for _ in range(90)) for _ in range(2)]
            else:
                around = ["".join(rng.choices("0123456789abcdefghijklmnop", k=200)) for _ in range(2)]
            rows.append((2 * k + side, around[0] + part + passage + part + around[1]))
    texts = dict(rows)
    found = passages.repeated_passages(spark.createDataFrame(rows, DOCS)).collect()
    assert {r.doc_id for r in found} == set(range(6))
    assert all(texts[r.doc_id][r.start : r.end] in (verse, han, code)[r.doc_id // 2] for r in found)
