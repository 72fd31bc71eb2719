"""Registered queries on a given table against plain Python, and the models' inner steps against enumeration."""

import hashlib
import itertools
import re
import zlib

import duckdb
import numpy as np
import pytest

from meetpoint.llm import quality, secrets, toxicity
from meetpoint.llm import registry as R

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def docs():
    return dict(duckdb.sql(f"SELECT doc_id, text FROM '{SF}/documents.parquet'").fetchall())


def plain_base(text):
    """Base finds, one pattern at a time, as the contract words them."""
    found = []
    for m in re.finditer(r"(?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", text):
        if len(m.group(1)) >= 8:
            found.append((m.start(), 0, m.end()))
    found += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if m.end() - m.start() >= 16]
    found += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", text) if m.end() - m.start() >= 32]
    return sorted(found)


def test_op6_base_spans(spark, docs):
    rows = R.QUERIES["op6_secret_scan"](spark, SF).collect()
    assert sorted(r.doc_id for r in rows) == sorted(docs)
    for r in rows:
        want = plain_base(docs[r.doc_id] or "")
        listed = [f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in want]
        assert [r.n_assign, r.n_access, r.n_hex] == [sum(k == j for _, k, _ in want) for j in range(3)]
        assert r.base_sha256 == hashlib.sha256(",".join(listed).encode()).hexdigest()
        assert set(listed) <= set(r.spans.split(","))


@pytest.mark.parametrize("name, least", [("op7_quality", 0.3), ("op8_toxicity", 0.5)])
def test_op7_op8_columns_and_folds(spark, docs, name, least):
    rows = R.QUERIES[name](spark, SF).collect()
    assert sorted(r.doc_id for r in rows) == sorted(docs)
    for r in rows:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0)
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= least)


def test_marginals_by_enumeration():
    rng = np.random.default_rng(3)
    count = np.array([1, 4, 2, 6])
    emit, trans = rng.normal(size=(count.sum(), 2)), rng.normal(size=(2, 2))
    got, _, log_z = quality.Chains(count).marginals(emit, trans)
    want, total, at = [], 0.0, 0
    for n in count:
        own = emit[at : at + n]
        weight = {t: np.exp(sum(own[k, x] for k, x in enumerate(t)) + sum(trans[a, b] for a, b in zip(t, t[1:]))) for t in itertools.product((0, 1), repeat=int(n))}
        z = sum(weight.values())
        total += np.log(z)
        want += [sum(w for t, w in weight.items() if t[k] == quality.BAD) / z for k in range(n)]
        at += n
    assert np.allclose(got, want) and np.isclose(log_z, total)


@pytest.mark.parametrize("before", [False, True])
def test_viterbi_by_enumeration(before):
    rng = np.random.default_rng(8)
    for n in (1, 2, 5):
        emit, trans = rng.normal(size=(n, 3)), rng.normal(size=(3, 3))
        o = secrets.OUTSIDE

        def total(t, emit=emit, trans=trans):
            return sum(emit[k, x] for k, x in enumerate(t)) + sum(trans[a, b] for a, b in zip((o, *t), t)) + (trans[t[-1], o] if before else 0)

        best = max(itertools.product(range(3), repeat=n), key=total)
        assert tuple(secrets.viterbi(emit, trans, True, before)) == best


def test_convolution_by_loops():
    rng = np.random.default_rng(5)
    rows = rng.integers(0, 7, 11)
    for width in (1, 2, 3):
        tables = [np.concatenate([np.zeros((1, 4)), rng.normal(size=(6, 4))]) for _ in range(width)]
        want = [[sum(tables[k][rows[i + k], f] for k in range(width) if i + k < rows.size) for f in range(4)] for i in range(rows.size)]
        assert np.allclose(toxicity._slide(rows, tables), want)


def words(text):
    return re.findall(r"\S+", text.lower())


def shingles(text):
    w = words(text)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def test_op9_finds_shared_passages(spark, docs):
    """Every run of 50 words that two texts share is reported in the later one, and texts that share nothing are not."""
    rows = R.QUERIES["op9_passage_dedup"](spark, SF).collect()
    touched = {r.doc_id for r in rows}
    assert all(0 <= r.start < r.end <= len(docs[r.doc_id]) for r in rows)
    runs, several = {}, set()
    for i, t in docs.items():
        w = words(t or "")
        for k in range(len(w) - 49):
            runs.setdefault(tuple(w[k : k + 50]), set()).add(i)
    for ids in runs.values():
        if len(ids) > 1:
            several |= ids
    assert several <= touched
    some = {}
    for i, t in docs.items():
        for s in shingles(t or ""):
            some.setdefault(s, set()).add(i)
    alike = set().union(*[ids for ids in some.values() if len(ids) > 1])
    long_texts = {r.doc_id for r in rows if len(shingles(docs[r.doc_id][r.start : r.end])) >= 5 and docs[r.doc_id].isascii()}
    own = {r.doc_id for r in rows if sum(x.doc_id == r.doc_id for x in rows) > 1}
    assert long_texts - own <= alike
