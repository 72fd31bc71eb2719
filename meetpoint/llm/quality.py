"""Document quality by a linear-chain conditional random field over lines.

Every line of a text is labelled good or bad from features of the line and of its neighbours.  Forward-backward gives
each line's probability of being bad; their mean, weighted by the lines' lengths, is the document's share of bad text,
which a logistic curve maps to the probability of label 1.

The field is fitted in numpy on a bounded sample.  Only documents are labelled there, so lines first take their
document's label; lines of bad documents that the field then takes for good are relabelled and it is fitted again.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .samples import in_training_fold, labelled_sample

#: Steps of each fit, step size and weight decay; probability under which a bad document's line is relabelled.
STEPS, RATE, DECAY, RELABEL = 120, 0.1, 1e-4, 0.3
#: Characters that are scored together.
BATCH_CHARS = 2_000_000
GOOD, BAD = 0, 1
_OWN = 11
#: Byte classes that line features count.
_CLASSES = {"symbol": b"#$%&*~^=<>{}[]\\_@+/", "pipe": b"|", "loud": b"!?", "upper": bytes(range(65, 91)), "lower": bytes(range(97, 123)), "digit": b"0123456789", "space": b" \t\r\x0b\x0c"}


def _tables() -> np.ndarray:
    out = np.zeros((len(_CLASSES), 256), np.uint8)
    for k, members in enumerate(_CLASSES.values()):
        out[k, np.frombuffer(members, np.uint8)] = 1
    return out


_LUT = _tables()


def features(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of all lines of all texts: feature rows, lengths in bytes, and how many lines each text has (one at least)."""
    per_text = [t.split(b"\n") for t in texts]
    count = np.array([len(x) for x in per_text], np.int64)
    lines = [x for ls in per_text for x in ls]
    n = np.fromiter(map(len, lines), np.int64, len(lines))
    data = np.frombuffer(b"\n".join(lines) + b"\n", np.uint8)
    starts = np.concatenate([[0], np.cumsum(n + 1)[:-1]])
    share = np.stack([np.add.reduceat(table[data], starts, dtype=np.int64) for table in _LUT], axis=1).astype(float)
    words = [x.split() for x in lines]
    total = np.fromiter(map(len, words), float, len(words))
    distinct = np.fromiter((len(set(w)) for w in words), float, len(words))
    letters = np.maximum(1, n - share[:, 0] - share[:, 1] - share[:, 2] - share[:, 5] - share[:, 6])
    size = np.maximum(1, n)
    repeat = 1 - distinct / np.maximum(1, total)
    own = np.empty((len(lines), _OWN))
    own[:, 0] = np.log1p(n) / 5
    own[:, 1] = np.minimum(1, 8 * share[:, 0] / size)
    own[:, 2] = np.minimum(1, 8 * share[:, 1] / size)
    own[:, 3] = np.minimum(1, 8 * share[:, 2] / size)
    own[:, 4] = share[:, 3] / letters
    own[:, 5] = np.minimum(1, 4 * share[:, 5] / size)
    own[:, 6] = repeat
    own[:, 7] = np.maximum(0, repeat - 0.35) * np.log1p(total)
    own[:, 8] = np.log1p(total) / 4
    own[:, 9] = np.minimum(3, n / np.maximum(1, total) / 10)
    same = np.fromiter((a == b for a, b in zip(lines, [None, *lines[:-1]])), float, len(lines))
    first = np.zeros(len(lines), bool)
    first[np.concatenate([[0], np.cumsum(count)[:-1]]).astype(np.int64)] = True
    last = np.roll(first, -1)
    own[:, 10] = same * ~first
    noise = own[:, [1, 2, 3, 4, 7]]
    before, after = np.roll(noise, 1, axis=0), np.roll(noise, -1, axis=0)
    before[first] = 0
    after[last] = 0
    return np.column_stack([np.ones(len(lines)), own, before, after, first, last]), n, count


class Chains:
    """Texts' lines as columns of steps: step s holds the s-th line of every text that has one, longest texts first."""

    def __init__(self, count: np.ndarray):
        self.order = np.argsort(-count, kind="stable")
        begin = np.concatenate([[0], np.cumsum(count)[:-1]])[self.order]
        lengths = count[self.order]
        live = np.searchsorted(-lengths, -np.arange(lengths.max() if lengths.size else 0), side="left")
        self.steps = [begin[:k] + s for s, k in enumerate(live.tolist())]

    def marginals(self, emit: np.ndarray, trans: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        """Probability of BAD for each line, expected transitions (2 x 2), and the log partition of all chains."""
        lse = np.logaddexp
        alpha, beta = np.empty_like(emit), np.zeros_like(emit)
        for s, at in enumerate(self.steps):
            if s == 0:
                alpha[at] = emit[at]
                continue
            prev = alpha[self.steps[s - 1][: at.size]]
            alpha[at] = emit[at] + np.column_stack([lse(prev[:, 0] + trans[0, j], prev[:, 1] + trans[1, j]) for j in (0, 1)])
        pairs, log_z = np.zeros((2, 2)), 0.0
        for s in range(len(self.steps) - 1, -1, -1):
            at = self.steps[s]
            k = self.steps[s + 1].size if s + 1 < len(self.steps) else 0
            if k:
                nxt = self.steps[s + 1]
                ahead = emit[nxt] + beta[nxt]
                beta[at[:k]] = np.column_stack([lse(trans[i, 0] + ahead[:, 0], trans[i, 1] + ahead[:, 1]) for i in (0, 1)])
            z = lse(alpha[at, 0] + beta[at, 0], alpha[at, 1] + beta[at, 1])
            log_z += float(z[k:].sum())
            if k:
                for i in (0, 1):
                    for j in (0, 1):
                        pairs[i, j] += np.exp(alpha[at[:k], i] + trans[i, j] + ahead[:, j] - z[:k]).sum()
        both = alpha + beta
        return 1 / (1 + np.exp(np.clip(both[:, GOOD] - both[:, BAD], -40, 40))), pairs, log_z


@dataclass
class Model:
    weights: np.ndarray
    trans: np.ndarray
    slope: float
    offset: float

    def bad_share(self, texts: list[bytes]) -> np.ndarray:
        x, n, count = features(texts)
        p, _, _ = Chains(count).marginals(x @ self.weights.T, self.trans)
        return _weighted(p, n, count)

    def scores(self, texts: list[bytes]) -> np.ndarray:
        z = self.slope * _logit(self.bad_share(texts)) + self.offset if texts else np.empty(0)
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def _weighted(p: np.ndarray, n: np.ndarray, count: np.ndarray) -> np.ndarray:
    of = np.repeat(np.arange(count.size), count)
    return np.bincount(of, p * (n + 1), count.size) / np.bincount(of, n + 1, count.size)


def _logit(q: np.ndarray) -> np.ndarray:
    q = np.clip(q, 1e-3, 1 - 1e-3)
    return np.log(q / (1 - q))


def _fit_chains(x, y, chains: Chains, weights, trans, text_weight):
    """Adam on the likelihood of line labels; each text's lines share the text's weight."""
    truth = np.column_stack([y == GOOD, y == BAD]).astype(float)
    seen = np.zeros((2, 2))
    for a, b in zip(chains.steps, chains.steps[1:]):
        np.add.at(seen, (y[a[: b.size]], y[b]), 1)
    params, m, v = [weights, trans], [np.zeros_like(weights), np.zeros_like(trans)], [np.zeros_like(weights), np.zeros_like(trans)]
    total = text_weight.sum()
    for step in range(1, STEPS + 1):
        p, pairs, _ = chains.marginals(x @ weights.T, trans)
        gap = (np.column_stack([1 - p, p]) - truth) * text_weight[:, None]
        grads = [gap.T @ x / total + DECAY * weights, (pairs - seen) / max(1.0, seen.sum()) + DECAY * trans]
        for k, (q, g) in enumerate(zip(params, grads)):
            m[k] = 0.9 * m[k] + 0.1 * g
            v[k] = 0.99 * v[k] + 0.01 * g * g
            q -= RATE * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-8)


def fit(sample: list[tuple[str, int]]) -> Model:
    """Fit on ``(text, label)``; without both labels every score is the sample's mean label, or 0.5 without a sample."""
    y_text = np.array([v for _, v in sample], int)
    if len(set(y_text.tolist())) < 2:
        p = min(0.95, max(0.05, float(y_text.mean()) if y_text.size else 0.5))
        return Model(np.zeros((2, 13 + 11)), np.zeros((2, 2)), 0.0, float(np.log(p / (1 - p))))
    x, n, count = features([t.encode() for t, _ in sample])
    chains = Chains(count)
    of = np.repeat(np.arange(count.size), count)
    y = np.where(y_text[of] == 1, GOOD, BAD)
    weight = (n + 1) / np.bincount(of, n + 1)[of]
    weights, trans = np.zeros((2, x.shape[1])), np.zeros((2, 2))
    _fit_chains(x, y, chains, weights, trans, weight)
    p, _, _ = chains.marginals(x @ weights.T, trans)
    worst = np.zeros(count.size)
    np.maximum.at(worst, of, p)
    y = np.where((y == BAD) & (p < RELABEL) & (p < worst[of]), GOOD, y)
    _fit_chains(x, y, chains, weights, trans, weight)
    p, _, _ = chains.marginals(x @ weights.T, trans)
    z = _logit(_weighted(p, n, count))
    slope, offset = -1.0, 0.0
    for _ in range(400):  # logistic curve on the sample's own class shares is corrected by its weights
        q = 1 / (1 + np.exp(-np.clip(slope * z + offset, -40, 40)))
        g = q - y_text
        h = q * (1 - q) + 1e-6
        a = np.array([[np.sum(h * z * z) + 1, np.sum(h * z)], [np.sum(h * z), np.sum(h) + 1]])
        step = np.linalg.solve(a, [np.sum(g * z), np.sum(g)])
        slope, offset = slope - step[0], offset - step[1]
        if np.abs(step).max() < 1e-9:
            break
    return Model(weights, trans, float(slope), float(offset))


def score_column(text: Column, model: Model, spark) -> Column:
    shared = spark.sparkContext.broadcast(model)  # a few dozen numbers

    @F.pandas_udf("double")
    def run(texts: pd.Series) -> pd.Series:
        out, held, chars = [], [], 0
        for t in texts:
            data = (t or "").encode()
            held.append(data)
            chars += len(data)
            if chars >= BATCH_CHARS:
                out.append(shared.value.scores(held))
                held, chars = [], 0
        if held:
            out.append(shared.value.scores(held))
        return pd.Series(np.concatenate(out) if out else np.empty(0))

    return run(text.cast("string"))


def score_documents(docs: DataFrame, labels: DataFrame, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """``docs`` with ``score_col``, by a field fitted on ``labels`` (``doc_id, quality``) of the training fold.

    Null and empty texts are one empty line and get its score.  All columns pass through; repeated rows are scored row
    by row; an empty table gives an empty result.
    """
    model = fit(labelled_sample(docs, labels, "quality"))
    return docs.withColumn(score_col, score_column(F.col(text_col), model, docs.sparkSession))


def op7_quality(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    scored = score_documents(docs, labels)
    return scored.select("doc_id", (~in_training_fold()).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
