"""Toxicity scores by a convolutional text classifier fitted in numpy.

Words are hashed to embeddings; filters of widths one to three slide over the embedded text, each keeps its maximum
over all places, and a logistic layer weighs the maxima.  A word's contribution to each filter position is a table row,
so scoring a text is a few table look-ups for each word and a maximum, over the whole text.

Thresholds are set for each language: the language is guessed from the text's own function words, and a language's
threshold is placed between the scores of a calibration part of the training fold.  Scores are shifted so that every
language's threshold lies at one half.
"""

from __future__ import annotations

import re
import uuid
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import worker
from .samples import in_training_fold, labelled_sample

#: Hash buckets; embedding size; filter widths; filters of each width; passes over the sample; step size.
BUCKETS, SIZE, WIDTHS, FILTERS, PASSES, STEP = 1 << 18, 8, (1, 2, 3), 6, 6, 0.03
#: Steps that a small sample gets at least, by more passes.
SMALL = 15_000
#: Documents of the sample in which a bucket must occur to get an embedding of its own.
LEAST_DOCS = 4
#: Words that a worker remembers the row of at most.
CACHE_WORDS = 150_000
#: Weight of a false alarm against a miss when a threshold is placed.
FALSE_ALARM = 3.0
#: Calibration texts by which a language's own costs weigh as much as those of all languages.
SHRINK = 60
#: Frequent function words, by which a text's language is guessed.
FUNCTION_WORDS = {
    "en": "the of and to in is that was for it with as be on by at this are from or an",
    "de": "der die und das den von zu mit sich des auf ist im dem nicht ein eine als auch es",
    "fr": "le la les de des et du une est que pour dans qui par sur pas au plus avec ce",
    "es": "el la los de las y que en un una por con para es del se no al como su",
}
_EDGES = re.compile(r"^\W+|\W+$")


def _clean(word: bytes) -> bytes:
    return _EDGES.sub("", word.decode().lower()).encode()


def _bucket(word: bytes) -> int:
    return xxhash.xxh64_intdigest(word, 8) % BUCKETS


#: Rows of the words that this worker has met, for the model it used last only: workers outlive models.
_KNOWN: dict[str, dict[bytes, int]] = {}


worker.holds("toxicity", _KNOWN.clear)


def _known(name: str) -> dict[bytes, int]:
    if name not in _KNOWN:
        _KNOWN.clear()
        _KNOWN[name] = {}
    return _KNOWN[name]


@dataclass
class Model:
    """``row_of`` maps a bucket to a row of ``tables`` (row 0: no embedding); one table for each width and position."""

    row_of: np.ndarray
    tables: list[list[np.ndarray]]
    bias: list[np.ndarray]
    out: np.ndarray
    out_bias: float
    shift: dict[str, tuple[float, float]]
    name: str = field(default_factory=lambda: uuid.uuid4().hex)

    def rows(self, words: list[bytes]) -> np.ndarray:
        """For each word its embedding row."""
        known = _known(self.name)
        for w in {w for w in words if w not in known}:
            c = _clean(w)
            known[w] = int(self.row_of[_bucket(c)]) if c else 0
        out = np.fromiter(map(known.__getitem__, words), np.int64, len(words))
        if len(known) > CACHE_WORDS:
            for w in list(known)[CACHE_WORDS // 2 :]:
                del known[w]
        return out

    def logit(self, rows: np.ndarray) -> float:
        pooled = []
        for width, tables, bias in zip(WIDTHS, self.tables, self.bias):
            pooled.append(np.maximum(_slide(rows, tables).max(axis=0) + bias, 0) if rows.size else np.maximum(bias, 0))
        return float(np.concatenate(pooled) @ self.out + self.out_bias)

    def score(self, text: str | None) -> float:
        words = (text or "").encode().lower().split()
        low, scale = self.shift[guess_language(words)]
        z = scale * (self.logit(self.rows(words)) - low)
        return float(1 / (1 + np.exp(-np.clip(z, -40, 40))))


def _slide(rows: np.ndarray, tables: list[np.ndarray]) -> np.ndarray:
    """Filter responses at every place; a text is padded with embedding-free places behind."""
    width = len(tables)
    padded = np.concatenate([rows, np.zeros(width - 1, rows.dtype)])
    total = tables[0][padded[: rows.size]]
    for k in range(1, width):
        total = total + tables[k][padded[k : k + rows.size]]
    return total


_WORD_LANGUAGES: dict[bytes, list[str]] = {}
for _lang, _words in FUNCTION_WORDS.items():
    for _w in _words.split():
        _WORD_LANGUAGES.setdefault(_w.encode(), []).append(_lang)


def guess_language(words: list[bytes]) -> str:
    """The language whose function words are most frequent; texts without any count as English."""
    votes = dict.fromkeys(FUNCTION_WORDS, 0.0)
    seen = _WORD_LANGUAGES
    for w in filter(seen.__contains__, words):
        for lang in seen[w]:
            votes[lang] += 1 / len(seen[w])
    return max(votes, key=votes.get)


def fit(sample: list[tuple[str, int]]) -> Model:
    """Fit on ``(text, label)``; without both labels every score is the sample's mean label, or 0.1 without a sample."""
    rng = np.random.default_rng(11)
    texts = [t.encode().lower().split() for t, _ in sample]
    y = np.array([v for _, v in sample], float)
    no_shift = {lang: (0.0, 1.0) for lang in FUNCTION_WORDS}
    row_of = np.zeros(BUCKETS, np.int32)
    width_tables = lambda n: [[np.zeros((n, FILTERS), np.float32) for _ in range(w)] for w in WIDTHS]
    if len(set(y)) < 2:
        p = min(0.95, max(0.05, float(y.mean()) if y.size else 0.1))
        return Model(row_of, width_tables(1), [np.zeros(FILTERS, np.float32) for _ in WIDTHS], np.zeros(FILTERS * len(WIDTHS)), float(np.log(p / (1 - p))), no_shift)
    held = np.arange(len(sample)) % 4 == 3  # calibration part
    cleaned: dict[bytes, int] = {}
    ids = []
    for ws in texts:
        for w in ws:
            if w not in cleaned:
                c = _clean(w)
                cleaned[w] = _bucket(c) if c else -1
        ids.append(np.array([cleaned[w] for w in ws], np.int64))
    with_word, toxic_with = np.zeros(BUCKETS), np.zeros(BUCKETS)
    for k in np.flatnonzero(~held):
        u = np.unique(ids[k])
        u = u[u >= 0]
        with_word[u] += 1
        toxic_with[u] += y[k]
    own = np.flatnonzero(with_word >= LEAST_DOCS)
    row_of[own] = np.arange(1, own.size + 1)
    rows = [np.where(i >= 0, row_of[i], 0) for i in ids]
    base = y[~held].mean()
    emb = np.zeros((own.size + 1, SIZE))
    emb[1:] = rng.normal(0, 0.05, (own.size, SIZE))
    evidence = np.log((toxic_with[own] + 2 * base) / (with_word[own] - toxic_with[own] + 2 * (1 - base))) - np.log(base / (1 - base))
    emb[1:, 0] = np.clip(evidence, -2, 2) / 2  # start from each word's own evidence
    filt = [rng.normal(0, 0.2, (w, SIZE, FILTERS)) for w in WIDTHS]
    for f in filt:
        f[0, 0, : FILTERS // 2] += 1.0
    bias = [np.full(FILTERS, -0.2) for _ in WIDTHS]
    out = np.abs(rng.normal(0.5, 0.1, FILTERS * len(WIDTHS)))
    out_bias = float(np.log(base / (1 - base))) - 0.5


    order = np.flatnonzero(~held)
    weight = np.where(y == 1, 0.5 / base, 0.5 / (1 - base))
    for epoch in range(max(PASSES, min(4 * PASSES, SMALL // len(order)))):
        rng.shuffle(order)
        for k in order:
            r = rows[k]
            if not r.size:
                continue
            pooled, where = [], []
            for f, b, w in zip(filt, bias, WIDTHS):
                padded = np.concatenate([r, np.zeros(w - 1, r.dtype)])
                u, back = np.unique(padded, return_inverse=True)
                e = emb[u]
                resp = sum((e @ f[j])[back[j : j + r.size]] for j in range(w))
                top = resp.argmax(axis=0)
                pooled.append(resp[top, np.arange(FILTERS)] + b)
                where.append((padded, top))
            h = np.concatenate(pooled)
            act = np.maximum(h, 0)
            z = act @ out + out_bias
            d = (1 / (1 + np.exp(-np.clip(z, -40, 40))) - y[k]) * weight[k]
            g_out = d * act + 1e-4 * out
            g_h = d * out * (h > 0)
            rate = STEP / (1 + epoch / 2)
            for n, (f, b, w) in enumerate(zip(filt, bias, WIDTHS)):
                g = g_h[n * FILTERS : (n + 1) * FILTERS]
                live = np.flatnonzero(g)
                padded, top = where[n]
                for j in range(w):
                    at = padded[top[live] + j]
                    g_emb = f[j][:, live].T * g[live, None]
                    g_f = emb[at].T * g[live]
                    f[j][:, live] -= rate * (g_f + 1e-4 * f[j][:, live])
                    np.subtract.at(emb, at, rate * g_emb)
                b -= rate * g
            emb[0] = 0
            out -= rate * g_out
            out_bias -= rate * d

    tables = [[(emb @ f[j]).astype(np.float32) for j in range(w)] for f, w in zip(filt, WIDTHS)]
    model = Model(row_of, tables, [b.astype(np.float32) for b in bias], out, float(out_bias), no_shift)
    calibration = [(guess_language(texts[k]), model.logit(rows[k]), y[k]) for k in np.flatnonzero(held)]
    grid = np.linspace(-8, 8, 321)
    everywhere = _costs(calibration, grid)
    for lang in FUNCTION_WORDS:
        part = [c for c in calibration if c[0] == lang]
        share = len(part) / (len(part) + SHRINK)
        model.shift[lang] = (float(grid[np.argmin(share * _costs(part, grid) + (1 - share) * everywhere)]), 1.0)
    return model


def _costs(part: list[tuple[str, float, float]], grid: np.ndarray) -> np.ndarray:
    """Misses and false alarms of each threshold of the grid, smoothed over half a unit of the logit."""
    soft = lambda v: 1 / (1 + np.exp(-np.clip(v / 0.5, -40, 40)))
    toxic, clean = (np.array([z for _, z, v in part if v == want]) for want in (1, 0))
    miss = soft(grid[:, None] - toxic).mean(axis=1) if toxic.size else 0 * grid
    return miss + FALSE_ALARM * (soft(clean - grid[:, None]).mean(axis=1) if clean.size else 0)


def score_column(text: Column, model: Model, spark) -> Column:
    """The score of each whole text; null counts as empty.  The model is bounded by its sample and is broadcast."""
    shared = spark.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def run(texts: pd.Series) -> pd.Series:
        worker.enter("toxicity")
        m = shared.value
        out = pd.Series([m.score(t) for t in texts], dtype="float64")
        worker.tidy()
        return out

    return run(text.cast("string"))


def score_documents(docs: DataFrame, labels: DataFrame, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """``docs`` with ``score_col``, by a model fitted on ``labels`` (``doc_id, toxic``) of the training fold.

    Null and empty texts are scored like a text without any words.  All columns pass through; repeated rows are scored
    row by row; an empty table gives an empty result.  An input column named ``score_col`` is replaced.
    """
    model = fit(labelled_sample(docs, labels, "toxic"))
    return docs.withColumn(score_col, score_column(F.col(text_col), model, docs.sparkSession))


def op8_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    scored = score_documents(docs, labels)
    return scored.select("doc_id", (~in_training_fold()).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
