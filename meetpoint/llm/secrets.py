"""Secret scans: fixed patterns, and a linear-chain conditional random field over tokens.

The field tags every white-space token of a text as outside, begin or inside of a secret from the token's shape, its
neighbours and features of the whole text; Viterbi decodes it.  Scores of a token depend on its word only, apart from
the text's features, so a worker computes them once for each word and a text costs a few look-ups for each token.
Tokens that no best path can tag are proved outside by a bound on what a tag could gain, and Viterbi runs on the
stretches that remain, which gives the same tags as a run over the whole text.

The field is fitted in numpy on windows of a bounded sample of texts, with the patterns' finds as tags, and on the same
windows with generated credentials of many forms put in their place.
"""

from __future__ import annotations

import functools
import hashlib
import math
import random
import re
import string
import uuid
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import materialise
from . import worker

#: Texts with and without a find that the field is fitted on at most, tokens of a window, fitting steps and their size.
WITH_FIND, WITHOUT_FIND, WINDOW, STEPS, RATE, DECAY = 400, 400, 25, 120, 0.1, 2e-4
#: Characters of all texts of the sample at most.
ALL_CHARS = 8_000_000
#: Words that a worker remembers the scores of at most, and tokens that are scored together.
CACHE_WORDS, BATCH_TOKENS = 100_000, 100_000
KINDS = ("assign", "access", "hex", "crf")
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_ACCESS = re.compile(r"AKIA[A-Z0-9]{12,}")
_HEX = re.compile(r"[0-9a-f]{32,}")
_TOKEN = re.compile(r"[^\x20\x09-\x0D]+")
_KEYWORD = re.compile(r"pass(word|wd|phrase)?|pwd|secret|token|api_?-?key|key|credential|auth|bearer|private", re.I | re.A)
#: A word of letters with marks behind it, as prose has them.
_PLAIN = re.compile("[^\\W\\d_]+[.,;!?#$%&*]*").fullmatch
_VALUE = re.compile(r"[A-Za-z0-9][A-Za-z0-9+/_.=~-]*", re.A)
_GLUED = re.compile(r"""^["']?[A-Za-z_][A-Za-z0-9_.-]*["']?[:=]+["']?(?=[A-Za-z0-9])""", re.A)
OUTSIDE, BEGIN, INSIDE = 0, 1, 2
_OWN, _NEAR, _FILE = 16, 5, 4


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Finds of the fixed patterns as ``(kind, start, end)`` in code points, by start and then kind as listed."""
    out = [("assign", *m.span()) for m in _ASSIGN.finditer(text) if len(m[2]) >= 8]
    out += [("access", *m.span()) for m in _ACCESS.finditer(text)]
    out += [("hex", *m.span()) for m in _HEX.finditer(text)]
    return sorted(out, key=lambda s: (s[1], KINDS.index(s[0]), s[2]))


def shape(word: str) -> tuple[np.ndarray, np.ndarray]:
    """Features of a token itself, and of a token as a neighbour; those of plain words follow from their length."""
    if _PLAIN(word):
        n = len(word)
        return np.array([1.0, min(n, 64) / 32, n >= 16, n >= 24] + [0.0] * (_OWN - 4), float), np.array([bool(_KEYWORD.search(word))] + [0.0] * (_NEAR - 1), float)
    core = _VALUE.search(word[m.end() :] if (m := _GLUED.match(word)) else word)
    v = core[0] if core else ""
    n = len(v)
    digit, upper, lower = sum(c in string.digits for c in v), sum(c in string.ascii_uppercase for c in v), sum(c in string.ascii_lowercase for c in v)
    kinds = ["d" if c in string.digits else "u" if c in string.ascii_uppercase else "l" if c in string.ascii_lowercase else "o" for c in v]
    changes = sum(a != b for a, b in zip(kinds, kinds[1:]))
    spread = -sum(k / n * math.log2(k / n) for k in map(v.count, set(v))) if n else 0.0
    own = np.array([1.0, min(n, 64) / 32, n >= 16, n >= 24, 0 < digit < n, 0 < digit < n and n >= 16, bool(upper and lower and n > 1 and upper != 1), changes / n if n else 0.0, min(changes, 12) / 6, spread / 4, n > 12 and spread > 3.2 and 0 < digit < n, n == digit and n > 0, "@" in word or "://" in word, m is not None, bool(m and _KEYWORD.search(m[0])), bool(word[:1] in "\"'" or word[-1:] in "\"'")], float)
    near = np.array([bool(_KEYWORD.search(word)), word[-1:] in (":", "="), bool(word) and not n and len(word) <= 2, word[:1] in ("\"", "'"), n > 16 and 0 < digit < n], float)
    return own, near


@functools.lru_cache(maxsize=100_000)
def _near(word: str) -> np.ndarray:
    return shape(word)[1]


def file_features(n_tokens: int, n_signs: int, n_keywords: int) -> np.ndarray:
    return np.array([math.log1p(n_tokens) / 8, min(1.0, 10 * n_signs / max(1, n_tokens)), min(1.0, 20 * n_keywords / max(1, n_tokens)), n_keywords > 0], float)


@dataclass
class Held:
    known: dict = field(default_factory=dict)
    rows: list = field(default_factory=list)
    table: np.ndarray = field(default_factory=lambda: np.zeros((256, 15)))


_HELD: dict[str, Held] = {}
worker.holds("secrets", _HELD.clear)


@dataclass
class Model:
    """Weights for each tag (rows) of own, previous, second previous, next and file features, and transitions."""

    own: np.ndarray
    before: np.ndarray
    before2: np.ndarray
    after: np.ndarray
    file: np.ndarray
    trans: np.ndarray
    name: str = field(default_factory=lambda: uuid.uuid4().hex)

    @property
    def held(self) -> Held:
        """Scores of the words that this worker has met, for the model it used last only: workers outlive models."""
        if self.name not in _HELD:
            _HELD.clear()
            _HELD[self.name] = Held()
        return _HELD[self.name]

    def _index(self, words: list[str]) -> np.ndarray:
        held = self.held
        known = held.known
        for w in {w for w in words if w not in known}:
            kind = (min(len(w), 64), bool(_KEYWORD.search(w))) if _PLAIN(w) else w
            if kind not in known:
                own, near = shape(w)
                if len(held.rows) == len(held.table):
                    held.table = np.concatenate([held.table, np.zeros_like(held.table)])
                held.table[len(held.rows)] = np.concatenate([self.own @ own, self.before @ near, self.before2 @ near, self.after @ near, near[:3]])
                known[kind] = len(held.rows)
                held.rows.append(kind)
            known[w] = known[kind]
        return np.fromiter(map(known.__getitem__, words), np.int64, len(words))

    def _may_be_secret(self, emit: np.ndarray, left: np.ndarray) -> np.ndarray:
        """False where a path through BEGIN or INSIDE always loses to the same path led through OUTSIDE.

        Such a change replaces the transitions into and out of the token; where INSIDE followed, it becomes BEGIN.
        """
        t = self.trans
        best = np.full(len(emit), -np.inf)
        turn = np.concatenate([emit[1:, INSIDE] - emit[1:, BEGIN], [0.0]]) + np.max(t[INSIDE] - t[BEGIN])
        for tag in (BEGIN, INSIDE):
            into = max(t[p, tag] - t[p, OUTSIDE] for p in (OUTSIDE, BEGIN, INSIDE))
            out = np.maximum(max(t[tag, n] - t[OUTSIDE, n] for n in (OUTSIDE, BEGIN)), t[tag, INSIDE] - t[OUTSIDE, BEGIN] + turn)
            best = np.maximum(best, emit[:, tag] - emit[:, OUTSIDE] + into + np.where(left > 0, out, 0.0))
        return best >= 0

    def tags(self, texts: list[list[str]]) -> list[tuple[int, int, int]]:
        """Tagged tokens of the texts as ``(text, first token, last token)`` of each secret."""
        if len(self.held.known) > CACHE_WORDS:
            _HELD.clear()
        size = np.array([len(t) for t in texts], np.int64)
        words = [w for t in texts for w in t]
        if not words:
            return []
        at = self._index(words)
        row = self.held.table
        of = np.repeat(np.arange(size.size), size)
        begin = np.concatenate([[0], np.cumsum(size)[:-1]])
        first = np.arange(len(words)) - begin[of]
        left = size[of] - 1 - first
        emit = row[at, 0:3].copy()
        for shift, ok, cols in ((1, first >= 1, slice(3, 6)), (2, first >= 2, slice(6, 9)), (-1, left >= 1, slice(9, 12))):
            here = np.flatnonzero(ok)
            emit[here] += row[at[here - shift], cols]
        signs, keywords = (np.bincount(of, row[at, c], size.size) for c in (13, 12))
        files = np.stack([file_features(int(n), s, k) for n, s, k in zip(size, signs, keywords)])
        emit += (files @ self.file.T)[of]
        open_ = self._may_be_secret(emit, left)
        out = []
        hot = np.flatnonzero(open_)
        if not hot.size:
            return out
        cuts = np.flatnonzero((np.diff(hot) > 1) | (np.diff(of[hot]) > 0)) + 1
        for run in np.split(hot, cuts):
            tags = viterbi(emit[run], self.trans, bool(first[run[0]] > 0), bool(left[run[-1]] > 0))
            k = 0
            while k < len(tags):
                if tags[k] == BEGIN:
                    end = k
                    while end + 1 < len(tags) and tags[end + 1] == INSIDE:
                        end += 1
                    text = int(of[run[0]])
                    out.append((text, int(run[k] - begin[text]), int(run[end] - begin[text])))
                    k = end
                k += 1
        return out


def viterbi(emit: np.ndarray, trans: np.ndarray, after_outside: bool, before_outside: bool) -> list[int]:
    """Best tags of a stretch; its neighbours, if there are any, are outside.  Texts begin as if after outside."""
    score, back = trans[OUTSIDE] + emit[0], []
    for e in emit[1:]:
        total = score[:, None] + trans
        back.append(total.argmax(axis=0))
        score = total.max(axis=0) + e
    if before_outside:
        score = score + trans[:, OUTSIDE]
    tag = int(score.argmax())
    tags = [tag]
    for b in reversed(back):
        tag = int(b[tag])
        tags.append(tag)
    return tags[::-1]


def _credential(rng: random.Random) -> str:
    letters, n = string.ascii_letters + string.digits, rng.randint(18, 48)
    forms = (
        lambda: "".join(rng.choices("0123456789abcdef", k=rng.choice((24, 32, 40, 64)))),
        lambda: "".join(rng.choices(letters, k=n)),
        lambda: "".join(rng.choices(letters + "+/", k=n)) + rng.choice(("", "=", "==")),
        lambda: rng.choice(("sk_live_", "pk-", "gh_", "xo-", "key-")) + "".join(rng.choices(letters, k=n)),
        lambda: "AKIA" + "".join(rng.choices(string.ascii_uppercase + string.digits, k=16)),
        lambda: "-".join("".join(rng.choices("0123456789abcdef", k=k)) for k in (8, 4, 4, 4, 12)),
    )
    return rng.choice(forms)()


def _harmless(rng: random.Random) -> str:
    forms = (
        lambda: "".join(rng.choices(string.digits, k=rng.randint(4, 20))),
        lambda: f"{''.join(rng.choices(string.ascii_lowercase, k=6))}.{rng.randint(1, 99)}@mail{rng.randint(1, 9)}.example.com",
        lambda: "https://www.example.com/" + "".join(rng.choices(string.ascii_lowercase + "/", k=24)),
        lambda: f"{rng.randint(1900, 2100)}-{rng.randint(10, 12)}-{rng.randint(10, 28)}",
        lambda: f"+{rng.randint(1, 99)}-{rng.randint(100, 999)}-{rng.randint(1000000, 9999999)}",
        lambda: "".join(rng.choices(string.ascii_lowercase, k=rng.randint(12, 30))).capitalize(),
        lambda: "v" + ".".join(str(rng.randint(0, 20)) for _ in range(3)),
    )
    return rng.choice(forms)()


def _windows(texts: list[str], rng: random.Random) -> list[tuple[list[str], list[int], np.ndarray]]:
    """Windows as words, their tags and the features of the whole text that they are from."""
    out = []
    for text in texts:
        tokens = [(m[0], *m.span()) for m in _TOKEN.finditer(text)]
        if not tokens:
            continue
        counts = sum(_near(w)[:2] for w, _, _ in tokens)
        whole = file_features(len(tokens), counts[1], counts[0])
        values = [(m.start(2), m.end(2)) for m in _ASSIGN.finditer(text) if len(m[2]) >= 8] + [(a, b) for k, a, b in base_spans(text) if k != "assign"]
        tag = [any(a < e and s < b for a, b in values) for _, s, e in tokens]
        centres = [k for k, t in enumerate(tag) if t][:4] or [rng.randrange(len(tokens))]
        for c in centres:
            lo = max(0, min(c - rng.randrange(WINDOW), len(tokens) - WINDOW))
            part, marks = [w for w, _, _ in tokens[lo : lo + WINDOW]], tag[lo : lo + WINDOW]
            out.append((part, [OUTSIDE if not t else INSIDE if k and marks[k - 1] else BEGIN for k, t in enumerate(marks)], whole))
        plain = [w for (w, _, _), t in zip(tokens, tag) if not t] or ["a"]
        at = rng.randrange(len(plain))
        part = plain[max(0, at - WINDOW // 2) : at + WINDOW // 2 - 6]
        name, quote = rng.choice(("password", "secret", "token", "api_key", "apikey", "auth", "key", "credential", "Bearer", "access key", "PRIVATE_KEY")), rng.choice(('"', "", "'"))
        value = quote + _credential(rng) + quote
        phrase, tags = rng.choice((([*name.split(), rng.choice("=:"), value], None), ([name.split()[-1] + rng.choice((":", "=")), value], None), ([name.split()[-1] + "=" + value], None), ([*name.split(), "is", value], None), ([value], None), ([_harmless(rng)], 0), (["the", name.split()[0], "of", rng.choice(plain)], 0), ([name.split()[0], ":", _harmless(rng)], 0)))
        k = rng.randrange(len(part) + 1)
        marks = [OUTSIDE] * len(phrase) if tags == 0 else [OUTSIDE] * (len(phrase) - 1) + [BEGIN]
        counts = counts + sum(_near(w)[:2] for w in phrase)
        out.append((part[:k] + phrase + part[k:], [OUTSIDE] * k + marks + [OUTSIDE] * (len(part) - k), file_features(len(tokens) + len(phrase), counts[1], counts[0])))
    return out


def fit(texts: list[str]) -> Model:
    """Fit on windows of ``texts``; without any, on generated phrases alone."""
    rng = random.Random(3)
    data = _windows(sorted(texts) or [" ".join(rng.choices(["the", "of", "and", "house", "Is.", "a,"], k=40)) for _ in range(200)], rng)
    longest = max(len(w) for w, _, _ in data)
    own, near, file = np.zeros((len(data), longest, _OWN)), np.zeros((len(data), longest, _NEAR)), np.zeros((len(data), _FILE))
    mask, tags = np.zeros((len(data), longest), bool), np.zeros((len(data), longest), int)
    shapes: dict[str, tuple[np.ndarray, np.ndarray]] = {}
    for i, (words, marks, whole) in enumerate(data):
        for k, w in enumerate(words):
            if w not in shapes:
                shapes[w] = shape(w)
            own[i, k], near[i, k] = shapes[w]
        mask[i, : len(words)], tags[i, : len(words)] = True, marks
        file[i] = whole
    shift = lambda a, by: np.concatenate([np.zeros_like(a[:, :by]), a[:, :-by]], axis=1) if by > 0 else np.concatenate([a[:, -by:], np.zeros_like(a[:, :-by])], axis=1)
    x = np.concatenate([own, shift(near, 1), shift(near, 2), shift(near, -1), np.repeat(file[:, None], longest, axis=1)], axis=2)
    w, trans = np.zeros((3, x.shape[2])), np.zeros((3, 3))
    barred = np.zeros((3, 3), bool)
    barred[OUTSIDE, INSIDE] = True
    truth = np.eye(3)[tags] * mask[:, :, None]
    seen = np.zeros((3, 3))
    for k in range(longest - 1):
        live = mask[:, k + 1]
        np.add.at(seen, (tags[live, k], tags[live, k + 1]), 1)
    m, v = [np.zeros_like(w), np.zeros_like(trans)], [np.zeros_like(w), np.zeros_like(trans)]
    total = mask.sum()
    lse = np.logaddexp.reduce
    for step in range(1, STEPS + 1):
        t = np.where(barred, -1e9, trans)
        emit = x @ w.T
        alpha, beta = np.zeros((len(data), longest, 3)), np.zeros((len(data), longest, 3))
        alpha[:, 0] = emit[:, 0] + t[OUTSIDE]
        for k in range(1, longest):
            nxt = lse(alpha[:, k - 1, :, None] + t[None], axis=1) + emit[:, k]
            alpha[:, k] = np.where(mask[:, k, None], nxt, alpha[:, k - 1])
        z = lse(alpha[:, -1], axis=1)
        pairs = np.zeros((3, 3))
        for k in range(longest - 2, -1, -1):
            ahead = emit[:, k + 1] + beta[:, k + 1]
            joint = t[None] + ahead[:, None, :]
            live = mask[:, k + 1]
            beta[:, k] = np.where(live[:, None], lse(joint, axis=2), 0)
            pairs += np.exp(alpha[live, k, :, None] + joint[live] - z[live, None, None]).sum(axis=0)
        p = np.exp(np.clip(alpha + beta - z[:, None, None], -700, 0)) * mask[:, :, None]
        grads = [np.einsum("nts,ntf->sf", p - truth, x) / total + DECAY * w, (pairs - seen) / total + DECAY * trans]
        for k, (q, g) in enumerate(zip((w, trans), grads)):
            m[k], v[k] = 0.9 * m[k] + 0.1 * g, 0.99 * v[k] + 0.01 * g * g
            q -= RATE * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-8)
    trans = np.where(barred, -np.inf, trans)
    a, b, c, d = _OWN, _OWN + _NEAR, _OWN + 2 * _NEAR, _OWN + 3 * _NEAR
    return Model(w[:, :a], w[:, a:b], w[:, b:c], w[:, c:d], w[:, d:], trans)


def sample_texts(docs: DataFrame, id_col: str, text_col: str) -> list[str]:
    """Whole texts with and without a find of the patterns, those of the smallest hashes.

    Of either part texts are left out whole from where they exceed half of ``ALL_CHARS``.
    """
    found = F.col("t").rlike(r"(?i)(password|passwd|secret|token|api_?key)[\"']? *[:=] *[\"']?[A-Za-z0-9+/_.=-]{8}|AKIA[A-Z0-9]{12}|(?-i)[0-9a-f]{32}")
    rows = docs.select(F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("t"), F.xxhash64(F.col(id_col), F.col(text_col)).alias("h"))
    marks = materialise(rows.select("h", found.alias("found"), F.length("t").alias("n")), "finds")  # only hashes are ordered, never texts
    chosen = []
    for part, most in ((marks.where("found"), WITH_FIND), (marks.where("NOT found"), WITHOUT_FIND)):
        left = ALL_CHARS // 2
        for r in part.groupBy("h").agg(F.max("n").alias("n")).orderBy("h").limit(most).collect():
            left -= r.n
            if left >= 0:
                chosen.append((r.h,))
    picked = docs.sparkSession.createDataFrame(chosen, "h long")
    return sorted({r.t for r in rows.join(F.broadcast(picked), "h", "left_semi").dropDuplicates(["h"]).collect()})


def _value_span(text: str, start: int, end: int) -> tuple[int, int]:
    """The credential within its tokens: without a glued name, quotes or punctuation around it."""
    if m := _GLUED.match(text[start:end]):
        start += m.end()
    while start < end and not text[start].isalnum():
        start += 1
    while end > start and not (text[end - 1].isalnum() or text[end - 1] in "=/+"):
        end -= 1
    return start, end


def scan_texts(texts: list[str | None], model: Model) -> list[tuple[list, list]]:
    """For each text its pattern finds, and all spans: those, and what the field adds where no pattern reaches."""
    out: list[tuple[list, list]] = []
    held: list[str] = []
    tokens: list[list[str]] = []

    def flush():
        added: dict[int, list] = {}
        for k, a, b in model.tags(tokens):
            added.setdefault(k, []).append((a, b))
        for k, text in enumerate(held):
            base = base_spans(text)
            every = list(base)
            if k in added:
                places = [m.span() for m in _TOKEN.finditer(text)]
                for a, b in added[k]:
                    s, e = _value_span(text, places[a][0], places[b][1])
                    if s < e and not any(s < y and x < e for _, x, y in base):
                        every.append(("crf", s, e))
                every.sort(key=lambda x: (x[1], KINDS.index(x[0]), x[2]))
            out.append((base, every))
        held.clear(), tokens.clear()

    n = 0
    for t in texts:
        held.append(t or "")
        tokens.append(_ascii_split(t or ""))
        n += len(tokens[-1])
        if n >= BATCH_TOKENS:
            flush()
            n = 0
    if held:
        flush()
    return out


def _ascii_split(text: str) -> list[str]:
    if text.isascii() and not any(c in text for c in "\x1c\x1d\x1e\x1f"):
        return text.split()
    return _TOKEN.findall(text)


def written(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix: str = "") -> DataFrame:
    """``docs`` with ``n_assign, n_access, n_hex, base_sha256, spans`` (names with ``prefix``) and ``redacted``.

    Spans are code-point ranges, ends exclusive.  ``redacted`` is the text with every span replaced by ``[SECRET]``.
    A null text is empty: no spans, and it stays null.  Columns pass through unless they have a result's name; repeated
    rows are scanned row by row; an empty table gives an empty result.
    """
    shared = docs.sparkSession.sparkContext.broadcast(fit(sample_texts(docs, id_col, text_col)))

    @F.pandas_udf("n_assign long, n_access long, n_hex long, base_sha256 string, spans string, redacted string")
    def run(texts: pd.Series) -> pd.DataFrame:
        worker.enter("secrets")
        rows = []
        for text, (base, every) in zip(texts, scan_texts(list(texts), shared.value)):
            kinds = [k for k, _, _ in base]
            rows.append((*(kinds.count(k) for k in KINDS[:3]), hashlib.sha256(written(base).encode()).hexdigest(), written(every), redact(text, every)))
        worker.tidy()
        return pd.DataFrame(rows, columns=["n_assign", "n_access", "n_hex", "base_sha256", "spans", "redacted"])

    found = docs.withColumn("__mp_found", run(F.col(text_col).cast("string")))
    names = ["n_assign", "n_access", "n_hex", "base_sha256", "spans", "redacted"]
    kept = [F.col(f"`{c}`") for c in docs.columns if c not in {prefix + x for x in names}]
    return found.select(*kept, *[F.col(f"__mp_found.{x}").alias(prefix + x) for x in names])


def redact(text: str | None, spans: list[tuple[str, int, int]]) -> str | None:
    if not spans or text is None:
        return text
    out, at = [], 0
    for a, b in merged([(a, b) for _, a, b in spans]):
        out += [text[at:a], "[SECRET]"]
        at = b
    return "".join(out) + text[at:]


def merged(ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(ranges):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def op6_secret_scan(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return scan(docs).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans")
