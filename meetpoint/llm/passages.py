"""Substring deduplication of paragraphs by MinHash banding.

Texts are cut into paragraphs: their lines, and within long lines runs of sentences.  Equal paragraphs collapse by their
hash.  Paragraphs are sketched by MinHash over five-word shingles; bands of the sketch are tuned so that pairs at the
similarity threshold collide with high probability.  Colliding paragraphs are verified by the exact Jaccard similarity
of their shingle sets, and connected components of verified pairs are the groups of repeats: the first place of a group
stays, every other one is a removal.

A passage set into the middle of unlike text is no paragraph of its own.  Windows of ``WINDOW`` words find it: of every
``REACH`` neighbouring pairs of words the one of least hash begins a window, so any ``WINDOW + REACH`` words that two
texts share hold a window that both have, whatever stands around them.  Windows run on over line ends, so passages in
short lines are found as well; in text without spaces, characters stand for words.  Windows inside removed paragraphs
take no part.

One pass writes the pieces, their hashes and band values.  A two-pass Bloom filter over these numbers then keeps the
pieces that may have a partner; the rest never shuffles.  A band value that many distinct paragraphs share is not
expanded into pairs: every member is compared with the least one, and only where a member differs from that are the
bucket's members compared further, in blocks (see ``similarity``).
"""

from __future__ import annotations

import functools
import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.components import connected_components
from ..plans.scratch import materialise
from . import worker
from .exact import BROADCAST_BYTES, filter_test, repeated_filter
from .similarity import RECALL, THRESHOLD, band_keys, choose_bands, mixed, similar, spanning_links  # noqa: F401

#: Words that a paragraph has at least to be compared, and words after which a line may be cut at a sentence's end.
LEAST_WORDS, CUT_AFTER = 8, 12
#: Words of a window, and neighbouring pairs of words of which one begins a window.
WINDOW, REACH = 24, 24
#: Characters that are cut together.
BATCH_CHARS = 600_000

#: Characters of scripts that set no spaces between words.
_RANGES = "0e00-0eff 1000-109f 1780-17ff 3040-30ff 3400-4dbf 4e00-9fff f900-faff 20000-3ffff"
_SCRIPT = "".join(f"{chr(int(a, 16))}-{chr(int(b, 16))}" for a, b in (r.split("-") for r in _RANGES.split()))
_HAS_SCRIPT = re.compile(f"[{_SCRIPT}]").search
_WORD = re.compile(rf"[{_SCRIPT}]|[^\s{_SCRIPT}]+")
#: Longest run that is one word, and the lengths, in quarters of a word, of a word, a script character, a run's character.
LONGEST, QUARTERS = 64, (4, 2, 1)
_SPACE = np.array([chr(c).isspace() for c in range(0x3002)])
_STEP = 0x9E3779B97F4A7C15
#: Code points that end sentences, and the bounds of the scripts, each followed by the first code point behind it.
_SENTENCE_ENDS = np.array([ord(c) for c in ".!?"], np.uint32)
_BOUNDS = np.array([b for r in _RANGES.split() for b in (int(r.split("-")[0], 16), int(r.split("-")[1], 16) + 1)])
_BACK = pow(_STEP, -1, 2**64)
_MOST = np.uint64(2**64 - 1)


def lowered(text: str) -> str:
    """``text`` in lower case, with as many code points."""
    low = text.lower()
    return low if len(low) == len(text) else "".join(x if len(x := c.lower()) == 1 else c for c in text)


@functools.lru_cache(maxsize=4)
def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    if n:
        out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


class Runs:
    """Hashes of any run of ``values`` from sums over its beginnings."""

    def __init__(self, values: np.ndarray):
        room = 1 << max(10, int(values.size).bit_length())  # few sizes, so that the powers are at hand
        self.sums = np.zeros(values.size + 1, np.uint64)
        np.cumsum(values * _powers(_STEP, room)[: values.size], dtype=np.uint64, out=self.sums[1:])
        self.back = _powers(_BACK, room)

    def of(self, begin: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return mixed((self.sums[stop] - self.sums[begin]) * self.back[begin] + (stop - begin).astype(np.uint64))


def _extreme(pick, values: np.ndarray, width: int) -> np.ndarray:
    """``pick`` (minimum or maximum) of every run of ``width`` values."""
    out, done = values, 1
    while done < width:
        step = min(done, width - done)
        out = pick(out[: out.size - step], out[step:])
        done += step
    return out


class Joined:
    """Words of several texts in a row, with what depends on them: paragraphs, windows and their hashes.

    A character of a script without spaces counts as half a word, and one of a longer run as a quarter.
    """

    def __init__(self, texts: list[str]):
        self.low = [lowered(t) for t in texts]
        codes = np.frombuffer("\n".join([*self.low, ""]).encode("utf-32-le"), np.uint32)
        self.offset = np.concatenate([[0], np.cumsum([len(t) + 1 for t in self.low])])
        solid = ~_SPACE[np.minimum(codes, len(_SPACE) - 1)]
        begins, ends = solid.copy(), solid.copy()
        begins[1:] &= ~solid[:-1]
        ends[:-1] &= ~solid[1:]
        if codes.size and codes.max() >= _BOUNDS[0]:
            script = np.searchsorted(_BOUNDS, codes, "right") % 2 == 1
            before, behind = np.append(False, script[:-1]), np.append(script[1:], False)
            begins |= solid & (script | before)
            ends |= solid & (script | behind)
        else:
            script = None
        starts, ends = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        sizes = np.full(starts.size, QUARTERS[0])
        if script is not None:
            sizes[script[starts]] = QUARTERS[1]
        if starts.size and (ends - starts).max() > LONGEST:
            parts = np.where(ends - starts > LONGEST, ends - starts, 1)
            sizes = np.repeat(np.where(parts > 1, QUARTERS[2], sizes), parts)
            starts = np.repeat(starts, parts) + np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)
            ends = np.where(np.repeat(parts, parts) > 1, starts + 1, np.repeat(ends, parts))
        self.starts, self.ends, self.sizes = starts, ends, sizes
        self.doc = np.searchsorted(self.offset, starts, "right") - 1
        self.doc_end = np.searchsorted(self.doc, np.arange(len(texts)), "right")
        self.h = Runs(codes.astype(np.uint64)).of(starts, ends)
        self.runs = Runs(self.h)
        line = np.cumsum(codes == 10)[starts]
        self.first = np.flatnonzero(np.concatenate([[True], line[1:] != line[:-1]])) if starts.size else np.empty(0, np.int64)
        self.stops = np.isin(codes[ends - 1], _SENTENCE_ENDS)

    def paragraphs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """``(begin, stop, number)`` of all paragraphs by words; short lines stay whole."""
        n = self.starts.size
        line_stop = np.append(self.first[1:], n)
        long_ = self.ends[line_stop - 1] - self.starts[self.first] >= 8 * CUT_AFTER
        may = np.zeros(n, bool)
        may[:-1] = self.stops[:-1] & (mixed(self.h[:-1] + np.uint64(3) * np.concatenate([self.h[:1], self.h[:-2]])) & np.uint64(1) == 0)
        of_line = np.repeat(np.arange(self.first.size), line_stop - self.first)
        cuts, begin, line = [], 0, -1
        places = np.flatnonzero(may & long_[of_line])
        for k, of, start, stop in zip(places.tolist(), of_line[places].tolist(), self.first[of_line[places]].tolist(), line_stop[of_line[places]].tolist()):
            if of != line:
                begin, line = start, of
            if k + 1 - begin >= CUT_AFTER and k + 1 < stop:
                begin = k + 1
                cuts.append(begin)
        begin = np.unique(np.concatenate([self.first, np.array(cuts, np.int64)]))
        stop = np.append(begin[1:], n)
        doc = self.doc[begin]
        return begin, stop, np.arange(begin.size) - np.searchsorted(doc, doc)

    def windows(self) -> tuple[np.ndarray, np.ndarray]:
        """``(begin, stop)`` of the windows by words; none crosses from one text to the next."""
        n = self.starts.size
        if n < REACH:
            return np.empty(0, np.int64), np.empty(0, np.int64)
        pair = np.append(mixed(self.h[:-1] * np.uint64(3) + self.h[1:]), _MOST)
        pair[self.doc_end[self.doc_end > 0] - 1] = _MOST
        least = _extreme(np.minimum, pair, REACH)
        # runs of words that cross from one text to the next have no least pair; a pair is chosen where it is one's least
        least[self.doc[: least.size] != self.doc[REACH - 1 :]] = 0
        edge = np.zeros(REACH - 1, np.uint64)
        begin = np.flatnonzero((_extreme(np.maximum, np.concatenate([edge, least, edge]), REACH) == pair) & (pair != _MOST))
        size = np.concatenate([np.zeros(1, np.int64), np.cumsum(self.sizes)])
        want = size[begin] + WINDOW * QUARTERS[0]
        ok = want <= size[self.doc_end[self.doc[begin]]]
        begin, want = begin[ok], want[ok]
        return begin, np.searchsorted(size, want)


_PLACE = [("mark", "<i8"), ("at", "<i4"), ("start", "<i4"), ("end", "<i4"), ("words", "<i4")]
_WINDOWS = np.dtype(_PLACE)


def _paragraph_type(bands: int) -> np.dtype:
    return np.dtype([*_PLACE, ("keys", "<i8", (bands,))])


def cut_texts(texts: list[str], bands: int, rows: int) -> tuple[list[bytes], list[bytes]]:
    """For each text its paragraphs of at least ``LEAST_WORDS`` words, and its windows, as packed records."""
    salt = np.uint64(0x5851F42D4C957F2D)
    j = Joined(texts)
    if not j.starts.size:
        return [b""] * len(texts), [b""] * len(texts)
    begin, stop, number = j.paragraphs()
    keys = band_keys(j.h, begin, bands, rows).view(np.int64)
    keep = np.flatnonzero(stop - begin >= LEAST_WORDS)
    wb, ws = j.windows()
    out = []
    for kind, b, s, at, mark in (
        (_paragraph_type(bands), begin[keep], stop[keep], number[keep], j.runs.of(begin[keep], stop[keep])),
        (_WINDOWS, wb, ws, number[np.searchsorted(begin, wb, "right") - 1], j.runs.of(wb, ws) ^ salt),
    ):
        held = np.empty(b.size, kind)
        shift = j.offset[j.doc[b]]
        held["mark"], held["at"], held["words"] = mark.view(np.int64), at, s - b
        held["start"], held["end"] = j.starts[b] - shift, j.ends[s - 1] - shift
        if kind is not _WINDOWS:
            held["keys"] = keys[keep]
        edges = np.searchsorted(j.doc[b], np.arange(len(texts) + 1))
        out.append([held[x:y].tobytes() for x, y in zip(edges, edges[1:])])
    return out[0], out[1]


def _whole_ids(run, kind: str):
    """``run`` with ids as whole numbers, also where some of them are null."""
    if kind != "long":
        return run
    return lambda batches: run(b.assign(id=pd.array([None if pd.isna(v) else int(v) for v in b["id"]], dtype="Int64")) for b in batches)


def _id_type(docs: DataFrame, id_col: str) -> str:
    kind = docs.schema[id_col].dataType.simpleString()
    return "long" if kind in ("bigint", "int", "smallint", "tinyint") else kind


def cut(docs: DataFrame, id_col: str, text_col: str, bands: int, rows: int) -> DataFrame:
    """``row, id, text, paragraphs, windows``: one row for each text, its pieces packed by ``cut_texts``."""
    kind = _id_type(docs, id_col)

    def run(batches):
        for b in batches:
            worker.enter("passages")
            texts = [t or "" for t in b["text"]]
            pars, wins, lo, chars = [], [], 0, 0
            for k, t in enumerate(texts):
                chars += len(t)
                if chars >= BATCH_CHARS or k + 1 == len(texts):
                    p, w = cut_texts(texts[lo : k + 1], bands, rows)
                    pars += p
                    wins += w
                    lo, chars = k + 1, 0
            yield pd.DataFrame({"row": b["row"], "id": b["id"], "text": texts, "paragraphs": pars, "windows": wins})

    source = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col).cast(kind).alias("id"), F.col(text_col).cast("string").alias("text"))
    return source.mapInPandas(_whole_ids(run, kind), f"row long, id {kind}, text string, paragraphs binary, windows binary")


def _records(blobs, kind: np.dtype) -> tuple[np.ndarray, np.ndarray]:
    """All records of packed ``blobs``, and for each the number of its blob."""
    blobs = [bytes(b) for b in blobs]
    return np.frombuffer(b"".join(blobs), kind), np.repeat(np.arange(len(blobs)), [len(b) // kind.itemsize for b in blobs])


def _numbers(bands: int):
    kind = _paragraph_type(bands)

    def read(b: pd.DataFrame) -> np.ndarray:
        p, w = _records(b["paragraphs"], kind)[0], _records(b["windows"], _WINDOWS)[0]
        return np.concatenate([p["mark"], p["keys"].ravel(), w["mark"]]).view(np.uint64)

    return read


def _may_repeat(packed: DataFrame, bands: int, kind: str) -> tuple[DataFrame, DataFrame]:
    """Paragraphs whose hash or a band value may occur twice, with those band values alone, and such windows, packed.

    Nothing that repeats is lost.  Where the filter has outgrown a broadcast all pieces stay: the steps that follow count
    exactly in any case.
    """
    of = _paragraph_type(bands)
    total = packed.agg(F.sum(F.length("paragraphs") / of.itemsize * (1 + bands) + F.length("windows") / _WINDOWS.itemsize)).first()[0] or 0
    filters, n = repeated_filter(packed.select("paragraphs", "windows"), int(total), _numbers(bands))
    test = filter_test(filters, n, BROADCAST_BYTES) or (lambda h: np.ones(h.size, bool))

    def paragraphs(batches):
        for b in batches:
            worker.enter("passages")
            p, k = _records(b["paragraphs"], of)
            again, keys = test(p["mark"]), test(p["keys"].ravel()).reshape(-1, bands)
            hit = np.flatnonzero(again | keys.any(axis=1))
            p, k, keys = p[hit], k[hit], keys[hit]
            low, at, bodies = "", -1, []
            for of_, s, e in zip(k.tolist(), p["start"].tolist(), p["end"].tolist()):
                if of_ != at:
                    low, at = lowered(b["text"].iat[of_]), of_
                bodies.append(body_of(low[s:e]))
            out = {"row": b["row"].to_numpy()[k], "id": b["id"].array.take(k)}
            out |= {c: p[c] for c in ("at", "start", "end", "words", "mark")}
            yield pd.DataFrame(out | {"keys": pd.Series([x[ok] for x, ok in zip(p["keys"], keys)], dtype=object), "body": pd.Series(bodies, dtype=object)})

    def windows(batches):
        for b in batches:
            w, k = _records(b["windows"], _WINDOWS)
            ok = test(w["mark"])
            w, k = w[ok], k[ok]
            edges = np.searchsorted(k, np.arange(len(b) + 1))
            held = np.flatnonzero(np.diff(edges))
            yield pd.DataFrame({"row": b["row"].to_numpy()[held], "id": b["id"].array.take(held), "windows": pd.Series([w[edges[i] : edges[i + 1]].tobytes() for i in held.tolist()], dtype=object)})

    one = packed.select("row", "id", "text", "paragraphs").mapInPandas(_whole_ids(paragraphs, kind), f"row long, id {kind}, at int, start int, end int, words int, mark long, keys array<long>, body string")
    two = packed.select("row", "id", "windows").mapInPandas(_whole_ids(windows, kind), f"row long, id {kind}, windows binary")
    return materialise(one, "paragraphs"), materialise(two, "windows")


def body_of(low: str) -> str:
    """A paragraph's words, one space between them; characters of scripts without spaces are words."""
    if _HAS_SCRIPT(low):
        return " ".join(_WORD.findall(low))
    return " ".join(low.split())


def repeated_passages(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD, recall: float = RECALL) -> DataFrame:
    """One row for each paragraph that occurs again: ``id_col, paragraph, start, end, words, group_id, places, kept``.

    A row is a whole paragraph, or a window with the number of the paragraph in which it begins; windows may overlap.
    ``start`` and ``end`` are code points; ``group_id`` names the group of repeats, ``places`` counts its members, and of
    each group the place of smallest id and position is ``kept``, all others are removals.  Null and empty texts have no
    rows, nor have repeats that neither are a paragraph of eight words nor hold a window.  Places with a null id come
    last; places of rows that agree in id count each, and exactly one place of a group stays.  Identity of paragraphs and
    windows is that of a 64-bit hash of their words.  An empty table gives an empty result.
    """
    bands, rows = choose_bands(threshold, recall)
    packed = materialise(cut(docs, id_col, text_col, bands, rows), "pieces")
    parts, windows = _may_repeat(packed, bands, _id_type(docs, id_col))
    # copies are linked by their hash
    distinct = materialise(parts.groupBy("mark").agg(F.count("*").alias("copies"), F.first("keys").alias("keys"), F.first("body").alias("body")), "distinct")
    roots = connected_components(similar(distinct.select("mark", "body", "keys"), threshold, recall), "a", "b")
    placed = distinct.select("mark", "copies").join(roots.withColumnRenamed("node", "mark"), "mark", "left").withColumn("root", F.coalesce("root", "mark"))
    total = placed.groupBy("root").agg(F.sum("copies").alias("places")).where("places > 1")
    groups = materialise(placed.join(total, "root").select("mark", "root", "places"), "groups")
    repeats = materialise(_ranked(parts.drop("body", "keys").join(groups, "mark"), "root"), "repeats")
    within = _ranked(_windows_left(windows, repeats, _id_type(docs, id_col)).withColumnRenamed("mark", "root"), "root")
    both = repeats.select(within.columns).unionByName(within)
    return both.select(F.col("id").alias(id_col), F.col("at").alias("paragraph"), "start", "end", "words", F.col("root").alias("group_id"), "places", "kept")


def _ranked(places: DataFrame, group: str) -> DataFrame:
    """``places`` with ``kept``: true at the first place of each group."""
    rank = F.struct(F.col("id").isNull().alias("n"), F.col("id").alias("i"), F.col("start").alias("s"), F.col("row").alias("r"))
    first = materialise(places.groupBy(group).agg(F.min(rank).alias("first")), "first")
    return places.join(first, group).withColumn("kept", (F.col("row") == F.col("first.r")) & (F.col("start") == F.col("first.s"))).select("id", "row", "at", "start", "end", "words", "root", "places", "kept")


def _windows_left(windows: DataFrame, repeats: DataFrame, kind: str) -> DataFrame:
    """Windows that occur again outside of removed paragraphs, with their number of ``places``."""
    cuts = repeats.where("NOT kept").groupBy("row").agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("cuts"))
    cuts = cuts.select("row", F.col("cuts.start").alias("from"), F.col("cuts.end").alias("to"))

    def outside(batches):
        for b in batches:
            w, k = _records(b["windows"], _WINDOWS)
            edges = np.searchsorted(k, np.arange(len(b) + 1))
            keep = np.ones(w.size, bool)
            for i, (lo, hi) in enumerate(zip(b["from"], b["to"])):
                if lo is not None:
                    part = w[edges[i] : edges[i + 1]]
                    lo, hi = np.asarray(lo), np.asarray(hi)
                    before = np.concatenate([[0], np.cumsum(hi - lo)])

                    def covered(x, lo=lo, hi=hi, before=before):
                        n = np.searchsorted(lo, x, "right")
                        return before[n] - np.where(n > 0, np.maximum(hi[n - 1] - x, 0), 0)

                    # up to four white-space characters part the removed paragraphs that a window spans
                    keep[edges[i] : edges[i + 1]] = part["end"] - part["start"] - (covered(part["end"]) - covered(part["start"])) > 4
            w, k = w[keep], k[keep]
            yield pd.DataFrame({"row": b["row"].to_numpy()[k], "id": b["id"].array.take(k)} | {c: w[c] for c in ("at", "start", "end", "words", "mark")})

    left = windows.join(cuts, "row", "left").mapInPandas(_whole_ids(outside, kind), f"row long, id {kind}, at int, start int, end int, words int, mark long")
    left = materialise(left, "outside")
    again = materialise(left.groupBy("mark").agg(F.count("*").alias("places")).where("places > 1"), "again")
    return materialise(left.join(again, "mark"), "windows_left")


def remove_passages(docs: DataFrame, repeats: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the removals of ``repeated_passages``; ids must be unique for this."""
    ranges = repeats.where("NOT kept").groupBy(F.col(id_col).alias("__mp_id")).agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("__mp_cut"))

    @F.pandas_udf("string")
    def without(texts: pd.Series, cuts: pd.Series) -> pd.Series:
        out = []
        for text, cut_ in zip(texts, cuts):
            if text is None or cut_ is None:
                out.append(text)
                continue
            kept, at = [], 0
            for c in cut_:
                kept.append(text[at : c["start"]])
                at = max(at, c["end"])
            out.append("".join(kept) + text[at:])
        return pd.Series(out)

    joined = docs.join(ranges, docs[id_col].eqNullSafe(F.col("__mp_id")), "left")
    return joined.withColumn(text_col, without(F.col(text_col), F.col("__mp_cut"))).select(docs.columns)


def op9_passage_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return repeated_passages(docs)
