"""Similarity joins of texts: MinHash bands propose pairs, the exact Jaccard similarity of word shingles decides.

A band value that many texts share is not expanded into pairs: every member is compared with the least one, and only
where a member differs from that are the bucket's members compared further, in blocks (see ``_rest``).
"""

from __future__ import annotations

import functools

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import materialise
from .exact import BROADCAST_BYTES, filter_test, repeated_filter

SHINGLE, THRESHOLD, RECALL = 5, 0.8, 0.99
#: MinHash values of a band: two keep the bands few, and their buckets are small as shingles of unlike text never meet.
ROWS = 2
#: Members of a band bucket up to which all of its pairs are verified, and members of a block beyond that.
SMALL_BUCKET, BLOCK = 12, 1024
#: MinHash values of a band by which buckets of more than a block are filed anew.
FRESH_ROWS = 7
#: Word hashes that a worker keeps at most within a task.
KNOWN_WORDS = 100_000
_STEP = 0x9E3779B97F4A7C15
_MOST = np.uint64(2**64 - 1)


def choose_bands(threshold: float = THRESHOLD, recall: float = RECALL, rows: int = ROWS) -> tuple[int, int]:
    """``(bands, rows)``: the fewest bands of ``rows`` values whose collision probability at ``threshold`` is ``recall``."""
    bands = 1
    while 1 - (1 - threshold**rows) ** bands < recall:
        bands += 1
    return bands, rows


def shingles(words: list[bytes]) -> np.ndarray:
    """Distinct hashes of a paragraph's word shingles (the whole, if it has fewer words)."""
    k = SHINGLE
    grams = [b" ".join(words[i : i + k]) for i in range(max(1, len(words) - k + 1))]
    return np.unique(np.array([xxhash.xxh64_intdigest(g) for g in grams], np.uint64))


def mixed(v: np.ndarray) -> np.ndarray:
    v = (v ^ (v >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    v = (v ^ (v >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return v ^ (v >> np.uint64(31))


def shingle_row(h: np.ndarray) -> np.ndarray:
    """The hash of the shingle that begins at each word; the last ones run over the end."""
    padded = np.concatenate([h, np.zeros(SHINGLE - 1, np.uint64)])
    total = np.zeros(h.size, np.uint64)
    for k in range(SHINGLE):
        total = total * np.uint64(_STEP) + padded[k : k + h.size]
    return mixed(total)


def band_keys(h: np.ndarray, begin: np.ndarray, bands: int, rows: int, salt: int = 0) -> np.ndarray:
    """Band values, one row for each paragraph; paragraphs begin at ``begin`` and fill ``h``."""
    if not begin.size:
        return np.empty((0, bands), np.uint64)
    sizes = np.diff(np.append(begin, h.size))
    left = np.repeat(begin + sizes, sizes) - np.arange(h.size)
    grams = shingle_row(h)
    # of a paragraph shorter than a shingle the whole is the shingle
    valid = (left >= SHINGLE) | (np.repeat(sizes, sizes) < SHINGLE)
    out = np.empty((begin.size, bands), np.uint64)
    for b in range(bands):
        key = np.full(begin.size, b + salt, np.uint64)
        for r in range(rows):
            k = 2 * (b * rows + r + 1000 * salt) + 1
            values = np.where(valid, mixed(grams * np.uint64(_STEP * k % 2**64) + np.uint64(k)), _MOST)
            key = mixed(key * np.uint64(_STEP) + np.minimum.reduceat(values, begin))
        out[:, b] = key
    return out


def bands_of(grams: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """Band values of one set of shingle hashes; the empty set has values of its own."""
    grams = grams if grams.size else np.zeros(1, np.uint64)
    odd = _odd(bands * rows)[None, :]
    parts = (grams[at : at + 8192, None] for at in range(0, grams.size, 8192))  # texts may be very long
    least = np.minimum.reduce([mixed(g * odd + odd).min(axis=0) for g in parts]).reshape(bands, rows)
    key = np.arange(bands, dtype=np.uint64)
    for r in range(rows):
        key = mixed(key * np.uint64(_STEP) + least[:, r])
    return key


@functools.cache
def _odd(n: int) -> np.ndarray:
    return np.array([_STEP * (2 * i + 1) % 2**64 for i in range(n)], np.uint64)


def _sketch(members: DataFrame, bands: int, rows: int, salt: int) -> DataFrame:
    """``members(mark, body, ...)`` with an array ``keys`` of fresh band values in place of the body."""

    @F.pandas_udf("array<long>")
    def keys(bodies: pd.Series) -> pd.Series:
        hashes = WordHashes()
        words = [b.split(" ") for b in bodies]
        sizes = np.array([len(w) for w in words], np.int64)
        h = hashes.of([w for ws in words for w in ws])
        return pd.Series([*band_keys(h, np.cumsum(sizes) - sizes, bands, rows, salt).view(np.int64)])

    return members.withColumn("keys", keys("body")).drop("body")


def jaccard(a: pd.Series, b: pd.Series) -> pd.Series:
    """Exact Jaccard similarity of two paragraphs' shingle sets."""
    out = []
    for x, y in zip(a, b):
        s, t = shingles(x.encode().lower().split()), shingles(y.encode().lower().split())
        common = np.intersect1d(s, t, assume_unique=True).size
        out.append(common / (s.size + t.size - common))
    return pd.Series(out, dtype="float64")


def spanning_links(sets: list[np.ndarray], threshold: float, joined: list[int] | None = None) -> list[tuple[int, int]]:
    """Links ``(i, j)`` that connect exactly what all pairs of ``sets`` with Jaccard ``threshold`` or more connect.

    Sets that are similar share one of their rarest elements (prefix filtering), so unlike members of a template, whose
    rarest elements are their own, meet few others.  Pairs that links already connect are not compared: near copies
    are compared with the first of their component only.  Sets listed in ``joined`` are known to be connected.
    """
    n = len(sets)
    root = list(range(n))
    for i in joined or []:
        root[i] = joined[0]

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    _, inverse, counts = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    # elements by rarity: number them so that the rarest of the bucket come first
    number = np.empty(len(counts), np.int64)
    number[np.argsort(counts, kind="stable")] = np.arange(len(counts))
    cuts = np.cumsum([0, *(len(s) for s in sets)])
    ranked = [np.sort(number[inverse[a:b]]) for a, b in zip(cuts, cuts[1:])]
    posted: dict[int, list[int]] = {}
    out = []
    for i in sorted(range(n), key=lambda k: len(ranked[k])):
        mine = ranked[i]
        prefix = mine[: len(mine) - int(np.ceil(threshold * len(mine) - 1e-9)) + 1].tolist()
        near = list(dict.fromkeys(j for x in prefix for j in posted.get(x, ())))
        tried = set()
        # firsts of components before the rest: a match makes all comparisons with that component needless
        for j in [*dict.fromkeys(find(j) for j in near), *near]:
            if j in tried or find(j) == find(i):
                continue
            tried.add(j)
            other = ranked[j]
            if min(len(other), len(mine)) < threshold * max(len(other), len(mine)) - 1e-9:
                continue
            common = np.intersect1d(mine, other, assume_unique=True).size
            if common / (len(mine) + len(other) - common) >= threshold:
                out.append((i, j))
                x, y = find(i), find(j)
                root[x] = y
        for x in prefix:
            posted.setdefault(x, []).append(i)
    return out


def _verified(pairs: DataFrame, bodies: DataFrame, threshold: float) -> DataFrame:
    one, two = bodies.select(F.col("mark").alias("a"), F.col("body").alias("body_a")), bodies.select(F.col("mark").alias("b"), F.col("body").alias("body_b"))
    return pairs.join(one, "a").join(two, "b").select("a", "b", (F.pandas_udf(jaccard, "double")("body_a", "body_b") >= threshold).alias("same"))


def _filed(keyed: DataFrame) -> DataFrame:
    """``keyed(key, m)`` of the keys that several members share, with the key's number ``n`` and its ``least`` member."""
    shared = keyed.groupBy("key").agg(F.count("*").alias("n"), F.min("m").alias("least")).where("n > 1")
    return materialise(keyed.join(shared, "key"), "filed")


def with_partners(parts: DataFrame) -> DataFrame:
    """``parts(..., keys)`` that may share a band value, with such values alone, by a two-pass Bloom filter.

    None that shares a value is lost.  Where the filter has outgrown a broadcast, all of ``parts`` are returned.
    """

    def read(b: pd.DataFrame) -> np.ndarray:
        return np.concatenate([np.empty(0, np.int64), *b["keys"]]).view(np.uint64)

    keys = parts.select("keys")
    filters, n = repeated_filter(keys, keys.agg(F.sum(F.size("keys"))).first()[0] or 0, read)
    test = filter_test(filters, n, BROADCAST_BYTES)
    if test is None:
        return parts

    @F.pandas_udf("array<long>")
    def shared(keys: pd.Series) -> pd.Series:
        sizes = np.array([len(k) for k in keys], np.int64)
        flat = np.concatenate([np.empty(0, np.int64), *keys])
        ok, ends = test(flat), np.cumsum(sizes)
        return pd.Series([flat[a:b][ok[a:b]] for a, b in zip(ends - sizes, ends)])

    return materialise(parts.withColumn("keys", shared("keys")).where(F.size("keys") > 0), "partners")


def similar(parts: DataFrame, threshold: float = THRESHOLD, recall: float = RECALL, budget: int | None = None, proposed: DataFrame | None = None) -> DataFrame:
    """Verified links ``(a, b)`` between ``parts(mark, body[, keys, fp])``; ``mark`` (a long) is unique.

    ``keys`` are a text's band values.  With a ``budget``, a pair of a band whose fingerprints ``fp`` differ in more bits
    is dropped before its texts are read.  Pairs ``proposed(a, b)``, a < b, are verified whether or not a band has them.
    """
    if "keys" not in parts.columns:
        parts = materialise(_sketch(parts.withColumn("text", F.col("body")), *choose_bands(threshold, recall), 0).withColumnRenamed("text", "body"), "sketched")
    if "fp" not in parts.columns:
        parts, budget = parts.withColumn("fp", F.lit(0).cast("long")), None
    close = F.lit(True) if budget is None else F.bit_count(F.col("fa").bitwiseXOR(F.col("fb"))) <= budget
    filed = _filed(parts.select(F.struct("mark", "fp").alias("m"), F.explode("keys").alias("key")))
    named = filed.select("m.mark") if proposed is None else filed.select("m.mark").unionByName(proposed.select(F.explode(F.array("a", "b")).alias("mark")))
    bodies = materialise(parts.select("mark", "body").join(named.distinct(), "mark", "left_semi"), "bodies")
    small = filed.where(F.col("n") <= SMALL_BUCKET).groupBy("key").agg(F.array_sort(F.collect_set("m")).alias("m"))
    pairs = small.select(F.explode(F.expr("flatten(transform(m, (x, i) -> transform(slice(m, i + 2, size(m)), y -> struct(x.mark as a, y.mark as b, x.fp as fa, y.fp as fb))))")).alias("p")).select("p.*")
    large = filed.where(F.col("n") > SMALL_BUCKET)
    stars = large.where("m.mark <> least.mark").select(F.col("least.mark").alias("a"), F.col("m.mark").alias("b"), F.col("least.fp").alias("fa"), F.col("m.fp").alias("fb"))
    # a table of its own, so that the rows of a member with many pairs can be split at the joins
    asked = pairs.unionByName(stars).where(close).select("a", "b")
    asked = materialise((asked if proposed is None else asked.unionByName(proposed.select("a", "b"))).distinct(), "pairs")
    verified = materialise(_verified(asked, bodies, threshold), "verified")
    links = verified.where("same").select("a", "b")
    large = large.select("key", F.col("m.mark").alias("mark"), F.col("least.mark").alias("least"), "n")
    found = links.select(F.col("a").alias("least"), F.col("b").alias("mark"), F.lit(True).alias("same"))
    tested = large.join(found, ["least", "mark"], "left").select("key", "mark", (F.col("same").isNull() & (F.col("mark") != F.col("least"))).alias("loose"))
    # a template fills many bands with the same members: each set of members is gone through once
    sets = tested.groupBy("key").agg(F.count("*").alias("n"), F.count_if("loose").alias("u"), F.sum(F.xxhash64("mark").cast("decimal(38,0)")).alias("of")).where("u > 0")
    sets = sets.groupBy("of", "n").agg(F.min("key").alias("key")).select("key", "n")
    rest = materialise(tested.join(sets, "key"), "rest")
    if rest.isEmpty():
        return links
    links = links.unionByName(_rest(rest.where(F.col("n") <= BLOCK), bodies, threshold))
    huge = rest.where(F.col("n") > BLOCK).drop("n")
    if huge.isEmpty():
        return links
    fresh = _sketch(huge.join(bodies, "mark"), *choose_bands(threshold, recall, FRESH_ROWS), 1)
    again = _filed(fresh.select(F.explode("keys").alias("k"), "key", F.struct("mark", "loose").alias("m")).select(F.xxhash64("k", "key").alias("key"), "m"))
    again = again.select("key", "m.mark", "m.loose", "n")
    open_ = again.groupBy("key").agg(F.count_if("loose").alias("u")).where("u > 0").select("key")
    return links.unionByName(_rest(again.join(open_, "key", "left_semi"), bodies, threshold))


def _rest(members: DataFrame, bodies: DataFrame, threshold: float) -> DataFrame:
    """Links of the buckets ``members(key, mark, loose, n)``, whose members that are not ``loose`` are connected already.

    Members are dealt to blocks, and a task compares two blocks by prefix filtering, so no task holds more than two
    blocks and no pair of a bucket is left out.
    """
    blocks = F.ceil(F.col("n") / BLOCK)
    own = members.withColumn("own", F.pmod(F.xxhash64("mark"), blocks)).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), blocks - 1)))
    dealt = own.select("key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "mark", "loose")

    def link(task: pd.DataFrame) -> pd.DataFrame:
        out = []
        if task["loose"].any():
            marks = task["mark"].to_numpy()
            sets = [shingles(body.encode().lower().split()) for body in task["body"]]
            out = [(marks[i], marks[j]) for i, j in spanning_links(sets, threshold, np.flatnonzero(~task["loose"].to_numpy(bool)).tolist())]
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return dealt.join(bodies, "mark").groupBy("key", "i", "j").applyInPandas(link, "a long, b long")


class WordHashes:
    """Hashes of words; words met are kept up to a bound."""

    def __init__(self):
        self.known: dict[str, int] = {}

    def of(self, words: list[str]) -> np.ndarray:
        known = self.known
        if len(known) > KNOWN_WORDS:
            known.clear()
        for w in set(words):
            if w not in known:
                known[w] = xxhash.xxh64_intdigest(w.encode())
        return np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
