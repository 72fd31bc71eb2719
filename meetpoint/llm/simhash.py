"""Near-duplicate detection: 64-bit SimHash fingerprints, linked by pigeonring filtering.

Cut a fingerprint into m = 2t + 1 consecutive segments that form a ring.  If two fingerprints differ in at most t bits,
some segment starts a chain in which the first l segments differ in at most l * t / m bits altogether, for every l
(the strong form of the pigeonhole principle on a ring).  For this m the first two segments of that chain must be equal
and the first three or four may differ in one bit.  So each distinct fingerprint is filed under m keys of two
neighbouring segments, and the longer chains prune what shares a key before the full Hamming distance is taken.

Copies never multiply work: only distinct fingerprints are filed.  A key shared by many distinct fingerprints is filed
anew under keys of three and then four segments with one bit left open, which splits it without losing a pair; from a
key's fingerprints only a spanning forest of the links is sent on.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.components import connected_components
from ..plans.scratch import materialise
from . import worker
from .similarity import bands_of, choose_bands, similar, with_partners

#: Distinct fingerprints that share a key before it is split by a longer chain.
HOT = 1024
SEED = 42
#: MinHash values of a document's band, and bits in which fingerprints of near duplicates differ at most.
DOC_ROWS, FAR = 4, 24
#: Bits up to which the ring proposes pairs of documents: its keys have 18 bits and stay selective on large inputs.
NEAR = 3
_BITS = ((np.arange(256)[:, None] >> np.arange(8)) & 1).astype(np.int64)


def shingle_hashes(text: str | None, k: int) -> np.ndarray:
    """XXH64 of the word shingles of a text, in order and with repeats."""
    words = (text or "").encode().lower().split()
    if not words:
        return np.empty(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    if len(words) <= k:
        return np.array([digest(b" ".join(words), SEED)], np.uint64)
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    return np.array([digest(joined[a:b], SEED) for a, b in zip(starts[: len(words) - k + 1].tolist(), ends[k - 1 :].tolist())], np.uint64)


def simhash(hashes: np.ndarray) -> int:
    """Each bit is one where more than half of the hashes have it; no hashes give zero."""
    if not hashes.size:
        return 0
    by_byte = hashes.astype("<u8", copy=False).view(np.uint8).reshape(-1, 8)
    if hashes.size < 64:
        ones = np.unpackbits(by_byte, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    else:
        ones = np.concatenate([np.bincount(by_byte[:, j], minlength=256) @ _BITS for j in range(8)])
    return int.from_bytes(np.packbits(2 * ones > hashes.size, bitorder="little").tobytes(), "little")


def fingerprint(text: Column, k: int) -> Column:
    """The SimHash of the text's k-word shingles as a signed long; null and blank texts give zero."""

    @F.pandas_udf("long")
    def run(texts: pd.Series) -> pd.Series:
        worker.enter("simhash")
        return pd.Series(np.array([simhash(shingle_hashes(t, k)) for t in texts], np.uint64).view(np.int64))

    return run(text.cast("string"))


def hex_of(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


class Ring:
    """Segment masks of the ring for threshold ``t``: ``chain(i, l)`` covers segments i .. i + l - 1 (cyclically)."""

    def __init__(self, t: int):
        self.t, self.m = t, 2 * t + 1
        cuts = [round(64 * i / self.m) for i in range(self.m + 1)]
        self.bits = [list(range(a, b)) for a, b in zip(cuts, cuts[1:])]

    def chain_bits(self, i: int, length: int, skip: int = 0) -> list[int]:
        return [b for j in range(skip, length) for b in self.bits[(i + j) % self.m]]

    def mask(self, bits: list[int]) -> int:
        v = sum(1 << b for b in bits)
        return v - (1 << 64) if v >> 63 else v

    def quota(self, length: int) -> int:
        return length * self.t // self.m


def _spanning(fps: np.ndarray, ring: Ring, start: int) -> list[tuple[int, int]]:
    """Links that connect what the fingerprints' full pairwise links connect: each member with its group's first."""
    v = fps.view(np.uint64)
    n = v.size
    root = np.arange(n)

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    masks = [(np.uint64(ring.mask(ring.chain_bits(start, length)) & (2**64 - 1)), ring.quota(length)) for length in range(3, ring.m)]
    for a in range(n - 1):
        x = v[a] ^ v[a + 1 :]
        live = np.arange(a + 1, n)
        for mask, quota in masks:  # the chain's prefixes, then the whole
            if not live.size:
                break
            ok = np.bitwise_count(x & mask) <= quota
            x, live = x[ok], live[ok]
        for b in live[np.bitwise_count(x) <= ring.t].tolist():
            ra, rb = find(a), find(b)
            if ra != rb:
                root[max(ra, rb)] = min(ra, rb)
    return [(int(fps[i]), int(fps[r])) for i in range(n) if (r := find(i)) != i]


def _links_of(grouped: DataFrame, ring: Ring) -> DataFrame:
    """``grouped(start, fps)`` to ``(a, b)``."""

    def run(batches):
        for pdf in batches:
            out = []
            for start, fps in zip(pdf["start"], pdf["fps"]):
                v = np.asarray(fps, np.int64)
                if v.size == 2:
                    if int(np.bitwise_count(v.view(np.uint64)[0] ^ v.view(np.uint64)[1])) <= ring.t:
                        out.append((int(v[0]), int(v[1])))
                else:
                    out += _spanning(v, ring, int(start))
            yield pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return grouped.mapInPandas(run, "a long, b long")


def _filed(fps: DataFrame, ring: Ring, length: int) -> DataFrame:
    """``(fp, start)`` rows to ``(fp, start, key)``: two whole segments, then up to ``length`` with one bit left open."""
    per_start = []
    for i in range(ring.m):
        firm = ring.mask(ring.chain_bits(i, 2))
        open_bits = ring.chain_bits(i, length, skip=2)
        masks = [(-1, firm)] if length == 2 else [(b, ring.mask([x for x in ring.chain_bits(i, length) if x != b])) for b in open_bits]
        per_start.append(F.array(*[F.xxhash64(F.lit(i), F.lit(length), F.lit(b), F.col("fp").bitwiseAND(F.lit(m).cast("long"))) for b, m in masks]))
    pick = reduce(lambda rest, i: F.when(F.col("start") == i, per_start[i]).otherwise(rest), range(ring.m - 2, -1, -1), per_start[-1])
    return fps.select("fp", "start", F.explode(pick).alias("key"))


def linked(fps: DataFrame, t: int = 2, hot: int = HOT) -> DataFrame:
    """Links ``(a, b)`` between distinct fingerprints ``fps(fp)`` that connect whatever distances of at most ``t`` do."""
    ring = Ring(t)
    now = fps.select("fp", F.explode(F.array(*[F.lit(i) for i in range(ring.m)])).alias("start"))
    out = []
    for length in (2, 3, 4):
        keyed = _filed(now, ring, length)
        shared = keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
        rows = materialise(keyed.join(shared, "key"), "filed")
        last = length == 4
        cold = rows if last else rows.where(F.col("n") <= hot)
        out.append(_links_of(cold.groupBy("key").agg(F.first("start").alias("start"), F.collect_list("fp").alias("fps")), ring))
        if last or rows.where(F.col("n") > hot).isEmpty():
            break
        now = rows.where(F.col("n") > hot).select("fp", "start").distinct()
    return reduce(DataFrame.unionByName, out)


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 3, t: int = 2) -> DataFrame:
    """``id_col, fp, component_id`` for every row; rows link where their fingerprints differ in at most ``t`` bits.

    ``component_id`` is the smallest id that links lead to (null where all ids of a component are null).  Null and
    blank texts have fingerprint zero and link like any other.  Repeated rows each get a row.
    """
    marks = materialise(docs.select(F.col(id_col).alias("id"), fingerprint(F.col(text_col), k).alias("fp")), "fingerprints")
    distinct = materialise(marks.groupBy("fp").agg(F.min("id").alias("least")), "distinct")
    roots = connected_components(linked(distinct.select("fp"), t), "a", "b")
    placed = distinct.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    by_fp = materialise(placed.join(least, "root").select("fp", "component_id"), "components")
    return marks.join(by_fp, "fp").select(F.col("id").alias(id_col), "fp", "component_id")


def signature(text: Column, k: int, bands: int, rows: int) -> Column:
    """``fp``, the SimHash of the distinct k-word shingles, and ``keys``, the band values of their MinHash sketch."""

    @F.pandas_udf("fp long, keys array<long>")
    def run(texts: pd.Series) -> pd.DataFrame:
        worker.enter("simhash")
        fps, keys = np.empty(len(texts), np.uint64), []
        for i, t in enumerate(texts):
            grams = np.unique(shingle_hashes(t, k))
            fps[i] = simhash(grams)
            keys.append(bands_of(grams, bands, rows).view(np.int64))
        worker.tidy()
        return pd.DataFrame({"fp": fps.view(np.int64), "keys": keys})

    return run(text.cast("string"))


def ring_pairs(marked: DataFrame, t: int = NEAR) -> DataFrame:
    """Pairs ``(a, b)``, a < b, of ``marked(mark, fp)`` that connect all rows whose fingerprints differ in at most ``t`` bits.

    Rows of one fingerprint are paired with the least of them, which stands for it in the ring's links.
    """
    distinct = materialise(marked.groupBy("fp").agg(F.min("mark").alias("least")), "distinct")
    same = marked.join(distinct, "fp").where("mark <> least").select(F.col("least").alias("x"), F.col("mark").alias("y"))
    least = lambda end, name: distinct.select(F.col("fp").alias(end), F.col("least").alias(name))
    across = linked(distinct.select("fp"), t).join(least("a", "x"), "a").join(least("b", "y"), "b").select("x", "y")
    return same.unionByName(across).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def drop_near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, threshold: float = 0.8, recall: float = 0.995) -> DataFrame:
    """``docs`` with one row of each component of near duplicates: the smallest id, null last; all columns stay.

    Two texts are near duplicates if the Jaccard similarity of their k-word shingles is ``threshold`` or more.  The ring
    proposes pairs whose SimHash fingerprints differ in at most ``NEAR`` bits.  At the threshold fingerprints differ in
    10 of 64 bits on average, where segments of the ring are no longer selective; so bands of a MinHash sketch propose
    pairs besides (``recall`` at the threshold, more above), without those whose fingerprints differ in more than ``FAR``
    bits.  The texts decide about all pairs.  Null and blank texts are near duplicates of each other.
    """
    bands, rows = choose_bands(threshold, recall, DOC_ROWS)
    nested = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), F.col(id_col).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("body"), F.monotonically_increasing_id().alias("mark"))
    rows_ = materialise(nested.withColumn("s", signature(F.col("body"), k, bands, rows)).select("doc", "id", "mark", "s.fp", "s.keys"), "marked")
    parts = rows_.select("mark", "fp", "keys", F.coalesce(F.col(f"doc.`{text_col}`").cast("string"), F.lit("")).alias("body"))
    ring = materialise(ring_pairs(rows_.select("mark", "fp")), "ring")
    partners = with_partners(parts)
    # what the ring pairs but no band does: marks first, so that no text is moved for those that stay away
    lone = materialise(ring.select(F.explode(F.array("a", "b")).alias("mark")).distinct().join(partners.select("mark"), "mark", "left_anti"), "lone")
    more = parts.join(lone, "mark", "left_semi").withColumn("keys", F.array().cast("array<long>"))
    links = similar(partners.unionByName(more.select(partners.columns)), threshold, recall, FAR, ring)
    roots = connected_components(links, "a", "b")
    twins = roots.select("node", "root").unionByName(roots.select(F.col("root").alias("node"), "root").distinct())
    placed = rows_.select("mark", F.struct(F.col("id").isNull().alias("n"), "id", "mark").alias("first")).join(twins.withColumnRenamed("node", "mark"), "mark")
    stays = placed.groupBy("root").agg(F.min("first").alias("first")).select(F.col("first.mark").alias("mark"))
    leaves = materialise(placed.select("mark").join(stays, "mark", "left_anti"), "leaves")
    return rows_.join(leaves, "mark", "left_anti").select(*[F.col(f"doc.`{c}`").alias(c) for c in docs.columns])


def op2_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return near_duplicates(docs).select("doc_id", hex_of(F.col("fp")).alias("fingerprint"), "component_id")
