"""Exact deduplication with a two-pass Bloom filter.

Pass one puts every text's hash into a filter and puts what was there already into a second filter; the second one
then covers every hash that occurs twice.  Pass two tests each row against it: rows that miss are certainly unique and
go straight to the output, only possible repeats shuffle.

The filters are cut into segments by the leading bits of the hash.  Map tasks send each segment the hashes they saw
(each once, whatever its number of copies), one task merges a segment, and the second filter, a few bits for each
*repeated* hash, is broadcast if its measured size allows.  Beyond that bound the rows' hashes are joined instead.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import materialise

#: Bits for each hash of the first and of the second filter, and probes.
FIRST_BITS, SECOND_BITS, PROBES = 16, 16, 5
#: Hashes that a map task holds before it sends them on, and hashes for each segment at most on average.
FLUSH, SEGMENT_ROWS = 2_000_000, 1_000_000
#: Largest second filter that is broadcast, in bytes.
BROADCAST_BYTES = 64 << 20
_MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F))


def normalised(text: Column) -> Column:
    """The text without ASCII white space; null counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), "[\\x20\\x09-\\x0D]+", "")


def _cells(h: np.ndarray, bits: int) -> list[np.ndarray]:
    step = (h * _MIX[0]) ^ (h >> np.uint64(29))
    step = (step * _MIX[1]) | np.uint64(1)
    return [((h + np.uint64(i) * step) * _MIX[1] >> np.uint64(3)) % np.uint64(bits) for i in range(PROBES)]


def bloom_add(words: np.ndarray, h: np.ndarray) -> None:
    for c in _cells(h, words.size * 8):
        np.bitwise_or.at(words, (c >> np.uint64(3)).astype(np.int64), np.left_shift(1, (c & np.uint64(7)).astype(np.uint8)).astype(np.uint8))


def bloom_has(words: np.ndarray, h: np.ndarray) -> np.ndarray:
    out = np.ones(h.size, bool)
    for c in _cells(h, words.size * 8):
        out &= (words[(c >> np.uint64(3)).astype(np.int64)] >> (c & np.uint64(7)).astype(np.uint8)) & 1 == 1
    return out


def _segments_of(h: np.ndarray, n: int) -> np.ndarray:
    return ((h >> np.uint64(40)) % np.uint64(n)).astype(np.int64)


def longs(b: pd.DataFrame) -> np.ndarray:
    return b.iloc[:, 0].to_numpy(np.int64).view(np.uint64)


def repeated_filter(hashes: DataFrame, n_rows: int, read=longs) -> tuple[DataFrame, int]:
    """The second filter of ``n_rows`` hashes as rows ``(segment, bits)``, and the number of segments.

    ``read`` gives the hashes of a batch of ``hashes``; by default they are its first column.
    """
    spark = hashes.sparkSession
    n = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n_rows // SEGMENT_ROWS), 1)

    def partial(batches):
        held: list[np.ndarray] = []

        def send():
            h, times = np.unique(np.concatenate(held), return_counts=True)
            segment = _segments_of(h, n)
            order = np.argsort(segment, kind="stable")
            h, times, segment = h[order], times[order], segment[order]
            cuts = np.flatnonzero(np.diff(segment)) + 1
            parts = np.split(np.arange(h.size), cuts)
            return pd.DataFrame({"segment": [int(segment[p[0]]) for p in parts], "once": [h[p][times[p] == 1].tobytes() for p in parts], "more": [h[p][times[p] > 1].tobytes() for p in parts]})

        for b in batches:
            held.append(read(b))
            if sum(x.size for x in held) >= FLUSH:
                yield send()
                held.clear()
        if held and sum(x.size for x in held):
            yield send()

    def merge(pdf):
        once = [np.frombuffer(x, np.uint64) for x in pdf["once"]]
        more = [np.frombuffer(x, np.uint64) for x in pdf["more"]]
        first = np.zeros(max(8, sum(x.size for x in once + more) * FIRST_BITS // 8), np.uint8)
        again = []
        for a, b in zip(once, more):
            again += [a[bloom_has(first, a)], b]
            bloom_add(first, a)
            bloom_add(first, b)
        again = np.unique(np.concatenate(again))
        second = np.zeros(max(1, again.size * SECOND_BITS // 8), np.uint8)
        bloom_add(second, again)
        return pd.DataFrame({"segment": [int(pdf["segment"].iloc[0])], "bits": [second.tobytes() if again.size else b""]})

    sent = hashes.mapInPandas(partial, "segment long, once binary, more binary")
    return materialise(sent.groupBy("segment").applyInPandas(merge, "segment long, bits binary"), "bloom"), n


def filter_test(filters: DataFrame, n: int, most_bytes: int):
    """A function that tests an array of longs against the second filter, which it takes along as a broadcast.

    None if the filter has more than ``most_bytes``.
    """
    total = filters.agg(F.sum(F.length("bits"))).first()[0] or 0
    if total > most_bytes:
        return None
    shared = filters.sparkSession.sparkContext.broadcast({r.segment: bytes(r.bits) for r in filters.where(F.length("bits") > 0).toLocalIterator()})

    def test(h: np.ndarray) -> np.ndarray:
        v = h.view(np.uint64)
        seg = _segments_of(v, n)
        order = np.argsort(seg, kind="stable")
        out = np.zeros(v.size, bool)
        for at in np.split(order, np.flatnonzero(np.diff(seg[order])) + 1):
            if at.size and (bits := shared.value.get(int(seg[at[0]]))):
                out[at] = bloom_has(np.frombuffer(bits, np.uint8), v[at])
        return out

    return test


def possibly_repeated(df: DataFrame, column: str, filters: DataFrame, n: int, flag: str) -> DataFrame:
    """``df`` with the boolean ``flag``: false only where the hash ``column`` certainly occurs once."""
    holds = filter_test(filters, n, BROADCAST_BYTES)
    if holds is not None:

        @F.pandas_udf("boolean")
        def test(h: pd.Series) -> pd.Series:
            return pd.Series(holds(h.to_numpy(np.int64)))

        return df.withColumn(flag, test(F.col(column)))
    # the filter has outgrown a broadcast: count the narrow hashes themselves and join the repeated ones
    again = df.groupBy(column).agg(F.count("*").alias("__mp_n")).where("__mp_n > 1").select(F.col(column).alias("__mp_h"))
    return df.join(again, df[column] == F.col("__mp_h"), "left").withColumn(flag, F.col("__mp_h").isNotNull()).drop("__mp_h")


def mark_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None, wide: bool | None = None) -> DataFrame:
    """One row for each input row with ``keep_id, group_size, kept, text_sha256`` beside the columns ``carry``.

    Texts are equal if they are identical without ASCII white space; null is empty, and empty texts form one group.
    The row with the most code points stays, then the smallest id (null last); of rows that tie in both, exactly one
    stays.  ``carry`` (default: all columns) are the input's columns in the result; they may have any other names.
    An empty table gives an empty result.  Rows that are ``wide`` (they carry texts) are scanned twice instead of being
    written in between.
    """
    carry = docs.columns if carry is None else carry
    text = F.col(text_col)
    rows = docs.select(*[F.col(f"`{c}`").alias(f"__mp_c{i}") for i, c in enumerate(carry)], F.col(id_col).alias("__mp_id"), F.sha2(normalised(text).cast("binary"), 256).alias("__mp_sha"), F.length(F.coalesce(text, F.lit(""))).alias("__mp_len"))
    rows = rows.withColumn("__mp_hash", F.xxhash64("__mp_sha"))
    wide = text_col in carry if wide is None else wide
    if not wide:
        rows = materialise(rows, "keys")
        narrow = rows
    else:  # wide rows are read twice rather than written
        narrow = materialise(rows.select("__mp_hash"), "keys")
    filters, n = repeated_filter(narrow.select("__mp_hash"), narrow.count())
    tested = possibly_repeated(rows, "__mp_hash", filters, n, "__mp_maybe")
    # row numbers are drawn once and written, so that a recomputed task cannot change them
    maybe = materialise(tested.where("__mp_maybe").withColumn("__mp_row", F.monotonically_increasing_id()), "maybe")
    # a table of its own, so that the join's sides are shuffles that a hot group's rows can be split in
    best = materialise(maybe.groupBy("__mp_sha").agg(F.count("*").alias("__mp_size"), F.min(F.struct((-F.col("__mp_len")).alias("l"), F.col("__mp_id").isNull().alias("n"), F.col("__mp_id").alias("i"), F.col("__mp_row").alias("r"))).alias("__mp_best")), "best")
    out = lambda keep, size, kept: [*[F.col(f"__mp_c{i}").alias(c) for i, c in enumerate(carry)], keep.alias("keep_id"), size.cast("long").alias("group_size"), kept.alias("kept"), F.col("__mp_sha").alias("text_sha256")]
    alone = tested.where(~F.col("__mp_maybe")).select(*out(F.col("__mp_id"), F.lit(1), F.lit(True)))
    grouped = maybe.join(best, "__mp_sha").select(*out(F.col("__mp_best.i"), F.col("__mp_size"), F.col("__mp_best.r") == F.col("__mp_row")))
    return alone.unionByName(grouped)


def drop_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each group of equal texts, all columns as they were."""
    nested = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__mp_doc"), F.col(id_col).alias("__mp_key"), F.col(text_col).alias("__mp_body"))
    kept = mark_duplicates(nested, "__mp_key", "__mp_body", carry=["__mp_doc"], wide=True).where("kept")
    return kept.select(*[F.col(f"__mp_doc.`{c}`").alias(c) for c in docs.columns])


def op5_exact_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mark_duplicates(docs, carry=["doc_id"]).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


OP5_SQL = """
WITH t AS (
  SELECT doc_id, length(coalesce(text, '')) AS len,
         sha256(regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]+', '', 'g')) AS text_sha256
  FROM documents)
SELECT doc_id,
       first_value(doc_id) OVER w AS keep_id,
       count(*) OVER (PARTITION BY text_sha256) AS group_size,
       row_number() OVER w = 1 AS kept,
       text_sha256
FROM t
WINDOW w AS (PARTITION BY text_sha256 ORDER BY len DESC, doc_id)
"""
