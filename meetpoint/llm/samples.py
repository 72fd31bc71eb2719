"""Bounded, reproducible samples of labelled documents for fitting models on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Labelled documents of each class that a model is fitted on at most, and characters of all of them together.
PER_CLASS, ALL_CHARS = 1500, 16_000_000


def in_training_fold(id_col: str = "doc_id"):
    """True where the CRC-32 of the id as text leaves a remainder other than 0 by 5."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 != 0


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, per_class: int = PER_CLASS, all_chars: int = ALL_CHARS) -> list[tuple[str, int]]:
    """Whole texts with their labels, from the training fold only.

    Of each class the ``per_class`` ids of smallest hash are drawn; texts beyond ``all_chars`` in that order are left
    out whole.  Rows without id or label are ignored; a label 1 or 0 that occurs nowhere gives a sample without it.
    Of repeated labels of an id 1 counts, of repeated documents the text of the smallest hash.
    """
    spark = docs.sparkSession
    known = labels.where(F.col("doc_id").isNotNull() & F.col(label).isin(0, 1) & in_training_fold()).groupBy("doc_id").agg(F.max(F.col(label).cast("int")).alias("y"))
    order = (F.xxhash64("doc_id"), F.col("doc_id"))
    picked = known.where("y = 1").orderBy(*order).limit(per_class).collect() + known.where("y = 0").orderBy(*order).limit(per_class).collect()
    if not picked:
        return []
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select("doc_id", text.alias("text"), F.xxhash64(text).alias("h"))
    chosen = F.broadcast(spark.createDataFrame(picked, known.schema))
    sizes = rows.select("doc_id", "h", F.length("text").alias("n")).join(chosen, "doc_id").groupBy("doc_id", "y").agg(F.min(F.struct("h", "n")).alias("t"))
    fits, left = [], all_chars
    for r in sizes.orderBy(*order).collect():  # as many rows as were picked, without texts
        left -= r.t.n
        if left < 0:
            break
        fits.append((r.doc_id, r.y, r.t.h))
    kept = spark.createDataFrame(fits, known.schema.add("h", "long"))
    return sorted((r.text, r.y) for r in rows.join(F.broadcast(kept), ["doc_id", "h"]).dropDuplicates(["doc_id"]).collect())
