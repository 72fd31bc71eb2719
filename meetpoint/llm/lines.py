"""Line deduplication by overlapping windows of three lines, with DataFrame functions only.

Every run of three consecutive lines of a text is hashed.  A window whose hash occurs more than once keeps its first
place, by id and then position; the lines that its later places cover are merged and removed.  A later place that
overlaps its own window's first place spares the lines of that place, so a line repeated without end leaves three.

Windows travel as 128-bit keys, never as text.  They are counted with map-side aggregation, so a frequent window is a
few rows for each map task; finding its later places is a join whose hot partitions adaptive execution splits.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW = 3


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The input with ``text_col`` reduced to the lines that stay, ``n_lines, n_removed`` and ``removed_lines``.

    ``removed_lines`` are the positions (from 0) that went.  A null text has the single empty line and stays as it is;
    texts of fewer than three lines lose nothing.  Rows that agree in id and text are one text: each gets its result.
    Rows with a null id come after all others.  Other columns pass through, but for those named as results, which are
    replaced.  An empty table gives an empty result.
    """
    lines = F.split(F.coalesce(F.col(text_col), F.lit("")), "\n")
    base = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("__mp_row"), F.col(id_col).alias("__mp_id"), F.xxhash64(text_col).alias("__mp_text"), lines.alias("__mp_lines"))
    ends = F.size("__mp_lines") - WINDOW
    at = lambda i, k: F.col("__mp_lines")[i + k]
    keys = F.transform(F.sequence(F.lit(0), ends), lambda i: F.struct(F.xxhash64(at(i, 0), at(i, 1), at(i, 2)).alias("a"), F.xxhash64(F.lit(7), at(i, 2), at(i, 0), at(i, 1)).alias("b")))
    windows = base.where(ends >= 0).select("__mp_id", "__mp_text", F.posexplode(keys).alias("pos", "key")).select("__mp_id", "__mp_text", "pos", "key.a", "key.b")
    place = F.struct(F.col("__mp_id").isNull().alias("n"), F.col("__mp_id").alias("i"), F.col("__mp_text").alias("t"), F.col("pos").alias("p"))
    firsts = windows.groupBy("a", "b").agg(F.count("*").alias("times"), F.min(place).alias("first")).where("times > 1").drop("times")
    later = windows.join(firsts, ["a", "b"]).where(place > F.col("first"))
    own = F.col("__mp_id").eqNullSafe(F.col("first.i")) & (F.col("__mp_text") == F.col("first.t"))
    covered = later.select("__mp_id", "__mp_text", F.explode(F.sequence(F.when(own, F.greatest("pos", F.col("first.p") + WINDOW)).otherwise(F.col("pos")), F.col("pos") + WINDOW - 1)).alias("line"))
    gone = covered.groupBy(F.col("__mp_id").alias("g_id"), F.col("__mp_text").alias("g_text")).agg(F.array_sort(F.collect_set("line")).alias("removed_lines"))
    joined = base.join(gone, F.col("__mp_id").eqNullSafe(F.col("g_id")) & (F.col("__mp_text") == F.col("g_text")), "left")
    removed = F.coalesce(F.col("removed_lines"), F.array().cast("array<int>"))
    kept = F.array_except(F.sequence(F.lit(0), F.size("__mp_lines") - 1), removed)
    text = F.when(F.size(removed) == 0, F.col(f"__mp_row.{text_col}")).otherwise(F.array_join(F.transform(kept, lambda i: F.col("__mp_lines")[i]), "\n"))
    passed = [(text if c == text_col else F.col(f"__mp_row.`{c}`")).alias(c) for c in docs.columns if c not in ("n_lines", "n_removed", "removed_lines")]
    return joined.select(*passed, F.size("__mp_lines").alias("n_lines"), F.size(removed).alias("n_removed"), removed.alias("removed_lines"))


def op1_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = dedup_lines(docs)
    return out.select("doc_id", "n_lines", "n_removed", F.array_join(F.col("removed_lines").cast("array<string>"), ",").alias("removed"), F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("text_sha256"))


OP1_SQL = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS text, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
w AS (SELECT doc_id, ls, unnest(range(0, len(ls) - 2)) AS pos FROM d WHERE len(ls) >= 3),
k AS (SELECT doc_id, pos, sha256(concat_ws(chr(10), ls[pos + 1], ls[pos + 2], ls[pos + 3])) AS win FROM w),
r AS (SELECT doc_id, pos, win, first_value(doc_id) OVER o AS fd, first_value(pos) OVER o AS fp
      FROM k WINDOW o AS (PARTITION BY win ORDER BY doc_id, pos)),
c AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, fd, fp, unnest([pos, pos + 1, pos + 2]) AS line FROM r WHERE NOT (doc_id = fd AND pos = fp))
      WHERE NOT (doc_id = fd AND line BETWEEN fp AND fp + 2)),
x AS (SELECT d.doc_id, t.line, t.content FROM d, unnest(ls) WITH ORDINALITY AS t(content, line)),
s AS (SELECT x.doc_id, string_agg(x.content, chr(10) ORDER BY x.line) AS rest
      FROM x LEFT JOIN c ON c.doc_id = x.doc_id AND c.line = x.line - 1 WHERE c.line IS NULL GROUP BY x.doc_id),
g AS (SELECT doc_id, count(*) AS n_removed, string_agg(line, ',' ORDER BY line) AS removed FROM c GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.ls) AS INTEGER) AS n_lines, CAST(coalesce(g.n_removed, 0) AS INTEGER) AS n_removed,
       coalesce(g.removed, '') AS removed, sha256(coalesce(s.rest, '')) AS text_sha256
FROM d LEFT JOIN g USING (doc_id) LEFT JOIN s USING (doc_id)
"""
