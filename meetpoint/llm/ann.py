"""Approximate nearest neighbours: an inverted file with product-quantised residuals and exact reranking.

Coarse centroids and the codebooks of residuals are fitted on a bounded sample.  Every vector is indexed: its nearest
centroid names its list, its residual is coded in one byte for each sub-space.  A query visits the lists whose
centroids are nearest and scores their members by asymmetric distance tables.  Members whose coded score could, by the
measured noise of the codes, belong to a query's nearest are compared by their vectors in the same task, however many
they are; the best of every task are ranked by the exact cosine of the original vectors.

Lists are cut into blocks by the rows they hold, so a hot list is many tasks.  Of identical vectors only as many as
can ever be answered (those of the smallest ids) enter the index, which changes no answer.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from ..plans.scratch import materialise

#: Vectors in the fitting sample at most; k-means rounds; sub-spaces; centroids of each.
SAMPLE, ROUNDS, SUBSPACES, CODES = 8192, 6, 16, 256
#: Share of the lists that a query visits, candidates of a task that are compared by their vectors at least, rows in a
#: block of a list at most, and deviations of the codes' noise by which a coded score may be off.
PROBE_SHARE, RERANK, BLOCK_ROWS, DEVIATIONS = 0.7, 100, 20_000, 4.0

#: Rows that a task scores at most on average: blocks are dealt to shards, so that a query sends one answer list a shard.
SHARD_ROWS, LEAST_SHARDS = 50_000, 8


@dataclass
class Index:
    """The fitted part: unit centroids, and a codebook ``(CODES, width)`` for each slice of the dimensions."""

    centroids: np.ndarray
    books: list[np.ndarray]
    cuts: list[tuple[int, int]]
    noise: float = 0.0

    def lists(self, x: np.ndarray) -> np.ndarray:
        return np.argmax(x @ self.centroids.T, axis=1)

    def codes(self, x: np.ndarray, of: np.ndarray) -> np.ndarray:
        rest = x - self.centroids[of]
        return np.stack([_nearest(rest[:, a:b], book) for (a, b), book in zip(self.cuts, self.books)], axis=1).astype(np.uint8)


def _nearest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.argmin((c * c).sum(1)[None, :] - 2 * (x @ c.T), axis=1)


def _kmeans(x: np.ndarray, k: int, rng: np.random.Generator, spherical: bool = False) -> np.ndarray:
    c = x[rng.choice(len(x), k, replace=len(x) < k)].copy()
    for _ in range(ROUNDS):
        of = np.argmax(x @ c.T, axis=1) if spherical else _nearest(x, c)
        total = np.zeros_like(c)
        np.add.at(total, of, x)
        n = np.bincount(of, minlength=k)
        c[n > 0] = total[n > 0] / n[n > 0, None]
        if spherical:
            c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c


def fit(sample: np.ndarray, n_lists: int, subspaces: int = SUBSPACES) -> Index:
    """Fit on unit vectors ``sample``."""
    rng = np.random.default_rng(5)
    x = sample.astype(np.float32)
    centroids = _kmeans(x, max(1, min(n_lists, len(x))), rng, spherical=True)
    rest = x - centroids[np.argmax(x @ centroids.T, axis=1)]
    d = x.shape[1]
    edges = np.linspace(0, d, min(subspaces, d) + 1).round().astype(int)
    cuts = list(zip(edges[:-1].tolist(), edges[1:].tolist()))
    index = Index(centroids, [_kmeans(rest[:, a:b], CODES, rng) for a, b in cuts], cuts)
    codes = index.codes(x, index.lists(x))
    lost = rest - np.concatenate([book[codes[:, j]] for j, book in enumerate(index.books)], axis=1)
    index.noise = float(np.sqrt((lost * lost).sum(1).mean() / d))  # of a coded score, for a query in any direction
    return index


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """``(id, vec, length)`` of rows with an id and a vector of finite components that is not zero."""
    v = F.col(vec_col).cast("array<double>")
    fine = F.size(v).__gt__(0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(v, lambda x: x != 0)
    return vectors.where(F.col(id_col).isNotNull() & F.col(vec_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), v.alias("vec")).where(F.coalesce(fine, F.lit(False)))


def _unit(m: np.ndarray) -> np.ndarray:
    m = m / np.abs(m).max(axis=1, keepdims=True)
    return m / np.linalg.norm(m, axis=1, keepdims=True)


def _matrix(column: pd.Series) -> np.ndarray:
    return np.array(column.tolist(), np.float64).reshape(len(column), -1)


def search(vectors: DataFrame, queries: DataFrame, id_col: str, vec_col: str, k: int = 5, probe_share: float = PROBE_SHARE, rerank: int = RERANK) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` nearest found of each query by cosine, ties to the smaller id.

    A query never finds its own id.  Vectors that are null, zero or hold null or non-finite components take no part, on
    either side; all others must have one length.  Repeated ids are one candidate each row.  If there are fewer
    candidates than ``k``, all are returned; with an empty table or no queries the result is empty.
    """
    spark = vectors.sparkSession
    rows = usable(vectors, id_col, vec_col)
    twins = W.Window.partitionBy("vec").orderBy("id")
    base = materialise(rows.withColumn("copy", F.row_number().over(twins)).where(F.col("copy") <= k + 1).drop("copy"), "vectors")
    asked = usable(queries, id_col, vec_col)
    n = base.count()
    # order hashes only: the vectors of the sample are then read by themselves
    order = F.xxhash64("id", "vec")
    last = base.select(order.alias("h")).orderBy("h").limit(SAMPLE).agg(F.max("h")).first()[0]
    sample = [r.vec for r in base.where(order <= F.lit(last)).select("vec").collect()] if n else []
    if not sample:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    n_lists = int(min(4096, max(1, 3 * math.sqrt(n))))
    index = fit(_unit(np.array(sample, np.float64)), n_lists)
    probes = max(1, math.ceil(probe_share * len(index.centroids)))
    shared = spark.sparkContext.broadcast(index)  # at most 4096 centroids and 256 codes for each dimension

    def code(batches):
        ix = shared.value
        for b in batches:
            if len(b):
                x = _unit(_matrix(b["vec"])).astype(np.float32)
                of = ix.lists(x)
                yield pd.DataFrame({"list": of, "id": b["id"], "codes": [c.tobytes() for c in ix.codes(x, of)], "unit": [v.tobytes() for v in x]})

    coded = materialise(base.mapInPandas(code, "list long, id long, codes binary, unit binary"), "index")
    blocks = materialise(coded.groupBy("list").agg(F.ceil(F.count("*") / F.lit(BLOCK_ROWS)).alias("blocks")), "blocks")  # at most 4096 rows
    placed = coded.join(F.broadcast(blocks), "list").withColumn("block", F.pmod(F.xxhash64("id"), "blocks")).drop("blocks")

    def route(batches):
        ix = shared.value
        for b in batches:
            if len(b):
                x = _unit(_matrix(b["vec"])).astype(np.float32)
                near = np.argsort(-(x @ ix.centroids.T), axis=1, kind="stable")[:, :probes]
                yield pd.DataFrame({"query_id": b["id"], "unit": [v.tobytes() for v in x], "lists": [*near]})

    shards = max(LEAST_SHARDS, math.ceil(n / SHARD_ROWS))
    shard = F.pmod(F.xxhash64("list", "block"), F.lit(shards)).alias("shard")
    routed = materialise(asked.mapInPandas(route, "query_id long, unit binary, lists array<long>"), "routed").withColumn("ask", F.monotonically_increasing_id())
    units = routed.select("ask", F.explode("lists").alias("list")).join(F.broadcast(blocks), "list").select("ask", "list", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("block"))
    # a query's vector goes once to each task that holds lists of it
    asks = units.select("ask", shard, "list", "block").groupBy("ask", "shard").agg(F.collect_list(F.struct("list", "block")).alias("units")).join(routed.select("ask", "query_id", "unit"), "ask")
    least = rerank + k + 1

    def score(members: pd.DataFrame, questions: pd.DataFrame) -> pd.DataFrame:
        ix = shared.value
        out = []
        if len(members) and len(questions):
            members = members.sort_values(["list", "block", "id"], kind="stable")
            of, block, ids = (members[c].to_numpy() for c in ("list", "block", "id"))
            codes = np.frombuffer(b"".join(members["codes"]), np.uint8).reshape(len(members), -1)
            vectors = np.frombuffer(b"".join(members["unit"]), np.float32).reshape(len(members), -1)
            first = np.flatnonzero(np.append(True, (np.diff(of) != 0) | (np.diff(block) != 0)))
            sizes = np.diff(np.append(first, len(members)))
            number = {u: i for i, u in enumerate(zip(of[first].tolist(), block[first].tolist()))}
            for qid, unit, units in zip(questions["query_id"], questions["unit"], questions["units"]):
                q = np.frombuffer(unit, np.float32)
                visited = np.zeros(first.size, bool)
                visited[[number[u["list"], u["block"]] for u in units if (u["list"], u["block"]) in number]] = True
                at = np.flatnonzero(np.repeat(visited, sizes))
                if not at.size:
                    continue
                near = (ix.centroids @ q)[of[at]]
                for j, ((x, y), book) in enumerate(zip(ix.cuts, ix.books)):  # asymmetric: exact query, coded rows
                    near += (book @ q[x:y])[codes[at, j]]
                best = np.partition(near, [-min(least, near.size), -min(k + 1, near.size)])
                floor = min(best[-min(least, near.size)], best[-min(k + 1, near.size)] - 2 * DEVIATIONS * ix.noise)
                at = at[near >= floor]
                exact = vectors[at] @ q
                top = np.lexsort((ids[at], -exact))[: 2 * k + 9]  # some more than are asked for, as these are single precision
                out.append(pd.DataFrame({"query_id": np.full(top.size, qid), "vec_id": ids[at][top]}))
        return pd.concat(out) if out else pd.DataFrame({"query_id": np.empty(0, np.int64), "vec_id": np.empty(0, np.int64)})

    found = placed.select("*", shard).groupBy("shard").cogroup(asks.groupBy("shard")).applyInPandas(score, "query_id long, vec_id long")
    short = found.where("query_id <> vec_id").distinct()
    pairs = short.join(base.select(F.col("id").alias("vec_id"), "vec"), "vec_id").join(asked.select(F.col("id").alias("query_id"), F.col("vec").alias("query")), "query_id")

    @F.pandas_udf("double")
    def cosine(a: pd.Series, b: pd.Series) -> pd.Series:
        x, y = _matrix(a), _matrix(b)
        return pd.Series((x * y).sum(1) / (np.sqrt((x * x).sum(1)) * np.sqrt((y * y).sum(1))))

    exact = pairs.select("query_id", "vec_id", cosine("query", "vec").alias("score"))
    order = W.Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return exact.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op3_ann(spark, sf_dir: str) -> DataFrame:
    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return search(vectors, vectors.where("vec_id % 50 = 0"), "vec_id", "embedding")
