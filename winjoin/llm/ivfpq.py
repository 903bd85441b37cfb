"""Nearest neighbours by inner product: inverted file with product-quantised residuals.

Coarse centroids and codebooks are fitted on at most `sample_rows` vectors (in hash order of their ids);
every vector is then assigned to its list and its residual encoded. How many lists a query probes is
measured on the sample: the fewest that hold `target` of its true neighbours (on data without clusters
that is most of the lists; on clustered data a few). A
list is cut into blocks of about `block_rows` vectors and its queries into blocks too, so a list that
holds a third of all vectors is spread like any other. In a pair of blocks asymmetric distance tables
rank the vectors for each query; the `depth` best, and all that the tables' error can't tell from the k
best (a list of nearly equal vectors), are scored on the original vectors in double precision,
and a query's best of all blocks are its neighbours. The query set is stated by the caller; its blocks
meet only the lists that they probe.

Ties go to the smaller id: vectors are held in id order and ranked stably, so equal codes keep it.

Defined cases: vectors that are null, zero, of another length than most, or hold a null or non-finite
component take no part, as query or candidate; a repeated id is a candidate for other ids only, is listed once
with the best score of its rows, and its rows ask as one query; fewer candidates than k give fewer rows; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import runtime
from . import textvec as tv

SAMPLE_ROWS, TARGET, BLOCK_ROWS, DEPTH, PARTS = 20_000, 0.98, 2000, 50, 16


def kmeans(x: np.ndarray, k: int, rounds: int = 8, seed: int = 3) -> np.ndarray:
    """Lloyd's rounds from distinct random rows; empty clusters restart at random rows."""
    r = np.random.default_rng(seed)
    u = np.unique(x, axis=0)
    c = u[r.permutation(len(u))[:k]].copy()
    if len(c) == len(u):
        return c
    for _ in range(rounds):
        own = nearest(x, c)
        n = np.bincount(own, minlength=len(c))
        order = np.argsort(own, kind="stable")
        total = np.add.reduceat(np.r_[x[order], np.zeros((1, x.shape[1]))], np.minimum(np.cumsum(n) - n, len(x)), axis=0)
        full = n > 0
        c[full] = total[full] / n[full, None]
        c[~full] = x[r.integers(0, len(x), int((~full).sum()))]
    return c


def nearest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    norm = (c * c).sum(axis=1) / 2
    return np.concatenate([(x[i : i + 8192] @ c.T - norm).argmax(axis=1) for i in range(0, len(x), 8192)] or [np.zeros(0, np.int64)])


class Codec:
    """Coarse centroids and one codebook for each part of the residual."""

    def __init__(self, x: np.ndarray, lists: int, parts: int = PARTS, codes: int = 256):
        self.centroids = kmeans(x, lists)
        residual = x - self.centroids[nearest(x, self.centroids)]
        dim = x.shape[1]
        self.cuts = np.linspace(0, dim, min(parts, dim) + 1).astype(int)
        self.books = [kmeans(residual[:8192, a:b], codes, 6) for a, b in zip(self.cuts, self.cuts[1:], strict=False)]

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """List, codes and length of what the codes leave out."""
        own = nearest(x, self.centroids)
        residual = x - self.centroids[own]
        codes = np.stack([nearest(residual[:, a:b], book) for a, b, book in zip(self.cuts, self.cuts[1:], self.books, strict=False)], axis=1)
        for part, (a, b, book) in enumerate(zip(self.cuts, self.cuts[1:], self.books, strict=False)):
            residual[:, a:b] -= book[codes[:, part]]
        return own, codes.astype(np.uint8), np.sqrt((residual**2).sum(axis=1))

    def tables(self, q: np.ndarray) -> list[np.ndarray]:
        """Inner products of a query's parts with every code."""
        return [book @ q[a:b] for a, b, book in zip(self.cuts, self.cuts[1:], self.books, strict=False)]


def probes_needed(x: np.ndarray, codec: Codec, k: int, target: float, queries: int = 200) -> int:
    """The fewest lists to probe so that the share `target` of true neighbours in x lies in them.

    Copies count once, so a large group of them doesn't speak for the other vectors."""
    x = np.unique(x, axis=0)
    q = np.unique(np.linspace(0, len(x) - 1, min(queries, len(x))).astype(int))
    score = x[q] @ x.T
    score[np.arange(len(q)), q] = -np.inf
    k = min(k, len(x) - 1)
    if k < 1:
        return 1
    top = np.argpartition(-score, k - 1, axis=1)[:, :k]
    rank = np.argsort(np.argsort(-(x[q] @ codec.centroids.T), axis=1), axis=1)
    return int(np.quantile(np.take_along_axis(rank, nearest(x, codec.centroids)[top], 1), target, method="higher")) + 1


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, dim)


def _highest(score: np.ndarray, n: int) -> np.ndarray:
    """Places of the n highest scores in rising order; among equals at the edge the first ones."""
    if len(score) <= n:
        return np.arange(len(score))
    edge = np.partition(score, len(score) - n)[len(score) - n]
    above = np.flatnonzero(score > edge)
    return np.sort(np.r_[above, np.flatnonzero(score == edge)[: n - len(above)]])


def usable(vector: str, dim: int | None = None) -> Column:
    v = F.col(vector)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(v.isNotNull() & (F.size(v) == dim if dim else F.size(v) > 0) & fine & F.exists(v, lambda x: x != 0), F.lit(False))


def search(vectors: DataFrame, is_query: Column, k: int = 20, id_col: str = "vec_id", vector_col: str = "embedding", lists: int | None = None, probes: int | None = None, target: float = TARGET, sample_rows: int = SAMPLE_ROWS, block_rows: int = BLOCK_ROWS, depth: int = DEPTH) -> DataFrame:
    """query_id, rank, vec_id, score of the k best candidates of every row for which is_query holds."""
    spark = vectors.sparkSession
    schema = "query_id long, rank int, vec_id long, score double"
    rows = vectors.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("v"), F.coalesce(is_query, F.lit(False)).alias("query"))
    most = rows.where(usable("v")).groupBy(F.size("v").alias("dim")).count().orderBy(F.desc("count"), "dim").limit(1).collect()
    if not most:
        return spark.createDataFrame([], schema)
    dim, count = most[0]["dim"], most[0]["count"]
    rows = rows.where(usable("v", dim))
    lists = lists or int(min(4096, max(8, round(count**0.5 / 6))))
    sample = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample_rows).select("v").toArrow()
    x = _matrix(sample.column("v"), dim)
    fitted = Codec(x, lists)
    probes = min(probes or probes_needed(x, fitted, k, target), len(fitted.centroids))
    codec = spark.sparkContext.broadcast(fitted)

    def assign(batches):
        for b in batches:
            x = _matrix(b.column("v"), dim)
            if not len(x):
                continue
            own, codes, lost = codec.value.encode(x)
            asks = b.column("query").to_numpy(zero_copy_only=False)
            near = np.argpartition(-(x[asks] @ codec.value.centroids.T), probes - 1, axis=1)[:, :probes].astype(np.int32)
            lists_asked = tv.ragged(pa.array(near.ravel()), np.where(asks, probes, 0))
            yield pa.RecordBatch.from_arrays(
                [b.column("vec_id"), b.column("v"), b.column("query"), pa.array(own.astype(np.int32)), pa.array([c.tobytes() for c in codes], pa.binary()), pa.array(lost), lists_asked],
                names=["vec_id", "v", "query", "list", "code", "lost", "near"],
            )

    index = runtime.materialise(rows.mapInArrow(assign, "vec_id long, v array<double>, query boolean, list int, code binary, lost double, near array<int>"), "index")
    queries = index.where("query").select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"), F.explode("near").alias("list"))
    sizes = index.groupBy("list").agg(F.ceil(F.count(F.lit(1)) / block_rows).cast("int").alias("blocks"))
    asked = queries.groupBy("list").agg(F.ceil(F.count(F.lit(1)) / block_rows).cast("int").alias("q_blocks"))
    plan = F.broadcast(runtime.materialise(sizes.join(asked, "list"), "plan"))  # at most one row a list
    left = index.join(plan, "list").select("list", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).alias("block"), F.explode(F.sequence(F.lit(0), F.col("q_blocks") - 1)).alias("q_block"), "vec_id", "v", "code", "lost")
    right = queries.join(plan, "list").select("list", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), F.pmod(F.xxhash64("query_id"), F.col("q_blocks")).alias("q_block"), "query_id", "q")
    left, right = (x.withColumn("block", F.col("block").cast("int")).withColumn("q_block", F.col("q_block").cast("int")) for x in (left, right))

    def meet(mine: pa.Table, theirs: pa.Table) -> pa.Table:
        out_q, out_v, out_s = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]
        if mine.num_rows and theirs.num_rows:
            ids = mine.column("vec_id").to_numpy()
            order = np.argsort(ids, kind="stable")
            ids, x = ids[order], _matrix(mine.column("v"), dim)[order]
            lost = mine.column("lost").to_numpy()[order]
            same = int(np.unique(ids, return_counts=True)[1].max())  # rows of the most repeated id: k ids lie in k * same rows
            codes = np.frombuffer(b"".join(mine.column("code").to_pylist()), np.uint8).reshape(len(ids), -1)[order].astype(np.int64)
            for name, q in zip(theirs.column("query_id").to_numpy(), _matrix(theirs.column("q"), dim), strict=True):
                rough = np.zeros(len(ids))
                for part, table in enumerate(codec.value.tables(q)):
                    rough += table[codes[:, part]]
                rough[ids == name] = -np.inf
                slack = lost * np.sqrt((q * q).sum() / dim)  # one standard deviation of the table's error
                edge = np.partition(rough - slack, max(0, len(ids) - k * same))[max(0, len(ids) - k * same)]
                best = np.union1d(_highest(rough, depth * same), np.flatnonzero(rough + slack >= edge))
                best = best[rough[best] > -np.inf]
                score = (x[best] * q).sum(axis=1)
                top = np.argsort(-score, kind="stable")
                if same > 1:  # a repeated id's best row stands for it
                    top = top[np.sort(np.unique(ids[best[top]], return_index=True)[1])]
                top = top[:k]
                out_q.append(np.full(len(top), name))
                out_v.append(ids[best[top]])
                out_s.append(score[top])
        return pa.table({"query_id": np.concatenate(out_q), "vec_id": np.concatenate(out_v), "score": np.concatenate(out_s)})

    keys = ["list", "block", "q_block"]
    found = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(meet, "query_id long, vec_id long, score double")
    # rows of one id, and rows that one query id repeats, meet here: the best score of a pair of ids counts
    once = F.row_number().over(Window.partitionBy("query_id", "vec_id").orderBy(F.desc("score")))
    found = found.repartition("query_id").withColumn("once", once).where("once = 1").drop("once")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
