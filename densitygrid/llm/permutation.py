"""Approximate nearest neighbours with a permutation index.

A vector is represented by the order in which it sees a few reference vectors (pivots), cut off after its ``nearest`` ones. Each
shard of the vectors keeps an inverted file: for every pivot the posting list of the vectors that have it among their nearest, with its place.
A query reads only the lists of its own nearest pivots and adds up, for each vector there, how far the places agree: the footrule
distance of the cut orders, where a pivot that is missing counts as the place after the last. Orders tell directions only, so the agreement is
weighted by the vector's length, as the inner product is. The best are reranked by the exact inner product, ties included, and
the shards' best are merged.

Pivots are a bounded sample (the vectors whose ids have the smallest hashes); every vector is posted.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .base import by_value, read

#: Of the pivots, the share that a vector is posted to.
POSTED = 3 / 16


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """``[vec_id, v]`` of the vectors that take part: not null, no null or non-finite component, not all zero."""
    v = F.col(vector_col).cast("array<double>")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return vectors.where(F.col(id_col).isNotNull() & F.coalesce(fine, F.lit(False))).select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v"))


def choose_pivots(vectors: DataFrame, n_pivots: int) -> np.ndarray:
    """Unit vectors: those of the sample, at most ``n_pivots``."""
    rows = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(n_pivots).collect()
    x = np.array([r["v"] for r in rows])
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def nearest_pivots(x: np.ndarray, pivots: np.ndarray, many: int) -> np.ndarray:
    """Numbers of the ``many`` pivots nearest to each vector, in order: (vectors, many)."""
    parts = [np.argsort(-(x[at : at + 4096] @ pivots.T), axis=1, kind="stable")[:, :many] for at in range(0, len(x), 4096)]
    return np.concatenate(parts) if parts else np.zeros((0, many), np.int64)


class Shard:
    """Vectors of one shard with their inverted file."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, pivots: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.x, self.pivots = ids[order], x[order], pivots
        self.norms = np.linalg.norm(self.x, axis=1)
        self.posted = max(1, int(np.ceil(len(pivots) * POSTED)))
        seen = nearest_pivots(self.x, pivots, self.posted)
        by_pivot = np.argsort(seen.ravel(), kind="stable")
        self.vectors, self.places = (by_pivot // self.posted).astype(np.int32), (by_pivot % self.posted).astype(np.int32)
        self.edges = np.searchsorted(seen.ravel()[by_pivot], np.arange(len(pivots) + 1))

    def agreement(self, seen: np.ndarray) -> np.ndarray:
        """For each vector, how far its order agrees with that of a query; only the lists of ``seen`` are read."""
        sums = np.zeros(len(self.ids), np.int32)
        for place, p in enumerate(seen.tolist()):
            a, b = self.edges[p], self.edges[p + 1]
            sums[self.vectors[a:b]] += self.posted - np.abs(self.places[a:b] - place)
        return sums

    def search(self, ids: np.ndarray, queries: np.ndarray, k: int, share: float, least: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """For each query: its number, ids and scores of the ``k`` best of the candidates."""
        n = len(self.ids)
        many = min(n, max(least, int(np.ceil(n * share)), k + 1))
        for own, query, seen in zip(ids, queries, nearest_pivots(queries, self.pivots, self.posted), strict=True):
            agreed = self.norms * self.agreement(seen)
            near = (agreed >= np.partition(agreed, n - many)[n - many]).nonzero()[0]
            near = near[self.ids[near] != own]
            scores = self.x[near] @ query
            if len(scores) > k:
                level = np.partition(scores, len(scores) - k)[len(scores) - k]
                near = near[scores >= level - 1e-9 * np.abs(scores).max()]
            # a matrix product may round equal rows differently by place; these sums do not, so equal vectors tie
            scores = (self.x[near] * query).sum(1)
            best = np.lexsort((self.ids[near], -scores))[:k]
            yield np.full(len(best), own), self.ids[near[best]], scores[best]


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20, n_pivots: int = 512, share: float = 0.15, least: int = 100, shard_rows: int = 16_384, query_rows: int = 1024, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """``[query_id, rank, vec_id, score]``: the ``k`` nearest found of each query, by inner product in double precision.

    ``share`` of a shard (and at least ``least`` vectors) is reranked. Vectors that are null, zero, of another length than most, or that hold a null or non-finite component take no part, neither do null
    ids; a query's own id is no candidate; ties go to the smaller id, repeated rows are candidates of their own; empty tables give no rows.
    """
    spark = vectors.sparkSession
    every = usable(vectors, id_col, vector_col)
    result = "query_id long, rank int, vec_id long, score double"
    sizes = every.groupBy(F.size("v").alias("dim")).count().orderBy(F.desc("count"), "dim").first()
    if sizes is None:
        return spark.createDataFrame([], result)
    dim, rows = sizes["dim"], sizes["count"]
    every = every.where(F.size("v") == dim)
    pivots = choose_pivots(every, n_pivots)
    shards = -(-rows // shard_rows)
    partitions = max(shards, int(spark.conf.get("spark.sql.shuffle.partitions")))

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Queries in blocks, so that what is copied to each shard is a few rows."""
        for b in batches:
            ids, x = _matrix(b, dim)
            for at in range(0, len(ids), query_rows):
                part = (ids[at : at + query_rows].tobytes(), x[at : at + query_rows].tobytes())
                yield pa.RecordBatch.from_arrays([pa.array([c], pa.binary()) for c in part], ["ids", "body"])

    blocks = usable(queries, id_col, vector_col).where(F.size("v") == dim).mapInArrow(packed, "ids binary, body binary")
    blocks = blocks.select(F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), F.lit(1).alias("kind"), F.lit(None).cast("long").alias("vec_id"), F.lit(None).cast("array<double>").alias("v"), "ids", "body")
    dealt = every.select(F.pmod(F.xxhash64("vec_id"), F.lit(shards)).cast("int").alias("shard"), F.lit(0).alias("kind"), "vec_id", "v", F.lit(None).cast("binary").alias("ids"), F.lit(None).cast("binary").alias("body")).unionByName(blocks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, number, held = None, None, []
        for b in batches:
            numbers, kinds = (b.column(i).to_numpy() for i in (0, 1))
            edges = np.concatenate(([0], (np.diff(numbers * 2 + kinds) != 0).nonzero()[0] + 1, [len(numbers)]))
            for a, z in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
                if z == a:
                    continue
                if numbers[a] != number:
                    shard, number, held = None, numbers[a], []
                part = b.slice(a, z - a)
                if kinds[a] == 0:
                    held.append(_matrix(part.select(["vec_id", "v"]), dim))
                    continue
                if shard is None and held:
                    shard = Shard(np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held]), pivots)
                    held = []
                for ids, body in zip(part.column(4).to_pylist(), part.column(5).to_pylist(), strict=True):
                    if shard is None:
                        continue
                    ids = np.frombuffer(ids, np.int64)
                    found = list(shard.search(ids, np.frombuffer(body, float).reshape(len(ids), dim), k, share, least))
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([f[i] for f in found])) for i in range(3)], ["query_id", "vec_id", "score"])

    local = dealt.repartition(partitions, "shard").sortWithinPartitions("shard", "kind").mapInArrow(run, "query_id long, vec_id long, score double")
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return local.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _matrix(b: pa.RecordBatch, dim: int) -> tuple[np.ndarray, np.ndarray]:
    return b.column(0).to_numpy(), b.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def op4_permutation(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = read(spark, sf_dir, "embeddings")
    return nearest(vectors, vectors.where(F.col("vec_id") % 20 == 0))


by_value(__name__)
