"""Exact top-k search: BM25 over an inverted index, with block-max WAND.

``build_index`` makes an inverted index of all terms of all documents, shard by shard. Postings are cut into blocks, and
each block has its largest term count and smallest document length, which bound any score in
it. ``search`` reads the buckets of the queries' terms, sums the global statistics (number of documents,
mean length, documents with each term), and runs block-max WAND in every shard with them, so that
local scores are global ones; merging the shards' best is then exact.

Terms are the words of the text with A-Z in lower case.
"""

from __future__ import annotations

import heapq
import math
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .base import by_value, materialise, read

BLOCK = 64
#: Stands for a null id inside the index.
NULL_ID = -(1 << 63)
INDEX = "shard long, bucket int, terms binary, sizes binary, postings binary, bounds binary"


def terms_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def bucket_of(term: bytes, buckets: int) -> int:
    return xxhash.xxh32_intdigest(term) % buckets


def build_index(docs: DataFrame, buckets: int = 2048, shard_words: int = 1_500_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of ``INDEX``: for each shard, one with its documents (bucket -1) and one for each bucket of its terms.

    A shard is a run of documents of one input partition of about ``shard_words`` words. Null texts are documents without
    terms; repeated rows are documents of their own; a document with a null id is found like any other, before all others on equal scores.
    """

    def shard_rows(number: int, ids: list, words: list[np.ndarray], vocabulary: dict[bytes, int]) -> pa.RecordBatch:
        lengths = np.array([len(w) for w in words], np.int64)
        names = list(vocabulary)
        bucket = np.array([bucket_of(t, buckets) for t in names], np.int64)
        # terms are renumbered so that those of a bucket are together
        order = np.argsort(bucket, kind="stable")
        renumber = np.empty(len(order), np.int64)
        renumber[order] = np.arange(len(order))
        flat = renumber[np.concatenate(words)] if len(names) else np.zeros(0, np.int64)
        key = np.sort(flat * len(ids) + np.repeat(np.arange(len(ids)), lengths))
        starts = np.concatenate(([0], (np.diff(key) != 0).nonzero()[0] + 1)) if len(key) else np.zeros(0, np.int64)
        counts = np.diff(np.append(starts, len(key)))
        term, doc = key[starts] // len(ids), key[starts] % len(ids)
        sizes = np.bincount(term, minlength=len(names))
        edges = np.concatenate(([0], np.cumsum(sizes)))
        rows = [(number, -1, None, np.array([NULL_ID if i is None else i for i in ids], np.int64).tobytes(), lengths.tobytes(), None)]
        cuts = np.searchsorted(bucket[order], np.arange(buckets + 1))
        for k in (np.diff(cuts) > 0).nonzero()[0].tolist():
            a, b = cuts[k], cuts[k + 1]
            p, q = edges[a], edges[b]
            first = np.concatenate([np.arange(edges[t], edges[t + 1], BLOCK) for t in range(a, b)])
            most = np.maximum.reduceat(counts[p:q], first - p)
            least = np.minimum.reduceat(lengths[doc[p:q]], first - p)
            rows.append((number, k, b"\n".join(names[i] for i in order[a:b]), sizes[a:b].astype(np.int32).tobytes(), np.stack([doc[p:q], counts[p:q]]).astype(np.int32).tobytes(), np.stack([most, least]).astype(np.int32).tobytes()))
        kinds = (pa.int64(), pa.int32(), *[pa.binary()] * 4)
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], ["shard", "bucket", "terms", "sizes", "postings", "bounds"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = TaskContext.get().partitionId() << 32
        ids, words, vocabulary, n = [], [], {}, 0
        for b in batches:
            for key, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                own = terms_of(text.as_py())
                found = list(map(vocabulary.get, own))
                if None in found:
                    for i, have in enumerate(found):
                        if have is None:
                            found[i] = vocabulary.setdefault(own[i], len(vocabulary))
                ids.append(key)
                words.append(np.array(found, np.int64))
                n += len(own)
                if n >= shard_words:
                    yield shard_rows(number, ids, words, vocabulary)
                    number, ids, words, vocabulary, n = number + 1, [], [], {}, 0
        if ids:
            yield shard_rows(number, ids, words, vocabulary)

    return docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")).mapInArrow(run, INDEX)


class Postings:
    """One term's list in a shard, with the bounds of its blocks and a place in it."""

    def __init__(self, docs: np.ndarray, counts: np.ndarray, most: np.ndarray, least: np.ndarray, weight: float, norm):
        self.docs, self.counts, self.weight, self.norm = docs.tolist(), counts.tolist(), weight, norm
        bounds = weight * most * 1.0 / (most + norm(least)) * (1 + 1e-12)
        self.bounds, self.bound = bounds.tolist(), float(bounds.max())
        self.at, self.doc = 0, self.docs[0]

    def seek(self, doc: int) -> None:
        """To the first posting at or after ``doc``."""
        if self.doc < doc:
            self.at = bisect_left(self.docs, doc, self.at)
            self.doc = self.docs[self.at] if self.at < len(self.docs) else 1 << 62

    def block_bound(self, doc: int) -> tuple[float, int]:
        """Bound of the block where ``doc`` would be, and its last document."""
        at = bisect_left(self.docs, doc, self.at)
        if at >= len(self.docs):
            return 0.0, 1 << 62
        block = at // BLOCK
        return self.bounds[block], self.docs[min(len(self.docs), (block + 1) * BLOCK) - 1]


def wand(lists: list[Postings], lengths: list[int], ids: list[int], k: int) -> list[tuple[float, int]]:
    """The ``k`` best (score, id) of a shard; equal scores go to the smaller id."""
    best: list[tuple[float, int]] = []  # a heap of (score, -id)
    order = list(lists)
    while True:
        order = [p for p in order if p.doc < 1 << 62]
        order.sort(key=lambda p: p.doc)
        level = best[0][0] if len(best) == k else -1.0
        total, pivot = 0.0, -1
        for i, p in enumerate(order):
            total += p.bound
            if total >= level:
                pivot = i
                break
        if pivot < 0:
            break
        doc = order[pivot].doc
        while pivot + 1 < len(order) and order[pivot + 1].doc == doc:
            pivot += 1
        blocks = [p.block_bound(doc) for p in order[: pivot + 1]]
        if sum(b for b, _ in blocks) < level:
            # nothing up to the end of the nearest block can reach the level
            to = min(min(end for _, end in blocks) + 1, order[pivot + 1].doc if pivot + 1 < len(order) else 1 << 62)
            for p in order[: pivot + 1]:
                p.seek(max(to, doc + 1))
            continue
        if order[0].doc < doc:
            for p in order[: pivot + 1]:
                p.seek(doc)
            continue
        norm = order[0].norm(lengths[doc])
        # terms add up in the order of the query, so a score does not depend on the shard
        score = math.fsum(p.weight * p.counts[p.at] / (p.counts[p.at] + norm) for p in order[: pivot + 1])
        entry = (score, -ids[doc])
        if len(best) < k:
            heapq.heappush(best, entry)
        elif entry > best[0]:
            heapq.heapreplace(best, entry)
        for p in order[: pivot + 1]:
            p.seek(doc + 1)
    return [(s, -i) for s, i in best]


def search(index: DataFrame, queries: list[tuple[int, str]], k: int = 10, buckets: int = 2048, k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """``[query_id, rank, doc_id, score]`` for a batch of queries; documents without a term of the query do not appear.

    ``index`` is a written table of :func:`build_index`. The batch is what the driver sends out: it and the
    statistics of its terms are small, whatever the corpus.
    """
    asked = {q: Counter(terms_of(text)) for q, text in queries}
    terms = sorted({t for c in asked.values() for t in c})
    wanted = sorted({bucket_of(t, buckets) for t in terms})
    known = set(terms)
    part = index.where(F.col("bucket").isin([-1, *wanted]))

    def statistics(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: Counter = Counter()
        for rows in batches:
            for r in rows.to_pylist():
                if r["bucket"] < 0:
                    found[b""] += len(r["sizes"]) // 8
                    found[b" "] += int(np.frombuffer(r["postings"], np.int64).sum())
                else:
                    sizes = np.frombuffer(r["sizes"], np.int32).tolist()
                    found.update({t: n for t, n in zip(r["terms"].split(b"\n"), sizes, strict=True) if t in known})
        if found:
            yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.binary()), pa.array(list(found.values()), pa.int64())], ["term", "n"])

    counts = {bytes(r["term"]): r["n"] for r in part.mapInArrow(statistics, "term binary, n long").groupBy("term").agg(F.sum("n").alias("n")).collect()}
    n_docs, n_words = counts.get(b"", 0), counts.get(b" ", 0)
    mean = max(n_words / max(1, n_docs), 1e-9)
    idf = {t: math.log(1 + (n_docs - counts.get(t, 0) + 0.5) / (counts.get(t, 0) + 0.5)) for t in terms}

    def norm(length):
        return k1 * (1 - b + b * length / mean)

    def in_shard(rows: list[dict]) -> Iterator[tuple[int, int, float]]:
        own = {}
        lengths, ids = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for r in rows:
            if r["bucket"] < 0:
                ids, lengths = np.frombuffer(r["sizes"], np.int64), np.frombuffer(r["postings"], np.int64)
                continue
            sizes = np.frombuffer(r["sizes"], np.int32).astype(np.int64)
            docs, tf = np.frombuffer(r["postings"], np.int32).reshape(2, -1)
            most, least = np.frombuffer(r["bounds"], np.int32).reshape(2, -1)
            edges, blocks = (np.concatenate(([0], np.cumsum(x))) for x in (sizes, -(-sizes // BLOCK)))
            for i, t in enumerate(r["terms"].split(b"\n")):
                if t in known:
                    own[t] = (docs[edges[i] : edges[i + 1]], tf[edges[i] : edges[i + 1]], most[blocks[i] : blocks[i + 1]], least[blocks[i] : blocks[i + 1]])
        lengths_list, ids_list = lengths.tolist(), ids.tolist()
        for q, bag in asked.items():
            lists = [Postings(*own[t], n * idf[t] * (k1 + 1), norm) for t, n in sorted(bag.items()) if t in own]
            for score, i in wand(lists, lengths_list, ids_list, k):
                yield q, i, score

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def shards() -> Iterator[list[dict]]:
            held: list[dict] = []
            for rows in batches:
                for r in rows.to_pylist():
                    if held and held[0]["shard"] != r["shard"]:
                        yield held
                        held = []
                    held.append(r)
            if held:
                yield held

        for rows in shards():
            if found := list(in_shard(rows)):
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found, strict=True), (pa.int64(), pa.int64(), pa.float64()), strict=True)], ["query_id", "doc_id", "score"])

    partitions = int(index.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    local = part.repartition(partitions, "shard").sortWithinPartitions("shard").mapInArrow(run, "query_id long, doc_id long, score double")
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "doc_id"))
    return local.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", F.nullif("doc_id", F.lit(NULL_ID)).alias("doc_id"), "score")


def search_blocks(index: DataFrame, queries: DataFrame, id_col: str, text_col: str, block: int = 5000, **options) -> DataFrame:
    """:func:`search` for a table of queries, in blocks of so many: the driver holds one block, and each block reads its own terms only.

    A full block's result is written before the next one is read.
    Null texts and ids ask nothing; rows that repeat an id are one query, of which the first text by order counts. An empty table gives no rows.
    """
    asked = queries.select(F.col(id_col).cast("long").alias("q"), F.col(text_col).cast("string").alias("t")).dropna().groupBy("q").agg(F.min("t").alias("t"))
    found, held = [], []
    for r in asked.toLocalIterator():
        held.append((r["q"], r["t"]))
        if len(held) == block:
            found.append(materialise(search(index, held, **options), "found"))
            held = []
    if held or not found:
        found.append(search(index, held, **options))
    return reduce(DataFrame.unionByName, found)


def op7_bm25(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The passages of ``benchmark`` whose id is divisible by 20, against all documents."""
    index = materialise(build_index(read(spark, sf_dir, "documents")), "inverted-index")
    asked = read(spark, sf_dir, "benchmark").where(F.col("item_id") % 20 == 0)
    return search_blocks(index, asked, "item_id", "text").withColumn("score", F.round("score", 6))


OP7_SQL = r"""
WITH word AS (
  SELECT doc_id, unnest(list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '')) AS term FROM documents),
asked AS (
  SELECT item_id AS query_id, term, count(*) AS n FROM (
    SELECT item_id, unnest(list_filter(string_split_regex(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '')) AS term
    FROM benchmark WHERE item_id % 20 = 0) GROUP BY ALL),
size AS (SELECT doc_id, count(*) AS len FROM word GROUP BY doc_id),
whole AS (SELECT (SELECT count(*) FROM documents) AS n_docs, (SELECT count(*) FROM word) / (SELECT count(*) FROM documents) AS mean),
posting AS (SELECT doc_id, term, count(*) AS tf FROM word WHERE term IN (SELECT term FROM asked) GROUP BY ALL),
weight AS (SELECT term, ln(1 + (any_value(n_docs) - count(*) + 0.5) / (count(*) + 0.5)) AS idf FROM posting, whole GROUP BY term),
scored AS (
  SELECT query_id, doc_id, sum(n * idf * 2.2 * tf / (tf + 1.2 * (0.25 + 0.75 * len / mean))) AS score
  FROM asked JOIN posting USING (term) JOIN weight USING (term) JOIN size USING (doc_id), whole GROUP BY ALL),
ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY round(score, 9) DESC, doc_id) AS rank FROM scored)
SELECT query_id, CAST(rank AS INTEGER) AS rank, doc_id, round(score, 6) AS score FROM ranked WHERE rank <= 10
"""

by_value(__name__)
