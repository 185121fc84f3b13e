"""SimHash near-duplicates with pivot distance tables.

1. Every text gets a 64-bit fingerprint: the majority of the hash bits of its word shingles.
2. Equal fingerprints are merged first, so a group of exact copies is one vertex.
3. Fingerprints meet in classes. Two that differ in at most ``bits`` bits agree on at
   least ``agree`` of ``bits + agree`` blocks of bits, so a class for each choice of so many blocks loses no link. More
   agreeing blocks make more and smaller classes; how many is chosen by the number of fingerprints.
4. Within a class, a table of Hamming distances to reference fingerprints (pivots) is
   computed once; by the triangle inequality a pair whose tables differ by more than ``bits`` in
   any column cannot link and is discarded. Survivors are verified on the fingerprints.
5. A class reports its own components as stars, never its pairs; a class above
   ``class_limit`` members is dealt out as pairs of sub-classes, so no task holds more than
   twice that many and still every pair meets.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import by_value, materialise, read
from .components import components

SEED = 42


def fingerprint(text: str | None, shingle_words: int = 4) -> int:
    """Unsigned 64-bit fingerprint; zero without words. A-Z are lower-cased, nothing else."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= shingle_words:
        return xxhash.xxh64_intdigest(joined, SEED)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: len(words) - shingle_words + 1].tolist()
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(joined[a:b], SEED) for a, b in zip(starts, ends[shingle_words - 1 :].tolist(), strict=True)], dtype="<u8")
    return majority(hashes)


def majority(hashes: np.ndarray) -> int:
    """Each bit is 1 if more than half of the 64-bit hashes have it."""
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), 65536):  # a very long text is counted in parts
        part = hashes[at : at + 65536]
        ones += np.unpackbits(part.view(np.uint8), bitorder="little").reshape(-1, 64).sum(0, dtype=np.uint32)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle_words: int = 4, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` -> ``[id, fp long]``, one row per input row; a null text counts as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = np.fromiter((fingerprint(t.as_py(), shingle_words) for t in b.column(1)), dtype=np.uint64, count=b.num_rows)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], ["id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "id long, fp long")


def agreeing_blocks(fingerprints: int) -> int:
    """So many that a class has some tens of fingerprints on average (about 10.5, 9, 8 bits a block at 4 differing bits)."""
    return 2 if fingerprints < 1 << 26 else 3 if fingerprints < 1 << 33 else 4


def block_keys(fp: str, bits: int, agree: int = 2) -> list:
    """One class key for each choice of ``agree`` of the ``bits + agree`` blocks; links are found by any choice."""
    n = bits + agree
    edges = [64 * i // n for i in range(n + 1)]
    part = [F.shiftrightunsigned(fp, edges[i]).bitwiseAND(F.lit((1 << (edges[i + 1] - edges[i])) - 1)) for i in range(n)]
    wide = 64 // n + 1
    return [reduce(Column.bitwiseOR, [F.shiftleft(part[b], wide * i) for i, b in enumerate(chosen)], F.lit(k << (agree * wide))) for k, chosen in enumerate(combinations(range(n), agree))]


def pivots(count: int) -> np.ndarray:
    """Fixed reference fingerprints; any will do for correctness, spread ones discard most."""
    return np.random.default_rng(SEED).integers(0, 1 << 64, count, dtype=np.uint64)


def distance_table(fps: np.ndarray, refs: np.ndarray) -> np.ndarray:
    return np.bitwise_count(fps[..., None] ^ refs).astype(np.int8)


def class_links(members: np.ndarray, refs: np.ndarray, bits: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Stars of the components of one class: each reached fingerprint with the one it started from."""
    table, free, out = distance_table(members, refs), np.arange(len(members)), []
    while len(free) > 1:
        start, free = free[0], free[1:]
        queue = [start]
        while queue and len(free):
            x = queue.pop()
            near = free
            for k in range(len(refs)):
                near = near[np.abs(table[near, k] - table[x, k]) <= bits]
            near = near[np.bitwise_count(members[near] ^ members[x]) <= bits]
            if len(near):
                queue.extend(near.tolist())
                free = np.setdiff1d(free, near, assume_unique=True)
                out.append((members[near], np.full(len(near), members[start])))
    return out


def small_class_links(rows: np.ndarray, refs: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Links of many classes of one small size at once; ``rows`` is (classes, size)."""
    a, b = np.triu_indices(rows.shape[1], 1)
    table = distance_table(rows, refs)
    kept = (np.abs(table[:, a] - table[:, b]).max(-1) <= bits).nonzero()
    x, y = rows[kept[0], a[kept[1]]], rows[kept[0], b[kept[1]]]
    sure = np.bitwise_count(x ^ y) <= bits
    return x[sure], y[sure]


def links(fps: DataFrame, bits: int = 4, agree: int = 2, n_pivots: int = 12, class_limit: int = 4096, small: int = 8) -> DataFrame:
    """Distinct ``fps[fp]`` -> ``[v, u]``: links that connect exactly what all pairs within ``bits`` bits connect."""
    refs = pivots(n_pivots)
    keyed = fps.select("fp", F.explode(F.array(*block_keys("fp", bits, agree))).alias("key"))
    large = materialise(keyed.groupBy("key").count().where(F.col("count") > class_limit).select("key", F.ceil(F.col("count") / class_limit).cast("int").alias("parts")), "large-classes")
    mine, other = F.pmod(F.xxhash64("fp"), F.col("parts")).cast("int"), F.col("other")
    dealt = keyed.join(large, "key", "left").select("fp", "key", mine.alias("mine"), F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1)).alias("other"))
    dealt = dealt.select("fp", "key", F.coalesce(F.least("mine", other), F.lit(0)).alias("p"), F.coalesce(F.greatest("mine", other), F.lit(0)).alias("q"))
    classes = dealt.groupBy("key", "p", "q").agg(F.collect_list("fp").alias("members")).where(F.size("members") > 1).select("members")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column(0)
            values, edges = lists.flatten().to_numpy(zero_copy_only=False).view(np.uint64), np.asarray(lists.offsets)
            edges = edges - edges[0]
            sizes, found = np.diff(edges), []
            for n in range(2, small + 1):
                at = edges[:-1][sizes == n]
                if len(at):
                    found.append(small_class_links(values[at[:, None] + np.arange(n)], refs, bits))
            for k in (sizes > small).nonzero()[0]:
                found += class_links(values[edges[k] : edges[k + 1]], refs, bits)
            if found:
                v, u = (np.concatenate([f[i] for f in found]).view(np.int64) for i in (0, 1))
                yield pa.RecordBatch.from_arrays([pa.array(v), pa.array(u)], ["v", "u"])

    return classes.mapInArrow(run, "v long, u long")


def near_duplicates(docs: DataFrame, shingle_words: int = 4, bits: int = 4, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """``[doc_id, fingerprint, component_id]`` for every row of ``docs``.

    ``component_id`` is the smallest id reachable over links of at most ``bits`` differing
    bits. Null and empty texts have fingerprint zero and link like any other; repeated rows
    give repeated rows; a null id is kept, and is never chosen as component while another is there.
    Other columns are not looked at. An empty table gives no rows.
    """
    known = materialise(fingerprints(docs, shingle_words, id_col, text_col), "fingerprints")
    distinct = materialise(known.groupBy("fp").agg(F.min("id").alias("least")), "distinct-fingerprints")
    agree = options.pop("agree", None) or agreeing_blocks(distinct.count())
    stars = components(links(distinct.select("fp"), bits, agree, **options))
    rooted = distinct.join(stars.select(F.col("v").alias("fp"), F.col("u").alias("root")), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    member = rooted.join(least, "root").select("fp", "component_id")
    return known.join(member, "fp").select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read(spark, sf_dir, "documents"))


by_value(__name__)
