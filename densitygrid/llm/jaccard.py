"""Near-duplicates by the Jaccard similarity of word shingles: SimHash with pivot distance tables, completed by an exact join.

1. Texts that are equal up to white space and the case of A-Z are one vertex, with a SimHash fingerprint of its set of shingles.
2. The SimHash operator links the vertices whose fingerprints differ in few bits; its links are verified on the sets. At a
   similarity of 0.8 fingerprints differ in about 10 bits, which no classes of blocks can find, so the rest comes from a join.
3. The shingles of a text are put in one global order. Two sets with a similarity of ``share`` have a common
   shingle among the first n - ceil(share * n) + 1 of each, so only these are posted. Any order finds
   all pairs; shingles that a sample of the documents repeats often come last, which keeps buckets small.
4. Pairs that meet in the buckets of shingles are discarded by the tables of distances to pivots, then by their fingerprints, then by
   short and full bitmaps of parities, which bound the symmetric difference of two sets from below; the others are verified on the whole sets.
5. Only components are wanted, so while buckets are large each member is first compared with one
   centre of its bucket; at the end, all pairs of a bucket that are not yet in one component are compared.
"""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import by_value, materialise
from .components import components, keep_least, row_mark
from .simhash import agreeing_blocks, distance_table, links, majority, pivots

SEED = 42
#: One row in so many finds the frequent shingles; how often it must repeat one, and how many are kept at most.
SAMPLE, OFTEN, MOST_FREQUENT = 8, 4, 500_000
#: Sets with a similarity of 0.8 differ in 10 of 64 fingerprint bits on average, with a deviation of 3: beyond 26 (5 deviations) a pair is
#: discarded. Fingerprints of sets with fewer than ``FEW`` shingles vary more and discard nothing.
BITS, FEW = 26, 24
#: Columns of short parities, 64 classes each.
ODD = [f"odd{i}" for i in range(8)]


def normal(text: str | None) -> list[bytes]:
    """Words of a text; A-Z are lower-cased, nothing else."""
    return (text or "").encode().lower().split()


def vertex(words: list[bytes]) -> int:
    return xxhash.xxh64_intdigest(b" ".join(words), SEED)


def shingles(words: list[bytes], k: int) -> np.ndarray:
    """Sorted distinct hashes of the runs of ``k`` words; a shorter text is one shingle, an empty one has none."""
    if not words:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: max(1, len(words) - k + 1)].tolist()
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts, ends[min(k, len(words)) - 1 :].tolist(), strict=True)), np.uint64, len(starts)))


def prefix(of: np.ndarray, frequent: np.ndarray, rank: np.ndarray, share: tuple[int, int]) -> np.ndarray:
    """The shingles that are posted: the first ones in the global order. ``frequent`` is sorted, ``rank`` is its order from 1."""
    n, (num, den) = len(of), share
    many = n + (-num * n) // den + 1
    if not len(frequent):
        return of[:many]
    at = np.minimum(np.searchsorted(frequent, of), len(frequent) - 1)
    return of[np.argsort(np.where(frequent[at] == of, rank[at], 0), kind="stable")[:many]]


def similar(a: np.ndarray, b: np.ndarray, share: tuple[int, int]) -> bool:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return bool(both) and share[1] * both >= share[0] * (len(a) + len(b) - both)


def parities(of: np.ndarray) -> bytes:
    """Parity of the number of shingles in each class of the low hash bits; about two classes for a shingle, 64 to 65,536."""
    classes = 1 << min(16, max(6, int(2 * len(of) - 1).bit_length()))
    return np.packbits(np.bincount((of & np.uint64(classes - 1)).astype(np.int64), minlength=classes).astype(np.uint8) & 1, bitorder="little").tobytes()


def short_parities(of: np.ndarray) -> np.ndarray:
    """The same for 512 classes at any size, as 64-bit words: enough to tell most sets of up to some hundred shingles apart in their buckets."""
    classes = 64 * len(ODD)
    odd = np.bincount((of & np.uint64(classes - 1)).astype(np.int64), minlength=classes).astype(np.uint8) & 1
    return np.packbits(odd, bitorder="little").view(np.int64)


def fold(bits: bytes, size: int) -> int:
    """A bitmap as a number of ``size`` bytes: classes that agree in the bits left are added up."""
    number = int.from_bytes(bits, "little")
    for half in (len(bits) >> i for i in range(1, (len(bits) // size).bit_length())):
        number = (number & ((1 << (8 * half)) - 1)) ^ (number >> (8 * half))
    return number


def possible(a: bytes, b: bytes, n: int, share: tuple[int, int]) -> bool:
    """Whether sets with these parities and ``n`` shingles together can be similar: each odd class holds a shingle of one only."""
    size = min(len(a), len(b))
    return (share[1] + share[0]) * (fold(a, size) ^ fold(b, size)).bit_count() <= (share[1] - share[0]) * n


def texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("id"), row_mark(docs).alias("row"), F.col(text_col).cast("string").alias("text"))


def sketches(rows: DataFrame, order: Broadcast, k: int, share: tuple[int, int]) -> DataFrame:
    """``[id, row, v, n, fp, odd.., bits, keys]`` for each row: its vertex, the size, fingerprint, short and full parities of its set, and the shingles it posts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            vs, ns, fps, short, bits, keys = [], [], [], [], [], []
            for t in b.column(2):
                words = normal(t.as_py())
                own = shingles(words, k)
                vs.append(vertex(words))
                ns.append(len(own))
                fps.append(majority(own) if len(own) else 0)
                short.append(short_parities(own))
                bits.append(parities(own))
                keys.append(prefix(own, *order.value, share) if len(own) else own)
            edges = np.cumsum([0, *map(len, keys)])
            lists = pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.array(np.concatenate([np.zeros(0, np.uint64), *keys]).view(np.int64)))
            vs, fps = (pa.array(np.array(x, np.uint64).view(np.int64)) for x in (vs, fps))
            odd = [pa.array(x, pa.int64()) for x in np.array(short, np.int64).reshape(-1, len(ODD)).T]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), vs, pa.array(ns, pa.int64()), fps, *odd, pa.array(bits, pa.binary()), lists], ["id", "row", "v", "n", "fp", *ODD, "bits", "keys"])

    return rows.mapInArrow(run, f"id long, row long, v long, n long, fp long, {', '.join(f'{c} long' for c in ODD)}, bits binary, keys array<long>")


def frequent_shingles(rows: DataFrame, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that the sample repeats often, sorted, with their rank by frequency from 1. Only speed depends on them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for t in b.column(0):
                yield pa.RecordBatch.from_arrays([pa.array(shingles(normal(t.as_py()), k).view(np.int64))], ["key"])

    sample = rows.where(F.pmod("row", F.lit(SAMPLE)) == 0).select("text")
    got = sample.mapInArrow(run, "key long").groupBy("key").count().where(F.col("count") >= OFTEN).orderBy(F.desc("count"), "key").limit(MOST_FREQUENT).toArrow()
    keys, counts = (got.column(i).to_numpy() for i in (0, 1))
    keys = keys.view(np.uint64)
    order, rank = np.lexsort((keys, counts)), np.empty(len(keys), np.int32)
    rank[order] = np.arange(1, len(keys) + 1)
    by_key = np.argsort(keys)
    return keys[by_key], rank[by_key]


def postings(one: DataFrame) -> DataFrame:
    """``[key, v]``: the posted shingles that at least two vertices post."""

    def shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Of rows sorted by key, those whose key another vertex has; one row is held back."""
        held, met = [np.zeros(0, np.int64), np.zeros(0, np.int64)], False
        for b in batches:
            if not b.num_rows:
                continue
            key, v = (np.concatenate((h, b.column(i).to_numpy())) for i, h in enumerate(held))
            same = key[1:] == key[:-1]
            before, after = np.concatenate(([met], same)), np.concatenate((same, [False]))
            out = (before | after)[:-1]
            yield pa.RecordBatch.from_arrays([pa.array(x[:-1][out]) for x in (key, v)], ["key", "v"])
            held, met = [key[-1:], v[-1:]], bool(before[-1])
        if met:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in held], ["key", "v"])

    return one.select(F.explode("keys").alias("key"), "v").repartition("key").sortWithinPartitions("key").mapInArrow(shared, "key long, v long")


def sifted(pairs: DataFrame, one: DataFrame, share: tuple[int, int]) -> DataFrame:
    """The ``pairs[v, u]`` that the parities allow."""
    own = one.select("v", F.struct("n", "bits").alias("a"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            a, z, n = (b.column(i).to_pylist() for i in (2, 3, 4))
            yield b.select(["v", "u"]).filter(pa.array([possible(x, y, m, share) for x, y, m in zip(a, z, n, strict=True)], pa.bool_()))

    both = pairs.join(own, "v").join(own.select(F.col("v").alias("u"), F.col("a").alias("z")), "u")
    return both.select("v", "u", "a.bits", F.col("z.bits").alias("other"), (F.col("a.n") + F.col("z.n")).cast("long").alias("n")).mapInArrow(run, "v long, u long")


def verified(pairs: DataFrame, rows: DataFrame, one: DataFrame, k: int, share: tuple[int, int]) -> DataFrame:
    """The ``pairs[v, u]`` whose sets are similar. One row of each vertex is read."""
    wanted = pairs.select(F.explode(F.array("v", "u")).alias("v"))
    marks = one.select("v", "row").join(wanted, "v", "left_semi").select("row")

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            words = [normal(t.as_py()) for t in b.column(0)]
            v = np.fromiter(map(vertex, words), np.uint64, len(words))
            yield pa.RecordBatch.from_arrays([pa.array(v.view(np.int64)), pa.array([shingles(w, k).tobytes() for w in words], pa.binary())], ["v", "body"])

    # repeated rows have one mark
    bodies = rows.join(marks, "row", "left_semi").select("text").mapInArrow(sets, "v long, body binary")
    bodies = materialise(bodies.dropDuplicates(["v"]), "shingle-sets")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sure = [similar(*(np.frombuffer(x.as_py(), np.uint64) for x in two), share) for two in zip(b.column(2), b.column(3), strict=True)]
            yield b.select(["v", "u"]).filter(pa.array(sure, pa.bool_()))

    a, z = bodies.withColumnRenamed("body", "a"), bodies.select(F.col("v").alias("u"), F.col("body").alias("z"))
    return pairs.join(a, "v").join(z, "u").select("v", "u", "a", "z").mapInArrow(run, "v long, u long")


def class_pairs(v: np.ndarray, n: np.ndarray, f: np.ndarray, odd: np.ndarray, root: np.ndarray, edges: np.ndarray, share: tuple[int, int], small: int = 16) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of the classes between ``edges`` that are in different components and that sizes, pivot distance tables, fingerprints and short parities ``odd`` allow."""
    table, sizes, out = distance_table(f, pivots(8)), np.diff(edges), []

    def take(a: np.ndarray, b: np.ndarray, tables: tuple[np.ndarray, np.ndarray]) -> None:
        ok = (root[a] != root[b]) & (share[1] * np.minimum(n[a], n[b]) >= share[0] * np.maximum(n[a], n[b]))
        few = np.minimum(n[a], n[b]) < FEW
        ok &= few | (np.abs(tables[0] - tables[1]).max(1) <= BITS)  # the triangle inequality
        ok &= few | (np.bitwise_count(f[a] ^ f[b]) <= BITS)
        ok &= (share[1] + share[0]) * np.bitwise_count(odd[a] ^ odd[b]).sum(1, dtype=np.int64) <= (share[1] - share[0]) * (n[a] + n[b])
        if ok.any():
            out.append((np.maximum(v[a[ok]], v[b[ok]]), np.minimum(v[a[ok]], v[b[ok]])))

    for m in range(2, small + 1):
        i, j = np.triu_indices(m, 1)
        at = edges[:-1][sizes == m]
        for part in np.array_split(at, len(at) * len(i) // 100_000 + 1):
            a, b = (part[:, None] + i).ravel(), (part[:, None] + j).ravel()
            take(a, b, (table[a], table[b]))
    for x, y in zip(edges[:-1][sizes > small].tolist(), edges[1:][sizes > small].tolist(), strict=True):
        # members are pivots too: those near one are told from the others
        own = np.hstack((table[x:y], distance_table(f[x:y], f[x : y : max(1, (y - x) // 4)])))
        for i in range(y - x - 1):
            take(np.full(y - x - 1 - i, x + i), np.arange(x + i + 1, y), (own[i], own[i + 1 :]))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    both = np.unique(np.stack([np.concatenate([o[i] for o in out]) for i in (0, 1)], 1), axis=0)
    return both[:, 0], both[:, 1]


def apart(labelled: DataFrame, sizes: DataFrame, share: tuple[int, int], class_limit: int = 2048) -> DataFrame:
    """``[v, u]``: the pairs of a bucket that are in different components and that nothing cheap tells apart.

    A bucket above ``class_limit`` members is dealt out as pairs of parts, so no task holds more than twice that many.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column(0)
            v, n, f, root, *odd = (lists.flatten().field(i).to_numpy() for i in range(4 + len(ODD)))
            edges = np.asarray(lists.offsets)
            x, y = class_pairs(v, n, f.view(np.uint64), np.stack(odd, 1).view(np.uint64), root, edges - edges[0], share)
            yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y)], ["v", "u"])

    open_ = sizes.where("s < b * b").select("key", F.ceil(F.col("b") / class_limit).cast("int").alias("parts"))
    mine, other = F.pmod(F.xxhash64("v"), F.col("parts")).cast("int"), F.col("other")
    dealt = labelled.join(open_, "key").withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    members = F.collect_list(F.struct("v", "n", "fp", "root", *ODD)).alias("members")
    return dealt.groupBy("key", F.least("mine", other).alias("p"), F.greatest("mine", other).alias("q")).agg(members).select("members").mapInArrow(run, "v long, u long").distinct()


def by_fingerprint(one: DataFrame) -> DataFrame:
    """``[v, u]``: pairs of vertices that the SimHash operator links, by pivot distance tables at its own few bits."""
    distinct = materialise(one.where("n > 0").groupBy("fp").agg(F.min("v").alias("u")), "distinct-fingerprints")
    near = links(distinct.select("fp"), agree=agreeing_blocks(distinct.count()))
    x, y = distinct.select(F.col("fp").alias("v"), F.col("u").alias("x")), distinct.select(F.col("fp").alias("u"), F.col("u").alias("y"))
    between = near.join(x, "v").join(y, "u").select(F.col("x").alias("v"), F.col("y").alias("u"))
    return ordered(one.where("n > 0").join(distinct, "fp").where("v <> u").select("v", "u").unionByName(between))


@contextmanager
def short_batches(spark: SparkSession, rows: int = 250) -> Iterator[None]:
    """Rows carry whole sets here, so fewer of them are handed to Python at once."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, rows)
    try:
        yield
    finally:
        spark.conf.set(name, before)


def ordered(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.greatest("v", "u").alias("v"), F.least("v", "u").alias("u")).distinct()


def near_duplicates(docs: DataFrame, k: int = 5, share: tuple[int, int] = (4, 5), id_col: str = "doc_id", text_col: str = "text", most_rounds: int = 3, ease: int = 8) -> tuple[DataFrame, DataFrame]:
    """``known[id, row, v]`` for every row of ``docs``, and ``stars[v, u]``, the components of all pairs with a similarity of ``share`` or more.

    Empty and null texts are one vertex. Buckets with more than ``ease`` pairs apart for each posting are first eased by centres.
    """
    spark = docs.sparkSession
    rows = texts(docs, id_col, text_col)
    order = spark.sparkContext.broadcast(frequent_shingles(rows, k))
    known = materialise(sketches(rows, order, k, share).withColumn("at", F.monotonically_increasing_id()), "sketches")
    first = known.groupBy("v").agg(F.min("at").alias("at")).select("at")
    one = materialise(known.join(first, "at", "left_semi").select("v", "row", "n", "fp", *ODD, "bits", "keys"), "vertices")
    entries = materialise(postings(one), "postings")
    known, n_rows = known.select("id", "row", "v"), entries.count()

    def similar_of(pairs: DataFrame, tested: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
        # written first: of a known size, so that few pairs are sent to the vertices, not the vertices dealt out to them
        pairs = materialise(pairs, "met-pairs")
        pairs = materialise(sifted(pairs if tested is None else pairs.join(tested, ["v", "u"], "left_anti"), one, share), "pairs")
        return pairs, materialise(verified(pairs, rows, one, k, share), "similar-pairs")

    tested, found = similar_of(by_fingerprint(one))
    stars, before = components(found), float("inf")
    odd = reduce(Column.__add__, [F.bit_count(F.col(c).bitwiseXOR(F.col(f"{c}_u"))) for c in ODD])
    fits = (share[1] * F.least("n", "m") >= share[0] * F.greatest("n", "m")) & ((share[1] + share[0]) * odd <= (share[1] - share[0]) * (F.col("n") + F.col("m")))
    for r in range(most_rounds + 1):
        rooted = one.select("v", "n", "fp", *ODD).join(stars.withColumnRenamed("u", "root"), "v", "left").withColumn("root", F.coalesce("root", "v"))
        labelled = entries.join(rooted, "v")
        sizes = materialise(labelled.groupBy("key", "root").count().groupBy("key").agg(F.sum("count").cast("double").alias("b"), F.sum(F.col("count").cast("double") * F.col("count")).alias("s")).where("s < b * b"), "open-buckets")
        left = sizes.agg(F.coalesce(F.sum((F.col("b") * F.col("b") - F.col("s")) / 2), F.lit(0.0))).first()[0]
        # centres help only while they join components
        last, before = r == most_rounds or left <= ease * n_rows or left > 0.7 * before, left
        if last:
            pairs = apart(labelled, sizes, share)
        else:
            labelled = labelled.join(sizes.select("key"), "key", "left_semi")
            centre = labelled.groupBy("key").agg(F.min(F.struct(F.xxhash64("v", F.lit(r)), F.col("v").alias("u"), F.col("n").alias("m"), *[F.col(c).alias(f"{c}_u") for c in ODD], F.col("root").alias("other"))).alias("c")).select("key", "c.u", "c.m", *[f"c.{c}_u" for c in ODD], "c.other")
            pairs = ordered(labelled.join(centre, "key").where("root <> other").where(fits).select("v", "u"))
        new, found = similar_of(pairs, tested)
        tested = tested.unionByName(new)
        stars = components(stars.unionByName(found))
        if last:
            return known, stars


def keep_one(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one row of each component: the one with the smallest id (a null id only where there is no other)."""
    with short_batches(docs.sparkSession):
        known, stars = near_duplicates(docs, **options)
    return keep_least(docs, known, stars, options.get("id_col", "doc_id"))


by_value(__name__)
