"""Substring dedup with a log-structured index of window hashes.

Every window of ``window`` words has an 80-bit hash: 64 bits to sort by, and 16 from an
independent second hash that verify a match. The hash space is dealt into buckets. Within a bucket, history is a set of
sorted immutable runs (hash, smallest document id). A batch of new windows is sorted, merge-joined with each run, verified,
answered, and becomes a run of its own; runs of like size are then compacted into one.

Only hashes travel to the buckets, packed by chunk of documents. A chunk states each of its distinct windows once, with the
oldest of its own documents that has it, so a passage of a third of all documents costs its bucket one entry a
chunk. One bit for each entry travels back (did an older document elsewhere have it?); the chunk's texts, compressed, meet their
bits, and words under a window that an older document has, here or elsewhere, go.
Documents are read twice, and both reads must give the same rows in the same order: pass a
table of files (or a checkpoint), as the chunks' check sums are compared and a difference is an error.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import by_value, materialise, read

NULL_ID = np.iinfo(np.int64).max
CHUNK_WORDS = 400_000
PARCEL = "kind int, dest int, chunk long, head binary, body binary"


# Odd multipliers that mix 64-bit hashes.
MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xFF51AFD7ED558CCD, 0xD6E8FEB86659FD93)


def _mixed(x: np.ndarray, by: int) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(by)
    return x ^ (x >> np.uint64(29))


class WordHasher:
    """64-bit hashes of a text's words; words repeat, so theirs are kept (up to a bound)."""

    def __init__(self, most: int = 500_000):
        self.known, self.most = {}, most

    def __call__(self, raw: bytes) -> np.ndarray:
        words = raw.split()
        if len(self.known) > self.most:
            self.known.clear()
        found = list(map(self.known.get, words))
        if None in found:
            for i, have in enumerate(found):
                if have is None:
                    found[i] = self.known[words[i]] = xxhash.xxh64_intdigest(words[i])
        return np.array(found, dtype=np.uint64)


def window_hashes(words: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """The two hashes (64 and 16 bits) of each run of ``window`` word hashes."""
    n = len(words) - window + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint16)
    first, second = np.zeros(n, np.uint64), np.zeros(n, np.uint64)
    other = _mixed(words, MIX[1])
    for k in range(window):
        first = first * np.uint64(MIX[0]) + words[k : k + n]
        second = second * np.uint64(MIX[3]) + other[k : k + n]
    return _mixed(first, MIX[2]), (_mixed(second, MIX[2]) >> np.uint64(48)).astype(np.uint16)


@dataclass
class Chunk:
    """Some documents of one partition: ids, texts, and where their windows are."""

    number: int
    ids: np.ndarray
    raws: list[bytes]
    words: list[np.ndarray]

    def windows(self, window: int, buckets: int) -> Windows:
        sizes = np.array([len(w) for w in self.words])
        flat = np.concatenate(self.words) if self.words else np.zeros(0, np.uint64)
        hi, lo = window_hashes(flat, window)
        doc = np.repeat(np.arange(len(sizes)), sizes)
        place = (doc[: len(hi)] == doc[window - 1 :]).nonzero()[0] if len(hi) else np.zeros(0, np.int64)
        own = self.ids[doc[place]]
        run, entry = sort_run(hi[place], lo[place], own)
        bucket = ((run.hi >> np.uint64(40)) % np.uint64(buckets)).astype(np.uint32)
        order = np.lexsort((run.doc, bucket))
        number = np.empty(len(order), np.int64)
        number[order] = np.arange(len(order))
        edges = np.concatenate(([0], np.cumsum(np.bincount(bucket, minlength=buckets))))
        return Windows(Run(run.hi[order], run.lo[order], run.doc[order]), edges, place, own, number[entry])


def chunks(batches: Iterator[pa.RecordBatch], hasher: WordHasher | None) -> Iterator[Chunk]:
    part, k = TaskContext.get().partitionId(), 0
    ids, raws, words, n = [], [], [], 0
    for b in batches:
        for key, text in zip(b.column(0), b.column(1), strict=True):
            raw, key = (text.as_py() or "").encode("utf-8", "surrogatepass"), key.as_py()
            ids.append(NULL_ID if key is None else key)
            raws.append(raw)
            words.append(hasher(raw) if hasher else np.zeros(0, np.uint64))
            n += len(raw) // 6
            if n >= CHUNK_WORDS:
                yield Chunk((part << 32) + k, np.array(ids, np.int64), raws, words)
                ids, raws, words, n, k = [], [], [], 0, k + 1
    if ids:
        yield Chunk((part << 32) + k, np.array(ids, np.int64), raws, words)


def _squeeze(*arrays: np.ndarray) -> bytes:
    return zstandard.compress(b"".join(a.tobytes() for a in arrays), 1)


# --- runs -------------------------------------------------------------------------------


@dataclass
class Run:
    """Sorted distinct hashes with the smallest document id of each."""

    hi: np.ndarray
    lo: np.ndarray
    doc: np.ndarray


@dataclass
class Windows:
    """A chunk's distinct windows by bucket (``edges``) and oldest document, and all of them: word place, document, entry."""

    distinct: Run
    edges: np.ndarray
    place: np.ndarray
    own: np.ndarray
    entry: np.ndarray


def sort_run(hi: np.ndarray, lo: np.ndarray, doc: np.ndarray) -> tuple[Run, np.ndarray]:
    """A run, and for each row the number of its entry in it."""
    order = np.argsort(hi, kind="stable")
    same = hi[order][1:] == hi[order][:-1]
    if (same & (lo[order][1:] != lo[order][:-1])).any():  # equal first hashes that the second tells apart
        order = np.lexsort((lo, hi))
        same = (hi[order][1:] == hi[order][:-1]) & (lo[order][1:] == lo[order][:-1])
    starts = np.concatenate(([True], ~same)) if len(hi) else np.zeros(0, bool)
    entry = np.empty(len(hi), np.int64)
    entry[order] = np.cumsum(starts) - 1
    at = starts.nonzero()[0]
    least = np.minimum.reduceat(doc[order], at) if len(at) else doc[:0]
    return Run(hi[order][at], lo[order][at], least), entry


def merge_runs(runs: list[Run]) -> Run:
    return sort_run(*(np.concatenate([getattr(r, c) for r in runs]) for c in ("hi", "lo", "doc")))[0]


def look_up(run: Run, new: Run) -> np.ndarray:
    """Document id of each entry of ``new`` in ``run``; the null id where there is none. Both are sorted."""
    out = np.full(len(new.hi), NULL_ID)
    at = np.searchsorted(run.hi, new.hi)
    todo = (at < len(run.hi)).nonzero()[0]
    while len(todo):
        todo = todo[run.hi[at[todo]] == new.hi[todo]]
        hit = run.lo[at[todo]] == new.lo[todo]
        out[todo[hit]] = run.doc[at[todo[hit]]]
        todo = todo[~hit]
        at[todo] += 1
        todo = todo[at[todo] < len(run.hi)]
    return out


class RunStore:
    """The runs of one bucket: smallest last; a run absorbs those before it that are not twice its size."""

    def __init__(self, history: list[Run]):
        # all of history is older, whatever its ids: null ones count too
        self.history = [Run(r.hi, r.lo, np.zeros_like(r.doc)) for r in sorted(history, key=lambda r: -len(r.hi))]
        self.own: list[Run] = []

    def ask(self, hi: np.ndarray, lo: np.ndarray, doc: np.ndarray) -> np.ndarray:
        """Which rows repeat an older document's window: of history, of an earlier batch, or of a smaller id in this one."""
        new, entry = sort_run(hi, lo, doc)
        least = new.doc
        for run in self.own:
            least = np.minimum(least, look_up(run, new))
        repeats = doc > least[entry]
        for run in self.history:
            repeats |= (look_up(run, new) != NULL_ID)[entry]
        while self.own and len(self.own[-1].hi) < 2 * len(new.hi):
            new = merge_runs([self.own.pop(), new])
        self.own.append(new)
        return repeats


# --- plan -------------------------------------------------------------------------------


def _parcels(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], ["kind", "dest", "chunk", "head", "body"])


def hash_parcels(docs: DataFrame, window: int, buckets: int) -> DataFrame:
    """For each chunk and bucket: document ids with their numbers of entries, and the distinct window hashes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for c in chunks(batches, WordHasher()):
            w = c.windows(window, buckets)
            rows = []
            for k in (np.diff(w.edges) > 0).nonzero()[0].tolist():
                a, b = w.edges[k], w.edges[k + 1]
                there, many = np.unique(w.distinct.doc[a:b], return_counts=True)
                head = _squeeze(np.diff(there, prepend=0), many.astype(np.int64))
                rows.append((0, k, c.number, head, w.distinct.hi[a:b].tobytes() + w.distinct.lo[a:b].tobytes()))
            if rows:
                yield _parcels(rows)

    return docs.mapInArrow(run, PARCEL)


def answer(parcels: DataFrame, partitions: int, batches_a_bucket: int) -> DataFrame:
    """Hash parcels and runs by bucket -> bits for each chunk and bucket (kind 1) and new runs (kind 2)."""

    def bucket(rows: list[tuple]) -> list[tuple]:
        store = RunStore([Run(*_read_run(r[4])) for r in rows if r[0] == 2])
        new = [r for r in rows if r[0] == 0]
        hashes = [_read_hashes(r[4]) for r in new]
        docs = []
        for r, (h, _) in zip(new, hashes, strict=True):
            ids, many = np.frombuffer(zstandard.decompress(r[3]), np.int64).reshape(2, -1)
            docs.append(np.repeat(np.cumsum(ids), many))
            assert len(docs[-1]) == len(h)
        if not new:
            return []
        hi, lo, doc = np.concatenate([h for h, _ in hashes]), np.concatenate([x for _, x in hashes]), np.concatenate(docs)
        repeats = np.zeros(len(hi), bool)
        cuts = np.quantile(doc, np.linspace(0, 1, batches_a_bucket + 1)[1:-1], method="lower") if batches_a_bucket > 1 else np.zeros(0)
        batch = np.searchsorted(cuts, doc, side="left")
        for k in np.unique(batch):  # older documents first
            at = (batch == k).nonzero()[0]
            repeats[at] = store.ask(hi[at], lo[at], doc[at])
        out, at = [], 0
        for r, (h, _) in zip(new, hashes, strict=True):
            mine = repeats[at : at + len(h)]
            at += len(h)
            if mine.any():
                out.append((1, r[1], r[2], None, zstandard.compress(np.packbits(mine).tobytes(), 1)))
        made = merge_runs(store.own)
        return [*out, (2, new[0][1], 0, None, made.hi.tobytes() + made.lo.tobytes() + made.doc.tobytes())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in groups(batches, 1):
            if out := bucket(rows):
                yield _parcels(out)

    return parcels.repartition(partitions, "dest").sortWithinPartitions("dest").mapInArrow(run, PARCEL)


def _read_hashes(body: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = len(body) // 10
    return np.frombuffer(body, np.uint64, n), np.frombuffer(body, np.uint16, n, 8 * n)


def _read_run(body: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    n = len(body) // 18
    return np.frombuffer(body, np.uint64, n), np.frombuffer(body, np.uint16, n, 8 * n), np.frombuffer(body, np.int64, n, 10 * n)


def groups(batches: Iterator[pa.RecordBatch], key: int) -> Iterator[list[tuple]]:
    """Rows of equal ``key`` together, of batches sorted by it."""
    held: list[tuple] = []
    for b in batches:
        for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
            if held and held[0][key] != row[key]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


def text_parcels(docs: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for c in chunks(batches, None):
            sizes = np.array([len(r) for r in c.raws], np.int64)
            yield _parcels([(0, 0, c.number, _squeeze(c.ids, sizes), zstandard.compress(b"".join(c.raws), 3))])

    return docs.mapInArrow(run, PARCEL)


def apply_bits(parcels: DataFrame, partitions: int, window: int, buckets: int) -> DataFrame:
    """Texts and bits by chunk -> each document without the words under windows that an older document has."""

    def clean(rows: list[tuple], hasher: WordHasher) -> pa.RecordBatch:
        texts = [r for r in rows if r[0] == 0]
        if len(texts) != 1:
            raise RuntimeError("the documents changed between two reads; pass a table of files or a checkpoint")
        ids, sizes = np.frombuffer(zstandard.decompress(texts[0][3]), np.int64).reshape(2, -1)
        edges = np.concatenate(([0], np.cumsum(sizes)))
        body = zstandard.decompress(texts[0][4])
        raws = [body[a:b] for a, b in zip(edges[:-1], edges[1:], strict=True)]
        c = Chunk(0, ids, raws, [hasher(r) for r in raws])
        w = c.windows(window, buckets)
        older = np.zeros(len(w.distinct.hi), bool)
        for r in rows:
            if r[0] == 1:
                a, b = w.edges[r[1]], w.edges[r[1] + 1]
                packed = np.frombuffer(zstandard.decompress(r[4]), np.uint8)
                if len(packed) != (b - a + 7) // 8:
                    raise RuntimeError("the documents changed between two reads; pass a table of files or a checkpoint")
                older[a:b] = np.unpackbits(packed, count=b - a).astype(bool)
        hit = w.place[older[w.entry] | (w.own > w.distinct.doc[w.entry])]
        words_at = np.concatenate(([0], np.cumsum([len(x) for x in c.words])))
        step = np.bincount(hit, minlength=words_at[-1] + 1) - np.bincount(hit + window, minlength=words_at[-1] + 1)
        stays = np.cumsum(step)[:-1] == 0
        out = ([], [], [])
        for k, raw in enumerate(raws):
            words = raw.split()
            mine = stays[words_at[k] : words_at[k + 1]]
            kept = words if mine.all() else [x for x, s in zip(words, mine.tolist(), strict=True) if s]
            for column, value in zip(out, (len(words), len(words) - len(kept), b" ".join(kept).decode("utf-8", "surrogatepass")), strict=True):
                column.append(value)
        keys = pa.array(ids, mask=ids == NULL_ID)
        return pa.RecordBatch.from_arrays([keys, pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.string())], ["doc_id", "n_words", "n_removed", "text"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = WordHasher()
        for rows in groups(batches, 2):
            yield clean(rows, hasher)

    return parcels.repartition(partitions, "chunk").sortWithinPartitions("chunk").mapInArrow(run, "doc_id long, n_words long, n_removed long, text string")


def remove_repeats(docs: DataFrame, window: int = 13, index: str | None = None, bucket_windows: int = 1_000_000, batches_a_bucket: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``[doc_id, n_words, n_removed, text]``: each text without the words of windows that an older document starts.

    Older: of a smaller id, or part of ``index``. ``text`` is the kept words, joined by one space. With
    ``index`` (a folder in a shared store), the windows of ``docs`` are added to its runs there, so that the next batch
    meets them; the runs of a bucket are rewritten as one when the folder holds more than four batches. Buckets grow
    with history: runs of fewer buckets are dealt anew as they are read. One batch at a time may use an index.

    Null and empty texts have no words. Rows that repeat an id are one document as to age and do not
    remove each other's words; a null id is younger than all others. An empty table gives no rows.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    history = _open_index(spark, index)
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(8, round(size / 6 / bucket_windows))
    if history is not None:
        held, most = history.agg(F.sum(F.octet_length("body")) / 18, F.max("chunk")).first()
        buckets = max(most, round(size / 6 / bucket_windows + held / bucket_windows))
        history = redealt(history, buckets)
    partitions = max(int(spark.conf.get("spark.sql.shuffle.partitions")), buckets // 4)
    parcels = hash_parcels(docs, window, buckets)
    if history is not None:
        parcels = parcels.unionByName(history.withColumn("chunk", F.lit(0).cast("long")))
    answers = answer(parcels, partitions, batches_a_bucket)
    if index is not None:
        answers = materialise(answers, "window-answers")
        _add_folder(answers.where("kind = 2").withColumn("chunk", F.lit(buckets).cast("long")), index, "batch")
        compact(spark, index)
    bits = answers.where("kind = 1")
    return apply_bits(text_parcels(docs).unionByName(bits), partitions, window, buckets)


def _folders(spark: SparkSession, index: str) -> list[tuple[int, str, bool]]:
    """Number, kind and completeness of the folders of runs, in order. Folders are written once and never changed."""
    jvm = spark._jvm.org.apache.hadoop.fs
    path = jvm.Path(index)
    fs = path.getFileSystem(spark._jsc.hadoopConfiguration())
    if not fs.exists(path):
        return []
    names = [f.getPath().getName() for f in fs.listStatus(path)]
    parts = [n.split("-") for n in names if n.startswith(("batch-", "whole-"))]
    return sorted((int(number), kind, fs.exists(jvm.Path(f"{index}/{kind}-{number}/_SUCCESS"))) for kind, number in parts)


def _live(spark: SparkSession, index: str) -> list[str]:
    """The complete folders that make up the index: the last compacted one and the batches after it."""
    done = [(number, kind) for number, kind, complete in _folders(spark, index) if complete]
    first = max((number for number, kind in done if kind == "whole"), default=0)
    return [f"{index}/{kind}-{number:09d}" for number, kind in done if number >= first]


def _add_folder(runs: DataFrame, index: str, kind: str) -> None:
    """Write ``runs`` as the next folder; it counts once its mark of success is there, so a stop in between leaves the index as it was."""
    number = max((n for n, _, _ in _folders(runs.sparkSession, index)), default=0) + 1
    runs.write.option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "true").parquet(f"{index}/{kind}-{number:09d}")


def _open_index(spark: SparkSession, index: str | None) -> DataFrame | None:
    live = _live(spark, index) if index is not None else []
    if not live:
        return None
    found = spark.read.schema(PARCEL).parquet(*live)
    return None if found.isEmpty() else found


def redealt(runs: DataFrame, buckets: int) -> DataFrame:
    """Runs of fewer ``buckets`` are split by the buckets there are now."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in groups(batches, 1):
            for r in rows:
                hi, lo, doc = _read_run(r[4])
                bucket = (hi >> np.uint64(40)) % np.uint64(buckets)
                for k in np.unique(bucket).tolist():
                    at = bucket == k
                    yield _parcels([(2, k, buckets, None, hi[at].tobytes() + lo[at].tobytes() + doc[at].tobytes())])

    return runs.where(F.col("chunk") == buckets).unionByName(runs.where(F.col("chunk") != buckets).mapInArrow(run, PARCEL))


def compact(spark: SparkSession, index: str, most_runs: int = 4) -> None:
    """Merge the runs of each bucket into one once a bucket has more than ``most_runs``.

    The merged runs go to a folder of their own, which takes the place of those before it once it is complete; only then are
    these deleted. A stop at any point leaves an index that is whole; what it leaves behind goes with the next compaction.
    """
    runs = _open_index(spark, index)
    if runs is None or runs.groupBy("dest").count().agg(F.max("count")).first()[0] <= most_runs:
        return

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in groups(batches, 1):
            made = merge_runs([Run(*_read_run(r[4])) for r in rows])
            yield _parcels([(2, rows[0][1], rows[0][2], None, made.hi.tobytes() + made.lo.tobytes() + made.doc.tobytes())])

    partitions, buckets = int(spark.conf.get("spark.sql.shuffle.partitions")), runs.agg(F.max("chunk")).first()[0]
    merged = redealt(runs, buckets).repartition(partitions, "dest").sortWithinPartitions("dest").mapInArrow(run, PARCEL)
    _add_folder(merged, index, "whole")
    live = set(_live(spark, index))
    jvm = spark._jvm.org.apache.hadoop.fs
    for number, kind, _ in _folders(spark, index):
        if (path := f"{index}/{kind}-{number:09d}") not in live:
            old = jvm.Path(path)
            old.getFileSystem(spark._jsc.hadoopConfiguration()).delete(old, True)


def op5_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove_repeats(read(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_words", "n_removed", F.sha2("text", 256).alias("kept_sha256"))


OP5_SQL = r"""
WITH doc AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM documents),
win AS (SELECT doc_id, pos, array_to_string(words[pos : pos + 12], ' ') AS said FROM (SELECT doc_id, words, unnest(range(1, len(words) - 11)) AS pos FROM doc)),
oldest AS (SELECT said, min(doc_id) AS least FROM win GROUP BY said),
gone AS (SELECT DISTINCT doc_id, unnest(range(pos, pos + 13)) AS pos FROM win JOIN oldest USING (said) WHERE doc_id > least),
gone_list AS (SELECT doc_id, list(pos) AS gone FROM gone GROUP BY doc_id),
kept AS (SELECT doc_id, words, CASE WHEN gone IS NULL THEN words ELSE list_filter(words, lambda x, i: NOT list_contains(gone, i)) END AS kept FROM doc LEFT JOIN gone_list USING (doc_id))
SELECT doc_id, CAST(len(words) AS BIGINT) AS n_words, CAST(len(words) - len(kept) AS BIGINT) AS n_removed, sha256(array_to_string(kept, ' ')) AS kept_sha256 FROM kept
"""

by_value(__name__)
