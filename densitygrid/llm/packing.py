"""Best-fit packing by length patterns fitted with non-negative least squares.

1. Texts become token ids, each document followed by an end id; longer ones are cut into pieces.
2. The histogram of piece lengths has at most ``limit`` entries, whatever the size of the corpus.
3. Patterns of up to ``depth`` lengths that fill a sequence (or nearly) are enumerated for the
   lengths that occur, and how often each is used is fitted to the histogram by
   non-negative least squares, weighted towards few sequences; the counts are rounded down.
4. What is left of the histogram is packed by best fit in order of falling length, on counts:
   a step places all the pieces of a length that one kind of open sequence can take.
5. Pieces are ranked within their length (bucket totals first, so that no task sees a whole length)
   and take their place from the plan, which is as small as the histogram and is broadcast.
"""

from __future__ import annotations

import os
import struct
import zlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .base import by_value, materialise, read

LIMIT, END = 2048, 0
#: Words, and parts of words, whose ids a Python worker newly keeps, beside as many older ones; beyond it the oldest go.
CACHE_WORDS = 300_000

# The vocabulary's pattern of parts, and the letters beyond ASCII that no normal form changes.
PARTS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
PLAIN = r"[\x21-\x7e\u00c0-\u012f\u0131-\u024f]{1,200}"


def byte_letters() -> list[str]:
    """The letter that stands for each byte in a byte-level vocabulary: itself if it prints, else the next one from 256 on."""
    prints = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = iter(range(256, 512))
    return [chr(b) if b in prints else chr(next(others)) for b in range(256)]


def word_tokenizer(path: str | None = None):
    """Function from a text to the bytes of its ids (little-endian unsigned 32 bits).

    The pre-tokenizer drops white space and never joins what it separates, so a text's ids are
    its words' ids one after the other, and words and their parts repeat: their ids are kept.
    Words of plain letters go to the merge model part by part; all others through the whole tokenizer.
    """
    import regex
    from tokenizers import Tokenizer

    if path is None:
        from densitygrid import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    coder = Tokenizer.from_file(path)
    merge, letters, known, parts = coder.model.tokenize, byte_letters(), {}, {}
    older_known, older_parts = {}, {}  # what was kept before the last turn; words met again come back from it
    split, plain = regex.compile(PARTS).findall, regex.compile(PLAIN).fullmatch
    odd, ascii_split = regex.compile(r"[\x1c-\x1f\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]").search, regex.compile(r"[^\x20\x09-\x0D]+").findall
    as_bytes = struct.Struct("<I").pack

    def whole(word: str) -> bytes:
        return np.array(coder.encode(word, add_special_tokens=False).ids, dtype="<u4").tobytes()

    def part_ids(part: str) -> bytes:
        if (found := older_parts.get(part)) is not None:
            parts[part] = found
            return found
        spelled = part if part.isascii() else "".join([letters[b] for b in part.encode()])
        parts[part] = found = b"".join([as_bytes(t.id) for t in merge(spelled)])
        return found

    def word_ids(word: str) -> bytes:
        body, tail = (word[:-1], word[-1]) if word[-1] in ",." else (word, "")
        if body.isalpha() and len(body) <= 200 and (body.isascii() or plain(body)):  # a run of letters, and a stop
            body = body.lower()
            found = parts.get(body) or part_ids(body)
            return found + (parts.get(tail) or part_ids(tail)) if tail else found
        if "<|" in word or not plain(word):
            return whole(word)
        return b"".join([parts.get(p) or part_ids(p) for p in split(word.lower())])

    def ids(text: str) -> bytes:
        nonlocal known, older_known, parts, older_parts
        words = text.split() if not odd(text) else ascii_split(text)
        if len(known) > CACHE_WORDS:
            older_known, known = known, {}
        if len(parts) > CACHE_WORDS:
            older_parts, parts = parts, {}
        found = list(map(known.get, words))
        if None in found:
            for i, have in enumerate(found):
                if have is None:
                    w = words[i]
                    if (now := known.get(w)) is None:
                        now = known[w] = older_known.get(w) or word_ids(w)
                    found[i] = now
        return b"".join(found)

    return ids


def pieces(docs: DataFrame, limit: int = LIMIT, end: int = END, tokenizer_path: str | None = None, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """``[doc_id, piece, start, length, ids_crc32]`` (and ``ids``, little-endian) of every document; a null text is empty."""
    last = np.array([end], dtype="<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = word_tokenizer(tokenizer_path)
        for b in batches:
            out: list[tuple] = []
            for key, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                all_ids = ids(text.as_py() or "") + last
                for k, at in enumerate(range(0, len(all_ids), 4 * limit)):
                    part = all_ids[at : at + 4 * limit]
                    out.append((key, k, k * limit, len(part) // 4, zlib.crc32(part), part if with_ids else None))
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()][: 5 + with_ids]
            columns = list(zip(*out, strict=True)) or [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(columns[i], kind) for i, kind in enumerate(kinds)], ["doc_id", "piece", "start", "length", "ids_crc32", "ids"][: 5 + with_ids])

    kind = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, kind)


def patterns(lengths: np.ndarray, counts: np.ndarray, limit: int, most: int = 6000) -> list[tuple[int, ...]]:
    """Patterns of one to three occurring lengths, the long ones first, that waste least."""
    have, found = set(lengths.tolist()), {(limit,)} if limit in lengths else set()
    sort = np.sort(lengths)

    def largest(room: int) -> int:
        at = np.searchsorted(sort, room, side="right")
        return int(sort[at - 1]) if at else 0

    for a in sorted(have, reverse=True):
        if b := largest(limit - a):
            found.add(tuple(sorted((a, b), reverse=True)))
    # three lengths: the commonest middle lengths with every first one
    common = lengths[np.argsort(-counts, kind="stable")][:24]
    for a in sorted(have, reverse=True):
        for b in common.tolist():
            if a + b < limit and (c := largest(limit - a - b)):
                found.add(tuple(sorted((a, b, c), reverse=True)))
    return sorted(found, key=lambda p: (limit - sum(p), -p[0], p))[:most]


def fit_counts(found: list[tuple[int, ...]], lengths: np.ndarray, counts: np.ndarray, limit: int, rounds: int = 400) -> np.ndarray:
    """Non-negative least squares of pattern counts against the histogram, by accelerated projected gradients.

    Rows are weighted by length, as an unplaced long piece costs more than a short one. Patterns are
    kept as index triples, so a product is a gather or a scatter.
    """
    place = {int(n): i for i, n in enumerate(lengths)}
    index = np.array([[place[n] for n in p] + [len(lengths)] * (3 - len(p)) for p in found])
    weight = np.append(np.sqrt(lengths / limit), 0.0)
    aim = np.append(counts, 0).astype(float)

    def used(x: np.ndarray) -> np.ndarray:
        return np.bincount(index.ravel(), np.repeat(x, 3), len(weight))

    touched = np.bincount(index.ravel(), minlength=len(weight)).astype(float)
    step = 1.0 / max(1.0, 9.0 * (weight**2 * touched)[:-1].max() / 3)
    x = np.zeros(len(found))
    y, t = x, 1.0
    for _ in range(rounds):
        slope = ((weight**2 * (used(y) - aim))[index]).sum(1)
        new = np.maximum(0.0, y - step * slope)
        t_new = (1 + np.sqrt(1 + 4 * t * t)) / 2
        if ((new - x) * (y - new)).sum() > 0:
            t_new = 1.0
        y, x, t = new + (t - 1) / t_new * (new - x), new, t_new
    return x


def plan(histogram: dict[int, int], limit: int = LIMIT) -> list[tuple[tuple[int, ...], int]]:
    """Patterns (lengths in order of place) with how many sequences use them; uses every piece exactly once."""
    left = {int(n): int(c) for n, c in histogram.items() if c > 0}
    out: dict[tuple[int, ...], int] = defaultdict(int)
    if left.get(limit):
        out[(limit,)] = left.pop(limit)
    if left:
        lengths = np.array(sorted(left), dtype=np.int64)
        counts = np.array([left[n] for n in lengths.tolist()])
        if found := [p for p in patterns(lengths, counts, limit) if sum(p) == limit]:
            fitted = np.floor(fit_counts(found, lengths, counts, limit) + 1e-9).astype(np.int64)
            for k in np.argsort(-fitted, kind="stable"):
                p = found[k]
                need = {n: p.count(n) for n in p}
                if n_used := min(int(fitted[k]), *(left[n] // r for n, r in need.items())):
                    out[p] += n_used
                    for n, r in need.items():
                        left[n] -= r * n_used
    return list(out.items()) + best_fit(left, limit)


def best_fit(left: dict[int, int], limit: int) -> list[tuple[tuple[int, ...], int]]:
    """Best fit in order of falling length, on counts: open sequences of the same content are one entry."""
    spaces: list[dict[tuple[int, ...], int]] = [{} for _ in range(limit + 1)]  # by room left
    filled = np.zeros(limit + 1, dtype=bool)
    for n in sorted((n for n, c in left.items() if c > 0), reverse=True):
        todo = left[n]
        while todo:
            room = n + int(np.argmax(filled[n:]))
            if not filled[room]:
                fits = limit // n
                if whole := todo // fits:
                    p = (n,) * fits
                    spaces[limit - fits * n][p] = spaces[limit - fits * n].get(p, 0) + whole
                    filled[limit - fits * n] = True
                if rest := todo % fits:
                    p = (n,) * rest
                    spaces[limit - rest * n][p] = spaces[limit - rest * n].get(p, 0) + 1
                    filled[limit - rest * n] = True
                break
            p, many = spaces[room].popitem()
            fits = room // n
            take = min(many, todo // fits)
            if not take:  # fewer pieces than one such sequence can take
                fits, take = todo, 1
            if many > take:
                spaces[room][p] = many - take
            filled[room] = bool(spaces[room])
            now, space = p + (n,) * fits, room - fits * n
            spaces[space][now] = spaces[space].get(now, 0) + take
            filled[space] = True
            todo -= fits * take
    return [x for s in spaces for x in s.items()]


def pack(found: DataFrame, limit: int = LIMIT, buckets: int = 256) -> DataFrame:
    """``found`` (the columns of :func:`pieces`) with ``sequence_id`` and ``offset``.

    An empty table gives no rows; repeated rows are pieces of their own; null ids are packed
    like any other. The plan grows with ``limit`` only.
    """
    found = materialise(found.withColumn("_bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(buckets)).cast("int")), "pieces")
    cells = found.groupBy("length", "_bucket").agg(F.count("*").alias("n"))
    by_length = cells.groupBy("length").agg(F.sum("n").alias("n")).collect()  # at most ``limit`` rows
    slots, sequences = defaultdict(list), 0
    for p, times in plan({r["length"]: r["n"] for r in by_length}, limit):
        offset = 0
        for n in p:
            slots[n].append((times, sequences, offset))
            offset += n
        sequences += times
    table = {n: tuple(np.array(c, dtype=np.int64) for c in zip(*rows, strict=True)) for n, rows in slots.items()}
    table = {n: (np.cumsum(times) - times, base, offset) for n, (times, base, offset) in table.items()}

    before = W.partitionBy("length").orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)
    bases = cells.withColumn("_base", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    within = W.partitionBy("length", "_bucket").orderBy("doc_id", "piece", "ids_crc32")
    names = [c for c in found.columns if c != "_bucket"]
    ranked = found.join(bases, ["length", "_bucket"]).withColumn("_rank", F.col("_base") + F.row_number().over(within) - 1).select(*names, "_rank")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            length, rank = (b.column(b.schema.get_field_index(c)).to_numpy() for c in ("length", "_rank"))
            sequence, offset = np.zeros(b.num_rows, dtype=np.int64), np.zeros(b.num_rows, dtype=np.int64)
            for n in np.unique(length):
                at = (length == n).nonzero()[0]
                start, base, place = table[int(n)]
                k = np.searchsorted(start, rank[at], side="right") - 1
                sequence[at], offset[at] = base[k] + rank[at] - start[k], place[k]
            yield pa.RecordBatch.from_arrays([*(b.column(b.schema.get_field_index(c)) for c in names), pa.array(sequence), pa.array(offset)], [*names, "sequence_id", "offset"])

    kinds = ", ".join(f"`{c}` {t}" for c, t in found.dtypes if c != "_bucket")
    return ranked.mapInArrow(run, f"{kinds}, sequence_id long, offset long")


def op9_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(pieces(read(spark, sf_dir, "documents")))


by_value(__name__)
