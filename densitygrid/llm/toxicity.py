"""Toxicity by a classifier chain.

Categories are predicted one after the other, each by a linear model over hashed words and word
beginnings; later models also get the probabilities of the categories before them. A later
model is trained on probabilities that the earlier one gave to documents it had not seen
(out of fold), as it will meet such ones when it is used.

Models are fitted on at most ``most_rows`` labelled documents (those with the smallest hash of their
id), which bounds what the driver holds; every document is scored, whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import by_value, read

#: Features are hashed to this many bits.
HASH_BITS = 18
#: Lengths of the word beginnings that are features beside the words.
BEGINNINGS = (4, 5)
#: White space and punctuation at a word's ends do not count.
EDGES = ".,;:!?\"'()[]|*#$%&"


def features(text: str | None, cache: dict[str, tuple[int, ...]] | None = None) -> np.ndarray:
    """Distinct feature numbers of a text: hashed lower-case words and word beginnings."""
    cache = {} if cache is None else cache
    found: set[int] = set()
    if len(cache) > 100_000:
        cache.clear()
    for w in set((text or "").split()):
        own = cache.get(w)
        if own is None:
            x = w.lower().strip(EDGES)
            names = {x, *(f"{x[:n]}~" for n in BEGINNINGS if len(x) >= n)} if x else set()
            if len(tail := w[len(w.rstrip(EDGES)) :]) > 1 or not x:
                names.add(f"~{tail[:3]}")
            if w.isupper() and len(w) > 2:
                names.add("~upper")
            own = cache[w] = tuple(xxhash.xxh32_intdigest(n.encode("utf-8", "replace")) >> (32 - HASH_BITS) for n in names)
        found.update(own)
    return np.fromiter(found, dtype=np.int64, count=len(found))


@dataclass
class Linear:
    """Logistic model: a document's score adds the weights of its distinct features."""

    weights: np.ndarray
    chained: np.ndarray
    bias: float

    def probability(self, rows: list[np.ndarray], before: np.ndarray) -> np.ndarray:
        sums = np.array([self.weights[r].sum() for r in rows]) if rows else np.zeros(0)
        return 1 / (1 + np.exp(-np.clip(sums + before @ self.chained + self.bias, -40, 40)))


def telling(flat: np.ndarray, of: np.ndarray, y: np.ndarray, cut: float, most: int) -> np.ndarray:
    """Mask of the features whose share differs between the classes by ``cut`` standard errors, at most the ``most`` best."""
    n, n1 = len(y), y.sum()
    all_rows, ones = (np.bincount(f, minlength=1 << HASH_BITS) for f in (flat, flat[y[of] == 1]))
    share = np.clip(all_rows / n, 1e-9, 1 - 1e-9)
    z = (ones / n1 - (all_rows - ones) / (n - n1)) / np.sqrt(share * (1 - share) * (1 / n1 + 1 / (n - n1)))
    z = np.where(all_rows >= 3, np.abs(z), 0)  # a feature of one or two documents says nothing of others
    return z >= max(cut, np.partition(z, -most)[-most])


def least_z(n: int) -> float:
    """The cut for a telling feature: 6 standard errors on 1,300 labels or more, fewer (3 at least) on few labels, where few features reach any."""
    return min(6.0, max(3.0, n**0.5 / 6))


def fit_linear(rows: list[np.ndarray], before: np.ndarray, y: np.ndarray, rounds: int = 250, rate: float = 0.5, shrink: float = 1e-5, most_features: int = 4000) -> Linear:
    """Full-batch adaptive gradients over the telling features; deterministic."""
    flat = np.concatenate(rows) if rows else np.zeros(0, dtype=np.int32)
    of = np.repeat(np.arange(len(rows), dtype=np.int32), [len(r) for r in rows])
    w, c, b = np.zeros(1 << HASH_BITS), np.zeros(before.shape[1]), 0.0
    if not len(y) or y.min() == y.max():
        return Linear(w, c, -4.0 if not len(y) or y.max() == 0 else 4.0)
    chosen = telling(flat, of, y, least_z(len(y)), most_features)
    used = chosen[flat]
    number = np.cumsum(chosen) - 1
    flat, of, w = number[flat[used]], of[used], np.zeros(int(chosen.sum()))
    weight = np.full(len(y), 1 / len(y))
    gw, gc, gb = np.full_like(w, 1e-8), np.full_like(c, 1e-8), 1e-8
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(np.bincount(of, w[flat], len(rows)) + before @ c + b, -40, 40)))
        err = weight * (p - y)
        d = np.bincount(flat, err[of], len(w)) + shrink * w
        gw += d * d
        w -= rate * d / np.sqrt(gw)
        dc, db = before.T @ err, err.sum()
        gc, gb = gc + dc * dc, gb + db * db
        c, b = c - rate * dc / np.sqrt(gc), b - rate * db / np.sqrt(gb)
    every = np.zeros(1 << HASH_BITS, dtype=np.float32)
    every[chosen] = w
    return Linear(every, c, float(b))


@dataclass
class Chain:
    names: tuple[str, ...]
    models: list[Linear]
    thresholds: np.ndarray

    def probabilities(self, rows: list[np.ndarray]) -> np.ndarray:
        out = np.zeros((len(rows), 0))
        for m in self.models:
            out = np.column_stack([out, m.probability(rows, out)])
        return out


def best_threshold(p: np.ndarray, y: np.ndarray, least_precision: float = 0.8) -> float:
    """The cut with the best F1 on out-of-fold probabilities, in the middle of the gap around it.

    Only cuts that are right in ``least_precision`` of what they flag count; without one nothing is flagged, as
    clean documents weigh more than missed ones.
    """
    if not y.any():
        return 1.0
    order = np.argsort(-p, kind="stable")
    sorted_p = np.append(p[order], 0.0)
    hits, flagged = np.cumsum(y[order]), np.arange(1, len(y) + 1)
    fair = (sorted_p[:-1] > sorted_p[1:]) & (hits >= least_precision * flagged)
    if not fair.any():
        return 1.0
    k = int(np.argmax(np.where(fair, 2 * hits / (flagged + y.sum()), -1.0)))
    return float((sorted_p[k] + sorted_p[k + 1]) / 2)


def fit_chain(rows: list[np.ndarray], labels: np.ndarray, names: tuple[str, ...], folds: int = 4) -> Chain:
    """Fit one model a category, in order; each later one sees out-of-fold probabilities of those before."""
    fold = np.arange(len(rows)) % folds
    before, models, cuts = np.zeros((len(rows), 0)), [], []
    for k in range(len(names)):
        y, held = labels[:, k], np.zeros(len(rows))
        for f in range(folds):
            into, out = (fold != f).nonzero()[0], (fold == f).nonzero()[0]
            model = fit_linear([rows[i] for i in into], before[into], y[into])
            held[out] = model.probability([rows[i] for i in out], before[out])
        models.append(fit_linear(rows, before, y))
        cuts.append(best_threshold(held, y))
        before = np.column_stack([before, held])
    return Chain(names, models, np.array(cuts))


def train(docs: DataFrame, labels: DataFrame, categories: dict[str, F.Column], most_rows: int = 8000, folds: int = 4) -> Chain:
    """Fit the chain on ``docs`` joined with ``labels`` by doc_id. ``categories``: name -> 0/1 expression over labels.

    Rows with a null label or id take no part. Without labelled rows every probability is near 0.
    """
    names = tuple(categories)
    wanted = labels.select("doc_id", *[e.cast("int").alias(f"_y{k}") for k, e in enumerate(categories.values())]).dropna().dropDuplicates(["doc_id"]).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most_rows)
    found = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(wanted), "doc_id")
    cache: dict[str, tuple[int, ...]] = {}

    def numbered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [features(t.as_py(), cache).astype("<i4").tobytes() for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rows, pa.binary()), *b.columns[2:]], ["doc_id", "row", *(f"y{k}" for k in range(len(names)))])

    kinds = [f"y{k}" for k in range(len(names))]
    # of rows that repeat an id one is taken, so at most most_rows reach the driver
    got = found.mapInArrow(numbered, "doc_id long, row binary, " + ", ".join(f"{k} int" for k in kinds)).groupBy("doc_id", *kinds).agg(F.min("row").alias("row")).collect()
    got.sort(key=lambda r: (xxhash.xxh64_intdigest(str(r["doc_id"])), r["doc_id"], r["row"]))
    y = np.array([[r[f"y{k}"] for k in range(len(names))] for r in got], dtype=float).reshape(len(got), len(names))
    rows = [np.frombuffer(r["row"], dtype="<i4") for r in got]
    del got
    return fit_chain(rows, y, names, folds)


def score(docs: DataFrame, chain: Chain) -> DataFrame:
    """``docs`` with a probability ``p_<category>`` and a flag ``is_<category>`` for each category.

    A null or empty text has no features and gets the models' bias; repeated rows repeat; an empty
    table gives no rows; columns of those names in the input are replaced.
    """
    own = [f"{a}_{n}" for n in chain.names for a in ("p", "is")]
    rest = [c for c in docs.columns if c not in own]
    models = docs.sparkSession.sparkContext.broadcast(chain)  # of fixed size: categories times hashed features
    at = rest.index("text")
    kinds = {f.name: f for f in docs.schema}
    schema = ", ".join(f"`{c}` {kinds[c].dataType.simpleString()}" for c in rest) + "".join(f", `p_{n}` double, `is_{n}` boolean" for n in chain.names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict[str, tuple[int, ...]] = {}
        m = models.value
        for b in batches:
            p = m.probabilities([features(t.as_py(), cache) for t in b.column(at)])
            out = list(b.columns)
            for k in range(len(m.names)):
                out += [pa.array(p[:, k]), pa.array(p[:, k] > m.thresholds[k])]
            yield pa.RecordBatch.from_arrays(out, [*rest, *own])

    return docs.select(*rest).mapInArrow(run, schema)


def categories() -> dict[str, F.Column]:
    """The categories of ``labels``, in the order of the chain: junk first, as the abusive is told from it."""
    return {"junk": F.lit(1) - F.col("quality"), "toxic": F.col("toxic")}


def drop_toxic(docs: DataFrame, labelled: DataFrame, labels: DataFrame) -> DataFrame:
    """``docs`` without those that the chain, fitted on ``labelled`` and ``labels``, calls toxic."""
    return score(docs, train(labelled, labels, categories())).where(~F.col("is_toxic")).select(*docs.columns)


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return score(docs.select("doc_id", "text"), train(docs, read(spark, sf_dir, "labels"), categories())).drop("text")


by_value(__name__)
