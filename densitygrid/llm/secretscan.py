"""Secret scans with multipart credential linking.

Three kinds of secrets are certain on their own (base kinds). Other parts of a credential are weak: an
account identifier, a random-looking value, an endpoint. A weak value is reported only if
complementary parts stand near it: parts are intervals of the text, each reaches as far as its
scope (the paragraph, and ``reach`` code points), and an interval join of the sorted parts finds
values whose reach meets an identifier's or an endpoint's.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left, bisect_right
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import by_value, read

# The base kinds, in their order, and the weak parts. A part that starts with a run of letters starts where the
# run does: tried at each of its letters, a very long run would take time by its square.
ASSIGN = re.compile(r"(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")
IDENTIFIER = re.compile(r"(?:user(?:name)?|login|account|client_?id|key_?id|access_?key)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9@._-]{3,}|(?<![A-Za-z0-9._-])[A-Za-z0-9._-]+@[A-Za-z0-9.-]+\.[a-z]{2,}", re.IGNORECASE | re.ASCII)
VALUE = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_-]{16,}={0,2}(?![A-Za-z0-9+/_=-])", re.ASCII)
ENDPOINT = re.compile(r"(?:https?|jdbc:[a-z]+|postgres(?:ql)?|mysql|mongodb|redis|amqp|s3)://[^\s\"'<>]+|(?<![A-Za-z0-9.-])[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+:\d{2,5}\b", re.ASCII)
PARAGRAPH = re.compile(r"\n[ \t\r]*\n")

KINDS = ("assign", "access", "hex", "linked", "identifier", "endpoint")
Span = tuple[int, int, str]


def base_spans(text: str) -> list[Span]:
    """Spans of the base kinds; each kind is matched from the left without overlaps, then short ones go."""
    found = []
    if ":" in text or "=" in text:
        found += [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 8]
    if "AKIA" in text:
        found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    found += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    return found


def entropy(value: str) -> float:
    """Bits a letter."""
    n = len(value)
    return -sum(c / n * math.log2(c / n) for c in Counter(value).values())


def random_looking(value: str, least: float = 3.2) -> bool:
    """At least two digits and two letters, and many different ones."""
    digits = sum(c.isdigit() for c in value)
    return digits >= 2 and sum(c.isalpha() for c in value) >= 2 and entropy(value) >= least


class Scopes:
    """Paragraphs of a text: two places are in one scope if no blank line is between them."""

    def __init__(self, text: str):
        self.cuts = [m.start() for m in PARAGRAPH.finditer(text)] if "\n" in text else []

    def of(self, at: int) -> int:
        return bisect_right(self.cuts, at)


def near(span: Span, others: list[Span], starts: list[int], longest: int, reach: int, scopes: Scopes) -> list[Span]:
    """Parts of ``others`` (sorted by start) whose interval, widened by ``reach``, meets ``span`` in the same scope."""
    a = bisect_left(starts, span[0] - reach - longest)
    b = bisect_right(starts, span[1] + reach)
    own = scopes.of(span[0])
    return [x for x in others[a:b] if x[1] >= span[0] - reach and scopes.of(x[0]) == own]


def linked_spans(text: str, base: list[Span], reach: int) -> list[Span]:
    """Weak values near complementary parts, and those parts.

    A weak value needs an identifier (an access id counts) or an endpoint; parts that link nothing are not reported.
    An identifier or endpoint near a base secret is reported with it.
    """
    identifiers = [(m.start(), m.end(), "identifier") for m in IDENTIFIER.finditer(text)] if "@" in text or "=" in text or ":" in text else []
    endpoints = [(m.start(), m.end(), "endpoint") for m in ENDPOINT.finditer(text)] if ":" in text else []
    complements = sorted(identifiers + endpoints + [s for s in base if s[2] == "access"])
    if not complements:
        return []
    taken = sorted(s[:2] for s in base + identifiers + endpoints)
    taken_starts = [s[0] for s in taken]
    longest_taken = max(b - a for a, b in taken)

    def free(a: int, b: int) -> bool:
        return not any(e > a for _, e in taken[bisect_left(taken_starts, a - longest_taken) : bisect_left(taken_starts, b)])

    # over the whole text: a value may start far before the part that its end is near to
    values = {(m.start(), m.end(), "linked") for m in VALUE.finditer(text) if free(m.start(), m.end()) and random_looking(m.group())}
    scopes, starts = Scopes(text), [s[0] for s in complements]
    longest = max(b - a for a, b, _ in complements)
    out: set[Span] = set()
    for v in [*sorted(values), *(s for s in base if s[2] != "access")]:
        partners = near(v, complements, starts, longest, reach, scopes)
        if partners:
            out.update(p for p in partners if p[2] != "access")
            if v[2] == "linked":
                out.add(v)
    return sorted(out)


def _said(spans: list[Span]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in sorted(spans, key=lambda s: (s[0], KINDS.index(s[2]), s[1])))


def scan(docs: DataFrame, reach: int = 200, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``[doc_id, spans array<struct<kind, start, stop>>, n_assign, n_access, n_hex, base, spans_text]`` for each document.

    Places are code points, ends exclusive. A null or empty text has no spans; repeated rows repeat;
    an empty table gives no rows; other columns are not looked at.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            columns: tuple[list, ...] = ([], [], [], [], [], [])
            for cell in b.column(1):
                text = cell.as_py() or ""
                base = base_spans(text)
                spans = sorted(base + linked_spans(text, base, reach), key=lambda s: (s[0], KINDS.index(s[2]), s[1]))
                many = Counter(s[2] for s in base)
                row = ([{"kind": k, "start": x, "stop": y} for x, y, k in spans], many["assign"], many["access"], many["hex"], _said(base), _said(spans))
                for column, value in zip(columns, row, strict=True):
                    column.append(value)
            kinds = (pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("stop", pa.int64())])), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string())
            names = ["doc_id", "spans", "n_assign", "n_access", "n_hex", "base", "spans_text"]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names)

    schema = "doc_id long, spans array<struct<kind: string, start: long, stop: long>>, n_assign long, n_access long, n_hex long, base string, spans_text string"
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, schema)



def op6_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(read(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2("base", 256).alias("base_sha256"), F.col("spans_text").alias("spans"))


by_value(__name__)
