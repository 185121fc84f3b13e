"""Builders of the reference SQL (for any engine with standard SQL and bit shifts) that the queries are checked against.

Estimates are stated from their definitions on cells, without the plans' shortcuts: a cumulative estimate, for
instance, is a plain count of objects whose cells meet the window's.
"""

from __future__ import annotations

from .functions.curve import DIGITS, STATES
from .sources.workload import AREAS, ASPECTS, PRIME

_DAY = "CAST(date_diff('day', DATE '1970-01-01', CAST({} AS DATE)) AS DOUBLE)"
_US = "CAST(epoch_us(ts) AS DOUBLE)"


def _points(table: str, x: str, y: str) -> str:
    return f"SELECT x AS xl, y AS yl, x AS xh, y AS yh FROM (SELECT CAST({x} AS DOUBLE) AS x, CAST({y} AS DOUBLE) AS y FROM {table})"


def _grouped(table: str, key: str, x: str, y: str) -> str:
    return f"SELECT CAST(min({x}) AS DOUBLE) AS xl, CAST(min({y}) AS DOUBLE) AS yl, CAST(max({x}) AS DOUBLE) AS xh, CAST(max({y}) AS DOUBLE) AS yh FROM {table} GROUP BY {key}"


_SESSIONS = "(SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events))"

RAW = {
    "P_ROWS": _points("lineitem", "l_extendedprice", "l_quantity"),
    "P_CLUST": _points("events", _US, "value"),
    "P_UNI": _points("orders", _DAY.format("o_orderdate"), "o_totalprice"),
    "P_DIAG": _points("documents", "n_chars", "len(string_split(text, ' '))"),
    "P_VEC": _points("embeddings", "embedding[1]", "embedding[2]"),
    "P_CUST": _points("customer", "c_nationkey", "c_acctbal"),
    "P_PART": _points("part", "p_size", "p_retailprice"),
    "R_LINE": f"SELECT {_DAY.format('l_shipdate')} AS xl, l_extendedprice * (1 - l_discount) AS yl, {_DAY.format('l_shipdate')} + l_quantity AS xh, l_extendedprice AS yh FROM lineitem",
    "R_ORDER": _grouped("lineitem", "l_orderkey", _DAY.format("l_shipdate"), "l_extendedprice"),
    "R_SESS": _grouped(_SESSIONS, "user_id, s", _US, "value"),
    "R_CONV": _grouped("conversations", "conv_id", "turn", "length(text)"),
}


def boxes(name: str, fixed: tuple[float, float, float, float] | None = None) -> str:
    """CTEs ``raw``, ``ext`` and ``box``: objects in the unit square."""
    ext = "SELECT min(xl) AS x0, min(yl) AS y0, max(xh) AS x1, max(yh) AS y1 FROM raw"
    if fixed:
        ext = "SELECT " + ", ".join(f"{v!r}e0 AS {n}" for v, n in zip(fixed, ("x0", "y0", "x1", "y1"), strict=True))
    unit = ", ".join(f"CASE WHEN {c[0]}1 > {c[0]}0 THEN ({c} - {c[0]}0) / ({c[0]}1 - {c[0]}0) ELSE 0e0 END AS {c}" for c in ("xl", "yl", "xh", "yh"))
    return f"raw AS ({RAW[name.removesuffix('_GRID')]}), ext AS ({ext}), box AS (SELECT {unit} FROM raw, ext)"


def cell(c: str, h: int) -> str:
    return f"CAST(greatest(0, least({(1 << h) - 1}, floor(({c}) * {1 << h}e0))) AS BIGINT)"


def cells(h: int, source: str = "box", name: str = "boxcell") -> str:
    """CTE with the cells of both corners."""
    parts = ", ".join(f"{cell(c, h)} AS {n}" for c, n in (("xl", "il"), ("yl", "jl"), ("xh", "ih"), ("yh", "jh")))
    return f"{name} AS (SELECT *, {parts} FROM {source})"


def _draw(k: int, seed: int) -> str:
    x = f"((48271 * qid + {69621 * k + seed}) % {PRIME})"
    for _ in range(3):
        x = f"(({x} * {x} + {12345 + k}) % {PRIME})"
    return f"(CAST({x} AS DOUBLE) / {PRIME}e0)"


def _shaped(source: str) -> str:
    edge = lambda e: f"greatest(0e0, least(1e0, {e}))"
    w, t = "sqrt(area * aspect)", "sqrt(area / aspect)"
    return f"SELECT qid, {edge(f'cx - {w} / 2e0')} AS qxl, {edge(f'cy - {t} / 2e0')} AS qyl, {edge(f'cx + {w} / 2e0')} AS qxh, {edge(f'cy + {t} / 2e0')} AS qyh FROM ({source})"


def fixed() -> str:
    """CTE ``win``: the fixed windows of ``box``."""
    mid = f"SELECT {cell('(xl + xh) / 2e0', 3)} AS ci, {cell('(yl + yh) / 2e0', 3)} AS cj, count(*) AS n FROM box GROUP BY 1, 2"
    shapes = ", ".join(f"({i * 3 + j}, {a!r}e0, {s!r}e0)" for i, a in enumerate(AREAS) for j, s in enumerate(ASPECTS))
    ends = f"mid AS ({mid}), ends AS (SELECT 0 AS place, * FROM (SELECT ci, cj FROM mid ORDER BY n DESC, cj, ci LIMIT 1) UNION ALL SELECT 1, * FROM (SELECT ci, cj FROM mid ORDER BY n, cj, ci LIMIT 1))"
    centred = f"SELECT CAST(n + 15 * place AS BIGINT) AS qid, (ci + 0.5e0) / 8e0 AS cx, (cj + 0.5e0) / 8e0 AS cy, area, aspect FROM (VALUES {shapes}) AS s(n, area, aspect), ends"
    return f"{ends}, win AS ({_shaped(centred)})"


def _drawn(ids: int | str, seed: int) -> str:
    """Windows' draws; ``ids`` is their number, or a query of ``qid``."""
    source = f"SELECT range AS qid FROM range({ids})" if isinstance(ids, int) else ids
    return f"SELECT qid, 0.33e0 + {_draw(1, seed)} * (3e0 - 0.33e0) AS aspect, 0.001e0 + {_draw(2, seed)} * (0.25e0 - 0.001e0) AS area, {_draw(3, seed)} AS u3, {_draw(4, seed)} AS u4, {_draw(5, seed)} AS u5 FROM ({source})"


def uniform(ids: int | str, seed: int = 7) -> str:
    return f"win AS ({_shaped(f'SELECT *, u3 AS cx, u4 AS cy FROM ({_drawn(ids, seed)})')})"


def hilbert(source: str, i: str, j: str, h: int) -> str:
    """``source`` with ``key``."""
    q = f"SELECT *, CAST(0 AS BIGINT) AS key, CAST(0 AS BIGINT) AS st, CAST(0 AS BIGINT) AS q FROM ({source})"
    for bit in range(h - 1, -1, -1):
        at = f"SELECT * EXCLUDE (q), st * 4 + 2 * (({i} >> {bit}) & 1) + (({j} >> {bit}) & 1) AS q FROM ({q})"
        q = f"SELECT * EXCLUDE (key, st), key * 4 + ((CAST({DIGITS} AS BIGINT) >> (2 * q)) & 3) AS key, (CAST({STATES} AS BIGINT) >> (2 * q)) & 3 AS st FROM ({at})"
    return f"SELECT * EXCLUDE (st, q) FROM ({q})"


def grid_keys(h: int) -> str:
    """CTE ``cellkey``: every cell of the grid with its curve number."""
    g = 1 << h
    return f"cellkey AS ({hilbert(f'SELECT a.range AS ci, b.range AS cj FROM range({g}) a, range({g}) b', 'ci', 'cj', h)})"


def cum_file(h: int, source: str = "box") -> str:
    """CTE ``file``: key, cnt, cum of all cells."""
    count = f"SELECT {cell('(xl + xh) / 2e0', h)} AS ci, {cell('(yl + yh) / 2e0', h)} AS cj, count(*) AS cnt FROM {source} GROUP BY 1, 2"
    return f"{grid_keys(h)}, file AS (SELECT key, CAST(coalesce(cnt, 0) AS BIGINT) AS cnt, CAST(sum(coalesce(cnt, 0)) OVER (ORDER BY key ROWS UNBOUNDED PRECEDING) AS BIGINT) AS cum, ci, cj FROM cellkey LEFT JOIN ({count}) USING (ci, cj))"


def skewed(h: int, n: int, seed: int = 11) -> str:
    """CTE ``win`` of data-driven windows; needs ``file``."""
    hit = f"SELECT d.*, file.ci, file.cj FROM (SELECT *, floor(u5 * (SELECT max(cum) FROM file)) AS rnk FROM ({_drawn(n, seed)})) d JOIN file ON cnt > 0 AND cum - cnt <= rnk AND rnk < cum"
    return f"win AS ({_shaped(f'SELECT *, (ci + u3) / {1 << h}e0 AS cx, (cj + u4) / {1 << h}e0 AS cy FROM ({hit})')})"


def aligned(h: int, policy: str = "cover") -> str:
    """CTE ``al``: cell windows."""
    g, last = f"{1 << h}e0", (1 << h) - 1
    if policy == "nearest":
        lo, hi = (lambda v: f"greatest(0, floor({v} * {g} + 0.5e0))"), (lambda v: f"least({last}, floor({v} * {g} + 0.5e0) - 1)")
    else:
        lo = lambda v: f"greatest(0, least({last}, floor({v} * {g})))"
        hi = (lambda v: f"least({last}, ceil({v} * {g}) - 1)") if policy == "cover_open" else (lambda v: f"least({last}, floor({v} * {g}))")
    cols = f"CAST({lo('qxl')} AS BIGINT) AS a, CAST({lo('qyl')} AS BIGINT) AS b, CAST({hi('qxh')} AS BIGINT) AS c, CAST({hi('qyh')} AS BIGINT) AS d"
    return f"al AS (SELECT * FROM (SELECT qid, {cols} FROM win WHERE qxh >= 0 AND qyh >= 0 AND qxl <= 1 AND qyl <= 1) WHERE a <= c AND b <= d)"


def every(value: str, source: str, default: str = "0", name: str = "est", kind: str = "BIGINT") -> str:
    """Final SELECT: all windows, with a default."""
    return f"SELECT qid, CAST(coalesce({name}, {default}) AS {kind}) AS {name} FROM win LEFT JOIN (SELECT qid, {value} AS {name} FROM {source} GROUP BY qid) USING (qid)"


CELL_HIT = "al JOIN boxcell ON il <= c AND ih >= a AND jl <= d AND jh >= b"
EXACT_HIT = "win JOIN box ON xl <= qxh AND xh >= qxl AND yl <= qyh AND yh >= qyl"


def ranked(h: int = 16) -> str:
    """CTE ``item``: boxes with curve number and rank."""
    keyed = hilbert(f"SELECT *, {cell('(xl + xh) / 2e0', h)} AS mi, {cell('(yl + yh) / 2e0', h)} AS mj FROM box", "mi", "mj", h)
    return f"item AS (SELECT *, row_number() OVER (ORDER BY key, xl, yl, xh, yh) - 1 AS rank FROM ({keyed}))"


def tree(fanout: int = 64, levels: int = 6) -> str:
    """CTE ``node``: all levels up to the one with a single node."""
    parts = []
    for t in range(levels):
        size = fanout ** (t + 1)
        stop = f"WHERE (SELECT count(*) FROM item) > {size // fanout}" if t else ""
        parts.append(f"SELECT {t} AS level, rank // {size} AS node, count(*) AS n_items, min(xl) AS xl, min(yl) AS yl, max(xh) AS xh, max(yh) AS yh FROM item {stop} GROUP BY 2")
    return "node AS (" + " UNION ALL ".join(parts) + ")"


def item_nodes(fanout: int = 64, levels: int = 6) -> str:
    """CTE ``above``: (level, node, key) of every item at every level of its tree."""
    parts = [f"SELECT {t} AS level, rank // {fanout ** (t + 1)} AS node, key, xl, yl FROM item" + (f" WHERE (SELECT count(*) FROM item) > {fanout**t}" if t else "") for t in range(levels)]
    return "above AS (" + " UNION ALL ".join(parts) + ")"


def blocks(h: int, threshold: float) -> str:
    """CTE ``block``: compressed file from ``file``; one round of merging for each level."""
    parts, done = ["alive0 AS (SELECT key, cnt FROM file)"], []
    for r in range(1, h + 1):
        parts.append(f"judged{r} AS (SELECT key >> 2 AS up, sum(cnt) AS cnt, count(*) = 4 AND (sum(cnt) = 0 OR 4 * (4 * sum(cnt * cnt) - sum(cnt) * sum(cnt)) < {threshold * threshold * 3!r}e0 * (sum(cnt) * sum(cnt))) AS ok FROM alive{r - 1} GROUP BY 1)")
        parts.append(f"alive{r} AS (SELECT up AS key, cnt FROM judged{r} WHERE ok)")
        done.append(f"SELECT {r - 1} AS r, key AS block_id, a.cnt FROM alive{r - 1} a JOIN judged{r} ON key >> 2 = up WHERE NOT ok")
    done.append(f"SELECT {h} AS r, key AS block_id, cnt FROM alive{h}")
    parts.append("flat AS (SELECT r, block_id, CAST(cnt AS BIGINT) AS cnt, block_id << (2 * r) AS key_lo FROM (" + " UNION ALL ".join(done) + "))")
    parts.append("block AS (SELECT *, CAST(sum(cnt) OVER (ORDER BY key_lo ROWS UNBOUNDED PRECEDING) - cnt AS BIGINT) AS cum_before FROM flat)")
    return ", ".join(parts)


def query(*ctes: str, select: str) -> str:
    return f"WITH {', '.join(ctes)} {select}"
