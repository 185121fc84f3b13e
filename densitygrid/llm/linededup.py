"""Line dedup by site-relative frequency.

For every host, the share of its pages that contain a line; a line whose share exceeds
``ratio`` and that at least two pages have is boilerplate there and is dropped from its pages, however
small the host. A page whose address names no host is of a site of its own, its address. Pages report each distinct line once, counts are pre-aggregated before the
shuffle, and a host has at most (distinct lines a page) / ratio boilerplate lines, so the list
that a page meets is bounded by the ratio and not by the host's size.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import materialise, read

#: Block ends and line breaks of HTML, as a fixed pattern.
HTML_BREAK = r"(?i)<(?:br\s*/?|/?(?:p|div|li|ul|ol|nav|h[1-6]|article|section|header|footer|title|table|tr|td|body|html|head)(?:\s[^>]*)?)>"
HTML_UNSEEN = r"(?is)<(?:script\b[^>]*>.*?</script\s*>|style\b[^>]*>.*?</style\s*>|!--.*?-->)"


HOST = r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)"


def html_lines(html: str) -> Column:
    """Visible text of a page with one line for each block."""
    seen = F.regexp_replace(html, HTML_UNSEEN, "")
    return F.regexp_replace(F.regexp_replace(seen, HTML_BREAK, "\n"), r"<[^>]*>", "")


def _hashes(text: Column) -> Column:
    """Hash of each line without outer spaces; empty lines have none."""
    return F.transform(F.split(text, "\n"), lambda x: F.when(F.trim(x) != "", F.xxhash64(F.trim(x))))


def boilerplate(pages: DataFrame, host: str, text: str, ratio: float = 0.1) -> DataFrame:
    """``[host, lines array<long>]``: hashes of the lines on more than ``ratio`` of a host's pages, and on two at least."""
    lines = pages.select(F.col(host).alias("host"), F.explode(F.array_distinct(F.concat(F.array(F.lit(None).cast("long")), F.filter(_hashes(F.coalesce(text, F.lit(""))), lambda h: h.isNotNull())))).alias("line"))
    counts = lines.groupBy("host", "line").count()
    # the row without a line counts the host's pages
    total = counts.where("line is null").select("host", F.col("count").alias("pages"))
    often = counts.where("line is not null").where("count > 1")
    over = often.join(total, often["host"].eqNullSafe(total["host"])).where(F.col("count") > ratio * F.col("pages"))
    return over.groupBy(often["host"]).agg(F.sort_array(F.collect_list("line")).alias("lines"))


def drop_lines(pages: DataFrame, host: str, text: str, ratio: float = 0.1) -> DataFrame:
    """``pages`` with boilerplate lines removed from ``text``; ``n_lines`` and ``n_dropped`` are added.

    A null text stays null with no lines; rows with a null host form a host of their own;
    repeated rows count as pages of their own; an empty table gives no rows.
    """
    names = ("_host", "_lines")
    found = materialise(boilerplate(pages, host, text, ratio), "boilerplate").select(F.col("host").alias(names[0]), F.col("lines").alias(names[1]))
    both = pages.join(found, pages[host].eqNullSafe(found[names[0]]), "left")
    line = F.split(pages[text], "\n")
    # a page's own boilerplate, found by hashing; few lines are then compared with few
    bad = F.array_intersect(F.transform(line, lambda x: F.xxhash64(F.trim(x))), F.col(names[1]))
    both, bad = both.withColumn("_bad", F.when(F.size(bad) > 0, bad)), F.col("_bad")
    kept = F.filter(line, lambda x: ~F.array_contains(bad, F.xxhash64(F.trim(x))))
    clean = F.when(bad.isNull(), pages[text]).otherwise(F.array_join(kept, "\n"))
    n_lines = F.coalesce(F.size(line), F.lit(0)).cast("long")
    n_dropped = F.when(bad.isNull() | pages[text].isNull(), 0).otherwise(F.size(line) - F.size(kept)).cast("long")
    others = [pages[c] for c in pages.columns if c not in (text, "n_lines", "n_dropped")]
    return both.select(*others, clean.alias(text), n_lines.alias("n_lines"), n_dropped.alias("n_dropped"))


def op10_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Boilerplate lines of ``pages`` by the host of their address."""
    host = F.lower(F.coalesce(F.nullif(F.regexp_extract("url", HOST, 1), F.lit("")), F.col("url")))
    pages = read(spark, sf_dir, "pages").select("page_id", host.alias("host"), html_lines("html").alias("text"))
    return drop_lines(pages, "host", "text").select("page_id", "host", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


OP10_SQL = rf"""
WITH page AS (
  SELECT row_number() OVER () AS rid, page_id, lower(coalesce(nullif(regexp_extract(url, '{HOST}', 1), ''), url)) AS host,
    string_split(regexp_replace(regexp_replace(regexp_replace(html, '{HTML_UNSEEN}', '', 'g'), '{HTML_BREAK}', chr(10), 'g'), '<[^>]*>', '', 'g'), chr(10)) AS lines
  FROM pages),
line AS (SELECT rid, host, trim(unnest(lines)) AS line FROM page),
often AS (SELECT host, line, count(DISTINCT rid) AS n FROM line WHERE line <> '' GROUP BY ALL),
site AS (SELECT host, count(*) AS pages FROM page GROUP BY host),
bad AS (SELECT often.host, list(line) AS bad FROM often JOIN site ON often.host IS NOT DISTINCT FROM site.host WHERE n > 1 AND n > 0.1 * pages GROUP BY often.host),
kept AS (SELECT page_id, page.host, lines, list_filter(lines, lambda x: NOT list_contains(coalesce(bad, []), trim(x))) AS kept FROM page LEFT JOIN bad ON page.host IS NOT DISTINCT FROM bad.host)
SELECT page_id, host, CAST(coalesce(len(lines), 0) AS BIGINT) AS n_lines, CAST(coalesce(len(lines) - len(kept), 0) AS BIGINT) AS n_dropped, CASE WHEN lines IS NOT NULL THEN sha256(array_to_string(kept, chr(10))) END AS kept_sha256 FROM kept
"""
