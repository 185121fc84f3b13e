"""Query windows as tables: fixed ones, and random ones with uniform or data-driven centres.

Random numbers are integer functions of the window's number, so a workload is the same on any cluster and in any engine.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.curve import hilbert_cell
from ..functions.grid import cell

AREAS = (0.01, 0.05, 0.25, 0.5, 1.0)
ASPECTS = (1 / 3, 1.0, 3.0)
PRIME = (1 << 31) - 1
#: The one window whose numbers are published, in unit coordinates.
PRINTED = (0.10, 0.61, 0.96, 0.90)


def draw(qid: str, k: int, seed: int) -> Column:
    """The k-th number in [0, 1) of a window: a mixed linear start and three squarings modulo a prime."""
    x = f"((48271L * {qid} + {69621 * k + seed}L) % {PRIME}L)"
    for _ in range(3):
        x = f"(({x} * {x} + {12345 + k}L) % {PRIME}L)"
    return F.expr(f"cast({x} as double) / {PRIME}D")


def fixed_windows(points: DataFrame) -> DataFrame:
    """``[qid, qxl, qyl, qxh, qyh]``: five areas by three aspects, around the densest and the sparsest occupied cell of a coarse grid."""
    spark = points.sparkSession
    cells = points.select(cell((F.col("xl") + F.col("xh")) / 2, 3).alias("ci"), cell((F.col("yl") + F.col("yh")) / 2, 3).alias("cj")).groupBy("ci", "cj").count()
    ends = cells.agg(F.min_by(F.struct("ci", "cj"), F.struct(-F.col("count"), F.col("cj"), F.col("ci"))).alias("dense"), F.min_by(F.struct("ci", "cj"), F.struct("count", "cj", "ci")).alias("sparse"))
    shapes = [(i * 3 + j, area, aspect) for i, area in enumerate(AREAS) for j, aspect in enumerate(ASPECTS)]
    rows = F.inline(F.array(*[F.struct(F.lit(n).alias("n"), F.lit(a).alias("area"), F.lit(s).alias("aspect")) for n, a, s in shapes]))
    both = spark.range(1).select(rows).join(F.broadcast(ends.select(F.posexplode(F.array("dense", "sparse")).alias("place", "at"))), how="cross")
    centred = both.select((F.col("n") + 15 * F.col("place")).cast("long").alias("qid"), ((F.col("at.ci") + 0.5) / 8).alias("cx"), ((F.col("at.cj") + 0.5) / 8).alias("cy"), "area", "aspect")
    return _shaped(centred)


def _shaped(centred: DataFrame) -> DataFrame:
    width, height = F.sqrt(F.col("area") * F.col("aspect")), F.sqrt(F.col("area") / F.col("aspect"))
    edge = lambda e: F.greatest(F.lit(0.0), F.least(F.lit(1.0), e))
    c = {"qxl": F.col("cx") - width / 2, "qyl": F.col("cy") - height / 2, "qxh": F.col("cx") + width / 2, "qyh": F.col("cy") + height / 2}
    return centred.select("qid", *[edge(e).alias(n) for n, e in c.items()])


def _drawn(ids: DataFrame, seed: int) -> DataFrame:
    return ids.withColumns({"aspect": 0.33 + draw("qid", 1, seed) * (3.0 - 0.33), "area": 0.001 + draw("qid", 2, seed) * (0.25 - 0.001), "u3": draw("qid", 3, seed), "u4": draw("qid", 4, seed)})


def uniform_windows(spark: SparkSession, n: int = 1000, seed: int = 7) -> DataFrame:
    """Centres uniform over the extent; aspect 0.33 to 3, area 0.1% to 25%."""
    return _uniform(spark.range(n).withColumnRenamed("id", "qid"), seed)


def table_windows(rows: DataFrame, key: str, seed: int = 7) -> DataFrame:
    """The same for a table: a window for each distinct number in column ``key``."""
    return _uniform(rows.select(F.col(key).cast("long").alias("qid")).where("qid IS NOT NULL").distinct(), seed)


def _uniform(ids: DataFrame, seed: int) -> DataFrame:
    return _shaped(_drawn(ids, seed).withColumns({"cx": F.col("u3"), "cy": F.col("u4")}))


def skew_windows(file: DataFrame, h: int, n: int = 1000, seed: int = 11) -> DataFrame:
    """Centres drawn from the data's distribution along the curve: the cell of the cumulative file whose items hold the draw, and a place in it."""
    spark = file.sparkSession
    total = file.agg(F.max("cum").alias("total"))
    ids = _drawn(spark.range(n).withColumnRenamed("id", "qid"), seed).withColumn("u5", draw("qid", 5, seed)).join(F.broadcast(total))
    aimed = ids.withColumn("rank", F.floor(F.col("u5") * F.col("total")))
    spans = file.where("cnt > 0").select("key", (F.col("cum") - F.col("cnt")).alias("from"), F.col("cum").alias("to"))
    # the file is of fixed size; windows are few, so each looks through it
    found = spans.join(F.broadcast(aimed), (F.col("from") <= F.col("rank")) & (F.col("rank") < F.col("to")))
    centred = hilbert_cell(found, "key", h).withColumns({"cx": (F.col("ci") + F.col("u3")) / float(1 << h), "cy": (F.col("cj") + F.col("u4")) / float(1 << h)})
    return _shaped(centred)


def literal_windows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """``rows`` of (qid, qxl, qyl, qxh, qyh)."""
    return spark.createDataFrame(rows, "qid long, qxl double, qyl double, qxh double, qyh double")


def read_windows(spark: SparkSession, path: str, form: str = "csv") -> DataFrame:
    """User workloads from CSV (with a header) or JSON lines."""
    schema = "qid long, qxl double, qyl double, qxh double, qyh double"
    reader = spark.read.schema(schema)
    return reader.csv(path, header=True) if form == "csv" else reader.json(path)
