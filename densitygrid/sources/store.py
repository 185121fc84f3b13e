"""Saved density files: a table sorted by cell, with a manifest beside it."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.cd import ARRAYS


def save_sketch(file: DataFrame, path: str, scheme: str, h: int, keys: tuple[str, ...] = ("cj", "ci"), **facts) -> None:
    """Write ``file`` sorted by ``keys`` (range-partitioned, so a probe's row group is found by statistics), then its manifest."""
    parts = max(1, (1 << (2 * h)) // 4_000_000)
    file.repartitionByRange(parts, *keys).sortWithinPartitions(*keys).write.mode("overwrite").parquet(f"{path}/cells")
    manifest = {"scheme": scheme, "h": h, "version": 1, **facts}
    file.sparkSession.range(1).select(F.lit(json.dumps(manifest)).alias("value")).coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load_sketch(spark: SparkSession, path: str) -> tuple[DataFrame, dict]:
    manifest = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    return spark.read.parquet(f"{path}/cells"), manifest


def write_by_curve(items: DataFrame, path: str, rows_a_file: int = 1_000_000) -> None:
    """Data in the order of its curve key: files and row groups are then the leaves of a packed tree."""
    items.repartitionByRange("key").sortWithinPartitions("key").write.option("maxRecordsPerFile", rows_a_file).mode("overwrite").parquet(path)


@dataclass
class CDProbe:
    """One window at a time, without a Spark job: four lookups in the arrays, which hold 4^h cells each."""

    h: int
    arrays: dict

    @classmethod
    def load(cls, file: DataFrame, h: int) -> CDProbe:
        import numpy as np

        rows = file.select("ci", "cj", *ARRAYS).toPandas()  # 4^h rows, whatever the data's size
        out = {}
        for a in ARRAYS:
            grid = np.zeros((1 << h, 1 << h), np.int64)
            grid[rows["ci"], rows["cj"]] = rows[a]
            out[a] = grid
        return cls(h, out)

    def __call__(self, qxl: float, qyl: float, qxh: float, qyh: float) -> int:
        last, g = (1 << self.h) - 1, float(1 << self.h)
        if qxh < 0 or qyh < 0 or qxl > 1 or qyl > 1:
            return 0
        a, b, c, d = (min(last, max(0, int(v * g // 1))) for v in (qxl, qyl, qxh, qyh))
        at = lambda n, i, j: int(self.arrays[n][i, j]) if i >= 0 and j >= 0 else 0
        return at("bs", c, d) - at("be", a - 1, d) - at("us", c, b - 1) + at("ue", a - 1, b - 1)
