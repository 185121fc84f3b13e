"""A Python data source of query windows: ``spark.read.format('spatial_windows').option('n', 1000).load()``."""

from __future__ import annotations

import math
import sys
from collections.abc import Iterator

from pyspark import cloudpickle
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

PRIME = (1 << 31) - 1


def _draw(qid: int, k: int, seed: int) -> float:
    x = (48271 * qid + 69621 * k + seed) % PRIME
    for _ in range(3):
        x = (x * x + 12345 + k) % PRIME
    return x / PRIME


class Span(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class WindowReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.seed, self.parts = (int(options.get(k, d)) for k, d in (("n", "1000"), ("seed", "7"), ("partitions", "4")))

    def partitions(self) -> list[Span]:
        edges = [self.n * k // self.parts for k in range(self.parts + 1)]
        return [Span(a, b) for a, b in zip(edges, edges[1:], strict=False)]

    def read(self, partition: Span) -> Iterator[tuple]:
        for qid in range(partition.start, partition.stop):
            aspect, area = 0.33 + _draw(qid, 1, self.seed) * (3.0 - 0.33), 0.001 + _draw(qid, 2, self.seed) * (0.25 - 0.001)
            w, h = math.sqrt(area * aspect), math.sqrt(area / aspect)
            cx, cy = _draw(qid, 3, self.seed), _draw(qid, 4, self.seed)
            yield (qid, *(min(1.0, max(0.0, e)) for e in (cx - w / 2, cy - h / 2, cx + w / 2, cy + h / 2)))


class SpatialWindows(DataSource):
    @classmethod
    def name(cls) -> str:
        return "spatial_windows"

    def schema(self) -> str:
        return "qid long, qxl double, qyl double, qxh double, qyh double"

    def reader(self, schema) -> WindowReader:
        return WindowReader(self.options)


# executors need not be able to import this package
cloudpickle.register_pickle_by_value(sys.modules[__name__])
