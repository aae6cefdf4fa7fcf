"""``vecbin``: little-endian vector files, each row its dimension (int32) and so many float32.

A data source for Spark: rows split by offset into partitions. The schema is
(id, vec); ids number the rows of the file. Written files hold what was read.
"""

from __future__ import annotations

import os
import struct

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Span(InputPartition):
    def __init__(self, path: str, first: int, rows: int, d: int):
        self.path, self.first, self.rows, self.d = path, first, rows, d


class VecReader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"]
        self.rows_each = int(options.get("rows", "65536"))

    def partitions(self):
        size = os.path.getsize(self.path)
        if not size:
            return [Span(self.path, 0, 0, 0)]
        with open(self.path, "rb") as file:
            d = struct.unpack("<i", file.read(4))[0]
        n = size // (4 + 4 * d)
        return [Span(self.path, k, min(self.rows_each, n - k), d) for k in range(0, n, self.rows_each)]

    def read(self, part):
        if not part.rows:
            return
        width = 4 + 4 * part.d
        with open(part.path, "rb") as file:
            file.seek(part.first * width)
            raw = np.frombuffer(file.read(part.rows * width), np.uint8).reshape(part.rows, width)
        vec = raw[:, 4:].copy().view("<f4")
        for k in range(part.rows):
            yield part.first + k, vec[k].tolist()


class VecSource(DataSource):
    @classmethod
    def name(cls):
        return "vecbin"

    def schema(self):
        return "id long, vec array<float>"

    def reader(self, schema):
        return VecReader(self.options)


def register(spark) -> None:
    spark.dataSource.register(VecSource)


def write(data: DataFrame, path: str, d: int) -> int:
    """The rows in order of id, streamed through the driver; returns their number. For interchange of moderate files."""
    n = 0
    with open(path, "wb") as file:
        for r in data.select("id", "vec").orderBy("id").toLocalIterator():
            file.write(struct.pack("<i", d) + np.asarray(r["vec"], "<f4").tobytes())
            n += 1
    return n
