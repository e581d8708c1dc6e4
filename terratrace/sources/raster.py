"""A Python data source for text rasters: spark.read.format("text_raster").load(path).

Lines ``row-number: z z z ...``; a cell of -9999 is void.  Each file is one
partition; paths must be readable by the executors' Python, so stores that only
Spark reads need terratrace.sources.maps.read_text_raster instead.
"""

from __future__ import annotations

import glob
import os
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class RasterReader(DataSourceReader):
    def __init__(self, path: str, void: str):
        self.path, self.void = path, void

    def partitions(self) -> list[InputPartition]:
        names = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else [self.path]
        return [InputPartition(n) for n in names]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        with open(partition.value) as f:
            for line in f:
                x, colon, rest = line.partition(":")
                if colon:
                    for y, z in enumerate(rest.split(), 1):
                        if z != self.void:
                            yield int(x), y, float(z)


class TextRaster(DataSource):
    @classmethod
    def name(cls) -> str:
        return "text_raster"

    def schema(self) -> str:
        return "x int, y int, z double"

    def reader(self, schema) -> DataSourceReader:
        return RasterReader(self.options["path"], self.options.get("void", "-9999"))
