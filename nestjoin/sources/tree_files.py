"""A data source of tree files: every file of a folder is a document, its elements are rows.

`spark.dataSource.register(NestedElements)`, then `spark.read.format("nested_elements").option("unclosed", "implied").load(folder)`.
"""

from __future__ import annotations

import glob
import os

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StringType, StructField, StructType

from nestjoin.sources.dom import ELEMENT, number_tokens, tokens_of

#: Bytes of files that one task reads about.
SPLIT_BYTES = 32 << 20


class Files(InputPartition):
    """Files of one task with the number of the first; documents are numbered in order of their names."""

    def __init__(self, first: int, paths: list[str]):
        self.first, self.paths = first, paths


class NestedElements(DataSource):
    @classmethod
    def name(cls) -> str:
        return "nested_elements"

    def schema(self) -> StructType:
        return StructType([*ELEMENT, StructField("file", StringType())])

    def reader(self, schema: StructType) -> DataSourceReader:
        return ElementReader(self.options)


class ElementReader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.unclosed = options["path"], options.get("unclosed", "enclosing")

    def partitions(self) -> list[Files]:
        """Files in order of name, cut where a task's bytes are full. The folder must be one that all machines see."""
        paths = sorted(p for p in glob.glob(os.path.join(self.path, "*")) if os.path.isfile(p))
        out, held, size = [], [], 0
        for n, p in enumerate(paths):
            held.append(p)
            size += os.path.getsize(p)
            if size >= SPLIT_BYTES or n == len(paths) - 1:
                out.append(Files(n - len(held) + 1, held))
                held, size = [], 0
        return out or [Files(0, [])]

    def read(self, partition: Files):
        for n, p in enumerate(partition.paths, partition.first):
            with open(p, encoding="utf-8", errors="replace") as f:
                for element in number_tokens(tokens_of(f.read()), self.unclosed):
                    yield (n, *element, os.path.basename(p))
