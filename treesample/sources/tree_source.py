"""A Python data source ``tree``: node rows from a folder of markup files, one document for each file.

The folder must be one that all executors see (a local or mounted path); other stores are read with
``tree_from_markup`` over Spark's own readers."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .markup import SPAN, parse

SCHEMA = "doc_id long, node_id long, parent_id long, tag string, kind string, level int, value string, anc array<long>, anc_tags array<string>, label_path string"


class _Files(InputPartition):
    def __init__(self, files: list[tuple[int, str]]):
        self.files = files


class TreeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.folder, self.xml = options["path"], options.get("xml", "false").lower() == "true"
        self.per_task = int(options.get("filesPerTask", 64))

    def partitions(self) -> list[InputPartition]:
        names = sorted(n for n in os.listdir(self.folder) if not n.startswith((".", "_")))
        every = list(enumerate(os.path.join(self.folder, n) for n in names))
        return [_Files(every[i : i + self.per_task]) for i in range(0, len(every), self.per_task)] or [_Files([])]

    def read(self, partition: _Files) -> Iterator[tuple]:
        for doc, path in partition.files:
            with open(path, encoding="utf-8", errors="replace") as f:
                body = f.read()
            anc, tags = [doc * SPAN], ["document"]
            yield doc, anc[0], None, "document", "element", 0, None, anc, tags, "/document"
            for place, (kind, tag, depth, value) in enumerate(parse(body, self.xml), 1):
                anc, tags = [*anc[: depth + 1], doc * SPAN + place], [*tags[: depth + 1], tag]
                yield doc, anc[-1], anc[-2], tag, kind, len(anc) - 1, value, anc, tags, "/" + "/".join(tags)


class TreeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "tree"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> TreeReader:
        return TreeReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(TreeSource)
