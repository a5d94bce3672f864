"""``graphcsv``: the graph CSV as a Python data source; a task reads one file."""

from __future__ import annotations

import glob
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from patternspark.sources.csv import ESCAPES


def plain(value: str) -> str | None:
    """A written value again: empty is absent, ``\\e`` the empty string."""
    if value in ("", "\\e"):
        return None if value == "" else ""
    for raw, safe in reversed(ESCAPES):
        value = value.replace(safe, raw)
    return value


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.options = options

    def partitions(self) -> list[_File]:
        kind, label = self.options.get("kind", "vertices"), self.options["label"]
        return [_File(f) for f in sorted(glob.glob(f"{self.options['path']}/{kind}/{label}/part-*"))] or [_File("")]

    def read(self, partition: _File) -> Iterator[tuple]:
        edge = self.options.get("kind", "vertices") == "edges"
        if not partition.path:
            return
        with open(partition.path, encoding="utf-8", newline="\n") as f:
            for line in f:
                head, label, graphs, *rest = line.rstrip("\n").split(";")
                ids = [int(x) for x in graphs.strip("[]").split(",") if x]
                props = [plain(x) for x in rest[-1].split("|")] if rest and rest[-1] else []
                ends = (int(rest[0]), int(rest[1])) if edge else (None, None)
                yield (int(head), label, ids, *ends, props)


class GraphCsvSource(DataSource):
    """Options: path (a local or mounted folder), kind (vertices or edges), label."""

    @classmethod
    def name(cls) -> str:
        return "graphcsv"

    def schema(self) -> str:
        return "id bigint, label string, graph_ids array<bigint>, sid bigint, tid bigint, props array<string>"

    def reader(self, schema) -> _Reader:
        return _Reader(self.options)
