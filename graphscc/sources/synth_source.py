"""Synthetic graphs as a table source: spark.read.format("synthgraph").option("parts", "cycle:12,cycle:12,tree:3")."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

CHUNK = 1 << 16


class Stretch(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


def parsed(text: str) -> list[tuple[str, int]]:
    return [(kind.strip(), int(size)) for kind, size in (part.split(":") for part in text.split(","))]


class SynthGraphSource(DataSource):
    """Edges of a parallel composition, made in ranges of states: no shuffle and no input."""

    @classmethod
    def name(cls) -> str:
        return "synthgraph"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> SynthGraphReader:
        return SynthGraphReader(parsed(self.options["parts"]), int(self.options.get("partitions", "8")))


class SynthGraphReader(DataSourceReader):
    def __init__(self, parts: list[tuple[str, int]], partitions: int):
        self.parts, self.count = parts, max(1, partitions)

    def partitions(self) -> list[Stretch]:
        from graphscc.sources.synth import states

        n = states(self.parts)
        cuts = [n * i // self.count for i in range(self.count + 1)]
        return [Stretch(a, b) for a, b in zip(cuts, cuts[1:]) if a < b]

    def read(self, partition: Stretch) -> Iterator[pa.RecordBatch]:
        import numpy as np

        from graphscc.sources.synth import part_size

        for first in range(partition.first, partition.last, CHUNK):
            ids = np.arange(first, min(first + CHUNK, partition.last), dtype=np.int64)
            src, dst, stride = [], [], 1
            for part in self.parts:
                n = part_size(part)
                digit = ids // stride % n
                if part[0] == "tree":
                    targets = [(2 * digit + c, 2 * digit + c < n) for c in (1, 2)]
                elif part[0] == "line":
                    targets = [(digit + 1, digit + 1 < n)]
                else:
                    targets = [((digit + 1) % n, np.ones(len(ids), dtype=bool))]
                for to, valid in targets:
                    src.append(ids[valid])
                    dst.append((ids + (to - digit) * stride)[valid])
                stride *= n
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(src)), pa.array(np.concatenate(dst))], ["src", "dst"])


def register(spark) -> None:
    spark.dataSource.register(SynthGraphSource)
