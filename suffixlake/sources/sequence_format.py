"""A data source for FASTA-like files: ``spark.read.format('sequence').load(path)`` after registration.

A file is cut into byte ranges; a range reads the records whose header starts in it, so large files are read in parallel.
"""

from __future__ import annotations

from collections.abc import Iterator
from pathlib import Path

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

RANGE_BYTES = 16 << 20


class ByteRange(InputPartition):
    def __init__(self, path: str, start: int, stop: int):
        self.path, self.start, self.stop = path, start, stop


class SequenceSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "sequence"

    def schema(self) -> str:
        return "name string, symbols string, n bigint"

    def reader(self, schema) -> DataSourceReader:
        return SequenceReader(self.options)


class SequenceReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.size = options["path"].removeprefix("file://"), int(options.get("rangebytes", RANGE_BYTES))

    def partitions(self) -> list[ByteRange]:
        p = Path(self.path)
        files = sorted(x for x in p.iterdir() if x.is_file()) if p.is_dir() else [p]
        return [ByteRange(str(f), a, min(a + self.size, f.stat().st_size)) for f in files for a in range(0, max(1, f.stat().st_size), self.size)]

    def read(self, part: ByteRange) -> Iterator[tuple]:
        with open(part.path, "rb") as f:
            at = part.start
            if at:
                f.seek(at - 1)
                at += len(f.readline()) - 1  # the line that the range starts in belongs to the range before
            name, lines = None, []
            while True:
                f.seek(at)
                line = f.readline()
                if not line or (line.startswith(b">") and at >= part.stop):
                    break
                at += len(line)
                if line.startswith(b">"):
                    if name is not None:
                        s = b"".join(lines).decode()
                        yield name, s, len(s)
                    name, lines = line[1:].strip().decode(), []
                elif name is not None:
                    lines.append(line.strip())
            if name is not None:
                s = b"".join(lines).decode()
                yield name, s, len(s)


def register_sequence_source(spark: SparkSession) -> None:
    spark.dataSource.register(SequenceSource)
