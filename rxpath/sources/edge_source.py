"""Edge lists as a Spark data source: text files of `src label dst` lines, one partition for each run of a file, labels by dictionary.

    register(spark)
    spark.read.format("rx_edges").option("paths", "a.tsv,b.tsv").load()

A line that is blank or starts with # is skipped. With the option `labels` (comma-separated, in order) the column label_id is
the place of the label in it, null for others; without it, null. With the option `only`, lines
of other labels are left out where they are read. Files must be readable by the executors' Python.
"""

from __future__ import annotations

import os

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: Bytes of a file that one partition reads.
RUN = 64 << 20


class EdgeListSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "rx_edges"

    def schema(self) -> str:
        return "src BIGINT, label STRING, dst BIGINT, label_id INT"

    def reader(self, schema) -> EdgeListReader:
        return EdgeListReader(self.options)


class _Run(InputPartition):
    def __init__(self, path: str, start: int, stop: int):
        self.path, self.start, self.stop = path, start, stop


class EdgeListReader(DataSourceReader):
    def __init__(self, options):
        self.paths = [p for p in (options.get("paths") or options.get("path") or "").split(",") if p]
        self.sep = options.get("sep", "\t")
        labels = [x for x in options.get("labels", "").split(",") if x]
        self.ids = {x: i for i, x in enumerate(labels)}
        self.only = options.get("only")

    def partitions(self):
        return [_Run(p, at, min(at + RUN, size)) for p in self.paths for size in [os.path.getsize(p)] for at in range(0, size, RUN)]

    def read(self, run):
        with open(run.path, "rb") as f:
            # a run has the lines that start in it
            f.seek(max(0, run.start - 1))
            if run.start:
                f.readline()
            while f.tell() < run.stop and (line := f.readline()):
                text = line.decode().strip()
                if not text or text.startswith("#"):
                    continue
                src, label, dst = text.split(self.sep)
                if self.only is None or label == self.only:
                    yield int(src), label, int(dst), self.ids.get(label)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeListSource)
