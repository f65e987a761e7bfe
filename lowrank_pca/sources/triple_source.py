"""A Python data source for text files of non-zeros: ``row col value`` a line."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class TripleSource(DataSource):
    """``spark.read.format("triples").load(path)``: (row_id, col_id, v) from every file of a local or shared folder."""

    @classmethod
    def name(cls) -> str:
        return "triples"

    def schema(self) -> str:
        return "row_id long, col_id int, v double"

    def reader(self, schema):
        return TripleReader(self.options["path"])


class TripleReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        import glob
        import os

        files = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else [self.path]
        return [InputPartition(f) for f in files]

    def read(self, partition):
        with open(partition.value) as f:
            for line in f:
                if line.strip():
                    row, col, v = line.split()
                    yield int(row), int(col), float(v)
