"""A data source for files of gold labels: one `work_id<TAB>date` in each line, `#` begins a comment."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class GoldLabels(DataSource):
    """spark.read.format("goldlabels").option("paths", "a.tsv,b.tsv"): one partition for each file that tasks can open."""

    @classmethod
    def name(cls) -> str:
        return "goldlabels"

    def schema(self) -> str:
        return "work_id long, gold string, file string"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.paths = [p for p in options.get("paths", "").split(",") if p]

    def partitions(self):
        return [InputPartition(p) for p in self.paths]

    def read(self, partition):
        with open(partition.value, encoding="utf-8") as f:
            for line in f:
                if line.strip() and not line.startswith("#"):
                    work, date = line.rstrip("\n").split("\t")[:2]
                    yield int(work), date, partition.value
