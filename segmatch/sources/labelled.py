"""A Python data source of record templates: which dictionary entries a labelled record takes, and how it is changed.

``spark.read.format("segmatch_templates")`` with the options ``records``, ``title``, ``author`` and ``venue`` (sizes of the
dictionaries) and ``partitions``; each partition makes a run of records by arithmetic, so any share can be made anew.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "k long, title_rid long, author_rid long, venue_rid long, author_first boolean, change int"
#: Steps through the dictionaries; fixed values of the workload.
FACTORS = {"title": 7919, "author": 104729, "venue": 31}


class Run(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class TemplateReader(DataSourceReader):
    def __init__(self, options: dict):
        self.records = int(options.get("records", 500))
        self.parts = max(1, int(options.get("partitions", 4)))
        self.sizes = {d: max(1, int(options[d])) for d in FACTORS}

    def partitions(self) -> list[Run]:
        cuts = [self.records * i // self.parts for i in range(self.parts + 1)]
        return [Run(a, b) for a, b in zip(cuts, cuts[1:], strict=False)]

    def read(self, run: Run) -> Iterator[tuple]:
        for k in range(run.first, run.last):
            yield k, *(k * FACTORS[d] % self.sizes[d] + 1 for d in ("title", "author", "venue")), k % 2 == 0, k % 5


class Templates(DataSource):
    @classmethod
    def name(cls) -> str:
        return "segmatch_templates"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> TemplateReader:
        return TemplateReader(self.options)


def templates(spark: SparkSession, records: int, sizes: dict[str, int], partitions: int = 4) -> DataFrame:
    spark.dataSource.register(Templates)
    reader = spark.read.format("segmatch_templates").option("records", records).option("partitions", partitions)
    for d in FACTORS:
        reader = reader.option(d, sizes[d])
    return reader.load()
