"""Files in other formats, partitioned and bucketed tables, and a data source that makes documents."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from ..stages import shared_dir

#: Options with which a format gives back what was written: line breaks, quotes and empty texts included.
EXACT = {
    "csv": {"header": "true", "multiLine": "true", "quote": '"', "escape": '"', "emptyValue": '""', "ignoreLeadingWhiteSpace": "false", "ignoreTrailingWhiteSpace": "false", "lineSep": "\n"},
    "json": {"ignoreNullFields": "false"},
    "text": {},
    "parquet": {},
}


def through(df: DataFrame, kind: str, by: list[str] | None = None) -> DataFrame:
    """Write in one of the formats, in folders by the columns ``by``, and read back with the same columns."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/files/{kind}-{uuid.uuid4().hex}"
    writer = df.write.format(kind).options(**EXACT[kind])
    (writer.partitionBy(*by) if by else writer).save(path)
    return spark.read.format(kind).options(**EXACT[kind]).schema(df.schema).load(path).select(*df.columns)


def bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """A table of the warehouse, dealt into buckets by its key and sorted in them."""
    spark = df.sparkSession
    full = f"{name}_{uuid.uuid4().hex}"
    df.repartition(buckets, key).write.bucketBy(buckets, key).sortBy(key).format("parquet").option("path", f"{shared_dir(spark)}/files/{full}").saveAsTable(full)
    return spark.table(full)


class MadeCorpus(DataSource):
    """doc_id, outlet, pub_rank and words of made documents; rows, outlets, words and partitions are options."""

    @classmethod
    def name(cls) -> str:
        return "made_corpus"

    def schema(self) -> str:
        return "doc_id long, outlet string, pub_rank long, words array<string>"

    def reader(self, schema: StructType) -> DataSourceReader:
        return MadeReader({k: int(self.options.get(k, v)) for k, v in (("rows", 100), ("outlets", 10), ("words", 50), ("partitions", 4), ("seed", 1))})


class Stretch(InputPartition):
    def __init__(self, low: int, high: int):
        super().__init__(low)
        self.low, self.high = low, high


class MadeReader(DataSourceReader):
    def __init__(self, settings: dict[str, int]):
        self.settings = settings

    def partitions(self) -> list[Stretch]:
        n, k = self.settings["rows"], max(1, self.settings["partitions"])
        return [Stretch(n * i // k, n * (i + 1) // k) for i in range(k)]

    def read(self, partition: Stretch):
        import random

        for i in range(partition.low, partition.high):
            rng = random.Random(self.settings["seed"] * 1_000_003 + i)
            yield i, f"n{i % self.settings['outlets']}", i, [f"w{rng.randrange(1000)}" for _ in range(self.settings["words"])]


def register(spark: SparkSession) -> None:
    spark.dataSource.register(MadeCorpus)
