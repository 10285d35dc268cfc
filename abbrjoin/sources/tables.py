"""Reading and writing: tables, dictionaries in several formats, partitioned and bucketed sinks, and a source of planted twins."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def read(spark: SparkSession, sf_dir: str, name: str, columns: tuple[str, ...] | None = None, schema: str | None = None) -> DataFrame:
    """A Parquet table, only the named columns."""
    df = (spark.read.schema(schema) if schema else spark.read).parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, lower: int, upper: int, partitions: int, properties: dict[str, str] | None = None) -> DataFrame:
    """A table of a database, read in ranges of a numeric column. The driver's jar is the cluster's."""
    return spark.read.jdbc(url, table, column=column, lowerBound=lower, upperBound=upper, numPartitions=partitions, properties=properties or {})


def write(df: DataFrame, path: str, partition_by: tuple[str, ...] = (), fmt: str = "parquet", mode: str = "overwrite") -> None:
    df.write.mode(mode).format(fmt).partitionBy(*partition_by).save(path)


def write_bucketed(df: DataFrame, table: str, column: str = "tok", buckets: int = 16) -> DataFrame:
    """A bucketed, sorted table: joins on the column need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, column).sortBy(column).saveAsTable(table)
    return df.sparkSession.table(table)


class TwinSource(DataSource):
    """Clean labels and shortened twins, made by rule: option rows is how many, option first where ids begin."""

    @classmethod
    def name(cls) -> str:
        return "twins"

    def schema(self) -> str:
        return "id long, clean string, messy string"

    def reader(self, schema) -> DataSourceReader:
        return _TwinReader(int(self.options.get("rows", "100")), int(self.options.get("parts", "4")))


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _TwinReader(DataSourceReader):
    WORDS = ("north", "central", "harbour", "garden", "market", "station", "bridge", "college")

    def __init__(self, rows: int, parts: int):
        self.rows, self.parts = rows, parts

    def partitions(self) -> list[InputPartition]:
        cuts = [self.rows * i // self.parts for i in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for i in range(partition.first, partition.last):
            a, b = self.WORDS[i % 8], self.WORDS[i // 8 % 8]
            yield i, f"{a} {b} {i}", f"{a[:3]} {b[0]}{''.join(c for c in b[1:] if c not in 'aeiou')} {i}"
