"""Readers and writers of open-data formats, a relational sink, and a generator source for common causes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def read_csv(spark: SparkSession, path: str) -> DataFrame:
    """A published CSV table with a header; types are inferred from all rows."""
    return spark.read.option("header", True).option("inferSchema", True).csv(path)


def read_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.json(path)


def write_csv(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").option("header", True).csv(path)


def write_json(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").json(path)


def write_partitioned(df: DataFrame, path: str, by: list[str]) -> None:
    df.write.mode("overwrite").partitionBy(*by).parquet(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str | None = None, low: int = 0, high: int = 0, parts: int = 1, **options: str) -> DataFrame:
    """A relational table, in ``parts`` ranges of a numeric column; the driver jar is the caller's."""
    reader = spark.read.format("jdbc").option("url", url).option("dbtable", table).options(**options)
    if column is not None:
        reader = reader.option("partitionColumn", column).option("lowerBound", low).option("upperBound", high).option("numPartitions", parts)
    return reader.load()


def write_jdbc(df: DataFrame, url: str, table: str, **options: str) -> None:
    df.write.format("jdbc").option("url", url).option("dbtable", table).options(**options).mode("append").save()


class _Range(InputPartition):
    def __init__(self, low: int, high: int):
        super().__init__(low)
        self.low, self.high = low, high


class CommonCause(DataSource):
    """``format("common_cause")``: effects of one cause per group, as cells (unit, ds, var, v).

    Options: effects (tables per group), groups, units, noise. Values come from a hash of group, unit and table, so any
    part can be made again alone.
    """

    @classmethod
    def name(cls) -> str:
        return "common_cause"

    def schema(self) -> str:
        return "unit string, ds string, var string, v double"

    def reader(self, schema):
        return _CommonCauseReader(self.options)


class _CommonCauseReader(DataSourceReader):
    def __init__(self, options):
        self.k, self.groups, self.units = int(options.get("effects", 5)), int(options.get("groups", 2)), int(options.get("units", 200))
        self.noise = float(options.get("noise", 0.5))

    def partitions(self):
        step = max(1, self.units // 4)
        return [_Range(a, min(a + step, self.units)) for a in range(0, self.units, step)]

    def read(self, partition):
        import hashlib

        def h(*key: object) -> float:
            return (int.from_bytes(hashlib.md5("#".join(map(str, key)).encode()).digest()[:4], "big") / 2**32 - 0.5) * 12**0.5

        for u in range(partition.low, partition.high):
            for g in range(self.groups):
                cause = h("z", g, u)
                for i in range(self.k):
                    yield f"u{u:06d}", f"g{g}t{i}", "v", cause + self.noise * h("e", g, i, u)


def register_sources(spark: SparkSession) -> None:
    spark.dataSource.register(CommonCause)
