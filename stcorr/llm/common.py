"""Reading the tables, shared folders and small checks that all operators here use."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """A new folder below ``spark.checkpoint.dir``.

    A session without that setting gets a default only where driver and executors are one machine (``local``, as in
    tests); on a cluster that folder would differ from machine to machine, so there it is an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = current.get() if current.isDefined() else None
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        base = "/tmp/checkpoints"
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def stored(df: DataFrame, files: int | None = None) -> DataFrame:
    """Cuts lineage: writes ``df`` as Parquet in the shared folder and reads it back, with its own schema.

    ``files``: deals a table that is narrow but comes from many tasks to so many files first. ``discard`` deletes
    what no later step reads.
    """
    path = shared_dir(df.sparkSession)
    (df.repartition(files) if files else df).write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes the folders of ``stored`` tables that no plan still to run reads."""
    for df in tables:
        spark = df.sparkSession
        path = spark._jvm.org.apache.hadoop.fs.Path(df._stored_at)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def files_for(rows: int, per_file: int = 100_000) -> int:
    """Files of narrow tables with a few rows per document: their number follows the documents."""
    return 3 + -(-rows // per_file)


def without(df: DataFrame, *names: str) -> DataFrame:
    """Drops columns of ``df`` that would clash with result columns."""
    return df.drop(*[c for c in df.columns if c in names])


def text_or_empty(name: str = "text"):
    return F.coalesce(F.col(name), F.lit(""))


def most_common(docs: DataFrame, column: str, most: int) -> list[str]:
    """The ``most`` values of ``column`` that stand in the most rows (of equals the least), without null; reads that column only."""
    counted = docs.where(F.col(column).isNotNull()).groupBy(column).agg(F.count("*").alias("_n"))
    return [r[column] for r in counted.orderBy(F.desc("_n"), column).limit(most).collect()]


def bounded(rows: int, width: int, limit_bytes: int = 64 << 20) -> bool:
    """Whether ``rows`` rows of ``width`` bytes, as a hash table in memory holds them, may be broadcast."""
    return rows * width <= limit_bytes


def held_out(divisor: int, rest: int):
    """crc32 of the id as text, modulo ``divisor``, equals ``rest``; a null id counts as the empty string."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % divisor == rest
