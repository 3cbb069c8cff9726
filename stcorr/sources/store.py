"""Offline products: cells, postings and profiles as Parquet, and lineage cuts in the shared folder."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder in ``spark.checkpoint.dir``.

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
    return base.rstrip("/")


def checkpointed(df: DataFrame) -> DataFrame:
    """Writes ``df`` to the folder all executors share and reads it back: a lost executor repeats one step only."""
    path = f"{shared_folder(df.sparkSession)}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def _folder(df: DataFrame):
    """The file system and the path of a ``checkpointed`` table."""
    spark = df.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(df._stored_at)
    return path.getFileSystem(spark._jsc.hadoopConfiguration()), path


def stands(df: DataFrame) -> bool:
    """Whether the folder of a ``checkpointed`` table is still there."""
    system, path = _folder(df)
    return system.exists(path)


def discard(*tables: DataFrame) -> None:
    """Deletes the folders of ``checkpointed`` tables that no plan still to run reads."""
    for df in tables:
        system, path = _folder(df)
        system.delete(path, True)


#: Bytes up to which a table is broadcast; a row counts as a hash table holds it.
BROADCAST_BYTES, ROW_BYTES = 64 << 20, 128


def small(df: DataFrame, rows: int, width: int = ROW_BYTES) -> DataFrame:
    """``df`` with a broadcast hint if its checked size allows it; else the planner joins by a shuffle."""
    return F.broadcast(df) if rows * width <= BROADCAST_BYTES else df


def kept(df: DataFrame) -> DataFrame:
    """``df`` stored, once: a table that ``checkpointed`` made is given back as it is."""
    return df if "_stored_at" in df.__dict__ else checkpointed(df)


def sized(df: DataFrame, width: int = ROW_BYTES) -> DataFrame:
    """``df`` stored and counted, with a broadcast hint if that size allows it."""
    df = kept(df)
    return small(df, df.count(), width)


def write_cells(cells: DataFrame, path: str, kind: str, level: str) -> None:
    """Cells of one key kind and level, sorted by unit so that ranges of units skip row groups."""
    cells.sortWithinPartitions("unit").write.mode("overwrite").parquet(f"{path}/kind={kind}/level={level}")


def write_bucketed(cells: DataFrame, table: str, buckets: int = 64) -> None:
    """Cells bucketed and sorted by unit: joins on the unit then need no exchange."""
    cells.write.mode("overwrite").bucketBy(buckets, "unit").sortBy("unit").saveAsTable(table)
