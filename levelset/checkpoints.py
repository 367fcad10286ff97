"""Lineage cuts that survive lost executors: reliable checkpoints and stored tables in the cluster's shared folder."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Bytes of a row group of a stored table: small enough that a few looked-up keys skip most of a file.
ROW_GROUP = 4 << 20


def shared_checkpoints(spark: SparkSession) -> str:
    """The folder that the session names in ``spark.checkpoint.dir``; one is made only for a local session that sets none."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        named = sc.getConf().get("spark.checkpoint.dir")
        if not named and not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="levelset-checkpoints-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame, eager: bool = True) -> DataFrame:
    """``df`` behind a reliable checkpoint."""
    shared_checkpoints(df.sparkSession)
    return df.checkpoint(eager)


def stored(df: DataFrame, stem: str, buckets: int, *keys: str, row_group: int = ROW_GROUP) -> DataFrame:
    """``df`` as Parquet in the shared folder, dealt into ``buckets`` by ``keys`` and sorted by them.

    Columns that a reader does not name are not read, row groups without a looked-up key are skipped,
    and joins on the keys need no exchange of this side.
    """
    spark, name = df.sparkSession, f"levelset_{stem}_{uuid.uuid4().hex}"
    folder = shared_checkpoints(spark)
    dealt = df.repartition(buckets, *keys)
    dealt.write.format("parquet").option("path", f"{folder}/{name}").option("parquet.block.size", row_group).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
    return spark.table(name)
