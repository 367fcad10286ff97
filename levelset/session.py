"""Sessions for tests and benchmarks, and the settings of the level loop."""

from __future__ import annotations

from contextlib import contextmanager

from pyspark.sql import SparkSession

#: In the loop every plan has one known exchange: adaptive execution would forget the partitioning of
#: checkpointed state, and the runtime Bloom filter would scan the whole adjacency for a tiny frontier.
#: Literal keys of a look-up reach the row groups up to the third setting's number, and stored tables keep their
#: dealing in every plan.
LOOP = {"spark.sql.adaptive.enabled": "false", "spark.sql.optimizer.runtime.bloomFilter.enabled": "false", "spark.sql.parquet.pushdown.inFilterThreshold": "1024", "spark.sql.sources.bucketing.autoBucketedScan.enabled": "false"}


def local_session(cpus: str = "*", partitions: int = 8, memory: str = "8g") -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", memory)
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


@contextmanager
def loop_settings(spark: SparkSession):
    """The loop's runtime settings, and the session's own afterwards."""
    before = {k: spark.conf.get(k) for k in LOOP}
    for k, v in LOOP.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
