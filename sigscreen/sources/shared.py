"""Tables written to the folder that all executors share, in the place of lineage."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_paths: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where it is unset, a folder of this machine, which only a local master may use."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return where or "file:///tmp/checkpoints"


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` written as Parquet below the shared folder and read again, which cuts its lineage."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.parquet(path)
    _paths.append(path)
    return spark.read.schema(schema).parquet(path)


#: By rows only, a batch has 10,000 rows for Python and 4,096 from Parquet, of whatever size their contents are.
SMALL = {"spark.sql.execution.arrow.maxBytesPerBatch": "4m", "spark.sql.execution.arrow.maxRecordsPerBatch": "2000", "spark.sql.parquet.columnarReaderBatchSize": "512"}


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """What is written inside holds contents in small batches: executor and Python worker have a few of them each."""
    before = {k: spark.conf.get(k, None) for k in SMALL}
    try:
        for k, v in SMALL.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def drop_written(spark: SparkSession) -> int:
    """Deletes all tables that this process has written; frames that read them are of no use afterwards."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    gone = 0
    while _paths:
        path = jvm.org.apache.hadoop.fs.Path(_paths.pop())
        gone += path.getFileSystem(conf).delete(path, True)
    return gone


@atexit.register
def _at_exit() -> None:
    # runs before Spark's own exit, unless the session has ended already
    spark = SparkSession.getActiveSession() if _paths else None
    if spark is not None and spark.sparkContext._jsc is not None:
        drop_written(spark)
