"""Tables in and out, checkpoints, and results kept for the life of a session."""

from __future__ import annotations

import gc
import tempfile
import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Most rows that are sent to all tasks without asking Spark.
MOST_BROADCAST = 100_000


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut the lineage in the cluster's shared folder; a folder of its own is set only in local tests."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        shared = context.getConf().get("spark.checkpoint.dir")
        if shared is None and not context.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(shared or tempfile.mkdtemp(prefix="segdedup-checkpoints-"))
    return df.checkpoint(eager=True)


_KEPT: dict[tuple, DataFrame] = {}


def kept(spark: SparkSession, key: tuple, build: Callable[[], DataFrame]) -> DataFrame:
    """A frame worked out once per application and cached (recomputed if a copy is lost)."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _KEPT:
        _KEPT[full] = build().persist()
    return _KEPT[full]


def freed(spark: SparkSession) -> None:
    """What was shuffled for frames that nothing refers to any more goes from the disk now, not when the driver next needs memory."""
    for _ in range(2):  # what holds a frame's shuffles is itself found free by the first collection only
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.5)


@contextmanager
def dropping(spark: SparkSession) -> Iterator[None]:
    """Frames made inside leave no shuffle files once their action is over; what is cached keeps its own."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.set(name, before) if before is not None else spark.conf.unset(name)


def written(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """A frame as compressed columns in the cluster's shared folder, and where; the caller drops it with ``removed``."""
    from segdedup.streaming.ingest import shared_folder

    folder = shared_folder(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(folder)
    return df.sparkSession.read.schema(df.schema).parquet(folder), folder


def removed(spark: SparkSession, folder: str) -> None:
    """A folder of ``written``."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def settled(df: DataFrame) -> DataFrame:
    """A result of a few rows, worked out now; what was shuffled for it can go before more is begun."""
    rows, session = df.collect(), df.sparkSession
    schema = df.schema
    del df
    freed(session)
    return session.createDataFrame(rows, schema)


def write_manifests(manifests: DataFrame, name: str, buckets: int = 64) -> None:
    """Manifests as a table bucketed by segment, so that champions meet them without a shuffle."""
    manifests.write.mode("overwrite").bucketBy(buckets, "seg_id").sortBy("seg_id").option("compression", "zstd").saveAsTable(name)


def write_index(index: DataFrame, path: str, bits: int = 0) -> None:
    """The hook index by a prefix of the hook after the sampled bits: updates rewrite few folders."""
    from pyspark.sql import functions as F

    prefix = F.hex(F.substring("hook", 1 + -(-bits // 8), 1))
    index.withColumn("hook_prefix", prefix).write.mode("overwrite").partitionBy("hook_prefix").option("compression", "zstd").parquet(path)
