"""Shared scratch space for the training-data operators.

Executors can be lost at any time and share no local disk, so whatever has to outlive a stage is written
below the folder that the cluster names in ``spark.checkpoint.dir`` and read back from there. A folder of our
own is made only when that setting is missing, as in local tests.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """URI of the folder that driver and executors share; sets the checkpoint folder where none is set."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    current = sc._jsc.sc().getCheckpointDir()
    if current.isEmpty():
        sc.setCheckpointDir(named or f"file://{tempfile.mkdtemp(prefix='dupforge-')}")
        current = sc._jsc.sc().getCheckpointDir()
    return (named or current.get()).rstrip("/")


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/dupforge-{spark.sparkContext.applicationId}/{label}-{uuid.uuid4().hex[:12]}"


def stored(df: DataFrame, label: str) -> DataFrame:
    """``df`` written once as Parquet in the shared folder and read again: cuts the lineage, survives lost executors."""
    path = scratch_path(df.sparkSession, label)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def tasks(df: DataFrame, mb: int = 8) -> int:
    """Tasks that the tables below ``df`` need, ``mb`` MB of their bytes each, but two for each core at least.

    A session may ask for many more shuffle partitions than its data fill, and every task that writes leaves a file and, in a local folder,
    starts processes that set its permissions. ``coalesce`` to this number only ever lowers it; a table of unknown size counts as huge.
    """
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    size = sum(int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size()))
    return min(max(-(-size // (mb << 20)), 2 * df.sparkSession.sparkContext.defaultParallelism), (1 << 31) - 1)


def release(spark: SparkSession) -> None:
    """Deletes every scratch table of this application; results that read them can't be read afterwards."""
    jvm, root = spark.sparkContext._jvm, f"{shared_dir(spark)}/dupforge-{spark.sparkContext.applicationId}"
    where = jvm.org.apache.hadoop.fs.Path(root)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
