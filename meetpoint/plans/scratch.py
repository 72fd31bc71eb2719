"""Tables that cut lineage, written where every executor can read them.

Iterative operators must not rely on one executor's copy of an intermediate result.  They write it as
Parquet below the folder named by ``spark.checkpoint.dir``; a lost executor then costs only its running tasks.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The shared folder of this session: ``spark.checkpoint.dir`` if it is set.

    Where it is unset, a local-mode session (tests) gets a temporary folder; a cluster session gets a folder below
    the warehouse, which executors share.
    """
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        named = context.getCheckpointDir()
    if not named:
        if context.master.startswith("local[") or context.master == "local":
            named = "file://" + tempfile.mkdtemp(prefix="meetpoint-")
            context.setCheckpointDir(named)
        else:
            named = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_meetpoint_scratch"
    return named.rstrip("/")


def _app_root(spark: SparkSession) -> str:
    return f"{shared_root(spark)}/meetpoint/{spark.sparkContext.applicationId}"


def materialise(df: DataFrame, label: str = "t") -> DataFrame:
    """Write ``df`` to the shared folder once and return it as a table scan with the same schema."""
    spark = df.sparkSession
    path = f"{_app_root(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def clean(spark: SparkSession) -> None:
    """Remove this application's scratch tables; call it once no result that reads them is needed any more."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(_app_root(spark))
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
