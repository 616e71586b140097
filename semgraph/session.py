"""Sessions, the shared folder and staged tables.

Iterative plans are cut by *staged tables*: Parquet written through Spark's commit protocol into the
folder named by ``spark.checkpoint.dir``. Unlike ``checkpoint()`` the plan is computed once, and unlike a
local checkpoint the files outlive every executor.
"""

from __future__ import annotations

import os
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def local_session(cores: int | str = 4, **conf: str) -> SparkSession:
    """A session for tests and the bench; clusters bring their own."""
    base = {
        "spark.sql.shuffle.partitions": "8",
        "spark.sql.adaptive.enabled": "true",
        "spark.sql.session.timeZone": "UTC",
        "spark.ui.enabled": "false",
        "spark.driver.host": "127.0.0.1",
        "spark.driver.memory": "6g",
        "spark.checkpoint.dir": "file://" + tempfile.mkdtemp(prefix="semgraph-"),
    }
    return SparkSession.builder.master(f"local[{cores}]").config(map=base | conf).getOrCreate()


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or where it is unset one in the warehouse."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    return (named or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/staged").rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def stage_table(df: DataFrame, name: str = "stage") -> DataFrame:
    """Write once, read back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def drop_staged(df: DataFrame) -> None:
    """Delete the folders behind staged tables that nothing reads any more; other inputs are left alone."""
    spark = df.sparkSession
    home = shared_dir(spark)
    jvm = spark.sparkContext._jvm
    for folder in {re.sub("(/[^/]+=[^/]*)+$", "", os.path.dirname(f)) for f in df.inputFiles()}:  # without the folders of partitions
        if os.path.basename(os.path.dirname(folder)) == os.path.basename(home):
            path = jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")
