"""Tables in the folder that all executors share: cut lineage, and survive lost executors. Those that only a later step needs are
dropped after it."""

from __future__ import annotations

import gc
import tempfile
import uuid
import weakref

from pyspark.sql import DataFrame, SparkSession

#: Where tables of this process lie, by the identity of their DataFrame.
_places: dict[int, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """From the session. Only a session without executors of its own may do without one."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    master = spark.conf.get("spark.master", "")
    if master.startswith("local") and "cluster" not in master:
        return f"file://{tempfile.gettempdir()}/checkpoints"
    raise ValueError("spark.checkpoint.dir must name a folder that all executors share")


def stored(df: DataFrame, name: str) -> DataFrame:
    spark, schema = df.sparkSession, df.schema
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    table = spark.read.schema(schema).parquet(path)
    _places[id(table)] = path
    weakref.finalize(table, _places.pop, id(table), None)
    release(spark)
    return table


def drop(*tables: DataFrame) -> None:
    """Delete tables that `stored` has just written, when all that was made of them is stored itself."""
    for table in tables:
        path, context = _places.pop(id(table)), table.sparkSession.sparkContext
        where = context._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(context._jsc.hadoopConfiguration()).delete(where, True)
    if tables:
        release(tables[0].sparkSession)


def release(spark: SparkSession) -> None:
    """Let shuffle files of steps that are over go now: Spark deletes them when the driver's JVM has collected what refers to them."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
