"""Tables cut from their lineage: written to the folder that all executors share, and read back."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a folder of our own only where none is set, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="infoclust-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def settled(df: DataFrame, name: str = "table") -> DataFrame:
    """df written as Parquet and read back; later steps don't compute it again and survive lost executors."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back._settled_path = path
    return back


def unsettled(df: DataFrame) -> None:
    """Delete the files of a table made by settled(), which nothing may read any more."""
    jvm = df.sparkSession._jvm
    path = jvm.org.apache.hadoop.fs.Path(df._settled_path)
    path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def numbered(df: DataFrame, by: list[str], name: str) -> DataFrame:
    """df with `name`: 0, 1, ... in the order of `by`. Rows are sorted by ranges in many tasks; only a count a task meets."""
    from pyspark.sql import Window
    from pyspark.sql import functions as F

    dealt = settled(df.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("_at", F.monotonically_increasing_id()), "numbered")
    dealt = dealt.withColumn("_part", F.shiftright("_at", 33))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = dealt.groupBy("_part").agg(F.count("*").alias("_n")).select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_above"))
    return dealt.join(F.broadcast(sizes), "_part").withColumn(name, F.col("_above") + F.col("_at").bitwiseAND((1 << 33) - 1)).drop("_at", "_part", "_above")
