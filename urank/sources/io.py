"""Reading tables and points, and keeping indexes and worlds."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def load(spark: SparkSession, folder: str, table: str) -> DataFrame:
    """A Parquet table of a data folder."""
    return spark.read.parquet(f"{folder.rstrip('/')}/{table}.parquet")


def read_points(spark: SparkSession, path: str, fmt: str, dim: int, id_column: str = "id") -> DataFrame:
    """Points (object_id, coords) from CSV or JSON lines with columns id, x0, x1, ...; malformed rows are left out.

    ``malformed_points`` has those rows.
    """
    rows, complete = _points(spark, path, fmt, dim, id_column)
    return rows.where(complete).select(F.col(id_column).alias("object_id"), F.array(*(f"x{i}" for i in range(dim))).alias("coords"))


def malformed_points(spark: SparkSession, path: str, fmt: str, dim: int, id_column: str = "id") -> DataFrame:
    """The rows that ``read_points`` leaves out, with the text of those that could not be parsed (_bad)."""
    rows, complete = _points(spark, path, fmt, dim, id_column)
    return rows.where(~complete)


def _points(spark: SparkSession, path: str, fmt: str, dim: int, id_column: str) -> tuple[DataFrame, Column]:
    names = [f"x{i}" for i in range(dim)]
    schema = T.StructType([T.StructField(id_column, T.LongType()), *(T.StructField(n, T.DoubleType()) for n in names), T.StructField("_bad", T.StringType())])
    options = {"mode": "PERMISSIVE", "columnNameOfCorruptRecord": "_bad"} | ({"header": "true"} if fmt == "csv" else {})
    rows = spark.read.schema(schema).options(**options).format(fmt).load(path)
    complete = F.col("_bad").isNull() & F.col(id_column).isNotNull()
    for n in names:
        complete &= F.col(n).isNotNull()
    return rows, complete


def write_pyramid(nodes: DataFrame, path: str) -> None:
    """Nodes by level, in the order of objects; ``operators.store`` keeps whole indexes, in the order of places."""
    nodes.repartitionByRange("level", "object_id").sortWithinPartitions("level", "object_id", "node_id").write.mode("overwrite").partitionBy("level").parquet(path)


def read_pyramid(spark: SparkSession, path: str) -> DataFrame:
    """A stored pyramid; a filter on level reads only that folder."""
    return spark.read.parquet(path)


def write_worlds(worlds: DataFrame, path: str, block: int = 16) -> None:
    """Worlds in blocks of neighbouring numbers, so that fewer worlds read fewer files."""
    worlds.withColumn("block", F.floor(F.col("world_id") / block).cast("int")).repartition("block").write.mode("overwrite").partitionBy("block").parquet(path)


def read_worlds(spark: SparkSession, path: str, worlds: int | None = None, block: int = 16) -> DataFrame:
    """Stored worlds, the first ``worlds`` of them if given."""
    rows = spark.read.parquet(path)
    if worlds is not None:
        rows = rows.where((F.col("block") <= (worlds - 1) // block) & (F.col("world_id") < worlds))
    return rows.drop("block")


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """The shared folder that the cluster names.  A folder of this machine serves only where everything runs on it."""
    if spark.sparkContext.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="urank-checkpoint-"))


def scratch(spark: SparkSession, kind: str = "step") -> str:
    """A new folder name under the shared checkpoint folder."""
    ensure_checkpoint_dir(spark)
    return f"{spark.sparkContext.getCheckpointDir().rstrip('/')}/{kind}-{uuid.uuid4().hex}"


def materialised(df: DataFrame) -> DataFrame:
    """Write to the shared checkpoint folder as Parquet and go on from the files.

    Lineage ends, losing an executor loses nothing, and the optimiser knows the real size: plans that grew by rounds of
    joins would otherwise carry size estimates that multiply without end.
    """
    path = scratch(df.sparkSession)
    df.write.parquet(path)
    step = df.sparkSession.read.schema(df.schema).parquet(path)
    step.step_path_ = path
    return step


def delete(spark: SparkSession, path: str) -> None:
    """Remove a folder of any store that Spark can write."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def release(*steps: DataFrame) -> None:
    """Delete the files of steps (made by ``materialised``) that nothing will read again."""
    for step in steps:
        path = step.__dict__.pop("step_path_", None)
        if path is not None:
            delete(step.sparkSession, path)
