"""Helpers shared by the corpus operators."""

from __future__ import annotations

import ctypes
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import wraps
from pathlib import PurePosixPath

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Texts that one step of a Python operator holds as Python strings at once.
SLICE_ROWS = 128


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """A table of the data folder, through Spark's own reader so that any store works."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{PurePosixPath(table)}.parquet")


def pick(df: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, found by exact name first, whatever other columns clash with them by case."""
    safe = df.toDF(*(f"c{i}_" for i in range(len(df.columns))))
    found = []
    for name in names:
        found.append(F.col(f"c{place_of(df, name)}_").alias(name))
    return safe.select(*found)


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """The shared folder that the cluster names.  A folder of this machine serves only where everything runs on it."""
    if spark.sparkContext.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="urank-checkpoint-"))


def checkpointed(df: DataFrame) -> DataFrame:
    """Write to the shared checkpoint folder as Parquet and go on from the files.

    Lineage ends, losing an executor loses nothing, and the optimiser knows the real size: plans that grew by rounds of
    joins would otherwise carry size estimates that multiply without end.
    """
    spark = df.sparkSession
    ensure_checkpoint_dir(spark)
    path = f"{spark.sparkContext.getCheckpointDir().rstrip('/')}/step-{uuid.uuid4().hex}"
    df.write.parquet(path)
    step = spark.read.schema(df.schema).parquet(path)
    step.step_path_ = path
    for made in _recorders:
        made.append(step)
    return step


_recorders: list[list[DataFrame]] = []


@contextmanager
def recorded_steps() -> Iterator[list[DataFrame]]:
    """The steps that are made inside."""
    made: list[DataFrame] = []
    _recorders.append(made)
    try:
        yield made
    finally:
        _recorders.remove(made)


def release_unread(steps: list[DataFrame], by: DataFrame) -> None:
    """Delete the files of those steps that a table does not read."""
    read = by.inputFiles()
    release(*(s for s in steps if not any(s.__dict__.get("step_path_", "/").split(":")[-1] in f for f in read)))


def delete(spark: SparkSession, path: str) -> None:
    """Remove a folder of any store that Spark can write."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def release(*steps: DataFrame) -> None:
    """Delete the files of steps (made by ``checkpointed``) that nothing will read again."""
    for step in steps:
        path = step.__dict__.pop("step_path_", None)
        if path is not None:
            delete(step.sparkSession, path)


def small(df: DataFrame, most: int) -> DataFrame:
    """The table marked for broadcast if it has at most ``most`` rows; else as it is, for a shuffled join."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


#: Each drops a table that a Python worker keeps from task to task.
_tables: list[Callable[[], None]] = []


def kept_by_worker(drop: Callable[[], None]) -> None:
    """Name what drops such a table."""
    _tables.append(drop)


def forget_tables() -> None:
    """Give back the memory of tables that tasks of another kind have left in this worker."""
    for drop in _tables:
        drop()
    give_back()


try:
    _trim = ctypes.CDLL(None).malloc_trim
except (AttributeError, OSError, TypeError):  # another C library
    _trim = None


def give_back() -> None:
    """Return what was freed to the system.  Workers live on beside the executor's heap, and allocators keep freed memory."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def giving_back(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """A function of a task's batches that returns its memory when the task ends."""

    @wraps(run)
    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        give_back()

    return task


def map_rows(df: DataFrame, schema: T.StructType, make: Callable[[], Callable[..., list]]) -> DataFrame:
    """Apply a Python function to slices of rows, by Arrow.

    ``make`` is called once in each task and returns a function from a list per input column to a list of output
    tuples.  Only ``SLICE_ROWS`` rows exist as Python objects at a time.
    """
    arrow = pa.schema([pa.field(f.name, _ARROW[type(f.dataType)]) for f in schema.fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            made: list = []
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                made += step(*(c.to_pylist() for c in part.columns))
                if len(made) >= 20_000:
                    yield _batch(made, arrow)
                    made = []
            if made:
                yield _batch(made, arrow)
            give_back()

    return df.mapInArrow(giving_back(run), schema)


_ARROW = {T.LongType: pa.int64(), T.IntegerType: pa.int32(), T.StringType: pa.string(), T.DoubleType: pa.float64(), T.BooleanType: pa.bool_(), T.BinaryType: pa.binary()}


def _batch(rows: list, schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)


def fields(**kinds: str) -> T.StructType:
    """A schema from names and simple type names."""
    of = {"long": T.LongType(), "int": T.IntegerType(), "string": T.StringType(), "double": T.DoubleType(), "boolean": T.BooleanType(), "binary": T.BinaryType()}
    return T.StructType([T.StructField(k, of[v]) for k, v in kinds.items()])


def utf8(text: str | None) -> bytes:
    """UTF-8 bytes of a text; a null is empty, and a lone surrogate becomes a question mark."""
    return (text or "").encode("utf-8", "replace")


def remainder_of_id(column: str, modulus: int) -> Column:
    """crc32 of an id written as text, modulo ``modulus``."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % modulus


def map_batches(df: DataFrame, make: Callable[[], Callable[[pa.RecordBatch], pa.RecordBatch]]) -> DataFrame:
    """Apply a function to Arrow batches with the same columns before and after, ``SLICE_ROWS`` rows at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                yield step(batch.slice(at, SLICE_ROWS))
            give_back()

    return df.mapInArrow(giving_back(run), df.schema)


def place_of(df: DataFrame, name: str) -> int:
    """Position of a column, by exact name first."""
    at = [i for i, c in enumerate(df.columns) if c == name] or [i for i, c in enumerate(df.columns) if c.lower() == name.lower()]
    if not at:
        raise ValueError(f"no column {name} among {df.columns}")
    return at[0]
