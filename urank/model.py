"""Table schemas of the engine and their checks.

An uncertain object is a set of rows, one for each possible position ("instance"), with integer weights; the probability
of an instance is w / w_total.  A row per instance keeps objects of any size splittable.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

_POINT = T.ArrayType(T.DoubleType(), False)


def _schema(**kinds: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in kinds.items()])


_L, _I, _D, _S = T.LongType(), T.IntegerType(), T.DoubleType(), T.StringType()
INSTANCES = _schema(object_id=_L, instance_id=_L, coords=_POINT, w=_L, w_total=_L)
QUERIES = _schema(query_id=_L, coords=_POINT)
QUERY_INSTANCES = _schema(query_id=_L, qi_id=_L, coords=_POINT, w=_L, w_total=_L)
REGIONS = _schema(object_id=_L, mbr_lo=_POINT, mbr_hi=_POINT, w_total=_L, n_inst=_L, cell=_L)
NODES = _schema(object_id=_L, level=_I, node_id=_L, parent_id=_L, mbr_lo=_POINT, mbr_hi=_POINT, w=_L, w_total=_L, n_inst=_L)
WORLDS = _schema(world_id=_I, object_id=_L, instance_id=_L, coords=_POINT)
INTERVALS = _schema(query_id=_L, object_id=_L, node_id=_L, d_lo=_D, d_hi=_D, w=_L, w_total=_L)
BOUNDS = _schema(query_id=_L, object_id=_L, rmin=_D, rmax=_D, status=_S)
KNN = _schema(query_id=_L, rank_no=_I, object_id=_L, score=_D)

#: Real probabilities become integer weights by this factor at ingestion.
QUANTUM = 10**12
#: Scores are rounded to so many decimals before ties are broken by id.
DECIMALS = 6


def with_totals(instances: DataFrame) -> DataFrame:
    """Add w_total to instances that have w."""
    totals = instances.groupBy("object_id").agg(F.sum("w").cast("long").alias("w_total"))
    return instances.drop("w_total").join(totals, "object_id").select(*INSTANCES.names)


def from_probabilities(instances: DataFrame, column: str = "p") -> DataFrame:
    """Quantise real probabilities of instances into integer weights."""
    return with_totals(instances.withColumn("w", F.round(F.col(column) * F.lit(float(QUANTUM))).cast("long")).drop(column))


def validate_instances(instances: DataFrame) -> DataFrame:
    """Problems of an instance table as rows (problem, n); no row means that it is sound."""
    dims = instances.select(F.size("coords").alias("n")).agg(F.min("n").alias("low"), F.max("n").alias("high"))
    bad = [
        instances.where("object_id is null or instance_id is null").select(F.lit("null id").alias("problem")),
        instances.where("coords is null or exists(coords, x -> x is null or isnan(x))").select(F.lit("missing coordinate").alias("problem")),
        instances.where("w is null or w <= 0").select(F.lit("weight not positive").alias("problem")),
        instances.groupBy("object_id", "instance_id").count().where("count > 1").select(F.lit("instance id repeats").alias("problem")),
        instances.groupBy("object_id").agg(F.sum("w").alias("s"), F.min("w_total").alias("a"), F.max("w_total").alias("b")).where("s <> a or a <> b").select(F.lit("weights and total differ").alias("problem")),
        dims.where("low <> high").select(F.lit("dimensions differ").alias("problem")),
    ]
    out = bad[0]
    for b in bad[1:]:
        out = out.unionAll(b)
    return out.groupBy("problem").agg(F.count("*").alias("n"))


def dimension(df: DataFrame, column: str = "coords") -> int:
    """Number of coordinates, read from one row; one for an empty table, where it does not matter."""
    row = df.where(F.col(column).isNotNull()).select(F.size(column)).head()
    return 1 if row is None else row[0]


def checked(instances: DataFrame) -> DataFrame:
    """The instances, if they are sound; else an error that names what is wrong with how many."""
    problems = validate_instances(instances).collect()
    if problems:
        raise ValueError("; ".join(f"{r['problem']}: {r['n']}" for r in sorted(problems)))
    return instances
