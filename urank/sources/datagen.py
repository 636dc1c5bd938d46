"""Generated data: centres, instances in a ball, query workloads, continuous objects.  All draws are hashes of ids, so a
table is the same however it is partitioned."""

from __future__ import annotations

import itertools
import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from urank.functions.geometry import hash_uniform
from urank.model import INSTANCES

SIGMA_SHARE, ZIPF_Z, ZIPF_BINS = 0.2, 0.5, 100
FAMILIES = ("uniform", "normal", "zipf")
#: Knots of the table of lengths, and sub-cells of a grid cell a side.
KNOTS, FINE = 256, 16


def _numbers(first: int, last: int) -> Column:
    return F.sequence(F.lit(first).cast("long"), F.lit(last).cast("long"))


def _computed(rows: DataFrame, **columns: Column) -> DataFrame:
    """Add columns behind a generator, which keeps the optimiser from writing their expressions out at every use."""
    return rows.select("*", F.inline(F.array(F.struct(*(c.alias(n) for n, c in columns.items())))))


def uniform_centres(spark: SparkSession, n: int, dim: int, seed: int = 1, side: float = 1.0) -> DataFrame:
    """Centres in a cube: object_id, coords."""
    ids = spark.range(n).withColumnRenamed("id", "object_id")
    return ids.select("object_id", F.array(*(hash_uniform(F.lit(f"c{seed}"), F.col("object_id"), F.lit(i)) * side for i in range(dim))).alias("coords"))


def centres_from(table: DataFrame, id_column: str, columns: list[str], side: float = 1.0) -> DataFrame:
    """Centres from numeric columns, each scaled to [0, side]."""
    ends = table.agg(*(F.min(c).cast("double").alias(f"lo{i}") for i, c in enumerate(columns)), *(F.max(c).cast("double").alias(f"hi{i}") for i, c in enumerate(columns)))
    scaled = [F.when(F.col(f"hi{i}") > F.col(f"lo{i}"), (F.col(c) - F.col(f"lo{i}")) / (F.col(f"hi{i}") - F.col(f"lo{i}"))).otherwise(F.lit(0.0)) * side for i, c in enumerate(columns)]
    return table.crossJoin(F.broadcast(ends)).select(F.col(id_column).cast("long").alias("object_id"), F.array(*scaled).alias("coords"))


def _direction(dim: int, *key: Column) -> list[Column]:
    """A uniform direction in two or three dimensions; in more, from normal numbers."""
    angle = hash_uniform(F.lit("a"), *key) * (2 * math.pi)
    if dim == 2:
        return [F.cos(angle), F.sin(angle)]
    if dim == 3:
        height = hash_uniform(F.lit("h"), *key) * 2 - 1
        flat = F.sqrt(1 - height * height)
        return [flat * F.cos(angle), flat * F.sin(angle), height]
    parts = [_normal(F.lit(f"n{i}"), *key) for i in range(dim)]
    size = F.sqrt(sum((x * x for x in parts[1:]), parts[0] * parts[0]))
    return [x / size for x in parts]


def _normal(tag: Column, *key: Column) -> Column:
    """A standard normal number."""
    u, v = hash_uniform(F.lit("u"), tag, *key), hash_uniform(F.lit("v"), tag, *key)
    return F.sqrt(-2 * F.log(1 - u)) * F.cos(v * (2 * math.pi))


def normal_lengths(dim: int) -> list[float]:
    """Quantiles (at 0, 1/KNOTS, ..., 1) of the length of a normal vector that is cut off at the ball's edge, as parts of
    the radius.  The distribution is truncated: nothing is put on the edge.
    """
    steps = 4000
    xs = [k / steps / SIGMA_SHARE for k in range(steps + 1)]
    density = [x ** (dim - 1) * math.exp(-x * x / 2) for x in xs]
    mass = [0.0]
    for p, q in zip(density, density[1:], strict=False):
        mass.append(mass[-1] + (p + q) / 2)
    out, k = [], 0
    for n in range(KNOTS + 1):
        want = mass[-1] * n / KNOTS
        while k < steps - 1 and mass[k + 1] < want:
            k += 1
        out.append((k + min(1.0, max(0.0, (want - mass[k]) / max(mass[k + 1] - mass[k], 1e-300)))) / steps)
    return out


def _radial(family: str, dim: int, r: float, *key: Column) -> Column:
    """Distance from the centre inside a ball, by inverse transforms."""
    u = hash_uniform(F.lit("r"), *key)
    if family == "uniform":
        return F.pow(u, 1.0 / dim) * r
    if dim == 2:  # Rayleigh, truncated to the ball
        whole = 1 - math.exp(-0.5 / SIGMA_SHARE**2)
        return F.sqrt(-2 * F.log(1 - u * whole)) * (SIGMA_SHARE * r)
    at = F.array(*map(F.lit, normal_lengths(dim)))
    k = F.floor(u * KNOTS).cast("int")
    return (F.get(at, k) + (u * KNOTS - k) * (F.get(at, k + 1) - F.get(at, k))) * r


def zipf_limits(z: float, bins: int) -> list[float]:
    """Running masses of a Zipf law over so many bins."""
    masses = [1 / (b + 1) ** z for b in range(bins)]
    total, run, out = sum(masses), 0.0, []
    for m in masses:
        run += m / total
        out.append(run)
    return out


def instances(centres: DataFrame, m: int, r: float, family: str = "zipf", dim: int = 2, seed: int = 1, z: float = ZIPF_Z, weights: str = "equal") -> DataFrame:
    """``m`` instances of each centre inside a ball of radius ``r``.

    zipf: the first instance is a uniform point of the ball; the distances of the others to it follow a discretised Zipf law
    over all distances that occur in the ball, and their directions are uniform among those that stay inside (two or
    three dimensions).  ``weights="skewed"`` gives weights 1 to 5 by number.
    """
    if family not in FAMILIES:
        raise ValueError(f"family {family} is none of {FAMILIES}")
    if family == "zipf" and dim not in (2, 3):
        raise ValueError("zipf instances have two or three dimensions")
    rows = centres.select("object_id", F.col("coords").alias("c_"), F.explode(_numbers(1, m)).alias("instance_id"))
    key = (F.lit(seed), F.col("object_id"), F.col("instance_id"))
    w = (F.col("instance_id") % 5 + 1).cast("long") if weights == "skewed" else F.lit(1).cast("long")
    total = sum(i % 5 + 1 for i in range(1, m + 1)) if weights == "skewed" else m
    if family != "zipf":
        rows = _computed(rows, length_=_radial(family, dim, r, *key), **{f"way{i}_": x for i, x in enumerate(_direction(dim, *key))})
        offsets = [F.col("length_") * F.col(f"way{i}_") for i in range(dim)]
    else:
        rows, offsets = _around_anchor(rows, dim, r, seed, z, key)
    coords = F.array(*(F.col("c_")[i] + offsets[i] for i in range(dim)))
    return rows.select("object_id", "instance_id", coords.alias("coords"), w.alias("w"), F.lit(total).cast("long").alias("w_total")).select(*INSTANCES.names)


def _around_anchor(rows: DataFrame, dim: int, r: float, seed: int, z: float, key: tuple[Column, ...]) -> tuple[DataFrame, list[Column]]:
    anchor = (F.lit(f"z{seed}"), F.col("object_id"))
    limits = F.array(*map(F.lit, zipf_limits(z, ZIPF_BINS)))
    rows = _computed(rows, at_=_radial("uniform", dim, r, *anchor), u_=hash_uniform(F.lit("b"), *key), s_=hash_uniform(F.lit("s"), *key), v_=hash_uniform(F.lit("t"), *key), **{f"e{i}_": x for i, x in enumerate(_direction(dim, *anchor))})
    place = (F.size(F.filter(limits, lambda c: c < F.col("u_"))) + F.col("s_")) / ZIPF_BINS
    rows = _computed(rows, step_=F.when(F.col("instance_id") == 1, F.lit(0.0)).otherwise(place * (r + F.col("at_"))))
    # the greatest cosine, against the anchor's own direction, that stays in the ball
    top = F.when(F.col("at_") * F.col("step_") > 0, (r * r - F.col("at_") * F.col("at_") - F.col("step_") * F.col("step_")) / (2 * F.col("at_") * F.col("step_"))).otherwise(F.lit(1.0))
    rows = _computed(rows, top_=F.greatest(F.lit(-1.0), F.least(F.lit(1.0), top)))
    e = [F.col(f"e{i}_") for i in range(dim)]
    if dim == 2:
        rows = _computed(rows, turn_=F.acos("top_") + F.col("v_") * (2 * math.pi - 2 * F.acos("top_")))
        along, across = F.cos("turn_"), F.sin("turn_")
        ways = [along * e[0] - across * e[1], along * e[1] + across * e[0]]
    else:
        rows = _computed(rows, along_=F.lit(-1.0) + F.col("v_") * (F.col("top_") + 1), spin_=hash_uniform(F.lit("w"), *key) * (2 * math.pi), flat_=F.greatest(F.sqrt(e[0] * e[0] + e[1] * e[1]), F.lit(1e-12)))
        side = F.sqrt(F.greatest(1 - F.col("along_") * F.col("along_"), F.lit(0.0)))
        p, q, flat, along = side * F.cos("spin_"), side * F.sin("spin_"), F.col("flat_"), F.col("along_")
        ways = [along * e[0] - p * e[1] / flat - q * e[2] * e[0] / flat, along * e[1] + p * e[0] / flat - q * e[2] * e[1] / flat, along * e[2] + q * flat]
    return rows, [F.col("at_") * e[i] + F.col("step_") * ways[i] for i in range(dim)]


def query_points(spark: SparkSession, n: int, dim: int, seed: int = 9, side: float = 1.0) -> DataFrame:
    """Uniform query points: query_id, coords."""
    return uniform_centres(spark, n, dim, seed, side).withColumnRenamed("object_id", "query_id")


def query_objects(centres: DataFrame, n: int, m: int, r: float, family: str = "uniform", dim: int = 2, seed: int = 5) -> DataFrame:
    """Uncertain queries around ``n`` centres chosen by hash: query_id, qi_id, coords, w, w_total."""
    chosen = centres.orderBy(hash_uniform(F.lit(f"q{seed}"), F.col("object_id")), "object_id").limit(n)
    made = instances(chosen, m, r, family, dim, seed)
    return made.select(F.col("object_id").alias("query_id"), F.col("instance_id").alias("qi_id"), "coords", "w", "w_total")


def sample_continuous(params: DataFrame, s: int, dim: int = 2, seed: int = 3) -> DataFrame:
    """Instances drawn from continuous objects (object_id, coords as centre, radius, family uniform or normal)."""
    rows = params.select("object_id", F.col("coords").alias("c_"), "radius", "family", F.explode(_numbers(1, s)).alias("instance_id"))
    key = (F.lit(seed), F.col("object_id"), F.col("instance_id"))
    length = F.when(F.col("family") == "normal", _radial("normal", dim, 1.0, *key)).otherwise(_radial("uniform", dim, 1.0, *key)) * F.col("radius")
    coords = F.array(*(F.col("c_")[i] + length * x for i, x in enumerate(_direction(dim, *key))))
    return rows.select("object_id", "instance_id", coords.alias("coords"), F.lit(1).cast("long").alias("w"), F.lit(s).cast("long").alias("w_total"))


def cell_masses(cells: int, dim: int, family: str) -> list[tuple[int, tuple[float, ...], int]]:
    """Cells of a grid over the unit ball's box: number, centre, and mass in millionths of the distribution cut off at the ball.

    A mass is the integral of the density over the part of the cell that is in the ball, by ``FINE`` sub-cells a side; cells
    without mass are left out.
    """
    if (cells * FINE) ** dim > 4_000_000:
        raise ValueError("the grid is too fine")
    axis = [((k + 0.5) / (cells * FINE)) * 2 - 1 for k in range(cells * FINE)]
    masses: dict[int, float] = {}
    for at in itertools.product(range(cells * FINE), repeat=dim):
        square = sum(axis[k] * axis[k] for k in at)
        if square <= 1:
            cell = sum((k // FINE) * cells**i for i, k in enumerate(at))
            masses[cell] = masses.get(cell, 0.0) + (math.exp(-square / (2 * SIGMA_SHARE**2)) if family == "normal" else 1.0)
    total = sum(masses.values())
    centre = lambda c: tuple(((c // cells**i) % cells + 0.5) / cells * 2 - 1 for i in range(dim))
    return [(c, centre(c), max(1, round(m / total * 1e6))) for c, m in sorted(masses.items())]


def discretise(params: DataFrame, cells: int, dim: int = 2) -> DataFrame:
    """Continuous objects as weighted cell centres of a grid over their regions (families uniform and normal)."""
    tables = {f: cell_masses(cells, dim, f) for f in ("uniform", "normal")}
    literal = {f: F.array(*(F.struct(F.lit(c + 1).cast("long").alias("n"), F.array(*map(F.lit, at)).alias("at"), F.lit(w).cast("long").alias("w")) for c, at, w in t)) for f, t in tables.items()}
    totals = {f: sum(w for _, _, w in t) for f, t in tables.items()}
    normal = F.col("family") == "normal"
    rows = params.select("object_id", F.col("coords").alias("c_"), "radius", F.when(normal, F.lit(totals["normal"])).otherwise(F.lit(totals["uniform"])).cast("long").alias("w_total"), F.explode(F.when(normal, literal["normal"]).otherwise(literal["uniform"])).alias("cell_"))
    coords = F.array(*(F.col("c_")[i] + F.col("cell_.at")[i] * F.col("radius") for i in range(dim)))
    return rows.select("object_id", F.col("cell_.n").alias("instance_id"), coords.alias("coords"), F.col("cell_.w").alias("w"), "w_total").select(*INSTANCES.names)
