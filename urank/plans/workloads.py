"""The experiments, re-expressed on the given tables: each returns rows of measures.

Run one with ``python -m urank.plans.workloads NAME [FOLDER]``; NAME is a key of ``WORKLOADS``.  ``Scale`` holds the numbers of
query points, instances and so on; its defaults are the published ones, ``SMALL`` is for tests and registered queries.
Lengths are parts of a domain of side 10,000, so the published radius 100 is 0.01 here.  Indexes and worlds are made before
anything is timed.  All of a run's query points go through the engine as one batch, so seconds are per batch and query.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from urank.operators import approx, baselines, exact, refine, store, uncertain_query
from urank.plans import api, cost, metrics
from urank.sources import datagen, fixtures
from urank.sources.io import delete, load, materialised, scratch


@dataclass(frozen=True)
class Scale:
    """Sizes of the experiments."""

    points: int = 1000
    k: int = 40
    ks: tuple[int, ...] = (20, 40, 60, 80, 100)
    m: int = 2000
    ms: tuple[int, ...] = (500, 1000, 2000, 4000, 8000)
    samples: int = 200
    many_samples: tuple[int, ...] = (20, 50, 100, 200, 400)
    radius: float = 0.01
    radii: tuple[float, ...] = (0.005, 0.01, 0.02, 0.04)
    shares: tuple[int, ...] = (5, 2, 1)
    model_ks: tuple[int, ...] = (50, 100, 150, 200)
    model_m: int = 4000
    uncertain: int = 200
    uncertain_m: int = 300
    uncertain_radius: float = 0.005
    fanout: int = 32


SMALL = Scale(points=3, k=5, ks=(4, 8), m=12, ms=(6, 24), samples=12, many_samples=(4, 12), radii=(0.01, 0.03), shares=(2, 1), model_ks=(5,), model_m=32, uncertain=1, uncertain_m=6, fanout=8)


def _done(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def centres(spark: SparkSession, folder: str, dim: int = 2, table: str = "part") -> DataFrame:
    """Points of a table, scaled to the unit cube."""
    if table == "part":
        return datagen.centres_from(load(spark, folder, "part"), "p_partkey", ["p_retailprice", "p_size", "p_partkey"][:dim])
    return datagen.centres_from(load(spark, folder, "orders").withColumn("day", F.unix_date(F.col("o_orderdate").cast("date"))), "o_orderkey", ["o_totalprice", "day", "o_custkey"][:dim])


def _index(inst: DataFrame, scale: Scale, samples: int) -> store.RankIndex:
    return store.build(inst, scratch(inst.sparkSession, "workload"), scale.fanout, samples)


ALL = ("full_scan", "exact_er", "exact_mr", "sampled_er", "sampled_mr")


def methods(ix: store.RankIndex, queries: DataFrame, k: int, samples: int, wanted: tuple[str, ...] = ALL, count_pages: bool = True) -> list[dict]:
    """Seconds (CPU and other), pages and rows of the methods over one index, for a batch of queries."""
    n, out, spark = queries.count(), [], ix.spark
    for name in wanted:
        row, score, pages = {"method": name}, "median" if name.endswith("mr") else "expected", None
        if name == "full_scan":

            def run():
                kept = ix.contributors(queries, k)
                _done(baselines.full_scan_knn(ix.instances(kept), queries, k, kept=kept))

            if count_pages:
                pages = baselines.full_scan_accesses(ix.contributors(queries, k), ix_fanout(ix)).agg(F.sum("probed")).head()[0]
        elif name.startswith("exact"):
            run = lambda score=score: _done(ix.refined(queries, k, score))
            if count_pages:
                pages = opened(ix, queries, k, score).agg(F.sum("probed")).head()[0]
        else:

            def run(score=score):
                kept = ix.contributors(queries, k)
                _done(approx.knn(ix.worlds(kept, samples), queries, k, score, kept))

        out.append(row | metrics.timed(run, n, spark) | {"pages": None if pages is None else pages / n})
    return out


def ix_fanout(ix: store.RankIndex) -> int:
    """Instances in a leaf: read from the widest node above the last level."""
    row = ix.nodes().where(F.col("level") == max(0, ix.last - 1)).agg(F.max("n_inst")).head()
    return max(1, row[0] or 1)


def opened(ix: store.RankIndex, queries: DataFrame, k: int, score: str, leaves: bool = False) -> DataFrame:
    """Nodes (or leaves only) that refinement opens to decide membership: query_id, probed."""
    kept, log = ix.contributors(queries, k), refine.RoundLog()
    refine.refine(ix.nodes(kept), refine.point_nodes(queries), k, score, log=log, kept=kept, last=ix.last)
    return log.table().where(F.col("level") == ix.last).select("query_id", "probed") if leaves else log.accesses()


def _over(ix: store.RankIndex, rows: list[dict]) -> list[dict]:
    """The rows, once their index is not needed any more."""
    delete(ix.spark, ix.path)
    return rows


def by_dataset(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """All methods over two and three dimensions and the three instance families."""
    out = []
    for dim in (2, 3):
        q = datagen.query_points(spark, scale.points, dim)
        for family in datagen.FAMILIES:
            ix = _index(datagen.instances(centres(spark, folder, dim), scale.m, scale.radius, family, dim), scale, scale.samples)
            out += _over(ix, [{"dim": dim, "family": family} | r for r in methods(ix, q, scale.k, scale.samples)])
    return out


def model_against_accesses(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """The leaf model beside measured accesses of leaves, for uniform data of as many objects as there are parts."""
    n = load(spark, folder, "part").count()
    ix = _index(datagen.instances(datagen.uniform_centres(spark, n, 2), scale.model_m, scale.radius, "uniform"), scale, 0)
    q, out, f = datagen.query_points(spark, scale.points, 2), [], ix_fanout(ix)
    for k in scale.model_ks:
        for score in ("expected", "median"):
            leaves = opened(ix, q, k, score, leaves=True).agg(F.sum("probed")).head()[0]
            out.append({"k": k, "score": score, "measured": (leaves or 0) / scale.points, "model": cost.expected_leaf_io(n, scale.model_m, f, k, scale.radius, score)})
    return _over(ix, out)


def by_k(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Growth with k, on the default data."""
    ix, q = _default(spark, folder, scale), datagen.query_points(spark, scale.points, 2)
    return _over(ix, [{"k": k} | r for k in scale.ks for r in methods(ix, q, k, scale.samples, ALL[1:])])


def _default(spark: SparkSession, folder: str, scale: Scale, m: int | None = None, radius: float | None = None, samples: int | None = None) -> store.RankIndex:
    """Parts with zipf instances."""
    inst = datagen.instances(centres(spark, folder), m or scale.m, radius or scale.radius, "zipf")
    return _index(inst, scale, scale.samples if samples is None else samples)


def by_objects(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Growth with the number of objects: shares of the larger point set (orders), all with zipf instances."""
    whole, q, out = centres(spark, folder, table="orders"), datagen.query_points(spark, scale.points, 2), []
    for share in scale.shares:
        some = whole.where(F.pmod(F.xxhash64("object_id"), F.lit(share)) == 0)
        ix = _index(datagen.instances(some, scale.m, scale.radius, "zipf"), scale, scale.samples)
        out += _over(ix, [{"n": ix.table("regions").count()} | r for r in methods(ix, q, scale.k, scale.samples, ALL[1:])])
    return out


def by_instances(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Growth with the instances of an object: sampled methods should not notice."""
    q, out = datagen.query_points(spark, scale.points, 2), []
    for m in scale.ms:
        ix = _default(spark, folder, scale, m=m)
        out += _over(ix, [{"m": m} | r for r in methods(ix, q, scale.k, scale.samples, ALL[1:])])
    return out


def by_radius(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Growth with the size of regions."""
    q, out = datagen.query_points(spark, scale.points, 2), []
    for r in scale.radii:
        ix = _default(spark, folder, scale, radius=r)
        out += _over(ix, [{"radius": r} | row for row in methods(ix, q, scale.k, scale.samples, ALL[1:])])
    return out


def by_samples(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Growth of the sampled methods with the number of worlds."""
    ix, q = _default(spark, folder, scale, samples=max(scale.many_samples)), datagen.query_points(spark, scale.points, 2)
    return _over(ix, [{"s": s} | r for s in scale.many_samples for r in methods(ix, q, scale.k, s, ALL[3:])])


def _precisions(ix: store.RankIndex, q: DataFrame, samples: tuple[int, ...], ks: tuple[int, ...]) -> list[dict]:
    kept, out = ix.contributors(q, max(ks)), []
    for score in ("expected", "median"):
        method = exact.expected_rank_knn if score == "expected" else exact.median_rank_knn
        truth = materialised(method(ix.instances(kept), q, max(ks), kept=kept))
        for s in samples:
            found = materialised(approx.knn(ix.worlds(kept, s), q, max(ks), score, kept))
            for k in ks:
                p = metrics.precision_at_k(found.where(F.col("rank_no") <= k), truth.where(F.col("rank_no") <= k)).agg(F.avg("precision")).head()[0]
                out.append({"score": score, "s": s, "k": k, "precision": p})
    return out


def precision_by_samples(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Precision of both sampled scores against the number of worlds, for uniform and zipf instances."""
    out, q = [], datagen.query_points(spark, scale.points, 2)
    for family in ("uniform", "zipf"):
        ix = _index(datagen.instances(centres(spark, folder), scale.m, scale.radius, family), scale, max(scale.many_samples))
        out += _over(ix, [{"family": family} | r for r in _precisions(ix, q, scale.many_samples, (scale.k,))])
    return out


def precision_by_k(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Precision of both sampled scores against k, for uniform and normal instances."""
    out, q = [], datagen.query_points(spark, scale.points, 2)
    for family in ("uniform", "normal"):
        ix = _index(datagen.instances(centres(spark, folder), scale.m, scale.radius, family), scale, scale.samples)
        out += _over(ix, [{"family": family} | r for r in _precisions(ix, q, (scale.samples,), scale.ks)])
    return out


def _uncertain(spark: SparkSession, folder: str, scale: Scale, family: str) -> tuple[store.RankIndex, DataFrame]:
    """Objects of small regions, and some of them, chosen by hash, as queries."""
    inst = materialised(datagen.instances(centres(spark, folder), scale.uncertain_m, scale.uncertain_radius, family))
    ids = inst.select("object_id").distinct().orderBy(F.xxhash64("object_id"), "object_id").limit(scale.uncertain)
    chosen = [r["object_id"] for r in ids.collect()]  # as many as there are queries
    return _index(inst, scale, scale.samples), materialised(fixtures.object_query(inst, chosen))


def uncertain_times(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Uncertain queries: shared and synchronised refinement, and sampling, against k."""
    ix, q = _uncertain(spark, folder, scale, "zipf")
    out = []
    for k in scale.ks:
        for score in ("expected", "median"):
            for kind in ("shared", "synchronised", "sample"):
                took = metrics.timed(lambda s=score, kd=kind, n=k: _done(api.uncertain_knn(ix, q, n, s, kd)), scale.uncertain, spark)
                out.append({"k": k, "method": f"{kind}_{score}"} | took)
    return _over(ix, out)


def uncertain_precision(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Precision of sampling for uncertain queries against k, for uniform and zipf instances."""
    out = []
    for family in ("uniform", "zipf"):
        ix, q = _uncertain(spark, folder, scale, family)
        kept = ix.contributors(uncertain_query.boxes(q), max(scale.ks))
        for score in ("expected", "median"):
            truth = materialised(uncertain_query.knn(ix.instances(kept), q, max(scale.ks), score, kept=kept))
            found = materialised(uncertain_query.sampled(ix.worlds(kept), q, max(scale.ks), score, kept=kept))
            for k in scale.ks:
                p = metrics.precision_at_k(found.where(F.col("rank_no") <= k), truth.where(F.col("rank_no") <= k)).agg(F.avg("precision")).head()[0]
                out.append({"family": family, "score": score, "k": k, "precision": p})
        delete(spark, ix.path)
    return out


def plan_choice(spark: SparkSession, folder: str, scale: Scale = Scale()) -> list[dict]:
    """Estimates of both exact plans and the choice between them, over radius and instances."""
    n, out = load(spark, folder, "part").count(), []
    for m in (30, *scale.ms):
        for r in scale.radii:
            refined = scale.fanout * cost.expected_leaf_io(n, m, scale.fanout, scale.k, r)
            out.append({"m": m, "radius": r, "scan_rows": cost.expected_candidates(n, scale.k, r) * m, "refine_rows": refined, "plan": cost.choose_plan(n, m, scale.k, r, scale.fanout)})
    return out


WORKLOADS: dict[str, Callable[..., list[dict]]] = {
    "W1": by_dataset, "W2": model_against_accesses, "W3": by_k, "W4": by_objects, "W5": by_instances, "W6": by_radius, "W7": by_samples,
    "W8": precision_by_samples, "W9": precision_by_k, "W10": uncertain_times, "W11": uncertain_precision, "W12": plan_choice,
}


def as_table(spark: SparkSession, folder: str, name: str, scale: Scale = SMALL) -> DataFrame:
    """A workload's rows as a table, numbers as doubles."""
    rows = WORKLOADS[name](spark, folder, scale)
    columns = list(dict.fromkeys(c for r in rows for c in r))
    kinds = {c: "string" if any(isinstance(r.get(c), str) for r in rows) else "double" for c in columns}
    cast = lambda c, v: v if v is None or kinds[c] == "string" else float(v)
    return spark.createDataFrame([tuple(cast(c, r.get(c)) for c in columns) for r in rows], ", ".join(f"`{c}` {kinds[c]}" for c in columns))


if __name__ == "__main__":
    import json
    import sys
    from dataclasses import replace

    session = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "12g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    session.sparkContext.setLogLevel("OFF")
    chosen = replace(Scale(), **{k: tuple(v) if isinstance(v, list) else v for k, v in json.loads(sys.argv[3]).items()}) if len(sys.argv) > 3 else Scale()
    for row in WORKLOADS[sys.argv[1]](session, sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.01", chosen):
        print(json.dumps(row))
