"""Worlds, sampled answers, uncertain queries."""

import random

import pytest
from pyspark.sql import functions as F

from tests.helpers import objects, point, random_spec, rows_of
from urank.operators import approx, exact, index, ranks, refine, uncertain_query, worlds
from urank.plans import cost, metrics
from urank.sources import fixtures, io


def test_two_worlds_by_hand(spark):
    # nearest first: A B D C, then A C B D
    order = {0: "ABDC", 1: "ACBD"}
    rows = [(w, ord(o) - 64, w, [float(i)]) for w, s in order.items() for i, o in enumerate(s)]
    drawn = spark.createDataFrame(rows, "world_id int, object_id long, instance_id long, coords array<double>")
    got = {r["object_id"]: r["score"] for r in approx.expected_rank(drawn, point(spark, 0)).collect()}
    assert got == {1: 0.0, 2: 1.5, 3: 2.0, 4: 2.5}
    ranked = ranks.world_ranks(drawn, point(spark, 0))
    first = spark.createDataFrame([(0, o, a, b) for o, a, b in ((1, 0.0, 1.0), (2, 1.0, 2.0), (3, 1.0, 3.0), (4, 1.0, 3.0))], "query_id long, object_id long, rmin0 double, rmax0 double")
    at_two = {r["object_id"]: (r["rmin"], r["rmax"]) for r in approx.bounds_at_depth(ranked.where("rank_ < 2"), first, 2, 2).collect()}
    assert at_two[2] == (1.5, 1.5)  # inside [1, 1.5], and closed
    near = approx.nearest_stream(drawn, point(spark, 0), 2)
    assert near.count() == 4


def test_depth_bounds_never_pass_the_estimate(spark):
    rnd = random.Random(2)
    rows = [(0, w, o, w, float(rnd.choice([0, 3, 6, 9]))) for w in range(3) for o in range(25)]
    ranked = spark.createDataFrame(rows, "query_id long, world_id int, object_id long, instance_id long, rank_ double")
    first = ranked.select("query_id", "object_id").distinct().select("*", F.lit(0.0).alias("rmin0"), F.lit(9.0).alias("rmax0"))
    truth = {r["object_id"]: r["m"] for r in ranked.groupBy("object_id").agg(F.avg("rank_").alias("m")).collect()}
    draws = ranked.drop("rank_")
    medians = {r["object_id"]: r["score"] for r in ranks.median_rank_from_worlds(ranked).collect()}
    for depth in (1, 4, 7, 10):
        seen = ranked.where(F.col("rank_") < depth)
        for r in approx.bounds_at_depth(seen, first, depth, 3).collect():
            assert r["rmin"] - 1e-9 <= truth[r["object_id"]] <= r["rmax"] + 1e-9
        for r in approx.bounds_at_depth(seen, first, depth, 3, draws).collect():
            assert r["rmin"] - 1e-9 <= medians[r["object_id"]] <= r["rmax"] + 1e-9


@pytest.mark.parametrize("weighted", [False, True])
def test_sampled_worlds(spark, weighted):
    spec = random_spec(3, n=6, m=4, weighted=weighted)
    inst = objects(spark, spec)
    drawn = worlds.sample_worlds(inst, 400, seed=7)
    assert drawn.count() == 400 * len(spec)
    assert drawn.groupBy("world_id", "object_id").count().where("count > 1").count() == 0
    counts = {(r["object_id"], r["instance_id"]): r["count"] for r in drawn.groupBy("object_id", "instance_id").count().collect()}
    for o, options in spec.items():
        total = sum(w for w, _ in options)
        for i, (w, _) in enumerate(options, 1):
            assert abs(counts.get((o, i), 0) / 400 - w / total) < 0.12
    again = worlds.sample_worlds(inst.repartition(5), 400, seed=7)
    assert drawn.exceptAll(again).count() == 0


@pytest.mark.parametrize("weighted", [False, True])
def test_draws_are_never_broadcast_nor_made_by_one_task(spark, monkeypatch, weighted):
    monkeypatch.setattr(worlds, "TASK_DRAWS", 500)
    inst = objects(spark, random_spec(9, n=20, m=6, weighted=weighted))
    drawn = worlds.sample_worlds(inst, 200)  # 4,000 draws, which look like 20 rows
    assert drawn.count() == 4000
    drawn.collect()
    plan = drawn._jdf.queryExecution().executedPlan().toString()
    assert "Broadcast" not in plan and "REPARTITION_BY_NUM" in plan


def test_error_shrinks_with_worlds_and_precision_is_high(spark):
    spec = {o: [(1, [random.Random(o * 100 + i).random(), random.Random(o * 7 + i).random()]) for i in range(8)] for o in range(60)}
    inst, q = objects(spark, spec).persist(), point(spark, 0.5, 0.5)
    truth = exact.scores(inst, q, 60, filtered=False).persist()
    errors = []
    for s in (20, 320):
        found = approx.expected_rank(worlds.sample_worlds(inst, s), q)
        errors.append(metrics.score_error(found, truth, 0.1 * 60).head())
    assert errors[1]["mean_error"] < errors[0]["mean_error"] and errors[1]["within"] == 1.0
    assert cost.samples_for_error(0.1, 0.05) <= 320
    best = exact.rank_topk(truth, 10)
    p = metrics.precision_at_k(approx.knn(worlds.sample_worlds(inst, 400), q, 10), best).head()["precision"]
    assert p >= 0.8 and metrics.recall_at_k(best, best).head()["recall"] == 1.0
    assert metrics.rank_gap(truth, 10).head()["gap"] >= 0


@pytest.mark.parametrize("score", ["expected", "median"])
def test_stepwise_equals_one_pass(spark, score):
    spec = {o: [(1, [o * 0.7 + 0.1 * i, 0.0]) for i in range(6)] for o in range(40)}
    inst, q = objects(spark, spec), point(spark, 5, 0)
    drawn, kept = worlds.sample_worlds(inst, 40).persist(), exact.contributors(inst, q, 4)
    one = rows_of(approx.knn(drawn, q, 4, score, kept))
    log = approx.StepLog()
    assert rows_of(approx.knn(drawn, q, 4, score, kept, depth_step=2, log=log)) == one
    assert log.steps[0]["objects_read"] < log.steps[0]["objects"] < 40 and log.steps[-1]["depth"] < 40
    assert [x["objects_read"] for x in log.steps] == sorted(x["objects_read"] for x in log.steps)
    assert rows_of(approx.knn(drawn, q, 4, score)) == one
    assert len(rows_of(approx.knn(drawn, q, 4, score, kept, pooled=True))) == 4
    assert len(rows_of(approx.knn(drawn, q, 4, "median", kept, weight="distinct"))) == 4
    # the stream reads few objects and gives the ranks of all
    near = approx.nearest_stream(drawn, q, 3, kept=kept)
    want = ranks.world_ranks(drawn, q).where("rank_ < 3").select(near.columns)
    assert near.exceptAll(want).count() == 0 and want.exceptAll(near).count() == 0


def test_outside_worlds_are_checked(spark):
    rows = [(0, 1, [0.0]), (0, 2, [1.0]), (1, 1, [0.0])]
    df = spark.createDataFrame(rows, "world_id int, object_id long, coords array<double>")
    with pytest.raises(ValueError, match="no position"):
        worlds.from_table(df)
    with pytest.raises(ValueError, match="several"):
        worlds.from_table(df.union(df))
    good, prob = worlds.from_table(df.where("world_id = 0").withColumn("p", F.lit(1.0)), prob="p")
    assert good.count() == 2 and prob.head()["prob"] == 1.0


@pytest.mark.parametrize("score", ["expected", "median"])
def test_uncertain_query_methods_agree(spark, score):
    spec = random_spec(31, n=12, m=8, grid=14)
    inst = objects(spark, spec)
    q = fixtures.object_query(inst, [3])
    want = rows_of(exact.rank_topk(uncertain_query.scores(inst, q, score), 4))
    assert rows_of(uncertain_query.knn(inst, q, 4, score)) == want
    nodes = index.build_pyramid(inst, 2).persist()
    for synchronised in (False, True):
        log = refine.RoundLog()
        assert rows_of(uncertain_query.refined(nodes, q, 4, score, synchronised, 2, log=log)) == want
    full = uncertain_query.per_instance(inst, q, 4, 12, score)
    assert [(r["object_id"], r["score"]) for r in full.orderBy("rank_no").collect()] == want
    nodes.unpersist()


def test_certain_query_is_a_point_query(spark):
    spec = random_spec(8, n=8, m=4)
    inst = objects(spark, spec)
    q = spark.createDataFrame([(0, 1, [2.0, 2.0], 3, 3)], "query_id long, qi_id long, coords array<double>, w long, w_total long")
    assert rows_of(uncertain_query.knn(inst, q, 3)) == rows_of(exact.expected_rank_knn(inst, point(spark, 2, 2), 3))
    drawn = worlds.sample_worlds(inst, 50)
    assert rows_of(uncertain_query.sampled(drawn, q, 3)) == rows_of(exact.rank_topk(approx.expected_rank(drawn, point(spark, 2, 2)), 3))


def test_worlds_and_pyramids_can_be_kept(spark, tmp_path):
    inst = objects(spark, random_spec(2, n=10, m=6))
    drawn = worlds.sample_worlds(inst, 40)
    io.write_worlds(drawn, str(tmp_path / "w"))
    assert io.read_worlds(spark, str(tmp_path / "w")).count() == drawn.count()
    assert io.read_worlds(spark, str(tmp_path / "w"), 20).exceptAll(drawn.where("world_id < 20")).count() == 0
    nodes = index.build_pyramid(inst, 2)
    io.write_pyramid(nodes, str(tmp_path / "p"))
    stored = io.read_pyramid(spark, str(tmp_path / "p"))
    assert stored.count() == nodes.count()
    plan = stored.where("level = 1")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(level" in plan
