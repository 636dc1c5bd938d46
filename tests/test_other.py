"""Baselines, properties, generated data, costs, SQL surface, streaming, entry module."""

import json
import math

import pytest
from pyspark.sql import functions as F

from tests.helpers import objects, point, random_spec, reference_ranks, rows_of
from urank.functions import geometry, sql
from urank.operators import baselines, exact, properties, prune, ranks, worlds
from urank.plans import cost, metrics
from urank.sources import datagen, fixtures, io
from urank.streaming import windows


def test_properties_hold(spark):
    spec = random_spec(17, n=9, m=5)
    inst, q = objects(spark, spec).persist(), point(spark, 3, 3)
    for score in ("expected", "median"):
        scores = exact.scores(inst, q, 9, score, filtered=False).persist()
        answer = exact.rank_topk(scores, 4)
        assert properties.exact_k(answer, q, 4).count() == 0
        assert properties.containment(lambda k, s=scores: exact.rank_topk(s, k), 6).count() == 0
        assert properties.unique_ranking(answer).count() == 0
        assert properties.unfair(properties.dominance_pairs(inst, q), answer).count() == 0
        first = answer.orderBy("rank_no").head()["object_id"]
        nearer = exact.rank_topk(exact.scores(properties.moved(inst, [first], [3, 3], 0.5), q, 9, score, filtered=False), 4)
        assert nearer.where(F.col("object_id") == first).count() == 1
        last = exact.rank_topk(scores, 9).orderBy(F.desc("rank_no")).head()["object_id"]
        farther = exact.rank_topk(exact.scores(properties.moved(inst, [last], [3, 3], 1.5), q, 9, score, filtered=False), 4)
        assert farther.where(F.col("object_id") == last).count() == 0
    rows = ranks.placed(inst, q)
    by_rank = lambda r: exact.rank_topk(ranks.expected_rank(ranks.strictly_nearer(r)), 4)
    assert properties.value_invariance(rows, by_rank, lambda d: F.exp(d)).count() == 0


def test_other_meanings_break_properties(spark):
    # mean distance changes its mind when distances are stretched
    spec = {1: [(1, [1.0]), (1, [10.0])], 2: [(1, [5.0])], 3: [(1, [20.0])]}
    inst, q = objects(spark, spec), point(spark, 0)
    mean = lambda r: exact.rank_topk(r.groupBy("query_id", "object_id").agg(F.sum(F.col("d") * ranks.share()).alias("score")), 1)
    assert properties.value_invariance(ranks.placed(inst, q), mean, lambda d: F.when(d > 6, d * 0 + 6).otherwise(d)).count() == 2
    assert rows_of(baselines.expected_distance_knn(inst, q, 1)) == [(2, 5.0)]
    # an object that is always second is never nearest, and sets of two need not contain the set of one
    rows = [(w, o, w, [float(x)]) for w, places in enumerate([{1: 0, 2: 1, 3: 2}, {3: 0, 2: 1, 1: 2}]) for o, x in places.items()]
    drawn = spark.createDataFrame(rows, "world_id int, object_id long, instance_id long, coords array<double>")
    assert {r["object_id"] for r in baselines.nn_probability_from_worlds(drawn, q, 3).collect()} == {1, 3}
    assert {r["members"]: r["prob"] for r in baselines.set_probability_knn(drawn, q, 2).collect()} == {"1,2": 0.5, "2,3": 0.5}
    assert baselines.set_probability_knn(drawn, q, 2, 0.6).count() == 0


def test_nearest_probability_by_worlds(spark):
    spec = {1: [(1, [1.0]), (2, [4.0])], 2: [(1, [2.0]), (1, [5.0])], 3: [(1, [3.0]), (3, [6.0])]}
    inst, q = objects(spark, spec), point(spark, 0)
    every, prob = worlds.enumerate_worlds(inst)
    first = ranks.world_ranks(every, q).where("rank_ = 0").join(prob, "world_id").groupBy("object_id").agg(F.sum("prob").alias("p"))
    want = {r["object_id"]: round(r["p"], 6) for r in first.collect()}
    got = {r["object_id"]: r["prob"] for r in baselines.nn_probability_knn(inst, q, 3).collect()}
    assert got == pytest.approx(want)


def test_geometry(spark):
    df = spark.createDataFrame([([0.0, 0.0], [2.0, 1.0], [3.0, 3.0])], "lo array<double>, hi array<double>, q array<double>")
    lo, hi = geometry.box_distance(F.col("lo"), F.col("hi"), F.col("q"), 2)
    row = df.select(lo.alias("lo_"), hi.alias("hi_")).head()
    assert (row["lo_"], row["hi_"]) == pytest.approx((math.hypot(1, 2), math.hypot(3, 3)))
    near, far = geometry.ball_distance(F.col("lo"), F.lit(1.0), F.col("q"), 2)
    row = df.select(near.alias("n"), far.alias("f")).head()
    assert (row["n"], row["f"]) == pytest.approx((math.hypot(3, 3) - 1, math.hypot(3, 3) + 1))
    wide = spark.createDataFrame([([0.5] * 12, [1.0] * 12, [2.0] * 12)], "lo array<double>, hi array<double>, q array<double>")
    for metric, least, most in (("l2", math.sqrt(12), 1.5 * math.sqrt(12)), ("l1", 12, 18), ("linf", 1, 1.5)):
        lo, hi = geometry.box_distance(F.col("lo"), F.col("hi"), F.col("q"), 12, metric)
        row = wide.select(lo.alias("a"), hi.alias("b"), geometry.distance(F.col("lo"), F.col("q"), 12, metric).alias("c")).head()
        assert (row["a"], row["b"], row["c"]) == pytest.approx((least, most, most))


@pytest.mark.parametrize("family", datagen.FAMILIES)
@pytest.mark.parametrize("dim", [2, 3])
def test_generated_instances_stay_in_their_ball(spark, family, dim):
    centres = datagen.uniform_centres(spark, 20, dim)
    inst = datagen.instances(centres, 30, 0.1, family, dim, weights="skewed")
    far = inst.join(centres.withColumnRenamed("coords", "c"), "object_id").select(geometry.distance(F.col("coords"), F.col("c"), dim).alias("d")).agg(F.max("d")).head()[0]
    assert far <= 0.1 + 1e-9 and inst.count() == 600
    assert inst.repartition(7).exceptAll(inst).count() == 0
    q = datagen.query_objects(centres, 3, 10, 0.05, dim=dim)
    assert q.count() == 30 and q.select("query_id").distinct().count() == 3


def test_laws_of_generated_instances(spark):
    centre = spark.createDataFrame([(k, [0.0, 0.0, 0.0]) for k in range(40)], "object_id long, coords array<double>")
    for dim in (2, 3):
        at = centre.withColumn("coords", F.slice("coords", 1, dim))
        # distances to the first instance follow the law, between nothing and the farthest point of the ball
        inst = datagen.instances(at, 200, 1.0, "zipf", dim)
        rows = [(r["object_id"], r["instance_id"], r["coords"]) for r in inst.collect()]
        anchor = {o: c for o, i, c in rows if i == 1}
        shares = sorted(math.dist(c, anchor[o]) / (1 + math.hypot(*anchor[o])) for o, i, c in rows if i > 1)
        limits = datagen.zipf_limits(datagen.ZIPF_Z, datagen.ZIPF_BINS)
        for part in (0.1, 0.25, 0.5, 0.75):
            assert abs(sum(x <= part for x in shares) / len(shares) - limits[int(part * datagen.ZIPF_BINS) - 1]) < 0.02
        # a normal law cut off at the edge: nothing is piled up there
        lengths = [math.hypot(*r["coords"]) for r in datagen.instances(at, 400, 1.0, "normal", dim).collect()]
        assert max(lengths) < 1 and sum(x > 0.999 for x in lengths) <= 2
        mean = math.sqrt(2) * math.gamma((dim + 1) / 2) / math.gamma(dim / 2) * datagen.SIGMA_SHARE
        assert abs(sum(lengths) / len(lengths) - mean) < 0.005


def test_masses_of_cells():
    cells = datagen.cell_masses(7, 2, "uniform")
    assert abs(sum(w for _, _, w in cells) - 1e6) < 50
    whole = [w for _, at, w in cells if math.hypot(*at) < 0.7]
    assert abs(whole[0] / 1e6 - (2 / 7) ** 2 / math.pi) < 0.002
    normal = {at: w for _, at, w in datagen.cell_masses(7, 2, "normal")}
    phi = lambda x: math.erf(x / datagen.SIGMA_SHARE / math.sqrt(2)) / 2
    assert abs(normal[(0.0, 0.0)] / 1e6 - (2 * phi(1 / 7)) ** 2) < 0.002


def test_continuous_objects(spark):
    params = datagen.uniform_centres(spark, 4, 2).withColumn("radius", F.lit(0.1)).withColumn("family", F.when(F.col("object_id") % 2 == 0, "normal").otherwise("uniform"))
    for inst in (datagen.sample_continuous(params, 50), datagen.discretise(params, 9)):
        mean = inst.groupBy("object_id").agg((F.sum(F.col("coords")[0] * ranks.share())).alias("x")).join(params, "object_id")
        assert mean.select(F.max(F.abs(F.col("x") - F.col("coords")[0]))).head()[0] < 0.05


def test_costs():
    assert cost.expected_candidates(100, 10, 0.0) == pytest.approx(10)
    assert cost.expected_leaf_io(100_000, 4000, 32, 50, 0.01, "median") < cost.expected_leaf_io(100_000, 4000, 32, 50, 0.01)
    assert cost.samples_for_error(0.05, 0.05) == math.ceil(math.log(40) / 0.005)
    assert cost.samples_for_precision(0.1, 0.1, 10, 100) > cost.samples_for_precision(0.2, 0.1, 10, 100)
    assert cost.swap_probability(10, 100, 200) < cost.swap_probability(5, 100, 200) < 1
    io_cost = cost.expected_sample_io(1000, 10, 0.01, 50, 32)
    assert io_cost["leaves"] == pytest.approx(io_cost["entries"] / 32)
    assert cost.choose_plan(100_000, 4000, 40, 0.02) == "refine" and cost.choose_plan(1000, 4, 10, 0.001) == "scan"
    assert cost.choose_plan(100_000, 4000, 40, 0.02, samples=50) == "sample"


def test_leaf_model_orders_scores_as_measured(spark):
    from urank.operators import index, refine

    inst = datagen.instances(datagen.uniform_centres(spark, 300, 2), 64, 0.03, "uniform").persist()
    nodes = index.build_pyramid(inst, 8).persist()
    q = datagen.query_points(spark, 3, 2)
    probed = {}
    for score in ("expected", "median"):
        log = refine.RoundLog()
        refine.refine(nodes, refine.point_nodes(q), 5, score, log=log)
        probed[score] = sum(r["probed"] for r in log.accesses().collect())
    assert probed["median"] <= probed["expected"]
    kept = prune.region_filter(nodes.where("level = 0"), prune.as_boxes(q), 5)
    assert probed["expected"] <= sum(r["probed"] for r in baselines.full_scan_accesses(kept, 8).collect()) * 2
    table = log.table()
    assert table.where("round > 0 and (candidates > contributors or active > candidates)").count() == 0
    nodes.unpersist()
    inst.unpersist()


def test_sql_surface(spark):
    sql.register(spark)
    row = spark.sql("select l2_distance(array(0D, 0D), array(3D, 4D)) a, box_min_distance(array(0D), array(1D), array(3D)) b, box_max_distance(array(0D), array(1D), array(3D)) c").head()
    assert (row["a"], row["b"], row["c"]) == (5.0, 2.0, 3.0)
    df = spark.createDataFrame([(1, 3.0, 1), (1, 1.0, 1), (1, 2.0, 3)], "k int, v double, w long")
    assert df.groupBy("k").agg(sql.weighted_lower_median(F.col("v"), F.col("w")).alias("m")).head()["m"] == 2.0
    sql.register_table_function(spark)
    spec = {"query": [0.0], "objects": {"1": [[3, 1.0], [3, 3.0], [4, 6.0]], "2": [[4, 2.0], [6, 4.0]], "3": [[1, 5.0]]}}
    got = spark.sql(f"select * from uncertain_knn('{json.dumps(spec)}', 2, 'expected')").collect()
    assert [(r["object_id"], r["score"]) for r in got] == [(2, 0.48), (1, 0.92)]
    sql.answer_view(exact.expected_rank_knn(objects(spark, random_spec(1)), point(spark, 0, 0), 2))
    assert spark.sql("select count(*) n from knn").head()["n"] == 2


def test_points_are_read_from_text(spark, tmp_path):
    (tmp_path / "p.csv").write_text("id,x0,x1\n1,0.5,2\n2,oops,1\n3,1,1\n")
    (tmp_path / "p.json").write_text('{"id": 1, "x0": 0.5, "x1": 2}\n{"id": 4, "x0": 1}\nnot json\n')
    assert sorted(r["object_id"] for r in io.read_points(spark, str(tmp_path / "p.csv"), "csv", 2).collect()) == [1, 3]
    left = spark.read.text(str(tmp_path / "p.csv")).count() - 1 - 2
    assert io.malformed_points(spark, str(tmp_path / "p.csv"), "csv", 2).count() == left > 0
    assert [r["object_id"] for r in io.read_points(spark, str(tmp_path / "p.json"), "json", 2).collect()] == [1]


def _events(spark):
    rows = [(i, i % 4, f"2024-01-0{1 + i % 3} {i % 20:02d}:00:00", float(i % 7)) for i in range(60)]
    return spark.createDataFrame(rows, "event_id long, user_id long, at string, value double").withColumn("ts", F.to_timestamp("at")).drop("at")


def test_windows_on_batches(spark):
    events = _events(spark)
    day = windows.windowed_objects(events.union(events), "user_id", [F.col("value")], "ts", "1 day", event_id="event_id")
    assert day.count() == 60 and day.select("window_start").distinct().count() == 3
    found = windows.window_knn(day, [0.0], 2)
    assert found.count() == 6
    one = day.where(F.col("window_start") == F.lit("2024-01-01").cast("timestamp"))
    spec = {}
    for r in one.collect():
        spec.setdefault(r["object_id"], []).append((1, r["coords"]))
    truth = {o: sum(x for x, _ in p) / len(p) for o, p in reference_ranks(spec, [0.0]).items()}
    got = {r["object_id"]: r["score"] for r in found.where(F.col("window_start") == F.lit("2024-01-01").cast("timestamp")).collect()}
    assert all(got[o] == pytest.approx(truth[o], abs=1e-6) for o in got)
    assert windows.windowed_objects(events, "user_id", [F.col("value")], "ts", "2 days", "1 day").count() == 120
    assert windows.windowed_objects(events, "user_id", [F.col("value")], "ts", "", session_gap="3 hours").count() == 60


def test_stream_equals_batch(spark, tmp_path):
    events = _events(spark)
    late = spark.createDataFrame([(999, 1, 1.0)], "event_id long, user_id long, value double").withColumn("ts", F.lit("2024-01-09 00:00:00").cast("timestamp"))
    events.unionByName(events).unionByName(late).coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    got = []
    ready = windows.closed_windows(stream, "user_id", [F.col("value")], "ts", "1 hour", "event_id")
    run = windows.continuous_knn(ready, [0.0], 2, lambda df, n: got.extend(df.collect()), str(tmp_path / "state"))
    run.awaitTermination()
    batch = windows.window_knn(windows.windowed_objects(events, "user_id", [F.col("value")], "ts", "1 day"), [0.0], 2).collect()
    key = lambda rows: sorted((str(r["window_start"]), r["rank_no"], r["object_id"], r["score"]) for r in rows)
    assert key(got) == key(batch)


def test_reports(spark):
    rows = spark.createDataFrame([("a", 10, 20, 0.9), ("a", 10, 50, 1.0), ("b", 40, 20, 0.8)], "data string, k int, s int, precision double")
    cube = metrics.report(rows, ["data", "k"])
    assert cube.where("data is null and k is null").head()["mean_precision"] == pytest.approx(0.9)
    assert metrics.pivoted(rows, "data", "s", "precision").columns == ["data", "20", "50"]
    assert metrics.timed(lambda: sum(range(1000)), 4)["sec_per_query"] >= 0


def test_entry_module(spark, small):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    names, oracles = entry.queries(), entry.oracle_sql()
    assert set(oracles) <= set(names)
    region = prune.filter_intervals(prune.region_intervals(prune.build_regions(fixtures.compact(spark, small)), point(spark, 0.5, 0.5)), 10)
    assert region.where("is_candidate").count() >= 10


def test_queries_agree_with_sql(spark, small):
    import duckdb

    from urank.plans import catalogue

    con = duckdb.connect()
    for t in ("part", "lineitem", "orders", "events", "documents", "embeddings", "conversations"):
        con.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    for name in ("er_knn_parts", "mr_knn_median_distance", "er_knn_refined", "region_filter", "sampled_er_knn", "uncertain_query_er", "windowed_knn", "interval_rank_bounds"):
        df = catalogue.QUERIES[name](spark, small)
        columns = sorted(df.columns)
        got = sorted(str([r[c] for c in columns]) for r in df.collect())
        cursor = con.execute(catalogue.ORACLES[name])
        at = [[d[0] for d in cursor.description].index(c) for c in columns]
        assert got == sorted(str([r[i] for i in at]) for r in cursor.fetchall()), name


@pytest.mark.parametrize("name", ["W2", "W7", "W8", "W12"])
def test_workloads(spark, small, name):
    from urank.plans import workloads

    rows = workloads.as_table(spark, small, name).collect()
    assert rows
    if name == "W2":
        assert {r["score"] for r in rows} == {"expected", "median"} and all(r["measured"] >= 0 and r["model"] > 0 for r in rows)
    if name == "W7":
        assert {r["method"] for r in rows} == set(workloads.ALL[3:]) and all(r["sec"] > 0 and r["cpu_sec"] >= 0 for r in rows)
        assert any(r["input_rows"] > 0 for r in rows)
    if name == "W8":
        best = [r["precision"] for r in rows if r["s"] == 12]
        assert all(0 <= r["precision"] <= 1 for r in rows) and sum(best) / len(best) > 0.5


def test_intermediate_folders_need_to_be_shared(monkeypatch):
    class Context:
        master = "spark://somewhere:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        sparkContext = Context()
        conf = {}

    with pytest.raises(ValueError, match="share"):
        io.ensure_checkpoint_dir(Session())


def test_finished_steps_are_deleted(spark):
    import os

    step = io.materialised(spark.range(5))
    path = step.step_path_.removeprefix("file:")
    assert os.path.isdir(path) and step.count() == 5
    io.release(step, spark.range(1))
    assert not os.path.exists(path)


def test_cost_models_read_the_tables(spark, small):
    from urank.plans import catalogue

    for name in ("expected_candidates_model", "leaf_io_model", "sample_size_model"):
        found = catalogue.QUERIES[name](spark, small)
        assert {f.rsplit("/", 1)[1] for f in found.inputFiles()} >= {"lineitem.parquet", "part.parquet"}
    classes = catalogue._classes(spark, small).collect()
    assert sum(r["n"] for r in classes) == fixtures.compact(spark, small).select("object_id").distinct().count()
    got = {(r["tens"], r["k"]): r["value"] for r in catalogue.QUERIES["expected_candidates_model"](spark, small).collect()}
    assert got == {(r["tens"], k): round(cost.expected_candidates(r["n"], k, r["r"]), 6) for r in classes for k in (10, 40, 100)}
