"""Definitions, exact methods and their agreement."""

import re

import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from tests.helpers import lower_median, objects, point, random_spec, reference_by_worlds, reference_ranks, rows_of, top
from urank.model import from_probabilities, validate_instances
from urank.operators import approx, baselines, exact, index, prune, ranks, refine, region_index, store, worlds
from urank.plans import api, indexes
from urank.sources import fixtures
from urank.sources.io import scratch

#: Three objects on a line whose instances come in the order a1 b1 a2 b2 c1 a3 from the origin.
LINE = {1: [(3, [1.0]), (3, [3.0]), (4, [6.0])], 2: [(4, [2.0]), (6, [4.0])], 3: [(1, [5.0])]}


def test_worked_example(spark):
    inst, q = objects(spark, LINE), point(spark, 0)
    assert rows_of(exact.expected_rank_knn(inst, q, 3)) == [(2, 0.48), (1, 0.92), (3, 1.6)]
    assert rows_of(exact.median_rank_knn(inst, q, 3)) == [(1, 0.4), (2, 0.6), (3, 1.6)]
    _, prob = worlds.enumerate_worlds(inst)
    assert sorted(round(r["prob"], 6) for r in prob.collect()) == [0.12, 0.12, 0.16, 0.18, 0.18, 0.24]
    assert rows_of(baselines.enumerate_knn(inst, q, 3)) == [(2, 0.48), (1, 0.92), (3, 1.6)]
    assert rows_of(baselines.enumerate_knn(inst, q, 3, "median")) == [(1, 0.4), (2, 0.6), (3, 1.6)]


@pytest.mark.parametrize("seed", range(4))
def test_worlds_agree_with_masses(spark, seed):
    spec = random_spec(seed)
    q = [2.0, 3.0]
    er, mr = reference_by_worlds(spec, q)
    by_mass = reference_ranks(spec, q)
    for o, pairs in by_mass.items():
        assert sum(r * w for r, w in pairs) / sum(w for _, w in pairs) == pytest.approx(er[o])
        assert lower_median(pairs) == pytest.approx(mr[o])
    inst, at = objects(spark, spec), point(spark, *q)
    assert rows_of(exact.expected_rank_knn(inst, at, 5)) == top(er, 5)
    assert rows_of(exact.median_rank_knn(inst, at, 5)) == top(mr, 5)


@pytest.mark.parametrize("seed", [11, 12])
@pytest.mark.parametrize("score", ["expected", "median"])
def test_all_exact_methods_agree(spark, seed, score):
    spec = random_spec(seed, n=14, m=9, grid=12)
    inst, q = objects(spark, spec), point(spark, 4, 5)
    by_mass = reference_ranks(spec, [4, 5])
    truth = {o: (sum(r * w for r, w in p) / sum(w for _, w in p) if score == "expected" else lower_median(p)) for o, p in by_mass.items()}
    want = top(truth, 4)
    nodes = index.build_pyramid(inst, 2)
    assert rows_of(refine.refine_knn(nodes, q, 4, score)) == want
    for method in ("scan", "full_scan", "selfjoin"):
        assert rows_of(api.knn(inst, q, 4, score, method)) == want
    for pruned in (True, False):
        for buckets in (0, 5):
            found = exact.scores(inst, q, 4, score, filtered=pruned, buckets=buckets)
            assert rows_of(exact.rank_topk(found, 4)) == want
    if score == "median":
        assert rows_of(exact.median_rank_knn(inst, q, 4, strategy="median_distance")) == want


def test_partition_count_does_not_matter(spark):
    spec = random_spec(21, n=12, m=6)
    q = point(spark, 1, 1)
    answers = {tuple(rows_of(exact.expected_rank_knn(objects(spark, spec).repartition(p), q, 5, buckets=b))) for p, b in ((1, 0), (4, 4), (17, 3))}
    assert len(answers) == 1


def test_no_task_orders_more_than_a_bucket(spark, monkeypatch):
    """With many rows windows go over buckets of a query, and of an object, never over one of them whole."""
    monkeypatch.setattr(ranks, "BUCKET_ROWS", 10)
    spec = random_spec(23, n=14, m=8, grid=5)
    inst, q = objects(spark, spec), point(spark, 1, 1)
    want = top({o: sum(r * w for r, w in p) / sum(w for _, w in p) for o, p in reference_ranks(spec, [1, 1]).items()}, 5)
    found = exact.expected_rank_knn(inst, q, 5, prune=False)
    assert rows_of(found) == want and rows_of(baselines.full_scan_knn(inst, q, 5)) == want
    plan = ranks.strictly_nearer(ranks.placed(inst, q), 4)._jdf.queryExecution().executedPlan().toString()
    windows = re.findall(r"Window \[.*?\], \[(.*?)\], \[d#", plan)
    assert windows and all("bucket_" in w for w in windows)
    assert rows_of(refine.refine_knn(index.build_pyramid(inst, 2), q, 5)) == want


@pytest.mark.parametrize("score,phi", [("expected", (1, 2)), ("median", (1, 2)), ("quantile", (9, 10)), ("quantile", (1, 4))])
def test_every_method_and_score_against_enumeration(spark, score, phi):
    spec = random_spec(41, n=6, m=3, grid=7)
    inst, q = objects(spark, spec), point(spark, 3, 2)
    want = rows_of(api.knn(inst, q, 3, score, "enumerate", phi=phi))
    num, den = phi
    by_mass = reference_ranks(spec, [3, 2])
    by_hand = {o: sum(r * w for r, w in p) / sum(w for _, w in p) if score == "expected" else lower_median(p, num, den) for o, p in by_mass.items()}
    assert want == top(by_hand, 3)
    stored = store.build(inst, scratch(spark, "test"), 2, 50)
    for method in ("scan", "full_scan", "selfjoin", "refine", "auto"):
        assert rows_of(api.knn(inst, q, 3, score, method, phi=phi)) == want, method
    for method in ("scan", "full_scan", "refine"):
        assert rows_of(api.knn(inst, q, 3, score, method, phi=phi, stored=stored)) == want, method
    # worlds that are all the worlds there are give the same, whatever the score
    every, prob = worlds.enumerate_worlds(inst)
    ranked = ranks.world_ranks(every, q)
    exactly = ranks.expected_rank_from_worlds(ranked, prob) if score == "expected" else ranks.median_rank_from_worlds(ranked, prob, phi=phi)
    assert rows_of(exact.rank_topk(exactly, 3)) == want
    sampled = api.knn(inst, q, 3, score, "sample", phi=phi, stored=stored, samples=50)
    drawn = worlds.sample_worlds(inst, 50)
    assert rows_of(sampled) == rows_of(approx.knn(drawn, q, 3, "expected" if score == "expected" else "median", phi=phi)) == rows_of(api.knn(inst, q, 3, score, "sample", phi=phi, samples=50))


def test_worlds_from_outside_are_not_filtered_for_medians(spark):
    # object 1 is at 1 or at 10 with even chances, two others then are nearer or not; object 2 is always just behind it
    rows = [(w, o, w % 2, [x]) for w in range(4) for o, x in ((1, 5.0), (2, 5.1 + w % 2 * 0.01), (3, 1.0 if w % 2 else 9.0), (4, 1.0 if w % 2 else 9.0))]
    drawn = spark.createDataFrame(rows, "world_id int, object_id long, instance_id long, coords array<double>")
    inst = drawn.select("object_id", "instance_id", "coords").distinct().withColumn("w", F.lit(1).cast("long")).withColumn("w_total", F.count("*").over(Window.partitionBy("object_id")))
    q = point(spark, 0)
    free = rows_of(exact.rank_topk(approx.median_rank(drawn, q), 2))
    assert rows_of(api.knn(inst, q, 2, "median", "sample", drawn=drawn)) == free
    assert "is_candidate" not in str(api.knn(inst, q, 2, "median", "sample", drawn=drawn)._jdf.queryExecution().logical())
    assert rows_of(api.knn(inst, q, 2, "expected", "sample", drawn=drawn)) == rows_of(exact.rank_topk(approx.expected_rank(drawn, q), 2))


def test_empty_and_unsound_inputs(spark):
    good, q = objects(spark, LINE), point(spark, 0)
    none = good.limit(0)
    for method in ("scan", "full_scan", "selfjoin", "refine", "sample"):
        assert api.knn(none, q, 3, method=method).count() == 0, method
    assert api.knn(good, q.limit(0), 3).count() == 0
    assert api.knn(none, q, 3, metric="cosine").count() == 0
    missing = good.withColumn("coords", F.when(F.col("object_id") != 2, F.col("coords")))
    with pytest.raises(ValueError, match="missing coordinate: 2"):
        api.knn(missing, q, 3)
    # enough objects of one instance have one world, however many they are
    many = objects(spark, {o: [(1, [o])] for o in range(70)})
    assert rows_of(api.knn(many, q, 2, method="enumerate")) == [(0, 0.0), (1, 1.0)]
    with pytest.raises(ValueError, match="null id"):
        api.knn(good.withColumn("object_id", F.when(F.col("object_id") != 2, F.col("object_id"))), q, 3)
    away = objects(spark, {1: [(1, [1, 2]), (1, [2, 1])], 2: [(1, [3, 1])], 3: [(1, [1, 5])]})
    by_angle = rows_of(api.knn(away, point(spark, 1, 1), 2, metric="cosine"))
    assert by_angle == rows_of(exact.expected_rank_knn(away, point(spark, 1, 1), 2, False, "cosine")) and len(by_angle) == 2
    with pytest.raises(ValueError, match="boxes"):
        api.knn(away, point(spark, 1, 1), 2, method="refine", metric="cosine")


def test_indexed_filter_keeps_the_same_and_looks_at_few(spark):
    spec = {o: [(1, [(o * 37 % 101) + 0.2 * i, (o * 53 % 97) + 0.1 * i]) for i in range(3)] for o in range(1200)}
    inst = objects(spark, spec)
    q = spark.createDataFrame([(i, [float(x), float(y)]) for i, (x, y) in enumerate(((50, 50), (0, 0), (90, 10)))], "query_id long, coords array<double>")
    regions = prune.build_regions(inst).persist()
    ix = region_index.build(regions)
    assert ix.tiers[-1].agg(F.sum("n_obj")).head()[0] == 1200
    shown = ["query_id", "object_id", "d_lo", "d_hi", "is_candidate"]
    for queries in (q, q.select("query_id", F.col("coords").alias("q_lo"), F.transform("coords", lambda x: x + 3).alias("q_hi"))):
        plain, indexed = prune.region_filter(regions, prune.as_boxes(queries), 5).select(shown), region_index.region_filter(ix, queries, 5).select(shown)
        assert plain.exceptAll(indexed).count() == 0 and indexed.exceptAll(plain).count() == 0
    assert region_index.region_filter(ix, q, 5000).count() == 3600  # more than there are: all
    regions.unpersist()


def test_stored_index_is_found_again(spark):
    spec = random_spec(51, n=30, m=9, grid=30)
    inst, q = objects(spark, spec), point(spark, 10, 10)
    path = scratch(spark, "test")
    store.build(inst, path, 3, 120)
    ix = store.open_index(spark, path)
    for score in ("expected", "median"):
        assert rows_of(ix.refined(q, 4, score)) == rows_of(api.knn(inst, q, 4, score))
    shown = ["world_id", "object_id", "instance_id", "coords"]
    assert ix.worlds(s=60).select(shown).exceptAll(worlds.sample_worlds(inst, 60).select(shown)).count() == 0 and ix.worlds(s=60).count() == 60 * 30
    kept = ix.contributors(q, 4)
    plan = ix.nodes(kept).where("level = 1")._jdf.queryExecution().executedPlan().toString()
    assert "slab" in plan[plan.index("PartitionFilters") :] and "level" in plan[plan.index("PartitionFilters") :]


def test_quantiles_and_metrics(spark):
    spec = random_spec(5, n=6, m=5)
    inst, q = objects(spark, spec), point(spark, 0, 0)
    by_mass = reference_ranks(spec, [0, 0])
    for phi in ((1, 4), (9, 10)):
        want = top({o: lower_median(p, *phi) for o, p in by_mass.items()}, 3)
        assert rows_of(api.knn(inst, q, 3, "quantile", phi=phi)) == want
    for metric in ("l1", "linf"):
        assert rows_of(exact.expected_rank_knn(inst, q, 3, True, metric)) == rows_of(exact.expected_rank_knn(inst, q, 3, False, metric))
    assert len(rows_of(exact.expected_rank_knn(inst.where("not exists(coords, x -> x = 0)"), point(spark, 1, 1), 2, False, "cosine"))) == 2


def test_region_filter_keeps_every_answer(spark):
    spec = {o: [(1, [o * 1.0 + 0.1 * i, 0.0]) for i in range(3)] for o in range(40)}
    inst, q = objects(spark, spec), point(spark, 7, 0)
    kept = prune.region_filter(prune.build_regions(inst), q, 3)
    assert kept.count() < 20 and prune.rows_of_a_query(kept) < 60 and kept.where("is_candidate").count() >= 3
    assert rows_of(exact.expected_rank_knn(inst, q, 3)) == rows_of(exact.expected_rank_knn(inst, q, 3, False))


def test_filter_is_unsafe_for_correlated_medians(spark):
    # one object's rank is 0 or 2 with even chances; the next is always one behind it, at an instance of its own per case
    rows = []
    for world in range(4):
        far = world % 2
        rows += [(world, 1, 0 if not far else 10, [5.0]), (world, 2, 20 + far, [5.1 + far * 0.01])]
        rows += [(world, o, far, [1.0 if far else 9.0]) for o in (3, 4)]
    drawn = spark.createDataFrame(rows, "world_id int, object_id long, instance_id long, coords array<double>")
    drawn = drawn.withColumn("instance_id", F.when(F.col("object_id") == 1, F.lit(0)).otherwise(F.col("instance_id")))
    q = point(spark, 0)
    mr = {r["object_id"]: r["score"] for r in ranks.median_rank_from_worlds(ranks.world_ranks(drawn, q)).collect()}
    er = {r["object_id"]: r["score"] for r in ranks.expected_rank_from_worlds(ranks.world_ranks(drawn, q)).collect()}
    assert er[1] < er[2]
    assert mr[1] == 1.0 and mr[2] == 1.0  # a wholly nearer object is not ahead by median


def test_refinement_bounds_hold_and_reads_less_than_full_scan(spark):
    spec = {o: [(1 + i % 2, [(o * 37 % 50) + 0.5 * i, (o * 11 % 50) + 0.6 * (i * 7 % 16)]) for i in range(16)] for o in range(1, 50)}
    inst, q = objects(spark, spec), point(spark, 20, 20)
    nodes = index.build_pyramid(inst, 4).persist()
    truth = {o: sum(r * w for r, w in p) / sum(w for _, w in p) for o, p in reference_ranks(spec, [20, 20]).items()}
    log = refine.RoundLog()
    bounds = refine.refine(nodes, refine.point_nodes(q), 5, log=log).collect()
    for r in bounds:
        if r["rmin"] is not None and r["status"] != "out":
            assert r["rmin"] - 1e-6 <= truth[r["object_id"]] <= r["rmax"] + 1e-6
    assert {r["object_id"] for r in bounds if r["status"] != "out"} >= {o for o, _ in top(truth, 5)}
    assert sum(r["probed"] for r in log.accesses().collect()) > 0
    assert nodes.groupBy("level").agg(F.sum("w").alias("w")).select("w").distinct().count() == 1
    nodes.unpersist()


def test_instances_are_checked(spark):
    good = objects(spark, LINE)
    assert validate_instances(good).count() == 0
    bad = good.withColumn("w", F.when(F.col("object_id") == 2, F.lit(0)).otherwise(F.col("w")).cast("long"))
    assert {r["problem"] for r in validate_instances(bad).collect()} == {"weight not positive", "weights and total differ"}
    p = spark.createDataFrame([(1, 1, [0.0], 0.25), (1, 2, [1.0], 0.75)], "object_id long, instance_id long, coords array<double>, p double")
    assert [r["w"] for r in from_probabilities(p).orderBy("instance_id").collect()] == [250_000_000_000, 750_000_000_000]


def test_plans_have_no_cartesian_product_and_broadcast_thresholds(spark, small):
    from urank.sources import fixtures

    answer = exact.expected_rank_knn(fixtures.compact(spark, small), point(spark, 0.5, 0.5), 5)
    plan = answer._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastHashJoin" in plan
    assert "Python" not in plan and "Pandas" not in plan


def test_index_makes_only_what_is_read(spark, small):
    """The region filter alone needs neither pyramid nor worlds, and many regions lie in few folders."""
    ix = indexes.indexed(spark, ("lazy", small), lambda: fixtures.compact(spark, small), 8, 20)
    assert ix.contributors(fixtures.points(spark, [(0, [0.5, 0.5])]), 5).count()
    assert not indexes._exists(spark, f"{ix.path}/nodes") and not indexes._exists(spark, f"{ix.path}/worlds")
    assert ix.worlds().count() == 20 * ix.table("regions").count() and not indexes._exists(spark, f"{ix.path}/nodes")
    assert ix.instances().count() == fixtures.compact(spark, small).count() and ix.table("nodes") is ix.table("nodes")
    at = F.array(F.col("id") / 70_000.0, F.pmod(F.col("id") * 7919, F.lit(70_001)) / 70_001.0)
    many = spark.range(70_000).select(F.col("id").alias("object_id"), at.alias("mbr_lo"), at.alias("mbr_hi"), F.lit(1).cast("long").alias("w_total"), F.lit(1).cast("long").alias("n_inst"))
    assert region_index.place(many).select("slab").distinct().count() <= 64


def test_index_lists_few_folders_and_broadcasts_no_table_of_its_own(spark, monkeypatch):
    """Folders are few enough for the driver to list them without a job, and tables that grow with the data are not sent to it."""
    monkeypatch.setattr(region_index, "TASK_REGIONS", 4)
    spec = {o: [(1, [float(o % 17), float(o % 13)]), (1, [float(o % 17) + 0.5, float(o % 13)])] for o in range(400)}
    inst, q, plans = objects(spark, spec), point(spark, 8, 6), []
    written = index.materialised
    monkeypatch.setattr(index, "materialised", lambda df: (plans.append(df._jdf.queryExecution().executedPlan().toString()), written(df))[1])
    ix = store.build(inst, scratch(spark, "test"), 2, 100)
    assert ix.table("regions").select(F.shiftright("pos", 33)).distinct().count() > 8 >= ix.table("regions").select("slab").distinct().count() > 1
    assert plans and all("SortMergeJoin" in p and "BroadcastHashJoin" not in p for p in plans)
    for name in ("nodes", "worlds"):
        assert len({f.rpartition("/")[0] for f in ix.table(name).inputFiles()}) <= 32
    assert rows_of(ix.refined(q, 4)) == rows_of(api.knn(inst, q, 4)) == rows_of(exact.expected_rank_knn(ix.instances(ix.contributors(q, 4)), q, 4, kept=ix.contributors(q, 4)))
    assert ix.worlds(ix.contributors(q, 4), 60).join(ix.contributors(q, 4), "object_id").count() == 60 * ix.contributors(q, 4).count()
