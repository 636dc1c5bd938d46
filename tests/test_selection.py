"""Selection under intervals, sweeps and covers."""

import random

import pytest

from urank.operators import refine, selection, sweep
from urank.plans import metrics

SCHEMA = "query_id long, object_id long, node_id long, d_lo double, d_hi double, w long, w_total long"


def intervals(spark, seed, n=12, span=8):
    rnd = random.Random(seed)
    rows = []
    for o in range(n):
        a = rnd.randint(0, 20)
        rows.append((0, o, 0, float(a), float(a + rnd.randint(0, span)), rnd.randint(1, 3), 0))
    return rows, spark.createDataFrame(rows, SCHEMA)


@pytest.mark.parametrize("seed", range(3))
def test_kth_candidates(spark, seed):
    rows, df = intervals(spark, seed)
    k = 4
    found = {r["object_id"] for r in selection.kth_candidates(df, ["query_id"], k).collect()}
    group = {r["object_id"] for r in selection.group_candidates(df, ["query_id"], k).collect()}
    rnd = random.Random(seed)
    for _ in range(200):  # whatever the true values are, the k-th smallest is a candidate
        values = sorted((rnd.uniform(lo, hi), o) for _, o, _, lo, hi, _, _ in rows)
        assert values[k - 1][1] in found
    t = selection.max_overlap(df, ["query_id"]).head()["t"]
    brute = max(sum(lo <= x <= hi for *_, lo, hi, _, _ in rows) for x in {r[3] for r in rows})
    assert t == brute
    assert len(found) <= 2 * t and found <= group and len(group) <= 2 * t
    sizes = {r["method"]: r["candidates"] for r in metrics.candidate_sizes(df, k).collect()}
    assert sizes == {"bound": len(found), "group": len(group)}


@pytest.mark.parametrize("mode", ["ascending", "descending"])
def test_quantile_candidates(spark, mode):
    rows, df = intervals(spark, 7)
    found = {r["object_id"] for r in selection.quantile_candidates(df, ["query_id"], (1, 2), mode).collect()}
    rnd, total = random.Random(1), sum(r[5] for r in rows)
    for _ in range(200):
        run = 0
        for _, o, w in sorted((rnd.uniform(r[3], r[4]), r[1], r[5]) for r in rows):
            run += w
            if 2 * run >= total:
                assert o in found
                break
    tight = {r["object_id"] for r in selection.quantile_candidates(df, ["query_id"]).collect()}
    assert tight <= found


def test_overlap_groups_are_disjoint_and_few(spark):
    rows, df = intervals(spark, 3, n=20)
    got = selection.overlap_groups(df, ["query_id"]).collect()
    groups = {}
    for r in got:
        groups.setdefault(r["group_no"], []).append((r["d_lo"], r["d_hi"]))
    for g in groups.values():
        g.sort()
        assert all(a[1] < b[0] for a, b in zip(g, g[1:], strict=False))
    assert len(groups) == selection.max_overlap(df, ["query_id"]).head()["t"]


def test_decide(spark):
    rows = [(0, 1, 0.0, 1.0), (0, 2, 1.5, 2.0), (0, 3, 1.8, 4.0), (0, 4, 5.0, 6.0)]
    df = spark.createDataFrame(rows, "query_id long, object_id long, rmin double, rmax double")
    got = {r["object_id"]: r["status"] for r in selection.decide_topk(df, ["query_id"], 2).collect()}
    assert got == {1: "in", 2: "open", 3: "open", 4: "out"}
    few = {r["object_id"]: r["status"] for r in selection.decide_topk(df.where("object_id < 3"), ["query_id"], 2).collect()}
    assert few == {1: "in", 2: "in"}


def test_bounds_from_interval_ranks(spark):
    # weights .2 .4 .4 with rank bounds [.5, 1.2] [1.2, 1.6] [1.2, 2.5]
    rows = [(0, 1, 1, 0.5, 1.2, 1, 5), (0, 1, 2, 1.2, 1.6, 2, 5), (0, 1, 3, 1.2, 2.5, 2, 5)]
    df = spark.createDataFrame(rows, "query_id long, object_id long, node_id long, r_lo double, r_hi double, w long, w_total long")
    er, mr = sweep.object_bounds(df).head(), sweep.object_bounds(df, "median").head()
    assert (round(er["rmin"], 9), round(er["rmax"], 9)) == (1.06, 1.88)
    assert (mr["rmin"], mr["rmax"]) == (1.2, 1.6)


@pytest.mark.parametrize("buckets", [0, 3])
def test_interval_ranks_by_definition(spark, buckets):
    rnd = random.Random(4)
    rows = []
    for o in range(6):
        for n in range(3):
            a = rnd.randint(0, 9)
            rows.append((0, o, n, float(a), float(a + rnd.randint(0, 4)), 1, 3))
    got = sweep.interval_rank_bounds(spark.createDataFrame(rows, SCHEMA), buckets=buckets).collect()
    for r in got:
        low = sum(1 / 3 for _, o, _, _, hi, _, _ in rows if o != r["object_id"] and hi < r["d_lo"])
        high = sum(1 / 3 for _, o, _, lo, _, _, _ in rows if o != r["object_id"] and lo <= r["d_hi"])
        assert r["r_lo"] == pytest.approx(low) and r["r_hi"] == pytest.approx(high)


def test_cover(spark):
    rows = [(0, 1, 0, 0.0, 2.0, 1, 1), (0, 2, 0, 1.0, 3.0, 1, 1), (0, 3, 0, 3.0, 3.5, 1, 1), (0, 4, 0, 5.0, 6.0, 1, 1)]
    df = spark.createDataFrame(rows, SCHEMA)
    cover = refine.active_cover(df, ["query_id"])
    assert sorted((r["cover_lo"], r["cover_hi"]) for r in cover.collect()) == [(0.0, 3.5), (5.0, 6.0)]
    others = spark.createDataFrame([(0, 9, i, lo, hi, 1, 1) for i, (lo, hi) in enumerate([(3.6, 4.0), (3.4, 4.0), (4.0, 7.0), (6.5, 7.0), (6.0, 6.0)])], SCHEMA)
    got = {r["node_id"]: r["hit"] for r in refine.overlapped(others, cover, ["query_id"]).collect()}
    assert got == {0: False, 1: True, 2: True, 4: True}  # one begins past the horizon and is gone


def test_costs_and_rates(spark):
    _, df = intervals(spark, 1)
    assert metrics.probe_cost(df).head()["cost"] == 12
    assert metrics.probe_cost(df, "w").head()["cost"] == sum(r[5] for r in intervals(spark, 1)[0])
