"""Registered queries of the engine and their DuckDB counterparts.

Queries name their tables, objects, query points and parameters; everything is computed over whole tables.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from urank.functions.geometry import distance
from urank.operators import approx, baselines, exact, index, properties, prune, ranks, refine, selection, sweep, uncertain_query, worlds
from urank.plans import api, cost, indexes, metrics, workloads
from urank.plans import oracles as o
from urank.sources import datagen, fixtures
from urank.sources.io import load, materialised
from urank.streaming import windows

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

Q0, K = (0.5, 0.5), 10
DAY_POINT = (50.0, 43200.0)
QUERY_PART = 50
SAMPLES, FEW_SAMPLES = 200, 20
PRICE_K = 100


def query(name: str, sql: str | None = None):
    """Register a query, with its SQL if there is any."""

    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def one(spark: SparkSession, *at: float) -> DataFrame:
    """A single query point, number 0."""
    return fixtures.points(spark, [(0, list(at))])


def answer(df: DataFrame) -> DataFrame:
    """The columns of a single query's answer."""
    return df.select("rank_no", "object_id", "score")


def _scanned(spark: SparkSession, d: str, q: DataFrame, score: str = "expected", phi: tuple[int, int] = (1, 2), strategy: str = "ranks") -> DataFrame:
    """One scan of the contributors' instances, from the stored index."""
    ix = indexes.compact(spark, d)
    kept = ix.contributors(q, K)
    if score == "expected":
        return exact.expected_rank_knn(ix.instances(kept), q, K, kept=kept)
    return exact.median_rank_knn(ix.instances(kept), q, K, strategy=strategy, phi=phi, kept=kept)


_ER = o.knn(o.compact(), o.placed(*Q0))
_MR = o.knn(o.compact(), o.placed(*Q0), o.median())


@query("er_knn_parts", _ER)
def _(spark, d):
    return answer(_scanned(spark, d, one(spark, *Q0)))


@query("er_knn_unindexed", _ER)
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.compact(spark, d), one(spark, *Q0), K))


@query("er_knn_unpruned", _ER)
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.compact(spark, d), one(spark, *Q0), K, prune=False, buckets=16))


@query("er_knn_refined", _ER)
def _(spark, d):
    return answer(indexes.compact(spark, d).refined(one(spark, *Q0), K))


@query("mr_knn_parts", _MR)
def _(spark, d):
    return answer(_scanned(spark, d, one(spark, *Q0), "median"))


@query("mr_knn_median_distance", _MR)
def _(spark, d):
    return answer(_scanned(spark, d, one(spark, *Q0), "median", strategy="median_distance"))


@query("mr_knn_refined", _MR)
def _(spark, d):
    return answer(indexes.compact(spark, d).refined(one(spark, *Q0), K, "median"))


@query("quantile_rank_knn", o.knn(o.compact(), o.placed(*Q0), o.median(9, 10)))
def _(spark, d):
    return answer(_scanned(spark, d, one(spark, *Q0), "median", (9, 10)))


@query("quantile_rank_knn_refined", o.knn(o.compact(), o.placed(*Q0), o.median(9, 10)))
def _(spark, d):
    return answer(indexes.compact(spark, d).refined(one(spark, *Q0), K, "median", phi=(9, 10)))


def _full_scan(spark: SparkSession, d: str, score: str = "expected") -> DataFrame:
    ix, q = indexes.compact(spark, d), one(spark, *Q0)
    kept = ix.contributors(q, K)
    return baselines.full_scan_knn(ix.instances(kept), q, K, score, kept=kept)


@query("er_knn_full_scan", _ER)
def _(spark, d):
    return answer(_full_scan(spark, d))


@query("mr_knn_full_scan", _MR)
def _(spark, d):
    return answer(_full_scan(spark, d, "median"))


@query("er_knn_selfjoin", _ER)
def _(spark, d):
    return answer(baselines.selfjoin_knn(fixtures.compact(spark, d), one(spark, *Q0), K))


@query("er_knn_multi_query", f"with {o.compact()}, {o.MULTI}, {o.PLACED_MULTI}, {o.RANKED}, {o.EXPECTED} {o.top(K, True)}")
def _(spark, d):
    return _scanned(spark, d, datagen.query_points(spark, 24, 2))


@query("mr_knn_multi_query", f"with {o.compact()}, {o.MULTI}, {o.PLACED_MULTI}, {o.RANKED}, {o.median()} {o.top(K, True)}")
def _(spark, d):
    return _scanned(spark, d, datagen.query_points(spark, 24, 2), "median")


@query("er_knn_refined_multi_query", f"with {o.compact()}, {o.MULTI}, {o.PLACED_MULTI}, {o.RANKED}, {o.EXPECTED} {o.top(K, True)}")
def _(spark, d):
    return indexes.compact(spark, d).refined(datagen.query_points(spark, 24, 2), K)


@query("mr_knn_refined_multi_query", f"with {o.compact()}, {o.MULTI}, {o.PLACED_MULTI}, {o.RANKED}, {o.median()} {o.top(K, True)}")
def _(spark, d):
    return indexes.compact(spark, d).refined(datagen.query_points(spark, 24, 2), K, "median")


@query("er_knn_part_lines", o.knn(o.lines("l_partkey"), o.placed(*Q0)))
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.lines_by(spark, d, "l_partkey"), one(spark, *Q0), K))


@query("er_knn_supplier_lines", o.knn(o.lines("l_suppkey"), o.placed(*Q0)))
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.lines_by(spark, d, "l_suppkey"), one(spark, *Q0), K))


@query("er_knn_order_lines", o.knn(o.lines("l_orderkey"), o.placed(*Q0)))
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.lines_by(spark, d, "l_orderkey"), one(spark, *Q0), K))


@query("er_knn_customer_orders", o.knn(o.CUSTOMERS, o.placed(2.0, 1.0)))
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.customers(spark, d), one(spark, 2.0, 1.0), K))


@query("er_knn_user_events", o.knn(o.USERS, o.placed(*DAY_POINT)))
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.users(spark, d), one(spark, *DAY_POINT), K))


@query("er_knn_label_embeddings", o.LABELS)
def _(spark, d):
    at = load(spark, d, "embeddings").where("vec_id = 0").select(F.lit(0).cast("long").alias("query_id"), F.col("embedding").cast("array<double>").alias("coords"))
    return answer(exact.expected_rank_knn(fixtures.labels(spark, d), at, 5, prune=False, digits=9))


@query("er_knn_source_documents", o.knn(o.SOURCES, o.placed(2000.0, 400.0)))
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.sources(spark, d), one(spark, 2000.0, 400.0), K))


@query("er_knn_conversations", o.knn(o.CONVERSATIONS, o.placed(2.0, 200.0)))
def _(spark, d):
    return answer(exact.expected_rank_knn(fixtures.conversations(spark, d), one(spark, 2.0, 200.0), K))


def _filter_rows(kept: DataFrame) -> DataFrame:
    return kept.select("object_id", F.round("d_lo", 9).alias("d_lo"), F.round("d_hi", 9).alias("d_hi"), "is_candidate")


@query("region_filter", o.REGION_FILTER)
def _(spark, d):
    return _filter_rows(prune.region_filter(prune.build_regions(fixtures.compact(spark, d)), one(spark, *Q0), K))


@query("region_filter_indexed", o.REGION_FILTER)
def _(spark, d):
    return _filter_rows(indexes.compact(spark, d).contributors(one(spark, *Q0), K))


@query("instance_ranks", o.INSTANCE_RANKS)
def _(spark, d):
    return ranks.instance_ranks(fixtures.compact(spark, d), one(spark, *Q0), buckets=16).select("object_id", "instance_id", F.round("r", 6).alias("r"))


@query("median_distance", o.MEDIAN_DISTANCE)
def _(spark, d):
    return ranks.median_distance(fixtures.compact(spark, d), one(spark, *Q0)).select("object_id", F.round("md", 9).alias("md"))


@query("pyramid_levels", o.PYRAMID)
def _(spark, d):
    nodes = index.build_pyramid(fixtures.lines_by(spark, d), 8)
    return nodes.groupBy("level").agg(F.count("*").alias("nodes"), F.sum("w").alias("weight"))


@query("interval_rank_bounds", o.INTERVAL_BOUNDS)
def _(spark, d):
    found = sweep.interval_rank_bounds(fixtures.user_days(spark, d), buckets=8)
    return found.select("object_id", F.col("node_id").alias("day"), F.round("r_lo", 6).alias("r_lo"), F.round("r_hi", 6).alias("r_hi"))


def _bounds(spark: SparkSession, d: str, score: str) -> DataFrame:
    return sweep.sweep(fixtures.user_days(spark, d), score).select("object_id", F.round("rmin", 6).alias("rmin"), F.round("rmax", 6).alias("rmax"))


@query("object_bounds_expected", f"with {o.USER_DAYS}, {o.BOUNDED}, {o.OBJECT_EXPECTED} {o.SHOW_BOUNDS}")
def _(spark, d):
    return _bounds(spark, d, "expected")


@query("object_bounds_median", f"with {o.USER_DAYS}, {o.BOUNDED}, {o.OBJECT_MEDIAN} {o.SHOW_BOUNDS}")
def _(spark, d):
    return _bounds(spark, d, "median")


@query("decide_topk", o.DECIDE)
def _(spark, d):
    return selection.decide_topk(sweep.sweep(fixtures.user_days(spark, d)), ["query_id"], K).select("object_id", "status")


@query("kth_candidates", o.KTH)
def _(spark, d):
    return selection.kth_candidates(fixtures.customer_prices(spark, d), ["query_id"], PRICE_K).select("object_id", "d_lo", "d_hi")


@query("quantile_candidates", o.QUANTILE)
def _(spark, d):
    return selection.quantile_candidates(fixtures.customer_prices(spark, d), ["query_id"]).select("object_id", "d_lo", "d_hi")


@query("max_overlap", o.OVERLAP)
def _(spark, d):
    return selection.max_overlap(fixtures.customer_prices(spark, d), ["query_id"]).select("t")


@query("overlap_groups", o.OVERLAP_GROUPS)
def _(spark, d):
    # groups are numbered as they come, so what is compared is that they are disjoint, and how many they are
    grouped = selection.overlap_groups(fixtures.user_days(spark, d), ["query_id"])
    t = selection.max_overlap(grouped, ["query_id"], 8).head()["t"]
    clash = F.col("d_lo") <= F.max("d_hi").over(Window.partitionBy("group_no").orderBy("d_lo", "d_hi").rowsBetween(Window.unboundedPreceding, -1))
    told = grouped.withColumn("clash_", F.coalesce(clash, F.lit(False)))
    return told.agg(F.count_distinct("group_no").alias("groups"), F.lit(t).cast("long").alias("largest_overlap"), F.sum(F.col("clash_").cast("long")).alias("clashes"), F.count("*").alias("intervals"))


@query("group_candidates", o.GROUPS)
def _(spark, d):
    return metrics.candidate_sizes(fixtures.customer_prices(spark, d), PRICE_K).select("method", "candidates", "bound_2t")


@query("active_cover", o.COVER)
def _(spark, d):
    return refine.active_cover(fixtures.user_days(spark, d), ["object_id"])


@query("sampled_worlds", o.SAMPLED_WORLDS)
def _(spark, d):
    return worlds.sample_worlds(fixtures.compact(spark, d), FEW_SAMPLES).select("world_id", "object_id", "instance_id")


def _sampled(spark: SparkSession, d: str, score: str = "expected", depth_step: int | None = None, pooled: bool = False, phi: tuple[int, int] = (1, 2)) -> DataFrame:
    """From worlds that were drawn and stored before the query."""
    ix, q = indexes.compact(spark, d), one(spark, *Q0)
    kept = ix.contributors(q, K)
    return answer(approx.knn(ix.worlds(kept, SAMPLES), q, K, score, kept, depth_step, pooled=pooled, phi=phi))


_SAMPLED = f"with {o.compact()}, {o.drawn(SAMPLES)}, {o.world_placed(*Q0)}, "
_SAMPLED_QUERIES = {
    "sampled_er_knn": (f"{_SAMPLED}{o.WORLD_EXPECTED} {o.top(K)}", {}),
    "sampled_mr_knn": (f"{_SAMPLED}{o.WORLD_MEDIAN} {o.top(K)}", {"score": "median"}),
    "sampled_quantile_knn": (f"{_SAMPLED}{o.world_median(9, 10)} {o.top(K)}", {"score": "median", "phi": (9, 10)}),
    "sampled_er_knn_stepwise": (f"{_SAMPLED}{o.WORLD_EXPECTED} {o.top(K)}", {"depth_step": 8}),
    "sampled_mr_knn_stepwise": (f"{_SAMPLED}{o.WORLD_MEDIAN} {o.top(K)}", {"score": "median", "depth_step": 8}),
    "sampled_pooled_knn": (o.pooled(SAMPLES, *Q0), {"pooled": True}),
}
for _name, (_sql, _options) in _SAMPLED_QUERIES.items():
    query(_name, _sql)(lambda spark, d, options=_options: _sampled(spark, d, **options))


@query("nearest_stream", f"{_SAMPLED[:-2]} select world_id, object_id, rk::double as rank_ from wr where rk < 5")
def _(spark, d):
    ix, q = indexes.compact(spark, d), one(spark, *Q0)
    kept = ix.contributors(q, K)
    return approx.nearest_stream(ix.worlds(kept, SAMPLES), q, 5, kept=kept).select("world_id", "object_id", "rank_")


_PRECISION_S, _PRECISION_K = (20, 50, 100, 200), (10, 40)


def _precision_sql(median: bool = False) -> str:
    parts = []
    for k in _PRECISION_K:
        for s in _PRECISION_S:
            found = f"select object_id from (select object_id, row_number() over (order by round(avg(rk), 6), object_id) as n from (select * from wr_all where world_id < {s}) group by object_id) where n <= {k}"
            if median:
                per = f"select object_id, round(avg(rk), 9) as r, count(*) as w from wr_all where world_id < {s} group by object_id, instance_id"
                cum = f"select *, sum(w) over (partition by object_id order by r range unbounded preceding) as c, sum(w) over (partition by object_id) as t from ({per})"
                found = f"select object_id from (select object_id, row_number() over (order by round(min(r), 6), object_id) as n from ({cum}) where 2 * c >= t group by object_id) where n <= {k}"
            right = f"select object_id from (select object_id, row_number() over (order by score, object_id) as n from scores) where n <= {k}"
            parts.append(f"select {s} as s, {k} as k, round((select count(*) from ({found}) where object_id in ({right}))::double / {k}, 6) as precision")
    union = " union all ".join(parts)
    score = o.median() if median else o.EXPECTED
    return f"with {o.compact()}, {o.placed(*Q0)}, {o.RANKED}, {score}, {o.drawn(max(_PRECISION_S))}, {o.world_placed(*Q0)}, wr_all as materialized (select world_id, object_id, instance_id, rk from wr) {union}"


@query("sampled_precision", _precision_sql())
def _(spark, d):
    return _precision(spark, d, "expected")


@query("sampled_precision_median", _precision_sql(True))
def _(spark, d):
    return _precision(spark, d, "median")


def _precision(spark: SparkSession, d: str, score: str) -> DataFrame:
    most = max(_PRECISION_K)
    ix, q = indexes.compact(spark, d), one(spark, *Q0)
    kept = ix.contributors(q, most)
    method = exact.expected_rank_knn if score == "expected" else exact.median_rank_knn
    truth = materialised(method(ix.instances(kept), q, most, kept=kept))
    out = None
    for s in _PRECISION_S:
        found = materialised(approx.knn(ix.worlds(kept, s), q, most, score, kept))
        for k in _PRECISION_K:
            p = metrics.precision_at_k(found.where(F.col("rank_no") <= k), truth.where(F.col("rank_no") <= k))
            row = p.select(F.lit(s).alias("s"), F.lit(k).alias("k"), F.round("precision", 6).alias("precision"))
            out = row if out is None else out.unionAll(row)
    return out


def _day_worlds(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    rows, _ = worlds.from_table(fixtures.day_worlds(spark, d))
    return rows, one(spark, *DAY_POINT)


_CORRELATED = f"with {o.DAY_WORLDS}, {o.world_placed(*DAY_POINT)}, "


@query("correlated_er", f"{_CORRELATED}{o.WORLD_EXPECTED} select object_id, score from scores")
def _(spark, d):
    rows, q = _day_worlds(spark, d)
    return approx.expected_rank(rows, q).select("object_id", F.round("score", 6).alias("score"))


@query("correlated_mr", f"{_CORRELATED}{o.WORLD_MEDIAN} select object_id, score from scores")
def _(spark, d):
    rows, q = _day_worlds(spark, d)
    return approx.median_rank(rows, q).select("object_id", F.round("score", 6).alias("score"))


@query("nn_probability_knn", f"{_CORRELATED[:-2]} select object_id, round(prob, 6) as prob from (select object_id, count(*) / 6.0::double as prob, row_number() over (order by count(*) desc, object_id) as n from wr where rk = 0 group by object_id) where n <= 10")
def _(spark, d):
    rows, q = _day_worlds(spark, d)
    return baselines.nn_probability_from_worlds(rows, q, K).select("object_id", "prob")


@query("nn_probability_independent", o.NN_INDEPENDENT)
def _(spark, d):
    ix, q = indexes.compact(spark, d), one(spark, *Q0)
    return baselines.nn_probability_knn(ix.instances(ix.contributors(q, K)), q, K).select("object_id", "prob")


@query("set_probability_knn", f"""{_CORRELATED[:-2]}, near as (select world_id, object_id from (select *, row_number() over (partition by world_id order by d, object_id) as n from wr) where n <= 5),
  sets as (select world_id, string_agg(object_id, ',' order by object_id) as members from near group by world_id)
  select members, round(count(*) / 6.0::double, 6) as prob from sets group by members""")
def _(spark, d):
    rows, q = _day_worlds(spark, d)
    return baselines.set_probability_knn(rows, q, 5).select("members", "prob")


@query("expected_distance_knn", f"""with {o.compact()}, scores as (select 0 as query_id, object_id, round(sum((abs(x - 0.5::double) + abs(y - 0.5::double)) * w::double / wt), 6) as score from inst group by object_id) {o.top(K)}""")
def _(spark, d):
    return answer(baselines.expected_distance_knn(fixtures.compact(spark, d), one(spark, *Q0), K))


def _query_part(spark: SparkSession, d: str) -> DataFrame:
    return fixtures.object_query(fixtures.compact(spark, d), [QUERY_PART])


_UNCERTAIN = {"er": (o.uncertain(o.EXPECTED, QUERY_PART), "expected"), "mr": (o.uncertain(o.median(), QUERY_PART), "median")}
for _short, (_sql, _score) in _UNCERTAIN.items():
    for _kind, _method in (("", "scan"), ("shared_", "shared"), ("synchronised_", "synchronised")):
        query(f"uncertain_query_{_kind}{_short}", _sql)(lambda spark, d, m=_method, c=_score: answer(api.uncertain_knn(indexes.compact(spark, d), _query_part(spark, d), K, c, m)))


@query("uncertain_query_per_instance", o.per_instance(QUERY_PART))
def _(spark, d):
    return uncertain_query.per_instance(fixtures.compact(spark, d), _query_part(spark, d), K)


@query("uncertain_query_sampled", o.uncertain_sampled(QUERY_PART, 100))
def _(spark, d):
    return answer(api.uncertain_knn(indexes.compact(spark, d), _query_part(spark, d), K, method="sample", samples=100))


@query("uncertain_query_sampled_mr", o.uncertain_sampled(QUERY_PART, 100, median=True))
def _(spark, d):
    return answer(api.uncertain_knn(indexes.compact(spark, d), _query_part(spark, d), K, "median", "sample", samples=100))


@query("er_knn_enumerated", o.knn(o.REGIONS_BY_NATIONS, o.placed(0.5, 0.8), k=3))
def _(spark, d):
    return answer(baselines.enumerate_knn(fixtures.regions_by_nations(spark, d), one(spark, 0.5, 0.8), 3))


@query("mr_knn_enumerated", o.knn(o.REGIONS_BY_NATIONS, o.placed(0.5, 0.8), o.median(), k=3))
def _(spark, d):
    return answer(baselines.enumerate_knn(fixtures.regions_by_nations(spark, d), one(spark, 0.5, 0.8), 3, "median"))


@query("dominance_pairs", o.DOMINANCE)
def _(spark, d):
    return properties.dominance_pairs(fixtures.sources(spark, d), one(spark, 0.0, 0.0)).select("x", "y")


@query("containment_check", o.CONTAINMENT)
def _(spark, d):
    # the whole method runs for every k; members of the k-answer and whether the (k+1)-answer has them
    rows, q, out = fixtures.lines_by(spark, d, "l_suppkey"), one(spark, *Q0), None
    answers = {k: materialised(exact.expected_rank_knn(rows, q, k).select("object_id")) for k in range(1, 6)}
    for k in range(1, 5):
        held = answers[k].join(answers[k + 1].withColumn("again", F.lit(True)), "object_id", "left")
        row = held.select(F.lit(k).alias("k"), "object_id", F.coalesce("again", F.lit(False)).alias("held"))
        out = row if out is None else out.unionAll(row)
    return out


@query("value_invariance_check", o.INVARIANCE)
def _(spark, d):
    # the same order of distances in another metric of the line: answers of both, by the whole method, filter included
    rows = fixtures.compact(spark, d).withColumn("coords", F.array(distance(F.col("coords"), F.array(F.lit(Q0[0]), F.lit(Q0[1])), 2)))
    stretched = rows.withColumn("coords", F.transform("coords", lambda x: x * x * x + x))
    plain, grown = (exact.expected_rank_knn(r, one(spark, 0.0), K) for r in (rows, stretched))
    mean = baselines.expected_distance_knn(stretched, one(spark, 0.0), K)
    return plain.select(F.lit("before").alias("at"), "object_id").unionAll(grown.select(F.lit("after"), "object_id")).unionAll(mean.select(F.lit("mean distance"), "object_id"))


def _classes(spark: SparkSession, d: str) -> DataFrame:
    """Parts by tens of order lines, with what the cost models ask for: tens, n (parts), m (mean number of lines), r."""
    sides = F.transform(F.arrays_zip("mbr_lo", "mbr_hi"), lambda b: b["mbr_hi"] - b["mbr_lo"])
    per = prune.build_regions(fixtures.compact(spark, d)).withColumn("half_", F.array_max(sides) / 2).groupBy(F.expr("n_inst div 10").alias("tens"))
    return per.agg(F.count("*").alias("n"), F.round(F.avg("n_inst"), 9).alias("m"), F.round(F.avg("half_"), 9).alias("r"))


def _each(rows: DataFrame, **values: tuple) -> DataFrame:
    """Every row with every combination of the values."""
    for name, some in values.items():
        rows = rows.withColumn(name, F.explode(F.array(*map(F.lit, some))))
    return rows


_KS = (10, 40, 100)


@query("expected_candidates_model", o.CANDIDATES)
def _(spark, d):
    value = cost.expected_candidates(F.col("n"), F.col("k"), F.col("r"), F)
    return _each(_classes(spark, d), k=_KS).select("tens", "n", F.col("k").cast("long").alias("k"), "r", F.round(value, 6).alias("value"))


@query("leaf_io_model", o.LEAVES)
def _(spark, d):
    leaves = {s: cost.expected_leaf_io(F.col("n"), F.col("m"), 8, F.col("k"), F.col("r"), s, F) for s in ("expected", "median")}
    value = F.when(F.col("score") == "expected", leaves["expected"]).otherwise(leaves["median"])
    return _each(_classes(spark, d), k=_KS, score=tuple(leaves)).select("tens", "n", "m", F.col("k").cast("long").alias("k"), "r", "score", F.round(value, 4).alias("value"))


@query("sample_size_model", o.SAMPLE_SIZES)
def _(spark, d):
    n, e, p, k = map(F.col, ("n", "eps", "delta", "k"))
    rows = _each(_classes(spark, d), eps=(0.05, 0.1), delta=(0.05, 0.1), k=(10, 40)).withColumn("k", F.col("k").cast("long"))
    return rows.select("tens", "eps", "delta", "k", "n", cost.samples_for_error(e, p, F).alias("for_error"), cost.samples_for_precision(e, p, k, n, F).alias("for_precision"), F.round(cost.swap_probability(e * n, n, 200, F), 9).alias("swap_at_200"))


def _generated(spark: SparkSession, d: str, family: str, dim: int = 2, m: int = 50, r: float = 0.02) -> DataFrame:
    columns = ["p_retailprice", "p_size", "p_partkey"][:dim]
    # generated data are made once and kept, as a data set is
    return materialised(datagen.instances(datagen.centres_from(load(spark, d, "part"), "p_partkey", columns), m, r, family, dim))


for _family in datagen.FAMILIES:
    for _dim in (2, 3):
        _name = "generated_instances_er" if (_family, _dim) == ("uniform", 2) else f"generated_{_family}_{_dim}d_er"
        query(_name, o.generated(_family, _dim))(lambda spark, d, f=_family, n=_dim: answer(exact.expected_rank_knn(_generated(spark, d, f, n), one(spark, *[0.5] * n), K)))


@query("continuous_discretised_er", o.continuous_discretised())
def _(spark, d):
    centres = datagen.centres_from(load(spark, d, "part"), "p_partkey", ["p_retailprice", "p_size"])
    params = centres.withColumn("radius", F.lit(0.02)).withColumn("family", F.when(F.col("object_id") % 2 == 0, "normal").otherwise("uniform"))
    return answer(exact.expected_rank_knn(datagen.discretise(params, 7), one(spark, *Q0), K))


@query("continuous_sampled_er", o.continuous_sampled())
def _(spark, d):
    centres = datagen.centres_from(load(spark, d, "part"), "p_partkey", ["p_retailprice", "p_size"])
    params = centres.withColumn("radius", F.lit(0.02)).withColumn("family", F.when(F.col("object_id") % 2 == 0, "normal").otherwise("uniform"))
    return answer(exact.expected_rank_knn(datagen.sample_continuous(params, 40), one(spark, *Q0), K))


@query("refinement_accesses")
def _(spark, d):
    ix, q = indexes.compact(spark, d), one(spark, *Q0)
    kept = ix.contributors(q, K)
    out = baselines.full_scan_accesses(kept, 8).withColumn("method", F.lit("full_scan"))
    for score in ("expected", "median"):
        log = refine.RoundLog()
        refine.refine(ix.nodes(kept), refine.point_nodes(q), K, score, log=log, kept=kept).count()
        out = out.unionByName(log.accesses().withColumn("method", F.lit(f"refine_{score}")))
    return out.select("method", "probed")


@query("full_scan_accesses", o.FULL_SCAN_ACCESSES)
def _(spark, d):
    ix = indexes.compact(spark, d)
    return baselines.full_scan_accesses(ix.contributors(datagen.query_points(spark, 24, 2), K), 8)


@query("windowed_knn", f"""with inst as (select date_trunc('day', ts) as win, user_id as object_id, value as x, (hour(ts) * 3600 + minute(ts) * 60 + floor(second(ts)))::double as y,
    1 as w, count(*) over (partition by date_trunc('day', ts), user_id) as wt from events),
  placed as (select win as query_id, object_id, w, wt, sqrt((x - 50.0::double) * (x - 50.0::double) + (y - 43200.0::double) * (y - 43200.0::double)) as d from inst),
  {o.RANKED}, {o.EXPECTED} select strftime(query_id, '%Y-%m-%d') as window_start, rank_no::int as rank_no, object_id, score
  from (select *, row_number() over (partition by query_id order by score, object_id) as rank_no from scores) where rank_no <= 5""")
def _(spark, d):
    rows = windows.windowed_objects(load(spark, d, "events"), "user_id", [F.col("value"), fixtures.second_of_day()], "ts", "1 day")
    found = windows.window_knn(rows, list(DAY_POINT), 5)
    return found.select(F.date_format("window_start", "yyyy-MM-dd").alias("window_start"), "rank_no", "object_id", "score")


@query("plan_choice_model", o.plan_choice(workloads.SMALL))
def _(spark, d):
    return workloads.as_table(spark, d, "W12").select("m", F.round("radius", 6).alias("radius"), F.round("scan_rows", 3).alias("scan_rows"), F.round("refine_rows", 3).alias("refine_rows"), "plan")


# the experiments at a small scale; the others run by ``python -m urank.plans.workloads``
for _name in ("W2", "W8", "W11"):
    query(f"workload_{_name.lower()}")(lambda spark, d, n=_name: workloads.as_table(spark, d, n))
