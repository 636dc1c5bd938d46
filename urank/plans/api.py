"""One entry point over all methods."""

from __future__ import annotations

from pyspark.sql import DataFrame

from urank.model import checked
from urank.operators import approx, baselines, exact, index, refine, store, uncertain_query, worlds
from urank.plans import cost
from urank.sources.io import materialised

METHODS = ("scan", "refine", "sample", "full_scan", "selfjoin", "enumerate", "auto")


def knn(
    instances: DataFrame, queries: DataFrame, k: int, score: str = "expected", method: str = "scan", metric: str = "l2", phi: tuple[int, int] = (1, 2),
    nodes: DataFrame | None = None, drawn: DataFrame | None = None, samples: int = 200, mean_radius: float | None = None, independent: bool | None = None,
    filtered: bool = True, check: bool = True, stored: store.RankIndex | None = None,
) -> DataFrame:
    """The k nearest: query_id, rank_no, object_id, score.

    score: ``expected``, ``median`` or ``quantile`` (with phi = numerator, denominator).  method ``auto`` compares the cost
    model's estimates of a scan and of refinement; it needs ``mean_radius`` (in a unit domain).  ``stored`` is an index of
    the same instances; it serves the region filter, refinement and sampled worlds.

    ``drawn`` are worlds from outside.  Their objects may be correlated, and the region filter is then unsafe for medians and
    quantiles; it is applied to them only if ``independent`` says that it may be.

    Instances are checked first (``check``): null ids, missing or unequal coordinates, weights that are not positive or do
    not add up raise an error.  Without instances, or without queries, the answer is empty.  Boxes bound no angle, so the
    metric ``cosine`` is never filtered and can't be refined.
    """
    if method not in METHODS or score not in ("expected", "median", "quantile"):
        raise ValueError(f"unknown method {method} or score {score}")
    if check:
        checked(instances)
    if method == "auto":
        per = instances.groupBy("object_id").count()
        n = per.count()
        m = max(1, instances.count() // max(n, 1))
        method = "scan" if metric == "cosine" else cost.choose_plan(n, m, k, mean_radius or 0.5, score="median" if score != "expected" else score)
    name, phi = "expected" if score == "expected" else "median", phi if score == "quantile" else (1, 2)
    filtered = filtered and metric != "cosine"
    if method == "enumerate":
        return baselines.enumerate_knn(instances, queries, k, name, metric, phi)
    if method == "refine":
        if metric == "cosine":
            raise ValueError("refinement needs distances that boxes bound")
        if stored is not None:
            return stored.refined(queries, k, name, metric, phi)
        return refine.refine_knn(materialised(index.build_pyramid(instances)) if nodes is None else nodes, queries, k, name, metric, phi)
    if method == "sample":
        safe = independent if independent is not None else drawn is None or name == "expected"
        kept = _contributors(instances, queries, k, metric, stored) if filtered and safe else None
        if drawn is None:
            drawn = worlds.sample_worlds(instances, samples) if stored is None or not stored.samples else stored.worlds(kept, min(samples, stored.samples))
        return approx.knn(drawn, queries, k, name, kept, metric=metric, phi=phi)
    if method == "selfjoin":
        return baselines.selfjoin_knn(instances, queries, k, name, metric, phi)
    kept = _contributors(instances, queries, k, metric, stored) if filtered else None
    if method == "full_scan":
        return baselines.full_scan_knn(instances, queries, k, name, metric, phi, kept)
    return exact.rank_topk(exact.scores(instances, queries, k, name, metric, filtered, phi=phi, kept=kept), k)


def _contributors(instances: DataFrame, queries: DataFrame, k: int, metric: str, stored: store.RankIndex | None) -> DataFrame:
    return exact.contributors(instances, queries, k, metric) if stored is None else stored.contributors(queries, k, metric)


def uncertain_knn(stored: store.RankIndex, query_instances: DataFrame, k: int, score: str = "expected", method: str = "synchronised", metric: str = "l2", phi: tuple[int, int] = (1, 2), samples: int | None = None) -> DataFrame:
    """The k nearest of uncertain queries over a stored index: method ``scan``, ``shared``, ``synchronised`` or ``sample``."""
    if method not in ("scan", "shared", "synchronised", "sample") or score not in ("expected", "median", "quantile"):
        raise ValueError(f"unknown method {method} or score {score}")
    name, phi = "expected" if score == "expected" else "median", phi if score == "quantile" else (1, 2)
    kept = stored.contributors(uncertain_query.boxes(query_instances), k, metric)
    if method == "sample":
        return uncertain_query.sampled(stored.worlds(kept, samples), query_instances, k, name, metric=metric, kept=kept, phi=phi)
    if method == "scan":
        return uncertain_query.knn(stored.instances(kept), query_instances, k, name, metric, phi, kept)
    return uncertain_query.refined(stored.nodes(kept), query_instances, k, name, method == "synchronised", metric=metric, kept=kept, phi=phi, last=stored.last)
