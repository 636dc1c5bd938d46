"""SQL surface: functions that Catalyst inlines, and views of the results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

_POINT = "ARRAY<DOUBLE>"


def register(spark: SparkSession) -> None:
    """Create l2_distance(a, b), box_min_distance(lo, hi, q) and box_max_distance(lo, hi, q) for this session."""
    total = "aggregate({}, CAST(0 AS DOUBLE), (s, x) -> s + x * x)"
    gap = "transform(arrays_zip(lo, hi, q), b -> greatest(b.lo - b.q, b.q - b.hi, CAST(0 AS DOUBLE)))"
    span = "transform(arrays_zip(lo, hi, q), b -> greatest(b.hi - b.q, b.q - b.lo))"
    for name, args, body in (
        ("l2_distance", f"a {_POINT}, b {_POINT}", f"sqrt({total.format('zip_with(a, b, (p, r) -> p - r)')})"),
        ("box_min_distance", f"lo {_POINT}, hi {_POINT}, q {_POINT}", f"sqrt({total.format(gap)})"),
        ("box_max_distance", f"lo {_POINT}, hi {_POINT}, q {_POINT}", f"sqrt({total.format(span)})"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS DOUBLE RETURN {body}")


def weighted_lower_median(values, weights):
    """A grouped aggregate for small groups; big ones use the window form in ``operators.ranks``."""
    from pyspark.sql import functions as F

    def lower(v, w) -> float:
        order = v.argsort(kind="stable").to_numpy()
        v, w = v.to_numpy()[order], w.to_numpy()[order]
        return float(v[(2 * w.cumsum() >= w.sum()).argmax()])

    import pandas as pd

    lower.__annotations__ = {"v": pd.Series, "w": pd.Series, "return": float}
    return F.pandas_udf(lower, "double")(values, weights)


def answer_view(answer: DataFrame, name: str = "knn") -> None:
    """Make an answer visible to SQL."""
    answer.createOrReplaceTempView(name)


def register_table_function(spark: SparkSession) -> None:
    """uncertain_knn(objects, k, score): a table function over a small literal data set.

    ``objects`` is JSON: {"query": [..], "objects": {"id": [[w, x0, x1, ..], ..]}}.  For real data use ``plans.api``.
    """
    from pyspark.sql.functions import udtf

    @udtf(returnType="rank_no int, object_id bigint, score double")
    class UncertainKnn:
        def eval(self, objects: str, k: int, score: str):
            import json
            import math

            spec = json.loads(objects)
            rows = [(math.dist(c[1:], spec["query"]), int(o), c[0] / sum(x[0] for x in inst)) for o, inst in spec["objects"].items() for c in inst]
            found = []
            for o in {r[1] for r in rows}:
                own = sorted((sum(p for e, v, p in rows if v != o and e < d), w) for d, u, w in rows if u == o)
                if score == "expected":
                    value = sum(r * w for r, w in own)
                else:
                    run, value = 0.0, own[-1][0]
                    for r, w in own:
                        run += w
                        if run >= 0.5 - 1e-12:
                            value = r
                            break
                found.append((round(value, 6), o))
            for n, (value, o) in enumerate(sorted(found)[:k], 1):
                yield n, o, value

    spark.udtf.register("uncertain_knn", UncertainKnn)
