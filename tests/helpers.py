"""Small data sets and plain-Python references."""

from __future__ import annotations

import itertools
import math
import random


def dist(a: list[float], b: list[float]) -> float:
    """Distance by the same operations as in the engine, so that ties are the same."""
    return math.sqrt(sum((x - y) * (x - y) for x, y in zip(a, b, strict=True)))


def objects(spark, spec: dict[int, list[tuple[int, list[float]]]]):
    """Instances from {object: [(weight, coordinates), ...]}."""
    rows = []
    for o, inst in spec.items():
        total = sum(w for w, _ in inst)
        rows += [(o, i, [float(x) for x in c], w, total) for i, (w, c) in enumerate(inst, 1)]
    return spark.createDataFrame(rows, "object_id long, instance_id long, coords array<double>, w long, w_total long")


def point(spark, *at: float):
    return spark.createDataFrame([(0, [float(x) for x in at])], "query_id long, coords array<double>")


def random_spec(seed: int, n: int = 5, m: int = 3, grid: int = 6, weighted: bool = True) -> dict:
    """Objects on an integer grid, so that distances tie within and between them."""
    rnd = random.Random(seed)
    return {o: [(rnd.randint(1, 4) if weighted else 1, [rnd.randint(0, grid), rnd.randint(0, grid)]) for _ in range(rnd.randint(1, m))] for o in range(1, n + 1)}


def lower_median(pairs: list[tuple[float, float]], num: int = 1, den: int = 2) -> float:
    """Lower weighted quantile of (value, weight)."""
    total, run = sum(w for _, w in pairs), 0.0
    for v, w in sorted(pairs):
        run += w
        if run * den >= total * num - 1e-9:
            return v
    raise AssertionError


def reference_ranks(spec: dict, q: list[float]) -> dict[int, list[tuple[float, int]]]:
    """Rank and weight of every instance, from the definition under independence."""
    out = {}
    for o, inst in spec.items():
        out[o] = []
        for w, c in inst:
            d = dist(c, q)
            out[o].append((sum(v / sum(x for x, _ in other) for p, other in spec.items() if p != o for v, e in other if dist(e, q) < d), w))
    return out


def reference_by_worlds(spec: dict, q: list[float]) -> tuple[dict, dict]:
    """Expected and median ranks by going through all possible worlds."""
    ids = list(spec)
    mass: dict = {}
    chance: dict = {}
    for picks in itertools.product(*(range(len(spec[o])) for o in ids)):
        prob = math.prod(spec[o][i][0] / sum(w for w, _ in spec[o]) for o, i in zip(ids, picks, strict=True))
        at = {o: dist(spec[o][i][1], q) for o, i in zip(ids, picks, strict=True)}
        for o, i in zip(ids, picks, strict=True):
            mass[o, i] = mass.get((o, i), 0) + prob * sum(at[p] < at[o] for p in ids if p != o)
            chance[o, i] = chance.get((o, i), 0) + prob
    expected = {o: sum(v for (p, _), v in mass.items() if p == o) for o in ids}
    medians = {o: lower_median([(round(mass[k] / chance[k], 9), chance[k]) for k in mass if k[0] == o]) for o in ids}
    return expected, medians


def top(scores: dict[int, float], k: int) -> list[tuple[int, float]]:
    """(id, score) of the k best."""
    return sorted(((o, round(s, 6)) for o, s in scores.items()), key=lambda x: (x[1], x[0]))[:k]


def rows_of(answer) -> list[tuple[int, float]]:
    return [(r["object_id"], r["score"]) for r in answer.orderBy("query_id", "rank_no").collect()]
