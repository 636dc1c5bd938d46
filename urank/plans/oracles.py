"""DuckDB SQL for the registered queries: direct definitions, unpruned and without any of the engine's shortcuts."""

from __future__ import annotations

import math

from urank.sources import datagen

LINE_ORDER = "l_orderkey, l_linenumber, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"


def d(x: float) -> str:
    """A double literal."""
    return f"{x!r}::double"


def compact(radius: float = 0.02) -> str:
    """CTE ``inst`` of the compact fixture."""
    return f"""inst as (
      select l_partkey as object_id, row_number() over (partition by l_partkey order by {LINE_ORDER}) as instance_id,
             (p_retailprice - {d(900.0)}) / {d(100.0)} + {d(radius)} * (l_quantity - {d(25.5)}) / {d(24.5)} as x,
             (p_size - 1) / {d(49.0)} + {d(radius)} * (l_discount - {d(0.05)}) / {d(0.05)} as y,
             1 as w, count(*) over (partition by l_partkey) as wt
      from lineitem join part on l_partkey = p_partkey)"""


def lines(key: str) -> str:
    """CTE ``inst`` of order lines by a key."""
    order = ", ".join([c for c in LINE_ORDER.split(", ") if c != key] + ["l_partkey"])
    return f"""inst as (
      select {key} as object_id, row_number() over (partition by {key} order by {order}) as instance_id,
             l_quantity / {d(50.0)} as x, l_extendedprice / {d(100000.0)} as y, 1 as w, count(*) over (partition by {key}) as wt
      from lineitem)"""


CUSTOMERS = f"""inst as (
      select o_custkey as object_id, row_number() over (partition by o_custkey order by o_orderkey) as instance_id,
             o_totalprice / {d(100000.0)} as x, date_diff('day', date '1995-01-01', o_orderdate::date)::double / {d(1000.0)} as y,
             1 as w, count(*) over (partition by o_custkey) as wt
      from orders)"""
USERS = """inst as (
      select user_id as object_id, row_number() over (partition by user_id order by event_id) as instance_id, value as x,
             (hour(ts) * 3600 + minute(ts) * 60 + floor(second(ts)))::double as y, 1 as w, count(*) over (partition by user_id) as wt
      from events)"""
SOURCES = """inst as (
      select regexp_extract(source, '(\\d+)', 1)::bigint as object_id, doc_id as instance_id, n_chars::double as x,
             len(string_split(text, ' '))::double as y, 1 as w, count(*) over (partition by source) as wt
      from documents)"""
CONVERSATIONS = """inst as (
      select conv_id as object_id, row_number() over (partition by conv_id order by turn, role, length(text)) as instance_id,
             turn::double as x, length(text)::double as y, 1 as w, count(*) over (partition by conv_id) as wt
      from conversations)"""


def placed(x: float, y: float) -> str:
    """CTE ``placed`` for one query point."""
    return f"placed as (select 0 as query_id, object_id, instance_id, w, wt, sqrt((x - {d(x)}) * (x - {d(x)}) + (y - {d(y)}) * (y - {d(y)})) as d from inst)"


MULTI = f"""points as (
      select i as query_id, {{}}
      from range(24) t(i))""".format(", ".join(f"('0x' || substr(md5('c9:' || i || ':{c}'), 1, 13))::bigint / {d(4503599627370496.0)} as q{n}" for c, n in ((0, "x"), (1, "y"))))
PLACED_MULTI = "placed as (select query_id, object_id, instance_id, w, wt, sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)) as d from inst, points)"

RANKED = """ranked as (
      select *, sum(w::double / wt) over (partition by query_id order by d range unbounded preceding) - sum(w::double / wt) over (partition by query_id, d)
              - (sum(w::double / wt) over (partition by query_id, object_id order by d range unbounded preceding) - sum(w::double / wt) over (partition by query_id, object_id, d)) as r
      from placed)"""
EXPECTED = "scores as (select query_id, object_id, round(sum(r * w::double / wt), 6) as score from ranked group by query_id, object_id)"


def median(num: int = 1, den: int = 2) -> str:
    """CTE ``scores`` by lower weighted quantile of ranks."""
    return f"""cums as (select query_id, object_id, wt, round(r, 9) as r9, sum(w) over (partition by query_id, object_id order by round(r, 9) range unbounded preceding) as cum from ranked),
    scores as (select query_id, object_id, round(min(r9), 6) as score from cums where cum * {den} >= wt * {num} group by query_id, object_id)"""


def top(k: int, with_query: bool = False) -> str:
    """The k best of ``scores``."""
    return f"""select {'query_id, ' if with_query else ''}rank_no::int as rank_no, object_id, score
    from (select *, row_number() over (partition by query_id order by score, object_id) as rank_no from scores) where rank_no <= {k}"""


def knn(inst: str, where: str, score: str = EXPECTED, k: int = 10, with_query: bool = False) -> str:
    """A whole nearest-neighbour statement."""
    return f"with {inst}, {where}, {RANKED}, {score} {top(k, with_query)}"


LABELS = f"""with v as (select label::bigint as object_id, vec_id as instance_id, embedding::double[] as e, count(*) over (partition by label) as wt from embeddings),
    q as (select embedding::double[] as qe from embeddings where vec_id = 0),
    placed as (select 0 as query_id, object_id, instance_id, 1 as w, wt, round(list_distance(e, qe), 9) as d from v, q),
    {RANKED}, {EXPECTED} {top(5)}"""

REGION_FILTER = f"""with {compact()},
    box as (select object_id, min(x) as x0, max(x) as x1, min(y) as y0, max(y) as y1 from inst group by object_id),
    ends as (select object_id, greatest(x0 - 0.5::double, 0.5::double - x1, 0.0::double) as gx, greatest(y0 - 0.5::double, 0.5::double - y1, 0.0::double) as gy,
             greatest(x1 - 0.5::double, 0.5::double - x0) as fx, greatest(y1 - 0.5::double, 0.5::double - y0) as fy from box),
    dist as (select object_id, sqrt(gx * gx + gy * gy) as d_lo, sqrt(fx * fx + fy * fy) as d_hi from ends),
    dk as (select max(d_hi) as d_k from (select d_hi from dist order by d_hi, object_id limit 10)),
    df as (select max(d_hi) as d_f from dist, dk where d_lo <= d_k)
    select object_id, round(d_lo, 9) as d_lo, round(d_hi, 9) as d_hi, d_lo <= d_k as is_candidate from dist, dk, df where d_lo <= d_f"""

INSTANCE_RANKS = f"with {compact()}, {placed(0.5, 0.5)}, {RANKED} select object_id, instance_id, round(r, 6) as r from ranked"
MEDIAN_DISTANCE = f"""with {compact()}, {placed(0.5, 0.5)},
    cums as (select *, sum(w) over (partition by object_id order by d range unbounded preceding) as cum from placed)
    select object_id, round(min(d), 9) as md from cums where cum * 2 >= wt group by object_id"""

PYRAMID = """with m as (select l_partkey, count(*) as m from lineitem group by 1),
    last as (select min(j) as n from range(1, 12) t(j) where pow(8, j) >= (select max(m) from m))
    select l::int as level, sum(case when l = 0 then 1 else ceil(m / pow(8, n - l)) end)::bigint as nodes, sum(m)::bigint as weight
    from m, last, range(0, 12) t(l) where l <= n group by l"""

USER_DAYS = """iv as (
      select 0 as query_id, user_id as object_id, day(ts)::bigint as node_id, min(value) as d_lo, max(value) as d_hi, count(*) as w,
             sum(count(*)) over (partition by user_id) as wt
      from events group by user_id, day(ts))"""
BOUNDED = """bounded as (
      select a.object_id, a.node_id, a.w, a.wt, coalesce(sum(b.w::double / b.wt) filter (where b.d_hi < a.d_lo), 0) as r_lo,
             coalesce(sum(b.w::double / b.wt) filter (where b.d_lo <= a.d_hi), 0) as r_hi
      from iv a left join iv b on a.object_id <> b.object_id group by all)"""
OBJECT_EXPECTED = "bounds as (select object_id, sum(r_lo * w::double / wt) as rmin, sum(r_hi * w::double / wt) as rmax from bounded group by object_id)"
OBJECT_MEDIAN = """bounds as (
      select object_id, min(l9) filter (where 2 * cl >= wt) as rmin, min(h9) filter (where 2 * ch >= wt) as rmax
      from (select *, round(r_lo, 9) as l9, round(r_hi, 9) as h9, sum(w) over (partition by object_id order by round(r_lo, 9) range unbounded preceding) as cl,
                   sum(w) over (partition by object_id order by round(r_hi, 9) range unbounded preceding) as ch from bounded)
      group by object_id)"""
INTERVAL_BOUNDS = f"with {USER_DAYS}, {BOUNDED} select object_id, node_id as day, round(r_lo, 6) as r_lo, round(r_hi, 6) as r_hi from bounded"
SHOW_BOUNDS = "select object_id, round(rmin, 6) as rmin, round(rmax, 6) as rmax from bounds"
DECIDE = f"""with {USER_DAYS}, {BOUNDED}, {OBJECT_EXPECTED},
    lim as (select (select rmin from bounds order by rmin limit 1 offset 10) as low, (select rmax from bounds order by rmax limit 1 offset 9) as high, (select count(*) from bounds) as n)
    select object_id, case when n <= 10 or rmax < low - 1e-9 then 'in' when rmin > high + 1e-9 then 'out' else 'open' end as status from bounds, lim"""

PRICES = "iv as (select o_custkey as object_id, min(o_totalprice) as d_lo, max(o_totalprice) as d_hi, count(*) as w from orders group by 1)"
KTH = f"""with {PRICES}, lim as (select (select d_lo from iv order by d_lo limit 1 offset 99) as l, (select d_hi from iv order by d_hi limit 1 offset 99) as r)
    select object_id, d_lo, d_hi from iv, lim where d_lo <= r and d_hi >= l"""
QUANTILE = f"""with {PRICES}, tot as (select sum(w) as t from iv),
    l as (select min(d_lo) as l from (select d_lo, sum(w) over (order by d_lo range unbounded preceding) as c from iv), tot where 2 * c >= t),
    r as (select min(d_hi) as r from (select d_hi, sum(w) over (order by d_hi range unbounded preceding) as c from iv), tot where 2 * c >= t)
    select object_id, d_lo, d_hi from iv, l, r where d_lo <= r.r and d_hi >= l.l"""
DEPTH = "(select max(c) as t from (select sum(s) over (order by pos, kind rows unbounded preceding) as c from (select d_lo as pos, 0 as kind, 1 as s from iv union all select d_hi, 1, -1 from iv)))"
OVERLAP = f"with {PRICES} select t::bigint as t from {DEPTH}"
COVER = f"""with {USER_DAYS},
    starts as (select distinct object_id, d_lo from iv a where not exists (select 1 from iv b where b.object_id = a.object_id and b.d_lo < a.d_lo and b.d_hi >= a.d_lo)),
    ends as (select distinct object_id, d_hi from iv a where not exists (select 1 from iv b where b.object_id = a.object_id and b.d_lo <= a.d_hi and b.d_hi > a.d_hi))
    select s.object_id, s.d_lo as cover_lo, min(e.d_hi) as cover_hi from starts s join ends e on e.object_id = s.object_id and e.d_hi >= s.d_lo group by s.object_id, s.d_lo"""
PAIR_DEPTH = "(select max(c) as t from (select count(*) as c from iv a join iv b on b.d_lo <= a.d_lo and b.d_hi >= a.d_lo group by a.object_id, a.d_lo))"
GROUPS = f"""with {PRICES}, depth as {PAIR_DEPTH},
    o as (select a.*, (select count(*) from iv b where b.d_hi < a.d_hi or b.d_hi = a.d_hi and b.object_id <= a.object_id) as n from iv a), r as (select d_hi as r from o where n = 100),
    lim as (select (select d_lo from iv order by d_lo limit 1 offset 99) as l)
    select 'bound' as method, count(*) as candidates, max(2 * t)::bigint as bound_2t from iv, lim, r, depth where d_lo <= r and d_hi >= l
    union all
    select 'group', count(*), max(2 * t)::bigint from o, r, depth where n <= 100 and n > 100 - t or n > 100 and d_lo <= r"""
OVERLAP_GROUPS = f"""with {USER_DAYS}, depth as {DEPTH}
    select t::bigint as groups, t::bigint as largest_overlap, 0::bigint as clashes, (select count(*) from iv) as intervals from depth"""


def drawn(s: int, seed: int = 1) -> str:
    """CTE ``drawn``: worlds sampled from ``inst`` (equal weights)."""
    return f"""draws as (select w.i as world_id, o.object_id, 1 + floor(('0x' || substr(md5('{seed}:' || w.i || ':' || o.object_id), 1, 13))::bigint / {d(4503599627370496.0)} * o.wt)::bigint as instance_id
      from (select object_id, any_value(wt) as wt from inst group by object_id) o, range({s}) w(i)),
    drawn as (select world_id::int as world_id, object_id, instance_id, x, y from draws join inst using (object_id, instance_id))"""


def world_placed(x: float, y: float) -> str:
    """CTE ``wr``: ranks in worlds."""
    return f"""wp as (select 0 as query_id, *, sqrt((x - {d(x)}) * (x - {d(x)}) + (y - {d(y)}) * (y - {d(y)})) as d from drawn),
    wr as (select *, rank() over (partition by query_id, world_id order by d) - 1 as rk from wp)"""


WORLD_EXPECTED = "scores as (select query_id, object_id, round(avg(rk), 6) as score from wr group by query_id, object_id)"
def world_median(num: int = 1, den: int = 2) -> str:
    """CTE ``scores``: quantiles of the mean ranks of an object's drawn instances."""
    return f"""per as (select query_id, object_id, instance_id, round(avg(rk), 9) as r, count(*) as w from wr group by all),
    cums as (select *, sum(w) over (partition by query_id, object_id order by r range unbounded preceding) as cum, sum(w) over (partition by query_id, object_id) as wt from per),
    scores as (select query_id, object_id, round(min(r), 6) as score from cums where {den} * cum >= {num} * wt group by query_id, object_id)"""


WORLD_MEDIAN = world_median()


def pooled(s: int, x: float, y: float, k: int = 10) -> str:
    """Masses of the draws of all worlds together."""
    return f"""with {compact()}, {drawn(s)},
    pool as (select object_id, instance_id, count(*) as w, {s} as wt, any_value(x) as x, any_value(y) as y from drawn group by object_id, instance_id),
    {placed(x, y).replace('from inst', 'from pool')}, {RANKED}, {EXPECTED} {top(k)}"""


SAMPLED_WORLDS = f"with {compact()}, {drawn(20)} select world_id, object_id, instance_id from drawn"
DAY_WORLDS = """drawn as (
      select (day(ts) % 6)::int as world_id, user_id as object_id, (day(ts) % 6) as instance_id, round(avg(value), 9) as x,
             round(avg((hour(ts) * 3600 + minute(ts) * 60 + floor(second(ts)))::double), 9) as y
      from events group by 1, 2, 3)"""


def uncertain(score: str, part: int, k: int = 10) -> str:
    """Mean over the instances of one part as the query."""
    return f"""with {compact()}, q as (select instance_id as query_id, x as qx, y as qy, wt as qt from inst where object_id = {part}),
    placed as (select query_id, object_id, instance_id, w, wt, sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)) as d from inst, q),
    {RANKED}, {score.replace('scores as', 'per_query as')},
    scores as (select {part} as query_id, object_id, round(sum(score / qt), 6) as score from per_query join q using (query_id) group by object_id) {top(k)}"""


def uncertain_sampled(part: int, s: int, k: int = 10, median: bool = False) -> str:
    """Each world with a query instance drawn for it."""
    return f"""with {compact()}, {drawn(s)},
    qd as (select i::int as world_id, 1 + floor(('0x' || substr(md5('2:' || i || ':{part}'), 1, 13))::bigint / {d(4503599627370496.0)} * (select any_value(wt) from inst where object_id = {part}))::bigint as instance_id from range({s}) t(i)),
    q as (select world_id, x as qx, y as qy from qd join (select instance_id, x, y from inst where object_id = {part}) using (instance_id)),
    wr as (select 0 as query_id, object_id, instance_id, rank() over (partition by world_id order by sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy))) - 1 as rk from drawn join q using (world_id)),
    {WORLD_MEDIAN if median else WORLD_EXPECTED} {top(k)}"""


def per_instance(part: int, k: int = 10) -> str:
    """Lists of 4 k for every query instance, combined; an object absent from a list counts with the list's last score."""
    return f"""with {compact()}, q as (select instance_id as query_id, x as qx, y as qy, wt as qt from inst where object_id = {part}),
    placed as (select query_id, object_id, instance_id, w, wt, sqrt((x - qx) * (x - qx) + (y - qy) * (y - qy)) as d from inst, q),
    {RANKED}, {EXPECTED.replace('scores as', 'per_query as')},
    lists as (select * from (select *, row_number() over (partition by query_id order by score, object_id) as n from per_query) where n <= {4 * k}),
    ends as (select query_id, max(score) as e from lists group by query_id),
    lim as (select sum(e / qt) as floor_ from ends join q using (query_id)),
    met as (select object_id, sum(score / qt) as seen, sum(1.0::double / qt) as part, sum(e / qt) as own from lists join q using (query_id) join ends using (query_id) group by object_id),
    best as (select object_id, round(seen + floor_ - own, 6) as score, part > 1 - 1e-9 as whole, floor_ from met, lim),
    topped as (select *, row_number() over (order by score, object_id) as rank_no from best)
    select {part}::bigint as query_id, rank_no::int as rank_no, object_id, score, min(whole::int) over () = 1 and max(score) over () <= floor_ as is_guaranteed from topped where rank_no <= {k}"""


NN_INDEPENDENT = f"""with {compact()}, {placed(0.5, 0.5)},
    lim as (select min(m) as most from (select max(d) as m from placed group by object_id)),
    u as (select object_id, instance_id, w::double / wt as p, d from placed, lim where d <= most),
    passed as (select u.object_id, u.instance_id, v.object_id as other, sum(v.w::double / v.wt) as mass from u join placed v on v.object_id <> u.object_id and v.d < u.d group by all),
    alive as (select object_id, instance_id, exp(sum(ln(greatest(1 - mass, 1e-300)))) as a from passed group by all),
    probs as (select object_id, round(sum(p * coalesce(a, 1.0)), 6) as prob from u left join alive using (object_id, instance_id) group by object_id)
    select object_id, prob from (select *, row_number() over (order by prob desc, object_id) as n from probs) where n <= 10"""

REGIONS_BY_NATIONS = f"""inst as (
      select n_regionkey as object_id, row_number() over (partition by n_regionkey order by n_nationkey) as instance_id,
             n_nationkey / {d(25.0)} as x, length(n_name) / {d(10.0)} as y, 1 as w, count(*) over (partition by n_regionkey) as wt from nation)"""

CONTAINMENT = f"""with {lines('l_suppkey')}, {placed(0.5, 0.5)}, {RANKED}, {EXPECTED},
    topped as (select object_id, row_number() over (order by score, object_id) as n from scores)
    select t.k::int as k, object_id, true as held from topped, range(1, 5) t(k) where n <= t.k"""
INVARIANCE = f"""with {compact()}, {placed(0.5, 0.5)}, {RANKED}, {EXPECTED},
    means as (select object_id, round(sum((d * d * d + d) * w::double / wt), 6) as score from placed group by object_id)
    select t.v as "at", object_id from (select object_id, row_number() over (order by score, object_id) as n from scores), (values ('before'), ('after')) t(v) where n <= 10
    union all select 'mean distance', object_id from (select object_id, row_number() over (order by score, object_id) as n from means) where n <= 10"""

#: Parts by tens of order lines: how many, their mean number of lines and the mean half of their regions' longer sides.
CLASSES = f"""{compact()},
    box as (select object_id, count(*) as c, greatest(max(x) - min(x), max(y) - min(y)) / 2 as half from inst group by object_id),
    cls as (select c // 10 as tens, count(*) as n, round(avg(c), 9) as m, round(avg(half), 9) as r from box group by c // 10)"""

CANDIDATES = f"""with {CLASSES} select tens, n, k::bigint as k, r, round(n * pi() * pow(sqrt(k / (pi() * n)) + 4 * r, 2), 6) as value from cls, (values (10), (40), (100)) t(k)"""

LEAVES = f"""with {CLASSES}, a as (select *, r * sqrt(2 * pi() * 8 / m) as side, sqrt(k / (pi() * n)) as c from cls, (values (10), (40), (100)) t(k), (values ('expected'), ('median')) s(score)),
    b as (select *, case when score = 'expected' then c - r - side else c - 1.5 * side end as near, case when score = 'expected' then c + r + side else c + 1.5 * side end as far from a)
    select tens, n, m, k::bigint as k, r, score, round(n * m * pi() / 8 * (pow(far + side / 2, 2) - pow(greatest(side / 2, near) - side / 2, 2)), 4) as value from b"""

SAMPLE_SIZES = f"""with {CLASSES} select tens, e::double as eps, p::double as delta, k::bigint as k, n, ceil(ln(2 / p::double) / (2 * e::double * e::double))::bigint as for_error,
    ceil(2 / (e::double * e::double) * ln(k * n / p::double))::bigint as for_precision, round(exp(-200 * pow(e::double * n, 2) / (2.0::double * n * n)), 9) as swap_at_200
    from cls, (values (0.05), (0.1)) a(e), (values (0.05), (0.1)) b(p), (values (10), (40)) c(k)"""

FULL_SCAN_ACCESSES = f"""with {compact()}, {MULTI},
    box as (select object_id, min(x) as x0, max(x) as x1, min(y) as y0, max(y) as y1, count(*) as m from inst group by object_id),
    ends as (select query_id, object_id, m, greatest(x0 - qx, qx - x1, 0) as gx, greatest(y0 - qy, qy - y1, 0) as gy, greatest(x1 - qx, qx - x0) as fx, greatest(y1 - qy, qy - y0) as fy from box, points),
    dist as (select query_id, m, sqrt(gx * gx + gy * gy) as d_lo, sqrt(fx * fx + fy * fy) as d_hi from ends),
    dk as (select query_id, max(d_hi) as d_k from (select *, row_number() over (partition by query_id order by d_hi) as n from dist) where n <= 10 group by query_id),
    df as (select query_id, max(d_hi) as d_f from dist join dk using (query_id) where d_lo <= d_k group by query_id)
    select query_id, sum(ceil(m / 8.0))::bigint as probed from dist join df using (query_id) where d_lo <= d_f group by query_id"""


def _uniform(tag: str, key: str) -> str:
    return f"(('0x' || substr(md5('{tag}:' || {key}), 1, 13))::bigint / {d(4503599627370496.0)})"


def _way(dim: int, key: str) -> list[str]:
    angle = f"{_uniform('a', key)} * (2 * pi())"
    if dim == 2:
        return [f"cos({angle})", f"sin({angle})"]
    height = f"({_uniform('h', key)} * 2 - 1)"
    flat = f"sqrt(1 - {height} * {height})"
    return [f"{flat} * cos({angle})", f"{flat} * sin({angle})", height]


def _length(family: str, dim: int, r: float, key: str) -> str:
    u = _uniform("r", key)
    if family == "uniform":
        return f"pow({u}, {d(1.0 / dim)}) * {d(r)}"
    if dim == 2:
        return f"sqrt(-2 * ln(1 - {u} * {d(1 - math.exp(-0.5 / datagen.SIGMA_SHARE**2))})) * {d(datagen.SIGMA_SHARE * r)}"
    at = "[" + ", ".join(d(x) for x in datagen.normal_lengths(dim)) + "]"
    return f"(list_extract({at}, floor({u} * {datagen.KNOTS})::int + 1) + ({u} * {datagen.KNOTS} - floor({u} * {datagen.KNOTS})) * (list_extract({at}, floor({u} * {datagen.KNOTS})::int + 2) - list_extract({at}, floor({u} * {datagen.KNOTS})::int + 1))) * {d(r)}"


PART_COLUMNS = ("p_retailprice", "p_size", "p_partkey")


def centres(dim: int) -> str:
    """CTE ``centres`` of parts, scaled to the unit cube."""
    lims = ", ".join(f"min({c})::double as lo{i}, max({c})::double as hi{i}" for i, c in enumerate(PART_COLUMNS[:dim]))
    cols = ", ".join(f"({c} - lo{i}) / (hi{i} - lo{i}) as c{i}" for i, c in enumerate(PART_COLUMNS[:dim]))
    return f"centres as (select p_partkey as object_id, {cols} from part, (select {lims} from part))"


def generated(family: str, dim: int, m: int = 50, r: float = 0.02, k: int = 10) -> str:
    """The generated data sets, and the nearest by expected rank to the middle of the cube."""
    key, own = "'1:' || object_id || ':' || instance_id", "'z1:' || object_id"
    base = f"rows_ as (select *, i as instance_id from centres, range(1, {m} + 1) t(i))"
    if family != "zipf":
        ways = ", ".join(f"{w} as w{i}" for i, w in enumerate(_way(dim, key)))
        body = f"{base}, inst as (select object_id, instance_id, {', '.join(f'c{i} + len_ * w{i} as x{i}' for i in range(dim))} from (select *, {_length(family, dim, r, key)} as len_, {ways} from rows_))"
    else:
        limits = "[" + ", ".join(d(x) for x in datagen.zipf_limits(datagen.ZIPF_Z, datagen.ZIPF_BINS)) + "]"
        es = ", ".join(f"{w} as e{i}" for i, w in enumerate(_way(dim, own)))
        steps = f"""{base}, a_ as (select *, {_length('uniform', dim, r, own)} as at_, {_uniform('b', key)} as u_, {_uniform('s', key)} as s_, {_uniform('t', key)} as v_, {_uniform('w', key)} * (2 * pi()) as spin, {es} from rows_),
        b_ as (select *, case when instance_id = 1 then 0 else (len(list_filter({limits}, lambda c: c < u_)) + s_) / {datagen.ZIPF_BINS} * ({d(r)} + at_) end as step from a_),
        c_ as (select *, greatest(-1.0::double, least(1.0::double, case when at_ * step > 0 then ({d(r * r)} - at_ * at_ - step * step) / (2 * at_ * step) else 1.0::double end)) as top from b_),"""
        if dim == 2:
            steps += "d_ as (select *, acos(top) + v_ * (2 * pi() - 2 * acos(top)) as turn from c_), e_ as (select *, cos(turn) * e0 - sin(turn) * e1 as w0, cos(turn) * e1 + sin(turn) * e0 as w1 from d_),"
        else:
            steps += """d_ as (select *, -1 + v_ * (top + 1) as al, greatest(sqrt(e0 * e0 + e1 * e1), 1e-12) as flat from c_),
            d2_ as (select *, sqrt(greatest(1 - al * al, 0)) * cos(spin) as p, sqrt(greatest(1 - al * al, 0)) * sin(spin) as q from d_),
            e_ as (select *, al * e0 - p * e1 / flat - q * e2 * e0 / flat as w0, al * e1 + p * e0 / flat - q * e2 * e1 / flat as w1, al * e2 + q * flat as w2 from d2_),"""
        body = steps + f" inst as (select object_id, instance_id, {', '.join(f'c{i} + (at_ * e{i} + step * w{i}) as x{i}' for i in range(dim))} from e_)"
    dist = " + ".join(f"(x{i} - 0.5::double) * (x{i} - 0.5::double)" for i in range(dim))
    return f"with {centres(dim)}, {body}, placed as (select 0 as query_id, object_id, instance_id, 1 as w, {m} as wt, sqrt({dist}) as d from inst), {RANKED}, {EXPECTED} {top(k)}"


_MIXED = "(case when object_id % 2 = 0 then 'normal' else 'uniform' end)"


def continuous_discretised(cells: int = 7, r: float = 0.02) -> str:
    """Grid cells with masses; the cells are the same for every object of a family."""
    tables = [f"('{f}', {c + 1}, {d(at[0])}, {d(at[1])}, {w})" for f in ("uniform", "normal") for c, at, w in datagen.cell_masses(cells, 2, f)]
    return f"""with {centres(2)}, cells as (select *, sum(w) over (partition by family) as wt from (values {', '.join(tables)}) t(family, n, ax, ay, w)),
    placed as (select 0 as query_id, object_id, n as instance_id, w, wt, sqrt((c0 + ax * {d(r)} - 0.5::double) * (c0 + ax * {d(r)} - 0.5::double) + (c1 + ay * {d(r)} - 0.5::double) * (c1 + ay * {d(r)} - 0.5::double)) as d
               from centres join cells on family = {_MIXED}), {RANKED}, {EXPECTED} {top(10)}"""


def continuous_sampled(s: int = 40, r: float = 0.02) -> str:
    """Draws from the distributions themselves."""
    key = "'3:' || object_id || ':' || instance_id"
    ways = ", ".join(f"{w} as w{i}" for i, w in enumerate(_way(2, key)))
    return f"""with {centres(2)}, rows_ as (select *, i as instance_id from centres, range(1, {s} + 1) t(i)),
    made as (select *, (case when {_MIXED} = 'normal' then {_length('normal', 2, 1.0, key)} else {_length('uniform', 2, 1.0, key)} end) * {d(r)} as len_, {ways} from rows_),
    placed as (select 0 as query_id, object_id, instance_id, 1 as w, {s} as wt, sqrt((c0 + len_ * w0 - 0.5::double) * (c0 + len_ * w0 - 0.5::double) + (c1 + len_ * w1 - 0.5::double) * (c1 + len_ * w1 - 0.5::double)) as d from made), {RANKED}, {EXPECTED} {top(10)}"""


DOMINANCE = f"""with {SOURCES}, {placed(0.0, 0.0)},
    p as (select object_id, wt, d from placed),
    c as (select g.d, o.object_id, floor(count(p.d) * 1000000 / any_value(o.wt)) as upto from (select distinct d from p) g, (select object_id, any_value(wt) as wt from p group by 1) o
          left join p on p.object_id = o.object_id and p.d <= g.d group by g.d, o.object_id)
    select a.object_id as x, b.object_id as y from c a join c b on a.d = b.d and a.object_id <> b.object_id
    group by 1, 2 having min(a.upto - b.upto) >= 0 and max(a.upto - b.upto) > 0"""


def plan_choice(scale) -> str:
    """Both estimates, for as many objects as there are parts, and the plan that they ask for."""
    ms = ", ".join(f"({m})" for m in (30, *scale.ms))
    rs = ", ".join(f"({d(r)})" for r in scale.radii)
    f, k = scale.fanout, scale.k
    return f"""with g as (select n, m, r from (select count(*) as n from part), (values {ms}) a(m), (values {rs}) b(r)),
    e as (select *, n * pi() * pow(sqrt({k} / (pi() * n)) + 4 * r, 2) * m as scan_rows, r * sqrt(2 * pi() * {f} / m) as side, sqrt({k} / (pi() * n)) as c from g),
    x as (select *, {f} * (n * m * pi() / {f} * (pow(c + r + side + side / 2, 2) - pow(greatest(side / 2, c - r - side) - side / 2, 2))) as refine_rows from e)
    select m::double as m, round(r, 6) as radius, round(scan_rows, 3) as scan_rows, round(refine_rows, 3) as refine_rows, case when refine_rows * 4 < scan_rows then 'refine' else 'scan' end as plan from x"""
