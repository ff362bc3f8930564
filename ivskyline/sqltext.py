"""Definition-level SQL for DuckDB, built from the workloads and the meaning of each query, not from the way the engine computes it."""

from __future__ import annotations


def dense(base: str, entities: str, lo: int, hi: int) -> str:
    return f"select e.series_id, c.t, coalesce(b.v, 0)::bigint as v from ({entities}) e cross join (select unnest(range({lo}, {hi + 1})) as t) c left join ({base}) b on b.series_id = e.series_id and b.t = c.t"


def _own(base: str, lo: int, hi: int) -> str:
    return dense(base, f"select distinct series_id from ({base}) where t between {lo} and {hi}", lo, hi)


MONTH = "((year({0}) - 1995) * 12 + month({0}))"


def k1(lo: int, hi: int, level: str = "nation") -> str:
    key = "c_nationkey" if level == "nation" else "n_regionkey"
    base = f"select {key}::bigint as series_id, (floor(date_diff('day', timestamp '1995-01-01', o_orderdate) / 7) + 1)::bigint as t, sum(cast(round(o_totalprice * 100) as bigint))::bigint as v from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey group by 1, 2"
    return _own(base, lo, hi)


def k2(lo: int, hi: int) -> str:
    base = "select cast(json_extract(props, '$.k') as int)::bigint as series_id, (date_diff('day', timestamp '2024-01-01', ts) + 1)::bigint as t, count(*)::bigint as v from events where json_extract(props, '$.k') is not null group by 1, 2"
    return _own(base, lo, hi)


def k2_users(lo: int, hi: int) -> str:
    return _own("select user_id::bigint as series_id, (date_diff('day', timestamp '2024-01-01', ts) + 1)::bigint as t, sum(cast(round(value * 100) as bigint))::bigint as v from events group by 1, 2", lo, hi)


def k2_types(lo: int, hi: int) -> str:
    return _own("select event_type as series_id, (date_diff('day', timestamp '2024-01-01', ts) * 24 + hour(ts) + 1)::bigint as t, count(*)::bigint as v from events group by 1, 2", lo, hi)


def k3(lo: int, hi: int, unit: str = "month") -> str:
    t = MONTH.format("l_shipdate") if unit == "month" else "(year(l_shipdate) - 1994)"
    base = f"select l_partkey::bigint as series_id, {t}::bigint as t, sum(cast(round(p_retailprice * 100) as bigint) * cast(l_quantity as bigint))::bigint as v from lineitem join part on l_partkey = p_partkey group by 1, 2"
    return dense(base, "select p_partkey::bigint as series_id from part", lo, hi)


def k3_running(lo: int, hi: int, rows: int | None = None) -> str:
    frame = "unbounded preceding" if rows is None else f"{rows - 1} preceding"
    return f"select * from (select series_id, t, (sum(v) over (partition by series_id order by t rows between {frame} and current row))::bigint as v from ({k3(1, hi)})) where t between {lo} and {hi}"


def k4(lo: int, hi: int) -> str:
    base = f"select l_suppkey::bigint as series_id, {MONTH.format('l_shipdate')}::bigint as t, sum(cast(round(l_extendedprice * 100) as bigint) * (100 - cast(round(l_discount * 100) as bigint)))::bigint as v from lineitem group by 1, 2"
    return dense(base, "select s_suppkey::bigint as series_id from supplier", lo, hi)


def k5(lo: int, hi: int) -> str:
    base = "select o_custkey::bigint as series_id, ((year(o_orderdate) - 1995) * 4 + quarter(o_orderdate))::bigint as t, sum(cast(round(o_totalprice * 100) as bigint))::bigint as v from orders group by 1, 2"
    return dense(base, "select c_custkey::bigint as series_id from customer", lo, hi)


def k6(sigma_tenths: int, lo: int, hi: int, n: int | None = None) -> str:
    where = f" where vec_id < {n}" if n is not None else ""
    value = f"cast(round(1e6::double * (8.0::double * embedding[64]::double + {sigma_tenths / 10}::double * 8.0::double * embedding[t]::double)) as bigint)"
    return f"select vec_id::bigint as series_id, t, {value} as v from embeddings cross join (select unnest(range({lo}, {hi + 1})) as t){where}"


def k7(lo: int, hi: int) -> str:
    return f"select vec_id::bigint as series_id, t, cast(round(1e6::double * embedding[t]::double) as bigint) as v from embeddings cross join (select unnest(range({lo}, {hi + 1})) as t)"


def k8(lo: int = 1, hi: int = 5) -> str:
    from .sources.workloads import FIVE

    rows = ", ".join(f"({k}, {t}, {v})" for k, vs in FIVE.items() for t, v in enumerate(vs, 1) if lo <= t <= hi)
    return f"select series_id::bigint as series_id, t::bigint as t, v::bigint as v from (values {rows}) x(series_id, t, v)"


def k9(lo: int, hi: int, policy: str) -> str:
    base = "select conv_id::bigint as series_id, (turn + 1)::bigint as t, max(coalesce(length(text), 0))::bigint as v from conversations group by 1, 2"
    if policy == "fill_zero":
        return _own(base, lo, hi)
    grid = f"select e.series_id, c.t, b.v from (select distinct series_id from ({base}) where t between {lo} and {hi}) e cross join (select unnest(range({lo}, {hi + 1})) as t) c left join ({base}) b on b.series_id = e.series_id and b.t = c.t"
    return f"select series_id, t, coalesce(last_value(v ignore nulls) over (partition by series_id order by t), first_value(v ignore nulls) over (partition by series_id order by t rows between unbounded preceding and unbounded following)) as v from ({grid})"


def wide(obs: str, i: int, j: int) -> str:
    """One row for each series with a column for each timestamp."""
    columns = ", ".join(f"max(v) filter (t = {t}) as v{t}" for t in range(i, j + 1))
    return f"select series_id, {columns} from ({obs}) group by series_id"


def _dominates(q: str, s: str, i: int, j: int) -> str:
    at_least = " and ".join(f"{q}.v{t} >= {s}.v{t}" for t in range(i, j + 1))
    above = " or ".join(f"{q}.v{t} > {s}.v{t}" for t in range(i, j + 1))
    return f"{at_least} and ({above})"


def skyline(obs: str, i: int, j: int) -> str:
    return f"with p as materialized ({wide(obs, i, j)}) select s.series_id from p s where not exists (select 1 from p q where {_dominates('q', 's', i, j)})"


def pairs(obs: str, i: int, j: int) -> str:
    return f"with p as materialized ({wide(obs, i, j)}) select q.series_id as dominator, s.series_id as dominated from p q, p s where {_dominates('q', 's', i, j)}"


def _cube(obs: str, lo: int, hi: int) -> str:
    return (
        f"o as materialized ({obs}), iv as (select a.t as lo, b.t as hi from (select unnest(range({lo}, {hi + 1})) as t) a, (select unnest(range({lo}, {hi + 1})) as t) b where a.t <= b.t), "
        "d as (select lo, hi, a.series_id from iv, o a, o b where a.t = b.t and a.t between lo and hi group by lo, hi, a.series_id, b.series_id having bool_and(b.v >= a.v) and bool_or(b.v > a.v)), "
        "cube as (select lo, hi, series_id from iv, (select distinct series_id from o) except select lo, hi, series_id from d), "
        "nrsky as (select * from cube c where not exists (select 1 from cube x where x.series_id = c.series_id and x.lo >= c.lo and x.hi <= c.hi and (x.lo <> c.lo or x.hi <> c.hi))) "
    )


def cube(obs: str, lo: int, hi: int) -> str:
    return f"with {_cube(obs, lo, hi)} select lo, hi, series_id from cube"


def nrsky(obs: str, lo: int, hi: int) -> str:
    return f"with {_cube(obs, lo, hi)} select lo, hi, series_id from nrsky"


def over_view(obs: str, lo: int, hi: int, rest: str) -> str:
    return f"with {_cube(obs, lo, hi)} {rest}"


def levels(obs: str, lo: int, his: list[int]) -> str:
    ends = ", ".join(map(str, his))
    return f"with {_cube(obs, lo, max(his))} select hi, max(lo) as k, series_id from cube where hi in ({ends}) group by hi, series_id"
