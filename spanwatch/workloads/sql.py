"""Direct computation in SQL: what the oracle runs.  Nothing here uses a pyramid."""

from __future__ import annotations

from collections.abc import Sequence

from .inputs import Input


def dense(i: Input, states: Sequence[str], name: str = "d") -> str:
    """CTEs s and ``name``: every unit 0..n-1 (of every key)."""
    keys = ", ".join(i.keys)
    units = f"(select unnest(range(cast({i.sql_n} as bigint))) as t) g" if i.sql_n else f"range({i.n}) g(t)"
    spine = f"(select {keys} from s group by {keys}) k, {units}" if i.keys else units
    on = " and ".join([*(f"k.{k} = s.{k}" for k in i.keys), "g.t = s.t"])
    cols = ", ".join([*(f"k.{k}" for k in i.keys), "cast(g.t as bigint) as t", *states])
    return f"s as ({i.sql}), {name} as (select {cols} from {spine} left join s on {on})"


def moved(i: Input, windows: Sequence[int], n: int | None = None) -> str:
    """CTEs up to y: (keys, w, t_start, y) of all windows inside the first n units."""
    n = (i.sql_n or i.n) if n is None else n
    keys = "".join(f"{k}, " for k in i.keys)
    if i.agg in ("sum", "count", "negsum", "signed_sum", "sumsq"):
        frame = f"over ({'partition by ' + ', '.join(i.keys) if i.keys else ''} order by t rows between current row and {{m}} following)"
        each = " union all ".join(f"select {keys}cast({w} as bigint) as w, t as t_start, cast(sum(v) {frame.format(m=w - 1)} as bigint) as y from d" for w in windows)
        return f"{dense(i, ['coalesce(v, 0) as v'])}, y0 as ({each}), y as (select * from y0 where t_start + w <= {n})"
    value = {"spread": "max(mx) {f} - min(mn) {f}", "max": "max(mx) {f}", "min": "min(mn) {f}"}[i.agg]
    states = [c for c in ("mn", "mx") if c in value]
    part = f"partition by {', '.join(i.keys)} " if i.keys else ""
    each = " union all ".join(f"select {keys}cast({w} as bigint) as w, t as t_start, cast({value.format(f=f'over ({part}order by t rows between current row and {w - 1} following)')} as bigint) as y from d" for w in windows)
    return f"{dense(i, states)}, y0 as ({each}), y as (select * from y0 where t_start + w <= {n} and y is not null)"


def trained(i: Input, xi: float, n_train: int | None = None, side: str = "upper") -> str:
    """CTE th: (keys, w, n_train, sum_y, threshold), from y."""
    n_train = (i.sql_n or i.train) if n_train is None else n_train
    keys = "".join(f"{k}, " for k in i.keys)
    additive = i.agg in ("sum", "count", "negsum", "sumsq")
    n = f"({n_train} - w + 1)" if additive else "count(*)"
    end = "ceil({m} + {xi} * sqrt({v}))" if side == "upper" else "floor({m} - {xi} * sqrt({v}))"
    f = end.format(m="cast(s1 as double) / cast(nn as double)", xi=f"cast({xi} as double)", v="cast(nn * s2 - s1 * s1 as double) / (cast(nn as double) * (cast(nn as double) - 1))")
    seen = " and s1 > 0" if additive and side == "upper" else ""
    return f"m as (select {keys}w, cast({n} as hugeint) as nn, cast(sum(y) as hugeint) as s1, sum(cast(y as hugeint) * y) as s2 from y where t_start + w <= {n_train} group by {keys}w), th as (select {keys}w, cast(nn as bigint) as n_train, cast(s1 as bigint) as sum_y, cast({f} as bigint) as threshold from m where nn > 1{seen})"


def alarms(i: Input, windows: Sequence[int], xi: float | None = None, fixed: dict[int, int] | None = None, side: str = "upper", strict: bool = False, n_train: int | None = None, body: bool = False) -> str:
    """The alarms; with ``body`` only the CTEs, ending in a."""
    th = trained(i, xi, n_train, side) if fixed is None else "th as (select * from (values " + ", ".join(f"(cast({w} as bigint), cast({f} as bigint))" for w, f in fixed.items()) + ") x(w, threshold))"
    on = ", ".join([*(i.keys if fixed is None else ()), "w"])
    op = {"upper": ">", "lower": "<"}[side] + ("" if strict else "=")
    keys = "".join(f"{k}, " for k in i.keys)
    ctes = f"with {moved(i, windows)}, {th}, a as (select {keys}w, t_start, y as agg, threshold from y join th using ({on}) where y {op} threshold)"
    return ctes if body else f"{ctes} select * from a"
