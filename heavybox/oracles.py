"""DuckDB SQL that says what the queries compute, from the definitions and in SQL's own way."""

from __future__ import annotations

from heavybox.sources.points import POINT_SETS

SHIFT = {0: (0, 0), 1: (1, 0), 2: (1, 1), 3: (0, 1)}


def ceil_div(x: str, p: int) -> str:
    m = f"((({x}) % {p}) + {p}) % {p}"
    return f"((({x}) - {m}) // {p} + case when {m} > 0 then 1 else 0 end)"


def u48(*parts: str) -> str:
    return "cast('0x' || substr(md5(concat_ws('|', " + ", ".join(f"cast({p} as varchar)" for p in parts) + ")), 1, 12) as bigint)"


def raw(ps: str) -> str:
    return POINT_SETS[ps].sql() if ps in POINT_SETS else ps


def points(ps: str, by: tuple[str, ...] = (), unit: bool = False) -> str:
    keys = "".join(f"{k}, " for k in by)
    w = "count(*)" if unit else "cast(sum(w) as bigint)"
    return f"select {keys}x, y, {w} as w, count(*) as n from ({raw(ps)}) group by {keys}x, y"


def rescaled(ps: str, top: int = 10**9) -> str:
    p = points(ps)
    axis = lambda c: f"cast((cast({c} - min({c}) over () as hugeint) * {top}) // greatest(max({c}) over () - min({c}) over (), 1) as bigint)"
    return f"select x, y, cast(sum(w) as bigint) as w, cast(sum(n) as bigint) as n from (select {axis('x')} as x, {axis('y')} as y, w, n from ({p})) group by x, y"


def grid_points(p: str, a: int, b: int, grids=(0, 1, 2, 3)) -> str:
    """Points with g, i, j in each grid, from the grids' definition."""
    parts = [
        f"select {g} as g, {ceil_div(f'x - {SHIFT[g][0] * a}', 2 * a)} as i, {ceil_div(f'y - {SHIFT[g][1] * b}', 2 * b)} as j, p.* from ({p}) p" for g in grids
    ]
    return " union all ".join(parts)


def cells(p: str, a: int, b: int, grids=(0, 1, 2, 3), by: str = "") -> str:
    return f"select {by}g, i, j, cast(sum(w) as bigint) as cw, cast(sum(n) as bigint) as cn from ({grid_points(p, a, b, grids)}) group by {by}g, i, j"


def dense(p: str, a: int, b: int, grids=(0, 1, 2, 3), rule: str = ">=", threshold: str = "per_grid") -> str:
    over = "partition by g" if threshold == "per_grid" else ""
    return f"select * from (select *, max(cw) over ({over}) as t from ({cells(p, a, b, grids)})) where 4 * cw {rule} t"


def boxes(p: str, a: int, b: int, by: tuple[str, ...] = ()) -> str:
    """Every canonical box and its weight: a strip for each point, with a range frame."""
    keys = "".join(f"{k}, " for k in by)
    pk = "".join(f"p.{k}, " for k in by)
    same = "".join(f" and p.{k} is not distinct from q.{k}" for k in by)
    return f"""
        with p as (select *, {ceil_div('x', a)} as u, {ceil_div('y', b)} as v from ({p})),
        d as (select du, dv from (values (0), (1)) a(du), (values (-1), (0), (1)) b(dv)),
        j as (select {pk}p.x as px, p.y as py, q.y as qy, q.w from p cross join d join p q on q.u = p.u + d.du and q.v = p.v + d.dv{same}
              where q.x between p.x and p.x + {a} and q.y between p.y - {b} and p.y + {b}),
        s as (select *, sum(w) over (partition by {keys}px, py order by qy range between current row and {b} following) as weight from j)
        select distinct {keys}px as x0, qy as y0, cast(weight as bigint) as weight from s where qy <= py
    """


def best(p: str, a: int, b: int, by: tuple[str, ...] = ()) -> str:
    keys = "".join(f"{k}, " for k in by)
    part = f"partition by {', '.join(by)} " if by else ""
    return f"""
        select {keys}x0, y0, x0 + {a} as x1, y0 + {b} as y1, weight from
        (select *, row_number() over ({part}order by weight desc, x0, y0) as r from ({boxes(p, a, b, by)})) where r = 1
    """


def optimum(p: str, a: int, b: int) -> str:
    return f"(select max(weight) from ({boxes(p, a, b)}))"


def samples(p: str, a: int, b: int, s: int, seed: int = 1, grids=(0, 1, 2, 3), rule: str = ">=", threshold: str = "per_grid") -> str:
    """The draws, replayed: g, i, j, x, y, w, mult, cf (whether the cell is complete)."""
    buckets = "(select greatest(64, least(65536, cast(pow(2, ceil(log2(greatest(1, ceil(max(cn) / 16.0))))) as bigint))) from dn)"
    return f"""
        with dn as ({dense(p, a, b, grids, rule, threshold)}), gp as ({grid_points(p, a, b, grids)}),
        m as (select gp.*, dn.cw, dn.cn <= {s} as cf from gp join dn using (g, i, j)),
        r as (select *, sum(w) over (partition by g, i, j order by {u48('x', 'y')} % {buckets}, x, y rows between unbounded preceding and current row) as upto from m where not cf),
        dr as (select g, i, j, cast((cast({u48(str(seed), 'g', 'i', 'j', 'k')} as hugeint) * cw) // 281474976710656 as bigint) as tau
               from (select g, i, j, cw, unnest(range(1, case when cn > {s} then {s} else 0 end + 1)) as k from dn where cn > {s}))
        select g, i, j, x, y, w, cast(1 as bigint) as mult, cf from m where cf
        union all
        select r.g, r.i, r.j, x, y, w, count(*) as mult, false as cf from r join dr on r.g = dr.g and r.i = dr.i and r.j = dr.j and tau >= upto - w and tau < upto group by all
    """


def candidates(p: str, a: int, b: int, s: int, **k) -> str:
    """r(c) and its quality for each dense cell."""
    return f"""
        with sm as (select *, case when cf then w else mult end as ww from ({samples(p, a, b, s, **k)})),
        st as (select p.g, p.i, p.j, p.cf, p.x as x0, p.y as py, q.y as y0, q.ww from sm p join sm q on p.g = q.g and p.i = q.i and p.j = q.j
               and q.x between p.x and p.x + {a} and q.y between p.y - {b} and p.y + {b}),
        su as (select *, sum(ww) over (partition by g, i, j, x0, py order by y0 range between current row and {b} following) as solved from st),
        one as (select g, i, j, cf, x0, y0, solved from su where y0 <= py qualify row_number() over (partition by g, i, j order by solved desc, x0, y0) = 1)
        select one.g, one.i, one.j, one.x0, one.y0, any_value(one.cf) as cf, cast(any_value(one.solved) as bigint) as solved,
               cast(coalesce(sum(gp.w) filter (gp.x between one.x0 and one.x0 + {a} and gp.y between one.y0 and one.y0 + {b}), 0) as bigint) as quality
        from one join ({grid_points(p, a, b, k.get('grids', (0, 1, 2, 3)))}) gp on gp.g = one.g and gp.i = one.i and gp.j = one.j
        group by one.g, one.i, one.j, one.x0, one.y0
    """


def finalists(p: str, a: int, b: int, s: int, **k) -> str:
    return f"""
        with c as ({candidates(p, a, b, s, **k)}), f as (select g, bool_and(cf) as cf, count(*) as dense from c group by g),
        o as (select * from c qualify row_number() over (partition by g order by quality desc, x0, y0) = 1)
        select o.g, o.x0, o.y0, o.quality, f.cf as complete, f.dense from o join f using (g)
    """


def covered(p: str, boxes_sql: str, a: int, b: int) -> str:
    """Boxes (x0, y0) with all that they cover."""
    return f"""
        select x0, y0, cast(coalesce(sum(w) filter (x between x0 and x0 + {a} and y between y0 and y0 + {b}), 0) as bigint) as weight
        from (select distinct x0, y0 from ({boxes_sql})) cross join ({p}) group by x0, y0
    """


def covered_at_points(p: str, a: int, b: int) -> str:
    """All that the boxes with their low corners at the points cover; boxes and points meet on tiles."""
    return f"""
        with p as (select *, {ceil_div('x', a)} as u, {ceil_div('y', b)} as v from ({p})), d as (select du, dv from (values (0), (1)) a(du), (values (0), (1)) b(dv))
        select q.x as x0, q.y as y0, cast(sum(p.w) as bigint) as weight from p q cross join d join p on p.u = q.u + d.du and p.v = q.v + d.dv
        where p.x between q.x and q.x + {a} and p.y between q.y and q.y + {b} group by q.x, q.y
    """


def shifted(p: str, a: int, b: int, s: int, **k) -> str:
    return f"""
        with f as ({finalists(p, a, b, s, **k)}), c as ({covered(p, 'select * from f', a, b)})
        select x0, y0, x0 + {a} as x1, y0 + {b} as y1, weight, cast({s} as bigint) as sample_size, (select bool_and(complete) from f) as is_exact
        from c order by weight desc, x0, y0 limit 1
    """


def global_curve(ps: str, a: int, b: int, shares: tuple[float, ...], runs: int) -> str:
    """dataset, method, s, run, covered, m_star of global samples of shares of the locations, replayed."""
    p = points(ps)
    parts = [
        f"""
        select * from (with sp as (select unnest(range(1, {runs + 1})) as run, p.* from ({p}) p), z as (select greatest(1, cast(floor(count(*) * {f}) as bigint)) as s from ({p})),
            sm as (select * from sp qualify row_number() over (partition by run order by {u48('run', "x || '|' || y")}, x, y) <= (select s from z)),
            k as ({best('select * from sm', a, b, ('run',)).strip()})
            select '{ps}' as dataset, 'global' as method, (select s from z) as s, cast(k.run as integer) as run, cast(sum(p.w) as bigint) as covered, {optimum(p, a, b)} as m_star
            from k join ({p}) p on p.x between k.x0 and k.x0 + {a} and p.y between k.y0 and k.y0 + {b} group by k.run)"""
        for f in shares
    ]
    return " union all ".join(parts)


def grid_curve(ps: str, a: int, b: int, multiples: tuple[int, ...], runs: int) -> str:
    """dataset, method, s, run, covered, m_star of the four-grid method with k * log2(n) samples a cell, replayed."""
    p = points(ps)
    parts = []
    for k in multiples:
        s = f"(select greatest(1, cast(ceil(round({k} * log2(count(*)), 9)) as bigint)) from ({p}))"
        for run in range(1, runs + 1):
            found = shifted(p, a, b, s, seed=f"'1|{run}'")
            parts.append(f"select '{ps}' as dataset, 'shifted' as method, {s} as s, cast({run} as integer) as run, weight as covered, {optimum(p, a, b)} as m_star from ({found})")
    return " union all ".join(parts)
