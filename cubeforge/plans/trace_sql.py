"""SQL for the oracle: the pairwise search under capped dense sizes, unrolled into one common table per part of a step."""

from __future__ import annotations

from cubeforge.plans.sizing import ATTRS_SQL, key_sql, size_sql
from cubeforge.plans.workload import QUERIES, node

START = "select mask from (values " + ", ".join(f"({node(q)}::bigint)" for q in QUERIES) + ") v(mask)"
QUERY_ROWS = "q as materialized (select * from (values " + ", ".join(f"('{q}', {node(q)}::bigint)" for q in QUERIES) + ") v(query_id, mask))"


def step_tables(i: int | str, kind: str, masks: str, limit: str = "0") -> list[str]:
    """Tables s (cubes), a (answering cube of each query), u (state with next ancestor and served count), x (candidates), b (best)."""
    low = lambda a, b: f"({a}.mask & ~{b}.mask) = 0"
    now = f"(select count(*) from s{i})" if kind == "count" else f"(select sum(size) from s{i})"
    one, two = ("1", "1") if kind == "count" else ("size", "p.s1 + p.s2 - p.added_size")
    score = "case when increase > 0 then saving / increase::double when saving > 0 then 'infinity'::double else 0 end"
    return [
        f"s{i} as materialized (select mask, {key_sql('mask')} as key, {size_sql('mask')} as size from ({masks}) c, attrs)",
        f"a{i} as materialized (select query_id, arg_min(struct_pack(m := c.mask, p := c.size, k := c.key), struct_pack(s := c.size, k := c.key)) as c from q join s{i} c on {low('q', 'c')} group by query_id)",
        f"u{i} as materialized (select b.mask, b.key, b.size, (select min(c.size) from s{i} c where {low('b', 'c')} and c.mask <> b.mask) as up_size,"
        f" (select arg_min(c.key, struct_pack(s := c.size, k := c.key)) from s{i} c where {low('b', 'c')} and c.mask <> b.mask) as up,"
        f" coalesce((select count(*) from a{i} where a{i}.c.m = b.mask), 0) as n from s{i} b)",
        f"p{i} as materialized (select x.mask as m1, y.mask as m2, x.key as k1, y.key as k2, x.size as s1, y.size as s2, x.n as n1, y.n as n2, least(coalesce(x.up_size, 1e18), coalesce(y.up_size, 1e18)) as bound, x.mask | y.mask as added, {size_sql('(x.mask | y.mask)')} as added_size"
        f" from u{i} x join u{i} y on x.key < y.key and not {low('x', 'y')} and not {low('y', 'x')}, attrs)",
        f"x{i} as materialized (select *, {score} as score from (select key as k1, null as k2, mask as m1, null as m2, null as added, 0 as added_size, {one} as saving, n * (up_size - size) as increase from u{i} where up is not null"
        f" union all select k1, k2, m1, m2, added, added_size, {two}, n1 * (added_size - s1) + n2 * (added_size - s2) from p{i} p where added_size < bound))",
        f"b{i} as materialized (select * from x{i} where score > 0 and {now} > {limit} order by score desc, (k2 is not null), added_size, k1, k2 limit 1)",
    ]


def trace_ctes(kind: str, limit: str, steps: int = len(QUERIES)) -> list[str]:
    out, masks = [ATTRS_SQL, QUERY_ROWS], START
    for i in range(steps):
        out += step_tables(i, kind, masks, limit)
        gone = f"(select m1 from b{i} union all select m2 from b{i} where m2 is not null)"
        masks = f"select mask from s{i} where mask not in {gone} union select added from b{i} where added is not null"
    return out


def trace_sql(kind: str, limit: str, steps: int = len(QUERIES)) -> str:
    rows = []
    for i in range(steps):
        now = f"(select count(*) from s{i})" if kind == "count" else f"(select sum(size) from s{i})"
        exists = f" where exists (select 1 from b{i - 1})" if i else ""
        rows.append(
            f"select {i} as step, (select count(*) from s{i}) as n_cubes, cast((select sum(c.p) from a{i}) as bigint) as query_cost, cast({now} as bigint) as maintenance,"
            f" (select k1 || coalesce(';' || k2, '') from b{i}) as removed, (select {key_sql('added')} from b{i}, attrs where added is not null) as added, {now} <= {limit} as met{exists}"
        )
    return f"with {', '.join(trace_ctes(kind, limit, steps))} " + " union all ".join(rows)


def first_step(kind: str = "count") -> str:
    return f"with {', '.join([ATTRS_SQL, QUERY_ROWS, *step_tables(0, kind, START)])} "
