"""The seventeen frequent queries; each becomes one cube over its grouping and filter attributes."""

from __future__ import annotations

from cubeforge.plans.lattice import AttributeLattice
from cubeforge.sources.star import flat_sql

PRICE = "cast(l_extendedprice as decimal(18,2))"
QTY = "cast(l_quantity as decimal(18,2))"
DISC = "cast(l_discount as decimal(4,2))"
NET = f"{PRICE} * (1 - {DISC})"
COST = "cast(p_retailprice as decimal(18,2)) * 0.8"
HIGH = "o_orderpriority in ('1-URGENT', '2-HIGH')"
REVENUE = {"revenue": f"cast(sum({NET}) as double)"}


def _sum(expression: str) -> str:
    return f"cast(sum({expression}) as double)"


#: Query -> (attributes, measures).
QUERIES: dict[str, tuple[tuple[str, ...], dict[str, str]]] = {
    "w01": (("ship_day", "l_returnflag", "l_linestatus"), {"qty": _sum(QTY), "price": _sum(PRICE), "discounted": _sum(NET), "charged": _sum(f"{NET} * (1 + cast(l_tax as decimal(4,2)))"), "discount": _sum(DISC), "n_rows": "count(*)"}),
    "w02": (("p_size", "p_type", "supp_nation"), {"min_unit_price": "min(l_extendedprice / l_quantity)"}),
    "w03": (("o_orderkey", "ship_day"), REVENUE),
    "w04": (("order_quarter", "o_orderpriority", "late_flag"), {"n_orders": "count(distinct l_orderkey)"}),
    "w05": (("supp_nation", "cust_nation", "order_year"), REVENUE),
    "w06": (("ship_year", "l_discount", "l_quantity"), {"forecast": _sum(f"{PRICE} * {DISC}")}),
    "w07": (("supp_nation", "cust_nation", "ship_year"), REVENUE),
    "w08": (("p_type", "cust_region", "supp_nation", "order_year"), REVENUE),
    "w09": (("p_name", "supp_nation", "order_year"), {"profit": _sum(f"{NET} - {COST} * {QTY}")}),
    "w10": (("o_custkey", "l_returnflag", "order_quarter"), REVENUE),
    "w11": (("l_partkey", "supp_nation"), {"price": _sum(PRICE)}),
    "w12": (("l_linestatus", "o_orderpriority", "ship_year"), {"high": f"sum(case when {HIGH} then 1 else 0 end)", "low": f"sum(case when {HIGH} then 0 else 1 end)"}),
    "w13": (("o_custkey", "l_returnflag", "order_year"), REVENUE),
    "w14": (("p_type", "ship_month"), REVENUE),
    "w15": (("l_suppkey", "ship_month"), REVENUE),
    "w16": (("p_brand", "p_type", "p_size", "l_suppkey"), {"n_suppliers": "count(distinct l_suppkey)", "n_rows": "count(*)"}),
    "w17": (("l_partkey", "l_quantity"), {"price": _sum(PRICE), "qty": _sum(QTY), "n_rows": "count(*)"}),
}
RAW = ("l_orderkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax")
LATTICE = AttributeLattice()


def _extra(measures: dict[str, str]) -> tuple[list[str], list[str]]:
    text = " ".join(measures.values())
    extra = [c for c in RAW if c in text]
    rel = []
    for column, r in (("p_retailprice", "p"), ("o_orderpriority", "o")):
        if column in text:
            extra.append(column)
            rel.append(r)
    return extra, rel


def node(query: str) -> int:
    return LATTICE.closure(QUERIES[query][0])


def cube_sql(query: str) -> str:
    attrs, measures = QUERIES[query]
    names = ", ".join(f"d_{a} as {a}" for a in attrs)
    aggs = ", ".join(f"{'cast(' + e + ' as bigint)' if e.startswith(('sum(case', 'count')) else e} as {n}" for n, e in measures.items())
    return f"select {names}, {aggs} from ({flat_sql(attrs, _extra(measures)[0])}) group by " + ", ".join("d_" + a for a in attrs)
