"""The star around `lineitem` as one logical plan; joins that contribute no attribute are left out, as foreign keys are complete."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Attribute -> (relation, SQL text understood by Spark and by the oracle).
EXPRESSIONS: dict[str, tuple[str, str]] = {
    "o_orderkey": ("l", "l_orderkey"),
    "order_day": ("o", "cast(o_orderdate as date)"),
    "order_month": ("o", "cast(date_trunc('month', o_orderdate) as date)"),
    "order_quarter": ("o", "cast(date_trunc('quarter', o_orderdate) as date)"),
    "order_year": ("o", "cast(year(o_orderdate) as int)"),
    "o_orderstatus": ("o", "o_orderstatus"),
    "o_orderpriority": ("o", "o_orderpriority"),
    "o_custkey": ("o", "o_custkey"),
    "cust_nation": ("cn", "cust_nation_name"),
    "cust_region": ("cr", "cust_region_name"),
    "c_mktsegment": ("c", "c_mktsegment"),
    "cust_balance_band": ("c", "cast(floor(c_acctbal / 1000) as int)"),
    "l_suppkey": ("l", "l_suppkey"),
    "supp_nation": ("sn", "supp_nation_name"),
    "supp_region": ("sr", "supp_region_name"),
    "supp_balance_band": ("s", "cast(floor(s_acctbal / 1000) as int)"),
    "l_partkey": ("l", "l_partkey"),
    "p_name": ("p", "p_name"),
    "p_brand": ("p", "p_brand"),
    "p_type": ("p", "p_type"),
    "p_size": ("p", "p_size"),
    "part_price_band": ("p", "cast(floor(p_retailprice / 100) as int)"),
    "l_quantity": ("l", "l_quantity"),
    "l_discount": ("l", "l_discount"),
    "l_tax": ("l", "l_tax"),
    "l_returnflag": ("l", "l_returnflag"),
    "l_linestatus": ("l", "l_linestatus"),
    "l_linenumber": ("l", "l_linenumber"),
    "late_flag": ("o", "l_shipdate > o_orderdate + interval '60' day"),
    "ship_day": ("l", "cast(l_shipdate as date)"),
    "ship_month": ("l", "cast(date_trunc('month', l_shipdate) as date)"),
    "ship_quarter": ("l", "cast(date_trunc('quarter', l_shipdate) as date)"),
    "ship_year": ("l", "cast(year(l_shipdate) as int)"),
}
#: Relation -> (relation it hangs on, its table, the join's key columns, columns to rename).
RELATIONS = {
    "o": ("l", "orders", ("l_orderkey", "o_orderkey"), {}),
    "c": ("o", "customer", ("o_custkey", "c_custkey"), {}),
    "cn": ("c", "nation", ("c_nationkey", "cust_nation_key"), {"n_nationkey": "cust_nation_key", "n_name": "cust_nation_name", "n_regionkey": "cust_region_fk"}),
    "cr": ("cn", "region", ("cust_region_fk", "cust_region_key"), {"r_regionkey": "cust_region_key", "r_name": "cust_region_name"}),
    "s": ("l", "supplier", ("l_suppkey", "s_suppkey"), {}),
    "sn": ("s", "nation", ("s_nationkey", "supp_nation_key"), {"n_nationkey": "supp_nation_key", "n_name": "supp_nation_name", "n_regionkey": "supp_region_fk"}),
    "sr": ("sn", "region", ("supp_region_fk", "supp_region_key"), {"r_regionkey": "supp_region_key", "r_name": "supp_region_name"}),
    "p": ("l", "part", ("l_partkey", "p_partkey"), {}),
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def flatten(spark: SparkSession, sf_dir: str, attrs: Iterable[str], extra: Iterable[str] = (), relations: Iterable[str] = (), fact: DataFrame | None = None) -> DataFrame:
    """`attrs` and the raw columns `extra`; Spark picks each join's strategy by size, so nothing that grows is broadcast by us."""
    attrs = list(attrs)
    need: set[str] = set()
    for rel in [EXPRESSIONS[a][0] for a in attrs] + list(relations):
        while rel != "l":
            need.add(rel)
            rel = RELATIONS[rel][0]
    df = table(spark, sf_dir, "lineitem") if fact is None else fact
    for rel, (_, name, (left, right), renames) in RELATIONS.items():
        if rel in need:
            side = table(spark, sf_dir, name).withColumnsRenamed(renames)
            df = df.join(side, F.col(left) == F.col(right))
    return df.select(*[F.expr(EXPRESSIONS[a][1]).alias("d_" + a) for a in attrs], *extra)


def flat_sql(attrs: Iterable[str], extra: Iterable[str] = ()) -> str:
    """The same rows as one SQL query over all eight joins."""
    cols = [f"{EXPRESSIONS[a][1]} as d_{a}" for a in attrs] + list(extra)
    joins = ""
    for name, (left, right), renames in ((n, k, m) for _, n, k, m in RELATIONS.values()):
        side = name
        if renames:
            side = "(select " + ", ".join(f"{a} as {b}" for a, b in renames.items()) + f" from {name})"
        joins += f" join {side} on {left} = {right}"
    return f"select {', '.join(cols)} from lineitem{joins}"
