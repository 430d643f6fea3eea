"""Aggregations around cubes: physical variants, grouping sets, sketches, pivots."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.operators import cubes
from cubeforge.operators.rows import cube_of
from cubeforge.plans.workload import cube_sql
from cubeforge.sources.star import flat_sql, flatten, table

SETS = ("l_returnflag", "l_linestatus", "ship_year")


def _texts(attrs: tuple[str, ...]) -> list[Column]:
    """The attributes as text, so that a subtotal's missing value looks alike for every type."""
    return [F.col("d_" + a).cast("string").alias(a) for a in attrs]


def agg_sort_based(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Input sorted by the key, so that the aggregation may stream over runs of equal keys instead of hashing."""
    rows = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate").repartition("l_suppkey").sortWithinPartitions("l_suppkey")
    return rows.groupBy("l_suppkey").agg(F.min("l_shipdate").cast("date").alias("first_day"), F.max("l_shipdate").cast("date").alias("last_day"))


def agg_object_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").groupBy("p_type").agg(F.array_join(F.array_sort(F.collect_set("p_brand")), ",").alias("brands"))


def agg_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three cubes out of one scan; few sets, as each one multiplies the rows before the partial aggregation."""
    flat = flatten(spark, sf_dir, SETS)
    c = [F.col("d_" + a) for a in SETS]
    out = flat.groupingSets([[c[0], c[1]], [c[1], c[2]], [c[2]]], *c).agg(F.count("*").alias("n"))
    return out.select(*_texts(SETS), "n")


def agg_rollup_calendar(spark: SparkSession, sf_dir: str) -> DataFrame:
    flat = flatten(spark, sf_dir, ["order_year", "order_quarter", "order_month"])
    out = flat.rollup("d_order_year", "d_order_quarter", "d_order_month").agg(F.count("*").alias("n"))
    return out.select(*_texts(("order_year", "order_quarter", "order_month")), "n")


def agg_cube_small(spark: SparkSession, sf_dir: str, marks: bool = False) -> DataFrame:
    flat = flatten(spark, sf_dir, SETS)
    aggs = [F.count("*").alias("n"), *([F.grouping_id().cast("int").alias("g")] if marks else [])]
    return flat.cube(*["d_" + a for a in SETS]).agg(*aggs).select(*_texts(SETS), "n", *(["g"] if marks else []))


def agg_rollup_from_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows by return flag from the cells of a finer cube instead of the fact."""
    spec = cubes.derive_cube(["l_returnflag", "l_linestatus", "ship_day"], (), {"n": "count(*)"})
    return cubes.merged(cubes.from_warehouse(spark, sf_dir, spec), spec, ["l_returnflag"]).withColumnRenamed("d_l_returnflag", "l_returnflag")


def agg_distinct_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_orderkey").alias("n_orders"))


def agg_distinct_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers by brand from sketches by (brand, size), merged without the rows."""
    flat = flatten(spark, sf_dir, ["p_brand", "p_size"], ["l_suppkey"])
    fine = flat.groupBy("d_p_brand", "d_p_size").agg(F.hll_sketch_agg("l_suppkey", 12).alias("s"))
    return fine.groupBy(F.col("d_p_brand").alias("p_brand")).agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("n_suppliers"))


def agg_approx_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    flat = flatten(spark, sf_dir, ["o_custkey", "l_returnflag", "order_quarter"])
    return flat.agg(F.approx_count_distinct(F.struct(*flat.columns), 0.01).alias("points"))


def agg_avg_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An average from a cube's sums and counts after a roll-up."""
    spec = cubes.derive_cube(["l_returnflag", "ship_year"], (), {"qty": "sum(cast(l_quantity as decimal(18,2)))", "n": "count(*)"})
    c = cubes.merged(cubes.from_warehouse(spark, sf_dir, spec), spec, ["l_returnflag"])
    return c.select(F.col("d_l_returnflag").alias("l_returnflag"), F.round(F.col("qty").cast("double") / F.col("n"), 8).alias("mean_qty"))


def agg_minmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = cubes.derive_cube(["p_type", "p_size"], (), {"low": "min(l_extendedprice)", "high": "max(l_extendedprice)"})
    return cubes.merged(cubes.from_warehouse(spark, sf_dir, spec), spec, ["p_type"]).withColumnRenamed("d_p_type", "p_type")


def agg_conditional(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_linestatus").agg(F.count_if(F.col("l_discount") >= 0.05).alias("cut"), F.sum(F.when(F.col("l_returnflag") == "R", 1).otherwise(0)).alias("returned"))


def agg_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = cube_of(spark, sf_dir, "w12")
    return cells.groupBy("o_orderpriority").pivot("ship_year", [1996, 1997, 1998]).agg(F.sum(F.col("high") + F.col("low"))).withColumnsRenamed({str(y): f"y{y}" for y in (1996, 1997, 1998)})


def agg_argmin(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cheapest offer of each part class, the smaller supplier on ties."""
    flat = flatten(spark, sf_dir, ["p_type"], ["l_suppkey", "l_extendedprice"])
    return flat.groupBy(F.col("d_p_type").alias("p_type")).agg(F.min_by("l_suppkey", F.struct("l_extendedprice", "l_suppkey")).alias("supplier"))


def agg_quantile_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Medians by flag from mergeable sketches by (flag, line status)."""
    fine = table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.expr("kll_sketch_agg_double(l_extendedprice)").alias("s"))
    merged = fine.groupBy("l_returnflag").agg(F.expr("kll_merge_agg_double(s)").alias("s"))
    return merged.select("l_returnflag", F.expr("kll_sketch_get_quantile_double(s, 0.5D)").alias("median"))


def agg_vector_mean(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings").select("label", F.posexplode("embedding").alias("place", "x"))
    return e.groupBy("label", F.col("place").cast("int").alias("place")).agg(F.round(F.avg(F.col("x").cast("double")), 9).alias("mean"))


def agg_having(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cube_of(spark, sf_dir, "w11").where("price > 250000")


QUERIES = {
    "agg_sort_based": agg_sort_based, "agg_object_hash": agg_object_hash, "agg_grouping_sets": agg_grouping_sets, "agg_rollup_calendar": agg_rollup_calendar,
    "agg_cube_small": agg_cube_small, "agg_grouping_id": lambda s, d: agg_cube_small(s, d, True), "agg_rollup_from_cube": agg_rollup_from_cube,
    "agg_distinct_orders": agg_distinct_orders, "agg_distinct_sketch": agg_distinct_sketch, "agg_approx_distinct": agg_approx_distinct, "agg_avg_parts": agg_avg_parts,
    "agg_minmax": agg_minmax, "agg_conditional": agg_conditional, "agg_pivot": agg_pivot, "agg_argmin": agg_argmin, "agg_quantile_sketch": agg_quantile_sketch,
    "agg_vector_mean": agg_vector_mean, "agg_having": agg_having,
}

_SETS = f"(select d_l_returnflag as l_returnflag, d_l_linestatus as l_linestatus, cast(d_ship_year as varchar) as ship_year from ({flat_sql(SETS)}))"
_CAL = f"(select cast(d_order_year as varchar) as order_year, cast(d_order_quarter as varchar) as order_quarter, cast(d_order_month as varchar) as order_month from ({flat_sql(('order_year', 'order_quarter', 'order_month'))}))"
SQL = {
    "agg_sort_based": "select l_suppkey, cast(min(l_shipdate) as date) as first_day, cast(max(l_shipdate) as date) as last_day from lineitem group by 1",
    "agg_object_hash": "select p_type, string_agg(distinct p_brand, ',' order by p_brand) as brands from part group by 1",
    "agg_grouping_sets": f"select l_returnflag, l_linestatus, ship_year, count(*) as n from {_SETS} group by grouping sets ((l_returnflag, l_linestatus), (l_linestatus, ship_year), (ship_year))",
    "agg_rollup_calendar": f"select order_year, order_quarter, order_month, count(*) as n from {_CAL} group by rollup (order_year, order_quarter, order_month)",
    "agg_cube_small": f"select l_returnflag, l_linestatus, ship_year, count(*) as n from {_SETS} group by cube (l_returnflag, l_linestatus, ship_year)",
    "agg_grouping_id": f"select l_returnflag, l_linestatus, ship_year, count(*) as n, cast(grouping_id(l_returnflag, l_linestatus, ship_year) as int) as g from {_SETS} group by cube (l_returnflag, l_linestatus, ship_year)",
    "agg_rollup_from_cube": "select l_returnflag, count(*) as n from lineitem group by 1",
    "agg_distinct_orders": "select l_returnflag, count(distinct l_orderkey) as n_orders from lineitem group by 1",
    "agg_avg_parts": "select l_returnflag, round(cast(sum(cast(l_quantity as decimal(18,2))) as double) / count(*), 8) as mean_qty from lineitem group by 1",
    "agg_minmax": "select p_type, min(l_extendedprice) as low, max(l_extendedprice) as high from lineitem join part on l_partkey = p_partkey group by 1",
    "agg_conditional": "select l_linestatus, count(*) filter (l_discount >= 0.05) as cut, count(*) filter (l_returnflag = 'R') as returned from lineitem group by 1",
    "agg_pivot": "select o_orderpriority, " + ", ".join(f"cast(sum(high + low) filter (ship_year = {y}) as bigint) as y{y}" for y in (1996, 1997, 1998)) + f" from ({cube_sql('w12')}) group by 1",
    "agg_argmin": "select p_type, arg_min(l_suppkey, struct_pack(p := l_extendedprice, s := l_suppkey)) as supplier from lineitem join part on l_partkey = p_partkey group by 1",
    "agg_vector_mean": "select label, cast(place - 1 as int) as place, round(avg(x), 9) as mean from (select label, unnest(range(1, len(embedding) + 1)) as place, unnest(cast(embedding as double[])) as x from embeddings) group by 1, 2",
    "agg_having": f"select * from ({cube_sql('w11')}) where price > 250000",
}
