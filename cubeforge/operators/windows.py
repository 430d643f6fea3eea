"""Window functions, top-k and set operations over cubes and schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.operators.rows import cube_of
from cubeforge.plans import search_df
from cubeforge.plans.sizing import domains
from cubeforge.plans.trace_sql import first_step
from cubeforge.plans.workload import LATTICE, cube_sql, node
from cubeforge.plans.workload import QUERIES as FREQUENT
from cubeforge.sources.star import table
from cubeforge.sources.storage import place_for


def _ranked(function):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        w = Window.partitionBy("c_mktsegment").orderBy(F.desc(F.floor(F.col("c_acctbal") / 1000)), F.lit(0))
        return table(spark, sf_dir, "customer").select("c_custkey", function().over(w).alias("place"))

    return run


def win_ntile(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")
    return table(spark, sf_dir, "customer").select("c_custkey", F.ntile(4).over(w).alias("quarter"))


def win_running(spark: SparkSession, sf_dir: str) -> DataFrame:
    values, rows = domains(spark, sf_dir)
    c = search_df.cubes_df(search_df.queries_df(spark), search_df.size_by_domains(spark, sf_dir))
    w = Window.orderBy("size", "key").rowsBetween(Window.unboundedPreceding, 0)
    return c.select("key", "size", F.sum("size").over(w).alias("running"))


def _monthly(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Revenue by month in cents, so that frames add integers."""
    m = cube_of(spark, sf_dir, "w14").groupBy("ship_month").agg(F.sum(F.round(F.col("revenue") * 100).cast("long")).alias("cents"))
    return m.withColumn("n", F.year("ship_month") * 12 + F.month("ship_month"))


def win_moving3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _monthly(spark, sf_dir).select("ship_month", F.avg("cents").over(Window.orderBy("ship_month").rowsBetween(-2, 0)).alias("mean"))


def win_range_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _monthly(spark, sf_dir).select("ship_month", F.sum("cents").over(Window.orderBy("n").rangeBetween(-5, 0)).alias("half_year"))


def win_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = cube_of(spark, sf_dir, "w12").withColumn("n", F.col("high") + F.col("low"))
    share = F.col("n") / F.sum("n").over(Window.partitionBy("ship_year"))
    return c.select("ship_year", "l_linestatus", "o_orderpriority", share.alias("share"))


def win_first_last(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    ends = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf_dir, "orders").select("o_orderkey", F.first_value("o_orderkey").over(ends).alias("first_order"), F.last_value("o_orderkey").over(ends).alias("last_order"))


def topk_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = cube_of(spark, sf_dir, "w15").groupBy("l_suppkey").agg(F.sum(F.round(F.col("revenue") * 100).cast("long")).alias("cents"))
    return c.orderBy(F.desc("cents"), "l_suppkey").limit(10)


def topk_per_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("supp_nation").orderBy(F.desc("price"), "l_partkey")
    return cube_of(spark, sf_dir, "w11").select("supp_nation", "l_partkey", "price", F.row_number().over(w).alias("place")).where("place <= 3")


def topk_candidate(spark: SparkSession, sf_dir: str) -> DataFrame:
    size, q = search_df.size_by_domains(spark, sf_dir), search_df.queries_df(spark)
    top = search_df.best(search_df.served(q, search_df.cubes_df(q, size)), size, "points")
    return top.select(F.array_join("members", ";").alias("removed"), "saving", "increase")


def sort_within_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A cube written clustered by its leading dimension; adjacent rows out of order after reading each file: none."""
    place = place_for(spark, "clustered")
    cube_of(spark, sf_dir, "w10").repartition("l_returnflag").sortWithinPartitions("l_returnflag", "o_custkey").write.parquet(place)
    back = spark.read.parquet(place).withColumn("file", F.input_file_name()).withColumn("at", F.monotonically_increasing_id())
    w = Window.partitionBy("file").orderBy("at")
    before = F.lag(F.struct("l_returnflag", "o_custkey")).over(w)
    return back.select((before > F.struct("l_returnflag", "o_custkey")).alias("wrong")).agg(F.count_if("wrong").alias("out_of_order"), F.count("*").alias("n"))


def _schema(spark: SparkSession, names: list[str]) -> DataFrame:
    return spark.createDataFrame([(LATTICE.key(node(q)), node(q)) for q in names], "key string, mask long")


NAMES = list(FREQUENT)


def set_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _schema(spark, NAMES[:5]).union(_schema(spark, NAMES[3:8])).distinct()


def set_union_by_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _schema(spark, NAMES[:5]).unionByName(_schema(spark, NAMES[3:8]).select("mask", "key"))


def set_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _schema(spark, NAMES[:8]).exceptAll(_schema(spark, NAMES[2:5])).subtract(_schema(spark, NAMES[:1]))


def set_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    attrs = lambda q: spark.createDataFrame([(a,) for a in LATTICE.names if LATTICE.bit[a] & node(q)], "attr string")
    return attrs("w05").intersect(attrs("w08"))


QUERIES = {
    "win_rank": _ranked(F.rank), "win_dense_rank": _ranked(F.dense_rank), "win_percent_rank": _ranked(F.percent_rank), "win_ntile": win_ntile,
    "win_running": win_running, "win_moving3": win_moving3, "win_range_months": win_range_months, "win_share": win_share, "win_first_last": win_first_last,
    "topk_suppliers": topk_suppliers, "topk_per_group": topk_per_group, "topk_candidate": topk_candidate, "sort_within_files": sort_within_files,
    "set_union": set_union, "set_union_by_name": set_union_by_name, "set_except": set_except, "set_intersect": set_intersect,
}

_SEG = "over (partition by c_mktsegment order by floor(c_acctbal / 1000) desc)"
_MONTHLY = f"select ship_month, cast(sum(cast(round(revenue * 100) as bigint)) as bigint) as cents, year(ship_month) * 12 + month(ship_month) as n from ({cube_sql('w14')}) group by 1"


def _rows(names: list[str], columns: str = "key, mask") -> str:
    return f"select {columns} from (values " + ", ".join(f"('{LATTICE.key(node(q))}', {node(q)}::bigint)" for q in names) + ") v(key, mask)"


SQL = {
    "win_rank": f"select c_custkey, cast(rank() {_SEG} as int) as place from customer",
    "win_dense_rank": f"select c_custkey, cast(dense_rank() {_SEG} as int) as place from customer",
    "win_percent_rank": f"select c_custkey, percent_rank() {_SEG} as place from customer",
    "win_ntile": "select c_custkey, cast(ntile(4) over (partition by c_mktsegment order by c_acctbal, c_custkey) as int) as quarter from customer",
    "win_running": f"{first_step()} select key, size, cast(sum(size) over (order by size, key rows unbounded preceding) as bigint) as running from s0",
    "win_moving3": f"select ship_month, avg(cents) over (order by ship_month rows 2 preceding) as mean from ({_MONTHLY})",
    "win_range_months": f"select ship_month, cast(sum(cents) over (order by n range 5 preceding) as bigint) as half_year from ({_MONTHLY})",
    "win_share": f"select ship_year, l_linestatus, o_orderpriority, (high + low) / sum(high + low) over (partition by ship_year)::double as share from ({cube_sql('w12')})",
    "win_first_last": "select o_orderkey, first_value(o_orderkey) over w as first_order, last_value(o_orderkey) over w as last_order from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following)",
    "topk_suppliers": f"select l_suppkey, cast(sum(cast(round(revenue * 100) as bigint)) as bigint) as cents from ({cube_sql('w15')}) group by 1 order by cents desc, l_suppkey limit 10",
    "topk_per_group": f"select supp_nation, l_partkey, price, cast(place as int) as place from (select *, row_number() over (partition by supp_nation order by price desc, l_partkey) as place from ({cube_sql('w11')})) where place <= 3",
    "topk_candidate": f"{first_step('points')} select k1 || coalesce(';' || k2, '') as removed, cast(saving as bigint) as saving, cast(increase as bigint) as increase from b0",
    "set_union": f"{_rows(NAMES[:5])} union {_rows(NAMES[3:8])}",
    "set_union_by_name": f"{_rows(NAMES[:5])} union all by name {_rows(NAMES[3:8], 'mask, key')}",
    "set_except": f"({_rows(NAMES[:8])} except all {_rows(NAMES[2:5])}) except {_rows(NAMES[:1])}",
    "set_intersect": "select * from (select unnest(" + str([a for a in LATTICE.names if LATTICE.bit[a] & node("w05")]) + ") as attr) intersect select * from (select unnest(" + str([a for a in LATTICE.names if LATTICE.bit[a] & node("w08")]) + ") as attr)",
}
