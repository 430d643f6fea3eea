"""Projections, filters and joins that a user of cubes needs around them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.operators import cubes
from cubeforge.plans import search_df
from cubeforge.plans.workload import QUERIES as FREQUENT
from cubeforge.plans.workload import cube_sql, node
from cubeforge.sources.star import flatten, table

NET = "cast(l_extendedprice as decimal(18,2)) * (1 - cast(l_discount as decimal(4,2)))"
#: A side is broadcast only if the plan's statistics put it below this many bytes; beyond it the planner shuffles.
BROADCAST_BYTES = 256 << 20


def small(df: DataFrame, limit: int = BROADCAST_BYTES) -> DataFrame:
    """`df` with a broadcast hint if its estimated size is below the bound, unhinted else."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return F.broadcast(df) if size <= limit else df


def cube_of(spark: SparkSession, sf_dir: str, query: str) -> DataFrame:
    spec = cubes.spec_of([query])
    return cubes.answer(cubes.from_warehouse(spark, sf_dir, spec), spec, query)


def slice_range_dates(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").where(F.col("l_shipdate").between(F.lit("1995-01-01").cast("timestamp_ntz"), F.lit("1996-12-31").cast("timestamp_ntz")))
    return rows.groupBy("l_returnflag").agg(F.count("*").alias("n"))


def dice_in_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cube_of(spark, sf_dir, "w12").where(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("ship_year").isin(1996, 1998))


def filter_disjunction_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    one = (F.col("supp_nation") == "NATION_3") & (F.col("cust_nation") == "NATION_7")
    two = (F.col("supp_nation") == "NATION_7") & (F.col("cust_nation") == "NATION_3")
    return cube_of(spark, sf_dir, "w07").where(one | two)


def filter_like_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part").where(F.col("p_name").like("%ring%") | F.col("p_name").contains("red"))
    return p.groupBy("p_name").agg(F.count("*").alias("n"))


def derive_revenue(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.expr(f"cast({NET} as double)").alias("revenue"))


def case_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    urgent = F.when(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH"), 1).otherwise(0)
    return table(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.sum(urgent).alias("high"), F.sum(1 - urgent).alias("low"))


def late_flag(spark: SparkSession, sf_dir: str) -> DataFrame:
    flat = flatten(spark, sf_dir, ["late_flag", "order_year"])
    return flat.groupBy(F.col("d_order_year").alias("order_year"), F.col("d_late_flag").alias("late")).agg(F.count("*").alias("n"))


def null_safe_rollup_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Subtotal rows of two years meet on attributes that are null where rolled up."""
    flat = flatten(spark, sf_dir, ["ship_year", "l_returnflag", "l_linestatus"])
    rolled = lambda y: flat.where(F.col("d_ship_year") == y).rollup("d_l_returnflag", "d_l_linestatus").agg(F.count("*").alias(f"n{y}"))
    a, b = rolled(1996).alias("a"), rolled(1997).alias("b")
    same = F.col("a.d_l_returnflag").eqNullSafe(F.col("b.d_l_returnflag")) & F.col("a.d_l_linestatus").eqNullSafe(F.col("b.d_l_linestatus"))
    return a.join(b, same).select(F.col("a.d_l_returnflag").alias("flag"), F.col("a.d_l_linestatus").alias("status"), "n1996", "n1997")


def join_star_broadcast(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = table(spark, sf_dir, "nation")
    s = table(spark, sf_dir, "supplier").join(small(n), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name")
    facts = table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"))
    return facts.join(small(s), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("n_name").agg(F.sum("n").alias("n"))


def join_by_hint(hint: str, right: str, left_key: str, right_key: str, group: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        side = table(spark, sf_dir, right).hint(hint)
        return table(spark, sf_dir, "lineitem").join(side, F.col(left_key) == F.col(right_key)).groupBy(group).agg(F.count("*").alias("n"))

    return run


def join_role_playing(spark: SparkSession, sf_dir: str) -> DataFrame:
    flat = flatten(spark, sf_dir, ["supp_nation", "cust_nation"])
    return flat.where("d_supp_nation < d_cust_nation").groupBy(F.col("d_supp_nation").alias("seller"), F.col("d_cust_nation").alias("buyer")).agg(F.count("*").alias("n"))


def join_theta_derives(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = search_df.queries_df(spark)
    x, y = q.alias("x"), q.alias("y")
    return x.join(y, search_df.derives("x.mask", "y.mask")).groupBy(F.col("x.query_id").alias("query_id")).agg(F.count("*").alias("n_from"))


def join_theta_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = search_df.queries_df(spark)
    x, y = q.alias("x"), q.alias("y")
    free = F.expr("x.mask & ~y.mask <> 0 and y.mask & ~x.mask <> 0")
    return x.join(y, (F.col("x.query_id") < F.col("y.query_id")) & free).select(F.col("x.query_id").alias("first"), F.col("y.query_id").alias("second"))


STORED = ("w10", "w16")


def _answerable(spark: SparkSession, how: str) -> DataFrame:
    q = search_df.queries_df(spark).alias("q")
    c = spark.createDataFrame([(node(x),) for x in STORED], "mask long").alias("c")
    return q.join(c, search_df.derives("q.mask", "c.mask"), how).select("query_id")


def join_left_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return d.select("doc_id", "lang").join(labels, "doc_id", "left").groupBy("lang", F.col("quality").cast("string").alias("quality")).agg(F.count("*").alias("n"))


def join_full_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells of two halves of the fact side by side, then their sum."""
    spec = cubes.spec_of(["w14"])
    half = lambda k: cubes.from_warehouse(spark, sf_dir, spec, table(spark, sf_dir, "lineitem").where(f"l_orderkey % 2 = {k}"))
    m = spec.measures[0].name
    a, b = half(0).withColumnRenamed(m, "a"), half(1).withColumnRenamed(m, "b")
    both = a.join(b, ["d_p_type", "d_ship_month"], "full_outer")
    return both.select(F.col("d_p_type").alias("p_type"), F.col("d_ship_month").alias("ship_month"), (F.coalesce("a", F.lit(0)) + F.coalesce("b", F.lit(0))).cast("double").alias("revenue"))


def join_cross_skeleton(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dense grid of three small domains with zero where the cube has no cell; the product of domains is the result itself."""
    cells = cube_of(spark, sf_dir, "w12")
    dims = ("l_linestatus", "o_orderpriority", "ship_year")
    grid = cells.select(dims[0]).distinct().crossJoin(cells.select(dims[1]).distinct()).crossJoin(cells.select(dims[2]).distinct())
    return grid.join(cells, list(dims), "left").select(*dims, F.coalesce("high", F.lit(0)).alias("high"), F.coalesce("low", F.lit(0)).alias("low"))


BANDS = [(0, 1000.0, "low"), (1000.0, 1500.0, "middle"), (1500.0, 1e9, "high")]


def join_range_price_band(spark: SparkSession, sf_dir: str) -> DataFrame:
    bands = spark.createDataFrame([(float(a), b, n) for a, b, n in BANDS], "least double, below double, band string")
    inside = (F.col("p_retailprice") >= F.col("least")) & (F.col("p_retailprice") < F.col("below"))
    return table(spark, sf_dir, "part").join(F.broadcast(bands), inside).groupBy("band").agg(F.count("*").alias("n"))


def join_interval_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks within the hour before a purchase of the same user.

    Each side carries its hour; an event meets the same and the next hour's purchases only, so a busy user's events are
    not compared with each other.
    """
    e = table(spark, sf_dir, "events").withColumn("hour", F.date_trunc("hour", "ts"))
    c = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("at"), F.explode(F.array("hour", F.expr("hour + interval 1 hour"))).alias("hour"))
    p = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts", "hour")
    near = p.join(c, ["user_id", "hour"]).where("at <= ts and at >= ts - interval 1 hour")
    return near.groupBy("event_id").agg(F.count("*").alias("n_clicks"))


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """`left` with the `value` of the last earlier `right` row of the same key: one shuffle and one ordered pass, no join."""
    rows = left.select(key, at, F.lit(1).alias("side"), *[c for c in left.columns if c not in (key, at)])
    known = right.select(key, at, F.lit(0).alias("side"), F.col(value).alias("found"))
    both = rows.unionByName(known, allowMissingColumns=True)
    before = Window.partitionBy(key).orderBy(at, F.desc("side")).rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn("found", F.last("found", ignorenulls=True).over(before)).where("side = 1").drop("side")


def join_asof_last_purchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    left = e.where("event_type = 'error'").select("user_id", "ts", "event_id")
    right = e.where("event_type = 'purchase'").select("user_id", "ts", "value")
    return asof(left, right, "user_id", "ts", "value").select("event_id", F.col("found").alias("last_value"))


QUERIES = {
    "slice_range_dates": slice_range_dates, "dice_in_list": dice_in_list, "filter_disjunction_pairs": filter_disjunction_pairs, "filter_like_name": filter_like_name,
    "derive_revenue": derive_revenue, "case_flags": case_flags, "late_flag": late_flag, "null_safe_rollup_match": null_safe_rollup_match,
    "join_star_broadcast": join_star_broadcast, "join_star_sort_merge": join_by_hint("merge", "orders", "l_orderkey", "o_orderkey", "o_orderstatus"),
    "join_shuffle_hash": join_by_hint("shuffle_hash", "part", "l_partkey", "p_partkey", "p_brand"), "join_role_playing": join_role_playing,
    "join_theta_derives": join_theta_derives, "join_theta_pairs": join_theta_pairs,
    "join_semi_answered": lambda s, d: _answerable(s, "left_semi"), "join_anti_unanswered": lambda s, d: _answerable(s, "left_anti"),
    "join_left_labels": join_left_labels, "join_full_delta": join_full_delta, "join_cross_skeleton": join_cross_skeleton,
    "join_range_price_band": join_range_price_band, "join_interval_events": join_interval_events, "join_asof_last_purchase": join_asof_last_purchase,
}

_MASKS = "(values " + ", ".join(f"('{q}', {node(q)}::bigint)" for q in FREQUENT) + ") v(query_id, mask)"
_DONE = " or ".join(f"mask & ~{node(q)}::bigint = 0" for q in STORED)
_NAMES = "join (select n_nationkey as sk, n_name as sn from nation) on s_nationkey = sk join (select n_nationkey as ck, n_name as cn from nation) on c_nationkey = ck"
SQL = {
    "slice_range_dates": "select l_returnflag, count(*) as n from lineitem where l_shipdate between timestamp '1995-01-01' and timestamp '1996-12-31' group by 1",
    "dice_in_list": f"select * from ({cube_sql('w12')}) where o_orderpriority in ('1-URGENT', '2-HIGH') and ship_year in (1996, 1998)",
    "filter_disjunction_pairs": f"select * from ({cube_sql('w07')}) where (supp_nation = 'NATION_3' and cust_nation = 'NATION_7') or (supp_nation = 'NATION_7' and cust_nation = 'NATION_3')",
    "filter_like_name": "select p_name, count(*) as n from part where p_name like '%ring%' or contains(p_name, 'red') group by 1",
    "derive_revenue": f"select l_orderkey, l_linenumber, l_partkey, cast({NET} as double) as revenue from lineitem",
    "case_flags": "select o_orderstatus, cast(sum(case when o_orderpriority in ('1-URGENT', '2-HIGH') then 1 else 0 end) as bigint) as high, cast(sum(case when o_orderpriority in ('1-URGENT', '2-HIGH') then 0 else 1 end) as bigint) as low from orders group by 1",
    "late_flag": "select cast(year(o_orderdate) as int) as order_year, l_shipdate > o_orderdate + interval 60 day as late, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by 1, 2",
    "null_safe_rollup_match": "with r as (select year(l_shipdate) as y, l_returnflag as f, l_linestatus as s, count(*) as n from lineitem group by y, rollup (f, s)) select a.f as flag, a.s as status, a.n as n1996, b.n as n1997 from r a join r b on a.f is not distinct from b.f and a.s is not distinct from b.s where a.y = 1996 and b.y = 1997",
    "join_star_broadcast": "select n_name, count(*) as n from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey group by 1",
    "join_star_sort_merge": "select o_orderstatus, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by 1",
    "join_shuffle_hash": "select p_brand, count(*) as n from lineitem join part on l_partkey = p_partkey group by 1",
    "join_role_playing": f"select sn as seller, cn as buyer, count(*) as n from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey {_NAMES} where sn < cn group by 1, 2",
    "join_theta_derives": f"select x.query_id, count(*) as n_from from {_MASKS.replace('v(', 'x(')} join {_MASKS.replace('v(', 'y(')} on x.mask & ~y.mask = 0 group by 1",
    "join_theta_pairs": f"select x.query_id as first, y.query_id as second from {_MASKS.replace('v(', 'x(')} join {_MASKS.replace('v(', 'y(')} on x.query_id < y.query_id and x.mask & ~y.mask <> 0 and y.mask & ~x.mask <> 0",
    "join_semi_answered": f"select query_id from {_MASKS} where {_DONE}", "join_anti_unanswered": f"select query_id from {_MASKS} where not ({_DONE})",
    "join_left_labels": "select lang, cast(quality as varchar) as quality, count(*) as n from documents left join labels using (doc_id) group by 1, 2",
    "join_full_delta": cube_sql("w14"),
    "join_cross_skeleton": f"with c as ({cube_sql('w12')}), g as (select * from (select distinct l_linestatus from c), (select distinct o_orderpriority from c), (select distinct ship_year from c)) select l_linestatus, o_orderpriority, ship_year, coalesce(high, 0) as high, coalesce(low, 0) as low from g left join c using (l_linestatus, o_orderpriority, ship_year)",
    "join_range_price_band": "select case when p_retailprice < 1000 then 'low' when p_retailprice < 1500 then 'middle' else 'high' end as band, count(*) as n from part group by 1",
    "join_interval_events": "select p.event_id, count(*) as n_clicks from events p join events c on p.user_id = c.user_id and c.ts <= p.ts and c.ts >= p.ts - interval 1 hour where p.event_type = 'purchase' and c.event_type = 'click' group by 1",
    "join_asof_last_purchase": "select l.event_id, r.value as last_value from (select * from events where event_type = 'error') l asof left join (select * from events where event_type = 'purchase') r on l.user_id = r.user_id and l.ts > r.ts",
}
