"""One query for each family of scalar functions, on the table where the family is needed."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.plans.experiments import LOGGED_SQL, logged_types
from cubeforge.plans.workload import LATTICE, node
from cubeforge.plans.workload import QUERIES as FREQUENT
from cubeforge.sources.star import table


def masks(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(q, node(q)) for q in FREQUENT], "query_id string, mask long")


def attributes(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(q, list(a)) for q, (a, _) in FREQUENT.items()], "query_id string, attrs array<string>")


def fn_date(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    d = F.col("o_orderdate").cast("date")
    return o.select("o_orderkey", F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.date_trunc("month", "o_orderdate").cast("date").alias("month"), F.date_format("o_orderdate", "yyyy-MM").alias("text"),
        F.datediff(d, F.lit("1995-01-01").cast("date")).alias("days"), F.add_months(F.date_trunc("month", "o_orderdate").cast("date"), 3).alias("later"), (d + F.expr("interval 60 days")).cast("date").alias("due"))


def fn_string(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "pages")
    host = F.regexp_extract("url", "//([^/]+)", 1)
    return p.select("page_id", host.alias("host"), F.split(host, r"\.")[0].alias("label"), F.length("url").alias("n"), F.lower(F.substring("url", 1, 5)).alias("start"), F.trim(F.concat(F.lit("  "), host)).alias("trimmed"), F.concat_ws("|", host, F.lit("x")).alias("joined"))


def fn_math(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part")
    x = F.col("p_retailprice")
    return p.select("p_partkey", F.round(x / 7, 2).alias("rounded"), F.floor(x / 100).cast("long").alias("floored"), F.pow(F.col("p_size"), 2).alias("square"), F.round(F.exp(-x / 1000), 8).alias("decay"), F.round(F.log1p(x), 8).alias("logged"), F.least("p_size", F.lit(10)).alias("low"), F.greatest("p_size", F.lit(40)).alias("high"))


def fn_bit(spark: SparkSession, sf_dir: str) -> DataFrame:
    m, w = logged_types(spark, sf_dir), node("w05")
    all_ = m.agg(F.bit_or("mask").alias("every"))
    return m.crossJoin(F.broadcast(all_)).select("query_id", F.col("mask").bitwiseAND(F.lit(w)).alias("common"), F.col("mask").bitwiseOR(F.lit(w)).alias("joined"), F.expr("every & ~mask").alias("missing"), F.bit_count("mask").alias("bits"), F.expr("shiftleft(1L, cast(bit_count(mask) as int))").alias("shifted"))


def fn_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = attributes(spark).join(logged_types(spark, sf_dir).select("query_id"), "query_id")
    w = F.array(*[F.lit(x) for x in FREQUENT["w05"][0]])
    join = lambda c: F.array_join(F.array_sort(c), ",")
    return a.select("query_id", join(F.array_union("attrs", w)).alias("joined"), join(F.array_except("attrs", w)).alias("own"), join(F.array_intersect("attrs", w)).alias("common"), join(F.array_distinct(F.concat("attrs", "attrs"))).alias("same"),
        F.array_join(F.transform("attrs", lambda x: F.substring(x, 1, 1)), "").alias("heads"), F.size(F.filter("attrs", lambda x: x.contains("_"))).alias("n_low"), F.aggregate("attrs", F.lit(0), lambda s, x: s + F.length(x)).alias("chars"),
        F.exists("attrs", lambda x: x == "ship_year").alias("by_year"), F.forall("attrs", lambda x: F.length(x) > 5).alias("long_names"))


def fn_explode(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = attributes(spark).select("query_id", F.posexplode("attrs").alias("place", "attr"))
    return e.groupBy("attr").agg(F.count("*").alias("n"), F.min("place").alias("first_place"), F.max(F.size(F.sequence(F.lit(0), F.col("place")))).alias("longest"))


def fn_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").withColumn("m", F.map_from_arrays(F.array(F.lit("type"), F.lit("k")), F.array("event_type", F.get_json_object("props", "$.k"))))
    return e.groupBy(F.element_at("m", "type").alias("type"), F.array_join(F.map_keys("m"), ",").alias("keys")).agg(F.count_distinct(F.element_at("m", "k")).alias("n_k"))


def fn_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    parsed = F.from_json("props", "k int")
    return e.groupBy(F.get_json_object("props", "$.k").cast("int").alias("k"), F.to_json(parsed).alias("again")).agg(F.sum(parsed["k"]).alias("total"))


def fn_struct(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = table(spark, sf_dir, "nation").withColumn("key", F.struct("n_regionkey", F.named_struct(F.lit("name"), F.col("n_name")).alias("inner")))
    return n.groupBy(F.col("key.n_regionkey").alias("region")).agg(F.min("key.inner.name").alias("first_name"), F.count("*").alias("n"))


def fn_cast(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select("event_id", F.col("value").cast("decimal(18,2)").cast("string").alias("money"), F.col("ts").cast("date").alias("day"), F.col("ts").cast("timestamp").cast("date").alias("same_day"), F.col("user_id").cast("string").alias("name"))


QUERIES = {f.__name__: f for f in (fn_date, fn_string, fn_math, fn_bit, fn_array, fn_explode, fn_map, fn_json, fn_struct, fn_cast)}

_MASKS = "(values " + ", ".join(f"('{q}', {node(q)}::bigint)" for q in FREQUENT) + ") v(query_id, mask)"
_LOGGED_MASKS = f"(select * from {_MASKS} where query_id {LOGGED_SQL})"
_ATTRS = "(values " + ", ".join(f"('{q}', {list(a)!r})" for q, (a, _) in FREQUENT.items()) + ") v(query_id, attrs)"
_W = f"{list(FREQUENT['w05'][0])!r}"
_J = "array_to_string(list_sort({}), ',')".format
SQL = {
    "fn_date": "select o_orderkey, cast(year(o_orderdate) as int) as y, cast(quarter(o_orderdate) as int) as q, cast(date_trunc('month', o_orderdate) as date) as month, strftime(o_orderdate, '%Y-%m') as text, cast(date_diff('day', date '1995-01-01', cast(o_orderdate as date)) as int) as days, cast(date_trunc('month', o_orderdate) + interval 3 month as date) as later, cast(cast(o_orderdate as date) + interval 60 day as date) as due from orders",
    "fn_string": "select page_id, host, split_part(host, '.', 1) as label, cast(length(url) as int) as n, lower(substr(url, 1, 5)) as start, trim('  ' || host) as trimmed, concat_ws('|', host, 'x') as joined from (select *, regexp_extract(url, '//([^/]+)', 1) as host from pages)",
    "fn_math": "select p_partkey, round(p_retailprice / 7, 2) as rounded, cast(floor(p_retailprice / 100) as bigint) as floored, pow(p_size::double, 2) as square, round(exp(-p_retailprice / 1000), 8) as decay, round(ln(1 + p_retailprice), 8) as logged, least(p_size, 10) as low, greatest(p_size, 40) as high from part",
    "fn_bit": f"select query_id, mask & {node('w05')}::bigint as common, mask | {node('w05')}::bigint as joined, (select bit_or(mask) from {_LOGGED_MASKS}) & ~mask as missing, cast(bit_count(mask) as int) as bits, 1::bigint << cast(bit_count(mask) as bigint) as shifted from {_LOGGED_MASKS}",
    "fn_array": f"select query_id, {_J(f'list_distinct(list_concat(attrs, {_W}))')} as joined, {_J(f'list_filter(attrs, lambda x: not list_contains({_W}, x))')} as own, {_J(f'list_intersect(attrs, {_W})')} as common, {_J('list_distinct(attrs)')} as same, array_to_string(list_transform(attrs, lambda x: x[1]), '') as heads, cast(len(list_filter(attrs, lambda x: contains(x, '_'))) as int) as n_low, cast(list_sum(list_transform(attrs, lambda x: length(x))) as int) as chars, list_contains(attrs, 'ship_year') as by_year, len(list_filter(attrs, lambda x: length(x) <= 5)) = 0 as long_names from {_ATTRS} where query_id {LOGGED_SQL}",
    "fn_explode": f"select attr, count(*) as n, cast(min(place) as int) as first_place, cast(max(place) + 1 as int) as longest from (select unnest(attrs) as attr, unnest(range(0, len(attrs))) as place from {_ATTRS}) group by 1",
    "fn_map": "select event_type as type, 'type,k' as keys, count(distinct json_extract_string(props, '$.k')) as n_k from events group by 1",
    "fn_json": "select k, '{\"k\":' || k || '}' as again, cast(sum(k) as bigint) as total from (select cast(json_extract_string(props, '$.k') as int) as k from events) group by 1",
    "fn_struct": "select n_regionkey as region, min(n_name) as first_name, count(*) as n from nation group by 1",
    "fn_cast": "select event_id, cast(cast(value as decimal(18,2)) as varchar) as money, cast(ts as date) as day, cast(ts as date) as same_day, cast(user_id as varchar) as name from events",
}
