"""Sources and sinks: pruned and typed scans, interchange formats, partitioned and bucketed cube tables, views for SQL clients."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.operators.rows import cube_of
from cubeforge.plans.workload import cube_sql
from cubeforge.sources.star import table
from cubeforge.sources.storage import place_for, written

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def scan_parquet_pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").where("l_quantity >= 45 and l_discount < 0.02").select("l_orderkey", "l_quantity")


def scan_explicit_schema(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id", "event_type", "value")


def sink_cube_parquet(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A cube stored by ship year; the filter on it prunes directories."""
    return written(cube_of(spark, sf_dir, "w07"), "by-year", "ship_year").where("ship_year in (1996, 1997)")


def sink_cube_bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two cubes bucketed by supplier, joined without a shuffle."""
    names = []
    for q in ("w15", "w16"):
        names.append(f"cubeforge_bucketed_{q}")
        spark.sql(f"drop table if exists {names[-1]}")
        cube_of(spark, sf_dir, q).write.bucketBy(8, "l_suppkey").sortBy("l_suppkey").option("path", place_for(spark, q)).saveAsTable(names[-1])
    a = spark.table(names[0]).groupBy("l_suppkey").agg(F.count("*").alias("months"))
    b = spark.table(names[1]).groupBy("l_suppkey").agg(F.sum("n_rows").alias("n_rows"))
    return a.join(b, "l_suppkey")


def roundtrip(spark: SparkSession, sf_dir: str, form: str, name: str) -> DataFrame:
    rows = table(spark, sf_dir, name)
    place = place_for(spark, form)
    rows.write.format(form).options(header=True).save(place)
    return spark.read.format(form).schema(rows.schema).options(header=True).load(place)


def sql_views(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a SQL client sees: cubes as views."""
    cube_of(spark, sf_dir, "w12").createOrReplaceTempView("cube_w12")
    table(spark, sf_dir, "nation").createOrReplaceTempView("nation")
    return spark.sql("select o_orderpriority, sum(high + low) as n, (select count(*) from nation) as nations from cube_w12 where ship_year between 1996 and 1998 group by o_orderpriority")


QUERIES = {
    "scan_parquet_pruned": scan_parquet_pruned, "scan_explicit_schema": scan_explicit_schema, "sink_cube_parquet": sink_cube_parquet, "sink_cube_bucketed": sink_cube_bucketed,
    "roundtrip_csv": partial(roundtrip, form="csv", name="nation"), "roundtrip_json": partial(roundtrip, form="json", name="part"), "roundtrip_orc": partial(roundtrip, form="orc", name="part"),
    "sql_views": sql_views,
}
SQL = {
    "scan_parquet_pruned": "select l_orderkey, l_quantity from lineitem where l_quantity >= 45 and l_discount < 0.02",
    "scan_explicit_schema": "select event_id, user_id, event_type, value from events",
    "sink_cube_parquet": f"select * from ({cube_sql('w07')}) where ship_year in (1996, 1997)",
    "sink_cube_bucketed": f"select l_suppkey, a.months, b.n_rows from (select l_suppkey, count(*) as months from ({cube_sql('w15')}) group by 1) a join (select l_suppkey, cast(sum(n_rows) as bigint) as n_rows from ({cube_sql('w16')}) group by 1) b using (l_suppkey)",
    "roundtrip_csv": "select * from nation", "roundtrip_json": "select * from part", "roundtrip_orc": "select * from part",
    "sql_views": f"select o_orderpriority, cast(sum(high + low) as bigint) as n, (select count(*) from nation) as nations from ({cube_sql('w12')}) where ship_year between 1996 and 1998 group by 1",
}
