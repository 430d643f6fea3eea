"""Structured Streaming over `events`: windows, late rows, repeats, joins, cube refresh, online counts, output modes.

Every query copies the table into a few files in time order, reads them as a stream with an explicit schema and runs to
the end of what is there. State is bounded by watermarks; sinks are Parquet folders or, for complete results, foreachBatch.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.plans.workload import QUERIES as FREQUENT
from cubeforge.sources.star import table
from cubeforge.sources.storage import place_for

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_files(spark: SparkSession, sf_dir: str, files: int = 3, late: bool = False, twice: bool = False) -> str:
    """The table as files in time order; with `late` a last file of rows from the first day, with `twice` each row two times."""
    place = place_for(spark, "stream")
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    cut = e.select(F.min("ts").alias("lo"), F.max("ts").alias("hi")).first()
    step = (cut["hi"] - cut["lo"]) / files
    for i in range(files):
        part = e.where((F.col("ts") >= F.lit(cut["lo"] + i * step)) & ((F.col("ts") < F.lit(cut["lo"] + (i + 1) * step)) if i < files - 1 else F.lit(True)))
        part = part.unionByName(part) if twice else part
        part.coalesce(1).write.mode("append").parquet(place)
    if late:
        old = e.where(F.col("ts") < F.lit(cut["lo"] + step / 10)).withColumn("event_id", -F.col("event_id") - 1)
        old.coalesce(1).write.mode("append").parquet(place)
    return place


def stream(spark: SparkSession, place: str) -> DataFrame:
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(place)


def ended(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run to the end into a Parquet folder and read it."""
    spark = df.sparkSession
    out = place_for(spark, "sink")
    q = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", out + "-state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def each_batch(df: DataFrame, mode: str, sink: Callable[[DataFrame, int], None]) -> None:
    q = df.writeStream.outputMode(mode).foreachBatch(sink).option("checkpointLocation", place_for(df.sparkSession, "state")).trigger(availableNow=True).start()
    q.awaitTermination()


def windowed(spark: SparkSession, sf_dir: str, window, late: bool = False) -> DataFrame:
    s = stream(spark, event_files(spark, sf_dir, late=late)).withWatermark("ts", "1 hour")
    counts = s.groupBy(window, "event_type").agg(F.count("*").alias("n"))
    return ended(counts.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n"))


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return windowed(spark, sf_dir, F.window("ts", "1 day").alias("w"))


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return windowed(spark, sf_dir, F.window("ts", "1 day", "12 hours").alias("w"))


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    return windowed(spark, sf_dir, F.session_window("ts", "30 minutes").alias("w"))


def stream_watermark_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows from the first day that come last are dropped: their windows are closed."""
    return windowed(spark, sf_dir, F.window("ts", "1 day").alias("w"), late=True)


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = stream(spark, event_files(spark, sf_dir, twice=True)).withWatermark("ts", "1 hour")
    return ended(s.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"))


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    s = stream(spark, event_files(spark, sf_dir))
    return ended(s.join(n, (F.col("user_id") % 25) == F.col("n_nationkey")).select("event_id", "n_name"))


def stream_stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views followed by a purchase of the same user within two hours."""
    place = event_files(spark, sf_dir)
    v = stream(spark, place).where("event_type = 'view'").withWatermark("ts", "1 hour").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("viewer"), F.col("ts").alias("seen"))
    p = stream(spark, place).where("event_type = 'purchase'").withWatermark("ts", "1 hour").select("event_id", "user_id", "ts")
    return ended(v.join(p, F.expr("viewer = user_id and ts > seen and ts <= seen + interval 2 hours")).select("view_id", F.col("event_id").alias("purchase_id")))


def stream_cube_refresh(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A cube kept current: each batch's cells are merged with the last version into a new one.

    Versions are named by batch, so a batch that runs again writes the same version from the same predecessor.
    """
    base = place_for(spark, "cube")
    schema = "event_type string, day date, n long, total decimal(28,2)"
    cells = lambda d: d.groupBy("event_type", F.col("ts").cast("date").alias("day")).agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).alias("total"))

    def refresh(batch: DataFrame, number: int) -> None:
        delta = cells(batch)
        if number:
            old = batch.sparkSession.read.schema(schema).parquet(f"{base}/v{number - 1}")
            delta = old.unionByName(delta).groupBy("event_type", "day").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))
        delta.select("event_type", "day", "n", F.col("total").cast("decimal(28,2)").alias("total")).write.mode("overwrite").parquet(f"{base}/v{number}")
        last.append(number)

    last: list[int] = []
    each_batch(stream(spark, event_files(spark, sf_dir)), "append", refresh)
    return spark.read.schema(schema).parquet(f"{base}/v{max(last)}").select("event_type", "day", "n", F.col("total").cast("double").alias("total"))


def count_types(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    n = (state.get[0] if state.exists else 0) + sum(map(len, parts))
    state.update((n,))
    yield pd.DataFrame({"query_id": [key[0]], "n": [n]})


def stream_query_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Online counts of query types out of the log; the last count of each type is its frequency."""
    names = F.array(*[F.lit(q) for q in FREQUENT])
    k = F.get_json_object("props", "$.k").cast("int")
    s = stream(spark, event_files(spark, sf_dir)).select(F.element_at(names, k % len(FREQUENT) + 1).alias("query_id"))
    counted = s.groupBy("query_id").applyInPandasWithState(count_types, "query_id string, n long", "n long", "update", "NoTimeout")
    out = place_for(spark, "counts")
    each_batch(counted, "update", lambda b, i: b.write.mode("overwrite").parquet(f"{out}/batch={i}"))
    return spark.read.parquet(out).groupBy("query_id").agg(F.max("n").alias("n"))


def stream_output_modes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same counts by append, update and complete output; all end alike."""
    out = None
    place = event_files(spark, sf_dir)
    for mode in ("append", "update", "complete"):
        s = stream(spark, place).withWatermark("ts", "1 hour")
        keys = [F.window("ts", "30 days").alias("w"), "event_type"] if mode == "append" else ["event_type"]
        counts = s.groupBy(*keys).agg(F.count("*").alias("n")).select("event_type", "n")
        sink = place_for(spark, f"modes-{uuid.uuid4().hex[:6]}")
        each_batch(counts, mode, lambda b, i, sink=sink: b.write.mode("overwrite").parquet(f"{sink}/batch={i}"))
        found = spark.read.schema("event_type string, n long, batch int").parquet(sink).groupBy("event_type").agg(F.sum("n").alias("n") if mode == "append" else F.max("n").alias("n"))
        found = found.withColumn("mode", F.lit(mode))
        out = found if out is None else out.unionByName(found)
    return out.where("mode <> 'append'")


QUERIES = {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_session, stream_watermark_late, stream_dedup, stream_static_join, stream_stream_join, stream_cube_refresh, stream_query_counts, stream_output_modes)}
SQL = {
    "stream_dedup": "select event_id, event_type from events",
    "stream_static_join": "select event_id, n_name from events join nation on user_id % 25 = n_nationkey",
    "stream_stream_join": "select v.event_id as view_id, p.event_id as purchase_id from events v join events p on v.user_id = p.user_id and p.ts > v.ts and p.ts <= v.ts + interval 2 hour where v.event_type = 'view' and p.event_type = 'purchase'",
    "stream_cube_refresh": "select event_type, cast(ts as date) as day, count(*) as n, cast(sum(cast(value as decimal(18,2))) as double) as total from events group by 1, 2",
    "stream_query_counts": f"with n as (select {[*FREQUENT]} as l) select l[cast(json_extract_string(props, '$.k') as int) % {len(FREQUENT)} + 1] as query_id, count(*) as n from events, n group by 1",
    "stream_output_modes": "select event_type, n, mode from (select event_type, count(*) as n from events group by 1), (values ('update'), ('complete')) v(mode)",
}
