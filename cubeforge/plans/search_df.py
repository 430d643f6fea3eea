"""The merge step as DataFrames: cubes and queries are rows (key, mask, size), derivation is a predicate on masks.

A schema has few cubes, so the theta joins are nested loops over a small side; with a query log of millions of types the
same plans spread over the cluster. Sizes are a column expression of the mask.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.plans.sizing import dense_column, domains, key_column
from cubeforge.plans.workload import QUERIES, node

SizeColumn = Callable[[str], Column]


def score() -> Column:
    """Saving for each unit of increase; a free saving is infinitely good."""
    gain = F.col("saving") > 0
    return F.when(F.col("increase") > 0, F.col("saving") / F.col("increase")).when(gain, F.lit(float("inf"))).otherwise(F.lit(0.0))


def derives(low: str, high: str) -> Column:
    return F.expr(f"{low} & ~{high} = 0")


def queries_df(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(q, node(q), 1) for q in QUERIES], "query_id string, mask long, weight long")


def size_by_domains(spark: SparkSession, sf_dir: str) -> SizeColumn:
    values, rows = domains(spark, sf_dir)
    return lambda mask: dense_column(mask, values, rows)


def cubes_df(masks: DataFrame, size: SizeColumn) -> DataFrame:
    """(key, mask, size) of each distinct mask."""
    return masks.select("mask").distinct().select(key_column("mask").alias("key"), "mask", size("mask").alias("size"))


def smallest(joined: DataFrame, by: list[str]) -> DataFrame:
    """For each group the joined cube c with the least (size, key)."""
    return joined.groupBy(*by).agg(F.min(F.struct("c.size", "c.key", "c.mask")).alias("m")).select(*[F.col(b).alias(b.split(".")[-1]) for b in by], F.col("m.key").alias("cube"), F.col("m.mask").alias("cube_mask"), F.col("m.size").alias("points"))


def answering(queries: DataFrame, cubes: DataFrame) -> DataFrame:
    """(query_id, weight, cube, cube_mask, points): the smallest cube from which each query derives; none where there is none."""
    q, c = queries.alias("q"), cubes.alias("c")
    return smallest(q.join(c, derives("q.mask", "c.mask")), ["q.query_id", "q.weight"])


def answering_by_window(queries: DataFrame, cubes: DataFrame) -> DataFrame:
    """The same by row_number, as a window query."""
    q, c = queries.alias("q"), cubes.alias("c")
    order = Window.partitionBy("q.query_id").orderBy("c.size", "c.key")
    ranked = q.join(c, derives("q.mask", "c.mask")).select("q.query_id", F.col("c.key").alias("cube"), F.col("c.size").alias("points"), F.row_number().over(order).alias("place"))
    return ranked.where("place = 1").drop("place")


def next_up(cubes: DataFrame) -> DataFrame:
    """(key, mask, size, up, up_size): the smallest other cube from which each derives, or null."""
    b, c = cubes.alias("b"), cubes.alias("c")
    up = smallest(b.join(c, derives("b.mask", "c.mask") & (F.col("b.mask") != F.col("c.mask"))), ["b.mask"])
    return cubes.join(up.select("mask", F.col("cube").alias("up"), F.col("points").alias("up_size")), "mask", "left").select("key", "mask", "size", "up", "up_size")


def served(queries: DataFrame, cubes: DataFrame) -> DataFrame:
    """Each cube with its next ancestor and the weight of the queries it answers."""
    n = answering(queries, cubes).groupBy("cube_mask").agg(F.sum("weight").alias("n"))
    return next_up(cubes).join(n, F.col("mask") == F.col("cube_mask"), "left").select("key", "mask", "size", "up", "up_size", F.coalesce("n", F.lit(0)).alias("n"))


def singles(state: DataFrame, kind: str = "count") -> DataFrame:
    saving = F.lit(1).cast("long") if kind == "count" else F.col("size")
    out = state.where("up is not null").select(F.array("key").alias("members"), F.array("mask").alias("masks"), F.lit(None).cast("long").alias("added"), F.lit(0).cast("long").alias("added_size"), saving.alias("saving"), (F.col("n") * (F.col("up_size") - F.col("size"))).alias("increase"))
    return out.withColumn("score", score())


def levels(state: DataFrame, size: SizeColumn, kind: str = "count", r: int = 2) -> DataFrame:
    """All candidate sets of 2 to r cubes: level k + 1 grows only from the surviving sets of level k.

    A set survives if no two of its cubes are comparable and its upper bound is smaller than the next ancestor of each;
    whatever contains a set that breaks the bound breaks it as well, so cutting by level loses nothing.
    """
    one = state.select(F.array("key").alias("members"), F.array("mask").alias("masks"), F.col("mask").alias("bound"), F.coalesce("up_size", F.lit(2**62)).alias("least_up"), F.col("n").alias("n"), (F.col("n") * F.col("size")).alias("weighted"), F.col("size").alias("total"))
    level, out = one, None
    for k in range(2, r + 1):
        s, c = level.alias("s"), state.alias("c")
        free = F.expr("forall(s.masks, m -> m & ~c.mask <> 0 and c.mask & ~m <> 0)")
        grown = s.join(c, (F.col("c.key") > F.element_at("s.members", -1)) & free).select(
            F.concat("s.members", F.array("c.key")).alias("members"), F.concat("s.masks", F.array("c.mask")).alias("masks"),
            F.col("s.bound").bitwiseOR(F.col("c.mask")).alias("bound"), F.least("s.least_up", F.coalesce("c.up_size", F.lit(2**62))).alias("least_up"),
            (F.col("s.n") + F.col("c.n")).alias("n"), (F.col("s.weighted") + F.col("c.n") * F.col("c.size")).alias("weighted"), (F.col("s.total") + F.col("c.size")).alias("total"),
        )
        level = grown.withColumn("added_size", size("bound")).where("added_size < least_up")
        saving = F.lit(k - 1).cast("long") if kind == "count" else F.col("total") - F.col("added_size")
        scored = level.select("members", "masks", F.col("bound").alias("added"), "added_size", saving.alias("saving"), (F.col("n") * F.col("added_size") - F.col("weighted")).alias("increase")).withColumn("score", score())
        out = scored if out is None else out.unionByName(scored)
        level = level.drop("added_size")
    return out


def best(state: DataFrame, size: SizeColumn, kind: str = "count", r: int = 2) -> DataFrame:
    """The one best candidate: highest score, then fewest cubes, smallest added cube, first names."""
    found = singles(state, kind).unionByName(levels(state, size, kind, r)).where("score > 0")
    return found.orderBy(F.desc("score"), F.size("members"), "added_size", F.array_join("members", ";")).limit(1)


def merge(spark: SparkSession, sf_dir: str, limit: int, kind: str = "count", r: int = 2) -> list[tuple]:
    """(step, n_cubes, query_cost, maintenance, removed, added) of the set-based search; one row comes to the driver in each step."""
    size, queries = size_by_domains(spark, sf_dir), queries_df(spark)
    masks, out = {node(q) for q in QUERIES}, []
    while True:
        state = served(queries, cubes_df(spark.createDataFrame([(m,) for m in sorted(masks)], "mask long"), size))
        rows = state.collect()  # one row for each cube of the schema
        state = spark.createDataFrame(rows, state.schema)
        cost, points = sum(r["n"] * r["size"] for r in rows), sum(r["size"] for r in rows)
        now = len(masks) if kind == "count" else points
        top = best(state, size, kind, r).withColumn("added_key", key_column("added")).first() if now > limit else None
        out.append((len(out), len(masks), cost, now, ";".join(top["members"]) if top else None, (top["added_key"] if top["added"] is not None else None) if top else None))
        if top is None:
            return out
        masks = masks - set(top["masks"]) | ({top["added"]} if top["added"] is not None else set())
