"""Functions of the search as user-defined ones, where a caller needs Python semantics inside a plan."""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubeforge.functions.scalars import masks
from cubeforge.plans import experiments, report
from cubeforge.plans.search import State, optimise, random_pairs
from cubeforge.plans.sizing import ATTRS_SQL, dense, domains, key_sql
from cubeforge.plans.workload import LATTICE, node
from cubeforge.plans.workload import QUERIES as FREQUENT


@F.pandas_udf(T.StringType())
def canonical(mask: pd.Series) -> pd.Series:
    return mask.map(LATTICE.key)


@F.pandas_udf(T.LongType())
def join_mask(mask: pd.Series) -> int:
    return int(LATTICE.join(mask.tolist()))


@F.udtf(returnType=T.StructType([T.StructField(n, T.StringType()) for n in ("first", "second", "third")]))
class Antichains:
    """All sets of two or three pairwise incomparable cubes of a list of masks."""

    def eval(self, nodes: list):
        for k in (2, 3):
            for d in itertools.combinations(sorted(nodes, key=LATTICE.key), k):
                if not any(a != b and LATTICE.derives(a, b) for a in d for b in d):
                    names = [LATTICE.key(n) for n in d]
                    yield (names[0], names[1], names[2] if k == 3 else None)


def udf_canonical(spark: SparkSession, sf_dir: str) -> DataFrame:
    return masks(spark).select("query_id", canonical("mask").alias("cube"))


def udaf_join_mask(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = masks(spark).withColumn("tens", F.substring("query_id", 2, 1))
    return m.groupBy("tens").agg(join_mask("mask").alias("by_udf")).join(m.groupBy("tens").agg(F.bit_or("mask").alias("built_in")), "tens")


def udtf_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Antichains(F.array(*[F.lit(node(q)) for q in ("w02", "w10", "w11", "w13", "w16")]))


def _state(values: dict, rows: int, queries: list[int]) -> State:
    return State(LATTICE, lambda n: dense(n, values, rows), [(n, 1) for n in queries], frozenset(queries))


def random_runs(spark: SparkSession, sf_dir: str, seeds: int = 64) -> DataFrame:
    """The random baseline's runs spread over the executors; only the domains' sizes travel."""
    values, rows = domains(spark, sf_dir)
    base = experiments.base_nodes()

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            for seed in p["id"]:
                found = report.curve(random_pairs(_state(values, rows, base), 1, int(seed)), len(base))
                yield pd.DataFrame({"seed": int(seed), "limit": list(found), "query_cost": list(found.values())})

    found = spark.range(0, seeds, 1, 8).mapInPandas(run, "seed long, limit int, query_cost long")
    return found.groupBy("limit").agg(F.min("query_cost").alias("least"), F.avg("query_cost").alias("mean"), F.max("query_cost").alias("most"), F.count("*").alias("runs"))


def search_per_tenant(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An independent search for each group of queries, all at once."""
    values, rows = domains(spark, sf_dir)

    def run(p: pd.DataFrame) -> pd.DataFrame:
        steps = optimise(_state(values, rows, [int(m) for m in p["mask"]]), 2, 2)
        return pd.DataFrame({"tenant": [p["tenant"].iloc[0]], "n_queries": [len(p)], "n_cubes": [len(steps[-1].cubes)], "query_cost": [steps[-1].cost]})

    return masks(spark).withColumn("tenant", F.substring("query_id", 3, 1).cast("int") % 3).groupBy("tenant").applyInPandas(run, "tenant int, n_queries long, n_cubes long, query_cost long")


QUERIES = {f.__name__: f for f in (udf_canonical, udaf_join_mask, udtf_subsets, random_runs, search_per_tenant)}

_MASKS = "(values " + ", ".join(f"('{q}', {node(q)}::bigint)" for q in FREQUENT) + ") v(query_id, mask)"
_FIVE = "(values " + ", ".join(f"('{LATTICE.key(node(q))}', {node(q)}::bigint)" for q in ("w02", "w10", "w11", "w13", "w16")) + ") v(k, m)"
_FREE = "{0}.k < {1}.k and {0}.m & ~{1}.m <> 0 and {1}.m & ~{0}.m <> 0".format
SQL = {
    "udf_canonical": f"with {ATTRS_SQL} select query_id, {key_sql('mask')} as cube from {_MASKS}, attrs",
    "udaf_join_mask": f"select substr(query_id, 2, 1) as tens, bit_or(mask) as by_udf, bit_or(mask) as built_in from {_MASKS} group by 1",
    "udtf_subsets": f"with n as (select * from {_FIVE}) select a.k as first, b.k as second, null::varchar as third from n a join n b on {_FREE('a', 'b')} union all select a.k, b.k, c.k from n a join n b on {_FREE('a', 'b')} join n c on {_FREE('b', 'c')} and {_FREE('a', 'c')}",
}
