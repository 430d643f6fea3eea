"""States to start from, the published comparison of searches over limits, mining of frequent queries, dropping of queries."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager
from functools import cache, partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.plans import sizing
from cubeforge.plans.search import State, Step, optimise, random_pairs
from cubeforge.plans.workload import LATTICE, QUERIES, node
from cubeforge.sources.star import table


def base_nodes() -> list[int]:
    return [node(q) for q in QUERIES]


def with_pairs() -> list[int]:
    nodes = base_nodes()
    return sorted(set(nodes) | {a | b for a in nodes for b in nodes})


def initial_state(spark: SparkSession, sf_dir: str, sizes: str = "dense", kind: str = "count", weights: dict[str, int] | None = None, flat: sizing.Held | None = None) -> State:
    """One cube for each frequent query, under a provider of sizes.

    "dense": closed formula, capped at the fact. "book": cubes and pair bounds measured exactly in one scan, wider nodes
    by the monotone guess. "sketched": the same from sketches, repaired. "exact": everything counted, a batch a step,
    from `flat` where given (see `state_of`).
    """
    nodes = base_nodes()
    if sizes == "exact":
        size = sizing.MeasuredSizes(partial(sizing.hashed, spark, sf_dir, flat=flat))
        size.prepare(with_pairs())
    elif sizes == "book":
        size = sizing.SizeBook(*sizing.sizes_and_domains(spark, sf_dir, with_pairs()))
    else:
        values, rows = sizing.domains(spark, sf_dir)
        if sizes == "dense":
            size = cache(lambda n: sizing.dense(n, values, rows))
        else:
            size = sizing.SizeBook(sizing.sketch(spark, sf_dir, with_pairs()), values, rows)
    queries = [(node(q), (weights or {}).get(q, 1)) for q in QUERIES]
    return State(LATTICE, size, queries, frozenset(nodes), kind)


@contextmanager
def state_of(spark: SparkSession, sf_dir: str, sizes: str, kind: str) -> Iterator[State]:
    """`initial_state`; where a search's steps count more cells, the joined rows are stored until it ends."""
    if sizes == "exact":
        # A merged cube names only attributes of the cubes that it replaces.
        names = sorted(set().union(*(LATTICE.canonical(n) for n in base_nodes())))
        with sizing.held(sizing.hashes(spark, sf_dir, names)) as flat:
            yield initial_state(spark, sf_dir, sizes, kind, flat=flat)
    else:
        yield initial_state(spark, sf_dir, sizes, kind)


def searches(state: State, widths: dict[str, int | None], seeds: int = 20) -> dict[str, list[Step]]:
    """Every search down to one cube: merges of each width, and `seeds` runs that merge random pairs."""
    out = {name: optimise(state, 1, r) for name, r in widths.items()}
    return out | {f"random {s}": random_pairs(state, 1, s) for s in range(seeds)}


def drop_queries(state: State, limit: int, bound: int, r: int = 2) -> tuple[list, list]:
    """(kept, dropped) queries such that the kept ones' cost stays within `bound` under the budget.

    While the bound breaks, the query with the largest relief of cost for its weight goes to the warehouse; a heuristic.
    """
    kept, dropped = list(state.queries), []
    while kept:
        start = State(state.lattice, state.size, kept, frozenset(q for q, _ in kept), state.kind)
        last = optimise(start, limit, r)[-1]
        end = State(state.lattice, state.size, kept, last.cubes, state.kind)
        if last.met and end.query_cost() <= bound:
            break
        worst = max(kept, key=lambda q: (state.size(end.answering(q[0])), state.lattice.key(q[0])))
        kept.remove(worst)
        dropped.append(worst)
    return kept, dropped


def query_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(ts, query_id) of a log read out of `events`: the property k names the template."""
    names = F.array(*[F.lit(q) for q in QUERIES])
    k = F.get_json_object("props", "$.k").cast("int")
    return table(spark, sf_dir, "events").select("ts", F.element_at(names, k % len(QUERIES) + 1).alias("query_id"))


def logged_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(query_id, mask) of the query types that occur in the log."""
    known = spark.createDataFrame([(q, node(q)) for q in QUERIES], "query_id string, mask long")
    return known.join(query_log(spark, sf_dir).select("query_id").distinct(), "query_id")


#: The same types as an SQL condition on a query's name.
LOGGED_SQL = f"in (select ({[*QUERIES]})[cast(json_extract_string(props, '$.k') as int) % {len(QUERIES)} + 1] from events)"


def frequent_queries(log: DataFrame, min_support: int, top: int | None = None) -> DataFrame:
    """(query_id, weight) of the types seen `min_support` times or more, the most frequent first."""
    found = log.groupBy("query_id").agg(F.count("*").alias("weight")).where(F.col("weight") >= min_support).orderBy(F.desc("weight"), "query_id")
    return found if top is None else found.limit(top)
