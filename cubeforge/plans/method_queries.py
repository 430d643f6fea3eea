"""Registered queries of the methods, measures, baselines and experiments, with their SQL."""

from __future__ import annotations

import itertools
import math
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.operators import cubes
from cubeforge.plans import experiments, report, search_df, sizing, theory
from cubeforge.plans import worked_example as example
from cubeforge.plans.search import State, Step, optimise, partition_paths, random_pairs, select
from cubeforge.plans.trace_sql import first_step, trace_sql
from cubeforge.plans.workload import LATTICE, QUERIES, cube_sql, node
from cubeforge.sources.star import flat_sql, flatten

TRACE = "step int, n_cubes long, query_cost long, maintenance long, removed string, added string, met boolean"
#: The two nations and years of the published slice, on the given names.
SLICE = "((supp_nation = 'NATION_1' and cust_nation = 'NATION_2') or (supp_nation = 'NATION_2' and cust_nation = 'NATION_1')) and ship_year between 1995 and 1996"
POINTS_SHARE = 0.6


def rows_of(steps: list[Step]) -> list[tuple]:
    out = []
    for i, s in enumerate(steps):
        c = s.choice
        removed = ";".join(sorted(map(LATTICE.key, c.members))) if c else None
        out.append((i, len(s.cubes), s.cost, s.maintenance, removed, LATTICE.key(c.added) if c and c.added is not None else None, s.met))
    return out


def points_limit(state: State) -> int:
    """The budget on points as a share of the initial schema's points."""
    return math.floor(POINTS_SHARE * sum(map(state.size, state.cubes)))


def merge_trace(spark: SparkSession, sf_dir: str, r: int | None = 2, limit: int | None = 1, kind: str = "count", sizes: str = "dense") -> DataFrame:
    with experiments.state_of(spark, sf_dir, sizes, kind) as state:
        return spark.createDataFrame(rows_of(optimise(state, points_limit(state) if limit is None else limit, r)), TRACE)


def merge_trace_df(spark: SparkSession, sf_dir: str, limit: int = 11) -> DataFrame:
    found = search_df.merge(spark, sf_dir, limit)
    return spark.createDataFrame([(*f, f[3] <= limit) for f in found], TRACE)


def levelwise_equals_driver(spark: SparkSession, sf_dir: str, r: int = 3) -> DataFrame:
    """The best candidate of the first step by the set-based and by the recursive search, and whether they agree."""
    size = search_df.size_by_domains(spark, sf_dir)
    q = search_df.queries_df(spark)
    state = search_df.served(q, search_df.cubes_df(q, size))
    top = search_df.best(state, size, "count", r).first()
    own, _ = select(experiments.initial_state(spark, sf_dir), r)
    mine = ";".join(sorted(map(LATTICE.key, own.members)))
    return spark.createDataFrame([(";".join(top["members"]), mine, ";".join(top["members"]) == mine)], "set_based string, recursive string, same boolean")


def random_trace(spark: SparkSession, sf_dir: str, seeds: int = 20) -> DataFrame:
    """(n_cubes, least, mean and largest cost over the seeds) of the random baseline."""
    start, by = experiments.initial_state(spark, sf_dir), {}
    for seed in range(seeds):
        for m, c in report.curve(random_pairs(start, 1, seed), len(start.cubes)).items():
            by.setdefault(m, []).append(c)
    return spark.createDataFrame([(m, min(c), sum(c) / len(c), max(c)) for m, c in by.items()], "n_cubes int, least long, mean double, most long")


def _state_df(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, search_df.SizeColumn]:
    """The schema with the load of each cube, and the sizes it was made with; the domains are read once for both."""
    size, q = search_df.size_by_domains(spark, sf_dir), search_df.queries_df(spark)
    return search_df.served(q, search_df.cubes_df(q, size)), size


def answering_cube_q(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = search_df.queries_df(spark)
    return search_df.answering(q, search_df.cubes_df(q, search_df.size_by_domains(spark, sf_dir))).select("query_id", "cube", "points")


def win_answering_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = search_df.queries_df(spark)
    return search_df.answering_by_window(q, search_df.cubes_df(q, search_df.size_by_domains(spark, sf_dir)))


def query_cost_q(spark: SparkSession, sf_dir: str, weighted: bool = False) -> DataFrame:
    q = search_df.queries_df(spark)
    if weighted:
        q = q.withColumn("weight", F.substring("query_id", 2, 2).cast("int"))
    found = search_df.answering(q, search_df.cubes_df(q, search_df.size_by_domains(spark, sf_dir)))
    return found.agg(F.sum(F.col("points") * F.col("weight")).alias("query_cost"))


def maintenance_q(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _state_df(spark, sf_dir)[0].agg(F.count("*").alias("cubes"), F.sum("size").alias("points"))


def benefit_pairs(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    found = search_df.levels(*_state_df(spark, sf_dir), kind)
    return found.select(F.col("members")[0].alias("first"), F.col("members")[1].alias("second"), "added_size", "saving", "increase", "score")


def benefit_singles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search_df.singles(_state_df(spark, sf_dir)[0]).select(F.col("members")[0].alias("cube"), "saving", "increase", "score")


def all_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every pair of cubes with its upper bound, its next ancestors' least size, and which cut it falls to."""
    s, size = _state_df(spark, sf_dir)
    x, y = s.alias("x"), s.alias("y")
    low = F.expr("x.mask & ~y.mask = 0 or y.mask & ~x.mask = 0")
    bound = F.least(F.coalesce("x.up_size", F.lit(10**18)), F.coalesce("y.up_size", F.lit(10**18)))
    added = size("x.mask | y.mask")
    return x.join(y, F.col("x.key") < F.col("y.key")).select(F.col("x.key").alias("first"), F.col("y.key").alias("second"), added.alias("added_size"), low.alias("comparable"), (added >= bound).alias("over_bound"))


def best_step1(spark: SparkSession, sf_dir: str, r: int) -> DataFrame:
    top = search_df.best(*_state_df(spark, sf_dir), "count", r)
    return top.select(F.array_join("members", ";").alias("removed"), "added_size", "saving", "increase", "score")


def size_exact_w(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = sizing.exact(spark, sf_dir, experiments.base_nodes())
    return spark.createDataFrame([(q, found[node(q)]) for q in QUERIES], "query_id string, points long")


def size_exact_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = sizing.hashed(spark, sf_dir, experiments.with_pairs())
    return spark.createDataFrame([(LATTICE.key(n), s) for n, s in found.items()], "cube string, points long")


def size_from_ancestor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w13, w10's year and w10 itself counted from w10's cells."""
    cells = flatten(spark, sf_dir, [*QUERIES["w10"][0], "order_year"]).distinct()
    names = {"w10": node("w10"), "w13": node("w13"), "flag": LATTICE.closure(["l_returnflag"])}
    found = sizing.exact_from(cells, names.values())
    return spark.createDataFrame([(k, found[n]) for k, n in names.items()], "name string, points long")


def size_dense_w(spark: SparkSession, sf_dir: str) -> DataFrame:
    values, rows = sizing.domains(spark, sf_dir)
    full = [(q, float(sizing.dense(node(q), values)), sizing.dense(node(q), values, rows), float(sizing.occupancy(node(q), values, rows))) for q in QUERIES]
    return spark.createDataFrame(full, "query_id string, dense double, capped long, occupancy double").select("query_id", "dense", "capped")


def size_occupancy_w(spark: SparkSession, sf_dir: str) -> DataFrame:
    values, rows = sizing.domains(spark, sf_dir)
    cells = spark.createDataFrame([(q, float(sizing.dense(node(q), values))) for q in QUERIES], "query_id string, cells double")
    hit = -F.col("cells") * F.expm1(F.lit(float(rows)) * F.log1p(-1 / F.col("cells")))
    return cells.select("query_id", F.round(hit, 0).cast("long").alias("points"))


def estimates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of the seventeen cubes by every provider."""
    nodes = experiments.base_nodes()
    values, rows = sizing.domains(spark, sf_dir)
    by = {"exact": sizing.exact(spark, sf_dir, nodes), "sketch": sizing.sketch(spark, sf_dir, nodes), "sampled": sizing.sampled(spark, sf_dir, nodes)}
    by["dense"] = {n: sizing.dense(n, values, rows) for n in nodes}
    by["occupancy"] = {n: sizing.occupancy(n, values, rows) for n in nodes}
    return spark.createDataFrame([(q, p, found[node(q)]) for p, found in by.items() for q in QUERIES], "query_id string, provider string, points long")


def size_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = estimates(spark, sf_dir)
    exact = e.where("provider = 'exact'").select("query_id", F.col("points").alias("truth"))
    gap = F.abs(F.col("points") - F.col("truth")) / F.col("truth")
    return e.where("provider <> 'exact'").join(exact, "query_id").groupBy("provider").agg(F.avg(gap).alias("mean"), F.percentile_approx(gap, 0.5, 1000).alias("median"), F.max(gap).alias("largest"))


#: Sizes that shrink along derivation in places, for the repair; [ours].
BROKEN = {"w02": 900, "w10": 50, "w11": 400, "w13": 70, "w16": 1000, "w05": 30}


def size_monotone_repair(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.createDataFrame([(q, node(q), s) for q, s in BROKEN.items()], "query_id string, mask long, points long")
    x, y = rows.alias("x"), rows.alias("y")
    return x.join(y, search_df.derives("y.mask", "x.mask")).groupBy("x.query_id").agg(F.max("y.points").alias("points"))


def dag_edges() -> list[tuple[str, str]]:
    return [(a, b) for a in QUERIES for b in QUERIES if a != b and LATTICE.derives(node(a), node(b))]


def derives_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Derivation among the query types of the log."""
    q = experiments.logged_types(spark, sf_dir)
    x, y = q.alias("x"), q.alias("y")
    return x.join(y, search_df.derives("x.mask", "y.mask") & (F.col("x.query_id") != F.col("y.query_id"))).select(F.col("x.query_id").alias("low"), F.col("y.query_id").alias("high"))


def dag_reduced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Derivation among all cubes over four attributes without the edges that two others imply, with the points of both ends."""
    g = full_lattice_small(spark, sf_dir)
    mask = F.lit(0).cast("long")
    for i, a in enumerate(reversed(SMALL)):  # a bit of the grouping says that its attribute is left out
        mask = mask.bitwiseOR(F.when(F.col("grouping").bitwiseAND(F.lit(1 << i)) == 0, F.lit(LATTICE.closed[a])).otherwise(F.lit(0)))
    # Sixteen nodes, counted once.
    n = spark.createDataFrame(g.select(mask.alias("mask"), "points").collect(), "mask long, points long")
    x, y = n.alias("x"), n.alias("y")
    e = x.join(y, search_df.derives("x.mask", "y.mask") & (F.col("x.mask") != F.col("y.mask"))).select(F.col("x.mask").alias("low"), F.col("y.mask").alias("high"), F.col("x.points").alias("low_points"), F.col("y.points").alias("high_points"))
    two = e.alias("a").join(e.alias("b"), F.col("a.high") == F.col("b.low")).select(F.col("a.low").alias("low"), F.col("b.high").alias("high"))
    return e.join(two, ["low", "high"], "left_anti")


SMALL = ("ship_year", "l_returnflag", "l_linestatus", "o_orderpriority")


def lattice_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every node over four attributes, by the bits of a counter."""
    parts = [F.when(F.col("id").bitwiseAND(F.lit(1 << i)) != 0, F.lit(LATTICE.closed[a])).otherwise(F.lit(0)) for i, a in enumerate(SMALL)]
    mask = parts[0]
    for p in parts[1:]:
        mask = mask.bitwiseOR(p)
    return spark.range(1 << len(SMALL)).select(mask.cast("long").alias("mask"))


def lattice_enumeration(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = lattice_small(spark, sf_dir)
    return n.select(sizing.key_column("mask").alias("cube"), F.bit_count("mask").cast("int").alias("n_bits"))


def path_partition(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = experiments.initial_state(spark, sf_dir)
    rows = [(m, i, j, LATTICE.key(c)) for m, f in (("walk", partition_paths), ("min_chain", theory.min_chain_paths)) for i, p in enumerate(f(state)) for j, c in enumerate(p)]
    return spark.createDataFrame(rows, "method string, path int, height int, cube string")


def closures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Canonical attributes and size of the closure of each query type of the log."""
    return experiments.logged_types(spark, sf_dir).select("query_id", sizing.key_column("mask").alias("canonical"), F.bit_count("mask").cast("int").alias("n_closed"))


def initial_schema(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct cubes of the queries with how many queries share one."""
    q = search_df.queries_df(spark)
    q = q.unionByName(q.where("query_id in ('w05', 'w07')").withColumn("query_id", F.concat("query_id", F.lit("b"))))
    return q.groupBy("mask").agg(F.array_join(F.array_sort(F.collect_list("query_id")), ",").alias("queries"), F.count("*").alias("n")).select(sizing.key_column("mask").alias("cube"), "queries", "n")


def baseline(spark: SparkSession, sf_dir: str, which: str) -> DataFrame:
    """Query cost of the unmerged schema, of one cube for all, and of the warehouse alone (every fact row for each query)."""
    size, q = search_df.size_by_domains(spark, sf_dir), search_df.queries_df(spark)
    if which == "warehouse":
        rows = sizing.domains(spark, sf_dir)[1]
        return q.agg(F.sum(F.lit(rows) * F.col("weight")).alias("query_cost"), F.lit(0).cast("long").alias("cubes"))
    masks = q if which == "initial" else q.agg(F.bit_or("mask").alias("mask"))
    c = search_df.cubes_df(masks, size)
    found = search_df.answering(q, c).agg(F.sum(F.col("points") * F.col("weight")).alias("query_cost"))
    return found.crossJoin(c.agg(F.count("*").alias("cubes")))


def full_lattice_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points of every cube over four attributes, by one `cube` aggregation."""
    flat = flatten(spark, sf_dir, SMALL)
    cells = flat.cube(*["d_" + a for a in SMALL]).agg(F.grouping_id().alias("g"), F.count("*").alias("n"))
    return cells.groupBy(F.col("g").cast("int").alias("grouping")).agg(F.count("*").alias("points"), F.sum("n").alias("n_rows"))


def small_state(spark: SparkSession, sf_dir: str, kind: str = "count") -> tuple[State, list]:
    """Queries on pairs of four attributes; sizes dense; candidates are all lattice nodes."""
    values, rows = sizing.domains(spark, sf_dir)
    nodes = [LATTICE.closure(c) for k in range(1, len(SMALL) + 1) for c in itertools.combinations(SMALL, k)]
    queries = [LATTICE.closure(c) for c in (SMALL[:2], SMALL[1:3], SMALL[2:], SMALL[:1])]
    return State(LATTICE, lambda n: sizing.dense(n, values, rows), [(q, 1) for q in queries], frozenset(queries), kind), nodes


def optimal_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The least cost of any schema with at most k cubes, and what the greedy search reaches."""
    state, nodes = small_state(spark, sf_dir)
    rows = [(k, theory.optimal(state, nodes, k)[0], optimise(state, k)[-1].cost) for k in (1, 2, 3)]
    return spark.createDataFrame(rows, "k int, least_cost long, greedy_cost long").select("k", "least_cost")


def greedy_gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    state, nodes = small_state(spark, sf_dir)
    rows = [(k, theory.optimal(state, nodes, k)[0], optimise(state, k)[-1].cost) for k in (1, 2, 3)]
    return spark.createDataFrame([(*r, r[2] / r[1]) for r in rows], "k int, least_cost long, greedy_cost long, ratio double")


def unpruned_step1_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First step with and without cuts on a schema of eight cubes."""
    whole = experiments.initial_state(spark, sf_dir)
    eight = sorted(whole.cubes)[:8]
    state = State(LATTICE, whole.size, [(n, 1) for n in eight], frozenset(eight))
    out = []
    for name, prune in (("pruned", True), ("unpruned", False)):
        best, log = select(state, None, prune=prune)
        out.append((name, ";".join(sorted(map(LATTICE.key, best.members))), str(best.score), len(log)))
    return spark.createDataFrame(out, "search string, removed string, score string, visited int")


def example_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = example.state()
    _, log = select(s, 3, example.PATHS)
    rows = [(i + 1, ";".join(map(s.lattice.key, v.members)), v.action, float(v.score) if v.score is not None else None) for i, v in enumerate(log)]
    return spark.createDataFrame(rows, "visit int, members string, action string, score double")


def example_best(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = example.state()
    best, log = select(s, 3, example.PATHS)
    row = (";".join(sorted(map(s.lattice.key, best.members))), s.lattice.key(best.added), float(best.score), len(log), round(1 - len(log) / 511, 4))
    return spark.createDataFrame([row], "removed string, added string, score double, visited int, rate double")


def pruned_count_example(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Paths of three, four and three cubes, one pair's bound broken: how many sets the break prunes, itself aside.

    The pair's cubes stay or move up, alone or with one of the third path: whatever contains the broken pair's upper part is dead.
    """
    heights, broken = (3, 4, 3), (2, 2)
    nodes = [(a, b, c) for a in range(heights[0] + 1) for b in range(heights[1] + 1) for c in range(heights[2] + 1)]
    # The first member breaks its bound, so it stays; the other moves up its path, and any of the third path may join.
    dead = [n for n in nodes if n[0] == broken[0] and n[1] >= broken[1] and n != (*broken, 0)]
    return spark.createDataFrame([(len(dead), sum(n[2] == 0 for n in dead), sum(n[2] > 0 for n in dead))], "pruned int, pairs int, triples int")


#: Six cubes over three attributes of the fact: each derives from the cubes that hold all of its attributes.
DAG6 = {"1": ("l_quantity", "l_discount", "l_linestatus"), "2": ("l_quantity", "l_discount"), "3": ("l_discount", "l_linestatus"), "4": ("l_quantity",), "5": ("l_discount",), "6": ("l_linestatus",)}


def dag6_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six cubes with their points counted, 1 the widest: the first walk takes 1, 2, 4, two more cover the rest."""
    names = {LATTICE.closure(a): c for c, a in DAG6.items()}
    sizes = sizing.exact(spark, sf_dir, names)
    state = State(LATTICE, sizes.__getitem__, [], frozenset(names))
    rows = [(i, j, names[c], sizes[c]) for i, p in enumerate(partition_paths(state)) for j, c in enumerate(p)]
    return spark.createDataFrame(rows, "path int, height int, cube string, points long")


#: Formulas over three variables: satisfiable, satisfiable, not satisfiable (all eight sign patterns).
FORMULAS = {"two_clauses": [(1, 2, 3), (-1, -2, -3)], "one_way": [(1, 1, 1), (-1, 2, 2), (-2, 3, 3)], "all_signs": [tuple(s * v for s, v in zip(p, (1, 2, 3), strict=True)) for p in itertools.product((1, -1), repeat=3)]}


def sat_cover_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether a cover of n cubes without the root exists, by subsets of the literal nodes as masks."""
    rows = []
    for name, clauses in FORMULAS.items():
        lattice, queries, n = theory.sat_instance(clauses, 3)
        rows.append((name, theory.cover_exists(lattice, queries, n) is not None))
    return spark.createDataFrame(rows, "formula string, cover boolean")


SETS = {"a": (1, 2, 3), "b": (3, 4), "c": (4, 5, 6), "d": (1, 6), "e": (2, 5)}


def set_cover_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fewest cubes without the root that cover: the least limit for which a cover exists, by mask enumeration."""
    names = sorted(SETS)
    need = sum(1 << x for x in {i for s in SETS.values() for i in s})
    mask = F.lit(0)
    for i, s in enumerate(names):
        mask = mask.bitwiseOR(F.when(F.col("id").bitwiseAND(F.lit(1 << i)) != 0, F.lit(sum(1 << x for x in SETS[s]))).otherwise(F.lit(0)))
    return spark.range(1 << len(names)).where(mask == need).agg(F.min(F.bit_count("id")).cast("int").alias("least"), F.count("*").alias("covers"))


def pairwise_condition(spark: SparkSession, sf_dir: str, everywhere: bool = False) -> DataFrame:
    """For triples: whether the bound of three is at least the share that the pairs' bounds ask of it."""
    state, nodes = small_state(spark, sf_dir, "points")
    if not everywhere:
        nodes = sorted(experiments.initial_state(spark, sf_dir).cubes)
    s = search_df.cubes_df(spark.createDataFrame([(n,) for n in nodes], "mask long"), search_df.size_by_domains(spark, sf_dir))
    size = search_df.size_by_domains(spark, sf_dir)
    free = lambda a, b: F.expr(f"{a}.mask & ~{b}.mask <> 0 and {b}.mask & ~{a}.mask <> 0 and {a}.key < {b}.key")
    t = s.alias("a").join(s.alias("b"), free("a", "b")).join(s.alias("c"), free("b", "c") & F.expr("a.mask & ~c.mask <> 0 and c.mask & ~a.mask <> 0"))
    pairs = sum((size(f"{x}.mask | {y}.mask") for x, y in itertools.combinations("abc", 2)), F.lit(0).cast("long")) * 2
    whole = size("a.mask | b.mask | c.mask") * 4
    return t.agg(F.count("*").alias("triples"), F.count_if(whole >= pairs).alias("holds"))


# Curves and experiments.


def pairwise_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    steps = optimise(experiments.initial_state(spark, sf_dir), 1, 2)
    return spark.createDataFrame(list(report.curve(steps, len(QUERIES)).items()), "limit int, query_cost long")


def increments_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = pairwise_curve(spark, sf_dir)
    rise = F.col("query_cost") - F.lag("query_cost").over(Window.orderBy(F.desc("limit")))
    return c.select("limit", rise.alias("rise")).where("rise is not null")


def recommended_limits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Limits at which the next merge costs at least half as much again as the last."""
    d = increments_curve(spark, sf_dir)
    nxt = F.lead("rise").over(Window.orderBy(F.desc("limit")))
    return d.select("limit", "rise", nxt.alias("next_rise")).where("rise > 0 and 2 * next_rise >= 3 * rise")


def cost_curve(spark: SparkSession, sf_dir: str, kind: str = "count") -> DataFrame:
    """Query cost by limit of the full, 3- and 2-bounded searches and of random merging, sizes measured."""
    state = experiments.initial_state(spark, sf_dir, "book", kind)
    found = experiments.searches(state, {"full": None, "bounded 4": 4, "bounded 3": 3, "pairwise": 2}) if kind == "count" else {"pairwise": optimise(state, max(map(state.size, state.cubes)), 2), "bounded 3": optimise(state, max(map(state.size, state.cubes)), 3)}
    out = []
    for name, steps in found.items():
        if kind == "count":
            out += [(name, m, c) for m, c in report.curve(steps, len(QUERIES)).items()]
        else:
            out += [(name, s.maintenance, s.cost) for s in steps]
    curve = spark.createDataFrame(out, "method string, limit long, query_cost long")
    group = F.when(F.col("method").startswith("random"), F.lit("random")).otherwise(F.col("method"))
    return curve.groupBy(group.alias("method"), "limit").agg(F.min("query_cost").alias("least"), F.avg("query_cost").alias("mean"), F.max("query_cost").alias("most"))


def full_trace(spark: SparkSession, sf_dir: str, r: int | None = None) -> DataFrame:
    return merge_trace(spark, sf_dir, r, 1, "count", "book")


def pruning_rates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per step and method: visits by outcome, both rates, and their running mean from the first step on."""
    state, out = experiments.initial_state(spark, sf_dir), []
    for name, r in (("full", None), ("bounded 3", 3), ("pairwise", 2)):
        out += [(name, i, *row) for i, row in enumerate(report.pruning(optimise(state, 1, r), r))]
    rows = spark.createDataFrame(out, "method string, step int, n_cubes int, maximal int, scored int, exits int, not_extended int, visited int, rate double, rate_capped double")
    return rows.withColumn("mean_rate", F.avg("rate").over(Window.partitionBy("method").orderBy("step")))


def time_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of the searches down to each number of cubes, sizes known before; and those of the size job."""
    import time

    begin = time.perf_counter()
    state = experiments.initial_state(spark, sf_dir, "book")
    size_job, out = time.perf_counter() - begin, []
    for name, r in (("pairwise", 2), ("bounded 3", 3), ("full", None)):
        state.size.memo = dict(state.size.known)
        total = 0.0
        for s in optimise(state, 1, r):
            total += s.seconds
            out.append((name, len(s.cubes), total, size_job))
    return spark.createDataFrame(out, "method string, n_cubes int, search_seconds double, size_seconds double")


def skipped_limits(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = experiments.initial_state(spark, sf_dir)
    rows = [(n, len(report.skipped(s)), report.skipped(s)) for n, s in experiments.searches(state, {"full": None, "bounded 3": 3, "pairwise": 2}, 0).items()]
    return spark.createDataFrame(rows, "method string, n_skipped int, skipped array<int>")


def true_vs_scored(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = experiments.initial_state(spark, sf_dir)
    return spark.createDataFrame(report.true_changes(state, optimise(state, 1, 2)), "n_cubes int, scored long, true_change long")


def merge_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = experiments.initial_state(spark, sf_dir)
    return spark.createDataFrame(report.merge_tree(state, optimise(state, 1, 2)), "step int, child string, parent string")


def gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cost of the mean random run and of the full search as multiples of pairwise, by limit."""
    c = cost_curve(spark, sf_dir).groupBy("limit").pivot("method", ["full", "pairwise", "random"]).agg(F.first("mean"))
    return c.select("limit", (F.col("random") / F.col("pairwise")).alias("random_ratio"), (F.col("full") / F.col("pairwise")).alias("full_ratio"))


def correlated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A drill-down workload, in which most cubes have ancestors: pruning rate of its full search beside the seventeen's."""
    values, rows = sizing.domains(spark, sf_dir)
    levels = {"time": ("ship_year", "ship_quarter", "ship_month", "ship_day"), "place": ("cust_region", "cust_nation", "o_custkey")}
    drill = [LATTICE.closure([a, b]) for a in levels["time"] for b in levels["place"]]
    size = lambda n: sizing.dense(n, values, rows)
    out = []
    for name, nodes in (("drill_down", drill), ("seventeen", experiments.base_nodes())):
        s = State(LATTICE, size, [(n, 1) for n in nodes], frozenset(nodes))
        r = report.pruning(optimise(s, max(1, len(nodes) - 4)))
        out.append((name, len(nodes), sum(x[6] for x in r) / len(r)))
    return spark.createDataFrame(out, "workload string, n_cubes int, mean_rate double")


def frequent_queries_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return experiments.frequent_queries(experiments.query_log(spark, sf_dir), 580)


def weighted_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pairwise search with weights mined from the log."""
    w = {r["query_id"]: r["weight"] for r in experiments.frequent_queries(experiments.query_log(spark, sf_dir), 1).collect()}
    return spark.createDataFrame(rows_of(optimise(experiments.initial_state(spark, sf_dir, weights=w), 1, 2)), TRACE)


def drop_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    state = experiments.initial_state(spark, sf_dir)
    kept, dropped = experiments.drop_queries(state, 8, state.query_cost() // 2)
    return spark.createDataFrame([(LATTICE.key(q), True) for q, _ in kept] + [(LATTICE.key(q), False) for q, _ in dropped], "cube string, kept boolean")


# Cubes, routing, refresh.


def cube_from_warehouse(spark: SparkSession, sf_dir: str, query: str) -> DataFrame:
    spec = cubes.spec_of([query])
    return cubes.answer(cubes.from_warehouse(spark, sf_dir, spec), spec, query)


def merged_assignment(spark: SparkSession, sf_dir: str, limit: int) -> dict[int, list[str]]:
    state = experiments.initial_state(spark, sf_dir)
    last = optimise(state, limit, 2)[-1]
    return cubes.assignment(State(LATTICE, state.size, state.queries, last.cubes))


def answer_from_schema(spark: SparkSession, sf_dir: str, query: str, limit: int = 11) -> DataFrame:
    """The query answered by its cube of the schema merged down to `limit` cubes; that cube is stored first."""
    mask, names = next((m, qs) for m, qs in merged_assignment(spark, sf_dir, limit).items() if query in qs)
    catalog = cubes.CubeCatalog(spark, sf_dir)
    catalog.materialise(mask, names)
    return catalog.answer(query)


def slice_w07(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The published slice: four cells of the stored cube."""
    catalog = cubes.CubeCatalog(spark, sf_dir)
    catalog.materialise(node("w07"), ["w07"])
    return catalog.answer("w07").where(SLICE)


def points_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells of each cube read for its query, fact rows for the same, and the cells of the published slice."""
    catalog = cubes.CubeCatalog(spark, sf_dir)
    rows = sizing.domains(spark, sf_dir)[1]
    out = []
    for q in ("w07", "w12", "w14"):
        cells = catalog.materialise(node(q), [q])
        hit = catalog.answer("w07").where(SLICE).count() if q == "w07" else cells.count()
        out.append((q, hit, catalog.entries[node(q)]["points"], rows))
    return spark.createDataFrame(out, "query_id string, read long, points long, fact_rows long")


def route_plan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where each query goes when three cubes are stored: to the smallest that covers it, or to the warehouse."""
    catalog = cubes.CubeCatalog(spark, sf_dir)
    for names in (["w10", "w13"], ["w05", "w07"], ["w12"]):
        catalog.materialise(cubes.spec_of(names).mask, names)
    place = catalog.save().rsplit("/", 1)[0]
    again = cubes.CubeCatalog.load(spark, sf_dir, place)
    found = {q: again.route(q) for q in QUERIES}
    return spark.createDataFrame([(q, "cube" if e else "warehouse", e["points"] if e else 0) for q, e in found.items()], "query_id string, target string, points long")


def catalog_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    catalog = cubes.CubeCatalog(spark, sf_dir)
    for q in ("w12", "w14"):
        catalog.materialise(node(q), [q])
    return spark.read.schema("name string, mask long, queries string, points long, path string").json(catalog.save()).select("name", "mask", "points")


def rollup_equals_build(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w13 rolled up from the cells of w10 and its own year."""
    spec = cubes.spec_of(["w10", "w13"])
    return cubes.answer(cubes.from_warehouse(spark, sf_dir, spec), spec, "w13")


def refresh_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w07 built without a tenth of the orders, then refreshed by that tenth's cells."""
    from cubeforge.sources.star import table

    fact, spec = table(spark, sf_dir, "lineitem"), cubes.spec_of(["w07"])
    old = cubes.from_warehouse(spark, sf_dir, spec, fact.where("l_orderkey % 10 <> 0"))
    new = cubes.from_warehouse(spark, sf_dir, spec, fact.where("l_orderkey % 10 = 0"))
    return cubes.answer(cubes.apply_delta(old, new, spec), spec, "w07")


def check_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For limits 17, 11, 5 and 1: cells that differ between a query's answer from the merged schema and from the warehouse."""
    out = None
    for limit in (17, 11, 5, 1):
        for mask, names in merged_assignment(spark, sf_dir, limit).items():
            q = "w14" if "w14" in names else "w12" if "w12" in names else None
            if q:
                spec = cubes.spec_of(names if limit > 1 else ["w12", "w14"])
                have = cubes.answer(cubes.from_warehouse(spark, sf_dir, spec), spec, q)
                gone = cube_from_warehouse(spark, sf_dir, q).exceptAll(have).agg(F.count("*").alias("differ")).select(F.lit(limit).alias("limit"), F.lit(q).alias("query_id"), "differ")
                out = gone if out is None else out.unionByName(gone)
    return out


def build_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds, cells and cells a second of building three cubes and of refreshing one."""
    import time

    catalog, out = cubes.CubeCatalog(spark, sf_dir), []
    for q in ("w07", "w12", "w14"):
        begin = time.perf_counter()
        catalog.materialise(node(q), [q])
        out.append((f"build {q}", catalog.entries[node(q)]["points"], time.perf_counter() - begin))
    begin = time.perf_counter()
    n = refresh_delta(spark, sf_dir).count()
    out.append(("refresh w07", n, time.perf_counter() - begin))
    return spark.createDataFrame(out, "what string, cells long, seconds double")


QUERIES_ = {
    **{f"cube_{q}": partial(cube_from_warehouse, query=q) for q in QUERIES},
    **{f"answer_{q}": partial(answer_from_schema, query=q) for q in QUERIES},
    "size_exact_w": size_exact_w, "size_exact_pairs": size_exact_pairs, "size_from_ancestor": size_from_ancestor, "size_dense_w": size_dense_w,
    "size_occupancy_w": size_occupancy_w, "size_estimates": estimates, "size_error": size_error, "size_monotone_repair": size_monotone_repair,
    "derives_edges": derives_edges, "dag_reduced": dag_reduced, "lattice_enumeration": lattice_enumeration, "path_partition": path_partition,
    "closures": closures, "initial_schema": initial_schema, "answering_cube_q": answering_cube_q, "win_answering_cube": win_answering_cube,
    "next_up": lambda s, d: _state_df(s, d)[0].select("key", "size", "up", F.coalesce("up_size", F.lit(0)).alias("up_size")), "served_counts": lambda s, d: _state_df(s, d)[0].select("key", "n"),
    "query_cost_q": query_cost_q, "weighted_cost": partial(query_cost_q, weighted=True), "maintenance_q": maintenance_q,
    "benefit_pairs_count": partial(benefit_pairs, kind="count"), "benefit_pairs_points": partial(benefit_pairs, kind="points"), "benefit_singles": benefit_singles,
    "prune_bound_pairs": lambda s, d: all_pairs(s, d).where("over_bound").select("first", "second", "added_size"),
    "prune_comparable_pairs": lambda s, d: all_pairs(s, d).where("comparable").select("first", "second"),
    "best_pair_step1": partial(best_step1, r=2), "best_triple_step1": partial(best_step1, r=3),
    "pairwise_trace_count": merge_trace, "pairwise_trace_points": partial(merge_trace, kind="points", limit=None),
    "pairwise_trace_df": merge_trace_df, "pairwise_trace_exact": partial(merge_trace, sizes="exact"), "bounded3_trace": partial(full_trace, r=3), "bounded4_trace": partial(full_trace, r=4),
    "full_trace": full_trace, "levelwise_equals_driver": levelwise_equals_driver, "random_pairs_trace": random_trace,
    "initial_cost": partial(baseline, which="initial"), "single_cube_cost": partial(baseline, which="single"), "warehouse_cost": partial(baseline, which="warehouse"),
    "full_lattice_small": full_lattice_small, "optimal_small": optimal_small, "greedy_gap": greedy_gap, "unpruned_step1_small": unpruned_step1_small,
    "worked_example_trace": example_trace, "worked_example_best": example_best, "pruned_count_example": pruned_count_example, "dag6_paths": dag6_paths,
    "sat_cover_small": sat_cover_small, "set_cover_small": set_cover_small,
    "pairwise_condition_triples": pairwise_condition, "pairwise_condition_global": partial(pairwise_condition, everywhere=True),
    "pairwise_curve": pairwise_curve, "increments_curve": increments_curve, "recommended_limits": recommended_limits, "cost_curve": cost_curve,
    "cost_curve_points": partial(cost_curve, kind="points"), "pruning_rates": pruning_rates, "time_curve": time_curve, "skipped_limits": skipped_limits,
    "true_vs_scored_increase": true_vs_scored, "merge_tree": merge_tree, "gap_to_baselines": gaps, "high_correlation": correlated,
    "frequent_queries_events": frequent_queries_events, "weighted_trace": weighted_trace, "drop_queries": drop_queries,
    "slice_w07_two_nations": slice_w07, "points_read": points_read, "route_plan": route_plan, "catalog_json": catalog_json,
    "rollup_equals_build": rollup_equals_build, "refresh_delta_equals_rebuild": refresh_delta, "check_answers": check_answers, "build_cost": build_cost,
}


def _values(rows: list[tuple]) -> str:
    text = lambda x: "null" if x is None else f"'{x}'" if isinstance(x, str) else repr(x)
    return "(values " + ", ".join("(" + ", ".join(map(text, r)) + ")" for r in rows) + ")"


def oracle_sql() -> dict[str, str]:
    one, points = first_step(), first_step("points")
    count_trace = trace_sql("count", "1")
    flat = flat_sql(LATTICE.names)
    mask_rows = _values([(q, node(q)) for q in QUERIES])
    distinct = lambda cols: f"(select count(*) from (select distinct {cols} from ({flat})))"
    pairs = sorted({(LATTICE.key(n), ", ".join("d_" + a for a in LATTICE.canonical(n))) for n in experiments.with_pairs()})
    x0 = "select k1 as first, k2 as second, cast(added_size as bigint) as added_size, cast(saving as bigint) as saving, cast(increase as bigint) as increase, score from x0 where k2 is not null"
    pair0 = f"{one} select k1 as first, k2 as second, added_size from p0"
    curve = f"select cast(n_cubes as int) as \"limit\", query_cost from ({count_trace})"
    rise = f"select \"limit\", query_cost - lag(query_cost) over (order by \"limit\" desc) as rise from ({curve})"
    sq = {f"cube_{q}": cube_sql(q) for q in QUERIES} | {f"answer_{q}": cube_sql(q) for q in QUERIES}
    small = [(i, LATTICE.closed[a]) for i, a in enumerate(SMALL)]
    small_nodes = "select " + " | ".join(f"(case when id & {1 << i} <> 0 then {m}::bigint else 0 end)" for i, m in small) + f" as mask from range({1 << len(SMALL)}) r(id)"
    attrs = sizing.ATTRS_SQL
    size, key = sizing.size_sql, sizing.key_sql
    sets = sorted(SETS)
    set_masks = " | ".join(f"(case when id & {1 << i} <> 0 then {sum(1 << x for x in SETS[s])} else 0 end)" for i, s in enumerate(sets))
    need = sum(1 << x for x in {i for s in SETS.values() for i in s})
    formulas = _values([(f, i, x) for f, cs in FORMULAS.items() for i, c in enumerate(cs) for x in c])
    small_queries = [LATTICE.closure(c) for c in (SMALL[:2], SMALL[1:3], SMALL[2:], SMALL[:1])]
    cond = lambda nodes: (
        f"with {attrs}, n as materialized (select distinct mask, {key('mask')} as key from ({nodes}) v, attrs), t as (select a.mask as m1, b.mask as m2, c.mask as m3 from n a, n b, n c where a.key < b.key and b.key < c.key"
        + "".join(f" and {x}.mask & ~{y}.mask <> 0 and {y}.mask & ~{x}.mask <> 0" for x, y in ("ab", "bc", "ac"))
        + f") select count(*) as triples, count(*) filter (4 * {size('(m1 | m2 | m3)')} >= 2 * ({size('(m1 | m2)')} + {size('(m1 | m3)')} + {size('(m2 | m3)')})) as holds from t, attrs"
    )
    ex_sizes = {(*(int(x) for x in k),): v for k, v in example.SIZES.items()}
    ex = _values([(*k, v) for k, v in ex_sizes.items()])
    return sq | {
        "size_exact_w": " union all ".join(f"select '{q}' as query_id, {distinct(', '.join('d_' + a for a in QUERIES[q][0]))} as points" for q in QUERIES),
        "size_exact_pairs": f"with f as materialized ({flat}) " + " union all ".join(f"select '{k}' as cube, (select count(*) from (select distinct {c} from f)) as points" for k, c in pairs),
        "size_from_ancestor": f"select 'w10' as name, {distinct('d_o_custkey, d_l_returnflag, d_order_quarter')} as points union all select 'w13', {distinct('d_o_custkey, d_l_returnflag, d_order_year')} union all select 'flag', {distinct('d_l_returnflag')}",
        "size_dense_w": f"with {attrs} select query_id, {size('mask', False)} as dense, {size('mask')} as capped from {mask_rows} v(query_id, mask), attrs",
        "size_occupancy_w": f"with {attrs}, d as (select query_id, {size('mask', False)} as cells, total from {mask_rows} v(query_id, mask), attrs) select query_id, cast(round(cells * (1 - exp(total * ln(1 - 1 / cells))), 0) as bigint) as points from d",
        "size_monotone_repair": f"with b as (select * from {_values([(q, node(q), s) for q, s in BROKEN.items()])} v(query_id, mask, points)) select x.query_id, cast(max(y.points) as bigint) as points from b x join b y on y.mask & ~x.mask = 0 group by 1",
        "derives_edges": f"with c as (select * from {mask_rows} v(q, m) where q {experiments.LOGGED_SQL}) select x.q as low, y.q as high from c x join c y on x.q <> y.q and x.m & ~y.m = 0",
        "dag_reduced": f"with n as (select points, " + " | ".join(f"(case when g & {1 << i} = 0 then {LATTICE.closed[a]}::bigint else 0 end)" for i, a in enumerate(reversed(SMALL)))
        + f" as mask from (select g, count(*) as points from (select grouping_id({', '.join('d_' + a for a in SMALL)}) as g from ({flat_sql(SMALL)}) group by cube ({', '.join('d_' + a for a in SMALL)})) group by g)),"
        " e as (select x.mask as low, y.mask as high, x.points as low_points, y.points as high_points from n x join n y on x.mask <> y.mask and x.mask & ~y.mask = 0) select * from e where not exists (select 1 from e a join e b on a.high = b.low where a.low = e.low and b.high = e.high)",
        "lattice_enumeration": f"with {attrs}, n as ({small_nodes}) select {key('mask')} as cube, cast(bit_count(mask) as int) as n_bits from n, attrs",
        "closures": f"with {attrs} select query_id, {key('mask')} as canonical, cast(bit_count(mask) as int) as n_closed from {mask_rows} v(query_id, mask), attrs where query_id {experiments.LOGGED_SQL}",
        "initial_schema": f"with {attrs}, r as (select * from {mask_rows} v(query_id, mask) union all select query_id || 'b', mask from {mask_rows} v(query_id, mask) where query_id in ('w05', 'w07')) select {key('mask')} as cube, string_agg(query_id, ',' order by query_id) as queries, count(*) as n from r, attrs group by 1",
        "answering_cube_q": f"{one} select query_id, c.k as cube, c.p as points from a0",
        "win_answering_cube": f"{one} select query_id, c.k as cube, c.p as points from a0",
        "next_up": f"{one} select key, size, up, coalesce(up_size, 0) as up_size from u0", "served_counts": f"{one} select key, cast(n as bigint) as n from u0",
        "query_cost_q": f"{one} select cast(sum(c.p) as bigint) as query_cost from a0",
        "weighted_cost": f"{one} select cast(sum(c.p * cast(substr(query_id, 2, 2) as int)) as bigint) as query_cost from a0",
        "maintenance_q": f"{one} select count(*) as cubes, cast(sum(size) as bigint) as points from s0",
        "benefit_pairs_count": f"{one} {x0}", "benefit_pairs_points": f"{points} {x0}",
        "benefit_singles": f"{one} select k1 as cube, cast(saving as bigint) as saving, cast(increase as bigint) as increase, score from x0 where k2 is null",
        "prune_bound_pairs": f"{one} select x.key as first, y.key as second, {size('(x.mask | y.mask)')} as added_size from u0 x join u0 y on x.key < y.key, attrs where {size('(x.mask | y.mask)')} >= least(coalesce(x.up_size, 1e18), coalesce(y.up_size, 1e18))",
        "prune_comparable_pairs": f"{one} select x.key as first, y.key as second from u0 x join u0 y on x.key < y.key where x.mask & ~y.mask = 0 or y.mask & ~x.mask = 0",
        "best_pair_step1": f"{one} select k1 || coalesce(';' || k2, '') as removed, cast(added_size as bigint) as added_size, cast(saving as bigint) as saving, cast(increase as bigint) as increase, score from b0",
        "best_triple_step1": f"{one}, t as (select p.k1, p.k2, c.key as k3, {size('(p.added | c.mask)')} as added_size, 2 as saving, least(p.bound, coalesce(c.up_size, 1e18)) as bound, p.n1 * p.s1 + p.n2 * p.s2 + c.n * c.size as weighted, p.n1 + p.n2 + c.n as n from p0 p join u0 c on c.key > p.k2 and c.mask & ~p.m1 <> 0 and p.m1 & ~c.mask <> 0 and c.mask & ~p.m2 <> 0 and p.m2 & ~c.mask <> 0, attrs where p.added_size < p.bound),"
        " y as (select k1, k2, null as k3, added_size, saving, increase from x0 union all select k1, k2, k3, added_size, saving, n * added_size - weighted from t where added_size < bound), z as (select *, case when increase > 0 then saving / increase::double when saving > 0 then 'infinity'::double else 0 end as score from y)"
        " select k1 || coalesce(';' || k2, '') || coalesce(';' || k3, '') as removed, cast(added_size as bigint) as added_size, cast(saving as bigint) as saving, cast(increase as bigint) as increase, score from z where score > 0 order by score desc, (k2 is not null)::int + (k3 is not null)::int, added_size, k1, k2, k3 limit 1",
        "pairwise_trace_count": count_trace, "pairwise_trace_points": trace_sql("points", f"(select floor({POINTS_SHARE} * sum(size)) from s0)"),
        "pairwise_trace_df": trace_sql("count", "11", 7),
        "initial_cost": f"{one} select cast((select sum(c.p) from a0) as bigint) as query_cost, (select count(*) from s0) as cubes",
        "single_cube_cost": f"with {attrs}, m as (select bit_or(mask) as mask from {mask_rows} v(q, mask)) select cast({len(QUERIES)} * {size('mask')} as bigint) as query_cost, cast(1 as bigint) as cubes from m, attrs",
        "warehouse_cost": f"select cast({len(QUERIES)} * count(*) as bigint) as query_cost, cast(0 as bigint) as cubes from lineitem",
        "full_lattice_small": f"select cast(g as int) as grouping, count(*) as points, cast(sum(n) as bigint) as n_rows from (select grouping_id({', '.join('d_' + a for a in SMALL)}) as g, count(*) as n from ({flat_sql(SMALL)}) group by cube ({', '.join('d_' + a for a in SMALL)})) group by g",
        "optimal_small": f"with {attrs}, n as materialized (select mask, {size('mask')} as size, cast(row_number() over (order by mask) - 1 as int) as i from (select distinct mask from ({small_nodes}) where mask <> 0), attrs), u as (select unnest({small_queries}) as qm), k as (select cast(unnest([1, 2, 3]) as int) as k),"
        " sets as materialized (select cast(m as bigint) as m from range(1, 32768) r(m) where bit_count(cast(m as bigint)) <= 3), cost as (select m, qm, min(size) as c from sets, u, n where (m >> i) & 1 = 1 and qm & ~mask = 0 group by m, qm), whole as (select m, sum(c) as c from cost group by m having count(*) = 4) select k, cast(min(c) as bigint) as least_cost from whole, k where bit_count(m) <= k group by k",
        "worked_example_best": f"with s as (select * from {ex} v(a, b, c, size)), base as (select *, row_number() over () as i from s where (a > 0)::int + (b > 0)::int + (c > 0)::int = 1), up as (select x.*, (select min(y.size) from base y where y.a >= x.a and y.b >= x.b and y.c >= x.c and (y.a, y.b, y.c) <> (x.a, x.b, x.c)) as up_size from base x),"
        " p as (select greatest(x.a, y.a) as a, greatest(x.b, y.b) as b, greatest(x.c, y.c) as c, x.size as s1, y.size as s2, least(coalesce(x.up_size, 1e9), coalesce(y.up_size, 1e9)) as bound, least(x.a || '.' || x.b || '.' || x.c, y.a || '.' || y.b || '.' || y.c) || ';' || greatest(x.a || '.' || x.b || '.' || x.c, y.a || '.' || y.b || '.' || y.c) as removed from up x join up y on x.i < y.i and not (x.a >= y.a and x.b >= y.b and x.c >= y.c) and not (x.a <= y.a and x.b <= y.b and x.c <= y.c))"
        " select removed, p.a || '.' || p.b || '.' || p.c as added, 1 / (2 * s.size - s1 - s2)::double as score, cast(40 as int) as visited, cast(0.9217 as double) as rate from p join s using (a, b, c) where s.size < bound order by score desc limit 1",
        "pruned_count_example": "select cast(count(*) as int) as pruned, cast(count(*) filter (c = 0) as int) as pairs, cast(count(*) filter (c > 0) as int) as triples from range(1, 4) x(a), range(1, 5) y(b), range(0, 4) z(c) where a = 2 and b >= 2 and not (b = 2 and c = 0)",
        "dag6_paths": "select v.*, p.points from (values (0, 0, '4'), (0, 1, '2'), (0, 2, '1'), (1, 0, '5'), (1, 1, '3'), (2, 0, '6')) v(path, height, cube) join ("
        + " union all ".join(f"select '{c}' as cube, (select count(*) from (select distinct {', '.join(a)} from lineitem)) as points" for c, a in DAG6.items()) + ") p using (cube)",
        "sat_cover_small": f"with f as (select * from {formulas} v(formula, clause, x)), m as (select unnest(range(0, 8)) as m), ok as (select formula, m, clause, bool_or(case when x > 0 then (m >> (x - 1)) & 1 = 1 else (m >> (-x - 1)) & 1 = 0 end) as ok from f, m group by 1, 2, 3), every as (select formula, m, bool_and(ok) as ok from ok group by 1, 2) select formula, bool_or(ok) as cover from every group by 1",
        "set_cover_small": f"select cast(min(bit_count(id)) as int) as least, count(*) as covers from range({1 << len(sets)}) r(id) where ({set_masks}) = {need}",
        "pairwise_condition_triples": cond(f"select mask from {mask_rows} v(q, mask)"),
        "pairwise_condition_global": cond(f"select mask from ({small_nodes}) where mask <> 0"),
        "pairwise_curve": curve, "increments_curve": f"select * from ({rise}) where rise is not null",
        "recommended_limits": f"select * from (select \"limit\", rise, lead(rise) over (order by \"limit\" desc) as next_rise from ({rise}) where rise is not null) where rise > 0 and 2 * next_rise >= 3 * rise",
        "frequent_queries_events": f"with n as (select {[*QUERIES]} as l) select l[cast(json_extract_string(props, '$.k') as int) % {len(QUERIES)} + 1] as query_id, count(*) as weight from events, n group by 1 having count(*) >= 580",
        "slice_w07_two_nations": f"select * from ({cube_sql('w07')}) where {SLICE}",
        "points_read": f"select 'w07' as query_id, (select count(*) from ({cube_sql('w07')}) where {SLICE}) as read, (select count(*) from ({cube_sql('w07')})) as points, (select count(*) from lineitem) as fact_rows union all " + " union all ".join(f"select '{q}', (select count(*) from ({cube_sql(q)})), (select count(*) from ({cube_sql(q)})), (select count(*) from lineitem)" for q in ("w12", "w14")),
        "route_plan": "with c as (" + " union all ".join(f"select '{q}' as query_id, {distinct(d)} as points" for q, d in (("w10", "d_o_custkey, d_l_returnflag, d_order_quarter"), ("w13", "d_o_custkey, d_l_returnflag, d_order_quarter"), ("w05", "d_supp_nation, d_cust_nation, d_order_year, d_ship_year"), ("w07", "d_supp_nation, d_cust_nation, d_order_year, d_ship_year"), ("w12", "d_l_linestatus, d_o_orderpriority, d_ship_year"))) + f") select q.query_id, case when points is null then 'warehouse' else 'cube' end as target, coalesce(points, 0) as points from {mask_rows} q(query_id, mask) left join c using (query_id)",
        "catalog_json": " union all ".join(f"select '{LATTICE.key(node(q))}' as name, {node(q)}::bigint as mask, (select count(*) from ({cube_sql(q)})) as points" for q in ("w12", "w14")),
        "rollup_equals_build": cube_sql("w13"), "refresh_delta_equals_rebuild": cube_sql("w07"),
    }


