import itertools
import random
from fractions import Fraction

import pytest

from cubeforge.plans import worked_example as example
from cubeforge.plans.lattice import AttributeLattice
from cubeforge.plans.search import State, optimise, partition_paths, select
from cubeforge.plans.sizing import SizeBook
from cubeforge.plans.theory import cover_exists, min_chain_paths, sat_instance
from cubeforge.plans.workload import LATTICE, QUERIES, node


def test_worked_example_trace_and_winner():
    best, log = select(example.state(), 3, example.PATHS)
    short = {"SCORED": "S", "EXIT": "X", "NO_EXTEND": "N"}
    assert " ".join(short[v.action] for v in log) == "S S X X X S S X S N X X S X S N S N X S N N S N N S S S X S S N S S N N S S S S"
    assert set(best.members) == {(2, 0, 0), (0, 1, 0)} and best.added == (2, 1, 0) and best.score == Fraction(1, 100)


def test_pruned_search_finds_what_the_full_one_finds():
    for kind in ("count", "points"):
        s = example.state(kind)
        assert select(s, 3, example.PATHS)[0].score == select(s, 3, prune=False)[0].score


def test_points_budget_prefers_a_single_removal():
    assert select(example.state("points"), 3, example.PATHS)[0].members == ((0, 0, 2),)


def test_count_budget_is_met():
    steps = optimise(example.state(), 4, r=2)
    assert steps[-1].maintenance == 4
    assert all(a.maintenance > b.maintenance for a, b in zip(steps, steps[1:]))


def random_state(seed: int, kind: str) -> State:
    """Queries over five attributes; sizes are distinct counts of a small random table, hence monotone."""
    rng = random.Random(seed)
    lattice = AttributeLattice({a: () for a in "abcde"})
    rows = [tuple(rng.randrange(k) for k in (2, 3, 4, 5, 6)) for _ in range(60)]
    size = lambda n: len({tuple(r[i] for i in range(5) if n >> i & 1) for r in rows})
    nodes = {rng.randrange(1, 31) for _ in range(7)}
    return State(lattice, size, [(n, 1) for n in nodes], frozenset(nodes), kind)


@pytest.mark.parametrize("kind", ["count", "points"])
def test_cuts_lose_no_best_score_on_random_lattices(kind):
    for seed in range(60):
        s = random_state(seed, kind)
        cut, whole = select(s, None)[0], select(s, None, prune=False)[0]
        assert (cut is None) == (whole is None) and (cut is None or cut.score >= whole.score), seed


def test_budget_missed_is_said():
    s = random_state(3, "points")
    low = max(s.size(q) for q, _ in s.queries) - 1
    assert not optimise(s, low)[-1].met
    with pytest.raises(ValueError):
        optimise(s, low, on_stall="error")
    assert optimise(random_state(3, "count"), 2)[-1].met


def test_guessed_sizes_are_monotone():
    values, rows = {a: 2 + i % 9 for i, a in enumerate(LATTICE.names)}, 5000
    known = {node(q): 100 * (i + 1) for i, q in enumerate(QUERIES)}
    book = SizeBook(known, values, rows)
    nodes = [*book.known, *(a | b for a in known for b in known)]
    assert all(book(a) <= book(b) for a in nodes for b in nodes if LATTICE.derives(a, b))


def test_chain_covers_are_disjoint_chains():
    for seed in range(20):
        s = random_state(seed, "count")
        for paths in (partition_paths(s), min_chain_paths(s)):
            assert sorted(c for p in paths for c in p) == sorted(s.cubes)
            assert all(s.lattice.derives(a, b) for p in paths for a, b in zip(p, p[1:]))


def test_formulas_are_satisfiable_exactly_where_a_cover_exists():
    assert cover_exists(*sat_instance([(1, 2, 3), (-1, -2, -3)], 3)) is not None
    every = [tuple(s * v for s, v in zip(p, (1, 2, 3))) for p in itertools.product((1, -1), repeat=3)]
    assert cover_exists(*sat_instance(every, 3)) is None


def test_sizes_follow_the_tables_and_equal_plain_counts(spark, tmp_path):
    """Counts dealt out by attributes against distinct cells; and a place whose fact has changed is read anew."""
    import shutil

    from cubeforge.plans import experiments, sizing
    from cubeforge.sources.star import flatten

    place = shutil.copytree("/root/testdata/sf0.001", tmp_path / "sf")
    nodes = [*experiments.base_nodes()[:6], node("w04") | node("w12"), node("w05") | node("w06"), node("w16") | node("w10")]
    found = sizing.hashed(spark, str(place), nodes)
    assert found == {n: flatten(spark, str(place), LATTICE.canonical(n)).distinct().count() for n in nodes}
    whole, rows = sizing.domains(spark, str(place))
    fact = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").where("l_linenumber = 1")
    fact.write.mode("overwrite").parquet(str(place / "fewer"))
    (place / "lineitem.parquet").unlink()
    (place / "fewer").rename(place / "lineitem.parquet")
    less, fewer = sizing.domains(spark, str(place))
    assert fewer == fact.count() < rows and less["l_linenumber"] == 1 < whole["l_linenumber"]


def test_sizes_join_the_fact_once_and_candidates_read_the_domains_once(spark, monkeypatch):
    from cubeforge.plans import experiments, method_queries, search_df, sizing

    joins, reads = [], []
    flatten, domains = sizing.flatten, sizing.domains
    monkeypatch.setattr(sizing, "flatten", lambda *a, **k: joins.append(1) or flatten(*a, **k))
    monkeypatch.setattr(search_df, "domains", lambda *a, **k: reads.append(1) or domains(*a, **k))
    state = experiments.initial_state(spark, "/root/testdata/sf0.001", "book")
    assert len(joins) == 1
    own = experiments.base_nodes()
    assert {n: state.size(n) for n in own} == sizing.exact(spark, "/root/testdata/sf0.001", own)
    method_queries.benefit_pairs(spark, "/root/testdata/sf0.001", "count")
    assert len(reads) == 1


def test_domains_are_counted_with_the_sizes_and_parts_of_dates_from_days(spark, tmp_path):
    """Domains by the sizes' keys against plain counts; null dates and the last hour of a year keep the value of the truncated timestamp."""
    import shutil

    from pyspark.sql import functions as F

    from cubeforge.plans import experiments, sizing
    from cubeforge.sources.star import flatten

    place = shutil.copytree("/root/testdata/sf0.001", tmp_path / "sf")
    fact = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").limit(500)
    odd = F.when(F.col("l_linenumber") == 2, F.lit("1995-12-31 23:59:59.9").cast("timestamp_ntz")).when(F.col("l_linenumber") > 2, F.col("l_shipdate"))
    fact.withColumn("l_shipdate", odd).write.parquet(str(place / "odd"))
    (place / "lineitem.parquet").unlink()
    (place / "odd").rename(place / "lineitem.parquet")
    names, own = list(sizing.COARSER), experiments.base_nodes()[:4]
    plain = flatten(spark, str(place), names).select(*[F.xxhash64("d_" + a) for a in names])
    assert sorted(plain.collect()) == sorted(sizing.hashes(spark, str(place), names).collect())
    sizes, values, rows = sizing.sizes_and_domains(spark, str(place), own)
    assert (values, rows) == sizing.domains(spark, str(place)) and sizes == sizing.hashed(spark, str(place), own)


def test_exact_steps_leave_no_rows_on_the_disks_and_one_set_is_dealt_out_at_a_time(spark, monkeypatch):
    """Inside a search over exact sizes the executors' disks hold neither joined nor dealt rows; sizes equal plain counts."""
    import time

    from cubeforge.plans import experiments, sizing

    place, blocks = "/root/testdata/sf0.01", spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    used = lambda: sum(f.length() for f in spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(blocks.getAllFiles()))
    spark._jvm.System.gc()
    before, rows = used(), spark.read.parquet(f"{place}/lineitem.parquet").count()
    monkeypatch.setattr(sizing, "DEALT_BYTES", 0, raising=False)
    with experiments.state_of(spark, place, "exact", "count") as state:
        until = time.monotonic() + 20
        while used() - before > 10 * rows and time.monotonic() < until:
            time.sleep(0.5)
        assert used() - before <= 10 * rows
        own = [*experiments.base_nodes()[:4], node("w16") | node("w10"), node("w03") | node("w17")]
        assert {n: state.size(n) for n in own} == sizing.exact(spark, place, own)


def test_an_empty_fact_has_no_cells(spark, tmp_path):
    import shutil

    from cubeforge.plans import sizing

    for name in ("orders", "customer", "supplier", "part", "nation", "region"):
        shutil.copyfile(f"/root/testdata/sf0.001/{name}.parquet", tmp_path / f"{name}.parquet")
    spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").where("false").write.parquet(str(tmp_path / "lineitem.parquet"))
    assert sizing.hashed(spark, str(tmp_path), [node("w03"), node("w12")]) == {node("w03"): 0, node("w12"): 0}
