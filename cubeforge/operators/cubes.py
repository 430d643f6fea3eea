"""Cubes with mergeable measures: built from the warehouse, rolled up, stored, routed to, answered from, refreshed.

A cube holds partial measures (exact decimal sums, counts, extremes), so that it can be rolled up and merged with a
delta; finalisers turn them into results. A distinct count is no partial measure: its key becomes a dimension.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.plans.lattice import AttributeLattice
from cubeforge.plans.search import State
from cubeforge.plans.workload import LATTICE, QUERIES, RAW, node
from cubeforge.sources.star import EXPRESSIONS, RELATIONS, flatten, table
from cubeforge.sources.storage import place_for

#: Raw columns of the fact that may act as the key of a distinct count, and the attribute that carries them.
DISTINCT_KEYS = {"l_orderkey": "o_orderkey", "l_suppkey": "l_suppkey"}


@dataclass(frozen=True)
class Measure:
    """`partial` aggregates raw rows, `merge` aggregates partials, `final` reads the merged column `{0}`."""

    name: str
    partial: str
    merge: str
    final: str
    key: str | None = None


def measure(name: str, expression: str) -> Measure:
    if m := re.fullmatch(r"count\(distinct (\w+)\)", expression):
        return Measure(name, "", "", f"count(distinct d_{DISTINCT_KEYS[m[1]]})", DISTINCT_KEYS[m[1]])
    if m := re.fullmatch(r"cast\((sum\(.*\)) as double\)", expression):
        return Measure(name, m[1], "sum", "cast({0} as double)")
    kind = re.match(r"(\w+)\(", expression)[1]
    return Measure(name, expression, {"count": "sum", "sum": "sum", "min": "min", "max": "max"}[kind], "{0}")


@dataclass(frozen=True)
class CubeSpec:
    """Attributes (all those that the served queries name) and partial measures of one cube."""

    attrs: tuple[str, ...]
    measures: tuple[Measure, ...]

    @property
    def mask(self) -> int:
        return LATTICE.closure(self.attrs)


def derive_cube(grouping: Iterable[str], filters: Iterable[str], measures: dict[str, str]) -> CubeSpec:
    """The cube of a query: what it groups by and what its parametrised filters name become dimensions, aggregates become measures."""
    attrs = dict.fromkeys([*grouping, *filters])
    found = [measure(n, e) for n, e in measures.items()]
    attrs |= dict.fromkeys(m.key for m in found if m.key)
    return CubeSpec(tuple(attrs), tuple(m for m in found if not m.key))


def spec_of(queries: Iterable[str]) -> CubeSpec:
    """One cube that answers several of the frequent queries; measures carry their query's name."""
    attrs: dict[str, None] = {}
    measures: dict[str, Measure] = {}
    for q in queries:
        own = derive_cube(QUERIES[q][0], (), QUERIES[q][1])
        attrs |= dict.fromkeys(own.attrs)
        for m in own.measures:
            measures.setdefault(m.partial + m.merge, Measure(f"{q}_{m.name}", m.partial, m.merge, m.final))
    return CubeSpec(tuple(attrs), tuple(measures.values()))


def _needs(spec: CubeSpec) -> tuple[list[str], list[str]]:
    text = " ".join(m.partial for m in spec.measures)
    extra, relations = [c for c in RAW if c in text], []
    for column, r in (("p_retailprice", "p"), ("o_orderpriority", "o")):
        if column in text:
            extra.append(column)
            relations.append(r)
    return extra, relations


def from_warehouse(spark: SparkSession, sf_dir: str, spec: CubeSpec, fact: DataFrame | None = None) -> DataFrame:
    """The cube's cells with partial measures.

    Where only part and supplier attributes are joined and measures read the fact alone, the fact is aggregated by its
    foreign keys before the joins: the joins then move cells instead of fact rows. Partial aggregation precedes every shuffle.
    """
    extra, relations = _needs(spec)
    reached = {EXPRESSIONS[a][0] for a in spec.attrs} | set(relations)
    keys = {"p": "l_partkey", "s": "l_suppkey", "sn": "l_suppkey", "sr": "l_suppkey"}
    if relations or not reached - {"l"} or not reached <= {"l", *keys}:
        flat = flatten(spark, sf_dir, spec.attrs, extra, relations, fact)
        return flat.groupBy(*["d_" + a for a in spec.attrs]).agg(*[F.expr(m.partial).alias(m.name) for m in spec.measures] or [F.count("*").alias("n_cells")])
    own = [a for a in spec.attrs if EXPRESSIONS[a][0] == "l"]
    foreign = sorted({keys[r] for r in reached - {"l"}})
    base = table(spark, sf_dir, "lineitem") if fact is None else fact
    first = base.groupBy(*foreign, *[F.expr(EXPRESSIONS[a][1]).alias("d_" + a) for a in own]).agg(*[F.expr(m.partial).alias(m.name) for m in spec.measures] or [F.count("*").alias("n_cells")])
    need: set[str] = set()
    for rel in reached - {"l"}:
        while rel != "l":
            need.add(rel)
            rel = RELATIONS[rel][0]
    for rel, (_, name, (left, right), renames) in RELATIONS.items():
        if rel in need:
            first = first.join(table(spark, sf_dir, name).withColumnsRenamed(renames), F.col(left) == F.col(right))
    rest = [F.expr(EXPRESSIONS[a][1]).alias("d_" + a) for a in spec.attrs if a not in own]
    return merged(first.select(*["d_" + a for a in own], *rest, *[m.name for m in spec.measures], *([] if spec.measures else ["n_cells"])), spec)


def merged(cells: DataFrame, spec: CubeSpec, attrs: Iterable[str] | None = None) -> DataFrame:
    """Cells re-aggregated over `attrs` of the cube: roll-up, and the union of old and new cells made one."""
    keys = ["d_" + a for a in (spec.attrs if attrs is None else attrs)]
    aggs = [F.expr(f"{m.merge}({m.name})").alias(m.name) for m in spec.measures] or [F.sum("n_cells").alias("n_cells")]
    return cells.groupBy(*keys).agg(*aggs)


def answer(cells: DataFrame, spec: CubeSpec, query: str) -> DataFrame:
    """A frequent query's result from the cells of a cube that covers it; names are those of the query."""
    attrs, measures = QUERIES[query]
    have = {m.partial + m.merge: m.name for m in spec.measures}
    aggs = []
    for n, e in measures.items():
        m = measure(n, e)
        aggs.append(F.expr(m.final if m.key else m.final.format(f"{m.merge}({have[m.partial + m.merge]})")).alias(n))
    return cells.groupBy(*["d_" + a for a in attrs]).agg(*aggs).withColumnsRenamed({"d_" + a: a for a in attrs})


def assignment(state: State) -> dict[int, list[str]]:
    """Cube -> the frequent queries it answers."""
    out: dict[int, list[str]] = {}
    for q in QUERIES:
        out.setdefault(state.answering(node(q)), []).append(q)
    return out


def apply_delta(cells: DataFrame, delta: DataFrame, spec: CubeSpec) -> DataFrame:
    """Refresh: old cells and the delta's cells become one set of cells; the warehouse is not read again."""
    return merged(cells.unionByName(delta), spec)


class CubeCatalog:
    """Stored cubes with what they can answer; entries are rows of a small JSON table beside the cubes."""

    def __init__(self, spark: SparkSession, sf_dir: str, place: str | None = None, lattice: AttributeLattice = LATTICE):
        self.spark, self.sf_dir, self.lattice = spark, sf_dir, lattice
        self.place = place or place_for(spark, "catalog")
        self.entries: dict[int, dict] = {}

    def materialise(self, mask: int, queries: list[str]) -> DataFrame:
        """Build one cube, sort it within files by its leading dimension for skipping, and register it with its points."""
        spec = spec_of(queries)
        path = f"{self.place}/cube-{len(self.entries)}"
        lead = "d_" + spec.attrs[0]
        from_warehouse(self.spark, self.sf_dir, spec).sortWithinPartitions(lead).write.mode("overwrite").parquet(path)
        cells = self.spark.read.parquet(path)
        self.entries[mask] = {"mask": mask, "name": self.lattice.key(mask), "queries": queries, "points": cells.count(), "path": path}
        return cells

    def materialise_schema(self, state: State) -> None:
        for mask, queries in sorted(assignment(state).items()):
            self.materialise(mask, queries)

    def route(self, query: str) -> dict | None:
        """The smallest stored cube that covers the query's attributes and measures; None sends it to the warehouse."""
        want = spec_of([query])
        fit = []
        for e in self.entries.values():
            have = spec_of(e["queries"])
            if set(want.attrs) <= set(have.attrs) and {m.partial for m in want.measures} <= {m.partial for m in have.measures}:
                fit.append(e)
        return min(fit, key=lambda e: (e["points"], e["name"]), default=None)

    def answer(self, query: str) -> DataFrame:
        entry = self.route(query)
        if entry is None:
            spec = spec_of([query])
            return answer(from_warehouse(self.spark, self.sf_dir, spec), spec, query)
        return answer(self.spark.read.parquet(entry["path"]), spec_of(entry["queries"]), query)

    def table(self) -> DataFrame:
        rows = [(e["name"], e["mask"], json.dumps(e["queries"]), e["points"], e["path"]) for e in self.entries.values()]
        return self.spark.createDataFrame(rows, "name string, mask long, queries string, points long, path string")

    def save(self) -> str:
        path = f"{self.place}/catalog"
        self.table().coalesce(1).write.mode("overwrite").json(path)
        return path

    @classmethod
    def load(cls, spark: SparkSession, sf_dir: str, place: str) -> CubeCatalog:
        out = cls(spark, sf_dir, place)
        for r in spark.read.schema("name string, mask long, queries string, points long, path string").json(f"{place}/catalog").collect():
            out.entries[r["mask"]] = {"mask": r["mask"], "name": r["name"], "queries": json.loads(r["queries"]), "points": r["points"], "path": r["path"]}
        return out
