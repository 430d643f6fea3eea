"""Sizes of lattice nodes: exact, by ancestor, sketched, dense, by occupancy, sampled; monotone repair and errors."""

from __future__ import annotations

import gc
import itertools
import math
from collections.abc import Iterable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass
from functools import partial, reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.plans.lattice import DETERMINES, AttributeLattice
from cubeforge.plans.workload import LATTICE
from cubeforge.sources.star import flat_sql, flatten, table
from cubeforge.sources.storage import arrow_rows, discard, stored

BATCH = 200


def _columns(node: int) -> list[str]:
    return ["d_" + a for a in LATTICE.canonical(node)]


def exact(spark: SparkSession, sf_dir: str, nodes: Iterable[int]) -> dict[int, int]:
    """Distinct cells, counted widest first: a node that derives from a wider one asked for is counted from its cells.

    All counts are one job. A node without such an ancestor scans only its own columns and joins only its own dimensions.
    """
    nodes = sorted(set(nodes), key=lambda n: (-bin(n).count("1"), n))
    cells: dict[int, DataFrame] = {}
    for n in nodes:
        above = [m for m in cells if LATTICE.derives(n, m) and set(_columns(n)) <= set(_columns(m))]
        source = cells[min(above, key=lambda m: bin(m).count("1"))] if above else flatten(spark, sf_dir, LATTICE.canonical(n))
        cells[n] = source.select(*_columns(n)).distinct()
    counts = [cells[n].agg(F.count("*").alias("points")).select(F.lit(i).alias("i"), "points") for i, n in enumerate(nodes)]
    found = {nodes[r["i"]]: r["points"] for r in reduce(DataFrame.unionByName, counts).collect()} if counts else {}
    return {n: found.get(n, 0) for n in nodes}


#: Attributes by which the fact is dealt out, widest domains first: equal cells of a node that names them lie in one partition.
DEALT_BY = (("o_orderkey",), ("l_partkey",), ("o_custkey",), ("l_suppkey",), ("p_name",), ("ship_day",), ("p_type",), ("supp_nation", "cust_nation"), ("l_discount", "l_quantity"))
#: Rows of the fact that a task counts at once.
DEALT_ROWS = 200_000
#: Bytes up to which several sets of attributes are dealt out in one job.
DEALT_BYTES = 1 << 30


def partitions(spark: SparkSession, rows: int) -> int:
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // DEALT_ROWS))


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _keys(own: list[np.ndarray], nodes: list[list[int]]) -> Iterator[np.ndarray]:
    """The sorted keys of each node (places of its columns) from the mixed hashes of all columns."""
    for n in nodes:
        key = np.zeros(len(own[0]), np.uint64)
        for i in n:
            key += own[i]
        key.sort()
        yield key


def _salts(n: int) -> list[int]:
    return [int(x) for x in np.random.Generator(np.random.PCG64(41)).integers(1, 2**63, n, dtype=np.uint64)]


#: Parts of a date as (the day's attribute, the same value from the day), which costs a fraction of truncating the timestamp.
COARSER = {
    f"{x}_{part}": (f"{x}_day", f)
    for x in ("order", "ship")
    for part, f in {"month": partial(F.trunc, format="month"), "quarter": partial(F.trunc, format="quarter"), "year": F.year}.items()
}


def hashes(spark: SparkSession, sf_dir: str, names: Iterable[str] = LATTICE.names) -> DataFrame:
    """The attributes of every row of the fact as hashes of 64 bits, joined once."""
    fact = table(spark, sf_dir, "lineitem")
    # A table of one row group would be one task; dealt out by the key of its widest join, which then moves it no more.
    fact = fact.drop("l_extendedprice").repartition(partitions(spark, fact.count()), "l_orderkey")
    names = list(names)
    flat = flatten(spark, sf_dir, dict.fromkeys(COARSER.get(a, (a,))[0] for a in names), fact=fact)
    return flat.select(*[F.xxhash64(COARSER[a][1]("d_" + COARSER[a][0]) if a in COARSER else "d_" + a).alias(a) for a in names])


#: Rows of a stored chunk, and distinct hashes up to which a chunk keeps a column as places in a list.
CHUNK_ROWS, LISTED = 32_768, 4096
#: Chunks, or parts of them, that a worker is sent at once.
CHUNKS = 16


@dataclass
class Held:
    """The rows of `hashes` in stored chunks: an attribute is one binary of hashes, or of places in the list beside it.

    `lists` has, sorted, the distinct hashes of each attribute that has few of them, so that its values travel as codes of
    one or two bytes.
    """

    chunks: DataFrame
    rows: int
    lists: dict[str, np.ndarray]


def _gathered(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of `most` or a little more."""
    kept, size = [], 0
    for batch in batches:
        kept.append(batch)
        size += batch.num_rows
        if size >= most:
            yield pa.concat_batches(kept)
            kept, size = [], 0
    if size:
        yield pa.concat_batches(kept)


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for rows in _gathered(batches, CHUNK_ROWS):
        cells, names = [pa.array([rows.num_rows], pa.int32())], ["n_rows"]
        for name, column in zip(rows.schema.names, rows.columns, strict=True):
            coded = column.dictionary_encode()
            if len(coded.dictionary) <= LISTED:
                listed, flat = np.asarray(coded.dictionary).tobytes(), np.asarray(coded.indices).astype(np.uint16)
            else:
                listed, flat = b"", np.asarray(column)
            cells += [pa.array([flat.tobytes()], pa.binary()), pa.array([listed], pa.binary())]
            names += [name, name + "_list"]
        yield pa.RecordBatch.from_arrays(cells, names)


def _lists(chunks: DataFrame, names: list[str]) -> dict[str, np.ndarray]:
    """Distinct hashes of the attributes that each chunk lists, where they fit codes of two bytes."""

    def values(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, a in enumerate(names):
                for cell in batch.column(a + "_list"):
                    v = pa.array(np.frombuffer(cell.as_buffer(), np.int64)) if len(cell.as_buffer()) else pa.array([None], pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(v), i, np.int32)), v], ["i", "v"])

    found = chunks.select(*[a + "_list" for a in names]).mapInArrow(values, "i int, v long").distinct()
    few = found.groupBy("i").agg(F.count("*").alias("n"), F.count("v").alias("listed")).where("n = listed and n <= 65536").select("i")
    out: dict[str, list[int]] = {}
    for r in found.join(F.broadcast(few), "i").collect():
        out.setdefault(names[r["i"]], []).append(r["v"])
    return {a: np.sort(np.array(v, np.int64)) for a, v in out.items()}


@contextmanager
def held(flat: DataFrame) -> Iterator[Held]:
    """The rows of `hashes` stored once while several counts read them; the joins' own files are deleted before the first count."""
    names = flat.columns
    schema = ", ".join(["n_rows int", *(f"{a} binary, {a}_list binary" for a in names)])
    chunks = stored(flat.mapInArrow(_chunks, schema), "fact-rows")
    try:
        with arrow_rows(flat.sparkSession, CHUNKS):
            yield Held(chunks, chunks.agg(F.sum("n_rows")).first()[0] or 0, _lists(chunks, names))
    finally:
        discard(chunks)


def _kind(listed: np.ndarray | None) -> type:
    return np.int64 if listed is None else np.uint8 if len(listed) <= 256 else np.uint16


def _columns_of(batches: Iterator[pa.RecordBatch], names: list[str], lists: dict[str, np.ndarray]) -> Iterator[list[np.ndarray]]:
    """The columns of each chunk: codes in `lists`, or hashes."""

    def column(flat: pa.BinaryScalar, listed: pa.BinaryScalar, own: np.ndarray | None) -> np.ndarray:
        values = np.frombuffer(listed.as_buffer(), np.int64)
        if not len(values):
            return np.frombuffer(flat.as_buffer(), np.int64)
        if own is not None:
            values = np.searchsorted(own, values).astype(_kind(own))
        return values[np.frombuffer(flat.as_buffer(), np.uint16)]

    for batch in batches:
        for r in range(batch.num_rows):
            yield [column(batch.column(a)[r], batch.column(a + "_list")[r], lists.get(a)) for a in names]


def _mixed_columns(columns: list[np.ndarray], listed: list[np.ndarray | None], salts: list[int]) -> list[np.ndarray]:
    def mixed(x: np.ndarray, salt: int) -> np.ndarray:
        return _mixed(x.view(np.uint64) ^ np.uint64(salt))

    return [mixed(x, s) if own is None else mixed(own, s)[x] for x, own, s in zip(columns, listed, salts, strict=True)]


def _dealt(chunks: Iterator[list[np.ndarray]], at: list[int], listed: list[np.ndarray | None], salts: list[int], parts: int) -> Iterator[pa.RecordBatch]:
    """(part, its rows, column after column) with equal values of the columns `at` in one part."""

    def cut(kept: list[list[np.ndarray]]) -> pa.RecordBatch:
        columns = [np.concatenate(c) for c in zip(*kept, strict=True)]
        own = _mixed_columns([columns[i] for i in at], [listed[i] for i in at], [salts[i] for i in at])
        part = (_mixed(sum(own)) % np.uint64(parts)).astype(np.uint16 if parts <= 65536 else np.int64)
        order = np.argsort(part, kind="stable")
        part, columns = part[order], [c[order] for c in columns]
        starts = np.flatnonzero(np.concatenate(([True], part[1:] != part[:-1])))
        blocks = [b"".join(c[a:b].tobytes() for c in columns) for a, b in itertools.pairwise([*starts.tolist(), len(part)])]
        return pa.RecordBatch.from_arrays([pa.array(part[starts].astype(np.int32)), pa.array(blocks, pa.binary())], ["part", "rows"])

    kept, size = [], 0
    for columns in chunks:
        kept.append(columns)
        size += len(columns[0])
        if size >= DEALT_ROWS:
            yield cut(kept)
            kept, size = [], 0
    if size:
        yield cut(kept)


def _undealt(blocks: list[pa.Buffer], kinds: list[type]) -> list[np.ndarray]:
    """The columns of a part's blocks."""
    widths, columns = [np.dtype(k).itemsize for k in kinds], []
    for i, kind in enumerate(kinds):
        rows = [len(b) // sum(widths) for b in blocks]
        columns.append(np.concatenate([np.frombuffer(b, kind, n, n * sum(widths[:i])) for b, n in zip(blocks, rows, strict=True)]))
    return columns


def hashed(spark: SparkSession, sf_dir: str, nodes: Iterable[int], flat: Held | None = None) -> dict[int, int]:
    """Distinct cells of many nodes by keys of 64 bits, of the tables or of `flat`, made by `held`.

    The rows are dealt out once for each set of attributes in `DEALT_BY` that some node names, with those nodes' columns
    alone and few values as codes; a partition then counts its own cells and only counts travel. Sets of more
    than `DEALT_BYTES` are dealt out one after another and their files deleted, so that the disks hold the rows once
    beside the chunks. Nodes that name none of them
    have few cells, whose keys are made distinct in each chunk and then overall.
    """
    nodes = list(dict.fromkeys(nodes))
    if flat is None:
        with held(hashes(spark, sf_dir, sorted(set().union(*(LATTICE.canonical(n) for n in nodes))))) as own:
            return hashed(spark, sf_dir, nodes, own)
    groups: dict[tuple[str, ...], list[int]] = {}
    for n in nodes:
        names = set(LATTICE.canonical(n))
        groups.setdefault(next((d for d in DEALT_BY if set(d) <= names), ()), []).append(n)
    parts, out, jobs = partitions(spark, flat.rows), dict.fromkeys(nodes, 0), []
    for by, own in groups.items():
        counts, size = _counts(flat, by, own, parts, nodes)
        if jobs and jobs[-1][1] + size <= DEALT_BYTES:
            jobs[-1] = (jobs[-1][0].unionByName(counts), jobs[-1][1] + size)
        else:
            jobs.append((counts, size))
    while jobs:
        out |= {nodes[r["i"]]: r["n"] for r in jobs.pop()[0].groupBy("i").agg(F.sum("n").alias("n")).collect()}
        # As in `stored`, the driver's collector lets Spark delete the shuffle files before the next sets are dealt out;
        # Python's own comes first, as it holds the finished job's plan in a cycle.
        gc.collect()
        spark._jvm.System.gc()
    return out


def _counts(flat: Held, by: tuple[str, ...], nodes: list[int], parts: int, every: list[int]) -> tuple[DataFrame, int]:
    """(counts n of the cells of `nodes`, by their place i in `every`; the bytes that are dealt out for them)."""
    names = sorted(set().union(*(LATTICE.canonical(n) for n in nodes)))
    places, salts = [[names.index(a) for a in LATTICE.canonical(n)] for n in nodes], _salts(len(names))
    lists = {a: flat.lists[a] for a in names if a in flat.lists}
    listed, at = [lists.get(a) for a in names], [names.index(a) for a in by]
    kinds, index = [_kind(x) for x in listed], [every.index(n) for n in nodes]

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _dealt(_columns_of(batches, names, lists), at, listed, salts, parts)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[pa.Buffer]] = {}
        for batch in batches:
            for part, rows in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                held.setdefault(part, []).append(rows.as_buffer())
        while held:
            own = _mixed_columns(_undealt(held.popitem()[1], kinds), listed, salts)
            found = [1 + np.count_nonzero(k[1:] != k[:-1]) for k in _keys(own, places)]
            yield pa.RecordBatch.from_arrays([pa.array(index, pa.int32()), pa.array(found, pa.int64())], ["i", "n"])

    def keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for columns in _columns_of(batches, names, lists):
            for i, k in zip(index, _keys(_mixed_columns(columns, listed, salts), places), strict=True):
                k = k[np.concatenate(([True], k[1:] != k[:-1]))]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(k), i, np.int32)), pa.array(k.view(np.int64))], ["i", "k"])

    rows = flat.chunks.select(*names, *(a + "_list" for a in names))
    if by:
        dealt = rows.mapInArrow(deal, "part int, rows binary").repartition(parts, "part")
        return dealt.mapInArrow(count, "i int, n long"), flat.rows * sum(np.dtype(k).itemsize for k in kinds)
    return rows.mapInArrow(keys, "i int, k long").distinct().groupBy("i").agg(F.count("*").alias("n")), 0


def exact_from(cells: DataFrame, nodes: Iterable[int]) -> dict[int, int]:
    """Counts of coarser nodes from an ancestor's cells, which are read instead of the fact."""
    nodes = list(nodes)
    counts = [cells.select(*_columns(n)).distinct().agg(F.count("*").alias("points")).select(F.lit(i).alias("i"), "points") for i, n in enumerate(nodes)]
    return {nodes[r["i"]]: r["points"] for r in reduce(DataFrame.unionByName, counts).collect()}


def sketch(spark: SparkSession, sf_dir: str, nodes: Iterable[int], bits: int = 14) -> dict[int, int]:
    """One mergeable sketch for each node, `BATCH` nodes in a scan; what is shuffled does not grow with the rows."""
    nodes, out = list(dict.fromkeys(nodes)), {}
    for at in range(0, len(nodes), BATCH):
        part = nodes[at : at + BATCH]
        flat = flatten(spark, sf_dir, sorted(set().union(*(LATTICE.canonical(n) for n in part))))
        row = flat.agg(*[F.hll_sketch_estimate(F.hll_sketch_agg(F.xxhash64(*_columns(n)), bits)).alias(f"n{i}") for i, n in enumerate(part)]).first()
        out |= {n: int(row[f"n{i}"]) for i, n in enumerate(part)}
    return out


def domains(spark: SparkSession, sf_dir: str, flat: DataFrame | None = None) -> tuple[dict[str, int], int]:
    """(values of each attribute, rows of the fact), read anew each time, as the tables may have changed, or from `flat`, made by `hashes`."""
    rows = table(spark, sf_dir, "lineitem").count()
    flat = hashes(spark, sf_dir) if flat is None else flat
    values = F.array(*LATTICE.names)
    found = {r["i"]: r["n"] for r in flat.select(F.posexplode(values).alias("i", "v")).distinct().groupBy("i").agg(F.count("v").alias("n")).collect()}
    return {a: found.get(i, 0) for i, a in enumerate(LATTICE.names)}, rows


def sizes_and_domains(spark: SparkSession, sf_dir: str, nodes: Iterable[int]) -> tuple[dict[int, int], dict[str, int], int]:
    """(`hashed` sizes of the nodes, values of each attribute, rows of the fact), counted together from rows joined once."""
    nodes, single = list(nodes), {a: LATTICE.closed[a] for a in LATTICE.names}
    with held(hashes(spark, sf_dir)) as flat:
        found = hashed(spark, sf_dir, [*nodes, *single.values()], flat)
    return {n: found[n] for n in nodes}, {a: found[n] for a, n in single.items()}, table(spark, sf_dir, "lineitem").count()


def dense(node: int, values: dict[str, int], rows: int | None = None) -> int:
    """The product of the attributes' domains, at most `rows` where given."""
    full = math.prod(values[a] for a in LATTICE.canonical(node))
    return full if rows is None else min(full, rows)


def bounded_cells(node: int, values: dict[str, int]) -> int:
    """The dense product with each hierarchy's part capped by the domain of what determines it, so that it grows along derivation."""
    below = {b for direct in DETERMINES.values() for b in direct}

    def part(a: str) -> int:
        if node & LATTICE.bit[a]:
            return values[a]
        return min(values[a], math.prod(part(b) for b in DETERMINES[a]))

    return math.prod(part(a) for a in LATTICE.names if a not in below)


def occupancy(node: int, values: dict[str, int], rows: int, cells: float | None = None) -> int:
    """Expected cells hit by `rows` uniform throws into the dense product, or into so many `cells`."""
    cells = float(dense(node, values) if cells is None else cells)
    return max(1, round(-cells * math.expm1(rows * math.log1p(-1 / cells)))) if cells > 1 else int(rows > 0)


def sampled(spark: SparkSession, sf_dir: str, nodes: Iterable[int], fraction: float = 0.1, seed: int = 7) -> dict[int, int]:
    """First-order scaling: cells seen once in the sample stand for 1 / sqrt(fraction) cells, others for themselves."""
    nodes = list(nodes)
    flat = flatten(spark, sf_dir, sorted(set().union(*(LATTICE.canonical(n) for n in nodes)))).sample(fraction, seed)
    keys = F.array(*[F.xxhash64(F.lit(i), *_columns(n)) for i, n in enumerate(nodes)])
    often = flat.select(F.posexplode(keys).alias("i", "k")).groupBy("i", "k").count()
    found = often.groupBy("i").agg(F.count_if(F.col("count") == 1).alias("once"), F.count("*").alias("all")).collect()
    return {nodes[r["i"]]: round(r["all"] - r["once"] + r["once"] / math.sqrt(fraction)) for r in found}


def repaired(sizes: dict[int, int], rows: int) -> dict[int, int]:
    """Each node at least as large as all that derive from it, and at most the fact."""
    return {n: min(rows, max(s for m, s in sizes.items() if LATTICE.derives(m, n))) for n in sizes}


class SizeBook:
    """Known sizes and a guess for other nodes, together monotone along derivation.

    A guess lies between the largest known node below and the smallest known node above, and is the occupancy estimate
    where that lies between. As known sizes are monotone, so is the whole, which the searches' cuts need.
    """

    def __init__(self, known: dict[int, int], values: dict[str, int], rows: int):
        self.known, self.values, self.rows = repaired(known, rows), values, rows
        self.memo = dict(self.known)

    def __call__(self, node: int) -> int:
        if node not in self.memo:
            low = max((s for m, s in self.known.items() if LATTICE.derives(m, node)), default=0)
            high = min((s for m, s in self.known.items() if LATTICE.derives(node, m)), default=self.rows)
            self.memo[node] = max(low, min(high, occupancy(node, self.values, self.rows, bounded_cells(node, self.values))))
        return self.memo[node]


class MeasuredSizes:
    """Sizes measured on demand, asked for in batches through `prepare` so that a search step costs one scan."""

    def __init__(self, measure, known: dict[int, int] | None = None):
        self.measure, self.known, self.jobs = measure, dict(known or {}), 0

    def prepare(self, nodes: Iterable[int]) -> None:
        new = sorted(set(nodes) - set(self.known))
        if new:
            self.known.update(self.measure(new))
            self.jobs += 1

    def __call__(self, node: int) -> int:
        if node not in self.known:
            self.prepare([node])
        return self.known[node]


def mask_columns(lattice: AttributeLattice = LATTICE) -> list[tuple[str, int, int]]:
    """(attribute, its bit, the mask of all other attributes that determine it)."""
    return [(a, lattice.bit[a], sum(lattice.bit[b] for b in lattice.names if b != a and lattice.closed[b] & lattice.bit[a])) for a in lattice.names]


def _canonical(mask: str, values: dict[str, int]) -> str:
    """SQL for the attributes that a mask names in its canonical form, out of a constant array; interpreted, so plans stay short."""
    every = ", ".join(f"named_struct('b', {b}L, 'd', {d}L, 'n', {float(values.get(a, 1))}D, 'a', '{a}')" for a, b, d in mask_columns())
    return f"filter(array({every}), w_ -> (({mask}) & w_.b) <> 0 and (({mask}) & w_.d) = 0)"


def dense_column(mask: str, values: dict[str, int], rows: int) -> Column:
    """The capped dense size of a mask (SQL text), as one expression without a lookup."""
    return F.expr(f"cast(least(aggregate({_canonical(mask, values)}, 1.0D, (s_, w_) -> s_ * w_.n), {float(rows)}D) as long)")


def key_column(mask: str) -> Column:
    """The canonical attributes of a mask (SQL text), joined by commas."""
    return F.expr(f"array_join(transform({_canonical(mask, {})}, w_ -> w_.a), ',')")


#: SQL common table `attrs`: one row with the attributes as a list of structures and the fact's rows.
ATTRS_SQL = (
    "dom as materialized (select ["
    + ", ".join(f"count(distinct d_{a})" for a in LATTICE.names)
    + f"] as n, count(*) as total from ({flat_sql(LATTICE.names)})), attrs as materialized (select list(struct_pack(a := a, b := b, d := d, n := cast(n[i] as double)) order by i) as l, any_value(total) as total from dom, (values "
    + ", ".join(f"({i}, '{a}', {b}::bigint, {d}::bigint)" for i, (a, b, d) in enumerate(mask_columns(), 1))
    + ") v(i, a, b, d))"
)


def size_sql(mask: str, cap: bool = True) -> str:
    """SQL for the dense size of a mask; `attrs` must be in scope."""
    full = f"coalesce(list_product(list_transform(list_filter(l, lambda w_: ({mask} & w_.b) <> 0 and ({mask} & w_.d) = 0), lambda w_: w_.n)), 1)"
    return f"cast(least({full}, total) as bigint)" if cap else full


def key_sql(mask: str) -> str:
    return f"array_to_string(list_transform(list_filter(l, lambda w_: ({mask} & w_.b) <> 0 and ({mask} & w_.d) = 0), lambda w_: w_.a), ',')"
