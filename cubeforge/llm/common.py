"""What the corpus operators share: reading tables, durable intermediate results, document buckets."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.sources.storage import arrow_rows, discard, stored  # noqa: F401


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crc_bucket(doc_id: Column, modulus: int) -> Column:
    """crc32 of the id written as text, modulo a small number; null ids count as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % F.lit(modulus)


def partitions_for(spark: SparkSession, rows: int, per_partition: int) -> int:
    """So many partitions that each holds a bounded number of rows, never fewer than the session asks for."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // per_partition), 1)


FILTER_BITS = 1 << 26


def filter_place(key: Column) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(FILTER_BITS))


def key_filter(keys: Column, rows: DataFrame, hashed: bool = False) -> np.ndarray:
    """A bitmap of a fixed 8 MB, whatever the input's size, with the places of all keys; it lets through too much, never too little.

    A scan that tests it before a join moves few rows while the keys are few; a full bitmap leaves the join as it was.
    """
    place = (F.pmod(keys, F.lit(FILTER_BITS)) if hashed else filter_place(keys)) + 1
    parts = rows.select(place.alias("p")).groupBy(F.bitmap_bucket_number("p").alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("bits"))
    out = np.zeros(FILTER_BITS // 8, np.uint8)
    for r in parts.toLocalIterator():
        out[(r["k"] - 1) * 4096 : r["k"] * 4096] = np.frombuffer(r["bits"], np.uint8)
    return out


def may_hold(bitmap: np.ndarray, place: np.ndarray) -> np.ndarray:
    return (bitmap[place >> 3] >> (place & 7).astype(np.uint8)) & 1 > 0


def join_classes(rows: DataFrame, named: DataFrame, keys: list[str], size: str) -> DataFrame:
    """`rows` joined to their class in `named` (one row for each value of `keys`, with its number of rows in `size`).

    Classes with more than a thousandth of all rows, of which there are fewer than a thousand, are joined by broadcast, so
    that no task holds a hot class; the others by shuffle.
    """
    total = named.agg(F.sum(size)).first()[0] or 0
    hot = F.broadcast(named.where(F.col(size) * 1000 > total))
    cold = rows.join(hot.select(*keys), keys, "left_anti").join(named.where(F.col(size) * 1000 <= total), keys)
    return rows.join(hot, keys).unionByName(cold)


def is_forest(e: DataFrame) -> bool:
    """Whether each node of the distinct edges (u, v) is a root or has one edge, to a root."""
    ends = e.select(F.col("u").alias("x"), F.lit(1).alias("up"), F.lit(0).alias("root")).unionByName(e.select(F.col("v").alias("x"), F.lit(0).alias("up"), F.lit(1).alias("root")))
    return ends.groupBy("x").agg(F.sum("up").alias("up"), F.max("root").alias("root")).where("up > 1 or up > 0 and root > 0").agg(F.count("*")).first()[0] == 0


def components(edges: DataFrame, label: str) -> DataFrame:
    """(id, component_id) of each node of the undirected edges (a, b), by alternating star contractions.

    Each round is one table in the shared folder, which replaces the last one; nothing is collected, and the rounds
    needed grow with the logarithm of the longest chain. Edges that already name roots need none. Null ends and loops are ignored.
    """
    e = stored(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u > v").distinct(), label)
    while not is_forest(e):
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u")
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u > v").unionByName(low.select("u", F.col("m").alias("v"))).distinct()
        new = stored(small, label)
        discard(e)
        e = new
    ends = e.select(F.col("u").alias("id"), F.col("v").alias("component_id"))
    out = ends.unionByName(ends.select(F.col("component_id").alias("id"), "component_id").distinct())
    out.stored_at = e.stored_at
    return out


def merged(found: DataFrame | None, links: DataFrame, label: str) -> DataFrame:
    """The components `found` (id, component_id) joined by more links (a, b): only roots and new ids are contracted.

    A component keeps its smallest id as its name. `found` is deleted where links join some of it.
    """
    if found is None:
        return components(links, label)
    for end in ("a", "b"):
        named = found.select(F.col("id").alias(end), F.col("component_id").alias("c"))
        links = links.join(named, end, "left").withColumn(end, F.coalesce("c", end)).drop("c")
    across = stored(links.where("a <> b").distinct(), f"{label}-across")
    if across.isEmpty():
        discard(across)
        return found
    roots = components(across, label)
    moved = found.join(roots.select(F.col("id").alias("component_id"), F.col("component_id").alias("to")), "component_id", "left")
    new = roots.join(found, "id", "left_anti")
    out = stored(moved.select("id", F.coalesce("to", "component_id").alias("component_id")).unionByName(new.select("id", "component_id")), f"{label}-found")
    discard(across, roots, found)
    return out


#: Blocks of at most so many sets are compared pair by pair, larger ones are cut by rare shingles first.
SMALL_BLOCK = 16
#: So often each set meets a pivot of one of its blocks.
PIVOTS = 2
#: So many pivots has each cut block at a time; of those at one rank in its blocks a set meets the one that it shares most blocks with.
CUT_PIVOTS = 4
#: So many of a set's first shingles in the order of the cut blocks bound its overlap with another set.
HEAD = 64


def meeting(blocks: DataFrame, label: str) -> DataFrame:
    """(h, id, n, at, p) of the blocks (h, id, n) with more than one set; p is the block's smallest id. One shuffle, written once.

    `at` is the place of h in the set's order, from 1, where the blocks give it; else 1, which bounds nothing.
    """
    w = Window.partitionBy("h")
    at = F.col("at").cast("long") if "at" in blocks.columns else F.lit(1).cast("long").alias("at")
    rows = blocks.select("h", "id", "n", at, F.min("id").over(w).alias("p"), F.max("id").over(w).alias("q"))
    return stored(rows.where("p < q").drop("q"), label)


def clusters(shared: DataFrame, verify: Callable[[DataFrame], DataFrame], sets: DataFrame, label: str, percent: int = 80) -> DataFrame:
    """(id, component_id) of the exact components of all links between ids (long) that share a block `h` of `shared`, made by `meeting`.

    `verify` keeps the true links (a, b) of candidate pairs (a, b); `n` is a set's size, `sets` holds (id, shingles). Each
    set meets one pivot of one of its blocks first, and once more where that left blocks with several components: what the links found hold together needs no further pair, so a large
    group of near copies costs about one pair for each member. Blocks that still hold several components are compared
    pair by pair while they are small. Larger ones hold sets that share something common; their members meet anew by
    their rarest shingles, as counted over these members. Two sets as similar as `percent` share one of the first
    n - ceil(percent n) + 1 in any order, so no link is lost, and what made the blocks large comes last in this order.
    """
    tables = [shared]
    found = None

    def linked(pairs: DataFrame) -> DataFrame:
        pairs = stored(pairs.distinct(), f"{label}-pairs")
        fresh = stored(verify(pairs), f"{label}-links")
        joined = merged(found, fresh, label)
        discard(pairs, fresh)
        return joined

    def settle(rows: DataFrame, pivots: int = 1) -> DataFrame:
        """Rows of `rows` (h, id, n, at) left in mixed blocks after each id met one pivot of one of its blocks, `PIVOTS` times.

        With more `pivots` each block has so many at a time. In cut blocks near copies stand together in most of their
        blocks, beside strangers in a few, so the pivot shared most often is of their kind where the least one is often a stranger.
        """
        nonlocal found
        left = rows
        for turn in range(PIVOTS):
            if found is not None:
                left = mixed(rows, found)
                tables.append(left)
            order = F.xxhash64("id", F.lit(turn)) if turn else F.col("id")
            w = Window.partitionBy("h").orderBy(order).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
            own = F.col("id") if found is None else F.col("c")
            if pivots == 1:
                met = left.select("h", "id", own.alias("c"), F.first("id").over(w).alias("p"), F.first(own).over(w).alias("pc")).where("c <> pc")
                # Of the pivots in its blocks an id meets one; the same for most members of a group.
                met = met.groupBy("id").agg(F.min("p").alias("p"))
            else:
                ranks = range(1, pivots + 1)
                met = left.select("h", "id", own.alias("c"), *(F.nth_value(x, k).over(w).alias(f"{y}{k}") for k in ranks for x, y in ((F.col("id"), "p"), (own, "pc"))))
                met = met.groupBy("id").agg(*(F.mode(F.when(F.col("c") != F.col(f"pc{k}"), F.col(f"p{k}")), True).alias(f"p{k}") for k in ranks))
                met = met.select("id", F.explode(F.array(*(f"p{k}" for k in ranks))).alias("p")).where("p is not null")
            found = linked(met.select(F.col("p").alias("a"), F.col("id").alias("b")))
        left = mixed(rows, found)
        tables.append(left)
        return left

    def mixed(rows: DataFrame, found: DataFrame) -> DataFrame:
        """Rows (h, id, n, at, c) of the blocks with more than one component, and the block's rows."""
        named = rows.join(found, "id", "left").select("h", "id", "n", "at", F.coalesce("component_id", "id").alias("c"))
        several = named.groupBy("h").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.count("*").alias("k")).where("lo <> hi").select("h", "k")
        return stored(named.join(several, "h"), f"{label}-mixed")

    def across(rows: DataFrame, heads: DataFrame | None = None) -> DataFrame:
        """Pairs of a block that can still be similar, the smaller set on the left.

        At the first shingle that two sets share, each has n - at + 1 left, which bounds their overlap. A set whose rest
        cannot reach the overlap with one of its own size meets no larger one here, so what many unlike sets share makes no pairs.
        With `heads` (id, head, last) a pair comes out at the first shingle that both heads share. What of the head that
        ends first is not in the other head is not in the other set either, so the shared ones and the rest after this
        head bound the overlap. Blocks of near copies, which share most shingles, so make pairs of those alike alone.
        """
        if heads is not None:
            rows = rows.join(heads, "id")
        small = rows.where(f"(100 + {percent}) * (n - at + 1) >= 2 * {percent} * n").alias("a")
        b = rows.alias("b")
        rest = F.least(F.col("a.n") - F.col("a.at"), F.col("b.n") - F.col("b.at")) + 1
        # Of two equal sizes the smaller id stands on the left; each side's rest reaches the overlap then, so both orders hold the same pairs.
        sizes = ((F.col("a.n") < F.col("b.n")) | ((F.col("a.n") == F.col("b.n")) & (F.col("a.id") < F.col("b.id")))) & (100 * F.col("a.n") >= percent * F.col("b.n"))
        near = (F.col("a.h") == F.col("b.h")) & (F.col("a.c") != F.col("b.c")) & sizes & ((100 + percent) * rest >= percent * (F.col("a.n") + F.col("b.n")))
        if heads is not None:
            both = F.array_intersect("a.head", "b.head")
            beyond = F.when(F.col("a.last") <= F.col("b.last"), F.col("a.n")).otherwise(F.col("b.n")) - HEAD
            near &= (100 + percent) * (F.size(both) + F.greatest(beyond, F.lit(0))) >= percent * (F.col("a.n") + F.col("b.n"))
            near &= F.coalesce(F.try_element_at(both, F.lit(1)), F.col("a.h")) == F.col("a.h")
        return small.join(b, near).select(F.least("a.id", "b.id").alias("a"), F.greatest("a.id", "b.id").alias("b"))

    left = settle(shared)
    large = left.where(F.col("k") > SMALL_BLOCK)
    if not large.isEmpty():
        each = sets.join(large.select("id", "n").distinct(), "id").select("id", "n", F.explode("shingles").alias("s"))
        often = each.groupBy("s").agg(F.count("*").alias("f")).where("f > 1")
        # A shingle that one member alone has makes no block, but takes its place in the order.
        order = Window.partitionBy("id").orderBy(F.coalesce("f", F.lit(1)), "s")
        placed = each.join(often, "s", "left").withColumn("at", F.row_number().over(order))
        placed = stored(placed.where(f"at <= greatest(n - ceil({percent} * n / 100) + 1, {HEAD})"), f"{label}-placed")
        heads = placed.where(F.col("at") <= HEAD).groupBy("id").agg(
            F.array_sort(F.collect_list(F.when(F.col("f").isNotNull(), F.struct("at", "s")))).alias("head"), F.max(F.struct(F.coalesce("f", F.lit(1)).alias("f"), "s")).alias("last")
        )
        heads = stored(heads.select("id", F.col("head.s").alias("head"), "last"), f"{label}-heads")
        first = placed.where(f"at <= n - ceil({percent} * n / 100) + 1 and f is not null")
        fine = meeting(first.select(F.col("s").alias("h"), "id", "n", "at"), f"{label}-fine")
        discard(placed)
        tables += [fine, heads]
        again = settle(fine, CUT_PIVOTS)
        rest = across(left.where(F.col("k") <= SMALL_BLOCK)).unionByName(across(again, heads))
    else:
        rest = across(left)
    found = linked(rest)
    discard(*tables)
    return found
