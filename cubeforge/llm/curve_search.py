"""Approximate nearest neighbours by shifted space-filling curves.

Each curve projects the vectors by its own random rotation onto `DIMS` axes, shifts them, and orders them by Hilbert
key; Spark range-partitions that order, whose ranks cut it into blocks. A query meets its own block and as many blocks on
each side as a sample of queries needs, in lanes of several blocks: the exact neighbours of `SAMPLE` queries are found in one scan, their blocks
tell the recall of every window, and the cheapest window with a recall of `AIM` is taken. Where no window is cheaper than
one that holds the whole order, all rows are compared on one curve. Blocks are bounded, so memory is; only queries are
copied to neighbouring blocks. The hits of all curves are merged and ranked by the exact inner product in double
precision. Equal vectors collapse to their `k + 1` smallest ids before, so that copies neither fill a window nor skew a
block, and come back after ranking. Vectors null, zero or not finite take no part; rows that repeat an id count once. An
empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.common import stored, table

CURVES, DIMS, BITS, BLOCK, SAMPLE, AIM = 8, 8, 6, 1500, 200, 0.95
#: Lanes of blocks that a window is scanned in, and the blocks that a lane holds at most, which bounds a task's memory.
LANES, WIDEST = 8, 32


def hilbert(x: np.ndarray, bits: int = BITS) -> np.ndarray:
    """The Hilbert index of each row of non-negative integers below 2**bits, by Gray-code exchange over the axes."""
    x = x.astype(np.int64).T.copy()
    n = len(x)
    for level in range(bits - 1, 0, -1):
        q, p = 1 << level, (1 << level) - 1
        for i in range(n):
            on = (x[i] & q) > 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & p)
            x[0] ^= np.where(on, p, swap)
            x[i] ^= swap
    for i in range(1, n):
        x[i] ^= x[i - 1]
    t = np.zeros_like(x[0])
    for level in range(bits - 1, 0, -1):
        t ^= np.where(x[n - 1] & (1 << level), (1 << level) - 1, 0)
    x ^= t
    key = np.zeros_like(x[0])
    for level in range(bits - 1, -1, -1):
        for i in range(n):
            key = (key << 1) | ((x[i] >> level) & 1)
    return key


def curve_keys(v: np.ndarray, curve: int, limit: float) -> np.ndarray:
    rng = np.random.default_rng(1000 + curve)
    turn = np.linalg.qr(rng.standard_normal((v.shape[1], v.shape[1])))[0][:, :DIMS]
    spread = 3 * limit / np.sqrt(v.shape[1])
    unit = (v @ turn / spread + 1) / 2 * 0.8 + rng.random(turn.shape[1]) * 0.2
    return hilbert(np.clip(unit * (1 << BITS), 0, (1 << BITS) - 1))


def blocks_of(key: np.ndarray, ids: np.ndarray, cuts: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """The block of each (key, id), given the first (key, id) of every block in order."""
    keys, first = cuts
    low, high = np.searchsorted(keys, key, "left"), np.searchsorted(keys, key, "right")
    out = high.copy()
    for i in np.flatnonzero(low < high):
        out[i] = low[i] + np.searchsorted(first[low[i] : high[i]], ids[i], "right")
    return out - 1


def window(own: np.ndarray, near: np.ndarray, blocks: int) -> tuple[int, int]:
    """(curves, blocks on each side) of the cheapest window that reaches `AIM` of the sampled pairs.

    `own` and `near` are the blocks of the pairs' ends by (pair, curve), `blocks` how many there are on a curve. A window
    that holds the whole order is exact and needs one curve.
    """
    gap = np.abs(own - near)
    best = (blocks, 1, max(blocks - 1, 0))
    for curves in range(1, gap.shape[1] + 1):
        at = np.sort(gap[:, :curves].min(axis=1)) if len(gap) else np.zeros(1, np.int64)
        side = max(int(at[int(np.ceil(AIM * len(at))) - 1]), 1)
        best = min(best, (curves * min(2 * side + 1, blocks), curves, side))
    return best[1], best[2]


def lane_width(side: int, blocks: int) -> int:
    """Blocks scanned together: a window's hits are merged in a lane, so that a query gets one list from each lane and not from each block."""
    return min(-(-min(2 * side + 1, blocks) // LANES), WIDEST)


def search(vectors: DataFrame, every: int = 20, k: int = 20) -> DataFrame:
    """(query_id, rank, vec_id, score) for the rows whose vec_id is divisible by `every`."""
    e = F.transform("embedding", lambda x: x.cast("double"))
    rows = vectors.where("vec_id is not null and embedding is not null").select(F.col("vec_id").cast("long").alias("vec_id"), e.alias("v"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    rows = rows.where(fine).withColumn("sig", F.sha2(F.concat_ws(",", F.transform("v", lambda x: (x + 0.0).cast("string"))), 256))
    rows = stored(rows.dropDuplicates(["vec_id"]), "vectors")
    # The smallest ids of each vector, in salted steps: no group holds more than the salts' short lists.
    short = F.slice(F.array_sort(F.collect_set("vec_id")), 1, k + 1)
    salted = rows.groupBy("sig", (F.xxhash64("vec_id") % 4096).alias("salt")).agg(short.alias("ids"))
    copies = salted.groupBy("sig").agg(F.slice(F.array_sort(F.flatten(F.collect_list("ids"))), 1, k + 1).alias("ids"))
    copies = stored(copies.withColumn("rep", F.col("ids")[0]), "copies")
    wanted = rows.where(F.col("vec_id") % every == 0).select("vec_id", "sig").join(copies.select("sig", "rep"), "sig").select("vec_id", "rep")
    asked = wanted.select(F.col("rep").alias("q")).distinct()
    own = rows.join(copies.select(F.col("rep").alias("vec_id")), "vec_id").join(asked, F.col("vec_id") == F.col("q"), "left").select("vec_id", "v", F.col("q").isNotNull().alias("asks"))
    own = stored(own, "distinct-vectors")
    top = own.agg(F.max(F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x))), F.count("*"), F.max(F.size("v"))).first()
    limit, count = top[0] or 1.0, top[1]

    def keys(ids: np.ndarray, v: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        # One more axis makes all vectors equally long, so that nearness on the curve follows the inner product.
        v = np.column_stack([v, np.sqrt(np.maximum(limit**2 - (v * v).sum(axis=1), 0))])
        for c in range(CURVES):
            yield c, np.int64(c << 48) + curve_keys(v, c, limit)

    def keyed(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            for _, key in keys(p["vec_id"].to_numpy(), np.stack(p["v"].to_numpy())):
                yield pd.DataFrame({"key": key, "vec_id": p["vec_id"].to_numpy()})

    def placed(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        at = 0
        for p in parts:
            yield p.assign(pos=np.arange(at, at + len(p)))
            at += len(p)

    parts = max(1, -(-count * CURVES // 400_000))
    order = own.mapInPandas(keyed, "key long, vec_id long").repartitionByRange(parts, "key", "vec_id").sortWithinPartitions("key", "vec_id")
    order = stored(order.mapInPandas(placed, "key long, vec_id long, pos long").withColumn("part", F.spark_partition_id()), "order")
    sizes = {r["part"]: (r["low"], r["n"]) for r in order.groupBy("part").agg(F.min(F.struct("key", "vec_id")).alias("low"), F.count("*").alias("n")).collect()}
    offset, before = {}, 0
    for part in sorted(sizes, key=lambda x: tuple(sizes[x][0])):
        offset[part], before = before, before + sizes[part][1]
    # Each curve has all the rows, so a rank in the whole order is one on the curve as well.
    shift = F.coalesce(*[F.when(F.col("part") == k, F.lit(o)) for k, o in offset.items()]) if len(offset) < 50 else F.create_map(*[F.lit(x) for kv in offset.items() for x in kv])[F.col("part")]
    first = order.where((shift + F.col("pos")) % max(count, 1) % BLOCK == 0).orderBy("key", "vec_id").select("key", "vec_id").collect() if count else []
    cuts = np.array([r["key"] for r in first], np.int64), np.array([r["vec_id"] for r in first], np.int64)
    blocks = -(-count // BLOCK)

    asks = own.where("asks").orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).select("vec_id", "v").collect()
    sample = np.array([r["vec_id"] for r in asks], np.int64), np.array([r["v"] for r in asks], float)

    def top_hits(q: np.ndarray, a: np.ndarray, ids: np.ndarray, v: np.ndarray) -> pd.DataFrame:
        score = a @ v.T
        n = min(k + 1, len(ids))
        best = np.argpartition(-score, n - 1, axis=1)[:, :n]
        return pd.DataFrame({"q": np.repeat(q, n), "rep": ids[best].ravel(), "score": np.take_along_axis(score, best, 1).ravel()})

    def exact_hits(rows: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in rows:
            v = np.stack(p["v"].to_numpy())
            hits = top_hits(*sample, p["vec_id"].to_numpy(), v)
            at = pd.Index(p["vec_id"]).get_indexer(hits["rep"])
            yield hits.assign(v=list(v[at]))

    curves, side = 1, 0
    if asks and blocks > 1:
        true = own.mapInPandas(exact_hits, "q long, rep long, score double, v array<double>").groupBy("q").agg(F.slice(F.sort_array(F.collect_list(F.struct("score", "rep", "v")), asc=False), 1, k + 1).alias("l"))
        pairs = [(r["q"], h["rep"], h["v"]) for r in true.collect() for h in r["l"] if h["rep"] != r["q"]]
        q, rep = np.array([x[0] for x in pairs], np.int64), np.array([x[1] for x in pairs], np.int64)
        vq = sample[1][pd.Index(sample[0]).get_indexer(q)]
        place = lambda ids, v: np.column_stack([blocks_of(key, ids, cuts) for _, key in keys(ids, v)])
        curves, side = window(place(q, vq), place(rep, np.array([x[2] for x in pairs])), blocks)

    width = max(lane_width(side, blocks), 1)
    lanes = -(-blocks // width)

    def dealt(rows: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in rows:
            for c, key in keys(p["vec_id"].to_numpy(), np.stack(p["v"].to_numpy())):
                if c == curves:
                    break
                at = blocks_of(key, p["vec_id"].to_numpy(), cuts) - c * blocks
                yield p[["vec_id", "v"]].assign(block=c * lanes + at // width, asks=False)
                ask = p["asks"].to_numpy()
                low, high = np.maximum(at - side, 0) // width, np.minimum(at + side, blocks - 1) // width
                for step in range(int((high - low).max()) + 1 if len(p) else 0):
                    ok = ask & (low + step <= high)
                    if ok.any():
                        yield p.loc[ok, ["vec_id", "v"]].assign(block=c * lanes + (low + step)[ok], asks=True)

    def scan(p: pd.DataFrame) -> pd.DataFrame:
        ask = p["asks"].to_numpy()
        ids, v = p["vec_id"].to_numpy(), np.stack(p["v"].to_numpy())
        q, a, own_ids, own_v = ids[ask], v[ask], ids[~ask], v[~ask]
        many = max(1, 500 * BLOCK // max(len(own_ids), 1))
        found = [top_hits(q[i : i + many], a[i : i + many], own_ids, own_v) for i in range(0, len(q), many)]
        return pd.concat(found) if found and (~ask).any() else pd.DataFrame({"q": [], "rep": [], "score": []}).astype({"q": "int64", "rep": "int64"})

    near = own.mapInPandas(dealt, "vec_id long, v array<double>, block long, asks boolean").groupBy("block").applyInPandas(scan, "q long, rep long, score double")
    near = near.groupBy("q", "rep").agg(F.max("score").alias("score"))
    # All found pairs are few for a query (at most curves x (k + 1) x lanes of a window); expand copies, drop the query, rank exactly.
    lists = near.groupBy("q").agg(F.slice(F.sort_array(F.collect_list(F.struct("score", (-F.col("rep")).alias("m"))), asc=False), 1, 2 * k + 2).alias("l"))
    cand = lists.select("q", F.explode("l").alias("c")).select("q", (-F.col("c.m")).alias("rep"))
    cand = cand.join(own.select(F.col("vec_id").alias("q"), F.col("v").alias("a")), "q").join(own.select(F.col("vec_id").alias("rep"), F.col("v").alias("b")), "rep")
    exact = F.aggregate(F.zip_with("a", "b", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    cand = cand.select("q", "rep", exact.alias("score")).join(copies.select("rep", "ids"), "rep")
    full = cand.groupBy("q").agg(F.flatten(F.collect_list(F.transform("ids", lambda i: F.struct((-F.col("score")).alias("m"), i.alias("vec_id"))))).alias("all"))
    out = wanted.join(full, wanted["rep"] == full["q"]).select(F.col("vec_id").alias("query_id"), F.expr(f"slice(array_sort(filter(all, x -> x.vec_id <> vec_id)), 1, {k})").alias("l"))
    ranked = out.select("query_id", F.posexplode("l").alias("p", "c"))
    return ranked.select("query_id", (F.col("p") + 1).cast("int").alias("rank"), F.col("c.vec_id").alias("vec_id"), (-F.col("c.m")).alias("score"))


def op4_curve_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"))
