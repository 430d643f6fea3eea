"""Exact removal of byte strings of `width` bytes that start in more than one place.

Each window of a text names an anchor: the smallest hash among its 32-byte pieces. Equal windows name equal anchors, so
that the windows of one anchor meet in one shard and no shard has to ask another; windows next to each other that name
one anchor form a run, its context. Anchors that stand once are done. Equal contexts, told by a hash of their bytes and their
length, collapse, and every window of a context seen twice repeats. The distinct contexts of a shard get a suffix array
by refinement: suffixes are sorted by their first eight bytes, then groups not yet single are sorted by the
ranks of the pieces that follow, until `width` bytes count. A group's rank is its first place in the array. Suffixes
of one group share `width` bytes; a Kasai pass, a sequential loop, would tell longer prefixes that nothing here needs.

Null counts as empty. Each row is a text of its own, also where ids or texts repeat. Texts shorter than `width` stay whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm import textscan as ts
from cubeforge.llm.common import FILTER_BITS, discard, join_classes, key_filter, may_hold, stored, table

PIECE, SHARD_BYTES, BLOCK = 32, 1 << 20, 1 << 20


def anchor_runs(off: np.ndarray, raw: np.ndarray, width: int) -> tuple[np.ndarray, ...]:
    """(text, anchor, hash of the context, first byte in `raw`, bytes, whether the anchor stands in it again) of each run of windows.

    Runs are those of the texts that `off` delimits in `raw`.
    """
    n, piece = len(raw), min(PIECE, width)
    if n < width:
        z = np.zeros(0, np.int64)
        return z, z.astype(np.uint64), z.astype(np.uint64), z, z, z.astype(bool)
    up, down = ts.powers(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum(ts.BYTE_VALUE[raw] * up[:n], out=total[1:])
    pieces = ts.mix((total[piece:] - total[:-piece]) * down[: n - piece + 1])
    least, span, reach = pieces, 1, width - piece + 1
    while span < reach:
        step = min(span, reach - span)
        least = np.minimum(least[:-step], least[step:])
        span += step
    # A window lies inside one text; windows across a border are none.
    edge = np.zeros(n + 1, np.int64)
    long = np.diff(off) >= width
    np.add.at(edge, off[:-1][long], 1)
    np.add.at(edge, off[1:][long] - width + 1, -1)
    inside = np.cumsum(edge)[: len(least)] > 0
    new = np.concatenate(([True], (least[1:] != least[:-1]) | ~inside[:-1]))
    new[off[:-1][long]] = True
    first = np.flatnonzero(inside & new)
    stops = np.flatnonzero(inside & np.concatenate((new[1:] | ~inside[1:], [True])))
    end = stops + width
    size = end - first
    sig = ts.mix((total[end] - total[first]) * down[first] + size.astype(np.uint64))
    if not len(first):
        return first, least[first], sig, first, size, np.zeros(0, bool)
    inner = size - piece + 1
    heads = np.cumsum(inner) - inner
    same = pieces[np.arange(inner.sum()) + np.repeat(first - heads, inner)] == np.repeat(least[first], inner)
    twice = np.add.reduceat(same.astype(np.int32), heads) > 1
    return np.searchsorted(off, first, side="right") - 1, least[first], sig, first, size, twice


def suffix_order(raw: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(suffix array, rank of each place) by the first `width` bytes; places with equal bytes have one rank, their first place in the array.

    The end sorts first. Ranks of several pieces are packed into one sort key, three while they fit.
    """
    n, depth = len(raw), min(8, width)
    padded = np.concatenate((raw, np.zeros(8, np.uint8))).astype(np.uint64)
    key = np.zeros(n, np.uint64)
    for k in range(depth):
        key = (key << ts.U(8)) | padded[k : k + n]
    order, rank = np.argsort(key), np.empty(n, np.int64)
    slots, keys = np.arange(n), key[order]
    bits = max(1, int(n).bit_length())
    ways = 3 if 3 * bits <= 63 else 2
    while True:
        who = order[slots]
        fresh = np.concatenate(([True], keys[1:] != keys[:-1]))
        rank[who] = np.maximum.accumulate(np.where(fresh, slots, 0))
        slots = slots[~(fresh & np.concatenate((fresh[1:], [True])))]
        if depth >= width or not len(slots):
            return order, rank
        reach = min(ways * depth, width) - depth
        who = order[slots]
        keys = rank[who]
        for offset in (reach // 2, reach)[3 - ways :]:
            after = who + offset
            keys = (keys << bits) | np.where(after < n, rank[np.minimum(after, n - 1)] + 1, 0)
        by = np.argsort(keys)
        order[slots], keys = who[by], keys[by]
        depth += reach


def repeated_windows(contexts: list[bytes], width: int) -> list[list[int]]:
    """For each distinct context its windows that occur again, as flat list of first and last places of runs."""
    raw = np.frombuffer(b"".join(contexts), np.uint8)
    ends = np.cumsum([len(c) for c in contexts])
    starts = np.concatenate(([0], ends[:-1]))
    _, rank = suffix_order(raw, width)
    edge = np.zeros(len(raw) + 1, np.int64)
    np.add.at(edge, starts, 1)
    np.add.at(edge, ends - width + 1, -1)
    valid = np.cumsum(edge)[:-1] > 0
    count = np.bincount(rank[valid], minlength=len(raw))
    turn = np.diff(np.concatenate(([0], (valid & (count[rank] > 1)).astype(np.int8), [0])))
    lo, hi = np.flatnonzero(turn == 1), np.flatnonzero(turn == -1) - 1
    at = np.searchsorted(starts, lo, side="right") - 1
    flat = np.column_stack((lo - starts[at], hi - starts[at])).ravel()
    return [part.tolist() for part in np.split(flat, 2 * np.searchsorted(at, np.arange(1, len(contexts))))]


def keyed(docs: DataFrame) -> DataFrame:
    """(k, t, doc_id, raw): hashes of id and text name a row; rows equal in both are alike in all that follows."""
    raw = F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary")
    return docs.select(F.xxhash64("doc_id").alias("k"), F.xxhash64(raw).alias("t"), "doc_id", raw.alias("raw"))


def contexts_of(texts: DataFrame, width: int) -> DataFrame:
    """(k, t, h, sig, lo, size, twice) of each run; a long text is read in blocks that overlap by a window, where a run may end."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in ts.slices(batches, "raw", BLOCK):
            off, raw = ts.buffers(part.column("raw"))
            blocks = [(off, raw, 0)]
            if len(raw) > 2 * BLOCK:
                blocks = ((np.array([0, min(BLOCK + width - 1, len(raw) - at)]), raw[at : at + BLOCK + width - 1], at) for at in range(0, len(raw), BLOCK))
            for bounds, piece, at in blocks:
                who, h, sig, lo, size, twice = anchor_runs(bounds, piece, width)
                if len(who):
                    own = pa.array(who)
                    columns = [part.column("k").take(own), part.column("t").take(own), pa.array(ts.signed(h)), pa.array(ts.signed(sig)), pa.array((lo - bounds[who] + at).astype(np.int32)), pa.array(size.astype(np.int32)), pa.array(twice)]
                    yield pa.RecordBatch.from_arrays(columns, ["k", "t", "h", "sig", "lo", "size", "twice"])

    return texts.select("k", "t", "raw").mapInArrow(run, "k long, t long, h long, sig long, lo int, size int, twice boolean")


def repeats(docs: DataFrame, width: int = 200) -> tuple[DataFrame, DataFrame]:
    """(keyed rows, spans (k, t, lo, hi) whose bytes repeat elsewhere)."""
    spark, texts, key = docs.sparkSession, keyed(docs), ["h", "sig", "size"]
    found = stored(contexts_of(texts, width), "anchors")
    often = found.groupBy("h").agg(F.count("*").alias("n"), F.max("twice").alias("twice")).where("n > 1 or twice")
    bitmap = spark.sparkContext.broadcast(key_filter(F.col("h"), often, hashed=True))

    def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(may_hold(bitmap.value, np.asarray(b.column("h")) % FILTER_BITS)))

    ctx = stored(found.mapInArrow(met, found.schema), "contexts")
    discard(found)
    kinds = stored(ctx.groupBy(*key).agg(F.count("*").alias("n"), F.max("twice").alias("twice"), F.min(F.struct("k", "t", "lo")).alias("one")), "context-kinds")
    shared = kinds.groupBy("h").agg(F.count("*").alias("several"), F.max("twice").alias("twice"), F.sum("size").alias("bytes")).where("several > 1 or twice")
    shared = stored(shared, "shared-anchors")
    shards = max(1, -(-(shared.agg(F.sum("bytes")).first()[0] or 0) // SHARD_BYTES))
    todo = kinds.join(shared.select("h"), "h").select(*key, "one.k", "one.t", "one.lo")
    # Rows equal in id and text give one text each, so that a context is read once.
    bodies = texts.select("k", "t", "raw").groupBy("k", "t").agg(F.first("raw").alias("raw"))
    todo = bodies.join(todo, ["k", "t"]).select(*key, F.expr("substring(raw, lo + 1, size)").alias("bytes"), F.pmod(F.xxhash64("h"), F.lit(shards)).alias("shard"))

    def shard(p: pd.DataFrame) -> pd.DataFrame:
        out = pd.DataFrame({"h": p["h"], "sig": p["sig"], "size": p["size"], "part": repeated_windows(list(p["bytes"]), width)})
        return out[out["part"].str.len() > 0]

    near = stored(todo.groupBy("shard").applyInPandas(shard, "h long, sig long, size int, part array<long>"), "repeated-windows")
    whole = kinds.where("n > 1").select(*key, "n", F.array(F.lit(0).cast("long"), (F.col("size") - width).cast("long")).alias("part"))
    # A context seen twice goes whole; the windows of another go as its shard found.
    single = kinds.where("n = 1").select(*key, "n").join(near, key)
    part = stored(whole.unionByName(single), "repeated-parts")
    discard(near, kinds, shared)
    pair = F.explode(F.expr("transform(sequence(0, cast(size(part) / 2 as int) - 1), i -> struct(lo + part[2 * i] as lo, lo + part[2 * i + 1] as hi))"))
    spans = join_classes(ctx, part, key, "n").select("k", "t", pair.alias("s")).select("k", "t", "s.lo", (F.col("s.hi") + width).alias("hi"))
    return texts, spans


def dedup(docs: DataFrame, width: int = 200) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept binary) for each row."""
    rows, spans = repeats(docs, width)
    lists = spans.groupBy("k", "t").agg(F.collect_set(F.struct("lo", "hi")).alias("l")).select("k", "t", F.expr("transform(l, x -> x.lo)").alias("lo"), F.expr("transform(l, x -> x.hi)").alias("hi"))

    def cut(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            out = []
            for doc, raw, lo, hi in zip(p["doc_id"], p["raw"], p["lo"], p["hi"], strict=True):
                if lo is None:
                    out.append((doc, len(raw), 0, 0, raw))
                    continue
                step = np.zeros(len(raw) + 1, np.int32)
                np.add.at(step, np.asarray(lo, np.int64), 1)
                np.add.at(step, np.asarray(hi, np.int64), -1)
                gone = np.cumsum(step)[:-1] > 0
                kept = np.frombuffer(raw, np.uint8)[~gone].tobytes()
                out.append((doc, len(raw), int(gone.sum()), int(np.count_nonzero(np.diff(gone.astype(np.int8), prepend=0) == 1)), kept))
            yield pd.DataFrame(out, columns=["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])

    return rows.join(lists, ["k", "t"], "left").select("doc_id", "raw", "lo", "hi").mapInPandas(cut, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
