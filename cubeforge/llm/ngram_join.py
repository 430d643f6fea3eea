"""Similarity join of documents on word-shingle sets by vertical partitioning of the global shingle order.

Shingles are ordered from rare to frequent, then by a hash of 64 bits; the list of frequent ones is of bounded size and
cuts no shingle, it only orders them. Equal sets collapse into one representative. Two sets
as similar as asked share one of the first fifth of their shingles in this order, which names the candidates; a block of
many unlike sets is cut by its rare shingles (see `clusters`). The order is cut into `FRAGMENTS` ranges: a pair's partial
overlaps are counted in each range on its own and summed. Before, the sizes of `CELLS` hash cells of both sets bound the
overlap from above, which settles most candidates without moving their sets. Whole sets are kept only of representatives
that meet another one in a block.

Documents without words have an empty set, no links and themselves as component. A repeated row gives a repeated
result. Null ids take no part in links. An empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.llm import textscan as ts
from cubeforge.llm.common import FILTER_BITS, clusters, discard, join_classes, key_filter, may_hold, meeting, stored, table

FRAGMENTS = 8
FRAGMENT_COLUMNS = [f"f{i}" for i in range(FRAGMENTS)]
CELLS = 128
#: Overlaps are counted in so many passes over the fragments at most, one for each so many shingles of the pairs' sets.
MOST_PASSES, PASS_SHINGLES = 4, 1 << 23
#: A shingle counts as frequent from so many occurrences on; so many are listed at most (16 bytes each), the most frequent first.
OFTEN, LISTED = 4, 500_000



def lists(flat: np.ndarray, counts: np.ndarray) -> pa.ListArray:
    """The list array of consecutive runs of `flat`, `counts` long."""
    values = ts.signed(flat) if flat.dtype == np.uint64 else flat
    return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(counts))).astype(np.int32)), pa.array(values))


def lists_of(arrays: list[np.ndarray]) -> pa.ListArray:
    return lists(np.concatenate(arrays) if arrays else np.zeros(0, np.uint64), np.array([len(a) for a in arrays], np.int64))


def signatures(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(size, two hashes) of each set; the hashes are sums of mixed shingles, 128 bits together."""
    size = np.array([len(s) for s in sets], dtype=np.int64)
    s1 = np.array([int(ts.mix(s).sum()) for s in sets], dtype=np.uint64)
    s2 = np.array([int(ts.mix(s ^ ts.U(0x9E3779B97F4A7C15)).sum()) for s in sets], dtype=np.uint64)
    return size, ts.signed(s1), ts.signed(s2)


def text_hash(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text.cast("string"), F.lit("")))


def light_rows(docs: DataFrame, n: int, percent: int, often: tuple[np.ndarray, np.ndarray] | None = None) -> DataFrame:
    """(doc_id, t, n_shingles, s1, s2, prefix): the set's size, signature and first shingles in the global order.

    The order is by the counts of the `often` listed shingles, 0 for all others, then by hash.
    """
    listed = docs.sparkSession.sparkContext.broadcast(often) if often is not None and len(often[0]) else None

    def first(s: np.ndarray) -> np.ndarray:
        k = len(s) - -(-percent * len(s) // 100) + 1
        if listed is None or not len(s):
            return s[:k]
        keys, counts = listed.value
        at = np.minimum(np.searchsorted(keys, s), len(keys) - 1)
        return s[np.argsort(np.where(keys[at] == s, counts[at], 0), kind="stable")[:k]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in ts.slices(batches):
            sets = ts.shingle_sets(*ts.words(*ts.buffers(part.column("text"))), n)
            size, s1, s2 = signatures(sets)
            prefix = lists_of([first(s) for s in sets])
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("t"), pa.array(size), pa.array(s1), pa.array(s2), prefix], ["doc_id", "t", "n_shingles", "s1", "s2", "prefix"])

    rows = docs.select(docs["doc_id"], text_hash(docs["text"]).alias("t"), docs["text"].cast("string").alias("text"))
    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, t long, n_shingles long, s1 long, s2 long, prefix array<long>")


def frequent(docs: DataFrame, n: int, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """(shingles in order, counts): what stands often among the texts' first shingles by hash, at most `LISTED` of them.

    A shingle of many texts stands among the first fifth of some of them; listed, it moves to the end of the order.
    """
    prefix = light_rows(docs, n, percent).select(F.explode("prefix").alias("h"))
    rows = prefix.groupBy("h").agg(F.count("*").alias("k")).where(F.col("k") > OFTEN).orderBy(F.desc("k"), "h").limit(LISTED).toPandas()
    keys, counts = rows["h"].to_numpy(np.int64).view(np.uint64), rows["k"].to_numpy(np.int64)
    order = np.argsort(keys)
    return keys[order], counts[order]


def whole_sets(docs: DataFrame, wanted: DataFrame, n: int) -> DataFrame:
    """(id, n, cells, f0, f1, ...: the shingles by fragment) of the representatives (id, low, low_t, s1, s2) in `wanted`, from their texts.

    Texts are filtered by a bitmap of the wanted ids, of fixed size, before anything is moved. The texts move, not the
    sets, which take three times their bytes.
    """
    bitmap = docs.sparkSession.sparkContext.broadcast(key_filter(F.col("low"), wanted))

    def held(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(may_hold(bitmap.value, np.asarray(b.column("place"))))).drop_columns(["place"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in ts.slices(batches):
            sets = ts.shingle_sets(*ts.words(*ts.buffers(part.column("text"))), n)
            size, s1, s2 = signatures(sets)
            # An id may stand before several texts; only the one with the signature is meant.
            own = np.flatnonzero((s1 == np.asarray(part.column("s1"))) & (s2 == np.asarray(part.column("s2"))))
            if not len(own):
                continue
            size, flat = size[own], np.concatenate([sets[i] for i in own])
            who = np.repeat(np.arange(len(own)), size)
            cells = np.bincount(who * CELLS + (flat >> ts.U(57)).astype(np.int64), minlength=len(own) * CELLS).astype(np.int32)
            # The sets are in unsigned order, so ranges of it are ranges of the top bits.
            fragment = (flat >> ts.U(64 - (FRAGMENTS - 1).bit_length())).astype(np.int64)
            counts = np.bincount(who * FRAGMENTS + fragment, minlength=len(own) * FRAGMENTS).reshape(-1, FRAGMENTS)
            segments = [lists(flat[fragment == f], counts[:, f]) for f in range(FRAGMENTS)]
            yield pa.RecordBatch.from_arrays([part.column("id").take(pa.array(own)), pa.array(size), lists(cells, np.full(len(own), CELLS)), *segments], ["id", "n", "cells", *FRAGMENT_COLUMNS])

    rows = docs.where("doc_id is not null").select("doc_id", text_hash(docs["text"]).alias("t"), F.col("text").cast("string").alias("text"), F.pmod(F.xxhash64("doc_id"), F.lit(FILTER_BITS)).alias("place"))
    kept = rows.mapInArrow(held, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, t long, text string")
    own = kept.join(wanted.withColumnsRenamed({"low": "doc_id", "low_t": "t"}), ["doc_id", "t"]).dropDuplicates(["doc_id", "t", "id", "s1", "s2", "text"])
    return own.select("id", "s1", "s2", "text").mapInArrow(run, "id long, n long, cells array<int>, " + ", ".join(f"{c} array<long>" for c in FRAGMENT_COLUMNS))


def verifier(sets: DataFrame, percent: int):
    """Keeps the pairs (a, b) whose overlap, summed over the fragments of the order, is large enough.

    While the pairs are many, a few fragments are moved at a time, so that the disk holds only these twice.
    """

    def verify(pairs: DataFrame) -> DataFrame:
        light = sets.select("id", "n", "cells")
        both = pairs.join(light.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("cells").alias("ca")), "a")
        both = both.where(F.col("na") > 0).join(light.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("cells").alias("cb")), "b")
        most = F.expr("aggregate(zip_with(ca, cb, (x, y) -> least(x, y)), 0, (s, x) -> s + x)")
        close = both.where(100 * most >= percent * (F.col("na") + F.col("nb") - most))
        close = stored(close.select("a", "b", "na", "nb", F.lit(0).cast("long").alias("c")), "ngram-close")
        moved = close.agg(F.sum(F.col("na") + F.col("nb"))).first()[0] or 0
        step = max(FRAGMENTS // MOST_PASSES, FRAGMENTS // max(1, -(-moved // PASS_SHINGLES)))
        for at in range(0, FRAGMENTS, step):
            own = FRAGMENT_COLUMNS[at : at + step]
            left = close.join(sets.select(F.col("id").alias("a"), *[F.col(f).alias(f"a_{f}") for f in own]), "a")
            full = left.join(sets.select(F.col("id").alias("b"), *[F.col(f).alias(f"b_{f}") for f in own]), "b")
            partial = sum((F.size(F.array_intersect(f"a_{f}", f"b_{f}")).cast("long") for f in own), F.col("c"))
            more = stored(full.select("a", "b", "na", "nb", partial.alias("c")), "ngram-overlap")
            discard(close)
            close = more
        return close.where(100 * F.col("c") >= percent * (F.col("na") + F.col("nb") - F.col("c"))).select("a", "b")

    return verify


def classes(docs: DataFrame, percent: int = 80, n: int = 5) -> DataFrame:
    """(doc_id, n_shingles, component_id) for each row of `docs`."""
    return text_classes(docs, percent, n).drop("t")


def text_classes(docs: DataFrame, percent: int, n: int) -> DataFrame:
    """`classes` with a hash `t` of each row's text."""
    light = stored(light_rows(docs, n, percent, frequent(docs, n, percent)), "light")
    full = light.where("n_shingles > 0 and doc_id is not null")
    kinds = full.groupBy("s1", "s2", "n_shingles").agg(F.min("doc_id").alias("low"), F.min_by("t", "doc_id").alias("low_t"), F.count("*").alias("copies"))
    kinds = stored(kinds.withColumn("id", F.monotonically_increasing_id()), "kinds")
    blocks = join_classes(full, kinds, ["s1", "s2", "n_shingles"], "copies").where("doc_id = low")
    shared = meeting(blocks.select("id", F.col("n_shingles").alias("n"), F.explode("prefix").alias("h")), "blocks")
    # The prefixes take much of the disk and are not needed again.
    rows, light = light, stored(light.drop("prefix"), "light")
    discard(rows)
    full = light.where("n_shingles > 0 and doc_id is not null")
    wanted = kinds.join(shared.select("id").distinct(), "id", "left_semi").select("id", "low", "low_t", "s1", "s2")
    sets = stored(whole_sets(docs, wanted, n), "whole-sets")
    found = clusters(shared, verifier(sets, percent), sets.select("id", F.concat(*FRAGMENT_COLUMNS).alias("shingles")), "ngram", percent)
    discard(sets)
    member = found.join(kinds, "id")
    named = member.join(member.groupBy("component_id").agg(F.min("low").alias("class")), "component_id").select("id", "class")
    named = stored(kinds.join(named, "id", "left").select("s1", "s2", "n_shingles", "copies", F.coalesce("class", "low").alias("component_id")), "classes")
    columns = ["doc_id", "n_shingles", "component_id", "t"]
    alone = light.where("n_shingles = 0 or doc_id is null").withColumn("component_id", F.col("doc_id"))
    return join_classes(full, named, ["s1", "s2", "n_shingles"], "copies").select(columns).unionByName(alone.select(columns))


def keep_one(docs: DataFrame, percent: int = 80, n: int = 5) -> DataFrame:
    """The documents without those that another one stands for; all columns stay as they are.

    Of each group the row with the smallest (id, text hash) stays, of equal rows one. Rows are told apart by id and
    text, so a row that shares an id with a copy keeps its place. Rows without id or words stay.
    """
    t, mark = "_hash_of_text", "_stands"
    found = text_classes(docs.select("doc_id", "text"), percent, n).where("doc_id is not null and n_shingles > 0").select("doc_id", "t", "component_id").distinct()
    heads = found.groupBy("component_id").agg(F.min(F.struct("doc_id", "t")).alias("m"))
    stands = found.join(heads, "component_id").select(F.col("doc_id").alias("_id"), F.col("t").alias("_t"), ((F.col("m.doc_id") == F.col("doc_id")) & (F.col("m.t") == F.col("t"))).alias(mark))
    rows = docs.withColumn(t, text_hash(docs["text"]))
    named = rows.where("doc_id is not null").join(stands, (F.col("doc_id") == F.col("_id")) & (F.col(t) == F.col("_t")), "left")
    place = F.row_number().over(Window.partitionBy("doc_id", t).orderBy(F.lit(0)))
    kept = named.withColumn("_place", place).where(F.col(mark).isNull() | (F.col(mark) & (F.col("_place") == 1)))
    return kept.select(docs.columns).unionByName(rows.where("doc_id is null").select(docs.columns))


def op6_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(table(spark, sf_dir, "documents"))
