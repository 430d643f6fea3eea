"""Removal of near-duplicate passages: MinHash banding of paragraphs, exact verification, one paragraph left of each component.

A paragraph is a piece of a text's word sequence that the words themselves delimit: it starts where the hash of three
words is the smallest of `REACH` on either side, whatever the line breaks, so that a passage repeated inside longer
lines or wrapped otherwise is cut alike; it has about thirteen words, `LONGEST` at most. The
MinHash sketch of a paragraph holds the least n - ceil(0.8 n) + 1 of its n shingle hashes: two sets with a Jaccard
similarity of 0.8 have one of them in common, so no link is missed. Paragraphs whose sketches share nothing with
another's are left aside, equal shingle sets collapse, and the rest meet in a block for each value of a sketch. Pairs are verified on whole sets.
Of each component the first paragraph by (id, text hash, place) stays. A run of others next to each other is cut from its
text if it has `min_words` words or more, so that short common phrases stay.

Rows that repeat an id with other text are told apart by a hash of the text; equal rows get equal results. Null texts
are empty, rows with a null id stay as they are. An empty table gives an empty result. All columns are kept, whatever
their names, and `n_removed` is added, in place of a column of that name.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cubeforge.llm import textscan as ts
from cubeforge.llm.common import FILTER_BITS, clusters, discard, join_classes, key_filter, may_hold, meeting, stored, table
from cubeforge.llm.ngram_join import text_hash

REACH, LONGEST, MIN_WORDS, N = 6, 96, 20, 5


def cuts(h: np.ndarray) -> np.ndarray:
    """The first words of a text's paragraphs, and the number of its words."""
    n = len(h)
    g = ts.ngrams(h, 3)
    if len(g) <= REACH:
        inner = np.zeros(0, np.int64)
    else:
        top = np.full(REACH, np.iinfo(np.uint64).max, np.uint64)
        padded = np.concatenate((top, g, top))
        least = np.lib.stride_tricks.sliding_window_view(padded, REACH).min(axis=1)
        inner = np.flatnonzero((g < least[: len(g)]) & (g <= least[REACH + 1 :]))
    at = np.unique(np.concatenate(([0], inner, [n])))
    gaps = np.diff(at)
    if (gaps > LONGEST).any():
        at = np.unique(np.concatenate([at, *[np.arange(a, a + k, LONGEST) for a, k in zip(at[:-1].tolist(), gaps.tolist(), strict=True) if k > LONGEST]]))
    return at


def texts_of(docs: DataFrame) -> DataFrame:
    return docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), text_hash(docs["text"]).alias("t"), F.coalesce(docs["text"].cast("string"), F.lit("")).alias("text"))


def paragraph_sets(part: pa.RecordBatch, percent: int) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """(paragraphs, first element of each set, elements, place of each element in its set) of a slice of texts.

    A paragraph is its row, number, bytes from a up to b, words w, set size n and length k of its prefix. Elements are
    sorted within a set, which is the order of the minima; two sets as similar as asked share one of their `k` least.
    """
    off, raw = ts.buffers(part.column("text"))
    h, bounds, start = ts.placed_words(off, raw)
    names = ("row", "u", "p", "q")
    found: dict[str, list] = {c: [] for c in names}
    for i, (x, y) in enumerate(zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)):
        if y - x >= N:
            at = cuts(h[x:y])
            for c, values in zip(names, (np.full(len(at) - 1, i), np.arange(len(at) - 1), x + at[:-1], x + at[1:]), strict=True):
                found[c].append(values)
    own = {c: np.concatenate(v).astype(np.int64) if v else np.zeros(0, np.int64) for c, v in found.items()}
    row, p, q = own["row"], own["p"], own["q"]
    length = q - p
    count = np.maximum(length - N + 1, 1)
    if not len(p):
        empty = np.zeros(0, np.int64)
        return own | {"a": empty, "b": empty, "w": empty, "n": empty, "k": empty}, empty, np.zeros(0, np.uint64), empty
    unit = np.repeat(np.arange(len(p)), count)
    place = np.arange(len(unit)) - np.repeat(np.cumsum(count) - count, count)
    grams = ts.ngrams(h, N)
    value = grams[np.minimum(np.repeat(p, count) + place, len(grams) - 1)]
    for k in range(1, N):  # paragraphs shorter than a shingle are one element
        short = np.flatnonzero(length == k)
        if len(short):
            value[np.cumsum(count)[short] - 1] = ts.mix(ts.ngrams(h, k)[p[short]] + ts.U(k))
    order = np.lexsort((value, unit))
    value = value[order]
    new = np.ones(len(value), bool)
    new[1:] = (value[1:] != value[:-1]) | (unit[1:] != unit[:-1])
    value, unit = value[new], unit[new]
    n = np.bincount(unit, minlength=len(p))
    first = np.cumsum(n) - n
    # The word after a text's last one starts where the text ends.
    head = np.append(start, off[-1])
    end = np.where(q < bounds[row + 1], head[q], off[row + 1])
    own |= {"a": head[p] - off[row], "b": end - off[row], "w": length, "n": n, "k": n - -(-percent * n // 100) + 1}
    return own, first, value, np.arange(len(value)) - first[unit]


def repeated_minima(texts: DataFrame, percent: int) -> np.ndarray:
    """A bitmap of the elements that are among the least of two paragraphs or more."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in ts.slices(batches):
            own, _, value, place = paragraph_sets(part, percent)
            yield pa.RecordBatch.from_arrays([pa.array(ts.signed(value[place < np.repeat(own["k"], own["n"])]))], ["e"])

    least = texts.select("text").mapInArrow(run, "e long")
    return key_filter(F.col("e"), least.groupBy("e").agg(F.count("*").alias("c")).where("c > 1"), hashed=True)


def candidates(texts: DataFrame, percent: int = 80) -> DataFrame:
    """(doc_id, t, u, a, b, w, n, s1, s2, shingles): paragraphs (number, bytes from a up to b, words) that another one can be similar to."""
    bitmap = texts.sparkSession.sparkContext.broadcast(repeated_minima(texts, percent))
    names = ["doc_id", "t", "u", "a", "b", "w", "n", "s1", "s2", "shingles"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in ts.slices(batches):
            own, first, value, place = paragraph_sets(part, percent)
            if not len(first):
                continue
            least = place < np.repeat(own["k"], own["n"])
            held = np.zeros(len(value), bool)
            held[least] = may_hold(bitmap.value, ts.signed(value[least]) % FILTER_BITS)
            hit = np.logical_or.reduceat(held, first)
            if hit.any():
                s1, s2 = (ts.signed(np.add.reduceat(ts.mix(v), first)[hit]) for v in (value, value ^ ts.U(0x9E3779B97F4A7C15)))
                kept, n = value[np.repeat(hit, own["n"])], own["n"][hit]
                sets = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(n))).astype(np.int32)), pa.array(ts.signed(kept)))
                who = pa.array(own["row"][hit])
                columns = [part.column("doc_id").take(who), part.column("t").take(who), *[pa.array(own[c][hit].astype(np.int32)) for c in ("u", "a", "b", "w")], pa.array(n), pa.array(s1), pa.array(s2), sets]
                yield pa.RecordBatch.from_arrays(columns, names)

    return texts.mapInArrow(run, "doc_id long, t long, u int, a int, b int, w int, n long, s1 long, s2 long, shingles array<long>")


def bands(sets: DataFrame, percent: int = 80) -> DataFrame:
    """(id, n, h, at): one row for each of a set's least elements, as many as similar sets need to share one, with its place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("shingles")
            if not batch.num_rows:
                continue
            n = np.asarray(lists.value_lengths()).astype(np.int64)
            place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            least = place < np.repeat(n - -(-percent * n // 100) + 1, n)
            flat = np.asarray(lists.flatten())
            own = [np.repeat(np.asarray(batch.column(c)), n)[least] for c in ("id", "n")]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (*own, flat[least], place[least] + 1)], ["id", "n", "h", "at"])

    return sets.select("id", "n", "shingles").mapInArrow(run, "id long, n long, h long, at long")


def removed_runs(docs: DataFrame, percent: int = 80, min_words: int = MIN_WORDS) -> DataFrame:
    """(doc_id, t, a, b, words): byte ranges of texts that others stand for."""
    key = ["s1", "s2", "n"]
    units = stored(candidates(texts_of(docs), percent), "units")
    node = F.struct("doc_id", "t", "u")
    kinds = units.groupBy(*key).agg(F.min(F.struct("doc_id", "t", "u", "shingles")).alias("m"), F.count("*").alias("copies"))
    kinds = stored(kinds.select(*key, "copies", F.struct("m.doc_id", "m.t", "m.u").alias("rep"), F.col("m.shingles").alias("shingles"), F.monotonically_increasing_id().alias("id")), "unit-kinds")
    sets = kinds.select("id", "shingles")

    def verify(pairs: DataFrame) -> DataFrame:
        full = pairs.join(sets.select(F.col("id").alias("a"), F.col("shingles").alias("sa")), "a")
        full = full.join(sets.select(F.col("id").alias("b"), F.col("shingles").alias("sb")), "b")
        common = F.size(F.array_intersect("sa", "sb"))
        return full.where(100 * common >= percent * (F.size("sa") + F.size("sb") - common)).select("a", "b")

    member = clusters(meeting(bands(kinds, percent), "unit-blocks"), verify, sets, "units", percent).join(kinds.select("id", "rep"), "id")
    keeper = member.join(member.groupBy("component_id").agg(F.min("rep").alias("keeper")), "component_id").select("id", "keeper")
    named = stored(kinds.select("id", *key, "copies", "rep").join(keeper, "id", "left").select(*key, "copies", F.coalesce("keeper", "rep").alias("keeper")), "unit-classes")
    gone = join_classes(units.select("doc_id", "t", "u", "a", "b", "w", *key), named, key, "copies").where(node != F.col("keeper"))
    gone = gone.groupBy("doc_id", "t", "u").agg(F.first("a").alias("a"), F.first("b").alias("b"), F.first("w").alias("w"))
    run = F.col("u") - F.row_number().over(Window.partitionBy("doc_id", "t").orderBy("u"))
    runs = gone.withColumn("run", run).groupBy("doc_id", "t", "run").agg(F.min("a").alias("a"), F.max("b").alias("b"), F.sum("w").alias("words"))
    runs = stored(runs.where(F.col("words") >= min_words).drop("run"), "runs")
    discard(units, kinds, named)
    return runs


def dedup_paragraphs(docs: DataFrame, percent: int = 80, min_words: int = MIN_WORDS) -> DataFrame:
    """`docs` with the runs of duplicate paragraphs cut from `text`, and their number in `n_removed`."""
    spans = removed_runs(docs.select("doc_id", "text"), percent, min_words).groupBy(F.col("doc_id").alias("_id"), F.col("t").alias("_t")).agg(F.array_sort(F.collect_list(F.struct("a", "b"))).alias("_spans"))
    own = docs.drop("n_removed").withColumn("_hash_of_text", text_hash(docs["text"]))
    named = own.join(spans, (own["doc_id"].cast("long") == F.col("_id")) & (F.col("_hash_of_text") == F.col("_t")), "left")
    # What stays lies between the runs: from the end of one to the start of the next, in bytes.
    raw = F.col("text").cast("binary")
    ends = F.concat(F.array(F.lit(0)), F.transform("_spans", lambda s: s["b"]))
    starts = F.concat(F.transform("_spans", lambda s: s["a"]), F.array(F.octet_length("text")))
    pieces = F.zip_with(ends, starts, lambda b, a: F.substring(raw, b + 1, a - b).cast("string"))
    text = F.when(F.col("_spans").isNull(), F.col("text")).otherwise(F.array_join(pieces, ""))
    columns = [text.alias("text") if c == "text" else named[c] for c in docs.columns if c != "n_removed"]
    return named.select(*columns, F.coalesce(F.size("_spans"), F.lit(0)).cast("long").alias("n_removed"))


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup_paragraphs(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))
