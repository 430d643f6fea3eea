"""Toxicity by the nearest labelled examples: exact TF-IDF cosine over a block-max inverted index.

At most `MAX_EXAMPLES` labelled documents are learned from, those with the smallest hash of their id, so that the index
is bounded. Terms are all words, beginnings of words and marks of repetition of the examples; those that the labels
depend on (in `MIN_DF` examples or more, half of them toxic, chi-square of at least `MIN_CHI`) weigh `1 + ADDED` times as much.
Examples are numbered in blocks; a block is left out only if the sum of its terms' maxima cannot reach the nearest `K`,
so the neighbours are exact; where few blocks can be left out, all postings are added up. The `FREQUENT` most frequent
terms are kept as rows over all examples, so that their part is one matrix product for many texts. Votes are weighted by cosine
and calibrated by a logistic curve fitted on the neighbours of every example, itself left out, in Spark. A text without
any known term, null or empty, has the share of toxic examples. Without any labels the score is 0; where the examples
have one class alone, the curve stays at its start.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm import textscan as ts
from cubeforge.llm.common import arrow_rows, crc_bucket, discard, stored, table

MAX_EXAMPLES, MIN_CHI, MIN_DF, ADDED, K, BLOCK = 6_000, 15.0, 5, 3.0, 15, 64
FREQUENT, TOGETHER = 1024, 64
#: So many rows go to a Python worker at a time where other stages have filled the executor.
SENT = 500
_WORD = re.compile(r"[^\W\d_]+")


def terms(text: str | None) -> dict[str, int]:
    """Words, their beginnings of five and seven letters, and marks for what occurs at least twice or four times."""
    bag = dict(Counter(_WORD.findall((text or "").lower())))
    get = bag.get
    for w, c in list(bag.items()):
        if len(w) > 5:
            start = "^" + w[:5]
            bag[start] = get(start, 0) + c
            if len(w) > 7:
                start = "^" + w[:7]
                bag[start] = get(start, 0) + c
    for w, c in [x for x in bag.items() if x[1] >= 2]:
        bag[w + " 2"] = 1
        if c >= 4:
            bag[w + " 4"] = 1
    return bag


def ranges(starts: np.ndarray, t: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The places of the postings of all terms `t`, and each one's query weight."""
    low, size = starts[t], starts[t + 1] - starts[t]
    at = np.arange(int(size.sum())) + np.repeat(low - (np.cumsum(size) - size), size)
    return at, np.repeat(w, size)


class Index:
    """Postings by term and by example, with the largest weight of each term in each block of examples."""

    def __init__(self, bags: Iterable[tuple[list[str], list[int]]], labels: list[int] | Callable[[], tuple[list[int], list[int]]]):
        """Labels in the order of `bags`, or a call that gives, once these are read, labels in final order and their places in `bags`."""
        self.known: dict[str, int] = {}
        cols, counts, sizes = [], [], []
        for words, c in bags:
            cols.append(np.array([self.known.setdefault(w, len(self.known)) for w in words], np.int32))
            counts.append(np.array(c, np.float32))
            sizes.append(len(words))
        if callable(labels):
            labels, order = labels()
            cols, counts, sizes = ([x[i] for i in order] for x in (cols, counts, sizes))
        self.y = np.array(labels, dtype=float)
        n, toxic = len(labels), float(self.y.sum())
        col = np.concatenate([np.zeros(0, np.int32), *cols])
        rows, v = np.repeat(np.arange(n, dtype=np.int32), sizes), len(self.known)
        d = np.bincount(col, minlength=v)
        a = np.bincount(col, self.y[rows], minlength=v)
        span = d * (n - d) * toxic * (n - toxic)
        chi = np.where(span > 0, n * (a * n - d * toxic) ** 2 / np.maximum(span, 1e-9), 0)
        self.chosen = (d >= MIN_DF) & (2 * a >= d) & (a * n > d * toxic) & (chi >= MIN_CHI)
        self.idf = (np.log((n + 1) / (d + 1)) + 1) * np.where(self.chosen, 1 + ADDED, 1.0)
        w = (1 + np.log(np.concatenate([np.ones(0, np.float32), *counts]))) * self.idf[col]
        norm = np.sqrt(np.bincount(rows, w * w, minlength=n))
        # Stored in single precision; sums over them are in double precision.
        w = (w / norm[rows] if len(w) else w).astype(np.float32)
        del cols, counts
        self.starts, self.col, self.w = np.concatenate([[0], np.cumsum(sizes, dtype=np.int64)]), col, w
        order = np.argsort(col, kind="stable")
        self.ids, self.x, self.term = rows[order].astype(np.int32), w[order], np.concatenate([[0], np.cumsum(d)])
        self.n_blocks = max(-(-n // BLOCK), 1)
        cell = col[order].astype(np.int64) * self.n_blocks + self.ids // BLOCK
        first = np.flatnonzero(np.diff(cell, prepend=-1))
        self.peak = np.maximum.reduceat(self.x, first) if len(first) else self.x
        self.block = (cell[first] % self.n_blocks).astype(np.int32)
        self.peaks = np.searchsorted(cell[first] // self.n_blocks, np.arange(v + 1))
        self.bare = toxic / (n + 1)
        self.slope, self.shift = 6.0, -3.0

    def vector(self, words: Iterable[str], counts: Iterable[int]) -> tuple[np.ndarray, np.ndarray]:
        get = self.known.get
        t, c = np.array([get(w, -1) for w in words], np.int64), np.array(list(counts), float)
        t, c = t[t >= 0], c[t >= 0]
        w = (1 + np.log(c)) * self.idf[t]
        return t, w / np.sqrt((w * w).sum()) if len(w) else w

    def frequent(self) -> None:
        """Rows of the frequent terms over all examples, built once in each worker."""
        df = np.diff(self.term)
        common = np.argsort(-df, kind="stable")[:FREQUENT]
        self.place = np.full(len(df), -1, np.int64)
        self.place[common] = np.arange(len(common))
        self.rows = np.zeros((len(common), self.n_blocks * BLOCK))
        for i, t in enumerate(common):
            part = slice(self.term[t], self.term[t + 1])
            self.rows[i, self.ids[part]] = self.x[part]

    def nearest_all(self, vectors: Iterable[tuple[np.ndarray, np.ndarray]], without: Iterable[int] | None = None) -> list[list[tuple[float, int]]]:
        """`nearest` of many vectors, the part of the frequent terms together."""
        if not hasattr(self, "rows"):
            self.frequent()
        vectors = list(vectors)
        without = [-1] * len(vectors) if without is None else list(without)
        out = []
        for at in range(0, len(vectors), TOGETHER):
            some = vectors[at : at + TOGETHER]
            q = np.zeros((len(some), len(self.rows)))
            for i, (t, w) in enumerate(some):
                p = self.place[t]
                q[i, p[p >= 0]] = w[p >= 0]
            base = q @ self.rows
            out += [self.nearest(v, x, b) for v, x, b in zip(some, without[at:], base, strict=False)]
        return out

    def nearest(self, v: tuple[np.ndarray, np.ndarray], without: int = -1, base: np.ndarray | None = None) -> list[tuple[float, int]]:
        """The K examples with the largest cosine, ties to the smaller number; `base` holds the sums over the frequent terms."""
        if base is not None:
            rare = self.place[v[0]] < 0
            t, w = v[0][rare], v[1][rare]
            # Terms in few examples have as many blocks as postings; then bounds cost more than they save.
            if (self.term[t + 1] - self.term[t]).sum() <= 8 * (self.peaks[v[0] + 1] - self.peaks[v[0]]).sum():
                at, w = ranges(self.term, t, w)
                return self.best(base + np.bincount(self.ids[at], w * self.x[at], minlength=len(base)), without)
        at, w = ranges(self.peaks, *v)
        bound = np.bincount(self.block[at], w * self.peak[at], minlength=self.n_blocks)
        score = np.zeros(self.n_blocks * BLOCK)
        # One buffer for each worker, cleared after use.
        if not hasattr(self, "buffer"):
            self.buffer = np.zeros(len(self.known))
        dense = self.buffer
        dense[v[0]] = v[1]
        order = np.argsort(-bound, kind="stable")
        self.add(score, order[:4], dense)
        if without >= 0:
            score[without] = 0
        floor = np.partition(score, -K)[-K] if len(score) >= K else 0.0
        left = order[4:][(bound[order[4:]] > 0) & (bound[order[4:]] >= floor - 1e-9)]
        if 4 * len(left) <= self.n_blocks:
            self.add(score, left, dense)
        else:
            at, w = ranges(self.term, *v)
            score = np.bincount(self.ids[at], w * self.x[at], minlength=len(score))
        dense[v[0]] = 0
        return self.best(score, without)

    @staticmethod
    def best(score: np.ndarray, without: int) -> list[tuple[float, int]]:
        if without >= 0:
            score[without] = 0
        if len(score) > K:
            at = np.flatnonzero((score > 0) & (score >= np.partition(score, -K)[-K] - 1e-9))
        else:
            at = np.flatnonzero(score > 0)
        return sorted(((float(round(score[i], 12)), int(i)) for i in at), key=lambda f: (-f[0], f[1]))[:K]

    def add(self, score: np.ndarray, blocks: np.ndarray, dense: np.ndarray) -> None:
        for b in blocks:
            low, high = b * BLOCK, min((b + 1) * BLOCK, len(self.y))
            cut = self.starts[low : high + 1]
            part = slice(cut[0], cut[-1])
            rows = np.repeat(np.arange(high - low), np.diff(cut))
            score[low:high] = np.bincount(rows, self.w[part] * dense[self.col[part]], minlength=high - low)

    def vote(self, found: list[tuple[float, int]]) -> float:
        total = sum(s for s, _ in found)
        return sum(s * self.y[i] for s, i in found) / total if total > 0 else self.bare

    def fit(self, x: np.ndarray, y: np.ndarray) -> None:
        a, b = self.slope, self.shift
        for _ in range(500):
            p = 1 / (1 + np.exp(-(a * x + b)))
            a -= 2.0 * (np.mean((p - y) * x) + 0.001 * a)
            b -= 2.0 * np.mean(p - y)
        self.slope, self.shift = max(a, 0.1), b

    def scores(self, texts: Iterable[str | None]) -> list[tuple[float, list[int]]]:
        bags = map(terms, texts)
        found = self.nearest_all(self.vector(b.keys(), b.values()) for b in bags)
        return [(float(1 / (1 + np.exp(-(self.slope * self.vote(f) + self.shift)))), [i for _, i in f[:3]]) if f else (float(self.bare), []) for f in found]

    def score(self, text: str | None) -> tuple[float, list[int]]:
        return self.scores([text])[0]


def learn(docs: DataFrame, labels: DataFrame, max_examples: int = MAX_EXAMPLES) -> tuple[Index, list[int]]:
    spark = docs.sparkSession
    known = labels.where("toxic is not null and doc_id is not null").where(crc_bucket(F.col("doc_id"), 3) != 1).select("doc_id", "toxic")
    # Labels are bounded first; texts of the examples alone reach the driver, and only as bags of words.
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_examples)
    kept = docs.select("doc_id", "text").join(F.broadcast(known), "doc_id")

    def bags(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in parts:
            counted = [terms(t) for t in p["text"]]
            yield pd.DataFrame({"doc_id": p["doc_id"], "toxic": p["toxic"], "w": [list(c) for c in counted], "c": [list(c.values()) for c in counted]})

    full = stored(kept.mapInPandas(bags, "doc_id long, toxic int, w array<string>, c array<int>").withColumn("e", F.monotonically_increasing_id()), "examples")
    # Examples come in the order of the stored files, so that nothing is shuffled, and are put in order here.
    heads: list[tuple[int, int, int]] = []
    rows = full.select("doc_id", "toxic", "e", F.concat_ws("\n", "w").alias("w"), F.concat_ws(" ", F.col("c").cast("array<string>")).alias("c"))

    def arriving() -> Iterator[tuple[list[str], list[int]]]:
        for r in rows.toLocalIterator():
            heads.append((r["doc_id"], r["toxic"], r["e"]))
            yield r["w"].split("\n") if r["w"] else [], [int(c) for c in r["c"].split()]

    order: list[int] = []

    def arrived() -> tuple[list[int], list[int]]:
        order.extend(sorted(range(len(heads)), key=heads.__getitem__))
        return [int(heads[i][1]) for i in order], order

    index = Index(arriving(), arrived)
    number = {heads[i][2]: at for at, i in enumerate(order)}
    shared = spark.sparkContext.broadcast((index, number))

    def votes(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own, at = shared.value
        for p in parts:
            found = own.nearest_all((own.vector(w, c) for w, c in zip(p["w"], p["c"], strict=True)), [at[e] for e in p["e"]])
            yield pd.DataFrame({"vote": [own.vote(f) for f in found], "y": p["toxic"].astype(float)})[[len(f) > 0 for f in found]]

    # Every example takes part in the calibration; the searches spread over the executors.
    fitted = full.mapInPandas(votes, "vote double, y double").toPandas().sort_values(["vote", "y"], ignore_index=True)
    if fitted["y"].nunique() == 2:
        index.fit(fitted["vote"].to_numpy(), fitted["y"].to_numpy())
    index.fitted = len(fitted)
    discard(full)
    # The scoring reads the same broadcast, as each one costs disk on every executor.
    index.shared = shared
    return index, [heads[i][0] for i in order]


def toxicity(docs: DataFrame, labels: DataFrame, source: DataFrame | None = None) -> DataFrame:
    """(doc_id, text digest, held_out, score, evidence) of each row of `docs`, learned from `source` (default: `docs`)."""
    spark = docs.sparkSession
    index, ids = learn(docs if source is None else source, labels)
    shared, curve = index.shared, spark.sparkContext.broadcast((index.slope, index.shift, ids))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, _ = shared.value
        own.slope, own.shift, ids = curve.value
        return scored(own, ids, batches)

    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string").alias("text"), F.sha2("text", 256).alias("digest"), (crc_bucket(F.col("doc_id"), 3) == 1).alias("held_out"))
    out = rows.mapInArrow(run, "doc_id long, digest string, held_out boolean, score double, evidence array<long>")
    out.broadcasts = (shared, curve)
    return out


def scored(index: Index, ids: list[int], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows of `batches` (doc_id, text, digest, held_out) with score and evidence; only a slice's texts are Python strings at a time."""
    for part in ts.slices(batches):
        texts = part.column("text")
        found = [s for at in range(0, len(texts), TOGETHER) for s in index.scores(texts.slice(at, TOGETHER).to_pylist())]
        score, evidence = pa.array([s for s, _ in found], pa.float64()), pa.array([[ids[i] for i in e] for _, e in found], pa.list_(pa.int64()))
        yield pa.RecordBatch.from_arrays([*(part.column(c) for c in ("doc_id", "digest", "held_out")), score, evidence], ["doc_id", "digest", "held_out", "score", "evidence"])


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return out.select("doc_id", "held_out", "score", (F.col("score") >= 0.7).cast("int").alias("predicted"), "evidence")


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of `docs` that score below 0.7. The marked rows are stored, so that the examples leave the disks before texts move."""
    found = toxicity(docs, labels)
    marked = found.where("score >= 0.7").select(F.col("doc_id").alias("_id"), F.col("digest").alias("_d")).distinct()
    with arrow_rows(docs.sparkSession, SENT):
        marked = stored(marked, "toxic")
    for shared in found.broadcasts:
        shared.destroy()
    return docs.join(marked, docs["doc_id"].eqNullSafe(marked["_id"]) & F.sha2("text", 256).eqNullSafe(marked["_d"]), "left_anti")
