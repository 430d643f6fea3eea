"""Mixing sources to target weights: iterative proportional fitting of token weights, then sampling by calibrated probabilities.

Documents are summed into cells (source, language, topic) first. Raking runs on the cells, of which there are at most
`MAX_CELLS` (checked), so that they fit the driver whatever the input's size; each document then takes its cell's
probability. Topic is an expression; the tables have none, so the default is the order of magnitude of the text's
length. A value's target share of tokens is given, or else proportional to the square root of its tokens. Null values
form a value of their own. A document is drawn if the hash of its id and text falls below its probability, so that a
draw repeats. Columns named topic, weight, probability or drawn are replaced. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.common import table

MARGINS = ("source", "lang", "topic")
MAX_CELLS = 1_000_000


def topic_of() -> Column:
    return F.concat(F.lit("len"), F.floor(F.log10(F.length(F.coalesce("text", F.lit(""))) + F.lit(1))).cast("string"))


def rake(codes: np.ndarray, tokens: np.ndarray, targets: list[np.ndarray], rounds: int = 100, tolerance: float = 1e-9) -> np.ndarray:
    """A factor for each cell, such that the tokens' weighted marginal shares are the targets."""
    mass = tokens / tokens.sum()
    for _ in range(rounds):
        before = mass.copy()
        for m, goal in enumerate(targets):
            now = np.bincount(codes[:, m], weights=mass, minlength=len(goal))
            mass = mass * np.divide(goal, now, out=np.ones_like(goal), where=now > 0)[codes[:, m]]
        if np.abs(mass - before).max() < tolerance:
            break
    return mass / (tokens / tokens.sum())


def calibrate(codes: np.ndarray, tokens: np.ndarray, targets: list[np.ndarray], share: float, rounds: int = 2000) -> tuple[np.ndarray, np.ndarray]:
    """(weight, probability) of each cell: raked to the targets, none drawn more than whole.

    Each adjustment scales a margin's cells to its target and stops every cell at one; what a full cell cannot give, the
    margin's other cells give in the next rounds. Where the cells allow it all margins are met at `share` of the tokens;
    where they do not, the share that is drawn falls until the largest miss is below a hundredth, or the rounds end.
    """
    weight = rake(codes, tokens, targets)
    total = tokens.sum()
    for _ in range(40):
        p = np.minimum(1.0, weight * share)
        for _ in range(rounds // 40):
            for m, goal in enumerate(targets):
                now = np.bincount(codes[:, m], weights=p * tokens, minlength=len(goal))
                p = np.minimum(1.0, p * np.divide(goal * share * total, now, out=np.ones_like(goal), where=now > 0)[codes[:, m]])
        if margin_miss(codes, p * tokens, targets) < 0.01:
            break
        share *= 0.9
    return weight, p


def margin_miss(codes: np.ndarray, mass: np.ndarray, targets: list[np.ndarray]) -> float:
    """The largest difference between a value's share of `mass` and its target."""
    got = [np.bincount(codes[:, m], weights=mass, minlength=len(t)) / max(mass.sum(), 1e-300) for m, t in enumerate(targets)]
    return max(float(np.abs(g - t).max()) for g, t in zip(got, targets, strict=True))


def margins(mixed: DataFrame) -> DataFrame:
    """(margin, value, target_share, drawn_share, expected_share) of a mixed table, to see how well the targets are met."""
    size = F.size(F.split(F.coalesce("text", F.lit("")), r"[ \t\n\r\f\x0B]+")).cast("long")
    rows = mixed.withColumn("_n", size)
    out = None
    for name in MARGINS:
        sums = rows.groupBy(F.col(name).alias("value")).agg(F.sum(F.col("weight") * F.col("_n")).alias("t"), F.sum(F.col("probability") * F.col("_n")).alias("e"), F.sum(F.when(F.col("drawn"), F.col("_n")).otherwise(0)).alias("d"))
        total = sums.agg(F.sum("t").alias("tt"), F.sum("e").alias("ee"), F.sum("d").alias("dd"))
        part = sums.crossJoin(F.broadcast(total)).select(F.lit(name).alias("margin"), "value", (F.col("t") / F.col("tt")).alias("target_share"), (F.col("d") / F.col("dd")).alias("drawn_share"), (F.col("e") / F.col("ee")).alias("expected_share"))
        out = part if out is None else out.unionByName(part)
    return out


def mix(docs: DataFrame, share: float = 0.5, targets: dict[str, dict] | None = None, topic: Column | None = None) -> DataFrame:
    """`docs` with weight, probability and whether the document is drawn; about `share` of the tokens are drawn."""
    spark = docs.sparkSession
    rows = docs.withColumn("_topic", topic_of() if topic is None else topic)
    size = F.size(F.split(F.coalesce("text", F.lit("")), r"[ \t\n\r\f\x0B]+")).cast("long")
    cells = rows.groupBy("source", "lang", F.col("_topic").alias("topic")).agg(F.sum(size).alias("tokens")).limit(MAX_CELLS + 1).toPandas()
    if len(cells) > MAX_CELLS:
        raise ValueError(f"more than {MAX_CELLS} cells; choose coarser margins")
    cells = cells.sort_values(list(MARGINS), na_position="first").reset_index(drop=True)
    tokens, codes, goals = cells["tokens"].to_numpy(float), np.zeros((len(cells), 3), int), []
    for m, name in enumerate(MARGINS):
        codes[:, m], values = cells[name].factorize(use_na_sentinel=False)
        own = np.sqrt(np.bincount(codes[:, m], weights=tokens, minlength=len(values)))
        if targets and name in targets:
            own = np.array([targets[name].get(v, 0.0) for v in values])
        goals.append(own / own.sum() if len(own) else own)
    factor, p = calibrate(codes, tokens, goals, share) if len(cells) else (np.zeros(0), np.zeros(0))
    known = [(r.source, r.lang, r.topic, float(f), float(q)) for r, f, q in zip(cells.astype(object).where(cells.notna(), None).itertuples(), factor, p, strict=True)]
    small = spark.createDataFrame(known, "_s string, _l string, _t string, _w double, _p double")
    on = rows["source"].eqNullSafe(small["_s"]) & rows["lang"].eqNullSafe(small["_l"]) & rows["_topic"].eqNullSafe(small["_t"])
    out = rows.join(F.broadcast(small), on)
    draw = F.pmod(F.xxhash64(rows["doc_id"], rows["text"]), F.lit(1 << 30)) / F.lit(float(1 << 30))
    added = {"topic": small["_t"], "weight": small["_w"], "probability": small["_p"], "drawn": draw < small["_p"]}
    return out.select(*[docs[c] for c in docs.columns if c not in added], *[v.alias(k) for k, v in added.items()])


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "source", "lang", "topic", "weight", "probability", "drawn")
