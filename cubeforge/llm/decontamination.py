"""Benchmark decontamination: windows of normalised words of test items, looked up in whole documents, all in Spark SQL functions.

A document is cut into overlapping blocks of words, so that no row grows with its text, and each block into windows.
Windows meet the test windows in a broadcast join on their very words, so that a hit needs no further check; beyond
`BROADCAST_WINDOWS` distinct test windows the join shuffles instead. Only hits are grouped by document.

A null or empty text has no words and no hits. A repeated row gives a repeated result. Without test items nothing is hit.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.llm.common import table

BROADCAST_WINDOWS = 1_000_000
BLOCK = 256
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
SEPARATOR = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    parts = F.split(F.translate(F.coalesce(text.cast("string"), F.lit("")), UPPER, LOWER), SEPARATOR)
    return F.filter(parts, lambda w: w != "")


def item_windows(items: DataFrame, n: int) -> DataFrame:
    """(k, gram, item_id): each item's windows of n words, or the whole of a shorter one."""
    w = items.select(F.col("item_id").cast("string").alias("item_id"), words(F.col("text")).alias("w")).where("size(w) > 0")
    w = w.withColumn("k", F.least(F.size("w"), F.lit(n)))
    at = w.select("item_id", "k", "w", F.explode(F.expr("sequence(1, size(w) - k + 1)")).alias("i"))
    return at.select("k", F.expr("array_join(slice(w, i, k), ' ')").alias("gram"), "item_id").distinct()


def hits(docs: DataFrame, items: DataFrame, n: int = 10) -> DataFrame:
    """(doc_id, digest, at, k, item_ids): each place of a document where windows of items start."""
    grams = item_windows(items, n).groupBy("k", "gram").agg(F.collect_set("item_id").alias("item_ids")).persist()
    lengths = sorted(r["k"] for r in grams.select("k").distinct().collect())
    small = grams.limit(BROADCAST_WINDOWS + 1).count() <= BROADCAST_WINDOWS
    w = docs.select("doc_id", F.sha2("text", 256).alias("digest"), words(F.col("text")).alias("w")).where("size(w) > 0")
    cut = F.expr(f"transform(sequence(0, size(w) - 1, {BLOCK}), s -> struct(s as s, slice(w, s + 1, {BLOCK + n - 1}) as b))")
    blocks = w.select("doc_id", "digest", F.explode(cut).alias("c")).select("doc_id", "digest", "c.s", "c.b")
    grams_of = [
        f"transform(slice(sequence(1, greatest(size(b) - {k} + 1, 1)), 1, if(size(b) < {k}, 0, {BLOCK})), i -> struct({k} as k, s + i - 1 as at, array_join(slice(b, i, {k}), ' ') as gram))"
        for k in lengths
    ] or ["cast(array() as array<struct<k:int,at:int,gram:string>>)"]
    found = blocks.select("doc_id", "digest", F.explode(F.expr(f"concat({', '.join(grams_of)})")).alias("g")).select("doc_id", "digest", "g.*")
    return found.join(F.broadcast(grams) if small else grams.hint("shuffle_hash"), ["k", "gram"]).select("doc_id", "digest", "at", "k", "item_ids")


def contamination(docs: DataFrame, items: DataFrame, n: int = 10) -> DataFrame:
    """One row for each document: its words, hit words, and the items found in it."""
    found = hits(docs, items, n)
    places = found.groupBy("doc_id", "digest").agg(
        F.size(F.array_distinct(F.flatten(F.collect_list(F.expr("sequence(at, at + k - 1)"))))).cast("long").alias("n_hit"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("item_ids")))).alias("item_list"),
    )
    base = docs.select("doc_id", F.sha2("text", 256).alias("digest"), F.size(words(F.col("text"))).cast("long").alias("n_words")).alias("d")
    same = F.col("d.doc_id").eqNullSafe(F.col("p.doc_id")) & F.col("d.digest").eqNullSafe(F.col("p.digest"))
    none = F.array().cast("array<string>")
    out = base.join(places.alias("p"), same, "left").select("d.doc_id", "d.n_words", F.coalesce("n_hit", F.lit(0).cast("long")).alias("n_hit"), F.coalesce("item_list", none).alias("item_list"))
    return out


def decontaminate(docs: DataFrame, items: DataFrame, n: int = 10, spans: bool = False) -> DataFrame:
    """The documents without those in which a test window occurs, or all documents without the words of such windows.

    Columns stay as they are, whatever their names. With `spans` a hit word goes with the separators before it.
    """
    digest = F.sha2(docs["text"].cast("string"), 256)
    found = hits(docs, items, n)
    if not spans:
        bad = found.select(F.col("doc_id").alias("_id"), F.col("digest").alias("_hit")).distinct()
        return docs.join(bad, docs["doc_id"].eqNullSafe(bad["_id"]) & digest.eqNullSafe(bad["_hit"]), "left_anti")
    gone = found.groupBy(F.col("doc_id").alias("_id"), F.col("digest").alias("_hit")).agg(F.array_distinct(F.flatten(F.collect_list(F.expr("sequence(at, at + k - 1)")))).alias("_gone"))
    named = docs.join(gone, docs["doc_id"].eqNullSafe(gone["_id"]) & digest.eqNullSafe(gone["_hit"]), "left")
    word = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]"
    word = r"(?:[A-Z]|" + word + ")+"
    gaps = r"(?:(?![A-Z])[\x00-\x2F\x3A-\x60\x7B-\x7F])*"
    parts = F.regexp_extract_all(docs["text"].cast("string"), F.lit(gaps + word), F.lit(0))
    kept = F.filter(parts, lambda x, i: ~F.array_contains("_gone", i))
    tail = F.regexp_extract(docs["text"].cast("string"), gaps + "$", 0)
    text = F.when(F.col("_gone").isNull(), docs["text"]).otherwise(F.concat(F.array_join(kept, ""), tail))
    return named.select(*[text.alias("text") if c == "text" else docs[c] for c in docs.columns])


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return c.select("doc_id", "n_words", "n_hit", F.size("item_list").cast("long").alias("n_items"), F.sha2(F.array_join("item_list", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


_W = "list_filter(string_split_regex(translate(coalesce(text, ''), '" + UPPER + "', '" + LOWER + r"'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '')"
SQL = f"""
with i as (select item_id, {_W} as w from benchmark), g as (
  select distinct item_id, least(len(w), 10) as k, array_to_string(w[p : p + least(len(w), 10) - 1], ' ') as gram
  from (select item_id, w, unnest(range(1, len(w) - least(len(w), 10) + 2)) as p from i where len(w) > 0)),
d as (select doc_id, {_W} as w from documents), k as (select distinct k from g),
h as (select doc_id, p, x.k, g.item_id from (select doc_id, k.k, unnest(range(1, len(w) - k.k + 2)) as p,
  unnest(list_transform(range(1, len(w) - k.k + 2), lambda p: array_to_string(w[p : p + k.k - 1], ' '))) as gram from d, k where len(w) >= k.k) x
  join g on g.k = x.k and g.gram = x.gram),
n as (select doc_id, count(distinct q) as n_hit from (select doc_id, unnest(range(p, p + k)) as q from h) group by 1),
m as (select doc_id, count(*) as n_items, string_agg(item_id, ',' order by item_id) as items from (select distinct doc_id, cast(item_id as varchar) as item_id from h) group by 1)
select d.doc_id, cast(len(w) as bigint) as n_words, coalesce(n_hit, 0) as n_hit, coalesce(n_items, 0) as n_items, sha256(coalesce(items, '')) as items_sha256, n_hit is not null as contaminated
from d left join n using (doc_id) left join m using (doc_id)"""
