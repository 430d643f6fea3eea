"""Cube schemas over the other tables: events, documents with labels, conversations, pages, embeddings, benchmark.

Each cube is one grouping with mergeable measures; the sizes of a workload's cubes are counted together.
"""

from __future__ import annotations

from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeforge.sources.star import table

#: Workload -> (its rows as SQL text for both engines, the measures, its cubes' attributes). Fixed values, by FIXTURES.
WORKLOADS: dict[str, tuple[str, dict[str, str], tuple[tuple[str, ...], ...]]] = {
    "we": (
        "select event_type, user_id, cast(ts as date) as day, hour(ts) as hour, {json} as k, cast(value as decimal(18,2)) as value from events",
        {"n": "count(*)", "total": "cast(sum(value) as double)"},
        (("event_type", "day"), ("event_type", "hour"), ("user_id", "day"), ("user_id", "event_type"), ("k", "event_type"), ("day",), ("event_type",)),
    ),
    "wd": (
        "select d.lang, d.source, cast(floor(d.n_chars / 1000) as int) as len_band, cast(l.quality as string) as quality, cast(l.toxic as string) as toxic, d.n_chars from documents d left join labels l on d.doc_id = l.doc_id",
        {"n": "count(*)", "chars": "cast(sum(n_chars) as bigint)"},
        (("lang", "source"), ("lang", "len_band"), ("source", "quality"), ("lang", "toxic", "quality"), ("source", "len_band", "lang"), ("lang",)),
    ),
    "wc": (
        "select role, cast(turn as int) as turn, cast(floor(length(text) / 100) as int) as len_band, conv_id from conversations",
        {"n": "count(*)", "longest": "max(len_band)"},
        (("role", "turn"), ("role",), ("turn", "len_band")),
    ),
    "wp": (
        "select {host} as host, {path} as lang_in_path, {scheme} as scheme, length(html) as n from pages",
        {"pages": "count(*)", "chars": "cast(sum(n) as bigint)"},
        (("host", "lang_in_path"), ("scheme",), ("host",)),
    ),
    "wv": ("select label, size(embedding) as dims from embeddings", {"n": "count(*)", "least": "min(dims)"}, (("label",),)),
    "wb": ("select cast(floor(length(text) / 100) as int) as len_band from benchmark", {"n": "count(*)"}, (("len_band",),)),
}
#: What the two engines spell differently.
SPARK_WORDS = {"json": "cast(get_json_object(props, '$.k') as int)", "host": "regexp_extract(url, '//([^/]+)', 1)", "path": "regexp_extract(url, '//[^/]+/([^/]+)', 1)", "scheme": "substring_index(url, ':', 1)"}
DUCK_WORDS = {"json": "cast(json_extract_string(props, '$.k') as int)", "host": "regexp_extract(url, '//([^/]+)', 1)", "path": "regexp_extract(url, '//[^/]+/([^/]+)', 1)", "scheme": "split_part(url, ':', 1)"}
TABLES = {"we": ("events",), "wd": ("documents", "labels"), "wc": ("conversations",), "wp": ("pages",), "wv": ("embeddings",), "wb": ("benchmark",)}


def source(spark: SparkSession, sf_dir: str, workload: str) -> DataFrame:
    text = WORKLOADS[workload][0].format(**SPARK_WORDS)
    return spark.sql(text.replace(" from " + TABLES[workload][0], " from {" + TABLES[workload][0] + "}").replace("join labels", "join {labels}"), **{t: table(spark, sf_dir, t) for t in TABLES[workload]})


def cells(spark: SparkSession, sf_dir: str, workload: str, attrs: tuple[str, ...]) -> DataFrame:
    return source(spark, sf_dir, workload).groupBy(*attrs).agg(*[F.expr(e).alias(n) for n, e in WORKLOADS[workload][1].items()])


def sizes(spark: SparkSession, sf_dir: str, workload: str) -> DataFrame:
    rows = source(spark, sf_dir, workload)
    counts = [rows.select(*a).distinct().agg(F.count("*").alias("points")).select(F.lit(",".join(a)).alias("cube"), "points") for a in WORKLOADS[workload][2]]
    return reduce(DataFrame.unionByName, counts)


def name(workload: str, attrs: tuple[str, ...]) -> str:
    return f"{workload}_" + "_".join(attrs)


QUERIES = {name(w, a): partial(cells, workload=w, attrs=a) for w, (_, _, all_) in WORKLOADS.items() for a in all_} | {f"{w}_sizes": partial(sizes, workload=w) for w in WORKLOADS}


def _sql(workload: str) -> str:
    return WORKLOADS[workload][0].format(**DUCK_WORDS).replace("size(embedding)", "cast(len(embedding) as int)").replace("hour(ts)", "cast(hour(ts) as int)").replace("length(html)", "cast(length(html) as int)")


SQL = {
    name(w, a): f"select {', '.join(a)}, {', '.join(f'{e} as {n}' for n, e in measures.items())} from ({_sql(w)}) group by {', '.join(a)}"
    for w, (_, measures, all_) in WORKLOADS.items()
    for a in all_
} | {f"{w}_sizes": " union all ".join(f"select '{','.join(a)}' as cube, count(*) as points from (select distinct {', '.join(a)} from ({_sql(w)}))" for a in v[2]) for w, v in WORKLOADS.items()}
