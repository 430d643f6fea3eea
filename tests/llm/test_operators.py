import hashlib
import itertools
import re
import zlib
from collections import Counter
from pathlib import Path

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from cubeforge.llm import curve_search, decontamination, mixing, ngram_join, recurrent_lm, substring_dedup, suffix_dedup, token_counts, toxicity, warc
from cubeforge.llm.common import clusters, components, meeting, merged, table

SMALL, MID = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


def shingles(text, n=5):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + n]) for i in range(max(len(w) - n + 1, 1))} if w else set()


def similar(a, b):
    return bool(a and b) and 100 * len(a & b) >= 80 * len(a | b)


def closure(items, linked):
    root = {k: k for k in items}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    keys = sorted(items)
    for i, a in enumerate(keys):
        for b in keys[i + 1 :]:
            if linked(items[a], items[b]):
                ra, rb = sorted((find(a), find(b)))
                root[rb] = ra
    return {k: find(k) for k in items}


def odd_docs(spark):
    rows = [(1, "a b c d e f", "x", 1), (1, "a b c d e f", "x", 1), (2, None, None, 1), (3, "", "x", None), (None, "a b", "y", 2), (4, "a B C d e f", "x", 1), (5, "z", "x", 1)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, rep long").selectExpr("doc_id", "text", "'en' as lang", "source", "rep", "rep as n_bytes", "rep as shingles")


def test_token_counts_match_the_library(spark):
    from cubeforge import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = {r.doc_id: r.text for r in table(spark, SMALL, "documents").collect()}
    for r in token_counts.op2_token_counts(spark, SMALL).collect():
        assert r.n_tokens == len(t.encode(texts[r.doc_id] or "", add_special_tokens=False).ids)
    odd = spark.createDataFrame([(1, "a<|endoftext|>b"), (2, None), (3, "  กำ x\U0001f600 1.5")], "doc_id long, text string")
    got = {r.doc_id: r.n_tokens for r in token_counts.token_counts(odd, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN).collect()}
    assert got == {r.doc_id: len(t.encode(r.text or "", add_special_tokens=False).ids) for r in odd.collect()}


@pytest.mark.parametrize("place", [SMALL, MID])
def test_ngram_join_matches_brute_force(spark, place):
    docs = {r.doc_id: shingles(r.text) for r in table(spark, place, "documents").collect()}
    want = closure(docs, similar)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.op6_ngram_join(spark, place).collect()}
    assert got == {d: (len(docs[d]), want[d]) for d in docs}


def most_shuffled(spark):
    """The most bytes that one stage of the session has shuffled, by stage."""
    store, jvm = spark.sparkContext._jsc.sc().statusStore(), spark._jvm
    stages = store.stageList(jvm.java.util.ArrayList(), False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
    return {stages.apply(i).stageId(): stages.apply(i).shuffleWriteBytes() for i in range(stages.size())}


def test_ngram_join_moves_texts_and_fragments_not_whole_sets(spark, monkeypatch):
    rng = np.random.default_rng(11)
    names = [f"w{i}" for i in range(200)]
    texts = []
    for _ in range(60):
        own = rng.choice(names, 1500).tolist()
        texts += [" ".join(own), " ".join(["x", *own[:1490]]), " ".join(["y", *own[20:]])]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    monkeypatch.setattr(ngram_join, "PASS_SHINGLES", 1, raising=False)
    before = set(most_shuffled(spark))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.classes(docs).collect()}
    sets = [shingles(t) for t in texts]
    assert got == {i: (len(sets[i]), i // 3 * 3) for i in range(len(texts))}
    assert max(b for s, b in most_shuffled(spark).items() if s not in before) < 8 * sum(map(len, sets)) / 2


def words_of(seed, n):
    rng = np.random.default_rng(seed)
    return ["".join(rng.choice(list("abcdefghijklmnop"), 6)) for _ in range(n)]


def test_passages_inside_longer_lines_are_cut_once_and_clean_texts_stay(spark):
    passage = words_of(1, 70)
    short = " ".join(words_of(2, 9))
    rows = [(i, " ".join(words_of(100 + i, 80)) + " " + " ".join(passage[:35]) + ("\n" if i % 2 else " ") + " ".join(passage[35:]) + " " + " ".join(words_of(300 + i, 60))) for i in range(6)]
    rows += [(50 + i, " ".join(words_of(500 + i, 90)) + "\n" + short + "\n" + " ".join(words_of(700 + i, 90))) for i in range(6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r for r in substring_dedup.dedup_paragraphs(docs).collect()}
    assert [got[i].n_removed for i in range(6)] == [0, 1, 1, 1, 1, 1]
    texts = dict(rows)
    for i in range(1, 6):
        kept = got[i].text.split()
        assert len(kept) <= len(texts[i].split()) - 30 and set(kept) <= set(texts[i].split())
    assert all(got[50 + i].text == texts[50 + i] for i in range(6))


def test_similar_paragraphs_with_other_ends_are_linked(spark):
    """Against brute force over all paragraphs: other first words and other words around must not hide a paragraph."""
    rng = np.random.default_rng(11)
    own = [words_of(20 + i, 2600) for i in range(12)]
    for i in range(1, 12):
        at = 0
        while at < 2600:  # stretches shared with the first text between changed words
            k = int(rng.integers(8, 60))
            own[i][at : at + k] = own[0][at : at + k]
            at += k + 1
    docs = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(own)], "doc_id long, text string")
    texts = substring_dedup.texts_of(docs)
    sets = {}
    for part in texts.toArrow().to_batches():
        units, first, value, _ = substring_dedup.paragraph_sets(part, 80)
        for j, (row, u, n) in enumerate(zip(units["row"].tolist(), units["u"].tolist(), units["n"].tolist(), strict=True)):
            sets[part.column("doc_id")[row].as_py(), u] = set(value[first[j] : first[j] + n].tolist())
    by = sorted(sets)
    linked = {k for a, b in itertools.combinations(by, 2) if similar(sets[a], sets[b]) for k in (a, b)}
    found = {(r.doc_id, r.u) for r in substring_dedup.candidates(texts).collect()}
    assert linked and linked <= found
    ids = {k: i for i, k in enumerate(by)}
    signed = {k: [v - 2**64 if v >= 2**63 else v for v in sorted(s)] for k, s in sets.items()}
    kinds = spark.createDataFrame([(ids[k], len(signed[k]), signed[k]) for k in by], "id long, n long, shingles array<long>")
    met = {}
    for r in substring_dedup.bands(kinds).collect():
        met.setdefault(r.h, set()).add(r.id)
    together = {(a, b) for block in met.values() for a, b in itertools.combinations(sorted(block), 2)}
    assert all((ids[a], ids[b]) in together for a, b in itertools.combinations(by, 2) if similar(sets[a], sets[b]))


def test_rows_that_share_an_id_are_told_apart_by_their_text(spark):
    a, b = " ".join(words_of(1, 60)), " ".join(words_of(2, 60))
    docs = spark.createDataFrame([(1, a, 1, 1), (2, a, 2, 2), (2, b, 3, 3), (2, b, 3, 3)], "doc_id long, text string, n_removed int, removed_lines int")
    got = substring_dedup.dedup_paragraphs(docs).collect()
    assert sorted(r.text for r in got if r.doc_id == 2) == sorted(["", b, b])
    kept = sorted((r.doc_id, r.text) for r in ngram_join.keep_one(docs).collect())
    assert kept == [(1, a), (2, b)]


def test_a_query_gets_no_more_lists_as_the_window_grows():
    for blocks in (1, 7, 34, 200):
        width = max(curve_search.lane_width(blocks, blocks), 1)
        assert -(-blocks // width) <= curve_search.LANES and width <= curve_search.WIDEST
    assert curve_search.lane_width(1, 10_000) == 1 and curve_search.lane_width(5_000, 10_000) == curve_search.WIDEST


def test_curve_search_recall(spark):
    rows = {r.vec_id: np.array(r.embedding, float) for r in table(spark, "/root/testdata/sf0.1", "embeddings").select("vec_id", "embedding").collect() if r.embedding is not None and all(x is not None and np.isfinite(x) for x in r.embedding) and any(r.embedding)}
    ids = np.array(sorted(rows))
    m = np.stack([rows[i] for i in ids])
    hit = n = 0
    got = {}
    for r in curve_search.op4_curve_search(spark, "/root/testdata/sf0.1").collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    for q in ids[ids % 20 == 0]:
        s = m @ rows[q]
        s[ids == q] = -np.inf
        best = set(ids[np.lexsort((ids, -s))[:20]].tolist())
        hit, n = hit + len(best & got.get(q, set())), n + 20
    assert hit / n >= 0.9, hit / n


def test_curve_search_recall_holds_as_the_table_grows(spark):
    n = 50_000
    m = np.random.default_rng(3).standard_normal((n, 64))
    m /= np.linalg.norm(m, axis=1, keepdims=True)
    df = spark.createDataFrame(pd.DataFrame({"vec_id": np.arange(n), "embedding": m.tolist()}), "vec_id long, embedding array<double>")
    got = {}
    for r in curve_search.search(df, every=250).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    hit = 0
    for q in range(0, n, 250):
        s = m @ m[q]
        s[q] = -np.inf
        hit += len(set(np.argpartition(-s, 20)[:20].tolist()) & got[q])
    assert hit / (n // 250 * 20) >= 0.9, hit / (n // 250 * 20)


def test_toxicity_on_held_out_documents(spark):
    known = {r.doc_id: r.toxic for r in table(spark, MID, "labels").collect()}
    rows = [r for r in toxicity.op5_toxicity(spark, MID).collect() if r.held_out and r.doc_id in known]
    right = sum(r.predicted == known[r.doc_id] for r in rows)
    assert all(0 <= r.score <= 1 and r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in rows)
    assert right / len(rows) > 0.95, right / len(rows)


def test_toxicity_searches_every_text_with_words(spark):
    known = {r.doc_id for r in table(spark, SMALL, "labels").collect()}
    rows = toxicity.op5_toxicity(spark, SMALL).collect()
    texts = {r.doc_id: r.text or "" for r in table(spark, SMALL, "documents").collect()}
    examples = [d for d in sorted(known & texts.keys()) if zlib.crc32(str(d).encode()) % 3 != 1]
    seen = {t for d in examples for t in toxicity.terms(texts[d])}
    for r in rows:
        assert bool(r.evidence) == bool(seen & toxicity.terms(texts[r.doc_id]).keys())


def test_toxicity_neighbours_match_brute_force():
    rng = np.random.default_rng(2)
    bags = [Counter(f"w{int(i)}" for i in rng.zipf(1.3, 40) if i < 500) for _ in range(700)]
    index = toxicity.Index([(list(b), list(b.values())) for b in bags], [int(i % 3 == 0) for i in range(700)])
    m = np.zeros((700, len(index.known)))
    for i, b in enumerate(bags):
        t, w = index.vector(b.keys(), b.values())
        m[i, t] = w
    for i in range(0, 700, 35):
        s = m @ m[i]
        s[i] = 0
        got = index.nearest(index.vector(bags[i].keys(), bags[i].values()), i)
        assert np.allclose([x for x, _ in got], np.sort(s)[::-1][: toxicity.K]) and all(abs(s[j] - x) < 1e-6 for x, j in got)


def test_toxicity_calibrates_on_every_example(spark):
    docs = spark.range(3600).selectExpr("id as doc_id", "concat('some ', if(id % 4 = 0, 'vile vile', 'kind'), ' words w', id % 50) as text")
    index, ids = toxicity.learn(docs, docs.selectExpr("doc_id", "int(doc_id % 4 = 0) as toxic"))
    assert len(ids) > 2000 and index.fitted == len(ids)


def test_dropping_toxic_texts_leaves_no_examples_on_the_disk(spark):
    """The kept rows are those that score below 0.7, and neither the broadcast index nor the stored examples stay behind."""
    docs, labels = table(spark, MID, "documents").where("doc_id < 300"), table(spark, MID, "labels")
    from cubeforge.sources.storage import shared_dir

    def held():
        files = [p for place in (spark.sparkContext._temp_dir, shared_dir(spark)) for p in Path(place).rglob("*") if p.is_file()]
        return {p for p in files if "cubeforge-examples" in str(p) or str(p).startswith(spark.sparkContext._temp_dir) and p.stat().st_size > 100_000}

    before = held()
    kept = toxicity.drop_toxic(docs, labels)
    assert not held() - before
    marked = {r["doc_id"] for r in toxicity.toxicity(docs, labels).where("score >= 0.7").collect()}
    assert marked and sorted(r["doc_id"] for r in kept.collect()) == [k for k in sorted(r["doc_id"] for r in docs.collect()) if k not in marked]


def test_toxicity_holds_a_slice_of_the_texts_at_a_time(spark, monkeypatch):
    """A worker turns one slice of a batch into strings, not all of it, and the pipeline's stage sends small batches; scores stay the same."""
    index = toxicity.Index([(["a"], [1]), (["b"], [1])] * 20, [1, 0] * 20)
    texts = [None, "", *(f"a {'x ' * 5000}" if i % 3 else "b" for i in range(600))]
    columns = {"doc_id": list(range(602)), "text": texts, "digest": ["d"] * 602, "held_out": [True] * 602}
    out = list(toxicity.scored(index, list(range(40)), iter([pa.RecordBatch.from_pydict(columns)])))
    assert len(out) > 3 and [k for b in out for k in b.column("doc_id").to_pylist()] == columns["doc_id"]
    assert [s for b in out for s in b.column("score").to_pylist()] == [s for s, _ in index.scores(texts)]
    key, sent, write = "spark.sql.execution.arrow.maxRecordsPerBatch", {}, toxicity.stored
    before = spark.conf.get(key)
    monkeypatch.setattr(toxicity, "stored", lambda df, label: (sent.update({label: int(spark.conf.get(key))}), write(df, label))[1])
    toxicity.drop_toxic(table(spark, SMALL, "documents"), table(spark, SMALL, "labels"))
    assert sent["toxic"] <= toxicity.SENT and spark.conf.get(key) == before


def test_suffix_order_sorts_by_the_first_bytes():
    rng = np.random.default_rng(0)
    for _ in range(100):
        width, n = int(rng.integers(1, 30)), int(rng.integers(1, 400))
        raw = rng.integers(97, 97 + int(rng.integers(1, 4)), n).astype(np.uint8)
        order, rank = suffix_dedup.suffix_order(raw, width)
        start = [raw[i : i + width].tobytes() for i in range(n)]
        assert [start[i] for i in order] == sorted(start)
        assert rank.tolist() == [sorted(start).index(w) for w in start]


def test_toxicity_neighbours_of_many_texts_are_those_of_each():
    rng = np.random.default_rng(4)
    bags = [Counter(f"w{int(i)}" for i in rng.zipf(1.2, 60) if i < 5000) for _ in range(900)]
    index = toxicity.Index([(list(b), list(b.values())) for b in bags], [int(i % 3 == 0) for i in range(900)])
    vectors = [index.vector(b.keys(), b.values()) for b in bags[:150]]
    many = index.nearest_all(vectors, range(150))
    each = [index.nearest(v, i) for i, v in enumerate(vectors)]
    assert all(np.allclose([s for s, _ in a], [s for s, _ in b]) for a, b in zip(many, each, strict=True))
    assert sum([i for _, i in a] != [i for _, i in b] for a, b in zip(many, each, strict=True)) == 0


def test_suffix_dedup_matches_brute_force(spark):
    docs = [(r.doc_id, (r.text or "").encode()) for r in table(spark, SMALL, "documents").collect()]
    docs += [(9001, b"ab" * 300), (9002, b"x" * 450), (9003, docs[0][1][:260] + b"!"), (9003, b"")]
    seen = Counter(t[i : i + 200] for _, t in docs for i in range(len(t) - 199))
    want = []
    for d, t in docs:
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - 199):
            if seen[t[i : i + 200]] > 1:
                gone[i : i + 200] = True
        kept = bytes(np.frombuffer(t, np.uint8)[~gone])
        want.append((d, len(t), int(gone.sum()), hashlib.sha256(kept).hexdigest()))
    df = spark.createDataFrame([(d, t.decode(errors="surrogateescape")) for d, t in docs if d < 9003] + [(9003, docs[-2][1].decode(errors="ignore")), (9003, None)], "doc_id long, text string")
    got = [(r.doc_id, r.n_bytes, r.n_removed, hashlib.sha256(r.kept).hexdigest()) for r in suffix_dedup.dedup(df).collect()]
    assert sorted(g for g in got if g[0] < 9003) == sorted(w for w in want if w[0] < 9003)


def test_recurrent_model_beats_the_base_on_held_out_documents(spark):
    docs = {r.doc_id: r.text for r in table(spark, MID, "documents").collect()}
    words = {d: re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) + [" "] for d, t in docs.items()}
    counts = Counter(w for d, ws in words.items() if zlib.crc32(str(d).encode()) % 7 != 2 for w in ws)
    n, v = sum(counts.values()), len(counts)
    rows = recurrent_lm.op10_recurrent_lm(spark, MID).collect()
    for r in rows:
        base = sum(np.log10((counts[w] + 1) / (n + v + 1)) for w in words[r.doc_id])
        assert r.train_tokens == n and r.n_tokens == len(words[r.doc_id]) and abs(base - r.base_score) < 1e-6 * abs(base)
        assert r.n_known == sum(counts[w] > 0 for w in words[r.doc_id])
    held = [r for r in rows if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_gradients_match_differences():
    net = recurrent_lm.Gru(np.arange(200, 0, -1).astype(float))
    x = np.random.default_rng(1).integers(0, 200, (5, 3))
    h0 = np.zeros((3, recurrent_lm.HIDDEN))

    def loss():
        h, total = h0, 0.0
        for t in range(4):
            h, _ = net.cell(x[t], h)
            total -= net.log_probability(h, x[t + 1])[0].sum()
        return total

    before = {k: v.copy() for k, v in net.p.items()}
    slopes = {}
    for name in ("W", "U", "C"):
        at = (1, 2)
        net.p[name][at] += 1e-5
        up = loss()
        net.p[name][at] -= 2e-5
        slopes[name] = (up - loss()) / 2e-5
        net.p[name][at] += 1e-5
    net.train_window(x[:4], x[1:], h0, 0.0)
    for name, slope in slopes.items():
        assert abs(net.moments[name][0][1, 2] / 0.1 * 3 - slope) < 1e-3 * max(1, abs(slope)), name
    assert all(np.allclose(before[k], net.p[k]) for k in before)


def test_softmax_gives_shares_in_class_order():
    """The gradient takes the shares that the log-probability has made, class by class, instead of a second exponential."""
    net, rng = recurrent_lm.Gru(np.arange(200, 0, -1).astype(float)), np.random.default_rng(3)
    h, y = rng.normal(0, 1, (30, recurrent_lm.HIDDEN)), rng.integers(0, 200, 30)
    lp, classes, members, c, m, order, groups = net.log_probability(h, y)
    assert np.allclose(classes.sum(axis=1), 1) and np.allclose(members.sum(axis=1), 1) and (np.diff(c[order]) >= 0).all()
    for i, k in enumerate(y):
        x, w = h[i] @ net.p["C"].T + net.p["c"], h[i] @ net.p["M"][k // net.members].T + net.p["m"][k // net.members]
        want = x[k // net.members] - np.log(np.exp(x).sum()) + w[k % net.members] - np.log(np.exp(w).sum())
        assert abs(lp[i] - want) < 1e-9
    assert [(a, b.stop - b.start) for a, b in groups] == sorted(Counter((y // net.members).tolist()).items())


def test_recurrent_model_trains_on_every_training_document(spark):
    rows = spark.range(2300).selectExpr("id as row", "concat('w', id % 2100, ' and w', id % 1900) as text")
    _, ids, model, (n, v, *_) = recurrent_lm.vocabulary_and_model(rows)
    assert n == 4 * 2300 and len(ids) == 1999 and recurrent_lm.learn(rows, ids, model, n) == recurrent_lm.EPOCHS * n
    assert recurrent_lm.model_words(10**8, 10**6) == 10_000


def test_raking_meets_the_margins():
    codes = np.array([[0, 0, 0], [0, 1, 0], [1, 0, 0], [1, 1, 0]])
    tokens = np.array([10.0, 20, 30, 40])
    f = mixing.rake(codes, tokens, [np.array([0.5, 0.5]), np.array([0.3, 0.7]), np.array([1.0])])
    mass = f * tokens / tokens.sum()
    assert np.allclose(np.bincount(codes[:, 0], mass), [0.5, 0.5]) and np.allclose(np.bincount(codes[:, 1], mass), [0.3, 0.7])


def test_margins_are_met_below_the_cap():
    rng = np.random.default_rng(4)
    codes = np.column_stack([rng.integers(0, 3, 60), rng.integers(0, 2, 60), rng.integers(0, 4, 60)])
    tokens = rng.integers(1, 1000, 60).astype(float)
    goals = [np.full(k, 1 / k) for k in (3, 2, 4)]
    _, p = mixing.calibrate(codes, tokens, goals, 0.5)
    assert p.max() <= 1 and mixing.margin_miss(codes, p * tokens, goals) < 0.01


def test_warc_records_refer_to_their_response():
    raw = warc.response_of("http://a/ b", "<title>T&amp;x</title><p>Hi <a href='/x?a=1&amp;b'>there</a></p><script>no</script><![foo bar", "2024-01-01T00:00:00Z", {"Server": "s"})
    headers, http, payload = warc.parse(raw)
    meta, conversion = warc.derive(raw)
    assert meta[2] == conversion[2] == headers["WARC-Record-ID"] and meta[4] == warc.digest(payload) == headers["WARC-Payload-Digest"]
    body = conversion[7].split(b"\r\n\r\n")[1]
    assert body == b"T&x\nHi there" and conversion[5] == warc.digest(body)
    assert b"Server: s" in meta[7] and b"/x?a=1&b" in meta[7] and http[0] == "HTTP/1.1 200 OK"
    assert [r[0] for r in warc.derive(b"")] == ["metadata", "conversion"]


def test_span_removal_leaves_the_other_words(spark):
    item = " ".join(words_of(9, 12))
    docs = spark.createDataFrame([(1, "One two, " + item.upper() + " three!", 5), (2, "clean text", 6), (3, None, 7)], "doc_id long, text string, _digest int")
    items = spark.createDataFrame([(1, item)], "item_id long, text string")
    got = {r.doc_id: r for r in decontamination.decontaminate(docs, items, spans=True).collect()}
    assert got[1].text == "One two three!" and got[2].text == "clean text" and got[3].text is None and got[1]._digest == 5
    assert {r.doc_id for r in decontamination.decontaminate(docs, items).collect()} == {2, 3}


def test_components_join_chains(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(1, 20)] + [(30, 31), (31, 30)], "a long, b long")
    got = {r.id: r.component_id for r in components(e, "chain").collect()}
    assert got == {i: 1 for i in range(1, 21)} | {30: 30, 31: 30}


def test_more_links_join_found_components(spark):
    first = spark.createDataFrame([(1, 2), (3, 4), (5, 6)], "a long, b long")
    more = spark.createDataFrame([(2, 1), (4, 6), (7, 8), (8, 5)], "a long, b long")
    found = merged(components(first, "first"), more, "more")
    assert {r.id: r.component_id for r in found.collect()} == {1: 1, 2: 1, 3: 3, 4: 3, 5: 3, 6: 3, 7: 3, 8: 3}
    assert merged(found, first, "none") is found


def test_sets_that_share_a_passage_keep_their_links(spark):
    rng = np.random.default_rng(5)
    passage = [f"p{i}" for i in range(120)]
    texts = [" ".join(passage[: 120 - int(rng.integers(0, 8))] + [f"w{k}x{i}" for i in range(int(rng.integers(2, 40)))]) for k in range(60)]
    sets = [{tuple(t.split()[i : i + 5]) for i in range(len(t.split()) - 4)} for t in texts]
    root = list(range(60))
    for a in range(60):
        for b in range(a):
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = root[a], root[b]
                root = [min(x, y) if r in (x, y) else r for r in root]
    assert 1 < len(set(root)) < 60
    got = {r.doc_id: r.component_id for r in ngram_join.classes(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert got == dict(enumerate(root))


def test_near_copies_among_strangers_meet_their_kind_first(spark):
    """Strangers that share a rare shingle with some of a group of near copies have the smallest ids; a third of the group's pairs link and few are compared."""
    rng = np.random.default_rng(12)
    sets = [[*range(40), *(1000 * (k + 1) + x for x in range(110)), 10**6 + k] for k in range(60)]
    for k in range(60, 220):
        lost = set(rng.choice(range(40, 150), int(rng.integers(2, 11)), replace=False).tolist())
        sets.append([x for x in range(150) if x not in lost] + [1000 * (k + 1) + x for x in range(len(lost))] + [10**6 + (7 * k + 11 * j) % 60 for j in range(6)])
    whole = [set(x) for x in sets]
    links = {(a, b) for a, b in itertools.combinations(range(220), 2) if similar(whole[a], whole[b])}
    held, met = spark.createDataFrame(list(enumerate(sets)), "id long, shingles array<long>"), []

    def verify(pairs):
        rows = [(r["a"], r["b"]) for r in pairs.collect()]
        met.append(len(rows))
        return spark.createDataFrame([p for p in rows if p in links or p[::-1] in links], "a long, b long")

    blocks = held.select(F.explode("shingles").alias("h"), "id", F.size("shingles").alias("n"))
    got = {r["id"]: r["component_id"] for r in clusters(meeting(blocks, "kind"), verify, held, "kind").collect()}
    want = closure(dict(enumerate(whole)), similar)
    assert all(got.get(k, k) == c for k, c in want.items()) and 3 * len(links) > 160 * 159 / 2
    assert met[-1] < len(links) / 2, met


def test_near_copies_that_seldom_link_make_few_pairs(spark):
    """Of a group whose members share most of one base, only pairs near a link are compared; the links are those of brute force."""
    rng = np.random.default_rng(11)
    sets = []
    for k in range(120):
        lost = set(rng.choice(150, int(rng.integers(8, 32)), replace=False).tolist())
        sets.append([x for x in range(150) if x not in lost] + [1000 * (k + 1) + x for x in range(len(lost))])
    links = {(a, b) for a, b in itertools.combinations(range(120), 2) if similar(set(sets[a]), set(sets[b]))}
    held, met = spark.createDataFrame(list(enumerate(sets)), "id long, shingles array<long>"), []

    def verify(pairs):
        rows = [(r["a"], r["b"]) for r in pairs.collect()]
        met.append(len(rows))
        return spark.createDataFrame([p for p in rows if p in links or p[::-1] in links], "a long, b long")

    blocks = held.select(F.explode("shingles").alias("h"), "id", F.size("shingles").alias("n"))
    got = {r["id"]: r["component_id"] for r in clusters(meeting(blocks, "near"), verify, held, "near").collect()}
    root = list(range(120))
    for a, b in links:
        x, y = sorted((root[a], root[b]))
        root = [x if r == y else r for r in root]
    assert 1 < len(set(root)) and {k: got.get(k, k) for k in range(120)} == dict(enumerate(root))
    print("pairs met", met, len(links), len(set(root)))
    assert met[-1] < 300


@pytest.mark.parametrize("empty", [False, True])
def test_odd_and_empty_tables(spark, empty):
    docs = odd_docs(spark)
    docs = docs.limit(0) if empty else docs
    n = docs.count()
    labels = spark.createDataFrame([(1, 1), (4, 0), (None, 1)], "doc_id long, toxic int")
    items = spark.createDataFrame([(1, "a b c"), (2, None)], "item_id long, text string")
    assert ngram_join.classes(docs).count() == n
    assert substring_dedup.dedup_paragraphs(docs).count() == n
    assert toxicity.toxicity(docs, labels).count() == n
    assert decontamination.contamination(docs, items).count() == n
    assert mixing.mix(docs).count() == n
    assert suffix_dedup.dedup(docs).count() == n
    assert recurrent_lm.score_documents(docs).count() == n


def test_the_optimiser_moves_neighbouring_rows_in_small_pieces_to_the_same_weights(monkeypatch):
    rng, sizes = np.random.default_rng(4), []
    net = recurrent_lm.Gru(np.ones(9000), np.float32)
    moved = recurrent_lm.Gru.moved
    monkeypatch.setattr(recurrent_lm.Gru, "moved", lambda self, p, *rest: sizes.append(p.size) or moved(self, p, *rest))
    used = np.setdiff1d(np.arange(net.classes), [0, 7, 50])
    for net.steps, (name, rows) in enumerate(itertools.product(("M", "m", "E", "W"), (slice(None), used, np.array([3]), np.array([1, 4, 9, 30]))), 1):
        p, (a, b) = net.p[name].copy(), [x.copy() for x in net.moments[name]]
        v = rng.normal(0, 1, p[rows].shape).astype(np.float32)
        c = np.clip(v, -1, 1)
        a[rows] = a[rows] * np.float32(0.9) + np.float32(0.1) * c
        b[rows] = b[rows] * np.float32(0.999) + c * c * np.float32(0.001)
        p[rows] -= a[rows] / (np.sqrt(b[rows] * np.float32(1 / (1 - 0.999**net.steps))) + np.float32(1e-8)) * np.float32(0.004 / (1 - 0.9**net.steps))
        sizes.clear()
        net.adjust(name, rows, v, 0.004)
        assert max(sizes) <= recurrent_lm.BLOCK or len(v) <= 4
        for mine, plain in zip((net.p[name], *net.moments[name]), (p, a, b), strict=True):
            np.testing.assert_array_equal(mine, plain)
    assert recurrent_lm.BLOCK < net.p["M"].size
