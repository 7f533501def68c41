"""Quality, exact dedup, BPE, near dedup and mixing against brute force and odd tables."""

import base64
import hashlib
import random
import struct

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from latticespark.llm import op1_quality, op2_exact_dedup, op6_bpe, op7_minhash, op9_mixing, shingles
from latticespark.llm.shingles import words_of

SF = "/root/testdata/sf0.01"
ODD = "doc_id long, text string, lang string, source string, n_chars long, key long, hub long, bucket long"
ROWS = [(1, "", "en", "a", 0, 1, 1, 1), (2, None, None, None, None, None, None, None), (3, "a b c d e f", "en", "a", 11, 1, 1, 1), (4, "A b\tc  d e f", "en", "b", 12, 1, 1, 1),
        (5, "a b c d e f", "en", "b", 11, 1, 1, 1), (6, "x y", "en", "b", 3, 1, 1, 1), (7, "x  Y", "en", "b", 4, 1, 1, 1), (8, " \n", "en", "b", 2, 1, 1, 1), (9, "w " * 60000, "en", "c", 1, 1, 1, 1)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet").toPandas()


def brute_components(docs):
    """Smallest reachable id of each document, every pair of documents that share a shingle being compared."""
    sets, by, parent = {}, {}, {}
    for i, t in zip(docs.doc_id, docs.text):
        w = words_of(t)
        k = min(5, len(w))
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if w else set()
        parent[i] = i
        for s in sets[i]:
            by.setdefault(s, []).append(i)

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in {b for s in sets[a] for b in by[s] if b > a}:
            both = len(sets[a] & sets[b])
            if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    return {i: (len(sets[i]), root(i)) for i in sets}


def test_near_duplicates_equal_brute_force(spark, docs):
    out = op7_minhash.query(spark, SF).toPandas()
    want = brute_components(docs)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in out.itertuples()} == want
    assert (out.kept == (out.doc_id == out.component_id)).all()
    assert (~out.kept).sum() > 0


def test_encoding_equals_the_library(spark, docs):
    from latticespark import _tokenizer_assets as P
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path(op6_bpe.VOCABULARY), "rb"))}
    enc = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    out = op6_bpe.query(spark, SF).toPandas().set_index("doc_id")
    assert len(out) == len(docs)
    for i, t in zip(docs.doc_id, docs.text):
        ids = enc.encode_ordinary(t or "")
        assert out.n_tokens[i] == len(ids)
        assert out.ids_sha256[i] == hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest()
        assert out.decoded_sha256[i] == hashlib.sha256((t or "").encode()).hexdigest()


def test_quality_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    out = op1_quality.query(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").toPandas()
    good, bad = out[out.quality == 1], out[out.quality == 0]
    assert good.predicted.mean() > 0.97
    assert bad.predicted.mean() < 0.1


def test_odd_rows(spark):
    odd = spark.createDataFrame(ROWS, ODD)
    d = {r.doc_id: r for r in op2_exact_dedup.dedup(odd).collect()}
    assert d[2].keep_id == 1 and d[5].keep_id == 3 and d[4].keep_id == 4 and d[8].keep_id == 8
    n = {r.doc_id: r for r in op7_minhash.near_duplicates(odd).collect()}
    assert n[1].n_shingles == n[8].n_shingles == 0 and n[2].component_id == 2 and n[8].component_id == 8
    assert n[4].component_id == n[5].component_id == 3 and n[7].component_id == 6 and n[9].n_shingles == 1
    assert op6_bpe.stage(spark, odd, "").count() == len(ROWS)
    m = op9_mixing.mix(odd)
    assert m.select("doc_id").distinct().count() == len(ROWS)
    assert op1_quality.score(odd, op1_quality.fit([])).where("score = 0.5").count() == len(ROWS)


def test_empty_tables(spark):
    none = spark.createDataFrame([], ODD)
    assert op2_exact_dedup.dedup(none).count() == 0
    assert op7_minhash.near_duplicates(none).count() == 0
    assert op6_bpe.stage(spark, none, "").count() == 0
    assert op9_mixing.mix(none).count() == 0


def test_repeated_rows_stay(spark):
    twice = spark.createDataFrame(ROWS + ROWS + [(None, "null id", "en", "a", 1, 1, 1, 1)], ODD)
    assert op2_exact_dedup.dedup(twice).count() == 19
    assert op7_minhash.near_duplicates(twice).count() == 19
    assert op6_bpe.stage(spark, twice, "").count() == 19


def test_index_rejects_nonmembers(spark):
    history = spark.range(500).selectExpr("sha2(cast(id as string), 256) sha", "id keep_id", "1L group_size")
    index, buckets = op2_exact_dedup.build_index(history)
    rows = spark.range(1000).selectExpr("id", "sha2(cast(id as string), 256) sha")
    out = op2_exact_dedup.lookup(rows, index, buckets).select("id", "hit.keep_id").toPandas()
    assert (out[out.id < 500].keep_id == out[out.id < 500].id).all() and out[out.id >= 500].keep_id.isna().all()


def test_exponents():
    counts = [1000, 100, 10]
    a = op9_mixing.bisect_exponent(counts, repeat_limit=3)
    assert abs(max(op9_mixing.repeats(counts, a)) - 3) < 1e-6
    a = op9_mixing.bisect_exponent(counts, target_entropy=0.8)
    assert abs(op9_mixing.entropy(op9_mixing.weights(counts, a)) - 0.8) < 1e-6


def test_mixing_meets_the_budget(spark):
    rows = pd.DataFrame({"doc_id": range(6000), "text": ["abcd" * (1 + i % 7) for i in range(6000)], "source": ["hot" if i % 3 else f"s{i % 5}" for i in range(6000)]})
    docs = spark.createDataFrame(rows)
    got = op9_mixing.mix(docs, repeat_limit=1.5).withColumn("t", op9_mixing.tokens()).groupBy("source").sum("t").toPandas().set_index("source")["sum(t)"]
    base = rows.assign(t=[1 + i % 7 for i in range(6000)]).groupby("source").t.sum()
    ratio = (got / base).to_dict()
    assert ratio["hot"] == 1 and abs(max(ratio.values()) - 1.5) < 0.02


def test_entropy_targets_outside_the_token_shares():
    counts = [10, 20, 70]
    for target in (0.01, 0.3, 0.7, 1.0):
        a = op9_mixing.bisect_exponent(counts, target_entropy=target)
        assert abs(op9_mixing.entropy(op9_mixing.weights(counts, a)) - target) < 1e-6
    assert op9_mixing.bisect_exponent(counts, target_entropy=0.3) > 1
    for bad in (1.2, 0.0, -1.0):
        with pytest.raises(ValueError):
            op9_mixing.bisect_exponent(counts, target_entropy=bad)
    with pytest.raises(ValueError):
        op9_mixing.bisect_exponent([50, 50, 10], target_entropy=0.5)
    assert op9_mixing.bisect_exponent([5, 5], target_entropy=op9_mixing.entropy([0.5, 0.5])) == 0.0


def test_batch_words_equal_plain_words():
    texts = ["A b\tCé", None, "", " \x0b\r\n", "one", "  lead and trail  ", "Äx 你好　wide", "x" * 9000 + " y", "a b c d e f", "b a"]
    data, offsets = shingles.buffers(pa.array(texts).slice(0))
    h, first = shingles.word_hashes(data, offsets)
    seen = {}
    for i, t in enumerate(texts):
        own = words_of(t)
        assert first[i + 1] - first[i] == len(own)
        for w, x in zip(own, h[first[i] : first[i + 1]].tolist()):
            assert seen.setdefault(w, x) == x
    assert len(set(seen.values())) == len(seen)
    s, begin = shingles.shingle_hashes(h, first)
    want = [max(len(words_of(t)) - 4, min(len(words_of(t)), 1)) for t in texts]
    assert np.diff(begin).tolist() == want and len(set(s.tolist())) == len(s)


def test_tiled_groups_keep_all_links(spark, monkeypatch):
    """One large group of near copies, all of it in tiles of a few members, against all pairs."""
    rng = random.Random(4)
    base = [f"w{rng.randrange(5000)}" for _ in range(120)]
    texts = []
    for i in range(160):
        own = list(base)
        for _ in range(rng.randrange(14)):
            own[rng.randrange(120)] = f"z{rng.randrange(90000)}"
        texts.append(" ".join(own + [f"q{i}"]))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    monkeypatch.setattr(op7_minhash, "KEY_TILE", 20)
    monkeypatch.setattr(op7_minhash, "SET_TILE", 2000)
    out = {r.doc_id: r.component_id for r in op7_minhash.near_duplicates(docs).collect()}
    sets = [{tuple(t.split()[i : i + 5]) for i in range(len(t.split()) - 4)} for t in texts]
    up = list(range(160))
    for i in range(160):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                a, b = up[i], up[j]
                up = [min(a, b) if x in (a, b) else x for x in up]
    assert len(set(up)) > 3 and [out[i] for i in range(160)] == up


def test_rows_that_share_an_id_keep_their_own_text(spark):
    long = " ".join(f"w{i}" for i in range(30))
    docs = spark.createDataFrame([(3, long, "x"), (5, "only here " + long[::-1], "y"), (5, long, "z")], "doc_id long, text string, mark string")
    kept = op7_minhash.stage(spark, docs, "").collect()
    assert sorted((r.doc_id, r.mark) for r in kept) == [(3, "x"), (5, "y")]


def test_mixing_budgets_orders_and_clashing_columns(spark):
    rows = [(i, "abcd" * (1 + i % 7), ["hot", "hot", "mid", "rare"][i % 4] if i % 50 else None, 1, 2, 3, "x", 5, 6) for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, whole int, edge int, epochs int, room string, last_key int, mix_key int")
    op9, limit = op9_mixing, op9_mixing.BLOCK_TOKENS
    try:
        op9.BLOCK_TOKENS = 100
        base = {s: n for s, n in docs.groupBy("source").agg(F.sum(op9.tokens())).collect()}
        out = op9.mix(docs, target_entropy=1.2, budget=6000).withColumn("t", op9.tokens())
        got = {s: n for s, n in out.groupBy("source").agg(F.sum("t")).collect()}
        share = [n / 6000 for n in got.values()]
        assert abs(sum(got.values()) - 6000) < 30 and abs(op9.entropy(share) - 1.2) < 0.01
        assert got["hot"] < base["hot"] and out.columns[:9] == ["doc_id", "text", "source", "whole", "edge", "epochs", "room", "last_key", "mix_epoch"]
        many = op9.mix(docs, target_entropy=1.2, budget=60000).toPandas()
        rare = many[many.source == "rare"]
        full = [list(g.sort_values(["mix_order", "mix_key"]).doc_id) for e, g in rare.groupby("mix_epoch")]
        assert len(full) > 2 and sorted(full[0]) == sorted(full[1]) and full[0] != full[1]
        assert list(rare[rare.mix_epoch == 0].sort_values("mix_order").mix_block.unique()) != list(rare[rare.mix_epoch == 1].sort_values("mix_order").mix_block.unique())
    finally:
        op9.BLOCK_TOKENS = limit
    assert abs(op9.search_exponent(spark.createDataFrame([(10,), (20,), (70,)], "total long"), 0.3) - op9.bisect_exponent([10, 20, 70], target_entropy=0.3)) < 1e-6
    with pytest.raises(ValueError):
        op9.mix(docs, target_entropy=9.0)
    assert op9.mix(docs.where("false"), target_entropy=0.5).count() == 0


def test_history_of_earlier_digests(spark):
    docs = spark.createDataFrame([(10, "old"), (11, "new  one"), (12, "new one"), (13, "old"), (14, "alone"), (None, "alone"), (None, "nobody")], "doc_id long, text string")
    old = spark.createDataFrame([("old", 3, 2), ("unseen", 4, 1)], "text string, keep_id long, group_size long").select(op2_exact_dedup.digest(F.col("text")).alias("sha"), "keep_id", "group_size")
    out = {(r.doc_id, r.text_sha256): r for r in op2_exact_dedup.dedup(docs, old).collect()}
    by = {i: r for (i, _), r in out.items() if i}
    assert [by[i].keep_id for i in range(10, 15)] == [3, 11, 11, 3, 14]
    assert [by[i].group_size for i in range(10, 15)] == [4, 2, 2, 4, 2] and not by[10].kept and by[11].kept


def test_dedup_stage_goes_by_text(spark):
    docs = spark.createDataFrame([(3, "b", 1), (5, "a only here", 2), (5, "b", 3), (None, "b", 4), (None, "c", 5)], "doc_id long, text string, gone_sha long")
    assert sorted(r.gone_sha for r in op2_exact_dedup.stage(spark, docs, "").collect()) == [1, 2, 5]


def test_quality_threshold_is_the_quantile(spark):
    rng = random.Random(1)
    rows = [(i, " ".join(rng.choice(["fine", "words", "here"]) + ("!|" * (i % 4 == 0)) for _ in range(rng.randrange(20, 60))), int(i % 4 != 0)) for i in range(800)]
    model = op1_quality.fit(rows)
    docs = spark.createDataFrame([(i, t, "own", y) for i, t, y in rows], "doc_id long, text string, score string, y int")
    out = op1_quality.score(docs, model, "rated").toPandas()
    assert abs((out.rated < op1_quality.LIMIT).mean() - 0.25) < 0.02
    edge = out[out.rated < op1_quality.LIMIT].rated.max(), out[out.rated >= op1_quality.LIMIT].rated.min()
    assert edge[0] < op1_quality.LIMIT <= edge[1] and (out.score == "own").all()
    assert op1_quality.score(docs.where("false"), model).count() == 0
    twice = op1_quality.score(docs.limit(5).union(docs.limit(5)), model).groupBy("doc_id").agg(F.countDistinct("score").alias("n")).toPandas()
    assert (twice.n == 1).all()
