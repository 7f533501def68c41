"""The corpus pipeline against a brute-force version, and odd tables of the classifiers and the chat operator."""

import base64
import re

import numpy as np
from latticespark import _tokenizer_assets as P
import tiktoken
from pyspark.sql import functions as F

import corpus_pipeline
from latticespark.llm import op1_quality, op6_bpe, op8_toxicity, op10_chat
from latticespark.llm.shingles import words_of

SF = "/root/testdata/sf0.001"


def brute_kept(rows):
    """Ids left after exact and near dedup of (id, text) rows, by comparing all pairs."""
    first = {}
    for i, t in sorted(rows):
        first.setdefault(re.sub(r"[\x20\x09-\x0D]+", " ", t or ""), i)
    kept = sorted(first.values())
    text = dict(rows)
    sets = {}
    for i in kept:
        w = words_of(text[i])
        sets[i] = {tuple(w[j : j + 5]) for j in range(len(w) - 4)} or ({tuple(w)} if w else set())
    up = {i: i for i in kept}
    for x in kept:
        for y in kept:
            both = len(sets[x] & sets[y])
            if x < y and both and 100 * both >= 75 * (len(sets[x]) + len(sets[y]) - both):
                lo = min(up[x], up[y])
                up = {k: lo if v in (up[x], up[y]) else v for k, v in up.items()}
    return {i for i in kept if up[i] == i}


def test_pipeline_equals_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    good = [(r.doc_id, r.text) for r in op1_quality.stage(spark, docs, SF).collect()]
    want = brute_kept(good)
    out = corpus_pipeline.run(spark, SF)
    assert set(docs.columns) - {"text"} <= set(out.columns)
    rows = out.collect()
    assert {r.doc_id for r in rows} == want and 0 < len(want) < len(good)
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path(op6_bpe.VOCABULARY), "rb"))}
    enc = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    text = dict(good)
    for r in rows:
        ids = np.frombuffer(r.token_ids, "<u4").tolist()
        assert ids == enc.encode_ordinary(text[r.doc_id] or "") and r.n_tokens == len(ids)
    source = {r.doc_id: r.source for r in docs.collect()}
    size = lambda i: max(1, -(-len((text[i] or "").encode()) // 4))
    for s in set(source.values()):
        own = [i for i in want if source[i] == s]
        read = sum(size(r.doc_id) for r in rows if r.source == s)
        assert not own or sum(map(size, own)) <= read <= 1.5 * sum(map(size, own)) + 1


def test_toxicity_of_odd_tables(spark):
    rows = [(i, f"xx{i % 7}a some clean words {'awfulword' if i % 3 == 0 else 'here'} and more", int(i % 3 == 0)) for i in range(600)]
    model = op8_toxicity.fit(rows)
    odd = [(1, None, "own"), (2, "", "own"), (3, "awfulword you", "own"), (3, "awfulword you", "own"), (None, "clean " * 60000, None), (5, "é \x00 ￿", "own")]
    out = op8_toxicity.score(spark.createDataFrame(odd, "doc_id long, text string, score string"), model, "rated").collect()
    assert len(out) == 6 and all(0 <= r.rated <= 1 for r in out)
    by = [r.rated for r in out if r.doc_id == 3]
    assert by[0] == by[1] >= op8_toxicity.LIMIT and all(r.rated < op8_toxicity.LIMIT for r in out if r.doc_id != 3)
    assert next(r.rated for r in out if r.doc_id == 1) == next(r.rated for r in out if r.doc_id == 2)


def test_chat_of_tables_with_clashing_columns(spark):
    rows = [(1, 0, "user", "hi", 1, "x"), (1, 0, "user", "hi", 1, "x"), (1, 1, "assistant", "yes", 1, "x"), (None, 0, None, None, 1, None)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, window int, formatted string")
    out = {r.conv_id: r for r in op10_chat.digests(op10_chat.windows(df)).collect()}
    assert out[1].n_turns == 3 and out[1].loss_chars == 3 and out[None].n_turns == 1


def test_windows_stay_within_their_budget(spark):
    rows = [(c, t, ["system", "user", "assistant"][0 if t == 0 else 1 + t % 2], "w" * ((37 * c + 91 * t) % 700)) for c in range(12) for t in range(30)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    for r in op10_chat.windows(df, 400, 120).collect():
        turns = op10_chat.read_turns(r.formatted)
        used = sum(op10_chat.turn_tokens(t) for _, t, *_ in turns)
        assert used <= 400 or len(turns) == r.repeated + 1


def test_quality_fit_takes_one_row_an_id(spark):
    docs = spark.createDataFrame([(1, "b", 0), (1, "a", 0), (2, None, 1), (2, None, 1)], "doc_id long, text string, y int")
    labels = spark.createDataFrame([(1, 1), (2, 0), (2, 0), (None, 1)], "doc_id long, quality int")
    from latticespark.llm.common import labelled_sample

    assert labelled_sample(docs, labels, "quality", F.lit(True), 10) == [(1, "a", 1), (2, "", 0)]
