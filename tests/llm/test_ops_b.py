"""Edit-aware counts, ball tree, passages, toxicity and chat windows against brute force and odd tables."""

import base64
import hashlib
import random

import numpy as np
from latticespark import _tokenizer_assets as P
import pyarrow as pa
import regex
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st

from latticespark.llm import op3_edit_counts, op4_balltree, op5_passages, op6_bpe, op8_toxicity, op10_chat
from latticespark.llm.shingles import words_of

SF = "/root/testdata/sf0.001"
find = regex.compile(P.PATTERN).findall


@settings(max_examples=300, deadline=None)
@given(st.text("ab 1'st.\n\té", max_size=400), st.lists(st.tuples(st.integers(0, 420), st.integers(0, 60), st.text("ab 1's.\n", max_size=90)), max_size=6))
def test_edits_equal_recount(text, edits):
    tree = op3_edit_counts.build(text, find, len)
    for start, removed, added in edits:
        op3_edit_counts.edit(tree, start, removed, added, find)
        start = min(start, len(text))
        text = text[:start] + added + text[start + removed :]
        assert [w for leaf in tree.leaves for w in leaf] == find(text)
        assert tree.sums[1] == (len(text), len(text), len(find(text)))


def test_edit_query_equals_library(spark):
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path(op6_bpe.VOCABULARY), "rb"))}
    enc = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    docs = op3_edit_counts.sample_edits(spark.read.parquet(f"{SF}/documents.parquet")).collect()
    out = {r.doc_id: r for r in op3_edit_counts.query(spark, SF).collect()}
    for d in docs:
        text = d.text or ""
        assert out[d.doc_id].tokens_before == len(enc.encode_ordinary(text))
        for e in d.edits:
            text = text[: e.start] + e.added + text[e.start + e.removed :]
        assert out[d.doc_id].tokens_after == len(enc.encode_ordinary(text))


def test_top_k_with_ties_and_bad_rows(spark):
    rng = np.random.default_rng(1)
    x = rng.integers(-3, 4, (900, 6)).astype(float) / 4
    x[300:600] = x[0]
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(1000, None), (1050, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (1100, [float("nan")] * 6), (1150, [float("inf")] * 6), (None, [1.0] * 6), (1200, [])]
    v = op4_balltree.usable(spark.createDataFrame(rows, "vec_id long, embedding array<float>"))
    out = op4_balltree.top_k(v, v.where("vec_id % 50 = 0"), 5).toPandas()
    ints = np.floor(x * 256).astype(int)
    for q in range(0, 900, 50):
        s = ints @ ints[q]
        want = sorted((-int(s[i]), i) for i in range(900) if i != q)[:5]
        got = out[out.query_id == q].sort_values("rank")
        assert list(zip(-got.score, got.vec_id)) == want
    assert out.query_id.max() == 850
    empty = v.where("vec_id < 0")
    assert op4_balltree.top_k(empty, empty, 5).count() == 0


def test_compact_windows_cover_all_wide_ranges():
    rng = random.Random(3)
    for size in (5, 9, 1000):
        h = np.array([rng.randrange(1, size) for _ in range(160)], np.uint64)
        begin = np.array([0, 60, 60, 67, 160])
        at, left, right = op5_passages.compact_windows(h, begin, 8, 1)
        nodes = list(zip(left.tolist(), at.tolist(), right.tolist()))
        for lo, hi in zip(begin, begin[1:]):
            for i in range(lo, hi):
                for j in range(i + 7, hi):
                    low = h[i : j + 1].min()
                    assert any(a <= i <= c <= j <= b and h[c] == low for a, c, b in nodes)
        assert all(any(lo <= a <= c <= b < hi for lo, hi in zip(begin, begin[1:])) and b - a >= 7 and h[c] == h[a : b + 1].min() for a, c, b in nodes)


def test_repeated_passages(spark):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    text = lambda n: [word() for _ in range(n)]
    shared, changed = text(60), None
    changed = shared[:30] + ["zzz"] + shared[31:]
    rows = [(1, text(80) + shared + text(40)), (2, shared), (3, text(10) + changed + text(300)), (4, text(200)), (5, shared[:40] + text(100)), (6, text(20) + shared[:49])]
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in rows] + [(7, None), (8, ""), (None, " ".join(shared))], "doc_id long, text string")
    out = op5_passages.repeated_passages(docs).toPandas()
    assert set(out.doc_id) == {1, 2, 3}
    assert out[out.doc_id == 1].start.min() == 80
    assert op5_passages.repeated_passages(docs.where("doc_id < 0")).count() == 0


def test_repeats_equal_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").toPandas()
    by = {}
    for i, t in zip(docs.doc_id, docs.text):
        w = words_of(t)
        for j in range(len(w) - 49):
            by.setdefault(tuple(w[j : j + 50]), set()).add(i)
    want = {i for s in by.values() if len(s) > 1 for i in s}
    assert want <= set(op5_passages.query(spark, SF).toPandas().doc_id)


def test_automaton_equals_edit_distance():
    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a):
            row = _next(row, x, b, i)
        return row[-1]

    def _next(row, x, b, i):
        new = [i + 1]
        for j, y in enumerate(b):
            new.append(min(row[j] + (x != y), row[j + 1] + 1, new[j] + 1))
        return new

    rng = random.Random(2)
    trie = op8_toxicity.build_trie({"abcab": False, "bbaca": False})
    for _ in range(3000):
        w = "".join(rng.choice("abc") for _ in range(rng.randrange(3, 8)))
        d = min(distance(w, "abcab"), distance(w, "bbaca"))
        assert op8_toxicity.match(w, trie) == (2 if d == 0 else 1 if d == 1 else 0), w
    assert op8_toxicity.match("abcabzz", op8_toxicity.build_trie({"abcab": True})) == 2


def test_toxicity_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    out = op8_toxicity.query(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").toPandas()
    assert out[out.toxic == 1].predicted.mean() > 0.85
    assert out[out.toxic == 0].predicted.mean() < 0.01
    none = spark.createDataFrame([], "doc_id long, text string, score string")
    assert op8_toxicity.score(none.drop("score"), op8_toxicity.fit([])).count() == 0


def test_chat_round_trip(spark):
    rows = [(1, 0, "system", "rules <|end|> \\"), (1, 1, "user", "q" * 90), (1, 2, "assistant", "<|turn|>user\nhi\\<|end|>"), (1, 3, None, None), (1, 3, "assistant", ""), (1, 4, "assistant", "x" * 9000), (1, 5, "ro\nle", "\\n<"),
            (2, 1, "user", ""), (2, 1, "user", ""), (None, None, "assistant", "é"), (3, 0, "system", "only"), *[(4, t, ["user", "assistant"][t % 2], f"t{t} " * 50) for t in range(40)]]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r.conv_id: r for r in op10_chat.digests(op10_chat.windows(df, 200, 120)).collect()}
    for conv in {r[0] for r in rows}:
        own = sorted(((r[1] if r[1] is not None else -1, r[2] or "", r[3] or "") for r in rows if r[0] == conv))
        loss = "".join(t for _, r, t in own if r == "assistant")
        assert got[conv].n_turns == len(own)
        assert got[conv].turns_sha256 == hashlib.sha256("".join(f"{r}\n{t}\n" for _, r, t in own).encode()).hexdigest()
        assert (got[conv].loss_chars, got[conv].loss_sha256) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert op10_chat.windows(df, 200, 120).where("conv_id = 4 and repeated > 0").count() > 0
    assert op10_chat.digests(op10_chat.windows(df.where("false"))).count() == 0


def test_filter_before_the_automaton_changes_nothing():
    rng = random.Random(5)
    terms = {"".join(rng.choices("abc", k=n)): stem for n in (1, 4, 5, 6, 8) for stem in (True, False) for _ in range(2)}
    lexicon, trie = op8_toxicity.Matcher(terms), op8_toxicity.build_trie(terms)
    words = {"".join(rng.choices("abcd", k=rng.randint(1, 10))) for _ in range(4000)}
    assert lexicon.of(words) == {w: k for w in words if (k := op8_toxicity.match(w, trie))}


def test_misspelled_learned_terms():
    """Terms as learn_terms gives them: words keep their letters, a word's own beginning is no stem, any one edit is found."""
    bad = ["moron", "stupid", "pathetic", "worthless"]
    rows = [(i, f"xx{i % 7}a some clean words {bad[i % 4] if i % 2 else 'here'} morning stupor", i % 2) for i in range(1, 400)]
    rows += [(1000 + i, f"grumbl{end} clean", 1) for i in range(12) for end in ("ing", "ed", "er")]
    terms = op8_toxicity.learn_terms(*op8_toxicity.count_terms(rows))
    lexicon = op8_toxicity.Matcher(terms)
    assert "moro" not in terms and "stup" not in terms and terms["grumbl"]
    for w in {bad[i % 4] for i in range(1, 400, 2)}:
        assert lexicon.look(w) == 2 and lexicon.look(w + "ish") == 2
        for i in range(len(w)):
            for typo in (w[:i] + w[i + 1 :], w[:i] + "q" + w[i + 1 :], w[:i] + "q" + w[i:]):
                assert lexicon.look(typo) > 0, typo
                assert lexicon.look(typo + "ish") > 0, typo
    assert lexicon.look("grmblish") == 1
    assert all(lexicon.look(w) == 0 for w in ("morning", "stupor", "clean", "words"))


def _words(rng, n):
    return ["".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(n)]


def test_passages_of_chains(spark):
    """Agreement is not transitive: y meets x though x agrees with the smallest id and y does not."""
    rng = random.Random(11)
    for n, spots in ((55, (20, 40)), (100, ())):
        docs, want = [], set()
        for base in range(0, 240, 3):
            words = _words(rng, n)
            if spots:
                x = words[:20] + ["changed"] + words[21:]
                y = x[:40] + ["altered"] + x[41:]
                group = [words, x, y]
            else:
                group = [words[:55], words, words[44:]]
            docs += [(base + i, " ".join(w)) for i, w in enumerate(group)]
            want |= {(base, base + 1), (base + 1, base + 2)}
        out = op5_passages.repeated_passages(spark.createDataFrame(docs, "doc_id long, text string"))
        found = {(min(r.doc_id, r.other_id), max(r.doc_id, r.other_id)) for r in out.collect()}
        assert len(want & found) >= 0.97 * len(want)


def test_exact_links_behind_a_failing_hub(spark):
    """Many documents share a short line; two of them share a passage around it, which the line's hub does not have."""
    rng = random.Random(12)
    line, docs, want = _words(rng, 45), [], set()
    for i in range(60):
        docs.append((i, " ".join(_words(rng, 90) + line + _words(rng, 90))))
    for base in range(100, 160, 2):
        passage = _words(rng, 12) + line + _words(rng, 12)
        docs += [(base + j, " ".join(_words(rng, 70) + passage + _words(rng, 70))) for j in (0, 1)]
        want |= {base, base + 1}
    out = op5_passages.repeated_passages(spark.createDataFrame(docs, "doc_id long, text string")).toPandas()
    assert want <= set(out.doc_id) and not set(out.doc_id) & set(range(60))
    assert all(abs(out.doc_id - out.other_id) == 1)
    own = out[out.doc_id >= 100]
    assert (own.start <= 72).all() and (own.stop >= 137).all()


def test_only_texts_of_pairs_are_sent(spark, monkeypatch):
    """A text is sent in a round only if a pair of that round asks for it; rows with equal ids are all sent."""
    rng = random.Random(16)
    line, rows = _words(rng, 45), [(1000 + i, " ".join(_words(rng, 120))) for i in range(300)]
    for base in range(0, 40, 2):
        passage = _words(rng, 12) + line + _words(rng, 12)
        rows += [(base + j, " ".join(_words(rng, 70) + passage)) for j in (0, 1)]
    rows += [(7, "other text"), (None, "no id")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    sent, squeeze = spark.sparkContext.accumulator(0), op5_passages._squeeze

    def counted(parts):
        def seen():
            for part in parts:
                sent.add(sum(i >= 1000 for i in part.column("doc_id").to_pylist()))
                yield part

        yield from squeeze(seen())

    monkeypatch.setattr(op5_passages, "_squeeze", counted)
    out = op5_passages.repeated_passages(docs).toPandas()
    assert set(out.doc_id) == set(range(40)) and sent.value <= 3
    pairs = spark.createDataFrame([(i, j) for i, j in ((0, 1), (0, 7), (6, 39))], "hub long, doc_id long")
    got = sorted((r.doc_id, r.text) for r in op5_passages._asked(pairs, docs).collect())
    assert got == sorted(r for r in rows if r[0] in (0, 1, 6, 7, 39))
    assert op5_passages._asked(pairs.where("hub < 0"), docs).count() == 0


def test_classes_of_all_documents(spark):
    """A class follows links over any number of documents, and a document without a passage is its own."""
    rng = random.Random(15)
    parts = [_words(rng, 70) for _ in range(6)]
    rows = [(i + 10, " ".join((parts[i - 1] if i else []) + _words(rng, 30) + parts[i])) for i in range(6)]
    rows += [(1, " ".join(_words(rng, 200))), (2, None), (3, "few words"), (30, " ".join(parts[2])), (30, "other text"), (None, " ".join(parts[0]))]
    got = {r.doc_id: r for r in op5_passages.classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert set(got) == {i for i, _ in rows if i is not None}
    assert {i: r.class_id for i, r in got.items()} == {**{i: 10 for i in (*range(10, 16), 30)}, 1: 1, 2: 2, 3: 3}
    assert all(r.repeated == (r.n_links > 0) == (i >= 10) for i, r in got.items())
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert op5_passages.classes(empty).count() == 0


def test_hubs_over_batches():
    """A key's hub is its first row, also where its rows are spread over several batches."""
    rows = [(1, 5, 50), (1, 5, 51), (1, 6, 60), (1, 9, 90), (2, 3, 30), (2, 3, 31), (4, 2, 20), (4, 7, 70)]
    want = [(1, 6, 60, 5, 50), (1, 9, 90, 5, 50), (4, 7, 70, 2, 20)]
    for n in (1, 2, 3, 8):
        parts = [pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows[i : i + n])], ["key", "doc_id", "span"]) for i in range(0, len(rows), n)]
        assert [tuple(r.values()) for b in op5_passages._meet(iter(parts)) for r in b.to_pylist()] == want


def test_near_copies_of_passages(spark):
    """Recall of near copies with words changed, put in and left out, and no stretch in texts without a copy."""
    rng = random.Random(13)
    docs, near = [], {}
    for base in range(0, 900, 3):
        passage = _words(rng, rng.randrange(60, 140))
        copy = list(passage)
        for _ in range(max(1, len(copy) // 55)):
            at = rng.randrange(5, len(copy) - 5)
            copy[at : at + rng.randrange(2)] = _words(rng, rng.randrange(2))
        shingles = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (passage, copy)]
        both = len(shingles[0] & shingles[1])
        if both >= 0.8 * len(shingles[0] | shingles[1]) and len(copy) >= 55:
            near[base] = len(passage)
            docs += [(base, " ".join(_words(rng, 80) + passage + _words(rng, 40))), (base + 1, " ".join(_words(rng, 10) + copy + _words(rng, 200)))]
        docs.append((base + 2, " ".join(_words(rng, 300))))
    out = op5_passages.repeated_passages(spark.createDataFrame(docs, "doc_id long, text string")).toPandas()
    found = out[(out.doc_id % 3 == 0) & (out.other_id == out.doc_id + 1)].set_index("doc_id")
    good = [b for b in near if b in found.index and (found.loc[[b]].start.min() <= 95) and (found.loc[[b]].stop.max() >= 80 + near[b] - 15)]
    assert len(near) > 150 and len(good) >= 0.9 * len(near)
    assert not (out.doc_id % 3 == 2).any()


def test_passages_of_odd_tables(spark):
    rng = random.Random(14)
    shared = " ".join(_words(rng, 70))
    rows = [(1, shared, 1), (1, shared, 1), (2, "w " * 60000, 1), (3, "w " * 500, 1), (4, " ".join(_words(rng, 60)) + " " + shared, 2), (4, "other text", 3), (5, None, None), (6, "", 0), (None, shared, 0)]
    out = op5_passages.repeated_passages(spark.createDataFrame(rows, "doc_id long, text string, key long")).toPandas()
    assert set(out.doc_id) == {1, 2, 3, 4}
    assert set(out[out.doc_id == 4].start) == {60} and set(out[out.doc_id == 1].other_id) == {4}


def test_long_system_turn_in_every_window(spark):
    system = "rule " * 400
    rows = [(1, None, "user", "before"), (1, 0, "system", system), *[(1, t, ["assistant", "user"][t % 2], f"t{t} " * 90) for t in range(1, 30)], (1, 30, "user", "x" * 3000), (1, 31, "assistant", "end"),
            (2, 0, "system", "s" * 9000), *[(2, t, ["assistant", "user"][t % 2], f"u{t} " * 60) for t in range(1, 6)],
            (3, 0, "system", "s" * 900), *[(3, t, ["assistant", "user"][t % 2], f"v{t} " * 60) for t in range(1, 40)]]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    out = op10_chat.windows(df).collect()
    texts = {1: system, 2: "s" * 9000, 3: "s" * 900}
    fresh = {1: [], 2: [], 3: []}
    for r in sorted(out, key=lambda r: (r.conv_id, r.window)):
        turns = [t[:2] for t in op10_chat.read_turns(r.formatted)]
        fresh[r.conv_id] += turns[r.repeated :]
        assert turns.count(("system", texts[r.conv_id])) == 1
        assert r.window == 0 or turns[0] == ("system", texts[r.conv_id])
        used = sum(op10_chat.turn_tokens(t) for _, t in turns)
        assert used <= op10_chat.BUDGET or len(turns) == r.repeated + 1 and r.repeated <= 1
    for conv, turns in fresh.items():
        assert turns == [(role, text) for c, _, role, text in rows if c == conv]


def test_trees_are_kept_between_batches(spark):
    path = P.path(op6_bpe.VOCABULARY)
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    enc = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    e = "array<struct<start:long,removed:long,added:string>>"
    rows = [(1, "some words here", [(4, 1, " more " * 900)], "x"), (2, None, [(5, 2, "added")], "x"), (3, "", None, "x"), (4, "word " * 40000, [(100000, 50, None), (None, None, "start ")], None), (4, "again", [], "x"), (None, "no id", [(0, 99, "")], "x")]
    docs = spark.createDataFrame(rows, f"doc_id long, text string, edits {e}, word_lengths string")
    first = op3_edit_counts.apply_edits(op3_edit_counts.build_trees(docs, path, P.PATTERN), path, P.PATTERN)
    texts = {1: "some" + " more " * 900 + "words here", 2: "added", 3: "", 4: "start " + ("word " * 40000)[:100000] + ("word " * 40000)[100050:]}
    got = {(r.doc_id, r.text): r for r in first.collect()}
    assert len(got) == 6
    for i, t in texts.items():
        assert got[i, t].tokens_after == len(enc.encode_ordinary(t))
    assert got[4, texts[4]].words_recounted < 300 and got[None, ""].tokens_after == 0 and got[4, "again"].tokens_before == got[4, "again"].tokens_after
    second = spark.createDataFrame([(1, [(40, 3, "Z")])], f"doc_id long, edits {e}")
    again = op3_edit_counts.apply_edits(first.join(second, "doc_id"), path, P.PATTERN).first()
    text = texts[1][:40] + "Z" + texts[1][43:]
    assert again.text == text and again.tokens_after == len(enc.encode_ordinary(text)) and again.words_recounted < 300
    assert op3_edit_counts.apply_edits(op3_edit_counts.build_trees(docs.where("false"), path, P.PATTERN), path, P.PATTERN).count() == 0


def test_top_k_over_many_shards(spark, monkeypatch):
    for name, n in (("SHARD_ROWS", 60), ("BLOCK_ROWS", 3), ("LANE_BLOCKS", 2), ("LEAF", 8)):
        monkeypatch.setattr(op4_balltree, name, n)
    rng = np.random.default_rng(2)
    x = rng.integers(-300, 300, (700, 5)).astype(float)
    rows = [(i, v.tolist(), 0, 1) for i, v in enumerate(x)] + [(50, x[3].tolist(), 0, 1), (51, x[4].tolist(), 0, 1), (51, x[4].tolist(), 0, 1), (900, [1.0, 2.0], 0, 1)]
    v = spark.createDataFrame(rows, "vec_id long, v array<double>, part int, block int")
    ids, ints = np.array([r[0] for r in rows[:-1]]), np.array([r[1] for r in rows[:-1]]).astype(int)
    out = op4_balltree.top_k(v, v.where("vec_id % 50 = 0 and vec_id <> 50"), 5).toPandas()
    for q in [i for i in range(0, 700, 50) if i != 50]:
        want = sorted((-int(s), int(i)) for s, i in zip(ints @ ints[q], ids) if i != q)[:5]
        got = out[out.query_id == q].sort_values("rank")
        assert list(zip(-got.score, got.vec_id)) == want
    assert 900 not in set(out.query_id)
