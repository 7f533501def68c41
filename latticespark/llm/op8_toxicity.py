"""Toxicity from a learned lexicon, matched through Levenshtein automata over its trie.

Terms are whole words and word stems whose documents are mostly labelled toxic. A word is matched by running the automaton of
all strings within one edit of it over the trie; a hit is exact, or misspelled where term and word are long enough. A stem is
matched, exactly or misspelled, as the beginning of a word. A window of
``CONTEXT`` characters on either side of a hit tells quotation (a quote mark before and after it) from abuse. A logistic model over
hit counts and rates, fitted on features whose lexicon came from the other half of the rows, gives the score.

Null text counts as empty; a text without hits is scored by the intercept; equal texts, repeated rows among them, get equal scores; a very
long text is scored whole, one at a time; without labels of both kinds the score is 0 for all; an empty table gives no rows. A column named
like the score is replaced, all others are kept.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.llm.common import fold, labelled_sample, table

FIT_ROWS = 8000
LIMIT = 0.7
CONTEXT = 40
WORD = re.compile(r"[^\W\d_]+")
QUOTES = "\"“”«»„"
FUZZY_FROM = 5
STEM = range(4, 9)


def count_terms(rows: list) -> tuple[dict[int, Counter], Counter]:
    """Documents of each label that hold a word or a stem (ending in *), and rows by label, of (id, text, label) rows."""
    seen = {0: Counter(), 1: Counter()}
    for _, text, y in rows:
        words = set(WORD.findall(text.lower()))
        seen[y].update(words)
        seen[y].update({w[:n] + "*" for w in words for n in STEM if len(w) >= n})
    return seen, Counter(r[2] for r in rows)


def learn_terms(seen: dict[int, Counter], rows: Counter) -> dict[str, bool]:
    """Terms of counted rows; True marks those that any ending may follow.

    Words stay beside stems. A stem that owes most of its documents to one word is only that word's beginning and no term; the
    word itself may have endings unless clean documents hold too many of its longer forms.
    """
    prior = max(1, rows[1]) / max(1, rows.total())
    least = max(3, math.ceil(0.004 * rows[1]))

    def toxic(bad: int, clean: int) -> bool:
        return bad >= least and (bad + prior) / (bad + clean + 1) >= 0.7

    good = {t for t, n in seen[1].items() if toxic(n, seen[0][t])}
    commonest: Counter = Counter()
    longer = {0: Counter(), 1: Counter()}
    for label in seen:
        for w, n in seen[label].items():
            if w.endswith("*"):
                continue
            for size in range(STEM.start, len(w) + 1):
                if w[:size] in good:
                    longer[label][w[:size]] += n
                if label and size in STEM and w[:size] + "*" in good:
                    commonest[w[:size]] = max(commonest[w[:size]], n)
    out = {}
    for t in sorted(good, key=lambda t: (len(t.rstrip("*")), t.endswith("*"), t)):
        stem = t.rstrip("*")
        if not t.endswith("*"):
            out[t] = len(t) >= STEM.start and toxic(longer[1][t], longer[0][t])
        elif 2 * commonest[stem] <= seen[1][t]:
            out[stem] = True
    return out


def build_trie(terms: dict[str, bool]) -> dict:
    root: dict = {}
    for t, stem in terms.items():
        node = root
        for c in t:
            node = node.setdefault(c, {})
        node[""] = (len(t), stem)
    return root


def match(word: str, trie: dict) -> int:
    """2 where a term fits the word exactly, 1 where within one edit, else 0; bit sets are the automaton's states."""
    masks: dict[str, int] = {}
    n = len(word)
    for i, c in enumerate(word):
        masks[c] = masks.get(c, 0) | 1 << i
    best, todo = 0, [(trie, 1, 3)]
    while todo:
        node, same, edit = todo.pop()
        for c, below in node.items():
            if c == "":
                size, stem = below
                if same >> n & 1 or stem and same:
                    return 2
                if size >= FUZZY_FROM and n >= FUZZY_FROM - 1 and (edit >> n & 1 or stem and edit):
                    best = 1
                continue
            m = masks.get(c, 0)
            s = (same & m) << 1
            e = (edit & m) << 1 | same | same << 1 | s << 1
            if s or e:
                todo.append((below, s, e))
    return best


class Matcher:
    """``match`` behind an exact filter and a bounded memory of words.

    A word is run through the automaton only where it is a term or begins with a stem, or where it begins with a long enough
    term's first half or holds its second at most one place off (one edit leaves one of them as it is), its length being within
    one of the term's or, for a stem, any greater one; for all other words ``match`` is 0.
    """

    def __init__(self, terms: dict[str, bool]) -> None:
        self.trie = build_trie(terms)
        self.terms = set(terms)
        self.stems = {t for t, stem in terms.items() if stem}
        self.sizes = sorted({len(t) for t in self.stems})
        self.halves: dict[int, tuple[set, set]] = {}
        for t in terms:
            if len(t) >= FUZZY_FROM:
                first, second = self.halves.setdefault(len(t), (set(), set()))
                first.add(t[: len(t) // 2])
                second.add(t[len(t) // 2 :])
        self.known: set = set()
        self.hits: dict[str, int] = {}

    def look(self, word: str) -> int:
        near = word in self.terms or any(word[:n] in self.stems for n in self.sizes)
        for size, (first, second) in () if near else self.halves.items():
            if size <= len(word) + 1:
                h = size // 2
                near = word[:h] in first or any(word[h + d : size + d] in second for d in (-1, 0, 1))
                if near:
                    break
        return match(word, self.trie) if near else 0

    def of(self, words: set) -> dict[str, int]:
        if len(self.known) > 400_000:
            self.known.clear()
            self.hits.clear()
        new = words - self.known
        self.known |= new
        for w in new:
            if kind := self.look(w):
                self.hits[w] = kind
        return {w: self.hits[w] for w in self.hits.keys() & words}


def features(text: str, lexicon: Matcher) -> list[float]:
    low = text.lower()
    words = WORD.findall(low)
    counts = [0, 0, 0, 0]
    hits = lexicon.of(set(words))
    if hits:
        for m in WORD.finditer(low):
            kind = hits.get(m.group())
            if kind:
                a, b = m.span()
                quoted = any(q in low[max(0, a - CONTEXT) : a] for q in QUOTES) and any(q in low[b : b + CONTEXT] for q in QUOTES)
                counts[(2 - kind) * 2 + quoted] += 1
    rate = 100 / (len(words) + 20)
    own = sum(1 for k in hits.values() if k == 2)
    return [math.log1p(counts[0]), math.log1p(counts[1]), math.log1p(counts[2]), math.log1p(counts[3]), min(counts[0] * rate, 5), min(counts[2] * rate, 5), min(own, 4), 1.0]


def fit(rows: list) -> dict:
    """Terms of all rows, and logistic weights of out-of-fold features."""
    y = np.array([r[2] for r in rows], float)
    if not len(rows) or y.min() == y.max():
        return {"terms": {}, "w": np.array([0.0] * 7 + [-30.0])}
    counted = [count_terms(rows[side::2]) for side in (0, 1)]
    x = np.zeros((len(rows), 8))
    for side in (0, 1):
        lexicon = Matcher(learn_terms(*counted[1 - side]))
        for i in range(side, len(rows), 2):
            x[i] = features(rows[i][1], lexicon)
    (seen, kinds), (more, others) = counted
    for label in seen:
        seen[label].update(more[label])
    kinds.update(others)
    w = np.zeros(8)
    ridge = np.diag([1.0] * 7 + [1e-3]) * 0.5
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge, x.T @ (p - y) + ridge @ w)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return {"terms": learn_terms(seen, kinds), "w": w}


def score(docs: DataFrame, model: dict, name: str = "score") -> DataFrame:
    """All columns of ``docs`` and the score of every row; a column of that name is replaced."""
    terms, w = model["terms"], model["w"]

    @F.pandas_udf("double")
    def rate(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        lexicon = Matcher(terms)
        for part in texts:
            x = np.array([features(t or "", lexicon) for t in part]).reshape(-1, 8)
            yield pd.Series(1 / (1 + np.exp(-np.clip(x @ w, -30, 30))))

    return docs.withColumn(name, rate("text"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit(labelled_sample(docs, table(spark, sf_dir, "labels"), "toxic", fold("doc_id", 3) != 1, FIT_ROWS))
    out = score(docs, model)
    return out.select("doc_id", (fold("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= LIMIT).cast("int").alias("predicted"))
