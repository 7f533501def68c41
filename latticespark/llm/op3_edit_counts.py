"""Token counts under edits: a tree of sums over the pre-tokens of each document, kept with the document.

Leaves hold up to ``LEAF`` pre-tokens with their token counts; inner nodes hold sums of characters, tokens and pre-tokens. An edit finds its
leaves by character prefix sums, splits the text again from one pre-token before the edit until a boundary behind it falls on
an old one, and replaces just those leaves, whose sums are updated up to the root. All other leaves keep their counts. A leaf that an
insertion has made too large is split, and the tree above the leaves made anew, without encoding a word twice.

``build_trees`` gives each document's tree as columns (word lengths and token counts, packed), ``apply_edits`` starts from such a row and gives
the next one, so that later batches of edits encode only what they touch.

Null text counts as empty; positions past the end are moved to the end; null replacements are empty; a null or empty edit list leaves the
counts as they are; repeated and null ids are rows of their own; a very long text is one tree, held by one task; other columns are
not read; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.llm.common import table
from latticespark.llm.op6_bpe import VOCABULARY, load_ranks, whole_word_encoder

LEAF = 32
MEMO = 500_000


class SegmentTree:
    """Sums of (characters, tokens, pre-tokens) over a row of leaf slots; a leaf is two lists, its words and their counts."""

    def __init__(self, words: list[str], counts: list[int] | None, count) -> None:
        self.count, self.encoded = count, 0
        if counts is None:
            counts = self._counted(words)
        self._lay([(words[i : i + LEAF], counts[i : i + LEAF]) for i in range(0, len(words), LEAF)])

    def _counted(self, words: list[str]) -> list[int]:
        self.encoded += len(words)
        return list(map(self.count, words))

    def _lay(self, leaves: list[tuple]) -> None:
        self.size = 1
        while self.size < max(1, len(leaves)):
            self.size *= 2
        self.held = leaves + [([], [])] * (self.size - len(leaves))
        self.sums = [(0, 0, 0)] * self.size + [self._leaf(*leaf) for leaf in self.held]
        for i in range(self.size - 1, 0, -1):
            self._pull(i)

    @staticmethod
    def _leaf(words: list[str], counts: list[int]) -> tuple:
        return sum(map(len, words)), sum(counts), len(words)

    def _pull(self, i: int) -> None:
        a, b = self.sums[2 * i], self.sums[2 * i + 1]
        self.sums[i] = (a[0] + b[0], a[1] + b[1], a[2] + b[2])

    @property
    def leaves(self) -> list[list[str]]:
        return [words for words, _ in self.held]

    def find(self, char: int) -> tuple[int, int]:
        """(slot, characters before it) of the leaf that holds a character."""
        i, before = 1, 0
        while i < self.size:
            i *= 2
            if char >= before + self.sums[i][0] and self.sums[i + 1][0]:
                before += self.sums[i][0]
                i += 1
        return i - self.size, before

    def put(self, slot: int, words: list[str]) -> None:
        self.held[slot] = words, self._counted(words)
        i = self.size + slot
        self.sums[i] = self._leaf(*self.held[slot])
        while i > 1:
            i //= 2
            self._pull(i)

    def settle(self) -> None:
        """Split leaves that have grown beyond four times their size, and lay the tree anew above them."""
        if any(len(words) > 4 * LEAF for words, _ in self.held):
            self._lay([(w[i : i + LEAF], c[i : i + LEAF]) for w, c in self.held for i in range(0, len(w), LEAF)])

    def save(self) -> tuple[str, bytes, bytes]:
        """(text, word lengths, token counts of the words)."""
        words = [w for leaf, _ in self.held for w in leaf]
        return "".join(words), np.array([len(w) for w in words], "<u4").tobytes(), np.array([c for _, leaf in self.held for c in leaf], "<u4").tobytes()

    @classmethod
    def load(cls, text: str, lengths: bytes, counts: bytes, count) -> SegmentTree:
        ends = np.cumsum(np.frombuffer(lengths, "<u4"), dtype=np.int64).tolist()
        return cls([text[a:b] for a, b in zip([0, *ends], ends)], np.frombuffer(counts, "<u4").tolist(), count)


def build(text: str, find, count) -> SegmentTree:
    return SegmentTree(find(text), None, count)


def edit(tree: SegmentTree, start: int, removed: int, added: str, find) -> None:
    """Replace ``removed`` characters at ``start`` by ``added``; touches the leaves of the region and its context only."""
    total = tree.sums[1][0]
    start = min(max(start, 0), total)
    stop = min(start + max(removed, 0), total)
    first, before = tree.find(max(start - 1, 0))
    while first > 0 and before == start or first > 0 and start - before <= len(tree.leaves[first][0] if tree.leaves[first] else ""):
        first -= 1
        before -= tree.sums[tree.size + first][0]
    last, _ = tree.find(max(stop, 0))
    last = max(last, first)
    while True:
        # one more leaf is read than is replaced: its first pre-token must start where it did
        after = last + 1
        while after < tree.size and not tree.leaves[after]:
            after += 1
        old = "".join(w for s in range(first, last + 1) for w in tree.leaves[s])
        new = old[: start - before] + added + old[stop - before :]
        tail = "".join(tree.leaves[after]) if after < tree.size else ""
        words, at, cut = find(new + tail), 0, None
        if not tail:
            cut = len(words)
        else:
            for i, w in enumerate(words):
                if at == len(new):
                    cut = i if words[i:][:1] == tree.leaves[after][:1] or len(tree.leaves[after]) == 1 else None
                    break
                at += len(w)
        if cut is not None:
            break
        last = after
    words = words[:cut]
    slots = last - first + 1
    share = -(-len(words) // slots) if words else 0
    for i in range(slots):
        tree.put(first + i, words[i * share : (i + 1) * share])
    tree.settle()


def _counter(ranks: dict) -> Callable[[str], int]:
    encode = whole_word_encoder(ranks).encode_ordinary
    memo: dict[str, int] = {}

    def count(word: str) -> int:
        n = memo.get(word)
        if n is None:
            if len(memo) > MEMO:
                memo.clear()
            n = memo[word] = len(encode(word))
        return n

    return count


TREE = "doc_id long, text string, word_lengths binary, word_tokens binary"


def build_trees(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """The tree of each row's text: (doc_id, text, word_lengths, word_tokens, edits where the table has them)."""
    ranks = docs.sparkSession.sparkContext.broadcast(load_ranks(path))  # as large as the vocabulary

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find, count = regex.compile(pattern).findall, _counter(ranks.value)
        for part in parts:
            texts, rest = part.column("text"), part.drop_columns(["text"])
            for a in range(0, part.num_rows, 256):
                rows = [build(t.as_py() or "", find, count).save() for t in texts[a : a + 256]]
                made = [pa.array(c, k) for c, k in zip(zip(*rows), (pa.string(), pa.binary(), pa.binary()))]
                own = rest.slice(a, 256)
                yield pa.RecordBatch.from_arrays([*own.columns, *made], [*own.schema.names, "text", "word_lengths", "word_tokens"])

    kept = docs.select("doc_id", *(c for c in ("edits",) if c in docs.columns), "text")
    kinds = [f"{f.name} {f.dataType.simpleString()}" for f in kept.schema if f.name != "text"]
    return kept.mapInArrow(run, ", ".join([*kinds, "text string", "word_lengths binary", "word_tokens binary"]))


def apply_edits(trees: DataFrame, path: str, pattern: str) -> DataFrame:
    """Counts before and after ``edits`` (array of start, removed, added in characters, applied in order), and the trees after them."""
    ranks = trees.sparkSession.sparkContext.broadcast(load_ranks(path))
    kinds = TREE + ", tokens_before long, tokens_after long, words_before long, words_after long, words_recounted long"

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find, count = regex.compile(pattern).findall, _counter(ranks.value)
        for part in parts:
            for a in range(0, part.num_rows, 256):
                out = []
                for r in part.slice(a, 256).to_pylist():
                    tree = SegmentTree.load(r["text"], r["word_lengths"], r["word_tokens"], count)
                    before = tree.sums[1]
                    for e in r["edits"] or []:
                        edit(tree, int(e["start"] or 0), int(e["removed"] or 0), e["added"] or "", find)
                    after = tree.sums[1]
                    out.append((r["doc_id"], *tree.save(), before[1], after[1], before[2], after[2], tree.encoded))
                types = [pa.int64(), pa.string(), pa.binary(), pa.binary(), *[pa.int64()] * 5]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), types)], [k.split()[0] for k in kinds.split(", ")])

    return trees.select("doc_id", "text", "word_lengths", "word_tokens", "edits").mapInArrow(run, kinds)


def sample_edits(docs: DataFrame) -> DataFrame:
    """Three edits for every document, fixed by its id and length: a word put in, a stretch cut out, a stretch overwritten."""
    n = F.length(F.coalesce("text", F.lit("")))
    at = lambda salt: F.pmod(F.xxhash64(F.lit(salt), "doc_id"), n + 1).cast("long")
    one = lambda start, removed, added: F.struct(start.alias("start"), F.lit(removed).cast("long").alias("removed"), F.lit(added).alias("added"))
    return docs.select("doc_id", "text", F.array(one(at(1), 0, " inserted"), one(at(2), 40, ""), one(at(3), 12, "  new 42's\n")).alias("edits"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trees of all documents, then one batch of edits on the kept trees."""
    from latticespark import _tokenizer_assets

    path, pattern = _tokenizer_assets.path(VOCABULARY), _tokenizer_assets.PATTERN
    out = apply_edits(build_trees(sample_edits(table(spark, sf_dir, "documents")), path, pattern), path, pattern)
    return out.drop("text", "word_lengths", "word_tokens")
