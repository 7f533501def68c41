"""Repeated passages by compact windows over shingle min-hashes.

A passage of at least LENGTH words has LENGTH - 4 five-word shingles. For each of HASHES functions, the nodes of the Cartesian tree over
the shingle hashes (smallest at the root) that span at least LENGTH - 4 shingles are compact windows: all subsequences inside a
node's range that contain its minimum have that minimum as signature. Windows with equal signatures collide.

Each signature's window of the smallest document is its hub, and every other window collides with the hub only. Per pair of
documents, the collisions' intervals are joined on both sides: a collision counts as agreed if windows of at least VOTES functions
overlap it by LENGTH - 4 shingles in both texts, their minima being as near to each other. Agreed collisions are verified on the
texts: maximal stretches of LENGTH words or more around the shared shingle whose shingle sets have a similarity of 0.75 or more.

Agreement is not transitive, so what fails at its hub is dealt again, by narrower keys, until nothing is left. Collisions with too
few votes are keyed by pairs of signatures at one distance. For the others, two documents that share a longer exact passage
leave the hub's words at the same place with the same next word, on the right or on the left: these are the next keys, of which
one holds every such pair. Each such group lacks its hub, so the rounds end. Documents that passed at a hub enter the keys of those that failed there. No pairs of a group are listed.

Exact repeats of LENGTH words always agree in all functions. A near copy at similarity 0.75 has VOTES agreeing functions with a
chance of 0.95, at 0.85 of 0.99. Equal minima nearer than half a passage are entered once, so that a text of one repeated word has few windows.
Repeats inside one document do not count. Null and short texts have no windows; null ids take no part; rows with equal ids are
one document, whose texts are all compared with the others'; repeated rows repeat its stretches. Very long texts are hashed one at a time; one
text must fit a task. An empty table gives no rows, and other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.functions.arrow import whole_groups
from latticespark.llm.common import table
from latticespark.llm.shingles import MULT, PIECE, SHINGLE, buffers, mix, pieces, shingle_hashes, word_hashes
from latticespark.operators.components import components
from latticespark.runtime import cut

LENGTH, HASHES, VOTES, SIMILARITY = 50, 4, 2, 75
WIDTH = LENGTH - SHINGLE + 1
GAP = 12
REACH = 64
SPAN_BITS = 18
HUB_ROWS = 512
ASKED_BITS = 1 << 24
PLACES = np.dtype([("c", "<i4"), ("hc", "<i4")])
MARKS = np.dtype([("hc", "<i4"), ("c", "<i4"), ("ok", "<i4"), ("left", "<i8"), ("right", "<i8")])
SPANS = np.dtype([("start", "<i4"), ("stop", "<i4"), ("other", "<i4"), ("end", "<i4")])


def sliding(x: np.ndarray, width: int, least) -> np.ndarray:
    """``least`` (minimum or maximum) of every window of ``width``, by doubling."""
    y, span = x, 1
    while 2 * span <= width:
        y = least(y[:-span], y[span:])
        span *= 2
    n = len(x) - width + 1
    return least(y[:n], y[width - span : width - span + n])


def compact_windows(h: np.ndarray, begin: np.ndarray, width: int = WIDTH, thin: int = WIDTH // 2) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(places of minima, left ends, right ends) of the Cartesian tree nodes at least ``width`` wide, for texts that begin at ``begin``.

    A place belongs to such a node where it is the minimum of some ``width`` shingles; the smaller places that bound its node are such places
    too, so only these go through the stack. Of equal minima the first one spans the others; one that follows nearer than ``thin`` is left out.
    """
    if len(h) < width:
        return (np.empty(0, np.int64),) * 3
    end = np.repeat(begin[1:], np.diff(begin))
    first = np.repeat(begin[:-1], np.diff(begin))
    n = len(h) - width + 1
    least = np.where(np.arange(n) + width <= end[:n], sliding(h, width, np.minimum), np.uint64(0))
    wall = np.zeros(width - 1, np.uint64)
    at = np.flatnonzero((h == sliding(np.concatenate([wall, least, wall]), width, np.maximum)) & (h > 0))
    if not len(at):
        return (np.empty(0, np.int64),) * 3
    # a wall of value 0 before, between and after the texts closes all nodes of a text
    text = first[at]
    walls = np.concatenate([[0], np.flatnonzero(text[1:] != text[:-1]) + 1, [len(at)]])
    own = np.ones(len(at) + len(walls), bool)
    own[walls + np.arange(len(walls))] = False
    value = np.zeros(len(own), np.uint64)
    value[own] = h[at]
    from_left, from_right = np.zeros(len(own), np.int64), np.zeros(len(own), np.int64)
    from_left[own] = from_right[own] = at
    from_left[~own] = np.concatenate([first[at][walls[:-1]] - 1, [0]])
    from_right[~own] = np.concatenate([[0], end[at][walls[1:] - 1]])
    before, after = [0] * len(own), [0] * len(own)
    values, stack = value.tolist(), [0]
    for i in range(1, len(values)):
        v = values[i]
        while values[stack[-1]] > v:
            after[stack.pop()] = i
        before[i] = stack[-1]
        stack.append(i)
    left = from_left[np.array(before)[own]] + 1
    right = from_right[np.array(after)[own]] - 1
    wide = np.flatnonzero(right - left + 1 >= width)
    order = wide[np.lexsort((at[wide], h[at[wide]], text[wide]))]
    same = (h[at[order[1:]]] == h[at[order[:-1]]]) & (text[order[1:]] == text[order[:-1]])
    dropped, last = [], None
    for i in (np.flatnonzero(same) + 1).tolist():
        if not same[i - 2] or i == 1 or last is None:
            last = int(at[order[i - 1]])
        if at[order[i]] - last < thin:
            dropped.append(order[i])
        else:
            last = int(at[order[i]])
    kept = np.setdiff1d(wide, np.array(dropped, np.int64), assume_unique=True)
    return at[kept], left[kept], right[kept]


def _pack_span(c: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Place and reach to both sides in one number; a reach beyond 2**SPAN_BITS words is cut there, which leaves a window of the same minimum."""
    most = (1 << SPAN_BITS) - 1
    return (c << (2 * SPAN_BITS)) | (np.minimum(c - left, most) << SPAN_BITS) | np.minimum(right - c, most)


def _span(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    most = (1 << SPAN_BITS) - 1
    c = x >> (2 * SPAN_BITS)
    return c, c - ((x >> SPAN_BITS) & most), c + (x & most)


def _windows(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Keys carry their function in the last two bits."""
    for part in parts:
        ids = part.column("doc_id").to_numpy()
        for a, b, words, first in pieces(part.column("text")):
            s, begin = shingle_hashes(words, first)
            owner = np.repeat(np.arange(a, b), np.diff(begin))
            for f in range(HASHES):
                h = mix(mix(s ^ mix(np.array([f + 1], np.uint64) * MULT)))
                c, left, right = compact_windows(h, begin)
                off = begin[:-1][owner[c] - a]
                key = ((h[c] << np.uint64(2)) | np.uint64(f)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(ids[owner[c]]), pa.array(_pack_span(c - off, left - off, right - off))], ["key", "doc_id", "span"])


def _meet(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of a stream sorted by (key, doc_id, span), each beside the first row of its key, which is its hub; only that row is held."""
    last: tuple | None = None
    for part in parts:
        if not part.num_rows:
            continue
        key, doc, span = (part.column(c).to_numpy() for c in ("key", "doc_id", "span"))
        bounds = _runs(key)
        first = np.repeat(bounds[:-1], np.diff(bounds))
        hub, hspan = doc[first], span[first]
        if last and last[0] == key[0]:
            hub[: bounds[1]], hspan[: bounds[1]] = last[1:]
        last = (key[-1], hub[-1], hspan[-1])
        at = np.flatnonzero(doc != hub)
        yield pa.RecordBatch.from_arrays([pa.array(x[at]) for x in (key, doc, span, hub, hspan)], ["key", "doc_id", "span", "hub", "hub_span"])


def _runs(*columns: np.ndarray) -> np.ndarray:
    """Bounds of the runs of equal rows."""
    n = len(columns[0])
    new = np.zeros(max(n - 1, 0), bool)
    for c in columns:
        new |= c[1:] != c[:-1]
    return np.concatenate([[0], np.flatnonzero(new) + 1, [n]]) if n else np.zeros(1, np.int64)


def _vote(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Joins the intervals of each pair's collisions: agreed places, and the collisions with too few votes."""
    for rows in whole_groups(parts, "pair"):
        hub, doc, key, span, hspan = (rows.column(c).to_numpy() for c in ("hub", "doc_id", "key", "span", "hub_span"))
        c, left, right = _span(span)
        hc, hleft, hright = _span(hspan)
        f = key & 3
        votes = 1 << f
        for lag in range(1, len(c)):
            i = np.flatnonzero((doc[lag:] == doc[:-lag]) & (hub[lag:] == hub[:-lag]) & (c[lag:] - c[:-lag] < WIDTH))
            if not len(i):
                break
            j = i + lag
            ok = (np.abs(hc[i] - hc[j]) < WIDTH) & (np.minimum(right[i], right[j]) - np.maximum(left[i], left[j]) >= WIDTH - 1)
            ok &= np.minimum(hright[i], hright[j]) - np.maximum(hleft[i], hleft[j]) >= WIDTH - 1
            i, j = i[ok], j[ok]
            np.bitwise_or.at(votes, i, 1 << f[j])
            np.bitwise_or.at(votes, j, 1 << f[i])
        agreed = np.bitwise_count(votes) >= VOTES
        bounds = _runs(hub, doc)
        good, rest = [], []
        for a, b in zip(bounds, bounds[1:]):
            yes = agreed[a:b]
            places = np.zeros(int(yes.sum()), PLACES)
            places["c"], places["hc"] = c[a:b][yes], hc[a:b][yes]
            good.append(places.tobytes() if len(places) else None)
            rest.append(np.stack([key[a:b][~yes], span[a:b][~yes]]).tobytes() if not yes.all() else None)
        at = bounds[:-1]
        yield pa.RecordBatch.from_arrays([pa.array(hub[at]), pa.array(doc[at]), pa.array(good, pa.binary()), pa.array(rest, pa.binary())], ["hub", "doc_id", "places", "rest"])


def _signature_pairs(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Keys of two functions' signatures and their distance, for a document's windows that had too few votes."""
    for rows in whole_groups(parts, "doc_id"):
        ids = rows.column("doc_id").to_numpy()
        packed = [np.frombuffer(x, np.int64).reshape(2, -1) for x in rows.column("rest").to_pylist()]
        doc = np.repeat(ids, [x.shape[1] for x in packed])
        key, span = np.concatenate(packed, 1)
        order = np.lexsort((span, doc))
        doc, key, span = doc[order], key[order], span[order]
        c, left, right = _span(span)
        out = []
        for lag in range(1, len(c)):
            i = np.flatnonzero((doc[lag:] == doc[:-lag]) & (c[lag:] - c[:-lag] < WIDTH))
            if not len(i):
                break
            j = i + lag
            ok = (key[i] & 3 != key[j] & 3) & (np.minimum(right[i], right[j]) - np.maximum(left[i], left[j]) >= WIDTH - 1)
            i, j = i[ok], j[ok]
            new = mix(mix(key[i].astype(np.uint64) * MULT + key[j].astype(np.uint64)) + (c[j] - c[i]).astype(np.uint64))
            out.append((new.astype(np.int64), doc[i], c[i]))
        if out:
            k, d, p = (np.concatenate(x) for x in zip(*out))
            yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(d), pa.array(p), pa.array(np.ones(len(k), bool))], ["key", "doc_id", "c", "open"])


def _parting(x: np.ndarray, y: np.ndarray, c: np.ndarray, hc: np.ndarray, side: int) -> np.ndarray:
    """For each place, a hash of the number of equal words of x and y from there on and of the next word of x.

    It is 0 where x ends there or REACH words agree: then no other text shares more of x on this side.
    """
    reach = np.arange(REACH)
    u = np.concatenate([x, np.zeros(REACH, np.uint64)])[np.minimum(c, len(x))[:, None] + reach]
    v = np.concatenate([y, np.ones(REACH, np.uint64)])[np.minimum(hc, len(y))[:, None] + reach]
    off = u != v
    r = np.where(off.any(1), off.argmax(1), REACH)
    word = np.where(r < REACH, u[np.arange(len(u)), np.minimum(r, REACH - 1)], np.uint64(0))
    return np.where(word == 0, 0, mix(mix(word + (r.astype(np.uint64) + np.uint64(1)) * MULT) + np.uint64(side)).astype(np.int64))


def _around(score: np.ndarray, match: np.ndarray, lo: int, c: int, hi: int) -> list[tuple[int, int]]:
    """Stretches [a, b) of lo..hi around c that begin and end with a match: the longest whose score is not negative, and the one that scores most."""
    ends = np.arange(c + 1, hi + 2)
    least = np.minimum.accumulate(score[lo : c + 1])
    begin = lo + np.searchsorted(-least, -score[ends])
    size = np.where(begin <= c, ends - begin, 0)
    longest = int(size.argmax())
    out = []
    for a, b in ((int(begin[longest]), int(ends[longest])), (lo + int(np.argmin(score[lo : c + 1])), c + 1 + int(np.argmax(score[c + 1 : hi + 2])))):
        if a <= c < b:
            held = np.flatnonzero(match[a:b])
            out.append((a + int(held[0]), a + int(held[-1]) + 1))
    return out


class Text:
    """Word hashes of a text, its shingle hashes and, once asked for, these in ascending order."""

    def __init__(self, words: np.ndarray, shingles: np.ndarray) -> None:
        self.words, self.shingles = words, shingles

    @cached_property
    def ranked(self) -> np.ndarray:
        return np.sort(self.shingles)


def _copy(x: np.ndarray, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``stretches`` of a text and its exact copy: the whole text, and texts that part only where the places differ."""
    marks = np.zeros(len(places), MARKS)
    marks["hc"], marks["c"], marks["ok"] = places["hc"], places["c"], 1
    off = np.flatnonzero(places["hc"] != places["c"])
    for at in range(0, len(off), 1 << 14):
        _part(marks, off[at : at + (1 << 14)], x, x)
    return np.array([(0, len(x), 0, len(x))], SPANS), marks


def _part(marks: np.ndarray, at: np.ndarray, x: np.ndarray, y: np.ndarray) -> None:
    c, hc = marks["c"][at].astype(np.int64), marks["hc"][at].astype(np.int64)
    marks["left"][at] = _parting(x[::-1], y[::-1], len(x) - c, len(y) - hc, 1)
    marks["right"][at] = _parting(x, y, c + SHINGLE, hc + SHINGLE, 3)


def stretches(a: Text, b: Text, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Verified stretches of the text a in b around colliding places, and for each place whether it is covered and how the texts part there.

    Shingles of a that occur in b count 1, others -6: a score of 0 or more is a similarity of 0.75 where both sides have as many odd ones. A
    stretch has no GAP unmatched shingles in a row, and its set must reach the similarity with the set of its range in b.
    """
    x, y, sx, sy, ranked = a.words, b.words, a.shingles, b.shingles, b.ranked
    if len(x) == len(y) and (x == y).all():
        return _copy(x, places)
    spot = np.minimum(np.searchsorted(ranked, sx), len(ranked) - 1)
    match = ranked[spot] == sx
    hits = np.flatnonzero(match)
    score = np.concatenate([[0], np.cumsum(np.where(match, 1, -6))])
    breaks = np.flatnonzero(np.diff(hits) > GAP)
    run_from, run_to = np.concatenate([hits[:1], hits[breaks + 1]]), np.concatenate([hits[breaks], hits[-1:]])
    marks = np.zeros(len(places), MARKS)
    marks["hc"], marks["c"] = places["hc"], places["c"]
    spans: list[tuple] = []
    for m, (c, hc) in enumerate(zip(places["c"].tolist(), places["hc"].tolist())):
        if any(a <= c < b - SHINGLE + 1 and abs((c - a) - (hc - o)) <= GAP + (c - a) // 4 for a, b, o, _ in spans):
            marks["ok"][m] = 1
        elif c < len(sx) and match[c]:
            r = int(np.searchsorted(run_from, c, "right")) - 1
            lo, hi = int(run_from[r]), int(run_to[r])
            near = hc - c
            for a, b in _around(score, match, lo, c, hi):
                if b - a < WIDTH:
                    continue
                slack = GAP + (b - a) // 4
                first = max(0, a + near - slack)
                inside = np.flatnonzero(np.isin(sy[first : b + near + slack], sx[a:b])) + first
                if not len(inside):
                    continue
                o, e = int(inside[0]), int(inside[-1]) + 1
                p, q = np.unique(sx[a:b]), np.unique(sy[o:e])
                both = len(np.intersect1d(p, q, assume_unique=True))
                if e - o >= WIDTH and 100 * both >= SIMILARITY * (len(p) + len(q) - both):
                    spans.append((a, b + SHINGLE - 1, o, e + SHINGLE - 1))
                    marks["ok"][m] = 1
                    break
    for at in range(0, len(marks), 1 << 14):
        _part(marks, np.arange(at, min(at + (1 << 14), len(marks))), x, y)
    return np.array(spans, SPANS), marks


def _squeeze(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, text): texts compressed, as they are shuffled twice."""
    zip_ = zstandard.ZstdCompressor(level=1).compress
    for part in parts:
        data, offsets = buffers(part.column("text"))
        packed = [zip_(data[a:b]) for a, b in zip(offsets, offsets[1:])]
        yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(packed, pa.binary())], ["id", "text"])


def _texts(packed: pa.Array) -> Iterator[Text]:
    """The compressed texts, hashed together in runs of about ``PIECE`` bytes."""
    unzip = zstandard.ZstdDecompressor().decompress
    held, size = [], 0
    for i in range(len(packed) + 1):
        if held and (size >= PIECE or i == len(packed)):
            offsets = np.concatenate([[0], np.cumsum([len(x) for x in held])])
            words, first = word_hashes(np.frombuffer(b"".join(held), np.uint8), offsets)
            s, begin = shingle_hashes(words, first)
            for j in range(len(held)):
                # copies, so that a hub's text does not hold the others of its run
                yield Text(words[first[j] : first[j + 1]].copy(), s[begin[j] : begin[j + 1]].copy())
            held, size = [], 0
        if i < len(packed):
            held.append(unzip(packed[i].as_buffer()))
            size += len(held[-1])


def _verify(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Streams (group, hub's text, then its documents' texts): one hub text is held at a time."""
    held: tuple | None = None
    hub_texts: list = []
    for part in parts:
        out = []
        for group, hub, doc, places, text in zip(*(part.column(c).to_pylist() for c in ("team", "hub", "doc_id", "places")), _texts(part.column("text"))):
            if places is None:
                hub_texts = [*hub_texts, text] if held == (group, hub) else [text]
                held = (group, hub)
                continue
            if held != (group, hub):
                raise RuntimeError("a hub's text is missing")
            p = np.unique(np.frombuffer(places, PLACES))
            for other in hub_texts:
                if min(len(text.words), len(other.words)) >= LENGTH:
                    spans, marks = stretches(text, other, p)
                    out.append((hub, doc, spans.tobytes(), marks.tobytes()))
        if out:
            cols = list(zip(*out))
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.binary()), pa.array(cols[3], pa.binary())], ["hub", "doc_id", "spans", "marks"])


def _unpack_marks(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in parts:
        marks = [np.frombuffer(x, MARKS) for x in part.column("marks").to_pylist()]
        n = [len(m) for m in marks]
        m = np.concatenate(marks) if marks else np.empty(0, MARKS)
        hub, doc = np.repeat(part.column("hub").to_numpy(), n), np.repeat(part.column("doc_id").to_numpy(), n)
        yield pa.RecordBatch.from_arrays([pa.array(hub), pa.array(doc), pa.array(m["hc"].copy()), pa.array(m["c"].copy()), pa.array(m["ok"] == 0), pa.array(m["left"].copy()), pa.array(m["right"].copy())], ["hub", "doc_id", "hc", "c", "open", "left", "right"])


def _unpack_spans(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in parts:
        spans = [np.frombuffer(x, SPANS) for x in part.column("spans").to_pylist()]
        n = [len(s) for s in spans]
        s = np.concatenate(spans) if spans else np.empty(0, SPANS)
        hub, doc = np.repeat(part.column("hub").to_numpy(), n), np.repeat(part.column("doc_id").to_numpy(), n)
        for who, start, stop, whom, other in ((doc, "start", "stop", hub, "other"), (hub, "other", "end", doc, "start")):
            yield pa.RecordBatch.from_arrays([pa.array(who), pa.array(s[start].astype(np.int64)), pa.array(s[stop].astype(np.int64)), pa.array(whom), pa.array(s[other].astype(np.int64))], ["doc_id", "start", "stop", "other_id", "other_start"])


def _with_hubs(entries: DataFrame, payload: str) -> DataFrame:
    """``entries`` of keys that several documents share, each beside the entry of its key's smallest document."""
    least = F.min(F.struct("doc_id", payload)).alias("h")
    hubs = entries.groupBy("key").agg(least, F.max("doc_id").alias("hi")).where("h.doc_id < hi").select("key", F.col("h.doc_id").alias("hub"), F.col(f"h.{payload}").alias(f"hub_{payload}"))
    return entries.join(hubs, "key").where("doc_id <> hub")


def _asked(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose id is in a pair, and a few others whose id falls on the same bit of a bitmap of the pairs' ids.

    The bitmap is broadcast as at most ASKED_BITS / 64 rows, whatever the number of ids, so that no text travels in vain to find its pairs.
    """
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(ASKED_BITS))
    word = lambda c: F.shiftright(slot(c), 6)
    bit = lambda c: F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(slot(c), F.lit(64)).cast("int"))
    ids = pairs.select(F.explode(F.array("hub", "doc_id")).alias("id"))
    words = ids.groupBy(word("id").alias("word")).agg(F.bit_or(bit("id")).alias("bits"))
    held = docs.withColumn("word", word("doc_id")).join(F.broadcast(words), "word")
    return held.where(F.col("bits").bitwiseAND(bit("doc_id")) != 0).select(*docs.columns)


def _verified(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """(hub, doc_id, spans, marks) of pairs (hub, doc_id, places). A hub's text is read once for each HUB_ROWS of its documents."""
    degree = pairs.groupBy("hub").agg(F.ceil(F.count("*") / HUB_ROWS).alias("teams"))
    text = _asked(pairs, docs).mapInArrow(_squeeze, "id long, text binary")
    member = pairs.join(degree, "hub").withColumn("team", F.xxhash64("hub", F.pmod(F.xxhash64("doc_id"), F.col("teams"))))
    asked = member.select("team", "hub", "doc_id", "places", F.col("doc_id").alias("id")).unionByName(member.select("team", "hub", F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("binary").alias("places"), F.col("hub").alias("id")).distinct())
    told = asked.join(text, "id").select("team", "hub", "doc_id", "places", "text")
    return told.repartition("team").sortWithinPartitions("team", "hub", F.col("doc_id").asc_nulls_first()).mapInArrow(_verify, "hub long, doc_id long, spans binary, marks binary")


def _pack_places(rows: DataFrame) -> DataFrame:
    """(hub, doc_id, places) of rows (key, hub, doc_id, c, hub_c)."""
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in whole_groups(parts, "pair"):
            hub, doc, c, hc = (t.column(x).to_numpy() for x in ("hub", "doc_id", "c", "hub_c"))
            p = np.zeros(len(hub), PLACES)
            p["c"], p["hc"] = c, hc
            bounds = _runs(hub, doc)
            packed = [p[a:b].tobytes() for a, b in zip(bounds, bounds[1:])]
            yield pa.RecordBatch.from_arrays([pa.array(hub[bounds[:-1]]), pa.array(doc[bounds[:-1]]), pa.array(packed, pa.binary())], ["hub", "doc_id", "places"])

    dealt = rows.select(F.xxhash64("hub", "doc_id").alias("pair"), "hub", "doc_id", F.col("c").cast("int"), F.col("hub_c").cast("int")).repartition("pair").sortWithinPartitions("pair", "hub", "doc_id", "c")
    return dealt.mapInArrow(run, "hub long, doc_id long, places binary")


def repeated_passages(docs: DataFrame) -> DataFrame:
    """(doc_id, start, stop, other_id, other_start): verified stretches of words [start, stop) that another document holds too.

    Each is listed with its hub, once from either side, so that all documents of a passage are connected through hubs.
    """
    docs = docs.where(F.col("doc_id").isNotNull()).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    entries = docs.mapInArrow(_windows, "key long, doc_id long, span long")
    # one pass over the sorted windows finds hubs and members, so that windows are made and sent once
    met = entries.repartition("key").sortWithinPartitions("key", "doc_id", "span").mapInArrow(_meet, "key long, doc_id long, span long, hub long, hub_span long")
    met = met.select(F.xxhash64("hub", "doc_id").alias("pair"), "hub", "doc_id", "key", "span", "hub_span")
    voted = cut(met.repartition("pair").sortWithinPartitions("pair", "hub", "doc_id", "span").mapInArrow(_vote, "hub long, doc_id long, places binary, rest binary"))
    rest = voted.where("rest is not null").select("doc_id", "rest").repartition("doc_id").sortWithinPartitions("doc_id")
    again = rest.mapInArrow(_signature_pairs, "key long, doc_id long, c long, open boolean")
    pairs = voted.where("places is not null").select("hub", "doc_id", "places").union(cut(_pack_places(_with_hubs(again, "c"))))
    found = None
    while True:
        done = cut(_verified(pairs, docs))
        found = done if found is None else found.union(done)
        marks = done.select("hub", "doc_id", "marks").mapInArrow(_unpack_marks, "hub long, doc_id long, hc int, c int, open boolean, left long, right long")
        failed = marks.where("open").select("hub", "hc").distinct()
        sides = F.explode(F.array(*[F.when(F.col(x) != 0, F.xxhash64("hub", "hc", x)) for x in ("left", "right")]))
        entries = marks.join(failed, ["hub", "hc"]).select(sides.alias("key"), "doc_id", F.col("c").cast("long").alias("c"), "open")
        entries = cut(entries.where("key is not null"))
        live = entries.groupBy("key").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.max("open").alias("some")).where("lo < hi and some").select("key")
        pairs = cut(_pack_places(_with_hubs(entries.join(live, "key"), "c")))
        if pairs.isEmpty():
            break
    return found.select("hub", "doc_id", "spans").mapInArrow(_unpack_spans, "doc_id long, start long, stop long, other_id long, other_start long")


def classes(docs: DataFrame) -> DataFrame:
    """One row per document id: its class, its links (other documents it shares a verified stretch with) and its stretches.

    The class is the smallest id that links lead to, over any number of steps; a document without a repeated passage is a class of its own.
    """
    spans = repeated_passages(docs)
    held = spans.groupBy("doc_id").agg(F.countDistinct("other_id").alias("n_links"), F.min("other_id").alias("other_id"), F.countDistinct("start").alias("n_spans"), F.min("start").alias("first_word"), F.max("stop").alias("end_word"))
    found = components(spans.select("doc_id", "other_id"), "doc_id", "other_id").withColumnsRenamed({"id": "doc_id", "component": "class_id"})
    ids = docs.where(F.col("doc_id").isNotNull()).select("doc_id").distinct()
    none = F.lit(0).cast("long")
    return ids.join(held.join(found, "doc_id"), "doc_id", "left").select(
        "doc_id", "other_id", F.coalesce("n_spans", none).alias("n_spans"), "first_word", "end_word", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("n_links", none).alias("n_links"), F.col("n_links").isNotNull().alias("repeated")
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``classes`` of all documents."""
    return classes(table(spark, sf_dir, "documents"))
