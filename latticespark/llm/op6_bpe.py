"""Byte-level BPE over a global shuffle of distinct words.

Documents are taken in chunks of bounded text. A chunk's pre-tokens are exploded into positions, and its distinct words are packed by
hash bucket, one row per chunk and bucket, and dealt by bucket: the task that owns a bucket encodes each of its words once for the
whole corpus, so that a frequent word costs one entry a chunk. The ids go back to the chunk, where they are joined with the word
numbers at each position and reassembled in order. Positions are not sent along with the words: they are exploded once more for that
join, which costs a second match of the text and saves half of the shuffle. Decoding looks every id up in the token-byte table, whose size
is that of the vocabulary. Buckets are several times the shuffle partitions, and a task forgets a bucket's words after it.

Null text counts as empty; repeated and null ids are rows of their own; an empty table gives no rows. A very long text is a chunk
by itself and is matched piece by piece. Own columns of ``docs`` named like a result column are replaced by it. A chunk is
known by its partition and place, so ``docs`` should be a scan or a written table; a part that is missing raises an error.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections import defaultdict
from collections.abc import Iterator
from itertools import count, islice

import numpy as np
import pandas as pd
import pyarrow as pa
import regex
import tiktoken
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.llm.common import table
from latticespark.runtime import shuffle_partitions

CHUNK_CHARS = 8_000_000
LONG_TEXT = 4_000_000
BUCKETS_A_PARTITION = 4
VOCABULARY = "byte_bpe_multi_50k.tiktoken"
PACKED = "chunk long, bucket int, packed binary"
RESULT = {"n_tokens": "long", "ids_sha256": "string", "decoded_sha256": "string", "token_ids": "binary"}


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


def whole_word_encoder(ranks: dict[bytes, int]) -> tiktoken.Encoding:
    """An encoding that takes its whole input as one pre-token."""
    return tiktoken.Encoding("word", pat_str=r"(?s:.+)", mergeable_ranks=ranks, special_tokens={})


def pack(*arrays: bytes) -> bytes:
    sizes = np.array([len(arrays), *map(len, arrays)], "<u8").tobytes()
    return zstandard.ZstdCompressor(level=3).compress(sizes + b"".join(arrays))


def unpack(raw: bytes) -> list[memoryview]:
    raw = memoryview(zstandard.ZstdDecompressor().decompress(raw))
    n = int(np.frombuffer(raw[:8], "<u8")[0])
    ends = 8 * (n + 1) + np.concatenate([[0], np.cumsum(np.frombuffer(raw[8 : 8 * (n + 1)], "<u8").astype(np.int64))])
    return [raw[a:b] for a, b in zip(ends, ends[1:])]


def _planes(x: np.ndarray) -> bytes:
    """The bytes of 32-bit numbers, one plane after the other, which compresses better."""
    return np.ascontiguousarray(x.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes()


def _from_planes(raw: memoryview) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(4, -1).T).view("<u4").ravel()


def _codes(matcher: regex.Pattern, text: str, index: defaultdict) -> np.ndarray:
    if len(text) <= LONG_TEXT:
        words = matcher.findall(text)
        return np.fromiter(map(index.__getitem__, words), np.uint32, len(words))
    found = (m[0] for m in matcher.finditer(text))
    parts = []
    while some := list(islice(found, 1 << 20)):
        parts.append(np.fromiter(map(index.__getitem__, some), np.uint32, len(some)))
    return np.concatenate(parts)


def _explode(pattern: str, buckets: int, positions: bool):
    """Rows of each chunk: its positions and other columns, or its distinct words by bucket; both number the words alike."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = regex.compile(pattern)
        task, number = TaskContext.get().partitionId(), 0

        def rows(others: list[pa.RecordBatch], codes: list[np.ndarray], index: dict) -> pa.RecordBatch:
            chunk = (task << 32) + number
            words = np.array(list(index), object)
            bucket = np.fromiter((zlib.crc32(w.encode()) % buckets for w in index), np.int32, len(words))
            order = np.argsort(bucket, kind="stable")
            names, payload = [], []
            if positions:
                new = np.empty(len(words), np.uint32)
                new[order] = np.arange(len(words), dtype=np.uint32)
                with (sink := pa.BufferOutputStream()) and pa.ipc.new_stream(sink, others[0].schema) as out:
                    for o in others:
                        out.write_batch(o)
                flat = np.concatenate(codes) if codes else np.empty(0, np.uint32)
                sizes = np.array([len(c) for c in codes], "<u8").tobytes()
                names.append(-1)
                payload.append(pack(sink.getvalue().to_pybytes(), sizes, _planes(new[flat]), np.array([len(words)], "<u8").tobytes()))
            else:
                bounds = np.searchsorted(bucket[order], np.arange(buckets + 1))
                for b in np.flatnonzero(np.diff(bounds)).tolist():
                    own = words[order[bounds[b] : bounds[b + 1]]].tolist()
                    names.append(b)
                    payload.append(pack(np.array([len(w) for w in own], "<u4").tobytes(), "".join(own).encode()))
            return pa.RecordBatch.from_arrays([pa.array([chunk] * len(names), pa.int64()), pa.array(names, pa.int32()), pa.array(payload, pa.binary())], ["chunk", "bucket", "packed"])

        fresh = lambda: ([], [], defaultdict(count().__next__))
        others, codes, index = fresh()
        size = 0
        for part in parts:
            texts, rest, a = part.column("text"), part.drop_columns(["text"]), 0
            for i in range(part.num_rows):
                t = texts[i].as_py() or ""
                codes.append(_codes(matcher, t, index))
                size += len(t) + 100
                if size >= CHUNK_CHARS:
                    others.append(rest.slice(a, i + 1 - a))
                    yield rows(others, codes, index)
                    others, codes, index = fresh()
                    a, size, number = i + 1, 0, number + 1
            if a < part.num_rows:
                others.append(rest.slice(a))
        if others:
            yield rows(others, codes, index)

    return run


def _encode(ranks):
    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = whole_word_encoder(ranks.value).encode_ordinary
        memo: dict[str, list[int]] = {}
        now = None
        for part in parts:
            out = []
            for bucket, raw in zip(part.column("bucket").to_pylist(), part.column("packed")):
                if bucket != now:
                    now, memo = bucket, {}
                sizes, text = unpack(raw.as_py())
                text, at = bytes(text).decode(), 0
                lengths, ids = [], []
                for n in np.frombuffer(sizes, "<u4").tolist():
                    w = text[at : at + n]
                    at += n
                    got = memo.get(w)
                    if got is None:
                        got = memo[w] = encode(w)
                    lengths.append(len(got))
                    ids += got
                out.append(pack(_planes(np.array(lengths, "<u4")), _planes(np.array(ids, "<u4"))))
            yield pa.RecordBatch.from_arrays([part.column("chunk"), part.column("bucket"), pa.array(out, pa.binary())], ["chunk", "bucket", "packed"])

    return run


def _reassemble(ranks, wanted: list[str]):
    def run(heads: pa.Table, ids: pa.Table) -> pa.Table:
        by = {b: unpack(p) for t in (heads, ids) for b, p in zip(t.column("bucket").to_pylist(), t.column("packed").to_pylist())}
        if -1 not in by:
            raise RuntimeError("a chunk's positions are missing: its documents were dealt otherwise when it was read again")
        others, sizes, codes, n_words = by.pop(-1)
        pairs = [by[b] for b in sorted(by)]
        length = np.concatenate([np.empty(0, np.uint32), *(_from_planes(p[0]) for p in pairs)]).astype(np.int64)
        pool = np.concatenate([np.empty(0, np.uint32), *(_from_planes(p[1]) for p in pairs)]).astype("<u4")
        if len(length) != int(np.frombuffer(n_words, "<u8")[0]):
            raise RuntimeError("ids of a chunk's words are missing: its documents were dealt otherwise when it was read again")
        start = np.cumsum(length) - length
        word = _from_planes(codes)
        n = length[word]
        to = np.cumsum(n) - n
        flat = pool[np.repeat(start[word] - to, n) + np.arange(int(n.sum()))]
        ends = np.concatenate([[0], np.cumsum(n)])[np.concatenate([[0], np.cumsum(np.frombuffer(sizes, "<u8").astype(np.int64))])]
        back = [b""] * (max(ranks.value.values()) + 1)
        for b, i in ranks.value.items():
            back[i] = b
        own = [flat[a:b] for a, b in zip(ends, ends[1:])]
        made = {
            "n_tokens": lambda: pa.array(np.diff(ends), pa.int64()),
            "ids_sha256": lambda: pa.array([hashlib.sha256(x.tobytes()).hexdigest() for x in own]),
            "decoded_sha256": lambda: pa.array([hashlib.sha256(b"".join(map(back.__getitem__, x.tolist()))).hexdigest() for x in own]),
            "token_ids": lambda: pa.array([x.tobytes() for x in own], pa.binary()),
        }
        out = pa.ipc.open_stream(pa.py_buffer(others)).read_all()
        for name in wanted:
            out = out.append_column(name, made[name]())
        return out

    return run


def encode(docs: DataFrame, path: str, pattern: str, wanted: tuple[str, ...] = tuple(RESULT)) -> DataFrame:
    """All columns of ``docs`` but text, with the ``wanted`` results; token_ids are little-endian 32-bit integers."""
    spark = docs.sparkSession
    ranks = spark.sparkContext.broadcast(load_ranks(path))  # as large as the vocabulary, whatever the corpus
    buckets = BUCKETS_A_PARTITION * shuffle_partitions(spark)
    docs = docs.drop(*(c for c in docs.columns if c in RESULT))
    words = docs.select("text").mapInArrow(_explode(pattern, buckets, False), PACKED).repartition("bucket").sortWithinPartitions("bucket", "chunk")
    ids = words.mapInArrow(_encode(ranks), PACKED)
    heads = docs.mapInArrow(_explode(pattern, buckets, True), PACKED)
    kinds = [f"`{f.name.replace('`', '``')}` {f.dataType.simpleString()}" for f in docs.schema if f.name != "text"] + [f"{n} {RESULT[n]}" for n in wanted]
    return heads.groupBy("chunk").cogroup(ids.groupBy("chunk")).applyInArrow(_reassemble(ranks, list(wanted)), ", ".join(kinds))


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, bytes): the token-byte table applied to ``token_ids``."""
    ranks = encoded.sparkSession.sparkContext.broadcast(load_ranks(path))

    @F.pandas_udf("binary")
    def back(ids: pd.Series) -> pd.Series:
        token_bytes = {v: k for k, v in ranks.value.items()}
        return ids.map(lambda x: b"".join(map(token_bytes.__getitem__, np.frombuffer(x, "<u4").tolist())))

    return encoded.select("doc_id", back("token_ids").alias("bytes"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from latticespark import _tokenizer_assets

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return encode(docs, _tokenizer_assets.path(VOCABULARY), _tokenizer_assets.PATTERN, ("n_tokens", "ids_sha256", "decoded_sha256"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All columns but text, with the token ids that decode to it, their number and digest."""
    from latticespark import _tokenizer_assets

    return encode(docs, _tokenizer_assets.path(VOCABULARY), _tokenizer_assets.PATTERN)
