"""Chat formatting in token windows aligned to turns.

A turn is written as ``<|turn|>role\\ntext<|end|>``; inside roles and texts a backslash becomes two and ``<|`` becomes ``<\\|``, so that
no control string can occur there, and reading turns it back. Turns are taken in order while the prefix sum of
their tokens, repeated ones included, stays within the budget; a turn is never cut, one that does not fit has a window of its own.
Windows after the first system turn start with it, whatever its length and place, and then hold the last turns that fit the
history limit and the budget; such repeated turns are outside the loss mask, so each assistant text is a target once. Rows of a
conversation stream through one task in order (turn, role, text) with one window in memory. Null text and role count as empty,
a null turn comes first, null ids form one conversation; repeated rows are turns of their own, rows equal in turn, role and text are
interchangeable; a very long turn is a window by itself, held whole; other columns are not read; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.llm.common import table

BUDGET, HISTORY = 1024, 256
OPEN, CLOSE = "<|turn|>", "<|end|>"


def escape(s: str) -> str:
    return s.replace("\\", "\\\\").replace("<|", "<\\|")


def unescape(s: str) -> str:
    return re.sub(r"\\(.)", lambda m: "\n" if m[1] == "n" else m[1], s, flags=re.S)


def turn_tokens(text: str) -> int:
    return 4 + -(-len(text) // 4)


def read_turns(text: str) -> list[tuple[str, str, int, int]]:
    """(role, text, start, end) of each turn of a window, the span being that of the escaped text."""
    out, at = [], 0
    while at < len(text):
        nl = text.index("\n", at)
        end = text.index(CLOSE, nl)
        out.append((unescape(text[at + len(OPEN) : nl]), unescape(text[nl + 1 : end]), nl + 1, end))
        at = end + len(CLOSE)
    return out


def _window(turns: list, repeated: int) -> tuple[str, list[int]]:
    pieces, spans, at = [], [], 0
    for i, (role, text) in enumerate(turns):
        head, body = OPEN + escape(role).replace("\n", "\\n") + "\n", escape(text)
        if role == "assistant" and i >= repeated:
            spans += [at + len(head), at + len(head) + len(body)]
        pieces += [head, body, CLOSE]
        at += len(head) + len(body) + len(CLOSE)
    return "".join(pieces), spans


def _format(budget: int, history: int):
    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        out: list = []
        now: list = [None]  # [conversation, turns, repeated, tokens, system turn, window number]

        def flush():
            conv, turns, repeated, _, _, number = now
            text, spans = _window(turns, repeated)
            out.append((conv, number, repeated, text, spans))

        for part in parts:
            for conv, role, text in zip(part["conv_id"].array, part["role"], part["text"]):
                conv = None if pd.isna(conv) else int(conv)
                turn = (role or "", text or "")
                n = turn_tokens(turn[1])
                if len(now) == 1 or now[0] != conv:
                    if len(now) > 1:
                        flush()
                    now[:] = [conv, [], 0, 0, None, 0]
                elif now[3] + n > budget and len(now[1]) > now[2]:
                    flush()
                    turns = [now[4]] if now[4] else []
                    keep, used, room = [], 0, budget - n - sum(turn_tokens(t[1]) for t in turns)
                    for t in reversed(now[1][now[2] :]):
                        if t is now[4]:
                            continue
                        used += turn_tokens(t[1])
                        if used > history or used > room:
                            break
                        keep.append(t)
                    turns += keep[::-1]
                    now[1:4] = [turns, len(turns), sum(turn_tokens(t[1]) for t in turns)]
                    now[5] += 1
                if turn[0] == "system" and now[4] is None:
                    now[4] = turn
                now[1].append(turn)
                now[3] += n
            if out:
                yield pd.DataFrame(out, columns=["conv_id", "window", "repeated", "formatted", "spans"]).astype({"conv_id": "Int64"})
                out = []
        if len(now) > 1:
            flush()
            yield pd.DataFrame(out, columns=["conv_id", "window", "repeated", "formatted", "spans"]).astype({"conv_id": "Int64"})

    return run


def windows(conversations: DataFrame, budget: int = BUDGET, history: int = HISTORY) -> DataFrame:
    """(conv_id, window, repeated turns, formatted text, loss spans as start, end, ...), in order within each partition."""
    rows = conversations.select("conv_id", "turn", "role", "text")
    dealt = rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    return dealt.mapInPandas(_format(budget, history), "conv_id long, window long, repeated int, formatted string, spans array<long>")


def _read_back(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    out: list = []
    now: list = []  # [conversation, turns, hash, loss length, loss hash, formatted length]

    def close():
        if now:
            out.append((now[0], now[1], now[2].hexdigest(), now[3], now[4].hexdigest(), now[5]))

    for part in parts:
        for conv, window, repeated, text, spans in zip(part["conv_id"].array, part["window"], part["repeated"], part["formatted"], part["spans"]):
            conv = None if pd.isna(conv) else int(conv)
            if window == 0:
                close()
                now[:] = [conv, 0, hashlib.sha256(), 0, hashlib.sha256(), 0]
            for role, body, *_ in read_turns(text)[repeated:]:
                now[1] += 1
                now[2].update(f"{role}\n{body}\n".encode())
            for a, b in zip(spans[::2], spans[1::2]):
                loss = unescape(text[a:b])
                now[3] += len(loss)
                now[4].update(loss.encode())
            now[5] += len(text)
    close()
    yield pd.DataFrame(out, columns=["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]).astype({"conv_id": "Int64"})


def digests(ordered_windows: DataFrame) -> DataFrame:
    """What is read back from ``windows``: one row per conversation."""
    return ordered_windows.mapInPandas(_read_back, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    text = "</s>[INST] ok [/INST]"
    extra = spark.createDataFrame([(-1, 0, "user", text), (-1, 1, "assistant", text)], "conv_id long, turn long, role string, text string")
    return digests(windows(rows.union(extra)))
