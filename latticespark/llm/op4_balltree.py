"""Exact top-k inner products: a ball tree per shard, searched by branch and bound.

Vectors are dealt to shards by a hash of the id; each shard becomes one row with its tree. Queries are packed in blocks by the shard that
their own id falls into. Each block first searches that shard, which gives every query a k-th score to start from; then it goes, with its
best so far, to all other shards. A node's bound is q.centre + |q| * radius; nodes are opened in falling order of it and skipped when it
is below the k-th score for all queries of the block. In the second round a task holds one tree and LANE_BLOCKS blocks, one after the
other, so a tree is shipped once for many queries, and a block, small beside a tree, once for each shard.

Vectors that are null or empty or hold null or non-finite components take no part. Ties go to the smaller id; vectors of
another length than the query's are no candidates; rows with the query's id are its own; null ids take no part; repeated
rows of one id count each; other columns are not read; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from latticespark.llm.common import table
from latticespark.runtime import cut

SHARD_ROWS, BLOCK_ROWS, LEAF, LANE_BLOCKS = 20_000, 512, 256, 64


def _tree(x: np.ndarray) -> tuple[np.ndarray, list]:
    """Row order and nodes (start, end, left, right, centre, radius); a ball whose points coincide stays a leaf."""
    order, nodes = np.arange(len(x)), []
    todo = [(0, len(x), -1, 0)]
    while todo:
        a, b, parent, side = todo.pop()
        own = x[order[a:b]]
        centre = own.mean(0)
        far = ((own - centre) ** 2).sum(1)
        radius = float(np.sqrt(far.max()))
        me = len(nodes)
        nodes.append([a, b, -1, -1, centre, radius])
        if parent >= 0:
            nodes[parent][2 + side] = me
        if b - a > LEAF and radius > 0:
            p = own[far.argmax()]
            q = own[((own - p) ** 2).sum(1).argmax()]
            along = own @ (q - p)
            half = (b - a) // 2
            order[a:b] = order[a:b][np.argpartition(along, half)]
            todo += [(a, a + half, me, 0), (a + half, b, me, 1)]
    return order, nodes


def _search(q: np.ndarray, qid: np.ndarray, x: np.ndarray, ids: np.ndarray, nodes: list, best: list, k: int) -> None:
    """Improve ``best`` (per query: scores and ids, in falling order) with the candidates of one shard."""
    exact = max(np.abs(q).max(initial=0), 1) * max(np.abs(x).max(initial=0), 1) * q.shape[1] < 2**52
    norm = np.sqrt((q * q).sum(1))
    kth = np.array([b[0][k - 1] if len(b[0]) >= k else -np.inf for b in best], np.float64)

    def bound(n):
        up = q @ nodes[n][4] + norm * nodes[n][5]
        return up + 1e-9 * (np.abs(up) + norm * (nodes[n][5] + np.abs(nodes[n][4]).max())) + 1e-6

    todo = [(0, bound(0))]
    while todo:
        n, up = todo.pop()
        live = np.flatnonzero(up >= kth)
        if not len(live):
            continue
        a, b, left, right, *_ = nodes[n]
        if left < 0:
            score = q[live] @ x[a:b].T if exact else np.array([[sum(int(u) * int(v) for u, v in zip(r, s)) for s in x[a:b]] for r in q[live]], object)
            for row, i in zip(score, live):
                ok = (row >= kth[i]) & (ids[a:b] != qid[i])
                if not ok.any():
                    continue
                s = np.concatenate([best[i][0], row[ok]])
                v = np.concatenate([best[i][1], ids[a:b][ok]])
                pick = np.lexsort((v, -s))[:k]
                best[i] = (s[pick], v[pick])
                if len(pick) == k:
                    kth[i] = float(s[pick[-1]]) if exact else np.nextafter(float(s[pick[-1]]), -np.inf)
        else:
            sides = [(left, bound(left)), (right, bound(right))]
            todo += sorted(sides, key=lambda s: s[1].max())
    return None


def _pack_tree(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
    part = part.sort_values("vec_id", kind="stable")
    x = np.array(part["v"].tolist(), np.float64)
    ids = part["vec_id"].to_numpy(np.int64)
    order, nodes = _tree(x)
    shape = np.array([n[:4] for n in nodes], np.int64).tobytes()
    centres = np.array([np.append(n[4], n[5]) for n in nodes]).tobytes()
    return pd.DataFrame([(int(key[0]), int(key[1]), ids[order].tobytes(), x[order].tobytes(), shape, centres)], columns=["dim", "part", "ids", "x", "shape", "centres"])


def _pack_block(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
    x = np.array(part["v"].tolist(), np.float64)
    return pd.DataFrame([(*map(int, key), part["vec_id"].to_numpy(np.int64).tobytes(), x.tobytes(), None)], columns=["dim", "part", "block", "q_ids", "q_x", "best"])


def _visit(k: int):
    """One tree and the blocks that visit it: each block with the best of its queries, as (place, id, score) triples."""

    def run(key: tuple, asked: pd.DataFrame, trees: pd.DataFrame) -> pd.DataFrame:
        out = []
        for r in asked.itertuples():
            qid = np.frombuffer(r.q_ids, np.int64)
            q = np.frombuffer(r.q_x, np.float64).reshape(len(qid), -1)
            best = [(np.empty(0), np.empty(0, np.int64)) for _ in qid]
            if r.best is not None:
                known = np.frombuffer(r.best, np.int64).reshape(-1, 3)
                ends = np.searchsorted(known[:, 0], np.arange(len(qid) + 1))
                exact = np.abs(known[:, 2]).max(initial=0) < 2**52
                best = [((own[:, 2].astype(np.float64) if exact else own[:, 2].astype(object)), own[:, 1]) for own in (known[a:b] for a, b in zip(ends, ends[1:]))]
            before = [set(b[1].tolist()) for b in best]
            for t in trees.itertuples():
                ids = np.frombuffer(t.ids, np.int64)
                x = np.frombuffer(t.x, np.float64).reshape(len(ids), -1)
                shape = np.frombuffer(t.shape, np.int64).reshape(-1, 4).tolist()
                ball = np.frombuffer(t.centres, np.float64).reshape(len(shape), -1)
                _search(q, qid, x, ids, [[*s, c[:-1], float(c[-1])] for s, c in zip(shape, ball)], best, k)
            found = [(i, int(v), int(s)) for i, b in enumerate(best) for s, v in zip(*b) if int(v) not in before[i]]
            out.append((r.dim, r.home, r.block, r.q_ids, r.q_x, np.array(found, np.int64).reshape(-1, 3).tobytes()))
        return pd.DataFrame(out, columns=["dim", "home", "block", "q_ids", "q_x", "best"])

    return run


def _rows(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for part in parts:
        for qid, best in zip(part["q_ids"], part["best"]):
            t = np.frombuffer(best, np.int64).reshape(-1, 3)
            yield pd.DataFrame({"query_id": np.frombuffer(qid, np.int64)[t[:, 0]], "vec_id": t[:, 1], "score": t[:, 2]})


def top_k(vectors: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, rank, vec_id, score) of the k best rows of ``vectors`` (vec_id, v array<double>) for each row of ``queries``."""
    v = vectors.select("vec_id", "v", F.size("v").alias("dim"))
    shards = max(1, -(-v.count() // SHARD_ROWS))
    asking = queries.select("vec_id", "v", F.size("v").alias("dim"))
    deep = max(1, -(-asking.count() // (shards * BLOCK_ROWS)))
    lanes = max(1, -(-shards * deep // LANE_BLOCKS))
    at = F.pmod(F.xxhash64("vec_id"), F.lit(shards)).cast("int")
    trees = cut(v.withColumn("part", at).groupBy("dim", "part").applyInPandas(_pack_tree, "dim int, part int, ids binary, x binary, shape binary, centres binary"))
    dealt = asking.withColumn("part", at).withColumn("block", F.pmod(F.xxhash64(F.lit(1), "vec_id"), F.lit(deep)).cast("int"))
    kind = "dim int, {} int, block int, q_ids binary, q_x binary, best binary"
    blocks = dealt.groupBy("dim", "part", "block").applyInPandas(_pack_block, kind.format("part")).withColumn("home", F.col("part"))
    meet = lambda a, b, *keys: a.groupBy(*keys).cogroup(b.groupBy(*keys)).applyInPandas(_visit(k), kind.format("home"))
    seeded = cut(meet(blocks.withColumn("at", F.col("block")), trees.withColumn("at", F.explode(F.sequence(F.lit(0), F.lit(deep - 1)))), "dim", "part", "at"))
    found = seeded
    if shards > 1:
        others = F.explode(F.array_except(F.sequence(F.lit(0), F.lit(shards - 1)), F.array("home")))
        visits = seeded.withColumn("part", others).withColumn("lane", F.pmod(F.xxhash64("home", "block"), F.lit(lanes)).cast("int"))
        again = meet(visits, trees.withColumn("lane", F.explode(F.sequence(F.lit(0), F.lit(lanes - 1)))), "dim", "part", "lane")
        found = seeded.unionByName(again)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    rows = found.select("q_ids", "best").mapInPandas(_rows, "query_id long, vec_id long, score long")
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def usable(rows: DataFrame) -> DataFrame:
    """(vec_id, v) with v = floor(256 * component) for rows whose components are all finite."""
    x = F.col("embedding")
    bad = F.exists(x, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    good = rows.where(F.col("vec_id").isNotNull() & x.isNotNull() & (F.size(x) > 0)).where(~bad)
    return good.select("vec_id", F.transform(x, lambda c: F.floor(c.cast("double") * 256).cast("double")).alias("v"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = usable(table(spark, sf_dir, "embeddings"))
    return top_k(v, v.where("vec_id % 50 = 0"), 5)


SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda c: floor(256 * c::DOUBLE)) AS x FROM embeddings WHERE embedding IS NOT NULL AND len(embedding) > 0
  AND len(list_filter(embedding, lambda c: c IS NULL OR NOT isfinite(c))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_dot_product(q.x, c.x) AS BIGINT) AS score FROM v q JOIN v c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
