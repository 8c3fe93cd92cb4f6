"""Approximate nearest neighbours by a robust-pruned directed graph in each shard.

Equal vectors are one node with their smallest identifiers. Nodes are dealt by hash into shards of
bounded size. In each shard a graph is built in rounds over batches of nodes: a greedy beam search
over the graph so far proposes neighbours, relaxed distance pruning keeps diverse ones (a candidate
goes when a kept neighbour is nearer to it, by a factor, than the node is), and reverse edges are
pruned likewise. A query runs a beam search in every shard of its dimension; the nearest found get
their exact cosine in double precision and the shards' answers are merged.

Defined results: vectors that are null, empty, zero, or hold a null or non-finite component take no
part, neither as queries nor as candidates; vectors of different lengths are never compared; rows
with a query's own identifier are not its candidates; of rows that repeat an identifier with other
vectors the smallest vector asks; ties go to the smaller identifier; an empty table gives no row;
further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

#: Nodes of a shard, at most about; queries that a task searches in one shard.
SHARD, QUERY_GROUP = 4096, 4096
DEGREE, BEAM, SEARCH_BEAM, RELAX, ENTRIES, EXPAND = 24, 48, 128, 1.2, 16, 4


def greedy_search(x: np.ndarray, graph: np.ndarray, entries: np.ndarray, q: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
    """Beam search of a batch of unit vectors: ids (-1: none) and similarities, nearest first."""
    n, b = len(x), len(q)
    rows = np.arange(b)[:, None]
    seen = np.zeros((b, n + 1), bool)
    seen[:, n] = True
    width = max(beam, len(entries))
    ids = np.full((b, width), n)
    sim = np.full((b, width), -np.inf, np.float32)
    first = q @ x[entries].T
    order = np.argsort(-first, axis=1, kind="stable")
    ids[:, : len(entries)] = entries[order]
    sim[:, : len(entries)] = np.take_along_axis(first, order, 1)
    seen[:, entries] = True
    open_ = ids < n
    while open_.any():
        rank = np.argsort(~open_, axis=1, kind="stable")[:, :EXPAND]  # the nearest that are not expanded
        live = np.take_along_axis(open_, rank, 1)
        at = np.where(live, np.take_along_axis(ids, rank, 1), n)
        np.put_along_axis(open_, rank, False, 1)
        near = np.sort(np.where(at[:, :, None] < n, graph[np.minimum(at, n - 1)], n).reshape(b, -1), axis=1)
        near[:, 1:][near[:, 1:] == near[:, :-1]] = n
        fresh = ~seen[rows, near]
        seen[rows, near] = True
        s = np.full(near.shape, -np.inf, np.float32)
        bi, ci = np.nonzero(fresh)
        s[bi, ci] = np.einsum("kd,kd->k", q[bi], x[near[bi, ci]])
        ids = np.concatenate([ids, near], axis=1)
        sim = np.concatenate([sim, s], axis=1)
        open_ = np.concatenate([open_, fresh], axis=1)
        top = np.argsort(-sim, axis=1, kind="stable")[:, :width]
        ids, sim, open_ = (np.take_along_axis(v, top, 1) for v in (ids, sim, open_))
        open_ &= np.isfinite(sim)
    return np.where(np.isfinite(sim), ids, -1), sim


def robust_prune(x: np.ndarray, points: np.ndarray, cand: np.ndarray, relax: float, degree: int) -> np.ndarray:
    """For each point the candidates (-1: none) kept as diverse neighbours, nearest first."""
    c = np.sort(np.where(cand == points[:, None], -1, cand), axis=1)
    c[:, 1:][c[:, 1:] == c[:, :-1]] = -1
    xc = x[np.maximum(c, 0)]
    dist = np.maximum(2 - 2 * np.einsum("bd,bmd->bm", x[points], xc), 0)
    dist[c < 0] = np.inf
    order = np.argsort(dist, axis=1, kind="stable")
    c, dist, xc = np.take_along_axis(c, order, 1), np.take_along_axis(dist, order, 1), np.take_along_axis(xc, order[:, :, None], 1)
    alive = np.isfinite(dist)
    out = np.full((len(points), degree), -1)
    rows = np.arange(len(points))
    for r in range(degree):
        any_ = alive.any(axis=1)
        if not any_.any():
            break
        first = alive.argmax(axis=1)
        out[any_, r] = c[any_, first[any_]]
        between = 2 - 2 * np.einsum("bd,bmd->bm", xc[rows, first], xc)
        alive &= relax * relax * between > dist
        alive[rows, first] = False
    return out


def build_graph(x: np.ndarray, degree: int = DEGREE, beam: int = BEAM, relax: float = RELAX, seed: int = 5, batch: int = 512) -> tuple[np.ndarray, np.ndarray]:
    """Neighbour lists (-1: none) and entry nodes for unit vectors ``x``."""
    n, rng = len(x), np.random.default_rng(seed)
    if n <= beam:
        entries = np.arange(n)
    else:
        medoid = int((x @ x.mean(axis=0)).argmax())
        entries = np.unique(np.concatenate([[medoid], rng.choice(n, ENTRIES - 1, replace=False)]))
    graph = np.full((n, degree), -1)
    k = min(degree // 2, n - 1)
    if k > 0:
        graph[:, :k] = (np.arange(n)[:, None] + rng.integers(1, n, (n, k))) % n
    safe = lambda g: np.where(g < 0, n, g)
    for factor in (1.0, relax):
        order = rng.permutation(n)
        for at in range(0, n, batch):
            p = order[at : at + batch]
            found, _ = greedy_search(x, safe(graph), entries, x[p], beam)
            graph[p] = robust_prune(x, p, np.concatenate([found, graph[p]], axis=1), factor, degree)
            src, dst = np.repeat(p, degree), graph[p].ravel()
            src, dst = src[dst >= 0], dst[dst >= 0]
            by = np.argsort(dst, kind="stable")
            src, dst = src[by], dst[by]
            touched, begin, count = np.unique(dst, return_index=True, return_counts=True)
            slot = np.arange(len(dst)) - np.repeat(begin, count)
            back = np.full((len(touched), int(count.max(initial=1))), -1)
            back[np.repeat(np.arange(len(touched)), count), slot] = src
            for lo in range(0, len(touched), batch):
                t = touched[lo : lo + batch]
                graph[t] = robust_prune(x, t, np.concatenate([graph[t], back[lo : lo + batch]], axis=1), factor, degree)
    return safe(graph), entries


def _unit(v: np.ndarray) -> np.ndarray:
    return (v / np.linalg.norm(v, axis=1, keepdims=True)).astype(np.float32)


def _matrix(column: pa.ChunkedArray, dim: int) -> np.ndarray:
    return np.concatenate([np.zeros(0), *[c.flatten().to_numpy(zero_copy_only=False) for c in column.chunks]]).reshape(-1, dim).astype(np.float64)


def _build(key, table):
    dim, shard = (k.as_py() for k in key)
    v = _matrix(table.column("embedding"), dim)
    scale = np.abs(v).max(axis=1, keepdims=True)
    graph, entries = build_graph(_unit(v / scale))
    ids = table.column("ids").to_pylist()
    return pa.table({"dim": pa.array([dim], pa.int32()), "shard": pa.array([shard], pa.int32()), "n": [len(ids)], "vectors": [v.tobytes()], "graph": [graph.astype("<i4").tobytes()], "entries": [entries.astype("<i4").tobytes()], "ids": pa.array([ids], pa.list_(pa.list_(pa.int64())))})


def _search(key, index: pa.Table, queries: pa.Table, k: int, beam: int) -> pa.Table:
    dim = key[0].as_py()
    out: tuple[list, list, list] = ([], [], [])
    if index.num_rows and queries.num_rows:
        row = index.slice(0, 1).to_pylist()[0]
        v = np.frombuffer(row["vectors"], float).reshape(-1, dim)
        graph = np.frombuffer(row["graph"], "<i4").reshape(len(v), -1)
        entries = np.frombuffer(row["entries"], "<i4")
        x = _unit(v / np.abs(v).max(axis=1, keepdims=True))
        q, q_ids = _matrix(queries.column("embedding"), dim), queries.column("query_id").to_pylist()
        for at in range(0, len(q), 256):
            part = q[at : at + 256]
            found, _ = greedy_search(x, graph, entries, _unit(part / np.abs(part).max(axis=1, keepdims=True)), beam)
            for i, own in enumerate(q_ids[at : at + 256]):
                near = found[i][found[i] >= 0][: 4 * k]
                y, a = v[near], part[i]
                score = (y @ a) / (np.sqrt((y * y).sum(axis=1)) * np.sqrt((a * a).sum()))
                pairs = sorted((-s, id_) for s, e in zip(score.tolist(), near.tolist()) for id_ in row["ids"][e] if id_ != own)[:k]
                out[0].extend([own] * len(pairs))
                out[1].extend(p[1] for p in pairs)
                out[2].extend(-p[0] for p in pairs)
    return pa.table({"query_id": pa.array(out[0], pa.int64()), "vec_id": pa.array(out[1], pa.int64()), "score": pa.array(out[2], pa.float64())})


def _searcher(k: int, beam: int):
    def run(key, index, queries):
        return _search(key, index, queries, k, beam)

    return run


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id, embedding (doubles) and dim of the vectors that take part."""
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding"))
    bad = F.exists("embedding", lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    return v.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).where(~F.coalesce(bad, F.lit(True)) & F.exists("embedding", lambda c: c != 0)).withColumn("dim", F.size("embedding"))


def build_index(vectors: DataFrame, k: int = 5, shard: int = SHARD) -> DataFrame:
    """A row per shard with its vectors, graph, entry nodes and, for each node, the k + 1 smallest
    identifiers of its vector (any answer of k needs no others)."""
    ranked = Window.partitionBy("dim", "embedding").orderBy("vec_id")
    few = usable(vectors).distinct().withColumn("r", F.row_number().over(ranked)).where(F.col("r") <= k + 1)
    nodes = common.materialize(few.groupBy("dim", "embedding").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")), "ann-nodes")
    shards = nodes.groupBy("dim").agg(F.ceil(F.count("*") / shard).alias("shards"))
    dealt = nodes.join(F.broadcast(shards), "dim").withColumn("shard", F.pmod(F.xxhash64("embedding"), "shards").cast("int")).select("dim", "shard", "embedding", "ids")
    common.ship(vectors.sparkSession)
    built = dealt.groupBy("dim", "shard").applyInArrow(_build, "dim int, shard int, n long, vectors binary, graph binary, entries binary, ids array<array<long>>")
    return common.materialize(built, "ann-index")


def search(index: DataFrame, queries: DataFrame, k: int = 5, beam: int = SEARCH_BEAM, group: int = QUERY_GROUP) -> DataFrame:
    """query_id, rank, vec_id, score of the k nearest found for each of ``queries(vec_id, embedding)``."""
    asked = usable(queries).groupBy("vec_id").agg(F.min("embedding").alias("embedding")).select(F.col("vec_id").alias("query_id"), "embedding", F.size("embedding").alias("dim"))
    asked = common.materialize(asked, "ann-queries")
    groups = max(1, -(-asked.count() // group))
    asked = asked.withColumn("part", F.pmod(F.xxhash64("query_id"), F.lit(groups)).cast("int"))
    shards = index.groupBy("dim").agg(F.collect_list("shard").alias("shards"))  # a number per shard
    left = index.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))).groupBy("dim", "shard", "part")
    right = asked.join(F.broadcast(shards), "dim").select("dim", F.explode("shards").alias("shard"), "part", "query_id", "embedding").groupBy("dim", "shard", "part")
    common.ship(index.sparkSession)
    found = left.cogroup(right).applyInArrow(_searcher(k, beam), "query_id long, vec_id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def recall(found: DataFrame, exact: DataFrame) -> DataFrame:
    """Share of the exact answers found, over all queries: one row, ``recall``."""
    hit = exact.select("query_id", "vec_id").join(found.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi").agg(F.count("*").alias("hit"))
    return hit.join(exact.agg(F.count("*").alias("all")), how="cross").select((F.col("hit") / F.col("all")).alias("recall"))


def query(spark, sf_dir: str) -> DataFrame:
    vectors = common.table(spark, sf_dir, "embeddings")
    return search(build_index(vectors), vectors.where(F.col("vec_id") % 50 == 0))
