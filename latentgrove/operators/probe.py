"""Search in a forest: routing, candidates, and ranking with or without the vectors.

With the original space, the distinct candidates of all reached leaves are
ranked by true cosine (or distance). Without it, each reached leaf gives the gap
between the query's and a member's projection; gaps of a point are summed over
trees and divided by a power of its hit count (1: average, 3: cubic).

Trees are broadcast in groups of bounded size and walked by an Arrow function; a
single tree over the bound is walked by one equi-join a level. Leaf members meet
their queries by (tree, leaf), so only reached leaves move. In the original space
a reached leaf's vectors meet those of its queries in one matrix, and only each
query's k best of a leaf leave it: no row is made for a candidate. Results with
fewer than k candidates are returned as they are.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.vectors import cosine, distance2, top_k_per
from ..sources.store import keep
from .forest import Forest, _matrix, rules_of, sign_projection

#: Inner nodes that are broadcast at once: 16 bytes each, or 48 as Python objects, about.
BROADCAST_NODES = 1_000_000
#: Leaves that may be broadcast.
BROADCAST_LEAVES = 200_000
#: Members of a leaf that meet its queries in one task; larger leaves, of equal points, are dealt out in parts.
LEAF_PART = 4096
#: Scores in one matrix of queries by members, about 8 MB.
CELLS = 1 << 20


def route(forest: Forest, queries: DataFrame, broadcast_nodes: int = BROADCAST_NODES) -> DataFrame:
    """(query_id, tree_id, leaf_id, proj_fx): each query's leaf in each tree and its projection in the leaf's space.

    ``queries``: (query_id, v). A query needs not be an indexed point.
    """
    sizes = {r["tree_id"]: r["count"] for r in forest.nodes.filter(~F.col("is_leaf")).groupBy("tree_id").count().collect()}
    if max(sizes.values(), default=0) > broadcast_nodes:
        return route_by_levels(forest, queries)
    groups: list[list[tuple[int, int]]] = [[]]
    size = 0
    for tree, seed in sorted((r["tree_id"], r["seed"]) for r in forest.trees.collect()):
        size += sizes.get(tree, 0)
        if size > broadcast_nodes:
            groups.append([])
            size = sizes[tree]
        groups[-1].append((tree, seed))
    out = None
    for trees in groups:
        part = _route_broadcast(forest, queries, trees)
        out = part if out is None else out.unionByName(part)
    return out


def inner_nodes(forest: Forest, most: int = BROADCAST_NODES) -> tuple[dict[int, int], dict[int, dict[int, int]]]:
    """Seeds by tree, and splits by tree and node; refuses a node table over the bound."""
    inner = forest.nodes.filter(~F.col("is_leaf"))
    if (n := inner.count()) > most:
        raise ValueError(f"{n} inner nodes are over the bound of {most}")
    trees = {r["tree_id"]: r["seed"] for r in forest.trees.collect()}
    splits: dict[int, dict[int, int]] = {t: {} for t in trees}
    for r in inner.select("tree_id", "node_id", "split_fx").toLocalIterator():
        splits[r["tree_id"]][r["node_id"]] = r["split_fx"]
    return trees, splits


def _walk(v: np.ndarray, seed: int, nodes: np.ndarray, splits: np.ndarray, rules) -> tuple[np.ndarray, np.ndarray]:
    """(leaf, projection in its space) of each row in one tree, all rows a level at a time; ``nodes``: inner ones, sorted."""
    node, up = np.ones(len(v), np.int64), np.zeros(len(v), np.int64)
    if not len(nodes):
        return node, rules.project(v, seed, 1)
    todo = np.arange(len(v))
    while True:
        place = np.minimum(np.searchsorted(nodes, node[todo]), len(nodes) - 1)
        inner = nodes[place] == node[todo]
        todo, place = todo[inner], place[inner]
        if not len(todo):
            break
        up[todo] = rules.project_each(v, todo, seed, node[todo])
        node[todo] = 2 * node[todo] + (up[todo] > splits[place])
    return node, up


def _route_broadcast(forest: Forest, queries: DataFrame, trees: list[tuple[int, int]]) -> DataFrame:
    inner = forest.nodes.filter(~F.col("is_leaf") & F.col("tree_id").isin([t for t, _ in trees])).select("tree_id", "node_id", "split_fx").toArrow()  # BROADCAST_NODES rows at most
    of, nodes, splits = (inner.column(c).to_numpy() for c in ("tree_id", "node_id", "split_fx"))
    order = np.lexsort((nodes, of))
    of, nodes, splits = of[order], nodes[order], splits[order]
    shared = queries.sparkSession.sparkContext.broadcast((trees, of, nodes, splits, rules_of(forest)))

    def run(batches):
        trees, of, nodes, splits, rules = shared.value
        for batch in batches:
            ids, v = batch.column(0).to_numpy(), _matrix(batch.column(1))
            out: list[tuple[np.ndarray, ...]] = []
            for tree, seed in trees if len(ids) else []:
                own = slice(*np.searchsorted(of, (tree, tree + 1)))
                out.append((ids, np.full(len(ids), tree), *_walk(v, seed, nodes[own], splits[own], rules)))
            cols = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [np.zeros(0, np.int64)] * 4
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int32()), pa.array(cols[2], pa.int64()), pa.array(cols[3], pa.int64())], ["query_id", "tree_id", "leaf_id", "proj_fx"])

    return queries.select("query_id", "v").mapInArrow(run, "query_id long, tree_id int, leaf_id long, proj_fx long")


def _projected(df: DataFrame, rules) -> DataFrame:
    """Rows with seed, node and v, and their projection as ``proj``: for axes that are no expression."""

    def run(batches):
        for batch in batches:
            name = batch.schema.names.index
            seed, node, v = batch.column(name("seed")).to_numpy(), batch.column(name("node")).to_numpy(), _matrix(batch.column(name("v")))
            proj = np.zeros(len(seed), np.int64)
            for s, n in {*zip(seed.tolist(), node.tolist(), strict=True)}:
                at = np.flatnonzero((seed == s) & (node == n))
                proj[at] = rules.project(v[at], s, n)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(proj)], [*batch.schema.names, "proj"])

    return df.mapInArrow(run, T.StructType([*df.schema.fields, T.StructField("proj", T.LongType())]))


def route_by_levels(forest: Forest, queries: DataFrame) -> DataFrame:
    """Routing by one join per level, for node tables of any size and every axis law."""
    deepest = forest.nodes.agg(F.max("depth")).first()[0] or 0
    key = F.col("node") if forest.axis_scope == "node" else (F.length(F.bin("node")) - 1).cast("long")
    plain = forest.kind == "sign" and forest.axis_source == "seed"
    rules = rules_of(forest)
    project = lambda df: df.withColumn("proj", sign_projection(F.col("seed"), key, F.col("v"), forest.dim)) if plain else _projected(df, rules)
    state = queries.select("query_id", "v").crossJoin(F.broadcast(forest.trees)).withColumns({"node": F.lit(1).cast("long"), "up": F.lit(None).cast("long")})
    nodes = forest.nodes.select("tree_id", F.col("node_id").alias("node"), "split_fx", "is_leaf")
    for _ in range(deepest):
        # a query that is in its leaf stays there
        s = project(state.join(nodes, ["tree_id", "node"]))
        go = ~F.col("is_leaf")
        state = s.select("query_id", "v", "tree_id", "seed", F.when(go, F.col("node") * 2 + (F.col("proj") > F.col("split_fx")).cast("long")).otherwise(F.col("node")).alias("node"), F.when(go, F.col("proj")).otherwise(F.col("up")).alias("up"))
    return project(state).select("query_id", "tree_id", F.col("node").alias("leaf_id"), F.coalesce("up", "proj").alias("proj_fx"))


def projected_gaps(forest: Forest, routed: DataFrame, exclude_self: bool = True) -> DataFrame:
    """(query_id, tree_id, point_id, gap_fx): distance within each reached leaf's line."""
    met = routed.withColumnRenamed("proj_fx", "q_fx").join(forest.members, ["tree_id", "leaf_id"])
    if exclude_self:
        met = met.filter(F.col("query_id") != F.col("point_id"))
    return met.select("query_id", "tree_id", "point_id", F.abs(F.col("q_fx") - F.col("proj_fx")).alias("gap_fx"))


def candidates(forest: Forest, routed: DataFrame, exclude_self: bool = True) -> DataFrame:
    """(query_id, point_id, hits): the union of reached leaves; hits counts the leaves that hold the point."""
    met = routed.select("query_id", "tree_id", "leaf_id").join(forest.members.select("tree_id", "leaf_id", "point_id"), ["tree_id", "leaf_id"])
    if exclude_self:
        met = met.filter(F.col("query_id") != F.col("point_id"))
    return met.groupBy("query_id", "point_id").agg(F.count("*").alias("hits"))


def merge_gaps(gaps: DataFrame, power: float = 3) -> DataFrame:
    """(query_id, point_id, total, hits, score): sum of gaps over hits to a power. 1: average, 3: cubic."""
    g = gaps.groupBy("query_id", "point_id").agg(F.sum("gap_fx").alias("total"), F.count("*").alias("hits"))
    by = F.pow("hits", F.lit(float(power))) if power != int(power) else _power(F.col("hits").cast("double"), int(power))
    return g.withColumn("score", F.col("total").cast("double") / by)


def _power(c, p: int):
    out = F.lit(1.0)
    for _ in range(p):
        out = out * c
    return out


def top_k(scored: DataFrame, k: int) -> DataFrame:
    """The k lowest scores of each query, ties by point."""
    return top_k_per(scored, ["query_id"], [F.asc("score"), F.asc("point_id")], k)


def rerank(cands: DataFrame, points: DataFrame, queries: DataFrame, k: int, metric: str = "cosine") -> DataFrame:
    """(query_id, rank, point_id, score): candidates by their true cosine (falling) or squared distance (rising)."""
    met = cands.select("query_id", "point_id").join(points.select("point_id", "v"), "point_id").join(queries.select("query_id", F.col("v").alias("qv")), "query_id")
    score = {"cosine": cosine, "euclidean": distance2}[metric](F.col("v"), F.col("qv"))
    scored = met.select("query_id", "point_id", score.alias("score"))
    order = [F.desc("score") if metric == "cosine" else F.asc("score"), F.asc("point_id")]
    return top_k_per(scored, ["query_id"], order, k).select("query_id", "rank", "point_id", "score")


def _in_turn(a: np.ndarray, b: np.ndarray, term) -> np.ndarray:
    """Rows of a by rows of b: the sum of term(x, y) over coordinates from first to last, as an expression over arrays sums."""
    s = np.zeros((len(a), len(b)))
    for i in range(a.shape[1]):
        s += term(a[:, i, None], b[None, :, i])
    return s


def _scores(q: np.ndarray, p: np.ndarray, metric: str, exact: bool) -> np.ndarray:
    """Queries by points, higher is better. ``exact``: no sum reaches 2^53, so that any order of summation gives the same."""
    times = lambda x, y: x * y
    if metric == "euclidean":
        return -(((q * q).sum(1)[:, None] - 2 * (q @ p.T)) + (p * p).sum(1)[None, :] if exact else _in_turn(q, p, lambda x, y: (x - y) * (x - y)))
    size = lambda a: np.sqrt((a * a).sum(1) if exact else np.array([_in_turn(x[None, :], x[None, :], times)[0, 0] for x in a]))
    by = size(p)[None, :] * size(q)[:, None]
    return np.divide(q @ p.T if exact else _in_turn(q, p, times), by, out=np.zeros(by.shape), where=by > 0)


def _best_of_leaves(k: int, metric: str, exclude_self: bool):
    """Rows (tree_id, leaf_id, part, asks, id, v), a leaf's members before its queries, to each query's k best members of that leaf."""

    def run(batches):
        at, held, most = None, [], 0.0
        members = None
        for batch in batches:
            tree, leaf, part, asks, ids = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(5))
            v = _matrix(batch.column(5))
            longest = (v * v).sum(1)
            new = np.flatnonzero((np.diff(tree) != 0) | (np.diff(leaf) != 0) | (np.diff(part) != 0)) + 1
            out: list[tuple[np.ndarray, ...]] = []
            for lo, hi in zip([0, *new.tolist()], [*new.tolist(), len(ids)], strict=True):
                if lo == hi:
                    continue
                if at != (key := (tree[lo], leaf[lo], part[lo])):
                    at, held, members, most = key, [], None, 0.0
                first = lo + int(np.searchsorted(asks[lo:hi], True))  # members come first
                most = max(most, float(longest[lo:hi].max()))
                if first > lo:
                    held.append((ids[lo:first], v[lo:first]))
                if first == hi or not held:
                    continue
                if members is None:
                    pid, p = (np.concatenate(c) for c in zip(*held, strict=True))
                    order = np.argsort(pid, kind="stable")
                    members = pid[order], p[order]
                pid, p = members
                step = max(1, CELLS // len(pid))
                for a in range(first, hi, step):
                    q = ids[a : min(hi, a + step)]
                    s = _scores(v[a : a + len(q)], p, metric, most < 2.0**50)
                    if exclude_self:
                        s[q[:, None] == pid[None, :]] = -np.inf
                    top = np.argsort(-s, axis=1, kind="stable")[:, :k]  # ties by point
                    out.append((q, np.full(len(q), top.shape[1]), pid[top].ravel(), np.take_along_axis(s, top, 1).ravel()))
            cols = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [np.zeros(0, np.int64)] * 4
            ends = pa.array(np.concatenate(([0], np.cumsum(cols[1]))), pa.int32())
            lists = [pa.ListArray.from_arrays(ends, pa.array(cols[2], pa.int64())), pa.ListArray.from_arrays(ends, pa.array(cols[3], pa.float64()))]
            yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), *lists], ["query_id", "points", "scores"])

    return run


def _merged_best(k: int, metric: str):
    """Rows (query_id, points, scores) in order of queries to (query_id, rank, point_id, score): a query's k best distinct points."""

    def best(q, p, s):
        real = s > -np.inf
        q, p, s = q[real], p[real], s[real]
        order = np.lexsort((p, -s, q))
        q, p, s = q[order], p[order], s[order]
        once = np.ones(len(q), bool)
        once[1:] = (q[1:] != q[:-1]) | (p[1:] != p[:-1])  # a point scores the same in every leaf
        q, p, s = q[once], p[once], s[once]
        rank = np.arange(len(q)) - np.searchsorted(q, q) + 1
        return (x[rank <= k] for x in (q, rank, p, s))

    def rows(q, rank, p, s):
        return pa.RecordBatch.from_arrays([pa.array(q, pa.int64()), pa.array(rank, pa.int32()), pa.array(p, pa.int64()), pa.array(-s if metric == "euclidean" else s, pa.float64())], ["query_id", "rank", "point_id", "score"])

    def run(batches):
        rest = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        for batch in batches:
            n = np.diff(batch.column(1).offsets.to_numpy())
            came = np.repeat(batch.column(0).to_numpy(), n), np.asarray(batch.column(1).flatten()), np.asarray(batch.column(2).flatten())
            q, p, s = (np.append(a, b) for a, b in zip(rest, came, strict=True))
            if not len(q):
                continue
            done = int(np.searchsorted(q, q[-1]))  # the last query may go on in the next batch
            rest = [q[done:], p[done:], s[done:]]
            yield rows(*best(q[:done], p[:done], s[:done]))
        yield rows(*best(*rest))

    return run


def rerank_in_leaves(forest: Forest, routed: DataFrame, points: DataFrame, queries: DataFrame, k: int, metric: str = "cosine", exclude_self: bool = True) -> DataFrame:
    """As rerank of candidates, row for row: the k best of a union of leaves are among the k best of each leaf."""
    some = lambda df, n: F.broadcast(df) if n <= BROADCAST_LEAVES else df
    leaf = ["tree_id", "leaf_id"]
    routed = keep(routed.select("query_id", *leaf))
    reached = keep(routed.select(*leaf).distinct())
    members = forest.members.select(*leaf, "point_id").join(some(reached, reached.count()), leaf, "left_semi")
    asks = routed
    large = forest.nodes.filter(F.col("is_leaf") & (F.col("n") > LEAF_PART)).select("tree_id", F.col("node_id").alias("leaf_id"), F.ceil(F.col("n") / LEAF_PART).cast("int").alias("parts"))
    if n := large.count():
        parts = F.coalesce("parts", F.lit(1))
        members = members.join(some(large, n), leaf, "left").select(*leaf, "point_id", F.pmod(F.xxhash64("point_id"), parts).cast("int").alias("part"))
        asks = asks.join(some(large, n), leaf, "left").select("query_id", *leaf, F.explode(F.sequence(F.lit(0), parts - 1)).alias("part"))
    else:
        members, asks = members.withColumn("part", F.lit(0)), asks.withColumn("part", F.lit(0))
    row = [*leaf, "part", "asks", "id", "v"]
    held = members.join(points.select("point_id", "v"), "point_id").withColumns({"asks": F.lit(False), "id": F.col("point_id")}).select(*row)
    come = asks.join(queries.select("query_id", "v"), "query_id").withColumns({"asks": F.lit(True), "id": F.col("query_id")}).select(*row)
    met = held.unionByName(come).repartition(*leaf, "part").sortWithinPartitions(*leaf, "part", "asks")
    found = met.mapInArrow(_best_of_leaves(k, metric, exclude_self), "query_id long, points array<long>, scores array<double>")
    return found.repartition("query_id").sortWithinPartitions("query_id").mapInArrow(_merged_best(k, metric), "query_id long, rank int, point_id long, score double")


def search(forest: Forest, queries: DataFrame, k: int = 10, space: str = "projected", weighting: str | float = "cubic", points: DataFrame | None = None, metric: str = "cosine", exclude_self: bool = True) -> DataFrame:
    """(query_id, rank, point_id, score) by either way. ``points`` is read in the original space only; ``queries`` is read several times."""
    routed = route(forest, queries)
    if space == "original":
        return rerank_in_leaves(forest, routed, points, queries, k, metric, exclude_self)
    power = {"average": 1, "cubic": 3}.get(weighting, weighting)
    return top_k(merge_gaps(projected_gaps(forest, routed, exclude_self), power), k).select("query_id", "rank", "point_id", "score")


def refine(results: DataFrame, by: str = "similarity") -> DataFrame:
    """Results ordered by similarity or, newest first, by their time."""
    return results.orderBy("query_id", F.desc_nulls_last("ts") if by == "ts" else F.asc("rank"), "point_id")
