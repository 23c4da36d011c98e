"""The projection forest: many trees cut by seeded random axes at projection means.

Points carry fixed-point coordinates, so with sign axes every sum is an exact
integer and a tree does not depend on partitions, order or batch size. The build
has two phases, for every split alike. While a node is larger than ``local_below``
points, levels are global: points stay where they are, and only node statistics
(for medians, counts of value ranges) are shuffled. Then
each remaining node is one group, whose subtree is finished by matrix products
in one Arrow call with the same node ids and axes; trees go in batches, which
bounds the copies of vectors in flight.

Node ids are heap numbers: the root is 1, children of i are 2i (projection at
most the split) and 2i + 1. A node is a leaf when it holds at most ``max_leaf``
points, when all its projections are equal (flagged oversize) or at ``max_depth``.
A leaf's members keep their projection on the axis of the leaf's parent.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from typing import ClassVar

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.vectors import fix, usable
from ..sources.store import keep
from .seeds import axis, pool_key, seed_table, sign_axes

#: A group of points of at most so many bytes of coordinates is finished in one task.
LOCAL_BYTES = 1 << 27
#: Ranges that a node's values are counted in at once to find their median.
RANGES = 256
#: Entries of axes that are laid beside rows at once, about 32 MB.
AXIS_CELLS = 1 << 22
_LAST = 2**63 - 1
MAX_DEPTH = 48
_ROWS = "tree_id int, node_id long, depth int, n long, split_fx long, is_leaf boolean, oversize boolean, point_id long, proj_fx long"


@dataclass
class Forest:
    trees: DataFrame
    nodes: DataFrame
    members: DataFrame
    dim: int
    kind: str = "sign"
    split: str = "mean"
    axis_source: str = "seed"
    axis_scope: str = "node"
    pool_size: int = 0
    max_leaf: int = 20
    max_depth: int = MAX_DEPTH

    NODE_COLUMNS: ClassVar[list[str]] = ["tree_id", "node_id", "depth", "n", "split_fx", "is_leaf", "oversize"]
    MEMBER_COLUMNS: ClassVar[list[str]] = ["tree_id", "leaf_id", "point_id", "proj_fx"]

    def first(self, n_trees: int) -> "Forest":
        """The forest of the first trees: seeds nest, so no build is needed."""
        cut = F.col("tree_id") < n_trees
        return replace(self, trees=self.trees.filter(cut), nodes=self.nodes.filter(cut), members=self.members.filter(cut))


def prepare(vectors: DataFrame, point_id: str, vec: str) -> DataFrame:
    """(point_id long, v array<long>); vectors that are null or hold null or non-finite coordinates are left out (see rejected)."""
    return vectors.filter(usable(vec)).select(F.col(point_id).cast("long").alias("point_id"), fix(vec).alias("v"))


def rejected(vectors: DataFrame, point_id: str, vec: str) -> DataFrame:
    """Ids that prepare leaves out."""
    return vectors.filter(~usable(vec)).select(F.col(point_id).cast("long").alias("point_id"))


@dataclass(frozen=True)
class Rules:
    """How a node is cut; shared by both phases and by routing."""

    dim: int
    kind: str = "sign"
    split: str = "mean"
    axis_source: str = "seed"
    axis_scope: str = "node"
    pool_size: int = 0
    jitter: float = 0.2

    def axis(self, seed: int, node: int) -> np.ndarray:
        depth = node.bit_length() - 1
        if self.kind == "coordinate":  # k-d tree: coordinates in turn
            out = np.zeros(self.dim)
            out[depth % self.dim] = 1
            return out
        if self.axis_source == "pool":
            return axis(0, pool_key(seed, node, self.pool_size), self.dim, self.kind)
        return axis(seed, depth if self.axis_scope == "level" else node, self.dim, self.kind)

    def project(self, v: np.ndarray, seed: int, node: int) -> np.ndarray:
        """Integers; exact for sign and coordinate axes, rounded half up for others."""
        return np.floor(v @ self.axis(seed, node) + 0.5).astype(np.int64)

    def project_each(self, v: np.ndarray, at: np.ndarray, seed: int, nodes: np.ndarray) -> np.ndarray:
        """As project, for rows ``at`` of v, each at a node of its own."""
        own, back = np.unique(nodes, return_inverse=True)
        out = np.empty(len(at), np.int64)
        if self.kind == "sign" and self.axis_source == "seed":
            axes = sign_axes(seed, own if self.axis_scope == "node" else np.frexp(own.astype(float))[1] - 1, self.dim)
            step = max(1, AXIS_CELLS // self.dim)
            for lo in range(0, len(at), step):
                some = slice(lo, lo + step)
                out[some] = np.floor(np.einsum("ij,ij->i", v[at[some]], axes[back[some]]) + 0.5)
            return out
        order = np.argsort(back, kind="stable")
        for node, rows in zip(own.tolist(), np.split(order, np.searchsorted(back[order], np.arange(1, len(own)))), strict=True):
            out[rows] = self.project(v[at[rows]], seed, node)
        return out

    def cut(self, proj: np.ndarray, ids: np.ndarray, seed: int, node: int) -> tuple[int, np.ndarray]:
        """(split, goes left)."""
        if self.split == "median":
            order = np.lexsort((ids, proj))
            left = np.zeros(len(proj), bool)
            left[order[: (len(proj) + 1) // 2]] = True
            return int(proj[order[(len(proj) - 1) // 2]]), left
        at = int(proj.sum()) // len(proj)
        if self.split == "jitter":
            at = self.jittered(at, int(proj.min()), int(proj.max()), seed, node)
        return at, proj <= at

    def jittered(self, mean: int, low: int, high: int, seed: int, node: int) -> int:
        """The mean moved by a seeded share of half the spread, short of either end."""
        u = axis(seed ^ 0x5EED, node, 1, "gauss")[0] * np.random.Generator(np.random.Philox(key=[seed & (2**64 - 1), node])).random()
        return min(max(mean + int(self.jitter * u * (high - low) / 2), low), high - 1)


def _subtree(rules: Rules, seed: int, root: int, ids: np.ndarray, v: np.ndarray, parent: np.ndarray | None, max_leaf: int, max_depth: int):
    """Nodes and members below ``root``: nodes as a list of tuples, members as arrays of leaf, point and projection."""
    nodes, members = [], []
    stack = [(root, np.arange(len(ids)), parent)]
    while stack:
        node, at, up = stack.pop()
        depth, n = node.bit_length() - 1, len(at)
        proj = rules.project(v[at], seed, node) if n > max_leaf or up is None else None
        flat = proj is not None and n > max_leaf and (proj.min() == proj.max() and rules.split != "median")
        if n <= max_leaf or flat or depth >= max_depth:
            own = proj if up is None else up
            nodes.append((node, depth, n, None, True, n > max_leaf))
            members.append((np.full(n, node, np.int64), ids[at], own))
            continue
        split, left = rules.cut(proj, ids[at], seed, node)
        nodes.append((node, depth, n, split, False, False))
        stack += [(2 * node, at[left], proj[left]), (2 * node + 1, at[~left], proj[~left])]
    return nodes, [np.concatenate(c) for c in zip(*members, strict=True)] if members else [np.zeros(0, np.int64)] * 3


def _matrix(column) -> np.ndarray:
    n = len(column)
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return np.asarray(flat.flatten(), dtype=np.float64).reshape(n, -1) if n else np.zeros((0, 1))


def _finish(rules: Rules, max_leaf: int, max_depth: int, subtree=_subtree):
    def run(group: pa.Table) -> pa.Table:
        tree, seed, root = (group.column(c)[0].as_py() for c in ("tree_id", "seed", "node"))
        ids = group.column("point_id").to_numpy()
        order = np.argsort(ids, kind="stable")
        up = None if root == 1 else group.column("proj").to_numpy()[order]
        nodes, members = subtree(rules, seed, root, ids[order], _matrix(group.column("v"))[order], up, max_leaf, max_depth)
        leaf, point, proj = members
        b = len(leaf)
        cols = list(zip(*nodes, strict=True)) or [[]] * 6
        join = lambda own, kind, rest=None: pa.concat_arrays([pa.array(own, kind), pa.nulls(b, kind) if rest is None else pa.array(rest, kind)])
        none = [None] * len(nodes)
        return pa.table(
            {
                "tree_id": pa.array(np.full(len(nodes) + b, tree), pa.int32()),
                "node_id": join(cols[0], pa.int64(), leaf),
                "depth": join(cols[1], pa.int32()),
                "n": join(cols[2], pa.int64()),
                "split_fx": join(cols[3], pa.int64()),
                "is_leaf": join(cols[4], pa.bool_()),
                "oversize": join(cols[5], pa.bool_()),
                "point_id": join(none, pa.int64(), point),
                "proj_fx": join(none, pa.int64(), proj),
            }
        )

    return run


def _project_all(rules: Rules, seeds: list[tuple[int, int]], live: set[tuple[int, int]]):
    """Adds to each row the projections on the axes of its live nodes (null elsewhere)."""

    def run(batches):
        for batch in batches:
            v, nodes = _matrix(batch.column(1)), _matrix(batch.column(2)).astype(np.int64)
            out = np.zeros_like(nodes)
            known = np.zeros(nodes.shape, bool)
            for j, (tree, seed) in enumerate(seeds):
                for node in np.unique(nodes[:, j]):
                    if (tree, int(node)) in live:
                        at = np.flatnonzero(nodes[:, j] == node)
                        out[at, j], known[at, j] = rules.project(v[at], seed, int(node)), True
            off = pa.array(np.arange(len(v) + 1) * len(seeds), pa.int32())
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(off, pa.array(out.ravel(), mask=~known.ravel()))], [*batch.schema.names, "proj"])

    return run


def _descend(seeds: list[tuple[int, int]], splits):
    """Rows (point_id, v, nodes, up) one level further; ``splits``: broadcast (tree place, node) to (split, last point that goes left at it)."""

    def run(batches):
        for batch in batches:
            ids, nodes = batch.column(0).to_numpy(), _matrix(batch.column(2)).astype(np.int64)
            up, proj = batch.column(3).flatten(), batch.column(4).flatten()
            none = np.asarray(up.is_null()).reshape(nodes.shape)
            up, proj = (np.asarray(x.fill_null(0)).reshape(nodes.shape).copy() for x in (up, proj))
            out = nodes.copy()
            for j in range(len(seeds)):
                for node in np.unique(nodes[:, j]):
                    if cut := splits.value.get((j, int(node))):
                        at = np.flatnonzero(nodes[:, j] == node)
                        p = proj[at, j]
                        out[at, j] = 2 * node + ((p > cut[0]) | (p == cut[0]) & (ids[at] > cut[1]))
                        up[at, j], none[at, j] = p, False
            off = pa.array(np.arange(len(ids) + 1) * len(seeds), pa.int32())
            lists = [pa.ListArray.from_arrays(off, x) for x in (pa.array(out.ravel()), pa.array(up.ravel(), mask=none.ravel()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *lists], ["point_id", "v", "nodes", "up"])

    return run


def _ranked(each: DataFrame, column: str, wanted: dict[tuple[int, int], tuple[int, int, int]]) -> dict[tuple[int, int], tuple[int, int]]:
    """For each (j, node) with (lowest, highest, place from 1): the value of ``column`` at that place, and the place among its equals.

    Values are counted in RANGES ranges a node, and the range that holds the place is counted again, until it is one value.
    """
    spark, found = each.sparkSession, {}
    while wanted:
        width = {k: -(-(hi - lo + 1) // RANGES) for k, (lo, hi, _) in wanted.items()}
        rows = spark.createDataFrame([(*k, lo, hi, width[k]) for k, (lo, hi, _) in wanted.items()], "j int, node long, lo long, hi long, width long")
        met = each.join(F.broadcast(rows), ["j", "node"]).filter(F.col(column).between(F.col("lo"), F.col("hi")))
        counts: dict[tuple[int, int], dict[int, int]] = {}
        for r in met.groupBy("j", "node", F.expr(f"({column} - lo) div width").alias("range")).count().collect():  # RANGES rows a live node at most
            counts.setdefault((r["j"], r["node"]), {})[r["range"]] = r["count"]
        rest = {}
        for k, (lo, _, place) in wanted.items():
            for at in sorted(counts[k]):
                if place <= counts[k][at]:
                    break
                place -= counts[k][at]
            if width[k] == 1:
                found[k] = (lo + at, place)
            else:
                rest[k] = (lo + at * width[k], lo + (at + 1) * width[k] - 1, place)
        wanted = rest
    return found


def _global_levels(points: DataFrame, seeds: list[tuple[int, int]], rules: Rules, max_leaf: int, max_depth: int, local_below: int):
    """Cut the largest nodes level by level: (state, node rows). State: point_id, v, nodes array, up array."""
    spark = points.sparkSession
    t = len(seeds)
    state = points.select("point_id", "v", F.array_repeat(F.lit(1).cast("long"), t).alias("nodes"), F.array_repeat(F.lit(None).cast("long"), t).alias("up"))
    n = points.count()
    live = {(j, 1): n for j in range(t)} if n > max(local_below, max_leaf) else {}
    rows = []
    while live:
        known = {(seeds[j][0], node) for j, node in live}
        state = state.mapInArrow(_project_all(rules, seeds, known), "point_id long, v array<long>, nodes array<long>, up array<long>, proj array<long>")
        each = state.select("point_id", F.posexplode(F.arrays_zip("nodes", "proj")).alias("j", "x")).filter(F.col("x.proj").isNotNull()).select("point_id", "j", F.col("x.nodes").alias("node"), F.col("x.proj").alias("proj"))
        s = F.sum(F.col("proj").cast("decimal(38,0)"))
        stats = each.groupBy("j", "node").agg(F.count("*").alias("n"), s.alias("s"), F.min("proj").alias("lo"), F.max("proj").alias("hi"), F.min("point_id").alias("first"), F.max("point_id").alias("last")).collect()  # a row per live node, each of more than local_below points
        # nodes that cannot be cut are finished as oversize leaves by the second phase
        stats = {(r["j"], r["node"]): r for r in stats if (r["lo"] < r["hi"] or rules.split == "median") and r["node"].bit_length() - 1 < max_depth}
        splits = {}
        if rules.split == "median":
            half = _ranked(each, "proj", {k: (r["lo"], r["hi"], (r["n"] + 1) // 2) for k, r in stats.items()})
            equal = spark.createDataFrame([(*k, at) for k, (at, _) in half.items()], "j int, node long, at long")
            ties = each.join(F.broadcast(equal), ["j", "node"]).filter(F.col("proj") == F.col("at"))
            last = _ranked(ties, "point_id", {k: (stats[k]["first"], stats[k]["last"], place) for k, (_, place) in half.items()})
            splits = {k: (at, last[k][0]) for k, (at, _) in half.items()}
        else:
            for (j, node), r in stats.items():
                at = int(r["s"]) // r["n"]
                splits[(j, node)] = (rules.jittered(at, r["lo"], r["hi"], seeds[j][1], node) if rules.split == "jitter" else at, _LAST)
        rows += [(seeds[j][0], node, node.bit_length() - 1, stats[(j, node)]["n"], at, False, False) for (j, node), (at, _) in splits.items()]
        state = keep(state.mapInArrow(_descend(seeds, spark.sparkContext.broadcast(splits)), "point_id long, v array<long>, nodes array<long>, up array<long>"))
        sizes = state.select(F.posexplode("nodes").alias("j", "node")).groupBy("j", "node").count().filter(F.col("count") > max(local_below, max_leaf)).collect()
        live = {(r["j"], r["node"]): r["count"] for r in sizes if (r["j"], r["node"] // 2) in splits}
    return state, rows


def build_forest(points: DataFrame, n_trees: int = 16, max_leaf: int = 20, seed: int = 1, kind: str = "sign", split: str = "mean", axis_source: str = "seed", axis_scope: str = "node", pool_size: int = 64, max_depth: int = MAX_DEPTH, local_below: int | None = None, tree_batch: int = 16) -> Forest:
    """Trees, nodes and leaf members of (point_id, v). An empty point table gives empty nodes and members."""
    spark = points.sparkSession
    trees = seed_table(spark, seed, n_trees)
    head = points.select(F.size("v").alias("d")).first()
    dim = head[0] if head else 1
    rules = Rules(dim, kind, split, axis_source, axis_scope, pool_size)
    if local_below is None:
        local_below = max(max_leaf, LOCAL_BYTES // (8 * dim))
    every = [(r["tree_id"], r["seed"]) for r in trees.orderBy("tree_id").collect()]
    built = None
    for at in range(0, n_trees, tree_batch):
        some = every[at : at + tree_batch]
        state, above = _global_levels(points, some, rules, max_leaf, max_depth, local_below)
        names = F.array(*[F.struct(F.lit(t).alias("tree_id"), F.lit(s).alias("seed")) for t, s in some])
        each = state.select("point_id", "v", F.explode(F.arrays_zip(names.alias("t"), F.col("nodes"), F.col("up"))).alias("x"))
        each = each.select("point_id", "v", F.col("x.t.tree_id").alias("tree_id"), F.col("x.t.seed").alias("seed"), F.col("x.nodes").alias("node"), F.col("x.up").alias("proj"))
        part = each.groupBy("tree_id", "node").applyInArrow(_finish(rules, max_leaf, max_depth), _ROWS)
        if above:
            top = spark.createDataFrame([(*r, None, None) for r in above], _ROWS)
            part = part.unionByName(top)
        built = part if built is None else built.unionByName(part)
    built = keep(built)
    nodes = built.filter(F.col("point_id").isNull()).select(*Forest.NODE_COLUMNS)
    members = built.filter(F.col("point_id").isNotNull()).select("tree_id", F.col("node_id").alias("leaf_id"), "point_id", "proj_fx")
    return Forest(trees, nodes, members, dim, kind, split, axis_source, axis_scope, pool_size, max_leaf, max_depth)


def build_tree(points: DataFrame, seed: int = 1, max_leaf: int = 20, **more) -> Forest:
    """A forest of one tree: the classic random-projection tree."""
    return build_forest(points, 1, max_leaf, seed, **more)


def rules_of(forest: Forest) -> Rules:
    return Rules(forest.dim, forest.kind, forest.split, forest.axis_source, forest.axis_scope, forest.pool_size)


def sign_projection(seed: Column, node: Column, v: Column, dim: int) -> Column:
    """Projection on a sign axis as an expression, the SQL twin of the Arrow path."""
    from .seeds import sign_axis

    return F.aggregate(F.zip_with(v, sign_axis(seed, node, dim), lambda a, b: a * b), F.lit(0).cast("long"), lambda s, x: s + x)
