"""Connected components of an edge table, by alternating star contractions.

Each round points the larger neighbours of a node to its smallest one, first
for all neighbours, then for the smaller ones, until only stars are left. Only
minima are aggregated (before the shuffle); no neighbourhood is gathered in one
task. Rounds grow with the logarithm of the diameter; each is cut off by a table.
Before, each partition shrinks its own edges to stars by union-find; a small rest
is finished so by one task.
New edges are merged into known components on the graph of roots alone.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import discard, table


def _large(e: DataFrame) -> DataFrame:
    both = e.select("a", "b").union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
    low = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    moved = both.filter(F.col("b") > F.col("a")).join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.filter(F.col("a") != F.col("b")).distinct()


def _small(e: DataFrame) -> DataFrame:
    down = e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    low = down.groupBy("a").agg(F.min("b").alias("m"))
    moved = down.join(low, "a")
    out = moved.select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b")))
    return out.filter(F.col("a") != F.col("b")).distinct()


def _shrunk(e: DataFrame) -> DataFrame:
    """Edges (node, smallest node) that connect within each partition what its edges connect."""

    def run(batches):
        up: dict = {}

        def top(x):
            while (y := up.setdefault(x, x)) != x:
                up[x] = x = up[y]
            return x

        for batch in batches:
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                a, b = top(a), top(b)
                up[max(a, b)] = min(a, b)
        found = [(x, top(x)) for x in list(up)]
        found = [x for x in found if x[0] != x[1]]
        kind = e_type
        for at in range(0, len(found), 65536):
            a, b = zip(*found[at : at + 65536], strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(a, kind), pa.array(b, kind)], ["a", "b"])

    name = e.schema["a"].dataType.simpleString()
    e_type = {"binary": pa.binary(), "bigint": pa.int64(), "int": pa.int32(), "string": pa.string()}[name]
    return e.mapInArrow(run, f"a {name}, b {name}")


def _stars(e: DataFrame) -> bool:
    """Whether every node has one edge down, or only edges from above."""
    ends = e.select(F.col("a").alias("x"), F.lit(1).alias("down"), F.lit(0).alias("up")).union(e.select("b", F.lit(0), F.lit(1)))
    return ends.groupBy("x").agg(F.sum("down").alias("d"), F.max("up").alias("u")).filter("d > 1 OR d > 0 AND u > 0").isEmpty()


#: Shrunken edges that one task joins at once, without rounds; some 100 bytes each there.
LOCAL_EDGES = 1 << 18


def components(edges: DataFrame) -> DataFrame:
    """(node, root): for every node of an edge (a, b), the smallest node of its component."""
    e = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter(F.col("a") != F.col("b")).distinct()
    e = table(_shrunk(e))
    if 0 < e.count() <= LOCAL_EDGES:
        e, old = table(_shrunk(e.coalesce(1))), e
        discard(old)
    while not _stars(e):
        e, old = table(_shrunk(_small(_large(e)))), e
        discard(old)
    out = table(e.select(F.col("a").alias("node"), F.col("b").alias("root")).union(e.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()))
    discard(e)
    return out


def merged(roots: DataFrame | None, edges: DataFrame) -> DataFrame:
    """(node, root) after some more edges between roots or nodes without one; ``roots`` is used up."""
    if roots is None:
        return components(edges)
    if edges.isEmpty():
        return roots
    new = components(edges)
    up = new.select(F.col("node").alias("root"), F.col("root").alias("top"))
    # a root that is new here stands for itself only, or for the nodes that have it already
    out = table(roots.join(up, "root", "left").select("node", F.coalesce("top", "root").alias("root")).union(new.join(roots, "node", "left_anti").select("node", "root")))
    discard(new, roots)
    return out
