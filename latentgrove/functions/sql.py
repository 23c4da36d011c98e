"""SQL surface: vector functions and table functions for a session.

The scalar functions are SQL functions, which Catalyst inlines; only drawing
axes for many nodes and Zipf items are table functions in Python.
"""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

_DOT = "aggregate(zip_with({0}, {1}, (x, y) -> x * y), 0D, (s, x) -> s + x)"

SCALAR = {
    "lg_dot": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", _DOT.format("a", "b")),
    "lg_norm2": ("a ARRAY<DOUBLE>", "DOUBLE", _DOT.format("a", "a")),
    "lg_cosine": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", f"CASE WHEN {_DOT.format('a', 'a')} = 0 OR {_DOT.format('b', 'b')} = 0 THEN 0D ELSE {_DOT.format('a', 'b')} / (sqrt({_DOT.format('a', 'a')}) * sqrt({_DOT.format('b', 'b')})) END"),
}


class Axis:
    """lg_axis(seed, node, dim, law): one row per coordinate (k, entry)."""

    def eval(self, seed: int, node: int, dim: int, law: str):
        from ..operators.seeds import axis

        for k, x in enumerate(axis(seed, node, dim, law)):
            yield k, float(x)


class Zipf:
    """lg_zipf(n, alpha): items by rank with their mass (x, p)."""

    def eval(self, n: int, alpha: float):
        mass = [x ** -float(alpha) for x in range(1, n + 1)]
        total = sum(mass)
        for x, m in enumerate(mass, 1):
            yield x, m / total


def register(spark: SparkSession) -> None:
    for name, (args, kind, body) in SCALAR.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("lg_axis", udtf(Axis, returnType="k int, entry double"))
    spark.udtf.register("lg_zipf", udtf(Zipf, returnType="x bigint, p double"))


def register_route(spark: SparkSession, forest, name: str = "lg_route") -> None:
    """lg_route(vec): one row per tree (tree_id, leaf_id, proj_fx), for a forest of broadcastable size."""
    from ..operators.forest import rules_of
    from ..operators.probe import inner_nodes

    trees, splits = inner_nodes(forest)
    rules = rules_of(forest)

    class Route:
        def eval(self, vec: list):
            import numpy as np

            v = np.floor(np.asarray(vec, np.float64) * (1 << 20) + 0.5)[None, :]
            for tree, seed in trees.items():
                node, own, proj = 1, splits[tree], None
                while node in own:
                    proj = int(rules.project(v, seed, node)[0])
                    node = 2 * node + int(proj > own[node])
                yield tree, node, int(rules.project(v, seed, 1)[0]) if proj is None else proj

    spark.udtf.register(name, udtf(Route, returnType="tree_id int, leaf_id bigint, proj_fx bigint"))
