"""Cost and accuracy measures, as DataFrames."""

from __future__ import annotations

import time
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.vectors import distance2
from ..sources.store import keep
from .forest import Forest, _matrix
from .probe import CELLS, _scores

#: Distinct vectors of an oversize leaf that meet in one task; larger leaves are compared by blocks of about so many.
CELL_PART = 2048


def neighbours_found(results: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(query_id, found, precision): true neighbours among the results; queries without results count as 0."""
    hit = truth.select("query_id", "point_id").join(results.select("query_id", "point_id", F.lit(1).alias("hit")), ["query_id", "point_id"], "left")
    return hit.groupBy("query_id").agg(F.count("hit").alias("found")).withColumn("precision", F.col("found") / F.lit(float(k)))


def tie_aware_found(results: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(query_id, found): results scored no worse than the k-th true one, for truths with ties."""
    last = truth.groupBy("query_id").agg(F.min("score").alias("least"))
    return results.join(last, "query_id").groupBy("query_id").agg(F.sum((F.col("score") >= F.col("least")).cast("long")).alias("found"))


def search_space(cands: DataFrame) -> DataFrame:
    """(query_id, size): distinct points in the union of the reached leaves."""
    return cands.groupBy("query_id").agg(F.count("*").alias("size"))


def search_share(cands: DataFrame, n_points: int) -> DataFrame:
    return search_space(cands).withColumn("share", F.col("size") / F.lit(float(n_points)))


def overlap_ratio(cands: DataFrame) -> DataFrame:
    """(query_id, size, leaves_total, overlap): one minus distinct points over the sum of leaf sizes."""
    g = cands.groupBy("query_id").agg(F.count("*").alias("size"), F.sum("hits").alias("leaves_total"))
    return g.withColumn("overlap", 1 - F.col("size") / F.col("leaves_total"))


def leaf_stats(forest: Forest) -> DataFrame:
    """(tree_id, n_leaves, points, mean_leaf, max_leaf, n_oversize)."""
    leaf = forest.nodes.filter("is_leaf")
    return leaf.groupBy("tree_id").agg(F.count("*").alias("n_leaves"), F.sum("n").alias("points"), (F.sum("n") / F.count("*")).alias("mean_leaf"), F.max("n").alias("max_leaf"), F.sum(F.col("oversize").cast("long")).alias("n_oversize"))


def depth_stats(forest: Forest) -> DataFrame:
    """(tree_id, mean_depth, max_depth): depth of a point's leaf, averaged over points."""
    leaf = forest.nodes.filter("is_leaf")
    return leaf.groupBy("tree_id").agg((F.sum(F.col("n") * F.col("depth")) / F.sum("n")).alias("mean_depth"), F.max("depth").alias("max_depth"))


def storage_report(forest: Forest, dim: int) -> DataFrame:
    """(part, items, bytes): ids and projections of members, node table, seeds, and the axes that seeds replace."""
    n, m, t = forest.members.agg(F.count("*").alias("items")), forest.nodes, forest.trees.agg(F.count("*").alias("items"))
    inner = m.filter(~F.col("is_leaf")).agg(F.count("*").alias("items"))
    part = lambda df, name, width: df.select(F.lit(name).alias("part"), "items", (F.col("items") * width).alias("bytes"))
    return part(n, "member_ids", 8).union(part(n, "member_projections", 8)).union(part(m.agg(F.count("*").alias("items")), "nodes", 32)).union(part(t, "seeds", 4)).union(part(inner, "axes_if_stored", 4 * dim))


def axis_bytes(n_axes: int, dim: int, n_trees: int, width: int = 4) -> dict[str, int]:
    """Bytes of axes stored per tree and for the forest, and of the seeds instead."""
    return {"per_tree": n_axes * dim * width, "forest": n_axes * dim * width * n_trees, "seeds": n_trees * width}


def expected_depth(n_points: int, max_leaf: int) -> float:
    import math

    return math.log2(n_points / max_leaf)


def throughput(ms: float, cpus: int) -> float:
    """Requests a second of that many closed loops."""
    return 1000 / ms * cpus


def relative_gain(before: float, after: float) -> float:
    return (after - before) / before


def whisker(df: DataFrame, value: str, by: list[str]) -> DataFrame:
    """Extremes and quartiles."""
    q = lambda p, name: F.percentile(value, F.lit(p)).alias(name)
    return df.groupBy(*by).agg(F.min(value).alias("low"), q(0.25, "q1"), q(0.5, "median"), q(0.75, "q3"), F.max(value).alias("high"))


def variation(df: DataFrame, value: str, by: list[str]) -> DataFrame:
    return df.groupBy(*by).agg(F.avg(value).alias("mean"), F.stddev_samp(value).alias("deviation"))


def precision_at_k(judged: DataFrame, k: int, exclude_unreachable: bool = False) -> DataFrame:
    """(judge, query_id, hits, judged, precision): relevant results in the first k, over k; or over the reachable ones."""
    first = judged.filter(F.col("rank") <= k)
    g = first.groupBy("judge", "query_id").agg(F.sum("rel").cast("long").alias("hits"), F.sum(F.col("reachable").cast("long")).alias("reached"), F.count("*").alias("judged"))
    by = F.col("reached") if exclude_unreachable else F.lit(k)
    return g.select("judge", "query_id", "hits", "judged", F.when(by > 0, F.col("hits") / by).otherwise(0.0).alias("precision"))


def mean_and_error(per_query: DataFrame, value: str = "precision", by: str = "judge") -> DataFrame:
    """Mean with both readings of its error: the deviation, and the deviation over the root of n."""
    g = per_query.groupBy(by).agg(F.count("*").alias("n"), F.avg(value).alias("mean"), F.stddev_samp(value).alias("deviation"))
    return g.withColumn("standard_error", F.col("deviation") / F.sqrt("n"))


def ranked_quality(judged: DataFrame, relevant: DataFrame) -> DataFrame:
    """(query_id, precision, recall, average_precision, r_precision) from (query_id, rank, rel) and (query_id, n_relevant)."""
    w = W.partitionBy("query_id").orderBy("rank")
    j = judged.withColumn("so_far", F.sum("rel").over(w)).join(relevant, "query_id")
    g = j.groupBy("query_id", "n_relevant").agg(F.sum("rel").alias("hits"), F.count("*").alias("returned"), F.sum(F.when(F.col("rel") == 1, F.col("so_far") / F.col("rank")).otherwise(0.0)).alias("ap"), F.sum(F.when(F.col("rank") <= F.col("n_relevant"), F.col("rel")).otherwise(0)).alias("r_hits"))
    safe = lambda a, b: F.when(b > 0, a / b).otherwise(0.0)
    n = F.col("n_relevant")
    return g.select("query_id", safe(F.col("hits"), F.col("returned")).alias("precision"), safe(F.col("hits"), n).alias("recall"), safe(F.col("ap"), n).alias("average_precision"), safe(F.col("r_hits"), n).alias("r_precision"))


def _farthest(a: np.ndarray, b: np.ndarray) -> float:
    """The largest squared distance of a row of a from one of b; 0 where either has none."""
    if not len(a) or not len(b):
        return 0.0
    exact = max(float((x * x).sum(1).max()) for x in (a, b)) < 2.0**50
    step = max(1, CELLS // len(b))
    return max(-float(_scores(a[at : at + step], b, "euclidean", exact).min()) for at in range(0, len(a), step))


def _widest(batches):
    """Rows (tree_id, leaf_id, depth, i, j, block, v) in order of the first five, to the farthest pair across blocks i and j of each leaf."""
    at, held = (), []

    def done():
        block, v = (np.concatenate(c) for c in zip(*held, strict=True))
        return (*at[:3], _farthest(v[block == at[3]], v[block == at[4]]))

    def rows(out):
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*out, strict=True)) or [[]] * 4, (pa.int32(), pa.int64(), pa.int32(), pa.float64()), strict=True)], ["tree_id", "leaf_id", "depth", "d"])

    for batch in batches:
        key = np.column_stack([batch.column(i).to_numpy().astype(np.int64) for i in range(5)])
        block, v = batch.column(5).to_numpy(), _matrix(batch.column(6))
        new = (np.flatnonzero((key[1:] != key[:-1]).any(1)) + 1).tolist()
        out = []
        for lo, hi in zip([0, *new], [*new, len(key)], strict=True):
            if lo == hi:
                continue
            if at != (here := tuple(key[lo].tolist())):
                out += [done()] if held else []
                at, held = here, []
            held.append((block[lo:hi], v[lo:hi]))
        yield rows(out)
    yield rows([done()] if held else [])


def _crowded_diameters(held: DataFrame) -> DataFrame:
    """(tree_id, leaf_id, depth, d): farthest pair of cells of any size; each two blocks of a cell's distinct vectors meet in one task."""
    leaf = ["tree_id", "leaf_id"]
    own = keep(held.select(*leaf, "depth", "v").distinct())
    large = own.groupBy(*leaf).agg(F.ceil(F.count("*") / CELL_PART).cast("int").alias("parts")).filter("parts > 1")
    parts = F.coalesce("parts", F.lit(1))
    dealt = own.join(F.broadcast(large), leaf, "left").select(*leaf, "depth", "v", F.pmod(F.xxhash64("v"), parts).cast("int").alias("block"), F.explode(F.sequence(F.lit(0), parts - 1)).alias("other"))
    met = dealt.select(*leaf, "depth", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "v")
    wide = met.repartition(*leaf, "i", "j").sortWithinPartitions(*leaf, "depth", "i", "j").mapInArrow(_widest, "tree_id int, leaf_id long, depth int, d double")
    return wide.groupBy(*leaf, "depth").agg(F.max("d").alias("d"))


def cell_diameter(forest: Forest, points: DataFrame) -> DataFrame:
    """(tree_id, depth, cells, mean_diameter2): farthest pair in a leaf, mean by depth.

    Members of a leaf within the limit are paired by a join. Oversize leaves (equal projections, which unequal points may
    have too, or the last depth) hold any number of points: their distinct vectors are compared by blocks.
    """
    leaves = forest.nodes.filter("is_leaf").select("tree_id", F.col("node_id").alias("leaf_id"), "depth", "oversize")
    held = lambda some: forest.members.join(leaves.filter(some).drop("oversize"), ["tree_id", "leaf_id"]).join(points, "point_id")
    m = held("NOT oversize")
    a = m.select("tree_id", "leaf_id", "depth", F.col("point_id").alias("a"), F.col("v").alias("va"))
    b = m.select("tree_id", "leaf_id", F.col("point_id").alias("b"), F.col("v").alias("vb"))
    pairs = a.join(b, ["tree_id", "leaf_id"]).filter(F.col("a") <= F.col("b"))
    wide = pairs.groupBy("tree_id", "leaf_id", "depth").agg(F.max(distance2(F.col("va"), F.col("vb"))).alias("d"))
    if not leaves.filter("oversize").isEmpty():
        wide = wide.unionByName(_crowded_diameters(held("oversize")))
    return wide.groupBy("tree_id", "depth").agg(F.count("*").alias("cells"), F.round(F.avg("d") / float(1 << 40), 6).alias("mean_diameter2"))


def misroute_rates(forest: Forest, truth: DataFrame, far: DataFrame) -> DataFrame:
    """(tree_id, near_split, far_together): shares of near pairs in different leaves and of far pairs in one leaf."""
    leaf = forest.members.select("tree_id", "leaf_id", "point_id")

    def apart(pairs: DataFrame, name: str) -> DataFrame:
        p = pairs.select("query_id", "point_id")
        m = p.join(leaf.withColumnRenamed("point_id", "query_id").withColumnRenamed("leaf_id", "ql"), "query_id").join(leaf, ["tree_id", "point_id"])
        return m.groupBy("tree_id").agg(F.avg((F.col("ql") != F.col("leaf_id")).cast("double")).alias(name))

    return apart(truth, "near_split").join(apart(far, "apart"), "tree_id").select("tree_id", "near_split", (1 - F.col("apart")).alias("far_together"))


@contextmanager
def stage_timer(log: list[dict], stage: str, cpus: int):
    """Append the wall time of a stage."""
    began = time.perf_counter()
    yield
    log.append({"stage": stage, "cpus": cpus, "seconds": time.perf_counter() - began})


def speed_up(log: DataFrame) -> DataFrame:
    """(stage, cpus, seconds, speed_up): against the fewest CPUs of the same stage."""
    base = log.groupBy("stage").agg(F.min_by("seconds", "cpus").alias("first"))
    return log.join(base, "stage").withColumn("speed_up", F.col("first") / F.col("seconds")).drop("first")


def corpus_stats(docs: DataFrame, text: str, corpus: str) -> DataFrame:
    """(corpus, entries, raw_bytes, mean_words); null texts have no words and no bytes."""
    words = F.coalesce(F.regexp_count(text, F.lit("[^ \\t\\n\\r]+")), F.lit(0))
    return docs.agg(F.count("*").alias("entries"), F.coalesce(F.sum(F.octet_length(text)), F.lit(0)).cast("long").alias("raw_bytes"), F.round(F.avg(words), 6).alias("mean_words")).select(F.lit(corpus).alias("corpus"), "*")
