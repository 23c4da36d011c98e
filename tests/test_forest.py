"""Forest, probing and measures: hand fixtures, invariants and baselines."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentgrove.operators import baselines as B
from latentgrove.operators import forest as Fo
from latentgrove.operators import metrics as M
from latentgrove.operators import probe as P
from latentgrove.operators import seeds
from latentgrove.operators import serve as S
from latentgrove.plans import forest_queries as FQ
from latentgrove.sources.store import load_forest, save_forest


@pytest.fixture(scope="module")
def pts(spark):
    rng = np.random.default_rng(7)
    centre = rng.normal(size=(12, 16))
    v = centre[rng.integers(0, 12, 400)] + 0.3 * rng.normal(size=(400, 16))
    v /= np.linalg.norm(v, axis=1)[:, None]
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "id long, vec array<double>")
    out = Fo.prepare(df, "id", "vec").repartition(3).persist()
    out.count()
    return out


@pytest.fixture(scope="module")
def forest(pts):
    return Fo.build_forest(pts, 12, 16, seed=3)


@pytest.fixture(scope="module")
def q(pts):
    return pts.filter("point_id < 40").withColumnRenamed("point_id", "query_id")


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_every_tree_holds_every_point_once(forest):
    g = forest.members.groupBy("tree_id").agg(F.count("*").alias("n"), F.count_distinct("point_id").alias("d"))
    assert {(r["n"], r["d"]) for r in g.collect()} == {(400, 400)}
    leaf = forest.nodes.filter("is_leaf").collect()
    assert all(r["n"] <= 16 for r in leaf if not r["oversize"]) and not any(r["oversize"] for r in leaf)


def test_same_forest_in_any_order_and_phase(pts, forest):
    again = Fo.build_forest(pts.repartition(7).orderBy(F.desc("point_id")), 12, 16, seed=3, tree_batch=5)
    two = Fo.build_forest(pts, 12, 16, seed=3, local_below=50)
    for other in (again, two):
        assert rows(other.nodes) == rows(forest.nodes)
        assert rows(other.members) == rows(forest.members)
    assert rows(Fo.build_forest(pts, 5, 16, seed=3).members) == rows(forest.first(5).members)


def test_points_route_to_their_own_leaf(pts, forest, q):
    routed = P.route(forest, q)
    own = forest.members.filter("point_id < 40").select(F.col("point_id").alias("query_id"), "tree_id", "leaf_id", "proj_fx")
    assert rows(routed.select("query_id", "tree_id", "leaf_id", "proj_fx")) == rows(own)
    assert rows(P.route_by_levels(forest, q)) == rows(routed)


def test_axes_are_functions_of_seed_and_node(spark):
    a = seeds.axis(5, 9, 200)
    assert set(a) == {-1.0, 1.0} and (a == seeds.axis(5, 9, 200)).all() and not (a == seeds.axis(5, 10, 200)).all()
    sql = spark.range(1).select(seeds.sign_axis(F.lit(5), F.lit(9), 200).alias("a")).first()["a"]
    assert list(sql) == a.astype(int).tolist()
    assert abs(np.linalg.norm(seeds.axis(5, 9, 50, "gauss")) - 1) < 1e-12
    with pytest.raises(ValueError):
        seeds.axis(1, 1, 4, "other")


def test_plane_split_by_hand(spark):
    v = np.array([[0, 0], [1, 0], [0.5, 9], [2, 0]]) * 2**20
    r = Fo.Rules(2, kind="coordinate")
    ids = np.arange(4)
    split, left = r.cut(r.project(v, 0, 1), ids, 0, 1)  # first coordinate, mean 0.875
    assert left.tolist() == [True, False, True, False]
    split, left = r.cut(r.project(v, 0, 2), ids, 0, 2)  # second coordinate, mean 2.25
    assert left.tolist() == [True, True, False, True]


def test_equal_points_end_in_one_flagged_leaf(spark):
    same = spark.createDataFrame([(i, [5, 7, -3]) for i in range(25)], "point_id long, v array<long>")
    for below in (10, 200_000):
        f = Fo.build_forest(same, 2, 20, local_below=below)
        assert {(r["n"], r["oversize"], r["node_id"]) for r in f.nodes.collect()} == {(25, True, 1)}


def test_edges(spark, pts):
    none = Fo.build_forest(pts.limit(0), 2)
    assert none.nodes.count() == none.members.count() == 0
    one = Fo.build_forest(pts.limit(5), 1, 20)
    assert [(r["is_leaf"], r["n"]) for r in one.nodes.collect()] == [(True, 5)]
    odd = spark.createDataFrame([(1, [1.0, float("nan")]), (2, None), (3, [None, 1.0]), (4, [0.0, 0.0])], "id long, vec array<double>")
    assert [r["point_id"] for r in Fo.prepare(odd, "id", "vec").collect()] == [4]
    assert sorted(r["point_id"] for r in Fo.rejected(odd, "id", "vec").collect()) == [1, 2, 3]
    zero = Fo.prepare(odd, "id", "vec").withColumnRenamed("point_id", "query_id")
    assert B.exact_knn(pts.limit(3).withColumn("v", F.slice("v", 1, 2)), zero, 2).agg(F.sum("score")).first()[0] == 0


def test_search_approaches_the_truth(pts, forest, q):
    truth = B.exact_knn(pts, q, 10)
    share = lambda r: M.neighbours_found(r, truth, 10).agg(F.avg("precision")).first()[0]
    by_trees = [share(P.search(forest.first(t), q, 10, space="original", points=pts)) for t in (1, 4, 12)]
    assert by_trees == sorted(by_trees) and by_trees[-1] > 0.75
    cubic, average = share(P.search(forest, q, 10)), share(P.search(forest, q, 10, weighting="average"))
    assert cubic > average
    size = M.search_space(P.candidates(forest, P.route(forest, q))).agg(F.avg("size")).first()[0]
    assert by_trees[-1] > share(B.random_subset_knn(pts, q, 10, round(size)))
    whole = Fo.build_forest(pts, 1, 400)
    assert rows(P.search(whole, q, 10, space="original", points=pts)) == rows(truth)


def test_exact_search_by_brute_force(pts, q):
    data = {r["point_id"]: np.array(r["v"], float) for r in pts.collect()}
    got = {}
    for r in B.exact_knn(pts, q, 5, block=16).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append(r["point_id"])
    for i in range(40):
        a = data[i]
        order = sorted(((-(a @ b) / (np.sqrt(b @ b) * np.sqrt(a @ a)), j) for j, b in data.items() if j != i))[:5]
        assert got[i] == [j for _, j in order]


def test_weighting_by_hand(spark):
    gaps = spark.createDataFrame([(0, 1, 1, 2), (0, 1, 2, 1), (0, 2, 1, 4), (0, 2, 3, 1), (0, 3, 1, 3)], "query_id long, tree_id int, point_id long, gap_fx long")
    average = P.top_k(P.merge_gaps(gaps, 1), 3).orderBy("rank").collect()
    assert [(r["point_id"], r["score"]) for r in average] == [(2, 1.0), (3, 1.0), (1, 3.0)]
    cubic = P.top_k(P.merge_gaps(gaps, 3), 3).orderBy("rank").collect()
    assert [r["point_id"] for r in cubic] == [1, 2, 3] and abs(cubic[0]["score"] - 1 / 3) < 1e-12
    single = gaps.filter("tree_id = 1")
    assert rows(P.merge_gaps(single, 1)) == rows(P.merge_gaps(single, 3))


def test_projected_search_never_reads_vectors(spark, forest, q, tmp_path):
    save_forest(forest, str(tmp_path))
    f = load_forest(spark, str(tmp_path))
    assert rows(f.members) == rows(forest.members) and f.dim == 16
    plan = P.search(f, q, 5)._jdf.queryExecution().optimizedPlan().toString()
    members = [line for line in plan.splitlines() if "Relation" in line and "members" in line.lower()]
    assert "vec" not in "".join(members)
    pruned = f.first(2).members._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(tree_id" in pruned or "tree_id" in pruned.split("PartitionFilters")[1][:80]


def test_spill_and_kd(pts):
    spill = B.build_spill(pts, 0.2, 20)
    g = spill.members.groupBy("point_id").count().agg(F.min("count"), F.max("count"), F.count("*")).first()
    assert g[0] == 1 and g[1] > 1 and g[2] == 400
    kd = M.leaf_stats(B.build_kd(pts, 20)).first()
    assert kd["points"] == 400 and kd["max_leaf"] <= 20


def test_arrivals_leave_old_leaves(pts):
    old, new = pts.filter("point_id % 10 <> 9"), pts.filter("point_id % 10 = 9")
    f = Fo.build_forest(old, 3, 16)
    g = S.append_points(f, old, new)
    assert g.members.filter("tree_id = 0").select("point_id").distinct().count() == 400
    before, after = {(r["tree_id"], r["point_id"]): r["leaf_id"] for r in f.members.collect()}, {(r["tree_id"], r["point_id"]): r["leaf_id"] for r in g.members.collect()}
    for k, leaf in before.items():
        now = after[k]
        while now > leaf:
            now //= 2
        assert now == leaf  # the same leaf, or one that it split into
    assert max(r["n"] for r in g.nodes.filter("is_leaf").collect()) <= 16


def test_arithmetic():
    b = M.axis_bytes(100_000, 1000, 128)
    assert abs(b["per_tree"] / 2**20 - 381.47) < 0.01 and abs(b["forest"] / 2**30 - 47.68) < 0.01 and b["seeds"] == 512
    assert abs(M.axis_bytes(100_000, 1000, 256)["forest"] / 2**30 - 95.37) < 0.01
    assert abs(M.expected_depth(4_000_000, 20) - 17.61) < 0.01 and abs(M.expected_depth(14_000_000, 20) - 19.42) < 0.01
    assert abs(M.throughput(7.6, 8) - 1052.6) < 0.1
    assert math.isclose(1 - 154 / 2500, 0.9384) and round(2346 / 2393, 3) == 0.980


def test_judgements(spark):
    j = spark.createDataFrame([(0, 1, r, r, int(r <= 8), r != 10) for r in range(1, 11)], "judge int, query_id long, rank int, point_id long, rel int, reachable boolean")
    assert M.precision_at_k(j, 10).first()["precision"] == 0.8
    assert abs(M.precision_at_k(j, 10, True).first()["precision"] - 8 / 9) < 1e-12
    r = M.ranked_quality(spark.createDataFrame([(1, 1, 1), (1, 2, 0), (1, 3, 1)], "query_id long, rank int, rel int"), spark.createDataFrame([(1, 2)], "query_id long, n_relevant long")).first()
    assert abs(r["average_precision"] - (1 + 2 / 3) / 2) < 1e-12 and r["r_precision"] == 0.5 and r["recall"] == 1


def test_traffic(spark):
    p = {r["x"]: r["p"] for r in S.zipf_pmf(spark, 5, 1.0).collect()}
    assert [round(p[i], 6) for i in range(1, 6)] == [0.437956, 0.218978, 0.145985, 0.109489, 0.087591]
    items = spark.range(50).withColumnRenamed("id", "item")
    top = []
    for alpha in (0.0, 0.5, 1.0):
        r = S.zipf_requests(items, 2000, alpha)
        assert r.count() == 2000
        top.append(r.groupBy("item").count().agg(F.max("count")).first()[0])
    assert top == sorted(top)
    trace = S.zipf_requests(items, 400, 1.0)
    d = [r["distance"] for r in S.reuse_distance(trace, "item").collect() if r["distance"] is not None]
    sim = {r["capacity"]: r["hits"] for r in S.simulate_cache(trace, [1, 5, 20, 50], "item").collect()}
    assert all(sim[c] == sum(x < c for x in d) for c in sim)


def test_searches_ask_every_twentieth_row(spark, data):
    from latentgrove.plans import QUERIES

    ids = {r["vec_id"] for r in spark.read.parquet(f"{data}/embeddings.parquet").filter("vec_id % 20 = 0").collect()}
    assert max(ids) > 50 and {r["query_id"] for r in QUERIES["lsh_contrast"](spark, data).select("query_id").distinct().collect()} == ids


@pytest.mark.parametrize("more", [{"split": "jitter"}, {"split": "median"}, {"kind": "gauss"}, {"kind": "sparse"}, {"axis_source": "pool", "pool_size": 8}, {"axis_scope": "level"}, {"kind": "coordinate", "split": "median"}])
def test_phases_and_routings_agree(spark, data, more):
    """A forest is the same wherever the global phase ends, and both ways of routing find the same leaves."""
    pts = FQ.points(spark, data)
    rows = lambda df: sorted(map(repr, df.collect()))
    whole, parts = (Fo.build_forest(pts, 2, 10, 1, local_below=b, **more) for b in (10_000, 40))
    assert rows(whole.nodes) == rows(parts.nodes) and rows(whole.members) == rows(parts.members)
    q = FQ.asked(pts)
    assert rows(P.route(whole, q)) == rows(P.route_by_levels(whole, q))


def test_the_registered_index_finds_nine_tenths(spark):
    found = FQ.neighbours_found(spark, "/root/testdata/sf0.01").agg({"precision": "avg"}).first()[0]
    assert found >= 0.9


def test_bucket_mates_are_not_joined(spark, pts, q):
    """Mates and distances of Spark's own join, without a plan that pairs vectors."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    got = B.lsh_knn(pts, q, 5, length=0.5, tables=3, block=16)
    assert "Join" not in got._jdf.queryExecution().optimizedPlan().toString()
    x = lambda df, i: df.select(i, array_to_vector(F.transform("v", lambda x: x.cast("double") / float(1 << 20))).alias("x"))
    model = BucketedRandomProjectionLSH(inputCol="x", outputCol="h", bucketLength=0.5, numHashTables=3, seed=1).fit(x(pts, "point_id"))
    met = model.approxSimilarityJoin(x(q, "query_id"), x(pts, "point_id"), float("inf"), "d").select("datasetA.query_id", "datasetB.point_id", "d").filter("query_id <> point_id").collect()
    near: dict = {}
    for r in met:
        near.setdefault(r[0], []).append((r[2], r[1]))
    want = {(i, rank + 1, p, d) for i, c in near.items() for rank, (d, p) in enumerate(sorted(c)[:5])}
    assert {(r["query_id"], r["rank"], r["point_id"], r["distance"]) for r in got.collect()} == want and len(want) > 100


def test_term_neighbours_by_inverted_lists(spark):
    """All pairs of a common term, ties of the rounded score by id, without a join of the lists."""
    rng = np.random.default_rng(5)
    w = rng.random((90, 12)) * (rng.random((90, 12)) < 0.3)
    w[60:] = w[:30]  # equal rows: ties
    rows_ = [(i, f, float(w[i, f])) for i in range(90) for f in range(12) if w[i, f]]
    u = spark.createDataFrame(rows_, "doc_id long, feature_id int, weight double").repartition(3)
    got = B.tfidf_knn(u, u.select("doc_id").filter("doc_id % 4 = 0"), 5, block=8)
    assert "feature_id" not in got._jdf.queryExecution().optimizedPlan().toString()
    want = []
    for i in {r[0] for r in rows_ if r[0] % 4 == 0}:
        s = sorted((-round(float(w[i] @ w[j]), 6), j) for j in range(90) if j != i and (w[i] * w[j]).any())
        want += [(i, n + 1, j, -x) for n, (x, j) in enumerate(s[:5])]
    assert sorted(map(tuple, got.collect())) == sorted(want)


def test_kept_tables_occupy_every_core(spark):
    from latentgrove.sources.store import FEW, keep

    assert keep(spark.range(0, 8 * FEW, numPartitions=16)).rdd.getNumPartitions() == spark.sparkContext.defaultParallelism
    assert keep(spark.range(0, 100, numPartitions=16)).rdd.getNumPartitions() == 1


def test_latent_weightings_share_a_forest(spark, data, monkeypatch):
    from latentgrove.plans import workload as L

    built, build = [], Fo.build_forest
    monkeypatch.setattr(L.Fo, "build_forest", lambda *a, **k: built.append(1) or build(*a, **k))
    assert L.latent_projected_grid(spark, data).count() == 4 and len(built) == 1


def test_a_resident_forest_is_held_in_arrays(pts, forest, q):
    """Answers equal the search, and no member is an object of its own."""
    from latentgrove.plans.workload import Resident

    server = Resident(forest, pts)
    assert all(isinstance(x, np.ndarray) for leaves in server.leaf.values() for x in leaves)
    want: dict = {}
    for r in P.search(forest, q, 5, space="original", points=pts, exclude_self=False).orderBy("query_id", "rank").collect():
        want.setdefault(r["query_id"], []).append(r["point_id"])
    v = {r["query_id"]: np.array(r["v"], np.float64) for r in q.collect()}
    assert {i: server.answer(v[i], 5) for i in v} == want


def test_spill_trees_agree_in_any_phase(pts):
    one, two = B.build_spill(pts, 0.2, 20), B.build_spill(pts, 0.2, 20, local_below=60)
    assert rows(one.members) == rows(two.members) and rows(one.nodes) == rows(two.nodes)
    assert "FlatMapGroupsInArrow" not in one.members._jdf.queryExecution().optimizedPlan().toString() and one.members.rdd.getNumPartitions() <= 8


@pytest.fixture(scope="module")
def copied(spark, pts):
    """Points of which 40 are equal, and their forest: each tree has a leaf over the limit."""
    one = pts.filter("point_id = 5").select("v")
    same = one.crossJoin(spark.range(1000, 1040).withColumnRenamed("id", "point_id")).select("point_id", "v")
    both = pts.unionByName(same).persist()
    return both, Fo.build_forest(both, 6, 16, seed=3)


@pytest.mark.parametrize("metric", ["cosine", "euclidean"])
@pytest.mark.parametrize("exclude_self", [True, False])
@pytest.mark.parametrize("scale", [1, 1 << 14])
def test_leaves_rank_as_their_candidates(copied, monkeypatch, metric, exclude_self, scale):
    """Bit for bit, with leaves in parts, and where sums are rounded; the search makes no row for a candidate."""
    monkeypatch.setattr(P, "LEAF_PART", 8)
    monkeypatch.setattr(P, "CELLS", 64)
    both, forest = copied
    assert forest.nodes.filter("is_leaf and n > 16").count() >= 6
    v = F.transform("v", lambda x: x * scale)
    points = both.withColumn("v", v)
    q = both.filter("point_id % 20 = 0").select(F.col("point_id").alias("query_id"), v.alias("v"))
    routed = P.route(forest, both.filter("point_id % 20 = 0").withColumnRenamed("point_id", "query_id"))
    want = P.rerank(P.candidates(forest, routed, exclude_self), points, q, 10, metric)
    assert rows(P.rerank_in_leaves(forest, routed, points, q, 10, metric, exclude_self)) == rows(want)
    plan = P.search(forest, q, 10, space="original", points=points, metric=metric)._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate [query_id" not in plan and "count(" not in plan


def test_a_large_forest_is_walked_by_groups_of_trees(forest, q, monkeypatch):
    """A node table over the bound is walked by joins only where one tree alone is over it."""
    want = rows(P.route_by_levels(forest, q))
    most = forest.nodes.filter("not is_leaf").groupBy("tree_id").count().agg(F.max("count")).first()[0]

    def joins(*_):
        raise AssertionError("walked by joins")

    monkeypatch.setattr(P, "route_by_levels", joins)
    assert rows(P.route(forest, q, most)) == want
    with pytest.raises(AssertionError, match="walked by joins"):
        P.route(forest, q, most - 1)


def test_axes_of_many_keys():
    for dim in (1, 7, 32, 64, 130):
        got = seeds.sign_axes(-5, np.array([1, 2, 77]), dim)
        assert got.shape == (3, dim) and all((got[i] == seeds.axis(-5, k, dim)).all() for i, k in enumerate((1, 2, 77)))


@pytest.mark.parametrize("part", [8, 2048])
@pytest.mark.parametrize("more", [{}, {"max_depth": 2}, {"kind": "coordinate"}])
def test_every_leaf_has_its_diameter(copied, monkeypatch, more, part):
    """Oversize leaves too: of equal points, at the last depth, and of unequal points with one projection, whole or in blocks."""
    monkeypatch.setattr(M, "CELL_PART", part)
    both, _ = copied
    points = both.withColumn("v", F.concat(F.array(F.lit(7).cast("long")), F.slice("v", 2, 15))) if more.get("kind") else both
    forest = Fo.build_forest(points, 2, 16, seed=3, **more)
    v = {r["point_id"]: np.array(r["v"], float) for r in points.collect()}
    cells: dict = {}
    for r in forest.members.collect():
        cells.setdefault((r["tree_id"], r["leaf_id"]), []).append(v[r["point_id"]])
    assert max(map(len, cells.values())) > 16
    by_depth: dict = {}
    for (tree, leaf), x in cells.items():
        by_depth.setdefault((tree, leaf.bit_length() - 1), []).append(max(((np.array(x) - y) ** 2).sum(1).max() for y in x))
    want = sorted((*k, len(d), round(float(np.mean(d)) / 2**40, 6)) for k, d in by_depth.items())
    assert sorted(map(tuple, M.cell_diameter(forest, points).collect())) == want
