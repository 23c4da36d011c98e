"""The experiments: sweeps over trees, leaves and weightings, growth, service and build times.

Every sweep builds once per leaf size at the largest tree count; smaller counts
are prefixes of that forest.
"""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.vectors import hash_sample
from ..operators import baselines as B
from ..operators import forest as Fo
from ..operators import metrics as M
from ..operators import probe as P
from ..sources.store import keep
from .catalog import query
from .forest_queries import _KNN, EVERY, K, SEED, asked, forest_sql, points


def _one(forest, pts, q, truth, k, space, weighting):
    """Mean share of true neighbours and mean search space of one configuration."""
    routed = P.route(forest, q)
    cands = keep(P.candidates(forest, routed))
    found = P.rerank(cands, pts, q, k) if space == "original" else P.top_k(P.merge_gaps(P.projected_gaps(forest, routed), {"average": 1, "cubic": 3}.get(weighting, weighting)), k)
    p = M.neighbours_found(found, truth, k).agg(F.avg("precision")).first()[0]
    s = M.search_space(cands).agg(F.avg("size")).first()[0]
    return float(p or 0), float(s or 0)


def sweep_space(pts: DataFrame, q: DataFrame, truth: DataFrame, leaf_caps, tree_counts, k: int = K, seeds=(SEED,), space: str = "original", weighting: str | float = "cubic") -> DataFrame:
    """(leaf, trees, seed, space, weighting, precision, search_space): one row per configuration."""
    rows = []
    for leaf in leaf_caps:
        for seed in seeds:
            f = Fo.build_forest(pts, max(tree_counts), leaf, seed)
            rows += [(leaf, t, seed, space, str(weighting), *_one(f.first(t), pts, q, truth, k, space, weighting)) for t in tree_counts]
    return pts.sparkSession.createDataFrame(rows, "leaf int, trees int, seed int, space string, weighting string, precision double, search_space double")


def sweep_fixed_space(pts: DataFrame, q: DataFrame, truth: DataFrame, tree_counts, target: float, k: int = K, seed: int = SEED) -> DataFrame:
    """For each tree count, the leaf size whose mean search space comes closest to the target."""
    rows = []
    for t in tree_counts:
        leaf = max(2, round(target / t))
        tried = []
        for step in (0.7, 1.0, 1.4, 2.0):
            f = Fo.build_forest(pts, t, max(2, round(leaf * step)), seed)
            tried.append((max(2, round(leaf * step)), *_one(f, pts, q, truth, k, "original", 3)))
        best = min(tried, key=lambda r: abs(r[2] - target))
        rows.append((t, *best))
    return pts.sparkSession.createDataFrame(rows, "trees int, leaf int, precision double, search_space double")


def sweep_fixed_leaf(pts: DataFrame, q: DataFrame, truth: DataFrame, leaf_caps, tree_counts, k: int = K, seed: int = SEED, with_random: bool = True) -> DataFrame:
    """(leaf, trees, precision, search_space, random_precision): random subsets have the same mean search space."""
    rows = []
    for leaf in leaf_caps:
        f = Fo.build_forest(pts, max(tree_counts), leaf, seed)
        for t in tree_counts:
            p, s = _one(f.first(t), pts, q, truth, k, "original", 3)
            r = M.neighbours_found(B.random_subset_knn(pts, q, k, max(1, round(s))), truth, k).agg(F.avg("precision")).first()[0] if with_random else None
            rows.append((leaf, t, p, s, r))
    return pts.sparkSession.createDataFrame(rows, "leaf int, trees int, precision double, search_space double, random_precision double")


def growth_series(pts: DataFrame, fractions, max_leaf: int = 20, n_trees: int = 16, k: int = K) -> DataFrame:
    """(points, build_seconds, query_ms, precision, mean_depth) on nested samples."""
    rows = []
    for fr in fractions:
        some = keep(hash_sample(pts, "point_id", fr))
        began = time.perf_counter()
        f = Fo.build_forest(some, n_trees, max_leaf, SEED)
        built = time.perf_counter() - began
        q = asked(some)
        truth = keep(B.exact_knn(some, q, k))
        began = time.perf_counter()
        res = keep(P.search(f, q, k, space="original", points=some))
        asked_n = max(1, q.count())
        took = (time.perf_counter() - began) * 1000 / asked_n
        p = M.neighbours_found(res, truth, k).agg(F.avg("precision")).first()[0]
        depth = M.depth_stats(f).agg(F.avg("mean_depth")).first()[0]
        rows.append((some.count(), built, took, float(p or 0), float(depth or 0)))
    return pts.sparkSession.createDataFrame(rows, "points long, build_seconds double, query_ms double, precision double, mean_depth double")


class Resident:
    """A forest and its vectors in one process, answering one request after another: the closed loop of a serving node."""

    def __init__(self, forest: Fo.Forest, pts: DataFrame):
        self.rules = Fo.rules_of(forest)
        self.seeds = {r["tree_id"]: r["seed"] for r in forest.trees.collect()}
        rows = pts.toArrow()
        self.ids = rows.column("point_id").to_numpy()
        self.v = Fo._matrix(rows.column("v"))
        del rows
        self.size = np.sqrt((self.v**2).sum(1))
        order = np.argsort(self.ids, kind="stable")
        known = self.ids[order]
        self.split: dict[int, dict[int, int]] = {}
        self.leaf: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}  # leaves, where each starts, places of the members
        trees = sorted(self.seeds)
        for lo in range(0, len(trees), 16):  # some trees at a time: a member costs twelve bytes here, not objects
            some = F.col("tree_id").isin(trees[lo : lo + 16])
            inner = forest.nodes.filter(some & ~F.col("is_leaf")).select("tree_id", "node_id", "split_fx").toArrow()
            members = forest.members.filter(some).select("tree_id", "leaf_id", "point_id").toArrow()
            of_node, node, split = (c.to_numpy() for c in inner.columns)
            of_member, leaves, points = (c.to_numpy() for c in members.columns)
            for t in trees[lo : lo + 16]:
                at = of_node == t
                self.split[t] = dict(zip(node[at].tolist(), split[at].tolist(), strict=True))
                leaf, point = leaves[of_member == t], points[of_member == t]
                by = np.argsort(leaf, kind="stable")
                names, start = np.unique(leaf[by], return_index=True)
                self.leaf[t] = names, np.append(start, len(by)), order[np.searchsorted(known, point[by], "right") - 1].astype(np.int32)

    def answer(self, v: np.ndarray, k: int) -> list[int]:
        found = [np.zeros(0, np.int32)]
        for tree, seed in self.seeds.items():
            node, own = 1, self.split[tree]
            while node in own:
                node = 2 * node + int(self.rules.project(v[None, :], seed, node)[0] > own[node])
            names, start, place = self.leaf[tree]
            i = int(np.searchsorted(names, node))
            if i < len(names) and names[i] == node:
                found.append(place[start[i] : start[i + 1]])
        at = np.unique(np.concatenate(found))
        score = self.v[at] @ v / np.maximum(self.size[at] * np.sqrt(v @ v), 1e-300)
        return self.ids[at[np.argsort(-score, kind="stable")[:k]]].tolist()


def bench_service(pts: DataFrame, grid, alphas, n_requests: int = 500, k: int = K) -> DataFrame:
    """(leaf, trees, alpha, ms, per_second, precision): resident mode, sequential requests of Zipf popularity, one CPU."""
    from ..operators.serve import zipf_requests

    spark = pts.sparkSession
    q = asked(pts)
    truth = keep(B.exact_knn(pts, q, k))
    items = pts.select(F.col("point_id").alias("item"))
    draws = {a: [r["item"] for r in zipf_requests(items, n_requests, a).orderBy("seq").collect()] for a in alphas}
    rows = []
    for leaf in sorted({c for c, _ in grid}):
        counts = sorted(t for c, t in grid if c == leaf)
        f = Fo.build_forest(pts, max(counts), leaf, SEED)
        for t in counts:
            p, _ = _one(f.first(t), pts, q, truth, k, "original", 3)
            server = of = None  # only one is held at a time
            server = Resident(f.first(t), pts)
            of = {int(i): server.v[n] for n, i in enumerate(server.ids)}
            for a in alphas:
                for i in draws[a][:20]:
                    server.answer(of[i], k)
                began = time.perf_counter()
                for i in draws[a]:
                    server.answer(of[i], k)
                ms = (time.perf_counter() - began) * 1000 / len(draws[a])
                rows.append((leaf, t, float(a), ms, M.throughput(ms, 1), p))
    return spark.createDataFrame(rows, "leaf int, trees int, alpha double, ms double, per_second double, precision double")


def bench_build(spark: SparkSession, sf_dir: str, n_trees: int = 16, max_leaf: int = 20, rank: int = 32) -> DataFrame:
    """(stage, cpus, seconds): cleaning, latent builder and forest over ``documents`` with the session's cores."""
    from ..operators import clean as C
    from ..operators import latent as L
    from ..sources.store import load

    log: list[dict] = []
    cpus = spark.sparkContext.defaultParallelism
    d = load(spark, sf_dir, "documents")
    with M.stage_timer(log, "cleaning", cpus):
        n = d.count()
        tc = keep(C.term_counts(d))
        vocab = keep(C.build_vocab(tc, n))
        a = keep(C.pack_rows(C.unit_rows(C.weight(tc, vocab, n))))
    with M.stage_timer(log, "latent", cpus):
        model = L.fit_latent(a, vocab.count(), rank, vocab=vocab, n_docs=n)
        vec = keep(model.transform(a))
    with M.stage_timer(log, "forest", cpus):
        Fo.build_forest(Fo.prepare(vec, "doc_id", "vec"), n_trees, max_leaf, SEED)
    return spark.createDataFrame(log, "stage string, cpus int, seconds double")


def plan_forest(target: int, leaf_caps=(20, 80)) -> list[tuple[int, int]]:
    """(leaf, trees) pairs with about the same sum of leaf sizes."""
    return [(c, max(1, target // c)) for c in leaf_caps]


def _setup(spark, sf_dir):
    pts = points(spark, sf_dir)
    q = asked(pts)
    return pts, q, keep(B.exact_knn(pts, q, K))


def _rounded(df: DataFrame) -> DataFrame:
    return df.select(*[F.round(c, 6).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def _sweep_sql(leaf: int, counts, space: str = "original", power: int = 3, drawn: bool = False) -> str:
    """Twin of one forest of a sweep: leaf, trees, precision and search_space of its first trees, for each count; ``drawn`` adds the random subset."""
    place = "QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY {}, point_id) <= 10"
    share = "(SELECT avg(hit) FROM (SELECT t.query_id, count(r.point_id) / 10.0::DOUBLE AS hit FROM truth t LEFT JOIN {} r ON r.query_id = t.query_id AND r.point_id = t.point_id GROUP BY 1))"
    out = [
        forest_sql(max(counts), leaf, 12 if leaf >= 20 else 18),
        f"gaps AS MATERIALIZED (SELECT q.point_id AS query_id, q.tree_id, m.point_id, abs(q.proj_fx - m.proj_fx) AS gap_fx FROM members q JOIN members m ON q.tree_id = m.tree_id AND q.leaf_id = m.leaf_id WHERE q.point_id % {EVERY} = 0 AND q.point_id <> m.point_id)",
        _KNN,
    ]
    rows = []
    for t in counts:
        out.append(f"c{t} AS MATERIALIZED (SELECT query_id, point_id, count(*) AS hits, sum(gap_fx)::DOUBLE AS total FROM gaps WHERE tree_id < {t} GROUP BY 1, 2)")
        out.append(f"s{t} AS MATERIALIZED (SELECT coalesce(avg(size), 0) AS size FROM (SELECT count(*) AS size FROM c{t} GROUP BY query_id))")
        if space == "original":
            out.append(f"r{t} AS MATERIALIZED (SELECT query_id, point_id FROM c{t} JOIN scored USING (query_id, point_id) {place.format('score DESC')})")
        else:
            by = " * ".join(["hits::DOUBLE"] * power)
            out.append(f"r{t} AS MATERIALIZED (SELECT query_id, point_id FROM (SELECT *, total / ({by}) AS score FROM c{t}) {place.format('score')})")
        more = ""
        if drawn:
            out.append(f"d{t} AS MATERIALIZED (SELECT point_id FROM (SELECT point_id, row_number() OVER (ORDER BY md5('1:' || point_id::VARCHAR)) AS nth FROM pts) WHERE nth <= (SELECT greatest(1, round_even(size, 0)) FROM s{t}))")
            out.append(f"u{t} AS MATERIALIZED (SELECT query_id, point_id FROM scored JOIN d{t} USING (point_id) {place.format('score DESC')})")
            more = f", round({share.format(f'u{t}')}, 6) AS random_precision"
        rows.append(f"SELECT {leaf}::INT AS leaf, {t}::INT AS trees, {share.format(f'r{t}')} AS precision, (SELECT size FROM s{t}) AS search_space{more}")
    return ",\n".join(out) + "\n" + " UNION ALL ".join(rows)


def _grid_sql(leaf_caps, counts, space: str = "original", weighting: str = "cubic") -> str:
    each = " UNION ALL ".join(f"SELECT * FROM ({_sweep_sql(c, counts, space, {'average': 1, 'cubic': 3}[weighting])})" for c in leaf_caps)
    return f"SELECT leaf, trees, {SEED}::INT AS seed, '{space}' AS space, '{weighting}' AS weighting, round(precision, 6) AS precision, round(search_space, 6) AS search_space FROM ({each})"


def _gain_sql(counts, target: float) -> str:
    best = []
    for t in counts:
        near = max(2, round(target / t))
        tries = [max(2, round(near * step)) for step in (0.7, 1.0, 1.4, 2.0)]
        each = " UNION ALL ".join(f"SELECT {i} AS nth, * FROM ({_sweep_sql(c, (t,))})" for i, c in enumerate(tries))
        best.append(f"(SELECT trees, leaf, round(precision, 6) AS precision, round(search_space, 6) AS search_space FROM ({each}) ORDER BY abs(search_space - {target}), nth LIMIT 1)")
    return " UNION ALL ".join(best)


def _leaf_sql(leaf_caps, counts) -> str:
    each = " UNION ALL ".join(f"SELECT * FROM ({_sweep_sql(c, counts, drawn=True)})" for c in leaf_caps)
    return f"SELECT leaf, trees, round(precision, 6) AS precision, round(search_space, 6) AS search_space, random_precision FROM ({each})"


def _pairs_sql(targets, leaf_caps) -> str:
    return " UNION ALL ".join(f"SELECT *, {g}::INT AS target FROM ({_grid_sql((c,), (t,))})" for g in targets for c, t in plan_forest(g, leaf_caps))


@query(_grid_sql((10, 40), (1, 4, 16)))
def precision_grid(spark, sf_dir):
    return _rounded(sweep_space(*_setup(spark, sf_dir), (10, 40), (1, 4, 16)))


@query(_gain_sql((2, 6, 18), 120.0))
def gain_by_trees(spark, sf_dir):
    return _rounded(sweep_fixed_space(*_setup(spark, sf_dir), (2, 6, 18), 120.0))


@query(_leaf_sql((10, 100), (2, 8)))
def leaf_against_random(spark, sf_dir):
    return _rounded(sweep_fixed_leaf(*_setup(spark, sf_dir), (10, 100), (2, 8)))


@query(_grid_sql((20, 80), (8, 32), "projected", "cubic"))
def projected_cubic_grid(spark, sf_dir):
    return _rounded(sweep_space(*_setup(spark, sf_dir), (20, 80), (8, 32), space="projected", weighting="cubic"))


@query(_grid_sql((20, 80), (8, 32), "projected", "average"))
def projected_average_grid(spark, sf_dir):
    return _rounded(sweep_space(*_setup(spark, sf_dir), (20, 80), (8, 32), space="projected", weighting="average"))


@query()
def growth(spark, sf_dir):
    return growth_series(points(spark, sf_dir), (0.3, 1.0))


@query()
def service_times(spark, sf_dir):
    return bench_service(points(spark, sf_dir), [(20, 16), (20, 64), (80, 16)], (1.0, 0.5), 200)


@query()
def build_times(spark, sf_dir):
    return bench_build(spark, sf_dir)


@query(_pairs_sql((160, 320), (10, 40)))
def equal_sized_pairs(spark, sf_dir):
    """More trees with small leaves against fewer with large ones, at the same sum of leaf sizes."""
    pts, q, truth = _setup(spark, sf_dir)
    out = None
    for target in (160, 320):
        for leaf, trees in plan_forest(target, (10, 40)):
            one = sweep_space(pts, q, truth, (leaf,), (trees,)).withColumn("target", F.lit(target))
            out = one if out is None else out.unionByName(one)
    return _rounded(out)


@query()
def latent_precision_grid(spark, sf_dir):
    """The same grid on latent documents, whose vectors have structure."""
    from .cleaning_queries import latent

    a, model = latent(spark, sf_dir)
    vec = keep(Fo.prepare(model.transform(a), "doc_id", "vec"))
    q = asked(vec)
    return _rounded(sweep_space(vec, q, keep(B.exact_knn(vec, q, K)), (10, 40), (1, 4, 16)))


@query()
def latent_projected_grid(spark, sf_dir):
    """Cubic against average weighting on latent documents, without the vectors."""
    from .cleaning_queries import latent

    a, model = latent(spark, sf_dir)
    vec = keep(Fo.prepare(model.transform(a), "doc_id", "vec"))
    q = asked(vec)
    truth = keep(B.exact_knn(vec, q, K))
    f = Fo.build_forest(vec, 32, 20, SEED)
    rows = []
    for t in (8, 32):
        one = f.first(t)
        routed = keep(P.route(one, q))
        gaps = keep(P.projected_gaps(one, routed))
        size = M.search_space(P.candidates(one, routed)).agg(F.avg("size")).first()[0]
        for w, power in (("cubic", 3), ("average", 1)):
            p = M.neighbours_found(P.top_k(P.merge_gaps(gaps, power), K), truth, K).agg(F.avg("precision")).first()[0]
            rows.append((20, t, SEED, "projected", w, float(p or 0), float(size or 0)))
    return _rounded(spark.createDataFrame(rows, "leaf int, trees int, seed int, space string, weighting string, precision double, search_space double"))
