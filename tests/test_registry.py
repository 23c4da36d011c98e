"""Registered queries at the smallest scale against their SQL twins, and plan promises."""

import math
import os

import duckdb
import pytest

from latentgrove.plans import ORACLES, QUERIES
from latentgrove.plans import forest_queries as FQ
from latentgrove.streaming import streams as T

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["tree_nodes", "forest_two_phase", "tree_median", "search_original", "search_cubic", "precision_grid", "projected_average_grid", "exact_knn_cosine", "tfidf_weights", "vocab_pruned", "page_meta", "zipf_requests", "cache_reuse", "rate_limited", "join_asof", "agg_cube", "win_ranking", "fn_json", "stream_tumbling"]


def plain(v):
    return round(v, 9) if isinstance(v, float) and math.isfinite(v) else v


@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_twin(spark, data, name):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{os.path.join(data, t)}.parquet'")
    df = QUERIES[name](spark, data)
    want = c.sql(ORACLES[name])
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    mine = sorted(repr([plain(r[k]) for k in cols]) for r in df.collect())
    at = [want.columns.index(k) for k in cols]
    assert mine == sorted(repr([plain(r[i]) for i in at]) for r in want.fetchall())


def test_every_twin_has_a_query():
    assert set(ORACLES) <= set(QUERIES) and len(ORACLES) > 80


def test_filters_reach_the_scan(spark, data):
    plan = QUERIES["join_star"](spark, data)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_shipdate), GreaterThanOrEqual(l_shipdate" in plan
    assert "BroadcastHashJoin" in plan and "l_comment" not in plan


def test_streamed_limit_equals_batch(spark, data):
    from latentgrove.operators import serve as S
    from latentgrove.plans.serving_queries import events

    e = events(spark, data)
    got = {(r["seq"], r["allowed"]) for r in T.finish(T.rate_limit(T.replay(spark, e), 1)).collect()}
    assert got == {(r["seq"], r["allowed"]) for r in S.rate_limit(e, 1).collect()}


@pytest.mark.parametrize("name", ["axis_bytes", "sign_axis_entries", "throughput", "zipf_pmf"])
def test_figures_come_from_a_table(spark, data, name):
    plan = QUERIES[name](spark, data)
    assert any(f.endswith(".parquet") for f in plan.inputFiles()) or name == "zipf_pmf"  # that one keeps its ranks
    test_query_equals_its_twin(spark, data, name)
    assert QUERIES[name](spark, data).count() not in (0, 1000 if name == "zipf_pmf" else 0)


def test_cells_of_copies_equal_the_twin(spark, data, tmp_path):
    """Leaves of copies are over the limit; they count as cells."""
    c = duckdb.connect()
    c.sql(f"COPY (SELECT vec_id + 1000 * k AS vec_id, embedding FROM '{data}/embeddings.parquet', range(31) AS t(k) WHERE k = 0 OR vec_id % 50 = 0) TO '{tmp_path}/embeddings.parquet' (FORMAT parquet)")
    c.sql(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet'")
    leaves = FQ.forest(spark, str(tmp_path), 2).nodes.filter("is_leaf")
    assert leaves.filter("oversize").count() > 10
    got = sorted(map(tuple, QUERIES["cell_diameter"](spark, str(tmp_path)).collect()))
    assert got == sorted(c.sql(ORACLES["cell_diameter"]).fetchall()) and sum(r[2] for r in got) == leaves.count()
