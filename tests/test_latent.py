"""Cleaning and the latent builder: edges, products and agreement with exact SVD."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from latentgrove.functions.text import canonical_url, fold_accents, strip_html, tokens
from latentgrove.operators import baselines as B
from latentgrove.operators import clean as C
from latentgrove.operators import latent as L


@pytest.fixture(scope="module")
def packed(spark):
    rng = np.random.default_rng(1)
    dense = np.maximum(rng.normal(size=(80, 6)) @ rng.normal(size=(6, 30)) + 0.05 * rng.normal(size=(80, 30)), 0)
    long = [(i, j, float(dense[i, j])) for i in range(80) for j in range(30) if dense[i, j]]
    a = C.pack_rows(spark.createDataFrame(long, "doc_id long, feature_id int, weight double")).repartition(3).persist()
    return dense, a


def test_products(packed):
    dense, a = packed
    x = np.random.default_rng(2).normal(size=(30, 4))
    got = {r["doc_id"]: r["b"] for r in L.times(a, x).collect()}
    assert all(np.allclose(got[i], dense[i] @ x) for i in got)
    back = L.gram_times(a, x, rows_per_block=7)
    assert np.allclose(back, dense.T @ dense @ x)
    assert np.allclose(L.gram_chunked(L.times(a, x), 4), x.T @ dense.T @ dense @ x)


def test_covariance_by_join(spark, packed):
    dense, a = packed
    long = a.select("doc_id", F.explode(F.arrays_zip("idx", "val")).alias("e")).select("doc_id", F.col("e.idx").alias("feature_id"), F.col("e.val").alias("weight"))
    g = dense.T @ dense
    assert all(abs(r["v"] - g[r["i"], r["j"]]) < 1e-9 for r in L.gram_long(long).collect())


@pytest.mark.parametrize("mode", ["rowspace", "colspace"])
def test_full_width_equals_exact_svd(packed, mode):
    dense, a = packed
    s, _ = B.exact_svd(dense, 30)
    model = L.fit_latent(a, 30, 30, 0, mode=mode)
    assert np.allclose(model.sigma[:20], s[:20], atol=1e-6)


def test_error_falls_with_rank(packed):
    dense, a = packed
    errors = [L.lowrank_error(a, L.thin(a, 30, r, 0)) for r in (2, 5, 10, 20)]
    assert errors == sorted(errors, reverse=True)
    s, _ = B.exact_svd(dense, 30)
    best = [float(np.sqrt((s[r:] ** 2).sum() / (s**2).sum())) for r in (2, 5, 10, 20)]
    assert all(e >= b - 1e-9 for e, b in zip(errors, best, strict=True)) and errors[1] < best[1] * 1.3 + 0.02


def test_rank_revealed(packed):
    _, a = packed
    assert L.thin(a, 30, 30, 0, tol=0.05).shape[1] < L.thin(a, 30, 30, 0).shape[1]


def test_mllib_agrees(packed):
    dense, a = packed
    s, _ = B.mllib_svd(a, 30, 5)
    assert np.allclose(s, B.exact_svd(dense, 5)[0], atol=1e-6)


def test_update_equals_whole(packed):
    dense, _ = packed
    s, v = B.exact_svd(dense[:60], 30)
    new = L.update_latent(L.LatentModel(v, s), dense[60:])
    assert np.allclose(new.sigma, B.exact_svd(dense, 30)[0], atol=1e-6)


def test_dictionary_edges(spark):
    rows = [(d, f"t{k}", 1) for k in (19, 20, 40, 41) for d in range(k)]
    tc = spark.createDataFrame(rows, "doc_id long, term string, tf long")
    kept = C.build_vocab(tc, 100).orderBy("feature_id").collect()
    assert [(r["term"], r["feature_id"]) for r in kept] == [("t40", 0), ("t20", 1)]
    assert [r["term"] for r in C.build_vocab(tc, 100, cap=1).collect()] == ["t40"]


def test_text_functions(spark):
    one = lambda c: spark.range(1).select(c.alias("x")).first()["x"]
    assert one(fold_accents(F.lit("ÉÀÇ Straße œuvre Ñ"))) == "eac strasse oeuvre n"
    assert one(tokens(F.lit("a-b 12"))) == ["a", "b", "12"] and one(tokens(F.lit(None).cast("string"))) == []
    assert one(strip_html(F.lit("<p>a&amp;b<script>x='</p>'</script><!-- c --> <b>d</b>"))) == "a&b d"
    assert one(canonical_url(F.lit("HTTP://Ex.COM/Path/?ref=x&a=1#top"))) == "http://ex.com/Path/?&a=1"


def test_empty_corpus(spark):
    d = spark.createDataFrame([(1, None), (2, ""), (3, "!!!")], "doc_id long, text string")
    tc = C.term_counts(d)
    assert tc.count() == 0 and C.build_vocab(tc, 3).count() == 0
    assert C.empty_docs(d, tc).count() == 3


def test_products_in_small_slices(monkeypatch):
    rng = np.random.default_rng(9)
    ends = np.r_[0, np.cumsum(rng.integers(0, 9, 40))]
    idx, val, x = rng.integers(0, 30, ends[-1]), rng.normal(size=ends[-1]), rng.normal(size=(30, 6))
    dense = np.zeros((40, 30))
    np.add.at(dense, (np.repeat(np.arange(40), np.diff(ends)), idx), val)
    for cells in (1, 6, 50, 1 << 20):
        monkeypatch.setattr(L, "CELLS", cells)
        z = L._product(ends, idx, val, x)
        assert np.allclose(z, dense @ x)
        total = np.zeros((30, 6))
        L._scatter(total, ends, idx, val, z)
        assert np.allclose(total, dense.T @ z)


def test_gram_in_slices_and_a_tree_of_sums(spark, monkeypatch):
    rng = np.random.default_rng(10)
    dense = rng.normal(size=(60, 12)) * (rng.random((60, 12)) < 0.4)
    rows = [(i, [int(j) for j in np.flatnonzero(r)], [float(v) for v in r[r != 0]]) for i, r in enumerate(dense)]
    a = spark.createDataFrame(rows, "doc_id long, idx array<int>, val array<double>").repartition(9)
    x = rng.normal(size=(12, 5))
    monkeypatch.setattr(L, "CELLS", 24)
    monkeypatch.setattr(L, "FAN_IN", 2)
    assert np.allclose(L.gram_times(a, x, rows_per_block=5), dense.T @ dense @ x)
    model = L.fit_latent(a, 12, 4, 8, power_iters=2)
    got = np.array([r["vec"] for r in model.transform(a).orderBy("doc_id").collect()])
    v = np.linalg.svd(dense, full_matrices=False)[2][:4].T
    want = dense @ v / np.maximum(np.linalg.norm(dense @ v, axis=1, keepdims=True), 1e-300)
    assert np.allclose(got @ got.T, want @ want.T, atol=1e-4)
    assert L.fit_latent(a, 12, 12, 0, thin_tol=0.5).sigma.shape[0] < 12


def test_term_counts_are_columns_and_go_once_packed(spark, data, monkeypatch):
    """The latent model's rows, without a checkpoint of the term counts and with no table of them left."""
    from latentgrove.plans import cleaning_queries as CQ
    from latentgrove.sources import store

    kept, left = [], []
    monkeypatch.setattr(CQ, "keep", lambda df: (kept.append(df.columns), store.keep(df))[1])
    monkeypatch.setattr(CQ, "table", lambda df: (left.append(t := store.table(df)), t)[1], raising=False)
    a, _ = CQ.latent(spark, data)
    assert not any("tf" in c for c in kept)
    fs = spark._jvm.org.apache.hadoop.fs
    assert len(left) == 1 and not fs.Path(left[0]._kept_at).getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).exists(fs.Path(left[0]._kept_at))
    monkeypatch.undo()
    w, _, _ = CQ._weights(spark, data)
    cells = lambda df: sorted((r["doc_id"], r["idx"], [round(x, 9) for x in r["val"]]) for r in df.collect())
    assert cells(a) == cells(CQ.C.pack_rows(CQ.C.unit_rows(w))) and a.count() > 100
