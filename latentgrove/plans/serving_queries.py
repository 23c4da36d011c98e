"""Queries on the answer engine, traffic, caches, limits, judgements and arrivals."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..operators import baselines as B
from ..operators import forest as Fo
from ..operators import metrics as M
from ..operators import probe as P
from ..operators import serve as S
from ..sources.store import keep, load
from .catalog import add, query
from .cleaning_queries import _URL, latent
from .forest_queries import _KNN, _PTS, INDEX, K, LEAF, SEED, TREES, asked, points, search_sql

REQUESTS = 2000


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event table as requests: seq, ts, user_id, item."""
    e = load(spark, sf_dir, "events")
    return e.select(F.col("event_id").alias("seq"), "ts", "user_id", F.pmod("event_id", F.lit(97)).alias("item"))


_EV = "ev AS (SELECT event_id AS seq, ts, user_id, event_id % 97 AS item FROM events)"


@query("WITH r AS (SELECT page_id AS id, 0 AS type, " + _URL + " AS u, NULL AS text FROM pages UNION ALL SELECT conv_id * 1000 + turn, 1, NULL, text FROM conversations WHERE role = 'user') SELECT id, type, lower(regexp_extract(u, '^([a-zA-Z]+://[^/?]*)', 1)) || substr(u, length(regexp_extract(u, '^([a-zA-Z]+://[^/?]*)', 1)) + 1) AS url, text FROM r")
def parse_requests(spark, sf_dir):
    p, c = load(spark, sf_dir, "pages"), load(spark, sf_dir, "conversations").filter("role = 'user'")
    url = p.select(F.col("page_id").alias("id"), F.lit(0).alias("type"), F.col("url").alias("info"))
    text = c.select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), F.lit(1).alias("type"), F.col("text").alias("info"))
    r = url.union(text).select("id", F.to_json(F.struct("type", "info")).alias("request"))
    return S.parse_requests(r).select("id", "type", "url", "text")


@query("WITH " + _PTS + ", " + _KNN + ", meta AS (SELECT page_id AS point_id, url FROM pages) SELECT query_id, count(*) AS results, string_agg(coalesce(url, '-'), ' ' ORDER BY rank) AS urls FROM truth LEFT JOIN meta USING (point_id) WHERE rank <= 5 GROUP BY 1")
def answer_json(spark, sf_dir):
    p = points(spark, sf_dir)
    res = B.exact_knn(p, asked(p), 5)
    meta = load(spark, sf_dir, "pages").select(F.col("page_id").alias("point_id"), F.lit("t").alias("title"), "url", F.lit(None).cast("timestamp").alias("ts"))
    out = S.format_response(res, meta)
    back = out.select("query_id", F.from_json("response", "array<struct<title:string,similarity:double,page_url:string,timestamp:string>>").alias("x"))
    return back.select("query_id", F.size("x").cast("long").alias("results"), F.array_join(F.transform("x", lambda e: F.coalesce(e["page_url"], F.lit("-"))), " ").alias("urls"))


@query("WITH " + _EV + " SELECT seq, (seq % 3)::INT AS replica FROM ev")
def round_robin(spark, sf_dir):
    return S.assign_replica(events(spark, sf_dir).select("seq"), 3)


@query("WITH " + _EV + ", r AS (SELECT item, row_number() OVER (ORDER BY count(*) DESC, item) AS x FROM ev GROUP BY 1) SELECT item, x, round((1.0::DOUBLE / x) / (SELECT sum(1.0::DOUBLE / x) FROM r), 9) AS p FROM r")
def zipf_pmf(spark, sf_dir):
    """The mass of each item of ``events`` by its place in popularity."""
    n = events(spark, sf_dir).groupBy("item").agg(F.count("*").alias("n"))
    ranked = keep(n.select("item", F.row_number().over(W.orderBy(F.desc("n"), "item")).cast("long").alias("x")))  # 97 items at most
    return ranked.join(S.zipf_pmf(spark, ranked.count(), 1.0), "x").select("item", "x", F.round("p", 9).alias("p"))


_ZIPF = """ranked AS MATERIALIZED (SELECT vec_id AS item, row_number() OVER (ORDER BY md5('1:' || vec_id::VARCHAR), vec_id) AS x FROM embeddings),
cum AS MATERIALIZED (SELECT item, floor(1e9::DOUBLE / x)::BIGINT AS w, sum(floor(1e9::DOUBLE / x)::BIGINT) OVER (ORDER BY x)::BIGINT AS hi FROM ranked),
draws AS MATERIALIZED (SELECT i AS seq, (('0x' || substr(md5('1:' || i::VARCHAR), 1, 8))::BIGINT::HUGEINT * (SELECT max(hi) FROM cum) // 4294967296)::BIGINT AS spot FROM range({n}) t(i)),
req AS MATERIALIZED (SELECT seq, item FROM draws JOIN cum ON spot >= hi - w AND spot < hi)"""


def zipf(spark: SparkSession, sf_dir: str, alpha: float = 1.0, n: int = REQUESTS) -> DataFrame:
    return S.zipf_requests(load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("item")), n, alpha)


@query("WITH " + _ZIPF.format(n=REQUESTS) + " SELECT * FROM req")
def zipf_requests(spark, sf_dir):
    return zipf(spark, sf_dir)


@query("WITH " + _ZIPF.format(n=500) + ", t AS (SELECT seq, item AS page, lag(seq) OVER (PARTITION BY item ORDER BY seq) AS before FROM req) SELECT a.seq, a.page, CASE WHEN a.before IS NOT NULL THEN (SELECT count(DISTINCT b.page) FROM t b WHERE b.seq > a.before AND b.seq < a.seq) END AS distance FROM t a")
def cache_reuse(spark, sf_dir):
    return S.reuse_distance(zipf(spark, sf_dir, n=500), "item").withColumnRenamed("item", "page")


def cache_sweep(spark: SparkSession, sf_dir: str, alphas=(0.0, 0.5, 0.7, 0.9, 1.0), capacities=(10, 50, 100, 250)) -> DataFrame:
    """(alpha, capacity, hits, requests, hit_rate) of item requests under Zipf popularity."""
    out = None
    for a in alphas:
        one = S.simulate_cache(zipf(spark, sf_dir, a), list(capacities), "item").select(F.lit(a).alias("alpha"), "*")
        out = one if out is None else out.union(one)
    return out.withColumn("hit_rate", F.round(F.col("hits") / F.col("requests"), 6))


add("cache_hit_rate", cache_sweep)


@query()
def leaf_cache(spark, sf_dir):
    p = points(spark, sf_dir)
    f = Fo.build_forest(p, 4, LEAF, SEED)
    routed = P.route(f, p.withColumnRenamed("point_id", "query_id"))
    return S.simulate_cache(S.page_trace(zipf(spark, sf_dir, n=500), routed), [8, 32, 64, 128])


@query("WITH " + _EV + ", per AS (SELECT item, count(*) AS n FROM ev GROUP BY 1), rep AS (SELECT *, lag(item) OVER (PARTITION BY user_id ORDER BY seq) AS prev FROM ev) SELECT (SELECT count(*) FROM ev) AS requests, (SELECT count(*) FROM per) AS items, (SELECT sum(n) FROM (SELECT n FROM per ORDER BY n DESC, item LIMIT 10))::DOUBLE / (SELECT count(*) FROM ev) AS top_share, (SELECT count(*) FROM rep WHERE prev = item)::DOUBLE / (SELECT count(*) FROM ev) AS repeat_share")
def locality_report(spark, sf_dir):
    return S.locality_report(events(spark, sf_dir))


@query("WITH " + _EV + " SELECT seq, user_id, row_number() OVER (PARTITION BY user_id, date_trunc('hour', ts) ORDER BY ts, seq) <= 2 AS allowed FROM ev")
def rate_limited(spark, sf_dir):
    return S.rate_limit(events(spark, sf_dir), 2).select("seq", "user_id", "allowed")


@query("WITH " + _EV + " SELECT seq, item, coalesce(epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY item ORDER BY ts, seq) <= 25200000000, false) AS hit FROM ev")
def client_cache_hits(spark, sf_dir):
    return S.result_cache(events(spark, sf_dir), 7 * 3600).select("seq", "item", "hit")


@query("WITH " + _EV + " SELECT seq, sha256('pepper' || user_id::VARCHAR) AS user_id, item FROM ev")
def redacted(spark, sf_dir):
    return S.redact(events(spark, sf_dir), "pepper", ("ts",))


_MINE = search_sql()


@query(_MINE + f""", res AS ({ "SELECT query_id, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, point_id))::INT AS rank, point_id, score FROM cands JOIN scored USING (query_id, point_id) QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, point_id) <= 10" }),
hist AS (SELECT query_id % 5 AS user_id, query_id AS point_id, (query_id % 7)::DOUBLE AS age_days FROM (SELECT DISTINCT query_id FROM res)),
cells AS (SELECT user_id, k, exp(-0.6931471805599453::DOUBLE / 7.0 * age_days) AS w, v[k + 1]::DOUBLE AS x FROM hist JOIN pts USING (point_id), (SELECT unnest(range(64)) AS k)),
centre AS (SELECT user_id, list(x ORDER BY k) AS c FROM (SELECT user_id, k, sum(w * x) / sum(w) AS x FROM cells GROUP BY 1, 2) GROUP BY 1)
SELECT query_id % 5 AS user_id, query_id, point_id, round(score * 0.7::DOUBLE + list_dot_product(v::DOUBLE[], c) / (sqrt(list_dot_product(v::DOUBLE[], v::DOUBLE[])) * sqrt(list_dot_product(c, c))) * 0.3::DOUBLE, 6) AS score FROM res JOIN pts USING (point_id) JOIN centre ON centre.user_id = query_id % 5""")
def personalized(spark, sf_dir):
    p = points(spark, sf_dir)
    f = Fo.build_forest(p, TREES, LEAF, SEED)
    res = keep(P.search(f, asked(p), K, space="original", points=p)).withColumn("user_id", F.col("query_id") % 5)
    hist = res.select("user_id", F.col("query_id").alias("point_id")).distinct().withColumn("age_days", (F.col("point_id") % 7).cast("double"))
    return S.personalize(res, hist, p).select("user_id", "query_id", "point_id", "score")


def split_arrivals(pts: DataFrame, modulus: int = 10) -> tuple[DataFrame, DataFrame]:
    """Nine parts that are indexed, and one that arrives later."""
    late = F.col("point_id") % modulus == modulus - 1
    return pts.filter(~late), pts.filter(late)


@query()
def append_routed(spark, sf_dir):
    old, new = split_arrivals(points(spark, sf_dir))
    f = S.append_points(Fo.build_forest(old, 4, LEAF, SEED), old, new)
    return M.leaf_stats(f)


def judge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(judge, query_id, rank, point_id, rel, reachable): five proxy judges on latent neighbours of documents."""
    a, model = latent(spark, sf_dir)
    vec = keep(Fo.prepare(model.transform(a), "doc_id", "vec"))
    res = keep(B.exact_knn(vec, asked(vec), K))
    d = load(spark, sf_dir, "documents").select("doc_id", "lang", "source", F.md5("text").alias("h"))
    d = d.join(load(spark, sf_dir, "labels"), "doc_id", "left")
    q = d.select(F.col("doc_id").alias("query_id"), *[F.col(c).alias(f"q_{c}") for c in ("lang", "source", "h", "quality")])
    met = res.join(q, "query_id").join(d.withColumnRenamed("doc_id", "point_id"), "point_id")
    same = lambda c: F.coalesce((F.col(c) == F.col(f"q_{c}")).cast("int"), F.lit(0))
    good = F.coalesce(((F.col("quality") == 1) & (F.col("q_quality") == 1)).cast("int"), F.lit(0))
    rules = F.array(same("lang"), same("source"), same("h"), good, F.greatest(same("h"), F.least(same("lang"), good)))
    return met.select(F.posexplode(rules).alias("judge", "rel"), "query_id", "rank", "point_id", F.lit(True).alias("reachable")).select(F.col("judge").cast("int").alias("judge"), "query_id", "rank", "point_id", "rel", "reachable")


@query()
def judge_table(spark, sf_dir):
    return M.mean_and_error(M.precision_at_k(judge(spark, sf_dir), K)).select("judge", "n", F.round("mean", 6).alias("mean"), F.round("deviation", 6).alias("deviation"), F.round("standard_error", 6).alias("standard_error"))


#: Judged lists without a search: rank order within a source, judged by language.
_JUDGED = "j AS (SELECT (length(source) % 3)::INT AS judge, doc_id // 20 AS query_id, (doc_id % 20 + 1)::INT AS rank, doc_id AS point_id, (lang = 'en')::INT AS rel, doc_id % 7 <> 0 AS reachable FROM documents)"


def _judged(spark, sf_dir) -> DataFrame:
    d = load(spark, sf_dir, "documents")
    return d.select((F.length("source") % 3).alias("judge"), F.floor(F.col("doc_id") / 20).alias("query_id"), (F.col("doc_id") % 20 + 1).cast("int").alias("rank"), F.col("doc_id").alias("point_id"), (F.col("lang") == "en").cast("int").alias("rel"), (F.col("doc_id") % 7 != 0).alias("reachable"))


@query("WITH " + _JUDGED + " SELECT judge, query_id, sum(rel)::BIGINT AS hits, count(*) AS judged, sum(rel)::DOUBLE / 10 AS precision FROM j WHERE rank <= 10 GROUP BY 1, 2")
def precision_at_k(spark, sf_dir):
    return M.precision_at_k(_judged(spark, sf_dir), 10)


@query("WITH " + _JUDGED + " SELECT judge, query_id, sum(rel)::BIGINT AS hits, count(*) AS judged, CASE WHEN sum(reachable::INT) > 0 THEN sum(rel)::DOUBLE / sum(reachable::INT) ELSE 0.0 END AS precision FROM j WHERE rank <= 10 GROUP BY 1, 2")
def precision_without_dead_links(spark, sf_dir):
    return M.precision_at_k(_judged(spark, sf_dir), 10, exclude_unreachable=True)


@query("WITH " + _JUDGED + ", r AS (SELECT query_id, sum(rel)::BIGINT AS n_relevant FROM j GROUP BY 1), w AS (SELECT *, sum(rel) OVER (PARTITION BY query_id ORDER BY rank) AS so_far FROM j JOIN r USING (query_id)) SELECT query_id, sum(rel)::DOUBLE / count(*) AS precision, CASE WHEN n_relevant > 0 THEN sum(rel)::DOUBLE / n_relevant ELSE 0.0 END AS recall, CASE WHEN n_relevant > 0 THEN round(sum(CASE WHEN rel = 1 THEN so_far::DOUBLE / rank ELSE 0.0 END) / n_relevant, 9) ELSE 0.0 END AS average_precision, CASE WHEN n_relevant > 0 THEN sum(CASE WHEN rank <= n_relevant THEN rel ELSE 0 END)::DOUBLE / n_relevant ELSE 0.0 END AS r_precision FROM w GROUP BY query_id, n_relevant")
def map_rprecision(spark, sf_dir):
    j = _judged(spark, sf_dir)
    r = j.groupBy("query_id").agg(F.sum("rel").alias("n_relevant"))
    return M.ranked_quality(j, r).withColumn("average_precision", F.round("average_precision", 9))


@query("WITH " + _EV + " SELECT user_id, min(item) AS low, quantile_cont(item, 0.25) AS q1, quantile_cont(item, 0.5) AS median, quantile_cont(item, 0.75) AS q3, max(item) AS high FROM ev GROUP BY 1")
def whisker(spark, sf_dir):
    return M.whisker(events(spark, sf_dir), "item", ["user_id"])


def known_items(spark: SparkSession, sf_dir: str, rank: int = 64) -> DataFrame:
    """(query_id, found_at): for benchmark passages, the best rank of a document that contains the passage; null beyond 10."""
    from ..operators.latent import fold_in

    a, model = latent(spark, sf_dir, rank)
    vec = Fo.prepare(model.transform(a), "doc_id", "vec")
    bench = load(spark, sf_dir, "benchmark")
    q = Fo.prepare(fold_in(model, bench.withColumnRenamed("item_id", "doc_id")), "doc_id", "vec").withColumnRenamed("point_id", "query_id")
    res = B.exact_knn(vec, q, K, exclude_self=False)
    d = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("point_id"), F.col("text").alias("body"))
    met = res.join(d, "point_id").join(bench.select(F.col("item_id").alias("query_id"), "text"), "query_id")
    hit = met.filter(F.contains("body", "text")).groupBy("query_id").agg(F.min("rank").alias("found_at"))
    return bench.select(F.col("item_id").alias("query_id")).join(hit, "query_id", "left")


add("known_items", known_items)


@query()
def answered_text(spark, sf_dir):
    """User turns as text requests over latent documents: cleaning, fold-in, forest, re-rank, JSON."""
    a, model = latent(spark, sf_dir)
    vec = keep(Fo.prepare(model.transform(a), "doc_id", "vec"))
    f = Fo.build_forest(vec, *INDEX, SEED)
    c = load(spark, sf_dir, "conversations").filter("role = 'user'")
    r = c.select((F.col("conv_id") * 1000 + F.col("turn")).alias("query_id"), F.to_json(F.struct(F.lit(1).alias("type"), F.col("text").alias("info"))).alias("request"))
    meta = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("point_id"), F.substring("text", 1, 40).alias("title"), F.lit(None).cast("string").alias("url"), F.lit(None).cast("timestamp").alias("ts"))
    return S.answer(r, model, f, vec, meta)


@query()
def example_lists(spark, sf_dir):
    """The ten nearest documents of two fixed ones."""
    a, model = latent(spark, sf_dir)
    vec = Fo.prepare(model.transform(a), "doc_id", "vec")
    two = vec.filter(F.col("point_id") < 2).withColumnRenamed("point_id", "query_id")
    res = B.exact_knn(vec, two, K)
    d = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("point_id"), "lang", F.substring("text", 1, 40).alias("title"))
    return res.join(d, "point_id").select("query_id", "rank", "point_id", F.round("score", 4).alias("score"), "lang", "title")


@query("SELECT (doc_id // 1000)::BIGINT AS part, count(*) AS n, avg(n_chars) AS mean, round(stddev_samp(n_chars), 6) AS deviation FROM documents GROUP BY 1")
def variation(spark, sf_dir):
    d = load(spark, sf_dir, "documents").withColumn("part", F.floor(F.col("doc_id") / 1000))
    n = d.groupBy("part").agg(F.count("*").alias("n"))
    return n.join(M.variation(d, "n_chars", ["part"]), "part").select("part", "n", "mean", F.round("deviation", 6).alias("deviation"))
