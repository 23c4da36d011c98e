"""The surrounding relational surface and the streams, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.vectors import hash_sample, top_k_per
from ..sources.store import load
from ..streaming import streams as T
from .catalog import add, query


@query("SELECT n_name, count(*) AS orders, sum(floor(o_totalprice * 100)::BIGINT)::BIGINT AS cents FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_broadcast(spark, sf_dir):
    o, c, n = (load(spark, sf_dir, t) for t in ("orders", "customer", "nation"))
    met = o.join(c, o["o_custkey"] == c["c_custkey"]).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations
    return met.groupBy("n_name").agg(F.count("*").alias("orders"), F.sum(F.floor(F.col("o_totalprice") * 100).cast("long")).alias("cents"))


@query("SELECT o_orderkey, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_hash(spark, sf_dir):
    o, li = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    return o.join(li.hint("shuffle_hash"), o["o_orderkey"] == li["l_orderkey"]).groupBy("o_orderkey").agg(F.count("*").alias("lines"))


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR")
def join_range(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    a, b = e.select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta")), e.select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    return a.join(b, "user_id").filter((F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("INTERVAL 2 HOURS"))).select("a", "b")


@query("SELECT r_name, s_suppkey FROM region LEFT JOIN (SELECT s_suppkey, s_nationkey % 7 AS k FROM supplier) s ON k > r_regionkey + 3")
def join_theta(spark, sf_dir):
    r, s = load(spark, sf_dir, "region"), load(spark, sf_dir, "supplier").select("s_suppkey", (F.col("s_nationkey") % 7).alias("k"))
    return r.join(F.broadcast(s), F.col("k") > F.col("r_regionkey") + 3, "left").select("r_name", "s_suppkey")


def as_of(left: DataFrame, right: DataFrame, on: str, l_ts: str, r_ts: str, value: str) -> DataFrame:
    """Left rows with the last right value at or before their time: one union, one window per key."""
    a = left.select("*", F.col(l_ts).alias("__t"), F.lit(1).alias("__side"), F.lit(None).cast(right.schema[value].dataType).alias("__v"))
    b = right.select(F.col(on), F.col(r_ts).alias("__t"), F.lit(0).alias("__side"), F.col(value).alias("__v"))
    w = W.partitionBy(on).orderBy("__t", "__side").rowsBetween(W.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(value, F.last("__v", ignorenulls=True).over(w))
    return both.filter("__side = 1").drop("__t", "__side", "__v")


@query("SELECT p.event_id, max(v.event_id) AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON v.user_id = p.user_id AND v.ts <= p.ts GROUP BY 1")
def join_asof(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    p = e.filter("event_type = 'purchase'").select("event_id", "user_id", F.col("ts").alias("pt"))
    v = e.filter("event_type = 'view'").select("user_id", F.col("ts").alias("vt"), F.col("event_id").alias("view_id"))
    return as_of(p, v, "user_id", "pt", "vt", "view_id").select("event_id", "view_id")


@query("SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def join_semi(spark, sf_dir):
    return load(spark, sf_dir, "documents").select("doc_id", "lang").join(load(spark, sf_dir, "labels").filter("quality = 1"), "doc_id", "left_semi")


@query("SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark, sf_dir):
    return load(spark, sf_dir, "documents").select("doc_id", "lang").join(load(spark, sf_dir, "labels"), "doc_id", "left_anti")


@query("SELECT coalesce(a.k, b.k) AS k, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey + 5 AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def join_full(spark, sf_dir):
    a = load(spark, sf_dir, "customer").groupBy((F.col("c_nationkey") + 5).alias("k")).agg(F.count("*").alias("customers"))
    b = load(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full")


@query("SELECT c_custkey, o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) x")
def join_lateral(spark, sf_dir):
    o = top_k_per(load(spark, sf_dir, "orders"), ["o_custkey"], [F.desc("o_totalprice"), F.asc("o_orderkey")], 2)
    return load(spark, sf_dir, "customer").join(o, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


@query("SELECT r_name, l_returnflag, count(*) AS n, sum(l_quantity) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE l_shipdate >= TIMESTAMP '1995-01-01' GROUP BY 1, 2")
def join_star(spark, sf_dir):
    li, o, c, n, r = (load(spark, sf_dir, t) for t in ("lineitem", "orders", "customer", "nation", "region"))
    place = F.broadcast(n.join(r, n["n_regionkey"] == r["r_regionkey"]).select("n_nationkey", "r_name"))  # 25 rows
    met = li.filter(F.col("l_shipdate") >= F.lit("1995-01-01").cast("timestamp_ntz")).join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(place, F.col("c_nationkey") == F.col("n_nationkey"))
    return met.groupBy("r_name", "l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


@query("SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars, grouping_id(lang, source)::BIGINT AS g FROM documents GROUP BY CUBE (lang, source)")
def agg_cube(spark, sf_dir):
    return load(spark, sf_dir, "documents").cube("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"), F.grouping_id().alias("g"))


@query("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(spark, sf_dir):
    c, n, r = (load(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    return c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def agg_sets(spark, sf_dir):
    d = load(spark, sf_dir, "documents")
    return d.groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.count("*").alias("n"))


@query("SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT event_id) AS events FROM events GROUP BY 1")
def agg_distinct(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct("event_id").alias("events"))


@query("SELECT lang, quantile_cont(n_chars, 0.5) AS median, quantile_cont(n_chars, 0.9) AS p90, arg_max(doc_id, n_chars * 100000 + doc_id) AS longest FROM documents GROUP BY 1")
def agg_percentile(spark, sf_dir):
    return load(spark, sf_dir, "documents").groupBy("lang").agg(F.percentile("n_chars", 0.5).alias("median"), F.percentile("n_chars", 0.9).alias("p90"), F.max_by("doc_id", F.col("n_chars") * 100000 + F.col("doc_id")).alias("longest"))


@query()
def agg_approx(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median"))


@query("SELECT source, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'fr') AS fr, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'es') AS es FROM documents GROUP BY 1")
def agg_pivot(spark, sf_dir):
    langs = ["en", "fr", "de", "es"]
    p = load(spark, sf_dir, "documents").groupBy("source").pivot("lang", langs).agg(F.count(F.lit(1)))
    return p.na.fill(0, langs)


@query("SELECT doc_id, 'n_chars' AS what, n_chars AS value FROM documents UNION ALL SELECT doc_id, 'lang_len', length(lang) FROM documents")
def agg_unpivot(spark, sf_dir):
    d = load(spark, sf_dir, "documents").select("doc_id", "n_chars", F.length("lang").cast("long").alias("lang_len"))
    return d.unpivot("doc_id", ["n_chars", "lang_len"], "what", "value")


@query("SELECT doc_id, (row_number() OVER w)::INT AS rn, (rank() OVER (PARTITION BY lang ORDER BY n_chars DESC))::INT AS rk, (dense_rank() OVER (PARTITION BY lang ORDER BY n_chars DESC))::INT AS dr, (ntile(4) OVER w)::INT AS nt, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars DESC, doc_id)")
def win_ranking(spark, sf_dir):
    tie = W.partitionBy("lang").orderBy(F.desc("n_chars"))
    rank = W.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")
    return load(spark, sf_dir, "documents").select("doc_id", F.row_number().over(rank).alias("rn"), F.rank().over(tie).alias("rk"), F.dense_rank().over(tie).alias("dr"), F.ntile(4).over(rank).alias("nt"), F.percent_rank().over(rank).alias("pr"), F.cume_dist().over(rank).alias("cd"))


@query("SELECT event_id, lag(event_id) OVER w AS prev, lead(event_id, 2) OVER w AS next2, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def win_analytic(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("event_id")
    return load(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("prev"), F.lead("event_id", 2).over(w).alias("next2"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(w).alias("second"))


@query("SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS s3, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 500 PRECEDING AND 500 FOLLOWING) AS near FROM events")
def win_frames(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("event_id")
    return load(spark, sf_dir, "events").select("event_id", F.sum("event_id").over(w.rowsBetween(-2, 0)).alias("s3"), F.count("*").over(w.rangeBetween(-500, 500)).alias("near"))


@query("SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20")
def sort_top(spark, sf_dir):
    return load(spark, sf_dir, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(20)


_E, _L = "SELECT user_id FROM events WHERE event_type = 'purchase'", "SELECT user_id FROM events WHERE event_type = 'view'"


def _users(spark, sf_dir, kind):
    return load(spark, sf_dir, "events").filter(F.col("event_type") == kind).select("user_id")


add("set_union", lambda s, d: _users(s, d, "purchase").unionByName(_users(s, d, "view")).distinct(), f"{_E} UNION {_L}")
add("set_intersect_all", lambda s, d: _users(s, d, "purchase").intersectAll(_users(s, d, "view")), f"{_E} INTERSECT ALL {_L}")
add("set_except_all", lambda s, d: _users(s, d, "view").exceptAll(_users(s, d, "purchase")), f"{_L} EXCEPT ALL {_E}")


@query("SELECT page_id, split_part(split_part(url, '://', 2), '/', 1) AS host, upper(substr(url, 1, 5)) AS head, length(url) AS len, levenshtein(substr(url, 1, 12), 'https://www.')::INT AS edits, md5(url) AS h, replace(url, 'example', 'site') AS moved FROM pages")
def fn_string(spark, sf_dir):
    u = F.col("url")
    return load(spark, sf_dir, "pages").select("page_id", F.split_part(F.split_part(u, F.lit("://"), F.lit(2)), F.lit("/"), F.lit(1)).alias("host"), F.upper(F.substring(u, 1, 5)).alias("head"), F.length(u).cast("long").alias("len"), F.levenshtein(F.substring(u, 1, 12), F.lit("https://www.")).alias("edits"), F.md5(u).alias("h"), F.replace(u, F.lit("example"), F.lit("site")).alias("moved"))


@query("SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS days, epoch_us(date_trunc('month', o_orderdate)) AS month_us FROM orders")
def fn_date(spark, sf_dir):
    d = F.col("o_orderdate")
    return load(spark, sf_dir, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.datediff(d.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.unix_micros(F.date_trunc("month", d).cast("timestamp")).alias("month_us"))


@query("SELECT c_custkey, abs(c_acctbal) AS a, floor(c_acctbal)::BIGINT AS f, ((c_custkey * 7) % 13 + 13) % 13 AS m, round(sqrt(abs(c_acctbal)), 6) AS r, greatest(c_custkey, 100) AS g FROM customer")
def fn_math(spark, sf_dir):
    c = load(spark, sf_dir, "customer")
    return c.select("c_custkey", F.abs("c_acctbal").alias("a"), F.floor("c_acctbal").alias("f"), F.pmod(F.col("c_custkey") * 7, F.lit(13)).cast("long").alias("m"), F.round(F.sqrt(F.abs("c_acctbal")), 6).alias("r"), F.greatest("c_custkey", F.lit(100)).cast("long").alias("g"))


@query("SELECT vec_id, len(embedding)::INT AS n, list_sum([(x > 0)::INT FOR x IN embedding])::BIGINT AS positive, round(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]), 6) AS norm2, embedding[3]::DOUBLE AS third FROM embeddings")
def fn_array(spark, sf_dir):
    from ..functions.vectors import norm2

    e = load(spark, sf_dir, "embeddings")
    return e.select("vec_id", F.size("embedding").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(norm2("embedding"), 6).alias("norm2"), F.element_at("embedding", 3).cast("double").alias("third"))


@query("SELECT doc_id, word, n FROM (SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest(string_split(text, ' ')) AS word FROM documents) GROUP BY 1, 2) WHERE n > 1")
def fn_map(spark, sf_dir):
    t = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", " ", -1)).alias("word"))
    # counted before they meet in a document's map
    bag = t.groupBy("doc_id", "word").agg(F.count("*").alias("n")).groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("word", "n"))).alias("m"))
    kept = bag.select("doc_id", F.map_filter("m", lambda k, v: v > 1).alias("m"))
    return kept.select("doc_id", F.explode(F.map_entries("m")).alias("e")).select("doc_id", F.col("e.key").alias("word"), F.col("e.value").alias("n"))


@query("SELECT event_id, (props::JSON ->> 'k')::BIGINT AS k FROM events")
def fn_json(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    return e.select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT event_id, (props::JSON ->> 'k')::BIGINT AS k FROM events")
def fn_variant(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"))


@query("SELECT doc_id FROM documents WHERE ('0x' || substr(md5('s:' || doc_id::VARCHAR), 1, 8))::BIGINT < floor(0.25 * 4294967296)")
def sample_hash(spark, sf_dir):
    return hash_sample(load(spark, sf_dir, "documents"), "doc_id", 0.25, "s").select("doc_id")


@query("SELECT min(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY md5(text)")
def dedup_text(spark, sf_dir):
    return load(spark, sf_dir, "documents").groupBy(F.md5("text").alias("h")).agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).select("doc_id", "copies")


# streams: the events replayed as files, with the last hours flushed by a far marker


def _stream(spark, sf_dir) -> DataFrame:
    e = load(spark, sf_dir, "events")
    end = spark.range(1).select(F.lit(-1).cast("long").alias("event_id"), F.lit("2099-01-01").cast("timestamp_ntz").alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("mark").alias("event_type"), F.lit(0.0).alias("value"), F.lit("{}").alias("props"))
    return T.replay(spark, e.unionByName(end))


def _us(c: str):
    return F.unix_micros(c).alias(f"{c}_us")


@query("SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS start_us, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return T.finish(T.tumbling(_stream(spark, sf_dir))).filter("event_type <> 'mark'").select(_us("start"), "event_type", "n")


@query("SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) - k * 3600000000 AS start_us, count(*) AS n, sum(floor(value * 100)::BIGINT)::BIGINT AS cents FROM events, (VALUES (0), (1)) AS t(k) GROUP BY 1")
def stream_sliding(spark, sf_dir):
    s = T.finish(T.sliding(_stream(spark, sf_dir)))
    return s.filter(F.col("start") < F.lit("2098-01-01").cast("timestamp")).select(_us("start"), "n", "cents")


@query("WITH g AS (SELECT user_id, ts, sum(CASE WHEN ts - prev < INTERVAL 6 HOUR THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events)) SELECT user_id, epoch_us(min(ts)) AS start_us, epoch_us(max(ts)) + 21600000000 AS stop_us, count(*) AS n FROM g GROUP BY user_id, s")
def stream_session(spark, sf_dir):
    return T.finish(T.sessions(_stream(spark, sf_dir))).filter("user_id >= 0").select("user_id", _us("start"), _us("stop"), "n")


@query("SELECT user_id, event_type FROM events GROUP BY 1, 2")
def stream_dedup(spark, sf_dir):
    s = _stream(spark, sf_dir).filter("user_id >= 0")
    return T.finish(T.dedup(s, ["user_id", "event_type"], "400 days")).select("user_id", "event_type")


@query("SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def stream_static_join(spark, sf_dir):
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return T.finish(T.static_join(_stream(spark, sf_dir), c, "user_id")).select("event_id", "c_mktsegment")


@query("SELECT v.user_id, v.event_id AS l_id, p.event_id AS r_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR")
def stream_interval_join(spark, sf_dir):
    s = _stream(spark, sf_dir)
    return T.finish(T.interval_join(s.filter("event_type = 'view'"), s.filter("event_type = 'purchase'"), "1 hour"))


@query()
def stream_late(spark, sf_dir):
    """Every 50th event moved back two hours: what a ten-minute watermark still counts."""
    e = load(spark, sf_dir, "events").withColumn("sent", F.col("ts"))
    e = e.withColumn("ts", F.when(F.col("event_id") % 50 == 0, F.col("ts") - F.expr("INTERVAL 2 HOURS")).otherwise(F.col("ts")))
    s = T.replay(spark, e, files=8, order="sent")
    return T.finish(T.tumbling(s, "1 hour", "10 minutes")).agg(F.sum("n").alias("counted"))


@query("SELECT user_id, event_id AS seq, row_number() OVER (PARTITION BY user_id, date_trunc('hour', ts) ORDER BY ts, event_id) <= 2 AS allowed FROM events")
def stream_rate_limit(spark, sf_dir):
    s = _stream(spark, sf_dir).filter("user_id >= 0").withColumnRenamed("event_id", "seq")
    return T.finish(T.rate_limit(s, 2))
