"""The answer engine around a search: requests, responses, traffic, caches, limits, arrivals."""

from __future__ import annotations

import hashlib
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.text import canonical_url
from ..functions.vectors import cosine, fix, top_k_per, usable
from ..sources.store import keep, spread
from .forest import _ROWS, Forest, _finish, rules_of
from .latent import fold_in
from .probe import route, search

REQUEST = "type int, info string"


def parse_requests(requests: DataFrame, column: str = "request") -> DataFrame:
    """JSON requests to columns: type (0 URL, 1 text, 2 vector), url (canonical), text, vec. Broken JSON gives type null."""
    r = requests.withColumn("r", F.from_json(column, REQUEST))
    kind, info = F.col("r.type"), F.col("r.info")
    return r.select(*requests.columns, kind.alias("type"), F.when(kind == 0, canonical_url(info)).alias("url"), F.when(kind == 1, info).alias("text"), F.when(kind == 2, F.from_json(info, "array<double>")).alias("vec")).drop(column)


def format_response(results: DataFrame, meta: DataFrame) -> DataFrame:
    """(query_id, response): a JSON list of title, similarity, page_url, timestamp, in rank order.

    results: (query_id, rank, point_id, score); meta: (point_id, title, url, ts).
    """
    one = F.struct("rank", F.struct(F.col("title"), F.round("score", 6).alias("similarity"), F.col("url").alias("page_url"), F.col("ts").cast("string").alias("timestamp")).alias("entry"))
    g = results.join(meta, "point_id", "left").groupBy("query_id").agg(F.array_sort(F.collect_list(one)).alias("x"))
    return g.select("query_id", F.to_json(F.transform("x", lambda e: e["entry"]), {"ignoreNullFields": "false"}).alias("response"))


def assign_replica(requests: DataFrame, replicas: int, order: str = "seq") -> DataFrame:
    """Round robin by the request's own number, which a stream has too."""
    return requests.withColumn("replica", F.pmod(F.col(order), F.lit(replicas)).cast("int"))


def zipf_pmf(spark: SparkSession, n: int, alpha: float) -> DataFrame:
    """(x, p): x^-alpha over its sum."""
    mass = F.pow(F.col("id").cast("double"), F.lit(-float(alpha)))
    rows = spark.range(1, n + 1)
    total = rows.agg(F.sum(mass)).first()[0]
    return rows.select(F.col("id").alias("x"), (mass / F.lit(total)).alias("p"))


def range_lookup(points: DataFrame, cdf: DataFrame, value: str, lo: str, hi: str, cell: float) -> DataFrame:
    """Rows of points with the cdf row whose [lo, hi) holds their value: an equi-join on cells, then the range."""
    grid = cdf.withColumn("cell", F.explode(F.sequence(F.floor(F.col(lo) / cell), F.floor(F.col(hi) / cell))))
    return points.withColumn("cell", F.floor(F.col(value) / cell)).join(grid, "cell").filter((F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi))).drop("cell")


def _before(sums: DataFrame) -> DataFrame:
    """(b, before): sum of n over the lower slices; there are at most 4096."""
    return sums.select("b", F.coalesce(F.sum("n").over(W.orderBy("b").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))


def _global_rank(df: DataFrame, hashed: str, order: list[str]) -> DataFrame:
    """Adds b, the first three hex digits of a digest, and x, the rank from 1 by ``order``: ranked in slices, never in one task."""
    cut = df.withColumn("b", F.substring(hashed, 1, 3))
    before = _before(cut.groupBy("b").agg(F.count("*").alias("n")))
    ranked = cut.withColumn("r", F.row_number().over(W.partitionBy("b").orderBy(*order)))
    return ranked.join(F.broadcast(before), "b").withColumn("x", F.col("before") + F.col("r")).drop("r", "before")


def zipf_requests(items: DataFrame, n_requests: int, alpha: float = 1.0, seed: int = 1) -> DataFrame:
    """(seq, item): draws from items (column item), whose popularity ranks follow a hash order. Exact integer weights floor(1e9 x^-alpha)."""
    spark = items.sparkSession
    ranked = _global_rank(items.withColumn("h", F.md5(F.concat(F.lit(f"{seed}:"), F.col("item").cast("string")))), "h", ["h", "item"])
    w = F.floor(F.lit(1e9) / F.col("x")) if alpha == 1.0 else F.floor(F.lit(1e9) * F.pow(F.col("x").cast("double"), F.lit(-float(alpha))))
    cell = ranked.withColumn("w", w.cast("long"))
    own = F.sum("w").over(W.partitionBy("b").orderBy("x").rowsBetween(W.unboundedPreceding, 0))
    cum = cell.withColumn("own", own).join(F.broadcast(_before(cell.groupBy("b").agg(F.sum("w").alias("n")))), "b")
    cdf = cum.select("item", (F.col("before") + F.col("own") - F.col("w")).alias("lo"), (F.col("before") + F.col("own")).alias("hi"))
    total = cdf.agg(F.max("hi")).first()[0] or 0
    u = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("id").cast("string"))), 1, 8), 16, 10).cast("long")
    draws = spark.range(n_requests).select(F.col("id").alias("seq"), F.floor(u.cast("decimal(38,0)") * F.lit(total) / F.lit(1 << 32)).cast("long").alias("at"))
    return range_lookup(draws, cdf, "at", "lo", "hi", max(1, total // 256)).select("seq", "item")


def reuse_distance(trace: DataFrame, page: str = "page") -> DataFrame:
    """(seq, page, distance): distinct pages since the page's last touch, null for the first. LRU of capacity c hits iff distance < c.

    A touch is counted only at the page's last occurrence before the next one, so distinct pages are touches whose next use comes later.
    """
    w = W.partitionBy(page).orderBy("seq")
    t = trace.select("seq", page).withColumn("before", F.lag("seq").over(w)).withColumn("after", F.lead("seq").over(w))
    inner = t.select(F.col("seq").alias("s2"), F.coalesce("after", F.lit(1 << 60)).alias("a2"))
    asked = t.filter(F.col("before").isNotNull())
    met = asked.join(inner, (F.col("s2") > F.col("before")) & (F.col("s2") < F.col("seq")) & (F.col("a2") > F.col("seq")))
    d = met.groupBy("seq").agg(F.count("*").alias("d"))
    return t.select("seq", page, "before").join(d, "seq", "left").select("seq", page, F.when(F.col("before").isNotNull(), F.coalesce("d", F.lit(0))).alias("distance"))


def simulate_cache(trace: DataFrame, capacities: list[int], page: str = "page") -> DataFrame:
    """(capacity, hits, requests) of an exact LRU cache, one ordered pass per trace key; the trace of one server is one list."""

    def run(group: pa.Table) -> pa.Table:
        seq = np.argsort(group.column("seq").to_numpy(), kind="stable")
        pages = np.asarray(group.column("page").to_pylist(), object)[seq]
        tree = np.zeros(len(pages) + 2, np.int64)
        last: dict = {}
        hist = np.zeros(len(pages) + 1, np.int64)

        def move(i: int, by: int) -> None:
            i += 1
            while i < len(tree):
                tree[i] += by
                i += i & -i

        def upto(i: int) -> int:
            s, i = 0, i + 1
            while i > 0:
                s += tree[i]
                i -= i & -i
            return s

        for i, p in enumerate(pages):
            if p in last:
                hist[upto(i - 1) - upto(last[p])] += 1
                move(last[p], -1)
            move(i, 1)
            last[p] = i
        below = np.concatenate(([0], np.cumsum(hist)))
        return pa.table({"capacity": pa.array(capacities, pa.int64()), "hits": pa.array([int(below[min(c, len(hist))]) for c in capacities], pa.int64()), "requests": pa.array([len(pages)] * len(capacities), pa.int64())})

    return trace.select("seq", F.col(page).alias("page"), F.lit(0).alias("server")).groupBy("server").applyInArrow(run, "capacity long, hits long, requests long")


def page_trace(requests: DataFrame, routed: DataFrame) -> DataFrame:
    """(seq, page): leaves touched by requests in order; requests (seq, item), routed by item."""
    r = requests.join(routed.select(F.col("query_id").alias("item"), "tree_id", "leaf_id"), "item")
    order = F.row_number().over(W.partitionBy("seq").orderBy("tree_id"))
    return r.withColumn("n", order).select((F.col("seq") * 1024 + F.col("n")).alias("seq"), F.concat_ws(":", "tree_id", "leaf_id").alias("page"))


def locality_report(requests: DataFrame, top: int = 10) -> DataFrame:
    """(requests, items, top_share, repeat_share): how much the most popular items take, and immediate repeats of a user."""
    per = requests.groupBy("item").agg(F.count("*").alias("n"))
    ranked = top_k_per(per.withColumn("one", F.lit(1)), ["one"], [F.desc("n"), F.asc("item")], top).agg(F.sum("n").alias("top_n"))
    again = requests.withColumn("again", (F.lag("item").over(W.partitionBy("user_id").orderBy("seq")) == F.col("item")).cast("int"))
    total = again.agg(F.count("*").alias("requests"), F.count_distinct("item").alias("items"), F.sum(F.coalesce("again", F.lit(0))).alias("repeats"))
    return total.crossJoin(ranked).select("requests", "items", (F.col("top_n") / F.col("requests")).alias("top_share"), (F.col("repeats") / F.col("requests")).alias("repeat_share"))


def rate_limit(requests: DataFrame, most: int, window: str = "1 hour", user: str = "user_id", ts: str = "ts", order: str = "seq") -> DataFrame:
    """Requests with ``allowed``: the first ``most`` of each user and window."""
    w = W.partitionBy(user, F.window(ts, window)).orderBy(ts, order)
    return requests.withColumn("allowed", F.row_number().over(w) <= most)


def result_cache(requests: DataFrame, ttl_seconds: int, item: str = "item", ts: str = "ts", order: str = "seq") -> DataFrame:
    """Requests with ``hit``: the same item was asked within the time to live."""
    before = F.lag(ts).over(W.partitionBy(item).orderBy(ts, order))
    return requests.withColumn("hit", F.coalesce(F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(before.cast("timestamp")) <= ttl_seconds * 1_000_000, F.lit(False)))


def redact(requests: DataFrame, salt: str, drop: tuple[str, ...] = (), user: str = "user_id") -> DataFrame:
    """User ids as salted digests; named columns dropped."""
    return requests.withColumn(user, F.sha2(F.concat(F.lit(salt), F.col(user).cast("string")), 256)).drop(*drop)


def personalize(results: DataFrame, history: DataFrame, points: DataFrame, half_life_days: float = 7.0, weight: float = 0.3) -> DataFrame:
    """Results re-ranked by a user's decayed centroid: score (1 - weight) plus cosine to it times weight.

    results: (user_id, query_id, rank, point_id, score); history: (user_id, point_id, age_days).
    """
    decay = F.exp(F.lit(-np.log(2.0) / half_life_days) * F.col("age_days"))
    h = history.join(points, "point_id").select("user_id", decay.alias("w"), F.posexplode("v").alias("k", "x"))
    mean = h.groupBy("user_id", "k").agg((F.sum(F.col("w") * F.col("x")) / F.sum("w")).alias("x"))
    centre = mean.groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("k", "x"))).alias("c")).select("user_id", F.transform("c", lambda e: e["x"]).alias("c"))
    scored = results.join(centre, "user_id", "left").join(points, "point_id")
    own = F.coalesce(cosine(F.col("v"), F.col("c")), F.lit(0.0))
    scored = scored.select("user_id", "query_id", "point_id", F.round(F.col("score") * (1 - weight) + own * weight, 6).alias("score"))
    return top_k_per(scored, ["user_id", "query_id"], [F.desc("score"), F.asc("point_id")], 1 << 30)


def append_points(forest: Forest, points: DataFrame, new: DataFrame) -> Forest:
    """The forest with ``new`` (point_id, v) in the leaves they reach. Leaves over the limit split locally; other leaves and all old splits stay.

    ``points``: the vectors of indexed points, read only for overflowing leaves.
    """


    came = route(forest, new.withColumnRenamed("point_id", "query_id")).select("tree_id", "leaf_id", F.col("query_id").alias("point_id"), "proj_fx")
    members = forest.members.unionByName(came)
    sizes = members.groupBy("tree_id", "leaf_id").agg(F.count("*").alias("n"))
    nodes = forest.nodes.join(sizes.withColumnRenamed("leaf_id", "node_id").withColumnRenamed("n", "now"), ["tree_id", "node_id"], "left")
    nodes = nodes.withColumn("n", F.coalesce("now", "n")).drop("now")
    touched = came.select("tree_id", "leaf_id").distinct()
    over = sizes.join(touched, ["tree_id", "leaf_id"], "left_semi").filter(F.col("n") > forest.max_leaf).select("tree_id", "leaf_id")
    vectors = points.unionByName(new)
    group = members.join(over, ["tree_id", "leaf_id"], "left_semi").join(vectors, "point_id").join(F.broadcast(forest.trees), "tree_id")
    group = group.select("point_id", "v", "tree_id", "seed", F.col("leaf_id").alias("node"), F.col("proj_fx").alias("proj"))
    built = group.groupBy("tree_id", "node").applyInArrow(_finish(rules_of(forest), forest.max_leaf, forest.max_depth), _ROWS)
    gone = over.withColumnRenamed("leaf_id", "node_id")
    new_nodes = built.filter(F.col("point_id").isNull()).select(*Forest.NODE_COLUMNS)
    new_members = built.filter(F.col("point_id").isNotNull()).select("tree_id", F.col("node_id").alias("leaf_id"), "point_id", "proj_fx")
    return replace(forest, nodes=nodes.join(gone, ["tree_id", "node_id"], "left_anti").select(*Forest.NODE_COLUMNS).unionByName(new_nodes), members=members.join(over, ["tree_id", "leaf_id"], "left_anti").unionByName(new_members))


def model_id(*parts: object) -> str:
    return hashlib.sha256(repr(parts).encode()).hexdigest()[:16]


def answer(requests: DataFrame, model, forest: Forest, points: DataFrame, meta: DataFrame, pages: DataFrame | None = None, k: int = 10, space: str = "original") -> DataFrame:
    """(query_id, response): requests (query_id, request) to JSON lists; the same on a batch and on each micro-batch.

    Text is folded into the latent space, a URL stands for the text of its page
    (``pages``: url canonical, body), a vector is taken as it is. Requests that
    match nothing get no row. meta: (point_id, title, url, ts).
    """
    r = parse_requests(requests)
    text = r.filter("type = 1").select("query_id", "text")
    if pages is not None:
        named = r.filter("type = 0").select("query_id", "url").join(pages.select("url", F.col("body").alias("text")), "url")
        text = text.unionByName(named.select("query_id", "text"))
    vec = fix_rows(r.filter("type = 2").select("query_id", "vec"))
    if model is not None:
        vec = vec.unionByName(fix_rows(fold_in(model, text, doc_id="query_id").withColumnRenamed("doc_id", "query_id")))
    # read for the walk and again for the scores; the walk of 64 trees is worth every core
    res = search(forest, spread(keep(vec)), k, space=space, points=points, exclude_self=False)
    return format_response(res, meta)


def fix_rows(vectors: DataFrame) -> DataFrame:
    """(query_id, v) of usable vectors."""
    return vectors.filter(usable("vec")).select("query_id", fix("vec").alias("v"))
