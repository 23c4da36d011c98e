"""Queries on the cleaning stage and the latent builder, over ``documents``, ``pages`` and the basket tables."""

from __future__ import annotations


from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import ACCENTED, PLAIN, STOP_WORDS, WIDE, ngrams, tokens, fold_accents
from ..operators import baselines as B
from ..operators import clean as C
from ..operators import latent as L
from ..operators import metrics as M
from ..sources.store import discard, keep, load, spread, table
from .catalog import query


def docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spread(load(spark, sf_dir, "documents").select("doc_id", "text"))


def _fold(c: str) -> str:
    out = f"translate(lower({c}), '{ACCENTED}', '{PLAIN}')"
    for a, b in WIDE.items():
        out = f"replace({out}, '{a}', '{b}')"
    return out


_TOK = f"tok AS MATERIALIZED (SELECT doc_id, regexp_extract_all({_fold('text')}, '[a-z0-9]+') AS t FROM documents)"
_TC = _TOK + ", tc AS MATERIALIZED (SELECT doc_id, term, count(*) AS tf FROM (SELECT doc_id, unnest(t) AS term FROM tok) GROUP BY 1, 2)"
_DF = _TC + ", freq AS MATERIALIZED (SELECT term, count(*) AS df, sum(tf)::BIGINT AS total FROM tc GROUP BY 1), m AS (SELECT count(*) AS n FROM documents)"


def _vocab(cap: int = 100_000, by: str = "df") -> str:
    return _DF + f", vocab AS MATERIALIZED (SELECT term, df, total, (row_number() OVER (ORDER BY {by} DESC, term) - 1)::INT AS feature_id FROM freq, m WHERE df >= 20 AND df <= 0.4::DOUBLE * n QUALIFY row_number() OVER (ORDER BY {by} DESC, term) <= {cap})"


_W = _vocab() + ", w AS MATERIALIZED (SELECT doc_id, feature_id, tf::DOUBLE * ln(n::DOUBLE / df) AS weight FROM tc JOIN vocab USING (term), m)"
_U = _W + ", u AS MATERIALIZED (SELECT doc_id, feature_id, weight / sqrt(sum(weight * weight) OVER (PARTITION BY doc_id)) AS weight FROM w)"


@query("SELECT 'documents' AS corpus, count(*) AS entries, sum(strlen(text))::BIGINT AS raw_bytes, round(avg(len(regexp_extract_all(text, '[^ \\t\\n\\r]+'))), 6) AS mean_words FROM documents UNION ALL SELECT 'pages', count(*), sum(strlen(html))::BIGINT, round(avg(len(regexp_extract_all(html, '[^ \\t\\n\\r]+'))), 6) FROM pages")
def corpus_stats(spark, sf_dir):
    return M.corpus_stats(docs(spark, sf_dir), "text", "documents").union(M.corpus_stats(load(spark, sf_dir, "pages"), "html", "pages"))


def _strip(c: str) -> str:
    s = rf"regexp_replace({c}, '(?is)<!--.*?(?:-->|\z)|<script\b.*?(?:</script\s*>|\z)|<style\b.*?(?:</style\s*>|\z)', ' ', 'g')"
    s = rf"regexp_replace({s}, '<[a-zA-Z/!?][^>]*>', ' ', 'g')"
    for name, char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "''"), ("&amp;", "&")):
        s = f"replace({s}, '{name}', '{char}')"
    return rf"trim(regexp_replace({s}, '[ \t\r\n]+', ' ', 'g'))"


_TITLE = r"trim(regexp_replace(regexp_extract(html, '(?is)<title[^>]*>(.*?)</title', 1), '[ \t\r\n]+', ' ', 'g'))"


@query(f"SELECT page_id, url, {_TITLE} AS title, md5({_strip('html')}) AS body_md5, length({_strip('html')}) AS body_chars FROM pages")
def page_meta(spark, sf_dir):
    return C.page_meta(load(spark, sf_dir, "pages")).select("page_id", "url", "title", F.md5("body").alias("body_md5"), F.length("body").cast("long").alias("body_chars"))


_URL = r"regexp_replace(regexp_replace(regexp_replace(regexp_replace(trim(url), '#.*$', ''), '([?&])ref=[^&]*', '\1', 'g'), '[?&]+$', ''), '/+$', '')"


@query(rf"WITH u AS (SELECT page_id, {_URL} AS u FROM pages), c AS (SELECT page_id, lower(regexp_extract(u, '^([a-zA-Z]+://[^/?]*)', 1)) || substr(u, length(regexp_extract(u, '^([a-zA-Z]+://[^/?]*)', 1)) + 1) AS url FROM u) SELECT min(page_id) AS page_id, url, 'news' AS corpus FROM c GROUP BY url")
def ingested_pages(spark, sf_dir):
    return C.ingest_pages(spark, sf_dir).select("page_id", "url", "corpus")


@query("WITH " + _TC + " SELECT * FROM tc")
def token_counts(spark, sf_dir):
    return C.term_counts(docs(spark, sf_dir))


@query("WITH " + _TOK + " SELECT doc_id, len(t)::INT AS n_tokens, len(list_filter(t, lambda x: x NOT IN (" + ", ".join(f"'{w}'" for w in STOP_WORDS["en"]) + ")))::INT AS n_kept FROM tok")
def stop_words_dropped(spark, sf_dir):
    from ..functions.text import drop_stopwords

    t = docs(spark, sf_dir).select("doc_id", tokens(fold_accents(F.col("text"))).alias("t"))
    return t.select("doc_id", F.size("t").alias("n_tokens"), F.size(drop_stopwords(F.col("t"), STOP_WORDS["en"])).alias("n_kept"))


@query("WITH " + _DF + " SELECT * FROM freq")
def doc_frequency(spark, sf_dir):
    return C.doc_freq(C.term_counts(docs(spark, sf_dir)))


@query("WITH " + _vocab() + " SELECT * FROM vocab")
def vocab_pruned(spark, sf_dir):
    d = docs(spark, sf_dir)
    return C.build_vocab(C.term_counts(d), d.count())


@query("WITH " + _vocab(100) + " SELECT * FROM vocab")
def vocab_cap100(spark, sf_dir):
    d = docs(spark, sf_dir)
    return C.build_vocab(C.term_counts(d), d.count(), cap=100)


@query("WITH " + _vocab(100, "total") + " SELECT * FROM vocab")
def vocab_by_total(spark, sf_dir):
    d = docs(spark, sf_dir)
    return C.build_vocab(C.term_counts(d), d.count(), cap=100, by="tf")


@query("WITH " + _TOK + ", g AS (SELECT doc_id, unnest([t[i] || ' ' || t[i + 1] FOR i IN range(1, len(t))]) AS term FROM tok) SELECT term, count(*) AS total, count(DISTINCT doc_id) AS df FROM g GROUP BY 1 HAVING count(DISTINCT doc_id) >= 20")
def bigram_counts(spark, sf_dir):
    c = C.term_counts(docs(spark, sf_dir), n=2)
    return C.doc_freq(c).filter("df >= 20").select("term", "total", "df")


@query("WITH " + _TOK + ", g AS (SELECT n, unnest([array_to_string(t[i:i + n - 1], ' ') FOR i IN range(1, len(t) - n + 2)]) AS term FROM tok, (SELECT unnest(range(1, 6)) AS n)) SELECT n::INT AS n, count(*) AS total, count(DISTINCT term) AS terms FROM g GROUP BY 1")
def ngram_totals(spark, sf_dir):
    t = docs(spark, sf_dir).select(tokens(fold_accents(F.col("text"))).alias("t"))
    parts = [t.select(F.lit(n).alias("n"), F.explode_outer(ngrams(F.col("t"), n)).alias("term")).filter(F.col("term").isNotNull()) for n in range(1, 6)]
    every = parts[0]
    for p in parts[1:]:
        every = every.union(p)
    return every.groupBy("n").agg(F.count("*").alias("total"), F.count_distinct("term").alias("terms"))


def _weights(spark, sf_dir, scheme: str = "tfidf", **more) -> tuple[DataFrame, DataFrame, int]:
    d = docs(spark, sf_dir)
    n = d.count()
    tc = keep(C.term_counts(d))
    vocab = keep(C.build_vocab(tc, n))
    return C.weight(tc, vocab, n, scheme, **more), vocab, n


@query("WITH " + _vocab() + " SELECT doc_id, feature_id, tf::DOUBLE AS weight FROM tc JOIN vocab USING (term)")
def tf_weights(spark, sf_dir):
    return _weights(spark, sf_dir, "tf")[0]


@query("WITH " + _W + " SELECT doc_id, feature_id, round(weight, 6) AS weight FROM w")
def tfidf_weights(spark, sf_dir):
    return _weights(spark, sf_dir)[0].withColumn("weight", F.round("weight", 6))


@query("WITH " + _vocab() + " SELECT doc_id, feature_id, round((ln(tf::DOUBLE) + 1) * (ln((1.0::DOUBLE + n) / (df + 1)) + 1), 6) AS weight FROM tc JOIN vocab USING (term), m")
def tfidf_smooth(spark, sf_dir):
    return _weights(spark, sf_dir, idf="smooth", log_tf=True)[0].withColumn("weight", F.round("weight", 6))


@query("WITH " + _U + " SELECT doc_id, feature_id, round(weight, 6) AS weight FROM u")
def unit_rows(spark, sf_dir):
    return C.unit_rows(_weights(spark, sf_dir)[0]).withColumn("weight", F.round("weight", 6))


@query("WITH " + _vocab() + " SELECT doc_id, count(*)::INT AS width, string_agg(feature_id::VARCHAR || ':' || tf::VARCHAR, ',' ORDER BY feature_id) AS cells FROM tc JOIN vocab USING (term) GROUP BY 1")
def packed_rows(spark, sf_dir):
    p = C.pack_rows(_weights(spark, sf_dir, "tf")[0])
    cells = F.zip_with("idx", "val", lambda i, v: F.concat_ws(":", i.cast("string"), v.cast("long").cast("string")))
    return p.select("doc_id", F.size("idx").alias("width"), F.array_join(cells, ",").alias("cells"))


@query("WITH " + _vocab() + " SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM tc JOIN vocab USING (term))")
def empty_docs(spark, sf_dir):
    return C.empty_docs(docs(spark, sf_dir), _weights(spark, sf_dir, "tf")[0])


@query("WITH " + _vocab(60) + ", a AS (SELECT doc_id, feature_id, tf FROM tc JOIN vocab USING (term)) SELECT x.feature_id AS i, y.feature_id AS j, sum(x.tf * y.tf)::DOUBLE AS v FROM a x JOIN a y USING (doc_id) WHERE x.feature_id <= y.feature_id GROUP BY 1, 2")
def gram_long_top(spark, sf_dir):
    d = docs(spark, sf_dir)
    tc = keep(C.term_counts(d))
    return L.gram_long(C.weight(tc, C.build_vocab(tc, d.count(), cap=60), 1, "tf"))


_BASKET = "a AS MATERIALIZED (SELECT o_custkey AS doc_id, (l_partkey % 50)::INT AS feature_id, sum(l_quantity) AS weight FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2)"


@query("WITH " + _BASKET + " SELECT x.feature_id AS i, y.feature_id AS j, sum(x.weight * y.weight) AS v FROM a x JOIN a y USING (doc_id) WHERE x.feature_id <= y.feature_id GROUP BY 1, 2")
def gram_basket(spark, sf_dir):
    return L.gram_long(_basket(spark, sf_dir))


def _basket(spark, sf_dir) -> DataFrame:
    """Customers as documents, part classes as terms, quantities as counts."""
    li, o = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders")
    met = li.join(o, li["l_orderkey"] == o["o_orderkey"])
    return met.groupBy(F.col("o_custkey").alias("doc_id"), (F.col("l_partkey") % 50).cast("int").alias("feature_id")).agg(F.sum("l_quantity").alias("weight"))


def latent(spark: SparkSession, sf_dir: str, rank: int = 32, **more):
    """(packed rows, model) of the documents."""
    d = docs(spark, sf_dir)
    n = d.count()
    tc = table(C.term_counts(d))  # the largest intermediate: as columns, and only until the rows are packed
    vocab = keep(C.build_vocab(tc, n))
    a = keep(C.pack_rows(C.unit_rows(C.weight(tc, vocab, n))))
    discard(tc)
    return a, L.fit_latent(a, vocab.count(), rank, vocab=vocab, n_docs=n, **more)


def _table(spark, name: str, values) -> DataFrame:
    return spark.createDataFrame([(i, round(float(v), 6)) for i, v in enumerate(values)], f"place int, {name} double")


@query()
def latent_singular_values(spark, sf_dir):
    return _table(spark, "sigma", latent(spark, sf_dir)[1].sigma)


@query()
def latent_sketch(spark, sf_dir):
    return _table(spark, "sigma", latent(spark, sf_dir, mode="sketch")[1].sigma)


@query()
def latent_colspace(spark, sf_dir):
    return _table(spark, "sigma", latent(spark, sf_dir, mode="colspace")[1].sigma)


def _against_first(vectors: DataFrame, rows: DataFrame) -> DataFrame:
    """(doc_id, dim, length, cosine): cosine with the vector of the smallest document id; no turn of the latent space changes it."""
    first = rows.orderBy("doc_id").limit(1).select(F.col("vec").alias("first"))
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda s, t: s + t)
    out = vectors.join(F.broadcast(first))
    return out.select("doc_id", F.size("vec").alias("dim"), F.round(F.sqrt(dot("vec", "vec")), 4).alias("length"), F.round(dot("vec", "first"), 3).alias("cosine"))


@query()
def latent_vectors(spark, sf_dir):
    a, model = latent(spark, sf_dir)
    vec = model.transform(a)
    return _against_first(vec, vec)


@query()
def latent_fold_in(spark, sf_dir):
    a, model = latent(spark, sf_dir)
    b = load(spark, sf_dir, "benchmark").withColumnRenamed("item_id", "doc_id")
    return _against_first(L.fold_in(model, b), model.transform(a))


@query()
def lowrank_error(spark, sf_dir):
    w, vocab, _ = _weights(spark, sf_dir)
    a, n = keep(C.pack_rows(C.unit_rows(w))), vocab.count()
    return spark.createDataFrame([(r, round(L.lowrank_error(a, L.thin(a, n, r, 0)), 6)) for r in (8, 32, 64)], "rank int, error double")


@query()
def rank_revealed(spark, sf_dir):
    w, vocab, _ = _weights(spark, sf_dir)
    a, n = keep(C.pack_rows(C.unit_rows(w))), vocab.count()
    return spark.createDataFrame([(t, int(L.thin(a, n, 60, 0, tol=t).shape[1])) for t in (0.0, 0.1, 0.3)], "tol double, rank int")


@query()
def mllib_singular_values(spark, sf_dir):
    a = C.pack_rows(_basket(spark, sf_dir))
    return _table(spark, "sigma", B.mllib_svd(a, 50, 8)[0])


_TFIDF = _U + ", s AS (SELECT q.doc_id AS query_id, d.doc_id AS point_id, round(sum(q.weight * d.weight), 6) AS score FROM u q JOIN u d USING (feature_id) WHERE q.doc_id % 20 = 0 AND q.doc_id <> d.doc_id GROUP BY 1, 2) SELECT query_id, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, point_id))::INT AS rank, point_id, score FROM s QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, point_id) <= 10"


@query("WITH " + _TFIDF)
def tfidf_knn(spark, sf_dir):
    u = C.unit_rows(_weights(spark, sf_dir)[0])
    return B.tfidf_knn(u, u.select("doc_id").filter("doc_id % 20 = 0"), 10)


