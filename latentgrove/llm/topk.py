"""Exact top-k by inner product with a three-phase uniform threshold.

A vector's components are dealt into ``lists`` blocks of dimensions, a row each;
for one query, a block's rows are a list of all vectors by partial score, and a
score is the sum over the lists.

1. Every task reports the k best entries of each list among its rows. The whole
   scores of the vectors that top a list are looked up; the k-th best of them is
   a lower bound of the final k-th score.
2. Uniform cutoff: a vector whose partial scores are all below the bound divided
   by the number of lists can't reach the bound. The cutoffs are broadcast, and
   the tasks collect the entries at or above them, no others.
3. A collected vector whose known parts, with the cutoff for each unknown one,
   stay below the bound is dropped. Of the others the missing parts, and only
   these, are looked up and added, and the k best win.

Queries go in blocks of ``block`` vectors, which bounds what is broadcast.
Products are exact integers: as float64 below 2^53, as longs below 2^62, as
Python integers and decimals beyond.

Defined results: vectors that are null, empty or hold null or non-finite
components take no part; a query meets only vectors of its own dimension; equal
scores rank by smaller id, then as repeated rows, each of which counts; rows of
the query's own id are no candidates; of queries with one id the least vector
counts; components beyond the long range become its ends, parts of a score
beyond 10^37 become 10^37, scores beyond the long range rank by their value and
are given as its ends; an empty table
gives no row; other columns take no part.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

BLOCK = 2048
_LONG = (-(2**63), 2**63 - 1)


def whole(col: str, scale: int = 1024) -> F.Column:
    """floor(scale * x) of each component as longs."""
    ends = (float(_LONG[0]), 9.223372036854775e18)
    return F.transform(col, lambda x: F.floor(F.greatest(F.least(x.cast("double") * F.lit(float(scale)), F.lit(ends[1])), F.lit(ends[0]))).cast("long"))


def usable(col: str) -> F.Column:
    fine = F.forall(col, lambda x: F.coalesce(~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))), F.lit(False)))
    return F.coalesce((F.size(col) > 0) & fine, F.lit(False))


def products(m: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Exact inner products of rows of longs: (rows of m) x (rows of q)."""
    most = np.abs(m.astype(np.float64)).max(initial=0) * np.abs(q.astype(np.float64)).max(initial=0) * max(1, m.shape[1])
    if most < 2**53:
        return (m.astype(np.float64) @ q.T.astype(np.float64)).astype(np.int64)
    if most < 2**62:
        return m @ q.T
    return np.clip(m.astype(object) @ q.T.astype(object), -(10**37), 10**37)


class _Asked:
    """A block of queries, by dimension and list."""

    def __init__(self, queries: list[tuple[int, np.ndarray]], lists: int):
        self.by: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for dim in {len(v) for _, v in queries}:
            own = [(i, v) for i, v in queries if len(v) == dim]
            self.by[dim] = np.array([i for i, _ in own], np.int64), np.array([v for _, v in own], np.int64)
        self.lists = lists

    def part(self, dim: int, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids, and the components of list n."""
        ids, q = self.by.get(dim, (np.zeros(0, np.int64), np.zeros((0, dim), np.int64)))
        m = min(self.lists, dim)
        return ids, q[:, n * dim // m : (n + 1) * dim // m]


_ENTRY = ["query_id", "list", "vec_id", "h", "part"]


def _groups(batch: pa.RecordBatch):
    """(dim, list, ids, row hashes, matrix) of a batch of list rows (vec_id, h, dim, list, block)."""
    ids, h, dim, n = (batch.column(c).to_numpy() for c in range(4))
    for d, j in {*zip(dim.tolist(), n.tolist(), strict=True)}:
        at = np.flatnonzero((dim == d) & (n == j))
        yield d, j, ids[at], h[at], np.asarray(batch.column(4).take(pa.array(at)).flatten()).reshape(len(at), -1)


def _entries(found: list, kind: pa.DataType) -> pa.RecordBatch:
    cols = [np.concatenate(c) if len(c) else [] for c in (list(zip(*found, strict=True)) or [[]] * 5)]
    types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), kind]
    return pa.RecordBatch.from_arrays([pa.array(c.tolist() if getattr(c, "dtype", None) == object else c, t) for c, t in zip(cols, types, strict=True)], _ENTRY)


def _local(asked: _Asked, k: int, kind: pa.DataType):
    """Phase 1: the k best entries of each query in each list, of a batch."""

    def run(batches):
        for batch in batches:
            found = []
            for dim, n, ids, h, m in _groups(batch):
                qids, q = asked.part(dim, n)
                score = products(m, q)
                for c, qid in enumerate(qids):
                    at = np.flatnonzero(ids != qid)
                    at = at[np.lexsort((ids[at], -score[at, c]))[:k]] if len(at) <= 4 * k else at[np.argpartition(-score[at, c], k - 1)[:k]]
                    found.append((np.full(len(at), qid), np.full(len(at), n), ids[at], h[at], score[at, c]))
            yield _entries(found, kind)

    return run


def _above(asked: _Asked, cut: dict[int, int], kind: pa.DataType):
    """Phase 2: the entries at or above a query's cutoff."""

    def run(batches):
        for batch in batches:
            found = []
            for dim, n, ids, h, m in _groups(batch):
                qids, q = asked.part(dim, n)
                if not len(qids):
                    continue
                score = products(m, q)
                least = np.array([cut.get(int(i), -(10**38)) for i in qids], object)
                if score.dtype != object:
                    least = np.clip(least, *_LONG).astype(np.int64)
                row, col = np.nonzero((score >= least) & (ids[:, None] != qids))
                found.append((qids[col], np.full(len(row), n), ids[row], h[row], score[row, col]))
            yield _entries(found, kind)

    return run


def _missing(asked: _Asked, kind: pa.DataType):
    """Parts of (query_id, vec_id, h, dim, list, block) rows."""
    names = {int(i): (dim, c) for dim, (ids, _) in asked.by.items() for c, i in enumerate(ids)}

    def run(batches):
        for batch in batches:
            found = []
            qid, ids, h = (batch.column(c).to_numpy() for c in range(3))
            for dim, n, at, _, m in _groups(pa.RecordBatch.from_arrays([pa.array(np.arange(batch.num_rows)), batch.column(2), *batch.columns[3:]], ["at", "h", "dim", "list", "block"])):
                own = asked.part(dim, n)[1][[names[int(i)][1] for i in qid[at]]]
                big = np.abs(m.astype(np.float64)).max(initial=0) * np.abs(own.astype(np.float64)).max(initial=0) * max(1, m.shape[1]) >= 2**62
                part = np.clip((m.astype(object) * own.astype(object)).sum(1), -(10**37), 10**37) if big else (m * own).sum(1)
                found.append((qid[at], np.full(len(at), n), ids[at], h[at], part))
            yield _entries(found, kind)

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 10, lists: int = 2, block: int = BLOCK, vec_id: str = "vec_id", embedding: str = "embedding", counts: dict | None = None) -> DataFrame:
    """(query_id long, rank int, vec_id long, score long): the k highest integer inner products of each query.

    ``queries`` has the columns of ``vectors``. ``counts`` gets how many entries the lists have (all), were
    collected in phase 2 (collected) and looked up in phase 3 (looked_up), at the price of counting them.
    """
    spark = vectors.sparkSession
    fit = lambda df: df.filter(F.col(vec_id).isNotNull() & usable(embedding)).select(F.col(vec_id).cast("long").alias("vec_id"), whole(embedding).alias("v"))
    rows, asked = fit(vectors), fit(queries).groupBy("vec_id").agg(F.min("v").alias("v"))
    most = lambda df: df.agg(F.max(F.greatest(F.array_max("v").cast("double"), -F.array_min("v").cast("double"))), F.max(F.size("v")), F.count("*")).first()
    (high, dim, n_rows), (q_high, _, n) = most(rows), most(asked)
    wide = n > 0 and n_rows > 0 and high * q_high * dim >= 2**61
    kind, name = (pa.decimal128(38, 0), "decimal(38,0)") if wide else (pa.int64(), "bigint")
    schema = f"query_id bigint, list int, vec_id bigint, h bigint, part {name}"
    m = F.least(F.lit(lists), F.size("v"))
    edge = lambda j: F.floor(j * F.size("v") / m).cast("int")
    cells = F.transform(F.sequence(F.lit(0), m - 1), lambda j: F.struct(j.alias("list"), F.slice("v", edge(j) + 1, edge(j + 1) - edge(j)).alias("block")))
    listed = rows.select("vec_id", F.xxhash64("v").alias("h"), F.size("v").alias("dim"), F.inline(cells))
    out, tally = None, {"all": 0, "collected": 0, "looked_up": 0}
    blocks = max(1, -(-n // block))
    for b in range(blocks):
        # two keys: a block may differ from its mean size
        part = asked if blocks == 1 else asked.filter(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b)
        mine = [(r[0], np.array(r[1], np.int64)) for r in part.collect()]  # about ``block`` vectors
        if not mine:
            continue
        own = _Asked(mine, lists)
        look = lambda wanted: wanted.join(listed, ["vec_id", "h", "list"]).select("query_id", "vec_id", "h", "dim", "list", "block").mapInArrow(_missing(own, kind), schema)  # noqa: E731, B023
        every = F.explode(F.sequence(F.lit(0), F.lit(lists - 1))).alias("list")
        # 1: tops of the lists, their whole scores, the bound
        place = F.row_number().over(W.partitionBy("query_id", "list").orderBy(F.desc("part"), "vec_id"))
        tops = listed.mapInArrow(_local(own, k, kind), schema).withColumn("n", place).filter(F.col("n") <= k)
        tops = F.broadcast(tops.select("query_id", "vec_id", "h").distinct().select("*", every))  # k of each list and query of the block at most, times the lists
        seen = look(tops).groupBy("query_id", "vec_id", "h", "list").agg(F.max("part").alias("part")).groupBy("query_id", "vec_id", "h").agg(F.sum("part").alias("s"))
        kth = seen.withColumn("n", F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("s")))).filter(F.col("n") == k)
        dims = {i: min(lists, len(v)) for i, v in mine}
        bound = {r[0]: int(r[1]) for r in kth.select("query_id", "s").collect()}  # a number for each query of the block
        cut = {i: -((-s) // dims[i]) for i, s in bound.items()}
        # 2: entries at or above the cutoffs
        got = listed.mapInArrow(_above(own, cut, kind), schema)
        known = got.groupBy("query_id", "vec_id", "h").agg(*[F.max(F.when(F.col("list") == j, F.col("part"))).alias(f"p{j}") for j in range(lists)], *[F.count(F.when(F.col("list") == j, 1)).alias(f"c{j}") for j in range(lists)])
        marks = spark.createDataFrame([(i, dims[i], str(bound[i]) if i in bound else None, str(cut[i]) if i in cut else None) for i, _ in mine], "query_id bigint, m int, bound string, cut string")
        marks = marks.select("query_id", "m", F.col("bound").cast("decimal(38,0)").alias("bound"), F.col("cut").cast("decimal(38,0)").alias("cut"))
        known = known.join(F.broadcast(marks), "query_id")
        # 3: what may still reach the bound, and its missing parts
        most_it_can = sum((F.coalesce(F.col(f"p{j}").cast("decimal(38,0)"), F.when(F.lit(j) < F.col("m"), F.col("cut")).otherwise(F.lit(0))) for j in range(lists)), F.lit(0).cast("decimal(38,0)"))
        live = known.filter(F.col("bound").isNull() | (most_it_can >= F.col("bound")))
        lacks = F.filter(F.array(*[F.when(F.col(f"p{j}").isNull() & (F.lit(j) < F.col("m")), F.lit(j)) for j in range(lists)]), lambda x: x.isNotNull())
        wanted = live.select("query_id", "vec_id", "h", F.explode(lacks).alias("list"))
        found = look(wanted).groupBy("query_id", "vec_id", "h", "list").agg(F.max("part").alias("part"))
        copies = F.greatest(*[F.col(f"c{j}") for j in range(lists)]) if lists > 1 else F.col("c0")
        halves = live.select("query_id", "vec_id", "h", copies.alias("copies"), sum((F.coalesce(F.col(f"p{j}"), F.lit(0)) for j in range(lists)), F.lit(0)).alias("s"))
        rest = found.groupBy("query_id", "vec_id", "h").agg(F.sum("part").alias("more"))
        total = halves.join(rest, ["query_id", "vec_id", "h"], "left").withColumn("s", F.col("s") + F.coalesce("more", F.lit(0)))
        total = total.select("query_id", "vec_id", "s", F.explode(F.sequence(F.lit(1).cast("long"), F.least("copies", F.lit(k).cast("long")))).alias("copy"))
        if counts is not None:
            tally["all"] += listed.count() * len(mine)
            tally["collected"] += got.count()
            tally["looked_up"] += wanted.count()
        out = total if out is None else out.unionByName(total)
    if counts is not None:
        counts |= tally
    if out is None:
        return spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score bigint")
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("s"), "vec_id")).cast("int")
    score = F.least(F.greatest(F.col("s"), F.lit(_LONG[0])), F.lit(_LONG[1])).cast("long")
    return out.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", score.alias("score"))
