"""Latent space: a thin stand-in for the document-term matrix, then a small SVD.

The matrix is never squared at full width. Its row space is sampled with random
columns that any worker draws from (seed, feature), so they are not broadcast;
products run over row chunks in Arrow calls, and only their l x l or n x l sums
meet. The n x l basis is held by the driver and broadcast: its size is checked.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .clean import pack_rows, term_counts, unit_rows, weight

#: Most bytes of a basis that is collected and broadcast.
BASIS_BYTES = 4 << 30


def omega(seed: int, features: np.ndarray, width: int) -> np.ndarray:
    """Random rows of the given features, the same anywhere."""
    out = np.empty((len(features), width))
    for i, f in enumerate(features):
        out[i] = np.random.Generator(np.random.Philox(key=[seed & (2**64 - 1), int(f)])).standard_normal(width)
    return out


def _chunks(batches):
    """(ids, starts, idx, val) of each Arrow batch of packed rows."""
    for batch in batches:
        idx, val = batch.column(1), batch.column(2)
        ends = np.asarray(idx.offsets) - idx.offsets[0].as_py()
        yield batch.column(0), ends, np.asarray(idx.flatten()), np.asarray(val.flatten())


#: Doubles in one temporary, about 64 MB; doubles of a slice of columns that a task sums up.
CELLS = 1 << 23
#: Blobs that one task adds up; more are added in a tree.
FAN_IN = 32


def _product(ends, idx, val, rows: np.ndarray) -> np.ndarray:
    """Packed rows times a matrix given by feature, by segment sums over runs of non-zeros of bounded size."""
    out = np.zeros((len(ends) - 1, rows.shape[1]))
    step = max(1, CELLS // max(1, rows.shape[1]))
    for lo in range(0, len(idx), step):
        hi = min(len(idx), lo + step)
        first, last = np.searchsorted(ends, lo, "right") - 1, np.searchsorted(ends, hi, "left")
        edge = np.clip(ends[first : last + 1], lo, hi) - lo
        full = np.flatnonzero(np.diff(edge))
        out[first + full] += np.add.reduceat(rows[idx[lo:hi]] * val[lo:hi, None], edge[full], axis=0)
    return out


def _scatter(total: np.ndarray, ends, idx, val, z: np.ndarray) -> None:
    """Add the transposed packed rows times z to ``total``, by feature."""
    step = max(1, CELLS // max(1, z.shape[1]))
    at = np.repeat(np.arange(len(ends) - 1), np.diff(ends))
    for lo in range(0, len(idx), step):
        own = slice(lo, min(len(idx), lo + step))
        order = np.argsort(idx[own], kind="stable")
        feature = idx[own][order]
        start = np.flatnonzero(np.r_[True, feature[1:] != feature[:-1]])
        total[feature[start]] += np.add.reduceat(z[at[own][order]] * val[own][order][:, None], start, axis=0)


def times(a: DataFrame, x: np.ndarray) -> DataFrame:
    """(doc_id, b array<double>): A X, with X broadcast."""
    shared = a.sparkSession.sparkContext.broadcast(np.ascontiguousarray(x))

    def run(batches):
        for ids, ends, idx, val in _chunks(batches):
            b = _product(ends, idx, val, shared.value)
            yield pa.RecordBatch.from_arrays([ids, pa.FixedSizeListArray.from_arrays(pa.array(b.ravel()), b.shape[1]).cast(pa.list_(pa.float64()))], ["doc_id", "b"])

    return a.select("doc_id", "idx", "val").mapInArrow(run, "doc_id long, b array<double>")


def gram_times(a: DataFrame, x: np.ndarray, rows_per_block: int = 4096) -> np.ndarray:
    """A^T A X, a slice of columns at a time: a task holds one slice of X and of the sum, whatever the width."""
    n, width = x.shape
    per = max(1, CELLS // max(1, n))
    return np.concatenate([_gram_times(a, np.ascontiguousarray(x[:, lo : lo + per]), rows_per_block) for lo in range(0, width, per)], axis=1)


def _gram_times(a: DataFrame, x: np.ndarray, rows_per_block: int) -> np.ndarray:
    n, width = x.shape
    blocks = -(-n // rows_per_block)
    shared = a.sparkSession.sparkContext.broadcast(x)

    def run(batches):
        total = np.zeros((blocks * rows_per_block, width))
        for _, ends, idx, val in _chunks(batches):
            _scatter(total, ends, idx, val, _product(ends, idx, val, shared.value))
        cut = total.reshape(blocks, -1)
        for b in range(blocks):
            if cut[b].any():
                yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), pa.array([cut[b].tobytes()], pa.binary())], ["block", "blob"])

    packed = a.select("doc_id", "idx", "val")
    out = _sum_sparse(packed.mapInArrow(run, "block int, blob binary"), packed.rdd.getNumPartitions(), blocks, rows_per_block, width)[:n]
    shared.unpersist()
    return out


def _sum_sparse(parts: DataFrame, tasks: int, blocks: int, rows: int, width: int) -> np.ndarray:
    """The sum of the blobs of each block: a tree of fixed fan-in over the tasks that made them."""

    def add(key, table):
        m = np.zeros(rows * width)
        for blob in table.column("blob"):
            m += np.frombuffer(blob.as_buffer(), np.float64)
        return pa.table({"block": pa.array([key[0].as_py()], pa.int32()), "task": pa.array([key[1].as_py()], pa.int32()), "blob": pa.array([m.tobytes()], pa.binary())})

    level = parts.withColumn("task", F.spark_partition_id())
    while True:
        level = level.withColumn("task", F.expr(f"cast(task div {FAN_IN} as int)")).groupBy("block", "task").applyInArrow(add, "block int, task int, blob binary")
        tasks = -(-tasks // FAN_IN)
        if tasks <= 1:
            break
    out = np.zeros((blocks, rows * width))
    for r in level.toLocalIterator():
        out[r["block"]] = np.frombuffer(r["blob"], np.float64)
    return out.reshape(-1, width)


def gram_chunked(rows: DataFrame, width: int, column: str = "b") -> np.ndarray:
    """Sum of each chunk's Gram matrix: width x width numbers per task leave it."""

    def run(batches):
        total = np.zeros((width, width))
        for batch in batches:
            m = np.asarray(batch.column(0).flatten(), np.float64).reshape(-1, width)
            total += m.T @ m
        yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([total.tobytes()], pa.binary())], ["block", "blob"])

    some = rows.select(column)
    return _sum_sparse(some.mapInArrow(run, "block int, blob binary"), some.rdd.getNumPartitions(), 1, width, width)


def gram_long(a: DataFrame) -> DataFrame:
    """(i, j, v): the covariance of long rows (doc_id, feature_id, weight) as a join, i <= j."""
    b = a.select("doc_id", F.col("feature_id").alias("j"), F.col("weight").alias("wj"))
    met = a.select("doc_id", F.col("feature_id").alias("i"), F.col("weight").alias("wi")).join(b, "doc_id").filter(F.col("i") <= F.col("j"))
    return met.groupBy("i", "j").agg(F.sum(F.col("wi") * F.col("wj")).alias("v"))


def orthonormalize(y: np.ndarray, tol: float = 0.0) -> np.ndarray:
    """Columns of a basis: Cholesky QR twice; where it fails, or for a tolerance, directions of small length are dropped."""
    if tol <= 0:
        try:
            q = y
            for _ in range(2):
                q = np.linalg.solve(np.linalg.cholesky(q.T @ q), q.T).T
            return q
        except np.linalg.LinAlgError:
            pass
    value, vector = np.linalg.eigh(y.T @ y)
    good = value > max(tol, 1e-7) ** 2 * value.max() if value.max() > 0 else np.zeros(len(value), bool)
    return (y @ vector[:, good] / np.sqrt(value[good]))[:, ::-1]


def thin(a: DataFrame, n: int, rank: int, oversample: int = 10, power_iters: int = 1, seed: int = 1, mode: str = "rowspace", tol: float = 0.0) -> np.ndarray:
    """The n x l matrix Q that thins A to B = A Q.

    rowspace: an orthonormal basis of A^T A Omega, refined; its rank may fall by
    ``tol``. sketch: Omega itself, scaled. colspace: right side of Q^T A for an
    orthonormal basis of A Omega, found through its l x l Gram.
    """
    width = min(n, rank + oversample)
    if n * width * 8 > BASIS_BYTES:
        raise ValueError(f"a basis of {n} x {width} is over {BASIS_BYTES} bytes: cap the dictionary or the rank")
    start = omega(seed, np.arange(n), width)
    if mode == "sketch":
        return start / np.sqrt(width)
    if mode == "colspace":
        z = gram_chunked(times(a, start), width)
        q = np.linalg.inv(np.linalg.cholesky(z + 1e-12 * np.trace(z) * np.eye(width))).T  # A Omega q is orthonormal
        b = gram_times(a, start @ q)  # (Q^T A)^T
        u, s, _ = np.linalg.svd(b, full_matrices=False)
        return u
    q = start
    for step in range(power_iters + 1):
        y = gram_times(a, q)
        q = orthonormalize(y, tol if step == power_iters else 0.0)
    return q


@dataclass
class LatentModel:
    term_map: np.ndarray  # n x d
    sigma: np.ndarray
    vocab: DataFrame | None = None
    n_docs: int = 0

    def transform(self, a: DataFrame) -> DataFrame:
        """(doc_id, vec array<float>): unit latent rows; rows of no length stay zero."""
        b = times(a, self.term_map)
        size = F.sqrt(F.aggregate("b", F.lit(0.0), lambda s, x: s + x * x))
        return b.withColumn("size", size).select("doc_id", F.transform("b", lambda x: F.when(F.col("size") > 0, x / F.col("size")).otherwise(0.0).cast("float")).alias("vec"))


def _solve(c: np.ndarray, rank: int, tol: float) -> tuple[np.ndarray, np.ndarray]:
    value, vector = np.linalg.eigh(c)
    order = np.argsort(value)[::-1][:rank]
    s = np.sqrt(np.maximum(value[order], 0))
    good = s > tol * (s[0] if len(s) else 1)
    v = vector[:, order][:, good]
    return s[good], v


def fit_latent(a: DataFrame, n: int, rank: int, oversample: int = 10, power_iters: int = 1, seed: int = 1, mode: str = "rowspace", tol: float = 1e-9, vocab: DataFrame | None = None, n_docs: int = 0, thin_tol: float = 0.0) -> LatentModel:
    """Thin, square the thin matrix, solve it on the driver. Largest entry of each direction is positive.

    ``thin_tol``: directions of the basis shorter than it, against the longest, are left out (rank by tolerance).
    """
    q = thin(a, n, rank, oversample, power_iters, seed, mode, thin_tol)
    s, v = _solve(gram_chunked(times(a, q), q.shape[1]), rank, tol)
    terms = q @ v
    sign = np.sign(terms[np.abs(terms).argmax(0), np.arange(terms.shape[1])])
    return LatentModel(terms * np.where(sign == 0, 1, sign), s, vocab, n_docs)


def fold_in(model: LatentModel, texts: DataFrame, doc_id: str = "doc_id", text: str = "text", **more) -> DataFrame:
    """(doc_id, vec) of new texts, by the stored dictionary and term map; texts without a known term get no row."""
    w = weight(term_counts(texts, doc_id=doc_id, text=text), model.vocab, model.n_docs, **more)
    return model.transform(pack_rows(unit_rows(w)))


def update_latent(model: LatentModel, rows: np.ndarray) -> LatentModel:
    """A model after new dense rows over the same terms: the SVD of sigma V^T with the rows below it."""
    stack = np.vstack((model.sigma[:, None] * model.term_map.T, rows))
    _, s, vt = np.linalg.svd(stack, full_matrices=False)
    k = len(model.sigma)
    terms = vt[:k].T
    sign = np.sign(terms[np.abs(terms).argmax(0), np.arange(terms.shape[1])])
    return LatentModel(terms * np.where(sign == 0, 1, sign), s[:k], model.vocab, model.n_docs)


def lowrank_error(a: DataFrame, q: np.ndarray) -> float:
    """Share of the Frobenius length of A that a basis misses."""
    whole = a.agg(F.sum(F.aggregate("val", F.lit(0.0), lambda s, x: s + x * x))).first()[0] or 0.0
    kept = times(a, q).agg(F.sum(F.aggregate("b", F.lit(0.0), lambda s, x: s + x * x))).first()[0] or 0.0
    return float(np.sqrt(max(0.0, 1 - kept / whole))) if whole else 0.0
