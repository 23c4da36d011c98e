"""Projection axes as pure functions of a tree's seed and a node.

No axis is ever stored: four bytes a tree let every worker draw any axis again.
Laws: ``sign`` (entries of +-1 from digest bits, the same in SQL), ``gauss``
(unit length) and ``sparse`` (entries 0 and +-sqrt 3, a third non-zero).
"""

from __future__ import annotations

import hashlib
from functools import lru_cache

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

KINDS = ("sign", "gauss", "sparse")


def tree_seed(seed: int, tree: int) -> int:
    """A signed four-byte seed; a forest with fewer trees is a prefix of a larger one."""
    return int.from_bytes(hashlib.md5(f"{seed}:{tree}".encode()).digest()[:4], "big", signed=True)


def seed_table(spark: SparkSession, seed: int, n_trees: int) -> DataFrame:
    """(tree_id int, seed int)."""
    return spark.createDataFrame([(i, tree_seed(seed, i)) for i in range(n_trees)], "tree_id int, seed int")


@lru_cache(maxsize=1 << 14)
def axis(seed: int, key: int, dim: int, kind: str = "sign") -> np.ndarray:
    if kind == "sign":
        raw = b"".join(hashlib.md5(f"{seed}:{key}:{b}".encode()).digest() for b in range(-(-dim // 128)))
        half = np.frombuffer(raw, np.uint8)
        digits = np.column_stack((half >> 4, half & 15)).ravel()  # as the hex digits stand
        bits = (digits[:, None] >> np.arange(4)) & 1
        return bits.ravel()[:dim] * 2.0 - 1.0
    rng = np.random.Generator(np.random.Philox(key=[seed & (2**64 - 1), key & (2**64 - 1)]))
    if kind == "gauss":
        v = rng.standard_normal(dim)
        return v / np.linalg.norm(v)
    if kind == "sparse":
        return rng.choice([np.sqrt(3), 0.0, -np.sqrt(3)], dim, p=[1 / 6, 2 / 3, 1 / 6])
    raise ValueError(f"axis law {kind!r}: one of {KINDS}")


def sign_axes(seed: int, keys: np.ndarray, dim: int) -> np.ndarray:
    """The sign axes of many keys, a row each."""
    blocks = range(-(-dim // 128))
    raw = b"".join(hashlib.md5(f"{seed}:{key}:{b}".encode()).digest() for key in keys.tolist() for b in blocks)
    half = np.frombuffer(raw, np.uint8).reshape(len(keys), 16 * len(blocks))[:, : -(-dim // 8)]
    digits = np.stack((half >> 4, half & 15), axis=2)  # as the hex digits stand
    bits = (digits[..., None] >> np.arange(4, dtype=np.uint8)) & 1
    return bits.reshape(len(keys), 2 * half.shape[1] * 4)[:, :dim] * 2.0 - 1.0


def pool_key(seed: int, node: int, size: int) -> int:
    """Which axis of a shared pool a node takes."""
    return int.from_bytes(hashlib.md5(f"pool:{seed}:{node}".encode()).digest()[:8], "big") % size


def sign_axis(seed: Column, key: Column, dim: int) -> Column:
    """The sign axis as an array<int> expression."""
    blocks = [F.md5(F.concat_ws(":", seed.cast("string"), key.cast("string"), F.lit(str(b)))) for b in range(-(-dim // 128))]
    digits = F.concat(*blocks)
    digit = lambda k: F.instr(F.lit("0123456789abcdef"), F.substring(digits, F.floor(k / 4).cast("int") + 1, F.lit(1))) - 1
    bit = lambda k: F.pmod(F.floor(digit(k) / F.element_at(F.array(*[F.lit(2**i) for i in range(4)]), (k % 4) + 1)), F.lit(2))
    return F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda k: (bit(k) * 2 - 1).cast("int"))
