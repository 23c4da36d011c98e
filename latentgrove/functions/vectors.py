"""Vector expressions over array columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

#: Bits after the point of fixed-point coordinates.
BITS = 20


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def fix(vec, bits: int = BITS) -> Column:
    """Coordinates as longs: rounded half up at 2^-bits. Integer sums do not depend on their order."""
    return F.transform(_col(vec), lambda x: F.floor(x.cast("double") * F.lit(float(1 << bits)) + F.lit(0.5)).cast("long"))


def dot(a, b) -> Column:
    """Scalar product in doubles; exact for integers below 2^53 in sum."""
    return F.aggregate(F.zip_with(_col(a), _col(b), lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def norm2(a) -> Column:
    """Squared length."""
    return F.aggregate(_col(a), F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))


def cosine(a, b) -> Column:
    """Cosine; 0 where a vector is all zero."""
    size = F.sqrt(norm2(a)) * F.sqrt(norm2(b))
    return F.when(size == 0, 0.0).otherwise(dot(a, b) / size)


def distance2(a, b) -> Column:
    """Squared Euclidean distance."""
    return F.aggregate(F.zip_with(_col(a), _col(b), lambda x, y: (x - y).cast("double") * (x - y).cast("double")), F.lit(0.0), lambda s, x: s + x)


def usable(vec) -> Column:
    """Whether a vector is neither null nor empty and all its coordinates are finite."""
    fine = F.forall(_col(vec), lambda x: F.coalesce(~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))), F.lit(False)))
    return F.coalesce((F.size(_col(vec)) > 0) & fine, F.lit(False))


def top_k_per(df: DataFrame, keys: list[str], order: list[Column], k: int, rank: str = "rank") -> DataFrame:
    """The first k rows of each key; the rank filter lets Spark cut groups before the shuffle."""
    return df.withColumn(rank, F.row_number().over(W.partitionBy(*keys).orderBy(*order))).filter(F.col(rank) <= k)


def hash_sample(df: DataFrame, key: str, fraction: float, salt: str = "") -> DataFrame:
    """Rows whose key hashes below the fraction: the same rows at any partitioning, nested in the fraction."""
    u = F.conv(F.substring(F.md5(F.concat(F.lit(f"{salt}:"), F.col(key).cast("string"))), 1, 8), 16, 10).cast("long")
    return df.filter(u < int(fraction * (1 << 32)))
