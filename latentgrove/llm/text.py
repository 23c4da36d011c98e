"""Word and document-key expressions shared by the operators."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: A word: ASCII digits, lower-case ASCII letters and anything beyond ASCII.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: The same before lower-casing.
WORD_ANY_CASE = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
#: What stands between words, after lower-casing.
GAP = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def text_of(col: Column | str) -> Column:
    """The text as a string; null counts as empty."""
    return F.coalesce((F.col(col) if isinstance(col, str) else col).cast("string"), F.lit(""))


def ascii_lower(col: Column) -> Column:
    """Lower-case A-Z only; letters beyond ASCII keep their case."""
    return F.when(F.octet_length(col) == F.length(col), F.lower(col)).otherwise(F.translate(col, UPPER, UPPER.lower()))


def words(col: Column) -> Column:
    """Array of the words of an already lower-cased string."""
    return F.array_remove(F.split(col, GAP, -1), "")


def row_key(doc_id: str, text: str) -> Column:
    """Struct that tells documents apart even where an id is null or repeated with another text."""
    return F.struct(F.col(doc_id).alias("id"), F.xxhash64(F.col(text)).alias("h"), F.col(text).isNull().alias("none"))
