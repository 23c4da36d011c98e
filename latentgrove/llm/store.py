"""Intermediate tables in the folder that all executors share."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..sources.store import discard, shared_folder
from ..sources.store import keep as _keep
from ..sources.store import ready
from ..sources.store import table as _table

__all__ = ["discard", "keep", "ready", "shared_folder", "table"]

_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


def _batched(make, df: DataFrame, batch: int | None) -> DataFrame:
    """``batch``: rows handed to Python at once meanwhile, which bounds a worker's memory."""
    conf = df.sparkSession.conf
    before = conf.get(_BATCH)
    if batch:
        conf.set(_BATCH, str(batch))
    try:
        return make(df)
    finally:
        conf.set(_BATCH, before)


def keep(df: DataFrame, rows: int = 200_000, batch: int | None = None) -> DataFrame:
    """The same rows, computed once."""
    return _batched(lambda d: _keep(d, rows), df, batch)


def table(df: DataFrame, batch: int | None = None) -> DataFrame:
    """The same rows as a Parquet table, until ``discard``."""
    return _batched(_table, df, batch)
