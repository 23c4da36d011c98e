"""Registered queries with their SQL twins, and the experiment workloads."""

from . import cleaning_queries, forest_queries, relational_queries, serving_queries, workload
from .catalog import ORACLES, QUERIES

flagship = forest_queries.neighbours_found

__all__ = ["ORACLES", "QUERIES", "cleaning_queries", "flagship", "relational_queries", "serving_queries", "workload"]
