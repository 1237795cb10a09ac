"""The query catalogue: each method, measure, workload and operator as a function of (spark, sf_dir), with its SQL twin."""

from . import clustering, relational, streams
from .registry import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES", "clustering", "relational", "streams"]
