"""Where queries register themselves."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def r(c: Column | str, digits: int = 5) -> Column:
    return F.round(c, digits)


def by_sql(name: str, text: str, views: str) -> None:
    """A query that is one SQL text valid in both engines."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        for v in views.split():
            table(spark, sf_dir, v).createOrReplaceTempView(v)
        return spark.sql(text)

    run.__name__ = name
    QUERIES[name] = run
    ORACLE_SQL[name] = text
