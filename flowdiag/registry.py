"""Named queries, each with the SQL that gives the same rows where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from flowdiag.ship import ship


class Tables:
    """The tables of a folder as attributes, read lazily."""

    def __init__(self, spark: SparkSession, sf_dir: str) -> None:
        self.spark, self.folder = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.folder}/{name}.parquet")


class Registry:
    def __init__(self) -> None:
        self.bodies: dict[str, Callable[[Tables], DataFrame]] = {}
        self.sql: dict[str, str] = {}

    def query(self, name: str, sql: str | None = None) -> Callable:
        def add(body: Callable[[Tables], DataFrame]) -> Callable:
            self.bodies[name] = body
            if sql is not None:
                self.sql[name] = sql
            return body

        return add

    def queries(self) -> dict[str, Callable[[SparkSession, str], DataFrame]]:
        def runnable(body: Callable[[Tables], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
            def run(spark: SparkSession, sf_dir: str) -> DataFrame:
                ship(spark)
                return body(Tables(spark, sf_dir))

            return run

        return {k: runnable(v) for k, v in self.bodies.items()}

    def oracle_sql(self) -> dict[str, str]:
        return dict(self.sql)
