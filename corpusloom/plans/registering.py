"""A module's queries and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from corpusloom.sources.tables import SCHEMAS, load

Query = Callable[[SparkSession, str], DataFrame]


class Plans:
    def __init__(self) -> None:
        self.queries: dict[str, Query] = {}
        self.oracles: dict[str, str] = {}

    def query(self, name: str, sql: str | None = None) -> Callable[[Query], Query]:
        """Register a function under a name, with the SQL that gives the same rows where there is one."""

        def register(f: Query) -> Query:
            self.queries[name] = f
            if sql is not None:
                self.oracles[name] = sql
            return f

        return register

    def shared_sql(self, name: str, sql: str, twin: str | None = None) -> None:
        """A relational query that both engines read alike; ``{table}`` names a table.  twin: SQL of the other dialect where they differ."""
        used = [t for t in SCHEMAS if "{" + t + "}" in sql]

        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            return spark.sql(sql, **{t: load(spark, sf_dir, t) for t in used})

        self.queries[name] = run
        self.oracles[name] = (sql if twin is None else twin).format(**{t: t for t in SCHEMAS})
