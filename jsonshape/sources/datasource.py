"""The composed workloads as a Spark data source: spark.read.format("json_workload").option("name", "W2f")."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader

from jsonshape.plans.workloads import LOGIN_SERVE, NULLS

LITERAL = {"W2f": LOGIN_SERVE, "W12": NULLS}


class WorkloadSource(DataSource):
    """Literal workloads, for examples and tests; composed ones are DataFrames over the tables (workloads.WORKLOADS)."""

    @classmethod
    def name(cls) -> str:
        return "json_workload"

    def schema(self) -> str:
        return "id bigint, json string, truth string"

    def reader(self, schema) -> DataSourceReader:  # noqa: ANN001
        return _Reader(self.options.get("name", "W2f"))


class _Reader(DataSourceReader):
    def __init__(self, name: str):
        if name not in LITERAL:
            raise ValueError(f"no literal workload {name}; one of {sorted(LITERAL)}")
        self.rows = LITERAL[name]

    def read(self, partition) -> Iterator[tuple]:  # noqa: ANN001
        yield from ((i, text, None) for i, text in enumerate(self.rows))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(WorkloadSource)
