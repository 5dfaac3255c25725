"""A case: a query, the columns both engines return, and optionally its SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_KINDS = {"": ("bigint", "BIGINT"), "*": ("string", "VARCHAR"), "?": ("boolean", "BOOLEAN"), ".": ("double", "DOUBLE")}


@dataclass
class Case:
    """columns: names, by default 64-bit integers; * string, ? boolean, . double rounded to 6 places."""

    query: Callable[[SparkSession, str], DataFrame]
    columns: str
    sql: str | None = None

    def _columns(self) -> list[tuple[str, str]]:
        return [(c.rstrip("*?."), c[len(c.rstrip("*?.")) :]) for c in self.columns.split()]

    def run(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        df = self.query(spark, sf_dir)
        out = []
        for name, kind in self._columns():
            column = F.col(name).cast(_KINDS[kind][0])
            out.append((F.round(column, 6) if kind == "." else column).alias(name))
        return df.select(*out)

    def oracle(self) -> str | None:
        if self.sql is None:
            return None
        out = []
        for name, kind in self._columns():
            cast = f"CAST({name} AS {_KINDS[kind][1]})"
            out.append(f"{f'round({cast}, 6)' if kind == '.' else cast} AS {name}")
        return f"SELECT {', '.join(out)} FROM ({self.sql})"
