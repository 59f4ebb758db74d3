"""A query is a function of (spark, sf_dir); its oracle, where SQL can express it, is DuckDB SQL over the same tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    """Registers the function under its name."""

    def add(f: Callable) -> Callable:
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def rounded(df: DataFrame, digits: int, *columns: str) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in columns})


def entries(array: str, n: int, name: str, digits: int) -> list[Column]:
    """Columns name0, name1, ... of an array, rounded."""
    return [F.round(F.get(array, i), digits).alias(f"{name}{i}") for i in range(n)]


#: A uniform in DuckDB SQL from an expression for the hashed text.
def uniform_sql(text: str) -> str:
    return f"(('0x' || substr(md5({text}), 1, 12))::BIGINT / 281474976710656.0::DOUBLE)"
