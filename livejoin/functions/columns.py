"""Column functions that workloads and users share."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

MONEY = "DECIMAL(18,2)"


def money(name: str) -> str:
    """SQL for a money column as an exact decimal, so sums can be taken back."""
    return f"CAST({name} AS {MONEY})"


def dot(a: Column, b: Column) -> Column:
    products = F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double"))
    return F.aggregate(products, F.lit(0.0), lambda s, x: s + x)


def norm(a: Column) -> Column:
    return F.sqrt(dot(a, a))


def cosine(a: Column, b: Column) -> Column:
    return dot(a, b) / (norm(a) * norm(b))


def stable_order(*columns: Column) -> Column:
    """A number that mixes rows and is the same in every run."""
    return F.xxhash64(*columns)


def geometric_mean():
    """A grouped-aggregate pandas UDF, made when a session runs."""

    @F.pandas_udf("double")
    def mean(v: pd.Series) -> float:
        import numpy as np

        return float(np.exp(np.log(v).mean()))

    return mean


def within(limit: float):
    """An opaque condition |x - y| <= limit as a pandas UDF."""

    @F.pandas_udf("boolean")
    def close(x: pd.Series, y: pd.Series) -> pd.Series:
        return (x - y).abs() <= limit

    return close
