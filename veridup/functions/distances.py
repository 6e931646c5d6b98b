"""Distances of a row to the summary of its entity, as columns over windows: no Python rows, no matrix of values.

A distance is a function (attrs, id_cols) -> Column. The window columns share one partitioning, the entity's, so a whole
assignment of probabilities costs a single shuffle.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from typing import TYPE_CHECKING

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

if TYPE_CHECKING:
    import pandas as pd

Distance = Callable[[list[str], list[str]], Column]


def category(col: str) -> Column:
    """A value as a category; null is a category of its own."""
    return F.coalesce(F.col(col).cast("string"), F.lit("\0null"))


def _spread(x: Column) -> Column:
    """(x + 1) log2(x + 1) - x log2 x."""
    return (x + 1) * F.log2(x + 1) - x * F.log2(x)


def info_loss_distance(n: float = 1.0) -> Distance:
    """Mutual information lost when a row is merged once more into its entity's summary.

    With k rows in the entity and f_A of them agreeing with the row on attribute A, the loss is the sum over the m
    attributes of g(k) - g(f_A), divided by n m, where g(x) = (x+1) log(x+1) - x log x. The number of rows n of
    the relation is a common factor and so cancels in probabilities.
    """

    def of(attrs: list[str], id_cols: list[str]) -> Column:
        k = F.count("*").over(W.partitionBy(*id_cols)).cast("double")
        parts = [_spread(k) - _spread(F.count("*").over(W.partitionBy(*id_cols, category(a))).cast("double")) for a in attrs]
        return reduce(lambda a, b: a + b, parts) / F.lit(float(n * len(attrs)))

    return of


def numeric_distance() -> Distance:
    """Sum over the columns of the distance from the entity's mean, as a share of the entity's range."""

    def of(attrs: list[str], id_cols: list[str]) -> Column:
        w = W.partitionBy(*id_cols)
        parts = [F.coalesce(F.try_divide(F.abs(F.col(a) - F.avg(a).over(w)), F.max(a).over(w) - F.min(a).over(w)), F.lit(0.0)) for a in attrs]
        return reduce(lambda a, b: a + b, parts)

    return of


def custom_distance(measure: Callable[[pd.Series, pd.Series], pd.Series]) -> Distance:
    """Any measure of one's own as a distance: the sum over the columns of measure(values, most frequent values of their
    entities), given as strings in Arrow batches of any rows (see with_modes for the frame it reads)."""
    compared = F.pandas_udf(lambda a, b: measure(a, b).astype("float64"), "double")

    def of(attrs: list[str], id_cols: list[str]) -> Column:
        return reduce(lambda a, b: a + b, [compared(category(a), F.col(f"__mode_{a}")) for a in attrs])

    return of


def edit_distance() -> Distance:
    """Sum over the columns of the edit distance from the entity's most frequent value (see with_modes)."""

    def of(attrs: list[str], id_cols: list[str]) -> Column:
        return reduce(lambda a, b: a + b, [F.levenshtein(category(a), F.col(f"__mode_{a}")).cast("double") for a in attrs])

    return of


def with_modes(df: DataFrame, attrs: list[str], id_cols: list[str]) -> DataFrame:
    """df and, for each attribute, `__mode_<attr>`: the entity's most frequent category, the least one in case of ties."""
    counted = df.select("*", *[F.count("*").over(W.partitionBy(*id_cols, category(a))).alias(f"__n_{a}") for a in attrs])
    w = W.partitionBy(*id_cols)
    best = [F.min(F.struct((-F.col(f"__n_{a}")).alias("n"), category(a).alias("v"))).over(w)["v"].alias(f"__mode_{a}") for a in attrs]
    return counted.select(*df.columns, *best)


def cosine_distance(vector: str, centroid: str = "__centroid") -> Column:
    """1 - cosine of a vector and the entity's centroid (see with_centroid); 0 where either is zero."""
    dot = F.aggregate(F.zip_with(vector, centroid, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda a, x: a + x)

    def size(c):
        return F.sqrt(F.aggregate(c, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")))

    return F.coalesce(F.lit(1.0) - F.try_divide(dot, size(vector) * size(centroid)), F.lit(0.0))


def with_centroid(df: DataFrame, vector: str, id_cols: list[str], digits: int = 9) -> DataFrame:
    """df and `__centroid`: the mean of the entity's vectors, place by place."""
    places = df.select(*id_cols, F.posexplode(vector)).groupBy(*id_cols, "pos").agg(F.round(F.avg(F.col("col").cast("double")), digits).alias("x"))
    means = places.groupBy(*id_cols).agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "x"))), lambda s: s["x"]).alias("__centroid"))
    return df.join(means, id_cols)
