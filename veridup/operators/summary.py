"""Summaries of entities: their size and the distribution of the values of their rows; merging them; information."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.distances import category


def long_form(df: DataFrame, id_cols: list[str], attrs: list[str]) -> DataFrame:
    """(id, attr, value) for each row and attribute."""
    cells = F.array(*[F.struct(F.lit(a).alias("attr"), category(a).alias("value")) for a in attrs])
    return df.select(*id_cols, F.explode(cells).alias("c")).select(*id_cols, "c.attr", "c.value")


def normalized_matrix(df: DataFrame, row: str, attrs: list[str]) -> DataFrame:
    """(row, attr, value, p): every value of a row has weight 1 / m."""
    return long_form(df, [row], attrs).withColumn("p", F.lit(1.0) / len(attrs))


def summarize_clusters(df: DataFrame, id_cols: list[str], attrs: list[str]) -> DataFrame:
    """(id, attr, value, cnt, size, p): p is the share of the value among all values of the entity's rows."""
    counts = long_form(df, id_cols, attrs).groupBy(*id_cols, "attr", "value").agg(F.count("*").alias("cnt"))
    sizes = df.groupBy(*id_cols).agg(F.count("*").alias("size"))
    return counts.join(sizes, id_cols).withColumn("p", F.col("cnt") / (F.col("size") * F.lit(float(len(attrs)))))


def merge_summaries(parts: list[DataFrame], id_cols: list[str], n_attrs: int) -> DataFrame:
    """Summaries of disjoint sets of rows put together: counts and sizes add, so that distributions are averaged by size."""
    every = reduce(DataFrame.unionByName, [p.select(*id_cols, "attr", "value", "cnt", "size", F.lit(i).alias("part")) for i, p in enumerate(parts)])
    sizes = every.select(*id_cols, "part", "size").distinct().groupBy(*id_cols).agg(F.sum("size").alias("size"))
    counts = every.groupBy(*id_cols, "attr", "value").agg(F.sum("cnt").alias("cnt"))
    return counts.join(sizes, id_cols).withColumn("p", F.col("cnt") / (F.col("size") * F.lit(float(n_attrs))))


def summary_maps(summary: DataFrame, id_cols: list[str]) -> DataFrame:
    """(id, size, distribution) with the distribution as a map from 'attr=value'. For entities of few values."""
    entry = F.struct(F.concat_ws("=", "attr", "value"), "p")
    return summary.groupBy(*id_cols, "size").agg(F.map_from_entries(F.array_sort(F.collect_list(entry))).alias("distribution"))


def mutual_information(summary: DataFrame, id_cols: list[str], n: float) -> DataFrame:
    """(bits): information between entities and values when an entity of size s has weight s / n."""
    joint = summary.select(*id_cols, "attr", "value", (F.col("size") / F.lit(float(n)) * F.col("p")).alias("pj"), "p")
    overall = joint.groupBy("attr", "value").agg(F.sum("pj").alias("q"))
    return joint.join(overall, ["attr", "value"]).agg(F.sum(F.col("pj") * F.log2(F.col("p") / F.col("q"))).alias("bits"))


def info_loss_literal(df: DataFrame, row: str, id_cols: list[str], attrs: list[str]) -> DataFrame:
    """(row, distance): the loss of information when a row, of weight 1 / n, is merged with its entity's summary, of
    weight size / n and holding that row too, written out over the distributions. For tests: it joins values row by row."""
    n, m = df.count(), len(attrs)
    mine = long_form(df, [row, *id_cols], attrs).select(row, *id_cols, "attr", "value", F.lit(1.0 / m).alias("pt"))
    s = summarize_clusters(df, id_cols, attrs).select(*id_cols, "attr", "value", "p", "size")
    both = df.select(row, *id_cols).join(s, id_cols).join(mine, [row, *id_cols, "attr", "value"], "left").withColumn("pt", F.coalesce("pt", F.lit(0.0)))
    merged = (F.col("pt") + F.col("size") * F.col("p")) / (F.col("size") + 1)
    loss = F.when(F.col("pt") > 0, F.col("pt") * F.log2(F.col("pt") / merged)).otherwise(0.0) / n + F.col("size") / n * F.col("p") * F.log2(F.col("p") / merged)
    return both.groupBy(row).agg(F.sum(loss).alias("distance"))
