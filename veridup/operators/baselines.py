"""What people do without the rewriting: query the duplicates as they are, clean offline, keep naive probabilities."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..model import DirtyDatabase
from ..plans.query import SpjQuery, joined, ordered, product_of, selected


def plain_answers(q: SpjQuery, db: DirtyDatabase, distinct: bool = False, order: bool = True) -> DataFrame:
    """The query on the duplicated tables, blind to duplication."""
    out = joined(q.normalized(), db).select(*selected(q))
    out = out.distinct() if distinct else out
    return ordered(q, out) if order else out


def keep_most_probable(db: DirtyDatabase, tie_break: dict[str, list[str]] | None = None) -> DirtyDatabase:
    """Offline cleaning: of each entity the likeliest row stays, as certain; ties by the given columns, or all."""
    for r in db.relations.values():
        ties = (tie_break or {}).get(r.name) or [c for c in r.df.columns if c != r.prob_col]
        best = W.partitionBy(*r.id_cols).orderBy(F.round(r.prob_col, 9).desc(), *ties)
        db = db.with_relation(r.with_df(r.df.withColumn("__rank", F.row_number().over(best)).where("__rank = 1").drop("__rank").withColumn(r.prob_col, F.lit(1.0))))
    return db


def naive_row_probability(q: SpjQuery, db: DirtyDatabase) -> DataFrame:
    """Each joined row with its own probability, not put together by answer."""
    return joined(q.normalized(), db).select(*selected(q), product_of(q).alias("probability"))


def survivorship(df: DataFrame, id_cols: list[str], rules: dict[str, str]) -> DataFrame:
    """One merged row per entity by rules avg, sum, min, max, mode (least value in case of ties), first (by min of it)."""
    made = {"avg": F.avg, "sum": F.sum, "min": F.min, "max": F.max, "first": F.min, "mode": lambda c: F.mode(c, True)}
    return df.groupBy(*id_cols).agg(*[made[how](c).alias(c) for c, how in rules.items()])


def scan_seconds(df: DataFrame) -> float:
    """Seconds to read all columns of a table once."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
