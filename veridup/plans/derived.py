"""What users ask of answers with probabilities: certain ones, likely ones, the likeliest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DirtyDatabase
from .query import SpjQuery
from .rewrite import rewrite_factored, rewrite_group_sum


def answers(q: SpjQuery, db: DirtyDatabase, min_prob: float | None = None, top_k: int | None = None, factored: bool = False) -> DataFrame:
    """Answers of probability min_prob or more, but for rounding; with top_k the likeliest, ties in the order of their columns."""
    plan = rewrite_factored if factored else rewrite_group_sum
    out = plan(q, db, order=top_k is None)
    if min_prob is not None:
        out = out.where(F.col("probability") >= min_prob - 1e-9)
    return out.orderBy(F.desc(F.round("probability", 9)), *[n for n, _ in q.select]).limit(top_k) if top_k is not None else out


def certain_answers(q: SpjQuery, db: DirtyDatabase, tol: float = 1e-9) -> DataFrame:
    """Answers of every world; equal to the consistent answers if no probability is zero."""
    return answers(q, db, min_prob=1.0 - tol).drop("probability")


def answers_rollup(q: SpjQuery, db: DirtyDatabase, by: list[str]) -> DataFrame:
    """Expected numbers of answers over the grouping sets of a rollup of selected columns."""
    return rewrite_group_sum(q, db, order=False).rollup(*by).agg(F.sum("probability").alias("expected_count"))
