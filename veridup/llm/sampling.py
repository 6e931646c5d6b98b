"""Bounded training samples and held-out folds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

FOLDS = 3
HELD_OUT_FOLD = 1
#: Draws are compared in so many steps.
STEPS = 1 << 62
#: A model learns so many labels at most; more are an error.
MOST_LABELS = 256


def held_out(doc_id: Column) -> Column:
    """Whether a row's id puts it in the fold that no model learns from; a null id counts as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % FOLDS == HELD_OUT_FOLD


def draw(*columns: Column) -> Column:
    """A fixed pseudo-random number below STEPS for equal values of the columns."""
    return F.pmod(F.xxhash64(*columns, F.lit("draw")), F.lit(STEPS))


def stratified(rows: DataFrame, label: str, by: list[str], bound: int) -> DataFrame:
    """At most `bound` rows for each label, one of each set of rows that are equal in the label and the columns `by`.

    Which rows are drawn depends on their `by` values alone. The share of each label follows from an approximate count
    of its distinct draws over all rows, so about 1.2 times bound of them are let through, repeats of one draw are
    collapsed while they are shuffled, and the bound is then enforced exactly. With fewer distinct rows all are drawn:
    null or repeated ids never empty a sample, nor make it larger. More than MOST_LABELS labels raise ValueError.
    """
    drawn, at = rows.withColumn("__draw", draw(*map(F.col, by))), F.col("__draw")
    counts = drawn.groupBy(label).agg(F.approx_count_distinct("__draw", 0.02).alias("n")).limit(MOST_LABELS + 1).collect()
    if len(counts) > MOST_LABELS:
        raise ValueError(f"more than {MOST_LABELS} labels in {label}")
    if not counts:
        return rows.where(F.lit(False))
    limits = {r[label]: STEPS if r["n"] <= bound else int(STEPS * min(1.0, 1.2 * bound / r["n"] + 1e-15)) for r in counts}
    limit = F.create_map(*[F.lit(x) for pair in limits.items() for x in pair])
    single = drawn.where(at < F.coalesce(limit[F.col(label)], F.lit(0))).dropDuplicates([label, "__draw"])
    return single.withColumn("__place", F.row_number().over(W.partitionBy(label).orderBy("__draw"))).where(F.col("__place") <= bound).drop("__draw", "__place")
