"""Measures: times of preparation and of queries, their growth with entity and table size, and errors of answers."""

from __future__ import annotations

import math
import time
from collections.abc import Callable
from statistics import median

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import DirtyDatabase
from ..operators.baselines import scan_seconds
from ..operators.clustering import propagate_identifiers
from ..operators.probability import info_loss_sized, prob_by_info_loss, rank_in_cluster
from ..sources import workloads
from ..sources.datagen import ATTRIBUTES, coarsen_fixed_rows, dirty_tpch, largest_entity, stored


#: Seconds of a first run in which compiling, about a second at most, weighs little.
LONG = 5.0


def seconds(make: Callable[[], DataFrame], runs: int = 3, warm: bool = True) -> float:
    """The median time to compute a frame in full, without a sink. A run before warms up; where it takes LONG seconds or more
    it is the first of those that count, as on large tables a plan need not be computed twice to be timed once."""
    took = [t for t in (scan_seconds(make()),) if not warm or t >= LONG]
    return median(took + [scan_seconds(make()) for _ in range(runs - len(took))])


def rounded_probability(name: str = "probability"):
    """A probability to compare across engines: 8 digits, moved off exact ties."""
    return F.round(F.col(name) + 1e-12, 8)


def offline_times(spark: SparkSession, sf_dir: str, factors: tuple[int, ...] = (1, 5, 25), runs: int = 1) -> DataFrame:
    """(relation, step, factor, seconds) of preparation: propagating the ids of orders and customers by a join, probabilities
    by information loss for every dirty relation, one scan of it. The rows themselves are made and stored beforehand."""
    line, orders = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("lineitem", "orders"))
    rows = []
    for x in factors:
        for name, child, fk, parent, key in (("lineitem", line, "l_orderkey", "orders", "o_orderkey"), ("orders", orders, "o_custkey", "customer", "c_custkey")):
            xref = coarsen_fixed_rows(spark.read.parquet(f"{sf_dir}/{parent}.parquet"), key, x).select(key, "eid")
            rows.append((name, "propagate", x, seconds(lambda child=child, fk=fk, xref=xref, key=key: propagate_identifiers(child, fk, xref, key, "eid", "replace"), runs)))
        db = stored(dirty_tpch(spark, sf_dir, x, set(ATTRIBUTES)), "bare")
        for name, attrs in ATTRIBUTES.items():
            r = db[name]
            bare = r.df.drop(r.prob_col)
            rows.append((name, "probability", x, seconds(lambda r=r, bare=bare, attrs=attrs, name=name: info_loss_sized(bare, list(r.id_cols), list(attrs), largest=largest_entity(name, x)), runs)))
            rows.append((name, "scan", x, seconds(lambda bare=bare: bare, runs)))
    return spark.createDataFrame(rows, "relation string, step string, factor int, seconds double")


def overhead(spark: SparkSession, sf_dir: str, names: list[str], x: int = 3, runs: int = 1, db: DirtyDatabase | None = None, order: bool = True, how: str = "infoloss") -> DataFrame:
    """(query, plan, seconds, ratio) of each workload's original, flat, factored and chosen plans over a database annotated
    and stored beforehand; ratio to the original."""
    base = db or stored(dirty_tpch(spark, sf_dir, x, {r for n in names for _, r in workloads.QUERIES[n].relations}, how))
    sizes = {n: 1.0 if n in ("nation", "region") else float(x) for n in base.relations}
    rows = []
    for name in names:
        took = {form: seconds(lambda form=form: workloads.query(name, base, form, order, sizes), runs) for form in ("original", "id_completed", "factored", "chosen")}
        rows += [(name, form, t, t / took["original"]) for form, t in took.items()]
    return spark.createDataFrame(rows, "query string, plan string, seconds double, ratio double")


def sweep_inconsistency(spark: SparkSession, sf_dir: str, name: str = "f3", factors: tuple[int, ...] = (1, 2, 3, 4, 5, 25), order: bool = True, runs: int = 1) -> DataFrame:
    """(factor, plan, seconds) as entities grow and the number of rows stays."""
    rows = []
    for x in factors:
        rows += [(x, r["plan"], r["seconds"]) for r in overhead(spark, sf_dir, [name], x, runs, order=order).collect()]
    return spark.createDataFrame(rows, "factor int, plan string, seconds double")


def sweep_size(spark: SparkSession, dirs: list[str], names: list[str], x: int = 3, runs: int = 1) -> DataFrame:
    """(query, dir, lines, seconds, slope) of the flat plan over stored tables: slope is the least-squares power of the number of lines."""
    points: dict[str, list] = {n: [] for n in names}
    for d in dirs:
        lines = spark.read.parquet(f"{d}/lineitem.parquet").count()
        db = stored(dirty_tpch(spark, d, x, {r for n in names for _, r in workloads.QUERIES[n].relations}, "infoloss"))
        for name in names:
            points[name].append((d, lines, seconds(lambda name=name, db=db: workloads.query(name, db, "id_completed"), runs)))
    out = []
    for name, ps in points.items():
        xs, ys = [math.log(p[1]) for p in ps], [math.log(p[2]) for p in ps]
        mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
        spread = sum((a - mx) ** 2 for a in xs)
        slope = sum((a - mx) * (b - my) for a, b in zip(xs, ys)) / spread if spread else float("nan")
        out += [(name, *p, slope) for p in ps]
    return spark.createDataFrame(out, "query string, dir string, lines long, seconds double, slope double")


def sizes_beside(spark: SparkSession, sf_dir: str, scales: tuple[str, ...] = ("0.001", "0.01", "0.1", "1", "10")) -> list[str]:
    """The folders of the same tables at smaller scales that stand beside one named sf<scale>, and it; else it alone."""
    parent, _, last = sf_dir.rstrip("/").rpartition("/")
    own = last.removeprefix("sf")
    if own not in scales:
        return [sf_dir]
    out = []
    for scale in scales[: scales.index(own)]:
        try:
            spark.read.parquet(f"{parent}/sf{scale}/lineitem.parquet")
            out.append(f"{parent}/sf{scale}")
        except AnalysisException:
            continue
    return [*out, sf_dir]


def rank_report(df: DataFrame, eid: str, attrs: list[str], top: int = 2, bottom: int = 2, tie: tuple[str, ...] = ()) -> DataFrame:
    """The best and the worst rows of each entity under information loss, ties by their values, then by the columns `tie`."""
    return rank_in_cluster(prob_by_info_loss(df, [eid], attrs), [eid], [*attrs, *tie], top, bottom)


def answer_error(a: DataFrame, b: DataFrame, keys: list[str], prob: str = "probability", tol: float = 1e-9) -> DataFrame:
    """(max_abs, mean_abs, missing, extra) of the answers a against b."""
    x, y = a.select(*keys, F.col(prob).alias("__x")), b.select(*keys, F.col(prob).alias("__y"))
    on = None
    for k in keys:
        test = x[k].eqNullSafe(y[k])
        on = test if on is None else on & test
    gap = F.abs(F.coalesce("__x", F.lit(0.0)) - F.coalesce("__y", F.lit(0.0)))
    return x.join(y, on, "full_outer").agg(F.max(gap).alias("max_abs"), F.avg(gap).alias("mean_abs"), F.count_if(F.col("__x").isNull()).alias("missing"), F.count_if(F.col("__y").isNull()).alias("extra"))


def answer_quality(found: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """(precision, recall) of a set of answers against the true ones."""
    f, t = found.select(*keys).distinct().withColumn("__f", F.lit(1)), truth.select(*keys).distinct().withColumn("__t", F.lit(1))
    both = f.join(t, keys, "full_outer").agg(F.sum(F.when(F.col("__f").isNotNull() & F.col("__t").isNotNull(), 1).otherwise(0)).alias("hit"), F.count("__f").alias("nf"), F.count("__t").alias("nt"))
    return both.select(F.try_divide("hit", "nf").alias("precision"), F.try_divide("hit", "nt").alias("recall"))


def row_choice_accuracy(df: DataFrame, id_cols: list[str], prob: str, truth: str, tie: list[str]) -> DataFrame:
    """(accuracy, entities): how often the likeliest row of an entity of two or more is the true one."""
    best = rank_in_cluster(df, id_cols, tie, 1, 0, prob).where("entity_size > 1")
    return best.agg(F.avg(F.col(truth).cast("double")).alias("accuracy"), F.count("*").alias("entities"))
