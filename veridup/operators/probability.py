"""Assigning row probabilities: given, uniform, by source reliability, by distance to the entity's summary; rankings."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W
from pyspark.sql.types import DoubleType, StructField, StructType

from ..functions.distances import Distance, _spread, category, cosine_distance, custom_distance, edit_distance, info_loss_distance, with_centroid, with_modes
from ..model import DirtyDatabase

#: Sums of distances up to this count as zero.
EPSILON = 1e-12


def prob_given(df: DataFrame, id_cols: list[str], col: str, normalize: bool = False, out: str = "prob") -> DataFrame:
    """Probabilities from a matcher, perhaps made to sum to 1; an entity whose sum is 0 gets equal ones."""
    if not normalize:
        return df.withColumn(out, F.col(col).cast("double"))
    w = W.partitionBy(*id_cols)
    return df.withColumn(out, F.coalesce(F.try_divide(F.col(col).cast("double"), F.sum(F.col(col).cast("double")).over(w)), F.lit(1.0) / F.count("*").over(w)))


def prob_uniform(df: DataFrame, id_cols: list[str], out: str = "prob") -> DataFrame:
    return df.withColumn(out, F.lit(1.0) / F.count("*").over(W.partitionBy(*id_cols)))


def prob_by_source(df: DataFrame, id_cols: list[str], source_col: str, weights: DataFrame | dict[str, float], default: float = 0.0, out: str = "prob") -> DataFrame:
    """The reliability of a row's source, divided by the sum over its entity; equal shares where that is 0."""
    if isinstance(weights, dict):
        weight = F.create_map(*[F.lit(x) for pair in weights.items() for x in pair])[F.col(source_col)] if weights else F.lit(None).cast("double")
        weighted = df.withColumn("__weight", F.coalesce(weight.cast("double"), F.lit(default)))
    else:
        w = weights.toDF("__source", "__weight")
        weighted = df.join(w, df[source_col] == w["__source"], "left").drop("__source").withColumn("__weight", F.coalesce(F.col("__weight").cast("double"), F.lit(default)))
    return prob_given(weighted, id_cols, "__weight", True, out).select(*[c for c in df.columns if c != out], out)


def prob_by_distance(df: DataFrame, id_cols: list[str], attrs: list[str], distance: Distance | None = None, out: str = "prob", keep_distance: bool = False) -> DataFrame:
    """Rows near their entity's summary are likelier: with S the sum of the distances in an entity of k rows, a row at
    distance d has probability (1 - d / S) / (k - 1). A single row has 1; where S is 0 all rows are alike and get 1 / k."""
    measure = distance or info_loss_distance()
    w = W.partitionBy(*id_cols)
    with_d = df.withColumn("__d", measure(attrs, id_cols))
    k, s = F.count("*").over(w), F.sum("__d").over(w)
    p = F.when(k == 1, 1.0).when(s <= EPSILON, F.lit(1.0) / k).otherwise((1 - F.try_divide(F.col("__d"), s)) / F.greatest(k - 1, F.lit(1)))
    done = with_d.withColumn(out, p)
    return done.withColumnRenamed("__d", "distance") if keep_distance else done.drop("__d")


def prob_by_info_loss(df: DataFrame, id_cols: list[str], attrs: list[str], out: str = "prob", keep_distance: bool = False, n: float = 1.0) -> DataFrame:
    return prob_by_distance(df, id_cols, attrs, info_loss_distance(n), out, keep_distance)


def prob_by_edit_distance(df: DataFrame, id_cols: list[str], attrs: list[str], out: str = "prob") -> DataFrame:
    return prob_by_distance(with_modes(df, attrs, id_cols), id_cols, attrs, edit_distance(), out).drop(*[f"__mode_{a}" for a in attrs])


def prob_by_custom_distance(df: DataFrame, id_cols: list[str], attrs: list[str], measure, out: str = "prob") -> DataFrame:
    """With a measure of one's own: (Series of values, Series of the entities' most frequent values) -> Series of distances."""
    return prob_by_distance(with_modes(df, attrs, id_cols), id_cols, attrs, custom_distance(measure), out).drop(*[f"__mode_{a}" for a in attrs])


def prob_by_vector(df: DataFrame, id_cols: list[str], vector: str, out: str = "prob") -> DataFrame:
    """Cosine distance to the centroid of the entity's vectors."""
    return prob_by_distance(with_centroid(df, vector, id_cols), id_cols, [vector], lambda attrs, ids: cosine_distance(attrs[0]), out).drop("__centroid")


def _from_distance(d: Column, total: Column, k: Column) -> Column:
    return F.when(k == 1, 1.0).when(total <= EPSILON, F.lit(1.0) / k).otherwise((1 - F.try_divide(d, total)) / F.greatest(k - 1, F.lit(1.0)))


def info_loss_by_arrays(df: DataFrame, id_cols: list[str], attrs: list[str], out: str = "prob") -> DataFrame:
    """The same probabilities for small entities: an entity's rows are gathered once and compared with each other, which
    needs one shuffle and no sort, at a cost that grows with the square of an entity's size."""
    kept = [c for c in df.columns if c != out and c not in id_cols]
    row = F.struct(*[F.col(c).alias(f"c{i}") for i, c in enumerate(kept)], *[category(a).alias(f"a{i}") for i, a in enumerate(attrs)])
    rows, k = F.col("__rows"), F.size("__rows").cast("double")

    def agreeing(r: Column, name: str) -> Column:
        return F.size(F.filter(rows, lambda other: other[name] == r[name])).cast("double")

    def loss(r: Column) -> Column:
        return reduce(lambda x, y: x + y, [_spread(k) - _spread(agreeing(r, f"a{i}")) for i in range(len(attrs))]) / float(len(attrs))

    entities = df.groupBy(*id_cols).agg(F.collect_list(row).alias("__rows")).withColumn("__d", F.transform("__rows", loss)).withColumn("__s", F.aggregate("__d", F.lit(0.0), lambda a, x: a + x))
    flat = entities.select(*id_cols, "__s", k.alias("__k"), F.explode(F.arrays_zip(F.col("__rows").alias("r"), F.col("__d").alias("d"))).alias("__x"))
    named = {c: F.col("__x.r")[f"c{i}"] for i, c in enumerate(kept)}
    return flat.select(*[named.get(c, F.col(c)).alias(c) for c in df.columns if c != out], _from_distance(F.col("__x.d"), F.col("__s"), F.col("__k")).alias(out))


#: Rows that are counted together, and the largest entities that one task holds.
COUNTED_ROWS, WINDOW_ENTITY = 32_768, 100_000


def info_loss_by_batches(df: DataFrame, id_cols: list[str], attrs: list[str], out: str = "prob", dealt: bool = False) -> DataFrame:
    """The same probabilities with one shuffle and one sort: rows dealt and sorted by entity pass in Arrow batches, and the
    values of whole entities are counted many rows at a time. Memory holds some batches and the entity that is not finished.

    dealt: in df each entity's rows follow each other in one partition already, so there is neither shuffle nor sort."""
    kept = [c for c in df.columns if c != out]
    plain = ("tinyint", "smallint", "int", "bigint", "float", "double", "string", "boolean", "date", "timestamp", "timestamp_ntz")
    types = dict(df.dtypes)
    odd = {c: f"__key{i}" for i, c in enumerate(dict.fromkeys([*id_cols, *attrs])) if types[c] not in plain}
    ids, values, many = [odd.get(c, c) for c in id_cols], [odd.get(c, c) for c in attrs], COUNTED_ROWS

    def run(batches):
        import numpy as np
        import pyarrow as pa

        def codes(column):
            """A whole number for each value as a category: null is one, and signs of zero differ, as in strings."""
            array = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
            if pa.types.is_floating(array.type):
                x = array.cast(pa.float64())
                bits = np.where(np.isnan(v := x.fill_null(0.0).to_numpy(zero_copy_only=False)), np.float64("nan"), v).view(np.int64)
                array = pa.array(bits, mask=x.is_null().to_numpy(zero_copy_only=False))
            return array.dictionary_encode(null_encoding="encode").indices.to_numpy(zero_copy_only=False).astype(np.int64)

        def spread(x):
            return (x + 1) * np.log2(x + 1) - x * np.log2(x)

        def firsts(table):
            """Which rows begin an entity."""
            new = np.zeros(table.num_rows, bool)
            new[:1] = True
            for c in ids:
                code = codes(table.column(c))
                new[1:] |= code[1:] != code[:-1]
            return new

        def counted(table, new):
            entity = np.cumsum(new) - 1
            size = np.bincount(entity).astype(float)
            k = size[entity]
            d = np.zeros(len(k))
            for c in values:
                code = codes(table.column(c))
                _, place, found = np.unique(entity * (code.max() + 1) + code, return_inverse=True, return_counts=True)
                d += spread(k) - spread(found[place].astype(float))
            d /= len(values)
            total = np.bincount(entity, d)[entity]
            some = total > EPSILON
            p = np.where(k == 1, 1.0, np.where(some, (1 - d / np.where(some, total, 1.0)) / np.maximum(k - 1, 1.0), 1.0 / k))
            return table.select(kept).append_column(out, pa.array(p, pa.float64())).to_batches(many)

        held, rows, enough = [], 0, many
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows < enough:
                continue
            table = pa.Table.from_batches(held)
            new = firsts(table)
            whole = int(np.flatnonzero(new)[-1])
            if whole:
                yield from counted(table.slice(0, whole), new[:whole])
            held, rows = table.slice(whole).to_batches(), table.num_rows - whole
            enough = rows + max(rows, many)
        if rows:
            table = pa.Table.from_batches(held)
            yield from counted(table, firsts(table))

    rows_in = df.select(*kept, *[F.col(c).cast("string").alias(n) for c, n in odd.items()])
    rows_in = rows_in if dealt else rows_in.repartition(*id_cols).sortWithinPartitions(*id_cols)
    return rows_in.mapInArrow(run, StructType([*[df.schema[c] for c in kept], StructField(out, DoubleType())]))


def info_loss_sized(df: DataFrame, id_cols: list[str], attrs: list[str], out: str = "prob", largest: int | None = None, dealt: bool = False) -> DataFrame:
    """Probabilities by information loss, with the plan that suits the largest entity: batches, or counted values where a
    task should not hold an entity.

    `largest` comes from cluster_stats; where it is not given it is counted first, a narrow aggregation. dealt: as in
    info_loss_by_batches.
    """
    if largest is None:
        largest = df.groupBy(*id_cols).agg(F.count("*").alias("k")).agg(F.max("k")).first()[0] or 0
    return info_loss_by_batches(df, id_cols, attrs, out, dealt) if largest <= WINDOW_ENTITY else info_loss_by_counts(df, id_cols, attrs, out)


def info_loss_by_counts(df: DataFrame, id_cols: list[str], attrs: list[str], out: str = "prob", largest: int = WINDOW_ENTITY) -> DataFrame:
    """The same probabilities for entities of any size. The values of entities of up to `largest` rows are counted where their
    rows are dealt to, in one shuffle. Of larger ones, so few that their ids are sent, value counts come from partial
    aggregation and are joined back, so no task holds an entity; their sums come from the counts alone."""
    kept = [c for c in df.columns if c != out]
    keyed = df.select(*kept, F.struct(*id_cols).alias("__e"))
    large = keyed.groupBy("__e").agg(F.count("*").cast("double").alias("__k")).where(F.col("__k") > largest)
    few = keyed.join(F.broadcast(large.select("__e")), "__e", "left_anti").select(*kept)
    named = keyed.join(F.broadcast(large), "__e").select(*kept, "__e", "__k", *[category(a).alias(f"__c{i}") for i, a in enumerate(attrs)])
    joined, sums = named, None
    for i in range(len(attrs)):
        counts = named.groupBy("__e", "__k", f"__c{i}").agg(F.count("*").cast("double").alias(f"__f{i}"))
        part = counts.groupBy("__e").agg(F.sum(F.col(f"__f{i}") * (_spread(F.col("__k")) - _spread(F.col(f"__f{i}")))).alias("__s"))
        sums = part if sums is None else sums.unionAll(part)
        joined = joined.join(counts.drop("__k"), ["__e", f"__c{i}"])
    d = reduce(lambda a, b: a + b, [_spread(F.col("__k")) - _spread(F.col(f"__f{i}")) for i in range(len(attrs))]) / float(len(attrs))
    totals = sums.groupBy("__e").agg((F.sum("__s") / float(len(attrs))).alias("__s"))
    many = joined.join(F.broadcast(totals), "__e").select(*kept, _from_distance(d, F.col("__s"), F.col("__k")).alias(out))
    return info_loss_by_batches(few, id_cols, attrs, out).unionAll(many)


def mode_tuple(df: DataFrame, id_cols: list[str], attrs: list[str]) -> DataFrame:
    """One row per entity: the most frequent category of each attribute, the least one in case of ties."""
    counts = None
    for a in attrs:
        c = df.groupBy(*id_cols, category(a).alias("v")).agg(F.count("*").alias("n")).groupBy(*id_cols).agg(F.min_by("v", F.struct(-F.col("n"), F.col("v"))).alias(a))
        counts = c if counts is None else counts.join(c, id_cols)
    return counts


def rank_in_cluster(df: DataFrame, id_cols: list[str], tie: list[str], top: int = 2, bottom: int = 2, prob: str = "prob", digits: int = 9) -> DataFrame:
    """The likeliest and the least likely rows of each entity, with their rank from the top and the entity's size."""
    p = F.round(F.col(prob), digits)
    w = W.partitionBy(*id_cols)
    ranked = df.withColumn("rank", F.row_number().over(w.orderBy(p.desc(), *tie))).withColumn("entity_size", F.count("*").over(w))
    return ranked.where((F.col("rank") <= top) | (F.col("rank") > F.col("entity_size") - bottom))


def annotate(db: DirtyDatabase, policy: dict[str, Callable[[DataFrame, list[str]], DataFrame]]) -> DirtyDatabase:
    """New probabilities, relation by relation: policy gives (df, id_cols) -> df for each relation that shall get them."""
    for name, assign in policy.items():
        r = db[name]
        bare = r.df.drop(r.prob_col)
        db = db.with_relation(r.with_df(assign(bare, list(r.id_cols))))
    return db


__all__ = ["annotate", "info_loss_by_arrays", "info_loss_by_batches", "info_loss_by_counts", "info_loss_sized", "mode_tuple", "prob_by_custom_distance", "prob_by_distance", "prob_by_edit_distance", "prob_by_info_loss", "prob_by_source", "prob_by_vector", "prob_given", "prob_uniform", "rank_in_cluster"]
