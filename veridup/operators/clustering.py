"""Building a database of duplicates: entity ids, propagation of foreign keys, validation, statistics, simple matchers."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..model import DirtyDatabase, DirtyRelation
from ..sources.scratch import written
from .components import connected_components


def with_id_column(df: DataFrame, id_expr: Column | str, name: str = "eid") -> DataFrame:
    """The entity id as an added column."""
    return df.withColumn(name, F.expr(id_expr) if isinstance(id_expr, str) else id_expr)


def with_xref(df: DataFrame, xref: DataFrame, key: str, xref_key: str, xref_eid: str, name: str = "eid") -> DataFrame:
    """The entity id from a cross-reference table; keys it does not list are entities of their own."""
    x = xref.select(F.col(xref_key).alias("__k"), F.col(xref_eid).alias("__e"))
    return df.join(x, df[key] == F.col("__k"), "left").select(*[df[c] for c in df.columns], F.coalesce("__e", df[key]).alias(name))


def with_singletons(df: DataFrame, id_col: str) -> DataFrame:
    """Rows without an id get one of their own, negative and made from all their columns, so that they neither form one
    entity nor one hot group. Rows equal in every column get the same, as alternatives of one another."""
    own = -(F.xxhash64(*df.columns).bitwiseAND((1 << 62) - 1)) - 1
    return df.withColumn(id_col, F.coalesce(F.col(id_col).cast("long"), own))


def with_representative_key(df: DataFrame, key: str, cluster: str, pick: str = "min") -> DataFrame:
    """Overwrites the key by that of one member of the cluster."""
    chosen = {"min": F.min, "max": F.max}[pick](key).over(W.partitionBy(cluster))
    return df.withColumn(key, chosen)


def propagate_identifiers(child: DataFrame, fk: str, xref: DataFrame, xref_key: str, xref_eid: str, mode: str = "add", name: str | None = None) -> DataFrame:
    """Makes a foreign key refer to entities: `add` a column with the entity's id, or `replace` the key. One join."""
    out = name or (fk if mode == "replace" else f"{fk}_eid")
    found = with_xref(child, xref, fk, xref_key, xref_eid, "__propagated")
    if mode == "replace":
        return found.select(*[F.col("__propagated").alias(c) if c == fk else F.col(c) for c in child.columns])
    return found.select(*child.columns, F.col("__propagated").alias(out))


def validate(db: DirtyDatabase, tol: float = 1e-9) -> DataFrame:
    """(relation, check, n_bad) for every rule: ids not null, probabilities in 0..1, entity sums of 1, foreign keys that resolve."""
    out = []
    for r in db.relations.values():
        null_id = reduce(lambda a, b: a | b, [F.col(c).isNull() for c in r.id_cols])
        p = F.col(r.prob_col)
        out.append(r.df.agg(F.count_if(null_id).alias("id_not_null"), F.count_if(p.isNull() | (p < 0) | (p > 1)).alias("prob_range")).selectExpr("stack(2, 'id_not_null', id_not_null, 'prob_range', prob_range) AS (check, n_bad)").select(F.lit(r.name).alias("relation"), "check", "n_bad"))
        sums = r.df.groupBy(*r.id_cols).agg(F.sum(r.prob_col).alias("s"))
        out.append(sums.agg(F.count_if(F.abs(F.col("s") - 1) > tol).alias("n_bad")).select(F.lit(r.name).alias("relation"), F.lit("prob_sum").alias("check"), "n_bad"))
        for fk in r.fks:
            ids = db[fk.ref].df.select(*[F.col(c).alias(f"__{i}") for i, c in enumerate(db[fk.ref].id_cols)]).distinct()
            lost = r.df.join(ids, reduce(lambda a, b: a & b, [r.df[c] == F.col(f"__{i}") for i, c in enumerate(fk.cols)]), "left_anti")
            out.append(lost.agg(F.count("*").alias("n_bad")).select(F.lit(r.name).alias("relation"), F.lit(f"fk_{fk.ref}").alias("check"), "n_bad"))
    return reduce(DataFrame.unionAll, out)


def cluster_stats(r: DirtyRelation) -> DataFrame:
    """Rows, entities, mean and largest size (the mean is the inconsistency factor), and log2 of the number of worlds."""
    sizes = r.df.groupBy(*r.id_cols).agg(F.count("*").alias("k"))
    return sizes.agg(F.sum("k").alias("n_rows"), F.count("*").alias("n_entities"), F.avg("k").alias("mean_size"), F.max("k").alias("max_size"), F.sum(F.log2("k")).alias("log2_worlds")).select(F.lit(r.name).alias("relation"), "*")


def cluster_by_key(df: DataFrame, cols: list[str], name: str = "eid") -> DataFrame:
    """Rows with equal values in the columns are one entity."""
    return df.withColumn(name, F.xxhash64(*[F.coalesce(F.col(c).cast("string"), F.lit("\0null")) for c in cols]))


def cluster_by_text(df: DataFrame, col: str, name: str = "eid") -> DataFrame:
    """Rows whose text is the same but for case, spacing and punctuation are one entity."""
    plain = F.trim(F.regexp_replace(F.lower(F.coalesce(F.col(col), F.lit(""))), r"[\s\p{Punct}]+", " "))
    return df.withColumn(name, F.sha2(plain, 256))


def cluster_by_blocking(df: DataFrame, key: str, text: str, block: Column, most: int, name: str = "eid") -> DataFrame:
    """Rows of one block whose texts are within an edit distance of `most`, closed over chains of any length; the entity
    id is the least key of it. Rows with a null key or text are entities of their own (a null text never links).

    Distinct texts of a block are compared, not rows, and only those whose lengths differ by `most` at the most: lengths
    fall into bands of most + 1, and a text meets its own band and the next. Pairs are unordered and each is tested once.
    """
    base = df.where(F.col(key).isNotNull() & F.col(text).isNotNull()).select(F.col(key).cast("long").alias("k"), F.col(text).alias("t"), block.alias("b"))
    texts = written(base.groupBy("b", "t").agg(F.min("k").alias("k")).withColumn("band", F.floor(F.char_length("t") / F.lit(most + 1))), "block-texts")
    x = texts.withColumn("at", F.explode(F.array("band", F.col("band") + 1))).alias("x")
    y = texts.alias("y")
    # Within a band the smaller text of a pair comes first; of two bands the shorter text does.
    first = (F.col("x.band") < F.col("y.band")) | (F.col("x.t") < F.col("y.t"))
    near = x.join(y, (F.col("x.b").eqNullSafe(F.col("y.b"))) & (F.col("x.at") == F.col("y.band")) & first).where(F.levenshtein("x.t", "y.t", most) >= 0).select(F.col("x.k").alias("a"), F.col("y.k").alias("b"))
    # Rows of one text hang on its least key.
    same = base.join(texts.select(F.col("b").alias("__b"), F.col("t").alias("__t"), F.col("k").alias("m")), F.col("b").eqNullSafe(F.col("__b")) & (F.col("t") == F.col("__t")))
    found = connected_components(near.unionAll(same.select(F.col("m").alias("a"), F.col("k").alias("b"))))
    labels = found.select(F.col("node").alias("__node"), F.col("component").alias("__component"))
    return df.join(labels, df[key] == F.col("__node"), "left").select(*[df[c] for c in df.columns if c != name], F.coalesce("__component", df[key]).alias(name))
