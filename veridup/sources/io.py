"""Reading databases and saving annotated ones."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession

from ..model import DirtyDatabase, DirtyRelation, ForeignKey
from .datagen import ATTRIBUTES


def read_table(spark: SparkSession, directory: str, name: str, fmt: str = "parquet", **options) -> DataFrame:
    """A table from Parquet, ORC, CSV or JSON; the latter two need a schema among the options."""
    reader = spark.read
    if "schema" in options:
        reader = reader.schema(options.pop("schema"))
    elif fmt in ("csv", "json"):
        raise ValueError("give a schema: inferring one reads the data twice")
    return reader.options(**options).format(fmt).load(f"{directory}/{name}.{fmt}")


def load_db(spark: SparkSession, directory: str, relations: dict[str, tuple[tuple[str, ...], tuple[ForeignKey, ...]]], fmt: str = "parquet", prob: str = "prob") -> DirtyDatabase:
    """A database whose tables hold their ids and probabilities: name -> (id columns, foreign keys)."""
    return DirtyDatabase.of(*[DirtyRelation(n, read_table(spark, directory, n, fmt), ids, prob, fks) for n, (ids, fks) in relations.items()])


def save_annotated(db: DirtyDatabase, directory: str, buckets: int | None = None, dealt: bool = False) -> None:
    """Each relation as Parquet clustered by entity, so that an entity's rows stand together and min/max skip files; with
    `buckets` as a table bucketed by entity, whose joins and sums on it need no shuffle.

    dealt: the probabilities were computed with the rows dealt by entity (as information loss does), so they are written
    from where they are; a task then holds whole buckets if there are as many as shuffle partitions. Relations of certain
    rows, which nothing has dealt, are shuffled in any case.
    """
    for r in db.relations.values():
        path = f"{directory}/{r.name}.parquet"
        if buckets:
            rows = r.df if dealt and r.name in ATTRIBUTES else r.df.repartition(buckets, *r.id_cols)
            rows.write.mode("overwrite").bucketBy(buckets, *r.id_cols).sortBy(*r.id_cols).option("path", path).saveAsTable(f"annotated_{r.name}")
        else:
            r.df.repartitionByRange(*r.id_cols).sortWithinPartitions(*r.id_cols).write.mode("overwrite").parquet(path)


def bucketed_db(spark: SparkSession, like: DirtyDatabase) -> DirtyDatabase:
    """The database over the bucketed tables that save_annotated made."""
    return DirtyDatabase({n: replace(r, df=spark.table(f"annotated_{n}"), bucketed=True) for n, r in like.relations.items()})
