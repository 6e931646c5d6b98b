"""Relations whose rows are alternative versions of entities, and databases of them.

A relation's rows are grouped into entities by its id columns; `prob` is each row's probability of being the true
version, so it sums to 1 over an entity. A database with one row chosen for every entity is a world; a query's answer
has the total probability of the worlds that return it.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class ForeignKey:
    """Columns that hold the entity id of another relation."""

    cols: tuple[str, ...]
    ref: str


@dataclass(frozen=True)
class DirtyRelation:
    name: str
    df: DataFrame
    id_cols: tuple[str, ...]
    prob_col: str = "prob"
    fks: tuple[ForeignKey, ...] = ()
    #: Whether df reads a table bucketed by the id columns, so that sums by entity need no shuffle.
    bucketed: bool = False

    def __post_init__(self):
        missing = [c for c in (*self.id_cols, self.prob_col, *(c for fk in self.fks for c in fk.cols)) if c not in self.df.columns]
        if missing:
            raise ValueError(f"relation {self.name} has no column {', '.join(missing)}")

    def with_df(self, df: DataFrame) -> DirtyRelation:
        return replace(self, df=df, bucketed=False)


@dataclass(frozen=True)
class DirtyDatabase:
    relations: dict[str, DirtyRelation] = field(default_factory=dict)

    @classmethod
    def of(cls, *relations: DirtyRelation) -> DirtyDatabase:
        return cls({r.name: r for r in relations})

    def __getitem__(self, name: str) -> DirtyRelation:
        return self.relations[name]

    def with_relation(self, relation: DirtyRelation) -> DirtyDatabase:
        return DirtyDatabase({**self.relations, relation.name: relation})

    def register(self, spark: SparkSession) -> None:
        """A temporary view for each relation."""
        for r in self.relations.values():
            r.df.createOrReplaceTempView(r.name)


def clean(name: str, df: DataFrame, id_cols: tuple[str, ...], fks: tuple[ForeignKey, ...] = ()) -> DirtyRelation:
    """A relation without duplicates: every row is certain."""
    return DirtyRelation(name, df.withColumn("prob", F.lit(1.0)), id_cols, fks=fks)
