"""Select-project-join queries as data: what a front end fills in and the rewritings read.

Expressions are SQL text in which every column is written alias.column. Frames are built with columns named
alias__column, so that no name is ambiguous in any join.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import DirtyDatabase

_QUOTED = re.compile(r"('(?:[^']|'')*')")


def _outside_quotes(text: str, change) -> str:
    return "".join(part if k % 2 else change(part) for k, part in enumerate(_QUOTED.split(text)))


@dataclass(frozen=True)
class SpjQuery:
    """select: (name, expression); relations: (alias, relation); joins: pairs of (alias, column) that are equal; filters:
    predicates over one relation each; theta: predicates over several, which the rewriting refuses."""

    select: tuple[tuple[str, str], ...]
    relations: tuple[tuple[str, str], ...]
    joins: tuple[tuple[tuple[str, str], tuple[str, str]], ...] = ()
    filters: tuple[str, ...] = ()
    order_by: tuple[str, ...] = ()
    limit: int | None = None
    theta: tuple[str, ...] = field(default=())

    @property
    def aliases(self) -> list[str]:
        return [a for a, _ in self.relations]

    def refs(self, text: str) -> list[tuple[str, str]]:
        """The alias.column references of an expression."""
        found: list[tuple[str, str]] = []

        def note(part: str) -> str:
            found.extend((m[1], m[2]) for m in self._reference.finditer(part))
            return part

        _outside_quotes(text, note)
        return list(dict.fromkeys(found))

    @property
    def _reference(self) -> re.Pattern:
        return re.compile(r"\b(" + "|".join(map(re.escape, sorted(self.aliases, key=len, reverse=True))) + r")\.(\w+)\b")

    def flat(self, text: str) -> str:
        """An expression over the columns alias__column."""
        return _outside_quotes(text, lambda part: self._reference.sub(r"\1__\2", part))

    def normalized(self) -> SpjQuery:
        """Repeated join predicates and filters once each; predicates over several relations apart."""
        joins = tuple(dict.fromkeys(tuple(sorted(j)) for j in self.joins))
        single = [f for f in self.filters if len({a for a, _ in self.refs(f)}) <= 1]
        several = [f for f in self.filters if f not in single]
        return replace(self, joins=joins, filters=tuple(dict.fromkeys(single)), theta=tuple(dict.fromkeys((*self.theta, *several))))

    def columns_of(self, alias: str) -> set[str]:
        """What the select list reads from a relation."""
        return {c for _, e in self.select for a, c in self.refs(e) if a == alias}

    def filters_of(self, alias: str) -> list[str]:
        return [f for f in self.filters if {a for a, _ in self.refs(f)} == {alias}]


def flat_relation(q: SpjQuery, db: DirtyDatabase, alias: str, columns: set[str], extra: tuple[str, ...] = ()) -> DataFrame:
    """A relation's filtered rows with columns alias__column, alias__prob, and `extra` columns under their own names."""
    r = db[dict(q.relations)[alias]]
    wanted = sorted(columns | {c for f in q.filters_of(alias) for _, c in q.refs(f)})
    df = r.df.select(*[F.col(c).alias(f"{alias}__{c}") for c in wanted], F.col(r.prob_col).alias(f"{alias}__prob_"), *extra)
    for f in q.filters_of(alias):
        df = df.where(F.expr(q.flat(f)))
    return df.select(*[f"{alias}__{c}" for c in sorted(columns)], f"{alias}__prob_", *extra)


def join_columns(q: SpjQuery, alias: str) -> set[str]:
    return {c for j in q.joins for a, c in j if a == alias} | {c for t in q.theta for a, c in q.refs(t) if a == alias}


def joined(q: SpjQuery, db: DirtyDatabase, shared: tuple[str, ...] = ()) -> DataFrame:
    """The query's join with every relation's columns and probability; `shared` columns (a world's number) are equal everywhere."""
    frames = {a: flat_relation(q, db, a, q.columns_of(a) | join_columns(q, a), shared) for a in q.aliases}
    todo, done = list(q.joins), [q.aliases[0]]
    left = list(q.aliases[1:])
    df = frames[q.aliases[0]]
    while left:
        # Next the relation that a join predicate ties to those already there, as written.
        alias = next((a for a in left if any({x[0], y[0]} <= {a, *done} and a in (x[0], y[0]) for x, y in todo)), left[0])
        on = [(x, y) for x, y in todo if {x[0], y[0]} <= {alias, *done} and alias in (x[0], y[0])]
        right = frames[alias]
        for c in shared:
            right = right.withColumnRenamed(c, f"{alias}__{c}_")
        tests = [F.col(f"{x[0]}__{x[1]}") == F.col(f"{y[0]}__{y[1]}") for x, y in on] + [F.col(c) == F.col(f"{alias}__{c}_") for c in shared]
        if not tests:
            raise ValueError(f"no join predicate ties {alias} to the relations before it: their product is not computed")
        df = df.join(right, reduce(lambda a, b: a & b, tests))
        df = df.drop(*[f"{alias}__{c}_" for c in shared])
        todo = [j for j in todo if j not in on]
        done.append(alias)
        left.remove(alias)
    for t in q.theta:
        df = df.where(F.expr(q.flat(t)))
    return df


def product_of(q: SpjQuery) -> Column:
    return reduce(lambda a, b: a * b, [F.col(f"{a}__prob_") for a in q.aliases])


def selected(q: SpjQuery) -> list[Column]:
    return [F.expr(q.flat(e)).alias(name) for name, e in q.select]


def ordered(q: SpjQuery, df: DataFrame) -> DataFrame:
    if q.order_by:
        df = df.orderBy(*[F.expr(o.removesuffix(" desc")).desc() if o.endswith(" desc") else F.expr(o) for o in q.order_by])
    return df.limit(q.limit) if q.limit is not None else df
