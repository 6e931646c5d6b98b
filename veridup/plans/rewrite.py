"""Rewritings that compute answers with probabilities on the duplicated tables themselves.

The flat plan runs the query as it is, multiplies the probabilities of the rows that meet, and sums over equal answers.
The factored plan sums earlier: going from the leaves of the join tree to its root, each relation is reduced to one row
for each entity and needed columns before it meets its parent, so that the sizes of the entities on a path never multiply.
"""

from __future__ import annotations

import math
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DirtyDatabase
from ..operators.clustering import cluster_stats
from .joingraph import JoinGraph, check_rewritable
from .query import SpjQuery, flat_relation, joined, ordered, product_of, selected


class NotRewritable(ValueError):
    def __init__(self, reasons: tuple[str, ...]):
        super().__init__(", ".join(reasons))
        self.reasons = reasons


def rewrite_group_sum(q: SpjQuery, db: DirtyDatabase, strict: bool = True, order: bool = True) -> DataFrame:
    """The flat plan. Where the class check fails: an error, or, if not strict, a sum under the name
    `expected_multiplicity`, which is the mean number of row combinations behind an answer and no less than its probability."""
    q = q.normalized()
    verdict = check_rewritable(q, db)
    if strict and not verdict.ok:
        raise NotRewritable(verdict.reasons)
    name = "probability" if verdict.ok else "expected_multiplicity"
    rows = joined(q, db).select(*selected(q), product_of(q).alias("__p"))
    out = rows.groupBy(*[n for n, _ in q.select]).agg(F.sum("__p").alias(name))
    return ordered(q, out) if order else out


def rewrite_sql(q: SpjQuery, db: DirtyDatabase, strict: bool = True) -> str:
    """The flat plan as SQL text over views named like the relations."""
    q = q.normalized()
    verdict = check_rewritable(q, db)
    if strict and not verdict.ok:
        raise NotRewritable(verdict.reasons)
    factors = " * ".join(f"{a}.{db[r].prob_col}" for a, r in q.relations)
    name = "probability" if verdict.ok else "expected_multiplicity"
    tests = [f"{a}.{x} = {b}.{y}" for (a, x), (b, y) in q.joins] + list(q.filters) + list(q.theta)
    text = "SELECT " + ", ".join(f"{e} AS {n}" for n, e in q.select) + f", SUM({factors}) AS {name}\nFROM " + ", ".join(f"{r} {a}" for a, r in q.relations)
    text += ("\nWHERE " + "\n  AND ".join(tests)) * bool(tests) + "\nGROUP BY " + ", ".join(e for _, e in q.select)
    text += ("\nORDER BY " + ", ".join(q.order_by)) * bool(q.order_by)
    return text + (f"\nLIMIT {q.limit}" if q.limit is not None else "")


def rewrite_factored(q: SpjQuery, db: DirtyDatabase, trusted_fks: bool = False, order: bool = True, with_columns: bool = True) -> DataFrame:
    """The factored plan of a rewritable query. Without `with_columns` only those branches of the join tree are summed early
    that give no column, and so shrink to one row for each entity; the others are joined row by row. With trusted_fks (every foreign key resolves, see validate) relations that
    neither filter nor give columns, and have no such relation below, are not read at all: an entity's rows sum to 1."""
    q = q.normalized()
    verdict = check_rewritable(q, db)
    if not verdict.ok:
        raise NotRewritable(verdict.reasons)
    graph, ids = JoinGraph.of(q, db), {a: db[r].id_cols for a, r in q.relations}

    def idle(node: tuple[str, ...]) -> bool:
        return len(node) == 1 and not q.columns_of(node[0]) and not q.filters_of(node[0]) and all(idle(graph.node_of(b)) for _, (b, _) in graph.children(node))

    def rows(node: tuple[str, ...]) -> tuple[DataFrame, list[str]]:
        """The node's rows joined with the messages of its children: weight __w and the columns needed above."""
        arcs = [arc for arc in graph.children(node) if not (trusted_fks and idle(graph.node_of(arc[1][0])))]
        same = [s for s in graph.same if s[0][0] in node]
        extra = [j for j in q.joins if {j[0][0], j[1][0]} <= set(node)]
        frames, needed = {}, []
        for a in node:
            keys = {c for arc in arcs if arc[0][0] == a for c in arc[0][1]} | {c for j in extra for x, c in j if x == a} | set(ids[a])
            frames[a] = flat_relation(q, db, a, q.columns_of(a) | keys)
            needed += [f"{a}__{c}" for c in sorted(q.columns_of(a))]
        df, done, left = frames[node[0]], [node[0]], list(node[1:])
        while left:
            a = next(x for x in left if any({s[0][0], s[1][0]} <= {x, *done} for s in same))
            on = [F.col(f"{x[0]}__{x[1]}") == F.col(f"{y[0]}__{y[1]}") for x, y in extra if {x[0], y[0]} <= {a, *done} and a in (x[0], y[0])]
            df = df.join(frames[a], reduce(lambda p, r: p & r, on))
            done.append(a)
            left.remove(a)
        df = df.withColumn("__w", reduce(lambda p, r: p * r, [F.col(f"{a}__prob_") for a in node]))
        for (a, fk), (b, key) in arcs:
            child = graph.node_of(b)
            sub, cols = rows(child)
            id_names = [f"{b}__{c}" for c in key]
            stored = len(child) == 1 and not graph.children(child) and db[dict(q.relations)[b]].bucketed
            if cols and with_columns and not stored:
                # Dealt by id alone, the sums and the join that follows share one shuffle; a table bucketed by id needs none.
                sub = sub.repartition(*id_names)
            if cols and not with_columns:
                message = sub.select(*dict.fromkeys([*id_names, *cols]), F.col("__w").alias(f"__w_{b}"))
            else:
                message = sub.groupBy(*dict.fromkeys([*id_names, *cols])).agg(F.sum("__w").alias(f"__w_{b}"))
            # Other equalities of the two relations' columns only filter; their columns travel with the message.
            df = df.join(message.withColumnsRenamed({n: f"__id_{n}" for n in id_names}), reduce(lambda p, r: p & r, [F.col(f"{a}__{f}") == F.col(f"__id_{n}") for f, n in zip(fk, id_names)]))
            df = df.withColumn("__w", F.col("__w") * F.col(f"__w_{b}")).withColumns({n: F.col(f"__id_{n}") for n in id_names if n in cols})
            needed += cols
        return df, list(dict.fromkeys(needed))

    df, _ = rows(graph.root())
    out = df.select(*selected(q), "__w").groupBy(*[n for n, _ in q.select]).agg(F.sum("__w").alias("probability"))
    return ordered(q, out) if order else out


#: From so many joined rows for each root row on, as the mean entity sizes have it, sums before joins pay for themselves: measured
#: on the widest workload, they were slower at 81, alike at 256 and faster at 625.
FACTORED_FROM = 500.0


def multiplicity(q: SpjQuery, sizes: dict[str, float]) -> float:
    """How many joined rows a root row meets when no filter drops any: the product of the other relations' mean entity sizes."""
    return math.prod(max(1.0, sizes.get(r, 1.0)) for _, r in q.relations[1:])


def rewrite_chosen(q: SpjQuery, db: DirtyDatabase, sizes: dict[str, float] | None = None, order: bool = True) -> DataFrame:
    """The flat plan, or where entity sizes multiply enough the plan that first sums branches without columns, where a sum is
    sure to shrink what is joined; all give the same answers. sizes: the mean entity size by relation, from cluster_stats;
    counted where not given."""
    q = q.normalized()
    if sizes is None:
        sizes = {r: cluster_stats(db[r]).first()["mean_size"] or 1.0 for r in dict.fromkeys(r for _, r in q.relations)}
    return rewrite_factored(q, db, order=order, with_columns=False) if multiplicity(q, sizes) >= FACTORED_FROM else rewrite_group_sum(q, db, order=order)


def complete_root_id(q: SpjQuery, db: DirtyDatabase) -> SpjQuery:
    """The query with the root's id added to its select list, if it lacks it."""
    q = q.normalized()
    root = JoinGraph.of(q, db).root()
    if root is None:
        return q
    plain, relations = {e.strip() for _, e in q.select}, dict(q.relations)
    if any(all(f"{a}.{c}" in plain for c in db[relations[a]].id_cols) for a in root):
        return q
    used = {n for n, _ in q.select}
    added = [(c if c not in used else f"{root[0]}_{c}", f"{root[0]}.{c}") for c in db[relations[root[0]]].id_cols if f"{root[0]}.{c}" not in plain]
    return replace(q, select=(*added, *q.select))
