"""Beyond the rewritable class: independent projection, sampling of worlds, expected aggregates."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import DirtyDatabase, DirtyRelation
from ..plans.joingraph import JoinGraph
from ..plans.query import SpjQuery, flat_relation, joined, product_of, selected


def any_of(p: str) -> Column:
    """1 - product of (1 - p) over a group of independent events; an event that is sure makes it 1."""
    sure = F.max(F.when(F.col(p) >= 1 - 1e-12, 1).otherwise(0))
    return F.when(sure == 1, F.lit(1.0)).otherwise(1 - F.exp(F.sum(F.when(F.col(p) < 1 - 1e-12, F.log1p(-F.col(p))))))


def independent_projection(q: SpjQuery, db: DirtyDatabase) -> DataFrame:
    """Exact answers for two shapes outside the class: one relation whose id is not selected, and root-child joins that
    select the child's id and columns of the child only. Root entities are independent, so that an answer holds unless
    all of them fail; rows of one entity exclude each other and add."""
    q = q.normalized()
    if len(q.relations) == 1:
        a = q.aliases[0]
        r = db[q.relations[0][1]]
        rows = flat_relation(q, db, a, q.columns_of(a) | set(r.id_cols)).select(*[F.col(f"{a}__{c}").alias(f"__id{i}") for i, c in enumerate(r.id_cols)], *selected(q), f"{a}__prob_")
        per_entity = rows.groupBy(*[f"__id{i}" for i in range(len(r.id_cols))], *[n for n, _ in q.select]).agg(F.sum(f"{a}__prob_").alias("p"))
        return per_entity.groupBy(*[n for n, _ in q.select]).agg(any_of("p").alias("probability"))
    graph = JoinGraph.of(q, db)
    if len(q.relations) != 2 or len(graph.arcs) != 1 or q.theta:
        raise ValueError("only one relation, or a root and its child")
    (root, fk), (child, key) = graph.arcs[0]
    ids = db[dict(q.relations)[root]].id_cols
    plain = {e.strip() for _, e in q.select}
    if q.columns_of(root) or not all(f"{child}.{c}" in plain for c in key):
        raise ValueError("the select list must hold the child's id and no column of the root")
    roots = flat_relation(q, db, root, set(ids) | set(fk))
    support = roots.groupBy(*dict.fromkeys(f"{root}__{c}" for c in (*ids, *fk))).agg(F.sum(f"{root}__prob_").alias("p"))
    reached = support.groupBy(*[F.col(f"{root}__{c}").alias(f"__k{i}") for i, c in enumerate(fk)]).agg(any_of("p").alias("__reach"))
    kids = flat_relation(q, db, child, q.columns_of(child) | set(key))
    both = kids.join(reached, reduce(lambda x, y: x & y, [F.col(f"{child}__{c}") == F.col(f"__k{i}") for i, c in enumerate(key)]))
    return both.select(*selected(q), (F.col(f"{child}__prob_") * F.col("__reach")).alias("p")).groupBy(*[n for n, _ in q.select]).agg(F.sum("p").alias("probability"))


def sample_worlds(r: DirtyRelation, samples: int, seed: int = 1) -> DataFrame:
    """One row of each entity for each of `samples` worlds: the smallest of -ln(u) / prob wins, u by hashing row and world."""
    key = F.xxhash64(F.lit(seed), *r.df.columns)
    drawn = r.df.withColumn("__key", key).withColumn("world", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))))
    u = (F.pmod(F.xxhash64("__key", "world"), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    raced = drawn.where(F.col(r.prob_col) > 0).withColumn("__race", -F.ln(u) / F.col(r.prob_col))
    return raced.groupBy("world", *r.id_cols).agg(F.min_by(F.struct(*r.df.columns), F.struct("__race", "__key")).alias("row")).select("world", *[F.col("row")[c].alias(c) for c in r.df.columns])


def answers_by_sampling(q: SpjQuery, db: DirtyDatabase, samples: int = 200, seed: int = 1, z: float = 1.96) -> DataFrame:
    """(select list, probability, low, high) estimated from sampled worlds, with Wilson intervals; for any query."""
    names = list(dict.fromkeys(r for _, r in q.relations))
    inside = DirtyDatabase({n: DirtyRelation(n, sample_worlds(db[n], samples, seed), db[n].id_cols, db[n].prob_col) for n in names})
    rows = joined(q.normalized(), inside, ("world",)).select("world", *selected(q)).distinct()
    n, p = float(samples), F.col("probability")
    middle, half = (p + z * z / (2 * n)) / (1 + z * z / n), z * F.sqrt(p * (1 - p) / n + z * z / (4 * n * n)) / (1 + z * z / n)
    return rows.groupBy(*[c for c, _ in q.select]).agg((F.count("*") / n).alias("probability")).withColumns({"low": middle - half, "high": middle + half})


def beyond_chance(share: str, exact: str, samples: int, among: Column, risk: float = 1e-6) -> Column:
    """Whether a share of sampled worlds lies so far from the exact probability that no more than `risk` is the chance of one
    such answer among all of `among`. By Chernoff's bound a share on one side of p is at least as far as s with a chance of
    exp(-samples (s ln(s / p) + (1 - s) ln((1 - s) / (1 - p)))) at most, whatever p is; chances add over answers and sides."""
    s, p = F.col(share), F.least(F.greatest(F.col(exact), F.lit(0.0)), F.lit(1.0))

    def part(a: Column, b: Column) -> Column:
        return F.when(a <= 0, 0.0).when(b <= 1e-12, float("inf")).otherwise(a * F.ln(a / b))

    return (part(s, p) + part(1 - s, 1 - p)) * samples > F.ln(2 * among.cast("double") / risk)


def expected_aggregates(q: SpjQuery, db: DirtyDatabase, sums: dict[str, str]) -> DataFrame:
    """For each group of the select list the expected number of joined rows, and expected sums of expressions (name to SQL)."""
    q = q.normalized()
    wide = SpjQuery((*q.select, *[(f"__s_{n}", e) for n, e in sums.items()]), q.relations, q.joins, q.filters, theta=q.theta)
    rows = joined(wide, db).select(*selected(wide), product_of(wide).alias("__p"))
    return rows.groupBy(*[n for n, _ in q.select]).agg(F.sum("__p").alias("expected_count"), *[F.sum(F.col(f"__s_{n}") * F.col("__p")).alias(f"expected_{n}") for n in sums])
