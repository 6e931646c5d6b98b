"""Answers by definition: all worlds of a small database, their probabilities, and what a query returns in each.

The exact yardstick for any query, at a cost that grows with the product of the entities' sizes; max_worlds bounds it.
World w takes, in entity j, the row numbered floor(w / stride_j) mod size_j.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..model import DirtyDatabase, DirtyRelation
from ..plans.query import SpjQuery, joined, product_of, selected

MAX_WORLDS = 65_536


class TooManyWorlds(ValueError):
    pass


def index_clusters(r: DirtyRelation) -> DataFrame:
    """The relation's rows with `__row`, their number in the entity by all columns, and `__size`."""
    w = W.partitionBy(*r.id_cols)
    return r.df.withColumn("__row", F.row_number().over(w.orderBy(*[F.col(c) for c in r.df.columns])) - 1).withColumn("__size", F.count("*").over(w))


def enumerate_worlds(db: DirtyDatabase, relations: list[str] | None = None, max_worlds: int = MAX_WORLDS) -> tuple[dict[str, DataFrame], int]:
    """Each relation's rows with the `world` they belong to, and the number of worlds. Only entities of two rows or more
    have a choice; the driver reads their ids and sizes, fewer than log2(max_worlds) + 2 of them."""
    names = relations or list(db.relations)
    most = int(math.log2(max_worlds)) + 1
    indexed, choices, stride = {}, {}, 1
    for name in names:
        r = db[name]
        indexed[name] = index_clusters(r)
        several = r.df.groupBy(*r.id_cols).agg(F.count("*").alias("n")).where("n > 1").orderBy(*r.id_cols).limit(most + 1).collect()
        choices[name] = []
        for row in several:
            choices[name].append((*[row[c] for c in r.id_cols], stride))
            stride *= row["n"]
            if stride > max_worlds:
                raise TooManyWorlds(f"more than {max_worlds} worlds")
    spark = next(iter(indexed.values())).sparkSession
    numbers = spark.range(stride).withColumnRenamed("id", "world")
    out = {}
    for name in names:
        r = db[name]
        if choices[name]:
            schema = r.df.select(*[F.col(c).alias(f"__id{i}") for i, c in enumerate(r.id_cols)]).schema.add("__stride", "long")
            strides = spark.createDataFrame(choices[name], schema)
            rows = indexed[name].join(F.broadcast(strides), reduce(lambda a, b: a & b, [F.col(c) == F.col(f"__id{i}") for i, c in enumerate(r.id_cols)]), "left")
        else:
            rows = indexed[name].withColumn("__stride", F.lit(1).cast("long"))
        here = F.floor(F.col("world") / F.coalesce("__stride", F.lit(1))) % F.col("__size") == F.col("__row")
        out[name] = rows.join(F.broadcast(numbers), here).select(*r.df.columns, "world")
    return out, stride


def world_picks():
    """A table function (sizes array<int>) -> (world, entity, pick): which row each entity takes in every world. For
    `spark.udtf.register`, or to be called with a literal; at most MAX_WORLDS worlds."""

    class Picks:
        def eval(self, sizes: list):
            count = math.prod(sizes)
            if count > MAX_WORLDS:
                raise ValueError(f"more than {MAX_WORLDS} worlds")
            for world in range(count):
                rest = world
                for entity, size in enumerate(sizes):
                    yield world, entity, rest % size
                    rest //= size

    return F.udtf(Picks, returnType="world bigint, entity int, pick int")


def world_probabilities(worlds: dict[str, DataFrame], db: DirtyDatabase) -> DataFrame:
    """(world, world_prob): the product of the probabilities of the rows in each world."""
    every = reduce(DataFrame.unionAll, [df.select("world", F.col(db[name].prob_col).cast("double").alias("p")) for name, df in worlds.items()])
    return every.groupBy("world").agg(F.product("p").alias("world_prob"))


def answers_by_worlds(q: SpjQuery, db: DirtyDatabase, max_worlds: int = MAX_WORLDS) -> DataFrame:
    """The query in all worlds at once; an answer's probability is the sum over the worlds that return it. Entities of
    relations that the query does not name sum out and are not enumerated."""
    names = list(dict.fromkeys(r for _, r in q.relations))
    worlds, _ = enumerate_worlds(db, names, max_worlds)
    inside = DirtyDatabase({n: DirtyRelation(n, worlds[n], db[n].id_cols, db[n].prob_col) for n in names})
    rows = joined(q.normalized(), inside, ("world",)).select("world", *selected(q)).distinct()
    found = rows.join(world_probabilities(worlds, db), "world").groupBy(*[n for n, _ in q.select]).agg(F.sum("world_prob").alias("probability"))
    return found.where("probability > 0")


def answers_by_worlds_of(fn, db: DirtyDatabase, max_worlds: int = MAX_WORLDS) -> DataFrame:
    """As answers_by_worlds for any function of the relations' frames; these have a `world` column, and so must its result."""
    worlds, _ = enumerate_worlds(db, None, max_worlds)
    rows = fn(worlds).distinct()
    names = [c for c in rows.columns if c != "world"]
    return rows.join(world_probabilities(worlds, db), "world").groupBy(*names).agg(F.sum("world_prob").alias("probability"))


def lineage(q: SpjQuery, db: DirtyDatabase, row_keys: dict[str, str]) -> DataFrame:
    """One row for each combination of rows behind an answer: the answer, a key of each row, and their joint probability."""
    q = q.normalized()
    keyed = SpjQuery((*q.select, *[(f"row_{a}", f"{a}.{row_keys[r]}") for a, r in q.relations]), q.relations, q.joins, q.filters, theta=q.theta)
    return joined(keyed, db).select(*selected(keyed), product_of(keyed).alias("lineage_prob"))


def check_disjoint(q: SpjQuery, db: DirtyDatabase) -> DataFrame:
    """Answers with a world in which two combinations of rows support them; none for a rewritable query."""
    names = [n for n, _ in q.select]
    worlds, _ = enumerate_worlds(db, list(dict.fromkeys(r for _, r in q.relations)))
    inside = DirtyDatabase({n: DirtyRelation(n, worlds[n], db[n].id_cols, db[n].prob_col) for n in worlds})
    return joined(q.normalized(), inside, ("world",)).select("world", *selected(q)).groupBy("world", *names).agg(F.count("*").alias("n")).where("n > 1").select(*names).distinct()


def check_marginal(db: DirtyDatabase, relation: str) -> DataFrame:
    """Rows of a relation whose worlds do not sum to their own probability; none."""
    worlds, _ = enumerate_worlds(db)
    r = db[relation]
    return worlds[relation].join(world_probabilities(worlds, db), "world").groupBy(*r.df.columns).agg(F.sum("world_prob").alias("s")).where(F.abs(F.col("s") - F.col(r.prob_col)) > 1e-9)


def check_product(db: DirtyDatabase) -> DataFrame:
    """(total): the probabilities of all worlds together, 1."""
    worlds, _ = enumerate_worlds(db)
    return world_probabilities(worlds, db).agg(F.sum("world_prob").alias("total"))


def block_worlds(r: DirtyRelation, block: Column) -> DataFrame:
    """Worlds of each block of entities by itself, exact as blocks are independent: the relation's rows with `block`, the `world`
    of the block that they are in, and `world_prob`, that world's probability. block is the same for all rows of an entity;
    the work is linear in the table where blocks hold a bounded number of entities."""
    rows = index_clusters(r).withColumn("block", block)
    entity_size = F.when(F.col("__row") == 0, F.col("__size").cast("double")).otherwise(1.0)
    upto = F.product(entity_size).over(W.partitionBy("block").orderBy(*r.id_cols))
    sized = rows.withColumns({"__stride": F.round(upto / F.col("__size")).cast("long"), "__worlds": F.product(entity_size).over(W.partitionBy("block"))})
    bounded = F.when(F.col("__worlds") > MAX_WORLDS, F.raise_error(F.lit(f"more than {MAX_WORLDS} worlds")).cast("long")).otherwise(F.round("__worlds").cast("long"))
    every = sized.withColumn("world", F.explode(F.sequence(F.lit(0).cast("long"), bounded - 1)))
    inside = every.where(F.floor(F.col("world") / F.col("__stride")) % F.col("__size") == F.col("__row"))
    return inside.select(*r.df.columns, "block", "world", F.product(F.col(r.prob_col).cast("double")).over(W.partitionBy("block", "world")).alias("world_prob"))


def any_by_worlds(events: DataFrame, by: list[str], p: str) -> DataFrame:
    """(by, probability): whether any of a group's independent events happens, by listing what all of them can do, 2^n worlds
    for n events."""
    most = int(math.log2(MAX_WORLDS))
    groups = events.groupBy(*by).agg(F.collect_list(F.col(p).cast("double")).alias("ps"))
    n = F.when(F.size("ps") > most, F.raise_error(F.lit(f"more than {MAX_WORLDS} worlds")).cast("int")).otherwise(F.size("ps"))
    worlds = groups.withColumn("world", F.explode(F.sequence(F.lit(1), F.pow(F.lit(2.0), n).cast("int") - 1)))
    bits = F.transform("ps", lambda x, i: F.when(F.floor(F.col("world") / F.pow(F.lit(2.0), i)) % 2 == 1, x).otherwise(1 - x))
    return worlds.withColumn("w", F.aggregate(bits, F.lit(1.0), lambda a, x: a * x)).groupBy(*by).agg(F.sum("w").alias("probability"))
