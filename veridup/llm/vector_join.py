"""Near-duplicate vectors by an exact metric range join.

Cosine at least c between unit vectors is distance at most r = sqrt(2 - 2 c). Pivots, drawn from the vectors of a label,
divide them: each vector is at home in the cell of its nearest pivot. By the triangle inequality a vector within r of
one at home in cell q is at most 2 r farther from pivot q than from its own, and as the cells are bounded by hyperplanes, its
distance to the border of cell q is at most r; a vector meeting both is copied to cell q as a guest. So all links of a
vector are found among the members of its home cell, and cells are joined independently. Cells with more members than
a block holds are joined block by block, so no task holds more than two blocks, whatever the number of vectors.

In such a cell the home vectors within half the radius of the pivot are its core: they all link with each other, and with
every member so near the pivot that the triangle inequality makes it sure. These links are counted from sums, uncompared;
blocks are joined only for pairs about which the pivot says nothing. A dense clump thus costs what its fringe costs.

Equal vectors of a label are one class and are compared once. A pair of blocks yields, for each home vector, the number
of vectors linked, and a star for each local component instead of its pairs: nothing grows with the square of a group.

Vectors that are null, zero, or hold null or non-finite components, and rows with a null label, link with nothing.
Vectors of different lengths do not link; of any length they are read whole. Null vec_ids count as one number below all
others; rows that repeat a vec_id count each. Of equally near pivots the first is a vector's own. An empty table gives an
empty result. Other columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import connected_components, id_or_lowest, null_if_lowest, read, written

LEAST_COSINE = 0.98
#: Vectors of a block, and the mean number of vectors that a pivot shall stand for.
BLOCK = 2048
PER_PIVOT = 2048
#: All pivots together: they are sent to every task.
MOST_PIVOTS = 4096
#: Allowance for rounding when distances decide about copies; links themselves are decided by the cosine alone.
SLACK = 1e-6


def vector_classes(vectors: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", label: str = "label") -> tuple[DataFrame, DataFrame]:
    """(rows, classes): rows (vid, label, dim, h1, h2, valid), and one row (vid, label, dim, size, embedding) for each distinct valid vector of a label."""
    e = F.col("embedding")
    valid = e.isNotNull() & F.col("label").isNotNull() & ~F.exists(e, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(e, lambda x: x != 0)
    base = vectors.select(id_or_lowest(F.col(vec_id)).alias("vid"), F.col(label).alias("label"), F.col(embedding).cast("array<double>").alias("embedding"))
    rows = base.select("vid", "label", F.size("embedding").alias("dim"), F.xxhash64("embedding").alias("h1"), F.xxhash64(F.lit(3), "embedding").alias("h2"), F.coalesce(valid, F.lit(False)).alias("valid"), "embedding")
    classes = rows.where("valid").groupBy("label", "dim", "h1", "h2").agg(F.min("vid").alias("class"), F.count("*").alias("size"), F.first("embedding").alias("embedding"))
    return rows.drop("embedding"), classes


def _unit(column: pa.Array) -> np.ndarray:
    x = column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)
    big = np.abs(x).max(1, keepdims=True)
    x = x / big  # so that no square overflows or vanishes
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def draw_pivots(classes: DataFrame, per_pivot: int = PER_PIVOT, most: int = MOST_PIVOTS) -> dict[tuple, np.ndarray]:
    """Unit pivots by (label, dim), for labels with more vectors than one pivot stands for; `most` at the most in all."""
    sizes = classes.groupBy("label", "dim").count().where(F.col("count") > per_pivot).orderBy(F.desc("count"), "label", "dim").limit(most // 2).collect()
    total = sum(r["count"] for r in sizes)
    if not total:
        return {}
    wanted = [(r["label"], r["dim"], r["count"], max(2, min(math.ceil(r["count"] / per_pivot), most * r["count"] // total))) for r in sizes]
    steps = 1 << 30
    shares = classes.sparkSession.createDataFrame([(a, b, min(steps, int(steps * 1.5 * n / count) + 1), n) for a, b, count, n in wanted], classes.select("label", "dim").schema.add("share", "long").add("n", "integer"))
    drawn = classes.join(F.broadcast(shares), ["label", "dim"]).withColumn("draw", F.pmod("h1", F.lit(steps))).where("draw < share").select("label", "dim", "n", "draw", "class", "embedding").collect()
    out: dict[tuple, list] = {}
    for r in sorted(drawn, key=lambda r: (str(r["label"]), r["dim"], r["draw"], r["class"])):
        held = out.setdefault((r["label"], r["dim"]), [])
        if len(held) < r["n"]:
            held.append(r["embedding"])
    return {k: _unit(pa.array(v, pa.list_(pa.float64()))) for k, v in out.items() if len(v) > 1}


#: Vectors whose distances to all pivots are held at once.
ROWS_AT_ONCE = 512


def into_cells(classes: DataFrame, pivots: dict[tuple, np.ndarray], radius: float) -> DataFrame:
    """(label, dim, cell, home, dist, class, size, embedding): each vector in its home cell and, as a guest, in every cell whose
    home vectors may be within the radius; dist is its distance to the cell's pivot, null without pivots."""
    spark = classes.sparkSession
    shared = spark.sparkContext.broadcast(pivots)
    kind = classes.schema["label"].dataType.simpleString()

    def placed(x: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        d2 = np.maximum(0, 2 - 2 * x @ p.T)
        every = np.arange(len(x))
        own = d2.argmin(1)
        near2 = d2[every, own][:, None]
        d = np.sqrt(d2)
        between = np.sqrt(np.maximum(0, 2 - 2 * p[own] @ p.T))
        inside = (d <= np.sqrt(near2) + 2 * radius + SLACK) & (d2 - near2 <= 2 * radius * between + SLACK)
        inside[every, own] = True
        row, cell = np.nonzero(inside)
        return row, cell, cell == own[row], d[row, cell]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            labels, dims = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for key in dict.fromkeys(zip(labels, dims)):
                mine = np.array([k for k, x in enumerate(zip(labels, dims)) if x == key])
                p = shared.value.get(key)
                for begin in range(0, len(mine), ROWS_AT_ONCE):
                    part = batch.take(pa.array(mine[begin : begin + ROWS_AT_ONCE]))
                    n = part.num_rows
                    row, cell, home, dist = (np.arange(n), np.zeros(n, np.int64), np.ones(n, bool), None) if p is None else placed(_unit(part.column(4)), p)
                    for at in range(0, len(row), 4096):
                        to = slice(at, at + 4096)
                        some = part.take(pa.array(row[to]))
                        far = pa.nulls(some.num_rows, pa.float64()) if dist is None else pa.array(dist[to])
                        columns = [some.column(0), some.column(1), pa.array(cell[to].astype(np.int32)), pa.array(home[to]), far, *(some.column(k) for k in (2, 3, 4))]
                        yield pa.RecordBatch.from_arrays(columns, ["label", "dim", "cell", "home", "dist", "class", "size", "embedding"])

    return classes.select("label", "dim", "class", "size", "embedding").mapInArrow(run, f"label {kind}, dim int, cell int, home boolean, dist double, class long, size long, embedding array<double>")


def local_components(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest index reachable from each of n nodes over the links (a, b)."""
    low = np.arange(n)
    while True:
        new = low.copy()
        np.minimum.at(new, a, low[b])
        np.minimum.at(new, b, low[a])
        new = new[new]
        if (new == low).all():
            return low
        low = new


#: Of a cell's members: the core, those surely linked with all of it, and the others. Which groups of home vectors meet which of members.
CORE, SURE, OTHER = 0, 1, 2
MEETINGS = ((CORE, OTHER), (SURE, SURE), (SURE, OTHER), (OTHER, CORE), (OTHER, SURE), (OTHER, OTHER))


def grouped(cells: DataFrame, radius: float, block: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """(members, cores): the members of cells with their group and, for cells of more than a block, the number of blocks of
    each group of home vectors and of members; and one row (label, dim, cell, core, least, sure) for each core: the vectors
    in it, its smallest class, and the vectors surely linked with all of it."""
    key = ["label", "dim", "cell"]
    in_core = F.col("home") & (F.col("dist") <= radius / 2 - SLACK)
    big = cells.groupBy(*key).agg(F.count("*").alias("members"), F.max(F.when(in_core, F.col("dist"))).alias("reach")).where(F.col("members") > block)
    placed = cells.join(big.select(*key, "reach", F.lit(True).alias("big")), key, "left")
    group = F.when(F.col("reach").isNull(), OTHER).when(in_core, CORE).when(F.col("dist") + F.col("reach") <= radius - SLACK, SURE).otherwise(OTHER)
    placed = placed.withColumn("group", group)
    counts = [F.ceil(F.coalesce(F.sum(F.when((F.col("group") == g) & (F.col("home") | F.lit(side == "m")), 1)), F.lit(0)) / block).cast("int").alias(f"{side}{g}") for side in "hm" for g in (CORE, SURE, OTHER)]
    sums = [F.sum(F.when(F.col("group") == g, F.col("size"))).alias(n) for g, n in ((CORE, "core"), (SURE, "sure"))]
    of_cell = placed.where("big").groupBy(*key).agg(*counts, *sums, F.min(F.when(F.col("group") == CORE, F.col("class"))).alias("least"))
    members = placed.drop("reach", "big").join(of_cell.drop("core", "sure", "least"), key, "left")
    return members, of_cell.where("core is not null").select(*key, "core", "least", F.coalesce("sure", F.lit(0)).alias("sure"))


def sure_links(members: DataFrame, cores: DataFrame) -> DataFrame:
    """(kind, a, b) as in join_cells, for the links that the pivots make sure."""
    near = members.where(F.col("group") != OTHER).select("label", "dim", "cell", "home", "group", "class", "size").join(cores, ["label", "dim", "cell"])
    core = F.col("group") == CORE
    counts = near.where("home").select(F.lit(0).alias("kind"), F.col("class").alias("a"), F.when(core, F.col("core") - F.col("size") + F.col("sure")).otherwise(F.col("core")).alias("b")).where("b > 0")
    stars = near.select(F.lit(1).alias("kind"), F.col("class").alias("a"), F.col("least").alias("b")).where("a <> b")
    return counts.unionAll(stars)


def join_cells(cells: DataFrame, least: float, block: int = BLOCK) -> DataFrame:
    """(kind, a, b): kind 0 counts b vectors linked with class a, kind 1 says that classes a and b are in one component."""
    members, cores = grouped(cells, math.sqrt(max(0.0, 2 - 2 * least)), block)
    members = written(members, "vector-members")
    spread = F.xxhash64("class")

    def blocks(side: str, g: int) -> Column:
        """How many blocks a group of a cell has; cells of one block have one of others."""
        return F.coalesce(F.col(f"{side}{g}"), F.lit(1 if g == OTHER else 0))

    def meets(own: int, other: str, g: int) -> Column:
        """The blocks that a vector meets: (its own block's number, group and number of the other side)."""
        return F.when(blocks(other, g) > 0, F.transform(F.sequence(F.lit(0), blocks(other, g) - 1), lambda k: F.struct(F.lit(g).alias("with"), k.alias("block"))))

    def dealt(side: str, rows: DataFrame) -> DataFrame:
        other, parts = "m" if side == "h" else "h", []
        for g in (CORE, SURE, OTHER):
            partners = [b if side == "h" else a for a, b in MEETINGS if (a if side == "h" else b) == g]
            there = F.flatten(F.array_compact(F.array(*[meets(g, other, p) for p in partners])))
            own = rows.where(F.col("group") == g).withColumn("own", F.pmod(spread, F.greatest(blocks(side, g), F.lit(1))).cast("int")).withColumn("there", F.explode(there))
            parts.append(own)
        mine, theirs = ("hg", "i"), ("mg", "j")
        if side == "m":
            mine, theirs = theirs, mine
        return reduce(DataFrame.unionAll, [p.select("label", "dim", "cell", F.col("group").alias(mine[0]), F.col("own").alias(mine[1]), F.col("there.with").alias(theirs[0]), F.col("there.block").alias(theirs[1]), F.lit(side == "h").alias("role"), "class", "size", "embedding") for p in parts])

    as_home, as_member = dealt("h", members.where("home")), dealt("m", members)
    columns = ["label", "dim", "cell", "hg", "mg", "i", "j", "role", "class", "size", "embedding"]

    def run(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        role = group.column("role").to_numpy(zero_copy_only=False)
        ids, size = group.column("class").to_numpy(), group.column("size").to_numpy()
        if not role.any() or role.all():
            return pa.table({"kind": pa.array([], pa.int32()), "a": pa.array([], pa.int64()), "b": pa.array([], pa.int64())})
        x = _unit(group.column("embedding").combine_chunks())
        home, member = np.flatnonzero(role), np.flatnonzero(~role)
        hit = (x[home] @ x[member].T >= least) & (ids[home][:, None] != ids[member][None, :])
        counts = hit @ size[member].astype(np.float64)
        k, m = np.nonzero(hit)
        every, place = np.unique(ids, return_inverse=True)
        low = local_components(len(every), place[home[k]], place[member[m]])
        linked = np.flatnonzero(low != np.arange(len(every)))
        some = np.flatnonzero(counts)
        return pa.table({
            "kind": pa.array(np.repeat(np.array([0, 1], np.int32), [len(some), len(linked)])),
            "a": pa.array(np.concatenate([ids[home][some], every[linked]])),
            "b": pa.array(np.concatenate([counts[some].astype(np.int64), every[low[linked]]])),
        })

    compared = as_home.select(columns).unionAll(as_member.select(columns)).groupBy("label", "dim", "cell", "hg", "mg", "i", "j").applyInArrow(run, "kind int, a long, b long")
    return compared.unionAll(sure_links(members, cores))


def near_vectors(vectors: DataFrame, least: float = LEAST_COSINE, per_pivot: int = PER_PIVOT, block: int = BLOCK) -> DataFrame:
    """(vid, n_links, component, kept) for each row; vid is the vec_id, or the lowest number for null."""
    rows, classes = vector_classes(vectors)
    classes = written(classes, "vector-classes")
    cells = written(into_cells(classes, draw_pivots(classes, per_pivot), math.sqrt(max(0.0, 2 - 2 * least))), "vector-cells")
    found = written(join_cells(cells, least, block), "vector-links")
    counts = found.where("kind = 0").groupBy("a").agg(F.sum("b").alias("linked")).withColumnRenamed("a", "class")
    components = connected_components(found.where("kind = 1").select("a", "b")).withColumnRenamed("node", "class")
    of_class = classes.select("label", "dim", "h1", "h2", "class", "size").join(counts, "class", "left").join(components, "class", "left")
    known = of_class.select("label", "dim", "h1", "h2", (F.col("size") - 1 + F.coalesce("linked", F.lit(0))).alias("n_links"), F.coalesce("component", "class").alias("component"))
    valid = rows.where("valid").join(known, ["label", "dim", "h1", "h2"]).select("vid", "n_links", "component")
    alone = rows.where("not valid").select("vid", F.lit(0).cast("long").alias("n_links"), F.col("vid").alias("component"))
    return valid.unionAll(alone).withColumn("kept", F.col("vid") == F.col("component"))


def op2_metric_range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_vectors(read(spark, sf_dir, "embeddings"))
    return found.select(null_if_lowest(F.col("vid")).alias("vec_id"), "n_links", null_if_lowest(F.col("component")).alias("component_id"), "kept")


OP2_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings
), ok AS (
  SELECT vec_id, label, e, sqrt(list_inner_product(e, e)) AS size FROM v
  WHERE label IS NOT NULL AND e IS NOT NULL AND len(list_filter(e, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND list_inner_product(e, e) > 0
), links AS MATERIALIZED (
  SELECT a.vec_id AS a, b.vec_id AS b FROM ok a JOIN ok b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_inner_product(a.e, b.e) / (a.size * b.size) >= 0.98
), reach AS (
  SELECT vec_id AS origin, vec_id AS node FROM embeddings
  UNION
  SELECT reach.origin, links.b FROM reach JOIN links ON links.a = reach.node
), lowest AS (
  SELECT origin, min(node) AS component_id FROM reach GROUP BY origin
), degree AS (
  SELECT a, count(*) AS n FROM links GROUP BY a
)
SELECT origin AS vec_id, coalesce(n, 0)::BIGINT AS n_links, component_id, origin = component_id AS kept FROM lowest LEFT JOIN degree ON degree.a = origin
"""
