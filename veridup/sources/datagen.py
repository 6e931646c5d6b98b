"""Making clean tables dirty: merging keys into entities of chosen mean size, or copying rows with noise."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import DirtyDatabase, DirtyRelation, ForeignKey, clean
from ..operators.probability import annotate, info_loss_sized, prob_uniform
from .scratch import written


def coarsened(key: Column | str, x: int) -> Column:
    """The entity of a non-negative key when keys merge into entities of 1 to 2x-1 rows, x on average; no shuffle.

    Each stretch of x (2x - 1) keys makes 2x - 1 entities of 1, 2, ..., 2x - 1 keys.
    """
    key = F.col(key) if isinstance(key, str) else key
    w = 2 * x - 1
    rest = key % (x * w)
    return ((F.floor(key / F.lit(x * w)) * w) + F.floor((1 + F.sqrt((1 + 8 * rest).cast("double"))) / 2) - 1).cast("long")


def coarsened_sql(key: str, x: int) -> str:
    """The same in DuckDB's SQL."""
    w = 2 * x - 1
    return f"CAST(({key} // {x * w}) * {w} + floor((1 + sqrt(CAST(1 + 8 * ({key} % {x * w}) AS DOUBLE))) / 2) - 1 AS BIGINT)"


def coarsen_fixed_rows(df: DataFrame, key: str, x: int, out: str = "eid") -> DataFrame:
    return df.withColumn(out, coarsened(key, x))


def mixed(key: str, copy: str, salt: int) -> str:
    """A pseudo-random number below 2**31 - 1 from a non-negative whole key and a copy's number, as an expression of either SQL."""
    return f"((({key} % 1000003) * 7919 + {copy} * 104729 + {salt} * 1299709 + 12345) * 48271 % 2147483647)"


def inflate_clean_rows(df: DataFrame, key: str, x: int, noise_cols: list[str], seed: int = 1) -> DataFrame:
    """Each row becomes 1 to 2x-1 copies of one entity, with a whole non-negative key. The first is true; in the others each
    noise column is changed for about half of them: text gets a typing error, a number moves by up to a tenth. Columns
    `copy` and `is_true` tell them apart."""
    many = F.expr(f"{mixed(key, '0L', seed)} % {2 * x - 1}").cast("int")
    copies = df.withColumn("copy", F.explode(F.sequence(F.lit(0), many))).withColumn("is_true", F.col("copy") == 0)
    for i, c in enumerate(noise_cols):
        h = F.expr(mixed(key, "cast(copy as bigint)", seed + 17 * (i + 1)))
        if dict(df.dtypes)[c] == "string":
            at = (F.floor(h / 2) % F.greatest(F.char_length(c), F.lit(1))).cast("int")
            changed = F.concat(F.substring(c, F.lit(1), at), F.lit("~"), F.substring(c, at + 2, F.char_length(c)))
        else:
            changed = (F.col(c) * (0.9 + (F.floor(h / 2) % 201) / 1000.0)).cast(dict(df.dtypes)[c])
        copies = copies.withColumn(c, F.when(F.col("is_true") | (h % 2 == 0), F.col(c)).otherwise(changed))
    return copies


def inflated_sql(source: str, key: str, x: int, text_cols: list[str], seed: int = 1) -> str:
    """The same rows in DuckDB's SQL, for noise in text columns."""

    def changed(i: int, c: str) -> str:
        h = mixed(key, "copy", seed + 17 * (i + 1))
        at = f"(({h} // 2) % greatest(length({c}), 1))"
        return f"CASE WHEN copy = 0 OR {h} % 2 = 0 THEN {c} ELSE substr({c}, 1, {at}) || '~' || substr({c}, {at} + 2) END AS {c}"

    every = f"SELECT *, unnest(generate_series(0, {mixed(key, '0', seed)} % {2 * x - 1})) AS copy FROM {source}"
    return f"(SELECT * REPLACE ({', '.join(changed(i, c) for i, c in enumerate(text_cols))}), copy = 0 AS is_true FROM ({every}))"


#: The ways of shipping; a line's is drawn from its keys.
SHIP_MODES = ("REG AIR", "AIR", "RAIL", "MAIL", "TRUCK", "SHIP", "FOB")
#: Lines of an order entity are numbered within it; the entity of lines is this many times the order's and its number.
LINES = 10_000
#: Likewise a part's and a supplier's entity make that of their offer.
SUPPLIERS = 100_000


#: What the distance of a row to its entity's summary compares.
ATTRIBUTES = {
    "customer": ("c_name", "c_nationkey", "c_acctbal", "c_mktsegment"),
    "supplier": ("s_name", "s_nationkey", "s_acctbal"),
    "part": ("p_name", "p_brand", "p_type", "p_size", "p_retailprice"),
    "orders": ("o_cust_eid", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"),
    "lineitem": ("l_part_eid", "l_supp_eid", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"),
    "partsupp": ("ps_supplycost", "ps_availqty"),
}


def largest_entity(name: str, x: int) -> int | None:
    """The bound on the rows of an entity that the merging of keys gives; None for offers, which are as dirty as they come."""
    return {"lineitem": x, "partsupp": None}.get(name, 2 * x - 1)


def by_info_loss(db: DirtyDatabase, x: int, dealt: tuple[str, ...] = ()) -> DirtyDatabase:
    """The database with the probabilities of all dirty relations from the distance to their entity's summary. dealt:
    relations whose plan leaves each entity's rows one after the other in one partition."""
    policy = {name: (lambda df, ids, name=name: info_loss_sized(df, ids, list(ATTRIBUTES[name]), largest=largest_entity(name, x), dealt=name in dealt)) for name in db.relations if name in ATTRIBUTES}
    return annotate(db, policy)


def dirty_tpch(spark, sf_dir: str, x: int = 3, only: set[str] | None = None, how: str = "uniform") -> DirtyDatabase:
    """The order tables with keys merged into entities of x rows on average, foreign keys propagated, and probabilities
    that are equal (`uniform`) or follow from the distance to the entity's summary (`infoloss`).

    partsupp is made of the lines: each gives an offer of its part by its supplier, so offers are naturally dirty.
    Dates of lines are days since 1970; commit and receipt days follow from the keys. only: relations to build.
    """
    if how not in ("uniform", "infoloss"):
        raise ValueError(how)

    def read(name: str) -> DataFrame:
        return spark.read.parquet(f"{sf_dir}/{name}.parquet")

    def wanted(*names: str) -> bool:
        return only is None or bool(only & set(names))

    out: list[DirtyRelation] = []
    if wanted("region"):
        out.append(clean("region", read("region"), ("r_regionkey",)))
    if wanted("nation"):
        out.append(clean("nation", read("nation"), ("n_nationkey",), (ForeignKey(("n_regionkey",), "region"),)))
    for name, key, fks in (("customer", "c_custkey", (ForeignKey(("c_nationkey",), "nation"),)), ("supplier", "s_suppkey", (ForeignKey(("s_nationkey",), "nation"),)), ("part", "p_partkey", ())):
        if wanted(name):
            eid = f"{key[0]}_eid"
            out.append(DirtyRelation(name, prob_uniform(coarsen_fixed_rows(read(name), key, x, eid), [eid]), (eid,), fks=fks))
    if wanted("orders"):
        o = coarsen_fixed_rows(coarsen_fixed_rows(read("orders"), "o_orderkey", x, "o_eid"), "o_custkey", x, "o_cust_eid")
        out.append(DirtyRelation("orders", prob_uniform(o, ["o_eid"]), ("o_eid",), fks=(ForeignKey(("o_cust_eid",), "customer"),)))
    if wanted("lineitem", "partsupp"):
        lines = dirty_lineitem(read("lineitem"), x)
        fks = (ForeignKey(("l_order_eid",), "orders"), ForeignKey(("l_part_eid",), "part"), ForeignKey(("l_supp_eid",), "supplier"), ForeignKey(("l_ps_eid",), "partsupp"))
        if wanted("lineitem"):
            # The order's entity is implied by the line's; naming it lets the numbering, the probabilities and a join share a shuffle.
            out.append(DirtyRelation("lineitem", prob_uniform(lines, ["l_order_eid", "l_eid"]), ("l_eid",), fks=fks))
        if wanted("partsupp"):
            out.append(DirtyRelation("partsupp", prob_uniform(partsupp_view(lines), ["ps_eid"]), ("ps_eid",), fks=(ForeignKey(("ps_part_eid",), "part"), ForeignKey(("ps_supp_eid",), "supplier"))))
    db = DirtyDatabase.of(*out)
    # Lines leave the window that numbers them sorted by their order's entity and by what their own is numbered by.
    return by_info_loss(db, x, ("lineitem",)) if how == "infoloss" else db


def stored(db: DirtyDatabase, label: str = "annotated") -> DirtyDatabase:
    """The database with every relation written once and read again: preparation is done, queries only are left."""
    return DirtyDatabase({n: r.with_df(written(r.df, f"{label}-{n}")) for n, r in db.relations.items()})


def dirty_lineitem(lineitem: DataFrame, x: int) -> DataFrame:
    """Lines with the entities of their order, part, supplier and offer, and their own: x consecutive lines of an order's entity."""
    from pyspark.sql import Window as W

    keyed = coarsen_fixed_rows(coarsen_fixed_rows(coarsen_fixed_rows(lineitem, "l_orderkey", x, "l_order_eid"), "l_partkey", x, "l_part_eid"), "l_suppkey", x, "l_supp_eid")
    place = F.row_number().over(W.partitionBy("l_order_eid").orderBy(*lineitem.columns)) - 1
    day = F.datediff("l_shipdate", F.lit("1970-01-01").cast("date")).cast("long")
    modes = F.array(*map(F.lit, SHIP_MODES))
    return keyed.withColumns({
        "l_eid": (F.col("l_order_eid") * LINES + F.floor(place / x)).cast("long"),
        "l_ps_eid": F.col("l_part_eid") * SUPPLIERS + F.col("l_supp_eid"),
        "l_shipday": day,
        "l_commitday": day + F.col("l_linenumber") * 7 - 20,
        "l_receiptday": day + 1 + F.col("l_partkey") % 30,
        "l_shipmode": F.get(modes, ((F.col("l_orderkey") + F.col("l_linenumber")) % 7).cast("int")),
    })


def partsupp_view(lines: DataFrame) -> DataFrame:
    """Each line as an offer: cost per piece to the cent, and the quantity at hand."""
    return lines.select(F.col("l_ps_eid").alias("ps_eid"), F.col("l_part_eid").alias("ps_part_eid"), F.col("l_supp_eid").alias("ps_supp_eid"), (F.floor(F.col("l_extendedprice") / F.col("l_quantity") * 100 + 0.5) / 100.0).alias("ps_supplycost"), F.col("l_quantity").alias("ps_availqty"))


def loss_sql(source: str, ids: list[str], attrs: list[str]) -> str:
    """A DuckDB query for the rows of a source and, as prob, their probabilities by information loss."""
    by = ", ".join(ids)
    g = "(({0} + 1) * log2({0} + 1) - {0} * log2({0}))"
    counts = ", ".join(f"count(*) OVER (PARTITION BY {by}, coalesce(CAST({a} AS VARCHAR), chr(1))) AS f_{i}" for i, a in enumerate(attrs))
    d = " + ".join(f"({g.format('k_')} - {g.format(f'f_{i}')})" for i in range(len(attrs)))
    return f"""(SELECT * EXCLUDE (k_, d_, s_, {", ".join(f"f_{i}" for i in range(len(attrs)))}), CASE WHEN k_ = 1 THEN 1.0::DOUBLE WHEN s_ <= 1e-12 THEN 1.0::DOUBLE / k_ ELSE (1 - d_ / s_) / (k_ - 1) END AS prob FROM
  (SELECT *, sum(d_) OVER (PARTITION BY {by}) AS s_ FROM (SELECT *, ({d}) / {len(attrs)}.0::DOUBLE AS d_ FROM (SELECT *, count(*) OVER (PARTITION BY {by}) AS k_, {counts} FROM {source}))))"""


def dirty_tpch_sql(x: int = 3, how: str = "uniform") -> str:
    """The same relations as DuckDB common table expressions, named d_<relation>."""
    modes = "[" + ", ".join(f"'{m}'" for m in SHIP_MODES) + "]"
    order = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"

    def e(key: str) -> str:
        return coarsened_sql(key, x)

    def annotated(name: str, eid: str, source: str) -> str:
        if how == "uniform":
            return f"d_{name} AS (SELECT *, 1.0::DOUBLE / count(*) OVER (PARTITION BY {eid}) AS prob FROM {source})"
        return f"d_{name} AS {loss_sql(source, [eid], list(ATTRIBUTES[name]))}"

    return f"""d_region AS (SELECT *, 1.0::DOUBLE AS prob FROM region),
d_nation AS (SELECT *, 1.0::DOUBLE AS prob FROM nation),
{annotated("customer", "c_eid", f"(SELECT *, {e('c_custkey')} AS c_eid FROM customer)")},
{annotated("supplier", "s_eid", f"(SELECT *, {e('s_suppkey')} AS s_eid FROM supplier)")},
{annotated("part", "p_eid", f"(SELECT *, {e('p_partkey')} AS p_eid FROM part)")},
{annotated("orders", "o_eid", f"(SELECT *, {e('o_orderkey')} AS o_eid, {e('o_custkey')} AS o_cust_eid FROM orders)")},
lines_keyed AS (SELECT *, {e("l_orderkey")} AS l_order_eid, {e("l_partkey")} AS l_part_eid, {e("l_suppkey")} AS l_supp_eid,
  CAST(date_diff('day', TIMESTAMP '1970-01-01', l_shipdate) AS BIGINT) AS l_shipday FROM lineitem),
lines_placed AS (SELECT *, l_order_eid * {LINES} + (row_number() OVER (PARTITION BY l_order_eid ORDER BY {order}) - 1) // {x} AS l_eid,
  l_part_eid * {SUPPLIERS} + l_supp_eid AS l_ps_eid, l_shipday + l_linenumber * 7 - 20 AS l_commitday, l_shipday + 1 + l_partkey % 30 AS l_receiptday,
  {modes}[(l_orderkey + l_linenumber) % 7 + 1] AS l_shipmode FROM lines_keyed),
{annotated("lineitem", "l_eid", "lines_placed")},
{annotated("partsupp", "ps_eid", f"(SELECT l_ps_eid AS ps_eid, l_part_eid AS ps_part_eid, l_supp_eid AS ps_supp_eid, floor(l_extendedprice / l_quantity * 100 + CAST(0.5 AS DOUBLE)) / CAST(100 AS DOUBLE) AS ps_supplycost, l_quantity AS ps_availqty FROM lines_placed)")}"""
