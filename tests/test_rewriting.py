"""Random small databases: both rewritings against the sum over worlds; the query class; the SQL front end."""

import random
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from veridup.model import DirtyDatabase, DirtyRelation, ForeignKey
from veridup.operators import clustering, extensions, worlds
from veridup.plans import rewrite, sqlfront
from veridup.plans.joingraph import JoinGraph, check_rewritable
from veridup.plans.query import SpjQuery
from veridup.sources import datagen, workloads


def random_db(spark, seed):
    """a refers to b, and b to c; entities of one to three rows."""
    pick = random.Random(seed)

    def rows(entities, width):
        out = []
        for e in range(entities):
            k = pick.choice([1, 1, 2, 3])
            weights = [pick.randint(1, 4) for _ in range(k)]
            for w in weights:
                out.append((e, *[pick.randint(0, 2) for _ in range(width)], w / sum(weights)))
        return out

    a = spark.createDataFrame(rows(3, 2), "id int, fk int, x int, prob double")
    b = spark.createDataFrame(rows(3, 2), "id int, fk int, y int, prob double")
    c = spark.createDataFrame(rows(2, 1), "id int, z int, prob double")
    return DirtyDatabase.of(DirtyRelation("a", a, ("id",), fks=(ForeignKey(("fk",), "b"),)), DirtyRelation("b", b, ("id",)), DirtyRelation("c", c, ("id",)))


CHAIN = SpjQuery((("id", "a.id"), ("y", "b.y")), (("a", "a"), ("b", "b"), ("c", "c")), ((("a", "fk"), ("b", "id")), (("b", "fk"), ("c", "id"))), ("a.x < 2", "c.z > 0"))
SAME = SpjQuery((("id", "a.id"), ("z", "c.z")), (("a", "a"), ("b", "b"), ("c", "c")), ((("a", "id"), ("b", "id")), (("b", "fk"), ("c", "id"))), ("a.x < 2",))
CHILD = SpjQuery((("id", "b.id"), ("y", "b.y")), (("a", "a"), ("b", "b")), ((("a", "fk"), ("b", "id")),), ("a.x < 2",))


def table(df, column="probability"):
    return {tuple(r[c] for c in df.columns if c != column): r[column] for r in df.collect()}


@pytest.mark.parametrize("seed", range(4))
@pytest.mark.parametrize("q", [CHAIN, SAME], ids=["chain", "id_to_id"])
def test_against_worlds(spark, seed, q):
    db = random_db(spark, seed)
    truth = table(worlds.answers_by_worlds(q, db))
    for plan in (rewrite.rewrite_group_sum, rewrite.rewrite_factored):
        found = table(plan(q, db))
        assert found.keys() == truth.keys()
        assert all(found[k] == pytest.approx(truth[k], abs=1e-9) and 0 < found[k] <= 1 + 1e-9 for k in truth)


@pytest.mark.parametrize("seed", range(3))
def test_child_projection(spark, seed):
    db = random_db(spark, seed)
    truth = table(worlds.answers_by_worlds(CHILD, db))
    exact = table(extensions.independent_projection(CHILD, db))
    forced = table(rewrite.rewrite_group_sum(CHILD, db, strict=False), "expected_multiplicity")
    assert exact.keys() == truth.keys() == forced.keys()
    for k in truth:
        assert exact[k] == pytest.approx(truth[k], abs=1e-9) and forced[k] >= truth[k] - 1e-9


def q(joins, relations="a b c", select=(("id", "a.id"),), filters=()):
    return SpjQuery(tuple(select), tuple((r.split("=")[0], r.split("=")[-1]) for r in relations.split()), tuple(joins), tuple(filters))


@pytest.mark.parametrize(
    ("query", "reason"),
    [
        (q([(("a", "fk"), ("b", "fk"))], "a b"), "FK_FK_JOIN"),
        (q([(("a", "fk"), ("c", "id")), (("b", "fk"), ("c", "id"))]), "NOT_TREE"),
        (q([(("a", "fk"), ("b", "id")), (("b", "fk"), ("a", "id"))], "a b"), "NOT_TREE"),
        (q([], "a b"), "NOT_TREE"),
        (q([(("a", "fk"), ("k", "id"))], "a k=a"), "SELF_JOIN"),
        (q([(("a", "fk"), ("b", "id"))], "a b", (("x", "a.x"),)), "ROOT_ID_MISSING"),
        (q([(("a", "fk"), ("b", "id"))], "a b", filters=("a.x < b.y",)), "NON_EQUI_JOIN"),
    ],
)
def test_refusals(spark, query, reason):
    assert reason in check_rewritable(query, random_db(spark, 0)).reasons


def test_workload_roots(spark):
    db = datagen.dirty_tpch(spark, "/root/testdata/sf0.001", 3)
    for name, query in workloads.QUERIES.items():
        printed, full = check_rewritable(query, db), check_rewritable(rewrite.complete_root_id(query, db), db)
        assert printed.reasons == ("ROOT_ID_MISSING",) and full.ok and full.root[0] in ("l", "ps"), name
    assert len(JoinGraph.of(workloads.QUERIES["f6"].normalized(), db).arcs) == 5


@pytest.mark.parametrize("trusted", [False, True])
def test_trusted_keys_skip_relations(spark, trusted):
    db = datagen.dirty_tpch(spark, "/root/testdata/sf0.001", 3, {"lineitem", "orders", "customer"})
    wide = SpjQuery((("l_eid", "l.l_eid"),), (("l", "lineitem"), ("o", "orders"), ("c", "customer")), ((("l", "l_order_eid"), ("o", "o_eid")), (("o", "o_cust_eid"), ("c", "c_eid"))), ("l.l_quantity < 5",))
    plan = rewrite.rewrite_factored(wide, db, trusted_fks=trusted)
    assert ("o_totalprice" in plan._jdf.queryExecution().toString() or "Join" in plan._jdf.queryExecution().toString()) is not trusted
    assert plan.agg(F.sum("probability")).first()[0] == pytest.approx(rewrite.rewrite_group_sum(wide, db).agg(F.sum("probability")).first()[0])


def test_filters_reach_the_scan(spark):
    db = workloads.database(spark, "/root/testdata/sf0.001", "f3")
    plan = workloads.query("f3", db, "id_completed", order=False)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "cast(o_orderdate" not in plan


def test_sql_front_end(spark):
    db = random_db(spark, 1)
    text = "SELECT a.id, b.y AS y FROM a JOIN b ON a.fk = b.id JOIN c ON b.fk = c.id WHERE a.x < 2 AND c.z > 0"
    parsed = sqlfront.parse_spj(spark, text, db)
    assert set(parsed.joins) == {tuple(sorted(j)) for j in CHAIN.joins} and len(parsed.filters) == 2
    assert table(sqlfront.sql_with_probability(spark, db, text)) == pytest.approx(table(rewrite.rewrite_group_sum(CHAIN, db)))
    db.register(spark)
    assert table(spark.sql(rewrite.rewrite_sql(CHAIN, db))) == pytest.approx(table(rewrite.rewrite_group_sum(CHAIN, db)))
    ordered = sqlfront.parse_spj(spark, "SELECT a.id, a.x FROM a WHERE a.x < 2 ORDER BY a.x DESC LIMIT 3", db)
    assert ordered.order_by == ("x desc",) and ordered.limit == 3


@pytest.mark.parametrize("text", ["SELECT id, count(*) FROM a GROUP BY id", "SELECT DISTINCT id FROM a", "SELECT a.id FROM a LEFT JOIN b ON a.fk = b.id", "SELECT id FROM a UNION SELECT id FROM b", "SELECT id FROM a WHERE fk IN (SELECT id FROM b)"])
def test_sql_refusals(spark, text):
    with pytest.raises(sqlfront.NotSpj):
        sqlfront.parse_spj(spark, text, random_db(spark, 2))


def test_validation_finds_faults(spark):
    db = random_db(spark, 3)
    assert all(r["n_bad"] == 0 for r in clustering.validate(db).collect())
    bad = spark.createDataFrame([(1, 9, 0, 0.7), (1, 1, 0, 0.7), (None, 1, 0, 1.0)], "id int, fk int, x int, prob double")
    found = {r["check"]: r["n_bad"] for r in clustering.validate(db.with_relation(replace(db["a"], df=bad))).collect() if r["relation"] == "a"}
    assert found == {"id_not_null": 1, "prob_range": 0, "prob_sum": 1, "fk_b": 1}


def test_too_many_worlds(spark):
    db = datagen.dirty_tpch(spark, "/root/testdata/sf0.001", 3, {"customer"})
    with pytest.raises(worlds.TooManyWorlds):
        worlds.enumerate_worlds(db)
