"""The worked examples, number by number."""

import pytest
from pyspark.sql import functions as F

from veridup.operators import baselines, extensions, probability, summary, worlds
from veridup.plans import derived, rewrite
from veridup.plans.joingraph import check_rewritable
from veridup.plans.query import SpjQuery
from veridup.sources import examples

RICH = SpjQuery((("id", "c.eid"),), (("c", "customer"),), filters=("c.balance > 10",))
PAIRS = SpjQuery((("oid", "o.eid"), ("cid", "c.eid")), (("o", "orders"), ("c", "customer")), ((("o", "cust_eid"), ("c", "eid")),), ("c.balance > 10",))
SMALL = SpjQuery((("id", "c.eid"),), (("o", "orders"), ("c", "customer")), ((("o", "cust_eid"), ("c", "eid")),), ("o.quantity < 5", "c.balance > 25"))
CARD = SpjQuery((("card", "t.card_eid"),), (("t", "card"), ("s", "customer")), ((("t", "cust_eid"), ("s", "eid")),), ("s.income > 100",))
ATTRS = ["name", "mktsegmt", "nation", "address"]


def got(df, column="probability"):
    return {tuple(r[c] for c in df.columns if c != column): pytest.approx(r[column], abs=1e-9) for r in df.collect()}


def test_card(spark):
    db = examples.cards(spark)
    assert got(rewrite.rewrite_group_sum(CARD, db)) == {("111",): 0.6}
    assert got(rewrite.rewrite_factored(CARD, db)) == {("111",): 0.6}
    assert got(worlds.answers_by_worlds(CARD, db)) == {("111",): 0.6}
    assert baselines.plain_answers(CARD, baselines.keep_most_probable(db)).count() == 0


def test_eight_worlds(spark):
    db = examples.orders(spark)
    found, n = worlds.enumerate_worlds(db)
    assert n == 8
    assert sorted(round(r["world_prob"], 9) for r in worlds.world_probabilities(found, db).collect()) == [0.03, 0.03, 0.07, 0.07, 0.12, 0.12, 0.28, 0.28]
    assert worlds.check_product(db).first()["total"] == pytest.approx(1)
    assert worlds.check_marginal(db, "customer").count() == 0
    assert worlds.check_disjoint(PAIRS, db).count() == 0
    assert {r["id"] for r in worlds.check_disjoint(SMALL, db).collect()} == {"c1"}


@pytest.mark.parametrize("plan", [rewrite.rewrite_group_sum, rewrite.rewrite_factored, worlds.answers_by_worlds])
def test_rewritable(spark, plan):
    db = examples.orders(spark)
    assert got(plan(RICH, db)) == {("c1",): 1.0, ("c2",): 0.2}
    assert got(plan(PAIRS, db)) == {("o1", "c1"): 1.0, ("o2", "c1"): 0.5, ("o2", "c2"): 0.1}


def test_outside_the_class(spark):
    db = examples.orders(spark)
    assert check_rewritable(SMALL, db).reasons == ("ROOT_ID_MISSING",)
    with pytest.raises(rewrite.NotRewritable, match="ROOT_ID_MISSING"):
        rewrite.rewrite_group_sum(SMALL, db)
    with pytest.raises(rewrite.NotRewritable):
        rewrite.rewrite_factored(SMALL, db)
    assert got(rewrite.rewrite_group_sum(SMALL, db, strict=False), "expected_multiplicity") == {("c1",): 0.45}
    assert got(worlds.answers_by_worlds(SMALL, db)) == {("c1",): 0.3}
    assert got(extensions.independent_projection(SMALL, db)) == {("c1",): 0.3}
    full = rewrite.complete_root_id(SMALL, db)
    assert check_rewritable(full, db).ok
    assert got(rewrite.rewrite_group_sum(full, db)) == got(worlds.answers_by_worlds(full, db))


def test_naive_and_certain(spark):
    db = examples.orders(spark)
    assert sorted((r["id"], round(r["probability"], 9)) for r in baselines.naive_row_probability(RICH, db).collect()) == [("c1", 0.3), ("c1", 0.7), ("c2", 0.2)]
    assert [r["id"] for r in derived.certain_answers(RICH, db).collect()] == ["c1"]
    assert [r["oid"] for r in derived.answers(PAIRS, db, top_k=2).collect()] == ["o1", "o2"]
    lines = worlds.lineage(PAIRS, db, {"orders": "rid", "customer": "rid"}).collect()
    assert sorted((r["row_o"], r["row_c"], round(r["lineage_prob"], 9)) for r in lines) == [("t1", "t4", 0.7), ("t1", "t5", 0.3), ("t2", "t4", 0.35), ("t2", "t5", 0.15), ("t3", "t6", 0.1)]


def test_sampling_contains_the_truth(spark):
    rows = {r["id"]: r for r in extensions.answers_by_sampling(SMALL, examples.orders(spark), 800).collect()}
    assert rows.keys() == {"c1"} and rows["c1"]["low"] <= 0.3 <= rows["c1"]["high"]


def test_matrix_and_summaries(spark):
    people = examples.people(spark)
    matrix = summary.normalized_matrix(people, "rid", ATTRS)
    assert {r["p"] for r in matrix.collect()} == {0.25} and matrix.count() == 24
    s = summary.summarize_clusters(people, ["eid"], ATTRS)
    first = {(r["attr"], r["value"]): round(r["p"], 3) for r in s.where("eid = 'c1'").collect()}
    assert first == {("name", "Mary"): 0.167, ("name", "Marion"): 0.083, ("mktsegmt", "banking"): 0.167, ("mktsegmt", "building"): 0.083, ("nation", "USA"): 0.25, ("address", "Jones Ave"): 0.167, ("address", "Jones ave"): 0.083}
    halves = [summary.summarize_clusters(people.where(c), ["eid"], ATTRS) for c in ("rid IN ('t1', 't4')", "rid NOT IN ('t1', 't4')")]
    merged = summary.merge_summaries(halves, ["eid"], 4)
    columns = ["eid", "attr", "value", "cnt", "size"]
    assert sorted(map(tuple, merged.select(columns).collect())) == sorted(map(tuple, s.select(columns).collect()))
    assert summary.mutual_information(s, ["eid"], 6).first()["bits"] == pytest.approx(1.0110, abs=1e-4)
    singles = summary.summarize_clusters(people, ["rid"], ATTRS)
    assert summary.mutual_information(singles, ["rid"], 6).first()["bits"] == pytest.approx(1.5221, abs=1e-4)
    assert summary.summary_maps(s, ["eid"]).where("eid = 'c3'").first()["distribution"] == {f"{a}={v}": 0.25 for a, v in zip(ATTRS, ("John", "banking", "Canada", "Baldwin"))}


def test_information_loss(spark):
    people = examples.people(spark)
    out = {r["rid"]: r for r in probability.prob_by_info_loss(people, ["eid"], ATTRS, keep_distance=True, n=6).collect()}
    printed = {"t1": (0.093, 0.332), "t2": (0.061, 0.391), "t3": (0.124, 0.277), "t4": (0.063, 0.5), "t5": (0.063, 0.5), "t6": (0.0, 1.0)}
    for rid, (d, p) in printed.items():
        assert out[rid]["distance"] == pytest.approx(d, abs=0.002) and out[rid]["prob"] == pytest.approx(p, abs=0.002)
    literal = {r["rid"]: r["distance"] for r in summary.info_loss_literal(people, "rid", ["eid"], ATTRS).collect()}
    for rid in literal:
        assert literal[rid] == pytest.approx(out[rid]["distance"], abs=1e-12)
    counted = {r["rid"]: r["prob"] for r in probability.info_loss_by_counts(people, ["eid"], ATTRS).collect()}
    assert all(counted[k] == pytest.approx(out[k]["prob"], abs=1e-12) for k in out)


def test_alike_rows_null_values_and_singletons(spark):
    df = spark.createDataFrame([(1, "a", None), (1, "a", None), (1, "a", None), (2, None, "x"), (2, "b", "x"), (3, None, None)], "eid int, u string, v string")
    out = probability.prob_by_info_loss(df, ["eid"], ["u", "v"]).groupBy("eid").agg(F.sum("prob").alias("s"), F.min("prob").alias("least")).collect()
    assert {r["eid"]: (round(r["s"], 9), round(r["least"], 9)) for r in out} == {1: (1.0, round(1 / 3, 9)), 2: (1.0, 0.5), 3: (1.0, 1.0)}
