"""Generators, matchers, streams and measures; every registered query with SQL against DuckDB."""

import datetime
import math
from decimal import Decimal

import duckdb
import pytest
from pyspark.sql import functions as F

from veridup import registry
from veridup.functions import metrics
from veridup.operators import baselines, clustering, extensions, probability, summary, worlds
from veridup.plans import rewrite
from veridup.plans.query import SpjQuery
from veridup.sources import datagen, io, scratch, workloads
from veridup.streaming import answers as streaming

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.mark.parametrize("x", [1, 2, 3, 5])
def test_coarsening(spark, x):
    block = x * (2 * x - 1)
    sizes = datagen.coarsen_fixed_rows(spark.range(4 * block), "id", x).groupBy("eid").count().groupBy("count").agg(F.count("*").alias("n")).collect()
    assert {r["count"]: r["n"] for r in sizes} == {k: 4 for k in range(1, 2 * x)}


def test_inflation_has_one_true_row(spark):
    c = datagen.inflate_clean_rows(spark.read.parquet(f"{SF}/customer.parquet"), "c_custkey", 3, ["c_name", "c_acctbal"])
    per = c.groupBy("c_custkey").agg(F.count("*").alias("k"), F.sum(F.col("is_true").cast("int")).alias("t")).collect()
    assert {r["t"] for r in per} == {1} and {r["k"] for r in per} == {1, 2, 3, 4, 5}


def test_matchers(spark):
    df = spark.createDataFrame([(1, "Ann  Lee", "a"), (2, "ann lee!", "a"), (3, "Ann Leo", "a"), (4, "Bob", "b"), (5, None, "b")], "k long, t string, b string")
    assert clustering.cluster_by_text(df, "t").select("eid").distinct().count() == 4
    assert clustering.cluster_by_key(df, ["b"]).select("eid").distinct().count() == 2
    near = {r["k"]: r["eid"] for r in clustering.cluster_by_blocking(df, "k", "t", F.col("b"), 3).collect()}
    assert near == {1: 1, 2: 2, 3: 1, 4: 4, 5: 5}


def test_blocking_closes_long_chains(spark):
    """Twenty texts in one chain are one entity; null texts and null blocks link with nothing of another block."""
    rows = [(k, "a" * k + "b" * (20 - k), "z") for k in range(20)] + [(100, None, "z"), (101, "aaa" + "b" * 17, "z"), (102, "aaa" + "b" * 17, None), (103, "aab", "z")]
    df = spark.createDataFrame(rows, "k long, t string, b string")
    found = {r["k"]: r["eid"] for r in clustering.cluster_by_blocking(df, "k", "t", F.col("b"), 1).collect()}
    assert found == {**dict.fromkeys([*range(20), 101], 0), 100: 100, 102: 102, 103: 103}


def test_scratch_needs_a_shared_folder_on_a_cluster(spark):
    class Context:
        master, getCheckpointDir = "spark://host:7077", staticmethod(lambda: None)

    class Session:
        sparkContext, conf = Context(), type("C", (), {"get": staticmethod(lambda k, d: None)})

    with pytest.raises(RuntimeError):
        scratch.scratch_root(Session())


def test_sources_and_survivorship(spark):
    df = spark.createDataFrame([(1, "s1", 10.0), (1, "s2", 30.0), (2, "s9", 5.0), (2, "s9", 7.0)], "eid int, source string, v double")
    out = probability.prob_by_source(df, ["eid"], "source", {"s1": 3.0, "s2": 1.0})
    assert sorted((r["eid"], r["prob"]) for r in out.collect()) == [(1, 0.25), (1, 0.75), (2, 0.5), (2, 0.5)]
    assert {r["eid"]: r["v"] for r in baselines.survivorship(df, ["eid"], {"v": "avg"}).collect()} == {1: 20.0, 2: 6.0}


def test_save_and_load(spark, tmp_path):
    db = datagen.dirty_tpch(spark, SF, 3, {"customer", "orders"})
    io.save_annotated(db, str(tmp_path))
    again = io.load_db(spark, str(tmp_path), {"customer": (("c_eid",), ()), "orders": (("o_eid",), ())})
    assert again["orders"].df.count() == 1500
    io.save_annotated(db, str(tmp_path / "b"), buckets=4)
    assert io.bucketed_db(spark, db)["customer"].df.groupBy("c_eid").count()._jdf.queryExecution().executedPlan().toString().count("Exchange") == 0
    pairs = registry.PAIRS
    near = rewrite.rewrite_factored(SpjQuery((*pairs.select, ("segment", "c.c_mktsegment")), pairs.relations, pairs.joins, pairs.filters), io.bucketed_db(spark, db))
    assert "REPARTITION_BY_COL" not in near._jdf.queryExecution().executedPlan().toString()
    plain = rewrite.rewrite_group_sum(pairs, db)
    assert near.agg(F.round(F.sum("probability"), 6)).first() == plain.agg(F.round(F.sum("probability"), 6)).first()
    for name in db.relations:
        spark.sql(f"DROP TABLE annotated_{name}")


@pytest.mark.parametrize("fmt", ["parquet", "orc", "csv", "json"])
def test_table_formats(spark, tmp_path, fmt):
    df = spark.read.parquet(f"{SF}/customer.parquet")
    df.write.format(fmt).save(f"{tmp_path}/customer.{fmt}")
    options = {"schema": df.schema} if fmt in ("csv", "json") else {}
    again = io.read_table(spark, str(tmp_path), "customer", fmt, **options)
    assert again.schema.simpleString() == df.schema.simpleString() and sorted(map(tuple, again.collect())) == sorted(map(tuple, df.collect()))
    if options:
        with pytest.raises(ValueError):
            io.read_table(spark, str(tmp_path), "customer", fmt)


def test_stream_equals_batch(spark, tmp_path):
    source = tmp_path / "in"
    spark.read.parquet(f"{SF}/events.parquet").orderBy("ts").repartitionByRange(3, "ts").write.parquet(str(source))
    schema = spark.read.parquet(str(source)).schema
    events = spark.readStream.schema(schema).parquet(str(source))
    query = streaming.slot_answers(events).writeStream.format("memory").queryName("slots").outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    query.awaitTermination(90)
    emitted = {tuple(r) for r in spark.table("slots").collect()}
    everything = {tuple(r) for r in streaming.slot_answers(spark.read.parquet(str(source))).collect()}
    assert emitted and emitted <= everything
    last = max(r[0] for r in everything)
    assert all(r[0] >= last - datetime.timedelta(days=2) for r in everything - emitted)


def test_stream_annotation(spark, tmp_path):
    source = tmp_path / "in"
    spark.read.parquet(f"{SF}/events.parquet").write.parquet(str(source))
    seen = []
    events = streaming.without_repeats(spark.readStream.schema(spark.read.parquet(str(source)).schema).parquet(str(source)))
    streaming.annotate_batches(events, ["value"], lambda df, n: seen.append(df.agg(F.count("*"), F.min("prob"), F.max("prob")).first()), str(tmp_path / "c")).awaitTermination(90)
    assert sum(r[0] for r in seen) == 1000 and all(0 < r[1] <= r[2] <= 1 for r in seen if r[0])


def test_measures(spark):
    a = spark.createDataFrame([(1, 0.5), (2, 1.0)], "k int, probability double")
    b = spark.createDataFrame([(1, 0.4), (3, 1.0)], "k int, probability double")
    e = metrics.answer_error(a, b, ["k"]).first()
    assert (round(e["max_abs"], 9), e["missing"], e["extra"]) == (1.0, 1, 1)
    assert tuple(metrics.answer_quality(a, b, ["k"]).first()) == (0.5, 0.5)
    steps = [(r["relation"], r["step"]) for r in metrics.offline_times(spark, SF, (1,)).collect()]
    assert sorted(steps) == sorted([(n, k) for n in datagen.ATTRIBUTES for k in ("probability", "scan")] + [("lineitem", "propagate"), ("orders", "propagate")])
    assert metrics.sizes_beside(spark, "/root/testdata/sf0.01") == [SF, "/root/testdata/sf0.01"] and metrics.sizes_beside(spark, "/a/b") == ["/a/b"]
    sizes = metrics.sweep_size(spark, metrics.sizes_beside(spark, "/root/testdata/sf0.01"), ["f5"]).collect()
    assert [r["lines"] for r in sizes] == [6000, 60000] and len({r["slope"] for r in sizes}) == 1
    plans = metrics.overhead(spark, SF, ["f5", "f10"]).collect()
    assert len(plans) == 8 and all(r["ratio"] == 1 for r in plans if r["plan"] == "original")
    assert len(metrics.sweep_inconsistency(spark, SF, "f5", (1, 2)).collect()) == 8


@pytest.mark.parametrize("x", [3, 25])
def test_information_loss_plans_agree(spark, x):
    d = datagen.dirty_lineitem(spark.read.parquet(f"{SF}/lineitem.parquet"), x).withColumn("l_quantity", F.when(F.col("l_partkey") % 5 > 0, F.col("l_quantity")))
    attrs = ["l_quantity", "l_returnflag", "l_shipdate"]
    key = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]
    rows = [sorted(map(tuple, f(d, ["l_eid"], attrs).select(*key, F.round("prob", 9)).collect())) for f in (probability.prob_by_info_loss, probability.info_loss_by_arrays, probability.info_loss_by_counts, probability.info_loss_sized)]
    assert rows[0] == rows[1] == rows[2] == rows[3]


def test_custom_distance(spark):
    """A measure of one's own, in pandas; here the number of letters that differ in place, as the edit distance has it too."""
    df = spark.createDataFrame([(1, "abc"), (1, "abc"), (1, "axc"), (2, "q"), (3, "ab"), (3, "cd")], "eid int, t string")

    def differing(values, modes):
        return (values.str.len() != modes.str.len()).astype(float) + [sum(x != y for x, y in zip(a, b)) for a, b in zip(values, modes)]

    own, edit = (sorted(map(tuple, f.collect())) for f in (probability.prob_by_custom_distance(df, ["eid"], ["t"], differing), probability.prob_by_edit_distance(df, ["eid"], ["t"])))
    assert own == edit and (1, "axc", 0.0) in own


def test_rows_without_an_id(spark):
    df = spark.createDataFrame([(1, "a"), (1, "b"), (None, "c"), (None, "d"), (None, "e")], "eid long, t string")
    out = probability.prob_uniform(clustering.with_singletons(df, "eid"), ["eid"]).collect()
    assert sorted((r["t"], r["prob"]) for r in out) == [("a", 0.5), ("b", 0.5), ("c", 1.0), ("d", 1.0), ("e", 1.0)]
    assert len({r["eid"] for r in out}) == 4 and all(r["eid"] < 0 for r in out if r["t"] > "b")


def test_world_picks(spark):
    rows = {tuple(r) for r in worlds.world_picks()(F.array(F.lit(2), F.lit(1), F.lit(3))).collect()}
    assert len(rows) == 18 and {(w, e): p for w, e, p in rows}[5, 2] == 2
    assert len({tuple(sorted((e, p) for w, e, p in rows if w == k)) for k in range(6)}) == 6


def test_chosen_plan(spark):
    """Many sizes that multiply: sums before joins; else the flat plan. Products without a predicate are refused."""
    db = datagen.dirty_tpch(spark, SF, 3)
    sizes = dict.fromkeys(datagen.ATTRIBUTES, 5.0)
    picked = {n: rewrite.multiplicity(workloads.QUERIES[n], sizes) >= rewrite.FACTORED_FROM for n in workloads.QUERIES}
    assert [n for n, p in picked.items() if p] == ["f6"]
    count = {(n, f): workloads.query(n, db, f, False, sizes)._jdf.queryExecution().optimizedPlan().toString().count("Aggregate [") for n in ("f6", "f13") for f in ("chosen", "factored", "id_completed")}
    # The widest workload sums its parts, which only filter, and its answers; the flat plan the answers alone.
    assert count["f6", "id_completed"] == 1 and count["f6", "chosen"] == 2 < count["f6", "factored"]
    assert count["f13", "chosen"] == count["f13", "id_completed"]
    assert rewrite.rewrite_chosen(registry.PAIRS, db).count() == rewrite.rewrite_group_sum(registry.PAIRS, db).count()
    with pytest.raises(ValueError):
        rewrite.rewrite_group_sum(SpjQuery((("o_eid", "o.o_eid"),), (("o", "orders"), ("c", "customer"))), db, strict=False)


def test_streamed_summaries(spark, tmp_path):
    """Counts kept by a stream over three batches equal the summary of all rows."""
    source = tmp_path / "in"
    spark.read.parquet(f"{SF}/events.parquet").repartition(3).write.parquet(str(source))
    everything = spark.read.parquet(str(source))
    events = spark.readStream.schema(everything.schema).option("maxFilesPerTrigger", 1).parquet(str(source))
    query = streaming.streamed_summaries(events, ["value", "props"], watermark=None).writeStream.format("memory").queryName("summaries").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    query.awaitTermination(120)
    whole = summary.summarize_clusters(everything.withColumn("window_start", F.date_trunc("day", "ts")), ["window_start", "user_id", "event_type"], ["value", "props"])
    columns = ["window_start", "user_id", "event_type", "attr", "value", "cnt"]
    assert sorted(map(str, spark.table("summaries").select(columns).collect())) == sorted(map(str, whole.select(columns).collect()))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return con


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else repr(v + 0.0)
    return v.replace(tzinfo=None).isoformat() if isinstance(v, datetime.datetime) else str(v)


@pytest.mark.parametrize("name", sorted(n for n in registry.ORACLES if not n.startswith("f") or n in ("f2_prob", "f3_factored", "f3_prob", "f6_factored", "f6_infoloss", "f6_plain", "f6_printed", "f9_printed", "f12_plain", "f13_factored", "f13_infoloss")))
def test_query_against_sql(spark, duck, name):
    df = registry.QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    cursor = duck.execute(registry.ORACLES[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == columns
    expected = sorted("|".join(plain(r[names.index(c)]) for c in columns) for r in cursor.fetchall())
    assert sorted("|".join(plain(r[c]) for c in columns) for r in df.collect()) == expected


def test_counted_values_in_batches(spark, monkeypatch):
    """Entities that end in later batches, nulls, NaN, signed zeros and decimals; large entities by joined counts, without a second deal of rows."""
    rows = [(None if k % 41 == 0 else k % 9 if k % 3 else k, k % 2, None if k % 7 == 0 else f"v{k % 5}", [0.0, -0.0, float("nan"), 1.5][k % 4], Decimal(k % 3)) for k in range(900)]
    df = spark.createDataFrame(rows, "e long, h int, t string, x double, m decimal(9,2)").withColumn("row", F.monotonically_increasing_id())
    attrs = ["t", "x", "m"]

    def shown(out):
        return sorted((r["row"], round(r["prob"], 9)) for r in out.collect())

    expected = shown(probability.prob_by_info_loss(df, ["e", "h"], attrs))
    assert len(expected) == 900
    for rows_at_once in (1, 50, 10_000):
        monkeypatch.setattr(probability, "COUNTED_ROWS", rows_at_once)
        assert shown(probability.info_loss_by_batches(df, ["e", "h"], attrs)) == expected
    for largest in (0, 20, 1000):
        assert shown(probability.info_loss_by_counts(df, ["e", "h"], attrs, largest=largest)) == expected
    assert probability.info_loss_by_batches(df.limit(0), ["e", "h"], attrs).count() == 0


@pytest.mark.parametrize("x", [1, 3, 25])
def test_lines_are_dealt_once(spark, x):
    """Numbering an order entity's lines leaves them by entity, so their probabilities need no shuffle or sort of their own."""
    lines = datagen.dirty_tpch(spark, SF, x, {"lineitem"}, "infoloss")["lineitem"].df
    plan = lines._jdf.queryExecution().optimizedPlan().toString()
    assert "RepartitionByExpression" not in plan and "Sort [" not in plan
    bare = datagen.dirty_lineitem(spark.read.parquet(f"{SF}/lineitem.parquet"), x)
    expected = probability.info_loss_by_batches(bare, ["l_eid"], list(datagen.ATTRIBUTES["lineitem"]))
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_eid"]
    a, b = (sorted((*[r[k] for k in keys], round(r["prob"], 9)) for r in d.select(*keys, "prob").collect()) for d in (lines, expected))
    assert len(a) == 6000 and a == b


def test_long_plans_are_timed_once(monkeypatch):
    """A warm-up that takes long counts itself; a short one does not."""
    for first, runs, warm, expected, made in ((9.0, 1, True, 9.0, 1), (9.0, 3, True, 2.0, 3), (1.0, 1, True, 2.0, 2), (1.0, 1, False, 1.0, 1)):
        times = [2.0] * 5 + [first]
        monkeypatch.setattr(metrics, "scan_seconds", lambda df: times.pop())
        assert metrics.seconds(lambda: None, runs, warm) == expected and len(times) == 6 - made


def test_sampled_answers_hold_all_at_once(spark, tmp_path):
    """One of 120,000 entities whose share of 64 worlds is 0.47 at a probability of 0.2: no error, as so many answers have such ones."""
    rows = [(k, "n", 1, 6000.0 if k == 279700 else 1.0, "A") for k in range(279700, 279705)]
    spark.createDataFrame(rows, "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string").write.parquet(f"{tmp_path}/customer.parquet")
    spark.read.parquet(f"{SF}/orders.parquet").limit(0).write.parquet(f"{tmp_path}/orders.parquet")
    assert [tuple(r) for r in registry.QUERIES["sampled_rich_customers"](spark, str(tmp_path)).collect()] == [(1, 0)]
    shares = spark.createDataFrame([(0.2, 29 / 64), (0.2, 1.0), (1.0, 63 / 64), (0.0, 1 / 64), (1.0, 1.0), (0.0, 0.0)], "exact double, share double")
    found = shares.select(extensions.beyond_chance("share", "exact", 64, F.lit(1)).alias("x"), extensions.beyond_chance("share", "exact", 64, F.lit(10**9)).alias("y")).collect()
    assert [r["x"] for r in found] == [r["y"] for r in found] == [False, True, True, True, False, False]


@pytest.mark.parametrize("name", ["class_verdicts", "example_card", "example_lemmas", "example_orders", "example_people", "example_small_orders", "example_worlds"])
def test_every_query_reads_given_tables(spark, monkeypatch, name):
    reads = []
    monkeypatch.setattr(registry, "written", lambda df, label: reads.extend(df.inputFiles()) or scratch.written(df, label))
    reads += registry.QUERIES[name](spark, SF).inputFiles()
    assert any(f"{SF}/{t}.parquet" in f for f in reads for t in ("customer", "orders", "lineitem"))


def test_factors_leave_no_shuffles_behind(spark, monkeypatch):
    """Each factor's answers are stored before the next factor's plan is made, and its shuffle files are given up."""
    steps = []
    monkeypatch.setattr(registry, "written", lambda df, label: steps.append(label) or scratch.written(df, label))
    monkeypatch.setattr(registry, "forget_shuffles", lambda s: steps.append("forget"))
    assert registry.QUERIES["m4_answers_by_factor"](spark, SF).count() == 6
    assert steps == [s for x in registry._SWEPT for s in (f"answers-{x}", "forget")]


def test_only_timings_lack_sql():
    assert {n for n in registry.QUERIES if n not in registry.ORACLES} == {"m2_offline_times", "m3_overhead", "m4_entity_size_f3", "m4_entity_size_f3_no_order", "m5_scale_up"}


def test_no_query_runs_on_a_slice():
    """Worlds are enumerated block by block; no registered query cuts entities by id."""
    assert "possible_world_slice" not in registry.QUERIES and "possible_world_slice" not in registry.ORACLES
    assert not any("c_eid < 3" in sql for sql in registry.ORACLES.values())
    assert {"example_worlds", "example_small_orders"} <= set(registry.QUERIES)
