"""The pipeline's stages against brute force on their own input, and end to end."""

import random
import re
from collections import Counter

import corpus_pipeline
import pytest
from pyspark.sql import functions as F

from tests.llm.test_duplicates import brute_lines, brute_shingles, near_copies
from veridup.llm.sampling import held_out

INSULT = "you are a worthless pathetic idiot"


@pytest.fixture(scope="module")
def corpus(spark, awkward, words):
    pick = random.Random(11)
    rows = list(awkward) + near_copies(words)
    rows += [(5000 + k, " ".join(pick.choices(words, k=30))) for k in range(300)]
    rows += [(6000 + k, " ".join(pick.choices(words, k=20)) + " " + INSULT + " " + " ".join(pick.choices(words, k=9))) for k in range(60)]
    return rows


@pytest.fixture(scope="module")
def folder(spark, corpus, tmp_path_factory):
    d = tmp_path_factory.mktemp("sf")
    spark.createDataFrame([(i, t, "xx", "s", None if t is None else len(t), 1) for i, t in corpus], "doc_id long, text string, lang string, source string, n_chars long, kept int").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(i, 1, int(INSULT in (t or ""))) for i, t in corpus if i and i >= 5000], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    return str(d)


def rows_of(df):
    return sorted(((r["doc_id"], r["text"]) for r in df.collect()), key=str)


def test_stages(spark, corpus, folder, words):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["toxicity", "language", "lines", "near_duplicates", "packing"]

    clean = stages["toxicity"](spark, docs, folder)
    assert clean.columns == docs.columns
    assert rows_of(clean) == sorted(((i, t) for i, t in corpus if INSULT not in (t or "")), key=str)

    known = stages["language"](spark, clean, folder)
    assert known.columns == docs.columns
    # What is written in the corpus's own words stays, what has no letters goes; the few texts in other words may go.
    own = [(i, t) for i, t in rows_of(clean) if t and any(c.isalpha() for c in t) and {w.lower() for w in re.findall(r"[^\W\d_]+", t)} <= set(words)]
    lettered = [(i, t) for i, t in rows_of(clean) if t and any(c.isalpha() for c in t)]
    found = Counter(rows_of(known))
    assert not Counter(own) - found and not found - Counter(lettered) and len(lettered) - len(own) < 20

    known = corpus_pipeline.written(known, "t")
    short = stages["lines"](spark, known, folder)
    assert short.columns == docs.columns
    expected = {x[0:1] + x[3:] for x in brute_lines(rows_of(known))}
    import hashlib

    assert {(i, hashlib.sha256((t or "").encode()).hexdigest()) for i, t in rows_of(short)} == expected
    assert short.where("n_chars <> char_length(text)").count() == 0

    short = corpus_pipeline.written(short, "t")
    single = stages["near_duplicates"](spark, short, folder)
    assert single.columns == docs.columns
    want = {r[0] for r in brute_shingles([(i, t) for i, t in rows_of(short)]) if r[3]}
    got = [r["d"] for r in single.select(F.coalesce("doc_id", F.lit(corpus_pipeline.id_or_lowest.__globals__["LOWEST"])).alias("d")).collect()]
    assert sorted(got) == sorted(want)

    single = corpus_pipeline.written(single, "t")
    packed = stages["packing"](spark, single, folder)
    assert packed.select("doc_id").distinct().count() == single.count()


FOREIGN = ["Minä olen kotoisin pienestä kylästä ja asun nyt suuressa kaupungissa", "Bu sabah erken kalktım ve denize doğru yürüdüm çünkü hava çok güzeldi", "Это просто небольшой пример текста на русском языке", "これは日本語の短い文章です", "Ez egy rövid magyar szöveg amelyet senki sem olvas el soha"]
JUNK = ["x", "zzzz qqqq xxxx", "q8x/7+kd0=zw3jv9xq/4bt+h1kz", "bcdfgh xkzwvq jklmnp qrstvw zxwvts kjhgfd"]


@pytest.mark.parametrize("languages", [["de", "en", "es", "fr"], ["de", "en", "fr"], ["de", "en"], ["en"]])
def test_language_drops_foreign_and_junk(spark, languages):
    """With any number of languages."""
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet").where(F.col("lang").isin(languages))
    clean = docs.where("text rlike '[a-zA-Z]{3}'").count()
    strange = spark.createDataFrame([(10**9 + k, t) for k, t in enumerate(FOREIGN + JUNK)], "doc_id long, text string")
    kept = corpus_pipeline.written(dict(corpus_pipeline.STAGES)["language"](spark, docs.unionByName(strange, allowMissingColumns=True), sf), "t")
    assert [r["text"] for r in kept.where(f"doc_id >= {10**9}").collect()] == []
    assert kept.where("text rlike '[a-zA-Z]{3}'").count() >= 0.995 * clean


def test_language_is_told_to_what_follows(spark):
    """Rows without a lang leave with the one their text is in, others with their own, and so do their packed pieces."""
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("text rlike '[a-zA-Z]{3}'")
    hidden = docs.withColumn("lang", F.when(F.col("doc_id") % 5 != 0, F.col("lang")))
    stages = dict(corpus_pipeline.STAGES)
    told = corpus_pipeline.written(stages["language"](spark, hidden, sf), "t")
    own = docs.select("doc_id", F.col("lang").alias("own"))
    both = told.join(own, "doc_id")
    asked = both.where("doc_id % 5 = 0")
    assert asked.count() > 150 and asked.where("lang = own").count() >= 0.9 * asked.count()
    assert both.where("doc_id % 5 <> 0 and lang <> own").count() == 0
    pieces = stages["packing"](spark, told, sf).select("doc_id", "lang").distinct()
    assert sorted(map(tuple, pieces.collect())) == sorted(map(tuple, told.select("doc_id", "lang").distinct().collect()))


def test_language_is_told_of_every_row(spark):
    """Rows, not learned from, that carry another learned language leave with the one their text is in; one that no row teaches stays."""
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("text rlike '[a-zA-Z]{3}'")
    asked = held_out(F.col("doc_id")) & (F.col("lang") == "en")
    false = docs.withColumn("lang", F.when(asked & (F.col("doc_id") % 5 == 0), "de").when(asked & (F.col("doc_id") % 5 == 1), "nl").otherwise(F.col("lang")))
    kept = dict(corpus_pipeline.STAGES)["language"](spark, false, sf)
    both = corpus_pipeline.written(kept.join(docs.select("doc_id", F.col("lang").alias("own")), "doc_id"), "t").where("own = 'en'")
    mislabelled = both.where("doc_id % 5 = 0").where(held_out(F.col("doc_id")))
    assert mislabelled.count() > 20 and mislabelled.where("lang = 'en'").count() >= 0.9 * mislabelled.count()
    unlearned = both.where("doc_id % 5 = 1").where(held_out(F.col("doc_id")))
    assert unlearned.count() > 20 and unlearned.where("lang <> 'nl'").count() == 0
    assert both.where("doc_id % 5 > 1 and lang <> own").count() == 0


def test_awkward_columns(spark, clashing, folder):
    """Stages keep columns whose names clash with their own."""
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, clashing, folder)
        assert out.columns == clashing.columns and out.count() >= 0


def test_run(spark, folder, empty):
    assert corpus_pipeline.run(spark, folder).count() > 100


def test_empty(spark, folder, empty):
    docs = empty
    for name, stage in corpus_pipeline.STAGES:
        docs = corpus_pipeline.written(stage(spark, docs, folder), name)
        assert docs.count() == 0
