"""A cleaning pipeline over documents, made of the operators in veridup.llm.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of docs. Stages:

* toxicity: a cumulative-link model of the labelled rows; documents likelier toxic than not go.
* language: a string-kernel model of the rows with a lang tells the language of every text; documents whose language it can't
  tell go, as too many of their passages are foreign to all its landmarks, or they have no letters. Of the others those without a
  lang, or with one that the model knows and clearly contradicts, get the one that it tells.
* lines: lines found in three documents or more stay only in the largest doc_id; n_chars follows the new text.
* near_duplicates: of each group of near copies the smallest doc_id stays; rows repeated with one doc_id leave one,
  the least text of them.
* packing: power-of-two pieces of the ids of every text, each with its document's lang, so that sequences can be dealt by it.

Nulls, empty texts, repeated rows and empty tables go through as each operator's module says; other columns are kept
as they are. ORACLE_SQL is None: SQL can't express the trained models and MinHash links; tests hold each stage against
a brute-force version.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from veridup.llm.common import fresh_name, id_or_lowest, read, ship, written
from veridup.llm.language import fit_language, told
from veridup.llm.line_runs import drop_repeated_lines
from veridup.llm.minhash import near_duplicates
from veridup.llm.packing import digests, pack
from veridup.llm.toxicity import fit_toxicity, severities

#: A text of whose three-sign passages the landmarks of all languages hold less has no known language. Foreign and junk texts typed
#: in for it have 0.59 at most with models of one to four languages of sf0.01 and sf0.1, rows of these tables 0.75 at least.
LEAST_KNOWN = 0.7
#: A lang that is set gives way to another that leads by so much in regression values. Of the first 4000 rows of sf0.1 four are
#: contradicted: three English texts called German or French, by 0.95 to 1.63, and one half Spanish by 0.06; none of sf0.01.
CLEAR_LEAD = 0.5


def where(docs: DataFrame, keep: Callable[[list[str | None]], list[bool]], rows: int = 128) -> DataFrame:
    """The rows of docs whose text is to be kept, asked a few texts at a time; all columns as they are."""
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, rows):
                part = batch.slice(at, rows)
                yield part.filter(pa.array(keep(part.column(place).to_pylist()), pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    model = spark.sparkContext.broadcast(fit_toxicity(docs, read(spark, sf_dir, "labels")))
    return where(docs, lambda texts: [p <= 0.5 for _, p, _ in severities(model.value, texts)])


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    model = spark.sparkContext.broadcast(fit_language(docs))
    place, own = docs.columns.index("text"), docs.columns.index("lang") if dict(docs.dtypes).get("lang") == "string" else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classes = set(model.value.classes) if model.value else set()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                columns = part.columns
                names, leads, shares = told(model.value, part.column(place).to_pylist())
                if own is not None:
                    lang = [new if old is None or (old in classes and lead >= CLEAR_LEAD) else old for old, new, lead in zip(part.column(own).to_pylist(), names, leads)]
                    columns[own] = pa.array(lang, pa.string())
                yield pa.RecordBatch.from_arrays(columns, part.schema.names).filter(pa.array([share >= LEAST_KNOWN for share in shares], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    out = drop_repeated_lines(docs)
    if "n_chars" in docs.columns:
        kind = docs.schema["n_chars"].dataType
        out = out.withColumn("n_chars", F.when(F.col(out.columns[-1])["n_dropped"] > 0, F.char_length("text").cast(kind)).otherwise(F.col("n_chars")))
    return out.select(docs.columns)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    did, row = fresh_name(docs, "dup_did"), fresh_name(docs, "dup_row")
    go = near_duplicates(docs).where("not kept").select(F.col("did").alias(did)).distinct()
    kept = docs.join(go.hint("merge"), id_or_lowest(docs["doc_id"]) == F.col(did), "left_anti")
    twice = written(docs.groupBy(id_or_lowest(F.col("doc_id")).alias(did)).agg(F.count("*").alias(row)).where(F.col(row) > 1).select(did), "repeated-ids")
    if twice.isEmpty():
        return kept
    same = id_or_lowest(kept["doc_id"]) == F.col(did)
    first = kept.join(twice, same, "left_semi").groupBy(id_or_lowest(F.col("doc_id")).alias(did)).agg(F.min_by(F.struct(*docs.columns), F.coalesce("text", F.lit(""))).alias(row))
    return kept.join(twice, same, "left_anti").unionAll(first.select(*[F.col(row)[c].alias(c) for c in docs.columns]))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    return digests(pack(docs, carried=("lang",)), ("lang",)) if "lang" in docs.columns else digests(pack(docs))


STAGES = [("toxicity", toxicity), ("language", language), ("lines", lines), ("near_duplicates", near_duplicate_stage), ("packing", packing)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
