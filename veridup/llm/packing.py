"""Packing by power-of-two decomposition.

Each document's ids, closed by an end id, are cut at the binary digits of their number: pieces of the largest length
first, then one piece for each set bit of the rest, in falling order. Every piece is a training sequence by itself, so
no sequence crosses documents and nothing is padded; sequences of equal length form a bucket.

Nulls: a null text is an empty one (its single piece is the end id); a null doc_id is carried. Texts of any length are packed
whole, a row at a time (its ids are one binary value, so below 2**31 bytes). Repeated rows are packed again, each by itself.
An empty table gives an empty result. Other columns of the input are read only to be carried.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read
from .pretokens import encoder

END_ID = 1
LONGEST = 2048


def tokenize(docs: DataFrame, tokenizer_path: str, blank_leads: bool = True, end_id: int = END_ID, slice_rows: int = 256, carried: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, ids, carried columns): a document's ids and its end id, as little-endian unsigned 32-bit integers."""
    types = "".join(f", `{c}` {docs.schema[c].dataType.simpleString()}" for c in carried)

    def ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, end = encoder(tokenizer_path, blank_leads).encode, end_id.to_bytes(4, "little")
        for batch in batches:
            for at in range(0, batch.num_rows, slice_rows):
                part = batch.slice(at, slice_rows)
                out = [ids + end for ids in encode([t or "" for t in part.column(1).to_pylist()])]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(out, pa.binary()), *part.columns[2:]], ["doc_id", "ids", *carried])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *carried).mapInArrow(ids, "doc_id long, ids binary" + types)


def power_of_two_pieces(tokens: DataFrame, longest: int = LONGEST) -> DataFrame:
    """Pieces of (doc_id, ids, others): doc_id, start, length, ids binary, doc_tokens, bucket (log2 of the length), sequence_id,
    offset, others."""
    others = [c for c in tokens.columns if c not in ("doc_id", "ids")]
    if longest & (longest - 1) or longest < 1:
        raise ValueError("the largest length must be a power of two")
    bits = longest.bit_length() - 1
    n = (F.octet_length("ids") / 4).cast("long")
    rest = n.bitwiseAND(longest - 1)
    whole = n - rest
    full = F.when(whole > 0, F.transform(F.sequence(F.lit(0).cast("long"), whole - 1, F.lit(longest).cast("long")), lambda s: F.struct(s.alias("start"), F.lit(longest).cast("long").alias("length"))))
    #: A set bit's piece begins after the pieces of the bits above it.
    digits = [F.when(rest.bitwiseAND(1 << b) != 0, F.struct((whole + F.shiftleft(F.shiftright(rest, b + 1), b + 1)).alias("start"), F.lit(1 << b).cast("long").alias("length"))) for b in reversed(range(bits))]
    spans = F.concat(F.coalesce(full, F.array().cast("array<struct<start:bigint,length:bigint>>")), F.array_compact(F.array(*digits)) if digits else F.array().cast("array<struct<start:bigint,length:bigint>>"))
    pieces = F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["length"].alias("length"), F.substr("ids", (s["start"] * 4 + 1).cast("int"), (s["length"] * 4).cast("int")).alias("ids")))
    cut = tokens.select("doc_id", n.alias("doc_tokens"), pieces.alias("pieces"), *others).select("doc_id", "doc_tokens", F.explode("pieces").alias("p"), *others)
    return cut.select("doc_id", F.col("p.start").alias("start"), F.col("p.length").alias("length"), F.col("p.ids").alias("ids"), "doc_tokens", F.log2(F.col("p.length").cast("double")).cast("int").alias("bucket"), F.monotonically_increasing_id().alias("sequence_id"), F.lit(0).cast("long").alias("offset"), *others)


def write_buckets(pieces: DataFrame, path: str) -> None:
    """The sequences as Parquet, a folder for each length."""
    pieces.write.partitionBy("bucket").parquet(path)


def digests(pieces: DataFrame, carried: tuple[str, ...] = ()) -> DataFrame:
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset", "bucket", *carried)


def pack(docs: DataFrame, longest: int = LONGEST, carried: tuple[str, ...] = ()) -> DataFrame:
    from veridup import _tokenizer_assets

    return power_of_two_pieces(tokenize(docs, _tokenizer_assets.path("byte_bpe_50k.json"), carried=carried), longest)


def op1_pack_power_of_two(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(pack(read(spark, sf_dir, "documents")))
