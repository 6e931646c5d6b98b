"""Token ids in Arrow stream files of equal-length rows.

A file holds the ids of a run of documents in ascending doc_id order, one after the other, cut into rows of `width`
ids: a fixed-size list of unsigned 16- or 32-bit ids and a fixed-size list of mask bits (false: padding, which only
the file's last row has). Both children are plain buffers, and every batch but the last two holds equally many rows and so
takes equally many bytes: the place of any row in the file follows from its number, and a memory-mapped file gives it
without reading or copying others. A second stream file beside it lists doc_id, start and length of its documents.

Writing: documents are range-partitioned by doc_id and sorted; a task streams its partition into one file, under a
name of its own attempt, and reports it only when it is closed, so a lost or repeated task leaves no half-read file.

Nulls: a null text is an empty one; null doc_ids come first. Repeated doc_ids follow each other, ordered by a hash of the
text, then by the text, wherever ranges part them. Texts of any length are written whole; a task holds a batch of rows and
one document. An empty table gives no file and no row. Other columns of the input are not read.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import read, scratch_path, written
from .pretokens import encoder

WIDTH = 2048
ROWS_PER_BATCH = 64
END_ID = 1


def stream_schema(width: int, vocabulary: int) -> pa.Schema:
    ids = pa.uint16() if vocabulary <= 2**16 else pa.uint32()
    return pa.schema([pa.field("ids", pa.list_(pa.field("item", ids, nullable=False), width), nullable=False), pa.field("mask", pa.list_(pa.field("item", pa.bool_(), nullable=False), width), nullable=False)])


INDEX = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64())])


class StreamWriter:
    """Writes one pair of files; holds one batch of rows and the pending ids at a time."""

    def __init__(self, folder: str, width: int, vocabulary: int, rows: int = ROWS_PER_BATCH):
        self.fs, base = pafs.FileSystem.from_uri(folder)
        self.fs.create_dir(base, recursive=True)
        self.name = uuid.uuid4().hex
        self.schema, self.width, self.rows = stream_schema(width, vocabulary), width, rows
        self.dtype = self.schema.field("ids").type.value_type.to_pandas_dtype()
        self.files = [self.fs.open_output_stream(f"{base}/{self.name}.{kind}") for kind in ("ids.arrows", "docs.arrows")]
        self.ids, self.index = pa.ipc.new_stream(self.files[0], self.schema), pa.ipc.new_stream(self.files[1], INDEX)
        self.pending, self.n_pending, self.total, self.docs = [], 0, 0, ([], [], [])

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        for column, x in zip(self.docs, (doc_id, self.total, len(ids))):
            column.append(x)
        if len(self.docs[0]) >= 4096:
            self._flush_docs()
        self.pending.append(ids.astype(self.dtype))
        self.n_pending += len(ids)
        self.total += len(ids)
        if self.n_pending >= self.width * self.rows:
            step = self.width * self.rows
            self._flush(self.n_pending // step * step)

    def _flush_docs(self) -> None:
        self.index.write_batch(pa.record_batch([pa.array(c, pa.int64()) for c in self.docs], schema=INDEX))
        self.docs = ([], [], [])

    def _flush(self, n: int) -> None:
        ids = np.concatenate(self.pending) if self.pending else np.empty(0, self.dtype)
        self.pending, self.n_pending = [ids[n:]], len(ids) - n
        for at in range(0, n, self.width * self.rows):
            self._write(ids[at : min(n, at + self.width * self.rows)], None)

    def _write(self, ids: np.ndarray, real: int | None) -> None:
        mask = np.ones(len(ids), bool)
        if real is not None:
            mask[real:] = False
        self.ids.write_batch(pa.record_batch([pa.FixedSizeListArray.from_arrays(pa.array(x), type=self.schema.field(k).type) for k, x in (("ids", ids), ("mask", mask))], schema=self.schema))

    def close(self) -> tuple[str, int]:
        """The files' name and the number of ids."""
        self._flush(self.n_pending // self.width * self.width)
        if self.n_pending:
            last = np.zeros(self.width, self.dtype)
            last[: self.n_pending] = self.pending[0]
            self._write(last, self.n_pending)
        self._flush_docs()
        for x in (self.ids, self.index, *self.files):
            x.close()
        return self.name, self.total


def _opened(fs: pafs.FileSystem, path: str):
    return pa.memory_map(path) if isinstance(fs, pafs.LocalFileSystem) else fs.open_input_file(path)


def documents_of(folder: str, name: str) -> Iterator[tuple[int | None, int, np.ndarray]]:
    """doc_id, start and ids of each document of one file, batch by batch, in order."""
    fs, base = pafs.FileSystem.from_uri(folder)
    with _opened(fs, f"{base}/{name}.ids.arrows") as a, _opened(fs, f"{base}/{name}.docs.arrows") as b:
        rows = pa.ipc.open_stream(a)
        held, at = np.empty(0, np.uint16), 0  # ids from position `at` on
        for docs in pa.ipc.open_stream(b):
            for doc_id, start, n in zip(*(c.to_pylist() for c in docs.columns)):
                if len(held) < start + n - at:
                    parts, have = [held[start - at :]], at + len(held)
                    at = start
                    while have < start + n:
                        batch = rows.read_next_batch()
                        flat = batch.column(0).flatten().to_numpy(zero_copy_only=True)
                        mask = batch.column(1).flatten()
                        parts.append(flat if mask.true_count == len(flat) else flat[mask.to_numpy(zero_copy_only=False)])
                        have += len(parts[-1])
                    held = np.concatenate(parts)
                yield doc_id, start, held[start - at : start - at + n]


def row_of(folder: str, name: str, row: int) -> tuple[np.ndarray, pa.Array]:
    """Ids and mask of one row, by its number: views of the mapped file. The bytes of the first batch tell where the row's own
    batch begins; no other is read."""
    fs, base = pafs.FileSystem.from_uri(folder)
    source = _opened(fs, f"{base}/{name}.ids.arrows")
    schema = pa.ipc.read_schema(pa.ipc.read_message(source))
    start, at = source.tell(), row
    try:
        batch = pa.ipc.read_record_batch(pa.ipc.read_message(source), schema)
        size, rows = source.tell() - start, batch.num_rows
        if row >= rows:
            if start + row // rows * size >= source.size():
                raise IndexError(row)
            source.seek(start + row // rows * size)
            batch, at = pa.ipc.read_record_batch(pa.ipc.read_message(source), schema), row % rows
            if at >= batch.num_rows:  # what is left of a file makes two small batches
                at -= batch.num_rows
                batch = pa.ipc.read_record_batch(pa.ipc.read_message(source), schema)
    except (EOFError, pa.ArrowInvalid):
        raise IndexError(row) from None
    if not 0 <= at < batch.num_rows:
        raise IndexError(row)
    ids, mask = batch.column(0), batch.column(1)
    width = ids.type.list_size
    return ids.flatten().slice(at * width, width).to_numpy(zero_copy_only=True), mask.flatten().slice(at * width, width)


def write_token_files(docs: DataFrame, folder: str, tokenizer_path: str, blank_leads: bool, vocabulary: int, partitions: int | None = None, width: int = WIDTH, end_id: int = END_ID) -> DataFrame:
    """Writes the files; returns the manifest (part, name, n_tokens), one row for each file, written once."""
    spark = docs.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, end, out, part = encoder(tokenizer_path, blank_leads).encode, np.array([end_id], "<u4"), None, 0
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                doc_ids, texts, parts = (batch.slice(at, 256).column(i).to_pylist() for i in range(3))
                part = parts[0]
                out = out or StreamWriter(folder, width, vocabulary)
                for doc_id, ids in zip(doc_ids, encode([t or "" for t in texts])):
                    out.add(doc_id, np.concatenate([np.frombuffer(ids, "<u4"), end]))
        if out:
            name, total = out.close()
            yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "name": [name], "n_tokens": pa.array([total], pa.int64())})

    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).repartitionByRange(n, "doc_id", F.xxhash64("text")).sortWithinPartitions("doc_id", F.xxhash64("text"), "text").withColumn("part", F.spark_partition_id())
    return written(dealt.mapInArrow(write, "part int, name string, n_tokens long"), "manifest")


def read_token_files(manifest: DataFrame, folder: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids binary) from the files: start counts all ids of the documents before, ids are little-endian unsigned 32-bit."""
    # One row per file: the running sum is over as many rows as there were partitions.
    based = manifest.select("part", "name", (F.sum("n_tokens").over(W.orderBy("part")) - F.col("n_tokens")).alias("base"))

    def load(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def batch(rows):
            a, b, c, d = zip(*rows)
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(c, pa.int64()), pa.array(d, pa.binary())], ["doc_id", "start", "n_tokens", "ids"])

        for b in batches:
            for name, base in zip(b.column(1).to_pylist(), b.column(2).to_pylist()):
                rows, held = [], 0
                for doc_id, start, ids in documents_of(folder, name):
                    rows.append((doc_id, base + start, len(ids), ids.astype("<u4").tobytes()))
                    held += len(ids)
                    if held > 500_000:
                        yield batch(rows)
                        rows, held = [], 0
                if rows:
                    yield batch(rows)

    spread = based.repartition(int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")), "part")
    return spread.mapInArrow(load, "doc_id long, start long, n_tokens long, ids binary")


def op9_arrow_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from veridup import _tokenizer_assets

    folder = scratch_path(spark, "tokens")
    manifest = write_token_files(read(spark, sf_dir, "documents"), folder, _tokenizer_assets.path("word_bpe_49k.json"), blank_leads=False, vocabulary=49_408)
    return read_token_files(manifest, folder).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))
