"""Byte-level BPE encoding of a corpus by its distinct words, and decoding.

Documents are split into pre-tokens with their positions, kept per block of documents: a block lists its distinct words
once and each document as the places of its words in that list. Each block's list is dealt into parts by the words'
hash and shuffled by part, so that a distinct word of the whole corpus is encoded exactly once, however many blocks
hold it; the ids go back to the blocks, which reassemble their documents by position. A frequent word travels once for
each block, not for each occurrence. A task holds the distinct words of its part; the number of parts grows with the bytes of
the input, so a part does not. Decoding joins ids with the token-byte table, (rank, bytes): its size is that of the vocabulary,
so it goes to every task, and a batch of ids is joined by position in one Arrow operation, which also lays the bytes end to end.

Nulls: a null text is an empty one, with no ids; null doc_ids are carried. A text of any length lies whole in one block, which
closes after it. Repeated rows are encoded each. An empty table gives an empty result. Other columns of the input are not read.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, worker_memo, written

#: A block closes when its texts reach so many characters.
BLOCK_CHARS = 30_000_000
#: Input bytes for each part of the distinct words.
PART_BYTES = 64 << 20


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}


def encoding(path: str, pattern: str):
    import tiktoken

    memo = worker_memo("bpe")
    if (path, pattern) not in memo:
        memo[path, pattern] = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=load_ranks(path), special_tokens={})
    return memo[path, pattern]


def pack_ints(x: np.ndarray) -> bytes:
    """Unsigned integers below 2**35 in seven-bit groups, low group first, compressed."""
    x = x.astype(np.uint64)
    size = np.ones(len(x), np.int64)
    for k in range(1, 5):
        size += x >= np.uint64(1 << 7 * k)
    at = np.cumsum(size) - size
    out = np.zeros(int(size.sum()), np.uint8)
    for k in range(5):
        has = size > k
        if has.any():
            group = (x[has] >> np.uint64(7 * k)) & np.uint64(127)
            out[at[has] + k] = group | np.where(size[has] > k + 1, 128, 0).astype(np.uint64)
    return len(out).to_bytes(8, "little") + pa.Codec("zstd", 3).compress(out.tobytes(), asbytes=True)


def unpack_ints(b: bytes, step: int = 1 << 20) -> np.ndarray:
    groups = np.frombuffer(pa.Codec("zstd").decompress(b[8:], decompressed_size=int.from_bytes(b[:8], "little"), asbytes=True), np.uint8)
    parts, at = [], 0
    while at < len(groups):  # a stretch at a time, ending with a number
        ends = np.flatnonzero(groups[at : at + step] < 128)
        begins = np.concatenate([[0], ends[:-1] + 1])
        out = np.zeros(len(ends), np.int64)
        for k in range(int((ends - begins).max()) + 1):
            has = ends - begins >= k
            out[has] |= (groups[at + begins[has] + k].astype(np.int64) & 127) << 7 * k
        parts.append(out.astype(np.uint32) if out.max() < 1 << 32 else out)
        at += int(ends[-1]) + 1
    return np.concatenate(parts) if parts else np.empty(0, np.uint32)


def pack_words(words: list[str]) -> bytes:
    """Words by their lengths in bytes and their bytes, compressed."""
    coded = [w.encode() for w in words]
    sizes, data = pack_ints(np.fromiter(map(len, coded), np.int64, len(coded))), b"".join(coded)
    return len(sizes).to_bytes(8, "little") + sizes + len(data).to_bytes(8, "little") + pa.Codec("zstd", 3).compress(data, asbytes=True)


def unpack_words(b: bytes) -> list[bytes]:
    n = int.from_bytes(b[:8], "little")
    ends = np.cumsum(unpack_ints(b[8 : 8 + n])).tolist()
    data = pa.Codec("zstd").decompress(b[16 + n :], decompressed_size=int.from_bytes(b[8 + n : 16 + n], "little"), asbytes=True)
    return [data[x:y] for x, y in zip([0, *ends], ends)]


class _Places(dict):
    """word -> its place in the order of first occurrence."""

    def __missing__(self, word):
        self[word] = at = len(self)
        return at


BLOCKS = "block string, doc_ids array<long>, sizes array<long>, sequence binary, parts array<struct<part:int,words:binary,places:binary>>"
_PARTS = pa.list_(pa.struct([("part", pa.int32()), ("words", pa.binary()), ("places", pa.binary())]))


def split_blocks(docs: DataFrame, pattern: str, parts: int, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """One row for each block: its documents as places in its list of distinct words, and that list dealt into parts by word."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import regex

        find = regex.compile(pattern).findall

        def block():
            sequence = np.concatenate(found) if found else np.empty(0, "<u4")
            words = list(places)
            order = np.argsort(-np.bincount(sequence, minlength=len(words)), kind="stable")  # frequent words get small places
            rank = np.empty(len(words), np.int64)
            rank[order] = np.arange(len(words))
            part = np.fromiter((zlib.crc32(words[k].encode()) % parts for k in order), np.int64, len(words))
            by_part = np.argsort(part, kind="stable")
            dealt = []
            for at in np.split(by_part, np.flatnonzero(np.diff(part[by_part])) + 1):
                if len(at):
                    dealt.append({"part": int(part[at[0]]), "words": pack_words([words[order[k]] for k in at]), "places": pack_ints(np.diff(at, prepend=0))})
            columns = [[uuid.uuid4().hex], [ids], [sizes], [pack_ints(rank[sequence])], [dealt]]
            kinds = [pa.string(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary(), _PARTS]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], ["block", "doc_ids", "sizes", "sequence", "parts"])

        places, ids, sizes, found, chars = _Places(), [], [], [], 0
        for batch in batches:
            for doc_id, text in zip(batch.column(0), batch.column(1)):
                text = text.as_py() or ""
                words = find(text)
                found.append(np.fromiter(map(places.__getitem__, words), "<u4", len(words)))
                ids.append(doc_id.as_py())
                sizes.append(len(words))
                chars += len(text)
                if chars >= block_chars:
                    yield block()
                    places, ids, sizes, found, chars = _Places(), [], [], [], 0
        if ids:
            yield block()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(split, BLOCKS)


def encode_distinct(blocks: DataFrame, ranks: str, pattern: str, parts: int) -> DataFrame:
    """(block, part, sizes, ids): the ids of each block's words. All rows of a part meet in one task, which encodes each distinct word once."""
    words = blocks.select("block", F.explode("parts").alias("p")).select("block", "p.part", "p.words")

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode_word, known = encoding(ranks, pattern).encode_ordinary, {}
        for batch in batches:
            for block, part, packed in zip(*(c.to_pylist() for c in batch.columns)):
                found = []
                for word in unpack_words(packed):
                    ids = known.get(word)
                    if ids is None:
                        ids = known[word] = array("I", encode_word(word.decode())).tobytes()
                    found.append(ids)
                sizes = np.fromiter(map(len, found), np.int64, len(found)) // 4
                row = [[block], [part], [pack_ints(sizes)], [pack_ints(np.frombuffer(b"".join(found), "<u4"))]]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(row, (pa.string(), pa.int32(), pa.binary(), pa.binary()))], ["block", "part", "sizes", "ids"])

    return words.repartition(parts, "part").mapInArrow(encode, "block string, part int, sizes binary, ids binary")


def documents_of(left: dict, right: pa.Table) -> Iterator[tuple[int | None, bytes]]:
    """doc_id and ids of a block's documents, one at a time, from the block's row and the rows of its encoded words."""
    coded = {p: (s, i) for p, s, i in zip(*(right.column(c).to_pylist() for c in ("part", "sizes", "ids")))}
    table: list[bytes] = [b""] * sum(int(len(unpack_ints(s))) for s, _ in coded.values())
    for x in left["places"]:
        counts, flat = coded.pop(x["part"])
        flat = unpack_ints(flat).astype("<u4").tobytes()
        ends = np.cumsum(unpack_ints(counts).astype(np.int64) * 4).tolist()
        for place, a, b in zip(np.cumsum(unpack_ints(x["places"]).astype(np.int64)).tolist(), [0, *ends], ends):
            table[place] = flat[a:b]
    sequence, at = unpack_ints(left["sequence"]), 0
    for doc_id, size in zip(left["doc_ids"], left["sizes"]):
        yield doc_id, b"".join([table[k] for k in sequence[at : at + size].tolist()])
        at += size


def reassemble(blocks: DataFrame, encoded: DataFrame, finish, schema: str, kinds: list) -> DataFrame:
    """Puts every document together in its block; finish(doc_id, ids) gives its output row. Ids are little-endian unsigned 32-bit integers."""
    names = [part.split()[0] for part in schema.split(", ")]

    def join(left: pa.Table, right: pa.Table) -> pa.Table:
        each = finish()
        rows = [each(doc_id, ids) for row in left.to_pylist() for doc_id, ids in documents_of(row, right)]
        return pa.table([pa.array(c, k) for c, k in zip(zip(*rows), kinds)] if rows else [pa.array([], k) for k in kinds], names=names)

    left = blocks.select("block", "doc_ids", "sizes", "sequence", F.transform("parts", lambda p: F.struct(p["part"].alias("part"), p["places"].alias("places"))).alias("places"))
    return left.groupBy("block").cogroup(encoded.groupBy("block")).applyInArrow(join, schema)


def parts_for(docs: DataFrame) -> int:
    """As many as the session's shuffle partitions, and one for each PART_BYTES that the plan's statistics tell of."""
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    own = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return max(own, min(100_000, -(-size // PART_BYTES)) if size < 1 << 60 else own)


def _blocks(docs: DataFrame, ranks: str, pattern: str) -> tuple[DataFrame, DataFrame]:
    parts = parts_for(docs)
    blocks = written(split_blocks(docs, pattern, parts), "word-blocks")
    return blocks, encode_distinct(blocks, ranks, pattern, parts)


def encode_corpus(docs: DataFrame, ranks: str, pattern: str) -> DataFrame:
    """(doc_id, ids): every document's ids."""
    return reassemble(*_blocks(docs, ranks, pattern), lambda: lambda doc_id, ids: (doc_id, ids), "doc_id long, ids binary", [pa.int64(), pa.binary()])


def token_bytes(ranks: str) -> pa.Array:
    """The token-byte table: at each rank its bytes, null where the vocabulary has no token."""
    known = load_ranks(ranks)
    out: list[bytes | None] = [None] * (max(known.values(), default=-1) + 1)
    for token, rank in known.items():
        out[rank] = token
    return pa.array(out, pa.large_binary())


def joined_bytes(table: pa.Array, ids: bytes) -> bytes:
    """The bytes that little-endian unsigned 32-bit ids stand for, end to end; an id without a token raises KeyError."""
    wanted = np.frombuffer(ids, "<u4")
    if not len(wanted):
        return b""
    if int(wanted.max()) >= len(table):
        raise KeyError(int(wanted.max()))
    found = table.take(pa.array(wanted))
    if found.null_count:
        raise KeyError(int(wanted[found.is_null().to_numpy(zero_copy_only=False)][0]))
    _, ends, data = found.buffers()
    return data.slice(0, int(np.frombuffer(ends, "<i8")[len(found)])).to_pybytes()


def token_table(ranks: str) -> pa.Array:
    """One table per worker process."""
    memo = worker_memo("bpe")
    if ranks not in memo:
        memo[ranks] = token_bytes(ranks)
    return memo[ranks]


def decode_corpus(tokens: DataFrame, ranks: str) -> DataFrame:
    """(doc_id, ids, decoded) from (doc_id, ids)."""

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = token_table(ranks)
        for batch in batches:
            for at in range(0, batch.num_rows, 128):
                part = batch.slice(at, 128)
                out = [joined_bytes(table, ids) if ids is not None else None for ids in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(out, pa.binary())], ["doc_id", "ids", "decoded"])

    return tokens.select("doc_id", "ids").mapInArrow(decode, "doc_id long, ids binary, decoded binary")


def round_trip_digests(docs: DataFrame, ranks: str, pattern: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): documents are decoded and digested where they are put together."""

    def finish():
        table = token_table(ranks)
        return lambda doc_id, ids: (doc_id, len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(joined_bytes(table, ids)).hexdigest())

    return reassemble(*_blocks(docs, ranks, pattern), finish, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", [pa.int64(), pa.int64(), pa.string(), pa.string()])


def op6_distinct_word_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from veridup import _tokenizer_assets

    return round_trip_digests(read(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
