"""Packing, byte-level BPE and Arrow token files against the libraries on whole texts."""

import hashlib
import random
import zlib
from collections import defaultdict

import numpy as np
from veridup import _tokenizer_assets as P
import pytest
import tiktoken
import xxhash

from veridup.llm import packing, pretokens, token_files, word_bpe
from veridup.llm.common import scratch_path


def library_ids(name, texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path(name))
    t.encode_special_tokens = True
    return [np.array(e.ids, "<u4") for e in t.encode_batch(texts, add_special_tokens=False)]


def ordered(rows):
    """By id, then by the hash that Spark gives the text, then by text; nulls first."""

    def hashed(text):
        h = 42 if text is None else xxhash.xxh64_intdigest(text.encode(), 42)
        return h - (1 << 64) if h >> 63 else h

    return sorted(rows, key=lambda r: (-(2**63) if r[0] is None else r[0], hashed(r[1]), r[1] or ""))


@pytest.mark.parametrize(("name", "lead"), [("byte_bpe_50k.json", True), ("word_bpe_49k.json", False)])
def test_chunks_equal_whole_texts(awkward, name, lead):
    texts = [t or "" for _, t in awkward] + ["a  b", " x", "x ", "\n\n a", "é́ b́", "a b", "x\x1cy z", " ", "İstanbul ΣΑΣ straße ǅ", "dž 中文 ok", "don't stop, now!", "it's (fine) -- 3,000 \"q\""]
    expected = [x.tobytes() for x in library_ids(name, texts)]
    e = pretokens.ChunkEncoder(P.path(name), lead)
    assert e.encode(texts) == expected
    assert e.encode(texts) == expected  # now from the memo
    small = pretokens.ChunkEncoder(P.path(name), lead, room=20)
    assert [small.encode([t])[0] for t in texts] == expected


@pytest.mark.parametrize("frame", ["docs", "clashing"])
def test_packing(request, awkward, frame):
    rows = packing.digests(packing.pack(request.getfixturevalue(frame))).collect()
    expected = defaultdict(list)
    for (doc_id, _), ids in zip(awkward, library_ids("byte_bpe_50k.json", [t or "" for _, t in awkward])):
        expected[doc_id].append(np.append(ids, 1).astype("<u4"))
    pieces = defaultdict(list)
    for r in rows:
        assert r["length"] & (r["length"] - 1) == 0 and 1 <= r["length"] <= 2048 and r["offset"] == 0 and 1 << r["bucket"] == r["length"]
        pieces[r["doc_id"]].append((r["doc_tokens"], r["start"], r["length"], r["ids_crc32"]))
    assert len({r["sequence_id"] for r in rows}) == len(rows)
    assert pieces.keys() == expected.keys()
    for doc_id, versions in expected.items():
        want = sorted((len(v), s, n, zlib.crc32(v[s : s + n].tobytes())) for v in versions for s, n in binary_cut(len(v)))
        assert sorted(pieces[doc_id]) == want


def binary_cut(n):
    out, at = [], 0
    while n - at >= 2048:
        out.append((at, 2048))
        at += 2048
    while at < n:
        size = 1 << (n - at).bit_length() - 1
        out.append((at, size))
        at += size
    return out


def test_packing_buckets(docs, tmp_path):
    pieces = packing.pack(docs, longest=16)
    packing.write_buckets(pieces, str(tmp_path / "b"))
    back = docs.sparkSession.read.parquet(str(tmp_path / "b"))
    assert {len(r["ids"]) == 4 * 2 ** r["bucket"] for r in back.collect()} == {True}
    assert back.count() == pieces.count()
    with pytest.raises(ValueError, match="power of two"):
        packing.power_of_two_pieces(pieces, 12)


def test_word_bpe(docs, clashing, awkward):
    ranks = P.path("byte_bpe_50k.tiktoken")
    library = word_bpe.encoding(ranks, P.PATTERN)
    expected = sorted((i is None, i or 0, len(x), hashlib.sha256(x.tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()) for i, t in awkward for x in [np.array(library.encode_ordinary(t or ""), "<u4")])
    for frame in (docs, clashing):
        found = word_bpe.round_trip_digests(frame, ranks, P.PATTERN).collect()
        assert sorted((r[0] is None, r[0] or 0, *r[1:]) for r in found) == expected
    decoded = word_bpe.decode_corpus(word_bpe.encode_corpus(docs, ranks, P.PATTERN), ranks).collect()
    assert sorted(bytes(r["decoded"]) for r in decoded) == sorted((t or "").encode() for _, t in awkward)


def test_join_with_token_bytes():
    path = P.path("byte_bpe_50k.tiktoken")
    table, known = word_bpe.token_bytes(path), {r: t for t, r in word_bpe.load_ranks(path).items()}
    pick = random.Random(8)
    ids = [pick.choice(sorted(known)) for _ in range(5000)]
    assert word_bpe.joined_bytes(table, np.array(ids, "<u4").tobytes()) == b"".join(known[k] for k in ids)
    assert word_bpe.joined_bytes(table, b"") == b""
    for wrong in (len(table), 2**32 - 1, *[k for k in range(len(table)) if k not in known][:1]):
        with pytest.raises(KeyError):
            word_bpe.joined_bytes(table, np.array([5, wrong], "<u4").tobytes())


def test_parts_follow_the_input(spark, docs):
    own = int(spark.conf.get("spark.sql.shuffle.partitions"))
    assert word_bpe.parts_for(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")) == own

    class Plan:
        def __getattr__(self, name):
            return (lambda: 10**12) if name == "sizeInBytes" else (lambda: self)

    class Big:
        sparkSession, _jdf = spark, Plan()

    assert word_bpe.parts_for(Big()) == -(-(10**12) // word_bpe.PART_BYTES)


def test_integers_round_trip():
    x = np.array([0, 1, 127, 128, 16383, 16384, 2**21, 2**28 - 1, 2**32 - 1, 5] * 300)
    assert (word_bpe.unpack_ints(word_bpe.pack_ints(x), step=64) == x).all()
    assert len(word_bpe.unpack_ints(word_bpe.pack_ints(x[:0]))) == 0
    assert word_bpe.unpack_words(word_bpe.pack_words(["", "é", "abc"])) == [b"", "é".encode(), b"abc"]


def test_several_blocks(docs, awkward):
    ranks = P.path("byte_bpe_50k.tiktoken")
    blocks = word_bpe.written(word_bpe.split_blocks(docs, P.PATTERN, 3, block_chars=500), "blocks")
    assert blocks.count() > 3
    out = word_bpe.reassemble(blocks, word_bpe.encode_distinct(blocks, ranks, P.PATTERN, 3), lambda: lambda i, ids: (i, ids), "doc_id long, ids binary", [word_bpe.pa.int64(), word_bpe.pa.binary()])
    assert sorted(len(r["ids"]) // 4 for r in out.collect()) == sorted(len(word_bpe.encoding(ranks, P.PATTERN).encode_ordinary(t or "")) for _, t in awkward)


def test_token_files(spark, docs, awkward):
    folder = scratch_path(spark, "test-tokens")
    manifest = token_files.write_token_files(docs, folder, P.path("word_bpe_49k.json"), False, 49_408, partitions=3, width=64)
    rows = token_files.read_token_files(manifest, folder).collect()
    want, at = [], 0
    sequence = ordered(awkward)
    for (doc_id, _), ids in zip(sequence, library_ids("word_bpe_49k.json", [t or "" for _, t in sequence])):
        ids = np.append(ids, 1).astype("<u4")
        want.append((doc_id, at, len(ids), ids.tobytes()))
        at += len(ids)
    assert sorted(((r["doc_id"], r["start"], r["n_tokens"], bytes(r["ids"])) for r in rows), key=lambda r: r[1]) == want
    stream = b"".join(x[3] for x in want)
    name, total = manifest.orderBy("part").select("name", "n_tokens").first()
    ids, mask = token_files.row_of(folder, name, 0)
    assert len(ids) == 64 and not ids.flags.owndata and mask.true_count == min(64, total)
    assert ids[: min(64, total)].astype("<u4").tobytes() == stream[: 4 * min(64, total)]
    last = -(-total // 64) - 1
    assert token_files.row_of(folder, name, last)[1].true_count == total - 64 * last


@pytest.mark.parametrize("total", [1, 31, 32, 33, 160, 163, 200])
def test_any_row(tmp_path, total):
    """By its number, wherever it lies, as a view of the mapped file; beyond the last there is none."""
    folder, pick = f"file://{tmp_path}", random.Random(total)
    writer, ids = token_files.StreamWriter(folder, 8, 40_000, rows=4), np.arange(1, total + 1)
    at = 0
    while at < total:
        n = pick.randint(0, 70)
        writer.add(at, ids[at : at + n])
        at += n
    name, written = writer.close()
    assert written == total
    for row in range(-(-total // 8)):
        found, mask = token_files.row_of(folder, name, row)
        own = ids[8 * row : 8 * row + 8]
        assert not found.flags.owndata and found[: len(own)].tolist() == own.tolist() and mask.to_pylist() == [True] * len(own) + [False] * (8 - len(own))
    for row in (-(-total // 8), -(-total // 8) + 100):
        with pytest.raises(IndexError):
            token_files.row_of(folder, name, row)


def test_empty_tables(spark, empty):
    assert packing.pack(empty).count() == 0
    assert word_bpe.encode_corpus(empty, P.path("byte_bpe_50k.tiktoken"), P.PATTERN).count() == 0
    folder = scratch_path(spark, "test-empty")
    assert token_files.read_token_files(token_files.write_token_files(empty, folder, P.path("word_bpe_49k.json"), False, 49_408, 2), folder).count() == 0


def test_registered_queries(spark, docs, awkward, sf_of):
    """Every value of the three queries against the libraries on whole texts."""
    from veridup.llm import queries

    d = sf_of(documents=docs)
    texts = [t or "" for _, t in awkward]

    sets = {}
    for (doc_id, _), ids in zip(awkward, library_ids("byte_bpe_50k.json", texts)):
        ids = np.append(ids, 1).astype("<u4")
        sets.setdefault(str(doc_id), []).append(ids)
    rows = queries.QUERIES["op1_pack_power_of_two"](spark, d).collect()
    pieces = sorted((str(r["doc_id"]), r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]) for r in rows)
    want = []
    for doc_id, every in sets.items():
        for ids in every:
            at, n = 0, len(ids)
            for length in [2048] * (n // 2048) + [1 << b for b in reversed(range(11)) if n % 2048 >> b & 1]:
                want.append((doc_id, at, length, zlib.crc32(ids[at : at + length].tobytes()), n))
                at += length
    assert pieces == sorted(want) and len({r["sequence_id"] for r in rows}) == len(rows) and {r["offset"] for r in rows} == {0}

    ranks = P.path("byte_bpe_50k.tiktoken")
    library = tiktoken.Encoding("t", pat_str=P.PATTERN, mergeable_ranks=word_bpe.load_ranks(ranks), special_tokens={})
    want = []
    for (doc_id, _), text in zip(awkward, texts):
        ids = library.encode_ordinary(text)
        want.append((str(doc_id), len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(library.decode_bytes(ids)).hexdigest()))
    assert sorted((str(r["doc_id"]), r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in queries.QUERIES["op6_distinct_word_bpe"](spark, d).collect()) == sorted(want)

    want, at = [], 0
    sequence = ordered(awkward)
    for (doc_id, _), ids in zip(sequence, library_ids("word_bpe_49k.json", [t or "" for _, t in sequence])):
        ids = np.append(ids, 1).astype("<u4")
        want.append((str(doc_id), at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    assert sorted((str(r["doc_id"]), r["start"], r["n_tokens"], r["ids_crc32"]) for r in queries.QUERIES["op9_arrow_token_files"](spark, d).collect()) == sorted(want)
