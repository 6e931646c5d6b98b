"""MinHash near-duplicates with tensored banding.

A document's set is its distinct five-word shingles. Two collections of T bands are computed, each band from a pair of
minhashes; a table's key is a pair of bands, one from either collection. T * T tables thus need only 4 T minhashes,
about the square root of what as many independent tables would take.

The tensor also prunes: two sets share a table only if they share a band of either collection, so the 2 T bands are
counted first, and a set gets keys only in tables both of whose bands another set shares.

Candidates come in two rounds. The first only joins what is easily joined, so that large groups of copies become one
component: the rows of the T tables on the diagonal are sorted by key and then by further minhashes, and each row meets
its next NEIGHBOURS of the same key, if those minhashes mostly agree. The second leaves nothing out: in every bucket of
all T * T tables each row meets each row of another component. Buckets of one component are dropped at once; others are
cells, one for each pair of chunks of bounded rows and bounded set sizes, so a bucket of any size is dealt to many tasks
of bounded memory, and two chunks of one component never meet.

In a cell all pairs are tested as arrays: sizes, all 4 T minhashes, and whether the bucket is the first that the two
share, so that a pair is judged once however many tables hold it. Rows of pairs that pass fetch their full sets, the
cell's pairs are confirmed in whole numbers inside the task, and only a star for each local component leaves it: neither
candidates nor links are ever made rows of a table.

Equal sets are one class and are compared once.

Nulls: a null text has no words and is linked with nothing; null doc_ids count as one document below all others. Texts of
any length are read whole; a set is held in memory one at a time, and two chunks of sets while they are confirmed.
Rows repeated with one doc_id are returned each, and their sets are compared each. An empty table gives an empty result. Other
columns are not read.
"""

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import connected_components, id_or_lowest, null_if_lowest, read, worker_memo, written
from .vector_join import local_components

WORDS = 5
#: Least similarity, as a fraction of whole numbers.
SIMILAR = (75, 100)
BANDS = 14
#: Minhashes are drawn for a band; a table's key is a pair of bands.
PER_BAND = 2
#: Of the first round, which leaves the rest to the second.
NEIGHBOURS = 6
LEAST_AGREEING = 3
#: Of all minhashes, this share of two sets must agree in the second round; 20 of 56 miss a similarity of 0.75 less than once in 10**9 pairs.
LEAST_SHARE = 0.35
#: Pairs compared at once, and the most rows and shingles that a chunk of a bucket shall have.
AT_ONCE = 1 << 15
CHUNK_ROWS, CHUNK_SHINGLES = 2048, 1 << 20

_M1, _M2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * _M1
    x = (x ^ (x >> np.uint64(29))) * _M2
    return x ^ (x >> np.uint64(32))


def _odd(seed: int, n: int) -> np.ndarray:
    return _mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)) | np.uint64(1)


class _WordHashes(dict):
    """64-bit hashes of words; a task keeps a bounded number of them."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > 100_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


def _hashes() -> _WordHashes:
    memo = worker_memo("minhash")
    return memo.setdefault("words", _WordHashes())


_PLACE = _odd(77, WORDS)


def shingles(text: bytes | None, hashes: dict[bytes, int]) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's shingles; the whole sequence is one if there are fewer words than five."""
    words = text.lower().split() if text else []  # bytes: only A-Z are lowered, only ASCII white space parts
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    n = max(1, len(h) - WORDS + 1)
    total = np.full(n, np.uint64(min(len(h), WORDS)))
    for k in range(min(WORDS, len(h))):
        total = total + _mix(h[k : k + n] + _PLACE[k])
    return np.unique(_mix(total))


def minhashes(found: np.ndarray, count: int) -> np.ndarray:
    """The least value of each of `count` hash functions over a set, as 32-bit values."""
    a, b = _odd(5, count), _odd(9, count)
    least = np.full(count, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(found), 4096):
        part = found[at : at + 4096]
        np.minimum(least, ((part[None, :] * a[:, None]) ^ b[:, None]).__mul__(np.uint64(0x9E3779B97F4A7C15)).min(1), out=least)
    return (_mix(least) >> np.uint64(32)).astype(np.uint32).view(np.int32)


SIGNED = "did long, n_shingles long, set1 long, set2 long, mins array<int>"


def sign(docs: DataFrame, bands: int = BANDS) -> DataFrame:
    """(did, n_shingles, set1, set2, mins): size, 128-bit digest and minhashes of each document's set."""
    count = 2 * bands * PER_BAND

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = _hashes()
        for batch in batches:
            sizes, one, two, mins = [], [], [], []
            for text in batch.column(1):
                found = shingles(text.as_py(), hashes)
                sizes.append(len(found))
                one.append(int(np.bitwise_xor.reduce(_mix(found)).view(np.int64)) if len(found) else 0)
                two.append(int(np.add.reduce(_mix(found + np.uint64(1))).view(np.int64)) if len(found) else 0)
                mins.append(minhashes(found, count) if len(found) else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in (sizes, one, two)), pa.array(mins, pa.list_(pa.int32()))], ["did", "n_shingles", "set1", "set2", "mins"])

    return docs.select(id_or_lowest(F.col("doc_id")).alias("did"), F.col("text").cast("string").cast("binary").alias("text")).mapInArrow(run, SIGNED)


def shared_bands(classes: DataFrame, bands: int = BANDS) -> DataFrame:
    """(did, held): one bit for each band of a class that another class shares, the first collection in the lower bits.
    Classes without a shared band in both collections share no table and are absent."""
    if bands > 31:
        raise ValueError("at most 31 bands in a collection")
    key = F.array(*[F.xxhash64(F.lit(b), *[F.get("mins", F.lit(b * PER_BAND + k)) for k in range(PER_BAND)]) for b in range(2 * bands)])
    rows = classes.select("did", F.posexplode(key).alias("band", "key"))
    several = rows.groupBy("key").agg(F.min("did").alias("low"), F.max("did").alias("high")).where("low < high").select("key")
    held = rows.join(several.hint("merge"), "key", "left_semi").groupBy("did").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("band"))).alias("held"))
    low = (1 << bands) - 1
    return held.where((F.col("held").bitwiseAND(low) != 0) & (F.col("held") > low))


def table_keys(classes: DataFrame, bands: int = BANDS) -> DataFrame:
    """(key, place, did, n, label) for each class (did, n_shingles, label, mins, held) and each table both of whose bands it shares;
    place is the table's number, T * first band + second band."""

    def bits(first: int) -> Column:
        return F.filter(F.sequence(F.lit(0), F.lit(bands - 1)), lambda b: F.col("held").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), b + first)) != 0)

    def band(first: int, b: Column) -> list[Column]:
        return [F.get("mins", (b + first) * PER_BAND + k) for k in range(PER_BAND)]

    each = F.flatten(F.transform(F.col("ones"), lambda i: F.transform(F.col("twos"), lambda j: F.struct(F.xxhash64(i, j, *band(0, i), *band(bands, j)).alias("key"), (i * bands + j).alias("place")))))
    ready = classes.select("did", F.col("n_shingles").alias("n"), "label", "mins", bits(0).alias("ones"), bits(bands).alias("twos"))
    return ready.select("did", "n", "label", F.explode(each).alias("t")).select("t.key", "t.place", "did", "n", "label")


def diagonal_rows(classes: DataFrame, bands: int = BANDS) -> DataFrame:
    """(key, next, did, n, label) for each class and diagonal table both of whose bands it shares; `next` packs four minhashes of other bands."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        salt, every = _odd(31, bands), np.arange(bands)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                m = part.column(3).flatten().to_numpy().view(np.uint32).reshape(part.num_rows, 2, bands, PER_BAND).astype(np.uint64)
                band = _mix(m[..., 0] << np.uint64(32) | m[..., 1])
                key = _mix(band[:, 0] * np.uint64(0x9E3779B97F4A7C15) + band[:, 1] + salt)
                low, after = m & np.uint64(0xFFFF), (every + 1) % bands
                further = (low[:, 0, after, 0] << np.uint64(48)) | (low[:, 1, after, 0] << np.uint64(32)) | (low[:, 0, after, 1] << np.uint64(16)) | low[:, 1, after, 1]
                held = part.column(4).to_numpy()[:, None]
                row, table = np.nonzero((held >> every) & (held >> (every + bands)) & 1)
                kept = [part.column(k).to_numpy()[row] for k in (0, 1, 2)]
                yield pa.RecordBatch.from_arrays([pa.array(key[row, table].view(np.int64)), pa.array(further[row, table].view(np.int64)), *map(pa.array, kept)], ["key", "next", "did", "n", "label"])

    return classes.select("did", F.col("n_shingles").alias("n"), "label", "mins", "held").mapInArrow(run, "key long, next long, did long, n long, label long")


def neighbours(rows: DataFrame, width: int = NEIGHBOURS) -> DataFrame:
    """(a, b): rows of one key and different labels that stand within `width` places in the order of (key, next, did), and
    whose sizes and further minhashes allow a link."""
    num, den = SIMILAR
    n = max(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.empty(0, np.int64)] * 5
        for batch in batches:
            columns = [np.concatenate([h, batch.column(k).to_numpy()]) for k, h in enumerate(held)]
            key, after, did, size, label = columns
            old = len(held[0])
            pairs = []
            for gap in range(1, width + 1):
                if len(key) <= gap:
                    break
                low, high = np.minimum(size[gap:], size[:-gap]), np.maximum(size[gap:], size[:-gap])
                ok = (key[gap:] == key[:-gap]) & (label[gap:] != label[:-gap]) & (den * low >= num * high)
                differ = (after[gap:] ^ after[:-gap]).view(np.uint16).reshape(-1, 4)
                ok &= np.count_nonzero(differ == 0, axis=1) >= LEAST_AGREEING
                ok[: max(0, old - gap)] = False  # both ends were in the batch before
                pairs.append(np.stack([did[gap:][ok], did[:-gap][ok]]))
            held = [c[-width:].copy() for c in columns]
            if pairs and sum(p.shape[1] for p in pairs):
                found = np.unique(np.sort(np.concatenate(pairs, 1), 0), axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(found[0]), pa.array(found[1])], ["a", "b"])

    ordered = rows.repartitionByRange(n, "key", "next").sortWithinPartitions("key", "next", "did")
    return ordered.mapInArrow(run, "a long, b long")


def cells_of(tables: DataFrame, chunk_rows: int = CHUNK_ROWS, chunk_shingles: int = CHUNK_SHINGLES) -> DataFrame:
    """(key, place, i, j, chunk, did): the rows of buckets with several labels, in one cell for each pair of chunks that may
    hold rows of different labels. A label with more rows in a bucket than a chunk holds has chunks of its own."""
    per = tables.groupBy("key", "label").agg(F.count("*").alias("m"), F.sum("n").alias("w")).withColumn("share", F.greatest(F.col("m") / chunk_rows, F.col("w") / chunk_shingles))
    large = F.col("share") > 1
    pool = F.ceil(F.coalesce(F.sum(F.when(~large, F.col("share"))), F.lit(0.0))).cast("int")
    own = F.array_sort(F.collect_list(F.when(large, F.struct("label", F.ceil("share").cast("int").alias("many")))))
    keys = per.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high"), pool.alias("pool"), own.alias("large")).where("low < high")
    # Chunks of a bucket are numbered: those of the pooled labels first, then those of each large one.
    keys = keys.selectExpr(
        "key", "pool", "pool + aggregate(large, 0, (a, x) -> a + x.many) AS total",
        "transform(large, (x, k) -> struct(x.label AS label, pool + aggregate(slice(large, 1, k), 0, (a, y) -> a + y.many) AS first, x.many AS many)) AS large",
    )
    rows = tables.select("key", "place", "did", "label").join(keys.hint("merge"), "key").withColumn("mine", F.expr("get(filter(large, x -> x.label = label), 0)"))
    rows = rows.withColumn("chunk", F.expr("CASE WHEN mine IS NULL THEN pmod(xxhash64(did), pool) ELSE mine.first + pmod(xxhash64(did), mine.many) END").cast("int"))
    rows = rows.withColumn("other", F.explode(F.expr("filter(sequence(0, total - 1), c -> mine IS NULL OR c < mine.first OR c >= mine.first + mine.many)")))
    return rows.select("key", "place", F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j"), "chunk", "did")


CELL = ["key", "i", "j"]


def by_cell(rows: DataFrame) -> DataFrame:
    return rows.repartition(*CELL).sortWithinPartitions(*CELL, "label")


def each_cell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """The cells of batches sorted by key, i, j, the first three columns."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [batch.column(k).to_numpy() for k in range(3)]
        cuts = np.flatnonzero(np.logical_or.reduce([np.diff(c) != 0 for c in columns])) + 1
        for begin, end in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows]):
            if held and any(held[-1].column(k)[-1].as_py() != columns[k][begin] for k in range(3)):
                yield pa.Table.from_batches(held).combine_chunks()
                held = []
            held.append(batch.slice(begin, end - begin))
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def pairs_of(cell: pa.Table, bands: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(a, b): rows of a cell, sorted by label, whose labels differ, whose sizes and minhashes allow a link, and that share
    no table before this one. Columns: key, i, j, place, chunk, did, label, n, mins."""
    num, den = SIMILAR
    count = 2 * bands * PER_BAND
    mins = cell.column("mins").chunk(0).flatten().to_numpy().reshape(-1, count)
    label, size, chunk = (cell.column(c).to_numpy() for c in ("label", "n", "chunk"))
    first, second = divmod(cell.column("place")[0].as_py(), bands)
    across = cell.column("i")[0].as_py() != cell.column("j")[0].as_py()
    least = LEAST_SHARE * count
    ends = np.append(np.flatnonzero(np.diff(label)) + 1, len(label))
    begin = 0
    for end in ends.tolist():
        rest = len(label) - end
        step = max(1, AT_ONCE // max(1, rest))
        for at in range(begin, end if rest else begin, step):
            to = min(end, at + step)
            for over in range(end, len(label), AT_ONCE):
                there = slice(over, over + AT_ONCE)
                x, y = size[at:to, None], size[None, there]
                ok = den * np.minimum(x, y) >= num * np.maximum(x, y)
                if across:
                    ok &= chunk[at:to, None] != chunk[None, there]
                a, b = np.nonzero(ok)
                if not len(a):
                    continue
                if 2 * len(a) > ok.size:  # most pairs are left: compare whole blocks rather than gather rows
                    same = (mins[at:to, None] == mins[None, there])[a, b]
                else:
                    same = mins[at:to][a] == mins[there][b]
                both = np.logical_and.reduce([same[:, k::PER_BAND] for k in range(PER_BAND)])
                good = (same.sum(1) >= least) & both[:, first] & both[:, bands + second] & ~both[:, :first].any(1) & ~both[:, bands : bands + second].any(1)
                if good.any():
                    yield a[good] + at, b[good] + over
        begin = end


ATTACHED = [*CELL, "place", "chunk", "did", "label", "n", "mins"]


def wanted_of(cells: DataFrame, classes: DataFrame, bands: int = BANDS) -> DataFrame:
    """The rows of cells that have a candidate there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for cell in each_cell(batches):
            hit = np.zeros(cell.num_rows, bool)
            for a, b in pairs_of(cell, bands):
                hit[a] = hit[b] = True
            if hit.any():
                yield from cell.select(["key", "i", "j", "place", "chunk", "did"]).filter(pa.array(hit)).to_batches()

    attached = cells.join(classes.select("did", "label", F.col("n_shingles").alias("n"), "mins").hint("merge"), "did").select(ATTACHED)
    return by_cell(attached).mapInArrow(run, "key long, i int, j int, place int, chunk int, did long")


def confirmed(cell: pa.Table, bands: int) -> tuple[np.ndarray, np.ndarray]:
    """(a, b): a star for each component that the confirmed pairs of a cell make."""
    num, den = SIMILAR
    did, sets = cell.column("did").to_numpy(), cell.column("shingles").chunk(0)
    begin = sets.offsets.to_numpy() - sets.offsets[0].as_py()
    size = np.diff(begin)
    known, dense = np.unique(sets.flatten().to_numpy(), return_inverse=True)
    mark = np.zeros(len(known), bool)
    found_a, found_b = [], []
    for a, b in pairs_of(cell, bands):
        order = np.argsort(a, kind="stable")
        a, b = a[order], b[order]
        cuts = np.flatnonzero(np.diff(a)) + 1
        for x, ys in zip(a[np.append(0, cuts)].tolist(), np.split(b, cuts)):
            mark[dense[begin[x] : begin[x + 1]]] = True
            long = size[ys]
            upto = np.cumsum(long)
            inside = np.arange(upto[-1]) + np.repeat(begin[ys] - (upto - long), long)
            common = np.add.reduceat(mark[dense[inside]], upto - long, dtype=np.int64)
            mark[dense[begin[x] : begin[x + 1]]] = False
            linked = ys[den * common >= num * (size[x] + long - common)]
            found_a.append(np.full(len(linked), x))
            found_b.append(linked)
    if not found_a:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    low = local_components(len(did), np.concatenate(found_a), np.concatenate(found_b))
    linked = np.flatnonzero(low != np.arange(len(did)))
    return did[low[linked]], did[linked]


def met(docs: DataFrame, classes: DataFrame, bands: int = BANDS, chunk_rows: int = CHUNK_ROWS, chunk_shingles: int = CHUNK_SHINGLES) -> DataFrame:
    """(a, b): links of classes (did, n_shingles, label, mins, held) that join all components that any two similar classes of one bucket
    and of different labels make."""
    wanted = written(wanted_of(cells_of(table_keys(classes, bands), chunk_rows, chunk_shingles), classes, bands), "wanted")
    sets = shingle_sets(docs, wanted.select("did").distinct())
    own = classes.select("did", "label", F.col("n_shingles").alias("n"), "mins").join(sets.hint("merge"), "did")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for cell in each_cell(batches):
            a, b = confirmed(cell, bands)
            if len(a):
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    return by_cell(wanted.join(own.hint("merge"), "did").select(*ATTACHED, "shingles")).mapInArrow(run, "a long, b long")


def shingle_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(did, shingles): the full sets of the documents asked for, written once."""

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = _hashes()
        for batch in (b.slice(at, 1024) for b in batches for at in range(0, b.num_rows, 1024)):
            found = [shingles(t.as_py(), hashes).view(np.int64) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.int64()))], ["did", "shingles"])

    texts = docs.select(id_or_lowest(F.col("doc_id")).alias("did"), F.col("text").cast("string").cast("binary").alias("text")).join(wanted.hint("merge"), "did", "left_semi")
    return written(texts.mapInArrow(sets, "did long, shingles array<long>"), "shingle-sets")


def links(docs: DataFrame, pairs: DataFrame) -> DataFrame:
    """The pairs of different classes whose full sets are similar enough, (a, b).

    The joins are merge joins at every size: both sides grow with the input.
    """
    num, den = SIMILAR
    likely = written(pairs.distinct(), "likely-pairs")
    full = shingle_sets(docs, likely.select(F.col("a").alias("did")).unionAll(likely.select(F.col("b").alias("did"))).distinct())
    a, b = (full.select(F.col("did").alias(c), F.col("shingles").alias(f"s{c}")) for c in "ab")
    common = F.size(F.array_intersect("sa", "sb"))
    return likely.join(a.hint("merge"), "a").join(b.hint("merge"), "b").where(den * common >= num * (F.size("sa") + F.size("sb") - common)).select("a", "b")


def near_duplicates(docs: DataFrame, bands: int = BANDS) -> DataFrame:
    """(did, n_shingles, component, kept) for each row; did is the doc_id, or the lowest number for null."""
    signed = written(sign(docs, bands), "signed")
    some = signed.where("n_shingles > 0")
    classes = written(some.groupBy("set1", "set2", "n_shingles").agg(F.min("did").alias("did"), F.first("mins").alias("mins")), "classes")

    held = written(shared_bands(classes, bands), "shared-bands")
    meeting = written(classes.join(held.hint("merge"), "did"), "meeting")
    near = written(links(docs, neighbours(diagonal_rows(meeting.withColumn("label", F.col("did")), bands))), "links")
    joined = connected_components(near).select(F.col("node").alias("did"), "component")
    labelled = written(meeting.join(joined.hint("merge"), "did", "left").withColumn("label", F.coalesce("component", "did")).drop("component"), "labelled")
    more = written(met(docs, labelled, bands), "links")
    found = connected_components(near.unionAll(more)).select(F.col("node").alias("class"), "component")

    # A class's smallest id stands for it; its other members join it by the digest of their set.
    members = some.select("did", "n_shingles", "set1", "set2").join(classes.select("set1", "set2", "n_shingles", F.col("did").alias("class")).join(found, "class", "left"), ["set1", "set2", "n_shingles"])
    linked = members.select("did", "n_shingles", F.coalesce("component", "class").alias("component"))
    alone = signed.where("n_shingles = 0").select("did", "n_shingles", F.col("did").alias("component"))
    return linked.unionAll(alone).withColumn("kept", F.col("did") == F.col("component"))


def op5_tensored_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(read(spark, sf_dir, "documents"))
    return found.select(null_if_lowest(F.col("did")).alias("doc_id"), "n_shingles", null_if_lowest(F.col("component")).alias("component_id"), "kept")


#: The exact answer: all pairs that share a shingle, their full sets compared, links closed over chains.
OP5_SQL = """
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^ \\t\\n\\x0b\\x0c\\r]+') AS w FROM documents
), shingles AS MATERIALIZED (
  SELECT DISTINCT doc_id, array_to_string(w[k:k + 4], ' ') AS s FROM (SELECT doc_id, w, unnest(generate_series(1, greatest(1, len(w) - 4))) AS k FROM words WHERE len(w) > 0)
), sizes AS MATERIALIZED (
  SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id
), common AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY a.doc_id, b.doc_id
), links AS MATERIALIZED (
  SELECT common.a, common.b FROM common JOIN sizes x ON common.a = x.doc_id JOIN sizes y ON common.b = y.doc_id WHERE 100 * c >= 75 * (x.n + y.n - c)
), reach AS (
  SELECT doc_id AS origin, doc_id AS node FROM documents
  UNION
  SELECT reach.origin, links.b FROM reach JOIN links ON links.a = reach.node
), lowest AS (
  SELECT origin, min(node) AS component_id FROM reach GROUP BY origin
)
SELECT origin AS doc_id, coalesce(n, 0)::BIGINT AS n_shingles, component_id, origin = component_id AS kept FROM lowest LEFT JOIN sizes ON sizes.doc_id = origin
"""
