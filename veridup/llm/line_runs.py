"""Line deduplication against levelled sorted runs of line hashes.

A line's key is the line stripped of ASCII white space and with A-Z lower-cased, hashed to 128 bits. A run is a table
bucketed and sorted by hash that holds, for each key, in how many documents it was found and the largest of their ids.
Batches of documents come in ascending ranges of doc_id. Each batch is merge-anti-joined with the runs: keys that no run
holds make a run of their own at level 0, so that every key is in one run only; the others make a run of repeats, which
are levelled likewise. When a level holds `fanout` runs they are merged into one run of the next level. All runs are
bucketed alike, so the anti-joins and the merges read sorted buckets and need no shuffle. At the end each run meets the
merged repeats, far fewer than the keys, and what is frequent enough is left.

The largest id that holds a line decides which copy stays, so no line can be dropped before the last batch is in; then
all texts are cut in one pass.

Nulls and odd cases: a null or empty text is one empty line; null doc_ids count as one document below all others; rows
repeated with the same doc_id are one document for the counts, and each row is returned. Lines whose key is shorter
than the least length are never dropped. Texts of any length are read whole; a row holds the hashes of its own lines.
An empty table gives an empty result. Other columns of the input, whatever their names, are kept by drop_repeated_lines
and not read by the query.
"""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_name, id_or_lowest, read, remove, scratch_path, written

#: The white space stripped at both ends of a line, bytes 9 to 13 and 32.
BLANKS = "\t\n\x0b\x0c\r "
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LEAST_LENGTH = 20
LEAST_DOCUMENTS = 3
#: At most so many keys count as frequent enough to be sent to every task.
HOT_KEYS = 4096
#: A batch has so many rows at least; larger tables have MOST_BATCHES batches.
BATCH_DOCUMENTS, MOST_BATCHES = 5_000, 8


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(BLANKS)), UPPER, UPPER.lower())


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text.cast("string"), F.lit("")), "\n", -1)


class LineRuns:
    """The levelled runs of first-seen keys, and those of repeats. Each is a table (h1, h2, n_docs, last_doc) with one row for each key."""

    def __init__(self, spark: SparkSession, buckets: int | None = None, fanout: int = 4):
        self.spark, self.fanout = spark, fanout
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.levels: list[list[tuple[str, str]]] = [[]]
        self.repeats: list[list[tuple[str, str]]] = [[]]

    def _store(self, df: DataFrame) -> tuple[str, str]:
        name, path = f"line_run_{uuid.uuid4().hex}", scratch_path(self.spark, "line-run")
        df.select("h1", "h2", "n_docs", "last_doc").write.bucketBy(self.buckets, "h1", "h2").sortBy("h1", "h2").option("path", path).saveAsTable(name)
        return name, path

    def runs(self, levels: list[list[tuple[str, str]]] | None = None) -> list[DataFrame]:
        return [self.spark.table(name) for level in (levels or self.levels) for name, _ in level]

    def unseen(self, keys: DataFrame) -> DataFrame:
        """The keys that no run holds yet."""
        return reduce(lambda left, run: left.join(run.hint("merge"), ["h1", "h2"], "left_anti"), self.runs(), keys)

    def add(self, keys: DataFrame) -> None:
        """Adds a batch, (h1, h2, n_docs, last_doc) with one row for each key: unseen keys as a run, the others as repeats."""
        batch = self._store(keys.repartition(self.buckets, "h1", "h2"))
        if not self.runs():
            self._push(self.levels, batch)
            return
        stored = self.spark.table(batch[0])
        new = self._store(self.unseen(stored))
        again = self._store(stored.join(self.spark.table(new[0]).hint("merge"), ["h1", "h2"], "left_anti"))
        self._drop([batch])
        self._push(self.levels, new)
        self._push(self.repeats, again)

    def _push(self, levels: list[list[tuple[str, str]]], run: tuple[str, str]) -> None:
        """A run enters level 0; full levels are compacted."""
        levels[0].append(run)
        for at in range(len(levels)):
            if len(levels[at]) >= self.fanout:
                merged = self._store(self.merged(levels[at]))
                self._drop(levels[at])
                if at + 1 == len(levels):
                    levels.append([])
                levels[at] = []
                levels[at + 1].append(merged)

    def merged(self, runs: list[tuple[str, str]]) -> DataFrame:
        """One row for each key of the runs: full outer merge joins of sorted buckets."""

        def two(a: DataFrame, b: DataFrame) -> DataFrame:
            x, y = a.alias("x"), b.alias("y")
            return x.join(y.hint("merge"), ["h1", "h2"], "full_outer").select("h1", "h2", (F.coalesce("x.n_docs", F.lit(0)) + F.coalesce("y.n_docs", F.lit(0))).alias("n_docs"), F.greatest("x.last_doc", "y.last_doc").alias("last_doc"))

        return reduce(two, [self.spark.table(name) for name, _ in runs])

    def frequent(self, least: int) -> DataFrame | None:
        """(h1, h2, n_docs, last_doc) of the keys found in `least` documents or more; None without a run."""
        again = [run for level in self.repeats for run in level]
        if len(again) > 1:
            one = self._store(self.merged(again))
            self._drop(again)
            self.repeats, again = [[one]], [one]
        more = self.spark.table(again[0][0]) if again else None

        def complete(run: DataFrame) -> DataFrame:
            if more is None:
                return run
            x, y = run.alias("x"), more.hint("merge").alias("y")
            return x.join(y, ["h1", "h2"], "left").select("h1", "h2", (F.col("x.n_docs") + F.coalesce("y.n_docs", F.lit(0))).alias("n_docs"), F.greatest("x.last_doc", "y.last_doc").alias("last_doc"))

        found = [complete(run).where(F.col("n_docs") >= least) for run in self.runs()]
        return reduce(DataFrame.unionAll, found) if found else None

    def _drop(self, runs: list[tuple[str, str]]) -> None:
        for name, path in runs:
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
            remove(self.spark, path)

    def clear(self) -> None:
        for level in (*self.levels, *self.repeats):
            self._drop(level)
        self.levels, self.repeats = [[]], [[]]


def hashed_lines(docs: DataFrame, least_length: int = LEAST_LENGTH) -> DataFrame:
    """(did, version, keys): each row's line hashes in order, null for lines too short to count; version tells texts of one id apart."""
    keys = F.transform(lines_of(F.col("text")), lambda line: line_key(line))
    hashed = F.transform("k", lambda k: F.when(F.char_length(k) >= least_length, F.struct(F.xxhash64(k).alias("h1"), F.xxhash64(F.lit(11), k).alias("h2"))))
    return docs.select(id_or_lowest(F.col("doc_id")).alias("did"), F.xxhash64("text").alias("version"), keys.alias("k")).select("did", "version", hashed.alias("keys"))


def batch_bounds(lines: DataFrame, batches: int) -> list[int]:
    """Upper bounds of the ascending id ranges, of about equal numbers of rows."""
    shares = [i / batches for i in range(1, batches)]
    return sorted(set(lines.agg(F.percentile_approx("did", F.array(*map(F.lit, shares)) if shares else F.array(F.lit(0.5)), 1000).alias("q")).first()["q"] or []))[: batches - 1]


def counted(lines: DataFrame) -> DataFrame:
    """(h1, h2, n_docs, last_doc) of a batch; a document counts once for a key however often it repeats it."""
    keys = lines.select("did", F.explode("keys").alias("k")).where("k is not null").select("did", "k.h1", "k.h2").distinct()
    return keys.groupBy("h1", "h2").agg(F.count("*").alias("n_docs"), F.max("did").alias("last_doc"))


def frequent_lines(lines: DataFrame, least_docs: int = LEAST_DOCUMENTS, batch_documents: int = BATCH_DOCUMENTS) -> DataFrame:
    """(h1, h2, n_docs, last_doc) of the keys that `least_docs` documents or more hold; lines come from hashed_lines."""
    runs = LineRuns(lines.sparkSession)
    total = lines.count()
    bounds = batch_bounds(lines, max(1, min(MOST_BATCHES, -(-total // batch_documents))))
    for low, high in zip([None, *bounds], [*bounds, None]):
        part = lines
        if low is not None:
            part = part.where(F.col("did") > low)
        if high is not None:
            part = part.where(F.col("did") <= high)
        runs.add(counted(part))
    frequent = written(runs.frequent(least_docs), "frequent-lines")
    runs.clear()
    return frequent


def drop_repeated_lines(docs: DataFrame, least_length: int = LEAST_LENGTH, least_docs: int = LEAST_DOCUMENTS, batch_documents: int = BATCH_DOCUMENTS) -> DataFrame:
    """docs with its text rid of lines found in `least_docs` documents or more, which stay only in the largest id.

    Returns the columns of docs and, last, a struct with n_lines and n_dropped under a name that docs does not use.
    """
    lines = written(hashed_lines(docs, least_length), "lines")
    frequent = frequent_lines(lines, least_docs, batch_documents)

    # Keys of so many documents that there can't be more than HOT_KEYS of them go to every task; the others are spread by hash.
    total = frequent.agg(F.sum("n_docs")).first()[0] or 0
    hot = F.col("n_docs") > max(least_docs, total // HOT_KEYS)
    places = lines.select("did", "version", F.posexplode("keys").alias("pos", "k")).where("k is not null").select("did", "version", "pos", "k.h1", "k.h2")
    keyed = places.join(F.broadcast(frequent.where(hot).select("h1", "h2", F.col("last_doc").alias("hot_last"))), ["h1", "h2"], "left")
    is_hot = keyed.where("hot_last is not null and did <> hot_last").select("did", "version", "pos")
    cold = keyed.where("hot_last is null").join(frequent.where(~hot), ["h1", "h2"]).where("did <> last_doc").select("did", "version", "pos")
    did, version, gone, split, result = (fresh_name(docs, f"line_runs_{n}") for n in ("did", "version", "gone", "split", "result"))
    drops = is_hot.unionAll(cold).groupBy("did", "version").agg(F.array_sort(F.collect_set("pos")).alias(gone)).select(F.col("did").alias(did), F.col("version").alias(version), gone)

    both = docs.join(drops, (id_or_lowest(docs["doc_id"]) == F.col(did)) & (F.xxhash64(docs["text"]) == F.col(version)), "left").withColumn(split, lines_of(docs["text"]))
    kept = F.transform(F.array_except(F.sequence(F.lit(0), F.size(split) - 1), gone), lambda i: F.get(split, i))
    text = F.when(F.col(gone).isNull(), docs["text"]).otherwise(F.array_join(kept, "\n"))
    count = F.struct(F.size(split).cast("long").alias("n_lines"), F.when(F.col(gone).isNull(), F.lit(0)).otherwise(F.size(gone)).cast("long").alias("n_dropped"))
    return both.select(*[text.alias(c) if c == "text" else docs[c] for c in docs.columns], count.alias(result))


def op4_line_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    out = drop_repeated_lines(docs)
    count = F.col(out.columns[-1])
    return out.select("doc_id", count["n_lines"].alias("n_lines"), count["n_dropped"].alias("n_dropped"), F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


#: The blanks stripped are spelt with chr(), so that no escape depends on the reader.
OP4_SQL = """
WITH lines AS (
  SELECT doc_id, unnest(generate_series(1, len(parts))) AS pos, unnest(parts) AS line, len(parts) AS n_lines
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS parts FROM documents)
), keyed AS (
  SELECT *, translate(trim(line, chr(9) || chr(10) || chr(11) || chr(12) || chr(13) || chr(32)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM lines
), frequent AS (
  SELECT k, max(doc_id) AS last_doc FROM keyed WHERE length(k) >= 20 GROUP BY k HAVING count(DISTINCT doc_id) >= 3
), judged AS (
  SELECT keyed.*, frequent.k IS NOT NULL AND doc_id <> last_doc AS dropped FROM keyed LEFT JOIN frequent ON keyed.k = frequent.k
)
SELECT doc_id, max(n_lines)::BIGINT AS n_lines, count(*) FILTER (dropped)::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT dropped), '')) AS kept_sha256
FROM judged GROUP BY doc_id
"""
