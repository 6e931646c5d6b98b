"""Language identification with string kernels.

A text's features are the presence of its character n-grams, n from 1 to 4 together (a blended spectrum), over letters
in lower case with one blank for whatever lies between. The kernel of two texts is the number of n-grams they share,
divided by the geometric mean of their numbers of n-grams; n-grams are compared exactly, not by a hash. Nystroem
landmarks are a few texts of each language; one ridge regression for each language against the rest is fitted on the
landmark map. The kernel is linear in presence, so landmarks and weights are multiplied beforehand into one row of
weights for each n-gram of a landmark, and a batch of texts is scored by one sparse matrix product.

Training takes a bounded sample of labelled rows outside the held-out fold. The landmarks' whole texts reach the driver;
of the other rows only their kernel with the landmarks does. Predictions use the text alone.

Nulls: a null text or one without letters is `und` with score 0; a row with a null doc_id counts as id "" for the
fold; rows with a null lang are not learned from. Repeated rows are predicted each and learned from once. With no
labelled row at all every text is `und`. Texts of any length are read whole. Ties between languages go to the first in
alphabetical order. More than MOST_LABELS languages are an error. Other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, worker_memo, written
from .sampling import draw, held_out, stratified

SAMPLE_PER_LANGUAGE = 400
LANDMARKS_PER_LANGUAGE = 60
#: Landmarks of all languages together; many languages have fewer each.
MOST_LANDMARKS = 2048
RIDGE = 1e-2
UNDETERMINED = "und"
#: Bits of a code point, with the blank as 1 and letters moved by one.
BITS = np.uint64(21)
_LOW = np.uint64((1 << 21) - 1)
#: N-grams scored at once.
AT_ONCE = 400_000


def letters_table() -> np.ndarray:
    """By code point: the lower-case letter's code point, or 0 for what is no letter."""
    memo = worker_memo("language")
    if "letters" not in memo:
        table = np.zeros(0x110000, np.uint32)
        for c in range(0x110000):
            s = chr(c)
            if s.isalpha():
                low = s.lower()
                table[c] = ord(low) if len(low) == 1 else c
        memo["letters"] = table
    return memo["letters"]


class Grams(NamedTuple):
    """A text's distinct n-grams: codes of 1 to 3 signs packed into one number; those of four as place among `three` and last sign."""

    one: np.ndarray
    two: np.ndarray
    three: np.ndarray
    four: np.ndarray

    @property
    def total(self) -> int:
        return sum(map(len, self))


def signs_of(text: str | None) -> np.ndarray | None:
    """A text's letters and single blanks as numbers, with a blank at both ends; None without letters."""
    if not text:
        return None
    codes = letters_table()[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")]
    letter = codes != 0
    if not letter.any():
        return None
    codes = codes[letter | np.concatenate([[False], letter[:-1]])].astype(np.uint64)
    return np.concatenate([[np.uint64(0)], codes[: len(codes) if codes[-1] else -1], [np.uint64(0)]]) + np.uint64(1)


def counted_grams(text: str | None) -> tuple[Grams, np.ndarray] | None:
    """A text's n-grams, and how often it holds each of those of three; None without letters."""
    codes = signs_of(text)
    if codes is None:
        return None
    pairs = codes[:-1] << BITS | codes[1:]
    three, place = np.unique(pairs[:-1] << BITS | codes[2:], return_inverse=True)
    return Grams(np.unique(codes), np.unique(pairs), three, np.unique(place[:-1].astype(np.uint64) << BITS | codes[3:])), np.bincount(place)


def grams_of(text: str | None) -> Grams | None:
    """None without letters."""
    counted = counted_grams(text)
    return counted and counted[0]


def _found(known: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """The place of each code among sorted known ones, -1 for others."""
    if not len(known):
        return np.full(len(codes), -1)
    at = np.searchsorted(known, codes)
    at[at == len(known)] = 0
    return np.where(known[at] == codes, at, -1)


class Vocabulary:
    """All n-grams of some texts, numbered."""

    def __init__(self, every: list[Grams]):
        self.known = [np.unique(np.concatenate([g[n] for g in every])) for n in range(3)]
        fours = []
        for g in every:
            place = _found(self.known[2], g.three).astype(np.uint64)
            fours.append(place[(g.four >> BITS).astype(np.int64)] << BITS | g.four & _LOW)
        self.known.append(np.unique(np.concatenate(fours)))
        self.first = np.cumsum([0, *map(len, self.known)])

    def __len__(self) -> int:
        return int(self.first[-1])

    def parts(self, g: Grams) -> list[np.ndarray]:
        """By length, each n-gram's place among the known ones of that length, -1 for others."""
        out = [_found(known, codes) for known, codes in zip(self.known[:3], g[:3])]
        begin = out[2][(g.four >> BITS).astype(np.int64)]
        some = begin >= 0
        out.append(_found(self.known[3], begin[some].astype(np.uint64) << BITS | g.four[some] & _LOW))
        return out

    def numbers(self, parts: list[np.ndarray]) -> np.ndarray:
        return np.concatenate([x[x >= 0] + first for x, first in zip(parts, self.first)])

    def places(self, g: Grams) -> np.ndarray:
        """The numbers of a text's n-grams that are known."""
        return self.numbers(self.parts(g))


class Landmarks:
    """Landmark texts, and the kernel of any text with all of them."""

    def __init__(self, every: list[Grams]):
        self.vocabulary = Vocabulary(every)
        places = [self.vocabulary.places(g) for g in every]
        place, of = np.concatenate(places), np.repeat(np.arange(len(every)), list(map(len, places)))
        order = np.argsort(place, kind="stable")
        self.place, self.of = place[order], of[order].astype(np.int32)
        self.begin = np.searchsorted(self.place, np.arange(len(self.vocabulary) + 1))
        self.size = np.array([g.total for g in every], np.float64)

    def kernel(self, g: Grams) -> np.ndarray:
        at = self.vocabulary.places(g)
        many = self.begin[at + 1] - self.begin[at]
        upto = np.cumsum(many)
        inside = np.arange(upto[-1] if len(at) else 0) + np.repeat(self.begin[at] - (upto - many), many)
        return np.bincount(self.of[inside], minlength=len(self.size)) / np.sqrt(g.total * self.size)


class KernelRidge:
    """One-versus-rest ridge regression on a Nystroem map of the presence kernel."""

    def __init__(self, marks: Landmarks, own: np.ndarray, kernel: np.ndarray, labels: np.ndarray, ridge: float = RIDGE):
        """own: the kernel of the landmarks among themselves; kernel: of each training row with them."""
        self.classes = sorted(set(labels.tolist()))
        values, vectors = np.linalg.eigh(own)
        keep = values > 1e-8 * values.max()
        root = vectors[:, keep] / np.sqrt(values[keep])
        mapped = np.column_stack([kernel @ root, np.ones(len(kernel))])
        targets = np.where(labels[:, None] == np.array(self.classes, object)[None, :], 1.0, -1.0)
        # Rows count so that every class weighs the same.
        weight = 1.0 / (np.array([(labels == c).sum() for c in self.classes])[[self.classes.index(x) for x in labels]] * len(self.classes))
        gram = mapped.T @ (mapped * weight[:, None])
        penalty = ridge * np.trace(gram) / len(gram) * np.eye(len(gram))
        penalty[-1, -1] = 1e-9
        solved = np.linalg.solve(gram + penalty, mapped.T @ (targets * weight[:, None]))
        each = (root @ solved[:-1]) / np.sqrt(marks.size)[:, None]
        self.vocabulary, self.bias = marks.vocabulary, solved[-1]
        self.weights = np.column_stack([np.bincount(marks.place, each[marks.of, k], len(marks.vocabulary)) for k in range(len(self.classes))]).astype(np.float32)

    def scores(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Each class's regression value for each text, and which texts have letters."""
        return self.judged(texts)[:2]

    def judged(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Each class's regression value for each text, which texts have letters, and the share of a text's three-sign
        passages, repeats counted, that the landmarks of any language hold, whatever its length; 0 without letters."""
        values, some, shares = np.tile(self.bias, (len(texts), 1)), np.zeros(len(texts), bool), np.zeros(len(texts))
        held: list[tuple[int, np.ndarray, int]] = []
        many = 0

        def product() -> None:
            rows, places, sizes = zip(*held)
            begin = np.cumsum([0, *map(len, places)])[:-1]
            values[list(rows)] += np.add.reduceat(self.weights[np.concatenate(places)], begin, dtype=np.float64) / np.sqrt(np.array(sizes, float))[:, None]
            held.clear()

        for k, text in enumerate(texts):
            counted = counted_grams(text)
            if counted is None:
                continue
            g, often = counted
            parts = self.vocabulary.parts(g)
            some[k], shares[k] = True, often[parts[2] >= 0].sum() / often.sum()
            places = self.vocabulary.numbers(parts)
            if len(places):
                held.append((k, places, g.total))
                many += len(places)
                if many > AT_ONCE:
                    product()
                    many = 0
        if held:
            product()
        return values, some, shares


def fit_language(docs: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE, landmarks: int = LANDMARKS_PER_LANGUAGE) -> KernelRidge | None:
    """A model of the labelled rows outside the held-out fold; None if there are none."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    usable = docs.where(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}"))
    sample = written(stratified(usable, "lang", ["doc_id", "text"], per_language).withColumn("draw", draw(F.col("doc_id"), F.col("text"))), "language-sample")
    languages = sample.select("lang").distinct().count()
    if not languages:
        return None
    # In one task a few rows of each language: a bounded number, and no window over the table.
    share = max(1, min(landmarks, MOST_LANDMARKS // languages))
    first = sample.groupBy("lang").agg(F.slice(F.array_sort(F.collect_list(F.struct("draw", "text"))), 1, share).alias("rows")).orderBy("lang").collect()
    every = [g for r in first for x in r["rows"] if (g := grams_of(x["text"])) is not None]
    if not every:
        return None
    marks = Landmarks(every)
    shared = docs.sparkSession.sparkContext.broadcast(marks)

    def kernels(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_memo("language")
        for batch in batches:
            found = [None if g is None else shared.value.kernel(g) for g in map(grams_of, batch.column(2).to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.list_(pa.float64()))], ["draw", "lang", "kernel"])

    rows = sample.select("draw", "lang", "text").mapInArrow(kernels, "draw long, lang string, kernel array<double>").where("kernel is not null").orderBy("lang", "draw").toArrow()
    kernel = rows.column("kernel").combine_chunks().flatten().to_numpy().reshape(rows.num_rows, -1)
    return KernelRidge(marks, np.stack([marks.kernel(g) for g in every]), kernel, np.array(rows.column("lang").to_pylist(), object))


def predict_language(docs: DataFrame, model: KernelRidge | None, batch_rows: int = 256) -> DataFrame:
    """(doc_id, lang_pred, score): the class of the largest regression value v, with (v + 1) / 2 held in 0 to 1."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_memo("language")
        for batch in batches:
            for at in range(0, batch.num_rows, batch_rows):
                part = batch.slice(at, batch_rows)
                names, scores = language_of(shared.value, part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(predict, "doc_id long, lang_pred string, score double")


def language_of(model: KernelRidge | None, texts: list[str | None]) -> tuple[list[str], list[float]]:
    if model is None:
        return [UNDETERMINED] * len(texts), [0.0] * len(texts)
    values, some = model.scores(texts)
    best = values.argmax(1)
    return [model.classes[b] if s else UNDETERMINED for b, s in zip(best, some)], [float(min(1.0, max(0.0, (v[b] + 1) / 2))) if s else 0.0 for v, b, s in zip(values, best, some)]


def told(model: KernelRidge | None, texts: list[str | None]) -> tuple[list[str], list[float], list[float]]:
    """What the model tells of each text: its language, the lead of that one's regression value over the next (0 with a single
    language), and by how much of the text it can tell (see KernelRidge.judged)."""
    if model is None:
        return [UNDETERMINED] * len(texts), [0.0] * len(texts), [0.0] * len(texts)
    worker_memo("language")
    values, some, shares = model.judged(texts)
    names = [model.classes[b] if s else UNDETERMINED for b, s in zip(values.argmax(1), some)]
    if len(model.classes) == 1:
        return names, [0.0] * len(texts), shares.tolist()
    two = np.partition(values, -2, axis=1)[:, -2:]
    return names, np.where(some, two[:, 1] - two[:, 0], 0.0).tolist(), shares.tolist()


def op8_string_kernel_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return predict_language(docs, fit_language(docs)).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
