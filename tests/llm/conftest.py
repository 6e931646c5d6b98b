"""Small tables with every awkward case: nulls, empty and long texts, repeated rows, ties, columns with clashing names."""

import random
from pathlib import Path

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def words():
    pick = random.Random(5)
    return ["".join(pick.choice("abcdefghilmnoprstuvz") for _ in range(pick.randint(2, 9))) for _ in range(400)]


@pytest.fixture(scope="session")
def awkward(words):
    """(doc_id, text) rows."""
    pick = random.Random(7)
    long = " ".join(pick.choices(words, k=60_000))
    line = "A line that many documents share, word by word."
    rows = [(k, "\n".join(" ".join(pick.choices(words, k=pick.randint(1, 12))).capitalize() + "." for _ in range(pick.randint(1, 6)))) for k in range(10, 40)]
    rows += [(40 + k, t + "\n" + line) for k, (_, t) in enumerate(rows[:4])]
    rows += [(50, None), (51, ""), (None, None), (None, "No id here. " + line), (52, long), (53, " \t\n\n  x  \n"), (54, "😀 émoji ﬁn   é\x1c."), (55, rows[0][1]), (56, rows[0][1]), (55, rows[0][1])]
    rows += [(57, "<|endoftext|> don't won't  3.14\n\tWHAT'S up?\r\n"), (58, "one two three"), (59, "ONE two three"), (60, line), (61, "\n".join([line] * 3)), (62, "  " + line.upper() + "\x0b")]
    return rows


@pytest.fixture(scope="session")
def docs(spark, awkward):
    return spark.createDataFrame([(i, t, None if k % 5 == 0 else "xx", None if k % 7 == 0 else "s", k) for k, (i, t) in enumerate(awkward)], SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def clashing(docs):
    """More columns, named like those that the operators make."""
    from pyspark.sql import functions as F

    return docs.withColumns({c: F.lit(k) for k, c in enumerate(["ids", "start", "length", "did", "version", "keys", "component", "kept", "score", "words", "pos", "label", "block", "a", "b", "n_shingles", "toxic", "n_dropped", "__did", "__version", "__drops", "__lines", "__dropped", "__row", "line_runs_did", "line_runs_gone", "line_runs_result", "dup_did", "dup_row"])})


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture
def sf_of(tmp_path, spark):
    """Writes tables into a folder and gives its path."""

    def write(**tables) -> str:
        for name, df in tables.items():
            df.write.parquet(str(Path(tmp_path) / f"{name}.parquet"))
        return str(tmp_path)

    return write
