"""What the text operators share: shipping the package, table reading, null-safe ids, memos of Python workers."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.components import connected_components
from ..sources.scratch import BATCH_BYTES, BATCH_ROWS, BYTES_SETTING, remove, scratch_path, scratch_root, written

#: Null document ids count as one id below all others.
LOWEST = -(2**63)


def ship(spark: SparkSession) -> None:
    """Gives executors this package, once for each application; they need not have it installed. Rows may hold whole texts, so
    from here on the session hands Python batches of a few megabytes."""
    sc = spark.sparkContext
    spark.conf.set(BYTES_SETTING, str(BATCH_BYTES))
    if getattr(sc, "_veridup_shipped", False):
        return
    package = Path(__file__).resolve().parent.parent
    target = Path(tempfile.mkdtemp(prefix="veridup-")) / "veridup.zip"
    with zipfile.ZipFile(target, "w") as z:
        for source in sorted(package.rglob("*.py")):
            z.write(source, source.relative_to(package.parent))
    sc.addPyFile(str(target))
    sc._veridup_shipped = True


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def fresh_name(df: DataFrame, base: str) -> str:
    """A column name that df does not use, whatever its case."""
    used = {c.lower() for c in df.columns}
    while base.lower() in used:
        base += "_"
    return base


def id_or_lowest(col: Column) -> Column:
    return F.coalesce(col.cast("long"), F.lit(LOWEST))


def null_if_lowest(col: Column) -> Column:
    return F.when(col != LOWEST, col)


#: What a Python worker remembers between tasks, by the step that made it.
_MEMOS: dict[str, dict] = {}


def worker_memo(step: str) -> dict:
    """The memo of one step in this worker process. Workers outlive stages, so asking for it frees those of other steps."""
    others = [k for k in _MEMOS if k != step]
    if others:
        import ctypes
        import gc

        import pyarrow as pa

        for k in others:
            del _MEMOS[k]
        gc.collect()
        pa.default_memory_pool().release_unused()
        try:  # hand freed pages back; only the GNU library has this
            ctypes.CDLL("libc.so.6").malloc_trim(0)
        except (OSError, AttributeError):
            pass
    return _MEMOS.setdefault(step, {})


__all__ = ["BATCH_ROWS", "LOWEST", "connected_components", "fresh_name", "id_or_lowest", "null_if_lowest", "read", "remove", "scratch_path", "scratch_root", "ship", "worker_memo", "written"]
