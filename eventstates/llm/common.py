"""Shared pieces: word definition, tables kept in the shared folder, session helpers."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a maximal run of characters other than space and U+0009..U+000D.
WORD_GAP = r"[\x20\x09-\x0D]+"
WHITE = " \t\n\x0b\f\r"

_written: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``; a temporary one only where executors are threads of the driver."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not getattr(shared_folder, "own", None):
        shared_folder.own = "file://" + tempfile.mkdtemp(prefix="eventstates-shared-")
    return shared_folder.own


def _remove(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # noqa: BLE001  the session may be gone when the interpreter ends
        pass


def _clean_up() -> None:
    while _written:
        _remove(*_written.pop())


atexit.register(_clean_up)


def keep(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: later reads survive lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def drop_kept(df: DataFrame) -> None:
    """Delete a table that :func:`keep` wrote, once nothing reads it any more."""
    files = df.inputFiles()
    for entry in [e for e in _written if any(e[1].split(":")[-1].lstrip("/") in f for f in files)]:
        _written.remove(entry)
        _remove(*entry)


def free_name(df: DataFrame, name: str) -> str:
    """``name`` with as many underscores before it as no column of ``df`` has; Spark's names ignore case."""
    taken = {c.lower() for c in df.columns}
    name = "_" + name
    while name.lower() in taken:
        name = "_" + name
    return name


def whole_text(text: Column | str) -> Column:
    """Null texts count as empty ones."""
    return F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))


def words_of(text: Column | str) -> Column:
    return F.array_remove(F.split(whole_text(text), WORD_GAP), "")


def bound(value: Column, use) -> Column:
    """Evaluate ``value`` once and hand it to ``use``: plans may repeat an expression that is named twice."""
    return F.element_at(F.transform(F.array(value), use), 1)


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")
