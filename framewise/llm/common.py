"""Shared pieces of the training-data operators."""

from __future__ import annotations

import atexit
import re
import uuid
from weakref import WeakKeyDictionary

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a maximal run of characters outside this class (space, \t \n \v \f \r).
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Folders of tables that are written and may still be read, by the DataFrame that reads them and in all.
_SCRATCH: WeakKeyDictionary[DataFrame, str] = WeakKeyDictionary()
_LEFT: dict[str, SparkSession] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir`` as the cluster sets it.

    Only in local mode, where every folder is shared, one is made here if none is set;
    elsewhere that is an error.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    context = spark.sparkContext
    if not context.getCheckpointDir():
        if not re.match(r"local($|\[)", context.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        import tempfile

        context.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="framewise-checkpoint-"))
    return context.getCheckpointDir().rstrip("/")


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: later jobs
    start from the files, whatever executors were lost meanwhile.

    ``release`` removes it when nothing reads it any more; what a result may still
    read goes when the program ends.
    """
    spark = df.sparkSession
    path = scratch_path(spark, label)
    schema = df.schema
    _LEFT[path] = spark
    df.write.parquet(path)
    out = spark.read.schema(schema).parquet(path)
    _SCRATCH[out] = path
    return out


def release(*frames: DataFrame) -> None:
    """Removes tables that ``materialize`` wrote and that later steps have replaced by their own."""
    for df in frames:
        path = _SCRATCH.pop(df)
        _LEFT.pop(path, None)
        remove_path(df.sparkSession, path)


def remove_path(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _remove_left() -> None:
    for path, spark in _LEFT.items():
        try:
            remove_path(spark, path)
        except Exception:  # the session is gone: its folder belongs to the cluster again
            return


def words_of(text: Column) -> Column:
    """The words of a text as array<string>; null text gives an empty array."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE + "+", -1), lambda w: w != "")


def word_count(text: Column) -> Column:
    """Number of words, without building the array of words."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def packed(documents: DataFrame) -> Column:
    """All columns of a table as one struct, out of the way of names that an operator uses."""
    return F.struct(*[F.col(f"`{c}`") for c in documents.columns])


def unpacked(row: str, columns: list[str], **instead: Column) -> list[Column]:
    """The columns of a packed row, some replaced."""
    return [instead[c].alias(c) if c in instead else F.col(row).getField(c).alias(c) for c in columns]


def slices(batches, rows: int = 256):
    """Arrow batches in slices of few rows, so that no more texts than these become Python objects at once."""
    for batch in batches:
        for k in range(0, batch.num_rows, rows):
            yield batch.slice(k, rows)
