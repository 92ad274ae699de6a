"""Column expressions and storage helpers that several operators share.

Documents are (doc_id, text) rows; further columns are ignored, whatever their names. Rows that share a doc_id are one
document: identical repeats give one result row. A null doc_id is an ordinary identifier. Null text has no words.
"""

from __future__ import annotations

import gc
import string
import tempfile
import time
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, as a Java character class.
SPACE = r"[ \t-\r]"


def words(text: Column) -> Column:
    """Words between ASCII white space; an empty array for null.

    A split at one plain character is many times faster than one by a pattern, so other white space becomes blanks first.
    """
    text = F.replace(F.coalesce(text, F.lit("")), F.lit("\n"), F.lit(" "))
    odd = text.contains("\t") | text.contains("\r") | text.contains("\x0b") | text.contains("\x0c")
    return F.array_remove(F.split(F.when(odd, F.translate(text, "\t\r\x0b\x0c", "    ")).otherwise(text), " "), "")


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z and nothing else."""
    return F.when(c.rlike("[A-Z]"), F.translate(c, string.ascii_uppercase, string.ascii_lowercase)).otherwise(c)


def scratch_folder(spark: SparkSession) -> str:
    """A new folder in the shared checkpoint folder; a local temporary one only where the session names none."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = held.get() if held.isDefined() else None
    if not root:
        root = "file://" + tempfile.mkdtemp(prefix="chronoscan-")
        spark.sparkContext.setCheckpointDir(root)
    return f"{root.rstrip('/')}/{uuid.uuid4().hex}"


def written(df: DataFrame, dictionary: bool = True) -> DataFrame:
    """Write to the shared folder and read back: the plan is cut, and a lost executor costs a reread, not a rerun."""
    path = scratch_folder(df.sparkSession)
    df.write.option("parquet.enable.dictionary", str(dictionary).lower()).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def boxed(df: DataFrame) -> DataFrame:
    """All columns as one struct `doc`, so that no name of theirs meets one of an operator's."""
    return df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("doc"))


def unboxed(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.select(*[F.col(f"doc.`{c}`").alias(c) for c in columns])


def path_of(df: DataFrame) -> list[str]:
    """Folders that a written table is read from."""
    return sorted({f.rpartition("/")[0] for f in df.inputFiles()})


def dropped_shuffles(spark: SparkSession) -> None:
    """Let Spark clean the shuffles behind tables that have been written: it does so in its own thread once no plan holds them."""
    for _ in range(3):  # the last plan is let go with a delay
        gc.collect()  # plans that Python still holds
        spark._jvm.System.gc()
        time.sleep(0.5)


def dropped(*tables: DataFrame) -> None:
    """Delete written tables that nothing reads any more, and let Spark clean the shuffles behind them."""
    for df in tables:
        jvm = df.sparkSession._jvm
        for path in path_of(df):
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(at, True)
        jvm.System.gc()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
