"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table; only Spark's readers touch the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """Shared folder named by ``spark.checkpoint.dir``; a temporary one only where it is unset and all runs in one process."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        sc = spark.sparkContext
        known = sc._jsc.sc().getCheckpointDir()
        if known.isDefined():
            return known.get()
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = tempfile.mkdtemp(prefix="partwhole-")
        sc.setCheckpointDir(root)
        root = sc._jsc.sc().getCheckpointDir().get()
    return root


def written(df: DataFrame, keep_shuffles: bool = True) -> DataFrame:
    """``df`` written once to the shared folder and read back: cuts lineage and survives lost executors.

    Without ``keep_shuffles`` the shuffle files of the write go as soon as it is done, not when the driver next collects garbage.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark).rstrip('/')}/partwhole-{uuid.uuid4().hex}"
    option = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(option, None)
    if not keep_shuffles:
        spark.conf.set(option, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(option) if before is None else spark.conf.set(option, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def release(df: DataFrame | None) -> None:
    """Delete the files behind a frame made by :func:`written` that nothing reads any more."""
    path = getattr(df, "_scratch_path", None)
    if path:
        spark = df.sparkSession
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def fresh(name: str, df: DataFrame) -> str:
    """``name``, with as many underscores after it as it takes not to be a column of ``df``."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def empty(df: DataFrame) -> bool:
    return not df.limit(1).count()


def id_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The two columns every text operator needs, under fixed names and types; other columns never clash."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
