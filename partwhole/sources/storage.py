"""Reading the given tables and keeping intermediate results."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

ROWS_PER_BUCKET = 1_000_000


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """A new folder under the shared one of ``spark.checkpoint.dir``; a temporary one where that is unset and all runs in one process."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root and not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return f"{(root or tempfile.mkdtemp(prefix='partwhole-')).rstrip('/')}/{uuid.uuid4().hex}"


def delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def bytes_of(spark: SparkSession, path: str) -> int:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(at).getLength()


class Kept:
    """What a plan writes on its way: number and bytes of its temporary tables, and their release."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths, self.names, self.written, self.bytes = spark, [], [], 0, 0

    def _add(self, path: str) -> None:
        self.paths.append(path)
        self.written += 1
        self.bytes += bytes_of(self.spark, path)

    def insert(self, df: DataFrame) -> DataFrame:
        """Writes ``df`` as a new table and returns it as read back."""
        path = scratch(self.spark)
        df.write.parquet(path)
        self._add(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def bucketed(self, df: DataFrame, keys: list[str], buckets: int) -> DataFrame:
        """A table hashed and sorted on ``keys``: the stand-in for an index on them."""
        name, path = f"partwhole_{uuid.uuid4().hex}", scratch(self.spark)
        df.write.bucketBy(buckets, *keys).sortBy(*keys).format("parquet").option("path", path).saveAsTable(name)
        self._add(path)
        self.names.append(name)
        return self.spark.table(name)

    def release(self) -> None:
        """Drops the tables and deletes their files; only once nothing reads them any more."""
        for name in self.names:
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        for path in self.paths:
            delete(self.spark, path)
        self.paths, self.names = [], []


class Versions:
    """A table that can be rewritten: folders of whole versions, and a pointer to the current one that is swapped by a rename."""

    def __init__(self, df: DataFrame):
        self.spark, self.root, self.number = df.sparkSession, scratch(df.sparkSession), 0
        df.write.parquet(self._path())
        self._point()

    def _path(self) -> str:
        return f"{self.root}/v{self.number}"

    def _point(self) -> None:
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        fresh, current = (jvm.org.apache.hadoop.fs.Path(f"{self.root}/{n}") for n in ("_fresh", "_current"))
        fs = fresh.getFileSystem(conf)
        out = fs.create(fresh, True)
        out.writeBytes(f"v{self.number}")
        out.close()
        fs.delete(current, False)
        fs.rename(fresh, current)

    def read(self) -> DataFrame:
        return self.spark.read.parquet(self._path())

    def rewrite(self, df: DataFrame) -> DataFrame:
        """Writes ``df``, made from the current version, as the next one; then the old one goes."""
        old = self._path()
        self.number += 1
        df.write.parquet(self._path())
        self._point()
        delete(self.spark, old)
        return self.spark.read.schema(df.schema).parquet(self._path())


def insert(df: DataFrame) -> DataFrame:
    """Writes ``df`` as a new table and returns it as read back."""
    return Kept(df.sparkSession).insert(df)


def buckets_for(rows: int, most: int = 4096) -> int:
    return max(8, min(most, -(-rows // ROWS_PER_BUCKET)))


def roundtrip(df: DataFrame, fmt: str) -> DataFrame:
    """Writes and reads one of csv, json, orc, parquet with an explicit schema."""
    path = scratch(df.sparkSession)
    df.write.format(fmt).option("header", True).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).option("header", True).load(path)


def write_partitioned(df: DataFrame, keys: list[str]) -> DataFrame:
    """One folder per value of ``keys``, so that filters on them prune files."""
    path = scratch(df.sparkSession)
    df.repartition(*keys).write.partitionBy(*keys).parquet(path)
    return df.sparkSession.read.parquet(path)


def write_bucketed(df: DataFrame, keys: list[str], buckets: int = 8) -> DataFrame:
    """A bucketed table that stays until its session drops it."""
    return Kept(df.sparkSession).bucketed(df, keys, buckets)


def read_jdbc(spark: SparkSession, url: str, table: str, key: str, low: int, high: int, parts: int, **options) -> DataFrame:
    """A table of another database, read in ``parts`` ranges of ``key``."""
    return spark.read.jdbc(url, table, column=key, lowerBound=low, upperBound=high, numPartitions=parts, properties=options)


CENTS = "CAST(round(l_extendedprice * 100) AS bigint)"


def employee(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One-table fact: four small dimensions of line items."""
    return load(spark, sf_dir, "lineitem").select(
        F.col("l_linestatus").alias("linestatus"), F.col("l_returnflag").alias("returnflag"), F.col("l_linenumber").alias("linenumber"),
        F.col("l_quantity").cast("int").alias("quantity"), F.col("l_extendedprice").alias("price"), F.expr(CENTS).alias("cents"), F.col("l_discount").alias("discount"),
    )


EMPLOYEE_SQL = "(SELECT l_linestatus AS linestatus, l_returnflag AS returnflag, l_linenumber AS linenumber, CAST(l_quantity AS INT) AS quantity, l_extendedprice AS price, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents, l_discount AS discount FROM lineitem)"


def sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Star-joined fact; Spark broadcasts the dimensions while they are under its threshold."""
    line, part, supplier, nation = (load(spark, sf_dir, t) for t in ("lineitem", "part", "supplier", "nation"))
    joined = line.join(part, F.col("l_partkey") == F.col("p_partkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey")).join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
    return joined.select(*calendar(), F.expr("l_suppkey % 100").alias("store"), F.expr("l_partkey % 100").alias("dept"), F.col("s_nationkey").alias("city"), F.col("n_regionkey").alias("state"), F.col("p_brand").alias("brand"), F.col("l_extendedprice").alias("price"), F.expr(CENTS).alias("cents"))


def sales_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dimensions of :func:`sales` that need no join."""
    return load(spark, sf_dir, "lineitem").select(*calendar(), F.expr("l_suppkey % 100").alias("store"), F.expr("l_partkey % 100").alias("dept"), F.col("l_extendedprice").alias("price"), F.expr(CENTS).alias("cents"))


def calendar(ts: str = "l_shipdate") -> list:
    """Weekday (Monday 1) and month of a timestamp."""
    return [(F.weekday(ts) + 1).cast("long").alias("dweek"), F.month(ts).cast("long").alias("month")]


SALES_LINES_SQL = "(SELECT CAST(isodow(l_shipdate) AS BIGINT) AS dweek, CAST(month(l_shipdate) AS BIGINT) AS month, l_suppkey % 100 AS store, l_partkey % 100 AS dept, l_extendedprice AS price, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents FROM lineitem)"
SALES_SQL = "(SELECT CAST(isodow(l_shipdate) AS BIGINT) AS dweek, CAST(month(l_shipdate) AS BIGINT) AS month, l_suppkey % 100 AS store, l_partkey % 100 AS dept, s_nationkey AS city, n_regionkey AS state, p_brand AS brand, l_extendedprice AS price, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)"
