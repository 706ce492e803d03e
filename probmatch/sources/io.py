"""Tables, folders and text sources."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own_dir: str | None = None
#: Paths handed out, for `release`.
_made: list[str] = []


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which driver and executors share. A local master may leave it unset, as tests do."""
    global _own_dir
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    if _own_dir is None:
        _own_dir = "file://" + tempfile.mkdtemp(prefix="shared-")
    return _own_dir


def fresh_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    _made.append(path)
    return path


def release(spark: SparkSession) -> None:
    """Delete what this driver has stored; call it when no result that was read from there is needed any more."""
    while _made:
        drop_stored(spark, _made[-1])


def drop_stored(spark: SparkSession, path: str) -> None:
    """Delete one path that was handed out."""
    _made.remove(path)
    own = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    own.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(own, True)


def exists(spark: SparkSession, path: str) -> bool:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(path)


def stored(df: DataFrame, name: str) -> DataFrame:
    """Written to the shared folder and read back, so that no executor's loss brings the plan before it back."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def spread(df: DataFrame) -> DataFrame:
    """df over at least as many tasks as there are cores: a table of one row group is read by one task, and what is computed
    from its texts is far more work than reading them. Larger tables are left as they lie."""
    n = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(n) if df.rdd.getNumPartitions() < n else df


def text_lines(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path).select(F.col("value").alias("line"))


def fasta(spark: SparkSession, path: str) -> DataFrame:
    """(name, sequence) of a file of '>' headed records; a record is read by one task."""
    rows = spark.read.option("lineSep", ">").text(path).where("trim(value) <> ''")
    head = F.substring_index("value", "\n", 1)
    return rows.select(F.trim(head).alias("name"), F.regexp_replace(F.expr("substring(value, length(substring_index(value, '\n', 1)) + 1)"), "[\\s]", "").alias("sequence"))
