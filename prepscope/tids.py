"""Identifiers of source rows.

key        business key that the user declares; no cost
file       the row's position, 0 to n - 1, over files in order: rows of the files before, by the scan's metadata, and the row's number in its file;
           no shuffle, stable while files stay
generated  made once and staged, for sources without files or key
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .sources import stage

def hidden(source: str) -> str:
    return f"__tid_{source}"


def by_key(df: DataFrame, source: str, keys: list[str]) -> DataFrame:
    """One key column as it is; several as a struct."""
    value = F.col(f"`{keys[0]}`") if len(keys) == 1 else F.struct(*(F.col(f"`{k}`") for k in keys))
    return df.withColumn(hidden(source), value)


def _files(scan: DataFrame) -> DataFrame:
    """(path, rows) of the files, in order of path; one row a file."""
    return scan.groupBy(F.col("_metadata.file_path").alias("__path")).agg((F.max("_metadata.row_index") + 1).alias("rows"))


def _with_file_offset(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    scan = spark.read.parquet(path)
    files, at, rows = _files(scan).orderBy("__path").collect(), 0, []
    for f in files:
        rows.append((f["__path"], at))
        at += f["rows"]
    offsets = spark.createDataFrame(rows, "__path string, __off long")
    return scan.select("*", F.col("_metadata.file_path").alias("__path"), F.col("_metadata.row_index").alias("__row")), offsets


def by_file(spark: SparkSession, path: str, source: str) -> DataFrame:
    """Scan of a Parquet path with the file identifier as a column."""
    return with_position(spark, path, hidden(source))


def with_position(spark: SparkSession, path: str, name: str = "__pos") -> DataFrame:
    """Scan of a Parquet path with dense positions 0..n-1, in order of files; no global sort, no single task."""
    scan, offsets = _with_file_offset(spark, path)
    joined = scan.join(F.broadcast(offsets), "__path")  # one row a file
    return joined.withColumn(name, F.col("__off") + F.col("__row")).drop("__path", "__row", "__off")


def generated(df: DataFrame, source: str) -> DataFrame:
    """Identifiers made once: the table is staged, as a recomputed task could number anew."""
    return stage(df.withColumn(hidden(source), F.monotonically_increasing_id()), f"tid_{source}")


def fingerprint(spark: SparkSession, path: str) -> DataFrame:
    """(file, size, modified): what file identifiers depend on; stored beside an audit."""
    return spark.read.parquet(path).select(F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_size").alias("size"), F.col("_metadata.file_modification_time").alias("modified")).distinct()
