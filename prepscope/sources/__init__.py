"""Scans and sinks."""

from __future__ import annotations

import uuid
from collections.abc import Iterable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import shared_dir


def mark_nulls(df: DataFrame, na_values: Iterable[str] = (), nan_is_null: bool = True) -> DataFrame:
    """Text that stands for null becomes null, and NaN too, right after the scan."""
    na = list(na_values)
    out = []
    for f in df.schema.fields:
        c: Column = F.col(f"`{f.name}`")
        if na and isinstance(f.dataType, T.StringType):
            c = F.when(~F.coalesce(c.isin(na), F.lit(False)), c)
        elif nan_is_null and isinstance(f.dataType, (T.DoubleType, T.FloatType)):
            c = F.when(~F.isnan(c), c)
        out.append(c.alias(f.name))
    return df.select(*out)


def read_csv(spark: SparkSession, path: str, schema: T.StructType | str | None = None, na_values: Iterable[str] = (), sep: str = ",", header: bool = True, sampling: float = 1.0) -> DataFrame:
    """CSV with integers and floats recognised and all else text; give ``schema`` at scale, as inference is one more pass.

    A blank name in the header (a position column) becomes ``_c0``; text in ``na_values`` becomes null; an empty field is null.
    """
    reader = spark.read.option("sep", sep).option("header", header).option("escape", '"').option("preferDate", "false")
    if schema is None:
        df = reader.option("inferSchema", True).option("samplingRatio", sampling).csv(path)
        if na_values:  # a marker in a numeric column would make it text: infer with the marker as null
            df = reader.option("inferSchema", True).option("samplingRatio", sampling).option("nullValue", next(iter(na_values))).csv(path)
        df = df.select(*(F.col(f"`{f.name}`").cast("string").alias(f.name) if isinstance(f.dataType, (T.TimestampType, T.TimestampNTZType, T.DateType, T.BooleanType)) else F.col(f"`{f.name}`") for f in df.schema.fields))
    else:
        df = reader.schema(schema).csv(path)
    return mark_nulls(df, na_values)


def read_parquet(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def read_json(spark: SparkSession, path: str, schema=None) -> DataFrame:
    return spark.read.json(path, schema=schema)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def read_table(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)


def read_jdbc(spark: SparkSession, url: str, table: str, partition_on: str | None = None, bounds: tuple[int, int] | None = None, parts: int = 16, **properties: str) -> DataFrame:
    """A database table; ``partition_on`` and ``bounds`` make parallel reads."""
    reader = spark.read.format("jdbc").option("url", url).option("dbtable", table).options(**properties)
    if partition_on and bounds:
        reader = reader.option("partitionColumn", partition_on).option("lowerBound", bounds[0]).option("upperBound", bounds[1]).option("numPartitions", parts)
    return reader.load()


def from_rows(spark: SparkSession, rows: Sequence[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)


def from_pandas(spark: SparkSession, pdf) -> DataFrame:
    return mark_nulls(spark.createDataFrame(pdf))


def to_pandas(df: DataFrame, max_rows: int = 1_000_000):
    """To a local dataframe, refused beyond ``max_rows``."""
    pdf = df.limit(max_rows + 1).toPandas()
    if len(pdf) > max_rows:
        raise ValueError(f"more than {max_rows} rows would come to the driver")
    return pdf


def to_numpy(df: DataFrame, max_rows: int = 1_000_000):
    return to_pandas(df, max_rows).to_numpy()


def detect_position_column(df: DataFrame) -> str | None:
    """The first column, if its header is blank, and it is integer, unique and dense from 0 or 1."""
    if not df.columns:
        return None
    f = df.schema.fields[0]
    if f.name.strip() not in ("", "_c0", "Unnamed: 0") or not isinstance(f.dataType, T.IntegralType):
        return None
    c = F.col(f"`{f.name}`")
    n, filled, lo, hi, distinct = df.agg(F.count("*"), F.count(c), F.min(c), F.max(c), F.count_distinct(c)).first()
    return f.name if n and n == filled == distinct and lo in (0, 1) and hi == lo + n - 1 else None


# ---- sinks


def stage(df: DataFrame, label: str = "stage", bucket_on: str | None = None, buckets: int = 64) -> DataFrame:
    """Write into the shared folder and return what was written; with ``bucket_on``, as a bucketed table for joins without a shuffle."""
    spark, name = df.sparkSession, f"{label}_{uuid.uuid4().hex}"
    if bucket_on:
        df.write.option("path", f"{shared_dir(spark)}/prepscope/{name}").bucketBy(buckets, bucket_on).sortBy(bucket_on).saveAsTable(name)
        return spark.table(name)
    return spark.read.schema(df.schema).parquet(stage_path(df, label))


def stage_path(df: DataFrame, label: str = "stage") -> str:
    """Write into the shared folder and return the path."""
    path = f"{shared_dir(df.sparkSession)}/prepscope/{label}_{uuid.uuid4().hex}"
    df.write.parquet(path)
    return path


def write_report(df: DataFrame, path: str, partition: str = "step") -> None:
    df.write.mode("overwrite").partitionBy(partition).parquet(path)


def drain(df: DataFrame) -> None:
    """Run the whole plan and keep nothing."""
    df.write.format("noop").mode("overwrite").save()
