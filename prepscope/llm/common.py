"""What the corpus operators share: staged tables, worker caches, Arrow batches."""

from __future__ import annotations

import sys
import tempfile
import uuid
from collections.abc import Callable, Iterator
from typing import Any

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors share.

    The session's ``spark.checkpoint.dir`` decides.  Where it is unset, a local session gets a folder of its
    own; a cluster session is refused, as no local folder would be seen by all executors.
    """
    root = spark.conf.get("spark.checkpoint.dir", "")
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    root = tempfile.mkdtemp(prefix="prepscope-")
    spark.conf.set("spark.checkpoint.dir", root)
    return root


def staged(df: DataFrame, label: str, *facts: Column) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and return the written table.

    This cuts the lineage: a lost executor costs a re-read, never a recomputation.  An empty table keeps its schema.
    ``facts``: aggregates that are taken as the rows are written, to be had from ``facts_of``.
    """
    spark = df.sparkSession
    seen = Observation() if facts else None
    if facts:
        df = df.observe(seen, *(f.alias(f"f{n}") for n, f in enumerate(facts)))
    path = f"{shared_dir(spark)}/prepscope/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._prepscope_path = path
    out._prepscope_facts = tuple(seen.get.get(f"f{n}") for n in range(len(facts))) if facts else ()
    return out


def facts_of(df: DataFrame) -> tuple:
    """What ``staged`` was asked to take; None stands for an aggregate of no rows."""
    return df._prepscope_facts


def discard(*tables: DataFrame) -> None:
    """Delete written tables that nothing reads any more; only for tables of ``staged`` whose last reader has been written itself."""
    for df in tables:
        path = getattr(df, "_prepscope_path", None)
        if path is not None:
            jvm = df.sparkSession._jvm
            place = jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(place, True)


#: Rows of a key that more than one row in HOT_SHARE has are dealt by a salt as well; there are at most HOT_SHARE such keys.
HOT_SHARE, SALTS = 1000, 64


def salted_join(rows: DataFrame, table: DataFrame, keys: list[str], spread: Column, count: str = "n", known: tuple[int, int] | None = None) -> DataFrame:
    """Inner join of rows with a staged table of one row a key, whose column ``count`` tells how many rows have the key.

    Hot keys are broadcast to find their rows, and repeated once for each salt.  ``spread``: what the rows of a hot key are dealt by.
    ``known``: the sum and the maximum of the counts, if the caller has them.
    """
    total, most = known or tuple(x or 0 for x in table.agg(F.sum(count), F.max(count)).first())
    limit = max(1, total // HOT_SHARE)
    if most <= limit:
        return rows.join(table.drop(count), keys)
    hot = F.col(count) > limit
    marks = F.broadcast(table.where(hot).select(*keys, F.lit(True).alias("_hot")))
    salt = F.when(F.col("_hot"), F.pmod(spread, F.lit(SALTS))).otherwise(F.lit(0)).cast("int")
    left = rows.join(marks, keys, "left").withColumn("_salt", salt).drop("_hot")
    right = table.withColumn("_salt", F.explode(F.when(hot, F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))))
    return left.join(right, [*keys, "_salt"]).drop("_salt", count)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def parts_for(df: DataFrame, mb: int = 128) -> int:
    """Partitions to deal rows with their texts to: the session's number, or more if the input's size asks for them.

    Spark's estimate is of use for tables in files; what it does not know it takes for larger than any table (a petabyte and more is not believed).
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(parts, -(-size // (mb << 20))) if size < 1 << 50 else parts


def worker_cache() -> dict[Any, Any]:
    """A dictionary that lives as long as the Python worker, for tables that are dear to build."""
    return sys.__dict__.setdefault("_prepscope_worker_cache", {})


def cached(key: Any, build: Callable[[], Any]) -> Any:
    cache = worker_cache()
    if key not in cache:
        cache[key] = build()
    return cache[key]


def map_rows(df: DataFrame, columns: list[str], schema: str, fn: Callable[..., dict[str, list]]) -> DataFrame:
    """Run ``fn`` over Arrow batches: it gets one Python list per column, and returns lists by output column.

    ``columns`` come through as they are, except that the last one given to ``fn`` need not be returned.
    """
    from pyspark.sql.types import _parse_datatype_string
    from pyspark.sql.pandas.types import to_arrow_schema

    out = _parse_datatype_string(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrow = to_arrow_schema(out)
        for batch in batches:
            got = fn(*(batch.column(i).to_pylist() for i in range(batch.num_columns)))
            yield pa.RecordBatch.from_arrays([pa.array(got[f.name], type=f.type) for f in arrow], schema=arrow)

    return df.select(*columns).mapInArrow(run, out)


def free(columns: list[str], name: str) -> str:
    """``name``, or it with as many underscores behind it as it takes to be no input column's name."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def crc_remainder(column: str, n: int):
    """crc32 of the id's decimal text, mod n."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % F.lit(n)


def annotated(df: DataFrame, text_col: str, fields: str, fn: Callable[[list], dict[str, list]]) -> DataFrame:
    """``df`` with the columns ``fields``, which ``fn`` makes from the list of texts of a batch; all other columns pass through unread."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType, _parse_datatype_string

    new = _parse_datatype_string(fields)
    at = df.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrow = to_arrow_schema(new)
        for batch in batches:
            got = fn(batch.column(at).to_pylist())
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(got[f.name], f.type) for f in arrow)], names=[*batch.schema.names, *arrow.names])

    return df.mapInArrow(run, StructType([*df.schema.fields, *new.fields]))
