"""Document fingerprints by winnowing.

Hashes of all character k-grams (a polynomial in the code points, built by doubling, then mixed) pass through
windows of ``window`` consecutive k-grams; of each window the smallest hash is chosen, the rightmost of equals, and kept with
its position.  Gram and window lengths are the same for texts of all lengths.

Guarantee: any passage of at least ``window + k - 1`` characters that two texts share leaves a common chosen hash in both, wherever it stands in them.
A text shorter than that has one window, so that of a shorter common passage nothing is promised; a text shorter than ``k`` is one gram of its own.

Defined results: null text counts as empty; an empty text has the empty fingerprint.  Likeness is the share of common hashes among all
different hashes of both (two empty ones: 1).  Texts are read whole.  Rows that repeat an id stand in order of their texts' hashes.  Null ids come first.
Ids must be whole numbers, as the next document is the one with the next id.  Other columns are ignored, whatever their names.  An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import parts_for

K, WINDOW = 10, 10
#: Bytes of fingerprints and positions of an Arrow batch, about.
BATCH = 1 << 22
_BASE = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1


def codes(text: str | None) -> np.ndarray:
    return np.frombuffer((text or "").encode("utf-32-le", "surrogatepass"), dtype="<u4")


def _grams(c: np.ndarray, k: int) -> np.ndarray:
    """64-bit hash of every k-gram; doubling: a 2m-gram is its first m-gram times base^m plus its second."""
    k = min(k, len(c))
    doubled, length, power = c.astype(np.uint64) + np.uint64(1), 1, _BASE
    whole, have = None, 0
    while True:
        if k & length:
            if whole is None:
                whole, have = doubled, length
            else:  # the part so far stands behind the longer one
                n = len(c) - (have + length) + 1
                whole = doubled[:n] * np.uint64(pow(_BASE, have, 1 << 64)) + whole[length : length + n]
                have += length
        if 2 * length > k:
            break
        n = len(c) - 2 * length + 1
        doubled = doubled[:n] * np.uint64(power) + doubled[length : length + n]
        power = power * power & _MASK
        length *= 2
    h = whole ^ (whole >> np.uint64(32))
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    return h


def _window_min(x: np.ndarray, w: int) -> np.ndarray:
    w = min(w, len(x))
    length = 1
    while 2 * length <= w:
        x = np.minimum(x[:-length], x[length:])
        length *= 2
    return x if length == w else np.minimum(x[: len(x) - (w - length)], x[w - length :])


def winnow(text: str | None, k: int = K, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """(32-bit hashes, positions) of the chosen k-grams, in text order."""
    c = codes(text)
    if not len(c):
        return np.empty(0, dtype=np.uint32), np.empty(0, dtype=np.int64)
    h = _grams(c, k) >> np.uint64(32)
    at = np.arange(len(h), dtype=np.uint64)
    # of equal hashes the one further right has the smaller key
    low = _window_min(h << np.uint64(32) | (np.uint64(0xFFFFFFFF) - at), window)
    chosen = low[np.r_[True, low[1:] != low[:-1]]]
    return (chosen >> np.uint64(32)).astype(np.uint32), (np.uint64(0xFFFFFFFF) - (chosen & np.uint64(0xFFFFFFFF))).astype(np.int64)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Common different hashes over all different hashes."""
    a, b = np.unique(a), np.unique(b)
    if not len(a) and not len(b):
        return 1.0
    common = len(np.intersect1d(a, b, assume_unique=True))
    return common / (len(a) + len(b) - common)


def as_text(hashes: np.ndarray) -> str:
    """Eight hex digits a hash, in text order."""
    return hashes.astype(">u4").tobytes().hex()


def edited(text: str, following: str) -> str:
    """The last quarter replaced by as much of the start of the following text."""
    n = len(text) // 4
    return text[: len(text) - n] + following[:n]


def fingerprint_table(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, window: int = WINDOW) -> DataFrame:
    """(id_col, prints array<struct<hash long, position long>>), with positions, for matching passages."""
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        struct = pa.struct([("hash", pa.int64()), ("position", pa.int64())])
        for batch in batches:
            prints = []
            for t in batch.column(1).to_pylist():
                h, p = winnow(t, k, window)
                prints.append([{"hash": int(a), "position": int(b)} for a, b in zip(h, p)])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(prints, pa.list_(struct))], names=["_id", "prints"])

    return docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).mapInArrow(run, f"_id {kind}, prints array<struct<hash:long,position:long>>").withColumnRenamed("_id", id_col)


def with_follower(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows (part, id, role, text), dealt by part and sorted so that each row's follower in id order is the next row.

    Parts are ranges of ids.  The first row of each part is also sent, with role 1, to the end of the part before
    (of the first part: to that of the last).  Texts travel once.  Rows that repeat an id stand in order of their texts' hashes.  Null ids come first.
    """
    spark = docs.sparkSession
    src = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    parts = parts_for(docs)
    marks, fine = range_marks(src, parts)
    placed = src.withColumn("part", F.when(F.col("id").isNull(), 0).otherwise(_place(marks, fine)).cast("int"))
    first = placed.groupBy("part").agg(F.min(F.struct(F.col("id").isNotNull().alias("n"), "id", F.xxhash64("text").alias("h"))).alias("f")).orderBy("part").collect()  # one row a part
    if not first:
        return placed.select("part", "id", F.lit(0).alias("role"), "text")
    heads = spark.createDataFrame([(r.part, first[i - 1].part, r.f.id, r.f.h) for i, r in enumerate(first)], "part int, before int, head_id long, head_h long")
    on = placed.join(F.broadcast(heads), "part")
    here = F.struct("part", F.lit(0).alias("role"))
    also = F.struct(F.col("before").alias("part"), F.lit(1).alias("role"))
    twice = F.col("head_id").eqNullSafe(F.col("id")) & (F.col("head_h") == F.xxhash64("text"))
    sent = on.select("id", "text", F.explode(F.when(twice, F.array(here, also)).otherwise(F.array(here))).alias("x")).select("x.part", "id", "x.role", "text")
    n = (len(marks) + 1) * fine
    return sent.repartitionById(n, "part").sortWithinPartitions("part", "role", F.col("id").asc_nulls_first(), F.xxhash64("text"))


def range_marks(src: DataFrame, parts: int, most: int = 256) -> tuple[list[float], int]:
    """At most ``most`` quantile marks of the ids, and the number of equal steps between two marks."""
    coarse = max(1, min(parts, most))
    marks = src.approxQuantile("id", [i / coarse for i in range(1, coarse)], 0.2 / coarse) if coarse > 1 else []
    return sorted(set(marks)), -(-parts // coarse)


def _place(marks: list[float], fine: int):
    """Column: the part of an id, by a balanced tree of comparisons."""
    x = F.col("id").cast("double")

    def leaf(i: int):
        if fine == 1 or i in (0, len(marks)):
            return F.lit(i * fine)
        lo, hi = marks[i - 1], marks[i]
        return F.lit(i * fine) + F.least(F.lit(fine - 1), F.floor((x - lo) / (hi - lo) * fine)).cast("int")

    def tree(lo: int, hi: int):
        if lo == hi:
            return leaf(lo)
        mid = (lo + hi) // 2
        return F.when(x < marks[mid], tree(lo, mid)).otherwise(tree(mid + 1, hi))

    return tree(0, len(marks))


def edit_check(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = K, window: int = WINDOW) -> DataFrame:
    """(id_col, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, positions, edited_positions) for every row.

    The n-th position (in code points) is that of the n-th hash of the fingerprint.
    """
    kind = docs.schema[id_col].dataType.simpleString()
    names = ["_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next", "positions", "edited_positions"]
    types = [pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.list_(pa.int32()), pa.list_(pa.int32())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None  # (part, id, text, fingerprint) that waits for its follower
        out, size = [[] for _ in names], 0

        def made(id_type) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(out[0], id_type), *(pa.array(x, t) for x, t in zip(out[1:], types))], names=names)

        for batch in batches:
            for n in range(batch.num_rows):
                part, i, role, text = (c[n].as_py() for c in batch.columns)
                own = winnow(text, k, window)
                if held is not None and held[0] == part:
                    new, (h, at) = edited(held[2], text), held[3]
                    g, to = winnow(new, k, window)
                    for column, x in zip(out, (held[1], len(held[2]), hashlib.sha256(new.encode("utf-8", "surrogatepass")).hexdigest(), as_text(h), as_text(g), likeness(h, g), likeness(h, own[0]), at.astype(np.int32), to.astype(np.int32))):
                        column.append(x)
                    size += 16 * (len(h) + len(g))
                held = None if role else (part, i, text, own)
                if size >= BATCH:
                    yield made(batch.column(1).type)
                    out, size = [[] for _ in names], 0
            yield made(batch.column(1).type)
            out, size = [[] for _ in names], 0

    rows = with_follower(docs, id_col, text_col).select("part", "id", "role", "text")
    fields = "n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, positions array<int>, edited_positions array<int>"
    return rows.mapInArrow(run, f"_id {kind}, {fields}").withColumnRenamed("_id", id_col)
