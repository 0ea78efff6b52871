"""Best-fit packing of documents into bins of a fixed length, with conflicts.

Documents are dealt into shards of about ``shard`` rows by a hash of id and text, so no source or copy group gathers in one task; each shard
is packed by itself, largest first.  Open bins stand in a list ordered by what is left in them; a document goes to the tightest
bin that has room, found by bisection, and if that one conflicts the search goes on to its successors until a compatible bin comes, or a new one is
opened.  A bin carries one bitmap of its sources and one of its duplicate clusters; a document conflicts with a bin that has
its source or its cluster.  A document longer than a bin is cut: whole bins' worth of it fill bins of their own, the rest is packed.

Lengths are tokens as given by ``length`` (default: an estimate, a quarter of the UTF-8 bytes, rounded up), clusters as given by ``cluster`` (default: equal texts).
``pack_encoded`` takes the lengths of an encoder, and as clusters the components of near copies by SimHash, both from one reading of the texts.  Texts do not travel.
A bin never holds rows of two shards, so each shard ends with bins that are not full.

Defined results: null and empty texts have length 0 and no bin (bin_id null).  A null source or cluster conflicts with nothing.
Repeated rows each get a row.  An empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import simhash
from .bpe import encode, encoding
from .common import annotated, facts_of, salted_join, staged

CAPACITY = 8192
SHARD = 4096


def tokens(text_col: str) -> Column:
    return F.coalesce(F.ceil(F.octet_length(text_col) / 4), F.lit(0)).cast("long")


class Packer:
    """Residual-ordered bins of one shard."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.order: list[tuple[int, int]] = []  # (left, bin), ascending
        self.sources: list[int] = []
        self.clusters: list[int] = []
        self.used: list[int] = []

    def open(self) -> int:
        self.sources.append(0)
        self.clusters.append(0)
        self.used.append(0)
        return len(self.used) - 1

    def place(self, size: int, source: int, cluster: int) -> tuple[int, int]:
        """(bin, offset) of a piece; source and cluster are bitmaps of one bit, or 0."""
        order, sources, clusters = self.order, self.sources, self.clusters
        at = bisect_left(order, (size, -1))
        while at < len(order):
            b = order[at][1]
            if not (sources[b] & source or clusters[b] & cluster):
                del order[at]
                break
            at += 1
        else:
            b = self.open()
        offset = self.used[b]
        self.used[b] += size
        sources[b] |= source
        clusters[b] |= cluster
        if self.used[b] < self.capacity:
            insort(order, (self.capacity - self.used[b], b))
        return b, offset


def pack_shard(rows: list[tuple], capacity: int) -> Iterator[tuple]:
    """rows (key, size, source, cluster), largest first; yields (index of row, piece, bin, offset, size)."""
    p, source_bits, cluster_bits = Packer(capacity), {}, {}
    bit = lambda bits, x: 0 if x is None else 1 << bits.setdefault(x, len(bits))
    rest = []
    for n, (_, size, source, cluster) in enumerate(rows):
        pieces = size // capacity
        for piece in range(pieces):
            b = p.open()
            p.used[b] = capacity
            yield n, piece, b, 0, capacity
        if size % capacity:
            rest.append((size % capacity, n, pieces, source, cluster))
    rest.sort(key=lambda r: (-r[0], r[1]))
    for size, n, piece, source, cluster in rest:
        b, offset = p.place(size, bit(source_bits, source), bit(cluster_bits, cluster))
        yield n, piece, b, offset, size


def pack(docs: DataFrame, capacity: int = CAPACITY, shard: int = SHARD, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", length: Column | None = None, cluster: Column | None = None) -> DataFrame:
    """(id_col, piece, bin_id, bin_offset, n_tokens, source, cluster): where each piece of each document goes.

    ``cluster``: the duplicate cluster of a row; by default a hash of its text, so that equal texts never share a bin.
    """
    size = tokens(text_col) if length is None else length
    group = F.xxhash64(text_col) if cluster is None else cluster
    src = docs.select(F.col(id_col).alias("_id"), size.alias("size"), F.col(source_col).cast("string").alias("source"), group.alias("cluster"))
    kind = src.schema["_id"].dataType.simpleString()
    shards = max(1, -(-docs.count() // shard))
    dealt = src.withColumn("shard", F.pmod(F.xxhash64("_id", "cluster", "size"), F.lit(shards)).cast("int"))
    ordered = dealt.repartition(shards, "shard").sortWithinPartitions("shard", F.col("size").desc(), "_id", "cluster")
    names = ["_id", "piece", "bin_id", "bin_offset", "n_tokens", "source", "cluster"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = None

        def close(now: int, rows: list[tuple]) -> pa.RecordBatch:
            out: list[list] = [[] for _ in names]
            packed = list(pack_shard([r for r in rows if r[1]], capacity))
            full = [r for r in rows if r[1]]
            for n, piece, b, offset, size in packed:
                for column, x in zip(out, (full[n][0], piece, now << 32 | b, offset, size, full[n][2], full[n][3])):
                    column.append(x)
            for r in rows:
                if not r[1]:
                    for column, x in zip(out, (r[0], 0, None, None, 0, r[2], r[3])):
                        column.append(x)
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, types)], names=names)

        now, rows = None, []
        for batch in batches:
            types = [batch.column(1).type, pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.string(), batch.column(4).type]
            for s, *r in zip(*(c.to_pylist() for c in batch.columns)):
                if s != now and rows:
                    yield close(now, rows)
                    rows = []
                now = s
                rows.append(tuple(r))
        if rows:
            yield close(now, rows)

    cluster_type = src.schema["cluster"].dataType.simpleString()
    return ordered.select("shard", "_id", "size", "source", "cluster").mapInArrow(run, f"_id {kind}, piece int, bin_id long, bin_offset long, n_tokens long, source string, cluster {cluster_type}").withColumnRenamed("_id", id_col)


def pack_encoded(docs: DataFrame, path: str, pattern: str, capacity: int = CAPACITY, shard: int = SHARD, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """``pack`` with the true number of tokens of each text under the encoder of a rank file, and near copies as clusters.

    Texts are near copies if they are reachable over SimHash fingerprints (three-word shingles) that differ in three bits or fewer; a cluster's
    name is a fingerprint of it.  Texts without words are a cluster of their own.
    """

    def fn(texts):
        enc = encoding(path, pattern)
        return {"n_tokens": [len(encode(enc, t)) for t in texts], "fp": [simhash.signed(simhash.fingerprint(t)) for t in texts]}

    src = docs.select(F.col(id_col).alias("_id"), F.col(source_col).alias("_source"), F.col(text_col).alias("_text"))
    counted = staged(annotated(src, "_text", "n_tokens long, fp long", fn).drop("_text"), "packing-lengths")  # texts are read once
    reps = staged(counted.groupBy("fp").agg(F.count("*").alias("n")), "packing-prints")
    table = staged(simhash.with_roots(reps), "packing-clusters", F.sum("n"), F.max("n"))
    named = salted_join(counted, table, ["fp"], F.xxhash64("_id", "n_tokens"), known=tuple(x or 0 for x in facts_of(table)))
    return pack(named, capacity, shard, "_id", source_col="_source", length=F.col("n_tokens"), cluster=F.col("root")).withColumnRenamed("_id", id_col)
