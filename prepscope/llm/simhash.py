"""Near duplicates by SimHash fingerprints and pigeonhole blocks.

A fingerprint has 64 bits.  Two fingerprints that differ in at most 3 bits agree on at least 3 of any 6
blocks, so each of the 20 ways to choose 3 blocks is one join key of about 32 bits; pairs that share a key are
verified by their Hamming distance.  Equal fingerprints are merged first, so a group of exact copies is one row
from there on.  A key shared by very many different fingerprints (a dense family of near copies) is refined:
its free bits are cut into 8 finer blocks, 5 of which must agree, which bounds every refined group by the number of values
of the remaining free bits (some thousands).  Inside a group no list of all pairs is made: a large group yields one link per
fingerprint to its breadth-first root.

Defined results: null text counts as empty; a text without words has fingerprint 0, linked like any other.
Texts are read whole.  Rows that repeat an id each get a row.  A null doc_id is kept, and never becomes a component id
unless all ids of its component are null.  An empty table gives an empty result.  Columns other than ``id_col`` and ``text_col`` are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import facts_of, map_rows, salted_join, staged
from .graph import components

BITS = 64
#: A key with more different fingerprints than this is refined before it is compared.
DENSE = 20_000


def words(text: str | None) -> list[bytes]:
    """Words of a text, A-Z lower-cased, parted by ASCII white space."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def fingerprint(text: str | None, shingle: int = 3, seed: int = 42, step: int = 1 << 15) -> int:
    """64-bit SimHash over the text's word shingles, repeats included."""
    w = words(text)
    if not w:
        return 0
    n = max(1, len(w) - shingle + 1)
    ones = np.zeros(BITS, dtype=np.int64)
    for at in range(0, n, step):
        some = w[at : at + step + shingle - 1]
        parts = zip(*(some[i:] for i in range(shingle))) if len(w) >= shingle else [tuple(w)]
        ones += set_bits(np.fromiter(map(xxhash.xxh64_intdigest, map(b" ".join, parts), repeat(seed)), dtype="<u8"))
    return majority(ones, n)


def set_bits(h: np.ndarray) -> np.ndarray:
    """How many of the hashes have each bit."""
    return np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)


def majority(ones: np.ndarray, n: int) -> int:
    """The bits that more than half of n hashes have."""
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, seed: int = 42) -> DataFrame:
    """(id_col, fp long) for every row."""
    kind = docs.schema[id_col].dataType.simpleString()
    src = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    out = map_rows(src, ["_id", "_text"], f"_id {kind}, fp long", lambda i, t: {"_id": i, "fp": [signed(fingerprint(x, shingle, seed)) for x in t]})
    return out.withColumnRenamed("_id", id_col)


def _cut(bits: list[int], n: int) -> list[list[int]]:
    return [list(x) for x in np.array_split(bits, n)]


def _mask(blocks) -> int:
    return sum(1 << int(b) for block in blocks for b in block)


def masks(distance: int = 3, extra: int = 3) -> list[int]:
    """One mask for each choice of ``extra`` of ``distance + extra`` blocks."""
    blocks = _cut(list(range(BITS)), distance + extra)
    return [_mask(c) for c in combinations(blocks, extra)]


def finer(mask: int, distance: int = 3, pieces: int = 8) -> list[int]:
    """Masks that extend ``mask`` by all but ``distance`` of the pieces of its free bits."""
    free = _cut([b for b in range(BITS) if not mask >> b & 1], pieces)
    return [mask | _mask(c) for c in combinations(free, pieces - distance)]


def _group_links(f: np.ndarray, distance: int) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links of the fingerprints of one group, breadth first, in O(size) steps."""
    left, a, b = f, [], []
    while len(left) > 1:
        root, queue, left = left[0], [left[0]], left[1:]
        while queue and len(left):
            near = np.bitwise_count(left ^ queue.pop()) <= distance
            if near.any():
                found = left[near]
                a.append(np.full(len(found), root))
                b.append(found)
                queue.extend(found)
                left = left[~near]
    none = np.empty(0, dtype=np.uint64)
    return (np.concatenate(a), np.concatenate(b)) if a else (none, none)


def _links(keyed: DataFrame, distance: int, dense: int | None, small: int = 8) -> DataFrame:
    """Verified links among rows (t int, key long, fp long) that share (t, key).

    Rows (t, a, b); with ``dense`` given, fingerprints of a larger group come back as (t, null, fp), to be refined.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        none = np.empty(0, dtype=np.uint64)
        held_t, held_k, held_f, flood = np.empty(0, dtype=np.int32), none.view(np.int64), none, None

        def out(t, a, b) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(t, pa.int32()), pa.array([None] * len(b), pa.int64()) if a is None else pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["t", "a", "b"])

        def close(t, k, f):
            """Complete groups, sorted."""
            edge = np.flatnonzero(np.r_[True, (t[1:] != t[:-1]) | (k[1:] != k[:-1])]) if len(t) else np.empty(0, dtype=np.int64)
            length = np.diff(np.r_[edge, len(t)])
            group = np.repeat(np.arange(len(edge)), length)
            few = (length <= small)[group] if len(group) else np.empty(0, dtype=bool)
            for lag in range(1, small):
                same = few[lag:] & (group[lag:] == group[:-lag])
                near = same & (np.bitwise_count(f[lag:] ^ f[:-lag]) <= distance) & (f[lag:] != f[:-lag])
                if near.any():
                    yield out(t[lag:][near], f[:-lag][near], f[lag:][near])
            for g in np.flatnonzero(length > small):
                part = np.unique(f[edge[g] : edge[g] + length[g]])
                tag = t[edge[g]]
                if dense is not None and len(part) > dense:
                    yield out(np.full(len(part), tag, dtype=np.int32), None, part)
                else:
                    a, b = _group_links(part, distance)
                    if len(a):
                        yield out(np.full(len(a), tag, dtype=np.int32), a, b)

        for batch in batches:
            t = np.concatenate([held_t, batch.column(0).to_numpy(zero_copy_only=False).astype(np.int32)])
            k = np.concatenate([held_k, batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64)])
            f = np.concatenate([held_f, batch.column(2).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)])
            if not len(t):
                continue
            last = (t[-1], k[-1])
            open_ = len(t) - int(((t == last[0]) & (k == last[1])).sum())
            if flood is not None:  # the group that was too large before goes on
                on = int(((t == flood[0]) & (k == flood[1])).sum())
                if on:
                    yield out(t[:on], None, f[:on])
                    t, k, f = t[on:], k[on:], f[on:]
                    if not len(t):
                        held_t, held_k, held_f = t, k, f
                        continue
                    open_ -= on
                flood = None
            yield from close(t[:open_], k[:open_], f[:open_])
            held_t, held_k, held_f = t[open_:], k[open_:], f[open_:]
            if dense is not None and len(held_t) > dense:
                yield out(held_t, None, held_f)
                flood, held_t, held_k, held_f = last, held_t[:0], held_k[:0], held_f[:0]
        yield from close(held_t, held_k, held_f)

    dealt = keyed.select("t", "key", "fp").repartition("t", "key").sortWithinPartitions("t", "key", "fp")
    return dealt.mapInArrow(run, "t int, a long, b long")


def links(distinct_fps: DataFrame, distance: int = 3, dense: int = DENSE) -> DataFrame:
    """Links (a, b) whose closure is that of all pairs within ``distance`` bits; ``distinct_fps`` has column fp."""
    each = masks(distance)
    keyed = distinct_fps.select("fp", F.explode(F.array(*(F.struct(F.lit(i).alias("t"), F.col("fp").bitwiseAND(F.lit(signed(m))).alias("key")) for i, m in enumerate(each)))).alias("x")).select("x.t", "x.key", "fp")
    first = staged(_links(keyed, distance, dense), "simhash-links")
    found = first.where("a is not null").select("a", "b")
    crowded = first.where("a is null").select("t", F.col("b").alias("fp"))
    if crowded.isEmpty():
        return found
    fine = [finer(m, distance) for m in each]
    table = F.array(*(F.array(*(F.lit(signed(x)) for x in f)) for f in fine))
    width = len(fine[0])
    again = crowded.select("fp", "t", F.posexplode(F.element_at(table, F.col("t") + 1)).alias("i", "mask")).select((F.col("t") * width + F.col("i")).alias("t"), F.col("fp").bitwiseAND(F.col("mask")).alias("key"), "fp")
    return found.unionAll(_links(again, distance, None).select("a", "b"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, distance: int = 3, seed: int = 42, dense: int = DENSE) -> DataFrame:
    """(id_col, fingerprint hex string, component_id): the smallest id reachable over links of ``distance`` bits or fewer.

    Joins on a fingerprint or a component that very many rows have are salted.
    """
    fps = staged(fingerprints(docs, id_col, text_col, shingle, seed).withColumnRenamed(id_col, "_id"), "simhash-fp")
    reps = staged(fps.groupBy("fp").agg(F.min("_id").alias("low"), F.count("*").alias("n")), "simhash-reps")
    named = with_roots(reps, distance, dense)
    lowest = staged(named.groupBy("root").agg(F.min("low").alias("component_id"), F.count("*").alias("size")), "simhash-lowest", F.sum("size"), F.max("size"))
    table = staged(salted_join(named.select("fp", "n", "root"), lowest, ["root"], F.col("fp"), "size", _facts(lowest)).select("fp", "n", "component_id"), "simhash-components", F.sum("n"), F.max("n"))
    hexed = F.lower(F.lpad(F.hex("fp"), 16, "0"))
    return salted_join(fps, table, ["fp"], F.xxhash64("_id"), known=_facts(table)).select(F.col("_id").alias(id_col), hexed.alias("fingerprint"), "component_id")


def _facts(table: DataFrame) -> tuple[int, int]:
    total, most = facts_of(table)
    return total or 0, most or 0


def with_roots(reps: DataFrame, distance: int = 3, dense: int = DENSE) -> DataFrame:
    """``reps``, one row a fingerprint fp, with root: a fingerprint that stands for all that are linked."""
    roots = components(links(reps.select("fp"), distance, dense))
    return reps.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
