"""Near copies by Jaccard similarity of word shingles: SimHash blocks and banded minhashes find the pairs, the shingle sets decide them.

A text is the set of its five-word shingles (a shorter text is one shingle).  Candidates are, first, the pairs whose SimHash fingerprints over these shingles
differ in three bits or fewer, found by the pigeonhole blocks of ``simhash``.  Those are the closest pairs only: at similarity 0.8 two fingerprints differ in ten of 64 bits on
the average, and blocks for ten bits would be too short to tell texts apart.  So the rest comes from the text's 160 minhashes, in 32 bands of five: two texts that
agree on a band are compared as well.  All candidates are compared exactly.  At similarity 0.8 a pair shares no band with chance (1 - 0.8^5)^32, 3 in a million, and
above it more rarely.  Equal texts are one node from the start.

Texts that share a band value with more than ``dense`` different texts are the crowd, and pairs of two of them are found in another way, as their number would grow with the square
of a group.  First every text of such a value is compared with one, that with the fewest shingles of its own: in a family of copies, the original or what is nearest to it.
Then the crowd's shingles are put in one order, rare ones first.  Two sets of similarity 0.8 have their first common shingle among the rarest fifth of each, at places that
leave room for as many common ones as it takes; of the texts that are not linked yet, those that have such a shingle are compared.  No pair is missed by this, and shingles that a
text shares with no other make no pairs.

Defined results: null text counts as empty; texts without words are alike.  Rows that repeat an id each get a row.  A null id never
becomes a component id unless all ids of its component are null.  An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import simhash
from .common import SALTS, facts_of, salted_join, staged
from .graph import components
from .simhash import words

SHINGLE, LEAST = 5, 0.8
BANDS, ROWS = 32, 5
#: Texts that share a band value with more others than this are compared by their rare shingles.
DENSE = 16
#: Against rounding in bounds on counts.
SLACK = 1e-6
#: Rows of one shingle that are compared in one task, as long as it takes no more salts than SALTS.
HEAP = 256
#: Bits of the filter that spares the second reading of texts that no band joins to others.
FILTER = 1 << 20


def grams(text: str | None, n: int = SHINGLE) -> np.ndarray:
    """The shingle hashes of a text, repeats included."""
    w = words(text)
    if not w:
        return np.empty(0, dtype="<u8")
    parts = zip(*(w[i:] for i in range(n))) if len(w) >= n else [tuple(w)]
    return np.fromiter(map(xxhash.xxh64_intdigest, map(b" ".join, parts), repeat(42)), dtype="<u8")


def shingles(text: str | None, n: int = SHINGLE) -> np.ndarray:
    """The different shingle hashes of a text, ascending."""
    return np.unique(grams(text, n))


def fingerprint(h: np.ndarray, step: int = 1 << 15) -> int:
    """The SimHash fingerprint of shingle hashes."""
    return simhash.majority(sum((simhash.set_bits(h[at : at + step]) for at in range(0, len(h), step)), np.zeros(simhash.BITS, dtype=np.int64)), len(h))


def close_fingerprints(base: DataFrame) -> DataFrame:
    """Pairs (a, b) of nodes, one for each link that spans the fingerprints within three bits, and one for each node that shares its fingerprint; ``base``: (node, fp)."""
    reps = staged(base.groupBy("fp").agg(F.min("node").alias("rep"), F.count("*").alias("n")), "minhash-fps", F.sum("n"), F.max("n"))
    same = salted_join(base, reps, ["fp"], F.col("node"), known=tuple(x or 0 for x in facts_of(reps))).where("node <> rep").select(F.col("rep").alias("a"), F.col("node").alias("b"))
    links = simhash.links(reps.select("fp"))
    left = links.join(reps.select(F.col("fp").alias("a"), F.col("rep").alias("x")), "a").join(reps.select(F.col("fp").alias("b"), F.col("rep").alias("y")), "b")
    return same.unionAll(left.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")))


def bands(h: np.ndarray, step: int = 2048) -> np.ndarray:
    """One 64-bit key for each band."""
    rng = np.random.default_rng(7)
    a, b = (rng.integers(0, 1 << 64, BANDS * ROWS, dtype=np.uint64) for _ in range(2))
    a |= np.uint64(1)
    low = np.full(BANDS * ROWS, np.uint64(0xFFFFFFFFFFFFFFFF))
    for at in range(0, len(h), step):
        x = h[at : at + step, None] * a + b
        x ^= x >> np.uint64(32)
        x *= np.uint64(0xD6E8FEB86659FD93)
        low = np.minimum(low, x.min(0))
    tag = np.arange(BANDS, dtype=np.uint64).reshape(-1, 1)
    rows = np.ascontiguousarray(np.hstack([tag, low.reshape(BANDS, ROWS)]))
    return np.fromiter((xxhash.xxh64_intdigest(r.tobytes()) for r in rows), dtype=np.uint64, count=BANDS)


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    if not len(a) and not len(b):
        return 1.0
    common = len(np.intersect1d(a, b, assume_unique=True))
    return common / (len(a) + len(b) - common)


def _shared(keyed: DataFrame) -> DataFrame:
    """(key, node, many): the rows whose key has more nodes than one, and how many."""
    size = staged(keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").withColumn("many", F.col("n")), "minhash-sizes", F.sum("n"), F.max("n"))
    return staged(salted_join(keyed, size, ["key"], F.col("node"), known=_facts(size)), "minhash-shared")


def _facts(table: DataFrame) -> tuple[int, int]:
    total, most = facts_of(table)
    return total or 0, most or 0


def _few(shared: DataFrame, crowd: DataFrame, dense: int) -> DataFrame:
    """Pairs (a, b) that share a key of at most ``dense`` nodes, but for those of two nodes of ``crowd``."""
    rows = shared.where(F.col("many") <= dense).join(crowd.withColumn("in", F.lit(True)), "node", "left").select("key", "node", F.coalesce("in", F.lit(False)).alias("in"))
    left, right = (rows.select("key", F.col("node").alias(x), F.col("in").alias(f"in_{x}")) for x in "ab")
    return left.join(right, "key").where("a < b AND NOT (in_a AND in_b)").select("a", "b")


def _sets(nodes: DataFrame, ends: DataFrame) -> DataFrame:
    """(node, set): the shingle sets of the nodes ``ends``, written; ``nodes``: (node, text) of all rows."""
    slots = ends.select(F.pmod("node", F.lit(FILTER)).cast("int").alias("slot")).distinct()
    on = np.zeros(FILTER, dtype=bool)
    on[[r.slot for r in slots.collect()]] = True  # at most FILTER rows
    bits = np.packbits(on)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marked = np.unpackbits(bits).astype(bool)
        for batch in batches:
            node = batch.column(0).to_numpy(zero_copy_only=False)
            some = batch.filter(pa.array(marked[np.mod(node, FILTER)]))
            yield pa.RecordBatch.from_arrays([some.column(0), pa.array([shingles(t).tobytes() for t in some.column(1).to_pylist()], pa.binary())], names=["node", "set"])

    return staged(nodes.mapInArrow(run, "node long, set binary").join(ends, "node", "left_semi").groupBy("node").agg(F.first("set").alias("set")), "minhash-sets")


def _alike(sets: DataFrame, pairs: DataFrame, least: float) -> DataFrame:
    """The pairs whose shingle sets have the similarity.  A node that is the first of very many pairs is salted."""

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            read = [[np.frombuffer(x, dtype=np.uint64) for x in batch.column(i).to_pylist()] for i in (2, 3)]
            # as a fraction of whole numbers, so that the bound itself counts
            near = [jaccard(x, y) >= least - 1e-12 for x, y in zip(*read)]
            yield batch.select(["a", "b"]).filter(pa.array(near, pa.bool_()))

    heads = staged(pairs.groupBy("a").agg(F.count("*").alias("n")).join(sets.select(F.col("node").alias("a"), F.col("set").alias("x")), "a"), "minhash-heads", F.sum("n"), F.max("n"))
    right = pairs.join(sets.select(F.col("node").alias("b"), F.col("set").alias("y")), "b")
    both = salted_join(right, heads, ["a"], F.col("b"), known=_facts(heads))
    return staged(both.select("a", "b", "x", "y").mapInArrow(check, "a long, b long"), "minhash-links")


def _prefixes(sets: DataFrame, crowd: DataFrame, least: float) -> DataFrame:
    """(node, h, n, nth, pos, size, own): the rarest shingles of each node of ``crowd``, written.

    Shingles are in one order for all nodes: by the number n of nodes of the crowd that have them, then by hash.  A pair of the similarity has its first
    common shingle among these on both sides.  ``own``: how many shingles the node shares with no other; these come first in the order, and have no rows.
    ``nth``: 1 for the first shared one, which is always there: a band value that texts with words share comes from shared shingles.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            read = [np.frombuffer(x, dtype=np.int64) for x in batch.column(1).to_pylist()]
            count = [len(x) for x in read]
            node = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), count)
            h = np.concatenate(read) if read else np.empty(0, dtype=np.int64)
            for at in range(0, len(h), 1 << 16):
                some = slice(at, at + (1 << 16))
                yield pa.RecordBatch.from_arrays([pa.array(node[some], pa.int64()), pa.array(h[some]), pa.array(np.repeat(count, count)[some], pa.int64())], names=["node", "h", "size"])

    terms = sets.join(crowd, "node", "left_semi").mapInArrow(run, "node long, h long, size long")
    count = staged(terms.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").withColumn("held", F.col("n")), "minhash-counts", F.sum("n"), F.max("n"))
    by_node = Window.partitionBy("node")
    ranked = salted_join(terms, count, ["h"], F.col("node"), known=_facts(count)).withColumnRenamed("held", "n").select("*", F.row_number().over(by_node.orderBy("n", "h")).alias("nth"), (F.col("size") - F.count("*").over(by_node)).alias("own"))
    ranked = ranked.withColumn("pos", F.col("own") + F.col("nth") - 1)
    return staged(ranked.where((F.col("nth") == 1) | _in_reach(least)), "minhash-prefixes")


def _in_reach(least: float):
    return F.col("pos") <= F.col("size") - F.ceil(F.col("size") * least - SLACK)


def _hubs(shared: DataFrame, prefixes: DataFrame, dense: int) -> DataFrame:
    """Pairs (a, b): of each key with more than ``dense`` nodes, the node a with the fewest shingles of its own, and any other."""
    rows = shared.where(F.col("many") > dense).select("key", "node")
    own = prefixes.where("nth = 1").select("node", "own")
    hub = rows.join(own, "node", "left").groupBy("key").agg(F.min(F.struct(F.coalesce("own", F.lit(0)).alias("own"), "node")).alias("x"), F.count("*").alias("n"))
    hub = staged(hub.select("key", F.col("x.node").alias("a"), "n"), "minhash-hubs", F.sum("n"), F.max("n"))
    return salted_join(rows, hub, ["key"], F.col("node"), known=_facts(hub)).where("a <> node").select("a", F.col("node").alias("b"))


def _unlinked(prefixes: DataFrame, roots: DataFrame, least: float) -> DataFrame:
    """Pairs (a, b), not linked by ``roots``, whose first common shingle leaves room for the similarity; a is the shorter.

    Rows of a shingle that very many nodes have are dealt by a salt as well.
    """
    rows = prefixes.where(_in_reach(least)).drop("n", "nth", "own").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    rows = staged(rows, "minhash-rooted")
    keys = rows.groupBy("h").agg(F.count("*").alias("n"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi")
    keys = staged(keys.select("h", "n", F.least(F.lit(SALTS), F.ceil(F.col("n") / HEAP)).cast("int").alias("salts")), "minhash-prefix-sizes", F.sum("n"), F.max("n"))
    rows = staged(salted_join(rows, keys, ["h"], F.col("node"), known=_facts(keys)), "minhash-prefix-rows")
    half = least / (1 + least)
    short = rows.where(F.col("pos") <= F.col("size") - F.ceil(2 * half * F.col("size") - SLACK)).select("h", F.pmod(F.xxhash64("node"), F.col("salts")).cast("int").alias("salt"), F.col("node").alias("a"), F.col("size").alias("m"), F.col("pos").alias("i"), F.col("root").alias("r"))
    long = rows.select("h", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.col("node").alias("b"), F.col("size").alias("n"), F.col("pos").alias("j"), F.col("root").alias("s"))
    need = F.ceil(half * (F.col("m") + F.col("n")) - SLACK)
    first = (F.col("m") < F.col("n")) | (F.col("m") == F.col("n")) & (F.col("a") < F.col("b"))
    room = (F.col("m") >= F.col("n") * least - SLACK) & (F.least(F.col("m") - F.col("i"), F.col("n") - F.col("j")) >= need)
    return short.join(long, ["h", "salt"]).where(first & (F.col("r") != F.col("s")) & room).select("a", "b")


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = LEAST, dense: int = DENSE) -> DataFrame:
    """(id_col, component_id): the smallest id reachable over pairs of similarity ``least`` or more."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    nodes = docs.select(F.xxhash64(text).alias("node"), text.alias("text"))
    ids = docs.select(F.col(id_col), F.xxhash64(text).alias("node"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, fps = [], []
            for t in batch.column(1).to_pylist():
                h = grams(t)
                keys.append(bands(np.unique(h)).view(np.int64))
                fps.append(simhash.signed(fingerprint(h)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.list_(pa.int64())), pa.array(fps, pa.int64())], names=["node", "bands", "fp"])

    first = nodes.mapInArrow(run, "node long, bands array<long>, fp long").groupBy("node").agg(F.first("bands").alias("bands"), F.first("fp").alias("fp"))
    base = staged(first, "minhash-bands")
    shared = _shared(base.select("node", F.explode("bands").alias("key")))
    crowd = staged(shared.where(F.col("many") > dense).select("node").distinct(), "minhash-crowd")
    few = _few(shared, crowd, dense).unionAll(close_fingerprints(base.select("node", "fp")))
    pairs = staged(few.distinct(), "minhash-pairs")
    sets = _sets(nodes, pairs.select(F.explode(F.array("a", "b")).alias("node")).unionAll(crowd).distinct())
    found = _alike(sets, pairs, least)
    if not crowd.isEmpty():
        prefixes = _prefixes(sets, crowd, least)
        found = found.unionAll(_alike(sets, staged(_hubs(shared, prefixes, dense).distinct(), "minhash-hub-pairs"), least))
        found = found.unionAll(_alike(sets, staged(_unlinked(prefixes, components(found), least).distinct(), "minhash-rest"), least))
    roots = components(found)
    low = ids.groupBy("node").agg(F.min(id_col).alias("low"))
    named = low.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    lowest = named.groupBy("root").agg(F.min("low").alias("component_id"))
    return ids.join(named.select("node", "root").join(lowest, "root").select("node", "component_id"), "node").select(id_col, "component_id")
