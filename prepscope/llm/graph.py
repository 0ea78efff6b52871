"""Connected components of an edge table, by alternating star contractions.

Every round hangs each node's larger neighbours on its smallest neighbour, then each node and its smaller
neighbours on the smallest of them.  Rounds are staged in the shared folder; their number grows with the
logarithm of the longest chain, not with its length.  A round's table goes when the next one is written.

The node that a giant component hangs on is a hot key of the joins: beyond ``SPREAD`` edges, rows of such keys are dealt by a salt as well.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, facts_of, salted_join, staged

SPREAD = 1_000_000


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b").unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _with_lowest(rows: DataFrame, low: DataFrame, wide: bool) -> DataFrame:
    """rows (a, b) with m of ``low`` (a, m, n)."""
    if not wide:
        return rows.join(low.drop("n"), "a")
    low = staged(low, "star-lowest", F.sum("n"), F.max("n"))
    return salted_join(rows, low, ["a"], F.col("b"), known=tuple(x or 0 for x in facts_of(low)))


def _large_star(edges: DataFrame, wide: bool) -> DataFrame:
    near = _both_ways(edges)
    low = near.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"), F.count("*").alias("n"))
    return _with_lowest(near.where("b > a"), low, wide).select(F.col("m").alias("a"), "b").where("a <> b").distinct()


def _small_star(edges: DataFrame, wide: bool) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    low = down.groupBy("a").agg(F.min("b").alias("m"), F.count("*").alias("n"))
    hung = _with_lowest(down, low, wide).where("b <> m").select(F.col("m").alias("a"), "b")
    return hung.unionAll(low.select(F.col("m").alias("a"), F.col("a").alias("b"))).distinct()


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``edges(a, b)`` long to ``(node, root)``: the smallest node reachable from each node that has an edge.

    Loops and repeated edges are harmless; no edges give an empty table.
    """
    now = staged(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    before = None
    for _ in range(max_rounds):
        state = _state(now)
        if state == before or not state[0]:
            break
        before, wide, old = state, state[0] > SPREAD, now
        now = staged(_small_star(_large_star(now, wide), wide), "stars")
        discard(old)
    else:
        raise RuntimeError("components did not settle")
    # settled stars: a is the root of b
    return now.select(F.col("b").alias("node"), F.col("a").alias("root")).unionAll(now.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())
