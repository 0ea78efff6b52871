"""Exact top-k inner products with norm order, a rotation and residual bounds.

Vectors are scaled to integers.  An orthogonal rotation (right singular vectors of a bounded sample; any rotation keeps results right) moves
most of the length into the first coordinates.  Queries are dealt into blocks and candidates into groups; each pair of a block
and a group is one cell, and its candidates come in descending length.  A cell works on tiles of candidates by partial sums in stages: after each stage
the partial sum, plus the product of the lengths of what is left of both vectors (Cauchy-Schwarz), bounds the whole product.  Queries and candidates that no
bound lets in leave the tile; once few pairs are left, only these go on, pair by pair.  Pairs that pass the last stage are
multiplied exactly in integers.  A candidate too short for every query of a block is not sent to it at all.

Each query starts from the k-th best among the ``tile`` longest vectors.  Nothing but the sample, those longest vectors and counts comes to the driver.  What travels
is each candidate once a block and each query once a group; a cell holds ``block`` queries and one tile.  No list of pairs is formed.

How much the bounds save depends on the data: where all vectors have one length and no direction stands out, most coordinates must be
multiplied; ``Searcher.work`` and ``Searcher.multiplied`` tell.

Defined results: vectors that are null, or hold null or non-finite components, take no part, as query or as candidate.
Scores are formed between vectors of one length only; the empty vector scores 0 with others like it.  Rows with a
query's own id are not its candidates.  Queries that repeat id and vector count once; repeated candidates each count.
A null id takes no part.  Components whose scaled value passes 2^31, or products past 2^63, raise OverflowError.  An empty table gives an empty result.
Other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import staged

LOWEST = np.iinfo(np.int64).min
NO_ID = np.iinfo(np.int64).max
#: Coordinates after which partial sums are checked against the bounds.
STAGES = (8, 16, 24, 32, 40, 48, 56)


def quantised(vectors: DataFrame, id_col: str, vec_col: str, scale: int) -> DataFrame:
    """(id long, dim int, n2 double, vec binary): int32 components of the rows that take part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, dims, n2, vecs = [], [], [], []
            for i, v in zip(batch.column(0).to_pylist(), batch.column(1)):
                values = v.values
                if i is None or values is None or values.null_count:
                    continue
                x = np.floor(np.float64(scale) * values.to_numpy(zero_copy_only=False).astype(np.float64))
                if not np.isfinite(x).all():
                    if np.isfinite(values.to_numpy(zero_copy_only=False).astype(np.float64)).all():
                        raise OverflowError(f"component too large in vector {i}")
                    continue
                if len(x) and (x.max() >= 2.0**31 or x.min() < -(2.0**31)):
                    raise OverflowError(f"component too large in vector {i}")
                ids.append(i)
                dims.append(len(x))
                n2.append(float(x @ x))
                vecs.append(x.astype("<i4").tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(dims, pa.int32()), pa.array(n2, pa.float64()), pa.array(vecs, pa.binary())], names=["id", "dim", "n2", "vec"])

    return vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("vec")).mapInArrow(run, "id long, dim int, n2 double, vec binary")


def rotation(x: np.ndarray) -> np.ndarray:
    """Right singular vectors, strongest first."""
    return np.linalg.svd(x, full_matrices=True)[2].T if len(x) >= x.shape[1] > 0 else np.eye(x.shape[1])


class Searcher:
    """The best k of a block of queries over tiles of candidates."""

    #: Below this share of pairs still open, a tile goes on pair by pair.
    SPARSE = 0.05

    def __init__(self, ids: np.ndarray, q: np.ndarray, r: np.ndarray, k: int, stages: Sequence[int] = STAGES, floor: np.ndarray | None = None):
        self.ids, self.q, self.r, self.k = ids, q, r, k
        dim = q.shape[1]
        self.edges = [0, *(int(x) for x in stages if x < dim), dim]
        self.turned, self.rest, self.length = self._turn(q)
        self.floor = np.full(len(q), -np.inf) if floor is None else floor
        self.best = np.full((len(q), k), LOWEST)
        self.who = np.full((len(q), k), NO_ID)
        self.multiplied = 0  # pairs multiplied exactly
        self.work = 0  # coordinates multiplied in partial sums
        self.pairs = 0  # pairs met
        self.idle = [0] * len(self.edges)  # parts of tiles for which a bound that kept nearly all is not checked again

    def _turn(self, x: np.ndarray) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
        """Rotated vectors, the length of what is left of them at each edge, and their whole length."""
        turned = x.astype(float) @ self.r
        square = turned**2
        rest = [np.sqrt(square[:, e:].sum(1)).astype(np.float32) for e in self.edges]
        return turned.astype(np.float32), rest, np.sqrt(square.sum(1))

    def limit(self) -> np.ndarray:
        kth = self.best[:, -1]
        return np.maximum(self.floor, np.where(kth == LOWEST, -np.inf, kth.astype(float)))

    def tile(self, ids: np.ndarray, x: np.ndarray, rows: int = 1024) -> None:
        turned = self._turn(x)
        longest = turned[2].max()
        self.pairs += len(self.ids) * len(ids)
        alive = np.flatnonzero(self.length * longest * (1 + 1e-9) + 1e-6 >= self.limit())
        for at in range(0, len(alive), rows):
            self._part(alive[at : at + rows], ids, x, *turned)

    def _part(self, rows: np.ndarray, ids: np.ndarray, x: np.ndarray, turned: np.ndarray, rest: list[np.ndarray], length: np.ndarray) -> None:
        """Stage by stage, on the queries ``rows`` and all candidates of a tile."""
        limit = self.limit()[rows].astype(np.float32)
        # rounding of single precision; scores are whole numbers, so that a little more costs nothing
        loose = lambda r, c: np.float32(1e-5) * np.outer(self.length[r], length[c]).astype(np.float32) + np.float32(1e-3)
        cols = np.arange(len(ids))
        sums = np.zeros((len(rows), len(cols)), dtype=np.float32)
        pairs = None
        for n, (a, b) in enumerate(zip(self.edges, self.edges[1:])):
            if pairs is None:
                self.work += sums.size * (b - a)
                sums += self.turned[rows, a:b] @ turned[cols, a:b].T
                if n + 2 == len(self.edges):
                    break
                if self.idle[n]:
                    self.idle[n] -= 1
                    continue
                bound = np.outer(self.rest[n + 1][rows], rest[n + 1][cols])
                bound += sums
                bound += loose(rows, cols)
                need = bound >= limit[:, None]
                rows_on, cols_on, share = need.any(1), need.any(0), need.mean()
                if not rows_on.any():
                    return
                if share > 0.9:
                    self.idle[n] = 15
                elif share <= self.SPARSE:
                    i, j = np.nonzero(need)
                    pairs, part = [rows[i], cols[j], limit[i]], sums[i, j]
                elif rows_on.sum() * cols_on.sum() < 0.9 * need.size:
                    rows, cols, limit = rows[rows_on], cols[cols_on], limit[rows_on]
                    sums = np.ascontiguousarray(sums[np.ix_(rows_on, cols_on)])
            else:
                self.work += len(part) * (b - a)
                i, j, low = pairs
                part = part + np.einsum("ij,ij->i", self.turned[i, a:b], turned[j, a:b])
                on = part + self.rest[n + 1][i] * rest[n + 1][j] + np.float32(1e-5) * (self.length[i] * length[j]).astype(np.float32) + np.float32(1e-3) >= low
                pairs, part = [i[on], j[on], low[on]], part[on]
        if pairs is None:  # all of a dense tile: its own k best of each query raise the limit first
            slack = loose(rows, cols)
            sums[self.ids[rows][:, None] == ids[cols][None, :]] = -np.inf
            if len(cols) > self.k:
                kth = -np.partition(-(sums - slack), self.k - 1, axis=1)[:, self.k - 1]
                limit = np.maximum(limit, kth)
            i, j = np.nonzero((sums + slack >= limit[:, None]) & (sums > -np.inf))
            pairs = [rows[i], cols[j], None]
        i, j = pairs[0], pairs[1]
        own = self.ids[i] == ids[j]
        self._merge(i[~own], ids[j[~own]], exact(self.q[i[~own]], x[j[~own]]))

    def _merge(self, row: np.ndarray, ids: np.ndarray, score: np.ndarray) -> None:
        """Take scored pairs in: of each query the k highest stay, ties to the smaller id."""
        self.multiplied += len(row)
        if not len(row):
            return
        some = np.unique(row)
        old = self.best[some]
        on = old > LOWEST
        row = np.concatenate([np.repeat(some, on.sum(1)), row])
        score = np.concatenate([old[on], score])
        ids = np.concatenate([self.who[some][on], ids])
        order = np.lexsort((ids, -score, row))
        row, score, ids = row[order], score[order], ids[order]
        place = np.arange(len(row)) - np.searchsorted(row, row, side="left")
        keep = place < self.k
        self.best[some], self.who[some] = LOWEST, NO_ID
        self.best[row[keep], place[keep]] = score[keep]
        self.who[row[keep], place[keep]] = ids[keep]

    def result(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        on = self.best > LOWEST
        return np.repeat(self.ids, on.sum(1)), self.who[on], self.best[on]


def exact(q: np.ndarray, x: np.ndarray, step: int = 1 << 16) -> np.ndarray:
    """Integer inner products of vectors pair by pair."""
    out = np.zeros(len(q), dtype=np.int64)
    for at in range(0, len(q), step):
        a, b = q[at : at + step].astype(np.int64), x[at : at + step].astype(np.int64)
        if a.size and float(np.sqrt((a.astype(float) ** 2).sum(1).max() * (b.astype(float) ** 2).sum(1).max())) >= 2.0**62:
            raise OverflowError("an inner product does not fit 64 bits")
        out[at : at + step] = np.einsum("ij,ij->i", a, b)
    return out


def _matrix(vecs: list[bytes], dim: int) -> np.ndarray:
    return np.frombuffer(b"".join(vecs), dtype="<i4").reshape(len(vecs), dim)


def _floors(queries: DataFrame, longest: dict[int, list], turn: dict[int, np.ndarray], k: int) -> DataFrame:
    """(dim, id, vec, floor, least): the k-th best score of each query among the longest vectors, and the squared length below which no vector reaches it."""
    seeds = {d: (np.array([r.id for r in rows], dtype=np.int64), _matrix([bytes(r.vec) for r in rows], d)) for d, rows in longest.items()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims = batch.column(0).to_numpy(zero_copy_only=False)
            floor, least = np.full(len(dims), -np.inf), np.zeros(len(dims))
            for d in np.unique(dims):
                at = np.flatnonzero(dims == d)
                if int(d) not in seeds:
                    continue
                ids, q = batch.column(1).to_numpy(zero_copy_only=False)[at], _matrix(batch.column(2).take(pa.array(at)).to_pylist(), int(d))
                s = Searcher(ids, q, turn.get(int(d), np.eye(int(d))), k)
                s.tile(*seeds[int(d)], rows=256)
                floor[at] = s.limit()
                # a query of length 0 scores 0 with all; its floor, 0 or none, keeps every candidate
                least[at] = np.where((s.limit() > 0) & (s.length > 0), (np.maximum(s.limit(), 0) / np.maximum(s.length, 1e-9) * (1 - 1e-6)) ** 2, 0)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(floor), pa.array(least)], names=["dim", "id", "vec", "floor", "least"])

    return queries.select("dim", "id", "vec").mapInArrow(run, "dim int, id long, vec binary, floor double, least double")


def _cells(rows: DataFrame, turn: dict[int, np.ndarray], k: int, stages: Sequence[int], tile: int) -> DataFrame:
    """(query_id, vec_id, score): the best of each cell; rows (cell, dim, role, id, vec, floor), the queries of a cell and dimension (role 0) before its candidates."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, asked, held, searcher = None, [], [], None

        def work(least: int) -> None:
            nonlocal held
            while held and len(held) >= least:
                part, held = held[:tile], held[tile:]
                searcher.tile(np.array([h[0] for h in part], dtype=np.int64), _matrix([h[1] for h in part], now[1]))

        def close() -> Iterator[pa.RecordBatch]:
            if searcher is None:
                return
            work(1)
            q, i, v = searcher.result()
            for at in range(0, len(q), 1 << 16):
                yield pa.RecordBatch.from_arrays([pa.array(c[at : at + (1 << 16)]) for c in (q, i, v)], names=["query_id", "vec_id", "score"])

        for batch in batches:
            for cell, dim, role, i, vec, floor in zip(*(c.to_pylist() for c in batch.columns)):
                if (cell, dim) != now:
                    yield from close()
                    now, asked, held, searcher = (cell, dim), [], [], None
                if role == 0:
                    asked.append((i, vec, floor))
                elif asked:
                    if searcher is None:
                        searcher = Searcher(np.array([a[0] for a in asked], dtype=np.int64), _matrix([a[1] for a in asked], dim), turn.get(dim, np.eye(dim)), k, stages, np.array([a[2] for a in asked]))
                    held.append((i, vec))
                    work(tile)
        yield from close()

    return rows.select("cell", "dim", "role", "id", "vec", "floor").mapInArrow(run, "query_id long, vec_id long, score long")


def exact_top_k(vectors: DataFrame, is_query, k: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = 64, stages: Sequence[int] = STAGES, block: int = 4096, group: int = 1 << 16, tile: int = 1024, sample: int = 4096) -> DataFrame:
    """(query_id, rank from 1, vec_id, score): the k highest integer inner products of each query, ties to the smaller id.

    ``is_query``: condition on column ``id``.  ``stages``: coordinates after which bounds are checked.  ``block``, ``group``: queries and candidates of a
    cell, on the average.  ``sample``: the number of vectors, at most, that the rotation is fitted on.
    """
    spark = vectors.sparkSession
    cands = staged(quantised(vectors, id_col, vec_col, scale), "topk-vectors")
    total = cands.count()
    fit: dict[int, list[bytes]] = {}
    for r in cands.select("dim", "vec").orderBy(F.xxhash64("id")).limit(sample).collect():
        fit.setdefault(r.dim, []).append(bytes(r.vec))
    turn = {d: rotation(_matrix(v, d).astype(float)) for d, v in fit.items()}
    longest: dict[int, list] = {}
    for r in cands.orderBy(F.col("n2").desc(), "id").limit(tile).collect():
        longest.setdefault(r.dim, []).append(r)
    queries = staged(_floors(cands.where(is_query).select("dim", "id", "vec").distinct(), longest, turn, k), "topk-queries")
    n = queries.count()
    if not n:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    blocks = -(-n // block)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    groups = max(-(-total // group), -(-parts // blocks))
    asked = queries.withColumn("block", F.pmod(F.xxhash64("id", "vec"), F.lit(blocks)).cast("int"))
    # one row for each block and dimension: as many as there are thousands of queries
    least = F.broadcast(asked.groupBy("block", "dim").agg(F.min("least").alias("least")))
    cell = lambda g: (F.col("block").cast("long") * groups + g).alias("cell")
    left = asked.select(F.col("block"), "dim", "id", "vec", "floor", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("g")).select(cell(F.col("g")), "dim", F.lit(0).alias("role"), F.lit(0.0).alias("n2"), "id", "vec", "floor")
    sent = cands.join(least, "dim").where(F.col("n2") >= F.col("least"))
    right = sent.select(cell(F.pmod(F.xxhash64("id", "vec"), F.lit(groups))), "dim", F.lit(1).alias("role"), "n2", "id", "vec", F.lit(None).cast("double").alias("floor"))
    dealt = left.unionAll(right).repartitionById(blocks * groups, F.col("cell").cast("int")).sortWithinPartitions("cell", "dim", "role", F.col("n2").desc(), "id")
    out = staged(_cells(dealt, turn, k, stages, tile), "topk-cells")
    ranked = out.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")))
    return ranked.where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


ORACLE = """
with v as (select vec_id, list_transform(embedding, lambda x: floor(64 * x::double)::bigint) e from embeddings
    where embedding is not null and list_count(embedding) = len(embedding) and len(list_filter(embedding, lambda x: not isfinite(x))) = 0),
p as (select q.vec_id query_id, c.vec_id vec_id, list_inner_product(q.e::double[], c.e::double[])::bigint score from v q, v c where q.vec_id % 20 = 0 and c.vec_id <> q.vec_id and len(q.e) = len(c.e))
select query_id, rank::int rank, vec_id, score from (select *, row_number() over (partition by query_id order by score desc, vec_id) rank from p) where rank <= 20"""
