import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from prepscope.llm import topk


def brute(rows, k):
    ok = [(i, [math.floor(64 * float(np.float32(x))) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out, asked = [], {(i, tuple(v)) for i, v in ok if i % 20 == 0}
    for q, a in asked:
        scored = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in ok if i != q and len(a) == len(b))
        out += [(q, n + 1, i, -s) for n, (s, i) in enumerate(scored[:k])]
    return sorted(out)


@pytest.mark.parametrize("block,tile,stages", [(4096, 1024, topk.STAGES), (7, 13, (2, 4))])
def test_equals_brute_force_with_ties_and_bad_rows(spark, block, tile, stages):
    rng = random.Random(3)
    rows = [(i, [rng.gauss(0, 1) * rng.choice([0.1, 1, 3]) for _ in range(6)]) for i in range(220)]
    rows += [(300 + i, rows[7][1]) for i in range(60)]  # one vector many times
    rows += [(900, None), (901, [None] * 6), (902, [float("nan")] * 6), (903, [float("inf")] + [0.0] * 5), (920, [1.0, 2.0]), (940, [3.0, 1.0]), (960, []), (980, []), (None, [1.0] * 6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("score", F.lit("x")).withColumn("id", F.lit("y")).withColumn("cell", F.lit(1)).repartition(5)
    got = topk.exact_top_k(df, F.col("id") % 20 == 0, k=20, block=block, tile=tile, stages=stages, group=50).collect()
    assert sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in got) == brute(rows, 20)


def test_few_rows_and_empty_table(spark):
    df = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.5, 0.5])], "vec_id long, embedding array<float>")
    assert [tuple(r) for r in topk.exact_top_k(df, F.col("id") % 20 == 0).collect()] == [(0, 1, 1, 2048)]
    assert topk.exact_top_k(df.where("false"), F.col("id") % 20 == 0).count() == 0


def searched(x, q, ids, k, stages, tile):
    order = np.argsort(-(x.astype(float) ** 2).sum(1), kind="stable")
    s = topk.Searcher(ids, q, topk.rotation(x.astype(float)), k, stages)
    for at in range(0, len(x), tile):
        part = order[at : at + tile]
        s.tile(part, x[part])
    full = q.astype(np.int64) @ x.T.astype(np.int64)
    for n in range(len(q)):
        best = sorted((c for c in range(len(x)) if c != ids[n]), key=lambda c: (-full[n, c], c))[:k]
        assert list(s.who[n]) == best and list(s.best[n]) == [full[n, c] for c in best]
    return s


def test_bounds_skip_work_where_lengths_or_directions_differ():
    rng = np.random.default_rng(0)
    skewed = np.floor(rng.integers(-60, 60, (4000, 16)) * np.linspace(1, 0.02, 4000)[:, None]).astype(np.int32)
    turned = np.floor((rng.normal(0, 1, (4000, 64)) * 0.8 ** np.arange(64) * 400) @ np.linalg.qr(rng.normal(0, 1, (64, 64)))[0]).astype(np.int32)
    for x in (skewed, turned):
        s = searched(x, x[::200], np.arange(0, 4000, 200), 5, (4, 8, 12, 24), 250)
        assert s.work < 0.5 * s.pairs * x.shape[1] and s.multiplied < 0.05 * s.pairs


def test_few_pairs_are_multiplied_exactly_where_all_lengths_are_one():
    rng = np.random.default_rng(1)
    x = rng.normal(0, 1, (6000, 64))
    x = np.floor(64 * x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.int32)
    s = searched(x, x[::300], np.arange(0, 6000, 300), 20, topk.STAGES, 1024)
    assert s.multiplied < 0.05 * s.pairs and s.work <= s.pairs * 64


def test_long_vectors_and_a_vector_that_many_rows_have(spark):
    rng = random.Random(4)
    long = [(i, [rng.uniform(-1, 1) for _ in range(3000)]) for i in range(45)]
    same = [(100 + i, long[3][1]) for i in range(300)]
    df = spark.createDataFrame(long + same, "vec_id long, embedding array<float>")
    got = topk.exact_top_k(df, F.col("id") % 20 == 0).collect()
    assert sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in got) == brute(long + same, 20)


def test_products_are_exact_beyond_doubles():
    big = np.array([[2**30, 2**30 - 1]], dtype=np.int64)
    assert topk.exact(big, big)[0] == 2**60 + (2**30 - 1) ** 2
    with pytest.raises(OverflowError):
        topk.exact(big * 4, big * 4)
