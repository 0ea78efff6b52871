import random
from collections import Counter

from prepscope import _tokenizer_assets
import pytest

import corpus_pipeline
from prepscope.llm import bpe, packing, queries, simhash


@pytest.fixture(scope="module")
def documents(spark, tmp_path_factory):
    """Texts with more tokens than a quarter of their bytes."""
    rng = random.Random(9)
    letters = "bcdfgklmnpäöüß0123456789"
    word = lambda: "".join(rng.choice(letters) for _ in range(rng.randint(2, 7)))
    texts = [" ".join(word() for _ in range(rng.choice([20, 300, 3000]))) for _ in range(120)] + [None, "", "x " * 9000]
    d = str(tmp_path_factory.mktemp("packing"))
    rows = [(i, t, "aa", f"s{i % 5}", len(t or "")) for i, t in enumerate(texts)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{d}/documents.parquet")
    return d, texts


def test_near_copies_never_share_a_bin(spark):
    rng = random.Random(10)
    word = lambda: "".join(rng.choice("bcdfgklmnp") + rng.choice("aeiou") for _ in range(3))
    rows = []
    for g in range(12):
        base = [word() for _ in range(300)]
        for copy in range(8):  # copies with one word more, each from a source of its own
            rows.append((len(rows), " ".join(base + [word()] * (copy > 0)), f"s{copy}"))
    rows += [(1000, None, "a"), (1001, "", "a"), (1002, " ", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").selectExpr("*", "1 as _id", "2 as fp", "'x' as root", "3 as n")
    got = packing.pack_encoded(df, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, capacity=4000, shard=500).collect()
    prints = {i: simhash.fingerprint(t) for i, t, _ in rows}
    near = {i: {j for j in prints if bin(prints[i] ^ prints[j]).count("1") <= 3} for i in prints}
    cluster = {r.doc_id: r.cluster for r in got}
    assert all(cluster[i] == cluster[j] for i in near for j in near[i])
    assert sum(len(near[i]) > 1 for i in range(96)) > 60
    bins = {}
    for r in got:
        bins.setdefault(r.bin_id, []).append(r)
    for b, own in bins.items():
        if b is not None:
            assert len({r.cluster for r in own}) == len(own) and len({r.source for r in own}) == len(own)
    assert {r.doc_id for r in got if r.bin_id is None} == {1000, 1001} and len(got) >= len(rows)


@pytest.mark.parametrize("run", [queries.op5_best_fit, lambda s, d: corpus_pipeline.pack_bins(s, s.read.parquet(f"{d}/documents.parquet"), d)])
def test_bins_hold_tokens(spark, documents, run):
    d, texts = documents
    enc = bpe.encoding(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    true = {i: len(bpe.encode(enc, t)) for i, t in enumerate(texts)}
    assert sum(true.values()) > 1.2 * sum(-(-len((t or "").encode()) // 4) for t in texts)
    placed, filled = Counter(), Counter()
    for r in run(spark, d).collect():
        placed[r.doc_id] += r.n_tokens
        if r.bin_id is not None:
            filled[r.bin_id] += r.n_tokens
    assert placed == true
    assert max(filled.values()) <= packing.CAPACITY and max(true.values()) > packing.CAPACITY
