import random
import re

import numpy as np
import pytest
import xxhash

from prepscope.llm import simhash
from prepscope.llm.graph import components


def brute_fp(text):
    low = re.sub("[A-Z]", lambda m: m[0].lower(), text or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", low)
    if not w:
        return 0
    shingles = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or [" ".join(w)]
    hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def brute_components(pairs):
    """pairs: (id, fp) -> id -> smallest reachable id"""
    root = {i: i for i, _ in pairs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, f in pairs:
        for j, g in pairs:
            if bin(f ^ g).count("1") <= 3:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i, _ in pairs}


TEXTS = ["Hello wide World again", "hello WIDE world again", "ÀÉ stays a b c", "one", "one two", "", None, "   \t\n", "a\x0bb\x0cc d\xa0e f", "x " * 70_000, "É é E e " * 3, "日本語 テスト 文字 列"]


@pytest.mark.parametrize("text", TEXTS)
def test_fingerprint_is_that_of_brute_force(text):
    if text and len(text) > 10_000:
        assert simhash.fingerprint(text, step=997) == simhash.fingerprint(text)
    else:
        assert simhash.fingerprint(text) == brute_fp(text)
        assert simhash.fingerprint(text, step=1) == brute_fp(text)


def test_masks_cover_every_pair_within_three_bits():
    rng = np.random.default_rng(1)
    for mask in simhash.masks():
        assert len(simhash.finer(mask)) == 56
    for _ in range(300):
        a = int(rng.integers(0, 2**63))
        b = a
        for bit in rng.choice(64, 3, replace=False):
            b ^= 1 << int(bit)
        shared = [m for m in simhash.masks() if a & m == b & m]
        assert shared
        assert any(a & x == b & x for m in shared for x in simhash.finer(m))


@pytest.mark.parametrize("dense", [20_000, 6])
def test_links_close_to_the_components_of_all_pairs(spark, dense):
    rng = random.Random(5)
    seeds = [rng.getrandbits(64) for _ in range(8)] + [0]
    fps = set()
    for s in seeds:
        fps.add(s)
        at = s
        for _ in range(40):  # chains and stars
            base = at if rng.random() < 0.7 else s
            at = base ^ sum({1 << rng.randrange(64) for _ in range(rng.randint(1, 4))})
            fps.add(at)
    pairs = [(simhash.signed(f), f) for f in fps]
    df = spark.createDataFrame([(i,) for i, _ in pairs], "fp long")
    got = {r.node: r.root for r in components(simhash.links(df, dense=dense)).collect()}
    want = brute_components(sorted(pairs))
    assert {i: got.get(i, i) for i in want} == want


def test_hot_roots_are_salted(spark, monkeypatch):
    from prepscope.llm import common, graph

    rng = random.Random(8)
    pairs = [(0, i) for i in range(1, 300)] + [(rng.randrange(1000, 1400), rng.randrange(1000, 1400)) for _ in range(350)]
    edges = spark.createDataFrame(pairs, "a long, b long")
    want = sorted(components(edges).collect())
    monkeypatch.setattr(graph, "SPREAD", 0)
    monkeypatch.setattr(common, "HOT_SHARE", 20)
    assert sorted(components(edges).collect()) == want


def test_long_chain_settles(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(500)] + [(7, 7), (3, 4)], "a long, b long")
    assert {r.root for r in components(edges).collect()} == {0}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_near_duplicates_whole(spark):
    rng = random.Random(2)
    vocab = [f"w{i}" for i in range(300)]
    base = [" ".join(rng.choice(vocab) for _ in range(200)) for _ in range(12)]
    rows = [(i, t) for i, t in enumerate(base)]
    rows += [(100 + i, t + " tail") for i, t in enumerate(base)] + [(200, base[0]), (201, base[0].upper()), (202, None), (203, ""), (204, " \n"), (205, "one"), (205, "one")]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as fp", "'x' as root", "2 as component_id")
    got = sorted((r.doc_id, r.fingerprint, r.component_id) for r in simhash.near_duplicates(df).collect())
    fps = [(i, brute_fp(t)) for i, t in rows]
    want = brute_components(fps)
    assert got == sorted((i, f"{f:016x}", want[i]) for i, f in fps)


def test_empty_table_and_null_ids(spark):
    assert simhash.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    got = simhash.near_duplicates(spark.createDataFrame([(None, "a b c d"), (4, "a b c d"), (None, "p q r s t u")], "doc_id long, text string"))
    assert sorted(((r.doc_id, r.component_id) for r in got.collect()), key=str) == sorted([(None, 4), (4, 4), (None, None)], key=str)
