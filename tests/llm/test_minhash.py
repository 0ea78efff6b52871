import random

import corpus_pipeline
from prepscope.llm import minhash, simhash

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def planted(rng, n, words):
    """Pairs of texts of which a few words differ, spread so that similarity is 0.8 to 0.95."""
    out = []
    vocab = ["".join(rng.choice("bcdfgklmnp") + rng.choice("aeiou") for _ in range(3)) for _ in range(3000)]
    while len(out) < n:
        a = [rng.choice(vocab) for _ in range(words)]
        b = list(a)
        for _ in range(rng.randint(1, max(1, words // 50))):
            b[rng.randrange(words)] = rng.choice(vocab)
        x, y = " ".join(a), " ".join(b)
        if 0.8 <= minhash.jaccard(minhash.shingles(x), minhash.shingles(y)) < 0.95:
            out.append((x, y))
    return out


def test_stage_removes_copies_with_changed_words(spark):
    rng = random.Random(3)
    pairs = planted(rng, 60, 300)
    far = sum(bin(simhash.fingerprint(x) ^ simhash.fingerprint(y)).count("1") > 3 for x, y in pairs)
    assert far > 20  # the rule of op10 would leave these
    texts = [t for p in pairs for t in p] + [None, "", "  "]
    docs = spark.createDataFrame([(i, t, "aa", "s", len(t or "")) for i, t in enumerate(texts)], SCHEMA)
    kept = corpus_pipeline.keep_one_of_near_copies(spark, docs, "")
    assert {r.doc_id for r in kept.collect()} == set(range(0, 120, 2)) | {120}


def test_groups_equal_brute_force(spark):
    rng = random.Random(4)
    texts = []
    for x, y in planted(rng, 12, 120):
        w = y.split()
        texts += [x, y, " ".join(w[: len(w) * 4 // 5]), " ".join(w[: len(w) // 2]), x.upper()]
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    want, sets = {}, [minhash.shingles(t) for t in texts]
    for i in range(len(texts)):
        want[i] = i
        for j in range(i):
            if minhash.jaccard(sets[i], sets[j]) >= 0.8 and want[i] != want[j]:
                lo, hi = sorted((want[i], want[j]))
                want = {k: lo if v == hi else v for k, v in want.items()}
    assert {r.doc_id: r.component_id for r in minhash.near_copies(docs).collect()} == want


def test_simhash_blocks_give_candidates(spark):
    rng = random.Random(6)
    texts = []
    for _ in range(30):
        w = [f"w{rng.randrange(5000)}" for _ in range(400)]
        texts += [" ".join(w), " ".join(w + ["tail"])]
    rows = {i: simhash.signed(minhash.fingerprint(minhash.grams(t))) for i, t in enumerate(texts)}
    assert rows[0] == simhash.signed(simhash.fingerprint(texts[0], shingle=5))
    base = spark.createDataFrame(list(rows.items()) + [(100, rows[0])], "node long, fp long")
    got = {(r.a, r.b) for r in minhash.close_fingerprints(base).collect()}
    close = {(i, j) for i in rows for j in rows if i < j and bin((rows[i] ^ rows[j]) & (2**64 - 1)).count("1") <= 3}
    assert (0, 100) in got and got - {(0, 100)} <= close and len(close) > 20
    linked = {x for p in got for x in p}
    assert all(i in linked and j in linked for i, j in close if rows[i] != rows[j])


def test_dense_families_equal_brute_force(spark):
    """Copies of some originals, near and less near, over one common passage, far more to a band value than are compared in pairs."""
    rng = random.Random(5)
    passage, texts = [f"p{i}" for i in range(60)], [None, "", " ", "  ", "\n", "\t"]
    for f in range(4):
        base = passage + [f"w{f}-{i}" for i in range(140)]
        for _ in range(25):
            w = list(base)
            for _ in range(rng.randint(0, 9)):
                w[rng.randrange(200)] = f"x{rng.random()}"
            texts.append(" ".join(w[: rng.choice((200, 200, 170, 120))]))
    docs = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    want, sets = list(range(len(texts))), [minhash.shingles(t) for t in texts]
    for i in range(len(texts)):
        for j in range(i):
            if want[i] != want[j] and minhash.jaccard(sets[i], sets[j]) >= 0.8:
                lo, hi = sorted((want[i], want[j]))
                want = [lo if v == hi else v for v in want]
    assert len(set(want)) > 8 and max(map(want.count, want)) > 8
    for dense in (2, 16):
        got = {r.doc_id: r.component_id for r in minhash.near_copies(docs, dense=dense).collect()}
        assert [got[i] for i in range(len(texts))] == want
