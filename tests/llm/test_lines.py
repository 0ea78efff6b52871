import random

import pytest

from prepscope.llm import lines


def brute(rows, min_words):
    """rows of (id, text): delete each line that lies in a run of min_words words or more that occurs at an earlier place."""
    docs = sorted({(i is not None, i or 0, t) for i, t in rows if t is not None})
    seqs = []
    for has, i, t in docs:
        ls = t.split("\n")
        k = [n for n, x in enumerate(ls) if x.replace("\t", " ").replace("\r", " ").strip(" ")]
        seqs.append(((has, i, t), ls, k))
    gone = {key: set() for key, _, _ in seqs}
    for x, (key, ls, k) in enumerate(seqs):
        for s in range(len(k)):
            for y in range(x + 1):
                _, ls2, k2 = seqs[y]
                for s2 in range(len(k2) if y < x else s):
                    n = 0
                    while s + n < len(k) and s2 + n < len(k2) and ls[k[s + n]] == ls2[k2[s2 + n]]:
                        n += 1
                    if n and sum(len(ls[k[s + j]].split()) for j in range(n)) >= min_words:
                        gone[key] |= set(range(k[s], k[s + n - 1] + 1))
    return {key: "\n".join(v for n, v in enumerate(ls) if n not in gone[key]) for key, ls, _ in seqs}


def check(spark, rows, min_words):
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, h string")
    got = lines.dedup_lines(df, min_words=min_words).collect()
    want = brute(rows, min_words)
    assert len(got) == len(rows)
    expect = sorted(((i, None if t is None else want[i is not None, i or 0, t], "x") for i, t in rows), key=str)
    assert sorted(((r.doc_id, r.text, r.h) for r in got), key=str) == expect
    return got


@pytest.mark.parametrize("seed", range(3))
def test_random_documents_equal_brute_force(spark, seed):
    rng = random.Random(seed)
    vocab = [" ".join(f"w{rng.randrange(9)}" for _ in range(rng.randint(1, 4))) for _ in range(5)] + ["", " \t"]
    # distinct ids: ties of one id stand in the order of their texts' hashes
    rows = [(i, "\n".join(rng.choice(vocab) for _ in range(rng.randint(0, 14)))) for i in range(25)]
    got = check(spark, rows, 7)
    assert any(r.lines_deleted for r in got)


def test_edges(spark):
    p = "\n".join(f"line {i} of a passage that is shared" for i in range(8))
    rows = [(1, None), (2, ""), (3, p), (4, "own\n" + p + "\nlast"), (5, "short"), (6, "short"), (None, "own words\n" + p), (7, p), (7, p), (8, "a b c d\n" * 40)]
    check(spark, rows, 50)


def test_copies_that_overlap_themselves_keep_one(spark):
    line = " ".join(["word"] * 60)
    got = lines.dedup_lines(spark.createDataFrame([(1, "\n".join([line] * 5))], "doc_id long, text string")).first()
    assert got.text == line and got.lines_deleted == 4


def test_runs_longer_than_64_lines_and_a_giant_document(spark):
    rng = random.Random(5)
    shared = [f"line {i} of a run" for i in range(150)]
    own = lambda n: [f"own {rng.random()}" for _ in range(n)]
    giant = own(400) + shared + own(300) + shared[20:110] + own(5)
    rows = [(1, "\n".join(own(3) + shared[:90] + own(2))), (2, "\n".join(giant)), (3, "\n".join(shared)), (4, "\n".join(shared[40:] + own(1) + shared[:70])), (5, "\n".join(own(900)))]
    check(spark, rows, 50)
    check(spark, rows, 300)


def test_suffix_array_equals_sorting(spark):
    rng = random.Random(7)
    docs = [[rng.choice("abcd") for _ in range(rng.randint(1, 40))] for _ in range(12)]
    docs += [docs[0], docs[1][:20], ["a"] * 37]
    df = spark.createDataFrame([(i, "\n".join(d)) for i, d in enumerate(docs)], "doc_id long, text string")
    places = lines.islands(df, "doc_id", "text", 1)
    levels, last = lines.suffix_ranks(places)
    got = places.drop("rank", "left").join(last, "p").collect()
    line = {r["rank"]: docs[r.id][r.k] for r in places.collect()}
    code = {x: n for n, x in line.items()}  # lines in the order of their ranks
    suffix = lambda r: [code[x] for x in docs[r.id][r.k : r.k + r.left]]
    assert all(r.left == len(docs[r.id]) - r.k for r in got)
    ordered = sorted(got, key=lambda r: r["rank"])
    assert len(levels) > 6
    for x, y in zip(ordered, ordered[1:]):
        assert suffix(x) <= suffix(y) and (x["rank"] == y["rank"]) == (suffix(x) == suffix(y))
    for j, t in enumerate(levels):
        of = {r.p: r["rank"] for r in t.collect()}
        names = {}
        for r in got:
            if r.left >= 1 << j:
                assert names.setdefault(tuple(suffix(r)[: 1 << j]), of[r.p]) == of[r.p]
        assert len(set(names.values())) == len(names)


def test_clashing_names_and_ties(spark):
    p = "\n".join(f"line {i} of a passage that is shared" for i in range(8))
    rows = [(1, p, 5, 6, "r", 0), (1, "x\n" + p, 5, 6, "r", 0), (2, p, 7, 8, "r", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lines_in int, _ld_id int, runs string, id int")
    got = lines.dedup_lines(df)
    assert got.columns == ["doc_id", "text", "_ld_id", "runs", "id", "lines_in", "lines_deleted"]
    out = got.collect()
    assert sum(r.text.count("passage") for r in out) == 8 and [r.text for r in out if r.doc_id == 2] == [""]
    assert lines.dedup_lines(df, stats=False).columns == df.columns


def test_empty_table(spark):
    assert lines.dedup_lines(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_no_python_in_the_plan(spark):
    df = lines.dedup_lines(spark.createDataFrame([(1, "a")], "doc_id long, text string"))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Cartesian" not in plan
