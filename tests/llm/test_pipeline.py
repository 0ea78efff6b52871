import random

import pytest

import corpus_pipeline
from prepscope.llm import minhash


@pytest.fixture(scope="module")
def sf_dir(spark, tmp_path_factory):
    """Documents with planted cases, and labels."""
    d = str(tmp_path_factory.mktemp("sf"))
    rng = random.Random(8)
    vocab = {x: ["".join(rng.choice(a) + rng.choice("aeiou") for _ in range(rng.randint(1, 3))) for _ in range(700)] for x, a in (("aa", "bcdfg"), ("bb", "klmnp"))}
    docs, labels = [], []

    def add(text, toxic=None, lang="aa", source=None):
        docs.append((len(docs), text, lang, source or f"s{len(docs) % 7}", len(text or "")))
        if toxic is not None:
            labels.append((len(docs) - 1, 1, toxic))
        return len(docs) - 1

    line = lambda x, n: " ".join(rng.choice(vocab[x]) for _ in range(n))
    clean = [add("\n".join(line(x, 30) for _ in range(4)), 0, x) for _ in range(80) for x in ("aa", "bb")]
    toxic = [add(line("aa", 40) + " vexomo stupid idiot vexomo " + line("aa", 30), 1) for _ in range(60)]
    no_words = [add(None), add(""), add("12345 !!! 678")]
    passage = "\n".join(line("bb", 30) for _ in range(2))
    with_passage = [add("\n".join([line("bb", 40), passage, line("bb", 40)]), 0, "bb") for _ in range(5)]
    short = line("aa", 20)
    exact = [add(short) for _ in range(4)]
    full = docs[clean[0]][1]
    copy = add(full)
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").repartition(3).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    return d, dict(clean=clean, toxic=toxic, no_words=no_words, with_passage=with_passage, passage=passage, exact=exact, copy=copy, docs=docs)


def test_stages_act_on_planted_cases(spark, sf_dir):
    d, p = sf_dir
    docs = spark.read.parquet(f"{d}/documents.parquet")
    columns = docs.columns
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.staged(stage(spark, docs, d), name)
        assert docs.columns == columns
        kept[name] = {r.doc_id: r.text for r in docs.collect()}
    assert not set(p["toxic"]) & set(kept["toxicity"])
    assert set(p["clean"]) | set(p["no_words"]) <= set(kept["toxicity"])
    assert not set(p["no_words"]) & set(kept["language_id"])
    assert set(p["clean"]) | set(p["exact"]) <= set(kept["language_id"])
    texts = kept["line_dedup"]
    assert [p["passage"] in texts[i] for i in p["with_passage"]] == [True] + [False] * 4
    assert texts[p["copy"]] == "" and all(texts[i] == p["docs"][i][1] for i in p["clean"])
    # one document of each group of near copies, by brute force over the texts that reach the stage
    sets, lowest = {i: minhash.shingles(t) for i, t in texts.items()}, {i: i for i in texts}
    for i in texts:
        for j in texts:
            if i < j and lowest[i] != lowest[j] and minhash.jaccard(sets[i], sets[j]) >= 0.8:
                a, b = sorted((lowest[i], lowest[j]))
                lowest = {k: a if v == b else v for k, v in lowest.items()}
    assert set(kept["near_dedup"]) == set(lowest.values())
    assert set(kept["near_dedup"]) & set(p["exact"]) == {p["exact"][0]}
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, d).collect()
    assert {r.doc_id for r in packed} == set(kept["near_dedup"])


def test_stages_keep_other_columns_and_bear_odd_rows(spark, sf_dir, tmp_path):
    """Clashing names, null and repeated ids, repeated rows, ties, a very long text, nulls in every column."""
    d, p = sf_dir
    rng = random.Random(9)
    full = spark.read.parquet(f"{d}/documents.parquet")
    long = "\n".join(" ".join(rng.choice(p["docs"][0][1].split()) for _ in range(30)) for _ in range(3000))
    odd = [(None, p["docs"][2][1] + " own", "aa", None, None), (5000, long, "aa", "s", 1), (5000, long, "aa", "s", 1), (5001, long, None, None, None), (5002, p["docs"][4][1], "aa", "s", 1), (5002, p["docs"][6][1] + " more of it", "aa", "s", 1), (None, None, None, None, None)]
    names = ["_id", "_key", "_void", "_nth", "_toxicity", "_language", "_sure", "_evidence", "_Key", "lines_in", "lines_deleted", "node", "fp", "bands", "root"]
    docs = full.unionAll(spark.createDataFrame(odd, full.schema)).selectExpr("*", *(f"77 AS `{n}`" for n in names if n != "_Key"))
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.staged(stage(spark, docs, d), name)
        assert docs.columns == columns
    rows = docs.collect()
    assert all(r[n] == 77 for r in rows for n in names if n != "_Key")
    ids = [r.doc_id for r in rows]
    assert None in ids and ids.count(5000) == 1 and 5001 not in ids and all(r.text for r in rows if r.doc_id is None)
    assert {r.doc_id for r in corpus_pipeline.STAGES[-1][1](spark, docs, d).collect()} == set(ids)


def test_run(spark, sf_dir):
    d, p = sf_dir
    got = corpus_pipeline.run(spark, d)
    ids = {r.doc_id for r in got.collect()}
    assert set(p["clean"]) <= ids and not ids & set(p["toxic"])
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "language_id", "line_dedup", "near_dedup", "best_fit_packing"]


def test_empty(spark, tmp_path):
    for name, schema in (("documents", "doc_id long, text string, lang string, source string, n_chars long"), ("labels", "doc_id long, quality int, toxic int")):
        spark.createDataFrame([], schema).write.parquet(f"{tmp_path}/{name}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
