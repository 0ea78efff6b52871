import itertools
import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from prepscope.llm import langid, packing, toxicity
from prepscope.llm.common import crc_remainder

WORDS = {
    "en": "the house and water with from that this have which there people their would about through".split(),
    "de": "der haus und wasser mit von dass dieses haben welche leute würden über durch zwischen straße".split(),
    "ru": "дом вода люди этот который через между время жизнь работа слово место".split(),
    "el": "σπίτι νερό άνθρωπος αυτός μέσα χρόνος ζωή δουλειά λέξη".split(),
}


def text(rng, lang, n):
    return " ".join(rng.choice(WORDS[lang]) for _ in range(n))


@pytest.fixture(scope="module")
def lang_docs(spark):
    rng = random.Random(1)
    rows = [(i, text(rng, x, rng.randrange(5, 60)), x, "s") for i, x in enumerate(sorted(WORDS) * 40)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, score string")


@pytest.fixture(scope="module")
def lang_model(lang_docs):
    return langid.fit(lang_docs, crc_remainder("doc_id", 4) != 2)


def test_held_out_languages(lang_docs, lang_model):
    got = langid.label(lang_docs, lang_model).join(lang_docs.drop("score"), "doc_id").where(crc_remainder("doc_id", 4) == 2)
    right, n = got.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double")), F.count("*")).first()
    assert n > 20 and right >= 0.98


def test_spans_of_mixed_text(lang_model):
    rng = random.Random(2)
    t = text(rng, "en", 30) + ". " + text(rng, "de", 30) + "; " + text(rng, "ru", 10)
    lead, score, spans = langid.predict(lang_model, t, spans=True)
    assert [s[2] for s in spans] == ["en", "de", "ru"]
    assert lead in ("en", "de") and 0.2 < score < 0.8
    assert t[spans[1][0] : spans[1][1]].split()[0] in WORDS["de"]


@pytest.mark.parametrize("t", [None, "", "123 !? 456", "   ", "́"])
def test_no_letters_is_und(lang_model, t):
    assert langid.predict(lang_model, t)[:2] == ("und", 0.0)


def test_path_equals_brute_force():
    rng = np.random.default_rng(0)
    for _ in range(300):
        s = rng.normal(0, 3, (rng.integers(1, 7), rng.integers(1, 4))).round(1)
        p = float(rng.integers(1, 6))
        worth = lambda path: sum(s[i, a] for i, a in enumerate(path)) - p * sum(a != b for a, b in zip(path, path[1:]))
        best = max(worth(x) for x in itertools.product(range(s.shape[1]), repeat=len(s)))
        assert worth(list(langid.best_path(s, p))) == pytest.approx(best)


def brute_language(model, text):
    """Scores gram by gram, and all paths' best by plain dynamic programming."""
    words = re.findall(r"[^\W\d_]+", text.lower())
    table = []
    for w in words:
        s = np.zeros(len(model.langs))
        for i in range(len(w)):
            g = ord(w[i])
            for j in (1, 2, 3):
                back = ord(w[i - j]) if i >= j else 0
                g = (g * 0x01000193 + back * 0x9E3779B1 + j) % 2**32
                if j >= 2:
                    h = (g ^ (g >> 15)) * 0x85EBCA77 % 2**32 >> 16
                    s = s + 0.5 * (model.three if j == 2 else model.four)[h].astype(float)
        script = next((n for n, (_, rs) in enumerate(langid.SCRIPTS, 1) if any(a <= ord(w[0]) <= b for a, b in rs)), langid.OTHER)
        allowed = model.scripts[script]
        table.append(np.where(allowed, s, s - 1000) if allowed.any() else s)
    best = {x: (table[0][x], [x]) for x in range(len(model.langs))}
    for row in table[1:]:
        best = {x: max(((v - langid.PENALTY * (y != x) + row[x], path + [x]) for y, (v, path) in best.items()), key=lambda p: p[0]) for x in best}
    path = max(best.values(), key=lambda p: p[0])[1]
    letters = Counter()
    for w, x in zip(words, path):
        letters[x] += len(w)
    return model.langs[max(sorted(letters), key=lambda x: letters[x])]


def test_languages_equal_brute_force(lang_model):
    rng = random.Random(11)
    for _ in range(40):
        t = " ".join(text(rng, rng.choice(sorted(WORDS)), rng.randint(1, 12)) for _ in range(rng.randint(1, 3)))
        assert langid.predict(lang_model, t)[0] == brute_language(lang_model, t)


def test_samples_are_those_of_the_smallest_hashes(spark, lang_docs):
    got = langid.fit(lang_docs, F.lit(True), per_lang=3)
    rows = lang_docs.select("lang", "text", F.xxhash64("doc_id").alias("h")).collect()
    counts = {x: [np.zeros(n, dtype=np.int64) for n in (langid.BUCKETS, langid.BUCKETS, 64)] for x in WORDS}
    for x in WORDS:
        for r in sorted((r for r in rows if r.lang == x), key=lambda r: r.h)[:3]:
            w = langid.Words(r.text)
            for total, part in zip(counts[x], (w.three, w.four, w.script)):
                total += np.bincount(part, minlength=len(total))
    want = langid.Model.fit(counts)
    assert got.langs == want.langs and (got.three == want.three).all() and (got.four == want.four).all() and (got.scripts == want.scripts).all()


def test_language_edges(spark, lang_docs, lang_model):
    rows = [(1, None), (1, None), (None, "the house " * 50_000), (2, "")]
    got = langid.label(spark.createDataFrame(rows, "doc_id long, text string"), lang_model, spans=True).collect()
    assert sorted((str(r.doc_id), r.lang_pred) for r in got) == [("1", "und"), ("1", "und"), ("2", "und"), ("None", "en")]
    empty = langid.fit(lang_docs.where("false"), F.lit(True))
    assert langid.predict(empty, "the house")[0] == "und"
    assert langid.label(lang_docs.where("false"), lang_model).count() == 0


# ---- packing


def check_packing(rows, got, capacity):
    """rows (id, size, source, cluster)"""
    size = Counter()
    for i, n, *_ in rows:
        size[i] += n
    assert Counter({k: v for k, v in size.items() if v}) == Counter({k: v for k, v in Counter({i: sum(r.n_tokens for r in got if r.doc_id == i) for i in size}).items() if v})
    bins = {}
    for r in got:
        assert (r.bin_id is None) == (r.n_tokens == 0)
        if r.bin_id is not None:
            bins.setdefault(r.bin_id, []).append(r)
    for own in bins.values():
        own.sort(key=lambda r: r.bin_offset)
        at = 0
        for r in own:
            assert r.bin_offset == at
            at += r.n_tokens
        assert at <= capacity
        for key in ("source", "cluster"):
            seen = [r[key] for r in own if r[key] is not None]
            assert len(seen) == len(set(seen))
    return bins


def brute_best_fit(rows, capacity):
    """The same order of documents, each into the tightest compatible bin by looking at all."""
    bins = []
    for size, n, source, cluster in sorted(((s % capacity, n, a, c) for n, (_, s, a, c) in enumerate(rows) if s % capacity), key=lambda r: (-r[0], r[1])):
        fit = [(b[0], k) for k, b in enumerate(bins) if b[0] >= size and (source is None or source not in b[1]) and (cluster is None or cluster not in b[2])]
        k = min(fit)[1] if fit else None
        if k is None:
            bins.append([capacity, set(), set()])
            k = len(bins) - 1
        bins[k][0] -= size
        bins[k][1].add(source)
        bins[k][2].add(cluster)
        yield n, size, capacity - bins[k][0] - size


def test_shard_equals_brute_force_best_fit():
    rng = random.Random(6)
    for _ in range(40):
        rows = sorted(((i, rng.randint(1, 250), rng.choice(["a", "a", "b", "c", None]), rng.randrange(25)) for i in range(120)), key=lambda r: -r[1])
        got = [(n, size, offset) for n, piece, b, offset, size in packing.pack_shard(rows, 100) if size < 100]
        assert got == list(brute_best_fit(rows, 100))


def test_pack_table(spark):
    rng = random.Random(7)
    rows = [(i, "x" * (4 * rng.randint(0, 130)), rng.choice(["hot", "hot", "b", None])) for i in range(400)] + [(1000, None, "b"), (1001, "y" * 4000, "b"), (1002, "z" * 40, "b"), (1003, "z" * 40, "c"), (1003, "z" * 40, "c")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("size", F.lit("q"))
    got = packing.pack(df, capacity=100, shard=50).collect()
    bins = check_packing([(i, -(-len((t or "").encode()) // 4), s, None) for i, t, s in rows], got, 100)
    assert len(bins) < 400
    assert packing.pack(df.where("false")).count() == 0


# ---- toxicity


def tox_tables(spark, n=900, seed=1):
    rng = random.Random(seed)
    vocab = ["".join(rng.choice("bcdfgklmnprst") + rng.choice("aeiou") for _ in range(rng.randint(1, 3))) for _ in range(400)]
    bad = ["zorvex", "zorvexin", "quimble", "idiot", "stupid"]
    docs, labels = [], []
    for i in range(n):
        toxic = i % 6 == 0
        w = [rng.choice(vocab) for _ in range(rng.randint(20, 120))]
        if toxic:
            for _ in range(max(2, len(w) // 20)):
                w[rng.randrange(len(w))] = rng.choice(bad)
        docs.append((i, " ".join(w)))
        if i % 4:
            labels.append((i, int(toxic)))
    return spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")


def test_held_out_toxicity(spark):
    docs, labels = tox_tables(spark)
    model = toxicity.fit(docs, labels, crc_remainder("id", 3) != 1)
    got = toxicity.score(docs, model).where(crc_remainder("doc_id", 3) == 1).collect()
    assert len(got) > 200
    wrong = [r for r in got if (r.score >= 0.7) != (r.doc_id % 6 == 0)]
    assert len(wrong) <= 0.02 * len(got)
    assert model.label_model.accuracies()[model.label_model.rates[:, 1, toxicity.TOXIC] > 0.3].min() > 0.8


def test_label_model_recovers_accuracies():
    rng = np.random.default_rng(3)
    y = rng.random(4000) < 0.3
    right = [0.9, 0.8, 0.7, 0.85]
    v = np.stack([np.where(rng.random(4000) < 0.2, toxicity.ABSTAIN, np.where((rng.random(4000) < a) == y, toxicity.TOXIC, toxicity.CLEAN)) for a in right], axis=1)
    m = toxicity.LabelModel(0.3).fit(v)
    assert np.abs(m.accuracies() - right).max() < 0.08
    assert ((m.posterior(v) > 0.5) == y).mean() > 0.88
    double = toxicity.LabelModel(0.3).fit(np.concatenate([v, v[:, :1], v[:, :1]], axis=1))
    assert double.share[0] < 0.6 < double.share[1]  # copies of one voter count as fewer


def test_patterns_with_counts_equal_repeated_votes():
    rng = np.random.default_rng(4)
    v = rng.integers(0, 3, (3000, 5)).astype(np.int8)
    v[:1000, :3] = toxicity.TOXIC
    patterns, n = np.unique(v, axis=0, return_counts=True)
    a, b = toxicity.LabelModel(0.3).fit(v), toxicity.LabelModel(0.3).fit(patterns, n)
    assert np.allclose(a.rates, b.rates) and np.allclose(a.share, b.share) and np.allclose(a.posterior(patterns), b.posterior(patterns))


def test_posteriors_of_unlabelled_texts_need_no_labels(spark):
    """Labels choose the lexicons only: texts whose labels are hidden from the fit get posteriors that agree with them."""
    docs, labels = tox_tables(spark)
    few = labels.where("doc_id < 400")
    model = toxicity.fit(docs, few, F.lit(True))
    texts = {r.doc_id: r.text for r in docs.collect() if r.doc_id >= 400}
    got = [model.terms.features(t) for t in texts.values()]
    hits, plain = [h for h, _ in got], np.array([p for _, p in got])
    known = [model.terms.features(r.text) for r in docs.join(few, "doc_id").collect()]
    y = np.array([r.toxic for r in docs.join(few, "doc_id").collect()])
    v = toxicity.votes(hits, plain, model.n, toxicity.density_cut(np.array([p for _, p in known]), y))
    right = (model.label_model.posterior(v) > 0.5) == np.array([i % 6 == 0 for i in texts])
    assert right.mean() > 0.97
    assert v.shape[1] == model.label_model.rates.shape[0]  # no voter beyond those that look at texts


def brute_score(model, text):
    """The classifier's score, word by word."""
    words = re.findall(r"[^\W\d_]+", (text or "").lower())
    terms = list(model.terms.index)
    hit = lambda w, t: w == t[1:] if t[0] == " " else w.startswith(t)
    any_hit = [w for w in words if any(hit(w, t) for t in terms)]
    n, kinds, insults, size = len(any_hit), len(set(any_hit)), sum(w in toxicity.INSULTS for w in words), max(len(words), 1)
    shouts, bangs, masked = (len(re.findall(p, text or "")) for p in (r"\b[A-Z]{4,}\b", r"!{3,}", r"\b[a-zA-Z]+[*@#$]{2,}[a-zA-Z]*\b"))
    x = [math.log1p(sum(hit(w, t) for w in words)) for t in terms]
    x += [math.log1p(n), math.log1p(kinds), min(5, 200 * n / size), math.log1p(insults), min(5, 200 * insults / size), *(min(1, 20 * c / size) for c in (shouts, bangs, masked)), 1]
    return 1 / (1 + math.exp(-max(-30, min(30, sum(a * b for a, b in zip(x, model.weights))))))


def test_scores_equal_brute_force(spark):
    docs, labels = tox_tables(spark, 300)
    model = toxicity.fit(docs, labels, F.lit(True))
    extra = spark.createDataFrame([(1000, None), (1001, ""), (1002, "IDIOT!!! f**k STUPID quimbles"), (1003, "zorvex " * 5000)], "doc_id long, text string")
    both = docs.unionAll(extra)
    text = {r.doc_id: r.text for r in both.collect()}
    for r in toxicity.score(both, model).collect():
        assert r.score == pytest.approx(brute_score(model, text[r.doc_id]), abs=1e-9)


def test_toxicity_edges(spark):
    docs, labels = tox_tables(spark, 60)
    none = toxicity.fit(docs, labels.where("false"), F.lit(True))
    assert none.score("you are a stupid worthless idiot moron scum") >= 0.7 > none.score("a nice day") and 0 <= none.score(None) < 0.1
    model = toxicity.fit(docs, labels.unionByName(spark.createDataFrame([(None, 1), (3, None), (10**6, 1), (1, 0)], labels.schema)), F.lit(True))
    rows = spark.createDataFrame([(None, None), (1, ""), (1, ""), (2, "stupid " * 100_000)], "doc_id long, text string").withColumn("score", F.lit("x"))
    got = toxicity.score(rows, model).collect()
    assert len(got) == 4 and all(0 <= r.score <= 1 for r in got)
    assert toxicity.score(docs.where("false"), model).count() == 0
