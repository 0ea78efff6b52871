import hashlib
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from prepscope.llm import winnow


def brute_positions(text, k, w):
    """Winnowing by definition, on hashes taken one gram at a time."""
    n = len(text)
    if not n:
        return []
    k = min(k, n)
    h = [int(winnow._grams(winnow.codes(text[i : i + k]), k)[0] >> np.uint64(32)) for i in range(n - k + 1)]
    w = min(w, len(h))
    out = []
    for s in range(len(h) - w + 1):
        low = min(h[s : s + w])
        at = max(i for i in range(s, s + w) if h[i] == low)
        if not out or out[-1] != (low, at):
            out.append((low, at))
    return out


@settings(max_examples=60, deadline=None)
@given(st.text(alphabet="abé日\U0001f600 ", max_size=90), st.integers(1, 9), st.integers(1, 9))
def test_equals_definition(text, k, w):
    h, p = winnow.winnow(text, k, w)
    assert list(zip(h.tolist(), p.tolist())) == brute_positions(text, k, w)


def test_match_guarantee():
    rng = random.Random(1)
    word = lambda n: "".join(rng.choice("abcdefghij ") for _ in range(n))
    shared = word(winnow.K + winnow.WINDOW - 1)
    for _ in range(20):
        a, b = winnow.winnow(word(300) + shared + word(200))[0], winnow.winnow(word(100) + shared + word(500))[0]
        assert set(a) & set(b)


def test_guarantee_holds_at_all_lengths():
    rng = random.Random(3)
    word = lambda n: "".join(rng.choice("abcdefgh ") for _ in range(n))
    least = winnow.K + winnow.WINDOW - 1
    for n in [*range(least, 60), *range(60, 500, 37)]:
        short, more = word(n), word(rng.randint(1, 9))
        for other in (word(300) + short + word(300), short + more, more + short):
            assert set(winnow.winnow(short)[0]) & set(winnow.winnow(other)[0])


def test_short_texts_of_unequal_length_by_definition():
    rng = random.Random(4)
    for a in range(1, 41):
        for b in range(1, 41):
            base = "".join(rng.choice("abcdefgh ") for _ in range(max(a, b)))
            x, y = base[:a], base[:b]
            hx, hy = ({h for h, _ in brute_positions(t, winnow.K, winnow.WINDOW)} for t in (x, y))
            assert winnow.likeness(winnow.winnow(x)[0], winnow.winnow(y)[0]) == len(hx & hy) / len(hx | hy)
            if min(a, b) >= winnow.K + winnow.WINDOW - 1:
                assert hx & hy
    # a letter more does not change the grams of what is shared
    text = "the quick brown fox jumps over it"
    assert winnow.likeness(winnow.winnow(text)[0], winnow.winnow(text[:-3])[0]) > 0.5


def brute(rows):
    docs = sorted(((i, t or "") for i, t in rows), key=lambda r: r[0])
    out = []
    for n, (i, t) in enumerate(docs):
        nxt = docs[(n + 1) % len(docs)][1]
        cut = len(t) // 4
        new = t[: len(t) - cut] + nxt[:cut]
        (a, p), (b, q), (c, _) = (winnow.winnow(x) for x in (t, new, nxt))
        out.append((i, len(t), hashlib.sha256(new.encode()).hexdigest(), winnow.as_text(a), winnow.as_text(b), winnow.likeness(a, b), winnow.likeness(a, c), p.tolist(), q.tolist()))
    return out


@pytest.mark.parametrize("n", [1, 2, 60])
def test_table_equals_brute_force(spark, n):
    rng = random.Random(n)
    rows = [(rng.randrange(-(10**12), 10**12) if i % 3 else i, rng.choice([None, "", "short", "é" * rng.randrange(200), "".join(rng.choice("ab cd\n😀") for _ in range(rng.randrange(900)))])) for i in range(n)]
    rows = list({i: (i, t) for i, t in rows}.values())
    df = spark.createDataFrame([(i, t, "x", 1) for i, t in rows], "doc_id long, text string, part string, role int").repartition(3)
    assert sorted(tuple(r) for r in winnow.edit_check(df).collect()) == sorted(brute(rows))


def test_repeated_rows_null_ids_and_empty_table(spark):
    df = spark.createDataFrame([(1, "a" * 50), (1, "a" * 50), (None, "b" * 50), (3, None)], "doc_id long, text string")
    got = winnow.edit_check(df).collect()
    assert len(got) == 4
    assert len({r.fingerprint for r in got if r.doc_id == 1}) == 1
    assert winnow.edit_check(df.where("false")).count() == 0
    prints = {r.doc_id: r.prints for r in winnow.fingerprint_table(df).collect()}
    assert prints[3] == [] and prints[1][0].position >= 0
