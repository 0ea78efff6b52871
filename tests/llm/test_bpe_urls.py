import hashlib
import random

from prepscope import _tokenizer_assets as P
import pytest
import regex

from prepscope.llm import bpe, urls

PATH = P.path("byte_bpe_50k.tiktoken")
ENC = bpe.encoding(PATH, P.PATTERN)


def brute(text):
    """Merges by rank, one regex match at a time."""
    ranks, out = bpe.load_ranks(PATH), []
    for m in regex.findall(P.PATTERN, text):
        parts = [bytes([b]) for b in m.encode()]
        while len(parts) > 1:
            best = min(range(len(parts) - 1), key=lambda i: ranks.get(parts[i] + parts[i + 1], 1 << 30))
            if parts[best] + parts[best + 1] not in ranks:
                break
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        out += [ranks[p] for p in parts]
    return out


TEXTS = ["", "Hello world's  end\n\n  x", "naïve café 日本語 😀😀", "<|endoftext|> is text", "a" * 300, " \t\n \n", "1234567 89", "it'S don't'll", "\x1c\x1f\x85x y\u3000z"]


@pytest.mark.parametrize("text", TEXTS)
def test_ids_equal_merging_by_rank(text):
    ids = bpe.encode(ENC, text)
    assert ids == brute(text)
    assert bpe.decode(ENC, ids) == text.encode()


def test_pieces_change_nothing():
    rng = random.Random(4)
    for _ in range(200):
        text = "".join(rng.choice(["a", "b'", "'s", " ", "  ", "\n", "\n\n ", "1", "é", "日", ".", "\x85", "\x1f", "\u3000", "😀"]) for _ in range(rng.randrange(300)))
        assert bpe.encode(ENC, text, size=7) == ENC.encode_ordinary(text)
        assert "".join(bpe.pieces(text, 7)) == text


def test_tables(spark):
    df = spark.createDataFrame([(1, "hi there"), (1, "hi there"), (2, None), (3, ""), (None, "x " * 100_000)], "doc_id long, text string").selectExpr("*", "1 as ids")
    got = {r.doc_id: r for r in bpe.round_trip(df, PATH, P.PATTERN).collect()}
    assert got[2].n_tokens == 0 and got[2].ids_sha256 == hashlib.sha256(b"").hexdigest() == got[3].decoded_sha256
    assert got[1].ids_sha256 == hashlib.sha256(" ".join(map(str, ENC.encode_ordinary("hi there"))).encode()).hexdigest()
    assert got[None].decoded_sha256 == hashlib.sha256(b"x " * 100_000).hexdigest()
    back = {r.doc_id: bytes(r.data) for r in bpe.decode_table(bpe.encode_table(df, PATH, P.PATTERN), PATH, P.PATTERN).collect()}
    assert back[1] == b"hi there" and back[2] == b""
    assert bpe.round_trip(df.where("false"), PATH, P.PATTERN).count() == 0


def brute_rule(host, path):
    fit = [(len(h + p), h + p, a) for h, p, a in urls.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fit)[1:] if fit else None


URLS = ["http://WWW.Example.NET/en/a?x#y", "https://example.com/de/", "https://a.b.org/fr/x", "net", "http://net/", "http://net", "x://notnet/", "http://free-bets.example.com/win", "http://a.com/casino", "http://a.com/casinos", "http://a.com/Free/bets?free", "http://a.com/free/free", "://", None, "", "http://example.net:80/en/", "http://u@example.net/en/?a://b", "a://b://c", "HTTP://EXAMPLE.NET/EN/", "http://x.com/éfree/bet"]


@pytest.mark.parametrize("url", URLS)
def test_rules(url):
    host, path = urls.split_url(url)
    assert urls.RuleBook().find(host, path) == brute_rule(host, path)


def test_judge(spark):
    df = spark.createDataFrame(list(enumerate(URLS)) + [(0, URLS[0]), (None, None)], "page_id long, url string").selectExpr("*", "'z' as host")
    got = {r.page_id: r for r in urls.judge(df).collect()}
    by = {u: got[i] for i, u in enumerate(URLS)}
    assert (by[URLS[0]].host, by[URLS[0]].path, by[URLS[0]].rule, by[URLS[0]].verdict) == ("www.example.net", "/en/a", "example.net/en/", "allow")
    assert by["http://net/"].verdict == "block" and by["http://net"].rule is None
    assert by["http://a.com/casino"].verdict == "block" and by["http://a.com/casinos"].verdict == "block"
    assert by["http://a.com/Free/bets?free"].verdict == "block" and by["http://a.com/free/free"].verdict == "allow"
    assert (by[None].host, by[None].path, by[None].rule, by[None].verdict) == ("", "", None, "allow")
    assert by["http://x.com/éfree/bet"].soft_hits == 1
    assert urls.judge(df).count() == len(URLS) + 2
    assert urls.judge(df.where("false")).count() == 0


def brute_points(url):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in url or "")
    words = "".join(c if c.isalnum() else " " for c in low).split(" ")
    vocabulary = urls.read_vocabulary(urls.VOCABULARY)
    return {vocabulary[w][0]: vocabulary[w][1] for w in words if w in vocabulary}


def test_points_equal_brute_force():
    import random

    rng = random.Random(6)
    terms = list(urls.read_vocabulary(urls.VOCABULARY))
    found = urls.automaton(urls.read_vocabulary(urls.VOCABULARY))
    assert len({p for _, p in urls.read_vocabulary(urls.VOCABULARY).values()}) >= 4
    for n in range(300):
        url = "http://" + "".join(rng.choice([*rng.sample(terms, 3), "x", "é", "7", "-", "/", "_", ".", "S"]) for _ in range(rng.randrange(40_000 if n == 0 else 12)))
        assert urls.hits(found, url) == brute_points(url)


def test_verdicts_by_weight(spark):
    rows = {"http://a.com/bet/bets": "allow", "http://a.com/bet/poker": "block", "http://a.com/win/free": "allow", "http://a.com/win/free/cheap": "block", "http://a.com/porn": "block", "http://a.com/unbet/pokerface": "allow"}
    df = spark.createDataFrame(list(enumerate(rows)), "page_id long, url string")
    assert {r.page_id: r.verdict for r in urls.judge(df).collect()} == dict(enumerate(rows.values()))
    own = urls.judge(df, vocabulary="topic 10: unbet\ntopic 3: win").collect()
    assert [r.points for r in sorted(own)] == [0, 0, 3, 3, 0, 10]
