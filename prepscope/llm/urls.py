"""URL filter: host and path rules, and a weighted vocabulary searched by Aho-Corasick.

A rule names a host suffix and a path prefix; it fits the host itself and its subdomains if the path starts with
its path.  The longest fitting rule (host and path characters together) decides.  Without a rule the vocabulary decides.  Each term has a
weight in points: a strict term has ``LIMIT`` points and rejects alone, a soft one has fewer, so that several different ones are needed.  The points of
the different terms found are added up; a repeated term counts once, and so do the forms of one word (bet, bets).  A term counts only between
boundaries: the characters beside it are no letters or digits.  The lower-cased url is searched whole, once.

The vocabulary is a parameter: a dictionary, or a text of lines ``topic points: words`` (``read_vocabulary``).  The one given here
was put together for this module, by topic; points follow how often a word stands in urls of no such topic.

Defined results: a null url, or one without ``://``, has empty host and path and no rule; its verdict is the
vocabulary's (null: allow).  Very long urls are searched whole.  Repeated rows each get a row; an empty table gives an empty result; other columns are ignored,
whatever their names.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cached, map_rows

#: Points from which a url is rejected.
LIMIT = 10

VOCABULARY = """
adult 10: porn porno pornography pornstar hentai camgirl sexcam sexchat sextube blowjob gangbang xxx xnxx
adult 6: sex nude naked erotic erotica milf fetish escort stripper nsfw upskirt
adult 5: adult adultery sexy webcam hookup lingerie
adult 4: cam dating singles amateur
gambling 10: casino sportsbook
gambling 6: gambling betting bet wager roulette blackjack poker slot jackpot baccarat
gambling 5: bingo lottery lotto odds
gambling 4: bonus win winner prize spin
pharmacy 10: viagra cialis levitra
pharmacy 6: pill tramadol xanax steroid
pharmacy 5: pharmacy painkiller
pharmacy 4: rx diet
money 10: moneymule
money 6: payday forex
money 5: loan
money 4: cash credit earn rich crypto
piracy 10: warez keygen
piracy 6: torrent nulled crack
piracy 5: serial cracked pirate
piracy 4: download mp3
abuse 10: malware spyware phish
abuse 6: spam popunder adserver clickbait
abuse 5: popup tracker track ad scam
abuse 4: farm backlink affiliate promo cheap free discount deal
"""


def read_vocabulary(text: str) -> dict[str, tuple[str, int]]:
    """term -> (word, points) from lines ``topic points: words``; a word's plural is the same word."""
    out: dict[str, tuple[str, int]] = {}
    for line in text.strip().splitlines():
        head, _, words = line.partition(":")
        points = int(head.split()[-1])
        for w in words.lower().split():
            for term in (w, w + "s"):
                if term not in out or term == w:
                    out[term] = w, points
    return out


#: (host, path, action)
RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]

_UPPER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
_URL = re.compile(r"[^/?#]*")
_PATH = re.compile(r"[^?#]*")


def split_url(url: str | None) -> tuple[str, str]:
    at = -1 if url is None else url.find("://")
    if at < 0:
        return "", ""
    host = _URL.match(url, at + 3)
    return host[0].translate(_UPPER), _PATH.match(url, host.end())[0]


class RuleBook:
    """Rules by host; the suffixes of a host are looked up, so cost does not grow with the number of rules."""

    def __init__(self, rules=RULES):
        self.by_host: dict[str, list[tuple[str, str]]] = {}
        for host, path, action in rules:
            self.by_host.setdefault(host, []).append((path, action))

    def find(self, host: str, path: str) -> tuple[str, str] | None:
        """(rule, action) of the longest rule that fits."""
        best = None
        parts = host.split(".") if host else []
        for i in range(len(parts)):
            suffix = ".".join(parts[i:])
            for prefix, action in self.by_host.get(suffix, ()):
                if path.startswith(prefix) and (best is None or len(suffix + prefix) > len(best[0])):
                    best = suffix + prefix, action
        return best


def automaton(terms: dict[str, tuple[str, int]]):
    import ahocorasick

    a = ahocorasick.Automaton()
    for term, (word, points) in terms.items():
        a.add_word(term, (len(term), word, points))
    a.make_automaton()
    return a


def hits(found, url: str | None) -> dict[str, int]:
    """Points of the different words between boundaries."""
    low, out = (url or "").translate(_UPPER), {}
    for end, (n, word, points) in found.iter(low):
        start = end + 1 - n
        if not ((start and low[start - 1].isalnum()) or (end + 1 < len(low) and low[end + 1].isalnum())):
            out[word] = points
    return out


def judge(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", vocabulary: str = VOCABULARY, limit: int = LIMIT, rules=tuple(RULES)) -> DataFrame:
    """(id_col, host, path, rule, verdict, strict_hits, soft_hits, points)"""
    kind = pages.schema[id_col].dataType.simpleString()

    def fn(i, urls):
        found = cached(("urls", vocabulary), lambda: automaton(read_vocabulary(vocabulary)))
        book = RuleBook(rules)
        out = {"_id": i, "host": [], "path": [], "rule": [], "verdict": [], "strict_hits": [], "soft_hits": [], "points": []}
        for url in urls:
            host, path = split_url(url)
            rule = book.find(host, path)
            points = hits(found, url).values()
            out["host"].append(host)
            out["path"].append(path)
            out["rule"].append(rule and rule[0])
            out["verdict"].append(rule[1] if rule else "block" if sum(points) >= limit else "allow")
            out["strict_hits"].append(sum(x >= limit for x in points))
            out["soft_hits"].append(sum(x < limit for x in points))
            out["points"].append(sum(points))
        return out

    src = pages.select(F.col(id_col).alias("_id"), F.col(url_col).alias("_url"))
    return map_rows(src, ["_id", "_url"], f"_id {kind}, host string, path string, rule string, verdict string, strict_hits int, soft_hits int, points int", fn).withColumnRenamed("_id", id_col)


def oracle() -> str:
    """The same in DuckDB: every word of the vocabulary by a pattern of its own."""
    forms: dict[str, tuple[int, list[str]]] = {}
    for term, (word, points) in read_vocabulary(VOCABULARY).items():
        forms.setdefault(word, (points, []))[1].append(re.escape(term))
    one = lambda terms: f"regexp_matches(low, '(^|[^\\p{{L}}\\p{{N}}])({'|'.join(terms)})($|[^\\p{{L}}\\p{{N}}])')"
    found = " union all ".join(f"select low, {points} p from lows where {one(terms)}" for points, terms in forms.values())
    fits = lambda h, p: f"((host = '{h}' or ends_with(host, '.{h}')) and starts_with(path, '{p}'))"
    best = sorted(RULES, key=lambda r: -len(r[0] + r[1]))
    rule = "case " + " ".join(f"when {fits(h, p)} then '{h}{p}'" for h, p, _ in best) + " end"
    action = "case rule " + " ".join(f"when '{h}{p}' then '{a}'" for h, p, a in best) + " end"
    return f"""
with a as (select page_id, translate(coalesce(url, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') low,
    case when instr(url, '://') > 0 then substr(url, instr(url, '://') + 3) else '' end rest from pages),
b as (select *, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') host,
    regexp_extract(substr(rest, length(regexp_extract(rest, '^[^/?#]*')) + 1), '^[^?#]*') path from a),
lows as (select distinct low from a),
w as (select low, count(*) filter (p >= {LIMIT}) strict, count(*) filter (p < {LIMIT}) soft, sum(p) points from ({found}) group by low),
c as (select *, {rule} rule from b left join w using (low))
select page_id, host, path, rule, case when rule is not null then {action} when points >= {LIMIT} then 'block' else 'allow' end verdict,
    coalesce(strict, 0)::int strict_hits, coalesce(soft, 0)::int soft_hits, coalesce(points, 0)::int points from c"""
