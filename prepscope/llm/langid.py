"""Language spans: scripts narrow the candidates, words are scored, Viterbi labels the text.

Words are maximal runs of letters and marks.  A word's score in a language is the sum of log shares of its character
3-grams and 4-grams (with its start), by hashed counts.  The script of a word's first letter leaves
those languages that use it; if none does, all stay.  The best path over words, with a penalty for each switch, labels spans.  A constant
path is proven best, without the search, if no stretch of words gains more by leaving it than one switch costs.

Training: at most ``per_lang`` labelled documents of each language (smallest hash of the id), each read whole.

Defined results: a null text, or one without a letter, is ``und`` with score 0; so is any text if nothing was learned.
Ties go to the language that sorts first.  Repeated rows each get a row; an empty table gives an empty result.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cached, staged

BUCKETS = 1 << 16
PENALTY = 12.0
PER_LANG = 1000
#: What a gram that was never seen counts against a text, in nats.
UNSEEN = float(np.log((1e6 + 0.5 * BUCKETS) / 0.5 / BUCKETS))

# First and last code points of the scripts that narrow the candidates.
SCRIPTS = [
    ("latin", [(0x41, 0x24F), (0x1E00, 0x1EFF), (0x2C60, 0x2C7F), (0xA720, 0xA7FF), (0xFF21, 0xFF5A)]),
    ("greek", [(0x370, 0x3FF), (0x1F00, 0x1FFF)]),
    ("cyrillic", [(0x400, 0x52F), (0x1C80, 0x1C8F), (0x2DE0, 0x2DFF), (0xA640, 0xA69F)]),
    ("armenian", [(0x530, 0x58F)]),
    ("hebrew", [(0x590, 0x5FF), (0xFB1D, 0xFB4F)]),
    ("arabic", [(0x600, 0x6FF), (0x750, 0x77F), (0x8A0, 0x8FF), (0xFB50, 0xFDFF), (0xFE70, 0xFEFF)]),
    ("devanagari", [(0x900, 0x97F)]),
    ("bengali", [(0x980, 0x9FF)]),
    ("gurmukhi", [(0xA00, 0xA7F)]),
    ("gujarati", [(0xA80, 0xAFF)]),
    ("tamil", [(0xB80, 0xBFF)]),
    ("telugu", [(0xC00, 0xC7F)]),
    ("kannada", [(0xC80, 0xCFF)]),
    ("malayalam", [(0xD00, 0xD7F)]),
    ("thai", [(0xE00, 0xE7F)]),
    ("lao", [(0xE80, 0xEFF)]),
    ("georgian", [(0x10A0, 0x10FF), (0x2D00, 0x2D2F)]),
    ("ethiopic", [(0x1200, 0x139F)]),
    ("khmer", [(0x1780, 0x17FF)]),
    ("hangul", [(0x1100, 0x11FF), (0x3130, 0x318F), (0xAC00, 0xD7AF)]),
    ("kana", [(0x3040, 0x30FF), (0x31F0, 0x31FF)]),
    ("han", [(0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0xF900, 0xFAFF), (0x20000, 0x3FFFF)]),
]
OTHER = len(SCRIPTS) + 1


def char_table() -> np.ndarray:
    """For each code point: 0 no letter or mark, else its script's number; 64 is added to marks."""

    def build():
        kind = np.zeros(0x110000, dtype=np.uint8)
        for c in range(0x32000):
            g = unicodedata.category(chr(c))[0]
            if g == "L":
                kind[c] = OTHER
            elif g == "M":
                kind[c] = OTHER + 64
        for n, (_, ranges) in enumerate(SCRIPTS, 1):
            for a, b in ranges:
                part = kind[a : b + 1]
                part[part == OTHER] = n
                part[part == OTHER + 64] = n + 64
        return kind

    return cached("langid-chars", build)


class Words:
    """The words of a text and the hashed grams of their letters."""

    def __init__(self, text: str | None):
        c = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), dtype="<u4")
        kind = char_table()[np.minimum(c, 0x10FFFF)]
        on = kind > 0
        self.any_letter = bool(((kind > 0) & (kind < 64)).any())
        edge = np.diff(np.r_[False, on, False].astype(np.int8))
        self.start, self.end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        if not len(self.start):
            self.script = np.empty(0, dtype=np.uint8)
            return
        self.script = kind[self.start] & 63
        at = np.flatnonzero(on)
        length = self.end - self.start
        rank = np.arange(len(at)) - np.repeat(np.r_[0, np.cumsum(length)[:-1]], length)
        z = c[at].astype(np.uint32)
        g = z.copy()
        grams = []
        for j in (1, 2, 3):
            back = np.zeros_like(z)
            back[j:] = z[:-j] if j < len(z) else 0
            back[rank < j] = 0
            g = g * np.uint32(0x01000193) + back * np.uint32(0x9E3779B1) + np.uint32(j)
            if j >= 2:
                h = g ^ (g >> np.uint32(15))
                h = h * np.uint32(0x85EBCA77)
                grams.append((h >> np.uint32(16)).astype(np.int64))
        self.three, self.four = grams
        self.first = np.r_[0, np.cumsum(length)[:-1]]
        self.length = length


class Model:
    def __init__(self, langs: list[str], three: np.ndarray, four: np.ndarray, scripts: np.ndarray):
        """three, four: BUCKETS x languages log shares; scripts: used script numbers x languages."""
        self.langs, self.three, self.four, self.scripts = langs, three, four, scripts

    @classmethod
    def fit(cls, counts: dict[str, tuple[np.ndarray, np.ndarray, np.ndarray]]) -> Model:
        """counts: language -> (3-gram counts, 4-gram counts, words by script)."""
        langs = sorted(counts)

        def shares(n: int) -> np.ndarray:
            if not langs:
                return np.zeros((BUCKETS, 0), dtype=np.float32)
            table = np.stack([counts[x][n] for x in langs], axis=1).astype(np.float64)
            # scaled to a million grams, so that what no language has seen weighs the same in all
            return np.log((table / np.maximum(table.sum(0, keepdims=True), 1) * 1e6 + 0.5) / (1e6 + 0.5 * BUCKETS)).astype(np.float32)

        used = np.stack([counts[x][2] >= max(1, 0.005 * counts[x][2].sum()) for x in langs], axis=1) if langs else np.zeros((64, 0), dtype=bool)
        return cls(langs, shares(0), shares(1), used)

    def scores(self, w: Words) -> np.ndarray:
        """words x languages"""
        each = 0.5 * (self.three[w.three] + self.four[w.four])
        s = np.add.reduceat(each.astype(np.float64), w.first, axis=0)
        allowed = self.scripts[w.script]
        narrow = allowed.any(1, keepdims=True) & ~allowed
        return s - 1000.0 * narrow


def best_path(s: np.ndarray, penalty: float = PENALTY) -> np.ndarray:
    """Language index of each word on the best path; ties: the language that sorts first, and no switch."""
    total = s.sum(0)
    base = int(np.argmax(total))
    if s.shape[1] == 1 or _stretch(s, base) <= penalty:  # no stretch away from it pays for a switch
        return np.full(len(s), base)
    return _viterbi(s, penalty)


def _stretch(s: np.ndarray, base: int) -> float:
    """The most that any stretch of words can gain by leaving ``base`` word by word for the best other language."""
    others = np.delete(s, base, axis=1).max(1) - s[:, base]
    c = np.r_[0.0, np.cumsum(others)]
    return float((c - np.minimum.accumulate(c)).max())


def _viterbi(s: np.ndarray, penalty: float) -> np.ndarray:
    rows = s.tolist()
    n = len(rows[0])
    v = rows[0][:]
    came = []
    for row in rows[1:]:
        top = max(v)
        src = v.index(top)
        top -= penalty
        came.append([src if top > v[j] else j for j in range(n)])
        v = [(top if top > v[j] else v[j]) + row[j] for j in range(n)]
    at = v.index(max(v))
    path = [at]
    for back in reversed(came):
        at = back[at]
        path.append(at)
    return np.array(path[::-1])


def predict(model: Model, text: str | None, penalty: float = PENALTY, spans: bool = False):
    """(language, score, spans of (start, end, language) in code points of the lower-cased text)."""
    return _judge(model, text, penalty, spans)[:3]


def recognise(model: Model, text: str | None, penalty: float = PENALTY) -> tuple[str, float, float]:
    """(language, score, evidence): how much better the languages of the best path explain the text than chance does.

    Evidence is in nats a gram: the mean log share of the text's grams, against equal shares of all buckets.  It is negative where
    most grams are none of any learned language.  Words in a script that no learned language uses count as unseen throughout.
    """
    lang, score, _, evidence = _judge(model, text, penalty, False)
    return lang, score, evidence


def _judge(model: Model, text: str | None, penalty: float, spans: bool):
    w = Words(text)
    if not w.any_letter or not model.langs:
        return "und", 0.0, [], -UNSEEN
    s = model.scores(w)
    path = best_path(s, penalty)
    own = np.where(model.scripts[w.script].any(1), s[np.arange(len(s)), path] + w.length * np.log(BUCKETS), -UNSEEN * w.length)
    evidence = float(np.maximum(own, -UNSEEN * w.length).sum() / w.length.sum())
    letters = np.bincount(path, weights=w.length, minlength=len(model.langs))
    lead = int(np.argmax(letters))
    total = s[path == lead].sum(0)
    rest = np.delete(total, lead)
    margin = float(total[lead] - rest.max()) if len(rest) else 50.0
    score = float(letters[lead] / letters.sum() * (1.0 - 0.5 * np.exp(-max(0.0, margin) / 2)))
    found = []
    if spans:
        cut = np.flatnonzero(np.r_[True, path[1:] != path[:-1]])
        for a, b in zip(cut, np.r_[cut[1:], len(path)]):
            found.append((int(w.start[a]), int(w.end[b - 1]), model.langs[path[a]]))
    return model.langs[lead], min(1.0, max(0.0, score)), found, evidence


def fit(docs: DataFrame, learn: Column, per_lang: int = PER_LANG, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Model:
    """Learn from the rows where ``learn`` holds and language and text are not null."""
    src = docs.where(learn & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    # one pass: of each language the ids with the smallest hashes, cut down before they travel; at most per_lang ids a language
    nth = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("id"), "id"))
    picked = src.select("id", "lang").withColumn("nth", nth).where(F.col("nth") <= per_lang).select("id", "lang").distinct()
    sample = staged(src.join(F.broadcast(picked), ["id", "lang"]), "langid-sample")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Texts one by one; a task keeps three arrays for each language that it meets."""
        seen: dict[str, list[np.ndarray]] = {}
        for batch in batches:
            for i in range(batch.num_rows):
                w = Words(batch.column(1)[i].as_py())
                own = seen.setdefault(batch.column(0)[i].as_py(), [np.zeros(n, dtype=np.int64) for n in (BUCKETS, BUCKETS, 64)])
                if len(w.script):
                    for total, x in zip(own, (w.three, w.four, w.script)):
                        total += np.bincount(x, minlength=len(total))
        yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), *(pa.array([own[n].tobytes() for own in seen.values()], pa.binary()) for n in range(3))], names=["lang", "three", "four", "scripts"])

    # all texts of a language in one task, which sees them one by one
    got = sample.select("lang", "text").repartition("lang").mapInArrow(count, "lang string, three binary, four binary, scripts binary").collect()
    read = lambda b: np.frombuffer(bytes(b), dtype=np.int64)
    return Model.fit({r.lang: (read(r.three), read(r.four), read(r.scripts)) for r in got})


def label(docs: DataFrame, model: Model, penalty: float = PENALTY, id_col: str = "doc_id", text_col: str = "text", spans: bool = False, keep: list[str] | None = None) -> DataFrame:
    """(id_col, lang_pred, score[, spans]) of each row; ``keep``: input columns to carry along."""
    keep = [] if keep is None else keep
    src = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), *(F.col(c).alias(f"_k{n}") for n, c in enumerate(keep)))
    kind = src.schema["_id"].dataType.simpleString()
    carried = "".join(f", _k{n} {src.schema[f'_k{n}'].dataType.simpleString()}" for n in range(len(keep)))
    span = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("lang", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [predict(model, t, penalty, spans) for t in batch.column(1).to_pylist()]
            arrays = [batch.column(0), *batch.columns[2:], pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())]
            names = ["_id", *(f"_k{n}" for n in range(len(keep))), "lang_pred", "score"]
            if spans:
                arrays.append(pa.array([[{"start": a, "end": b, "lang": x} for a, b, x in g[2]] for g in got], span))
                names.append("spans")
            yield pa.RecordBatch.from_arrays(arrays, names=names)

    out = src.mapInArrow(run, f"_id {kind}{carried}, lang_pred string, score double" + (", spans array<struct<start:int,end:int,lang:string>>" if spans else ""))
    return out.withColumnsRenamed({"_id": id_col} | {f"_k{n}": c for n, c in enumerate(keep)})
