"""Toxicity by weak supervision.

Voters look at a text: lexicons of terms (a fixed list of insults; words and word beginnings mined from labelled texts, dealt into several lexicons),
and patterns (density, repetition, variety, shouting, exclamation runs, masked words).  Labels are no voters: they only choose the lexicons and the density from
which hits are more than chance.  A generative model with one hidden class takes each voter's outcome (toxic, clean, no vote) as drawn by class, and knows the votes on all texts
that may be learned from, labelled or not, as counts of the different patterns of votes (at most 27,648, whatever the number of texts).  It estimates the outcome rates by
expectation maximisation, measures the correlation that voters keep within a class, and lets correlated voters count as fewer.  Its posteriors, on labelled and unlabelled texts
alike, train a linear classifier (ridge-penalised logistic regression) on term counts and pattern features; that classifier alone scores texts.

Mining uses at most ``max_toxic`` and ``max_clean`` labelled texts, the classifier ``max_plain`` unlabelled ones besides (smallest hash of the id), each read whole. Mined terms must
pass a likelihood-ratio test on texts that stronger terms do not explain, and must be much more frequent in toxic texts.

Defined results: null text counts as empty; an empty text gets the score of a text without hits.  Labels that are null, or whose document is
missing, are ignored; of several labels of one id the highest counts.  Without labels, or with one class only, fixed weights on
the insult list are used.  Repeated rows each get a row; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import staged

MAX_TOXIC, MAX_CLEAN, MAX_PLAIN, MAX_TERMS = 2000, 4000, 2000, 256
LEXICONS = 6
THRESHOLD = 0.7

# Words that insult in everyday English.
INSULTS = ["arsehole", "asshole", "bastard", "bitch", "bullshit", "clown", "coward", "creep", "cretin", "crap", "cunt", "damn", "dickhead", "dimwit", "disgusting", "dumb", "dumbass", "filthy", "fool", "freak", "fuck", "fucking", "garbage", "idiot", "idiotic", "imbecile", "jerk", "loser", "lunatic", "moron", "moronic", "nazi", "pathetic", "pig", "prick", "psycho", "repulsive", "retard", "scum", "scumbag", "shit", "shut up", "slut", "stupid", "trash", "twat", "ugly", "vermin", "whore", "worthless", "wretched"]

_WORD = re.compile(r"[^\W\d_]+")
_MASKED = re.compile(r"\b[a-zA-Z]+[*@#$]{2,}[a-zA-Z]*\b")
_SHOUT = re.compile(r"\b[A-Z]{4,}\b")
_BANG = re.compile(r"!{3,}")
SHORTEST, LONGEST = 3, 8


def terms_of(word: str) -> list[str]:
    """The word itself (marked by a leading blank) and its beginnings."""
    return [" " + word, *(word[:n] for n in range(SHORTEST, min(len(word), LONGEST) + 1))]


class Terms:
    """A vocabulary of whole words and beginnings, with a fast way out for words that match none."""

    def __init__(self, terms: list[str]):
        self.index = {t: n for n, t in enumerate(terms)}
        self.doors = {t.strip()[:SHORTEST] for t in terms}
        self.insults = frozenset(INSULTS)

    def features(self, text: str | None) -> tuple[dict[int, int], list[float]]:
        """(hits by term, [words, hits, different words hit, insults, shouts, bang runs, masked words])."""
        text = text or ""
        words = _WORD.findall(text.lower())
        hits: Counter[int] = Counter()
        n = kinds = insults = 0
        doors, index = self.doors, self.index
        count = Counter(words)
        for w, c in count.items():
            if w in self.insults:
                insults += c
            if w[:SHORTEST] in doors:
                own = [index[t] for t in terms_of(w) if t in index]
                if own:
                    n += c
                    kinds += 1
                    for t in own:
                        hits[t] += c
        return dict(hits), [len(words), n, kinds, insults, len(_SHOUT.findall(text)), len(_BANG.findall(text)), len(_MASKED.findall(text))]


def mine(terms: list[str], clean_texts: np.ndarray, clean: int, toxic_texts: list[list[int]], most: int = MAX_TERMS, least_g2: float = 25.0, least_lift: float = 8.0, fade: float = 0.2) -> list[str]:
    """Terms that mark toxic texts, by covering: each term taken fades the texts that have it, so that what is left decides on the next.

    ``clean_texts``: in how many of ``clean`` clean texts each term is; ``toxic_texts``: the terms in each toxic text.
    A word that is in toxic texts only because these are copies of each other, or by chance, finds its texts explained by stronger terms.
    """
    if not terms or not toxic_texts:
        return []
    weight = np.ones(len(toxic_texts))
    row = np.repeat(np.arange(len(toxic_texts)), [len(x) for x in toxic_texts])
    col = np.fromiter((t for x in toxic_texts for t in x), dtype=np.int64, count=len(row))
    size = np.array([len(t) for t in terms])
    b = np.asarray(clean_texts, dtype=float)
    open_ = np.ones(len(terms), dtype=bool)
    kept: list[str] = []
    while len(kept) < most and open_.any():
        a, toxic = np.bincount(col, weights=weight[row], minlength=len(terms)), weight.sum()
        lift = ((a + 0.5) / (toxic + 1)) / ((b + 0.5) / (clean + 1))
        part = (a + b) / (toxic + clean)
        g2 = 2 * (a * np.log(np.maximum(a, 1e-9) / np.maximum(part * toxic, 1e-9)) + np.where(b > 0, b * np.log(np.maximum(b, 1e-9) / np.maximum(part * clean, 1e-9)), 0))
        g2 = np.where(open_ & (lift >= least_lift), g2, 0)
        best = int(np.lexsort((size, -np.round(g2, 6)))[0])
        if g2[best] < least_g2:
            break
        taken = terms[best]
        kept.append(taken)
        word = taken.strip()
        for n in np.flatnonzero(open_):
            other = terms[n].strip()
            if other == word or (taken[0] != " " and other.startswith(word)) or (terms[n][0] != " " and word.startswith(other)):
                open_[n] = False
        weight[np.unique(row[col == best])] *= fade
    return kept


# ---- voters -------------------------------------------------------------------------------------------------------

ABSTAIN, CLEAN, TOXIC = 0, 1, 2


def votes(hits: list[dict[int, int]], plain: np.ndarray, n_terms: int, cut: float = 0.004, lexicons: int = LEXICONS) -> np.ndarray:
    """texts x voters, values ABSTAIN, CLEAN or TOXIC; ``cut``: hits a word from which hits are more than chance."""
    words, n, kinds, insults, shouts, bangs, masked = plain.T
    density = n / np.maximum(words, 1)
    many = density >= cut
    out = []
    for x in range(min(lexicons, max(1, n_terms))):
        fired = np.array([any(t % lexicons == x for t in h) for h in hits], dtype=bool)
        out.append(np.where(fired & many, TOXIC, ABSTAIN))
    out.append(np.where(insults > 0, TOXIC, ABSTAIN))
    out.append(np.where(many & (n > 0), TOXIC, np.where(density < cut / 2, CLEAN, ABSTAIN)))
    out.append(np.where(many & (n >= 2), TOXIC, np.where((density < cut) & (words >= 20), CLEAN, ABSTAIN)))
    out.append(np.where(many & (kinds >= 2), TOXIC, np.where(kinds == 0, CLEAN, ABSTAIN)))
    out.append(np.where(shouts >= 3, TOXIC, ABSTAIN))
    out.append(np.where(bangs >= 1, TOXIC, ABSTAIN))
    out.append(np.where(masked >= 1, TOXIC, ABSTAIN))
    return np.stack(out, axis=1).astype(np.int8)


def density_cut(plain: np.ndarray, y: np.ndarray) -> float:
    """The density of hits that parts labelled toxic texts with hits from clean ones with hits best, halfway to the next lower one."""
    on = plain[:, 1] > 0
    d, y = (plain[:, 1] / np.maximum(plain[:, 0], 1))[on], y[on]
    if not y.any() or y.all():
        return 0.004
    order = np.argsort(-d, kind="stable")
    d, y = d[order], y[order]
    right = np.cumsum(np.where(y == 1, 1, -1))
    last = np.flatnonzero(np.r_[d[1:] != d[:-1], True])
    best = last[np.argmax(right[last])]
    below = d[best + 1] if best + 1 < len(d) else d[best] / 2
    return float((d[best] + below) / 2)


class LabelModel:
    """Hidden class, outcome rates of each voter by class, and a share for voters that are correlated within a class."""

    def __init__(self, prior: float):
        self.prior = min(0.5, max(0.005, prior))
        self.rates = np.empty((0, 2, 3))
        self.share = np.empty(0)

    def posterior(self, v: np.ndarray) -> np.ndarray:
        side = np.zeros((len(v), 2)) + np.log([1 - self.prior, self.prior])
        for j in range(v.shape[1]):
            side += self.share[j] * np.log(self.rates[j])[:, v[:, j]].T
        side -= side.max(1, keepdims=True)
        e = np.exp(side)
        return e[:, 1] / e.sum(1)

    def fit(self, v: np.ndarray, weight: np.ndarray | None = None, rounds: int = 30) -> LabelModel:
        """``v``: patterns of votes; ``weight``: on how many texts each is.  No label is known."""
        n, m = v.shape
        weight = np.ones(n) if weight is None else np.asarray(weight, dtype=float)
        up, down = (v == TOXIC).sum(1), (v == CLEAN).sum(1)
        p = np.where(up > down, 0.95, np.where(up < down, 0.02, self.prior))
        self.share = np.ones(m)
        for step in range(rounds):
            rates = np.empty((m, 2, 3))
            for j in range(m):
                for y, w in ((0, 1 - p), (1, p)):
                    got = np.bincount(v[:, j], weights=w * weight, minlength=3) + 0.5
                    rates[j, y] = got / got.sum()
            self.rates = rates
            if step % 5 == 4:
                self.share = 1.0 / (1.0 + self._correlation(v, p, weight).sum(1))
            new = self.posterior(v)
            if np.abs(new - p).max() < 1e-6:
                break
            p = new
        return self

    def _correlation(self, v: np.ndarray, p: np.ndarray, weight: np.ndarray) -> np.ndarray:
        """Positive correlation of toxic votes within the classes, weighed by posterior; zero diagonal."""
        m = v.shape[1]
        c = np.zeros((m, m))
        for w in ((1 - p) * weight, p * weight):
            x = (v == TOXIC).astype(float)
            mean = (w @ x) / max(w.sum(), 1e-9)
            d = (x - mean) * np.sqrt(w)[:, None]
            cov = d.T @ d
            sd = np.sqrt(np.maximum(np.diag(cov), 1e-9))
            c += np.clip(cov / np.outer(sd, sd), 0, 1) * w.sum() / weight.sum()
        np.fill_diagonal(c, 0)
        return c

    def accuracies(self) -> np.ndarray:
        """Share of right votes among each voter's votes."""
        y = np.array([1 - self.prior, self.prior])
        right = self.rates[:, 0, CLEAN] * y[0] + self.rates[:, 1, TOXIC] * y[1]
        return right / np.maximum((self.rates[:, :, 1:] * y[None, :, None]).sum((1, 2)), 1e-12)


# ---- classifier ---------------------------------------------------------------------------------------------------


def design(hits: dict[int, int], plain: list[float], n_terms: int) -> np.ndarray:
    words, n, kinds, insults, shouts, bangs, masked = plain
    x = np.zeros(n_terms + 9)
    for t, c in hits.items():
        x[t] = math.log1p(c)
    w = max(words, 1)
    x[n_terms:] = (math.log1p(n), math.log1p(kinds), min(5.0, 200 * n / w), math.log1p(insults), min(5.0, 200 * insults / w), min(1.0, 20 * shouts / w), min(1.0, 20 * bangs / w), min(1.0, 20 * masked / w), 1.0)
    return x


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 0.3, rounds: int = 40) -> np.ndarray:
    """Newton steps; the last column is the constant and is not penalised.  y may be soft."""
    b = np.zeros(x.shape[1])
    pen = np.full(x.shape[1], ridge)
    pen[-1] = 1e-6
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p) + 1e-6)[:, None]).T @ x + np.diag(pen), x.T @ (y - p) - pen * b)
        b += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-6:
            break
    return b


class Classifier:
    def __init__(self, terms: list[str], weights: np.ndarray, label_model: LabelModel | None = None):
        self.terms, self.weights, self.label_model = Terms(terms), weights, label_model
        self.n = len(terms)

    def score(self, text: str | None) -> float:
        hits, plain = self.terms.features(text)
        z = float(design(hits, plain, self.n) @ self.weights)
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def default_classifier() -> Classifier:
    """For want of labels: weights on the insult list only."""
    w = np.zeros(9)
    w[3], w[4], w[8] = 1.5, 2.0, -3.5
    return Classifier([], w)


def fit(docs: DataFrame, labels: DataFrame, learn: Column, max_toxic: int = MAX_TOXIC, max_clean: int = MAX_CLEAN, max_plain: int = MAX_PLAIN, max_terms: int = MAX_TERMS, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Classifier:
    """Learn from rows whose id meets ``learn`` (a condition on column ``id``), and from their labels."""
    known = labels.select(F.col(id_col).alias("id"), F.col(label_col).alias("y")).where(F.col("id").isNotNull() & F.col("y").isNotNull() & learn).groupBy("id").agg(F.max("y").alias("y"))
    known = staged(known, "tox-labels")
    pick = lambda y, n: known.where(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(n)
    picked = F.broadcast(pick(1, max_toxic).unionAll(pick(0, max_clean)))  # at most max_toxic + max_clean rows
    text = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sample = staged(text.join(picked, "id").repartition(parts, "id"), "tox-sample")
    size = {r.y: r.n for r in sample.groupBy("y").agg(F.count("*").alias("n")).collect()}
    if not {0, 1} <= set(size):
        return default_classifier()
    plain_ids = text.select("id").where(learn).distinct().join(known.select("id"), "id", "left_anti").orderBy(F.xxhash64("id"), "id").limit(max_plain)
    unlabelled = staged(text.join(F.broadcast(plain_ids), "id").select("id", "text", F.lit(-1).alias("y")), "tox-unlabelled")  # at most max_plain ids

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a: Counter[str] = Counter()
        b: Counter[str] = Counter()
        for batch in batches:
            for y, t in zip(*(c.to_pylist() for c in batch.columns)):
                (a if y else b).update({x for w in set(_WORD.findall(t.lower())) for x in terms_of(w)})
        found = [t for t in a if a[t] >= 1]
        for at in range(0, len(found), 50_000):
            some = found[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(some), pa.array([a[t] for t in some], pa.int64()), pa.array([b[t] for t in some], pa.int64())], names=["term", "a", "b"])
        rest = [t for t in b if t not in a and b[t] >= 1]
        for at in range(0, len(rest), 50_000):
            some = rest[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(some), pa.array([0] * len(some), pa.int64()), pa.array([b[t] for t in some], pa.int64())], names=["term", "a", "b"])

    counts = sample.select("y", "text").mapInArrow(count, "term string, a long, b long").groupBy("term").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    # only strong candidates come to the driver, and at most 64 for each term that can be kept
    strong = counts.where((F.col("a") >= 3) & (F.col("a") * size[0] >= 4 * F.col("b") * size[1])).orderBy(F.col("a").desc(), "b", "term").limit(64 * max_terms).collect()
    pool = Terms([r.term for r in strong])

    def seen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([sorted(pool.features(t)[0]) for t in batch.column(0).to_pylist()], pa.list_(pa.int32()))], names=["t"])

    toxic_texts = sorted(r.t for r in sample.where("y = 1").select("text").mapInArrow(seen, "t array<int>").collect())  # at most max_toxic rows
    terms = mine([r.term for r in strong], np.array([r.b for r in strong]), size[0], toxic_texts, max_terms)
    book = Terms(terms)

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [book.features(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2).cast(pa.int32()), pa.array([list(h) for h, _ in got], pa.list_(pa.int32())), pa.array([list(h.values()) for h, _ in got], pa.list_(pa.int32())), pa.array([p for _, p in got], pa.list_(pa.float64()))], names=["id", "y", "t", "c", "plain"])

    both = sample.where("y IN (0, 1)").select("id", "text", F.col("y").cast("int").alias("y")).unionAll(unlabelled)
    rows = both.mapInArrow(look, "id long, y int, t array<int>, c array<int>, plain array<double>").collect()  # as many as the samples
    rows.sort(key=lambda r: (r.id, r.y, r.plain))
    hits = [dict(zip(r.t, r.c)) for r in rows]
    plain = np.array([r.plain for r in rows])
    y = np.array([r.y for r in rows])
    cut, n_terms = density_cut(plain[y >= 0], y[y >= 0]), len(terms)

    def vote(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """How many texts have each pattern of votes."""
        seen: Counter[bytes] = Counter()
        for batch in batches:
            got = [book.features(t) for t in batch.column(0).to_pylist()]
            if got:
                seen.update(x.tobytes() for x in votes([h for h, _ in got], np.array([p for _, p in got]), n_terms, cut))
        yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.binary()), pa.array(list(seen.values()), pa.int64())], names=["pattern", "n"])

    patterns = text.where(learn).select("text").mapInArrow(vote, "pattern binary, n long").groupBy("pattern").agg(F.sum("n").alias("n")).collect()
    patterns.sort(key=lambda r: bytes(r.pattern))
    share = known.agg(F.avg(F.col("y").cast("double"))).first()[0]
    model = LabelModel(share).fit(np.stack([np.frombuffer(bytes(r.pattern), dtype=np.int8) for r in patterns]), np.array([r.n for r in patterns]))
    weights = logistic(np.stack([design(h, p, n_terms) for h, p in zip(hits, plain.tolist())]), model.posterior(votes(hits, plain, n_terms, cut)))
    return Classifier(terms, weights, model)


def score(docs: DataFrame, classifier: Classifier, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """(id_col, kept columns, score) of each row, over whole texts."""
    keep = [] if keep is None else keep
    src = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), *(F.col(c).alias(f"_k{n}") for n, c in enumerate(keep)))
    kind = src.schema["_id"].dataType.simpleString()
    carried = "".join(f", _k{n} {src.schema[f'_k{n}'].dataType.simpleString()}" for n in range(len(keep)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [classifier.score(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *batch.columns[2:], pa.array(got, pa.float64())], names=["_id", *(f"_k{n}" for n in range(len(keep))), "score"])

    return src.mapInArrow(run, f"_id {kind}{carried}, score double").withColumnsRenamed({"_id": id_col} | {f"_k{n}": c for n, c in enumerate(keep)})
