"""Toxic passages as maximal scoring segments of token log-odds.

Learning: documents that hold a token (a word, or a word's beginning) are
counted per label, and turned into log-odds with an informative Dirichlet
prior (the overall frequencies). Scoring: every word has the log-odds, positive
or negative, of its best supported token, or a small negative drift where no
token is well supported; one linear scan finds all
maximal scoring segments of a whole text. A segment's score is judged by
extreme-value statistics (lambda from the clean score distribution, K from the
maxima of clean documents), and the document's evidence is the sum over its
significant segments, mapped to 0..1 by a logistic curve.

Learning uses at most about sample_rows labelled rows outside the held-out
fold, and keeps at most vocabulary tokens; both are bounds on driver memory.
"""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, texts, tidy
from .language_id import held_out

DRIFT = -0.25
STEMS = range(3, 9)  # lengths of the word beginnings that count as tokens
MOST = 6.0


def letters(word: str) -> str:
    return "".join(filter(str.isalpha, word)).lower()


def tokens_of(word: str) -> list[str]:
    """The word itself and its beginnings (marked), for a word of letters."""
    return [word] + [word[:k] + "*" for k in STEMS if k < len(word)]


def maximal_segments(hits: list[tuple[int, float]], drift: float = DRIFT) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (first word, last word, score) of a text whose words score drift except at hits.

    One pass; each open segment keeps the cumulative score before it and at its end, and is merged leftwards into the
    last one that begins lower, as long as that one ends lower too. Each also keeps the number of the last one that
    begins lower, so that no search passes the same segments twice and the time is linear in the hits.
    """
    found: list[tuple[int, int, float, float]] = []  # first, last, before, after
    lower: list[int] = []
    total, at = 0.0, 0
    for position, score in hits:
        total += drift * (position - at)
        at = position + 1
        before, after = total, total + score
        total = after
        if score <= 0:
            continue
        first = position
        while True:
            j = len(found) - 1
            while j >= 0 and found[j][2] >= before:
                j = lower[j]
            if j < 0 or found[j][3] >= after:
                found.append((first, position, before, after))
                lower.append(j)
                break
            first, before = found[j][0], found[j][2]
            del found[j:], lower[j:]
    return [(a, b, e - s) for a, b, s, e in found]


@dataclass
class Model:
    scores: dict[str, tuple[float, float]]  # token -> log-odds, support
    lam: float = 1.0
    k: float = 0.1
    slope: float = 1.0
    offset: float = 0.0
    level: float = 0.05  # expected number of chance segments below which one counts

    def word_score(self, word: str) -> float:
        best = None
        for t in tokens_of(letters(word)):
            s = self.scores.get(t)
            if s and (best is None or s[1] > best[1]):
                best = s
        return best[0] if best else DRIFT

    def evidence(self, segments, words: int) -> tuple[float, list[tuple[int, int, float]]]:
        """Sum over the significant segments of the negative log of their expected chance number, and these segments."""
        kept, total = [], 0.0
        for first, last, score in segments:
            log_e = math.log(self.k * max(1, words)) - self.lam * score
            if log_e <= math.log(self.level):
                kept.append((first, last, score))
                total -= log_e
        return total, kept

    def probability(self, evidence: float) -> float:
        x = self.slope * math.log1p(evidence) + self.offset
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, x))))


class _Scores(dict):
    """word -> score, remembered; bounded."""

    def __init__(self, model: Model, capacity: int = 500_000):
        super().__init__()
        self.model, self.capacity = model, capacity

    def __missing__(self, word):
        if len(self) >= self.capacity:
            self.clear()
        value = self[word] = self.model.word_score(word)
        return value


def scan(scores: _Scores, words: list[str]) -> tuple[int, list[tuple[int, int, float]]]:
    """How many words, and all maximal segments of a whole text: every word counts, each time it occurs."""
    s = np.fromiter(map(scores.__getitem__, words), dtype=np.float64, count=len(words))
    at = np.nonzero(s != DRIFT)[0]
    return len(words), maximal_segments(list(zip(at.tolist(), s[at].tolist())))


def log_odds(counted: DataFrame, prior: float = 500.0, flat: float = 0.5, least_z: float = 3.3, keep: int = 20_000) -> dict[str, tuple[float, float]]:
    """token -> (log-odds of label 1, |z|) of the `keep` best supported tokens whose |z| is at least least_z.

    counted: token, a (documents of label 1 that hold it), b (of label 0). The Dirichlet prior is the overall
    frequencies (prior in all) plus a flat part, which keeps the variance of tokens that one label never shows in bounds.
    """
    total = counted.agg(F.sum("a").alias("a"), F.sum("b").alias("b")).first()
    n1, n0 = total["a"] or 0, total["b"] or 0
    a, b = F.col("a"), F.col("b")
    alpha = flat + prior * (a + b) / max(1, n1 + n0)
    odds = F.log((a + alpha) / (n1 + prior - a - alpha)) - F.log((b + alpha) / (n0 + prior - b - alpha))
    z = F.abs(odds) / F.sqrt(1 / (a + alpha) + 1 / (b + alpha))
    rows = counted.where("a + b >= 5").select("token", F.greatest(F.lit(-MOST), F.least(F.lit(MOST), odds)).alias("odds"), z.alias("z")).where(F.col("z") >= least_z)
    return {r["token"]: (r["odds"], r["z"]) for r in rows.orderBy(F.desc("z"), "token").limit(keep).collect()}


def root_lambda(scores: np.ndarray, shares: np.ndarray) -> float:
    """Positive solution of sum p exp(lambda s) = 1; 1 (scores are log-odds) where none exists."""
    if not len(scores) or scores.max() <= 0 or scores @ shares >= 0:
        return 1.0
    low, high = 1e-6, 1.0
    f = lambda x: shares @ np.exp(x * scores) - 1
    while f(high) < 0 and high < 64:
        high *= 2
    for _ in range(80):
        mid = (low + high) / 2
        low, high = (mid, high) if f(mid) < 0 else (low, mid)
    return high


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = 16_000, vocabulary: int = 20_000) -> Model:
    """Model of the labelled rows outside the held-out fold; a document with several labels counts once for each."""
    marked = labels.where(F.col("toxic").isNotNull() & ~held_out()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
    n = marked.count()
    share = min(1.0, sample_rows / max(1, n))
    taken = marked.where(F.pmod(F.xxhash64("doc_id", F.lit("toxicity sample")), F.lit(1 << 30)) < share * (1 << 30))
    sample = materialise(texts(docs).join(F.broadcast(taken.limit(2 * sample_rows)), "doc_id").dropDuplicates(["text", "toxic"]), "labelled")

    def count(batches):
        import pyarrow as pa

        seen = ({}, {})
        known: dict[str, list[str]] = {}
        for batch in batches:
            for text, y in zip(batch["text"], batch["toxic"].to_pylist()):
                own = set()
                for w in set((text.as_py() or "").split()):
                    if (t := known.get(w)) is None:
                        if len(known) > 300_000:
                            known.clear()
                        t = known[w] = tokens_of(letters(w))
                    own.update(t)
                into = seen[1 if y == 1 else 0]
                for t in own:
                    into[t] = into.get(t, 0) + 1
                if len(seen[0]) + len(seen[1]) > 400_000:
                    yield out(pa, seen)
                    seen = ({}, {})
        yield out(pa, seen)

    def out(pa, seen):
        keys = list(seen[0].keys() | seen[1].keys())
        return pa.RecordBatch.from_pydict({"token": pa.array(keys, pa.string()), "a": pa.array([seen[1].get(k, 0) for k in keys], pa.int64()), "b": pa.array([seen[0].get(k, 0) for k in keys], pa.int64())})

    counted = sample.mapInArrow(tidy(count), "token string, a long, b long").where("token <> ''").groupBy("token").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    model = Model(log_odds(counted, keep=vocabulary))

    def best(batches):
        """(y, words, best segment, null) of each document; of the task's clean words (null, null, score, count)."""
        import pyarrow as pa

        scores, hits = _Scores(model), Counter()
        for batch in batches:
            rows = []
            for text, label in zip(batch["text"], batch["toxic"].to_pylist()):
                words = (text.as_py() or "").split()
                _, found = scan(scores, words)
                rows.append((1 if label == 1 else 0, len(words), max((s for _, _, s in found), default=0.0), None))
                if label != 1:
                    hits.update(round(scores[w], 1) if scores[w] != DRIFT else DRIFT for w in words)
            yield batch_of(pa, rows)
        yield batch_of(pa, [(None, None, s, n) for s, n in hits.items()])

    def batch_of(pa, rows):
        kinds = [pa.int32(), pa.int64(), pa.float64(), pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [()] * 4, kinds)], names=["y", "words", "s", "n"])

    seen = materialise(sample.mapInArrow(tidy(best), "y int, words long, s double, n long"), "segments")
    clean = seen.where("n is not null").groupBy("s").agg(F.sum("n").alias("n")).collect()  # scores are rounded: a few hundred
    shares = np.array([r["n"] for r in clean], dtype=float)
    model.lam = root_lambda(np.array([r["s"] for r in clean]), shares / max(1.0, shares.sum()))
    tops = seen.where("y = 0 and words > 0").agg(F.count("*").alias("n"), F.max("s").alias("top"), F.avg(model.lam * F.col("s") - F.log("words")).alias("mean")).first()
    if tops["n"] >= 20 and tops["top"] > 0:  # moments: the mean of lambda S - ln n is ln K + Euler's constant
        model.k = float(np.clip(math.exp(tops["mean"] - 0.5772156649), 1e-6, 1.0))

    def weigh(batches):
        import pyarrow as pa

        scores = _Scores(model)
        for batch in batches:
            x = [math.log1p(model.evidence(found, words)[0]) for words, found in (scan(scores, (t.as_py() or "").split()) for t in batch["text"])]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.float64()), pa.array([1.0 if v == 1 else 0.0 for v in batch["toxic"].to_pylist()])], names=["x", "y"])

    rows = sample.mapInArrow(tidy(weigh), "x double, y double").toArrow()  # two numbers a sampled row
    x, y = rows["x"].to_numpy(), rows["y"].to_numpy()
    if len(set(y)) == 2:
        w = np.array([1.0, -1.0])
        design = np.stack([x, np.ones_like(x)], axis=1)
        for _ in range(40):  # Newton steps with a little ridge
            p = 1 / (1 + np.exp(-np.clip(design @ w, -30, 30)))
            g = design.T @ (p - y) + 0.1 * w
            h = (design * (p * (1 - p))[:, None]).T @ design + 0.1 * np.eye(2)
            det = h[0, 0] * h[1, 1] - h[0, 1] * h[1, 0]
            w = w - np.array([h[1, 1] * g[0] - h[0, 1] * g[1], h[0, 0] * g[1] - h[1, 0] * g[0]]) / det
        model.slope, model.offset = float(w[0]), float(w[1])
    else:
        model.slope, model.offset = 1.0, -2.0
    return model


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted, and the significant passages (word positions and scores) of every row; null text counts as empty."""

    def run(batches):
        import pyarrow as pa

        scores = _Scores(model)
        for batch in batches:
            value, passages = [], []
            for text in batch["text"]:
                words, found = scan(scores, (text.as_py() or "").split())
                evidence, kept = model.evidence(found, words)
                value.append(model.probability(evidence))
                passages.append([{"first": a, "last": b, "score": s} for a, b, s in kept])
            kind = pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32()), ("score", pa.float64())]))
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(value, pa.float64()), pa.array(passages, kind)], names=["doc_id", "score", "passages"])

    found = texts(docs).mapInArrow(tidy(run), "doc_id long, score double, passages array<struct<first: int, last: int, score: double>>")
    return found.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "passages")


def toxicity(docs: DataFrame, labels: DataFrame, sample_rows: int = 16_000) -> DataFrame:
    """Learn from the labelled rows outside the held-out fold and score every row of docs.

    Null and empty texts have no passage and the score of no evidence; repeated rows are scored each, alike; a null
    doc_id is kept, counts as not held out and is never learned from. Without rows of both labels to learn from,
    every row gets the score of a fixed curve.
    """
    return score(docs, fit(docs, labels, sample_rows))
