"""Toxic passages as maximum-scoring segments of token log-odds, with extreme-value calibration.

Learning counts, over a bounded sample of labelled texts, in how many toxic and other texts each word and each
beginning of a word occurs. The log-odds of the two rates under an informative Dirichlet prior, shrunk towards zero by
their standard error, are signed scores: words of toxic texts raise a segment and words of others lower it, as does a
drift a token. One linear scan yields all maximal scoring segments of a text (no other segment scores more without
containing or touching a better one). As in local sequence alignment, a segment's score S among n tokens becomes
rate*S - ln(K*n), whose exceedance is Gumbel: the rate solves E[exp(rate*s)] = 1 over the tokens of ordinary texts and
K is fitted to their best segments. A text's evidence is what its significant segments exceed that law by, and a
logistic curve over it gives the score.

All counting is aggregation in Spark. What reaches the driver are the scores of features, as many as SAMPLE_TEXTS
texts of a class can hold, how often each score occurs, and two numbers a sampled text; no text does.

Defined results: null, empty and wordless texts have the score of no evidence; repeated rows are scored one by one,
copies of a text teach once a class; a word's score is that of its longest known form, the whole word first; other
columns are ignored; without toxic and other labelled texts all scores are 0; labels that name a document twice count
once, toxic if any is; an empty table gives an empty result.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Store, remainder, slices, texts_of

#: Bound of learning: about so many labelled texts of each class, by a hash of the id.
SAMPLE_TEXTS = 3000
#: Strength of the prior as a share of the texts and at least, standard errors by which log-odds shrink, drift of a token.
PRIOR, LEAST_PRIOR, SHRINK, DRIFT = 0.01, 20.0, 3.0, 0.25
#: Lengths of word beginnings, which speak for inflected and unseen words.
BEGINNINGS = (6, 5, 4)
_WORD = re.compile(r"[^\W\d_]+")


def words_of(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def features(word: str) -> tuple[str, ...]:
    """A word and its beginnings, longest first."""
    return (word, *(f"{word[:k]}-" for k in BEGINNINGS if len(word) > k))


class Scores(dict):
    """Word to score (0: none), from the features' scores; remembers the words met lately."""

    def __init__(self, of: dict[str, float]):
        super().__init__()
        self.of = of

    def __missing__(self, word: str) -> float:
        if len(self) > 200_000:
            self.clear()
        self[word] = s = next((self.of[f] for f in features(word) if f in self.of), 0.0)
        return s

    def __reduce__(self):
        return Scores, (self.of,)


def segments(scores: list[float]) -> list[tuple[int, int, float]]:
    """All maximal scoring segments as (begin, end, score), in time linear in the scores.

    Candidates hold the totals before and up to them, and which candidate is the last to begin at a lower total: those
    between them and it begin no lower, so whoever begins no higher than a candidate passes them over at once."""
    begin: list[int] = []
    end: list[int] = []
    low: list[float] = []
    high: list[float] = []
    lower: list[int] = []
    total = 0.0
    for k, s in enumerate(scores):
        before, total = total, total + s
        if s <= 0:
            continue
        first, start = k, before
        j = len(low) - 1
        while True:
            while j >= 0 and low[j] >= start:
                j = lower[j]
            if j < 0 or high[j] >= total:
                break
            first, start, at, j = begin[j], low[j], j, lower[j]
            del begin[at:], end[at:], low[at:], high[at:], lower[at:]
        begin.append(first)
        end.append(k + 1)
        low.append(start)
        high.append(total)
        lower.append(j)
    return [(a, b, t - f) for a, b, f, t in zip(begin, end, low, high, strict=True)]


@dataclass(frozen=True)
class Model:
    scores: Scores
    rate: float = 1.0
    log_k: float = 0.0
    weights: tuple[float, float, float] = (-30.0, 0.0, 0.0)
    drift: float = DRIFT

    def _scored(self, words: list[str]) -> list[tuple[int, int, float]]:
        """Maximal segments of a text's words; whatever stands between two rising words is one step down."""
        steps, place, down, since = [], [], 0.0, -1
        for k, s in enumerate(map(self.scores.__getitem__, words)):
            s -= self.drift
            if s > 0:
                if since >= 0:
                    steps.append(down)
                    place.append(since)
                    down, since = 0.0, -1
                steps.append(s)
                place.append(k)
            else:
                down, since = down + s, k
        return [(place[a], place[b - 1] + 1, s) for a, b, s in segments(steps)]

    def best(self, words: list[str]) -> float:
        return max((s for _, _, s in self._scored(words)), default=0.0)

    def passages(self, text: str) -> list[tuple[int, int, float]]:
        """Significant segments as (first word, end word, excess over the law of chance)."""
        words = words_of(text)
        law = self.log_k + math.log(max(1, len(words)))
        return [(a, b, x) for a, b, s in self._scored(words) if (x := self.rate * s - law) > 0]

    @staticmethod
    def sum_up(passages: list[tuple[int, int, float]]) -> tuple[float, float]:
        """The best excess, and the sum of the others."""
        found = sorted((x for _, _, x in passages), reverse=True)
        return (found[0], sum(found[1:])) if found else (0.0, 0.0)

    def evidence(self, text: str) -> tuple[float, float]:
        return self.sum_up(self.passages(text))

    def of_evidence(self, evidence: tuple[float, float]) -> float:
        z = self.weights[0] + self.weights[1] * math.log1p(evidence[0]) + self.weights[2] * math.log1p(evidence[1])
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))

    def probability(self, text: str) -> float:
        return self.of_evidence(self.evidence(text))


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> np.ndarray:
    w = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        h = x.T @ (x * (p * (1 - p))[:, None]) + ridge * np.eye(len(w))
        step = np.linalg.solve(h, x.T @ (y - p) - ridge * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def log_odds(a, b, n1, n0):
    """Score of a feature that a of n1 toxic and b of n0 other texts hold, for columns: log-odds less SHRINK standard
    errors, or null where nothing is left."""
    texts = F.lit(float(n1 + n0))
    strength = max(LEAST_PRIOR, PRIOR * (n1 + n0))
    prior = F.lit(strength) * (a + b) / texts + 0.1
    rest = F.lit(strength + 0.2) - prior
    odds = F.log((a + prior) / (F.lit(float(n1)) - a + rest)) - F.log((b + prior) / (F.lit(float(n0)) - b + rest))
    left = F.abs(odds) - SHRINK * F.sqrt(1 / (a + prior) + 1 / (b + prior))
    return F.when(left > 0, F.signum(odds) * left)


def _rate(counts: list[tuple[float, int]]) -> float:
    """Solves E exp(rate * s) = 1 over tokens of (score, how often); 1 where no positive root exists."""
    tokens = sum(n for _, n in counts)

    def excess(rate: float) -> float:
        return sum(n * math.exp(min(600.0, rate * s)) for s, n in counts) / max(1, tokens) - 1

    low, high = 1e-3, 8.0
    if not excess(high) > 0 > excess(low):
        return 1.0
    for _ in range(60):
        middle = (low + high) / 2
        low, high = (middle, high) if excess(middle) < 0 else (low, middle)
    return low


def sample(docs: DataFrame, labels: DataFrame) -> tuple[DataFrame, dict[int, int]]:
    """(toxic, text) of about SAMPLE_TEXTS labelled rows of each class, copies once, and the classes' sizes."""
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).where(remainder("doc_id", 5) != 0).groupBy("doc_id").agg(F.max((F.col("toxic") > 0).cast("int")).alias("toxic"))
    sizes = {r["toxic"]: r["n"] for r in known.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    span = 1 << 30
    bound = F.lit(0)
    for label, n in sizes.items():
        bound = F.when(F.col("toxic") == label, min(span, span * SAMPLE_TEXTS // n)).otherwise(bound)
    chosen = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(span)) < bound)
    # at most about twice SAMPLE_TEXTS ids, so that documents needn't move
    return docs.join(F.broadcast(chosen), "doc_id").select("toxic", "text").dropDuplicates(), sizes


def _features(rows: DataFrame) -> DataFrame:
    """toxic, feature: each feature of each text once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, limit=1 << 20):
            labels, held = [], []
            for toxic, text in zip(b.column("toxic").to_pylist(), b.column("text").to_pylist(), strict=True):
                own = {f for w in set(words_of(text)) for f in features(w)}
                held += own
                labels += [toxic] * len(own)
            yield pa.RecordBatch.from_arrays([pa.array(labels, pa.int32()), pa.array(held, pa.string())], ["toxic", "feature"])

    return rows.mapInArrow(run, "toxic int, feature string")


def _tokens(rows: DataFrame, scores: Scores) -> DataFrame:
    """score, n: how often each score occurs among the tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            found = Counter(s for t in b.column("text").to_pylist() for s in map(scores.__getitem__, words_of(t)))
            yield pa.RecordBatch.from_arrays([pa.array(list(found), pa.float64()), pa.array(list(found.values()), pa.int64())], ["score", "n"])

    return rows.select("text").mapInArrow(run, "score double, n long").groupBy("score").agg(F.sum("n").alias("n"))


def _evidence(rows: DataFrame, model: Model) -> DataFrame:
    """toxic, n (words), top (best score), best and others (evidence) of each text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            texts = b.column("text").to_pylist()
            words = [words_of(t) for t in texts]
            found = [model.evidence(t) for t in texts]
            yield pa.RecordBatch.from_arrays([b.column("toxic"), pa.array(list(map(len, words)), pa.int64()), pa.array(list(map(model.best, words)), pa.float64()), pa.array([x for x, _ in found], pa.float64()), pa.array([y for _, y in found], pa.float64())], ["toxic", "n", "top", "best", "others"])

    return rows.mapInArrow(run, "toxic int, n long, top double, best double, others double")


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> Model:
    """From labelled rows (doc_id, toxic) whose crc32(doc_id) mod 5 is not 0."""
    rows, sizes = sample(texts_of(docs, id_col, text_col), labels.select("doc_id", "toxic"))
    store = Store(docs.sparkSession, "toxicity")
    rows = store.put("sample", rows)
    held = {r["toxic"]: r["n"] for r in rows.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    n1, n0 = held.get(1, 0), held.get(0, 0)
    if not n1 or not n0:
        return Model(Scores({}))
    count = lambda label: F.count(F.when(F.col("toxic") == label, 1)).cast("double")
    counted = _features(rows).groupBy("feature").agg(count(1).alias("a"), count(0).alias("b"))
    scored = counted.select("feature", log_odds(F.col("a"), F.col("b"), n1, n0).alias("score")).where("score is not null")
    scores = Scores({r["feature"]: r["score"] for r in scored.collect()})
    ordinary = rows.where("toxic = 0")
    rate = _rate(sorted((r["score"] - DRIFT, r["n"]) for r in _tokens(ordinary, scores).collect()))
    # of a Gumbel law with scale 1, exp(-location) is the mean of exp(-X); here X = rate * best score - ln n
    chance = F.avg(F.greatest("n", F.lit(1)) * F.exp(-F.lit(rate) * F.col("top")))
    model = Model(scores, rate, -math.log(_evidence(ordinary, Model(scores, rate)).agg(chance).head()[0]))
    found = sorted(_evidence(rows, model).select("toxic", "best", "others").collect())
    x = np.array([[1.0, math.log1p(r["best"]), math.log1p(r["others"])] for r in found])
    w = _logistic(x, np.array([float(r["toxic"]) for r in found]))
    store.drop("sample")
    w[0] += math.log(sizes[1] / n1) - math.log(sizes[0] / n0)  # the classes were sampled unevenly
    return replace(model, weights=(float(w[0]), float(max(0.0, w[1])), float(max(0.0, w[2]))))


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score, passages: significant segments as words [start, end) with their excess."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("excess", pa.float64())]))
        for b in slices(batches):
            found = [model.passages(t) for t in b.column("text").to_pylist()]
            scores = [model.of_evidence(model.sum_up(x)) for x in found]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(scores, pa.float64()), pa.array([[{"start": s, "end": e, "excess": x} for s, e, x in f] for f in found], kind)], ["doc_id", "score", "passages"])

    return texts_of(docs, id_col, text_col).mapInArrow(run, "doc_id long, score double, passages array<struct<start: long, end: long, excess: double>>")


def predict(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted (score >= 0.5), n_passages."""
    scored = score(docs, learn(docs, labels, id_col, text_col), id_col, text_col)
    return scored.select("doc_id", F.coalesce(remainder("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("passages").cast("long").alias("n_passages"))
