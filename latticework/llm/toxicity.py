"""Toxicity by maximum-scoring segments over token log-odds.

Training compares toxic with clean rows. The units are words and their beginnings of
three to six letters (``vequ*``), as insults inflect; a unit's weight is a lower
confidence bound of the log-odds of its document rates under an informative Dirichlet
prior (the pooled rates), and units of a clearly positive weight enter the lexicon. Near copies count once: of rows
with the same least window hash one teaches. A token scores as its best unit, any other
token a small negative constant. One linear pass over a text finds all maximal-scoring
segments; the chance that a clean text of that length has a segment as good
follows the extreme-value law with the lambda that solves sum p(w) exp(lambda s(w)) = 1.
The log of that expectation, calibrated on the training rows, is the score.

The classifier is fitted on at most ``SAMPLE`` labelled rows, the ones smallest by hash
of ``doc_id``; scoring covers every document's whole text.

Defined cases: a null or empty text has no token and scores lowest; a null ``doc_id``
is scored and not held out; null labels and labels of absent documents teach
nothing, of contradicting labels the toxic one counts, of rows that share an id one teaches; without toxic rows the
lexicon is empty and all score 0; repeated rows are scored alike; extra columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import staged, window_hashes, word_hashes

SAMPLE = 12_000
FOLD, HELD_OUT = 4, 2
#: Lexicon: a unit's weight is the lower confidence bound (so many deviations below its log-odds), at least this.
DEVIATIONS, LEAST_WEIGHT = 1.0, 1.0
#: Least toxic rows of a unit, most units; letters of a word's beginnings.
LEAST_ROWS, MOST_UNITS, BEGINNINGS = 3, 50_000, (3, 4, 5, 6)
#: Prior rows, and the score of a token outside the lexicon.
PRIOR, NEUTRAL = 20.0, -0.1
KARLIN_K = 0.1
LEAST_SCORE = 0.3
SIGNIFICANT = 0.01

_token = re.compile(r"[^\W\d_]+").findall


@dataclass
class Model:
    weights: dict[str, float] = field(default_factory=dict)
    heads: set[str] = field(default_factory=set)  # first letters of all units, up to three
    rate: float = 1.0  # lambda of the extreme-value law
    intercept: float = -30.0
    slope: float = 0.0

    def evidence(self, best: float, n: int) -> float:
        """Minus the log of the expected number of such segments in a clean text of n tokens."""
        return self.rate * best - math.log(KARLIN_K * max(n, 1))

    def score(self, best: float, n: int) -> float:
        return 1 / (1 + math.exp(min(700.0, -(self.intercept + self.slope * self.evidence(best, n))))) if self.weights else 0.0


def segments(scores: list[tuple[int, float]], neutral: float = NEUTRAL) -> list[tuple[int, int, float]]:
    """All maximal-scoring segments (first, last token, score), left to right.

    ``scores``: (token number, score) of the tokens that don't score ``neutral``.
    Each candidate keeps the running total before it (``low``) and at its end
    (``high``); a new one absorbs earlier candidates that it can extend with gain.
    """
    stack: list[tuple[int, int, float, float, int]] = []  # first, last, low, high, nearest candidate with a smaller low
    total, at = 0.0, -1
    for place, s in scores:
        total += neutral * (place - at - 1)
        at = place
        if s <= 0:
            total += s
            continue
        first, low, high = place, total, total + s
        total = high
        while True:
            j = len(stack) - 1
            while j >= 0 and stack[j][2] >= low:
                j = stack[j][4]
            if j < 0 or stack[j][3] >= high:
                break
            first, low = stack[j][0], stack[j][2]
            del stack[j:]
        stack.append((first, place, low, high, j))
    return [(a, b, high - low) for a, b, low, high, _ in stack]


def tokens(text: str) -> list[str]:
    return _token(text.lower())


def units(token: str) -> list[str]:
    return [token, *(token[:k] + "*" for k in BEGINNINGS if len(token) >= k)]


def passages(text: str, model: Model) -> tuple[int, list[tuple[int, int, float]]]:
    own, weights, heads = tokens(text), model.weights, model.heads
    likely = [(i, t) for i, t in enumerate(own) if t[:3] in heads]
    scored = [(i, max((weights[u] for u in units(t) if u in weights), default=0.0)) for i, t in likely]
    return len(own), segments([x for x in scored if x[1] > 0])


def _score(model: Model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_tokens, best, score, found = [], [], [], []
            for text in batch.column("text").to_pylist():
                n, segs = passages(text or "", model)
                top = max((s for *_, s in segs), default=0.0)
                n_tokens.append(n)
                best.append(top)
                score.append(model.score(top, n))
                found.append([{"first": a, "last": b, "score": s} for a, b, s in segs if math.exp(min(50.0, -model.evidence(s, n))) <= SIGNIFICANT])
            kind = pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32()), ("score", pa.float64())]))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(n_tokens, pa.int64()), pa.array(best, pa.float64()), pa.array(score, pa.float64()), pa.array(found, kind)],
                names=["doc_id", "n_tokens", "best", "score", "passages"],
            )

    return run


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, n_tokens, best, score, passages): passages are the significant segments, in token numbers."""
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(_score(model), "doc_id long, n_tokens long, best double, score double, passages array<struct<first:int,last:int,score:double>>")


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % FOLD == HELD_OUT, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """(doc_id, text, toxic) of at most ``sample`` labelled rows outside the held-out fold."""
    own = labels.where("doc_id is not null and toxic is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg((F.max("toxic") > 0).cast("int").alias("toxic"))
    rows = docs.select(F.col("doc_id").cast("long"), "text")
    present = own.where(~held_out(F.col("doc_id"))).join(rows.select("doc_id"), "doc_id", "left_semi")
    chosen = present.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    # At most ``sample`` rows are broadcast; of rows that share an id one teaches.
    return rows.join(F.broadcast(chosen), "doc_id").groupBy("doc_id").agg(F.min_by("text", F.xxhash64("text")).alias("text"), F.max("toxic").alias("toxic"))


def _least_window(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = [(t or "").encode() for t in batch.column("text").to_pylist()]
        words, counts = word_hashes(texts)
        h, starts = window_hashes(words, counts, 5)
        doc = np.repeat(np.arange(len(texts)), counts)[starts]
        # A text too short for a window stands for itself, by its id.
        least = batch.column("doc_id").to_numpy(zero_copy_only=False).astype(np.uint64)
        long_ = np.unique(doc)
        least[long_] = np.iinfo(np.uint64).max
        np.minimum.at(least, doc, h)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic"), pa.array(least.view(np.int64))], names=["doc_id", "toxic", "least"])


def _row_counts(wanted: set[str] | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count: Counter = Counter()
        for batch in batches:
            for text in batch.column("text").to_pylist():
                own = {u for t in set(tokens(text or "")) for u in units(t)}
                count.update(own if wanted is None else own & wanted)
        keys = list(count)
        for i in range(0, len(keys), 50_000):
            part = keys[i : i + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array([count[k] for k in part], pa.int64())], names=["unit", "n"])

    return run


def lexicon(rows: DataFrame, prior: float = PRIOR) -> list[tuple[str, float, float]]:
    """(unit, weight, rate in clean rows) of at most ``MOST_UNITS`` units, best first; ``rows`` is a bounded sample."""
    marks = rows.mapInArrow(_least_window, "doc_id long, toxic int, least long").groupBy("least", "toxic").agg(F.min("doc_id").alias("doc_id"))
    chosen = F.broadcast(marks.select("doc_id"))  # at most the sample
    own = staged(rows.join(chosen, "doc_id", "left_semi"))
    sizes = {r["toxic"]: r["count"] for r in own.groupBy("toxic").count().collect()}
    toxic, clean = sizes.get(1, 0), sizes.get(0, 0)
    if not toxic or not clean:
        return []
    schema = "unit string, n long"
    frequent = own.where("toxic = 1").mapInArrow(_row_counts(None), schema).groupBy("unit").agg(F.sum("n").alias("n")).where(F.col("n") >= LEAST_ROWS)
    in_toxic = {r["unit"]: r["n"] for r in frequent.orderBy(F.desc("n"), "unit").limit(20 * MOST_UNITS).collect()}
    found = own.where("toxic = 0").mapInArrow(_row_counts(set(in_toxic)), schema).groupBy("unit").agg(F.sum("n").alias("n")).collect()
    in_clean = {r["unit"]: r["n"] for r in found}
    out = []
    for unit, one in in_toxic.items():
        none = in_clean.get(unit, 0)
        if one + none == toxic + clean:
            continue  # in every row
        share = prior * (one + none) / (toxic + clean)
        a, b = one + share, none + share
        log_odds = math.log(a / (toxic + prior - a)) - math.log(b / (clean + prior - b))
        weight = log_odds - DEVIATIONS * math.sqrt(1 / a + 1 / b)
        if weight >= LEAST_WEIGHT:
            out.append((-weight, unit, weight, b / (clean + prior)))
    return [(u, w, r) for _, u, w, r in sorted(out)[:MOST_UNITS]]


def solve_rate(weights: list[float], rates: list[float], neutral: float = NEUTRAL) -> float:
    """The positive lambda with sum p exp(lambda s) = 1 over the lexicon and the neutral rest."""
    w, p = np.array(weights), np.array(rates)
    rest = max(1e-9, 1 - p.sum())
    value = lambda x: float((p * np.exp(np.minimum(x * w, 700))).sum() + rest * math.exp(x * neutral) - 1)
    low, high = 1e-9, 1.0
    while value(high) < 0 and high < 1e3:
        high *= 2
    for _ in range(80):
        mid = (low + high) / 2
        low, high = (mid, high) if value(mid) < 0 else (low, mid)
    return high


def calibrate(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Intercept and slope (not negative) of a ridge logistic regression, by Newton's method."""
    mean, spread = x.mean(), max(x.std(), 1e-9)
    z = np.c_[np.ones(len(x)), (x - mean) / spread]
    b = np.zeros(2)
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(z @ b, -35, 35)))
        gradient = z.T @ (y - p) - 0.1 * b
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + 0.1 * np.eye(2), gradient)
        b += step
        if abs(step).max() < 1e-9:
            break
    slope = max(0.0, b[1]) / spread
    return float(b[0] - slope * mean), float(slope)


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model:
    rows = staged(training_rows(docs, labels, sample))
    chosen = lexicon(rows)
    if not chosen:
        return Model()
    mean_length = max(1.0, rows.agg(F.avg(F.size(F.split("text", r"\s+")))).first()[0] or 1.0)
    weights = {u: w for u, w, _ in chosen}
    rate = solve_rate([w for _, w, _ in chosen], [r / mean_length / (1 + len(BEGINNINGS)) for *_, r in chosen])
    model = Model(weights, {u.rstrip("*")[:3] for u in weights}, rate)
    marked = rows.select(F.col("toxic").cast("long").alias("doc_id"), "text")  # the label travels in the id's place
    pairs = score(marked, model).select("n_tokens", "best", F.col("doc_id").alias("toxic")).collect()  # one for each sampled row
    x = np.array([model.evidence(r["best"], r["n_tokens"]) for r in pairs])
    model.intercept, model.slope = calibrate(x, np.array([float(r["toxic"] > 0) for r in pairs]))
    return model


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs, fit(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= LEAST_SCORE).cast("int").alias("predicted"), F.size("passages").alias("n_passages"))
