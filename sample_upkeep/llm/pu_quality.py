"""Operator 2: a quality classifier by positive-unlabelled learning.

Trusted positives (labelled good) and unlabelled web text train a classifier of shape statistics
of whole texts; bad labels are not used. With the logistic loss the unbiased risk is

    prior * E_pos[loss(g)] + max(0, E_unl[loss(-g)] - prior * E_pos[loss(-g)]),

the maximum being the non-negative part. For a linear score this clipped risk is the larger one of
two convex functions, the first term and the unbiased risk: where the minimum of the unbiased risk
has a negative part below zero, the clip acts, and the minimum lies where a mixture of both
functions is least and the part is zero. That mixture is found by bisection, each minimum by Newton
steps of several lengths tried at once; each turn is one aggregation over all rows (sums by task,
then by term). The class prior is estimated from the scores of a first fit: over regions of high
scores, the least ratio of the unlabelled to the positive share.

All rows of the training folds take part, none is sampled. Labels, language, source and id are
never inputs of a score.

Defined cases: a null text is an empty one and gets a score; a document with several labels counts
as good if their mean is at least a half; labels of unknown documents are ignored; with no positive
to learn from every score is the estimated prior's start value; repeated rows are scored alike.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, stage_table

#: The prior that the first steps assume.
START_PRIOR = 0.7
RIDGE = 1e-4
#: Lengths at which each Newton step is tried.
STRIDES = (1.0, 0.6, 0.35, 0.2, 0.1, 0.04)
#: A fall of the risk that ends the steps, and a negative part that counts as below zero.
FALL = 1e-5
NAMES = (
    "log_chars", "log_words", "word_length", "adjacent_repeats", "type_share", "type_power", "upper", "digit", "loud", "symbol",
    "stops", "lines", "repeated_lines", "top_word", "long_words", "wide", "other_marks",
)
_CLASSES = {
    "upper": b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", "digit": b"0123456789", "loud": b"!?", "symbol": b"#*$%&|<>=+@^~{}[]\\_", "stops": b".,;:",
    "wide": bytes(range(128, 256)), "other_marks": b"\"'()/-`",
}


def features(text: str) -> list[float]:
    """Shape statistics of a whole text, each of bounded size."""
    raw = text.encode("utf-8", "surrogatepass")
    n = max(1, len(raw))
    words = text.split()
    m = max(1, len(words))
    share = {k: (len(raw) - len(raw.translate(None, c))) / n for k, c in _CLASSES.items()}
    kinds = set(words)
    lines = [x for x in text.split("\n") if x]
    adjacent = sum(map(eq, words, words[1:])) / m
    word_chars = sum(map(len, words))
    first = max(words, key=words.count) if 0 < len(words) <= 12 else None
    top = words.count(first) / m if first else _most(words, kinds) / m if words else 0.0
    return [
        math.log1p(len(text)) / 10, math.log1p(len(words)) / 10, min(word_chars / m, 30) / 10, adjacent ** 0.5, len(kinds) / m,
        math.log1p(len(kinds)) / math.log1p(m), share["upper"] ** 0.5, share["digit"] ** 0.5, share["loud"] ** 0.5, share["symbol"] ** 0.5,
        share["stops"] ** 0.5, (len(lines) / m) ** 0.5, (1 - len(set(lines)) / len(lines)) ** 0.5 if lines else 0.0, top ** 0.5,
        sum(len(w) > 20 for w in kinds) / max(1, len(kinds)), share["wide"] ** 0.5, share["other_marks"] ** 0.5,
    ]


def _most(words: list[str], kinds: set[str]) -> int:
    """How often the most frequent word stands in a text; no more than all but the other kinds."""
    if len(kinds) == len(words):
        return 1
    counts: dict[str, int] = {}
    get = counts.get
    for w in words:
        counts[w] = get(w, 0) + 1
    return max(counts.values())


def feature_table(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, x (array of features): one pass over the texts."""
    kind = docs.schema[doc_id].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = np.array([features(t or "") for t in batch.column(1).to_pylist()], np.float64).reshape(-1, len(NAMES))
            values = pa.ListArray.from_arrays(np.arange(0, rows.size + 1, len(NAMES), dtype=np.int32), pa.array(rows.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), values], names=["doc_id", "x"])

    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, f"doc_id {kind}, x array<double>")


def _rows(batch: pa.RecordBatch, column: str) -> np.ndarray:
    return batch.column(column).flatten().to_numpy(zero_copy_only=False).reshape(-1, len(NAMES))


def _summed(df: DataFrame, of, size: int) -> np.ndarray:
    """Sum a vector over all rows: one vector a task, added up by term."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size)
        for batch in batches:
            if batch.num_rows:
                total += of(batch)
        where = np.flatnonzero(total)
        yield pa.RecordBatch.from_pydict({"k": pa.array(where, pa.int32()), "v": pa.array(total[where])})

    out = np.zeros(size)
    for k, v in df.mapInArrow(run, "k int, v double").groupBy("k").agg(F.sum("v")).collect():  # one row for each term
        out[k] = v
    return out


def _expanded(x: np.ndarray, centre: np.ndarray, spread: np.ndarray) -> np.ndarray:
    """A constant, the standardised features, and their squares."""
    z = np.clip((x - centre) / spread, -6, 6)
    return np.concatenate([np.ones((len(z), 1)), z, z * z - 1], axis=1)


class PUModel:
    """The fitted classifier: everything a score needs."""

    def __init__(self, centre: np.ndarray, spread: np.ndarray, weights: np.ndarray, prior: float):
        self.centre, self.spread, self.weights, self.prior = centre, spread, weights, prior

    def margin(self, x: np.ndarray) -> np.ndarray:
        # row by row, so that equal rows have equal scores wherever they stand
        return np.clip((_expanded(x, self.centre, self.spread) * self.weights).sum(1), -30, 30)

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.margin(x)))


class Sums:
    """Sums over all rows for one vector of weights, and what follows from them."""

    def __init__(self, raw: np.ndarray, d: int, prior: float):
        n, n_pos = max(raw[0], 1), max(raw[1], 1)
        loss, pos_loss, pos_gain = raw[2] / n, prior * raw[3] / n_pos, prior * raw[4] / n_pos
        s, pos, pos_s = (raw[5 + i * d : 5 + (i + 1) * d] for i in range(3))
        curves = raw[5 + 3 * d :].reshape(2, d, d)
        #: E_unl[loss(-g)] - prior * E_pos[loss(-g)]
        self.negative = loss - pos_loss
        #: The first term, and the unbiased risk.
        self.values = pos_gain, pos_gain + self.negative
        self.slopes = prior * (pos_s - pos) / n_pos, s / n - prior * pos / n_pos
        self.curves = prior * curves[1] / n_pos, curves[0] / n

    @property
    def risk(self) -> float:
        return max(self.values)

    def mixed(self, part: float) -> tuple[float, np.ndarray, np.ndarray]:
        return tuple(part * a + (1 - part) * b for a, b in (self.values, self.slopes, self.curves))


def sums_at(train: DataFrame, model: PUModel, weights: list[np.ndarray], prior: float) -> list[Sums]:
    """One pass over ``train`` (x, pos) for several vectors of weights."""
    d = len(model.weights)
    size = 5 + 3 * d + 2 * d * d

    def of(batch: pa.RecordBatch) -> np.ndarray:
        f = _expanded(_rows(batch, "x"), model.centre, model.spread)
        pos = batch.column("pos").to_numpy(zero_copy_only=False).astype(float)
        out = []
        for w in weights:
            g = np.clip(f @ w, -30, 30)
            s, loss = 1 / (1 + np.exp(-g)), np.logaddexp(0, g)  # the loss of calling a row bad
            curve = s * (1 - s)
            out += [
                [len(g), pos.sum(), loss.sum(), (pos * loss).sum(), (pos * np.logaddexp(0, -g)).sum()], f.T @ s, f.T @ pos, f.T @ (s * pos),
                ((f * curve[:, None]).T @ f).ravel(), ((f * (curve * pos)[:, None]).T @ f).ravel(),
            ]
        return np.concatenate(out)

    return [Sums(raw, d, prior) for raw in _summed(train, of, size * len(weights)).reshape(len(weights), size)]


def _ridge(d: int) -> np.ndarray:
    keep = np.full(d, RIDGE)
    keep[0] = 1e-6
    return keep


def _least(train: DataFrame, model: PUModel, prior: float, part: float, weights: np.ndarray, steps: int) -> tuple[np.ndarray, Sums]:
    """Minimise ``part`` * first term + (1 - part) * unbiased risk + ridge by Newton steps."""
    keep = _ridge(len(weights))

    def value(s: Sums, w: np.ndarray) -> float:
        return s.mixed(part)[0] + w @ (keep * w) / 2

    now = sums_at(train, model, [weights], prior)[0]
    for _ in range(steps):
        _, slope, curve = now.mixed(part)
        step = np.linalg.solve(curve + np.diag(keep + 1e-6), slope + keep * weights)
        tried = [weights - t * step for t in STRIDES]
        found = sums_at(train, model, tried, prior)
        k = min(range(len(tried)), key=lambda i: value(found[i], tried[i]))
        fallen = value(now, weights) - value(found[k], tried[k])
        if fallen > 0:
            weights, now = tried[k], found[k]
        if fallen < FALL:
            break
    return weights, now


def minimise(train: DataFrame, model: PUModel, prior: float, steps: int = 14, turns: int = 8) -> PUModel:
    """The weights of the least clipped risk, from the model's weights."""
    weights, now = _least(train, model, prior, 0.0, model.weights, steps)
    if now.negative < -FALL:  # the clip acts
        low, high, inside, best = 0.0, 1.0, np.zeros_like(weights), (math.inf, weights)
        for _ in range(turns):
            part = (low + high) / 2
            # from weights whose negative part is not below zero: beyond it the risk is flat and far away
            weights, now = _least(train, model, prior, part, inside, steps)
            best = min(best, (now.risk + weights @ (_ridge(len(weights)) * weights) / 2, weights), key=lambda x: x[0])
            if now.negative < 0:
                low = part
            else:
                high, inside = part, weights
            if abs(now.negative) < 1e-3:
                break
        weights = best[1]
    return PUModel(model.centre, model.spread, weights, prior)


def estimate_prior(train: DataFrame, model: PUModel, least_mass: float = 0.5) -> float:
    """The least ratio, over regions of high scores that hold ``least_mass`` of the positives, of
    the unlabelled share to the positive share, with a margin for chance."""
    bins = 200

    def of(batch: pa.RecordBatch) -> np.ndarray:
        k = np.minimum((model.score(_rows(batch, "x")) * bins).astype(int), bins - 1)
        pos = batch.column("pos").to_numpy(zero_copy_only=False).astype(float)
        return np.concatenate([np.bincount(k, minlength=bins), np.bincount(k, pos, minlength=bins)]).astype(float)

    t = _summed(train, of, 2 * bins)
    unl, pos = (np.cumsum(c[::-1]) for c in (t[:bins], t[bins:]))
    if not pos[-1]:
        return START_PRIOR
    a, b = unl / unl[-1], pos / pos[-1]
    chance = (np.sqrt(a * (1 - a) / unl[-1]) + np.sqrt(b * (1 - b) / pos[-1])) / 2
    ratios = ((a + chance) / np.maximum(b - chance, 1e-9))[b >= least_mass]
    return float(np.clip(ratios.min(), 0.02, 0.98))


def fit(train: DataFrame, first_steps: int = 5) -> PUModel:
    """Fit on (x, pos): pos is 1 for trusted positives, all rows are the unlabelled text."""
    k = len(NAMES)

    def moments(batch: pa.RecordBatch) -> np.ndarray:
        x = _rows(batch, "x")
        return np.concatenate([[len(x)], x.sum(0), (x * x).sum(0)])

    t = _summed(train, moments, 1 + 2 * k)
    n = max(t[0], 1)
    centre = t[1 : 1 + k] / n
    spread = np.sqrt(np.maximum(t[1 + k :] / n - centre**2, 0)) + 1e-3
    start = np.zeros(1 + 2 * k)
    start[0] = math.log(START_PRIOR / (1 - START_PRIOR))
    model = PUModel(centre, spread, start, START_PRIOR)
    if not train.where("pos = 1").take(1):
        return model
    weights, _ = _least(train, model, START_PRIOR, 0.0, start, first_steps)
    model = PUModel(centre, spread, weights, START_PRIOR)
    return minimise(train, model, estimate_prior(train, model))


def score_documents(docs: DataFrame, labels: DataFrame, folds: int = 5, threshold: float = 0.3, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted of every document; labels of held-out rows are not read."""
    table = stage_table(feature_table(docs, doc_id, text).withColumn("held_out", crc_mod("doc_id", folds) == 0), "features")
    good = labels.groupBy(F.col("doc_id").alias("label_id")).agg((F.avg("quality") >= 0.5).alias("good")).where("good")
    train = table.where(~F.col("held_out")).join(good, F.col("doc_id") == F.col("label_id"), "left")
    train = stage_table(train.select("x", F.coalesce(F.col("good"), F.lit(False)).cast("int").alias("pos")), "train")
    model = fit(train)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            score = model.score(_rows(batch, "x")) if batch.num_rows else np.empty(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score)], names=["doc_id", "held_out", "score"])

    kind = table.schema["doc_id"].dataType.simpleString()
    scored = table.select("doc_id", "held_out", "x").mapInArrow(run, f"doc_id {kind}, held_out boolean, score double")
    return scored.withColumn("predicted", (F.col("score") >= threshold).cast("int"))
