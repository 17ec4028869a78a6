"""Quality classification by naive Bayes support vectors.

Indicators of word and word-shape n-grams are scaled by the log ratio of their class counts; a linear model
with hinge loss is fitted to them by dual coordinate descent and its margin is calibrated to a probability.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.sample import SAMPLE, labelled_sample
from livejoin.llm.store import returning, tidy
from livejoin.llm.text import WordHasher, column_of, distinct, mix, row_slices, space_table, string_bytes, whole_rows

BITS = 18
_UPPER, _LOWER, _DIGIT, _MARK, _OTHER = range(5)


def _byte_kinds() -> np.ndarray:
    kinds = np.full(256, _MARK, np.int64)
    kinds[65:91], kinds[97:123], kinds[48:58], kinds[128:] = _UPPER, _LOWER, _DIGIT, _OTHER
    return kinds


class NgramIndicators:
    """Distinct hashed features of each text: one and two words; one, two and three word shapes, where a
    shape tells the kinds of characters, a final mark, and whether a word repeats one of the two before."""

    def __init__(self, bits: int = BITS) -> None:
        self.words, self.kinds, self.bits = WordHasher(space_table()), _byte_kinds(), bits

    def __call__(self, offs: np.ndarray, raw: np.ndarray):
        """(features, bounds): the features of text i are features[bounds[i]:bounds[i + 1]]."""
        starts, ends, h, first = self.words(offs, raw)
        data, docs = raw[offs[0] : offs[-1]], len(offs) - 1
        doc = np.repeat(np.arange(docs), np.diff(first))
        kinds, shape = self.kinds[data], np.zeros(len(h), np.uint64)
        for kind in range(5):
            sums = np.concatenate([[0], np.cumsum(kinds == kind)])
            shape = shape * np.uint64(3) + np.minimum(sums[ends] - sums[starts], 2).astype(np.uint64)
        last = data[ends - 1].astype(np.uint64) if len(ends) else shape
        shape = shape * np.uint64(257) + np.where(kinds[ends - 1] == _MARK, last, np.uint64(256)) if len(ends) else shape

        def back(x: np.ndarray, k: int) -> np.ndarray:
            out = np.zeros(len(x), np.uint64)
            if len(x) > k:
                same = doc[k:] == doc[:-k]
                out[k:][same] = x[:-k][same]
            return out

        repeat = (h == back(h, 1)).astype(np.uint64) * np.uint64(2) + (h == back(h, 2)).astype(np.uint64)
        shape = mix(shape * np.uint64(4) + repeat + np.uint64(1))
        one, two = back(shape, 1), back(shape, 2)
        made = [h, mix(h * np.uint64(3) + back(h, 1)), shape + np.uint64(5), mix(shape * np.uint64(7) + one), mix(mix(shape * np.uint64(11) + one) + two)]
        shift = np.uint64(64 - self.bits)
        empty = np.flatnonzero(np.diff(first) == 0)
        keys = np.concatenate([(np.tile(doc, len(made)).astype(np.int64) << self.bits) | (np.concatenate(made) >> shift).astype(np.int64), empty << self.bits])
        keys = distinct(keys)
        return keys & ((1 << self.bits) - 1), np.searchsorted(keys >> self.bits, np.arange(docs + 1))


def log_count_ratios(rows: list[np.ndarray], y: np.ndarray, size: int, smooth: float = 1.0) -> np.ndarray:
    """log of (share of the feature in class 1 / share in class 0)."""
    counts = [smooth + np.bincount(np.concatenate([r for r, t in zip(rows, y, strict=True) if t == c] or [np.zeros(0, np.int64)]), minlength=size) for c in (0, 1)]
    return np.log(counts[1] / counts[1].sum()) - np.log(counts[0] / counts[0].sum())


def dual_coordinate_descent(rows: list[np.ndarray], values: list[np.ndarray], y: np.ndarray, size: int, cost: float = 1.0, rounds: int = 12, seed: int = 3) -> np.ndarray:
    """Weights (the last is the bias) that minimise |w|^2 / 2 + cost * sum of hinge losses; one multiplier per row."""
    w, alpha, sign = np.zeros(size + 1), np.zeros(len(y)), np.where(y > 0, 1.0, -1.0)
    diagonal = np.array([(v * v).sum() + 1.0 for v in values])
    random = np.random.default_rng(seed)
    for _ in range(rounds):
        moved = 0.0
        for i in random.permutation(len(y)):
            gradient = sign[i] * (w[rows[i]] @ values[i] + w[size]) - 1.0
            new = min(max(alpha[i] - gradient / diagonal[i], 0.0), cost)
            if (step := (new - alpha[i]) * sign[i]) != 0.0:
                alpha[i] = new
                w[rows[i]] += step * values[i]
                w[size] += step
                moved = max(moved, abs(step))
        if moved < 1e-4:
            break
    return w


def sigmoid_fit(x: np.ndarray, y: np.ndarray, rounds: int = 50) -> tuple[float, float]:
    """(a, b) of the logistic curve 1 / (1 + exp(-(a x + b))) that fits best, by Newton steps on softened labels."""
    pos, neg = max((y > 0).sum(), 1), max((y == 0).sum(), 1)
    target = np.where(y > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))

    def loss(a: float, b: float) -> float:
        z = a * x + b
        return float((np.logaddexp(0, z) - target * z).sum() + 5e-5 * a * a)

    a, b = 1.0, 0.0
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a * x + b, -30, 30)))
        d, s = p - target, p * (1 - p) + 1e-9
        g = np.array([(d * x).sum() + 1e-4 * a, d.sum()])
        h = np.array([[(s * x * x).sum() + 1e-3, (s * x).sum()], [(s * x).sum(), s.sum() + 1e-6]])
        step, share, before = np.linalg.solve(h, g), 1.0, loss(a, b)
        while share > 1e-9 and loss(a - share * step[0], b - share * step[1]) > before:
            share /= 2
        a, b = a - float(share * step[0]), b - float(share * step[1])
        if np.abs(share * step).max() < 1e-7:
            break
    return a, b


def fit(sample: list[tuple[str, int]], bits: int = BITS) -> dict:
    """The model: `gain` of each feature in the margin, `norm` (squared) of each, and the calibration.

    A fifth of the sample calibrates the margin.  Without examples of both classes every score is the share
    of class 1 in the sample, or one half.
    """
    size = 1 << bits
    y = np.array([t for _, t in sample], np.int64)
    if len(set(y.tolist())) < 2:
        share = float(y.mean()) if len(y) else 0.5
        share = min(max(share, 1e-3), 1 - 1e-3)
        return {"gain": np.zeros(size, np.float32), "norm": np.ones(size, np.float32), "bias": 0.0, "a": 0.0, "b": float(np.log(share / (1 - share))), "bits": bits}
    indicators, rows = NgramIndicators(bits), []
    for text, _ in sample:
        data = np.frombuffer(text.encode(), np.uint8)
        rows.append(indicators(np.array([0, len(data)]), data)[0].astype(np.int32))
    part = np.arange(len(y)) % 5 == 0
    if len(set(y[part].tolist())) < 2 or len(set(y[~part].tolist())) < 2:
        part[:] = False
    use = np.flatnonzero(~part)
    ratio = log_count_ratios([rows[i] for i in use], y[use], size)
    values = [(v := ratio[r]) / max(np.sqrt((v * v).sum()), 1e-9) for r in rows]
    w = dual_coordinate_descent([rows[i] for i in use], [values[i] for i in use], y[use], size)
    margin = np.array([w[r] @ v + w[size] for r, v in zip(rows, values, strict=True)])
    tuned = part if part.any() else ~part
    a, b = sigmoid_fit(margin[tuned], y[tuned])
    return {"gain": (w[:size] * ratio).astype(np.float32), "norm": (ratio * ratio).astype(np.float32), "bias": float(w[size]), "a": a, "b": b, "bits": bits}


def _scorer(shared, place: int | None = None):
    @returning
    def score(batches):
        model = shared.value
        indicators = NgramIndicators(model["bits"])
        for batch in batches:
            offs, raw = string_bytes(column_of(batch, place))
            for i, j in row_slices(offs):
                features, bounds = indicators(offs[i : j + 1], raw)
                gain, norm = (np.add.reduceat(model[k][features].astype(np.float64), bounds[:-1]) for k in ("gain", "norm"))
                margin = gain / np.maximum(np.sqrt(norm), 1e-9) + model["bias"]
                p = 1 / (1 + np.exp(-np.clip(model["a"] * margin + model["b"], -30, 30)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.array(p)], ["doc_id", "score"])

    return score


def quality_scores(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label: str = "quality", parts: int = 4, rest: int = 2, sample: int = SAMPLE) -> DataFrame:
    """One row for each row of `docs`: doc_id and score, the probability of label 1.

    Fitted on at most `sample` labelled documents whose crc32(id) mod `parts` is not `rest`; only the text is
    an input.  Null and empty texts are scored by the feature that marks emptiness; equal texts score alike.
    With no labels of both classes every score is the share of class 1, or one half.
    """
    shared = _fitted(docs, labels, id_col, text_col, label, parts, rest, sample)
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_scorer(shared), "doc_id long, score double")


def _fitted(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label: str, parts: int, rest: int, sample: int):
    shared = docs.sparkSession.sparkContext.broadcast(fit(labelled_sample(docs, labels, label, parts, rest, sample, id_col, text_col)))
    tidy(docs.sparkSession)
    return shared


def good_documents(docs: DataFrame, labels: DataFrame, least: float, id_col: str = "doc_id", text_col: str = "text", label: str = "quality", parts: int = 4, rest: int = 2, sample: int = SAMPLE) -> DataFrame:
    """The rows of `docs` whose probability of label 1 is at least `least`.  Rows travel whole and are judged on their
    own texts; ids serve the labels only."""
    shared, rows = _fitted(docs, labels, id_col, text_col, label, parts, rest, sample), whole_rows(docs)
    scored = rows.mapInArrow(_scorer(shared, docs.columns.index(text_col)), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double")
    return scored.where(F.col("score") >= least).select("doc_id.*").toDF(*docs.columns)
