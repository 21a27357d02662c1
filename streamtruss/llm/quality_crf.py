"""Quality classifier: a linear-chain conditional random field over the lines of a document.

Each line is described by shares of its characters and words and by the same shares of the lines before and after. Two
states, good and bad, with learned transitions; the forward-backward marginals, weighted by the lines' lengths,
make the document's quality, which a logistic curve calibrates. Labels are of documents, states of lines: training begins
with the document's label on all its lines, then lets lines differ from it as far as the model says and the document's
mean stays near its label.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.llm.common import STEP_CHARS, fold, slice_hashes, slices, steps, tidy

#: The bounded sample that the model is fitted on: labelled rows at most (those of the least hashes), and lines of one document
#: at most, in runs of neighbouring lines spread over all of it.
MOST_LABELLED, MOST_LINES, RUN_LINES = 4_000, 2_000, 50
#: Mean state of a good document's lines that training aims at, and of a bad one's.
MEAN_GOOD, MEAN_BAD = 0.9, 0.1
#: Shares that describe a line.
N_SHARES = 12
THRESHOLD = 0.3

_kinds = np.zeros(256, dtype=np.uint8)
for _i, _set in enumerate((b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz" + bytes(range(128, 256)), b"0123456789", b" \t\r\x0b\x0c", b"!", b"|", b".,;:?'\"()-"), 1):
    _kinds[list(_set)] = _i
UPPER, LETTER, DIGIT, BLANK, SHOUT, BAR, POINT = range(1, 8)  # 0: other signs


def line_shares(texts: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Shares of every line (lines x N_SHARES), lengths in bytes, and the first line of each text (len + 1).

    A text is cut at line feeds; null and empty texts are one empty line.
    """
    coded = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    joined = b"\n".join(coded) + b"\n"
    raw = np.frombuffer(joined, dtype=np.uint8)
    ends = np.flatnonzero(raw == 10)
    starts = np.concatenate(([0], ends[:-1] + 1))
    first = np.searchsorted(starts, np.concatenate(([0], np.cumsum([len(c) + 1 for c in coded]))))
    kinds = _kinds[raw]

    def count(mask: np.ndarray) -> np.ndarray:
        sums = np.concatenate(([0], np.cumsum(mask, dtype=np.int64)))
        return (sums[ends] - sums[starts]).astype(np.float64)

    size = (ends - starts).astype(np.float64)
    by = [count(kinds == k) for k in range(8)]
    blank = (kinds == BLANK) | (raw == 10)
    w_start = np.flatnonzero(~blank & np.concatenate(([True], blank[:-1])))
    w_end = np.flatnonzero(blank & np.concatenate(([False], ~blank[:-1])))
    line = np.searchsorted(ends, w_start)
    words = np.bincount(line, minlength=len(ends)).astype(np.float64)
    hashes = slice_hashes(raw, w_start, w_end)
    again = np.zeros(len(hashes), dtype=bool)
    again[1:] = (hashes[1:] == hashes[:-1]) & (line[1:] == line[:-1])
    repeats = np.bincount(line, weights=again, minlength=len(ends))
    safe, letters = np.maximum(size, 1), by[UPPER] + by[LETTER]
    shares = np.stack(
        [
            np.ones(len(ends)),
            by[UPPER] / np.maximum(letters, 1),
            letters / safe,
            by[DIGIT] / safe,
            by[BLANK] / safe,
            np.minimum(1, 8 * by[SHOUT] / safe),
            np.minimum(1, 8 * by[BAR] / safe),
            by[POINT] / safe,
            (by[0] - 0.0) / safe * 4,
            repeats / np.maximum(words, 1),
            np.log1p(words) / 5,
            np.minimum(2, size / np.maximum(words, 1) / 8),
        ],
        axis=1,
    )
    return shares, size, first


def _with_neighbours(shares: np.ndarray, first: np.ndarray) -> np.ndarray:
    before, after = np.zeros_like(shares), np.zeros_like(shares)
    before[1:], after[:-1] = shares[:-1], shares[1:]
    before[first[:-1]] = 0
    after[first[1:] - 1] = 0
    return np.concatenate((shares, before, after), axis=1)


def forward_backward(emission: np.ndarray, transition: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Marginals of the states of each line, summed pair marginals of the transitions, and the sum of log partitions.

    All chains advance together, one line a step.
    """
    length = np.diff(first)
    order = np.argsort(-length, kind="stable")
    start, length = first[:-1][order], length[order]
    alpha, beta = emission.copy(), np.zeros_like(emission)
    active = [int(np.searchsorted(-length, -t)) for t in range(int(length.max(initial=0)))]  # chains longer than t
    for t in range(1, len(active)):
        at = start[: active[t]] + t
        alpha[at] += np.logaddexp(alpha[at - 1, :1] + transition[0], alpha[at - 1, 1:] + transition[1])
    for t in range(len(active) - 2, -1, -1):
        at = start[: active[t + 1]] + t
        ahead = beta[at + 1] + emission[at + 1]
        beta[at] = np.logaddexp(transition[:, 0] + ahead[:, :1], transition[:, 1] + ahead[:, 1:])
    last = first[1:] - 1
    log_z = np.logaddexp(alpha[last, 0], alpha[last, 1])
    z = np.repeat(log_z, np.diff(first))
    marginal = np.exp(alpha + beta - z[:, None])
    inner = np.ones(len(emission), dtype=bool)
    inner[first[:-1]] = False
    at = np.flatnonzero(inner)
    pair = np.exp(alpha[at - 1][:, :, None] + transition[None] + (emission + beta)[at][:, None, :] - z[at][:, None, None]).sum(axis=0)
    return marginal, pair, float(log_z.sum())


class Model:
    """Weights of the field and of the calibration."""

    def __init__(self, weights: np.ndarray, transition: np.ndarray, slope: float, shift: float):
        self.weights, self.transition, self.slope, self.shift = weights, transition, slope, shift

    def document_marginals(self, shares: np.ndarray, size: np.ndarray, first: np.ndarray) -> np.ndarray:
        good = _with_neighbours(shares, first) @ self.weights
        marginal, _, _ = forward_backward(np.stack((np.zeros_like(good), good), axis=1), self.transition, first)
        weight = np.maximum(size, 1)
        return np.add.reduceat(marginal[:, 1] * weight, first[:-1]) / np.add.reduceat(weight, first[:-1])

    def score(self, texts: list) -> np.ndarray:
        out = [np.zeros(0)]
        for _, some in steps(texts, STEP_CHARS // 4):
            out.append(_logistic(self.slope * _logit(self.document_marginals(*line_shares(some))) + self.shift))
        return np.concatenate(out)

    def line_marginals(self, text: str) -> np.ndarray:
        """Probability of each line of one text to be good."""
        shares, _, first = line_shares([text])
        good = _with_neighbours(shares, first) @ self.weights
        return forward_backward(np.stack((np.zeros_like(good), good), axis=1), self.transition, first)[0][:, 1]


def _logit(p: np.ndarray) -> np.ndarray:
    p = np.clip(p, 1e-6, 1 - 1e-6)
    return np.log(p / (1 - p))


def _logistic(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -500, 500)))


def line_targets(marginal: np.ndarray, weight: np.ndarray, first: np.ndarray, labels: np.ndarray) -> np.ndarray:
    """Targets of the lines: their marginals, shifted in each document by one logit so that the weighted mean is what the label asks."""
    lengths = np.diff(first)
    x, want = _logit(marginal), np.where(labels > 0, MEAN_GOOD, MEAN_BAD)
    low, high = np.full(len(labels), -30.0), np.full(len(labels), 30.0)
    total = np.add.reduceat(weight, first[:-1])
    for _ in range(40):
        shift = (low + high) / 2
        mean = np.add.reduceat(_logistic(x + np.repeat(shift, lengths)) * weight, first[:-1]) / total
        low, high = np.where(mean < want, shift, low), np.where(mean < want, high, shift)
    return _logistic(x + np.repeat((low + high) / 2, lengths))


def fit(shares: np.ndarray, size: np.ndarray, first: np.ndarray, labels: np.ndarray, rounds: int = 200, again: int = 2, penalty: float = 1e-3) -> Model:
    """Likelihood of the lines' states by Adam, from their documents' labels and then again from line_targets; calibration by Newton steps."""
    if not len(labels):
        return Model(np.zeros(3 * N_SHARES), np.zeros((2, 2)), 0.0, 0.0)
    x, lengths, weight = _with_neighbours(shares, first), np.diff(first), np.maximum(size, 1)
    y = np.repeat(labels, lengths).astype(np.float64)
    each = np.repeat(1.0 / len(labels) / lengths, lengths)  # documents count alike
    inner = np.ones(len(y), dtype=bool)
    inner[first[:-1]] = False
    at = np.flatnonzero(inner)
    theta = np.zeros(x.shape[1] + 4)

    def marginals() -> tuple[np.ndarray, np.ndarray]:
        good = x @ theta[:-4]
        marginal, pair, _ = forward_backward(np.stack((np.zeros_like(good), good), axis=1), theta[-4:].reshape(2, 2), first)
        return marginal[:, 1], pair

    for turn in range(1 + again):
        if turn:
            y = line_targets(marginals()[0], weight, first, labels)
        before, after = y[at - 1], y[at]
        seen = np.array([[((1 - before) * (1 - after)).sum(), ((1 - before) * after).sum()], [(before * (1 - after)).sum(), (before * after).sum()]])
        m, v = np.zeros_like(theta), np.zeros_like(theta)
        for r in range(1, (rounds if not turn else rounds // 3) + 1):
            marginal, pair = marginals()
            gradient = np.concatenate((((y - marginal) * each) @ x, ((seen - pair) / max(1, len(at))).ravel())) - penalty * theta
            m, v = 0.9 * m + 0.1 * gradient, 0.99 * v + 0.01 * gradient**2
            theta = theta + (0.05 if turn else 0.15) * (m / (1 - 0.9**r)) / (np.sqrt(v / (1 - 0.99**r)) + 1e-8)
    model = Model(theta[:-4], theta[-4:].reshape(2, 2), 1.0, 0.0)
    u = _logit(model.document_marginals(shares, size, first))
    a, b = 1.0, 0.0
    for _ in range(30):
        p = _logistic(a * u + b)
        w = p * (1 - p) + 1e-6
        g = np.array([((labels - p) * u).sum() - 0.01 * a, (labels - p).sum() - 0.01 * b])
        h = np.array([[(w * u * u).sum() + 0.01, (w * u).sum()], [(w * u).sum(), w.sum() + 0.01]])
        step = np.linalg.solve(h, g)
        a, b = a + float(np.clip(step[0], -1, 1)), b + float(np.clip(step[1], -1, 1))
    model.slope, model.shift = a, b
    return model


def _spread(n: int) -> np.ndarray:
    """Which of a document's n lines teach: all, or MOST_LINES in runs of neighbours spread evenly."""
    if n <= MOST_LINES:
        return np.arange(n)
    runs = MOST_LINES // RUN_LINES
    return (np.linspace(0, n - RUN_LINES, runs).astype(np.int64)[:, None] + np.arange(RUN_LINES)).ravel()


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Model:
    """A model of the labelled rows outside the held-out fold, MOST_LABELLED at most, those of the least hashes.

    A document of more than MOST_LINES lines teaches by so many of them. Contradicting labels of one id count by their mean,
    rounded; rows that repeat an id or a text teach as often as they occur; null ids, labels and texts teach nothing.
    """
    known = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & (fold(id_col) != 0)).groupBy(F.col(id_col).alias("id")).agg(F.round(F.avg(label_col)).cast("int").alias("label"))
    chosen = known.orderBy(F.xxhash64("id"), "id").limit(MOST_LABELLED)
    sample = docs.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(chosen), "id").select("label", "text")  # MOST_LABELLED rows

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            label, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for at, some in steps(texts):
                shares, size, first = line_shares(some)
                cut = [a + _spread(b - a) for a, b in zip(first[:-1], first[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(label[at : at + len(some)], pa.int32()), pa.array([shares[c].tobytes() for c in cut], pa.binary()), pa.array([size[c].tobytes() for c in cut], pa.binary())], names=["label", "shares", "size"])

    rows = sample.mapInArrow(run, "label int, shares binary, size binary").toPandas()  # bounded by the two limits
    rows = rows.sort_values(["label", "shares", "size"])  # an order of their own, so that reruns agree
    sizes = [np.frombuffer(s, dtype=np.float64) for s in rows["size"]]
    shares = [np.frombuffer(s, dtype=np.float64).reshape(-1, N_SHARES) for s in rows["shares"]]
    first = np.concatenate(([0], np.cumsum([len(s) for s in sizes]))).astype(np.int64)
    return fit(np.concatenate(shares or [np.zeros((0, N_SHARES))]), np.concatenate(sizes or [np.zeros(0)]), first, rows["label"].to_numpy(dtype=np.float64))


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) of every row from its whole text alone; null and empty texts score as one empty line."""
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = [model.score(part.column(1).to_pylist()) for part in slices(batch)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate([np.zeros(0), *scores]))], names=[id_col, "score"])
        tidy()

    return docs.select(id_col, text_col).mapInArrow(run, f"{id_col} {kind}, score double")


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """(id, held_out, score, predicted) of every row. Without labelled rows every score is one half."""
    scored = score(docs, train(docs, labels, id_col, text_col), id_col, text_col)
    return scored.select(id_col, F.coalesce(fold(id_col) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs that are predicted good, all columns as they are."""
    model = train(docs, labels, id_col, text_col)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                yield part.filter(pa.array(model.score(part.column(at).to_pylist()) >= threshold))
        tidy()

    return docs.mapInArrow(run, docs.schema)
