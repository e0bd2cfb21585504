"""Document quality by a linear-chain conditional random field over lines.

Every line is labelled good or bad from its own features and those of the lines before and after it,
with weights for neighbouring labels. Forward-backward gives each line's marginal; their mean,
weighted by line length, is the share of good text, and a logistic step fitted on the same labelled
rows turns it into the score.

The field is fitted in numpy on at most ``TRAIN_DOCS`` labelled documents outside the held-out fold,
those of least id hash. Only documents are labelled, so the labels of lines are hidden: they start from
how much a line by itself looks like the lines of bad documents, and in each round of
expectation-maximisation they are the field's own marginals, shifted as little as is needed for a bad
document to have at least a share of ``LEAST_BAD`` bad text and a good one at most ``MOST_BAD``. So a
good line in a bad document stays good, and the other way round. Scoring covers all rows and whole texts. Inputs of a score are the characters and words of the text alone.

Defined results: null and empty texts are one empty line and get a score like any other; repeated
rows and ties get equal scores; a null id counts as the empty text for the fold; conflicting labels of
one id count by their larger value; without any labelled row (or with one label only) every score is
the share of label 1, or 0.5; an empty table gives none; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import crc_mod

TRAIN_DOCS, ROUNDS, STEPS = 4_000, 5, 24
#: Share of bad text that a bad document has at least, and a good one at most.
LEAST_BAD, MOST_BAD = 0.4, 0.1
CUT = 0.3
#: Longest run of lines in one training sequence; longer documents give several.
PIECE = 64
#: Bytes of text whose features are computed at once.
AT_ONCE = 4 << 20
OWN = 14


def _byte_kinds() -> np.ndarray:
    """One column of 0/1 for each kind of byte: lower, upper, digit, blank, beyond ASCII, bars, stops, other marks."""
    b = np.arange(256)
    lower, upper, digit = (b >= 97) & (b <= 122), (b >= 65) & (b <= 90), (b >= 48) & (b <= 57)
    blank = (b == 32) | ((b >= 9) & (b <= 13))
    wide, bar = b >= 128, b == 124
    stop = np.isin(b, list(b".,;:?'\"()-"))
    other = ~(lower | upper | digit | blank | wide | bar | stop)
    code = np.zeros(256, np.int64)
    for k, kind in enumerate((lower, upper, digit, blank, wide, bar, stop, other)):
        code[kind] = k
    return code


KIND = _byte_kinds()


def line_features(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(features L x OWN, length of each line, lines of each text)."""
    lines: list[bytes] = []
    per_text, again = [], []
    words_of, repeats, distinct, biggest = [], [], [], []
    for t in texts:
        own = t.split(b"\n")
        per_text.append(len(own))
        seen: set[bytes] = set()
        for line in own:
            again.append(line in seen)
            seen.add(line)
            w = line.split()
            words_of.append(len(w))
            repeats.append(sum(map(eq, w, w[1:])))
            distinct.append(len(set(w)))
            biggest.append(max(map(len, w), default=0))
        lines += own
    sizes = np.fromiter(map(len, lines), np.int64, len(lines))
    blob = np.frombuffer(b"\n".join(lines) + b"\n", np.uint8)
    starts = np.cumsum(sizes + 1) - sizes - 1
    kinds = KIND[blob]
    shares = np.stack([np.add.reduceat((kinds == k).astype(np.int32), starts) for k in range(8)], 1).astype(np.float64)
    shares[:, 3] -= 1  # the line end
    shares /= np.maximum(sizes, 1)[:, None]
    n = np.array(words_of, np.float64)
    safe = np.maximum(n, 1)
    f = np.concatenate(
        [
            np.sqrt(np.clip(shares[:, [1, 2, 4, 5, 6, 7]], 0, 1)),
            np.stack([np.array(repeats) / safe, 1 - np.array(distinct) / safe, np.log1p(n) / 5, np.log1p(sizes) / 8, (sizes / safe > 12) * 1.0, np.log1p(np.array(biggest)) / 6, np.array(again) * 1.0, (n == 0) * 1.0], 1),
        ],
        1,
    )
    return f, sizes, np.array(per_text, np.int64)


def with_neighbours(f: np.ndarray, per_text: np.ndarray) -> np.ndarray:
    """Each line's features, those of the lines before and after it, the text's edges, and a constant."""
    before, after = np.zeros_like(f), np.zeros_like(f)
    before[1:], after[:-1] = f[:-1], f[1:]
    ends = np.cumsum(per_text)
    starts = ends - per_text
    before[starts], after[ends - 1] = 0, 0
    edge = np.zeros((len(f), 3))
    edge[starts, 0], edge[ends - 1, 1], edge[:, 2] = 1, 1, 1
    return np.concatenate([f, before, after, edge], 1)


def marginals(bad: np.ndarray, per_text: np.ndarray, step: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(P(line is bad), expected transitions summed (2 x 2), ln Z of each text) for line scores ``bad``.

    ``step[a, b]`` scores label b after label a (1: bad). Sequences run side by side, one numpy step a line.
    """
    n, longest = len(per_text), int(per_text.max(initial=0))
    order = np.argsort(-per_text, kind="stable")
    size = per_text[order]
    starts = (np.cumsum(per_text) - per_text)[order]
    alive = np.searchsorted(-size, -np.arange(longest), side="left")  # sequences longer than t
    forward = np.zeros((len(bad), 2))
    for t in range(longest):
        at = starts[: alive[t]] + t
        own = np.stack([np.zeros(len(at)), bad[at]], 1)
        if t:
            own = own + np.logaddexp(forward[at - 1, :1] + step[0], forward[at - 1, 1:] + step[1])
        forward[at] = own
    last = starts + size - 1
    z = np.logaddexp(forward[last, 0], forward[last, 1])
    backward = np.zeros((len(bad), 2))
    moves = np.zeros((2, 2))
    for t in range(longest - 2, -1, -1):
        at = starts[: alive[t + 1]] + t
        ahead = np.stack([np.zeros(len(at)), bad[at + 1]], 1) + backward[at + 1]
        path = step[None] + ahead[:, None, :]
        backward[at] = np.logaddexp(path[:, :, 0], path[:, :, 1])
        moves += np.exp(forward[at][:, :, None] + path - z[: alive[t + 1], None, None]).sum(0)
    total = np.empty(n)
    total[order] = z
    p = np.exp(forward[:, 1] + backward[:, 1] - np.repeat(total, per_text))
    return np.clip(p, 0, 1), moves, total


@dataclass
class Field:
    """Weights of lines and of neighbouring labels, and the logistic step from share of good text to score."""

    line: np.ndarray
    step: np.ndarray
    slope: float
    offset: float

    def shares(self, f: np.ndarray, sizes: np.ndarray, per_text: np.ndarray) -> np.ndarray:
        """Length-weighted mean probability that a line is good; an empty line weighs one."""
        bad, _, _ = marginals(with_neighbours(f, per_text) @ self.line, per_text, self.step)
        text = np.repeat(np.arange(len(per_text)), per_text)
        weight = np.maximum(sizes, 1)
        return np.bincount(text, (1 - bad) * weight, len(per_text)) / np.bincount(text, weight, len(per_text))

    def lines(self, texts: list[bytes]) -> list[np.ndarray]:
        """For each text the probability of each of its lines that it is bad."""
        f, _, per_text = line_features(texts)
        bad, _, _ = marginals(with_neighbours(f, per_text) @ self.line, per_text, self.step)
        return np.split(bad, np.cumsum(per_text)[:-1]) if texts else []

    def scores(self, texts: list[bytes]) -> np.ndarray:
        share = np.clip(self.shares(*line_features(texts)), 1e-4, 1 - 1e-4)
        return 1 / (1 + np.exp(-(self.slope * np.log(share / (1 - share)) + self.offset)))


def _logistic(x: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset by Newton steps with a light ridge."""
    a = np.stack([x, np.ones_like(x)], 1)
    w = np.zeros(2)
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        grad = a.T @ (p - y) + 0.1 * w
        w = w - np.linalg.solve(a.T @ (a * (p * (1 - p))[:, None]) + 0.1 * np.eye(2), grad)
    return float(w[0]), float(w[1])


def _alone(f: np.ndarray, bad: np.ndarray) -> np.ndarray:
    """Log-odds that a line by itself comes from a bad document, both kinds weighing the same (Newton steps with a ridge)."""
    x = np.concatenate([f, np.ones((len(f), 1))], 1)
    weight = np.where(bad > 0, 0.5 / bad.mean(), 0.5 / (1 - bad.mean()))
    w = np.zeros(x.shape[1])
    for _ in range(12):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (weight * (p - bad)) + w
        w = w - np.linalg.solve(x.T @ (x * (weight * p * (1 - p))[:, None]) + np.eye(len(w)), grad)
    return np.clip(x @ w, -8, 8)


def _expected(bad: np.ndarray, step: np.ndarray, pieces: np.ndarray, weight: np.ndarray, per_text: np.ndarray, labels: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(P(line is bad), expected transitions) under the field, each text shifted until its share of bad text fits its label."""
    text = np.repeat(np.arange(len(per_text)), per_text)
    size = np.bincount(text, weight, len(per_text))

    def under(shift: np.ndarray):
        p, moves, _ = marginals(bad + shift[text], pieces, step)
        return p, moves, np.bincount(text, p * weight, len(per_text)) / size

    p, moves, share = under(np.zeros(len(per_text)))
    low = np.where((labels == 1) & (share > MOST_BAD), -16.0, 0.0)
    high = np.where((labels == 0) & (share < LEAST_BAD), 16.0, 0.0)
    if not (low.any() or high.any()):
        return p, moves
    goal = np.where(labels == 1, MOST_BAD, LEAST_BAD)
    for _ in range(8):
        middle = (low + high) / 2
        p, moves, share = under(middle)
        low, high = np.where(share < goal, middle, low), np.where(share < goal, high, middle)
    return p, moves


def fit(f: np.ndarray, sizes: np.ndarray, per_text: np.ndarray, labels: np.ndarray, rounds: int = ROUNDS, steps: int = STEPS) -> Field:
    """A field from line features and document labels (1: good)."""
    share = float(labels.mean()) if len(labels) else 0.5
    if not len(labels) or not 0 < share < 1:
        edge = np.clip(share, 0.01, 0.99)
        return Field(np.zeros(3 * OWN + 3), np.zeros((2, 2)), 0.0, float(np.log(edge / (1 - edge))))
    # a text of many lines gives several training sequences
    pieces = np.array([min(PIECE, n - at) for n in per_text.tolist() for at in range(0, n, PIECE)], np.int64)
    x = with_neighbours(f, per_text)
    weight = np.maximum(sizes, 1).astype(np.float64)
    line, step = np.zeros(x.shape[1]), np.zeros((2, 2))
    first, second = [np.zeros_like(line), np.zeros_like(step)], [np.zeros_like(line), np.zeros_like(step)]
    hidden, seen = _expected(_alone(f, np.repeat(1.0 - labels, per_text)), step, pieces, weight, per_text, labels)
    for k in range(1, rounds * steps + 1):
        if k > 1 and k % steps == 1:
            hidden, seen = _expected(x @ line, step, pieces, weight, per_text, labels)
        p, moves, _ = marginals(x @ line, pieces, step)
        grads = [x.T @ (p - hidden) / len(hidden) + 1e-5 * line, (moves - seen) / len(hidden) + 1e-5 * step]
        for n, (w, g) in enumerate(zip((line, step), grads, strict=True)):
            first[n] += 0.1 * (g - first[n])
            second[n] += 0.02 * (g * g - second[n])
            w -= 0.15 * (first[n] / (1 - 0.9**k)) / (np.sqrt(second[n] / (1 - 0.98**k)) + 1e-8)
    made = Field(line, step, 1.0, 0.0)
    good = np.clip(made.shares(f, sizes, per_text), 1e-4, 1 - 1e-4)
    made.slope, made.offset = _logistic(np.log(good / (1 - good)), labels.astype(float))
    return made


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", mod: int = 5, train_docs: int = TRAIN_DOCS, rounds: int = ROUNDS, steps: int = STEPS) -> Field:
    """A field from the ``train_docs`` labelled documents of least id hash outside the held-out fold."""
    rows = labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & (crc_mod(id_col, mod) != 0))
    chosen = rows.groupBy(F.col(id_col).alias("_id")).agg(F.max(F.col(label_col).cast("int")).alias("_label")).orderBy(F.xxhash64("_id"), "_id").limit(train_docs)
    picked = docs.select(F.col(id_col).alias("_doc"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary").alias("_text"))
    picked = picked.join(F.broadcast(chosen), F.col("_doc") == F.col("_id")).select("_label", "_text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                f, sizes, per_text = line_features(batch.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays(
                    [pa.array([x.astype(np.float32).tobytes() for x in (f, sizes, per_text, np.array(batch.column(0).to_pylist()))][i : i + 1], pa.binary()) for i in range(4)],
                    ["f", "sizes", "per_text", "labels"],
                )

    got = picked.mapInArrow(run, "f binary, sizes binary, per_text binary, labels binary").collect()
    got.sort(key=lambda r: (r["labels"], r["f"]))
    join = lambda name: np.concatenate([np.frombuffer(r[name], np.float32) for r in got] or [np.zeros(0)])
    return fit(join("f").reshape(-1, OWN).astype(np.float64), join("sizes").astype(np.int64), join("per_text").astype(np.int64), join("labels").astype(np.int64), rounds, steps)


def score(docs: DataFrame, field: Field, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(row STRUCT of all columns of ``docs``, score DOUBLE)."""
    picked = docs.select(F.struct("*").alias("row"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).to_pylist()
            scores, start, size = [np.zeros(0)], 0, 0
            for k, t in enumerate(texts):
                size += len(t)
                if size >= AT_ONCE or k == len(texts) - 1:
                    scores.append(field.scores(texts[start : k + 1]))
                    start, size = k + 1, 0
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate(scores), pa.float64())], ["row", "score"])

    schema = T.StructType([picked.schema["row"], T.StructField("score", T.DoubleType())])
    return picked.mapInArrow(run, schema)


def keep_good(docs: DataFrame, labels: DataFrame, cut: float = CUT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that score at least ``cut``, with all their columns."""
    return score(docs, train(docs, labels, id_col, text_col), id_col, text_col).where(F.col("score") >= cut).select("row.*")


def verdicts(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The contract's row per document."""
    field = train(docs, labels)
    # the text goes to the field as bytes alone, and nothing but the id comes back
    scored = score(docs.select("doc_id", "text"), field).select("row.doc_id", "score")
    return scored.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))
