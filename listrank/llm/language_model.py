"""Scoring texts with a causal self-attention model over subword ids, trained in numpy.

The model reads the subword ids of each word (with its leading blank), ends every text with one end
id, and predicts the next id in two steps: its class, from the last id and one causal
self-attention head over up to 31 ids before it, and the id within its class. A word's probability is
a fixed mixture of what its ids have by attention and of its share of the training words.

All that is gathered covers the whole training corpus by distributed jobs and grows with it: counts of
words and ids, counts of which id follows which (they make the classes and the weights of the last id),
and the fit of the attention weights, which takes every window of every training text once. A text's hash
names the round of ``ROUNDS`` that it is read in, from the rows of its ids, which are kept when the followers are counted; a round runs in several replicas, each over its share of the
round's texts, and then their weights are averaged. Scoring cuts the ids into windows of 32 that overlap by 16, so that each id is scored once
with at least 16 ids of context, and masks what a position may not see.

Words that occur at least once in ``FREQUENT`` training tokens (at most that many words, whatever
the corpus) are scored from a broadcast table; all others are joined with the counts by a shuffle in
which none can be a hot key.

Defined results: a null or blank text has the end token alone; repeated rows and ties get equal
scores; rows with a null id are scored and count as training or held-out by the crc32 of the empty
text; with an empty training corpus N and V are 0, every token is unknown, base_score is 0 and the
score comes from unfitted weights; an empty table gives none; other columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import default_pattern, default_vocabulary, load_ranks
from .common import crc_mod, forget, materialise

#: A word is frequent if it makes up one training token in so many, so there are no more such words.
FREQUENT = 200_000
#: Rounds of the fit, steps of a replica in a round at least, windows in a step, replicas at most.
ROUNDS, STEPS, BATCH, REPLICAS = 4, 100, 384, 64
#: Sizes: classes, ids with an embedding of their own, width of the head, half a window.
CLASSES, OWN, WIDTH, HALF = 80, 1_024, 16, 16
#: Weight of the attention model in a word's probability; the rest is its share of the training words.
MIX = 0.6
#: Windows scored at once (so few that their class scores stay in a core's cache), and positions of a step of the fit.
WINDOWS, PART = 128, 1_024
#: Bytes of text that a worker turns into ids at once.
TEXT_AT_ONCE = 1 << 22
END_WORD = b"\n"


class Subwords:
    """Subword ids of lower-cased words; id ``end`` closes a text."""

    def __init__(self, vocabulary: tuple[bytes, str]):
        import tiktoken

        ranks = load_ranks(vocabulary[0])
        self.end = max(ranks.values()) + 1
        self.size = self.end + 1
        self.n_bytes = np.zeros(self.size, np.int64)
        self.n_bytes[list(ranks.values())] = list(map(len, ranks))
        self.joins = vocabulary[1] == default_pattern()
        self._encode = tiktoken.Encoding("subwords", pat_str=vocabulary[1], mergeable_ranks=ranks, special_tokens={}).encode_ordinary

    def ids(self, word: bytes) -> list[int]:
        return [self.end] if word == END_WORD else self._encode(" " + word.decode("utf-8", "replace"))

    def of_all(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words one after the other, number of ids of each): what ``ids`` gives for each.

        The default rule never joins what stands on both sides of a lone blank between two characters that are not blank
        in any script, so such words are encoded as one text; the others, and all under another rule, one by one.
        """
        names = [w.decode("utf-8", "replace") for w in words]
        together = np.array([self.joins and w != END_WORD and n.split() == [n] for w, n in zip(words, names, strict=True)], bool)
        mine = np.zeros(len(words), np.int64)
        text = "".join(" " + n for n, fits in zip(names, together.tolist(), strict=True) if fits)
        joined = np.array(self._encode(text), np.int64)
        starts = np.flatnonzero(np.frombuffer(text.encode(), np.uint8) == 32)
        sizes = self.n_bytes[joined]
        mine[together] = np.bincount(np.searchsorted(starts, np.cumsum(sizes) - sizes, "right") - 1, minlength=len(starts))
        if together.all():
            return joined, mine
        alone = [self.ids(words[k]) for k in np.flatnonzero(~together).tolist()]
        mine[~together] = list(map(len, alone))
        out, here = np.empty(mine.sum(), np.int64), np.repeat(together, mine)
        out[here] = joined
        out[~here] = [i for part in alone for i in part]
        return out, mine


_subwords: dict[int, Subwords] = {}


def subwords(vocabulary: tuple[bytes, str]) -> Subwords:
    key = hash(vocabulary)
    if key not in _subwords:
        _subwords[key] = Subwords(vocabulary)
    return _subwords[key]


@dataclass
class Model:
    """Weights; ``row`` and ``kind`` give an id's embedding row and class, ``within`` ln P(id | class)."""

    row: np.ndarray
    kind: np.ndarray
    within: np.ndarray
    ask: np.ndarray
    key: np.ndarray
    value: np.ndarray
    out: np.ndarray
    last: np.ndarray
    near: np.ndarray

    def weights(self) -> list[np.ndarray]:
        return [self.ask, self.key, self.value, self.out, self.last, self.near]


_OFFSET = (np.arange(HALF)[:, None] + HALF) - np.arange(2 * HALF)[None, :]  # how far a key lies behind its query
_VISIBLE = _OFFSET >= 0
_ONES = np.ones(CLASSES, np.float32)  # sums over the last axis as products, which are faster


def windows(ids: np.ndarray, lengths: np.ndarray, end: int, rate: float = 1.0) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(inputs B x 32, targets B x 16, valid B x 16, first, text): a text's first window has no context before it.

    With a rate below one only the windows whose hash lies below it, which what stands at their ends and in their middle decides.
    """
    blocks = -(-lengths // HALF)
    total = int(blocks.sum())
    text = np.repeat(np.arange(len(lengths)), blocks)
    starts = np.cumsum(blocks) - blocks
    nth = np.arange(total) - starts[text]
    first_id = (np.cumsum(lengths) - lengths)[text]
    begin = first_id + nth * HALF
    left = lengths[text] - nth * HALF
    if rate < 1:
        last = np.minimum(left, HALF)
        mark = np.zeros(total, np.uint64)
        for k, at in enumerate((begin, begin + last // 2, begin + last - 1, np.maximum(begin - HALF // 2, first_id))):
            mark = (mark ^ ids[at].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15 + 2 * k)
        mark = (mark ^ (mark >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
        kept = np.flatnonzero((mark >> np.uint64(11)) < np.uint64(int(rate * (1 << 53))))
        text, nth, begin, left = text[kept], nth[kept], begin[kept], left[kept]
    at = begin[:, None] + np.arange(HALF)
    valid = np.arange(HALF) < left[:, None]
    targets = ids[np.minimum(at, len(ids) - 1)]
    # the input at a position is the id before it; a text begins after an end
    behind = begin[:, None] + np.arange(-HALF - 1, HALF - 1)
    inputs = ids[np.clip(behind, 0, len(ids) - 1)]
    first = nth == 0
    inputs[first, HALF] = end
    inputs[nth == 1, 0] = end
    return inputs, targets, valid, first, text


def _attend(m: Model, own: np.ndarray, k: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Attention of each query over the window (B x 16 x 32), not yet divided by its sums."""
    w = m.ask.take(own, 0) @ k.transpose(0, 2, 1)
    w += np.where(_VISIBLE, m.near[np.abs(_OFFSET)], -1e4).astype(np.float32)
    if w.max(initial=0) > 60:
        np.minimum(w, 60, out=w)
    np.exp(w, out=w)
    w[first, :, :HALF] = 0
    return w


def target_scores(m: Model, inputs: np.ndarray, targets: np.ndarray, first: np.ndarray) -> np.ndarray:
    """ln P(target) for each scored position (B x 16).

    Only the target's class and the sum over classes are needed, so nothing is normalised in full.
    """
    rows = m.row.take(inputs)
    own = rows[:, HALF:]
    w = _attend(m, own, m.key.take(rows, 0), first)
    context = w @ m.value.take(rows, 0)
    context /= (w @ _ONES[: 2 * HALF])[:, :, None]
    z = context.reshape(-1, WIDTH) @ m.out
    z += m.last.take(own.ravel(), 0)
    of_class = z.ravel().take(m.kind.take(targets).ravel() + np.arange(0, z.size, CLASSES))
    np.exp(z, out=z)
    return (of_class - np.log(z @ _ONES)).reshape(targets.shape) + m.within.take(targets)


def id_scores(m: Model, ids: np.ndarray, lengths: np.ndarray, end: int) -> np.ndarray:
    """ln P of each id of texts of the given lengths, in order."""
    if not len(ids):
        return np.zeros(0)
    inputs, targets, valid, first, _ = windows(ids, lengths, end)
    parts = [slice(at, at + WINDOWS) for at in range(0, len(inputs), WINDOWS)]
    return np.concatenate([target_scores(m, inputs[x], targets[x], first[x])[valid[x]] for x in parts]).astype(np.float64)


def score_ids(m: Model, ids: np.ndarray, lengths: np.ndarray, end: int) -> np.ndarray:
    """ln P of each text; every id is scored once."""
    return np.bincount(np.repeat(np.arange(len(lengths)), lengths), id_scores(m, ids, lengths, end), len(lengths))


def _rows(counts: np.ndarray) -> np.ndarray:
    """The embedding row of every id: one each for the commonest, and the last row for all others."""
    common = np.argsort(-counts, kind="stable")[: OWN - 1]
    common = common[counts[common] > 0]
    row = np.full(len(counts), len(common), np.int64)
    row[common] = np.arange(len(common))
    return row


def _classes(row: np.ndarray, pairs: np.ndarray) -> np.ndarray:
    """The class of every id: the commonest alone, others by what stands before and after them, the rest in the last class."""
    n = len(pairs) - 1
    kind_of_row = np.full(n + 1, CLASSES - 1, np.int64)
    alone = min(CLASSES // 3, n)
    kind_of_row[:alone] = np.arange(alone)
    groups = CLASSES - 1 - alone
    if n > alone:
        features = np.concatenate([pairs.T[alone:n], pairs[alone:n]], 1)
        weight = np.sqrt(pairs[:, alone:n].sum(0) + 1.0)
        features = np.sqrt(features / np.maximum(features.sum(1, keepdims=True), 1))
        features -= features.mean(0)
        # the left singular vectors by way of the small square matrix
        values, vectors = np.linalg.eigh(features @ features.T)
        points = (vectors * np.sqrt(np.maximum(values, 0)))[:, ::-1][:, :24]
        centres = points[np.argsort(-weight, kind="stable")[:groups]].copy()
        for _ in range(15):
            nearest = ((points[:, None] - centres[None]) ** 2).sum(2).argmin(1)
            for g in range(len(centres)):
                mine = nearest == g
                if mine.any():
                    centres[g] = np.average(points[mine], 0, weight[mine])
        kind_of_row[alone:n] = alone + nearest
    return kind_of_row[row]


def start(counts: np.ndarray, row: np.ndarray, pairs: np.ndarray, seed: int = 42) -> Model:
    """A model from the corpus' counts: of every id, and of rows that follow rows; attention weights are small random numbers."""
    rng = np.random.default_rng(seed)
    kind = _classes(row, pairs)
    smooth = counts + 0.05
    mass = np.bincount(kind, weights=smooth, minlength=CLASSES) + 1e-6
    within = np.log(smooth / mass[kind]).astype(np.float32)
    prior = mass / mass.sum()
    rows = len(pairs)
    kind_of_row = np.full(rows, CLASSES - 1, np.int64)
    kind_of_row[row] = kind
    follow = np.zeros((rows, CLASSES))
    np.add.at(follow.T, kind_of_row, pairs.T)
    last = np.log((follow + 5 * prior) / (follow.sum(1, keepdims=True) + 5)).astype(np.float32)
    init = lambda *shape: (rng.standard_normal(shape) * 0.1).astype(np.float32)
    return Model(row, kind, within, init(rows, WIDTH), init(rows, WIDTH), init(rows, WIDTH), init(WIDTH, CLASSES), last, np.zeros(2 * HALF, np.float32))


class Rows:
    """Sums of values by the row they belong to: sorted once, then one pass for each table."""

    def __init__(self, rows: np.ndarray):
        flat = rows.ravel().astype(np.int16)  # at most OWN rows; short integers are sorted by radix
        self.order = np.argsort(flat, kind="stable")
        self.placed = flat[self.order]
        self.starts = np.flatnonzero(np.concatenate([[True], self.placed[1:] != self.placed[:-1]]))
        self.rows = self.placed[self.starts]

    def sums(self, values: np.ndarray, out: np.ndarray, placed: bool = False) -> None:
        """``placed``: the values come in the order of the rows already."""
        flat = values.reshape(-1, out.shape[1])
        out[self.rows] = np.add.reduceat(flat if placed else flat.take(self.order, 0), self.starts)


class Fit:
    """Adam steps on windows; the weights of ``m`` become views of one array, which changes in place."""

    def __init__(self, m: Model, rate: float):
        self.m, self.rate, self.step = m, rate, 0
        self.flat = np.concatenate([w.ravel() for w in m.weights()])
        self.grad, self.m1, self.m2 = (np.zeros_like(self.flat) for _ in range(3))
        m.ask, m.key, m.value, m.out, m.last, m.near = self._views(self.flat)

    def _views(self, flat: np.ndarray) -> list[np.ndarray]:
        sizes = [w.size for w in self.m.weights()]
        return [x.reshape(w.shape) for x, w in zip(np.split(flat, np.cumsum(sizes)[:-1]), self.m.weights(), strict=True)]

    def on(self, r: np.ndarray, kind: np.ndarray, valid: np.ndarray, first: np.ndarray) -> None:
        """A step on windows: rows of the inputs, classes of the targets, which targets count, which windows begin a text."""
        m = self.m
        self.grad[:] = 0
        d_ask, d_key, d_value, d_out, d_last, d_near = self._views(self.grad)
        own_rows = r[:, HALF:]
        seen, own = Rows(r), Rows(own_rows)
        k, v = m.key.take(r, 0), m.value.take(r, 0)
        w = _attend(m, own_rows, k, first)
        w /= (w @ _ONES[: 2 * HALF])[:, :, None]
        context = (w @ v).reshape(-1, WIDTH)
        # the class part goes by the order of the last id's row, in parts that stay in a core's cache
        placed, share = context.take(own.order, 0), (valid / np.float32(max(1, valid.sum()))).astype(np.float32).ravel().take(own.order)
        of = kind.ravel().take(own.order)
        p, d_placed = np.empty((len(placed), CLASSES), np.float32), np.empty_like(placed)
        for at in range(0, len(placed), PART):
            x = slice(at, at + PART)
            z = np.matmul(placed[x], m.out, out=p[x])
            z += m.last.take(own.placed[x], 0)
            if z.max() > 60:
                np.minimum(z, 60, out=z)
            np.exp(z, out=z)
            z *= (share[x] / np.maximum(z @ _ONES, 1e-30))[:, None]
            z.reshape(-1)[of[x] + np.arange(0, z.size, CLASSES)] -= share[x]
            np.matmul(z, m.out.T, out=d_placed[x])
            d_out += (z.T @ placed[x]).T
        own.sums(p, d_last, placed=True)
        d_context = np.empty_like(placed)
        d_context[own.order] = d_placed
        inner = np.multiply(d_context, context) @ _ONES[:WIDTH]
        d_context = d_context.reshape(*own_rows.shape, WIDTH)
        d_score = d_context @ v.transpose(0, 2, 1)
        d_score -= inner.reshape(*own_rows.shape, 1)
        d_score *= w
        own.sums(d_score @ k, d_ask)
        seen.sums(d_score.transpose(0, 2, 1) @ m.ask.take(own_rows, 0), d_key)
        seen.sums(w.transpose(0, 2, 1) @ d_context, d_value)
        d_near[:] = np.bincount(_OFFSET[_VISIBLE], d_score.sum(0)[_VISIBLE], 2 * HALF)
        self._adam()

    def _adam(self) -> None:
        self.step += 1
        g, m1, m2 = self.grad, self.m1, self.m2
        m1 *= 0.9
        m1 += np.float32(0.1) * g
        g *= g
        g *= 0.01
        m2 *= 0.99
        m2 += g
        np.sqrt(m2, out=g)
        g /= math.sqrt(1 - 0.99**self.step)
        g += 1e-7
        np.divide(m1, g, out=g)
        g *= self.rate / (1 - 0.9**self.step)
        self.flat -= g


def replica(m: Model, flat: Iterator[np.ndarray], rate: float, steps: int, seed: int) -> tuple[Model, int]:
    """``m`` after one pass over windows of rows (as ``packed`` makes them), and their number; few windows are passed again up to ``steps`` steps."""
    own = Model(m.row, m.kind, m.within, *[w.copy() for w in m.weights()])
    fit, rng, n = Fit(own, rate), np.random.default_rng(seed), 0
    kind_of_row = np.zeros(len(m.last), np.int64)
    kind_of_row[m.row] = m.kind

    def step(picked: np.ndarray) -> None:
        inputs, targets, valid, first = unpacked(picked)
        fit.on(inputs, kind_of_row.take(targets), valid, first)

    held: list[np.ndarray] = []
    for rows in flat:
        rows = rows[rng.permutation(len(rows))]
        n += len(rows)
        if sum(map(len, held)) < steps * BATCH:
            held.append(rows)
        for at in range(0, len(rows), BATCH):
            step(rows[at : at + BATCH])
    again = np.concatenate(held) if n else None
    while n and fit.step < steps:
        step(again[rng.integers(0, len(again), min(BATCH, len(again)))])
    return own, n


def packed(inputs: np.ndarray, targets: np.ndarray, valid: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Windows as rows of int32: 32 inputs, 16 targets (-1 where none is), and whether a text begins."""
    return np.concatenate([inputs, np.where(valid, targets, -1), first[:, None]], 1).astype(np.int32)


def unpacked(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    targets = rows[:, 2 * HALF : 3 * HALF]
    return rows[:, : 2 * HALF], np.maximum(targets, 0), targets >= 0, rows[:, -1] == 1


def followers(row: np.ndarray, ids: np.ndarray, lengths: np.ndarray, end: int, n: int) -> np.ndarray:
    """Counts of rows that follow rows (n x n, flat); a text begins after an end."""
    before = np.concatenate([[end], ids[:-1]])
    before[np.cumsum(lengths) - lengths] = end
    return np.bincount(row[before] * n + row[ids], minlength=n * n)


def fit(texts: list[list[int]], counts: np.ndarray, end: int, steps: int = STEPS, seed: int = 42) -> Model:
    """The same fit at one place, from subword ids of training texts and the corpus' count of every id."""
    row = _rows(counts)
    n = int(row.max(initial=0)) + 1
    ids = np.concatenate([np.array(t, np.int64) for t in texts])
    lengths = np.array([len(t) for t in texts], np.int64)
    m = start(counts, row, followers(row, ids, lengths, end, n).reshape(n, n), seed)
    return replica(m, iter([packed(*windows(row[ids], lengths, row[end])[:4])]), 0.01, steps, seed)[0]


def word_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(word BINARY, c) over all rows of ``docs``; each text ends with one end."""
    picked = docs.select(F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for texts in _in_pieces(batch.column(0)):
                found = _words(texts)[0].value_counts()
                yield pa.RecordBatch.from_arrays([found.field("values").view(pa.binary()), found.field("counts")], ["word", "c"])
            if batch.num_rows:
                yield pa.RecordBatch.from_arrays([pa.array([END_WORD], pa.binary()), pa.array([batch.num_rows], pa.int64())], ["word", "c"])

    return picked.mapInArrow(run, "word binary, c bigint").groupBy("word").agg(F.sum("c").alias("c"))


def subword_counts(counts: DataFrame, vocabulary: tuple[bytes, str]) -> np.ndarray:
    """Occurrences of every subword id in the corpus behind ``counts``; the result has the vocabulary's size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = subwords(vocabulary)
        total = np.zeros(own.size, np.int64)
        for batch in batches:
            ids, mine = own.of_all(batch.column(0).to_pylist())
            np.add.at(total, ids, np.repeat(batch.column(1).to_numpy(), mine))
        used = np.nonzero(total)[0]
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(total[used])], ["id", "c"])

    out = np.zeros(subwords(vocabulary).size)
    found = counts.select("word", "c").mapInArrow(run, "id bigint, c bigint").groupBy("id").agg(F.sum("c").alias("c")).toArrow()
    out[found["id"].to_numpy()] = found["c"].to_numpy()
    return out


def _words(texts: pa.BinaryArray) -> tuple[pa.StringArray, np.ndarray]:
    """(the lower-cased words of all texts, the number of each text's). Bytes are not checked: the kernels look at single ones."""
    parts = pc.ascii_split_whitespace(pc.ascii_lower(texts.view(pa.string())))
    words, per_text = parts.flatten(), pc.list_value_length(parts).to_numpy().astype(np.int64)
    # white space at the ends of a text leaves empty parts
    there = pc.binary_length(words).to_numpy() > 0
    if not there.all():
        per_text = np.bincount(np.repeat(np.arange(len(texts)), per_text)[there], minlength=len(texts))
        words = words.filter(pa.array(there))
    return words, per_text


def _tokens(texts: pa.BinaryArray, own: Subwords) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(different words, word codes, words of each text, ids, ids of each word, ids of each text)."""
    words, per_text = _words(texts)
    found = words.dictionary_encode()
    names = [*found.dictionary.view(pa.binary()).to_pylist(), END_WORD]
    per_text = per_text + 1
    code = np.full(per_text.sum(), len(names) - 1, np.int64)
    inner = np.ones(len(code), bool)
    inner[np.cumsum(per_text) - 1] = False
    code[inner] = found.indices.to_numpy()
    flat, sizes = own.of_all(names)
    starts = np.cumsum(sizes) - sizes
    mine = sizes[code]
    ends = np.cumsum(mine)
    ids = flat[np.repeat(starts[code] - (ends - mine), mine) + np.arange(ends[-1])]
    return names, code, per_text, ids, mine, np.add.reduceat(mine, np.cumsum(per_text) - per_text)


def _in_pieces(texts: pa.BinaryArray) -> Iterator[pa.BinaryArray]:
    """Runs of texts of about ``TEXT_AT_ONCE`` bytes."""
    start = size = 0
    for k, n in enumerate(pc.binary_length(texts).to_pylist()):
        size += n
        if size >= TEXT_AT_ONCE or k == len(texts) - 1:
            yield texts.slice(start, k + 1 - start)
            start, size = k + 1, 0


def _scored(ids: pa.Array, held: pa.Array, texts: pa.BinaryArray, m: Model, own: Subwords, frequent: dict[bytes, float], n: int) -> pa.RecordBatch:
    """Words in ``frequent`` (word -> share of the base score) are scored in full, of all others what attention gives."""
    names, code, per_text, token, mine, lengths = _tokens(texts, own)
    text = np.repeat(np.arange(len(texts)), per_text)
    by_id = id_scores(m, token, lengths, own.end)
    by_word = np.add.reduceat(by_id, np.cumsum(mine) - mine)
    share = np.array([frequent.get(w, math.nan) for w in names])[code]
    known = ~np.isnan(share)
    # a frequent word's probability is mixed here, a rare word's where its count is
    mixed = np.logaddexp(math.log(MIX) + by_word[known], math.log(1 - MIX) + np.log((10 ** share[known] - 1) / max(1, n))) / math.log(10)
    score = np.bincount(text[known], mixed, len(texts)).astype(np.float64)  # whole numbers where no word is known
    n_known = np.bincount(text, weights=known, minlength=len(texts)).astype(np.int64)
    base = np.bincount(text, weights=np.where(known, share, 0), minlength=len(texts))
    offsets = np.searchsorted(text[~known], np.arange(len(texts) + 1)).astype(np.int32)
    rare = pa.StructArray.from_arrays([pa.array(names, pa.binary()).take(pa.array(code[~known])), pa.array(by_word[~known].astype(np.float32))], ["word", "w"])
    return pa.RecordBatch.from_arrays(
        [ids, held, pa.array(per_text), pa.array(n_known), pa.array(base), pa.array(score), pa.ListArray.from_arrays(pa.array(offsets), rare)],
        ["id", "held_out", "n_tokens", "n_known", "base", "score", "rare"],
    )


def gathered(training: DataFrame, row: np.ndarray, rate: float, vocabulary: tuple[bytes, str], text_col: str = "text", turns: int = 0) -> DataFrame:
    """(a, b, n, window, turn, rows, lengths) of all training texts: counts of rows b that follow rows a, the windows below ``rate``, and the texts themselves.

    With ``turns`` every text is kept as the rows of its ids, under the turn that its hash names: a row holds the rows
    (16 bits each) and lengths of a run of texts of one turn.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    picked = training.select(text.cast("binary").alias("text"), F.pmod(F.xxhash64(text.cast("binary")), F.lit(max(1, turns))).cast("int").alias("turn"))
    shipped = training.sparkSession.sparkContext.broadcast((row, vocabulary))
    wide = int(row.max(initial=0)) + 1
    kinds = {"a": pa.int32(), "b": pa.int32(), "n": pa.int64(), "window": pa.binary(), "turn": pa.int32(), "rows": pa.binary(), "lengths": pa.binary()}

    def made(size: int, **columns: pa.Array) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([columns.get(c, pa.nulls(size, kind)) for c, kind in kinds.items()], list(kinds))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, vocab = shipped.value
        own = subwords(vocab)
        total = np.zeros(wide * wide, np.int64)
        for batch in batches:
            turn, at = batch.column(1).to_numpy(), 0
            for texts in _in_pieces(batch.column(0)):
                _, _, _, ids, _, lengths = _tokens(texts, own)
                total += followers(rows, ids, lengths, own.end, wide)
                if rate > 0:
                    flat = packed(*windows(ids, lengths, own.end, rate)[:4])
                    yield made(len(flat), window=pa.array([x.tobytes() for x in flat], pa.binary()))
                here, at = turn[at : at + len(texts)], at + len(texts)
                short = rows[ids].astype(np.uint16)
                for t in np.unique(here).tolist() if turns else ():
                    mine = here == t
                    yield made(1, turn=pa.array([t], pa.int32()), rows=pa.array([short[np.repeat(mine, lengths)].tobytes()], pa.binary()), lengths=pa.array([lengths[mine].tobytes()], pa.binary()))
        used = np.nonzero(total)[0]
        yield made(len(used), a=pa.array((used // wide).astype(np.int32)), b=pa.array((used % wide).astype(np.int32)), n=pa.array(total[used]))

    return picked.mapInArrow(run, "a int, b int, n bigint, window binary, turn int, rows binary, lengths binary")


def _all_windows(batches: Iterator[pa.RecordBatch], end: int) -> Iterator[np.ndarray]:
    """Every window of the texts in ``batches`` (rows, lengths), as ``packed`` makes them; ``end`` is the row of the end id."""
    for batch in batches:
        for rows, lengths in zip(batch.column(0), batch.column(1), strict=True):
            yield packed(*windows(np.frombuffer(rows.as_buffer(), np.uint16).astype(np.int32), np.frombuffer(lengths.as_buffer(), np.int64), end)[:4])


def averaged(replicas: DataFrame) -> np.ndarray | None:
    """The mean of the weights of ``replicas`` (n, weights), each by its n; one task adds them up, so the driver gets one row however many there are."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = None, 0
        for batch in batches:
            for count, raw in zip(batch.column(0), batch.column(1), strict=True):
                one = np.frombuffer(raw.as_buffer(), np.float32) * np.float64(count.as_py())
                total = one if total is None else total + one
                n += count.as_py()
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([(total / n).tobytes()], pa.binary())], ["mean"])

    got = replicas.repartition(1).mapInArrow(run, "mean binary").first()
    return None if got is None else np.frombuffer(got["mean"], np.float64)


def train(training: DataFrame, counts: DataFrame, vocabulary: tuple[bytes, str], text_col: str = "text", rounds: int = ROUNDS, steps: int = STEPS) -> Model:
    """A model from all of ``training`` and its word counts."""
    of_id = subword_counts(counts, vocabulary)
    row = _rows(of_id)
    wide = int(row.max(initial=0)) + 1
    found = materialise(gathered(training, row, 0.0, vocabulary, text_col, rounds))
    pairs = np.zeros((wide, wide))
    cells = found.where("a is not null").groupBy("a", "b").agg(F.sum("n").alias("n")).toArrow()  # at most OWN x OWN cells
    pairs[cells["a"].to_numpy(), cells["b"].to_numpy()] = cells["n"].to_numpy()
    m = start(of_id, row, pairs)
    del cells, pairs
    # windows end with their text, so there are at least as many
    replicas = int(max(1, min(REPLICAS, of_id.sum() / HALF // (BATCH * steps * rounds))))
    spark = training.sparkSession
    end = int(row[subwords(vocabulary).end])
    for turn in range(rounds):
        shipped = spark.sparkContext.broadcast(m)
        speed = 0.01 / (1 + turn)

        def run(batches: Iterator[pa.RecordBatch], shipped=shipped, speed=speed, turn=turn) -> Iterator[pa.RecordBatch]:
            made, n = replica(shipped.value, _all_windows(batches, end), speed, steps, turn)
            if n:
                yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([np.concatenate([w.ravel() for w in made.weights()]).tobytes()], pa.binary())], ["n", "weights"])

        mine = found.where(F.col("turn") == turn).select("rows", "lengths").coalesce(replicas).mapInArrow(run, "n bigint, weights binary")
        got = averaged(mine)
        if got is not None:
            at = 0
            for w in m.weights():
                w[...] = got[at : at + w.size].reshape(w.shape)
                at += w.size
        shipped.unpersist()
    forget(found)
    return m


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", mod: int = 7, left_out: int = 2, vocabulary: tuple[bytes, str] | None = None, rounds: int = ROUNDS, steps: int = STEPS) -> DataFrame:
    """(id, held_out, n_tokens, n_known, train_tokens, base_score, score) for every row of ``docs``."""
    vocabulary = vocabulary or default_vocabulary()
    spark = docs.sparkSession
    held_out = crc_mod(id_col, mod) == left_out
    training = docs.where(~held_out)
    counts = materialise(word_counts(training, text_col))
    sums = counts.agg(F.sum("c").alias("n"), F.count(F.lit(1)).alias("v")).first()
    n, v = int(sums["n"] or 0), int(sums["v"])
    least = max(1, -(-n // FREQUENT))
    common = counts.where(F.col("c") >= least).toArrow()
    frequent = dict(zip(common["word"].to_pylist(), np.log10(common["c"].to_numpy() + 1.0).tolist(), strict=True))
    del common
    model = train(training, counts, vocabulary, text_col, rounds, steps)
    shipped = spark.sparkContext.broadcast((model, frequent, vocabulary))
    picked = docs.select(F.col(id_col).alias("id"), held_out.alias("held_out"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary").alias("text"))
    kind = picked.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, known, vocab = shipped.value
        own = subwords(vocab)
        for batch in batches:
            at = 0
            for texts in _in_pieces(batch.column(2)):
                yield _scored(batch.column(0).slice(at, len(texts)), batch.column(1).slice(at, len(texts)), texts, m, own, known, n)
                at += len(texts)

    scored = picked.mapInArrow(run, f"id {kind}, held_out boolean, n_tokens bigint, n_known bigint, base double, score double, rare array<struct<word: binary, w: float>>").withColumn("row_no", F.monotonically_increasing_id())
    # one row for the text itself, under a key that is no word, and one for each occurrence of a rare word
    own = F.struct(F.concat(F.lit(" ").cast("binary"), F.col("row_no").cast("string").cast("binary")).alias("word"), F.lit(None).cast("float").alias("w"))
    rows = scored.select("row_no", "id", "held_out", "n_tokens", "n_known", "base", "score", F.explode(F.concat(F.array(own), "rare")).alias("e"))
    first = F.col("e.w").isNull()
    slim = rows.select("row_no", F.col("e.word").alias("word"), F.col("e.w").alias("w"), *[F.when(first, F.col(c)).alias(c) for c in ("id", "held_out", "n_tokens", "n_known", "base", "score")])
    joined = slim.join(counts, "word", "left")
    mixed = F.when(F.col("c").isNull(), F.lit(math.log10(MIX)) + F.col("w") / math.log(10)).otherwise(F.log10(MIX * F.exp("w") + (1 - MIX) * F.col("c") / max(1, n)))
    total = joined.groupBy("row_no").agg(
        *[F.max(c).alias(c) for c in ("id", "held_out", "n_tokens", "n_known", "base", "score")],
        F.count(F.when(F.col("c").isNotNull(), 1)).alias("rare_known"),
        F.sum(F.log10(F.col("c") + 1)).alias("rare_base"),
        F.sum(F.when(F.col("w").isNotNull(), mixed)).alias("rare_score"),
    )
    unit = math.log10(n + v + 1)
    return total.select(
        F.col("id").alias(id_col), "held_out", "n_tokens",
        (F.col("n_known") + F.col("rare_known")).alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("rare_base", F.lit(0.0)) - F.col("n_tokens") * F.lit(unit)).alias("base_score"),
        (F.col("score") + F.coalesce("rare_score", F.lit(0.0))).alias("score"),
    )
