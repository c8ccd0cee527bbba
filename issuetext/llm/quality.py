"""Document quality from a linear-chain conditional random field over lines.

Every line is labelled good or bad from features of itself and of the lines before and after it.
Forward-backward marginals, weighted by line length, add up to a share of good text, and a
one-dimensional logistic step turns that share into the probability of label 1.

Labels are known of documents only, so the lines' labels are learned by turns: every line starts
with its document's label; a field is fitted, first of single lines by themselves, as labels that
never change inside a document would only teach it to stay; lines that it contradicts change sides, unless the
document would lose its label on half of its length; and the field is fitted again. So junk inside
good text, good lines inside bad text and the moves between them are learned.

The field is trained in numpy on a bounded sample: at most about `per_class` labelled documents of
either label (chosen by a hash of doc_id, the same at every size), of which each gives at most
`SEQUENCES` sequences of `SEQUENCE` lines, spread evenly from its first to its last line. Scoring
reads every line of every whole text.

Defined results: a null text counts as one empty line, as an empty text does; several labels of one
document are averaged and rounded; a null doc_id is never learned from nor held out; repeated rows
score alike; with nothing to learn from every score is 1; an empty table gives an empty one.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.llm.arrays import flat_text, slices

#: Lines of a sequence, and most sequences of a document, in training; scoring has no such bound.
SEQUENCE, SEQUENCES = 64, 4
#: A line changes sides if the field gives its label less than this.
DOUBT = 0.5
_CODES = np.arange(256)
_SPACE = (_CODES == 32) | (_CODES == 9) | (_CODES == 11) | (_CODES == 12) | (_CODES == 13)
_UPPER = (_CODES >= 65) & (_CODES <= 90)
_LOWER = (_CODES >= 97) & (_CODES <= 122)
_DIGIT = (_CODES >= 48) & (_CODES <= 57)
_STOP = np.isin(_CODES, list(b".,;:?'\""))
_WIDE = _CODES >= 128
_MARK = (_CODES < 128) & ~_SPACE & ~_UPPER & ~_LOWER & ~_DIGIT & ~_STOP
_POWERS = np.cumprod(np.full(64, 0x9E3779B97F4A7C15, np.uint64), dtype=np.uint64)


class Lines(NamedTuple):
    """Lines of a batch: feature rows, byte lengths and the text each line belongs to."""

    features: np.ndarray
    length: np.ndarray
    of: np.ndarray


def line_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, text index) of every line; every text has one at least."""
    breaks = np.flatnonzero(data == 10)
    start = np.concatenate([offsets[:-1], breaks + 1])
    of = np.concatenate([np.arange(len(offsets) - 1), np.searchsorted(offsets[1:], breaks, side="right")])
    order = np.lexsort((start, of))
    start, of = start[order], of[order]
    last = np.r_[of[1:] != of[:-1], True] if len(of) else np.zeros(0, bool)
    end = np.where(last, offsets[1:][of], np.r_[start[1:], 0] - 1)
    return start, end, of


def line_features(data: np.ndarray, offsets: np.ndarray) -> Lines:
    start, end, of = line_bounds(data, offsets)
    size = end - start
    per_byte = np.maximum(size, 1)

    def count(mask: np.ndarray) -> np.ndarray:
        total = np.concatenate([[0], np.cumsum(mask, dtype=np.int64)])
        return total[end] - total[start]

    blank = _SPACE[data] | (data == 10)
    after_blank = np.zeros(len(data), bool)
    after_blank[1:] = blank[:-1]
    after_blank[offsets[:-1][offsets[:-1] < len(data)]] = True
    starts = np.flatnonzero(after_blank & ~blank)
    words = _between(starts, start, end)
    per_word = np.maximum(words, 1)
    hashes, ends = _word_hashes(data, blank, starts)
    same = np.zeros(len(starts), bool)
    line_of = np.searchsorted(start, starts, side="right") - 1
    if len(starts) > 1:
        same[1:] = (hashes[1:] == hashes[:-1]) & (line_of[1:] == line_of[:-1])
    final = data[ends - 1] if len(starts) else np.zeros(0, np.uint8)
    short = np.bincount(line_of, ends - starts <= 3, len(start)) if len(starts) else np.zeros(len(start))
    marked = np.bincount(line_of, _MARK[final], len(start)) if len(starts) else np.zeros(len(start))
    repeats = np.bincount(line_of, same, len(start)) if len(starts) else np.zeros(len(start))
    closing = np.isin(data[np.maximum(end - 1, 0)], list(b".!?")) & (size > 0) if len(data) else np.zeros(len(start), bool)
    opening = _UPPER[data[np.minimum(start, len(data) - 1)]] & (size > 0) if len(data) else np.zeros(len(start), bool)
    own = np.stack(
        [
            np.log1p(size) / 5,
            size == 0,
            count(_UPPER[data]) / per_byte,
            count(_LOWER[data]) / per_byte,
            count(_DIGIT[data]) / per_byte,
            count(_STOP[data]) / per_byte,
            count(_WIDE[data]) / per_byte,
            count(_MARK[data]) / per_byte,
            count(blank) / per_byte,
            np.log1p(words) / 3,
            size / per_word / 20,
            short / per_word,
            marked / per_word,
            repeats / per_word,
            closing,
            opening,
            np.minimum(count(data == 124) / per_word, 1),
        ],
        axis=1,
    ).astype(np.float64)
    # the neighbours' features; a text's first and last line have none, which is a feature too
    first = np.r_[True, of[1:] != of[:-1]] if len(of) else np.zeros(0, bool)
    last = np.r_[first[1:], True] if len(of) else first
    before = np.where(first[:, None], 0, np.roll(own, 1, axis=0))
    after = np.where(last[:, None], 0, np.roll(own, -1, axis=0))
    return Lines(np.concatenate([own, before, after, first[:, None], last[:, None]], axis=1), size, of)


def _between(places: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    return np.searchsorted(places, end) - np.searchsorted(places, start)


def _word_hashes(data: np.ndarray, blank: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hash, end) of every word."""
    if not len(starts):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    word = np.zeros(len(data), np.int64)
    word[starts] = 1
    word = np.cumsum(word) - 1
    place = np.arange(len(data)) - starts[np.maximum(word, 0)]
    value = np.where(blank, 0, (data.astype(np.uint64) + np.uint64(1)) * _POWERS[place % 64])
    hashes = np.add.reduceat(value, starts)
    length = np.add.reduceat((~blank).astype(np.int64), starts)
    return hashes, starts + length


class ChainField(NamedTuple):
    """Weights of a two-state chain: state 1 is good."""

    mean: np.ndarray
    scale: np.ndarray
    weight: np.ndarray  # features and a constant, for good against bad
    move: np.ndarray  # 2 x 2 log potentials
    calibration: tuple[float, float]

    def unary(self, features: np.ndarray) -> np.ndarray:
        return ((features - self.mean) / self.scale) @ self.weight[:-1] + self.weight[-1]


def marginals(unary: np.ndarray, move: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(P(good) of every line, P(state pair) of every line and the one before it), sequences in lockstep.

    Sequences are numbered by of, in order. Work is the number of lines; the longest sequences come
    first, so a step touches only those that still go on.
    """
    n = len(of)
    begin = np.flatnonzero(np.r_[True, of[1:] != of[:-1]]) if n else np.zeros(0, np.int64)
    size = np.diff(np.r_[begin, n])
    order = np.argsort(-size, kind="stable")
    begin, size = begin[order], size[order]
    local = np.stack([np.zeros(n), unary], axis=1)
    ahead, behind = np.zeros((n, 2)), np.zeros((n, 2))
    going = [int(np.searchsorted(-size, -t, side="left")) for t in range(int(size[0]) if n else 0)]
    for t, k in enumerate(going):
        at = begin[:k] + t
        if t:
            ahead[at] = np.logaddexp(ahead[at - 1, :1] + move[0], ahead[at - 1, 1:] + move[1])
        ahead[at] += local[at]
        ahead[at] -= ahead[at].max(1, keepdims=True)
    for t in range(len(going) - 2, -1, -1):
        at = begin[: going[t + 1]] + t
        nxt = local[at + 1] + behind[at + 1]
        behind[at] = np.logaddexp(move[:, 0] + nxt[:, :1], move[:, 1] + nxt[:, 1:])
        behind[at] -= behind[at].max(1, keepdims=True)
    both = ahead + behind
    good = 1 / (1 + np.exp(np.clip(both[:, 0] - both[:, 1], -500, 500)))
    pair = np.zeros((n, 2, 2))
    inner = np.ones(n, bool)
    inner[begin] = False
    i = np.flatnonzero(inner)
    joint = ahead[i - 1][:, :, None] + move + (local[i] + behind[i])[:, None, :]
    joint = np.exp(joint - joint.max((1, 2), keepdims=True))
    pair[i] = joint / joint.sum((1, 2), keepdims=True)
    return good, pair


def fit(lines: Lines, quality: np.ndarray, rounds: int = 150, turns: int = 2) -> ChainField:
    """Train on lines whose text i has label quality[i], with `turns` changes of line labels."""
    mean, scale = lines.features.mean(0), lines.features.std(0) + 1e-6
    field = ChainField(mean, scale, np.zeros(lines.features.shape[1] + 1), np.zeros((2, 2)), (1.0, 0.0))
    own = quality[lines.of].astype(np.float64)
    own_columns = (lines.features.shape[1] - 2) // 3
    by_itself = lines._replace(features=np.where(np.arange(lines.features.shape[1]) < own_columns, lines.features, mean))
    field = _climbed(field, by_itself, own, rounds, length=1)
    for _ in range(turns):
        field = _climbed(field, lines, line_labels(field, lines, own, len(quality)), max(1, rounds // 2))
    return field._replace(calibration=_calibrated(good_share(field, lines, len(quality)), quality))


def line_labels(field: ChainField, lines: Lines, own: np.ndarray, texts: int) -> np.ndarray:
    """Labels of lines: their text's, but where the field doubts it, if most of the text's length keeps its label."""
    good, _ = marginals(field.unary(lines.features), field.move, lines.of)
    doubted = np.where(own == 1, good, 1 - good) < DOUBT
    weight = lines.length + 1.0
    lost = np.bincount(lines.of, weight * doubted, texts) / np.maximum(np.bincount(lines.of, weight, texts), 1)
    return np.where(doubted & (lost < 0.5)[lines.of], 1 - own, own)


def _climbed(field: ChainField, lines: Lines, y: np.ndarray, rounds: int, length: int = SEQUENCE, rate: float = 0.1, decay: float = 1e-3) -> ChainField:
    """The field after `rounds` steps on the conditional likelihood of the label sequences y, of `length` lines each."""
    first = np.flatnonzero(np.r_[True, lines.of[1:] != lines.of[:-1]])
    nth = np.arange(len(y)) - np.repeat(first, np.diff(np.r_[first, len(y)]))
    sequence = np.cumsum((nth % length) == 0) - 1
    x = np.concatenate([(lines.features - field.mean) / field.scale, np.ones((len(y), 1))], axis=1)
    inner = np.r_[False, sequence[1:] == sequence[:-1]]
    seen = np.zeros((2, 2))
    np.add.at(seen, (y[np.flatnonzero(inner) - 1].astype(int), y[inner].astype(int)), 1)
    texts = max(1, len(first))
    weight, move = field.weight, field.move
    m, v = np.zeros(len(weight) + 4), np.zeros(len(weight) + 4)
    for step in range(1, rounds + 1):
        good, pair = marginals(x @ weight, move, sequence)
        g = np.concatenate([x.T @ (good - y), (pair.sum(0) - seen).ravel()]) / texts
        g += decay * np.concatenate([weight, move.ravel()])
        m += 0.1 * (g - m)
        v += 0.01 * (g * g - v)
        change = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
        weight = weight - change[: len(weight)]
        move = move - change[len(weight) :].reshape(2, 2)
    return field._replace(weight=weight, move=move)


def good_share(field: ChainField, lines: Lines, texts: int) -> np.ndarray:
    """Length-weighted mean of the lines' P(good), as log odds."""
    good, _ = marginals(field.unary(lines.features), field.move, lines.of)
    weight = lines.length + 1.0
    share = np.bincount(lines.of, good * weight, texts) / np.bincount(lines.of, weight, texts)
    share = np.clip(share, 1e-3, 1 - 1e-3)
    return np.log(share / (1 - share))


def _calibrated(odds: np.ndarray, quality: np.ndarray) -> tuple[float, float]:
    """Slope and offset of a logistic step, by damped Newton steps with a little shrinkage."""
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-(a * odds + b)))
        r, w = p - quality, p * (1 - p) + 1e-6
        g = np.array([(r * odds).sum() + 0.01 * (a - 1), r.sum() + 0.01 * b])
        h = np.array([[(w * odds * odds).sum() + 0.01, (w * odds).sum()], [(w * odds).sum(), w.sum() + 0.01]])
        a, b = np.array([a, b]) - np.clip(np.linalg.solve(h, g), -0.5, 0.5)
    return float(max(a, 1e-3)), float(b)


def scores(field: ChainField | None, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    texts = len(offsets) - 1
    if field is None:
        return np.ones(texts)
    a, b = field.calibration
    return 1 / (1 + np.exp(-(a * good_share(field, line_features(data, offsets), texts) + b)))


def train(docs: DataFrame, labels: DataFrame, per_class: int = 1500) -> ChainField | None:
    """Fit on about per_class labelled documents of either label; None if none is labelled.

    The chosen ids are about twice per_class, however many labels there are: they are broadcast, so
    texts are read and described where they lie and only the sample's features leave.
    """
    known = labels.where("quality in (0, 1) and doc_id is not null").groupBy("doc_id").agg(F.round(F.avg("quality")).cast("int").alias("quality"))
    counts = {r[0]: r[1] for r in known.groupBy("quality").count().collect()}
    if not counts:
        return None
    share = F.create_map(*[F.lit(x) for q, n in counts.items() for x in (q, per_class / n)])
    chosen = known.where(F.pmod(F.xxhash64(F.lit("sample"), "doc_id"), 1_000_000) < 1_000_000 * share[F.col("quality")])
    rows = _sampled(docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")).orderBy("doc_id", "length", "features").toArrow()
    if not rows.num_rows:
        return None
    length = [np.frombuffer(b, np.int64) for b in rows.column("length").to_pylist()]
    lines = Lines(
        np.concatenate([np.frombuffer(b, np.float32) for b in rows.column("features").to_pylist()]).reshape(sum(map(len, length)), -1).astype(np.float64),
        np.concatenate(length),
        np.repeat(np.arange(len(length)), [len(x) for x in length]),
    )
    return fit(lines, np.array(rows.column("quality").to_pylist(), np.float64))


def spread_sequences(n: int) -> np.ndarray:
    """Which of n lines are learned from: SEQUENCES sequences at most, evenly from the first to the last."""
    count = -(-n // SEQUENCE)
    taken = np.unique(np.linspace(0, count - 1, min(count, SEQUENCES)).round().astype(np.int64))
    at = (taken[:, None] * SEQUENCE + np.arange(SEQUENCE)).ravel()
    return at[at < n]


def _sampled(docs: DataFrame) -> DataFrame:
    """(doc_id, quality, length, features BINARY) of sampled lines, described where the texts lie."""
    schema = T.StructType([docs.schema["doc_id"], docs.schema["quality"], T.StructField("length", T.BinaryType()), T.StructField("features", T.BinaryType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                lines = line_features(*flat_text(part.column("text")))
                begin = np.searchsorted(lines.of, np.arange(part.num_rows + 1))
                at = [a + spread_sequences(b - a) for a, b in zip(begin[:-1].tolist(), begin[1:].tolist(), strict=True)]
                length = [lines.length[i].astype(np.int64).tobytes() for i in at]
                features = [lines.features[i].astype(np.float32).tobytes() for i in at]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("quality"), pa.array(length, pa.binary()), pa.array(features, pa.binary())], schema.names)

    return docs.select("doc_id", "quality", "text").mapInArrow(run, schema)


def score_documents(docs: DataFrame, field: ChainField | None, text: str = "text") -> DataFrame:
    """All columns of docs and score DOUBLE (a column of that name is replaced). The model is a few kilobytes."""
    shared = docs.sparkSession.sparkContext.broadcast(field)
    kept = docs.drop("score")
    schema = T.StructType([*kept.schema.fields, T.StructField("score", T.DoubleType())])
    at, names = kept.columns.index(text), [*kept.columns, "score"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, names[at], 1 << 20):
                made = scores(shared.value, *flat_text(part.column(at)))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(made, pa.float64())], names=names)

    return kept.mapInArrow(run, schema)
