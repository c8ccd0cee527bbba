"""Language identification with a byte convolutional network, trained in numpy.

Bytes of the lower-cased text are embedded; filters of several widths slide over fixed-length
windows, the largest response of each filter in a window goes through a dense layer and softmax. A
text's prediction averages the log-probabilities of all its windows, each weighted by its letters.

The network is fitted on a bounded sample: at most about `per_class` documents of each language (a
hash of doc_id chooses them, the same at every size) and `windows` windows of each. Everything else
reads every window of every whole text.

Defined results: a null text, or one without a letter, is `und` with score 0; so is every text when
there is nothing to learn from; a null doc_id is neither learned from nor held out; repeated rows
are predicted alike; an empty table gives an empty one.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.llm.arrays import flat_text, slices

TAPS, STEP = 4, 252
WINDOW = STEP + TAPS
#: Number of filters of each width.
FILTERS = {2: 16, 3: 16, 4: 16}
#: Labels that a model may have; their counts come to the driver.
MOST_LABELS = 10_000
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[:128] = [32 if not (97 <= b <= 122) else b for b in range(128)]


class ByteConvNet:
    """Embedding, multi-width convolution, max pooling over the window, softmax."""

    def __init__(self, classes: list[str], dims: int = 8, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.classes, self.dims = classes, dims
        count = sum(FILTERS.values())
        self.embed = rng.normal(0, 0.5, (256, dims)).astype(np.float32)
        self.embed[0] = 0
        # narrower filters are TAPS wide with their last taps held at zero
        self.live = np.repeat([[t < w for t in range(TAPS)] for w, n in FILTERS.items() for _ in range(n)], dims, axis=1).T
        self.conv = (rng.normal(0, 0.3, (TAPS * dims, count)) * self.live).astype(np.float32)
        self.dense = rng.normal(0, 0.1, (count, len(classes))).astype(np.float32)
        self.bias = np.zeros(len(classes), np.float32)

    def pooled(self, windows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Largest response of each filter in each window, and (in training) where it is."""
        x = self.embed[windows].reshape(len(windows), WINDOW, self.dims)
        best, at = None, None
        for phase in range(TAPS):  # taps of one phase lie side by side: a plain matrix product
            part = np.ascontiguousarray(x[:, phase : phase + STEP]).reshape(len(windows), STEP // TAPS, -1) @ self.conv
            if best is None:
                best, at = part, np.zeros(part.shape, np.int8) if self.training else None
            elif self.training:
                higher = part > best
                at[higher] = phase
                best = np.where(higher, part, best)
            else:
                np.maximum(best, part, out=best)
        if not self.training:
            return best.max(1), None
        row = best.argmax(1)
        phase = np.take_along_axis(at, row[:, None], 1)[:, 0]
        return np.take_along_axis(best, row[:, None], 1)[:, 0], row * TAPS + phase

    training = False

    def log_probabilities(self, windows: np.ndarray) -> np.ndarray:
        top, _ = self.pooled(windows)
        z = np.maximum(top, 0) @ self.dense + self.bias
        z -= z.max(1, keepdims=True)
        return z - np.log(np.exp(z).sum(1, keepdims=True))

    def fit(self, windows: np.ndarray, labels: np.ndarray, epochs: int = 12, batch: int = 64, rate: float = 4e-3, seed: int = 3) -> ByteConvNet:
        rng = np.random.default_rng(seed)
        names = ("embed", "conv", "dense", "bias")
        m = {k: np.zeros_like(getattr(self, k)) for k in names}
        v = {k: np.zeros_like(getattr(self, k)) for k in names}
        weight = (len(labels) / (len(self.classes) * np.maximum(1, np.bincount(labels, minlength=len(self.classes)))))[labels]
        self.training, step = True, 0
        for _ in range(epochs):
            for rows in np.array_split(rng.permutation(len(labels)), max(1, len(labels) // batch)):
                step += 1
                for k, g in self._gradients(windows[rows], labels[rows], weight[rows]).items():
                    m[k] += 0.1 * (g - m[k])
                    v[k] += 0.001 * (g * g - v[k])
                    change = rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)
                    setattr(self, k, (getattr(self, k) - change).astype(np.float32))
                self.embed[0] = 0
                self.conv *= self.live
        self.training = False
        return self

    def _gradients(self, windows: np.ndarray, labels: np.ndarray, weight: np.ndarray) -> dict[str, np.ndarray]:
        n, count = len(labels), self.conv.shape[1]
        top, at = self.pooled(windows)
        hidden = np.maximum(top, 0)
        z = hidden @ self.dense + self.bias
        p = np.exp(z - z.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        p[np.arange(n), labels] -= 1
        p *= (weight / n)[:, None].astype(np.float32)
        back = (p @ self.dense.T) * (top > 0)
        taps = windows[np.arange(n)[:, None, None], at[:, :, None] + np.arange(TAPS)]  # n, filter, tap
        conv = np.einsum("nf,nftd->tdf", back, self.embed[taps]).reshape(-1, count)
        spread = back[:, :, None, None] * self.conv.T.reshape(1, count, TAPS, self.dims)
        embed = np.zeros_like(self.embed)
        np.add.at(embed, taps.ravel(), spread.reshape(-1, self.dims))
        return {"embed": embed, "conv": conv * self.live, "dense": hidden.T @ p, "bias": p.sum(0)}


def cut_windows(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(windows, index of each window's text): every byte of every text, zero-padded at its end."""
    sizes = np.diff(offsets)
    counts = np.maximum(1, -(-sizes // STEP))
    of = np.repeat(np.arange(len(sizes)), counts)
    nth = np.arange(len(of)) - np.repeat(np.cumsum(counts) - counts, counts)
    begin = offsets[of] + nth * STEP
    padded = np.concatenate([data, np.zeros(WINDOW, np.uint8)])
    place = begin[:, None] + np.arange(WINDOW)
    out = padded[np.minimum(place, len(data))]
    out[place >= offsets[of + 1][:, None]] = 0
    return out, of


def folded(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Lower-cased texts as bytes; ASCII other than letters becomes a blank."""
    data, offsets = flat_text(pc.utf8_lower(column))
    return _FOLD[data], offsets


def _letters(windows: np.ndarray) -> np.ndarray:
    return ((windows >= 97) & (windows != 0)).sum(1)


def predict(model: ByteConvNet, column: pa.Array, block: int = 1024) -> tuple[list[str], np.ndarray]:
    data, offsets = folded(column)
    total = np.zeros((len(column), len(model.classes)))
    sizes = np.diff(offsets)
    start = 0
    while start < len(column):  # texts in blocks of bounded bytes; one very long text in parts
        stop = max(start + 1, int(np.searchsorted(offsets, offsets[start] + block * STEP, side="right")) - 1)
        for low in range(0, max(1, int(sizes[start])) if stop == start + 1 else 1, block * STEP):
            if stop == start + 1:
                ends = np.array([offsets[start] + low, offsets[start + 1]])
                ends[1] = min(ends[1], ends[0] + block * STEP)
            else:
                ends = offsets[start : stop + 1]
            windows, of = cut_windows(data[ends[0] : ends[-1]], ends - ends[0])
            scores = model.log_probabilities(windows) * (_letters(windows) / WINDOW)[:, None]
            np.add.at(total, start + of, scores)
        start = stop
    letter = pc.fill_null(pc.match_substring_regex(column, r"\p{L}"), False).to_numpy(zero_copy_only=False)
    weight = np.maximum(1e-9, np.bincount(np.repeat(np.arange(len(column)), sizes), (data >= 97).astype(float), len(column)) / WINDOW)
    mean = total / np.maximum(1.0, weight)[:, None]
    p = np.exp(mean - mean.max(1, keepdims=True))
    p /= p.sum(1, keepdims=True)
    best = p.argmax(1)
    lang = [model.classes[b] if ok else "und" for b, ok in zip(best.tolist(), letter.tolist(), strict=True)]
    return lang, np.where(letter, p[np.arange(len(best)), best], 0.0)


def fold_of(doc_id: Column, folds: int) -> Column:
    """crc32 of the id as text, modulo folds."""
    return F.crc32(doc_id.cast("string").cast("binary")) % folds


def training_windows(docs: DataFrame, label: str, per_class: int, windows: int) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """A bounded sample as (windows, label indices, labels). More than MOST_LABELS labels raise an error, none is dropped."""
    known = docs.where(F.col(label).isNotNull() & F.col("text").rlike(r"\p{L}"))
    counts = {r[0]: r[1] for r in known.groupBy(label).count().limit(MOST_LABELS + 1).collect()}
    if len(counts) > MOST_LABELS:
        raise ValueError(f"column {label} has more than {MOST_LABELS} labels")
    if not counts:
        return np.zeros((0, WINDOW), np.uint8), np.zeros(0, np.int64), []
    share = F.create_map(*[F.lit(x) for c, n in counts.items() for x in (c, per_class / n)])
    chosen = known.where(F.pmod(F.xxhash64(F.lit("sample"), "doc_id"), 1_000_000) < 1_000_000 * F.try_element_at(share, F.col(label)))
    spread = F.transform(
        F.sequence(F.lit(0), F.lit(windows - 1)),
        lambda i: F.substring("text", 1 + F.pmod(F.xxhash64("doc_id", i), F.greatest(F.lit(1), F.length("text") - WINDOW)).cast("int"), F.lit(WINDOW)),
    )
    rows = chosen.select(F.col(label).alias("label"), F.explode(spread).alias("text")).toArrow()
    classes = sorted(counts)
    number = {c: i for i, c in enumerate(classes)}
    text = rows.column("text").combine_chunks()
    data, offsets = folded(text)
    cut, of = cut_windows(data, offsets)
    first = np.r_[True, of[1:] != of[:-1]] if len(of) else np.zeros(0, bool)
    labels = np.array([number[x] for x in rows.column("label").to_pylist()], np.int64)
    return cut[first], labels, classes


def train(docs: DataFrame, label: str = "lang", per_class: int = 700, windows: int = 3) -> ByteConvNet:
    """Fit on the driver on a sample of at most about per_class documents a language."""
    x, y, classes = training_windows(docs, label, per_class, windows)
    order = np.lexsort(x.T[:24]) if len(x) else np.zeros(0, int)  # the same model whatever order rows came in
    return ByteConvNet(classes).fit(x[order], y[order]) if classes else ByteConvNet([])


def identify(docs: DataFrame, model: ByteConvNet, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keep + lang_pred STRING, score DOUBLE for every row. The model is some tens of kilobytes."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kept = docs.select(*keep, F.col("text").alias("__in"))
    fields = [f for f in kept.schema.fields if f.name != "__in"]
    schema = T.StructType([*fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "__in", 4 << 20):
                text = part.column("__in")
                if shared.value.classes:
                    lang, score = predict(shared.value, text)
                else:
                    lang, score = ["und"] * len(text), np.zeros(len(text))
                columns = [*[part.column(c) for c in keep], pa.array(lang, pa.string()), pa.array(score, pa.float64())]
                yield pa.RecordBatch.from_arrays(columns, names=[f.name for f in schema.fields])

    return kept.mapInArrow(run, schema)
