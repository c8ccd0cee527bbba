"""Benchmark decontamination with Wu-Manber multi-pattern search over words.

Texts and benchmark items become words (ASCII lower-cased; runs of ASCII letters, digits and all
characters beyond ASCII). A pattern is a window of `size` consecutive item words, or a shorter
item's whole word sequence. Patterns of one length form a searcher: a shift table over hashed word
pairs, as large as the patterns need, tells how far a window may move, a shift of zero opens the
bucket of patterns that end with that pair, a prefix hash thins it, and comparing all words confirms
the occurrence. Cursors of many text segments move in lockstep as arrays; segments overlap by one
pattern less a word, so every occurrence is found once. An occurrence marks its words and its
window; the items of a window are looked up afterwards, once a text, however many items share it.

The benchmark is cut into blocks of about `BLOCK_WORDS` words (a long item into parts that overlap),
dealt by hash, of which the driver holds one at a time. One block is searched in one pass over the
documents. Of several, each is a pass of its own whose hits alone are written; they are joined to
the documents in the end.

Defined results: a null or wordless text has no words and no hits; an item without words has no
window; repeated items share an id's result; repeated rows each get their own; null item ids are
ignored; an empty benchmark leaves every text clean, and no documents give none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.llm.arrays import slices
from issuetext.plans.storage import written

#: Words of a benchmark block; a searcher takes some 200 bytes for each at most.
BLOCK_WORDS = 500_000
#: Bytes of text that become word numbers at once.
_STRETCH = 1 << 20

_FOLD = bytes(
    b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else b + 32 if 65 <= b <= 90 else 32 for b in range(256)
)


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().translate(_FOLD).split()


class WuManber:
    """Shift tables for patterns of one length over integer symbols (0: in no pattern)."""

    def __init__(self, patterns: np.ndarray):
        self.patterns, (count, self.m) = patterns, patterns.shape
        self.block = min(2, self.m)
        # four entries for every pair of neighbouring words, so that most pairs of a text still allow a long shift
        self.bits = int(np.clip(np.ceil(np.log2(4.0 * count * self.m)), 12, 24))
        self.shift = np.full(1 << self.bits, self.m - self.block + 1, np.int16)
        for end in range(self.block - 1, self.m):
            h = self._hash(patterns[:, end - 1] if self.block == 2 else None, patterns[:, end])
            np.minimum.at(self.shift, h, self.m - 1 - end)
        tail = self._hash(patterns[:, -2] if self.block == 2 else None, patterns[:, -1])
        self.by_tail = np.argsort(tail, kind="stable")
        self.tail = tail[self.by_tail]
        self.head = self._prefix(patterns[:, 0], patterns[:, min(1, self.m - 1)])[self.by_tail]

    def _hash(self, left: np.ndarray | None, right: np.ndarray) -> np.ndarray:
        x = right.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        if left is not None:
            x ^= left.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
        return ((x * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def _prefix(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return a.astype(np.int64) * 1_000_003 + b

    def search(self, text: np.ndarray, start: np.ndarray, stop: np.ndarray, most: int = 200_000) -> Iterator:
        """(end positions, pattern indices) of occurrences that end inside [start + m - 1, stop)."""
        at, stop = start + self.m - 1, stop.copy()
        while True:
            live = at < stop
            if not live.all():
                at, stop = at[live], stop[live]
            if not len(at):
                return
            h = self._hash(text[at - 1] if self.block == 2 else None, text[at])
            step = self.shift[h].astype(np.int64)
            if (ready := np.flatnonzero(step == 0)).size:
                low = np.searchsorted(self.tail, h[ready])
                fan = np.searchsorted(self.tail, h[ready], side="right") - low
                done = 0
                while done < len(ready):  # buckets in blocks of bounded size
                    upto = max(done + 1, done + int(np.searchsorted(np.cumsum(fan[done:]), most, side="right")))
                    yield from self._confirm(text, at[ready[done:upto]], low[done:upto], fan[done:upto])
                    done = upto
            at = at + np.maximum(step, 1)

    def _confirm(self, text: np.ndarray, end: np.ndarray, low: np.ndarray, fan: np.ndarray) -> Iterator:
        place = np.arange(int(fan.sum())) + np.repeat(low - np.r_[0, np.cumsum(fan)[:-1]], fan)
        end = np.repeat(end, fan)
        first = end - self.m + 1
        fits = self.head[place] == self._prefix(text[first], text[first + min(1, self.m - 1)])
        place, end = place[fits], end[fits]
        if place.size:
            which = self.by_tail[place]
            same = (text[(end - self.m + 1)[:, None] + np.arange(self.m)] == self.patterns[which]).all(1)
            if same.any():
                yield end[same], which[same]


class PatternSet:
    """Searchers for the windows of some items, by length, and the items of every window."""

    def __init__(self, items: list[tuple[str, list[bytes]]], size: int = 10):
        self.number: dict[bytes, int] = {}
        self.names = sorted({item for item, _ in items})
        code = {item: n for n, item in enumerate(self.names)}
        by_length: dict[int, list[tuple[int, np.ndarray]]] = {}
        for item, words in items:
            if words:
                ids = np.array([self.number.setdefault(w, len(self.number) + 1) for w in words], np.int32)
                by_length.setdefault(min(size, len(ids)), []).append((code[item], ids))
        # (searcher, where each window's items begin, items of all windows), windows without repeats
        self.searchers: list[tuple[WuManber, np.ndarray, np.ndarray]] = []
        for m, own in sorted(by_length.items()):
            windows = np.concatenate([np.lib.stride_tricks.sliding_window_view(ids, m) for _, ids in own])
            item = np.repeat([n for n, _ in own], [len(ids) - m + 1 for _, ids in own])
            patterns, which = np.unique(windows, axis=0, return_inverse=True)
            pairs = np.unique(which.ravel().astype(np.int64) * len(self.names) + item)
            begin = np.searchsorted(pairs, np.arange(len(patterns) + 1) * len(self.names))
            self.searchers.append((WuManber(patterns), begin, (pairs % len(self.names)).astype(np.int32)))

    def word_numbers(self, text: str | None) -> np.ndarray:
        """Numbers of a text's words (0: in no pattern), a stretch of text at a time."""
        raw, get, low, out = (text or "").encode().translate(_FOLD), self.number.get, 0, []
        while low < len(raw):
            high = raw.find(b" ", low + _STRETCH)
            high = len(raw) if high < 0 else high
            words = raw[low:high].split()
            out.append(np.fromiter((get(w, 0) for w in words), np.int32, len(words)))
            low = high
        return np.concatenate(out) if out else np.zeros(0, np.int32)

    def hits(self, texts: list[str | None], segment: int = 512) -> list[tuple[int, list[tuple[int, int]], list[str]]]:
        """For each text its number of words, the (first, after) ranges of words hit, and the items, sorted."""
        ids = [self.word_numbers(t) for t in texts]
        sizes = np.array([len(x) for x in ids], np.int64)
        starts = np.r_[0, np.cumsum(sizes)]
        text = np.concatenate([*ids, np.zeros(0, np.int32)])
        edge = np.zeros(len(text) + 1, np.int32)
        found: list[list[np.ndarray]] = [[] for _ in texts]
        for searcher, begin, item in self.searchers:
            m, met = searcher.m, [np.zeros(0, np.int64)]
            cuts = np.maximum(1, -(-(sizes - m + 1) // segment))
            doc = np.repeat(np.arange(len(ids)), cuts)
            nth = np.arange(len(doc)) - np.repeat(np.cumsum(cuts) - cuts, cuts)
            low = starts[doc] + nth * segment
            high = np.minimum(low + segment + m - 1, starts[doc + 1])
            for ends, which in searcher.search(text, low, high):
                np.add.at(edge, ends - m + 1, 1)
                np.add.at(edge, ends + 1, -1)
                d = np.searchsorted(starts, ends, side="right") - 1
                met.append(np.unique(d * len(searcher.patterns) + which))
            for pair in np.unique(np.concatenate(met)).tolist():
                d, w = divmod(pair, len(searcher.patterns))
                found[d].append(item[begin[w] : begin[w + 1]])
        hit = np.cumsum(edge)[:-1] > 0
        change = np.r_[True, hit[1:] != hit[:-1]] if len(hit) else hit
        change[starts[:-1][sizes > 0]] = True  # no range goes on in the next text
        first = np.flatnonzero(change)
        after = np.r_[first[1:], len(hit)]
        first, after = first[hit[first]], after[hit[first]]
        of = np.searchsorted(starts, first, side="right") - 1
        spans: list[list[tuple[int, int]]] = [[] for _ in texts]
        for d, a, b in zip(of.tolist(), first.tolist(), after.tolist(), strict=True):
            spans[d].append((a - int(starts[d]), b - int(starts[d])))
        named = [[self.names[i] for i in np.unique(np.concatenate(x)).tolist()] if x else [] for x in found]
        return list(zip(sizes.tolist(), spans, named, strict=True))


def item_parts(benchmark: DataFrame, size: int, text: str = "text", most_words: int | None = None) -> DataFrame:
    """(item STRING, n LONG, words BINARY) of all items with a word; a long one in parts of most_words that overlap."""
    most = max(size, most_words or BLOCK_WORDS)
    kept = benchmark.where("item_id is not null").select(F.col("item_id").cast("string").alias("item"), F.col(f"`{text}`").alias("__in"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "__in"):
                rows = []
                for item, value in zip(part.column("item").to_pylist(), part.column("__in").to_pylist(), strict=True):
                    words = words_of(value)
                    rows += [(item, words[i : i + most]) for i in range(0, max(1, len(words) - size + 1), most - size + 1) if words]
                columns = [pa.array([i for i, _ in rows], pa.string()), pa.array([len(w) for _, w in rows], pa.int64()), pa.array([b" ".join(w) for _, w in rows], pa.binary())]
                yield pa.RecordBatch.from_arrays(columns, ["item", "n", "words"])

    return kept.mapInArrow(run, "item string, n long, words binary")


def benchmark_blocks(parts: DataFrame, most_words: int | None = None) -> Iterator[list[tuple[str, list[bytes]]]]:
    """Items as (id, words) in blocks of about most_words words, one block at a time on the driver."""
    total = parts.agg(F.sum("n")).first()[0] or 0
    count = -(-total // (most_words or BLOCK_WORDS))
    dealt = parts.withColumn("block", F.pmod(F.xxhash64("item", "words"), F.lit(max(1, count))))
    for block in range(count):
        rows = dealt.where(F.col("block") == block).orderBy("item", "words").select("item", "words").toArrow()
        yield [(i, w.split()) for i, w in zip(rows.column("item").to_pylist(), rows.column("words").to_pylist(), strict=True)]


#: Column that names a row's text, with its doc_id, while blocks are searched.
_KEY = "__text_hash"
_SPANS = T.ArrayType(T.StructType([T.StructField("first", T.LongType()), T.StructField("after", T.LongType())]))
_MADE = [T.StructField("n_words", T.LongType()), T.StructField("hit_spans", _SPANS), T.StructField("hit_items", T.ArrayType(T.StringType()))]


def find_contamination(docs: DataFrame, benchmark: DataFrame, text: str = "text", size: int = 10) -> DataFrame:
    """All columns of docs, then n_words LONG, hit_spans ARRAY of word ranges, hit_items ARRAY<STRING>.

    hit_spans are disjoint and in order; hit_items is sorted as strings. Columns of docs whose
    names clash with these three are replaced.
    """
    kept = docs.drop(*[f.name for f in _MADE])
    parts = written(item_parts(benchmark, size), "items")
    total = parts.agg(F.sum("n")).first()[0] or 0
    if total <= BLOCK_WORDS:
        return _searched(kept, next(benchmark_blocks(parts), []), text, size)
    keyed = kept.withColumn(_KEY, F.xxhash64(text))
    hits = None
    for block in benchmark_blocks(parts):
        found = _searched(keyed.select("doc_id", _KEY, text), block, text, size).where(F.size("hit_items") > 0)
        found = written(found.select("doc_id", _KEY, "hit_spans", "hit_items").dropDuplicates(["doc_id", _KEY]), "hits")
        hits = found if hits is None else hits.unionByName(found)
    each = hits.groupBy(F.col("doc_id").alias("__d"), F.col(_KEY).alias("__t")).agg(
        F.flatten(F.collect_list("hit_spans")).alias("__spans"), F.flatten(F.collect_list("hit_items")).alias("__items")
    )
    counted = _searched(keyed, [], text, size).drop("hit_spans", "hit_items")
    each = written(each, "all-hits")
    joined = counted.join(each.hint("merge"), counted["doc_id"].eqNullSafe(each["__d"]) & (counted[_KEY] == each["__t"]), "left")
    return joined.select(
        *[counted[f"`{c}`"] for c in kept.columns],
        counted["n_words"],
        F.coalesce(united(each["__spans"]), F.array().cast(_SPANS)).alias("hit_spans"),
        F.coalesce(F.array_sort(F.array_distinct(each["__items"])), F.array().cast("array<string>")).alias("hit_items"),
    )


def united(spans):
    """Disjoint ranges in order, of ranges in any order that may overlap or touch."""

    def step(out, s):
        last = F.try_element_at(out, F.lit(-1))
        wider = F.struct(last["first"].alias("first"), F.greatest(last["after"], s["after"]).alias("after"))
        joined = F.concat(F.slice(out, F.lit(1), F.greatest(F.size(out) - 1, F.lit(0))), F.array(wider))
        return F.when(s["first"] <= last["after"], joined).otherwise(F.concat(out, F.array(s)))

    return F.aggregate(F.array_sort(spans), F.array().cast(_SPANS), step)


def _searched(docs: DataFrame, items: list, text: str, size: int) -> DataFrame:
    """docs and the findings of one block of items."""
    shared = docs.sparkSession.sparkContext.broadcast(PatternSet(items, size))
    schema, at = T.StructType([*docs.schema.fields, *_MADE]), docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, schema.names[at]):
                found = shared.value.hits(part.column(at).to_pylist())
                made = [
                    pa.array([n for n, _, _ in found], pa.int64()),
                    pa.array([[{"first": a, "after": b} for a, b in spans] for _, spans, _ in found], pa.list_(pa.struct([("first", pa.int64()), ("after", pa.int64())]))),
                    pa.array([names for _, _, names in found], pa.list_(pa.string())),
                ]
                yield pa.RecordBatch.from_arrays([*part.columns, *made], names=schema.names)

    return docs.mapInArrow(run, schema)


def decontaminated(docs: DataFrame, benchmark: DataFrame, text: str = "text", size: int = 10) -> DataFrame:
    """The rows of docs in which no benchmark window occurs, with the columns of docs."""
    found = find_contamination(docs.select("*"), benchmark, text, size)
    return found.where(F.size("hit_items") == 0).select(*[F.col(f"`{c}`") for c in docs.columns])


def brute_force(docs: pd.DataFrame, benchmark: pd.DataFrame, size: int = 10) -> dict:
    """Plain search for tests: doc_id to (n_words, hit word positions, items)."""
    windows = []
    for item, text in zip(benchmark["item_id"], benchmark["text"], strict=True):
        w = words_of(text)
        m = min(size, len(w))
        windows += [(item, w[i : i + m]) for i in range(len(w) - m + 1 if m else 0)]
    out = {}
    for doc, text in zip(docs["doc_id"], docs["text"], strict=True):
        w, hit, items = words_of(text), set(), set()
        for item, p in windows:
            for i in range(len(w) - len(p) + 1):
                if w[i : i + len(p)] == p:
                    hit |= set(range(i, i + len(p)))
                    items.add(item)
        out[doc] = (len(w), hit, items)
    return out
