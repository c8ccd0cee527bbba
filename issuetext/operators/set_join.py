"""Pairs of sets at a Dice threshold, verified inside the tasks that find them.

The sets of a cell (two blocks, see shared_counts.cells) are searched through an index of keys that
a pair at the threshold has in common: the rarest words of each, which loses no pair, or bands of
minima, which loses few. Sizes are filtered before the words of what is left are counted. Where even
the rarest words of a set are frequent, its words are counted against the whole block instead of one
candidate after another; the pairs are the same. Every pair meets in one cell, so pairs are rows once
and only if they are results.
"""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.operators.shared_counts import cell_sets, cells

#: Sets in one table: word codes one after another, the size of each, and how many codes there are.
Sets = tuple[np.ndarray, np.ndarray, int]


def rarest(sets: Sets, limit: Fraction) -> tuple[np.ndarray, np.ndarray]:
    """Keys (codes, size of each): sets of sizes x and y at Dice t share ceil(x t / (2 - t)) words or more, so one of the rarest x - that + 1."""
    codes, size, words = sets
    share = limit / (2 - limit)
    keep = size - -(-size * share.numerator // share.denominator) + 1
    rank = np.argsort(np.argsort(np.bincount(codes, minlength=words), kind="stable"))[codes]
    owner = np.repeat(np.arange(len(size)), size)
    by = np.lexsort((rank, owner))
    first = np.arange(len(codes)) - np.repeat(np.cumsum(size) - size, size) < np.repeat(keep, size)
    return codes[by][first], np.minimum(keep, size)


def bands(sets: Sets, count: int, rows: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Keys (codes, size of each): for each of `count` bands the words that are least in `rows` random orders."""
    codes, size, words = sets
    order, starts = np.random.default_rng(seed), np.cumsum(size) - size
    found, used = np.zeros((len(size), count), np.int64), 0
    for band in range(count):
        key = np.zeros(len(size), np.int64)
        for _ in range(rows):
            key = np.unique(key * words + np.minimum.reduceat(order.permutation(words)[codes], starts), return_inverse=True)[1].ravel()
        found[:, band] = key + used
        used += int(key.max(initial=-1)) + 1
    return found.ravel(), np.full(len(size), count)


class Block:
    """Sets of word codes, one after another: a row of ones and zeros for a frequent word, a list of holders for any other."""

    def __init__(self, codes: np.ndarray, size: np.ndarray, words: int, limit: Fraction):
        self.size, self.limit = size, limit
        self.kind = np.min_scalar_type(int(size.max(initial=0)))
        owner = np.repeat(np.arange(len(size)), size)
        df = np.bincount(codes, minlength=words)
        often = np.flatnonzero(df * FREQUENT > len(size))
        self.place = np.full(words, -1)
        self.place[often] = np.arange(len(often))
        rare = self.place[codes] < 0
        self.rows = np.zeros((len(often), len(size)), self.kind)
        self.rows[self.place[codes[~rare]], owner[~rare]] = 1
        self.holders = owner[rare][np.argsort(codes[rare], kind="stable")]
        self.listed = np.where(self.place < 0, df, 0)
        self.begin = np.concatenate([[0], np.cumsum(self.listed)])
        self.needs: dict[int, np.ndarray] = {}

    def cost(self, codes: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """Steps to count each of the sets that start there among the codes: entries of lists, and rows at what a step of theirs costs."""
        return np.add.reduceat(np.where(self.place[codes] < 0, self.listed[codes], len(self.size) / ROW), starts)

    def near(self, codes: np.ndarray, least: int, most: int) -> tuple[np.ndarray, np.ndarray]:
        """(places, words shared) of the sets from least to most that reach the limit with one of these words."""
        x, place = len(codes), self.place[codes]
        shared = np.zeros(len(self.size), self.kind)
        rare = codes[place < 0]
        lists = [self.holders[b:e] for b, e in zip(self.begin[rare].tolist(), self.begin[rare + 1].tolist(), strict=True) if e > b]
        if lists:
            np.add.at(shared, np.concatenate(lists), self.kind.type(1))
        shared = shared[least:most]
        for row in place[place >= 0].tolist():
            shared += self.rows[row, least:most]
        if x not in self.needs:
            need = -(-self.limit.numerator * (x + self.size) // (2 * self.limit.denominator))
            self.needs[x] = np.minimum(need, np.iinfo(self.kind).max).astype(self.kind)
        good = np.flatnonzero(shared >= self.needs[x][least:most])
        return good + least, shared[good].astype(np.int64)


#: A word that more than one set in so many holds is a row, so rows take at most so many bytes (or twice that) a word of a block.
FREQUENT = 16
#: Sets that a row passes while one entry of a list is looked up.
ROW = 64


def matches(
    sets: Sets, one: np.ndarray, two: np.ndarray, keys: tuple[np.ndarray, np.ndarray], limit: Fraction, lossless: bool = False, forest: bool = False
) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(a, b, common): pairs of a set of `one` and a set of `two` with a key in common and Dice >= limit; each once if one is two.

    lossless: all pairs at the limit have a key in common, so a set may be counted against all of `two`.
    forest: only pairs that link two sets which those before did not, so that connected components stay the same.
    """
    codes, size, words = sets
    num, den = limit.numerator, limit.denominator
    if not len(one) or not len(two):
        return (np.zeros(0, np.int64),) * 3
    alike = one is two
    two = two[np.argsort(size[two], kind="stable")]
    one = two if alike else one
    starts, key_starts = np.cumsum(size) - size, np.cumsum(keys[1]) - keys[1]
    own = spread(key_starts[two], keys[1][two])
    held, owner = keys[0][own], np.repeat(np.arange(len(two)), keys[1][two])
    order = np.argsort(held, kind="stable")
    holders = owner[order]
    begin = np.concatenate([[0], np.cumsum(np.bincount(held, minlength=int(keys[0].max(initial=-1)) + 1))])
    sizes, two_starts = size[two], starts[two]
    low = np.searchsorted(sizes, -(-size[one] * num // (2 * den - num)))
    high = np.searchsorted(sizes, size[one] * (2 * den - num) // num, side="right")
    seen, marked = np.zeros(len(two), bool), np.zeros(words, bool)
    if lossless:
        block = Block(codes[spread(two_starts, sizes)], sizes, words, limit)
        candidates = np.add.reduceat(np.diff(begin)[keys[0]], key_starts)
        whole = candidates * sizes.mean() > block.cost(codes, starts)
    else:
        whole = np.zeros(len(size), bool)
    out: list[np.ndarray] = []
    labels = np.arange(len(size))

    def add(s: int, found: np.ndarray, common: np.ndarray) -> None:
        if forest:
            apart = labels[found] != labels[s]
            others, first = np.unique(labels[found[apart]], return_index=True)
            found, common = found[apart][first], common[apart][first]
            if len(others):
                labels[np.isin(labels, others)] = labels[s]
        if len(found):
            out.append(np.stack([np.full(len(found), s), found, common]))

    for i, s in enumerate(one.tolist()):
        least, most = max(int(low[i]), i + 1) if alike else int(low[i]), int(high[i])
        if least >= most:
            continue
        words_of = codes[starts[s] : starts[s] + size[s]]
        if whole[s]:
            near, common = block.near(words_of, least, most)
            add(s, two[near], common)
            continue
        wanted = keys[0][key_starts[s] : key_starts[s] + keys[1][s]]
        lists = [holders[b:e] for b, e in zip(begin[wanted].tolist(), begin[wanted + 1].tolist(), strict=True) if e > b]
        if not lists:
            continue
        seen[np.concatenate(lists)] = True
        near = np.flatnonzero(seen[least:most]) + least
        seen[:] = False
        if not len(near):
            continue
        marked[words_of] = True
        common = np.zeros(len(near), np.int64)
        for k in range(0, len(near), 65_536):
            part = near[k : k + 65_536]
            at = marked[codes[spread(two_starts[part], sizes[part])]]
            common[k : k + 65_536] = np.add.reduceat(at, np.cumsum(sizes[part]) - sizes[part], dtype=np.int64)
        marked[words_of] = False
        good = 2 * den * common >= num * (size[s] + sizes[near])
        add(s, two[near[good]], common[good])
    return tuple(np.concatenate(out, axis=1)) if out else (np.zeros(0, np.int64),) * 3


def spread(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[0], starts[0] + 1, ... for counts[0] places, then the same of the next."""
    ends = np.cumsum(counts)
    return np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(starts - ends + counts, counts)


def joined(sets: DataFrame, threshold: float, keys: Callable[[Sets, Fraction], tuple[np.ndarray, np.ndarray]], salts: int = 1, forest: bool = False) -> DataFrame:
    """(a, b, common, x, y): pairs of sets (desc_id, set) with a key in common and Dice >= threshold, from blocks of at least so many salts.

    forest: of every cell's pairs only as many as keep its connected components.
    """
    limit = Fraction(str(threshold))
    kind = sets.schema["desc_id"].dataType
    schema = T.StructType([T.StructField("a", kind), T.StructField("b", kind), *[T.StructField(c, T.LongType()) for c in ("common", "x", "y")]])

    def run(table: pa.Table) -> pa.Table:
        held, one, two = cell_sets(table)
        a, b, common = matches(held, one, two, keys(held, limit), limit, keys is rarest, forest)
        ids = table.column("desc_id")
        return pa.table([ids.take(pa.array(a)), ids.take(pa.array(b)), *[pa.array(v.astype(np.int64)) for v in (common, held[1][a], held[1][b])]], schema.names)

    found = cells(sets.where(F.size("set") > 0), "desc_id", salts=salts).groupBy("i", "j").applyInArrow(run, schema)
    swap = F.col("a") > F.col("b")
    return found.select(
        F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "common", F.when(swap, F.col("y")).otherwise(F.col("x")).alias("x"), F.when(swap, F.col("x")).otherwise(F.col("y")).alias("y")
    )


def linked(sets: Sets, limit: Fraction) -> list[int] | None:
    """For each set a bit set of the others at Dice >= limit; None if all are linked with all."""
    codes, size, words = sets
    n = len(size)
    if np.count_nonzero(np.bincount(codes, minlength=words) == n) >= limit * int(size.max(initial=0)):  # words that all share are enough
        return None
    block, ends = Block(codes, size, words, limit), np.cumsum(size)
    near = lambda i: block.near(codes[ends[i] - size[i] : ends[i]], 0, n)[0]
    if all(len(near(i)) == n for i in range(n)):
        return None
    out, row = [], np.zeros(n, bool)
    for i in range(n):
        found = near(i)
        row[found] = True
        row[i] = False
        out.append(int.from_bytes(np.packbits(row, bitorder="little").tobytes(), "little"))
        row[found] = False
    return out
