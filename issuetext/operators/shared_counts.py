"""How many words the sets of a collection share, pair by pair, without a row for a pair.

Sets are dealt in blocks and every two blocks meet in one task. There a set of one block is counted
against all of the other: words that many sets hold are bits of 64-bit lanes, the rest go through an
inverted index. What leaves a task is a table of counts, so shuffle and disk hold each set once a block.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Sets of a block: from the first up to the second as long as PARTS blocks are enough.
BLOCK, LARGEST, PARTS = 8192, 65_536, 16
#: Words of all sets of a block.
BLOCK_WORDS = 4_000_000
#: A lane of 64 words is worth its pass if the squares of the words' shares of the sets add up to this.
LANE = 0.1


class Block:
    """Sets of word codes, one after another, with lanes for common words and an index for the rest."""

    def __init__(self, codes: np.ndarray, size: np.ndarray, words: int):
        self.codes, self.size, self.ends = codes, size, np.cumsum(size)
        owner = np.repeat(np.arange(len(size)), size)
        df = np.bincount(codes, minlength=words)
        often = np.argsort(-df, kind="stable")
        gain = np.square(df[often] / max(1, len(size)))
        lanes = 0
        while 64 * lanes < words and gain[64 * lanes : 64 * lanes + 64].sum() > LANE:
            lanes += 1
        self.place = np.full(words, -1)
        self.place[often[: 64 * lanes]] = np.arange(min(words, 64 * lanes))
        self.lanes = self._bits(owner, self.place[codes], lanes, len(size))
        rare = self.place[codes] < 0
        order = np.argsort(codes[rare], kind="stable")
        self.holders = owner[rare][order]
        self.begin = np.concatenate([[0], np.cumsum(np.bincount(codes[rare], minlength=words))])

    @staticmethod
    def _bits(owner: np.ndarray, place: np.ndarray, lanes: int, n: int) -> np.ndarray:
        bits = np.zeros((lanes, n), np.uint64)
        own = place >= 0
        np.bitwise_or.at(bits, (place[own] >> 6, owner[own]), np.uint64(1) << (place[own] & 63).astype(np.uint64))
        return bits

    def shared_by(self, other: Block) -> Iterator[tuple[int, np.ndarray]]:
        """(i, words shared with each own set) for every set i of a block over the same codes."""
        n = len(self.size)
        place = self.place[other.codes]
        bits = self._bits(np.repeat(np.arange(len(other.size)), other.size), place, len(self.lanes), len(other.size))
        for i in range(len(other.size)):
            span = slice(other.ends[i] - other.size[i], other.ends[i])
            rare = other.codes[span][place[span] < 0]
            lists = [self.holders[b:e] for b, e in zip(self.begin[rare].tolist(), self.begin[rare + 1].tolist(), strict=True) if e > b]
            shared = np.bincount(np.concatenate(lists), minlength=n) if lists else np.zeros(n, np.int64)
            for lane, own in zip(self.lanes, bits[:, i], strict=True):
                if own:
                    shared += np.bitwise_count(lane & own)
            yield i, shared


def counted(one: Block, two: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(common, total size, pairs) over the pairs of two blocks, or of one with itself, that share a word."""
    sizes, rank = np.unique(two.size, return_inverse=True)
    found: list[np.ndarray] = []
    held: dict[int, np.ndarray] = {}

    def take(x: int, keys: np.ndarray, n: np.ndarray) -> None:
        some = n > 0
        common = keys[some] // len(sizes)
        kept = common > 0
        found.append(np.stack([common[kept], x + sizes[keys[some][kept] % len(sizes)], n[some][kept]]))

    for i, shared in two.shared_by(one):
        after = i + 1 if one is two else 0
        keys, x = shared[after:] * len(sizes) + rank[after:], int(one.size[i])
        room = (min(x, int(sizes[-1])) + 1) * len(sizes)
        if room > 8 * len(two.size) + 4096:
            take(x, *np.unique(keys, return_counts=True))
            continue
        n = np.bincount(keys, minlength=room)
        if x in held:
            held[x] += n
        else:
            held[x] = n
    for x, n in held.items():
        take(x, np.arange(len(n)), n)
    if not found:
        return (np.zeros(0, np.int64),) * 3
    common, total, n = np.concatenate(found, axis=1)
    pairs, at = np.unique(np.stack([common, total]), axis=1, return_inverse=True)
    out = np.zeros(pairs.shape[1], np.int64)
    np.add.at(out, at.ravel(), n)
    return pairs[0], pairs[1], out


def cell_sets(table: pa.Table) -> tuple[tuple[np.ndarray, np.ndarray, int], np.ndarray, np.ndarray]:
    """A cell's sets as (codes, size, number of codes), and the places of its two blocks (the same one twice on the diagonal)."""
    i, j, own = table.column("i")[0].as_py(), table.column("j")[0].as_py(), table.column("own").to_numpy()
    lists = table.column("set").combine_chunks()
    words = lists.flatten().dictionary_encode()
    codes = words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
    one = np.flatnonzero(own == i)
    return (codes, np.diff(lists.offsets.to_numpy()).astype(np.int64), len(words.dictionary)), one, one if i == j else np.flatnonzero(own == j)


def blocks_of(table: pa.Table) -> tuple[Block, Block]:
    """The two blocks of a cell."""
    (codes, size, words), one, two = cell_sets(table)
    if one is two:
        return (Block(codes, size, words),) * 2
    inside = np.zeros(len(size), bool)
    inside[one] = True
    of = np.repeat(inside, size)
    return Block(codes[of], size[one], words), Block(codes[~of], size[two], words)


def cells(sets: DataFrame, *columns: str, salts: int = 1) -> DataFrame:
    """Rows of sets (desc_id, set) as (i, j, own, set, columns), each in every cell of two blocks that its block is one of.

    A block is what a salt of the ids deals; there are at least `salts` of them, up to PARTS.
    """
    n, words = sets.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("set")), F.lit(0))).first()
    parts = max(1, min(max(salts, -(-n // BLOCK)), PARTS), -(-n // LARGEST), -(-words // BLOCK_WORDS))
    own = sets.select("set", *columns, F.pmod(F.xxhash64("desc_id"), F.lit(parts)).cast("int").alias("own"))
    dealt = own.select("*", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("k"))
    return dealt.select(F.least("own", "k").alias("i"), F.greatest("own", "k").alias("j"), "own", "set", *columns)


def shared_counts(sets: DataFrame) -> DataFrame:
    """(common, total, n): how many pairs of sets (desc_id, set) share so many words and have so many in all."""

    def run(table: pa.Table) -> pa.Table:
        common, total, n = counted(*blocks_of(table))
        return pa.table({"common": common.astype(np.int64), "total": total.astype(np.int64), "n": n})

    found = cells(sets).groupBy("i", "j").applyInArrow(run, "common long, total long, n long")
    return found.groupBy("common", "total").agg(F.sum("n").alias("n"))
