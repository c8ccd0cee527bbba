"""SimHash near-duplicate groups through sharded BK-trees.

A fingerprint is the bitwise majority of the XXH64 values of a text's word shingles. Two
fingerprints link when they differ in at most `radius` bits. Shards come from the pigeonhole
principle: cut 64 bits into `radius + take` blocks; fingerprints within the radius agree on at
least `take` whole blocks, so every choice of `take` blocks is a key and every link lies inside
some shard, with nothing lost. Each shard holds a BK-tree (children keyed by their distance to the
parent) and is searched along the edges within the radius only. Trees grow with the corpus, so they
are not broadcast: the shuffle brings a shard's members together. Distinct fingerprints alone are
searched, however many copies they stand for, and a task reports the groups it joined (one edge
per member), never all pairs.

Defined results: a null or wordless text has fingerprint zero, linked like any other; repeated rows
are copies; a null doc_id never names a component unless no other does; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.llm.arrays import slices
from issuetext.operators.components import connected_components
from issuetext.plans.storage import settled, written

_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
SEED = 42


def text_fingerprint(text: str | None, width: int = 3) -> int:
    """Unsigned 64-bit SimHash of a text."""
    words = (text or "").encode().translate(_LOWER).split()
    if not words:
        return 0
    if len(words) < width:
        grams = [b" ".join(words)]
    elif width == 3:
        grams = [b"%b %b %b" % w for w in zip(words, words[1:], words[2:], strict=False)]
    else:
        grams = [b" ".join(words[i : i + width]) for i in range(len(words) - width + 1)]
    digest, ones = xxhash.xxh64_intdigest, np.zeros(64, np.int64)
    for i in range(0, len(grams), 50_000):
        part = grams[i : i + 50_000]
        h = np.fromiter((digest(g, SEED) for g in part), np.uint64, len(part))
        ones += np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(grams), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, text: str = "text", width: int = 3, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, keep, fp LONG: the fingerprint's 64 bits) of every row."""
    own = ("doc_id", *keep)
    kept = docs.select(*own, F.col(f"`{text}`").alias("__in"))
    schema = T.StructType([*[kept.schema[c] for c in own], T.StructField("fp", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "__in"):
                fps = np.array([text_fingerprint(t, width) for t in part.column("__in").to_pylist()], np.uint64)
                yield pa.RecordBatch.from_arrays([*[part.column(c) for c in own], pa.array(fps.view(np.int64))], [*own, "fp"])

    return kept.mapInArrow(run, schema)


def shard_masks(radius: int, take: int) -> list[int]:
    """Bit masks, one for each choice of `take` of the `radius + take` blocks."""
    count = radius + take
    cuts = [64 * i // count for i in range(count + 1)]
    blocks = [((1 << (e - s)) - 1) << s for s, e in zip(cuts, cuts[1:], strict=False)]
    return [sum(c) for c in combinations(blocks, take)]


class BKForest:
    """BK-trees of many shards, built and searched level by level in whole arrays.

    Items of a shard that are not yet placed form a set; the first is the node, the rest split by
    their distance to it, and each split is the set below that edge.
    """

    def __init__(self, shard: np.ndarray, items: np.ndarray):
        self.items, n = items, len(items)
        self.edge_key, self.edge_child = [], []
        order = np.argsort(shard, kind="stable")
        same = shard[order]
        first = np.r_[True, same[1:] != same[:-1]] if n else np.zeros(0, bool)
        self.root = np.empty(n, np.int64)
        self.root[order] = order[np.flatnonzero(first)][np.cumsum(first) - 1]
        rest = np.flatnonzero(self.root != np.arange(n))
        node = self.root[rest]
        while len(rest):
            edge = node * 65 + np.bitwise_count(items[rest] ^ items[node])
            by = np.argsort(edge, kind="stable")
            rest, edge = rest[by], edge[by]
            first = np.r_[True, edge[1:] != edge[:-1]]
            child = rest[first]
            self.edge_key.append(edge[first])
            self.edge_child.append(child)
            node = child[np.cumsum(first) - 1]
            rest, node = rest[~first], node[~first]
        key = np.concatenate(self.edge_key) if self.edge_key else np.zeros(0, np.int64)
        child = np.concatenate(self.edge_child) if self.edge_child else np.zeros(0, np.int64)
        by = np.argsort(key)
        self.key, self.child = key[by], child[by]

    def links(self, radius: int, most: int = 400_000) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Index pairs within the radius, in blocks; a stack of frontiers bounds memory."""
        n = len(self.items)
        stack = [(np.arange(i, min(i + most, n)), self.root[i : i + most]) for i in range(0, n, most)]
        while stack:
            query, node = stack.pop()
            if len(query) > most:
                stack += [(query[most:], node[most:]), (query[:most], node[:most])]
                continue
            d = np.bitwise_count(self.items[query] ^ self.items[node]).astype(np.int64)
            hit = (d <= radius) & (query != node)
            if hit.any():
                yield query[hit], node[hit]
            base = node * 65
            low = np.searchsorted(self.key, base + np.maximum(d - radius, 0))
            high = np.searchsorted(self.key, base + np.minimum(d + radius, 64), side="right")
            fan = high - low
            if total := int(fan.sum()):
                start = np.repeat(low - np.r_[0, np.cumsum(fan)[:-1]], fan)
                stack.append((np.repeat(query, fan), self.child[np.arange(total) + start]))


class Joined:
    """Disjoint sets over 0..n-1 whose merges come in arrays; a set's name is its least member."""

    def __init__(self, n: int):
        self.up = np.arange(n)

    def settle(self) -> None:
        while True:
            above = self.up[self.up]
            if np.array_equal(above, self.up):
                return
            self.up = above

    def merge(self, a: np.ndarray, b: np.ndarray) -> None:
        while True:
            x, y = self.up[a], self.up[b]
            apart = x != y
            if not apart.any():
                return
            a, b = a[apart], b[apart]
            np.minimum.at(self.up, np.maximum(x[apart], y[apart]), np.minimum(x[apart], y[apart]))
            self.settle()


def joined_in_shards(shard: np.ndarray, fp: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges (member, least member) that join what is linked inside the shards."""
    values, item = np.unique(fp, return_inverse=True)
    forest, sets = BKForest(shard, fp), Joined(len(values))
    for q, n in forest.links(radius):
        sets.merge(item[q], item[n])
    far = np.flatnonzero(sets.up != np.arange(len(values)))
    return values[far], values[sets.up[far]]


def link_edges(distinct: DataFrame, radius: int = 3, take: int = 2, block: int = 200_000) -> DataFrame:
    """(a LONG, b LONG): edges with the components of all links among distinct `fp`s."""
    keys = [
        F.struct(F.xxhash64(F.lit(i), F.col("fp").bitwiseAND(F.lit(m - (1 << 64) if m >> 63 else m))).alias("shard"))
        for i, m in enumerate(shard_masks(radius, take))
    ]
    dealt = distinct.select("fp", F.explode(F.array(*keys)).alias("k")).select("k.shard", "fp")
    dealt = dealt.repartition("shard").sortWithinPartitions("shard")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def done(held: list[pd.DataFrame]) -> pd.DataFrame:
            all_rows = pd.concat(held)
            a, b = joined_in_shards(all_rows["shard"].to_numpy(), all_rows["fp"].to_numpy().view(np.uint64), radius)
            return pd.DataFrame({"a": a.view(np.int64), "b": b.view(np.int64)})

        held, rows = [], 0
        for frame in frames:
            held.append(frame)
            rows += len(frame)
            if rows >= block:  # whole shards only; the last may go on in the next frame
                last = frame["shard"].iloc[-1]
                everything = pd.concat(held)
                whole = everything["shard"] != last
                if whole.any():
                    yield done([everything[whole]])
                    held = [everything[~whole]]
                    rows = len(held[0])
        if held:
            yield done(held)

    return dealt.mapInPandas(run, "a long, b long")


def named_groups(own: DataFrame, radius: int, take: int) -> DataFrame:
    """(key LONG, group LONG, component_id) of every distinct fingerprint of own (doc_id, fp)."""
    distinct = written(own.groupBy("fp").agg(F.min("doc_id").alias("least")), "distinct")
    groups = connected_components(written(link_edges(distinct, radius, take), "links"))
    named = distinct.join(groups, distinct["fp"] == groups["node"], "left").select(
        "fp", F.coalesce("component", "fp").alias("group"), "least"
    )
    named = written(named, "named")
    least = named.groupBy("group").agg(F.min("least").alias("component_id"))
    return named.join(least, "group").select(F.col("fp").alias("key"), "group", "component_id")


def near_duplicates(docs: DataFrame, radius: int = 3, width: int = 3, take: int = 2) -> DataFrame:
    """(doc_id, fp LONG, component_id) of every row: component_id is the least doc_id reachable."""
    own = written(fingerprints(docs, width=width), "fps")
    of = settled(lambda: named_groups(own, radius, take), "groups")
    return own.join(of, own["fp"] == of["key"]).select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, radius: int = 3, width: int = 3, text: str = "text") -> DataFrame:
    """The rows of docs without near copies: of each component one row, with the least (doc_id, text hash), nulls last."""
    keyed = docs.withColumn("__th", F.xxhash64(text))

    def best_rows() -> DataFrame:
        own = written(fingerprints(keyed, text, width, ("__th",)), "fps")
        of = written(named_groups(own, radius, 2), "groups")
        order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "__th")
        best = own.join(of, own["fp"] == of["key"]).groupBy("group").agg(F.min(order).alias("least"))
        return best.select(F.col("least.doc_id").alias("__d"), F.col("least.__th").alias("__t"))

    best = settled(best_rows, "best")
    kept = keyed.join(best.hint("merge"), keyed["doc_id"].eqNullSafe(best["__d"]) & (keyed["__th"] == best["__t"]), "left_semi")
    return kept.dropDuplicates(["doc_id", "__th"]).select(*[F.col(f"`{c}`") for c in docs.columns])
