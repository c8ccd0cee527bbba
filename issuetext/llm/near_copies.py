"""Near copies of the pipeline: SimHash fingerprints, and Jaccard similarity of five-word shingles checked exactly.

Two texts link when their sets of word shingles have a Jaccard similarity of at least 4/5.
Candidates come from two sources, and every candidate is checked exactly. SimHash fingerprints of the
same shingles that differ in at most three bits are grouped by sharded BK-trees (simhash.py); each
text of a group is a candidate with its least one. Texts at 0.8 lie about 10 bits apart, where the
shards of a pigeonhole cut hold a fixed part of all fingerprints; for these, candidates also share
one of 32 bands of 4 minima each: a pair at similarity s is missed with probability
(1 - s**4)**32, below 5e-8 at 0.8.

Within a band all texts are first compared with the least one, which joins most of a large group of
copies with as many pairs as it has members. Bands whose members are then still in different
components are searched whole: their sets are dealt in blocks of bounded size, every two blocks of a
band meet in one task, and an inverted index counts what their members share. No pairs are made as
rows, only the links that join components, and no link among candidates is lost. Texts with the same
set are one node however many rows hold them.

Defined results: a text of fewer than five words is one shingle; null and wordless texts are copies
of each other; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.llm.arrays import slices, spread
from issuetext.llm.simhash import _LOWER, SEED, named_groups, text_fingerprint
from issuetext.operators.components import connected_components
from issuetext.plans.storage import settled, written

WIDTH, BANDS, ROWS = 5, 32, 4
#: Bits in which linked fingerprints differ at most, and blocks that a shard's key takes.
RADIUS, TAKE = 3, 2
#: Shingles of a block of a band's members; a task holds two blocks.
BLOCK_SHINGLES = 250_000
_FACTORS = np.random.default_rng(SEED).integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_MIX = np.random.default_rng(SEED + 1).integers(0, 1 << 63, (ROWS, 1), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_LONGS = T.ArrayType(T.LongType())


def shingle_set(text: str | None, width: int = WIDTH) -> np.ndarray:
    """Sorted distinct XXH64 values of a text's word shingles."""
    words = (text or "").encode().translate(_LOWER).split()
    if not words:
        return np.zeros(0, np.uint64)
    grams = (b" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1)))
    return np.unique(np.fromiter((xxhash.xxh64_intdigest(g, SEED) for g in grams), np.uint64))


def band_keys(shingles: np.ndarray) -> np.ndarray:
    """One 64-bit key for each band of minima; none for an empty set."""
    if not len(shingles):
        return np.zeros(0, np.uint64)
    least = np.full(len(_FACTORS), np.iinfo(np.uint64).max)
    for i in range(0, len(shingles), 1024):
        least = np.minimum(least, (_FACTORS[:, None] * shingles[None, i : i + 1024]).min(1))
    folded = ((least.reshape(BANDS, ROWS) ^ (least.reshape(BANDS, ROWS) >> np.uint64(29))) @ _MIX).ravel()
    return (folded ^ (folded >> np.uint64(32))) * _FACTORS[:BANDS] + np.arange(BANDS, dtype=np.uint64)


def _keyed(docs: DataFrame, text: str) -> DataFrame:
    """docs with __th, the text's hash, which with doc_id names a row's text."""
    return docs.withColumn("__th", F.xxhash64(text))


def _sketches(docs: DataFrame, text: str) -> DataFrame:
    """(doc_id, th, node LONG: hash of the shingle set, n, fp LONG: the fingerprint's bits, bands) of every row."""
    kept = _keyed(docs, text).select("doc_id", F.col("__th").alias("th"), F.col(f"`{text}`").alias("__in"))
    schema = T.StructType([*kept.schema.fields[:2], T.StructField("node", T.LongType()), *[T.StructField(c, T.LongType()) for c in ("n", "fp")], T.StructField("bands", _LONGS)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "__in"):
                texts = part.column("__in").to_pylist()
                sets = [shingle_set(t) for t in texts]
                fps = np.array([text_fingerprint(t, WIDTH) for t in texts], np.uint64).view(np.int64)
                nodes = np.array([xxhash.xxh64_intdigest(s.tobytes()) for s in sets], np.uint64).view(np.int64)
                bands = pa.array([band_keys(s).view(np.int64) for s in sets], pa.list_(pa.int64()))
                own = [part.column("doc_id"), part.column("th"), pa.array(nodes), pa.array([len(s) for s in sets], pa.int64()), pa.array(fps), bands]
                yield pa.RecordBatch.from_arrays(own, schema.names)

    return kept.mapInArrow(run, schema)


def _sets(docs: DataFrame, text: str, nodes: DataFrame) -> DataFrame:
    """(node, shingles ARRAY<LONG>) of the nodes given, from the texts that stand for them."""
    wanted = nodes.select(F.col("least.doc_id").alias("__d"), F.col("least.th").alias("__t"), "node")
    rows = _keyed(docs, text).select("doc_id", "__th", F.col(f"`{text}`").alias("__in"))
    rows = rows.join(wanted.hint("merge"), rows["doc_id"].eqNullSafe(wanted["__d"]) & (rows["__th"] == wanted["__t"])).select("node", "__in")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "__in"):
                found = pa.array([shingle_set(t).view(np.int64) for t in part.column("__in").to_pylist()], pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([part.column("node"), found], ["node", "shingles"])

    sets = rows.mapInArrow(run, T.StructType([rows.schema["node"], T.StructField("shingles", _LONGS)]))
    return sets.dropDuplicates(["node"])


def _linked(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) whose sets have a Jaccard similarity of at least 4/5."""
    one = sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa"))
    two = sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb"))
    both = pairs.join(one, "a").join(two, "b")
    shared, total = F.size(F.array_intersect("sa", "sb")), F.size("sa") + F.size("sb")
    return both.where(9 * shared >= 4 * total).select("a", "b")


def fingerprint_candidates(own: DataFrame) -> DataFrame:
    """(a, b, n, first_n): of every SimHash group of own (doc_id, node, n, fp) the least node with each other one."""
    groups = written(named_groups(own.select("doc_id", "fp"), RADIUS, TAKE), "fp-groups")
    pairs = written(own.select("fp", "node", "n").distinct(), "fp-nodes")
    named = written(pairs.join(groups, pairs["fp"] == groups["key"]).select("group", "node", "n").distinct(), "fp-named")
    least = named.groupBy("group").agg(F.min("node").alias("a"), F.max("node").alias("last"), F.min_by("n", "node").alias("first_n"))
    least = written(least.where("a <> last").drop("last"), "fp-least")
    return named.join(least, "group").where("node <> a").select("a", F.col("node").alias("b"), "n", "first_n")


def node_components(docs: DataFrame, text: str = "text") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows (doc_id, th, node), nodes (node, least STRUCT), components (node, component) of linked nodes)."""
    own = written(_sketches(docs, text), "sketches")
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "th")
    nodes = written(own.groupBy("node").agg(F.min(order).alias("least"), F.min("n").alias("n")), "nodes")
    keyed = own.select("node", "n", F.explode("bands").alias("key")).distinct()
    keyed = written(keyed, "bands")
    spans = keyed.groupBy("key").agg(F.min("node").alias("first"), F.max("node").alias("last"), F.min_by("n", "node").alias("first_n"))
    spans = written(spans.where("first <> last").drop("last"), "spans")
    held = written(keyed.join(spans, "key").where("node <> first"), "held")
    near = "5 * least(n, {0}) >= 4 * greatest(n, {0})"
    alike = written(fingerprint_candidates(own).where(near.format("first_n")).select("a", "b"), "alike")
    members = held.select("node").unionByName(held.select(F.col("first").alias("node")))
    members = members.unionByName(alike.select(F.explode(F.array("a", "b")).alias("node"))).distinct()
    sets = written(_sets(docs, text, written(nodes.join(members, "node"), "members")), "sets")

    star = held.where(near.format("first_n")).select(F.col("first").alias("a"), F.col("node").alias("b"))
    links = written(_linked(written(star.unionByName(alike).distinct(), "star"), sets), "links")
    groups = written(connected_components(links), "groups")
    rest = held.select("key", "node", "n").join(groups, "node", "left").select("key", "node", "n", F.coalesce("component", "node").alias("c"))
    rest = written(rest, "rest")
    mixed = rest.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.sum("n").alias("total")).where("lo <> hi")
    mixed = written(mixed.select("key", F.ceil(F.col("total") / BLOCK_SHINGLES).cast("int").alias("blocks")), "mixed")
    more = written(_searched(written(_dealt(rest.join(mixed, "key")), "cells"), sets), "more")
    return own.select("doc_id", "th", "node"), nodes, connected_components(links.unionByName(more))


def _dealt(apart: DataFrame) -> DataFrame:
    """(key, i, j, node, c): a member of block i goes to every cell of two blocks that block i is one of."""
    own = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    cells = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda k: F.struct(F.least(own, k).alias("i"), F.greatest(own, k).alias("j")))
    return apart.select("key", "node", "c", F.explode(cells).alias("cell")).select("key", "cell.i", "cell.j", "node", "c")


def _searched(cells: DataFrame, sets: DataFrame) -> DataFrame:
    """(a, b): links that join the components c of a cell's members."""
    rows = cells.join(sets.hint("merge"), "node").select("key", "i", "j", "node", "c", "shingles")

    def run(table: pa.Table) -> pa.Table:
        node = table.column("node").to_numpy()
        lists = table.column("shingles").combine_chunks()
        a, b = joining_links(lists.flatten().to_numpy().view(np.uint64), np.diff(lists.offsets.to_numpy()), table.column("c").to_numpy())
        return pa.table({"a": pa.array(node[a], pa.int64()), "b": pa.array(node[b], pa.int64())})

    return rows.groupBy("key", "i", "j").applyInArrow(run, "a long, b long")


def joining_links(flat: np.ndarray, size: np.ndarray, part: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of sets at similarity 4/5 or more that join parts, as many as parts go together.

    flat holds the sets one after another; an inverted index over it counts what a set shares with
    every other one.
    """
    n = len(size)
    owner = np.repeat(np.arange(n), size)
    _, code = np.unique(flat, return_inverse=True)
    order = np.argsort(code, kind="stable")
    holders, begin = owner[order], np.concatenate([[0], np.cumsum(np.bincount(code))]) if len(code) else np.zeros(1, np.int64)
    ends = np.cumsum(size)
    _, root = np.unique(part, return_inverse=True)
    first, second = [], []
    for i in range(n):
        own = code[ends[i] - size[i] : ends[i]]
        if not len(own) or (root == root[i]).all():
            continue
        shared = np.zeros(n, np.int64)
        for low in range(0, len(own), 512):
            some = own[low : low + 512]
            shared += np.bincount(holders[spread(begin[some], begin[some + 1] - begin[some])], minlength=n)
        linked = np.flatnonzero((9 * shared >= 4 * (size + size[i])) & (root != root[i]))
        for j in linked.tolist():
            if root[j] != root[i]:
                first.append(i)
                second.append(j)
                root[root == root[j]] = root[i]
    return np.array(first, np.int64), np.array(second, np.int64)


def keep_one(docs: DataFrame, text: str = "text") -> DataFrame:
    """The rows of docs without near copies: of each component one row, with the least (doc_id, text hash), nulls last.

    Rows that repeat both are copies too: any one of them stays.
    """

    def best_rows() -> DataFrame:
        sketches, nodes, groups = node_components(docs, text)
        named = nodes.join(written(groups, "components"), "node", "left").select(F.coalesce("component", "node").alias("c"), "least")
        least = written(named.groupBy("c").agg(F.min("least").alias("least")), "least")
        copies = sketches.groupBy("doc_id", "th").agg(F.count(F.lit(1)).alias("copies"))
        one = least.select(F.col("least.doc_id").alias("__d"), F.col("least.th").alias("__t"))
        return one.join(copies, one["__d"].eqNullSafe(copies["doc_id"]) & (one["__t"] == copies["th"])).select("__d", "__t", "copies")

    best = settled(best_rows, "best")
    again = best.where("copies > 1").select(F.col("__d").alias("__a"), F.col("__t").alias("__b"))
    rows = _keyed(docs, text)
    of = lambda keys, d, t: rows["doc_id"].eqNullSafe(keys[d]) & (rows["__th"] == keys[t])
    kept = rows.join(best.hint("merge"), of(best, "__d", "__t"), "left_semi")
    if not again.isEmpty():
        twice = kept.join(again.hint("merge"), of(again, "__a", "__b"), "left_semi").dropDuplicates(["doc_id", "__th"])
        kept = kept.join(again.hint("merge"), of(again, "__a", "__b"), "left_anti").unionByName(twice)
    return kept.select(*[F.col(f"`{c}`") for c in docs.columns])
