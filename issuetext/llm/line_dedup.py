"""Line deduplication by pairwise patience alignment.

Candidates: from every line of a document, the shortest run of lines with at least `least_words`
words gets a hash. Two documents that share a run hold a common block of that size. A run kept by
few documents or by a third of all of them is treated alike: each later document is paired with the
first that holds the run, never with all others, so pairs are at most as many as runs. Each pair is
aligned on whole line sequences; aligned common blocks of `least_words` words or more, and runs
that moved out of order, are deleted from the later document.

Lines are compared without surrounding white space; lines without a word are passed over in
alignment, and go when they stand inside a deleted block.

Defined results: later means larger (doc_id, text hash), so rows that repeat id and text are one
document and keep their lines; rows with a null doc_id or text are neither changed nor paired; a
document that loses all lines with a word has an empty text; an empty table gives an empty one.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.llm.arrays import slices
from issuetext.llm.patience import align
from issuetext.plans.storage import settled, written

LEAST_WORDS = 25


def line_hashes(text: str) -> tuple[list[int], list[int], list[int]]:
    """(place among all lines, 63-bit hash, words) of every line that has a word."""
    places, hashes, words = [], [], []
    for n, line in enumerate(text.split("\n")):
        if count := len(line.split()):
            places.append(n)
            hashes.append(xxhash.xxh64_intdigest(line.strip()) >> 1)
            words.append(count)
    return places, hashes, words


def run_ends(words: list[int], least: int) -> list[int]:
    """For each line that starts a run of at least `least` words, the line after its shortest run."""
    ends, stop, held = [], 0, 0
    for start, own in enumerate(words):
        while stop < len(words) and held < least:
            held += words[stop]
            stop += 1
        if held < least:
            break
        ends.append(stop)
        held -= own
    return ends


def run_keys(hashes: list[int], ends: list[int]) -> list[int]:
    """A 64-bit hash of every run, as a signed number."""
    packed = np.array(hashes, "<u8").tobytes()
    found = [xxhash.xxh64_intdigest(packed[8 * i : 8 * e]) for i, e in enumerate(ends)]
    return np.array(found, np.uint64).view(np.int64).tolist()


def deleted_lines(early: list[int], early_keys: list[int], late: list[int], words: list[int], least: int) -> list[int]:
    """Indices of late's lines that stand in common blocks of at least `least` words.

    early_keys are the keys of early's runs by their first line.
    """
    gone: set[int] = set()
    block: list[int] = []
    last = (-2, -2)
    for i, j in [*align(early, late), (-1, -1)]:
        if (i, j) != (last[0] + 1, last[1] + 1):
            if sum(words[x] for x in block) >= least:
                gone.update(block)
            block = []
        block.append(j)
        last = (i, j)
    if len(gone) == len(late):
        return sorted(gone)
    # what moved out of order: runs of late that early holds elsewhere, as far as they go on
    ends = run_ends(words, least)
    spots = dict(zip(reversed(early_keys), range(len(early_keys) - 1, -1, -1), strict=True))
    for j, key in enumerate(run_keys(late, ends)):
        if (i := spots.get(key, -1)) >= 0 and not gone.issuperset(range(j, ends[j])):
            stop = ends[j]
            while stop < len(late) and i + stop - j < len(early) and late[stop] == early[i + stop - j]:
                stop += 1
            gone.update(range(j, stop))
    return sorted(gone)


_LONGS = T.ArrayType(T.LongType())


def _described(docs: DataFrame, text: str, least: int) -> DataFrame:
    """(row STRUCT of doc_id and text hash, hashes, words, keys) of every document that has a run."""
    kept = docs.where(F.col("doc_id").isNotNull()).select(
        F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("th"), F.col(text).alias("__in")
    )
    schema = T.StructType([*kept.schema.fields[:2], *[T.StructField(n, _LONGS) for n in ("hashes", "words", "keys")]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "__in"):
                picked, rows = [], []
                for n, value in enumerate(part.column("__in").to_pylist()):
                    _, hashes, words = line_hashes(value or "")
                    if ends := run_ends(words, least):
                        picked.append(n)
                        rows.append((hashes, words, run_keys(hashes, ends)))
                lists = [pa.array([r[k] for r in rows], pa.list_(pa.int64())) for k in range(3)]
                yield pa.RecordBatch.from_arrays([*[part.column(c).take(pa.array(picked, pa.int64())) for c in ("doc_id", "th")], *lists], schema.names)

    return kept.mapInArrow(run, schema).select(F.struct("doc_id", "th").alias("row"), "hashes", "words", "keys")


def candidate_pairs(described: DataFrame) -> DataFrame:
    """(late, early): each document with the first holders of its shared runs."""
    keyed = written(described.select("row", F.explode(F.array_distinct("keys")).alias("key")), "runs")
    first = keyed.groupBy("key").agg(F.min("row").alias("early"), F.max("row").alias("until")).where("early <> until")
    first = written(first.select(F.col("key").alias("shared"), "early"), "first")
    held = keyed.join(first, F.col("key") == F.col("shared"))
    return held.where("row <> early").select(F.col("row").alias("late"), "early").distinct()


def deletions(docs: DataFrame, text: str = "text", least: int = LEAST_WORDS) -> DataFrame:
    """(doc_id, th, gone ARRAY<LONG>): indices, among the lines with a word, that a document loses."""
    described = written(_described(docs, text, least), "lines")
    pairs = written(candidate_pairs(described), "pairs")
    late = pairs.join(described.select(F.col("row").alias("late"), "hashes", "words"), "late")
    late = written(late, "late")
    both = late.join(described.select(F.col("row").alias("early"), F.col("hashes").alias("early_hashes"), F.col("keys").alias("early_keys")), "early")
    both = both.select("late.doc_id", "late.th", "hashes", "words", "early_hashes", "early_keys")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            found = [
                deleted_lines(early.tolist(), keys.tolist(), own.tolist(), words.tolist(), least)
                for own, words, early, keys in zip(
                    frame["hashes"], frame["words"], frame["early_hashes"], frame["early_keys"], strict=True
                )
            ]
            yield pd.DataFrame({"doc_id": frame["doc_id"], "th": frame["th"], "gone": found})

    aligned = both.mapInPandas(run, "doc_id long, th long, gone array<long>").where(F.size("gone") > 0)
    each = aligned.select("doc_id", "th", F.explode("gone").alias("line"))
    return each.groupBy("doc_id", "th").agg(F.sort_array(F.collect_set("line")).alias("gone"))


def without_lines(text: str, gone: list[int]) -> tuple[str, int]:
    """(text without those of its lines with a word, and the wordless lines between two that go; lines removed)."""
    lines, dropped = text.split("\n"), set(gone)
    kept, seen, waiting, after_gone = [], 0, [], False
    for line in lines:
        if not line.split():
            waiting.append(line)
            continue
        goes = seen in dropped
        seen += 1
        if not (goes and after_gone):
            kept += waiting
        waiting = []
        if not goes:
            kept.append(line)
        after_gone = goes
    if not (after_gone and not any(x.split() for x in kept)):
        kept += waiting
    if not any(x.split() for x in kept):
        kept = []
    return "\n".join(kept), len(lines) - len(kept)


def deduplicate_lines(docs: DataFrame, text: str = "text", least: int = LEAST_WORDS) -> DataFrame:
    """docs with the text shortened and a last column removed_lines LONG (one of that name is replaced)."""
    kept = docs.drop("removed_lines")
    gone = settled(lambda: deletions(kept, text, least), "deletions").select(F.col("doc_id").alias("__d"), F.col("th").alias("__t"), F.col("gone").alias("__gone"))
    keyed = kept.withColumn("__th", F.xxhash64(text))
    # a shuffle at every size: a broadcast that gives way to it later would hide what it costs
    rows = keyed.join(gone.hint("merge"), (F.col("doc_id").cast("long") == F.col("__d")) & (F.col("__th") == F.col("__t")), "left")
    rows = rows.select(*[F.col(f"`{c}`") for c in kept.columns], "__gone")
    schema = T.StructType([*kept.schema.fields, T.StructField("removed_lines", T.LongType())])
    at, names = kept.columns.index(text), [*kept.columns, "removed_lines"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, batch.schema.names[at]):
                column, lost = part.column(at), part.column(len(names) - 1).to_pylist()
                removed = [0] * len(lost)
                if any(lost):
                    texts = column.to_pylist()
                    for n, lines in enumerate(lost):
                        if lines:
                            texts[n], removed[n] = without_lines(texts[n], lines)
                    column = pa.array(texts, column.type)
                columns = [column if n == at else part.column(n) for n in range(len(names) - 1)]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(removed, pa.int64())], names=names)

    return rows.mapInArrow(run, schema)
