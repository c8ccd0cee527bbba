"""License scans by patience alignment of words.

A text's words are aligned with each license template near the template's rarest words, which are so
many that a text of enough coverage matches one of them; a stretch goes half the template's length (4
words at least) past the template's ends. Anchors are words unique to both the stretch of text and the template, a longest increasing subsequence of them
holds, and gaps are aligned recursively. Coverage is the share of template words matched; of the
templates that reach `least`, the one with most matched words names the text's license. A template
of fewer than `SHORT` words is a notice: it must stand whole and unbroken, as a few common words in
order say nothing.

Defined results: a null or wordless text has no license; repeated rows are scanned alike; equal
matches go to the template named first in the alphabet; an empty table gives an empty one.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from typing import NamedTuple

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from issuetext.llm.arrays import slices
from issuetext.llm.decontaminate import words_of
from issuetext.llm.license_texts import NOTICES, TEXTS
from issuetext.llm.patience import align

TEMPLATES = NOTICES | TEXTS
#: A template of fewer words is found only as a whole.
SHORT = 20


class Match(NamedTuple):
    license: str
    coverage: float
    matched: int
    first: int
    after: int


class Scanner:
    """Templates as words, and the words near which each is looked for.

    Coverage `least` lets some words of a template be missing; its key words stand for one place more
    than that, so one of them is matched wherever the coverage is reached.
    """

    def __init__(self, templates: dict[str, str], least: float = 0.8):
        self.least = least
        self.templates = {name: words_of(text) for name, text in sorted(templates.items()) if words_of(text)}
        spread = Counter(w for words in self.templates.values() for w in set(words))
        self.enough: dict[str, int] = {}
        self.keys: dict[bytes, list[tuple[str, list[int]]]] = {}
        self.uses: dict[bytes, list[str]] = {}
        for name, words in self.templates.items():
            n = len(words)
            self.enough[name] = n if n < SHORT else next((k for k in range(n + 1) if k / n >= least), n + 1)
            places = 0
            for w in sorted(set(words), key=lambda w: (spread[w], words.count(w), -len(w), w)):
                self.uses.setdefault(w, []).append(name)
                if places <= n - self.enough[name]:
                    self.keys.setdefault(w, []).append((name, [i for i, x in enumerate(words) if x == w]))
                    places += words.count(w)

    def stretches(self, name: str, at: list[int], offsets: list[int], end: int) -> Iterator[tuple[int, int]]:
        """Where to look near a key's places: up to half-way to its next place, and without regard to that."""
        length = len(self.templates[name])
        slack = max(4, length // 2)
        for n, p in enumerate(at):
            before = (at[n - 1] + p) // 2 + 1 if n else 0
            after = (p + at[n + 1]) // 2 + 1 if n + 1 < len(at) else end
            for offset in offsets:
                low, high = max(0, p - offset - slack), min(end, p - offset + length + slack)
                yield low, high
                if low < before or high > after:
                    yield max(low, before), min(high, after)

    def scan(self, text: str | None) -> list[Match]:
        """The best match of each template that reaches the least coverage, most matched words first.

        Of equal matches of a template the shortest, then the first in the text, is given.
        """
        words = words_of(text)
        places: dict[bytes, list[int]] = {}
        for n, w in enumerate(words):
            if w in self.uses:
                places.setdefault(w, []).append(n)
        held = Counter(name for w, at in places.items() for name in self.uses[w] for _ in at)
        best: dict[str, Match] = {}
        for name, total in held.items():
            enough, template = self.enough[name], self.templates[name]
            if total < enough:
                continue
            own = sorted(n for w in set(template) for n in places.get(w, ()))
            tried = set()
            for key in places.keys() & set(template):
                for offsets in (o for x, o in self.keys.get(key, ()) if x == name):
                    tried.update(
                        (low, high)
                        for low, high in self.stretches(name, places[key], offsets, len(words))
                        if bisect_left(own, high) - bisect_left(own, low) >= enough
                    )
            need = Counter(template)
            for low, high in tried:
                if (Counter(words[low:high]) & need).total() < enough:
                    continue
                pairs = align(words[low:high], template)
                if len(pairs) < enough or (len(template) < SHORT and pairs[-1][0] - pairs[0][0] != len(template) - 1):
                    continue
                found = Match(name, len(pairs) / len(template), len(pairs), low + pairs[0][0], low + pairs[-1][0] + 1)
                if name not in best or self.rank(found) < self.rank(best[name]):
                    best[name] = found
        return sorted(best.values(), key=lambda m: (-m.matched, -m.coverage, m.license))

    @staticmethod
    def rank(m: Match) -> tuple[int, int, int]:
        return -m.matched, m.after - m.first, m.first


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, least: float = 0.8, text: str = "text") -> DataFrame:
    """doc_id, license, coverage, first_word, after_word, licenses (all found, comma-joined) for every row.

    license to after_word are null, and licenses empty, where none is found.
    """
    shared = docs.sparkSession.sparkContext.broadcast(Scanner(TEMPLATES if templates is None else templates, least))
    kept = docs.select("doc_id", text)
    schema = T.StructType([
        kept.schema["doc_id"],
        T.StructField("license", T.StringType()),
        T.StructField("coverage", T.DoubleType()),
        T.StructField("first_word", T.LongType()),
        T.StructField("after_word", T.LongType()),
        T.StructField("licenses", T.StringType()),
    ])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, text):
                found = [shared.value.scan(value) for value in part.column(text).to_pylist()]
                top = [m[0] if m else Match(None, None, None, None, None) for m in found]
                columns = [
                    part.column("doc_id"),
                    pa.array([m.license for m in top], pa.string()),
                    pa.array([m.coverage for m in top], pa.float64()),
                    pa.array([m.first for m in top], pa.int64()),
                    pa.array([m.after for m in top], pa.int64()),
                    pa.array([",".join(sorted(x.license for x in m)) for m in found], pa.string()),
                ]
                yield pa.RecordBatch.from_arrays(columns, names=schema.names)

    return kept.mapInArrow(run, schema)
