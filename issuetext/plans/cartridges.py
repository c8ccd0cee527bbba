"""Cartridges: the configuration that adapts the methods to one domain."""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from issuetext.sources.feeds import ACTIONS, ADJECTIVES, NOUNS, PHRASES

#: Matches no character, in Java's and RE2's dialect alike.
NOTHING = r"[^\x00-\x{10FFFF}]"


@dataclass(frozen=True)
class CatalogItem:
    """A known issue: an action word and an object of one or more words, with other names for either."""

    item_id: int
    name: str
    action: str
    object: str
    action_syn: tuple[str, ...] = ()
    object_syn: tuple[str, ...] = ()


@dataclass(frozen=True)
class Cartridge:
    """Words are lower-case. include_patterns are globs over one token, text_patterns over blanks too."""

    domain: str
    dictionary: frozenset[str] = frozenset()
    include: frozenset[str] = frozenset()
    include_patterns: tuple[str, ...] = ()
    text_patterns: tuple[str, ...] = ()
    exclude: frozenset[str] = frozenset()
    catalog: tuple[CatalogItem, ...] = ()
    synonyms: tuple[tuple[str, str], ...] = field(default=())

    def include_regex(self) -> str:
        """One anchored alternation of all include words and patterns."""
        parts = [re.escape(w) for w in sorted(self.include)]
        parts += [glob_to_regex(p) for p in self.include_patterns] + [glued_regex(p) for p in self.text_patterns]
        return "|".join(parts) or NOTHING

    @staticmethod
    def merge(*cartridges: Cartridge) -> Cartridge:
        """Union of several domains; at use, exclude goes before include, include before dictionary."""
        join = lambda sets: reduce(lambda a, b: a | b, sets, frozenset())
        chain = lambda lists: tuple(dict.fromkeys(x for xs in lists for x in xs))
        return Cartridge(
            "+".join(c.domain for c in cartridges),
            join(c.dictionary for c in cartridges),
            join(c.include for c in cartridges),
            chain(c.include_patterns for c in cartridges),
            chain(c.text_patterns for c in cartridges),
            join(c.exclude for c in cartridges),
            chain(c.catalog for c in cartridges),
            chain(c.synonyms for c in cartridges),
        )

    def entries(self, spark: SparkSession) -> DataFrame:
        """(domain, list, entry, extra) rows of everything but the catalog."""
        rows = [(self.domain, "dictionary", w, None) for w in sorted(self.dictionary)]
        rows += [(self.domain, "include", w, None) for w in sorted(self.include)]
        rows += [(self.domain, "include_pattern", p, None) for p in self.include_patterns]
        rows += [(self.domain, "text_pattern", p, None) for p in self.text_patterns]
        rows += [(self.domain, "exclude", w, None) for w in sorted(self.exclude)]
        rows += [(self.domain, "synonym", a, b) for a, b in self.synonyms]
        return spark.createDataFrame(rows, "domain string, list string, entry string, extra string")

    def save(self, spark: SparkSession, path: str) -> None:
        """Write as Parquet partitioned by domain, entries and catalog apart."""
        self.entries(spark).write.partitionBy("domain").mode("overwrite").parquet(f"{path}/entries")
        catalog_frame(spark, self.catalog).withColumn("domain", F.lit(self.domain)).write.partitionBy("domain").mode("overwrite").parquet(f"{path}/catalog")

    @staticmethod
    def load(spark: SparkSession, path: str) -> Cartridge:
        """Read back; the lists are bounded configuration, so they come to the driver."""
        rows = spark.read.parquet(f"{path}/entries").collect()
        of = lambda name: [r["entry"] for r in rows if r["list"] == name]
        items = [
            CatalogItem(r["item_id"], r["name"], r["action"], r["object"], tuple(r["action_syn"]), tuple(r["object_syn"]))
            for r in spark.read.parquet(f"{path}/catalog").orderBy("item_id").collect()
        ]
        return Cartridge(
            rows[0]["domain"] if rows else "",
            frozenset(of("dictionary")),
            frozenset(of("include")),
            tuple(of("include_pattern")),
            tuple(of("text_pattern")),
            frozenset(of("exclude")),
            tuple(items),
            tuple((r["entry"], r["extra"]) for r in rows if r["list"] == "synonym"),
        )


def glob_to_regex(pattern: str) -> str:
    """A token glob: `*` is any run without blanks, the rest is literal."""
    return r"\S*".join(re.escape(p) for p in pattern.lower().split("*"))


def glued_regex(pattern: str) -> str:
    """The token that a text pattern becomes once its blanks are gone."""
    return glob_to_regex("".join(pattern.split()))


def text_regex(pattern: str) -> tuple[str, int]:
    """(regex with a group for each blank-separated piece of a text pattern, number of groups)."""
    pieces = pattern.lower().split()
    return r"\s*".join(f"({glob_to_regex(p)})" for p in pieces), len(pieces)


def catalog_frame(spark: SparkSession, items: tuple[CatalogItem, ...]) -> DataFrame:
    schema = "item_id bigint, name string, action string, object string, action_syn array<string>, object_syn array<string>"
    return spark.createDataFrame([(i.item_id, i.name, i.action, i.object, list(i.action_syn), list(i.object_syn)) for i in items], schema)


def _words(texts) -> frozenset[str]:
    return frozenset(w.lower() for t in texts for w in t.split())


_ALARMS = frozenset({"filesystem", "swapused_alarm"})
_ALERT_WORDS = _words(p for phrases in PHRASES.values() for p in phrases) - _ALARMS

ALERT = Cartridge(
    "alert",
    _ALERT_WORDS | _words(["monitor alert on at for critical high warning export home"]),
    frozenset({"filesystem"}),
    ("*_alarm",),
    (),
    frozenset({"export", "home"}),
    (
        CatalogItem(1, "filesystem full", "full", "filesystem space", ("filled",)),
        CatalogItem(2, "batch job failed", "failed", "batch job", ("failure",)),
        CatalogItem(3, "mail delayed", "delayed", "mail", ("delay", "late")),
        CatalogItem(4, "login failure", "failure", "login", ("failed",), ("logon",)),
        CatalogItem(5, "directory login failure", "failure", "login", (), ("logon",)),
        CatalogItem(6, "disk failure", "failure", "disk", ("failed",)),
        CatalogItem(7, "printer jam", "jam", "printer"),
        CatalogItem(8, "license expired", "expired", "license"),
        CatalogItem(9, "tape missing", "missing", "tape"),
        CatalogItem(10, "fan stopped", "stopped", "fan"),
    ),
)

ALERT_HARD = Cartridge(
    "alert_hard",
    _words([*PHRASES, "monitor alert on at for critical high warning export home rate is used"]),
    frozenset(),
    ("*rate_alarm",),
    (),
    frozenset({"export", "home"}),
)


def _inflected(word: str) -> tuple[str, ...]:
    return word, word + "ed", word + "ing"


def _slip(noun: str) -> str:
    return noun[0] + noun[2:] if len(noun) >= 4 else noun


_REQUEST_FRAME = _words([
    "please the for order need to not working since morning unable user reports problem"
])

#: Catalogued pairs: the first four nouns of each action.
_REQUEST_ITEMS = tuple(
    CatalogItem(10 * a + n + 1, f"{words[0]} {noun}", words[0], noun, words[1:])
    for a, words in enumerate(ACTIONS.values())
    for n, noun in enumerate(NOUNS[:4])
)

REQUEST = Cartridge(
    "request",
    frozenset(x for words in ACTIONS.values() for w in words for x in _inflected(w)) | frozenset(NOUNS) | frozenset(ADJECTIVES) | _REQUEST_FRAME,
    frozenset(_slip(n) for n in NOUNS) - frozenset(NOUNS),
    (),
    (),
    frozenset({"order", "morning", "user", "problem", "need", "unable", "reports", "working"}),
    _REQUEST_ITEMS,
    tuple((other, words[0]) for words in ACTIONS.values() for other in words[1:]),
)

REQUEST_NOISY = Cartridge(
    "request_noisy",
    REQUEST.dictionary,
    REQUEST.include,
    (),
    (),
    frozenset({"order", "morning", "user", "problem"}),
    REQUEST.catalog,
    REQUEST.synonyms,
)

CARTRIDGES = {c.domain: c for c in (ALERT, ALERT_HARD, REQUEST, REQUEST_NOISY)}

# Closed-class words that no keyword may be.
CLOSED_CLASS = (
    "a", "about", "above", "after", "again", "all", "an", "and", "any", "are", "as", "at", "be", "because", "been", "before", "being",
    "below", "between", "both", "but", "by", "can", "could", "did", "do", "does", "doing", "down", "during", "each", "few", "for",
    "from", "further", "had", "has", "have", "having", "he", "her", "here", "him", "his", "how", "i", "if", "in", "into", "is", "it",
    "its", "me", "more", "most", "my", "no", "nor", "not", "of", "off", "on", "once", "only", "or", "other", "our", "out", "over",
    "own", "please", "same", "she", "should", "since", "so", "some", "such", "than", "that", "the", "their", "them", "then", "there",
    "these", "they", "this", "those", "through", "to", "too", "under", "until", "up", "was", "we", "were", "what", "when", "where",
    "which", "while", "who", "will", "with", "would", "you", "your",
)
