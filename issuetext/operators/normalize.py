"""Normalisation levers for human-written text: stems, spelling, synonyms.

Every lever is a map over the vocabulary; the maps are composed there, and texts are touched once.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.functions.porter import stem as porter
from issuetext.operators.components import connected_components
from issuetext.operators.prepare import text_id

LEVERS = ("stem", "spell", "synonym")


@F.pandas_udf(T.StringType())
def stem_words(words: pd.Series) -> pd.Series:
    """Porter stems; runs on distinct words only."""
    return words.map(lambda w: porter(w) if w is not None else None)


def vocabulary(desc: DataFrame) -> DataFrame:
    """(word, freq): number of descriptions with each word."""
    return desc.select(F.explode(F.array_distinct("words")).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("freq"))


def stem_map(vocab: DataFrame) -> DataFrame:
    """(word, stem)."""
    return vocab.select("word").distinct().withColumn("stem", stem_words("word"))


def spell_map(vocab: DataFrame, known: DataFrame, max_edit: int = 2, shortest: int = 3) -> DataFrame:
    """(word, fixed) for words outside known (word): the known word that is nearest, then most frequent, then first.

    Candidates share a string left after deleting up to max_edit letters from either; those strings
    are equi-join keys, and edit distance decides. Known words that the vocabulary lacks count as
    frequency 0. A word without a candidate has no row.
    """
    keys = _deletions(max_edit)
    wrong = vocab.join(known.select("word").distinct(), "word", "left_anti").where(F.length("word") >= shortest)
    right = known.select("word").distinct().join(vocab, "word", "left").select(F.col("word").alias("right"), F.coalesce("freq", F.lit(0)).alias("f"))
    right = right.where(F.length("right") >= shortest)
    a = wrong.select("word", F.explode(keys("word")).alias("key"))
    b = right.select("right", "f", F.explode(keys("right")).alias("key"))
    near = a.join(b, "key").select("word", "right", "f").distinct()
    near = near.withColumn("d", F.levenshtein("word", "right")).where(F.col("d") <= max_edit)
    best = near.withColumn("rn", F.row_number().over(W.partitionBy("word").orderBy("d", F.desc("f"), "right")))
    return best.where("rn = 1").select("word", F.col("right").alias("fixed"))


def _deletions(rounds: int):
    """A word and all it becomes by deleting up to `rounds` letters, as an array expression."""

    def keys(column: str):
        out = F.array(F.col(column))
        for _ in range(rounds):
            shorter = F.flatten(F.transform(out, lambda w: F.transform(F.sequence(F.lit(1), F.greatest(F.length(w), F.lit(1))), lambda i: F.concat(F.substring(w, F.lit(1), i - 1), F.substring(w, i + 1, F.length(w))))))
            out = F.array_distinct(F.concat(out, shorter))
        return F.filter(out, lambda w: F.length(w) >= 1)

    return keys


def spell_map_cross(vocab: DataFrame, known: DataFrame, max_edit: int = 2, shortest: int = 3) -> DataFrame:
    """The same by comparing all pairs within the length band; to check spell_map()."""
    wrong = vocab.join(known.select("word").distinct(), "word", "left_anti").where(F.length("word") >= shortest)
    right = known.select("word").distinct().join(vocab, "word", "left").select(F.col("word").alias("right"), F.coalesce("freq", F.lit(0)).alias("f"))
    right = right.where(F.length("right") >= shortest)
    near = wrong.join(right, F.abs(F.length("word") - F.length("right")) <= max_edit).withColumn("d", F.levenshtein("word", "right"))
    best = near.where(F.col("d") <= max_edit).withColumn("rn", F.row_number().over(W.partitionBy("word").orderBy("d", F.desc("f"), "right")))
    return best.where("rn = 1").select("word", F.col("right").alias("fixed"))


def read_synonyms(spark: SparkSession, path: str) -> DataFrame:
    """(word, other) of a lexical database file: each line a set of synonyms, separated by tabs, its first the head."""
    sets = spark.read.text(path).select(F.filter(F.transform(F.split(F.lower("value"), "\t"), lambda w: F.trim(w)), lambda w: w != "").alias("s"))
    rows = sets.where(F.size("s") > 1).select(F.element_at("s", 1).alias("other"), F.explode(F.slice("s", 2, F.size("s"))).alias("word"))
    return rows.where("word <> other").select("word", "other").distinct()


def synonym_map(pairs: DataFrame, vocab: DataFrame) -> DataFrame:
    """(word, canonical): synonym sets are components of the pairs (word, other); the most frequent member names its set."""
    sets = connected_components(pairs, "word", "other")
    counted = sets.join(vocab, sets["node"] == vocab["word"], "left").select("node", "component", F.coalesce("freq", F.lit(0)).alias("f"))
    ranked = counted.withColumn("rn", F.row_number().over(W.partitionBy("component").orderBy(F.desc("f"), "node")))
    names = ranked.where("rn = 1").select("component", F.col("node").alias("canonical"))
    return counted.join(names, "component").select(F.col("node").alias("word"), "canonical")


def composed_map(
    vocab: DataFrame, known: DataFrame, synonyms: DataFrame, levers: tuple[str, ...] = LEVERS, max_edit: int = 2
) -> DataFrame:
    """(word, canonical): the levers folded in the order given. A lever after stems works on stems.

    known (word) is the spelling dictionary; synonyms is (word, other).
    """
    out = vocab.select("word", "freq", F.col("word").alias("canonical"))
    for lever in levers:
        now = out.groupBy("canonical").agg(F.sum("freq").alias("freq")).select(F.col("canonical").alias("word"), "freq")
        if lever == "stem":
            step = now.select("word", stem_words("word").alias("to"))
            known = known.select(stem_words("word").alias("word")).distinct()
            synonyms = synonyms.select(stem_words("word").alias("word"), stem_words("other").alias("other")).distinct()
        elif lever == "spell":
            step = spell_map(now, known, max_edit).withColumnRenamed("fixed", "to")
        elif lever == "synonym":
            step = synonym_map(synonyms, now).withColumnRenamed("canonical", "to")
        else:
            raise ValueError(f"no such lever: {lever}")
        step = step.withColumnRenamed("word", "__from")
        out = out.join(step, out["canonical"] == step["__from"], "left").select("word", "freq", F.coalesce("to", "canonical").alias("canonical"))
    return out.select("word", "canonical")


def normalize(desc: DataFrame, mapping: DataFrame) -> DataFrame:
    """desc with words replaced by mapping (word, canonical) and clean rebuilt; order and repeats stay."""
    at = desc.select("desc_id", F.posexplode("words").alias("at", "word")).join(mapping, "word", "left")
    words = at.groupBy("desc_id").agg(F.array_sort(F.collect_list(F.struct("at", F.coalesce("canonical", "word").alias("word")))).alias("w"))
    out = desc.drop("words", "clean").join(words, "desc_id").withColumn("words", F.transform("w", lambda x: x["word"]))
    return out.withColumn("clean", F.array_join("words", " ")).drop("w")


def merge_distinct(normalized: DataFrame) -> DataFrame:
    """(desc_id, clean, words, n_tickets, n_merged): descriptions that have become equal are one."""
    rows = normalized.groupBy("clean").agg(F.sum("n_tickets").alias("n_tickets"), F.count(F.lit(1)).alias("n_merged"))
    return rows.select(text_id(F.col("clean")).alias("desc_id"), "clean", F.split("clean", " ").alias("words"), "n_tickets", "n_merged")
