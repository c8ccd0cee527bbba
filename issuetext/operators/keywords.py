"""Keywords: frequent content words of cleaned descriptions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from issuetext.plans.cartridges import CLOSED_CLASS


def word_frequency(desc: DataFrame, count: str = "desc") -> DataFrame:
    """(word, freq): descriptions with the word (desc), occurrences (occ) or tickets (ticket)."""
    words = "words" if count == "occ" else F.array_distinct("words")
    rows = desc.select(F.explode(words).alias("word"), "n_tickets")
    return rows.groupBy("word").agg((F.sum("n_tickets") if count == "ticket" else F.count(F.lit(1))).alias("freq"))


def content_words(freq: DataFrame, lexicon: DataFrame | None = None) -> DataFrame:
    """Nouns, adjectives, verbs and adverbs: all but closed-class words, or those a lexicon (word, pos) tags so."""
    if lexicon is not None:
        return freq.join(lexicon.where(F.col("pos").isin("noun", "adjective", "verb", "adverb")).select("word").distinct(), "word", "left_semi")
    return freq.where(~F.col("word").isin(*CLOSED_CLASS))


def read_lexicon(spark: SparkSession, path: str) -> DataFrame:
    """(word, pos) of a tab-separated file of words and parts of speech; a word may have several."""
    rows = spark.read.option("sep", "\t").schema("word string, pos string").csv(path)
    return rows.where("word is not null and pos is not null").select(F.lower(F.trim("word")).alias("word"), F.lower(F.trim("pos")).alias("pos")).distinct()


def tfidf(desc: DataFrame) -> DataFrame:
    """(word, freq DOUBLE): occurrences times ln(descriptions / descriptions with the word)."""
    n = desc.agg(F.count(F.lit(1)).alias("n_all"))
    rows = word_frequency(desc, "occ").withColumnRenamed("freq", "tf").join(word_frequency(desc).withColumnRenamed("freq", "df"), "word")
    return rows.crossJoin(F.broadcast(n)).select("word", F.round(F.col("tf") * F.ln(F.col("n_all") / F.col("df")), 6).alias("freq"))


def top_keywords(freq: DataFrame, k: int = 15) -> DataFrame:
    """(word, freq) of the k most frequent; ties go by the alphabet. One small top-k per task."""
    return freq.orderBy(F.desc("freq"), "word").limit(k)


def keyword_ranks(freq: DataFrame, most: int = 100) -> DataFrame:
    """(word, freq, rank) of the `most` best, ranked 1, 2, ... over that bounded set."""
    from pyspark.sql import Window as W

    return top_keywords(freq, most).withColumn("rank", F.row_number().over(W.orderBy(F.desc("freq"), "word")).cast("long"))


def tag_keywords(desc: DataFrame, keywords: DataFrame) -> DataFrame:
    """(word, desc_id): the descriptions in which each keyword occurs."""
    words = desc.select("desc_id", F.explode(F.array_distinct("words")).alias("word"))
    return words.join(keywords.select("word"), "word").select("word", "desc_id")


def keyword_coverage(desc: DataFrame, ranks: DataFrame, ks: tuple[int, ...]) -> DataFrame:
    """(k, n_desc, n_tickets): descriptions and tickets with at least one of the k best words.

    Each description keeps its best rank; every k is a count over those, in one pass.
    """
    words = desc.select("desc_id", "n_tickets", F.explode(F.array_distinct("words")).alias("word"))
    best = words.join(ranks.select("word", "rank"), "word").groupBy("desc_id", "n_tickets").agg(F.min("rank").alias("best"))
    at = best.select(F.explode(F.filter(F.array(*[F.lit(k) for k in ks]), lambda k: k >= F.col("best"))).alias("k"), "n_tickets")
    return at.groupBy(F.col("k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n_desc"), F.sum("n_tickets").alias("n_tickets"))


def approx_keywords(desc: DataFrame, k: int = 15, tracked: int = 10_000) -> DataFrame:
    """(word, freq): heavy hitters from a frequent-items sketch of bounded size, counted exactly in a second pass."""
    words = desc.select(F.explode(F.array_distinct("words")).alias("word"))
    found = words.agg(F.expr(f"approx_top_k(word, {4 * k}, {tracked})").alias("top")).first()["top"]
    kept = words.where(F.col("word").isin([r["item"] for r in found]))
    return top_keywords(kept.groupBy("word").agg(F.count(F.lit(1)).alias("freq")), k)
