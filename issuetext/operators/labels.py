"""Labels of groups: common words in the order of their usual positions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def common_words(groups: DataFrame, desc: DataFrame, min_support: float = 1.0) -> DataFrame:
    """(group_id, word, n, size): words in at least that share of a group's members."""
    members = groups.select("group_id", "desc_id").join(desc.select("desc_id", "words"), "desc_id")
    size = groups.groupBy("group_id").agg(F.count(F.lit(1)).alias("size"))
    counts = members.select("group_id", F.explode(F.array_distinct("words")).alias("word")).groupBy("group_id", "word").agg(F.count(F.lit(1)).alias("n"))
    return counts.join(size, "group_id").where(F.col("n") >= F.ceil(F.col("size") * min_support - 1e-9))


def mode_positions(groups: DataFrame, desc: DataFrame, weight: str | None = None) -> DataFrame:
    """(group_id, word, position, mean): the most usual first position (1-based; ties: smaller) and the mean.

    weight names a column of desc that counts a member more than once.
    """
    w = F.col(weight) if weight else F.lit(1)
    members = groups.select("group_id", "desc_id").join(desc.select("desc_id", "words", w.alias("w")), "desc_id")
    at = members.select("group_id", "desc_id", "w", F.posexplode("words").alias("p", "word"))
    first = at.groupBy("group_id", "desc_id", "word", "w").agg((F.min("p") + 1).cast("long").alias("p"))
    per = first.groupBy("group_id", "word", "p").agg(F.sum("w").alias("n"))
    best = F.max_by("p", F.struct("n", -F.col("p")))
    return per.groupBy("group_id", "word").agg(best.alias("position"), (F.sum(F.col("p") * F.col("n")) / F.sum("n")).alias("mean"))


def group_labels(groups: DataFrame, desc: DataFrame, min_support: float = 1.0, order: str = "mode", weight: str | None = None) -> DataFrame:
    """(group_id, label, n_words): common words by modal position, then mean position, then the word.

    order='alpha' leaves positions out. A group without a common word has a null label and 0 words.
    Only the words of one label are gathered in a row, never members.
    """
    kept = common_words(groups, desc, min_support).select("group_id", "word")
    placed = kept.join(mode_positions(groups, desc, weight), ["group_id", "word"])
    key = F.struct("position", F.round("mean", 9).alias("mean"), "word") if order == "mode" else F.struct("word")
    rows = placed.groupBy("group_id").agg(F.array_sort(F.collect_list(key)).alias("w"))
    rows = rows.select("group_id", F.array_join(F.transform("w", lambda x: x["word"]), " ").alias("label"), F.size("w").cast("long").alias("n_words"))
    return groups.select("group_id").distinct().join(rows, "group_id", "left").withColumn("n_words", F.coalesce("n_words", F.lit(0).cast("long")))


def word_order_windows(groups: DataFrame, desc: DataFrame) -> DataFrame:
    """The mode by a ranking window instead of max_by; the same rows as mode_positions() without the mean."""
    members = groups.select("group_id", "desc_id").join(desc.select("desc_id", "words"), "desc_id")
    at = members.select("group_id", "desc_id", F.posexplode("words").alias("p", "word"))
    first = at.groupBy("group_id", "desc_id", "word").agg((F.min("p") + 1).cast("long").alias("p"))
    per = first.groupBy("group_id", "word", "p").agg(F.count(F.lit(1)).alias("n"))
    ranked = per.withColumn("rn", F.row_number().over(W.partitionBy("group_id", "word").orderBy(F.desc("n"), "p")))
    return ranked.where("rn = 1").select("group_id", "word", F.col("p").alias("position"))
