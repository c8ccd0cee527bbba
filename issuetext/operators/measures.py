"""Coverage, correctness and size measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def share(part: Column, whole: Column) -> Column:
    return F.round(F.when(whole > 0, part / whole).otherwise(0.0), 6)


def majority(issues: DataFrame, key: str = "group_key") -> DataFrame:
    """issues + right: the ticket's truth is the most frequent of its group (ties: the least)."""
    counts = issues.where(F.col(key).isNotNull()).groupBy("route", key, "truth").agg(F.count(F.lit(1)).alias("n"))
    best = counts.withColumn("rn", F.row_number().over(W.partitionBy("route", key).orderBy(F.desc("n"), "truth"))).where("rn = 1")
    best = best.select(F.col("route").alias("r"), F.col(key).alias("k"), F.col("truth").alias("usual"))
    out = issues.join(best, (issues["route"] == best["r"]) & (issues[key] == best["k"]), "left")
    return out.withColumn("right", F.coalesce(F.col("usual") == F.col("truth"), F.lit(False))).drop("r", "k")


def by_words(issues: DataFrame, stems: DataFrame | None = None) -> DataFrame:
    """issues + right: every word of the truth occurs in the issue, after stems (word, stem) on both sides."""
    pairs = issues.select(F.coalesce("issue", F.lit("")).alias("i"), "truth").distinct()
    words = pairs.select("i", "truth", F.explode(F.split("truth", "#")).alias("t"))
    have = pairs.select("i", F.explode(F.split("i", " ")).alias("w")).distinct()
    if stems is not None:
        words = words.join(stems, words["t"] == stems["word"], "left").select("i", "truth", F.coalesce("stem", "t").alias("t"))
        have = have.join(stems, have["w"] == stems["word"], "left").select("i", F.coalesce("stem", "w").alias("w")).distinct()
    found = words.join(have.withColumnRenamed("i", "hi"), (F.col("i") == F.col("hi")) & (F.col("t") == F.col("w")), "left")
    right = found.groupBy("i", "truth").agg(F.bool_and(F.col("w").isNotNull()).alias("right"))
    right = right.withColumnRenamed("truth", "rt")
    out = issues.join(right, (F.coalesce(issues["issue"], F.lit("")) == F.col("i")) & (issues["truth"] == F.col("rt")), "left").drop("i", "rt")
    return out.withColumn("right", F.coalesce("right", F.lit(False)) & F.col("issue").isNotNull())


def evaluate(judged: DataFrame, weight: str | None = None) -> DataFrame:
    """(n, covered, right, coverage, accuracy_all, accuracy_covered) of issues with a right column.

    weight names a column of how many tickets a row stands for; without it a row is a ticket.
    """
    covered, each = F.col("issue").isNotNull(), F.col(weight) if weight else F.lit(1)
    total = lambda kept: F.coalesce(F.sum(F.when(kept, each)), F.lit(0)).cast("long")
    rows = judged.agg(total(F.lit(True)).alias("n"), total(covered).alias("covered"), total(covered & F.col("right")).alias("right"))
    n, c, r = F.col("n"), F.col("covered"), F.col("right")
    return rows.select("n", "covered", "right", share(c, n).alias("coverage"), share(r, n).alias("accuracy_all"), share(r, c).alias("accuracy_covered"))


def group_sizes(groups: DataFrame) -> DataFrame:
    """(group_id, size)."""
    return groups.groupBy("group_id").agg(F.count(F.lit(1)).alias("size"))


def size_histogram(sizes: DataFrame) -> DataFrame:
    """(size, n_groups)."""
    return sizes.groupBy("size").agg(F.count(F.lit(1)).alias("n_groups"))


def size_summary(sizes: DataFrame) -> DataFrame:
    """(n_groups, mean_size, n_small): small is under ten members."""
    return sizes.agg(F.count(F.lit(1)).alias("n_groups"), F.round(F.avg("size"), 6).alias("mean_size"), F.count_if(F.col("size") < 10).alias("n_small"))


def pair_quality(grouped: DataFrame) -> DataFrame:
    """(precision, recall, f1, purity, rand) of (group_id, truth, n): pairs of tickets together in groups and in classes."""
    pairs = lambda n: n * (n - 1) / 2
    cells = grouped.groupBy("group_id", "truth").agg(F.sum("n").alias("n"))
    both = cells.agg(F.sum(pairs(F.col("n"))).alias("tp"), F.sum("n").alias("total"))
    rows = cells.groupBy("group_id").agg(F.sum("n").alias("g"), F.max("n").alias("top")).agg(F.sum(pairs(F.col("g"))).alias("gp"), F.sum("top").alias("top"))
    columns = cells.groupBy("truth").agg(F.sum("n").alias("t")).agg(F.sum(pairs(F.col("t"))).alias("cp"))
    one = both.crossJoin(rows).crossJoin(columns)  # three single rows
    p, r = F.col("tp") / F.col("gp"), F.col("tp") / F.col("cp")
    expected = F.col("gp") * F.col("cp") / pairs(F.col("total"))
    rand = (F.col("tp") - expected) / ((F.col("gp") + F.col("cp")) / 2 - expected)
    return one.select(*[F.round(c, 6).alias(n) for n, c in (("precision", p), ("recall", r), ("f1", 2 * p * r / (p + r)), ("purity", F.col("top") / F.col("total")), ("rand", rand))])
