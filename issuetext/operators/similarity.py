"""Set similarity of cleaned descriptions and the threshold graph."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from issuetext.operators import part_links, set_join
from issuetext.operators.shared_counts import shared_counts
from issuetext.plans.storage import written

MEASURES = ("dice", "jaccard", "overlap", "cosine")


def measure(common: Column, x: Column, y: Column, name: str = "dice") -> Column:
    """Similarity of two sets of sizes x and y with `common` shared members."""
    return {
        "dice": 2 * common / (x + y),
        "jaccard": common / (x + y - common),
        "overlap": common / F.least(x, y),
        "cosine": common / F.sqrt(x * y),
    }[name].cast("double")


def word_sets(desc: DataFrame) -> DataFrame:
    """(desc_id, set ARRAY, n): distinct words of every description."""
    return desc.select("desc_id", F.array_distinct("words").alias("set")).withColumn("n", F.size("set").cast("long"))


def sharing_pairs(desc: DataFrame, name: str = "dice") -> DataFrame:
    """(a, b, common, <name>) of all pairs that share a word, by a self-join on words.

    For measurement on small inputs: a word of df descriptions makes df * df / 2 rows. dice_join()
    is the operator for large inputs, sharing_counts() where only the distribution is asked for.
    """
    s = word_sets(desc)
    w = s.select("desc_id", "n", F.explode("set").alias("word"))
    left, right = w.select(F.col("desc_id").alias("a"), F.col("n").alias("x"), "word"), w.select(F.col("desc_id").alias("b"), F.col("n").alias("y"), "word")
    common = left.join(right, "word").where("a < b").groupBy("a", "b", "x", "y").agg(F.count(F.lit(1)).alias("common"))
    return common.select("a", "b", "common", measure(F.col("common"), F.col("x"), F.col("y"), name).alias(name))


def sharing_counts(desc: DataFrame) -> DataFrame:
    """(common, total, dice, n): all pairs that share a word, as numbers of pairs with the same common and total sizes."""
    found = written(shared_counts(word_sets(desc)), "shared-counts")
    return found.select("common", "total", (2 * F.col("common") / F.col("total")).alias("dice"), "n")


def all_pairs(desc: DataFrame, most: int = 2000) -> DataFrame:
    """The full upper triangle with zeros, for at most `most` descriptions."""
    s = word_sets(desc)
    if (n := s.limit(most + 1).count()) > most:
        raise ValueError(f"all_pairs is for at most {most} descriptions; use dice_join for {n} or more")
    a = s.select(F.col("desc_id").alias("a"), F.col("set").alias("sa"), F.col("n").alias("x"))
    b = s.select(F.col("desc_id").alias("b"), F.col("set").alias("sb"), F.col("n").alias("y"))
    common = F.size(F.array_intersect("sa", "sb")).cast("long")
    return a.join(b, F.col("a") < F.col("b")).select("a", "b", common.alias("common"), measure(common, F.col("x"), F.col("y")).alias("dice"))


#: Descriptions of one word that a block holds at most, as long as shared_counts.PARTS blocks are enough.
HOT = 20_000


def dice_join(desc: DataFrame, threshold: float, hot: int = HOT) -> DataFrame:
    """(a, b, common, dice) of all pairs with Dice >= threshold, without loss.

    Words are ordered rarest first. Two sets of sizes x and y with Dice >= t share at least
    ceil(x t / (2 - t)) words, so they share one among the first x - that + 1 of each: only
    such prefixes are searched, sizes are filtered, and what is left is verified in integers.
    Sets are dealt by a salt of their id, not by their words, and every two salts meet in a task:
    a word of more than `hot` descriptions asks for more salts, but none lands in one task.
    """
    sets = written(word_sets(desc), "sets")
    most = sets.select(F.explode("set").alias("word")).groupBy("word").count().agg(F.max("count")).first()[0] or 0
    both = set_join.joined(sets, threshold, set_join.rarest, -(-most // hot))
    return both.select("a", "b", "common", measure(F.col("common"), F.col("x"), F.col("y")).alias("dice"))


def dice_links(desc: DataFrame, threshold: float, hot: int = HOT) -> DataFrame:
    """(a, b): pairs of dice_join() that keep its connected components, about as many as descriptions.

    For descriptions that are too many to meet in blocks, or nearly all alike, so that their pairs are
    too many to be rows; see part_links.
    """
    return part_links.links(word_sets(desc).select("desc_id", "set"), threshold, hot)


def threshold_edges(pairs: DataFrame, threshold: float, inclusive: bool = True, name: str = "dice") -> DataFrame:
    """Adjacent pairs; inclusive takes the boundary in, up to the ninth decimal."""
    limit = F.lit(threshold) - (1e-9 if inclusive else -1e-9)
    return pairs.where(F.col(name) > limit)


def auto_threshold(
    pairs: DataFrame, how: str = "median", k: float = 1.0, n_desc: int | None = None, name: str = "dice", weight: str | None = None
) -> DataFrame:
    """(threshold): median, or mean + k standard deviations, of the pairs' similarities.

    With n_desc the zero pairs of n_desc descriptions count too: arithmetically, never as rows.
    weight names a column of how many pairs a row stands for; without it a row is a pair.
    """
    each = F.col(weight) if weight else F.lit(1)
    rows = F.coalesce(F.sum(each), F.lit(0))
    if how == "median" and n_desc is None:
        return pairs.agg(F.percentile(name, F.lit(0.5), each).alias("threshold"))
    zeros = F.lit(0) if n_desc is None else F.lit(n_desc * (n_desc - 1) // 2) - rows
    if how == "median":
        # the rank of the median among the non-zero values, if it is one of them
        total = n_desc * (n_desc - 1) // 2
        share = (F.lit(total / 2) - (F.lit(total) - rows)) / rows
        row = pairs.agg(share.alias("share")).first()["share"]
        at = pairs.agg(F.percentile(name, F.lit(float(min(1.0, max(0.0, row or 0.0)))), each).alias("threshold"))
        return at.select(F.when(F.lit(bool(row and row > 0)), F.col("threshold")).otherwise(0.0).alias("threshold"))
    n = rows + zeros
    mean = F.sum(F.col(name) * each) / n
    spread = F.sqrt(F.greatest(F.lit(0.0), F.sum(F.col(name) * F.col(name) * each) / n - mean * mean))
    return pairs.agg((mean + k * spread).alias("threshold"))


def similarity_histogram(pairs: DataFrame, bins: int = 10, name: str = "dice", weight: str | None = None) -> DataFrame:
    """(bin, n): pairs per bin of [0, 1]; 1 falls in the last."""
    at = F.least(F.floor(F.col(name) * bins + 1e-9), F.lit(bins - 1)).cast("long")
    each = F.sum(weight).cast("long") if weight else F.count(F.lit(1))
    return pairs.groupBy(at.alias("bin")).agg(each.alias("n"))


def approx_pairs(desc: DataFrame, threshold: float, tables: int = 24, rows: int = 2) -> DataFrame:
    """(a, b, common, dice): candidates with an equal band of minima, verified exactly.

    A pair at Jaccard similarity j shares one of `tables` bands of `rows` minima but with probability
    (1 - j**rows)**tables, at Dice 0.8 (j = 2/3) below 1e-6.
    """
    sets = written(word_sets(desc), "sets")
    both = set_join.joined(sets, threshold, lambda held, _: set_join.bands(held, tables, rows, 11))
    return both.select("a", "b", "common", measure(F.col("common"), F.col("x"), F.col("y")).alias("dice"))
