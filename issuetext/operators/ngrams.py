"""N-grams: keywords grown level by level into issue phrases.

State is (desc_id, gram), gram a sorted word array. A description proposes each of its other content
words; support of gram plus word is counted over distinct descriptions; the best-supported proposal
wins (ties: the alphabet) if it has min_support, else the gram is final. Grown to max_n words.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from issuetext.operators import labels
from issuetext.plans.cartridges import CLOSED_CLASS
from issuetext.plans.storage import written


def content_sets(desc: DataFrame) -> DataFrame:
    """(desc_id, pool): distinct words that a gram may take."""
    return desc.select("desc_id", F.filter(F.array_distinct("words"), lambda w: ~w.isin(*CLOSED_CLASS)).alias("pool"))


def seed(tags: DataFrame) -> DataFrame:
    """(desc_id, gram) of one word, from tags (word, desc_id)."""
    return tags.select("desc_id", F.array("word").alias("gram"))


def extend(state: DataFrame, pools: DataFrame, min_support: int = 3, min_ratio: float = 0.0) -> DataFrame:
    """(desc_id, gram, grown): one step of growth for every (desc_id, gram)."""
    options = state.join(pools, "desc_id").select("desc_id", "gram", F.explode(F.array_except("pool", "gram")).alias("word"))
    options = options.withColumn("next", F.array_sort(F.concat("gram", F.array("word"))))
    support = options.select("desc_id", "next").distinct().groupBy("next").agg(F.count(F.lit(1)).alias("support"))
    held = state.groupBy("gram").agg(F.countDistinct("desc_id").alias("held"))
    rated = options.join(support, "next").join(held, "gram").where((F.col("support") >= min_support) & (F.col("support") >= min_ratio * F.col("held")))
    best = rated.withColumn("rn", F.row_number().over(W.partitionBy("desc_id", "gram").orderBy(F.desc("support"), "word"))).where("rn = 1")
    grown = best.select("desc_id", "gram", "next")
    return state.join(grown, ["desc_id", "gram"], "left").select("desc_id", F.coalesce("next", "gram").alias("gram"), F.col("next").isNotNull().alias("grown"))


def ngram_levels(desc: DataFrame, tags: DataFrame, max_n: int = 4, min_support: int = 3, min_ratio: float = 0.0, cut: bool = True) -> dict[int, DataFrame]:
    """For every longest length n up to max_n the (desc_id, gram) that build_ngrams() gives, from one growth.

    What is grown to n words is the first n - 1 steps of any longer growth. With cut, every level is
    written, so the plan does not grow with max_n.
    """
    keep = (lambda df, name: written(df, name)) if cut else (lambda df, name: df)
    pools = keep(content_sets(desc), "pools")
    state = keep(seed(tags).distinct(), "level1")
    out, done = {1: state}, None
    for level in range(2, max_n + 1):
        step = keep(extend(state, pools, min_support, min_ratio), f"level{level}")
        final = step.where("not grown").select("desc_id", "gram")
        done = final if done is None else done.unionByName(final)
        state = step.where("grown").select("desc_id", "gram").distinct()
        out[level] = done.unionByName(state).distinct()
    return out


def build_ngrams(desc: DataFrame, tags: DataFrame, max_n: int = 4, min_support: int = 3, min_ratio: float = 0.0, cut: bool = True) -> DataFrame:
    """(desc_id, gram): final grams of 1 to max_n words; seeds that reach the same gram are one."""
    return ngram_levels(desc, tags, max_n, min_support, min_ratio, cut)[max_n]


def contiguous_ngrams(desc: DataFrame, keywords: DataFrame, max_n: int = 4) -> DataFrame:
    """(desc_id, gram STRING, n): runs of 1 to max_n adjacent words that hold a keyword."""
    none = F.array().cast("array<string>")

    def runs_of(n: int):
        run = lambda i: F.array_join(F.slice("words", i, n), " ")
        return F.when(F.size("words") >= n, F.transform(F.sequence(F.lit(1), F.size("words") - n + 1), run)).otherwise(none)

    runs = F.flatten(F.array(*[runs_of(n) for n in range(1, max_n + 1)]))
    rows = desc.select("desc_id", F.explode(F.array_distinct(runs)).alias("gram"))
    rows = rows.withColumn("word", F.explode(F.array_distinct(F.split("gram", " "))))
    return rows.join(keywords.select("word"), "word").select("desc_id", "gram").distinct().withColumn("n", F.size(F.split("gram", " ")).cast("long"))


def ngram_groups(grams: DataFrame) -> DataFrame:
    """(gram STRING, n_words, size): an n-gram is a group; its size is the descriptions it is mapped to."""
    g = grams.groupBy("gram").agg(F.countDistinct("desc_id").alias("size"))
    return g.select(F.array_join("gram", " ").alias("gram"), F.size("gram").cast("long").alias("n_words"), "size")


def assign_best(grams: DataFrame) -> DataFrame:
    """(desc_id, gram): one issue a description, the longest, then best supported, then first gram."""
    size = grams.groupBy("gram").agg(F.countDistinct("desc_id").alias("size"))
    rows = grams.join(size, "gram").withColumn("text", F.array_join("gram", " "))
    order = W.partitionBy("desc_id").orderBy(F.desc(F.size("gram")), F.desc("size"), "text")
    return rows.withColumn("rn", F.row_number().over(order)).where("rn = 1").select("desc_id", "gram")


def gram_labels(grams: DataFrame, desc: DataFrame) -> DataFrame:
    """(gram STRING, label): the gram's words in the order of their usual positions in its members."""
    groups = grams.select("desc_id", F.array_join("gram", " ").alias("group_id"))
    places = labels.mode_positions(groups, desc)
    words = grams.select(F.array_join("gram", " ").alias("group_id"), "gram").distinct().select("group_id", F.explode("gram").alias("word"))
    rows = words.join(places, ["group_id", "word"]).groupBy("group_id").agg(
        F.array_sort(F.collect_list(F.struct("position", F.round("mean", 9).alias("mean"), "word"))).alias("w")
    )
    return rows.select(F.col("group_id").alias("gram"), F.array_join(F.transform("w", lambda x: x["word"]), " ").alias("label"))


def frequent_sets(desc: DataFrame, min_support: float = 0.05) -> DataFrame:
    """(words STRING, freq): frequent word sets by FP-growth, to cross-check supports."""
    from pyspark.ml.fpm import FPGrowth

    pools = content_sets(desc).where(F.size("pool") > 0)
    found = FPGrowth(itemsCol="pool", minSupport=min_support).fit(pools).freqItemsets
    return found.select(F.array_join(F.array_sort("items"), " ").alias("words"), F.col("freq").alias("freq"))
