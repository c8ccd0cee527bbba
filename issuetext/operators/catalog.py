"""Catalog mapping: cleaned descriptions against known <action, object> pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def catalog_terms(catalog: DataFrame) -> DataFrame:
    """(item_id, role, alternative, need, word): one row a word of every action and object alternative.

    need is the number of distinct words an alternative has; all must occur.
    """
    either = lambda role, own, syn: F.transform(
        F.array_distinct(F.concat(F.array(own), F.coalesce(syn, F.array().cast("array<string>")))),
        lambda t: F.struct(F.lit(role).alias("role"), t.alias("alternative")),
    )
    rows = catalog.select("item_id", F.explode(F.concat(either("action", "action", F.col("action_syn")), either("object", "object", F.col("object_syn")))).alias("t"))
    rows = rows.select("item_id", "t.role", "t.alternative", F.array_distinct(F.split("t.alternative", " ")).alias("w"))
    return rows.select("item_id", "role", "alternative", F.size("w").alias("need"), F.explode("w").alias("word"))


def recorded_pairs(tickets: DataFrame) -> DataFrame:
    """(name, action, object, action_syn, object_syn, n_tickets): a catalog of the classes action#object that tickets have as truth."""
    part = lambda n: F.split_part("truth", F.lit("#"), F.lit(n))
    none = F.array().cast("array<string>")
    classes = tickets.where("truth like '%#%'").groupBy("truth").agg(F.count(F.lit(1)).alias("n_tickets"))
    return classes.select(
        F.replace("truth", F.lit("#"), F.lit(" ")).alias("name"), part(1).alias("action"), part(2).alias("object"), none.alias("action_syn"), none.alias("object_syn"), "n_tickets"
    )


def expand_catalog(catalog: DataFrame, synonyms: DataFrame) -> DataFrame:
    """catalog with the other names of its actions added from a table (word, other)."""
    more = synonyms.groupBy(F.col("word").alias("s_word")).agg(F.array_sort(F.collect_set("other")).alias("more"))
    out = catalog.join(more, catalog["action"] == F.col("s_word"), "left")
    added = F.coalesce("more", F.array().cast("array<string>"))
    return out.withColumn("action_syn", F.array_distinct(F.concat("action_syn", added))).drop("s_word", "more")


def map_to_catalog(desc: DataFrame, catalog: DataFrame, stems: DataFrame | None = None) -> DataFrame:
    """(desc_id, item_id) for every item whose action and object both occur.

    Words join terms and are counted, so work follows the words that hit, not descriptions times
    items. stems (word, stem), if given, is applied to both sides, so inflected forms match.
    """
    terms = catalog_terms(catalog)
    words = desc.select("desc_id", F.explode(F.array_distinct("words")).alias("word"))
    if stems is not None:
        stem = lambda df: df.join(stems, "word", "left").withColumn("word", F.coalesce("stem", "word")).drop("stem")
        words = stem(words).distinct()
        terms = stem(terms).distinct()
        terms = terms.drop("need").join(terms.groupBy("item_id", "role", "alternative").agg(F.countDistinct("word").cast("int").alias("need")), ["item_id", "role", "alternative"])
    hits = words.join(terms, "word").groupBy("desc_id", "item_id", "role", "alternative", "need").agg(F.count(F.lit(1)).alias("n"))
    whole = hits.where("n = need").groupBy("desc_id", "item_id").agg(
        F.bool_or(F.col("role") == "action").alias("a"), F.bool_or(F.col("role") == "object").alias("o")
    )
    return whole.where("a and o").select("desc_id", "item_id")


def map_to_catalog_loop(desc: DataFrame, catalog: DataFrame) -> DataFrame:
    """The literal double loop: every description against every item. For reference and small catalogs."""
    phrase = lambda t, words: F.size(F.array_except(F.split(t, " "), words)) == 0
    d = desc.select("desc_id", "words")
    c = catalog.select("item_id", F.concat(F.array("action"), "action_syn").alias("acts"), F.concat(F.array("object"), "object_syn").alias("objs"))
    fits = F.exists("acts", lambda t: phrase(t, F.col("words"))) & F.exists("objs", lambda t: phrase(t, F.col("words")))
    return d.join(c, fits).select("desc_id", "item_id")


def catalog_load(mapping: DataFrame, desc: DataFrame, catalog: DataFrame) -> DataFrame:
    """(item_id, name, n_desc, n_tickets) of every item, never-hit ones included."""
    used = mapping.join(desc.select("desc_id", "n_tickets"), "desc_id").groupBy("item_id").agg(
        F.countDistinct("desc_id").alias("n_desc"), F.sum("n_tickets").alias("n_tickets")
    )
    return catalog.select("item_id", "name").join(used, "item_id", "left").fillna(0, ["n_desc", "n_tickets"])


def multi_matches(mapping: DataFrame, catalog: DataFrame, reason: str) -> DataFrame:
    """Descriptions with several items: composite (several pairs) or detailed (several items of one pair)."""
    m = mapping.join(catalog.select("item_id", "action", "object"), "item_id")
    if reason == "composite":
        pairs = m.select("desc_id", "action", "object").distinct().groupBy("desc_id").agg(F.count(F.lit(1)).alias("n"))
        return pairs.where("n > 1").select("desc_id", "n")
    groups = m.groupBy("desc_id", "action", "object").agg(F.countDistinct("item_id").alias("n"))
    return groups.where("n > 1").groupBy("desc_id").agg(F.max("n").alias("n"))


def resolve(mapping: DataFrame, desc: DataFrame, catalog: DataFrame, multi: str = "all") -> DataFrame:
    """all: every pair; first: the least item id; specific: the item with most name words in the text."""
    if multi == "all":
        return mapping
    if multi == "first":
        return mapping.groupBy("desc_id").agg(F.min("item_id").alias("item_id"))
    m = mapping.join(desc.select("desc_id", "words"), "desc_id").join(catalog.select("item_id", "name"), "item_id")
    fit = F.size(F.array_intersect("words", F.split("name", " ")))
    best = m.withColumn("rn", F.row_number().over(W.partitionBy("desc_id").orderBy(fit.desc(), "item_id")))
    return best.where("rn = 1").select("desc_id", "item_id")


def unmapped(desc: DataFrame, mapping: DataFrame) -> DataFrame:
    """Descriptions without an item, which go on to grouping."""
    return desc.join(mapping.select("desc_id").distinct(), "desc_id", "left_anti")
