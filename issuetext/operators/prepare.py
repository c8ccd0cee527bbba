"""Data preparation: from raw descriptions to cleaned descriptions.

A whitespace token that the include list holds (or whose pattern it matches) is kept whole; any
other is split at special characters. A part stays if the dictionary or the include list has it and
the exclude list does not: exclude goes before include. The order of words is kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from issuetext.plans.cartridges import Cartridge, text_regex

SPECIALS = r"[^\p{L}\p{N}_]+"
TRAILING = ".,;:!?"


def protect_text_patterns(text: Column, cartridge: Cartridge) -> Column:
    """Glue what a pattern with blanks matches into one token."""
    for pattern in cartridge.text_patterns:
        regex, groups = text_regex(pattern)
        text = F.regexp_replace(text, f"(?i){regex}", "".join(f"${g + 1}" for g in range(groups)))
    return text


def space_tokens(text: Column, fold: bool = True) -> Column:
    """Whitespace tokens in order, lower-cased unless fold is False."""
    return F.filter(F.split(F.lower(text) if fold else text, r"\s+"), lambda t: t != "")


def is_included(token: Column, cartridge: Cartridge) -> Column:
    return F.lower(token).rlike(f"^(?:{cartridge.include_regex()})$")


def split_specials(tokens: Column, cartridge: Cartridge) -> Column:
    """Tokens that are not included, cut at special characters; included ones without trailing marks."""
    bare = lambda t: F.rtrim(t, F.lit(TRAILING))
    parts = F.transform(tokens, lambda t: F.when(is_included(bare(t), cartridge), F.array(bare(t))).otherwise(F.split(t, SPECIALS)))
    return F.filter(F.flatten(parts), lambda p: p != "")


def is_kept(part: Column, cartridge: Cartridge) -> Column:
    low = F.lower(part)
    known = low.isin(sorted(cartridge.dictionary)) if cartridge.dictionary else F.lit(False)
    kept = known | is_included(part, cartridge)
    return kept & ~low.isin(sorted(cartridge.exclude)) if cartridge.exclude else kept


def is_plain(cartridge: Cartridge) -> bool:
    """Whether includes are words without special characters, so that protecting them from being cut changes nothing."""
    whole = all(c.isalnum() or c == "_" for w in cartridge.include for c in w)
    return whole and not cartridge.include_patterns and not cartridge.text_patterns


def clean_words(text: Column, cartridge: Cartridge, fold: bool = True) -> Column:
    """Words of the cleaned description, in order; an empty array for null."""
    parts = split_specials(space_tokens(protect_text_patterns(F.coalesce(text, F.lit("")), cartridge), fold), cartridge)
    return F.filter(parts, lambda p: is_kept(p, cartridge))


def clean_descriptions(tickets: DataFrame, cartridge: Cartridge) -> DataFrame:
    """tickets + words, clean, n_words, hit_include, hit_exclude.

    Word lists of a cartridge are plan constants; a dictionary too large for that goes through
    clean_by_dictionary().
    """
    text = F.coalesce("description", F.lit(""))
    inside = lambda p, words: p.isin(sorted(words)) if words else F.lit(False)
    if is_plain(cartridge):  # one cut of the whole text, one look into one set for every part
        parts = F.split(F.lower(text), SPECIALS)
        keep = lambda p: inside(p, (cartridge.dictionary | cartridge.include) - cartridge.exclude - {""})
        hit = lambda p: inside(p, cartridge.include)
    else:
        parts = split_specials(space_tokens(protect_text_patterns(text, cartridge)), cartridge)
        keep, hit = (lambda p: is_kept(p, cartridge)), (lambda p: is_included(p, cartridge))
    out = tickets.withColumn("__parts", parts).withColumn("words", F.filter("__parts", keep))
    return out.withColumns({
        "clean": F.concat_ws(" ", "words"),
        "n_words": F.size("words"),
        "hit_include": F.exists("words", hit),
        "hit_exclude": F.exists("__parts", lambda p: inside(p, cartridge.exclude)),
    }).drop("__parts")


def clean_by_dictionary(tickets: DataFrame, dictionary: DataFrame, exclude: tuple[str, ...] = ()) -> DataFrame:
    """The same with the dictionary as a table (word): tokens are exploded, joined and put in order again.

    Spark broadcasts the dictionary only if its files are small enough; else it joins by shuffle.
    """
    tokens = tickets.select("ticket_id", F.posexplode(F.filter(F.split(F.lower("description"), SPECIALS), lambda p: p != "")).alias("at", "word"))
    known = tokens.join(dictionary.select("word").distinct(), "word")
    if exclude:
        known = known.where(~F.col("word").isin(*exclude))
    words = known.groupBy("ticket_id").agg(F.array_sort(F.collect_list(F.struct("at", "word"))).alias("w"))
    out = tickets.join(words, "ticket_id", "left").withColumn("words", F.coalesce(F.transform("w", lambda x: x["word"]), F.array().cast("array<string>")))
    return out.withColumns({"clean": F.concat_ws(" ", "words"), "n_words": F.size("words")}).drop("w")


def text_id(clean: Column) -> Column:
    """60 bits of MD5 as a BIGINT: an id that needs no ordering of all rows and is the same everywhere."""
    return F.conv(F.substring(F.md5(clean), 1, 15), 16, 10).cast("long")


def distinct_descriptions(prepared: DataFrame, tickets: str | None = None) -> DataFrame:
    """(desc_id, clean, words, n_tickets) of non-empty cleaned descriptions: one shuffle, collapsed map-side.

    tickets names a column of how many tickets a row stands for; without it a row is a ticket.
    """
    number = F.sum(tickets) if tickets else F.count(F.lit(1))
    counts = prepared.where("clean <> ''").groupBy("clean").agg(number.alias("n_tickets"))
    return counts.select(text_id(F.col("clean")).alias("desc_id"), "clean", F.split("clean", " ").alias("words"), "n_tickets")


def check_ids(desc: DataFrame) -> None:
    """Raise an error if two cleaned descriptions share a desc_id: 60 bits may collide, and every join is on them.

    One aggregation over ids alone; desc should be a written table.
    """
    twice = desc.groupBy("desc_id").count().where("count > 1").limit(1).collect()
    if twice:
        raise ValueError(f"two cleaned descriptions share the id {twice[0]['desc_id']}")


def uninformative(prepared: DataFrame) -> DataFrame:
    """Tickets with nothing left after cleaning."""
    return prepared.where("n_words = 0")


def dictionary_from(tickets: DataFrame, least: int) -> DataFrame:
    """(word, n_tickets): words in at least `least` reports, for prose that no printed dictionary covers."""
    words = F.explode(F.array_distinct(F.filter(F.split(F.lower("description"), SPECIALS), lambda p: p != "")))
    return tickets.select(words.alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n_tickets")).where(F.col("n_tickets") >= least)


def marked_tokens(tickets: DataFrame, cartridge: Cartridge) -> DataFrame:
    """(ticket_id, pos, token, in_dictionary, in_include, in_exclude) of every part."""
    parts = split_specials(space_tokens(protect_text_patterns(F.col("description"), cartridge)), cartridge)
    t = tickets.select("ticket_id", F.posexplode(parts).alias("pos", "token"))
    return t.select(
        "ticket_id",
        F.col("pos").cast("long").alias("pos"),
        "token",
        F.col("token").isin(sorted(cartridge.dictionary)).alias("in_dictionary"),
        is_included(F.col("token"), cartridge).alias("in_include"),
        F.col("token").isin(sorted(cartridge.exclude)).alias("in_exclude"),
    )


def removal_words(tickets: DataFrame, cartridge: Cartridge) -> DataFrame:
    """(token): the vocabulary that cleaning removes, (words outside dictionary and include) and exclude."""
    t = marked_tokens(tickets, cartridge)
    return t.where("in_exclude or not (in_dictionary or in_include)").select("token").distinct()


def suggest_include(tickets: DataFrame, cartridge: Cartridge, k: int) -> DataFrame:
    """(token, n): the k most frequent tokens with a letter that neither list knows."""
    t = marked_tokens(tickets, cartridge).where("not in_dictionary and not in_include").where(F.col("token").rlike(r"\p{L}"))
    return t.groupBy("token").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "token").limit(k)


def suggest_exclude(tickets: DataFrame, cartridge: Cartridge, share: float = 0.5) -> DataFrame:
    """(word, n, n_inside): dictionary words that occur mostly inside tokens with special characters."""
    t = tickets.select(F.explode(space_tokens(F.col("description"))).alias("token"))
    bare = F.rtrim(F.col("token"), F.lit(TRAILING))
    t = t.select(bare.rlike(SPECIALS).alias("inside"), F.explode(F.split("token", SPECIALS)).alias("word"))
    t = t.where(F.col("word").isin(sorted(cartridge.dictionary)))
    counts = t.groupBy("word").agg(F.count(F.lit(1)).alias("n"), F.count_if("inside").alias("n_inside"))
    return counts.where(F.col("n_inside") > share * F.col("n"))


def extract_details(tickets: DataFrame) -> DataFrame:
    """(ticket_id, times, addresses, percents, numbers): what cleaning drops, kept aside as joined text."""
    found = lambda regex: F.concat_ws(" ", F.regexp_extract_all("description", F.lit(regex), F.lit(0)))
    return tickets.select(
        "ticket_id",
        found(r"[0-9]{4}-[0-9]{2}-[0-9]{2} [0-9]{2}:[0-9]{2}:[0-9]{2}").alias("times"),
        found(r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+").alias("addresses"),
        found(r"[0-9]+%").alias("percents"),
        found(r"[A-Za-z]+-[0-9]+").alias("references"),
    )
