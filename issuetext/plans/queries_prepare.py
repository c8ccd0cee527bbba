"""Queries of preparation, catalog mapping and similarity."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from issuetext.operators import catalog, prepare, similarity
from issuetext.plans import twins
from issuetext.plans.cartridges import ALERT, REQUEST, Cartridge
from issuetext.plans.frames import Frames
from issuetext.plans.registry import query


def long(column: str):
    return F.col(column).cast("long").alias(column)


_SPACE = "list_filter(regexp_split_to_array(lower(description), '\\s+'), lambda t: t <> '')"


@query("prep_space_tokens", f"SELECT ticket_id, CAST(pos - 1 AS BIGINT) AS pos, token FROM (SELECT ticket_id, unnest(w) AS token, generate_subscripts(w, 1) AS pos FROM (SELECT ticket_id, {_SPACE} AS w FROM alert))")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").select("ticket_id", F.posexplode(prepare.space_tokens(F.col("description"))).alias("pos", "token")).select("ticket_id", long("pos"), "token")


def _parts(c: Cartridge, feed: str) -> str:
    return f"SELECT ticket_id, array_to_string({twins.parts('description', c)}, ' ') AS parts FROM {feed}"


def _spark_parts(f: Frames, feed: str, c: Cartridge) -> DataFrame:
    parts = prepare.split_specials(prepare.space_tokens(F.col("description")), c)
    return f.feed(feed).select("ticket_id", F.array_join(parts, " ").alias("parts"))


@query("prep_special_split", _parts(ALERT, "alert"))
def _(f: Frames) -> DataFrame:
    return _spark_parts(f, "alert", ALERT)


_WORDS_ONLY = Cartridge("include words", include=ALERT.include)
_PATTERNS_ONLY = Cartridge("include patterns", include_patterns=ALERT.include_patterns)


def _kept(c: Cartridge, feed: str) -> str:
    return f"SELECT ticket_id, array_to_string(list_filter({twins.parts('description', c)}, lambda p: {twins.kept(c)}), ' ') AS clean FROM {feed}"


def _spark_kept(f: Frames, feed: str, c: Cartridge) -> DataFrame:
    return f.feed(feed).select("ticket_id", F.array_join(prepare.clean_words(F.col("description"), c), " ").alias("clean"))


@query("prep_include_words", _kept(_WORDS_ONLY, "alert"))
def _(f: Frames) -> DataFrame:
    return _spark_kept(f, "alert", _WORDS_ONLY)


@query("prep_include_patterns", _kept(_PATTERNS_ONLY, "alert"))
def _(f: Frames) -> DataFrame:
    return _spark_kept(f, "alert", _PATTERNS_ONLY)


_GLUE = Cartridge("text patterns", include=frozenset({"working"}), text_patterns=("since * @ 10.*",))


@query(
    "prep_text_patterns",
    "SELECT ticket_id, array_to_string(list_filter(" + twins.parts(r"regexp_replace(description, '(?i)(since)\s*(\S*)\s*(@)\s*(10\.\S*)', '\1\2\3\4', 'g')", _GLUE) + f", lambda p: {twins.kept(_GLUE)}), ' ') AS clean FROM request",
)
def _(f: Frames) -> DataFrame:
    return _spark_kept(f, "request", _GLUE)


_MARKS = f"""(SELECT ticket_id, CAST(pos - 1 AS BIGINT) AS pos, token, token IN ({twins.quoted(sorted(ALERT.dictionary))}) AS in_dictionary,
 {twins.included("token", ALERT)} AS in_include, token IN ({twins.quoted(sorted(ALERT.exclude))}) AS in_exclude
 FROM (SELECT ticket_id, unnest(w) AS token, generate_subscripts(w, 1) AS pos FROM (SELECT ticket_id, {twins.parts("description", ALERT)} AS w FROM alert)))"""


@query("prep_dictionary_mark", f"SELECT * FROM {_MARKS}")
def _(f: Frames) -> DataFrame:
    return prepare.marked_tokens(f.feed("alert"), ALERT)


@query("prep_nondictionary", f"SELECT DISTINCT token FROM {_MARKS} WHERE in_exclude OR NOT (in_dictionary OR in_include)")
def _(f: Frames) -> DataFrame:
    return prepare.removal_words(f.feed("alert"), ALERT)


_EXCLUDED = Cartridge("exclude only", dictionary=ALERT.dictionary, include=ALERT.include | {"home"}, exclude=ALERT.exclude)


@query("prep_exclude", _kept(_EXCLUDED, "alert"))
def _(f: Frames) -> DataFrame:
    return _spark_kept(f, "alert", _EXCLUDED)


@query("prep_clean", "SELECT ticket_id, clean, CAST(n_words AS BIGINT) AS n_words, hit_include, hit_exclude FROM alert_prep")
def _(f: Frames) -> DataFrame:
    return f.prep("alert").select("ticket_id", "clean", long("n_words"), "hit_include", "hit_exclude")


@query("prep_clean_request", "SELECT ticket_id, clean, CAST(n_words AS BIGINT) AS n_words, hit_include, hit_exclude FROM request_prep")
def _(f: Frames) -> DataFrame:
    return f.prep("request").select("ticket_id", "clean", long("n_words"), "hit_include", "hit_exclude")


@query("prep_clean_by_dictionary", "SELECT ticket_id, clean, CAST(n_words AS BIGINT) AS n_words FROM first_line_prep")
def _(f: Frames) -> DataFrame:
    return f.prep("first_line").select("ticket_id", "clean", long("n_words"))


@query("prep_distinct", "SELECT desc_id, clean, n_tickets FROM alert_desc")
def prep_distinct(f: Frames) -> DataFrame:
    return prepare.distinct_descriptions(f.prep("alert")).select("desc_id", "clean", "n_tickets")


@query("prep_uninformative", "SELECT ticket_id, description FROM alert_prep WHERE n_words = 0")
def _(f: Frames) -> DataFrame:
    return prepare.uninformative(f.prep("alert")).select("ticket_id", "description")


@query("prep_dictionary_df", "SELECT word, n_tickets FROM first_line_dict")
def _(f: Frames) -> DataFrame:
    return f.dictionary("first_line")


@query("prep_candidate_terms", f"SELECT token, count(*) AS n FROM {_MARKS} WHERE NOT in_dictionary AND NOT in_include AND regexp_matches(token, '\\p{{L}}') GROUP BY token ORDER BY n DESC, token LIMIT 20")
def _(f: Frames) -> DataFrame:
    return prepare.suggest_include(f.feed("alert"), ALERT, 20)


@query(
    "prep_candidate_excludes",
    f"""SELECT word, n, n_inside FROM (SELECT word, count(*) AS n, count(*) FILTER (inside) AS n_inside FROM
 (SELECT regexp_matches(rtrim(token, '.,;:!?'), '{twins.SPECIALS}') AS inside, unnest(regexp_split_to_array(token, '{twins.SPECIALS}')) AS word
  FROM (SELECT unnest({_SPACE}) AS token FROM alert)) WHERE word IN ({twins.quoted(sorted(ALERT.dictionary))}) GROUP BY word) WHERE n_inside > 0.5 * n""",
)
def _(f: Frames) -> DataFrame:
    return prepare.suggest_exclude(f.feed("alert"), ALERT)


@query("prep_case_fold", f"SELECT ticket_id, array_to_string(list_filter({twins.parts('description', ALERT, fold=False)}, lambda p: {twins.kept(ALERT, 'lower(p)')}), ' ') AS clean FROM alert")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").select("ticket_id", F.array_join(prepare.clean_words(F.col("description"), ALERT, fold=False), " ").alias("clean"))


def _found(regex: str) -> str:
    return f"array_to_string(regexp_extract_all(description, '{regex}'), ' ')"


@query(
    "prep_noise_split",
    f"""SELECT ticket_id, {_found("[0-9]{4}-[0-9]{2}-[0-9]{2} [0-9]{2}:[0-9]{2}:[0-9]{2}")} AS times, {_found("[0-9]+\\.[0-9]+\\.[0-9]+\\.[0-9]+")} AS addresses,
 {_found("[0-9]+%")} AS percents, {_found("[A-Za-z]+-[0-9]+")} AS "references" FROM alert""",
)
def _(f: Frames) -> DataFrame:
    return prepare.extract_details(f.feed("alert"))


_PLAIN = Cartridge("dictionary only", dictionary=ALERT.dictionary)


@query("prep_dictionary_only", _kept(_PLAIN, "alert"))
def _(f: Frames) -> DataFrame:
    return _spark_kept(f, "alert", _PLAIN)


_BOTH = Cartridge.merge(ALERT, REQUEST)


@query("prep_cartridge_merge", _kept(_BOTH, "alert") + " UNION ALL " + _kept(_BOTH, "request"))
def _(f: Frames) -> DataFrame:
    return _spark_kept(f, "alert", _BOTH).unionByName(_spark_kept(f, "request", _BOTH))


# catalog mapping


@query("catalog_match", "SELECT desc_id, item_id FROM alert_map")
def _(f: Frames) -> DataFrame:
    return catalog.map_to_catalog(f.desc("alert"), f.catalog("alert"))


@query("catalog_nested_loop", "SELECT desc_id, item_id FROM alert_map")
def _(f: Frames) -> DataFrame:
    return catalog.map_to_catalog_loop(f.desc("alert"), f.catalog("alert"))


@query(
    "catalog_synonyms",
    """SELECT name, array_to_string(list_sort(acts), ',') AS actions, n_tickets FROM (SELECT name, list(DISTINCT w) AS acts, max(n_tickets) AS n_tickets FROM
 (SELECT name, action AS w, n_tickets FROM recorded_pairs UNION ALL SELECT name, word, n_tickets FROM recorded_pairs JOIN request_synonyms ON action = other) GROUP BY name)""",
)
def _(f: Frames) -> DataFrame:
    """A catalog of the pairs recorded with the requests, its actions expanded."""
    synonyms = f.words(REQUEST, "synonyms").select(F.col("other").alias("word"), F.col("word").alias("other"))
    out = catalog.expand_catalog(catalog.recorded_pairs(f.feed("request")), synonyms)
    return out.select("name", F.array_join(F.sort_array(F.array_distinct(F.concat(F.array("action"), "action_syn"))), ",").alias("actions"), "n_tickets")


@query("catalog_inflected", "SELECT desc_id, item_id FROM request_map")
def _(f: Frames) -> DataFrame:
    return f.mapping("request")


@query(
    "catalog_one_to_many_desc",
    """SELECT c.item_id, c.name, CAST(count(DISTINCT m.desc_id) AS BIGINT) AS n_desc, CAST(coalesce(sum(n_tickets), 0) AS BIGINT) AS n_tickets
 FROM alert_catalog c LEFT JOIN alert_map m USING (item_id) LEFT JOIN alert_desc d USING (desc_id) GROUP BY c.item_id, c.name""",
)
def _(f: Frames) -> DataFrame:
    return catalog.catalog_load(f.mapping("alert"), f.desc("alert"), f.catalog("alert"))


@query("catalog_composite", "SELECT desc_id, count(DISTINCT (action, object)) AS n FROM alert_map JOIN alert_catalog USING (item_id) GROUP BY desc_id HAVING n > 1")
def _(f: Frames) -> DataFrame:
    return catalog.multi_matches(f.mapping("alert"), f.catalog("alert"), "composite")


@query("catalog_too_detailed", "SELECT desc_id, max(n) AS n FROM (SELECT desc_id, action, object, count(*) AS n FROM alert_map JOIN alert_catalog USING (item_id) GROUP BY ALL HAVING n > 1) GROUP BY desc_id")
def _(f: Frames) -> DataFrame:
    return catalog.multi_matches(f.mapping("alert"), f.catalog("alert"), "detailed")


@query(
    "catalog_resolve",
    """SELECT desc_id, item_id FROM (SELECT desc_id, item_id, row_number() OVER (PARTITION BY desc_id ORDER BY
 len(list_filter(list_distinct(words), lambda w: list_contains(string_split(name, ' '), w))) DESC, item_id) AS rn
 FROM alert_map JOIN alert_desc USING (desc_id) JOIN alert_catalog USING (item_id)) WHERE rn = 1""",
)
def _(f: Frames) -> DataFrame:
    return catalog.resolve(f.mapping("alert"), f.desc("alert"), f.catalog("alert"), "specific")


@query("catalog_resolve_first", "SELECT desc_id, min(item_id) AS item_id FROM alert_map GROUP BY desc_id")
def _(f: Frames) -> DataFrame:
    return catalog.resolve(f.mapping("alert"), f.desc("alert"), f.catalog("alert"), "first")


@query("catalog_remainder", "SELECT desc_id, clean, n_tickets FROM alert_rest")
def _(f: Frames) -> DataFrame:
    return f.rest("alert").select("desc_id", "clean", "n_tickets")


@query("catalog_phrase_object", "SELECT desc_id, item_id FROM alert_map JOIN alert_catalog USING (item_id) WHERE object LIKE '% %'")
def _(f: Frames) -> DataFrame:
    return catalog.map_to_catalog(f.desc("alert"), f.catalog("alert").where("object like '% %'"))


# similarity


def _six(c: str):
    return F.round(c, 6).alias(c)


@query("sim_dice_pairs", "SELECT a, b, common, round(dice, 6) AS dice FROM alert_pairs")
def _(f: Frames) -> DataFrame:
    return similarity.sharing_pairs(f.desc("alert")).select("a", "b", "common", _six("dice"))


@query(
    "sim_dice_all_pairs",
    """SELECT l.desc_id AS a, r.desc_id AS b, coalesce(common, 0) AS common, round(coalesce(dice, 0), 6) AS dice
 FROM alert_desc l JOIN alert_desc r ON l.desc_id < r.desc_id LEFT JOIN alert_pairs p ON p.a = l.desc_id AND p.b = r.desc_id""",
)
def _(f: Frames) -> DataFrame:
    return similarity.all_pairs(f.desc("alert")).select("a", "b", "common", _six("dice"))


@query("sim_dice_join", "SELECT a, b, common, round(dice, 6) AS dice FROM short_line_pairs WHERE 2 * common * 5 >= 3 * (x + y)")
def _(f: Frames) -> DataFrame:
    return similarity.dice_join(f.desc("short_line"), 0.6).select("a", "b", "common", _six("dice"))


@query("sim_dice_join_salted", "SELECT a, b, common, round(dice, 6) AS dice FROM short_line_pairs WHERE 2 * common * 5 >= 2 * (x + y)")
def _(f: Frames) -> DataFrame:
    return similarity.dice_join(f.desc("short_line"), 0.4, hot=20).select("a", "b", "common", _six("dice"))


@query("sim_jaccard_pairs", "SELECT a, b, common, round(common * 1.0 / (x + y - common), 6) AS jaccard FROM alert_pairs")
def _(f: Frames) -> DataFrame:
    return similarity.sharing_pairs(f.desc("alert"), "jaccard").select("a", "b", "common", _six("jaccard"))


@query("sim_overlap_pairs", "SELECT a, b, common, round(common * 1.0 / least(x, y), 6) AS overlap FROM alert_pairs")
def _(f: Frames) -> DataFrame:
    return similarity.sharing_pairs(f.desc("alert"), "overlap").select("a", "b", "common", _six("overlap"))


@query("sim_cosine_pairs", "SELECT a, b, common, round(common / sqrt(x * y), 6) AS cosine FROM alert_pairs")
def _(f: Frames) -> DataFrame:
    return similarity.sharing_pairs(f.desc("alert"), "cosine").select("a", "b", "common", _six("cosine"))


@query("sim_threshold_edges", "SELECT a, b FROM alert_pairs WHERE 2 * common * 5 >= 3 * (x + y)")
def _(f: Frames) -> DataFrame:
    return similarity.threshold_edges(similarity.sharing_pairs(f.desc("alert")), 0.6).select("a", "b")


@query("sim_threshold_exclusive", "SELECT a, b FROM alert_pairs WHERE 2 * common * 5 > 4 * (x + y)")
def _(f: Frames) -> DataFrame:
    return similarity.threshold_edges(similarity.sharing_pairs(f.desc("alert")), 0.8, inclusive=False).select("a", "b")


@query("sim_threshold_median", "SELECT round(quantile_cont(dice, 0.5), 6) AS threshold FROM first_line_pairs")
def _(f: Frames) -> DataFrame:
    return similarity.auto_threshold(similarity.sharing_counts(f.desc("first_line")), "median", weight="n").select(_six("threshold"))


@query("sim_threshold_mean_std", "SELECT round(avg(dice) + stddev_pop(dice), 6) AS threshold FROM first_line_pairs")
def _(f: Frames) -> DataFrame:
    return similarity.auto_threshold(similarity.sharing_counts(f.desc("first_line")), "mean_std", weight="n").select(_six("threshold"))


@query(
    "sim_threshold_mean_std_all",
    """SELECT round(m + 2 * sqrt(q - m * m), 6) AS threshold FROM (SELECT sum(dice) / n AS m, sum(dice * dice) / n AS q
 FROM first_line_pairs, (SELECT count(*) * (count(*) - 1) / 2 AS n FROM first_line_desc) GROUP BY n)""",
)
def _(f: Frames) -> DataFrame:
    d = f.desc("first_line")
    return similarity.auto_threshold(similarity.sharing_counts(d), "mean_std", 2.0, d.count(), weight="n").select(_six("threshold"))


@query("sim_minhash_lsh")
def _(f: Frames) -> DataFrame:
    return similarity.approx_pairs(f.desc("short_line"), 0.8).select("a", "b", "common", _six("dice"))


@query("sim_distribution", "SELECT CAST(least(floor(dice * 10 + 1e-9), 9) AS BIGINT) AS bin, count(*) AS n FROM first_line_pairs GROUP BY 1")
def _(f: Frames) -> DataFrame:
    return similarity.similarity_histogram(similarity.sharing_counts(f.desc("first_line")), weight="n")


