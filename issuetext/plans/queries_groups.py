"""Queries of graph grouping, labels, normalisation, keywords and n-grams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from issuetext.operators import graph, keywords, labels, ngrams, normalize, similarity
from issuetext.plans import twins
from issuetext.plans.cartridges import REQUEST
from issuetext.plans.frames import Frames
from issuetext.plans.registry import query
from issuetext.sources.feeds import ACTIONS, ADJECTIVES, NOUNS

_SYSTEM = 0.8


@query("cluster_max_clique", "SELECT desc_id, group_id FROM alert_e8_groups")
def _(f: Frames) -> DataFrame:
    return f.cliques("alert", _SYSTEM).select("desc_id", "group_id")


@query("cluster_max_clique_low", "SELECT desc_id, group_id, true AS exact FROM alert_e2_groups")
def _(f: Frames) -> DataFrame:
    return f.cliques("alert", 0.2)


@query("cluster_greedy_clique", "SELECT desc_id, coalesce(group_id, desc_id) AS group_id, group_id IS NULL AS exact FROM alert_desc LEFT JOIN (SELECT * FROM greedy_groups WHERE desc_id IN (SELECT a FROM spread_ends)) USING (desc_id)")
def _(f: Frames) -> DataFrame:
    return graph.clique_groups(f.desc("alert"), f.edges("alert", 0.6), method="greedy")


@query("cluster_components", "SELECT desc_id, group_id FROM alert_e8_comp")
def _(f: Frames) -> DataFrame:
    return graph.component_groups(f.desc("alert"), f.edges("alert", _SYSTEM))


@query("cluster_partition", "SELECT desc_id, group_id FROM spread_groups")
def _(f: Frames) -> DataFrame:
    return graph.partition_groups(f.desc("alert"), f.edges("alert", 0.6))


@query("cluster_min_cut")
def _(f: Frames) -> DataFrame:
    return graph.cut_groups(f.desc("alert"), f.edges("alert", _SYSTEM), 2.0)


@query("cluster_maximal_cliques", "SELECT array_to_string(list_sort(m), ',') AS clique, CAST(len(m) AS BIGINT) AS size FROM alert_e8_maximal WHERE len(m) > 1")
def _(f: Frames) -> DataFrame:
    return graph.maximal_cliques(f.edges("alert", _SYSTEM))


@query("cluster_largest_clique_size", "SELECT c.group_id AS component, CAST(max(len(m)) AS BIGINT) AS size FROM alert_e8_maximal q JOIN alert_e8_comp c ON c.desc_id = q.m[1] GROUP BY c.group_id HAVING max(len(m)) > 1")
def _(f: Frames) -> DataFrame:
    return graph.largest_clique_size(f.edges("alert", _SYSTEM))


@query(
    "cluster_triangles",
    """SELECT desc_id, count(*) AS triangles FROM (SELECT unnest([x.a, x.b, y.b]) AS desc_id FROM alert_e8 x JOIN alert_e8 y ON x.b = y.a JOIN alert_e8 z ON z.a = x.a AND z.b = y.b) GROUP BY desc_id""",
)
def _(f: Frames) -> DataFrame:
    return graph.triangles(f.edges("alert", _SYSTEM))


@query("cluster_degrees", "SELECT desc_id, count(*) AS degree FROM (SELECT unnest([a, b]) AS desc_id FROM alert_e8) GROUP BY desc_id")
def _(f: Frames) -> DataFrame:
    return graph.degrees(f.edges("alert", _SYSTEM))


@query(
    "cluster_single_component_guard",
    """SELECT group_id, members, coalesce(links, 0) AS links, CASE WHEN members > 1 THEN round(2.0 * coalesce(links, 0) / (members * (members - 1)), 6) ELSE 0 END AS density
 FROM (SELECT group_id, count(*) AS members FROM alert_e8_comp GROUP BY group_id) LEFT JOIN (SELECT group_id, count(*) AS links FROM alert_e8 JOIN alert_e8_comp ON desc_id = a GROUP BY group_id) USING (group_id)""",
)
def _(f: Frames) -> DataFrame:
    return graph.component_profile(f.desc("alert"), f.edges("alert", _SYSTEM))


# labels


@query("label_common_words", "SELECT group_id, word, n, size FROM alert_e8_l_common WHERE n = size")
def _(f: Frames) -> DataFrame:
    return labels.common_words(f.cliques("alert", _SYSTEM), f.desc("alert"))


@query("label_mode_position", "SELECT group_id, word, position, round(mean, 6) AS mean FROM alert_e8_l_mode")
def _(f: Frames) -> DataFrame:
    return labels.mode_positions(f.cliques("alert", _SYSTEM), f.desc("alert")).withColumn("mean", F.round("mean", 6))


@query("label_mode_window", "SELECT group_id, word, position FROM alert_e8_l_mode")
def _(f: Frames) -> DataFrame:
    return labels.word_order_windows(f.cliques("alert", _SYSTEM), f.desc("alert"))


@query("label_arrange", "SELECT group_id, label, n_words FROM alert_e8_l_label")
def _(f: Frames) -> DataFrame:
    return labels.group_labels(f.cliques("alert", _SYSTEM), f.desc("alert"))


@query(
    "label_quorum",
    """SELECT s.group_id, string_agg(word, ' ' ORDER BY position, round(mean, 9), word) AS label, count(word) AS n_words FROM alert_e8_l_size s
 LEFT JOIN (SELECT * FROM alert_e8_l_common JOIN alert_e8_l_mode USING (group_id, word) WHERE n >= ceil(size * 0.5 - 1e-9)) c USING (group_id) GROUP BY s.group_id""",
)
def _(f: Frames) -> DataFrame:
    return labels.group_labels(f.cliques("alert", _SYSTEM), f.desc("alert"), min_support=0.5)


@query(
    "label_unordered",
    """SELECT s.group_id, string_agg(word, ' ' ORDER BY word) AS label, count(word) AS n_words FROM alert_e8_l_size s
 LEFT JOIN (SELECT * FROM alert_e8_l_common WHERE n = size) c USING (group_id) GROUP BY s.group_id""",
)
def _(f: Frames) -> DataFrame:
    return labels.group_labels(f.cliques("alert", _SYSTEM), f.desc("alert"), order="alpha")


@query(
    "label_weighted",
    """SELECT group_id, word, p AS position FROM (SELECT group_id, word, p, row_number() OVER (PARTITION BY group_id, word ORDER BY n DESC, p) AS rn
 FROM (SELECT group_id, word, p, sum(n_tickets) AS n FROM alert_e8_l_at GROUP BY ALL)) WHERE rn = 1""",
)
def _(f: Frames) -> DataFrame:
    return labels.mode_positions(f.cliques("alert", _SYSTEM), f.desc("alert"), weight="n_tickets").select("group_id", "word", "position")


# normalisation


@query("norm_stem", f"SELECT DISTINCT w.word, stem FROM (SELECT unnest(words) AS word FROM request_desc) w JOIN ({twins.stems(REQUEST.dictionary | REQUEST.include)}) s USING (word)")
def _(f: Frames) -> DataFrame:
    return normalize.stem_map(normalize.vocabulary(f.desc("request")))


_SPELL = """SELECT word, fixed FROM (SELECT v.word, k.word AS fixed, row_number() OVER (PARTITION BY v.word ORDER BY levenshtein(v.word, k.word), coalesce(f.freq, 0) DESC, k.word) AS rn
 FROM request_vocab v JOIN request_known k ON levenshtein(v.word, k.word) <= 2 AND length(k.word) >= 3 LEFT JOIN request_vocab f ON f.word = k.word
 WHERE v.word NOT IN (SELECT word FROM request_known) AND length(v.word) >= 3) WHERE rn = 1"""


@query("norm_spell", _SPELL)
def _(f: Frames) -> DataFrame:
    return normalize.spell_map(normalize.vocabulary(f.desc("request")), f.words(REQUEST, "known"))


@query("norm_spell_cross", _SPELL)
def _(f: Frames) -> DataFrame:
    return normalize.spell_map_cross(normalize.vocabulary(f.desc("request")), f.words(REQUEST, "known"))


@query(
    "norm_synonyms",
    """SELECT word, canonical FROM (SELECT other AS part, word FROM request_synonyms UNION SELECT other, other FROM request_synonyms) JOIN
 (SELECT part, word AS canonical FROM (SELECT part, s.word, row_number() OVER (PARTITION BY part ORDER BY coalesce(freq, 0) DESC, s.word) AS rn
  FROM (SELECT other AS part, word FROM request_synonyms UNION SELECT other, other FROM request_synonyms) s LEFT JOIN request_vocab USING (word)) WHERE rn = 1) USING (part)""",
)
def _(f: Frames) -> DataFrame:
    return normalize.synonym_map(f.words(REQUEST, "synonyms"), normalize.vocabulary(f.desc("request")))


@query("norm_map", "SELECT word, canonical FROM request_lever3")
def _(f: Frames) -> DataFrame:
    return f.levers


@query("norm_apply", "SELECT desc_id, array_to_string(words, ' ') AS clean FROM request_norm_words")
def _(f: Frames) -> DataFrame:
    return f.normalized().select("desc_id", "clean")


@query("norm_merge", "SELECT clean, CAST(n_tickets AS BIGINT) AS n_tickets, n_merged FROM request_norm")
def _(f: Frames) -> DataFrame:
    return f.norm().select("clean", "n_tickets", "n_merged")


_ABBREV = (("execution", "exec"), ("running", "exec"), ("late", "delay"), ("delayed", "delay"))


@query(
    "norm_abbrev",
    f"""SELECT desc_id, string_agg(coalesce(o, word), ' ' ORDER BY pos) AS clean FROM (SELECT desc_id, unnest(words) AS word, generate_subscripts(words, 1) AS pos FROM alert_desc)
 LEFT JOIN (VALUES {", ".join(f"('{a}', '{b}')" for a, b in _ABBREV)}) AS v(w, o) ON w = word GROUP BY desc_id""",
)
def _(f: Frames) -> DataFrame:
    pairs = f.spark.createDataFrame(list(_ABBREV), "word string, canonical string")
    return normalize.normalize(f.desc("alert"), pairs).select("desc_id", "clean")


@query(
    "norm_ablation",
    """SELECT 'none' AS levers, count(*) AS n FROM request_desc UNION ALL
 SELECT 'stem', count(DISTINCT c) FROM (SELECT string_agg(canonical, ' ' ORDER BY pos) AS c FROM (SELECT desc_id, unnest(words) AS word, generate_subscripts(words, 1) AS pos FROM request_desc) JOIN request_lever1 USING (word) GROUP BY desc_id) UNION ALL
 SELECT 'stem+spell', count(DISTINCT c) FROM (SELECT string_agg(canonical, ' ' ORDER BY pos) AS c FROM (SELECT desc_id, unnest(words) AS word, generate_subscripts(words, 1) AS pos FROM request_desc) JOIN request_lever2 USING (word) GROUP BY desc_id) UNION ALL
 SELECT 'stem+spell+synonym', count(*) FROM request_norm""",
)
def _(f: Frames) -> DataFrame:
    d, out = f.desc("request"), None
    for levers in ((), ("stem",), ("stem", "spell"), normalize.LEVERS):
        if levers:
            words = normalize.composed_map(normalize.vocabulary(d), f.words(REQUEST, "known"), f.words(REQUEST, "synonyms"), levers)
            texts = normalize.normalize(d, words)
        else:
            texts = d
        one = texts.agg(F.countDistinct("clean").alias("n")).select(F.lit("+".join(levers) or "none").alias("levers"), "n")
        out = one if out is None else out.unionByName(one)
    return out


# keywords


@query("kw_frequency", "SELECT word, freq FROM req_freq")
def _(f: Frames) -> DataFrame:
    return keywords.word_frequency(f.norm())


@query("kw_frequency_occurrences", "SELECT word, count(*) AS freq FROM (SELECT unnest(words) AS word FROM first_line_desc) GROUP BY word")
def _(f: Frames) -> DataFrame:
    return keywords.word_frequency(f.desc("first_line"), "occ")


@query("kw_frequency_tickets", "SELECT word, CAST(sum(n_tickets) AS BIGINT) AS freq FROM req_set GROUP BY word")
def _(f: Frames) -> DataFrame:
    return keywords.word_frequency(f.norm(), "ticket")


@query("kw_pos_filter", "SELECT word, freq FROM req_rank")
def _(f: Frames) -> DataFrame:
    return keywords.content_words(keywords.word_frequency(f.norm()))


_LEXICON = [(w + end, "verb") for words in ACTIONS.values() for w in words for end in ("", "ed", "ing")]
_LEXICON += [(w, "noun") for w in NOUNS] + [(w, "adjective") for w in ADJECTIVES] + [("please", "interjection"), ("the", "determiner")]


@query("kw_pos_lexicon", f"SELECT word, freq FROM reqraw_freq WHERE word IN ({twins.quoted(sorted({w for w, pos in _LEXICON if pos in ('verb', 'noun', 'adjective')}))})")
def _(f: Frames) -> DataFrame:
    """Keywords by part of speech from a lexicon table."""
    return keywords.content_words(keywords.word_frequency(f.desc("request")), f.spark.createDataFrame(_LEXICON, "word string, pos string"))


@query("kw_top_k", "SELECT word, freq FROM req_rank WHERE rank <= 15")
def _(f: Frames) -> DataFrame:
    return keywords.top_keywords(keywords.content_words(keywords.word_frequency(f.norm())))


@query(
    "kw_tfidf",
    """SELECT word, round(tf * ln(n * 1.0 / freq), 6) AS freq FROM (SELECT word, count(*) AS tf FROM (SELECT unnest(words) AS word FROM first_line_desc) GROUP BY word)
 JOIN first_line_freq USING (word), (SELECT count(*) AS n FROM first_line_desc) ORDER BY 2 DESC, word LIMIT 15""",
)
def _(f: Frames) -> DataFrame:
    return keywords.top_keywords(keywords.tfidf(f.desc("first_line")))


@query("kw_tag", "SELECT word, desc_id FROM req_tags")
def _(f: Frames) -> DataFrame:
    return f.tags("req")


_KS = (5, 10, 15, 30, 50, 100)


def _coverage(name: str, desc: str) -> str:
    return f"""SELECT CAST(k AS BIGINT) AS k, count(*) AS n_desc, CAST(sum(n_tickets) AS BIGINT) AS n_tickets
 FROM (SELECT desc_id, any_value(n_tickets) AS n_tickets, min(rank) AS best FROM {name}_set JOIN {name}_rank USING (word) GROUP BY desc_id)
 JOIN (SELECT unnest([{", ".join(map(str, _KS))}]) AS k) ON best <= k GROUP BY k"""


@query("kw_coverage", _coverage("first_line", "first_line_desc"))
def _(f: Frames) -> DataFrame:
    return keywords.keyword_coverage(f.desc("first_line"), f.ranks("first_line"), _KS)


@query("kw_heavy_hitters", "SELECT word, freq FROM (SELECT word, freq FROM first_line_freq ORDER BY freq DESC, word LIMIT 15)")
def _(f: Frames) -> DataFrame:
    return keywords.approx_keywords(f.desc("first_line"))


# n-grams

_TEXT = "array_to_string(gram, ' ')"


@query("ngram_level1", f"SELECT {_TEXT} AS gram, count(*) AS size FROM req_g1 GROUP BY gram")
def _(f: Frames) -> DataFrame:
    return ngrams.ngram_groups(ngrams.seed(f.tags("req"))).select("gram", "size")


@query("ngram_extend", "SELECT DISTINCT desc_id, array_to_string(nxt, ' ') AS gram FROM req_b2")
def _(f: Frames) -> DataFrame:
    step = ngrams.extend(ngrams.seed(f.tags("req")), ngrams.content_sets(f.norm()))
    return step.where("grown").select("desc_id", F.array_join("gram", " ").alias("gram")).distinct()


@query("ngram_build", f"SELECT desc_id, {_TEXT} AS gram FROM req_grams")
def _(f: Frames) -> DataFrame:
    return f.grams("req").select("desc_id", F.array_join("gram", " ").alias("gram"))


@query("ngram_build_prose", f"SELECT desc_id, {_TEXT} AS gram FROM first_line_grams")
def _(f: Frames) -> DataFrame:
    return f.grams("first_line").select("desc_id", F.array_join("gram", " ").alias("gram"))


@query(
    "ngram_contiguous",
    """SELECT DISTINCT desc_id, gram, CAST(len(string_split(gram, ' ')) AS BIGINT) AS n FROM (SELECT desc_id, unnest(flatten(list_transform([1, 2, 3, 4],
 lambda n: list_transform(range(1, len(words) - n + 2), lambda i: array_to_string(words[i:i + n - 1], ' '))))) AS gram FROM req_src)
 WHERE list_has_any(string_split(gram, ' '), (SELECT list(word) FROM req_rank WHERE rank <= 15))""".replace("req_src", "request_norm"),
)
def _(f: Frames) -> DataFrame:
    return ngrams.contiguous_ngrams(f.norm(), f.ranks("req").where("rank <= 15"))


@query("ngram_assign_all", f"SELECT d.clean, {_TEXT} AS gram FROM req_grams JOIN request_norm d USING (desc_id)")
def _(f: Frames) -> DataFrame:
    return f.grams("req").join(f.norm().select("desc_id", "clean"), "desc_id").select("clean", F.array_join("gram", " ").alias("gram"))


@query("ngram_assign_best", f"SELECT desc_id, {_TEXT} AS gram FROM req_best")
def _(f: Frames) -> DataFrame:
    return ngrams.assign_best(f.grams("req")).select("desc_id", F.array_join("gram", " ").alias("gram"))


@query("ngram_label", "SELECT gram, label FROM req_labels")
def _(f: Frames) -> DataFrame:
    return ngrams.gram_labels(f.grams("req"), f.norm())


@query("ngram_groups", f"SELECT {_TEXT} AS gram, CAST(len(gram) AS BIGINT) AS n_words, size FROM req_sizes")
def _(f: Frames) -> DataFrame:
    return ngrams.ngram_groups(f.grams("req"))


@query("ngram_by_length", "SELECT CAST(len(gram) AS BIGINT) AS n_words, count(*) AS n_groups FROM req_sizes GROUP BY 1")
def _(f: Frames) -> DataFrame:
    return ngrams.ngram_groups(f.grams("req")).groupBy("n_words").agg(F.count(F.lit(1)).alias("n_groups"))


@query("ngram_frequent_sets")
def _(f: Frames) -> DataFrame:
    return ngrams.frequent_sets(f.norm())


@query("sim_jaccard_edges", "SELECT a, b FROM alert_pairs WHERE 7 * common >= 3 * (x + y - common)")
def _(f: Frames) -> DataFrame:
    return similarity.threshold_edges(similarity.sharing_pairs(f.desc("alert"), "jaccard"), 3 / 7, name="jaccard").select("a", "b")
