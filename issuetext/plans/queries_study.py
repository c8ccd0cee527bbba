"""Queries of pipelines, baselines, measures and experiment workloads."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from issuetext.operators import baselines, catalog, graph, keywords, labels, measures, ngrams, normalize, prepare, similarity
from issuetext.plans import pipeline, twins
from issuetext.plans.cartridges import ALERT, CARTRIDGES, REQUEST
from issuetext.plans.frames import Frames
from issuetext.plans.registry import query
from issuetext.plans.storage import settled, written

_ISSUE = ("ticket_id", "issue", "route", "group_key")


def stacked(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


# pipelines


@query("issue_system", "SELECT ticket_id, issue, route, group_key FROM alert_cluster_issues")
def _(f: Frames) -> DataFrame:
    routed = pipeline.clique_issues(f.desc("alert"), f.cliques("alert", 0.8))
    return pipeline.attach(f.prep("alert"), routed).select(*_ISSUE)


@query("pipeline_system", "SELECT ticket_id, issue, route, group_key FROM alert_issues")
def _(f: Frames) -> DataFrame:
    return f.system_issues().select(*_ISSUE)


@query("issue_user", "SELECT ticket_id, issue, route, group_key FROM request_gram_issues")
def _(f: Frames) -> DataFrame:
    return f.gram_issues().select(*_ISSUE)


@query("pipeline_user", "SELECT ticket_id, issue, route, group_key FROM request_issues")
def _(f: Frames) -> DataFrame:
    return f.user_issues().select(*_ISSUE)


@query("pipeline_mixed", "SELECT ticket_id, kind, issue, route FROM alert_issues UNION ALL SELECT ticket_id, kind, issue, route FROM request_issues")
def _(f: Frames) -> DataFrame:
    """Both kinds of tickets in one table, routed by kind."""
    tickets = f.feed("alert").unionByName(f.feed("request"))
    return pipeline.Engine(f.spark, ALERT, REQUEST).run(tickets, 0.8).select("ticket_id", "kind", "issue", "route")


@query(
    "pipeline_funnel",
    """SELECT step, CAST(n AS BIGINT) AS n FROM (SELECT 'tickets' AS step, count(*) AS n FROM alert UNION ALL SELECT 'cleaned', count(*) FROM alert_prep WHERE clean <> ''
 UNION ALL SELECT 'distinct', count(*) FROM alert_desc UNION ALL SELECT 'mapped', count(DISTINCT desc_id) FROM alert_map UNION ALL SELECT 'remaining', count(*) FROM alert_rest
 UNION ALL SELECT 'groups', count(DISTINCT group_id) FROM rest_e8_groups UNION ALL SELECT 'covered', count(issue) FROM alert_issues)""",
)
def _(f: Frames) -> DataFrame:
    one = lambda name, df, value=F.count(F.lit(1)): df.agg(value.alias("n")).select(F.lit(name).alias("step"), "n")
    return stacked([
        one("tickets", f.feed("alert")),
        one("cleaned", f.prep("alert").where("clean <> ''")),
        one("distinct", f.desc("alert")),
        one("mapped", f.mapping("alert"), F.countDistinct("desc_id")),
        one("remaining", f.rest("alert")),
        one("groups", f.cliques("alert", 0.8, rest=True), F.countDistinct("group_id")),
        one("covered", f.system_issues(), F.count("issue")),
    ])


@query("model_apply", "SELECT ticket_id, issue, route FROM alert_issues")
def _(f: Frames) -> DataFrame:
    return pipeline.IssueModel.fit(f.prep("alert"), f.system_issues()).apply(f.prep("alert"))


@query(
    "model_apply_nearest",
    """SELECT ticket_id, coalesce(m.issue, n.issue) AS issue, CASE WHEN m.issue IS NOT NULL THEN m.route WHEN n.issue IS NOT NULL THEN 'nearest' ELSE 'none' END AS route
 FROM alert_prep p LEFT JOIN model_texts m ON m.clean = p.clean LEFT JOIN model_near n ON n.clean = p.clean""",
)
def _(f: Frames) -> DataFrame:
    known = f.prep("alert").where("ticket_id % 2 = 0")
    return pipeline.IssueModel.fit(known, f.system_issues()).apply(f.prep("alert"), 0.6)


# baselines


_CTI = "SELECT ticket_id, kind, {path} AS issue, 'category' AS route, {path} AS group_key, truth FROM {feed}"


def _cti(name: str, feed: str, path: str, columns: tuple[str, ...]) -> None:
    twins.TABLES[name] = _CTI.format(path=path, feed=feed)
    twins.TABLES[f"{name}_judged"] = twins.judged_by_majority(name)

    @query(f"baseline_{name}", twins.evaluated(f"{name}_judged"))
    def _(f: Frames) -> DataFrame:
        return measures.evaluate(measures.majority(baselines.recorded_category(f.feed(feed), columns)))


_cti("cti", "alert", "concat_ws('/', category, type)", ("category", "type"))
_cti("cti_hard", "alert_hard", "concat_ws('/', category, type)", ("category", "type"))
_cti("cti_request_type", "request", "type", ("type",))
_cti("cti_request_item", "request", "item", ("item",))
_cti("cti_request_summary", "request", "summary", ("summary",))
_cti("cti_request_path", "request", "concat_ws('/', category, type, item, summary)", baselines.PATH)

twins.TABLES["misfiled"] = """SELECT a.* REPLACE (CASE WHEN CAST(ticket_id AS BIGINT) % 4 = 0 THEN turned ELSE type END AS type) FROM alert a JOIN
 (SELECT type AS old, coalesce(lead(type) OVER (ORDER BY type), first(type) OVER (ORDER BY type)) AS turned FROM (SELECT DISTINCT type FROM alert)) ON old = type"""
twins.TABLES["cti_misfiled"] = _CTI.format(path="type", feed="misfiled")
twins.TABLES["cti_misfiled_judged"] = twins.judged_by_majority("cti_misfiled")


@query("baseline_cti_misfiled", twins.evaluated("cti_misfiled_judged"))
def _(f: Frames) -> DataFrame:
    wrong = baselines.misfiled(f.feed("alert"), "type", F.col("ticket_id").cast("long") % 4 == 0)
    return measures.evaluate(measures.majority(baselines.recorded_category(wrong, ("type",))))


twins.TABLES["fixlog_rows"] = """SELECT conv_id || ':' || turn AS ticket_id, CASE WHEN next_role = 'assistant' AND trim(lower(next_text)) <> '' THEN trim(lower(next_text)) END AS fixlog
 FROM (SELECT conv_id, turn, role, lead(role) OVER w AS next_role, lead(text) OVER w AS next_text FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)) WHERE role = 'user'"""


@query(
    "baseline_fixlog",
    "SELECT kind_of_fix, count(*) AS n FROM (SELECT CASE WHEN fixlog IS NULL THEN 'missing' WHEN n > 1 THEN 'generic' ELSE 'own' END AS kind_of_fix FROM fixlog_rows LEFT JOIN (SELECT fixlog, count(*) AS n FROM fixlog_rows WHERE fixlog IS NOT NULL GROUP BY fixlog) USING (fixlog)) GROUP BY kind_of_fix",
)
def _(f: Frames) -> DataFrame:
    return baselines.fixlog_issues(f.table("conversations")).groupBy("kind_of_fix").agg(F.count(F.lit(1)).alias("n"))


@query("baseline_raw_frequency", "SELECT description, count(*) AS n FROM alert GROUP BY description ORDER BY n DESC, description LIMIT 20")
def _(f: Frames) -> DataFrame:
    return baselines.raw_frequency(f.feed("alert"))


@query(
    "baseline_dictionary_only",
    f"SELECT count(DISTINCT clean) AS n FROM (SELECT array_to_string(list_filter({twins.parts('description', CARTRIDGES['alert'].__class__('plain', dictionary=ALERT.dictionary))}, lambda p: p IN ({twins.quoted(sorted(ALERT.dictionary))})), ' ') AS clean FROM alert) WHERE clean <> ''",
)
def _(f: Frames) -> DataFrame:
    plain = CARTRIDGES["alert"].__class__("plain", dictionary=ALERT.dictionary)
    return prepare.distinct_descriptions(prepare.clean_descriptions(f.feed("alert"), plain)).agg(F.count(F.lit(1)).alias("n"))


@query("baseline_no_prep")
def _(f: Frames) -> DataFrame:
    """Cliques of raw word sets: what detail does to grouping."""
    raw = f.feed("alert").withColumn("words", prepare.space_tokens(F.col("description"))).withColumn("clean", F.array_join("words", " "))
    desc = written(prepare.distinct_descriptions(raw).select("desc_id", "words"), "raw")
    groups = graph.dice_clique_groups(desc, settled(lambda: similarity.dice_links(desc, 0.8), "raw-links"), 0.8)
    return measures.size_summary(measures.group_sizes(groups))


@query("baseline_clustering_on_user")
def _(f: Frames) -> DataFrame:
    """Cliques on normalised requests, a path meant for machine-written text."""
    desc = f.norm()
    groups = graph.clique_groups(desc, similarity.dice_join(desc, 0.8))
    return measures.size_summary(measures.group_sizes(groups))


@query("baseline_jaccard", "SELECT 'same t' AS level, count(*) AS n FROM alert_pairs WHERE 5 * common >= 4 * (x + y - common) UNION ALL SELECT 'matching t', count(*) FROM alert_pairs WHERE 3 * common >= 2 * (x + y - common)")
def _(f: Frames) -> DataFrame:
    pairs = similarity.sharing_pairs(f.desc("alert"), "jaccard")
    count = lambda level, t: similarity.threshold_edges(pairs, t, name="jaccard").agg(F.count(F.lit(1)).alias("n")).select(F.lit(level).alias("level"), "n")
    return count("same t", 0.8).unionByName(count("matching t", 2 / 3))


# measures


def _evaluations() -> None:
    for name, judged, make in (
        ("m_accuracy_system", "alert_judged", lambda f: measures.majority(f.system_issues())),
        ("m_accuracy_user", "request_judged", lambda f: measures.by_words(f.user_issues(), f.stems())),
        ("m_accuracy_ngrams", "request_gram_judged", lambda f: measures.by_words(f.gram_issues(), f.stems())),
    ):
        query(name, twins.evaluated(judged))(lambda f, make=make: measures.evaluate(make(f)))


_evaluations()


@query("m_coverage", "SELECT round(count(issue) * 1.0 / count(*), 6) AS coverage FROM alert_issues")
def _(f: Frames) -> DataFrame:
    return measures.evaluate(measures.majority(f.system_issues())).select("coverage")


@query("m_accuracy_all", "SELECT accuracy_all FROM (" + twins.evaluated("alert_judged") + ")")
def _(f: Frames) -> DataFrame:
    return measures.evaluate(measures.majority(f.system_issues())).select("accuracy_all")


@query("m_accuracy_covered", "SELECT accuracy_covered FROM (" + twins.evaluated("request_judged") + ")")
def _(f: Frames) -> DataFrame:
    return measures.evaluate(measures.by_words(f.user_issues(), f.stems())).select("accuracy_covered")


def _flag(name: str, column: str) -> None:
    twin = " UNION ALL ".join(f"SELECT '{x}' AS feed, count(*) FILTER ({column}) AS n, count(*) AS total FROM {x}_prep" for x in ("alert", "request"))

    @query(name, twin)
    def _(f: Frames) -> DataFrame:
        one = lambda x: f.prep(x).agg(F.count_if(F.expr(column)).alias("n"), F.count(F.lit(1)).alias("total")).select(F.lit(x).alias("feed"), "n", "total")
        return one("alert").unionByName(one("request"))


_flag("m_include_hit", "hit_include")
_flag("m_exclude_hit", "hit_exclude")
_flag("m_cleaned_share", "n_words > 0")


@query("m_distinct_reduction", "SELECT 'alert' AS feed, count(*) AS n_desc, CAST(sum(n_tickets) AS BIGINT) AS n_tickets FROM alert_desc UNION ALL SELECT 'request', count(*), CAST(sum(n_tickets) AS BIGINT) FROM request_desc")
def _(f: Frames) -> DataFrame:
    one = lambda x: f.desc(x).agg(F.count(F.lit(1)).alias("n_desc"), F.sum("n_tickets").alias("n_tickets")).select(F.lit(x).alias("feed"), "n_desc", "n_tickets")
    return one("alert").unionByName(one("request"))


def _matched(name: str) -> str:
    return f"SELECT '{name}' AS feed, count(DISTINCT desc_id) AS n_desc, count(DISTINCT item_id) AS n_items, CAST((SELECT sum(n_tickets) FROM {name}_desc WHERE desc_id IN (SELECT desc_id FROM {name}_map)) AS BIGINT) AS n_tickets FROM {name}_map"


@query("m_catalog_match", _matched("alert") + " UNION ALL " + _matched("request"))
def _(f: Frames) -> DataFrame:
    def one(x: str) -> DataFrame:
        m = f.mapping(x)
        tickets = f.desc(x).join(m.select("desc_id").distinct(), "desc_id").agg(F.sum("n_tickets").alias("n_tickets"))
        return m.agg(F.countDistinct("desc_id").alias("n_desc"), F.countDistinct("item_id").alias("n_items")).crossJoin(tickets).select(F.lit(x).alias("feed"), "n_desc", "n_items", "n_tickets")

    return one("alert").unionByName(one("request"))


_SIZES = "(SELECT group_id, count(*) AS size FROM alert_e8_groups GROUP BY group_id)"


@query("m_group_sizes", f"SELECT group_id, size FROM {_SIZES}")
def _(f: Frames) -> DataFrame:
    return measures.group_sizes(f.cliques("alert", 0.8))


@query("m_group_size_histogram", f"SELECT size, count(*) AS n_groups FROM {_SIZES} GROUP BY size")
def _(f: Frames) -> DataFrame:
    return measures.size_histogram(measures.group_sizes(f.cliques("alert", 0.8)))


@query("m_group_summary", f"SELECT count(*) AS n_groups, round(avg(size), 6) AS mean_size, count(*) FILTER (size < 10) AS n_small FROM {_SIZES}")
def _(f: Frames) -> DataFrame:
    return measures.size_summary(measures.group_sizes(f.cliques("alert", 0.8)))


@query("m_label_sizes", "SELECT round(avg(n_words), 6) AS mean_words, min(n_words) AS min_words, max(n_words) AS max_words FROM alert_e8_l_label")
def _(f: Frames) -> DataFrame:
    found = labels.group_labels(f.cliques("alert", 0.8), f.desc("alert"))
    return found.agg(F.round(F.avg("n_words"), 6).alias("mean_words"), F.min("n_words").alias("min_words"), F.max("n_words").alias("max_words"))


@query("m_label_size_histogram", "SELECT n_words, count(*) AS n_groups FROM alert_e8_l_label GROUP BY n_words")
def _(f: Frames) -> DataFrame:
    return labels.group_labels(f.cliques("alert", 0.8), f.desc("alert")).groupBy("n_words").agg(F.count(F.lit(1)).alias("n_groups"))


@query("m_keyword_sizes", "SELECT word, count(*) AS n_desc, round(count(*) * 1.0 / (SELECT count(*) FROM request_norm), 6) AS part FROM req_tags GROUP BY word")
def _(f: Frames) -> DataFrame:
    n = f.norm().agg(F.count(F.lit(1)).alias("total"))
    sizes = f.tags("req").groupBy("word").agg(F.count(F.lit(1)).alias("n_desc"))
    return sizes.crossJoin(F.broadcast(n)).select("word", "n_desc", measures.share(F.col("n_desc"), F.col("total")).alias("part"))


@query(
    "m_top_groups_cover",
    """SELECT count(DISTINCT desc_id) AS covered, (SELECT count(*) FROM first_line_desc) AS total FROM first_line_grams
 JOIN (SELECT gram FROM first_line_sizes ORDER BY size DESC, array_to_string(gram, ' ') LIMIT 20) USING (gram)""",
)
def _(f: Frames) -> DataFrame:
    g = f.grams("first_line")
    top = ngrams.ngram_groups(g).orderBy(F.desc("size"), "gram").limit(20).select(F.col("gram").alias("top"))
    total = f.desc("first_line").agg(F.count(F.lit(1)).alias("total"))
    inside = g.join(F.broadcast(top), F.array_join("gram", " ") == F.col("top")).agg(F.countDistinct("desc_id").alias("covered"))
    return inside.crossJoin(total)


_CELLS = "(SELECT group_key AS group_id, truth, count(*) AS n FROM alert_issues WHERE issue IS NOT NULL GROUP BY ALL)"


@query(
    "m_pair_quality",
    f"""SELECT round(tp / gp, 6) AS "precision", round(tp / cp, 6) AS recall, round(2 * (tp / gp) * (tp / cp) / (tp / gp + tp / cp), 6) AS f1, round(top / total, 6) AS purity,
 round((tp - gp * cp / tt) / ((gp + cp) / 2 - gp * cp / tt), 6) AS rand FROM
 (SELECT sum(n * (n - 1) / 2) AS tp, sum(n) * 1.0 AS total, sum(n) * (sum(n) - 1) / 2 AS tt FROM {_CELLS}), (SELECT sum(g * (g - 1) / 2) AS gp, sum(top) AS top FROM (SELECT sum(n) AS g, max(n) AS top FROM {_CELLS} GROUP BY group_id)),
 (SELECT sum(t * (t - 1) / 2) AS cp FROM (SELECT sum(n) AS t FROM {_CELLS} GROUP BY truth))""",
)
def _(f: Frames) -> DataFrame:
    cells = f.system_issues().where("issue is not null").groupBy(F.col("group_key").alias("group_id"), "truth").agg(F.count(F.lit(1)).alias("n"))
    return measures.pair_quality(cells)


@query(
    "m_cost",
    """SELECT 'sharing' AS step, count(*) AS n FROM short_line_pairs UNION ALL SELECT 'kept', count(*) FROM short_line_pairs WHERE 2 * common * 5 >= 3 * (x + y)
 UNION ALL SELECT 'all', count(*) * (count(*) - 1) // 2 FROM short_line_desc""",
)
def _(f: Frames) -> DataFrame:
    d = f.desc("short_line")
    pairs = similarity.sharing_counts(d)
    one = lambda name, df, value: df.agg(F.coalesce(value, F.lit(0)).cast("long").alias("n")).select(F.lit(name).alias("step"), "n")
    n, kept = F.count(F.lit(1)), pairs.where("10 * common >= 3 * total")
    return stacked([one("sharing", pairs, F.sum("n")), one("kept", kept, F.sum("n")), one("all", d, n * (n - 1) / 2)])


@query("m_label_quality", "SELECT quality, n_words = 0 AS empty, count(*) AS n FROM first_line_prep JOIN labels ON CAST(doc_id AS VARCHAR) = ticket_id GROUP BY ALL")
def _(f: Frames) -> DataFrame:
    rows = f.prep("first_line").join(f.table("labels"), F.col("ticket_id") == F.col("doc_id").cast("string"))
    return rows.groupBy("quality", (F.col("n_words") == 0).alias("empty")).agg(F.count(F.lit(1)).alias("n"))


@query(
    "m_error_samples",
    """SELECT group_key, issue, truth, n FROM (SELECT group_key, issue, truth, n, row_number() OVER (ORDER BY n DESC, group_key, truth) AS rn FROM
 (SELECT group_key, min(issue) AS issue, truth, count(*) AS n FROM alert_judged WHERE issue IS NOT NULL AND NOT "right" GROUP BY group_key, truth)) WHERE rn <= 20""",
)
def _(f: Frames) -> DataFrame:
    wrong = measures.majority(f.system_issues()).where("issue is not null and not right")
    return wrong.groupBy("group_key", "truth").agg(F.min("issue").alias("issue"), F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "group_key", "truth").limit(20)


# experiment workloads


@query("w_study_system", twins.evaluated("alert_judged"))
def _(f: Frames) -> DataFrame:
    return measures.evaluate(measures.majority(f.system_issues()))


@query("w_study_system_06", twins.evaluated("alert_s6_judged"))
def _(f: Frames) -> DataFrame:
    return measures.evaluate(measures.majority(f.system_issues(0.6)))


@query(
    "w_system_prep",
    "SELECT count(*) AS n, count(*) FILTER (hit_include) AS include_hits, count(*) FILTER (hit_exclude) AS exclude_hits, count(*) FILTER (n_words > 0) AS cleaned, count(DISTINCT clean) FILTER (clean <> '') AS n_desc FROM alert_prep",
)
def _(f: Frames) -> DataFrame:
    return _prep_profile(f, "alert")


@query(
    "w_user_prep",
    "SELECT count(*) AS n, count(*) FILTER (hit_include) AS include_hits, count(*) FILTER (hit_exclude) AS exclude_hits, count(*) FILTER (n_words > 0) AS cleaned, count(DISTINCT clean) FILTER (clean <> '') AS n_desc FROM request_prep",
)
def _(f: Frames) -> DataFrame:
    return _prep_profile(f, "request")


def _prep_profile(f: Frames, feed: str) -> DataFrame:
    return f.prep(feed).agg(
        F.count(F.lit(1)).alias("n"),
        F.count_if("hit_include").alias("include_hits"),
        F.count_if("hit_exclude").alias("exclude_hits"),
        F.count_if(F.col("n_words") > 0).alias("cleaned"),
        F.countDistinct(F.when(F.col("clean") != "", F.col("clean"))).alias("n_desc"),
    )


def _loads(name: str) -> str:
    return f"""SELECT c.item_id, c.name, CAST(count(DISTINCT m.desc_id) AS BIGINT) AS n_desc, CAST(coalesce(sum(n_tickets), 0) AS BIGINT) AS n_tickets
 FROM {name}_catalog c LEFT JOIN {name}_map m USING (item_id) LEFT JOIN {name}_desc d USING (desc_id) GROUP BY c.item_id, c.name"""


@query("w_system_catalog", _loads("alert"))
def _(f: Frames) -> DataFrame:
    return catalog.catalog_load(f.mapping("alert"), f.desc("alert"), f.catalog("alert"))


@query("w_user_catalog", _loads("request"))
def _(f: Frames) -> DataFrame:
    return catalog.catalog_load(f.mapping("request"), f.desc("request"), f.catalog("request"))


@query("w_system_clusters", "SELECT group_id, size, label FROM (SELECT group_id, count(*) AS size FROM rest_e8_groups GROUP BY group_id) JOIN rest_e8_l_label USING (group_id)")
def _(f: Frames) -> DataFrame:
    groups = f.cliques("alert", 0.8, rest=True)
    return measures.group_sizes(groups).join(labels.group_labels(groups, f.rest("alert")), "group_id").select("group_id", "size", "label")


@query("w_system_labels", "SELECT n_words, count(*) AS n_groups FROM rest_e8_l_label GROUP BY n_words")
def _(f: Frames) -> DataFrame:
    return labels.group_labels(f.cliques("alert", 0.8, rest=True), f.rest("alert")).groupBy("n_words").agg(F.count(F.lit(1)).alias("n_groups"))


@query(
    "w_threshold_groups",
    " UNION ALL ".join(
        f"SELECT '{feed}' AS feed, 0.{d} AS threshold, count(*) AS n_groups, round(avg(size), 6) AS mean_size, count(*) FILTER (size < 10) AS n_small FROM (SELECT count(*) AS size FROM {feed}_e{d}_groups GROUP BY group_id)"
        for feed in ("alert", "alert_hard")
        for d in twins.THRESHOLDS
    ),
)
def _(f: Frames) -> DataFrame:
    """Groups and their mean size at three thresholds, on the adjusted and on the hard alerts."""

    def one(feed: str, t: float) -> DataFrame:
        return measures.size_summary(measures.group_sizes(f.cliques(feed, t))).withColumns({"feed": F.lit(feed), "threshold": F.lit(t)})

    return stacked([one(feed, t) for feed in ("alert", "alert_hard") for t in (0.2, 0.6, 0.8)])


@query("w_threshold_components", " UNION ALL ".join(f"SELECT {t} AS threshold, count(DISTINCT group_id) AS n_groups FROM alert_{e}_comp" for t, e in ((0.6, "e6"), (0.8, "e8"))))
def _(f: Frames) -> DataFrame:
    one = lambda t: graph.component_groups(f.desc("alert"), f.edges("alert", t)).agg(F.countDistinct("group_id").alias("n_groups")).select(F.lit(t).alias("threshold"), "n_groups")
    return one(0.6).unionByName(one(0.8))


def accuracy_at(f: Frames, feed: str, threshold: float) -> DataFrame:
    routed = pipeline.clique_issues(f.desc(feed), f.cliques(feed, threshold))
    return measures.evaluate(measures.majority(pipeline.attach(f.prep(feed), routed)))


@query(
    "w_threshold_accuracy",
    " UNION ALL ".join(f"SELECT *, '{feed}' AS feed, 0.{d} AS threshold FROM ({twins.evaluated(f'{feed}_c{d}_judged')})" for feed in ("alert", "alert_hard") for d in twins.THRESHOLDS),
)
def _(f: Frames) -> DataFrame:
    """Accuracy at three thresholds, on the adjusted and on the hard alerts."""
    return stacked([accuracy_at(f, feed, t).withColumns({"feed": F.lit(feed), "threshold": F.lit(t)}) for feed in ("alert", "alert_hard") for t in (0.2, 0.6, 0.8)])


@query(
    "w_threshold_auto",
    "SELECT 'median' AS how, round(quantile_cont(dice, 0.5), 6) AS threshold FROM first_line_pairs UNION ALL SELECT 'mean+1std', round(avg(dice) + stddev_pop(dice), 6) FROM first_line_pairs UNION ALL SELECT 'mean+2std', round(avg(dice) + 2 * stddev_pop(dice), 6) FROM first_line_pairs",
)
def _(f: Frames) -> DataFrame:
    pairs = similarity.sharing_counts(f.desc("first_line"))
    one = lambda name, *how: similarity.auto_threshold(pairs, *how, weight="n").select(F.lit(name).alias("how"), F.round("threshold", 6).alias("threshold"))
    return stacked([one("median"), one("mean+1std", "mean_std"), one("mean+2std", "mean_std", 2.0)])


@query(
    "w_cti_system",
    " UNION ALL ".join(
        f"SELECT '{feed}' AS feed, '{method}' AS method, accuracy_all FROM ({twins.evaluated(judged)})"
        for feed, method, judged in (("alert", "category", "cti_judged"), ("alert", "cliques", "alert_judged"), ("alert_hard", "category", "cti_hard_judged"), ("alert_hard", "cliques", "alert_hard_c8_judged"))
    ),
)
def _(f: Frames) -> DataFrame:
    def one(feed: str, method: str, found: DataFrame) -> DataFrame:
        return found.select(F.lit(feed).alias("feed"), F.lit(method).alias("method"), "accuracy_all")

    cti = lambda feed: measures.evaluate(measures.majority(baselines.recorded_category(f.feed(feed), ("category", "type"))))
    return stacked([
        one("alert", "category", cti("alert")),
        one("alert", "cliques", measures.evaluate(measures.majority(f.system_issues()))),
        one("alert_hard", "category", cti("alert_hard")),
        one("alert_hard", "cliques", accuracy_at(f, "alert_hard", 0.8)),
    ])


@query("w_study_user", twins.evaluated("request_judged"))
def _(f: Frames) -> DataFrame:
    return measures.evaluate(measures.by_words(f.user_issues(), f.stems()))


def _ngram_profile(name: str, desc: str) -> str:
    return f"""SELECT CAST(len(gram) AS BIGINT) AS n_words, count(*) AS n_groups, CAST(sum(size) AS BIGINT) AS n_mapped, count(*) FILTER (size < 10) AS n_small FROM {name}_sizes GROUP BY 1"""


@query("w_user_ngrams", _ngram_profile("req", "request_norm"))
def _(f: Frames) -> DataFrame:
    return _ngram_rows(f, "req")


@query("w_user_ngrams_prose", _ngram_profile("first_line", "first_line_desc"))
def _(f: Frames) -> DataFrame:
    return _ngram_rows(f, "first_line")


def _ngram_rows(f: Frames, name: str) -> DataFrame:
    return ngrams.ngram_groups(f.grams(name)).groupBy("n_words").agg(F.count(F.lit(1)).alias("n_groups"), F.sum("size").alias("n_mapped"), F.count_if(F.col("size") < 10).alias("n_small"))


_KS = (*range(5, 50, 5), *range(50, 101, 10))


def _sweep(name: str, desc: str) -> str:
    return f"""SELECT '{name}' AS feed, CAST(k AS BIGINT) AS k, count(*) AS n_desc, round(count(*) * 1.0 / (SELECT count(*) FROM {desc}), 6) AS part
 FROM (SELECT desc_id, min(rank) AS best FROM {name}_set JOIN {name}_rank USING (word) GROUP BY desc_id) JOIN (SELECT unnest([{", ".join(map(str, _KS))}]) AS k) ON best <= k GROUP BY k"""


@query("w_keyword_sweep", " UNION ALL ".join(_sweep(n, d) for n, d in (("req", "request_norm"), ("first_line", "first_line_desc"), ("turn", "turn_desc"))))
def _(f: Frames) -> DataFrame:
    def one(n: str) -> DataFrame:
        total = f.working(n).agg(F.count(F.lit(1)).alias("total"))
        found = keywords.keyword_coverage(f.working(n), f.ranks(n), _KS).crossJoin(F.broadcast(total))
        return found.select(F.lit(n).alias("feed"), "k", "n_desc", measures.share(F.col("n_desc"), F.col("total")).alias("part"))

    return stacked([one(n) for n in ("req", "first_line", "turn")])


for _name, _link, _prep in (("req", "request_link", "request_prep"), ("noisy", "noisy_link", "request_noisy_prep")):
    for _n in (1, 2, 3):
        _g, _v = f"{_name}_grams{_n}", f"{_name}{_n}"
        twins.TABLES |= {
            f"{_v}_sizes": f"SELECT gram, count(DISTINCT desc_id) AS size FROM {_g} GROUP BY gram",
            f"{_v}_best": f"SELECT desc_id, gram FROM (SELECT desc_id, gram, row_number() OVER (PARTITION BY desc_id ORDER BY len(gram) DESC, size DESC, array_to_string(gram, ' ')) AS rn FROM {_g} JOIN {_v}_sizes USING (gram)) WHERE rn = 1",
            f"{_v}_routed": f"SELECT old_id AS desc_id, array_to_string(gram, ' ') AS issue, 'ngram' AS route, array_to_string(gram, ' ') AS group_key FROM {_link} JOIN {_v}_best USING (desc_id)",
            f"{_v}_issues": twins.attached(_prep, f"{_v}_routed"),
            f"{_v}_judged": twins.judged_by_words(f"{_v}_issues"),
        }


@query(
    "w_maxn_sweep",
    " UNION ALL ".join(f"SELECT CAST({n} AS BIGINT) AS max_n, accuracy_all FROM ({twins.evaluated(f'req{n}_judged' if n < 4 else 'request_gram_judged')})" for n in (1, 2, 3, 4)),
)
def _(f: Frames) -> DataFrame:
    one = lambda n: gram_accuracy(f, "req", n).select(F.lit(n).cast("long").alias("max_n"), "accuracy_all")
    return stacked([one(n) for n in (1, 2, 3, 4)])


def gram_accuracy(f: Frames, name: str, max_n: int, feed: str = "request") -> DataFrame:
    return measures.evaluate(measures.by_words(f.gram_counts(name, max_n, feed), f.stems()), "tickets")


@query(
    "w_maxn_noisy",
    " UNION ALL ".join(f"SELECT CAST({n} AS BIGINT) AS max_n, accuracy_all, coverage FROM ({twins.evaluated(f'noisy{n}_judged' if n < 4 else 'noisy_gram_judged')})" for n in (1, 2, 3, 4)),
)
def _(f: Frames) -> DataFrame:
    one = lambda n: gram_accuracy(f, "noisy", n, "request_noisy").select(F.lit(n).cast("long").alias("max_n"), "accuracy_all", "coverage")
    return stacked([one(n) for n in (1, 2, 3, 4)])


@query(
    "w_cti_user",
    " UNION ALL ".join(f"SELECT '{m}' AS method, accuracy_all FROM ({twins.evaluated(t)})" for m, t in (("type", "cti_request_type_judged"), ("item", "cti_request_item_judged"), ("summary", "cti_request_summary_judged"), ("n-grams", "request_gram_judged"), ("n-grams, noisy", "noisy_gram_judged"))),
)
def _(f: Frames) -> DataFrame:
    cti = lambda c: measures.evaluate(measures.majority(baselines.recorded_category(f.feed("request"), (c,)))).select(F.lit(c).alias("method"), "accuracy_all")
    own = gram_accuracy(f, "req", 4).select(F.lit("n-grams").alias("method"), "accuracy_all")
    noisy = gram_accuracy(f, "noisy", 4, "request_noisy").select(F.lit("n-grams, noisy").alias("method"), "accuracy_all")
    return stacked([cti("type"), cti("item"), cti("summary"), own, noisy])


@query("w_problem_trends", "SELECT strftime(date_trunc('week', opened_at), '%Y-%m-%d') AS week, issue, count(*) AS n FROM request_issues JOIN request USING (ticket_id) WHERE issue IS NOT NULL GROUP BY ALL")
def _(f: Frames) -> DataFrame:
    rows = f.user_issues().where("issue is not null").join(f.feed("request").select("ticket_id", "opened_at"), "ticket_id")
    return rows.groupBy(F.date_format(F.date_trunc("week", "opened_at"), "yyyy-MM-dd").alias("week"), "issue").agg(F.count(F.lit(1)).alias("n"))


@query("w_high_severity", "SELECT issue, count(*) AS n, count(DISTINCT origin) AS n_origins FROM alert_issues JOIN alert USING (ticket_id) WHERE severity = 'critical' AND issue IS NOT NULL GROUP BY issue")
def _(f: Frames) -> DataFrame:
    rows = f.system_issues().where("issue is not null").join(f.feed("alert").where("severity = 'critical'").select("ticket_id", "origin"), "ticket_id")
    return rows.groupBy("issue").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("origin").alias("n_origins"))


@query(
    "w_catalog_seed",
    """SELECT type, issue, n FROM (SELECT type, issue, n, row_number() OVER (PARTITION BY type ORDER BY n DESC, issue) AS rn FROM
 (SELECT type, issue, count(*) AS n FROM alert_issues JOIN alert USING (ticket_id) WHERE route = 'cluster' AND issue IS NOT NULL GROUP BY ALL)) WHERE rn <= 3""",
)
def _(f: Frames) -> DataFrame:
    from pyspark.sql import Window as W

    rows = f.system_issues().where("route = 'cluster' and issue is not null").join(f.feed("alert").select("ticket_id", "type"), "ticket_id")
    counts = rows.groupBy("type", "issue").agg(F.count(F.lit(1)).alias("n"))
    return counts.withColumn("rn", F.row_number().over(W.partitionBy("type").orderBy(F.desc("n"), "issue"))).where("rn <= 3").drop("rn")


@query(
    "w_effort",
    """SELECT issue, count(*) AS n, CAST(sum(abs(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)))) AS BIGINT) AS days FROM request_issues JOIN
 (SELECT md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT), strftime(l_shipdate, '%Y-%m-%d'))) AS ticket_id, l_shipdate, o_orderdate
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey) USING (ticket_id) WHERE issue IS NOT NULL GROUP BY issue""",
)
def _(f: Frames) -> DataFrame:
    cents = F.round(F.col("l_extendedprice") * 100).cast("long").cast("string")
    ident = F.md5(F.concat_ws("|", *[F.col(c).cast("string") for c in ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")], cents, F.date_format("l_shipdate", "yyyy-MM-dd")))
    lines = f.table("lineitem").join(f.table("orders").select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    days = F.abs(F.datediff("l_shipdate", "o_orderdate")).cast("long")
    rows = f.user_issues().where("issue is not null").join(lines.select(ident.alias("ticket_id"), days.alias("d")), "ticket_id")
    return rows.groupBy("issue").agg(F.count(F.lit(1)).alias("n"), F.sum("d").alias("days"))


@query("w_training", "SELECT origin, issue, n FROM (SELECT origin, issue, n, row_number() OVER (PARTITION BY origin ORDER BY n DESC, issue) AS rn FROM (SELECT origin, issue, count(*) AS n FROM request_issues JOIN request USING (ticket_id) WHERE issue IS NOT NULL GROUP BY ALL)) WHERE rn <= 3")
def _(f: Frames) -> DataFrame:
    from pyspark.sql import Window as W

    rows = f.user_issues().where("issue is not null").join(f.feed("request").select("ticket_id", "origin"), "ticket_id")
    counts = rows.groupBy("origin", "issue").agg(F.count(F.lit(1)).alias("n"))
    return counts.withColumn("rn", F.row_number().over(W.partitionBy("origin").orderBy(F.desc("n"), "issue"))).where("rn <= 3").drop("rn")


@query("w_arrivals", "SELECT CAST(isodow(opened_at) AS BIGINT) AS day, CAST(hour(opened_at) AS BIGINT) AS hour, count(*) AS n FROM alert GROUP BY ALL")
def _(f: Frames) -> DataFrame:
    day = ((F.dayofweek("opened_at") + 5) % 7 + 1).cast("long")
    return f.feed("alert").groupBy(day.alias("day"), F.hour("opened_at").cast("long").alias("hour")).agg(F.count(F.lit(1)).alias("n"))


#: Every lever, each of them off, none.
_LEVER_SETS = {"all": normalize.LEVERS} | {f"no {x}": tuple(y for y in normalize.LEVERS if y != x) for x in normalize.LEVERS} | {"none": ()}
for _nth, _levers in enumerate(_LEVER_SETS.values()):
    twins.TABLES |= twins.lever_variant(f"lv{_nth}", _levers)


@query(
    "w_levers_ablation",
    " UNION ALL ".join(f"SELECT '{name}' AS levers, (SELECT count(*) FROM lv{n}_norm) AS n_desc, accuracy_all FROM ({twins.evaluated(f'lv{n}_gram_judged')})" for n, name in enumerate(_LEVER_SETS)),
)
def _(f: Frames) -> DataFrame:
    def one(name: str, levers: tuple[str, ...]) -> DataFrame:
        tickets, d = f.counted("request"), f.desc("request")
        if levers:
            words = written(normalize.composed_map(normalize.vocabulary(d), f.words(REQUEST, "known"), f.words(REQUEST, "synonyms"), levers), "levers")
            d = written(normalize.normalize(d, words), "normalized")
        merged = written(normalize.merge_distinct(d), "merged")
        ranks = keywords.keyword_ranks(keywords.content_words(keywords.word_frequency(merged)), 15)
        issues = pipeline.ngram_issues(merged, written(ngrams.build_ngrams(merged, keywords.tag_keywords(merged, ranks)), "grams"))
        back = d.select(F.col("desc_id").alias("old"), prepare.text_id(F.col("clean")).alias("desc_id")).join(issues, "desc_id")
        judged = measures.by_words(pipeline.attached(tickets, back.select(F.col("old").alias("desc_id"), "issue", "route", "group_key"), ("kind", "tickets")), f.stems())
        n = merged.agg(F.count(F.lit(1)).alias("n_desc"))
        return measures.evaluate(judged, "tickets").crossJoin(n).select(F.lit(name).alias("levers"), "n_desc", "accuracy_all")

    return stacked([one(name, levers) for name, levers in _LEVER_SETS.items()])


#: Both lists, each of them off, none.
_LISTS = {
    "both": ALERT,
    "no include": replace(ALERT, include=frozenset(), include_patterns=(), text_patterns=()),
    "no exclude": replace(ALERT, exclude=frozenset()),
    "none": replace(ALERT, include=frozenset(), include_patterns=(), text_patterns=(), exclude=frozenset()),
}
for _nth, _cartridge in enumerate(_LISTS.values()):
    twins.TABLES |= twins.list_variant(f"ls{_nth}", _cartridge)


@query(
    "w_lists_ablation",
    " UNION ALL ".join(
        f"""SELECT '{name}' AS lists, (SELECT count(*) FROM ls{n}_desc) AS n_desc, (SELECT CAST(sum(n_words) AS BIGINT) FROM ls{n}_prep) AS n_words, accuracy_all FROM ({twins.evaluated(f'ls{n}_judged')})"""
        for n, name in enumerate(_LISTS)
    ),
)
def _(f: Frames) -> DataFrame:
    def one(name: str, cartridge) -> DataFrame:
        kept = written(prepare.clean_descriptions(f.feed("alert"), cartridge).select(*pipeline.KEPT, "n_words"), "kept")
        desc = written(prepare.distinct_descriptions(kept), "desc")
        groups = graph.clique_groups(desc, written(similarity.dice_join(desc, 0.8), "edges"))
        judged = measures.majority(pipeline.attach(kept, pipeline.clique_issues(desc, written(groups, "groups"))))
        sizes = kept.agg(F.countDistinct(F.when(F.col("clean") != "", F.col("clean"))).alias("n_desc"), F.sum("n_words").alias("n_words"))
        return measures.evaluate(judged).crossJoin(sizes).select(F.lit(name).alias("lists"), "n_desc", "n_words", "accuracy_all")

    return stacked([one(name, cartridge) for name, cartridge in _LISTS.items()])
