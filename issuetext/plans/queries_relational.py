"""Queries of the relational, scalar and function surface around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from issuetext.functions import columns, sqlapi
from issuetext.operators import prepare
from issuetext.operators.similarity import sharing_pairs
from issuetext.plans import twins
from issuetext.plans.cartridges import ALERT, REQUEST
from issuetext.plans.frames import Frames
from issuetext.plans.registry import query
from issuetext.plans.storage import scratch_path, written
from issuetext.sources import feeds
from issuetext.streaming import live

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def N():  # noqa: N802
    return F.count(F.lit(1)).alias("n")


def stacked(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


@query("scan_tables", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def _(f: Frames) -> DataFrame:
    return stacked([f.table(t).agg(N()).select(F.lit(t).alias("name"), "n") for t in TABLES])


_COLUMNS = "ticket_id, kind, lang, origin, severity, category, type, item, summary, description, truth"


def _scan(feed: str) -> None:
    @query(f"scan_{feed}_feed", f"SELECT {_COLUMNS} FROM {feed}")
    def _(f: Frames) -> DataFrame:
        return f.feed(feed).select(*_COLUMNS.split(", "))


for _feed in feeds.FEEDS:
    _scan(_feed)


@query("scan_html_title", "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, trim(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g')) AS body FROM pages")
def _(f: Frames) -> DataFrame:
    body = F.regexp_replace(F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " "), "<[^>]*>", " ")
    return f.table("pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.trim(body).alias("body"))


@query("scan_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(f: Frames) -> DataFrame:
    return f.table("events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


def op(name: str, twin: str | None):
    return query(f"op_{name}", twin)


@op("project_ticket", "SELECT ticket_id, upper(severity) AS severity, CASE WHEN severity = 'critical' THEN 1 WHEN severity = 'high' THEN 2 ELSE 3 END AS urgency FROM alert")
def _(f: Frames) -> DataFrame:
    urgency = F.when(F.col("severity") == "critical", 1).when(F.col("severity") == "high", 2).otherwise(3)
    return f.feed("alert").select("ticket_id", F.upper("severity").alias("severity"), urgency.alias("urgency"))


def _filter(name: str, sql: str, spark: str | None = None) -> None:
    @op(f"filter_{name}", f"SELECT ticket_id, severity FROM alert WHERE {sql}")
    def _(f: Frames) -> DataFrame:
        return f.feed("alert").where(spark or sql).select("ticket_id", "severity")


_filter("severity", "severity = 'critical'")
_filter("like", "description LIKE '%queue%'")
_filter("rlike", "regexp_matches(description, 'srv1[0-9]x')", "description rlike 'srv1[0-9]x'")
_filter("in_null", "severity IN ('high', 'critical') AND item IS NULL AND type IS DISTINCT FROM 'view'")


@op("sample_hash", "SELECT ticket_id FROM alert WHERE CAST(ticket_id AS BIGINT) % 97 < 5")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").where(F.pmod(F.col("ticket_id").cast("long"), F.lit(97)) < 5).select("ticket_id")


def _join(name: str, sql: str, make) -> None:
    op(f"join_{name}", sql)(make)


_SUPPLIER = "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey"
_join("broadcast", _SUPPLIER, lambda f: f.table("supplier").join(F.broadcast(f.table("nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name"))
_LINES = "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"
_join("sortmerge", _LINES, lambda f: f.table("lineitem").hint("merge").join(f.table("orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(N()))
_join("shuffle_hash", "SELECT p_type, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_type",
      lambda f: f.table("lineitem").join(f.table("part").hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_type").agg(N()))


def _mapped(how: str, sql: str) -> None:
    def make(f: Frames) -> DataFrame:
        return f.desc("alert").select("desc_id", "clean").join(f.mapping("alert"), "desc_id", how).select("clean", F.col("item_id").cast("string").alias("item_id"))

    _join(how, f"SELECT clean, CAST(item_id AS VARCHAR) AS item_id FROM alert_desc {sql} JOIN alert_map USING (desc_id)", make)


_mapped("left", "LEFT")
_mapped("inner", "")


@op("join_right", "SELECT c.item_id, c.name, CAST(m.desc_id AS VARCHAR) AS desc_id FROM alert_map m RIGHT JOIN alert_catalog c USING (item_id)")
def _(f: Frames) -> DataFrame:
    return f.mapping("alert").join(f.catalog("alert").select("item_id", "name"), "item_id", "right").select("item_id", "name", F.col("desc_id").cast("string").alias("desc_id"))


@op("join_full", "SELECT d.clean, c.name FROM alert_desc d LEFT JOIN alert_map m USING (desc_id) FULL JOIN alert_catalog c USING (item_id)")
def _(f: Frames) -> DataFrame:
    left = f.desc("alert").select("desc_id", "clean").join(f.mapping("alert"), "desc_id", "left")
    return left.join(f.catalog("alert").select("item_id", "name"), "item_id", "full").select("clean", "name")


@op("join_semi", "SELECT clean FROM alert_desc WHERE desc_id IN (SELECT desc_id FROM alert_map)")
def _(f: Frames) -> DataFrame:
    return f.desc("alert").join(f.mapping("alert"), "desc_id", "left_semi").select("clean")


@op("join_anti", "SELECT clean FROM alert_rest")
def _(f: Frames) -> DataFrame:
    return f.desc("alert").join(f.mapping("alert"), "desc_id", "left_anti").select("clean")


@op("join_theta", "SELECT clean, name FROM alert_desc JOIN alert_catalog ON contains(clean, action)")
def _(f: Frames) -> DataFrame:
    return f.desc("alert").join(f.catalog("alert"), F.col("clean").contains(F.col("action"))).select("clean", "name")


@op("join_interval", "SELECT v.event_id AS view_id, e.event_id AS error_id FROM events v JOIN events e ON v.user_id = e.user_id AND v.event_type = 'view' AND e.event_type = 'error' AND e.ts > v.ts AND e.ts <= v.ts + INTERVAL 10 MINUTE")
def _(f: Frames) -> DataFrame:
    """Range join as an equi-join: time goes into slots of the interval's width, and each view looks into two."""
    e = f.table("events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    wide = 600_000_000
    view = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("us").alias("from"), F.explode(F.array(F.floor(F.col("us") / wide), F.floor(F.col("us") / wide) + 1)).alias("slot"))
    error = e.where("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", F.col("us").alias("to"), F.floor(F.col("us") / wide).alias("slot"))
    near = view.join(error, ["user_id", "slot"]).where((F.col("to") > F.col("from")) & (F.col("to") <= F.col("from") + wide))
    return near.select("view_id", "error_id")


@op("join_asof", "SELECT e.event_id, CAST(v.event_id AS VARCHAR) AS prior FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON e.user_id = v.user_id AND e.ts > v.ts")
def _(f: Frames) -> DataFrame:
    """As-of join without a join: both sides in one window per user."""
    e = f.table("events").where("event_type in ('view', 'error')")
    before = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    prior = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(before)
    return e.select("event_id", "event_type", prior.alias("prior")).where("event_type = 'error'").select("event_id", F.col("prior").cast("string").alias("prior"))


@op("join_cross_params", "SELECT t, count(*) AS n FROM alert_pairs, (SELECT unnest([0.2, 0.6, 0.8]) AS t) WHERE dice > t - 1e-9 GROUP BY t")
def _(f: Frames) -> DataFrame:
    from issuetext.operators.similarity import sharing_pairs

    ts = f.spark.createDataFrame([(0.2,), (0.6,), (0.8,)], "t double")
    return sharing_pairs(f.desc("alert")).crossJoin(F.broadcast(ts)).where(F.col("dice") > F.col("t") - 1e-9).groupBy("t").agg(N())


@op("join_token", "SELECT a, b, common FROM alert_pairs")
def _(f: Frames) -> DataFrame:
    from issuetext.operators.similarity import sharing_pairs

    return sharing_pairs(f.desc("alert")).select("a", "b", "common")


@op("lateral_topk", "SELECT type, description, n FROM (SELECT type, description, n, row_number() OVER (PARTITION BY type ORDER BY n DESC, description) AS rn FROM (SELECT type, description, count(*) AS n FROM alert GROUP BY ALL)) WHERE rn <= 3")
def _(f: Frames) -> DataFrame:
    counts = f.feed("alert").groupBy("type", "description").agg(N())
    return counts.withColumn("rn", F.row_number().over(W.partitionBy("type").orderBy(F.desc("n"), "description"))).where("rn <= 3").drop("rn")


@op("agg_issue_counts", "SELECT truth, count(*) AS n FROM alert GROUP BY truth")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").groupBy("truth").agg(N())


@op("agg_distinct", "SELECT truth, count(DISTINCT origin) AS n_origins, count(DISTINCT severity) AS n_severities FROM alert GROUP BY truth")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").groupBy("truth").agg(F.countDistinct("origin").alias("n_origins"), F.countDistinct("severity").alias("n_severities"))


@op("agg_approx_distinct", None)
def _(f: Frames) -> DataFrame:
    return f.feed("request").groupBy("type").agg(F.approx_count_distinct("origin").alias("n_origins"))


@op("agg_listagg", "SELECT type, string_agg(DISTINCT severity, ',' ORDER BY severity) AS severities FROM alert GROUP BY type")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").groupBy("type").agg(F.array_join(F.array_sort(F.collect_set("severity")), ",").alias("severities"))


@op("agg_mode", "SELECT type, severity, n FROM (SELECT type, severity, n, row_number() OVER (PARTITION BY type ORDER BY n DESC, severity) AS rn FROM (SELECT type, severity, count(*) AS n FROM alert GROUP BY ALL)) WHERE rn = 1")
def _(f: Frames) -> DataFrame:
    counts = f.feed("alert").groupBy("type", "severity").agg(N())
    best = counts.groupBy("type").agg(F.min_by(F.struct("severity", "n"), F.struct(-F.col("n"), F.col("severity"))).alias("m"))
    return best.select("type", "m.severity", "m.n")


@op("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY event_type")
def _(f: Frames) -> DataFrame:
    p = lambda q: F.round(F.percentile("value", F.lit(q)), 6)
    return f.table("events").groupBy("event_type").agg(p(0.5).alias("p50"), p(0.9).alias("p90"))


@op("agg_filter", "SELECT type, count(*) FILTER (severity = 'critical') AS n_critical, count(*) FILTER (severity = 'high') AS n_high FROM alert GROUP BY type")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").groupBy("type").agg(F.count_if(F.col("severity") == "critical").alias("n_critical"), F.count_if(F.col("severity") == "high").alias("n_high"))


_GROUPED = "SELECT type, severity, count(*) AS n FROM alert GROUP BY {0}"


@op("grouping_sets", _GROUPED.format("GROUPING SETS ((type), (severity), ())"))
def _(f: Frames) -> DataFrame:
    f.feed("alert").createOrReplaceTempView("grouping_sets_input")
    return f.spark.sql("SELECT type, severity, count(*) AS n FROM grouping_sets_input GROUP BY GROUPING SETS ((type), (severity), ())")


@op("cube", _GROUPED.format("CUBE (type, severity)"))
def _(f: Frames) -> DataFrame:
    return f.feed("alert").cube("type", "severity").agg(N())


@op("rollup", "SELECT type, item, summary, count(*) AS n FROM request GROUP BY ROLLUP (type, item, summary)")
def _(f: Frames) -> DataFrame:
    return f.feed("request").rollup("type", "item", "summary").agg(N())


_PIVOT = "SELECT type, count(*) FILTER (severity = 'critical') AS critical, count(*) FILTER (severity = 'high') AS high, count(*) FILTER (severity = 'warning') AS warning FROM alert GROUP BY type"


@op("pivot", _PIVOT)
def _(f: Frames) -> DataFrame:
    return f.feed("alert").groupBy("type").pivot("severity", ["critical", "high", "warning"]).agg(F.count(F.lit(1))).fillna(0)


@op("unpivot", f"SELECT type, severity, n FROM ({_PIVOT}) UNPIVOT (n FOR severity IN (critical, high, warning))")
def _(f: Frames) -> DataFrame:
    wide = f.feed("alert").groupBy("type").pivot("severity", ["critical", "high", "warning"]).agg(F.count(F.lit(1))).fillna(0)
    return wide.unpivot("type", ["critical", "high", "warning"], "severity", "n")


@op(
    "win_rank",
    """SELECT truth, n, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS q, round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd
 FROM (SELECT truth, split_part(truth, '#', 1) AS t, count(*) AS n FROM alert GROUP BY ALL) WINDOW w AS (PARTITION BY t ORDER BY n DESC, truth), v AS (PARTITION BY t ORDER BY n DESC)""",
)
def _(f: Frames) -> DataFrame:
    rows = f.feed("alert").groupBy("truth").agg(N()).withColumn("t", F.split_part("truth", F.lit("#"), F.lit(1)))
    w, v = W.partitionBy("t").orderBy(F.desc("n"), "truth"), W.partitionBy("t").orderBy(F.desc("n"))
    return rows.select(
        "truth", "n", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("q"),
        F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"),
    )


@op("win_lead_lag", "SELECT event_id, CAST(lag(event_id) OVER w AS VARCHAR) AS before, CAST(lead(event_id) OVER w AS VARCHAR) AS after, first(event_id) OVER w AS opening FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(f: Frames) -> DataFrame:
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return f.table("events").select("event_id", F.lag("event_id").over(w).cast("string").alias("before"), F.lead("event_id").over(w).cast("string").alias("after"), F.first("event_id").over(w).alias("opening"))


@op("win_rows", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 6 PRECEDING AND CURRENT ROW) AS n, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS total FROM events")
def _(f: Frames) -> DataFrame:
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return f.table("events").select("event_id", F.count(F.lit(1)).over(w.rowsBetween(-6, 0)).alias("n"), F.round(F.sum("value").over(w.rowsBetween(W.unboundedPreceding, 0)), 4).alias("total"))


@op("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(date_trunc('second', ts)) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")
def _(f: Frames) -> DataFrame:
    seconds = F.unix_timestamp(F.col("ts").cast("timestamp"))
    w = W.partitionBy("user_id").orderBy(seconds).rangeBetween(-86400, 0)
    return f.table("events").select("event_id", F.count(F.lit(1)).over(w).alias("n"))


@op("sort_multi", "SELECT ticket_id, severity FROM alert ORDER BY severity DESC NULLS LAST, ticket_id")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").select("ticket_id", "severity").orderBy(F.desc_nulls_last("severity"), "ticket_id")


@op("topk", "SELECT truth, count(*) AS n FROM alert GROUP BY truth ORDER BY n DESC, truth LIMIT 5")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").groupBy("truth").agg(N()).orderBy(F.desc("n"), "truth").limit(5)


@op("offset", "SELECT truth, count(*) AS n FROM alert GROUP BY truth ORDER BY n DESC, truth LIMIT 5 OFFSET 5")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").groupBy("truth").agg(N()).orderBy(F.desc("n"), "truth").offset(5).limit(5)


def _words(f: Frames, feed: str) -> DataFrame:
    return f.desc(feed).select(F.explode("words").alias("word"))


_SETS = "SELECT unnest(words) AS word FROM alert_desc", "SELECT unnest(words) AS word FROM request_desc"


def _set_op(name: str, sql: str, make) -> None:
    op(name, f"SELECT * FROM ({_SETS[0]}) {sql} SELECT * FROM ({_SETS[1]})")(lambda f: make(_words(f, "alert"), _words(f, "request")))


_set_op("union", "UNION ALL", lambda a, b: a.union(b))
_set_op("union_by_name", "UNION", lambda a, b: a.unionByName(b).distinct())
_set_op("intersect", "INTERSECT", lambda a, b: a.intersect(b))
_set_op("except", "EXCEPT", lambda a, b: a.subtract(b))
_set_op("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b))
_set_op("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))


def _view(f: Frames, feed: str) -> str:
    f.feed(feed).createOrReplaceTempView(f"sub_{feed}")
    return f"sub_{feed}"


_SCALAR = "SELECT truth, round(CAST(count(*) AS DOUBLE) / (SELECT count(*) FROM {0}), 6) AS part FROM {0} GROUP BY truth"
_EXISTS = "SELECT ticket_id FROM {0} a WHERE EXISTS (SELECT 1 FROM {0} b WHERE b.origin = a.origin AND b.severity = 'critical')"
_IN = "SELECT ticket_id FROM {0} WHERE origin NOT IN (SELECT origin FROM {0} WHERE severity = 'critical')"
for _name, _sql in (("scalar", _SCALAR), ("exists", _EXISTS), ("in", _IN)):
    op(f"subquery_{_name}", _sql.format("alert"))(lambda f, s=_sql: f.spark.sql(s.format(_view(f, "alert"))))


@op("cte_recursive", "SELECT desc_id, group_id FROM alert_e8_comp")
def _(f: Frames) -> DataFrame:
    """Closure up to three links in one recursive statement; components of this graph have no longer paths."""
    f.desc("alert").createOrReplaceTempView("closure_nodes")
    f.edges("alert", 0.8).select("a", "b").unionByName(f.edges("alert", 0.8).select(F.col("b").alias("a"), F.col("a").alias("b"))).createOrReplaceTempView("closure_links")
    steps = f.spark.sql("""WITH RECURSIVE reach(desc_id, r, depth) AS (SELECT desc_id, desc_id, 0 FROM closure_nodes UNION ALL
        SELECT l.b, reach.r, reach.depth + 1 FROM reach JOIN closure_links l ON reach.desc_id = l.a WHERE reach.depth < 3) SELECT desc_id, r FROM reach""")
    return steps.groupBy("desc_id").agg(F.min("r").alias("group_id"))


@op("dedup_latest", "SELECT origin, truth, ticket_id FROM (SELECT origin, truth, ticket_id, row_number() OVER (PARTITION BY origin, truth ORDER BY opened_at DESC, ticket_id) AS rn FROM alert) WHERE rn = 1")
def _(f: Frames) -> DataFrame:
    w = W.partitionBy("origin", "truth").orderBy(F.desc("opened_at"), "ticket_id")
    return f.feed("alert").withColumn("rn", F.row_number().over(w)).where("rn = 1").select("origin", "truth", "ticket_id")


@op("repartition", None)
def _(f: Frames) -> DataFrame:
    """Rows dealt by key and salt, then counted: how a hot key is spread."""
    dealt = f.feed("alert").withColumn("salt", F.pmod(F.xxhash64("ticket_id"), F.lit(4))).repartition("type", "salt")
    return dealt.groupBy("type", "salt").agg(N())


# scalar functions


def fn(name: str, twin: str | None):
    return query(f"fn_{name}", twin)


@fn(
    "string",
    """SELECT p_partkey, lower(p_name) AS a, upper(p_name) AS b, trim(' ' || p_name || ' ') AS c, length(p_name) AS d, substr(p_name, 2, 3) AS e, replace(p_name, 'o', '0') AS f, translate(p_name, 'ae', 'EA') AS g,
 concat_ws('-', p_brand, p_type) AS h, lpad(CAST(p_size AS VARCHAR), 4, '0') AS i, instr(p_name, ' ') AS j, reverse(p_name) AS k, split_part(p_name, ' ', 2) AS l, repeat('x', p_size % 3) AS m FROM part""",
)
def _(f: Frames) -> DataFrame:
    e = ["lower(p_name) a", "upper(p_name) b", "trim(concat(' ', p_name, ' ')) c", "length(p_name) d", "substr(p_name, 2, 3) e", "replace(p_name, 'o', '0') f", "translate(p_name, 'ae', 'EA') g",
         "concat_ws('-', p_brand, p_type) h", "lpad(cast(p_size as string), 4, '0') i", "instr(p_name, ' ') j", "reverse(p_name) k", "split_part(p_name, ' ', 2) l", "repeat('x', p_size % 3) m"]
    return f.table("part").selectExpr("p_partkey", *e)


@fn(
    "regex",
    "SELECT ticket_id, regexp_matches(description, '[0-9]+%') AS a, regexp_extract(description, 'srv([0-9]+)', 1) AS b, array_to_string(regexp_extract_all(description, '[0-9]+'), ',') AS c, regexp_replace(description, '[0-9]+', '#', 'g') AS d, len(regexp_extract_all(description, '[A-Z]')) AS e FROM alert",
)
def _(f: Frames) -> DataFrame:
    d = F.col("description")
    return f.feed("alert").select(
        "ticket_id", d.rlike("[0-9]+%").alias("a"), F.regexp_extract(d, "srv([0-9]+)", 1).alias("b"), F.array_join(F.regexp_extract_all(d, F.lit("[0-9]+"), F.lit(0)), ",").alias("c"),
        F.regexp_replace(d, "[0-9]+", "#").alias("d"), F.regexp_count(d, F.lit("[A-Z]")).cast("long").alias("e"),
    )


@fn("distance", "SELECT a.word AS a, b.word AS b, levenshtein(a.word, b.word) AS d FROM request_vocab a JOIN request_vocab b ON a.word < b.word")
def _(f: Frames) -> DataFrame:
    v = f.desc("request").select(F.explode("words").alias("word")).distinct()
    a, b = v.select(F.col("word").alias("a")), v.select(F.col("word").alias("b"))
    return a.join(b, F.col("a") < F.col("b")).withColumn("d", F.levenshtein("a", "b").cast("long"))


@fn("date", "SELECT event_id, strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS a, hour(ts) AS b, dayofweek(ts) + 1 AS c, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS d, strftime(CAST(ts AS DATE) + 7, '%Y-%m-%d') AS e, CAST(floor(epoch(ts)) AS BIGINT) AS f FROM events")
def _(f: Frames) -> DataFrame:
    t = F.col("ts").cast("timestamp")
    return f.table("events").select(
        "event_id", F.date_format(F.date_trunc("hour", t), "yyyy-MM-dd HH").alias("a"), F.hour(t).cast("long").alias("b"), F.dayofweek(t).cast("long").alias("c"),
        F.datediff(t, F.lit("2024-01-01").cast("date")).cast("long").alias("d"), F.date_format(F.date_add(t, 7), "yyyy-MM-dd").alias("e"), F.unix_timestamp(t).alias("f"),
    )


@fn("math", "SELECT event_id, round(value, 1) AS a, CAST(floor(value) AS BIGINT) AS b, CAST(ceil(value) AS BIGINT) AS c, round(ln(value), 6) AS d, round(sqrt(value), 6) AS e, round(pow(value, 2), 4) AS f, user_id % 7 AS g, greatest(value, 10) AS h, least(value, 10) AS i FROM events")
def _(f: Frames) -> DataFrame:
    return f.table("events").selectExpr("event_id", "round(value, 1) a", "floor(value) b", "ceil(value) c", "if(value = 0, double('-infinity'), round(ln(value), 6)) d", "round(sqrt(value), 6) e", "round(pow(value, 2), 4) f", "pmod(user_id, 7) g", "greatest(value, 10D) h", "least(value, 10D) i")


@fn(
    "array",
    """SELECT desc_id, len(list_distinct(words)) AS a, array_to_string(list_sort(words), ' ') AS b, array_to_string(words[1:2], ' ') AS c, coalesce(list_position(words, 'alert'), 0) AS d, list_contains(words, 'monitor') AS e FROM alert_desc""",
)
def _(f: Frames) -> DataFrame:
    w = F.col("words")
    return f.desc("alert").select(
        "desc_id", F.size(F.array_distinct(w)).cast("long").alias("a"), F.array_join(F.array_sort(w), " ").alias("b"), F.array_join(F.slice(w, 1, 2), " ").alias("c"),
        F.array_position(w, "alert").cast("long").alias("d"), F.array_contains(w, "monitor").alias("e"),
    )


@fn(
    "higher_order",
    "SELECT desc_id, array_to_string(list_transform(words, lambda w: upper(w)), ' ') AS a, array_to_string(list_filter(words, lambda w: length(w) > 4), ' ') AS b, len(list_filter(words, lambda w: w = 'full')) > 0 AS c, list_sum(list_transform(words, lambda w: length(w))) AS d FROM alert_desc",
)
def _(f: Frames) -> DataFrame:
    w = F.col("words")
    total = F.aggregate(w, F.lit(0).cast("long"), lambda s, x: s + F.length(x))
    return f.desc("alert").select(
        "desc_id", F.array_join(F.transform(w, F.upper), " ").alias("a"), F.array_join(F.filter(w, lambda x: F.length(x) > 4), " ").alias("b"), F.exists(w, lambda x: x == "full").alias("c"), total.alias("d"),
    )


@fn("map", "SELECT event_id, 'type=' || event_type || ',user=' || user_id AS a, event_type AS b FROM events")
def _(f: Frames) -> DataFrame:
    m = F.map_from_arrays(F.array(F.lit("type"), F.lit("user")), F.array("event_type", F.col("user_id").cast("string")))
    entries = F.array_join(F.array_sort(F.transform(F.map_entries(m), lambda e: F.concat(e["key"], F.lit("="), e["value"]))), ",")
    return f.table("events").select("event_id", entries.alias("a"), F.element_at(m, "type").alias("b"))


@fn("json", "SELECT event_id, json_extract_string(props, '$.k') AS a, CAST(json_extract_string(props, '$.k') AS BIGINT) AS b FROM events")
def _(f: Frames) -> DataFrame:
    return f.table("events").select("event_id", F.get_json_object("props", "$.k").alias("a"), F.from_json("props", "k bigint")["k"].alias("b"))


@fn("struct", "SELECT type, min(severity || ':' || ticket_id) AS lowest FROM alert GROUP BY type")
def _(f: Frames) -> DataFrame:
    best = F.min(F.struct("severity", "ticket_id")).alias("s")
    return f.feed("alert").groupBy("type").agg(best).select("type", F.concat_ws(":", "s.severity", "s.ticket_id").alias("lowest"))


@fn("hash", "SELECT desc_id, md5(clean) AS a, sha256(clean) AS b FROM alert_desc")
def _(f: Frames) -> DataFrame:
    return f.desc("alert").select("desc_id", F.md5("clean").alias("a"), F.sha2("clean", 256).alias("b"))


@fn("hash_wide", None)
def _(f: Frames) -> DataFrame:
    return f.desc("alert").select("desc_id", F.xxhash64("clean").alias("h"))


@fn("conditional", "SELECT event_id, CASE WHEN value > 100 THEN 'big' ELSE 'small' END AS a, coalesce(NULL, event_type) AS b, nullif(event_type, 'view') AS c, CASE WHEN user_id % 5 = 0 THEN NULL ELSE round(value / (user_id % 5), 6) END AS d FROM events")
def _(f: Frames) -> DataFrame:
    return f.table("events").selectExpr("event_id", "case when value > 100 then 'big' else 'small' end a", "coalesce(null, event_type) b", "nullif(event_type, 'view') c", "round(try_divide(value, user_id % 5), 6) d")


@fn("type_cast", "SELECT event_id, CAST(CAST(value AS DECIMAL(12, 2)) AS VARCHAR) AS a, CAST(TRY_CAST(event_type AS INTEGER) AS VARCHAR) AS b, CAST(user_id AS VARCHAR) AS c, strftime(ts + INTERVAL 36 HOUR, '%Y-%m-%d %H:%M:%S') AS d FROM events")
def _(f: Frames) -> DataFrame:
    return f.table("events").selectExpr("event_id", "cast(cast(value as decimal(12, 2)) as string) a", "cast(try_cast(event_type as int) as string) b", "cast(user_id as string) c", "date_format(ts + interval 36 hours, 'yyyy-MM-dd HH:mm:ss') d")


@fn(
    "vector",
    """SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 4) + 0.0 AS cosine
 FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 100 = 0""",
)
def _(f: Frames) -> DataFrame:
    """A stated query set (ids divisible by 100) against all vectors."""
    e = f.table("embeddings")
    a = e.where("vec_id % 100 = 0").select(F.col("vec_id").alias("a"), F.col("embedding").alias("x"))
    b = e.select(F.col("vec_id").alias("b"), F.col("embedding").alias("y"))
    return b.join(a, F.col("a") != F.col("b")).select("a", "b", (F.round(columns.cosine(F.col("x"), F.col("y")), 4) + F.lit(0.0)).alias("cosine"))


# functions for users


@query("udf_dice", "SELECT a, b, round(dice, 6) AS dice FROM alert_pairs")
def _(f: Frames) -> DataFrame:
    d = f.desc("alert")
    a, b = d.select(F.col("desc_id").alias("a"), F.col("words").alias("x")), d.select(F.col("desc_id").alias("b"), F.col("words").alias("y"))
    pairs = sharing_pairs(d).select("a", "b").join(a, "a").join(b, "b")
    return pairs.select("a", "b", F.round(columns.dice(F.col("x"), F.col("y")), 6).alias("dice"))


@query("udf_stem", f"SELECT word, stem FROM ({twins.stems(REQUEST.dictionary | REQUEST.include)}) JOIN request_vocab USING (word)")
def _(f: Frames) -> DataFrame:
    return f.desc("request").select(F.explode("words").alias("word")).distinct().withColumn("stem", columns.porter_stem("word"))


@query("udf_stem_row", f"SELECT word, stem FROM ({twins.stems(REQUEST.dictionary | REQUEST.include)}) JOIN request_vocab USING (word)")
def _(f: Frames) -> DataFrame:
    return f.desc("request").select(F.explode("words").alias("word")).distinct().withColumn("stem", columns.porter_stem_row("word"))


@query("udaf_label", "SELECT group_id, coalesce(label, '') AS label FROM alert_e8_l_label")
def _(f: Frames) -> DataFrame:
    return f.cliques("alert", 0.8).join(f.desc("alert"), "desc_id").groupBy("group_id").agg(columns.label_of("clean").alias("label"))


@query("udtf_ngrams", "SELECT desc_id, array_to_string(words[i + 1:i + 2], ' ') AS gram, i AS pos FROM (SELECT desc_id, words, unnest(range(0, len(words) - 1)) AS i FROM alert_desc)")
def _(f: Frames) -> DataFrame:
    sqlapi.register(f.spark, ALERT)
    f.desc("alert").createOrReplaceTempView("ngram_texts")
    return f.spark.sql("SELECT desc_id, gram, CAST(pos AS BIGINT) AS pos FROM ngram_texts, LATERAL issue_ngrams(clean, 2)")


@query("sql_api_pipeline", "SELECT clean, n_tickets AS n FROM alert_desc")
def _(f: Frames) -> DataFrame:
    sqlapi.register(f.spark, ALERT)
    f.feed("alert").createOrReplaceTempView("api_tickets")
    return sqlapi.issue_counts(f.spark, "api_tickets")


@query("udf_map_arrow", "SELECT clean, len(string_split(clean, ' ')) AS n_tokens FROM alert_desc")
def _(f: Frames) -> DataFrame:
    return f.desc("alert").select("clean").mapInArrow(columns.arrow_tokens, "clean string, n_tokens long")


@query("st_tumbling", "SELECT strftime(date_trunc('hour', opened_at), '%Y-%m-%d %H') AS opening, truth, count(*) AS n FROM alert GROUP BY ALL")
def _(f: Frames) -> DataFrame:
    rows = f.feed("alert").groupBy(F.window("opened_at", "1 hour").alias("w"), "truth").agg(N())
    return rows.select(F.date_format("w.start", "yyyy-MM-dd HH").alias("opening"), "truth", "n")


@query("st_sliding", "SELECT strftime(date_trunc('hour', opened_at) - to_hours(i), '%Y-%m-%d %H') AS opening, type, count(*) AS n FROM alert, (SELECT unnest(range(0, 6)) AS i) GROUP BY ALL")
def _(f: Frames) -> DataFrame:
    rows = f.feed("alert").groupBy(F.window("opened_at", "6 hours", "1 hour").alias("w"), "type").agg(N())
    return rows.select(F.date_format("w.start", "yyyy-MM-dd HH").alias("opening"), "type", "n")


@query(
    "st_session",
    """SELECT origin, strftime(min(opened_at), '%Y-%m-%d %H:%M:%S') AS opening, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY origin ORDER BY opened_at, ticket_id ROWS UNBOUNDED PRECEDING) AS s FROM
 (SELECT *, CASE WHEN opened_at < lag(opened_at) OVER (PARTITION BY origin ORDER BY opened_at, ticket_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM alert)) GROUP BY origin, s""",
)
def _(f: Frames) -> DataFrame:
    rows = f.feed("alert").groupBy(F.session_window("opened_at", "30 minutes").alias("w"), "origin").agg(N())
    return rows.select("origin", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("opening"), "n")


@query("st_dedup", "SELECT DISTINCT origin, truth FROM alert")
def _(f: Frames) -> DataFrame:
    return f.feed("alert").dropDuplicates(["origin", "truth"]).select("origin", "truth")


@query("st_novel", "SELECT clean, ticket_id FROM (SELECT clean, ticket_id, row_number() OVER (PARTITION BY clean ORDER BY opened_at, ticket_id) AS rn FROM alert_prep WHERE clean <> '') WHERE rn = 1")
def _(f: Frames) -> DataFrame:
    seen = f.prep("alert").where("clean <> ''").groupBy("clean").agg(F.min_by("ticket_id", F.struct("opened_at", "ticket_id")).alias("ticket_id"))
    return seen.select("clean", "ticket_id")


@query("st_apply_model", "SELECT ticket_id, issue, route FROM alert_issues")
def _(f: Frames) -> DataFrame:
    from issuetext.plans.pipeline import IssueModel

    return IssueModel.fit(f.prep("alert"), f.system_issues()).apply(prepare.clean_descriptions(f.feed("alert"), ALERT))


@query("st_keywords", "SELECT word, CAST(sum(n_tickets) AS BIGINT) AS freq FROM (SELECT unnest(list_distinct(words)) AS word, n_tickets FROM alert_desc) GROUP BY word")
def _(f: Frames) -> DataFrame:
    from issuetext.operators.keywords import word_frequency

    return word_frequency(f.desc("alert"), "ticket")


# the same on Structured Streaming: the events of the folder arrive as a stream and are worked off to the end


#: As a pattern, since a stream takes a lone file by its plain name for a folder.
_ARRIVING = "{}/events.parque[t]"


def _arrived(f: Frames) -> DataFrame:
    return live.alert_stream(f.spark, _ARRIVING.format(f.sf_dir))


def _appended(f: Frames, rows: DataFrame) -> DataFrame:
    return live.run_to_end(rows, scratch_path(f.spark, "stream"), scratch_path(f.spark, "progress"))


def _complete(f: Frames, rows: DataFrame) -> DataFrame:
    return live.run_to_table(rows, scratch_path(f.spark, "stream"), scratch_path(f.spark, "progress"))


_TWINS = {
    "tumbling": "SELECT strftime(date_trunc('hour', opened_at), '%Y-%m-%d %H') AS opening, truth, count(*) AS n FROM alert GROUP BY ALL",
    "sliding": "SELECT strftime(date_trunc('hour', opened_at) - to_hours(i), '%Y-%m-%d %H') AS opening, type, count(*) AS n FROM alert, (SELECT unnest(range(0, 6)) AS i) GROUP BY ALL",
    "dedup": "SELECT DISTINCT origin, truth FROM alert",
    "novel": "SELECT DISTINCT clean FROM alert_prep WHERE clean <> ''",
    "model": "SELECT ticket_id, issue, route FROM alert_issues",
    "keywords": "SELECT word, count(*) AS freq FROM (SELECT unnest(list_distinct(words)) AS word FROM alert_prep) GROUP BY word",
    "join": """SELECT v.event_id AS view_id, e.event_id AS error_id FROM events v JOIN events e ON v.user_id = e.user_id AND v.event_type = 'view' AND e.event_type = 'error'
 AND e.ts > v.ts AND e.ts <= v.ts + INTERVAL 10 MINUTE""",
}


@query("live_tumbling", _TWINS["tumbling"])
def _(f: Frames) -> DataFrame:
    rows = _complete(f, live.windowed_counts(_arrived(f), "truth", "1 hour"))
    return rows.select(F.date_format("opening", "yyyy-MM-dd HH").alias("opening"), "truth", "n")


@query("live_sliding", _TWINS["sliding"])
def _(f: Frames) -> DataFrame:
    rows = _complete(f, live.windowed_counts(_arrived(f), "type", "6 hours", "1 hour"))
    return rows.select(F.date_format("opening", "yyyy-MM-dd HH").alias("opening"), "type", "n")


@query("live_dedup", _TWINS["dedup"])
def _(f: Frames) -> DataFrame:
    return _appended(f, live.suppress_duplicates(_arrived(f), "4000 days").select("origin", "truth"))


@query("live_novel", _TWINS["novel"])
def _(f: Frames) -> DataFrame:
    return _appended(f, live.novel_descriptions(_arrived(f), ALERT)).select("clean")


@query("live_apply_model", _TWINS["model"])
def _(f: Frames) -> DataFrame:
    from issuetext.plans.pipeline import IssueModel

    model = written(IssueModel.fit(f.prep("alert"), f.system_issues()).table, "model")
    return _appended(f, live.apply_model(_arrived(f), ALERT, model))


@query("live_keywords", _TWINS["keywords"])
def _(f: Frames) -> DataFrame:
    path = scratch_path(f.spark, "stream")
    live.merge_keywords(_arrived(f), ALERT, path, scratch_path(f.spark, "progress")).awaitTermination()
    return f.spark.read.schema("word string, freq long, batch int").parquet(path).groupBy("word").agg(F.sum("freq").alias("freq"))


@query("live_views_then_errors", _TWINS["join"])
def _(f: Frames) -> DataFrame:
    return _appended(f, live.views_then_errors(f.spark, _ARRIVING.format(f.sf_dir)))
