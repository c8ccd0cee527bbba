"""Report feeds: pure projections of the given tables to one ticket schema.

Every feed has the columns ticket_id, feed, kind, lang, opened_at, origin, severity, category, type,
item, summary, description and truth (the class a report was made from, or null).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TICKET = (
    "ticket_id", "feed", "kind", "lang", "opened_at", "origin", "severity", "category", "type", "item", "summary",
    "description", "truth",
)

#: Wording of the alert classes: event type, then one phrase for each quarter of props.k.
PHRASES = {
    "error": ("database listener stopped responding", "application process terminated with fatal error",
              "disk failure reported by storage controller", "network interface dropping packets"),
    "click": ("web page response time slow", "session cache hit ratio low", "load balancer pool member down",
              "certificate about to expire"),
    "view": ("filesystem space almost full", "report query running long", "index rebuild not finished",
             "memory utilization too high"),
    "purchase": ("payment queue depth growing", "order batch job failed", "message broker channel closed",
                 "backup job missed schedule"),
    "signup": ("mail relay delivery delayed", "directory service login failure", "password sync agent hung",
               "SwapUsed_Alarm swap space low"),
}

#: Wording of the request classes: canonical action by return flag, then its other names.
ACTIONS = {"R": ("return", "refund", "reimburse"), "A": ("approve", "accept", "confirm"), "N": ("cancel", "revoke", "withdraw")}
NOUNS = ("anvil", "bolt", "gear", "gizmo", "plate", "ring", "rod", "widget")
ADJECTIVES = ("blue", "cold", "hot", "large", "new", "old", "red", "small")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _ticket(df: DataFrame, **columns: Column) -> DataFrame:
    return df.select(*[columns.get(c, F.lit(None).cast("string")).alias(c) for c in TICKET])


def _severity(value: Column) -> Column:
    return F.when(value >= 110, "critical").when(value >= 35, "high").otherwise("warning")


def _alert_columns(events: DataFrame) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("int")
    bucket = F.when(k < 50, 0).when(k < 75, 1).when(k < 90, 2).otherwise(3)
    return events.withColumns({"k": k, "bucket": bucket, "severity": _severity(F.col("value"))})


def alert_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Machine-written alerts of 20 classes, from events."""
    return alerts_of(table(spark, sf_dir, "events"))


def alerts_of(events: DataFrame) -> DataFrame:
    """The alert feed of any batch or stream with the columns of events."""
    e = _alert_columns(events)
    names = F.create_map(*[F.lit(x) for t, texts in PHRASES.items() for b, p in enumerate(texts) for x in (f"{t}#{b}", p)])
    truth = F.concat_ws("#", "event_type", F.col("bucket").cast("string"))
    phrase, user, key = names[truth], F.col("user_id").cast("string"), F.col("k").cast("string")
    form = F.col("event_id") % 3
    text = (
        F.when(F.col("event_id") % 11 == 10, F.concat(F.lit("srv"), user, F.lit("x - srv"), key, F.lit("z")))
        .when(form == 0, F.concat(F.lit("Monitor alert on srv"), user, F.lit("x: /export/home "), phrase))
        .when(
            form == 1,
            F.concat(F.lit("Monitor "), "severity", F.lit(" alert on srv"), user, F.lit("x at "),
                     F.date_format("ts", "yyyy-MM-dd HH:mm:ss"), F.lit(" for "), phrase, F.lit(" "), key, F.lit("%")),
        )
        .otherwise(F.concat(F.lit("alert Monitor node=srv"), user, F.lit("x key="), key, F.lit(": "), phrase, F.lit(" "), "severity"))
    )
    return _ticket(
        e, ticket_id=F.col("event_id").cast("string"), feed=F.lit("alert"), kind=F.lit("system"), lang=F.lit("en"),
        opened_at=F.col("ts").cast("timestamp"), origin=F.concat(F.lit("srv"), user), severity=F.col("severity"),
        category=F.lit("monitoring"), type=F.col("event_type"), description=text, truth=truth,
    )


def alert_feed_hard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Alerts whose classes differ in event type and severity only (not adjusted to any result)."""
    e = _alert_columns(table(spark, sf_dir, "events"))
    user, key = F.col("user_id").cast("string"), F.col("k").cast("string")
    form = F.col("event_id") % 3
    text = (
        F.when(F.col("event_id") % 11 == 10, F.concat(F.lit("srv"), user, F.lit("x - srv"), key, F.lit("z")))
        .when(form == 0, F.concat(F.lit("Monitor alert on srv"), user, F.lit("x: /export/home "), "event_type", F.lit(" rate is "), "severity"))
        .when(
            form == 1,
            F.concat(F.lit("Monitor "), "severity", F.lit(" alert on srv"), user, F.lit("x at "), F.date_format("ts", "yyyy-MM-dd HH:mm:ss"),
                     F.lit(" for "), "event_type", F.lit(" "), "event_type", F.lit("Rate_Alarm "), key, F.lit("% used")),
        )
        .otherwise(F.concat(F.lit("alert Monitor node=srv"), user, F.lit("x key="), key, F.lit(" msg=sev"), key, F.lit(" "), "event_type", F.lit(" rate "), "severity"))
    )
    return _ticket(
        e, ticket_id=F.col("event_id").cast("string"), feed=F.lit("alert_hard"), kind=F.lit("system"), lang=F.lit("en"),
        opened_at=F.col("ts").cast("timestamp"), origin=F.concat(F.lit("srv"), user), severity=F.col("severity"),
        category=F.lit("monitoring"), type=F.col("event_type"), description=text,
        truth=F.concat_ws("#", "event_type", "severity"),
    )


def request_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Human-written requests of 24 classes, from lineitem, part and orders (two equi-joins)."""
    line = table(spark, sf_dir, "lineitem")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate", "o_orderpriority")
    rows = line.join(part, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    text = lambda c: F.col(c).cast("string")
    names = F.create_map(*[F.lit(x) for flag, words in ACTIONS.items() for n, w in enumerate(words) for x in (f"{flag}{n}", w)])
    base = names[F.concat("l_returnflag", (F.col("l_linenumber") % 3).cast("string"))]
    ending = F.when(F.col("l_suppkey") % 3 == 0, "").when(F.col("l_suppkey") % 3 == 1, "ed").otherwise("ing")
    act, adj, noun = F.concat(base, ending), F.split_part("p_name", F.lit(" "), F.lit(1)), F.split_part("p_name", F.lit(" "), F.lit(2))
    rows = rows.withColumns({"act": act, "adj": adj, "noun": noun})
    slip = (F.col("l_orderkey") % 7 == 0) & (F.length("noun") >= 4)
    rows = rows.withColumn("said", F.when(slip, F.concat(F.substring("noun", 1, 1), F.expr("substr(noun, 3)"))).otherwise(F.col("noun")))
    n, form, say = text("l_orderkey"), F.col("l_orderkey") % 5, F.lit
    body = (
        F.when(F.col("l_orderkey") % 13 == 0, F.concat(say("REQ-"), n, say(" REQ-"), text("l_partkey")))
        .when(form == 0, F.concat(say("please "), "act", say(" the "), "adj", say(" "), "said", say(" for order "), n))
        .when(form == 1, F.concat(say("need to "), "act", say(" "), "adj", say(" "), "said"))
        .when(form == 2, F.concat("adj", say(" "), "said", say(" "), "act", say(" not working since morning @ 10.0."),
                                  (F.col("l_partkey") % 256).cast("string"), say("."), (F.col("l_suppkey") % 256).cast("string")))
        .when(form == 3, F.concat(say("unable to "), "act", say(" "), "said", say(" REQ-"), n))
        .otherwise(F.concat(say("user reports "), "said", say(" "), "act", say(" problem, "), "adj"))
    )
    cents = F.round(F.col("l_extendedprice") * 100).cast("long").cast("string")
    ident = F.md5(F.concat_ws("|", n, text("l_linenumber"), text("l_partkey"), text("l_suppkey"), cents, F.date_format("l_shipdate", "yyyy-MM-dd")))
    canonical = F.create_map(*[F.lit(x) for flag, words in ACTIONS.items() for x in (flag, words[0])])[F.col("l_returnflag")]
    out = _ticket(
        rows, ticket_id=ident, feed=F.lit("request"), kind=F.lit("user"), lang=F.lit("en"), opened_at=F.col("o_orderdate").cast("timestamp"),
        origin=F.concat(F.lit("supplier"), text("l_suppkey")), severity=F.col("o_orderpriority"), category=F.lit("parts"), type=F.col("p_type"),
        item=F.col("p_brand"), summary=F.col("noun"), description=body, truth=F.concat_ws("#", canonical, "noun"),
    )
    return out


def first_line_feed(spark: SparkSession, sf_dir: str, lang: str = "en") -> DataFrame:
    """First lines of documents of one language."""
    d = table(spark, sf_dir, "documents").where(F.col("lang") == lang).withColumn("line", F.split_part("text", F.lit("\n"), F.lit(1)))
    return _ticket(
        d, ticket_id=F.col("doc_id").cast("string"), feed=F.lit("first_line"), kind=F.lit("user"), lang=F.col("lang"), opened_at=F.lit(None).cast("timestamp"),
        origin=F.col("source"), category=F.col("lang"), type=F.col("source"), description=F.col("line"), truth=F.col("line"),
    )


def short_line_feed(spark: SparkSession, sf_dir: str, lang: str = "en", longest: int = 120) -> DataFrame:
    """Every line of at most `longest` characters."""
    d = table(spark, sf_dir, "documents").where(F.col("lang") == lang)
    d = d.select("doc_id", "lang", "source", F.posexplode(F.split("text", "\n")).alias("at", "line")).where((F.length("line") <= longest) & (F.trim("line") != ""))
    return _ticket(
        d, ticket_id=F.concat_ws(":", F.col("doc_id").cast("string"), F.col("at").cast("string")), feed=F.lit("short_line"), kind=F.lit("user"), lang=F.col("lang"),
        opened_at=F.lit(None).cast("timestamp"), origin=F.col("source"), category=F.col("lang"), type=F.col("source"), description=F.col("line"), truth=F.col("line"),
    )


def turn_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What users say in conversations."""
    c = table(spark, sf_dir, "conversations").where("role = 'user'")
    return _ticket(
        c, ticket_id=F.concat_ws(":", F.col("conv_id").cast("string"), F.col("turn").cast("string")), feed=F.lit("turn"), kind=F.lit("user"),
        opened_at=F.lit(None).cast("timestamp"), category=F.col("role"), description=F.col("text"),
    )


def title_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Titles of pages, entities unescaped."""
    title = F.regexp_extract("html", r"<title>([^<]*)</title>", 1)
    for entity, sign in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        title = F.replace(title, F.lit(entity), F.lit(sign))
    host = F.regexp_extract("url", r"://([^/?#]*)", 1)
    p = table(spark, sf_dir, "pages")
    return _ticket(
        p, ticket_id=F.col("page_id").cast("string"), feed=F.lit("title"), kind=F.lit("user"), opened_at=F.lit(None).cast("timestamp"),
        origin=host, description=title, truth=title,
    )


def passage_feed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark passages, each its own class."""
    b = table(spark, sf_dir, "benchmark")
    return _ticket(
        b, ticket_id=F.col("item_id").cast("string"), feed=F.lit("passage"), kind=F.lit("user"), opened_at=F.lit(None).cast("timestamp"),
        description=F.col("text"), truth=F.col("item_id").cast("string"),
    )


FEEDS = {
    "alert": alert_feed, "alert_hard": alert_feed_hard, "request": request_feed, "first_line": first_line_feed,
    "short_line": short_line_feed, "turn": turn_feed, "title": title_feed, "passage": passage_feed,
}
