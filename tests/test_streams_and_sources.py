"""Streams against their batch twins; formats and sinks by round trip."""

from __future__ import annotations

import json

import pytest
from pyspark.sql import functions as F

from issuetext.functions import columns, sqlapi
from issuetext.operators import prepare
from issuetext.plans import queries_prepare, queries_relational  # noqa: F401
from issuetext.plans.cartridges import ALERT
from issuetext.plans.frames import Frames
from issuetext.plans.pipeline import IssueModel
from issuetext.plans.registry import QUERIES
from issuetext.sources import feeds, readers
from issuetext.streaming import live

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """The events in four files, in order of time."""
    path = tmp_path_factory.mktemp("events")
    events = spark.read.parquet(f"{SF}/events.parquet")
    cuts = events.approxQuantile("event_id", [0.25, 0.5, 0.75], 0.0)
    for n, (low, high) in enumerate(zip([-1, *cuts], [*cuts, 1e18], strict=True)):
        events.where((F.col("event_id") > low) & (F.col("event_id") <= high)).coalesce(1).write.mode("append").parquet(f"{path}/all")
    return f"{path}/all"


def same(a, b):
    b = b.select(*a.columns)
    return a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


def run(rows, tmp_path, mode="append"):
    return live.run_to_end(rows, str(tmp_path / "out"), str(tmp_path / "checkpoint"), mode)


def memory(rows, name, mode):
    query = rows.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    query.awaitTermination()
    return rows.sparkSession.table(name)


def test_model_on_a_stream(spark, folder, tmp_path):
    table = spark.createDataFrame([("monitor alert on web page response time slow", "slow pages", "cluster")], "clean string, issue string, route string")
    out = run(live.apply_model(live.alert_stream(spark, folder), ALERT, table), tmp_path)
    batch = live.apply_model(feeds.alert_feed(spark, SF), ALERT, table)
    assert same(out, batch) and out.where("issue is not null").count() > 0


@pytest.mark.parametrize(("query", "length", "step", "key"), [("st_tumbling", "1 hour", None, "truth"), ("st_sliding", "6 hours", "1 hour", "type")])
def test_windows(spark, folder, query, length, step, key):
    rows = memory(live.windowed_counts(live.alert_stream(spark, folder), key, length, step, "400 days"), f"w_{query}", "complete")
    assert same(rows.select(F.date_format("opening", "yyyy-MM-dd HH").alias("opening"), key, "n"), QUERIES[query](spark, SF))


def test_sessions(spark, folder):
    rows = memory(live.session_counts(live.alert_stream(spark, folder), late="400 days"), "sessions", "complete")
    assert same(rows.select("origin", F.date_format("opening", "yyyy-MM-dd HH:mm:ss").alias("opening"), "n"), QUERIES["st_session"](spark, SF))


def test_late_rows_are_dropped(spark, tmp_path):
    source = tmp_path / "in"
    row = lambda i, at: [(i, at, 1, "error", 5.0, '{"k": 1}')]
    schema = "event_id long, ts string, user_id long, event_type string, value double, props string"
    put = lambda i, at: spark.createDataFrame(row(i, at), schema).withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(str(source))
    put(3, "2024-01-01 10:00:00")
    counts = live.windowed_counts(live.alert_stream(spark, str(source)), "type", "1 hour", late="1 hour")
    step = lambda: run(counts, tmp_path).orderBy("opening").collect()  # noqa: E731  a restart from the checkpoint each time
    step()
    put(6, "2024-01-01 14:00:00")
    step()
    put(9, "2024-01-01 10:30:00")  # later than the watermark of 13:00
    step()
    put(12, "2024-01-01 18:00:00")
    rows = step()
    assert [(r["opening"].hour, r["n"]) for r in rows] == [(10, 1), (14, 1)]


def test_duplicates_and_novelty(spark, folder, tmp_path):
    alerts = live.alert_stream(spark, folder)
    out = run(live.suppress_duplicates(alerts, "400 days").select("origin", "truth"), tmp_path / "d")
    assert same(out, QUERIES["st_dedup"](spark, SF))
    new = run(live.novel_descriptions(alerts, ALERT), tmp_path / "n")
    assert same(new, QUERIES["st_novel"](spark, SF))


def test_interval_join(spark, folder, tmp_path):
    out = run(live.views_then_errors(spark, folder), tmp_path)
    assert same(out, QUERIES["op_join_interval"](spark, SF))


def test_running_keywords_and_refit(spark, folder, tmp_path):
    alerts = live.alert_stream(spark, folder)
    for _ in range(2):  # a second run from the checkpoint adds nothing
        live.merge_keywords(alerts, ALERT, str(tmp_path / "k"), str(tmp_path / "kc")).awaitTermination()
    total = spark.read.parquet(str(tmp_path / "k")).groupBy("word").agg(F.sum("freq").alias("freq"))
    assert same(total, QUERIES["st_keywords"](spark, SF))
    fit = lambda tickets: prepare.distinct_descriptions(prepare.clean_descriptions(tickets, ALERT)).select("clean", "n_tickets")
    live.refit(alerts, fit, str(tmp_path / "r"), str(tmp_path / "rc")).awaitTermination()
    models = spark.read.parquet(str(tmp_path / "r" / "model"))
    last = models.where(F.col("version") == models.agg(F.max("version")).first()[0]).select("clean", "n_tickets")
    assert same(last, QUERIES["prep_distinct"](spark, SF).select("clean", "n_tickets"))


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_formats(spark, tmp_path, kind):
    rows = feeds.alert_feed(spark, SF).select(*[f.name for f in readers.EXPORT.fields])
    writer = rows.write.option("header", True).option("escape", '"') if kind == "csv" else rows.write
    writer = writer.option("timestampFormat", "yyyy-MM-dd'T'HH:mm:ss.SSSSSS") if kind in ("csv", "json") else writer
    writer.format(kind).save(str(tmp_path / kind))
    found = readers.read_export(spark, str(tmp_path / kind), kind).cache()
    assert same(found.select(*rows.columns), rows)
    if kind in ("csv", "json"):
        assert found.where(f"{readers.BAD} is not null").count() == 0


def test_bad_records_and_text(spark, tmp_path):
    (tmp_path / "x.json").write_text('{"ticket_id": "1"}\n{broken\n')
    found = readers.read_export(spark, str(tmp_path / "x.json"), "json").cache()
    assert [r[readers.BAD] for r in found.orderBy(F.desc_nulls_last("ticket_id")).collect()] == [None, "{broken"]
    assert readers.read_export(spark, str(tmp_path / "x.json"), "text").count() == 2


def test_jdbc_options():
    assert readers.jdbc_options("jdbc:x", "t", "id", 0, 10, 4)["numPartitions"] == "4"
    with pytest.raises(ValueError, match="range"):
        readers.jdbc_options("jdbc:x", "t", "id", 0, 10, 0)


def test_archive_of_days(spark, tmp_path):
    (tmp_path / "2024-01-02.jsonl").write_text("".join(json.dumps({"ticket_id": str(i), "description": "d"}) + "\n" for i in range(3)))
    rows = spark.read.format(readers.archive_source(spark)).options(path=str(tmp_path), to="2024-01-04", **{"from": "2024-01-01"}).load()
    assert rows.count() == 3 and {str(r["day"]) for r in rows.collect()} == {"2024-01-02"}


def test_sinks(spark, tmp_path):
    issues = feeds.alert_feed(spark, SF).select("ticket_id", "feed", "opened_at", "truth")
    readers.write_issues(issues, str(tmp_path / "issues"))
    back = spark.read.parquet(str(tmp_path / "issues"))
    assert back.count() == issues.count() and {"feed", "opened_date"} <= set(back.columns)
    desc = Frames(spark, SF).desc("alert")
    spark.sql("DROP TABLE IF EXISTS bucketed_desc")
    readers.write_bucketed(desc, "bucketed_desc", 4)
    joined = spark.table("bucketed_desc").hint("merge").join(spark.table("bucketed_desc").select("desc_id", F.col("clean").alias("c")), "desc_id")
    plan = joined._jdf.queryExecution().executedPlan().toString()
    assert "Exchange hashpartitioning" not in plan and joined.count() == desc.count()
    spark.sql("DROP TABLE bucketed_desc")


def test_functions_for_users(spark):
    d = Frames(spark, SF).desc("alert")
    both = d.select("words").withColumn("s", columns.porter_stem(F.element_at("words", 1))).withColumn("r", columns.porter_stem_row(F.element_at("words", 1)))
    assert both.where("s <> r").count() == 0
    sqlapi.register(spark, ALERT)
    assert spark.sql("SELECT round(issue_dice(array('a', 'b', 'b'), array('b', 'c')), 3)").first()[0] == 0.5
    assert spark.sql("SELECT issue_stem('opening')").first()[0] == "open"
    assert [tuple(r) for r in spark.sql("SELECT * FROM issue_ngrams('a b c', 2)").collect()] == [("a b", 0), ("b c", 1)]
    assert spark.createDataFrame([("a b",)], "t string").select(columns.dice(F.split("t", " "), F.array(F.lit("a")))).first()[0] == 2 / 3


def test_model_fit_ignores_unresolved(spark):
    ready = prepare.clean_descriptions(feeds.alert_feed(spark, SF), ALERT)
    issues = ready.select("ticket_id", F.lit(None).cast("string").alias("issue"), F.lit("none").alias("route"))
    assert IssueModel.fit(ready, issues).table.count() == 0


def test_lexicon_and_synonym_files(spark, tmp_path):
    from issuetext.operators import keywords, normalize

    (tmp_path / "lexicon.tsv").write_text("Slow\tadjective\nslow\tadverb\nthe\tdeterminer\npage\tnoun\n\n")
    lexicon = keywords.read_lexicon(spark, str(tmp_path / "lexicon.tsv"))
    freq = spark.createDataFrame([("slow", 3), ("the", 9), ("page", 2), ("zzz", 1)], "word string, freq long")
    assert {r["word"]: r["freq"] for r in keywords.content_words(freq, lexicon).collect()} == {"slow": 3, "page": 2}
    (tmp_path / "synonyms.tsv").write_text("exec\trunning\texecution\nlone\n\nlate\t Delay\n")
    pairs = normalize.read_synonyms(spark, str(tmp_path / "synonyms.tsv"))
    assert {tuple(r) for r in pairs.collect()} == {("running", "exec"), ("execution", "exec"), ("delay", "late")}
    vocab = spark.createDataFrame([("running", 5), ("delay", 1)], "word string, freq long")
    named = {r["word"]: r["canonical"] for r in normalize.synonym_map(pairs, vocab).collect()}
    assert named == {"exec": "running", "running": "running", "execution": "running", "late": "delay", "delay": "delay"}


def test_settled_deletes_what_it_passed_through(spark):
    import os

    from issuetext.plans.storage import settled, shared_dir, written

    kept = []

    def make():
        kept.append(written(spark.range(5), "settled-a"))
        return written(kept[0].selectExpr("id * 2 as id"), "settled-b").where("id > 2")

    out = settled(make, "settled-c")
    assert sorted(r["id"] for r in out.collect()) == [4, 6, 8]
    left = {name.rsplit("-", 1)[0] for _, folders, _ in os.walk(shared_dir(spark).removeprefix("file:")) for name in folders}
    assert "settled-c" in left and not left & {"settled-a", "settled-b"}


def test_colliding_ids_raise(spark):
    desc = spark.createDataFrame([(1, "a"), (1, "b"), (2, "c")], "desc_id long, clean string")
    with pytest.raises(ValueError):
        prepare.check_ids(desc)
    prepare.check_ids(desc.where("clean <> 'b'"))
