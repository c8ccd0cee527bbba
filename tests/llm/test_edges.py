"""Long texts, hot keys, null ids and empty side tables of the corpus operators."""

from __future__ import annotations

import hashlib

import pytest

pytest.importorskip("issuetext._tokenizer_assets")

from issuetext.llm import fingerprint, license_scan, line_dedup, queries, simhash, url_filter, warc  # noqa: E402
from issuetext.plans.storage import scratch_path, written  # noqa: E402

DOC = "doc_id long, text string"
PAGES = "page_id long, url string, html string"


def test_archives_with_a_hot_digest_and_a_long_payload(spark):
    hot, long = "h" * 1500, "long é\r\n\r\n" * 300_000
    rows = [(i, f"http://a/{i}", hot if i % 3 == 0 else f"{i}" * 700) for i in range(1, 240)] + [(900, "u", long), (901, "u", long)]
    pages = spark.createDataFrame(rows, PAGES)
    records = written(warc.read_archives(spark, warc.write_archives(pages, scratch_path(spark, "edge-archives"))), "edge-records")
    found = {r["page_id"]: r for r in warc.resolve_revisits(records).collect()}
    assert len(found) == len(rows)
    assert {r["refers_to"] for p, r in found.items() if p < 237 and p % 3 == 0} == {237} and found[237]["record_type"] == "response"
    assert found[900]["refers_to"] == 901 and found[900]["payload_bytes"] == len(long.encode())
    assert found[900]["payload_digest"] == hashlib.sha1(long.encode()).hexdigest()


def test_urls_of_a_hot_alias_and_odd_lengths(spark):
    rules = [url_filter.Rule("b.com", "/x", "block"), url_filter.Rule("a.b.com", "", "allow"), url_filter.Rule("bad.net", "/", "block")]
    link = "<link rel=canonical href='http://bad.net/home'>"
    rows = [(i, f"http://p{i}.org/", link) for i in range(300)] + [(900, "http://q.org/" + "y" * 100_000, ""), (901, "http://a.b.com/x", "")]
    pages = spark.createDataFrame(rows, PAGES)
    nothing = spark.createDataFrame([], "src string, dst string")
    found = {r["page_id"]: r for r in url_filter.judge_urls(pages, rules, nothing).collect()}
    assert {found[i]["verdict"] for i in range(300)} == {"block"} and {found[i]["rule"] for i in range(300)} == {None}
    assert len(found[900]["path"]) == 100_001 and found[900]["verdict"] == "allow"
    assert found[901]["rule"] == "a.b.com"  # of two rules as long as each other the first by name
    moved = spark.createDataFrame([("http://q.org/" + "y" * 100_000, "http://p7.org/"), (None, "http://p7.org/"), ("http://z.org/", None)], "src string, dst string")
    assert {r["page_id"]: r["verdict"] for r in url_filter.judge_urls(pages, rules, moved).collect()}[900] == "block"
    assert {r["verdict"] for r in url_filter.judge_urls(pages, [], moved).collect()} == {"allow"}


def test_verdicts_of_the_contract_rules(spark, tmp_path):
    urls = [("http://a.com/en/1", "com/en/", "block"), ("http://x.example.com/en/70", "example.com/en/7", "allow"), ("http://b.net/de/8", "net/de/", "allow"),
            ("http://m.example.net/de/81", "example.net/de/8", "block"), ("http://example.net/de/9", "net/de/", "allow"), ("http://c.org/es/", "org/es/", "block"), ("http://c.org/en/", None, "allow")]
    rows = [(i, url, "") for i, (url, _, _) in enumerate(urls)]
    spark.createDataFrame(rows, PAGES).write.parquet(str(tmp_path / "pages.parquet"))
    found = {r["page_id"]: (r["rule"], r["verdict"]) for r in queries.op2_url_verdicts(spark, str(tmp_path)).collect()}
    assert found == {i: (rule, verdict) for i, (_, rule, verdict) in enumerate(urls)}


def test_lines_of_a_hot_passage_and_a_long_text(spark):
    passage = " ".join(f"word{i}" for i in range(40))
    rows = [(i, f"own {i}\n{passage}") for i in range(200)]
    rows += [(500, "\n".join(f"line number {i} of a very long text" for i in range(30_000))), (501, "x\n" + "\n".join(f"line number {i} of a very long text" for i in range(29_000)))]
    found = {r["doc_id"]: r for r in line_dedup.deduplicate_lines(spark.createDataFrame(rows, DOC)).collect()}
    assert found[0]["removed_lines"] == 0 and {found[i]["text"] for i in range(1, 200)} == {f"own {i}" for i in range(1, 200)}
    assert found[500]["removed_lines"] == 0 and found[501]["text"] == "x"


def test_fingerprints_of_null_ids(spark):
    rows = [(None, "Abc"), (None, None), (1, "ABC "), (2, "z" * 400_000)]
    found = [tuple(r) for r in fingerprint.edit_likeness(spark.createDataFrame(rows, DOC)).collect()]
    assert len(found) == 4
    by = {(r[0], r[1]): r for r in found}
    assert by[(None, 3)][3] == by[(1, 4)][3] and by[(None, 3)][6] == 0.0
    assert by[(None, 0)][4] == by[(None, 0)][3] and by[(2, 400_000)][1] == 400_000


def test_simhash_of_a_hot_group_and_a_long_text(spark):
    words = [f"w{i}" for i in range(400)]
    rows = [(i, " ".join(words)) for i in range(1, 200)] + [(i, " ".join([*words[:-1], f"other{i}"])) for i in range(200, 260)]
    rows += [(900, " ".join(f"v{i}" for i in range(120_000)))]
    found = {r["doc_id"]: r for r in simhash.near_duplicates(spark.createDataFrame(rows, DOC)).collect()}
    assert {found[i]["component_id"] for i in range(1, 200)} == {1} and found[900]["component_id"] == 900
    assert found[900]["fp"] & (2**64 - 1) == simhash.text_fingerprint(rows[-1][1])


def test_notices_of_documents_equal_plain_search(spark):
    """Every notice that stands in a given document word for word, and no other, is found."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r["doc_id"]: b" " + b" ".join(license_scan.words_of(r["text"])) + b" " for r in docs.collect()}
    notices = {name: b" " + b" ".join(license_scan.words_of(t)) + b" " for name, t in license_scan.TEMPLATES.items() if len(license_scan.words_of(t)) < license_scan.SHORT}
    found = {r["doc_id"]: {x for x in r["licenses"].split(",") if x in notices} for r in queries.op4_license_scan(spark, "/root/testdata/sf0.01").collect()}
    assert found == {d: {n for n, w in notices.items() if w in t} for d, t in texts.items()}
    assert any(found.values())
