"""Corpus operators against brute force, on small fixtures with nulls, ties, copies and clashing names."""

from __future__ import annotations

import hashlib
import random
import unicodedata

import numpy as np
import pandas as pd
import pytest

_tokenizer_assets = pytest.importorskip("issuetext._tokenizer_assets")

from issuetext.llm import bpe, decontaminate, fingerprint, langid, license_scan, line_dedup, patience, quality, simhash, url_filter, warc  # noqa: E402
from issuetext.llm.arrays import flat_text  # noqa: E402
from issuetext.plans.storage import scratch_path  # noqa: E402

DOC = "doc_id long, text string"


@pytest.fixture(scope="module")
def codec():
    return bpe.load_codec(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def library_encoding():
    import base64

    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_equals_the_library(codec):
    own = random.Random(5)
    signs = "ab cdE'st \t\n\x1c\x85é漢́½²٣𝔘😀<|endoftext|>" + "".join(chr(c) for c in range(0x2000, 0x2010))
    texts = ["", " ", "a" * 3000, "<|endoftext|>", "it's we'll", "　x", "x \n\n y  "]
    texts += ["".join(own.choice(signs) for _ in range(own.randrange(60))) for _ in range(400)]
    library = library_encoding()
    for text in texts:
        ids = codec.encode(text).tolist()
        assert ids == library.encode_ordinary(text), text
        assert codec.decode(ids).decode() == text


def test_perfect_hash_is_minimal():
    keys = [str(i).encode() for i in range(5000)]
    table = bpe.PerfectHash(keys)
    assert sorted(table.slot) == list(range(5000))
    assert [table.find(k) for k in keys] == list(range(5000))
    assert table.find(b"none") == -1
    assert bpe.PerfectHash([]).find(b"x") == -1
    long = [b"-" * n for n in range(30, 80)] + [b"-" * 40 + b"x", b"-" * 40 + b"y"]
    table = bpe.PerfectHash(long)
    assert [table.find(k) for k in long] == list(range(len(long))) and table.find(b"-" * 40 + b"z") == -1


def test_bpe_in_windows_and_with_little_memory(codec, monkeypatch):
    own = random.Random(6)
    library = library_encoding()
    texts = ["".join(own.choice("abcdefghij klmnop'sé\n  漢!") for _ in range(5000)), "x" * 3000 + "ab" * 2000, " " * 4000 + "q", "é" * 2500, "'re" * 900]
    expected = [library.encode_ordinary(t) for t in texts]
    assert [codec.encode(t).tolist() for t in texts] == expected
    for name, value in (("MOST", 64), ("SLOTS", 16), ("MEMO_BYTES", 2000), ("LONG", 100)):
        monkeypatch.setattr(bpe, name, value)
    small = bpe.load_codec(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    assert [small.encode(t).tolist() for t in texts] == expected
    assert small.memo_bytes <= 2000
    other = bpe.load_codec(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN + r"|\p{Cn}{9}")  # goes through regex
    assert other.classes is None and [other.encode(t).tolist() for t in texts] == expected


def test_bpe_memory_is_bounded_inside_a_text(codec):
    own = np.random.default_rng(3)
    letters = own.integers(97, 123, (1_050_000, 9)).astype(np.uint8)
    letters[:, 0] = 32
    text = letters.tobytes().decode()
    assert len(codec.encode(text)) > 1_050_000
    assert codec.memo_bytes <= bpe.MEMO_BYTES and len(codec.recent.size) == bpe.SLOTS
    assert max(b - a for a, b in codec.windows(letters.ravel())) <= bpe.MOST


def test_bpe_frames(spark, codec):
    docs = spark.createDataFrame([(1, "ab ab"), (1, "ab ab"), (2, None), (None, "")], DOC).selectExpr("*", "1 as n_tokens")
    ids = bpe.encode_documents(docs, codec)
    rows = sorted((str(r["doc_id"]), r["n_tokens"], bytes(r["decoded"])) for r in bpe.decode_documents(ids, codec, keep=("doc_id", "n_tokens")).collect())
    assert rows == [("1", 2, b"ab ab"), ("1", 2, b"ab ab"), ("2", 0, b""), ("None", 0, b"")]
    assert bpe.encode_documents(docs.limit(0), codec).count() == 0


def slow_components(fps: list[int], radius: int) -> list[int]:
    up = list(range(len(fps)))

    def root(i: int) -> int:
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= radius:
                a, b = root(i), root(j)
                up[max(a, b)] = min(a, b)
    return [root(i) for i in range(len(fps))]


@pytest.mark.parametrize("take", [1, 2, 3])
def test_shards_lose_no_link(take):
    own = random.Random(take)
    fps: list[int] = []
    for _ in range(40):
        base = own.getrandbits(64)
        for _ in range(own.randrange(1, 9)):
            fps.append(base)
            for _ in range(own.randrange(3)):
                base ^= 1 << own.randrange(64)
    fps = list(dict.fromkeys(fps))
    shards, values = [], []
    for n, mask in enumerate(simhash.shard_masks(3, take)):
        shards += [hash((n, f & mask)) for f in fps]
        values += fps
    a, b = simhash.joined_in_shards(np.array(shards), np.array(values, np.uint64), 3)
    at = {f: i for i, f in enumerate(fps)}
    joined = simhash.Joined(len(fps))
    joined.merge(np.array([at[int(x)] for x in a], int), np.array([at[int(x)] for x in b], int))
    assert joined.up.tolist() == slow_components(fps, 3)


def test_near_duplicates(spark):
    words = [f"word{i}" for i in range(300)]
    near = " ".join([*words[:-1], "other"])
    rows = [(5, " ".join(words)), (3, near), (9, " ".join(words)), (4, None), (7, " \t"), (8, "far away text"), (None, "lonely")]
    docs = spark.createDataFrame(rows, DOC).selectExpr("*", "'x' as fp", "0 as least")
    found = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(docs).collect()}
    fps = [simhash.text_fingerprint(t) for _, t in rows]
    expect = slow_components(fps, 3)
    ids = [d for d, _ in rows]
    groups = {e: min((i for i, g in zip(ids, expect, strict=True) if g == e and i is not None), default=None) for e in expect}
    assert found == {i: groups[e] for i, e in zip(ids, expect, strict=True)}
    assert simhash.text_fingerprint("A b") == simhash.text_fingerprint("a  B")
    kept = sorted(str(r["doc_id"]) for r in simhash.keep_one(docs.unionByName(docs)).collect())
    assert kept == sorted(str(g) for g in groups.values())
    assert simhash.near_duplicates(docs.limit(0)).count() == 0


def test_wu_manber_equals_brute_force(spark):
    own = random.Random(2)
    word = lambda: own.choice("abcdefgh")
    items = [(i, " ".join(word() for _ in range(own.choice([0, 1, 2, 9, 10, 11, 15])))) for i in range(30)] + [(None, "a b"), (31, None)]
    texts = [" ".join(word() for _ in range(own.randrange(900))) for _ in range(20)]
    texts += [(items[6][1] + " ") * 3, items[7][1].upper(), "", "é È a"]
    docs = pd.DataFrame({"doc_id": range(len(texts) + 1), "text": [*texts, None]})
    bench = pd.DataFrame({"item_id": [i for i, _ in items], "text": [t for _, t in items]})
    bench = bench[bench["item_id"].notna()]
    expect = decontaminate.brute_force(docs, bench)
    frame = spark.createDataFrame(list(docs.itertuples(index=False, name=None)), DOC).selectExpr("*", "'c' as hit_items")
    table = spark.createDataFrame(items, "item_id long, text string")
    for block in (2_000_000, 40):
        blocks = list(decontaminate.benchmark_blocks(decontaminate.item_parts(table, 10), most_words=block))
        assert len(blocks) > (block == 40)
    for r in decontaminate.find_contamination(frame, table).collect():
        n, hit, found = expect[r["doc_id"]]
        covered = {i for s in r["hit_spans"] for i in range(s["first"], s["after"])}
        assert (r["n_words"], covered, r["hit_items"]) == (n, hit, sorted(str(int(i)) for i in found))
    clean = {r["doc_id"] for r in decontaminate.decontaminated(frame.select("doc_id", "text"), table).collect()}
    assert clean == {d for d, (_, hit, _) in expect.items() if not hit}
    assert decontaminate.decontaminated(frame, table.limit(0)).count() == len(docs)


def test_contamination_over_several_blocks(spark, monkeypatch):
    own = random.Random(12)
    table = spark.createDataFrame([(1, "a b c d"), (2, "c d e"), (3, " ".join(own.choice("pqrstu") for _ in range(60)))], "item_id long, text string")
    long = table.where("item_id = 3").first()["text"]
    docs = spark.createDataFrame([(1, "x a b c d e y"), (1, "x a b c d e y"), (1, "a b c"), (None, "c d e " + long), (2, None), (3, "v " * 50 + long[20:90])], DOC).selectExpr("*", "1 as __d")
    rows = lambda: sorted((str(r["doc_id"]), r["n_words"], [tuple(s) for s in r["hit_spans"]], r["hit_items"]) for r in decontaminate.find_contamination(docs, table).collect())
    whole = rows()
    monkeypatch.setattr(decontaminate, "BLOCK_WORDS", 12)
    assert rows() == whole
    assert whole[1] == whole[2] == ("1", 7, [(1, 6)], ["1", "2"])
    assert decontaminate.find_contamination(docs.limit(0), table).count() == 0


def test_window_that_all_items_share():
    shared = [f"s{i}".encode() for i in range(10)]
    items = [(str(n), [*shared, b"own%d" % n]) for n in range(20_000)]
    found = decontaminate.PatternSet(items).hits(["x " + " ".join(f"s{i}" for i in range(10)) + " y", None, "own3 own4", "s9 own7"])
    assert found[0][:2] == (12, [(1, 11)]) and len(found[0][2]) == 20_000
    assert found[1:] == [(0, [], []), (2, [], []), (2, [], [])]
    repeated = decontaminate.PatternSet(items[:3]).hits([" ".join(f"s{i}" for i in range(10)) + " own1 ", "own1"] * 2)
    assert repeated[0] == (11, [(0, 11)], ["0", "1", "2"]) and repeated[1] == (1, [], [])


def test_words_of_long_texts_in_stretches(monkeypatch):
    monkeypatch.setattr(decontaminate, "_STRETCH", 7)
    patterns = decontaminate.PatternSet([("a", [b"one", b"two", b"three"])], 2)
    text = " one   two, three. " * 30 + "x" * 40 + " two three"
    assert patterns.word_numbers(text).tolist() == [patterns.number.get(w, 0) for w in decontaminate.words_of(text)]
    assert patterns.hits([text])[0][1] == [(0, 90), (91, 93)]


def test_patience_alignment():
    assert patience.align("abcd", "abcd") == [(i, i) for i in range(4)]
    assert patience.align([], [1]) == []
    own = random.Random(1)
    for _ in range(200):
        a, b = [[own.randrange(12) for _ in range(own.randrange(30))] for _ in range(2)]
        pairs = patience.align(a, b)
        assert all(a[i] == b[j] for i, j in pairs)
        assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(pairs, pairs[1:], strict=False))
    assert patience.increasing([(0, 3), (1, 1), (2, 2), (3, 0), (4, 4)]) == [(1, 1), (2, 2), (4, 4)]


def test_line_dedup(spark):
    line = lambda tag, n=30: " ".join(f"{tag}{i}" for i in range(n))
    shared, other, short = line("s"), line("o"), "a short line"
    rows = [
        (1, f"{line('a')}\n{shared}\n{short}"),
        (2, f"{line('b')}\n{short}\n\n{shared}\n{line('c')}"),
        (3, f"{other}\n{shared}"),
        (4, f"{shared}\n{other}"),  # moved: both blocks are in document 3 in the other order
        (5, f"{line('a')}\n{shared}\n{short}"),
        (5, f"{line('a')}\n{shared}\n{short}"),
        (6, None),
        (7, ""),
        (None, shared),
    ]
    docs = spark.createDataFrame(rows, DOC).selectExpr("*", "'z' as gone", "1 as removed_lines")
    out = sorted(((str(r["doc_id"]), r["text"], r["removed_lines"]) for r in line_dedup.deduplicate_lines(docs).collect()), key=str)
    assert out == sorted(
        [
            ("1", rows[0][1], 0),
            ("2", f"{line('b')}\n{short}\n\n{line('c')}", 1),
            ("3", other, 1),
            ("4", "", 2),
            ("5", "", 3),
            ("5", "", 3),
            ("6", None, 0),
            ("7", "", 0),
            ("None", shared, 0),
        ],
        key=str,
    )
    assert line_dedup.deduplicate_lines(docs.limit(0)).count() == 0


def test_every_shared_run_goes(spark):
    own = random.Random(3)
    pool = [" ".join(own.choice("xyzuvw") * 2 for _ in range(own.randrange(4, 30))) + f" {n}" for n in range(60)]
    rows = [(i, "\n".join(pool[(at + k) % 60] for at in [own.randrange(60) for _ in range(3)] for k in range(own.randrange(1, 6)))) for i in range(40)]
    kept = {r["doc_id"]: r["text"] for r in line_dedup.deduplicate_lines(spark.createDataFrame(rows, DOC)).collect()}
    first: dict[tuple, int] = {}
    for i, text in rows:
        _, hashes, words = line_dedup.line_hashes(text)
        for start, end in enumerate(line_dedup.run_ends(words, line_dedup.LEAST_WORDS)):
            first.setdefault(tuple(hashes[start:end]), i)
    for i, text in rows:
        _, hashes, words = line_dedup.line_hashes(text)
        left = line_dedup.line_hashes(kept[i])[1]
        for start, end in enumerate(line_dedup.run_ends(words, line_dedup.LEAST_WORDS)):
            if first[tuple(hashes[start:end])] < i:
                assert hashes.count(hashes[start]) > left.count(hashes[start])
    lines = {x for _, t in rows for x in t.split("\n")}
    assert lines == {x for t in kept.values() for x in t.split("\n") if x} | {x for x in lines if not x.strip()}


def test_license_scan(spark):
    filler = " ".join(f"w{i}" for i in range(200))
    notice = license_scan.TEMPLATES["MIT-permission"].replace("any person", "every person")
    rows = [
        (1, f"{filler}\n{license_scan.TEMPLATES['Apache-2.0']}\n{filler}"),
        (2, f"{notice}\n{filler}"),
        (3, filler),
        (4, None),
        (5, f"{license_scan.TEMPLATES['GPL-3.0']} {filler} {license_scan.TEMPLATES['GPL-3.0']}"),
        (6, "released under the license"),
        (7, "Released under the famous MIT License."),
        (8, license_scan.TEMPLATES["CC-BY-SA-4.0"]),
        (9, f"{filler} {license_scan.TEMPLATES['BSD-3-Clause'].upper()} {filler}"),
        (9, f"{filler} {license_scan.TEMPLATES['BSD-3-Clause'].upper()} {filler}"),
        (10, license_scan.TEMPLATES["MIT-text"].replace("Software", "Program")),
        (11, "the of and in any to this software " * 30_000),
    ]
    found = {r["doc_id"]: r for r in license_scan.scan_licenses(spark.createDataFrame(rows, DOC)).collect()}
    assert {d: r["license"] for d, r in found.items()} == {1: "Apache-2.0", 2: "MIT-permission", 3: None, 4: None, 5: "GPL-3.0", 6: None, 7: None, 8: "CC-BY-SA-4.0", 9: "BSD-3-Clause", 10: "MIT-text", 11: None}
    assert (found[1]["first_word"], found[1]["after_word"], found[1]["coverage"]) == (200, 208, 1.0)
    assert found[2]["coverage"] < 1 and found[3]["licenses"] == "" and found[8]["licenses"] == "CC-BY-SA-4.0"
    assert license_scan.scan_licenses(spark.createDataFrame([], DOC).selectExpr("*", "1 as license")).count() == 0


def test_license_coverage_is_that_of_brute_force():
    from difflib import SequenceMatcher

    scanner = license_scan.Scanner(license_scan.TEMPLATES)
    for name, text in license_scan.TEMPLATES.items():
        words = decontaminate.words_of(text)
        damaged = b" ".join(w for i, w in enumerate(words) if len(words) < license_scan.SHORT or i % 12 != 7).decode()
        best = {m.license: m for m in scanner.scan(f"one two three {damaged} four five six")}
        blocks = SequenceMatcher(None, damaged.encode().split(), words, autojunk=False).get_matching_blocks()
        assert best[name].matched >= sum(b.size for b in blocks)


def test_license_notice_without_its_rarest_words():
    scanner = license_scan.Scanner(license_scan.TEMPLATES)
    own = random.Random(4)
    filler = [f"w{i}" for i in range(90)]
    for name, text in license_scan.TEMPLATES.items():
        words = [w.decode() for w in decontaminate.words_of(text)]
        spare = len(words) - scanner.enough[name]
        rare = sorted(range(len(words)), key=lambda i: (sum(words[i] in t.lower().split() for t in license_scan.TEMPLATES.values()), words.count(words[i])))
        for gone in [rare[:spare], *[own.sample(range(len(words)), spare) for _ in range(20)]]:
            damaged = [f"v{i}" if i in gone else w for i, w in enumerate(words)]
            whole = [*filler, *damaged, *filler]
            matched = len(patience.align(whole, words))  # the whole text with the template
            found = {m.license: m.matched for m in scanner.scan(" ".join(whole))}
            assert matched < scanner.enough[name] or found[name] >= matched, (name, gone)
    notice = license_scan.TEMPLATES["MIT-permission"]
    for w in ("documentation", "restriction", "associated"):
        notice = notice.replace(w, "altered")
    assert "MIT-permission" in {m.license for m in scanner.scan(notice)}
    close = license_scan.TEMPLATES["MIT-permission"].replace("free of charge", "free of charge restriction")
    assert "MIT-permission" in {m.license for m in scanner.scan(f"restriction associated documentation {close} documentation restriction associated")}


def test_warc_round_trip(spark):
    big = "x" * 1200
    tricky = "\r\n\r\nWARC/1.1\r\nContent-Length: 3\r\n\r\n" + "é" * 600 + "\r\n\r\n\r\n"
    rows = [(1, "http://a/", big), (2, None, big), (7, "http://b/\r\nX: y", big), (3, "http://c/", tricky), (4, "u", tricky), (5, "u", "small"),
            (6, "u", "small"), (8, "u", None), (9, "u", ""), (9, "u", ""), (None, "u", big), (10, "u", "\r\n")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as original", "2 as digest")
    path = warc.write_archives(pages, scratch_path(spark, "test-archives"))
    records = warc.read_archives(spark, path, with_payload=True)
    found = sorted(((r["page_id"] or -1, r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in warc.resolve_revisits(records).collect()), key=str)
    expect = []
    for page, _, html in rows:
        body = (html or "").encode()
        same = [p for p, _, h in rows if (h or "").encode() == body and p is not None]
        original = max(same) if len(body) >= 1000 else page
        kind = "response" if page == original else "revisit"
        expect.append((page or -1, len(body), hashlib.sha1(body).hexdigest(), kind, None if kind == "response" else original))
    assert found == sorted(expect, key=str)
    bodies = {r["page_id"]: bytes(r["payload"]) for r in records.where("record_type = 'response'").collect()}
    assert bodies[4] == tricky.encode() and bodies[10] == b"\r\n"
    empty = warc.write_archives(pages.limit(0), scratch_path(spark, "test-archives"))
    assert warc.read_archives(spark, empty).count() == 0


RULES = [url_filter.Rule("com", "/bad/", "block"), url_filter.Rule("good.com", "/bad/ok", "allow"), url_filter.Rule("net", "/", "block")]


def test_url_verdicts(spark):
    link = lambda href: f"<html><LINK href='{href}' rel=\"canonical\"></html>"
    rows = [
        (1, "http://x.COM/bad/1?q#f", ""),
        (2, "http://good.com/bad/ok", ""),
        (3, "http://a.org/p", link("http://x.com/bad/1?q")),  # alias of a blocked page
        (4, "http://b.org/p", "<meta http-equiv=refresh content=\"0; url=http://a.org/p\">"),  # alias of an alias
        (5, "http://c.org/p", link("http://good.com/bad/ok")),
        (6, "http://c.org/p#top", link("http://x.com/bad/1?q")),  # the group of 5 is allowed expressly
        (7, "http://d.org/a/b", link("../c") + "<!-- <link rel=canonical href='http://z.net/'> -->"),
        (8, None, link("http://z.net/")),
        (9, "nothing", None),
        (10, "http://evilcom/bad/", ""),
        (11, "https://q.net:443", ""),
        (12, "http://e.org/", link("//z.net/k")),
        (12, "http://e.org/", link("//z.net/k")),
    ]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "'r' as rule")
    found = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge_urls(pages, RULES).collect()}
    assert found[1] == ("x.com", "/bad/1", "com/bad/", "block")
    assert found[2] == ("good.com", "/bad/ok", "good.com/bad/ok", "allow")
    # 3, 4, 5, 6 are one group with an allowed member, through 6
    assert [found[i][3] for i in (3, 4, 5, 6)] == ["allow"] * 4
    assert found[7][3] == "allow" and found[8] == ("", "", None, "allow") and found[9] == ("", "", None, "allow")
    assert found[10][2] is None and found[11][2] is None and found[12][3] == "block"
    apart = url_filter.judge_urls(pages.where("page_id not in (5, 6)"), RULES)
    assert {r["page_id"]: r["verdict"] for r in apart.collect() if r["page_id"] in (3, 4)} == {3: "block", 4: "block"}
    assert url_filter.judge_urls(pages.limit(0), RULES).count() == 0


def test_canonical_among_other_link_types(spark):
    rows = [
        (1, "http://a.org/p", "<link rel=\"alternate canonical\" href=\"http://x.com/bad/1\">"),
        (2, "http://b.org/p", "<LINK href='http://x.com/bad/1' REL='shortlink\nCanonical'>"),
        (3, "http://c.org/p", "<link rel=\"alternate\" href=\"http://x.com/bad/1\"> canonical"),
        (4, "http://x.com/bad/1", None),
    ]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    found = {r["page_id"]: r["verdict"] for r in url_filter.judge_urls(pages, RULES).collect()}
    assert found == {1: "block", 2: "block", 3: "allow", 4: "block"}


def test_rules_of_very_many_lengths(spark):
    rules = spark.createDataFrame([("h.org", "/" + "p" * n, "block") for n in range(0, 6000)], "host string, path string, verdict string")
    urls = spark.createDataFrame([("a.h.org", "/" + "p" * 5500), ("h.org", "/" + "p" * 9000), ("x.org", "/p"), ("", "")], "host string, path string")
    found = {r["host"]: r["rule"] for r in url_filter.judged_by_table(urls, rules).collect()}
    assert found == {"a.h.org": "h.org/" + "p" * 5500, "h.org": "h.org/" + "p" * 5999, "x.org": None, "": None}


def test_rule_table_equals_chain(spark):
    from pyspark.sql import functions as F

    urls = spark.createDataFrame([("a.com", "/bad/1"), ("good.com", "/bad/okay"), ("x.net", "/"), ("com", "/bad"), ("", "")], "host string, path string")
    rules = spark.createDataFrame([tuple(r) for r in RULES], "host string, path string, verdict string")
    by_table = {(r["host"], r["path"]): (r["rule"], r["verdict"]) for r in url_filter.judged_by_table(urls, rules).collect()}
    chain = urls.withColumn("r", url_filter.rule_of(F.col("host"), F.col("path"), RULES)).collect()
    assert by_table == {(r["host"], r["path"]): (r["r"]["rule"], r["r"]["verdict"]) if r["r"] else (None, None) for r in chain}


def canonical(text: str) -> str:
    import re

    form = lambda t: unicodedata.normalize("NFKC", t)
    return re.sub("[\t-\r\x85\x20\xa0  -     　]+", " ", form(form(text).casefold())).strip(" ")


def test_fingerprints(spark):
    rows = [(3, "Straße  É ﬁn"), (1, "STRASSE é fin\n"), (2, None), (8, "a" * 41), (9, "𝔘nicode " * 9), (9, "𝔘nicode " * 9), (5, "　")]
    docs = spark.createDataFrame(rows, DOC).selectExpr("*", "0 as n_chars", "'d' as d")
    found = fingerprint.edit_likeness(docs).collect()
    ordered = sorted(rows, key=lambda r: r[0])
    after = {}
    for n, (doc, _) in enumerate(ordered):
        after[doc] = (ordered + ordered)[n + 1][1] or ""
    ordered_ids = [d for d, _ in ordered]
    for r in found:
        text = dict(rows)[r["doc_id"]] or ""
        k = len(text) // 4
        nexts = {after[r["doc_id"]]} | ({text} if ordered_ids.count(r["doc_id"]) > 1 else set())
        edits = {text[: len(text) - k] + n[:k]: n for n in nexts}
        digests = {hashlib.sha256(e.encode()).hexdigest(): (e, n) for e, n in edits.items()}
        edit, following = digests[r["edited_sha256"]]
        assert r["n_chars"] == len(text)
        assert r["near_edited"] == float(canonical(edit) == canonical(text)) == float(r["fingerprint"] == r["edited_fingerprint"])
        assert r["near_next"] in {float(canonical(n) == canonical(text)) for n in nexts}
    by_doc = {r["doc_id"]: r["fingerprint"] for r in found}
    assert by_doc[1] == by_doc[3] != by_doc[8] and by_doc[2] == by_doc[5]
    assert fingerprint.edit_likeness(docs.limit(0)).count() == 0


@pytest.mark.parametrize("parts", [1, 3, 9])
def test_next_document_over_ranges(spark, parts):
    ids = random.Random(parts).sample(range(-500, 500), 97)
    docs = spark.createDataFrame([(i, f"t{i}") for i in ids], DOC)
    found = {r["doc_id"]: r["next_text"] for r in fingerprint.with_next(docs.repartition(5), ["text"], parts).collect()}
    ids.sort()
    assert found == {i: f"t{n}" for i, n in zip(ids, ids[1:] + ids[:1], strict=True)}


def test_colliding_bucket_gets_ranks(spark, monkeypatch):
    from pyspark.sql import functions as F

    monkeypatch.setattr(fingerprint, "digest", lambda form: F.struct(F.length(form).cast("long").alias("h1"), F.lit(0).cast("long").alias("h2")))
    docs = spark.createDataFrame([(1, "aa"), (2, "bb"), (3, "AA"), (4, "c")], DOC)
    found = {r["doc_id"]: r["fingerprint"] for r in fingerprint.fingerprint_documents(docs).collect()}
    assert found[1] == found[3] and found[2] == found[1] + "-1" and len(set(found.values())) == 3


def test_language_network_learns(spark):
    own = random.Random(4)
    letters = {"aa": "abcdeé ", "bb": "qrstuv "}
    rows = [(i, lang, "".join(own.choice(letters[lang]) for _ in range(own.randrange(40, 900)))) for i, lang in enumerate(["aa", "bb"] * 60)]
    docs = spark.createDataFrame(rows, "doc_id long, lang string, text string")
    model = langid.train(docs.where("doc_id < 80"))
    rest = docs.where("doc_id >= 80").unionByName(spark.createDataFrame([(900, None, None), (901, None, "12 .."), (902, None, "")], docs.schema))
    found = {r["doc_id"]: r for r in langid.identify(rest, model).collect()}
    right = [found[i]["lang_pred"] == lang for i, lang, _ in rows if i >= 80]
    assert sum(right) >= 0.95 * len(right)
    assert all(found[i]["lang_pred"] == "und" and found[i]["score"] == 0 for i in (900, 901, 902))
    assert all(0 <= r["score"] <= 1 for r in found.values())
    assert langid.identify(rest.limit(0), model).count() == 0
    twice = langid.identify(rest.unionByName(rest).selectExpr("*", "'x' as lang_pred", "1 as held_out"), model).groupBy("doc_id").agg({"*": "count", "lang_pred": "min"})
    assert {(r["count(1)"], r["min(lang_pred)"] == found[r["doc_id"]]["lang_pred"]) for r in twice.collect()} == {(2, True)}
    long = "".join(own.choice(letters["bb"]) for _ in range(300_000))  # longer than one block of windows
    assert langid.identify(spark.createDataFrame([(1, long)], DOC), model).first()["lang_pred"] == "bb"
    many = spark.createDataFrame([(i, f"l{i}", "abc") for i in range(30)], docs.schema)
    old, langid.MOST_LABELS = langid.MOST_LABELS, 20
    with pytest.raises(ValueError):
        langid.train(many)
    langid.MOST_LABELS = old
    nothing = langid.train(docs.limit(0))
    assert {r["lang_pred"] for r in langid.identify(rest, nothing).collect()} == {"und"}


def test_network_gradients_are_right():
    own = np.random.default_rng(0)
    model = langid.ByteConvNet(["a", "b", "c"])
    windows, labels = own.integers(1, 256, (6, langid.WINDOW)).astype(np.uint8), np.array([0, 1, 2, 0, 1, 2])
    for name in ("embed", "conv", "dense", "bias"):
        setattr(model, name, getattr(model, name).astype(np.float64))
    model.training = True
    grads = model._gradients(windows, labels, np.ones(6))
    model.training = False
    loss = lambda: -model.log_probabilities(windows)[np.arange(6), labels].mean()
    for name, at in (("dense", (3, 1)), ("bias", (2,)), ("conv", (5, 20)), ("embed", (97, 2))):
        value = getattr(model, name)
        value[at] += 1e-5
        up = loss()
        value[at] -= 2e-5
        down = loss()
        value[at] += 1e-5
        assert abs((up - down) / 2e-5 - grads[name][at]) < 1e-4, name


def test_windows_hold_every_byte():
    texts = [b"", b"x" * 251, b"y" * 252, b"z" * 1000]
    data, offsets = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])
    windows, of = langid.cut_windows(data, offsets)
    for i, text in enumerate(texts):
        own = windows[of == i]
        assert b"".join(bytes(w[: langid.STEP]) for w in own).rstrip(b"\0") == text


def test_marginals_equal_enumeration():
    own = np.random.default_rng(1)
    move = own.normal(size=(2, 2))
    sizes = [1, 4, 3, 1]
    of = np.repeat(np.arange(4), sizes)
    unary = own.normal(size=len(of))
    good, pair = quality.marginals(unary, move, of)
    for s in range(4):
        at = np.flatnonzero(of == s)
        total, mass, moves = 0.0, np.zeros(len(at)), np.zeros((2, 2))
        for code in range(2 ** len(at)):
            y = [(code >> k) & 1 for k in range(len(at))]
            w = np.exp(sum(unary[i] * v for i, v in zip(at, y, strict=True)) + sum(move[a, b] for a, b in zip(y, y[1:], strict=False)))
            total += w
            mass += w * np.array(y)
            for a, b in zip(y, y[1:], strict=False):
                moves[a, b] += w
        assert np.allclose(good[at], mass / total)
        assert np.allclose(pair[at].sum(0), moves / total)


def test_quality_score_equals_enumeration():
    import itertools

    own = np.random.default_rng(5)
    texts = ["A fine line.\nX | y\n\nZ 1 2 3", "", "one\ntwo two"]
    data, offsets = np.frombuffer("".join(texts).encode(), np.uint8), np.cumsum([0, *map(len, texts)])
    lines = quality.line_features(data, offsets)
    f = lines.features
    field = quality.ChainField(f.mean(0), f.std(0) + 1e-6, own.normal(size=f.shape[1] + 1), own.normal(size=(2, 2)), (0.7, -0.2))
    found = quality.scores(field, data, offsets)
    for i, text in enumerate(texts):
        parts = text.split("\n")
        rows = (f[lines.of == i] - field.mean) / field.scale
        pull = rows @ field.weight[:-1] + field.weight[-1]
        mass, total = np.zeros(len(parts)), 0.0
        for y in itertools.product((0, 1), repeat=len(parts)):
            w = np.exp(sum(p for p, k in zip(pull, y, strict=True) if k) + sum(field.move[a, b] for a, b in itertools.pairwise(y)))
            total += w
            mass += w * np.array(y)
        weight = np.array([len(x.encode()) + 1 for x in parts])
        share = np.clip((mass / total * weight).sum() / weight.sum(), 1e-3, 1 - 1e-3)
        assert abs(found[i] - 1 / (1 + np.exp(-(0.7 * np.log(share / (1 - share)) - 0.2)))) < 1e-9


def test_lines_change_sides_when_the_field_doubts_them():
    own = random.Random(8)
    good = lambda: " ".join(own.choice(["the", "report", "was", "fine"]) for _ in range(9)) + "."
    bad = lambda: " | ".join(own.choice(["BUY!!", "x###", "$$$"]) for _ in range(9))
    texts, label, truth = [], [], []
    for i in range(120):
        kinds = [(own.random() < 0.85) == bool(i % 2) for _ in range(12)]  # most lines are of the text's kind
        texts.append("\n".join(good() if k else bad() for k in kinds))
        label.append(i % 2)
        truth += kinds
    data, offsets = np.frombuffer("".join(texts).encode(), np.uint8), np.cumsum([0, *map(len, texts)])
    lines, label = quality.line_features(data, offsets), np.array(label, float)
    field = quality.fit(lines, label)
    learned = quality.line_labels(field, lines, label[lines.of], len(texts))
    assert (learned == np.array(truth, float)).mean() > (label[lines.of] == np.array(truth, float)).mean() + 0.05
    assert {(a, b) for a, b, same in zip(learned, learned[1:], lines.of[1:] == lines.of[:-1], strict=False) if same} == {(0, 0), (0, 1), (1, 0), (1, 1)}
    odds = quality.good_share(field, lines, len(texts))
    assert odds[label == 1].min() > odds[label == 0].max()


def test_training_lines_come_from_all_of_a_text():
    for n in (1, 64, 65, 255, 256, 257, 10_000):
        at = quality.spread_sequences(n)
        assert len(at) == len(set(at.tolist())) <= quality.SEQUENCE * quality.SEQUENCES
        assert at[0] == 0 and at[-1] == n - 1 and (n > 256 or len(at) == n)


def test_line_features_of_odd_texts():
    import pyarrow as pa

    texts = ["", None, "\n\n", "a a a b\nX|y | z", "é" * 10, "end\n"]
    lines = quality.line_features(*flat_text(pa.array(texts)))
    assert lines.of.tolist() == [0, 1, 2, 2, 2, 3, 3, 4, 5, 5]
    assert lines.length.tolist() == [0, 0, 0, 0, 0, 7, 7, 20, 3, 0]
    assert np.isfinite(lines.features).all()
    assert lines.features[5, 13] == 0.5  # two of four words repeat the one before
    sliced = flat_text(pa.array(texts).slice(3, 2))
    assert bytes(sliced[0]).decode() == texts[3] + texts[4]


def test_quality_learns_junk(spark):
    own = random.Random(6)
    good = lambda: "\n".join(" ".join(own.choice(["the", "report", "was", "fine"]) for _ in range(9)) + "." for _ in range(own.randrange(1, 9)))
    bad = lambda: "\n".join(" | ".join(own.choice(["BUY!!", "x###", "$$$"]) for _ in range(9)) for _ in range(own.randrange(1, 9)))
    rows = [(i, good() if i % 3 else bad()) for i in range(240)]
    docs = spark.createDataFrame(rows, DOC).selectExpr("*", "'s' as score")
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(150)] + [(None, 1), (3, None)], "doc_id long, quality int")
    field = quality.train(docs, labels)
    found = {r["doc_id"]: r["score"] for r in quality.score_documents(docs.unionByName(spark.createDataFrame([(999, None, "s"), (998, "", "s")], docs.schema)), field).collect()}
    right = [(found[i] >= 0.3) == (i % 3 > 0) for i in range(150, 240)]
    assert sum(right) >= 0.95 * len(right)
    assert found[998] == found[999] and all(0 <= v <= 1 for v in found.values())
    assert quality.train(docs, labels.limit(0)) is None
    assert {r["score"] for r in quality.score_documents(docs, None).collect()} == {1.0}
    assert quality.score_documents(docs.limit(0), field).count() == 0 and quality.train(docs.limit(0), labels) is None
    junk_after = docs.where("doc_id % 3 > 0").selectExpr("doc_id", "text || repeat('\n$$$ | x### | BUY!! | x###', 3000) as text")  # beyond any prefix
    assert {r["predicted"] for r in quality.score_documents(junk_after, field).selectExpr("int(score >= 0.3) as predicted").collect()} == {0}
