"""The pipeline's near-copy stage against all pairs."""

from __future__ import annotations

import random

import numpy as np
import pytest

pytest.importorskip("issuetext._tokenizer_assets")

import corpus_pipeline  # noqa: E402
from issuetext.llm import near_copies, simhash  # noqa: E402


def slow_kept(rows):
    sets = [set(near_copies.shingle_set(t).tolist()) for _, t in rows]
    up = list(range(len(rows)))

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            if 5 * len(a & sets[j]) >= 4 * len(a | sets[j]):
                x, y = sorted((top(i), top(j)))
                up[y] = x
    groups = {}
    for i, (doc, _) in enumerate(rows):
        groups.setdefault(top(i), []).append(doc)
    return sorted(min(g) for g in groups.values())


def test_stage_keeps_one_of_each_group_at_similarity_0_8(spark):
    own = random.Random(11)
    rows = []
    for g in range(12):
        words = [f"w{own.randrange(5000)}" for _ in range(300)]
        for _ in range(own.randrange(1, 8)):  # chains: each altered from the one before
            rows.append((len(rows) * 7 % 101, " ".join(words)))
            for _ in range(own.randrange(1, 8)):
                words[own.randrange(300)] = f"x{own.randrange(5000)}"
    rows += [(200, None), (201, " \t"), (202, "two words"), (203, "Two  WORDS")]
    kept = corpus_pipeline.near_copies(spark, spark.createDataFrame(rows, "doc_id long, text string"), "")
    found = sorted(r["doc_id"] for r in kept.collect())
    assert found == slow_kept(rows)
    repeated = spark.createDataFrame([*rows, *rows[:5], (None, "a b c d e f"), (None, "a b c d e f"), (None, rows[0][1])], "doc_id long, text string")
    again = sorted(str(r["doc_id"]) for r in near_copies.keep_one(repeated.selectExpr("*", "1 as node", "2 as least")).collect())
    assert again == sorted([*map(str, found), "None"])
    prints = [simhash.text_fingerprint(t) for _, t in rows]
    apart = [(i, j) for i in range(len(rows)) for j in range(i) if (prints[i] ^ prints[j]).bit_count() > 3]
    sets = [set(near_copies.shingle_set(t).tolist()) for _, t in rows]
    assert any(5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]) for i, j in apart)  # what 3 bits would keep
    assert near_copies.keep_one(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_large_group_of_near_copies_in_blocks(spark, monkeypatch):
    """Copies of one text with few to many changes: most are linked, many lie apart, none makes all pairs."""
    own = random.Random(12)
    base = [f"w{own.randrange(5000)}" for _ in range(120)]
    rows = []
    for i in range(150):
        words = list(base)
        for _ in range(own.randrange(0, 9)):
            words[own.randrange(120)] = f"x{own.randrange(10**6)}"
        rows.append((i, " ".join(words)))
    monkeypatch.setattr(near_copies, "BLOCK_SHINGLES", 2000)
    kept = near_copies.keep_one(spark.createDataFrame(rows, "doc_id long, text string"))
    assert sorted(r["doc_id"] for r in kept.collect()) == slow_kept(rows)


def test_joining_links_equal_brute_force():
    own = random.Random(13)
    sets = [sorted(own.sample(range(14), own.randrange(0, 14))) for _ in range(60)]
    part = np.array([own.randrange(40) for _ in sets])
    flat = np.array([x for s in sets for x in s], np.uint64)
    a, b = near_copies.joining_links(flat, np.array([len(s) for s in sets]), part)

    def groups(pairs):
        up = {p: p for p in part.tolist()}
        def top(p):
            while up[p] != p:
                p = up[p]
            return p
        for i, j in pairs:
            up[top(part[i])] = top(part[j])
        return {frozenset(q for q in up if top(q) == top(p)) for p in up}

    close = [(i, j) for i in range(60) for j in range(i) if sets[i] and 5 * len(set(sets[i]) & set(sets[j])) >= 4 * len(set(sets[i]) | set(sets[j]))]
    links = list(zip(a.tolist(), b.tolist(), strict=True))
    assert groups(links) == groups(close) and set(map(frozenset, links)) <= set(map(frozenset, close))
    assert len(near_copies.joining_links(np.zeros(0, np.uint64), np.zeros(3, int), np.arange(3))[0]) == 0


def test_fingerprints_give_candidates_that_are_checked(spark, monkeypatch):
    """Repeats weigh in a fingerprint but not in a set of shingles: alike in bits is a candidate, not yet a link."""
    own = random.Random(3)
    fresh = lambda n: [f"v{own.randrange(10**6)}" for _ in range(n)]
    chorus, text = fresh(8) * 60, fresh(900)
    rows = [(1, " ".join(chorus + fresh(40))), (2, " ".join(chorus + fresh(40))), (3, " ".join(text)), (4, " ".join(text + ["end"])), (5, " ".join(fresh(300)))]
    bits = [simhash.text_fingerprint(t, near_copies.WIDTH) for _, t in rows]
    assert (bits[0] ^ bits[1]).bit_count() <= 3 and (bits[2] ^ bits[3]).bit_count() <= 3
    found = []
    candidates = near_copies.fingerprint_candidates
    monkeypatch.setattr(near_copies, "fingerprint_candidates", lambda df: found.extend(candidates(df).select("n", "first_n").collect()) or candidates(df))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r["doc_id"] for r in corpus_pipeline.near_copies(spark, docs, "").collect()) == slow_kept(rows) == [1, 2, 3, 5]
    size = [len(near_copies.shingle_set(t)) for _, t in rows]
    assert sorted(sorted(r) for r in found) == [sorted(size[:2]), sorted(size[2:4])]
