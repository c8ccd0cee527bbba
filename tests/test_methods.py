"""Worked examples, invariants and brute force for the methods (hand-made texts)."""

from __future__ import annotations

import itertools
import random

import pytest
from pyspark.sql import functions as F

from issuetext.functions.porter import stem
from issuetext.operators import baselines, catalog, cliques, graph, keywords, labels, measures, ngrams, normalize, prepare, similarity
from issuetext.operators.components import connected_components
from issuetext.plans.cartridges import ALERT, Cartridge, CatalogItem, catalog_frame
from issuetext.plans.pipeline import Engine, IssueModel
from issuetext.sources import feeds

SF = "/root/testdata/sf0.001"


def cleaned(spark, text, **lists):
    c = Cartridge("test", **{k: frozenset(v) if k in ("dictionary", "include", "exclude") else tuple(v) for k, v in lists.items()})
    return spark.createDataFrame([(text,)], "t string").select(F.array_join(prepare.clean_words(F.col("t"), c), " ")).first()[0]


@pytest.mark.parametrize(
    ("text", "lists", "expect"),
    [
        ("volume q7zz81 93% full", {"dictionary": {"volume", "full"}}, "volume full"),
        ("Sched alert task=zzq9 host=kk07 sev=s3 task failed", {"dictionary": {"alert", "task", "failed"}, "include": {"sched"}}, "sched alert task task failed"),
        ("Probe alert on h01x at 2024-01-02 03:04:05 CpuLoadRatio is high", {"dictionary": {"alert", "high"}, "include": {"cpuloadratio"}}, "alert cpuloadratio high"),
        ("/opt/home volume full", {"dictionary": {"volume", "full", "home"}, "exclude": {"home"}}, "volume full"),
        ("/opt/home volume full", {"dictionary": {"volume", "full", "home"}, "include": {"home"}, "exclude": {"home"}}, "volume full"),
        ("err12045 raised by script = nightly.sh", {"include_patterns": ["err*"], "text_patterns": ["script = *.sh"]}, "err12045 script=nightly.sh"),
        ("zz01 - zz02", {"dictionary": {"volume"}}, ""),
        ("token: done", {"include": {"token"}}, "token"),
        (None, {"dictionary": {"volume"}}, ""),
        ("größe VOLL größe", {"dictionary": {"größe", "voll"}}, "größe voll größe"),
    ],
)
def test_cleaning_examples(spark, text, lists, expect):
    assert cleaned(spark, text, **lists) == expect


def test_cleaning_is_idempotent_and_keeps_counts(spark):
    once = prepare.clean_descriptions(feeds.alert_feed(spark, SF), ALERT)
    again = prepare.clean_descriptions(once.select(*feeds.TICKET[:-2], F.col("clean").alias("description"), "truth"), ALERT)
    assert once.select("ticket_id", "clean").exceptAll(again.select("ticket_id", "clean")).count() == 0
    desc = prepare.distinct_descriptions(once)
    assert desc.agg(F.sum("n_tickets")).first()[0] + prepare.uninformative(once).count() == once.count()
    assert desc.select("desc_id").distinct().count() == desc.count()


def frame(spark, texts):
    rows = [(i, t, t.split(), 1) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "desc_id long, clean string, words array<string>, n_tickets long")


def items(spark, *rows):
    return catalog_frame(spark, tuple(CatalogItem(i, *r) for i, r in enumerate(rows)))


def test_catalog_cases(spark):
    stems = lambda d, c: normalize.stem_map(normalize.vocabulary(d).select("word").unionByName(catalog.catalog_terms(c).select("word")))
    desc = frame(spark, ["cannot open ticket", "opening a ticket fails", "raise ticket", "open door and close window", "archive failure", "nothing here"])
    cat = items(
        spark, ("ticket", "open", "ticket", ("raise",)), ("door", "open", "door"), ("window", "close", "window"),
        ("archive one", "failure", "archive"), ("archive two", "failure", "archive"), ("archive three", "failure", "archive"),
    )
    exact = {tuple(r) for r in catalog.map_to_catalog(desc, cat).collect()}
    assert exact == {(0, 0), (2, 0), (3, 1), (3, 2), (4, 3), (4, 4), (4, 5)}
    assert exact == {tuple(r) for r in catalog.map_to_catalog_loop(desc, cat).collect()}
    mapping = catalog.map_to_catalog(desc, cat, stems(desc, cat))
    assert {tuple(r) for r in mapping.collect()} == exact | {(1, 0)}
    assert {r["desc_id"]: r["n"] for r in catalog.multi_matches(mapping, cat, "composite").collect()} == {3: 2}
    assert {r["desc_id"]: r["n"] for r in catalog.multi_matches(mapping, cat, "detailed").collect()} == {4: 3}
    assert {r["desc_id"] for r in catalog.unmapped(desc, mapping).collect()} == {5}


def test_catalog_of_recorded_pairs_comes_from_the_tables(spark):
    """catalog_synonyms reads line items and parts; every pair of theirs has all names of its action."""
    from issuetext.plans import queries_prepare  # noqa: F401
    from issuetext.plans.registry import QUERIES

    out = QUERIES["catalog_synonyms"](spark, SF)
    assert {"lineitem", "part"} <= {f.rsplit("/", 1)[1].removesuffix(".parquet") for f in out.inputFiles()}
    found = {r["name"]: (r["actions"], r["n_tickets"]) for r in out.collect()}
    names = {words[0]: ",".join(sorted(words)) for words in feeds.ACTIONS.values()}
    classes = [r["truth"] for r in feeds.request_feed(spark, SF).select("truth").collect()]
    assert found == {t.replace("#", " "): (names[t.split("#")[0]], classes.count(t)) for t in set(classes)} and len(found) > 20


def test_dice_numbers(spark):
    a, b = "u v w x y z", "u v w x y z t"
    one = similarity.sharing_pairs(frame(spark, [a, b])).first()
    assert one["dice"] == 12 / 13
    for t, n in ((0.6, 1), (0.8, 1), (0.95, 0)):
        assert similarity.dice_join(frame(spark, [a, b]), t).count() == n
    edge = frame(spark, ["a b c d", "a b c x y z"])  # 3 common of 4 and 6: exactly 0.6
    pairs = similarity.sharing_pairs(edge)
    assert similarity.threshold_edges(pairs, 0.6).count() == 1 and similarity.threshold_edges(pairs, 0.6, inclusive=False).count() == 0
    assert similarity.dice_join(edge, 0.6).count() == 1


@pytest.mark.parametrize("threshold", [0.1, 0.2, 0.5, 0.6, 0.8, 1.0])
def test_dice_join_is_lossless(spark, threshold):
    own = random.Random(int(threshold * 10))
    texts = sorted({" ".join(own.sample("abcdefghijkl", own.randrange(1, 8))) for _ in range(70)})
    d = frame(spark, texts)
    expect = {(r["a"], r["b"]) for r in similarity.threshold_edges(similarity.sharing_pairs(d), threshold).collect()}
    for hot in (20_000, 3):
        found = [(r["a"], r["b"]) for r in similarity.dice_join(d, threshold, hot).collect()]
        assert len(found) == len(set(found)) and set(found) == expect


def test_minhash_is_precise_and_finds_most(spark):
    own = random.Random(4)
    base = [[f"w{own.randrange(400)}" for _ in range(12)] for _ in range(25)]
    d = frame(spark, sorted({" ".join(b[: 12 - k] + [f"x{n}{k}"] * min(k, 1)) for n, b in enumerate(base) for k in range(3)}))
    exact = {(r["a"], r["b"]) for r in similarity.dice_join(d, 0.8).collect()}
    found = {(r["a"], r["b"]) for r in similarity.approx_pairs(d, 0.8).collect()}
    assert found <= exact and len(found) >= 0.9 * len(exact)


def brute_maximum(n, edges):
    near = {frozenset(e) for e in edges}
    for size in range(n, 0, -1):
        for c in itertools.combinations(range(n), size):
            if all(frozenset(p) in near for p in itertools.combinations(c, 2)):
                return list(c)
    return []


def test_maximum_clique_against_brute_force():
    own = random.Random(7)
    for _ in range(60):
        n = own.randrange(1, 11)
        edges = [e for e in itertools.combinations(range(n), 2) if own.random() < own.choice([0.3, 0.6, 0.9])]
        near = cliques.adjacency(n, edges)
        assert cliques.maximum_clique(near, (1 << n) - 1) == brute_maximum(n, edges)
        parts = cliques.clique_partition(n, edges)
        assert sorted(v for p in parts for v in p) == list(range(n))
        assert [len(p) for p in parts] == sorted((len(p) for p in parts), reverse=True)
        greedy = cliques.greedy_clique(near, (1 << n) - 1)
        assert all(near[a] >> b & 1 for a, b in itertools.combinations(greedy, 2))
        every = [
            list(c) for size in range(1, n + 1) for c in itertools.combinations(range(n), size)
            if all(near[a] >> b & 1 for a, b in itertools.combinations(c, 2)) and not any(all(near[v] >> u & 1 for u in c) for v in range(n) if v not in c)
        ]
        assert cliques.maximal_cliques(n, edges) == sorted(every)


def test_clique_search_has_no_limit_of_size():
    own = random.Random(9)
    hidden = sorted(own.sample(range(600), 25))  # beyond any size at which a search might once have given up
    edges = {e for e in itertools.combinations(range(600), 2) if own.random() < 0.1} | set(itertools.combinations(hidden, 2))
    near = cliques.adjacency(600, sorted(edges))
    assert cliques.maximum_clique(near, (1 << 600) - 1) == hidden
    dense = [e for e in itertools.combinations(range(220), 2) if own.random() < 0.5]
    near = cliques.adjacency(220, dense)
    found = cliques.maximum_clique(near, (1 << 220) - 1)
    assert len(found) == max(map(len, cliques.maximal_cliques(220, dense))) and all(near[a] >> b & 1 for a, b in itertools.combinations(found, 2))


def test_minimum_cut_against_brute_force():
    own = random.Random(8)
    for _ in range(40):
        n = own.randrange(2, 8)
        weight = {e: float(own.randrange(1, 5)) for e in itertools.combinations(range(n), 2) if own.random() < 0.6}
        best = min(
            sum(w for (a, b), w in weight.items() if (a in side) != (b in side))
            for size in range(1, n) for side in map(set, itertools.combinations(range(n), size))
        )
        cut, side = cliques.minimum_cut(list(range(n)), weight)
        assert cut == best == sum(w for (a, b), w in weight.items() if (a in side) != (b in side))


def edges_of(spark, pairs):
    return spark.createDataFrame([(a, b, 2, 0.7) for a, b in pairs], "a long, b long, common long, dice double")


def groups(df):
    out = {}
    for r in df.collect():
        out.setdefault(r["group_id"], []).append(r["desc_id"])
    return sorted(sorted(v) for v in out.values())


def test_group_shapes(spark):
    path = edges_of(spark, [(0, 1), (1, 2)])
    d = frame(spark, ["a", "b", "c"])
    assert groups(graph.clique_groups(d, path)) == [[0, 1], [2]]
    assert groups(graph.component_groups(d, path)) == [[0, 1, 2]]
    bow = edges_of(spark, [(0, 1), (0, 2), (1, 2), (2, 3), (2, 4), (3, 4)])
    assert groups(graph.clique_groups(frame(spark, "abcde"), bow)) == [[0, 1, 2], [3, 4]]
    four = edges_of(spark, [*itertools.combinations((1, 2, 3, 4), 2), (0, 1), (0, 5), (1, 5)])
    assert groups(graph.clique_groups(frame(spark, "abcdef"), four)) == [[0, 5], [1, 2, 3, 4]]
    cut = graph.cut_groups(frame(spark, "abcdef"), edges_of(spark, [(0, 1), (0, 2), (1, 2), (2, 3), (3, 4), (3, 5), (4, 5)]), 1.0)
    assert groups(cut) == [[0, 1, 2], [3, 4, 5]]
    capped = graph.partition_groups(frame(spark, "abcdef"), edges_of(spark, itertools.combinations(range(6), 2)), max_size=4)
    assert max(len(g) for g in groups(capped)) <= 4 and sum(map(len, groups(capped))) == 6


def test_components_against_brute_force(spark):
    own = random.Random(9)
    for n, m, native in ((40, 25, True), (60, 59, False), (60, 59, True), (30, 0, False)):
        pairs = [(own.randrange(n), own.randrange(n)) for _ in range(m)] + ([(i, i + 1) for i in range(n, n + 30)] if m else [])
        up = {}
        root = lambda x: x if up.setdefault(x, x) == x else root(up[x])  # noqa: B023, E731
        for a, b in pairs:
            x, y = root(a), root(b)
            up[max(x, y)] = min(x, y)
        found = connected_components(spark.createDataFrame([*pairs, (None, 1)], "a long, b long"), native=native)
        expect = {v: root(v) for a, b in pairs for v in (a, b) if a != b}
        assert {r["node"]: r["component"] for r in found.collect()} == expect


def test_labels(spark):
    d = frame(spark, ["unable to reach gateway", "unable to reach gateway now", "again unable to reach gateway", "a b", "b c", "c a"])
    g = spark.createDataFrame([(0, 0), (1, 0), (2, 0), (3, 3), (4, 3), (5, 3)], "desc_id long, group_id long")
    assert {r["group_id"]: r["label"] for r in labels.group_labels(g, d).collect()} == {0: "unable to reach gateway", 3: None}
    assert {r["group_id"]: r["n_words"] for r in labels.group_labels(g, d, min_support=0.6).collect()} == {0: 4, 3: 3}


# Words and stems from the published description of the algorithm.
STEMS = {
    "caresses": "caress", "ponies": "poni", "ties": "ti", "cats": "cat", "feed": "feed", "agreed": "agre", "plastered": "plaster",
    "bled": "bled", "motoring": "motor", "sing": "sing", "conflated": "conflat", "troubled": "troubl", "sized": "size", "hopping": "hop",
    "falling": "fall", "hissing": "hiss", "filing": "file", "happy": "happi", "sky": "sky", "relational": "relat", "conditional": "condit",
    "digitizer": "digit", "operator": "oper", "decisiveness": "decis", "triplicate": "triplic", "hopeful": "hope", "goodness": "good",
    "revival": "reviv", "adjustment": "adjust", "adoption": "adopt", "probate": "probat", "rate": "rate", "cease": "ceas", "controll": "control", "roll": "roll",
}


def test_porter():
    assert {w: stem(w) for w in STEMS} == STEMS


def test_levers_merge_wordings(spark):
    d = frame(spark, ["task running late", "task execution delayed"])
    pairs = spark.createDataFrame([("late", "delay"), ("running", "exec"), ("execution", "exec"), ("delayed", "delay")], "word string, canonical string")
    merged = normalize.merge_distinct(normalize.normalize(d, pairs))
    assert [tuple(r) for r in merged.select("clean", "n_tickets", "n_merged").collect()] == [("task exec delay", 2, 2)]


def test_spelling(spark):
    vocab = spark.createDataFrame([("pasword", 3), ("password", 9), ("catt", 1), ("cart", 4), ("cats", 4), ("zzzzzz", 1), ("ab", 1)], "word string, freq long")
    known = spark.createDataFrame([("password",), ("cart",), ("cats",), ("cat",)], "word string")
    expect = {"pasword": "password", "catt": "cart"}  # cart and cats are as near and as frequent; cat is known but never used
    for f in (normalize.spell_map, normalize.spell_map_cross):
        assert {r["word"]: r["fixed"] for r in f(vocab, known).collect()} == expect
    pairs = spark.createDataFrame([("big", "large"), ("large", "huge"), ("delete", "remove")], "word string, other string")
    seen = spark.createDataFrame([("huge", 5), ("big", 2)], "word string, freq long")
    names = {r["word"]: r["canonical"] for r in normalize.synonym_map(pairs, seen).collect()}
    assert names == {"big": "huge", "large": "huge", "huge": "huge", "delete": "delete", "remove": "delete"}


def test_keywords_and_ngrams(spark):
    texts = ["job failed", "job failed today", "job failed again", "disk full", "disk full now", "disk full", "job slow", "the of"]
    d = frame(spark, texts)
    ranks = keywords.keyword_ranks(keywords.content_words(keywords.word_frequency(d)), 2)
    assert [r["word"] for r in ranks.orderBy("rank").collect()] == ["job", "disk"]
    grams = ngrams.build_ngrams(d, keywords.tag_keywords(d, ranks), max_n=3, min_support=3)
    found = {(r["desc_id"], " ".join(r["gram"])) for r in grams.collect()}
    assert found == {(0, "failed job"), (1, "failed job"), (2, "failed job"), (3, "disk full"), (4, "disk full"), (5, "disk full"), (6, "job")}
    assert found == {(r["desc_id"], " ".join(r["gram"])) for r in ngrams.build_ngrams(d, keywords.tag_keywords(d, ranks), 3, 3, cut=False).collect()}
    names = {r["gram"]: r["label"] for r in ngrams.gram_labels(grams, d).collect()}
    assert names == {"failed job": "job failed", "disk full": "disk full", "job": "job"}
    cover = {r["k"]: r["n_desc"] for r in keywords.keyword_coverage(d, ranks, (1, 2)).collect()}
    assert cover == {1: 4, 2: 7}
    assert {r["words"]: r["freq"] for r in ngrams.frequent_sets(d, 0.3).collect()}["failed job"] == 3


@pytest.fixture(scope="module")
def system(spark):
    return Engine(spark, ALERT).system(feeds.alert_feed(spark, SF), 0.8).cache()


def test_system_path_and_thresholds(spark, system):
    desc = prepare.distinct_descriptions(prepare.clean_descriptions(feeds.alert_feed(spark, SF), ALERT)).cache()
    sizes, right = {}, {}
    for t in (0.2, 0.6, 0.8):
        found = graph.clique_groups(desc, similarity.dice_join(desc, t)).cache()
        sizes[t] = found.select("group_id").distinct().count()
        assert found.count() == desc.count()
        near = {(r["a"], r["b"]) for r in similarity.dice_join(desc, t).collect()}
        for members in groups(found):
            assert all(p in near for p in itertools.combinations(members, 2))
        routed = found.join(desc, "desc_id").select("desc_id", F.col("clean").alias("issue"), F.lit("cluster").alias("route"), F.col("group_id").cast("string").alias("group_key"))
        from issuetext.plans.pipeline import attach

        right[t] = measures.evaluate(measures.majority(attach(prepare.clean_descriptions(feeds.alert_feed(spark, SF), ALERT), routed))).first()["accuracy_all"]
    assert sizes[0.2] < sizes[0.6] < sizes[0.8]
    assert right[0.2] < right[0.6] < right[0.8]
    cti = measures.evaluate(measures.majority(baselines.recorded_category(feeds.alert_feed(spark, SF), ("type",)))).first()
    own = measures.evaluate(measures.majority(system)).first()
    assert own["accuracy_all"] > cti["accuracy_all"]
    assert own["n"] == 1000 and 0.89 < own["coverage"] < 0.93


def test_model_round_trip(spark, system, tmp_path):
    ready = prepare.clean_descriptions(feeds.alert_feed(spark, SF), ALERT)
    IssueModel.fit(ready, system).save(str(tmp_path / "model"))
    model = IssueModel.load(spark, str(tmp_path / "model"))
    assert model.apply(ready).exceptAll(system.select("ticket_id", "issue", "route")).count() == 0
    half = IssueModel.fit(ready.where("ticket_id % 2 = 0"), system)
    routes = {r["route"]: r["count"] for r in half.apply(ready, 0.6).groupBy("route").count().collect()}
    assert sum(routes.values()) == 1000 and routes["none"] <= 100


def test_cartridge_round_trip(spark, tmp_path):
    both = Cartridge.merge(ALERT, Cartridge("extra", dictionary=frozenset({"more"}), text_patterns=("a = *",), synonyms=(("x", "y"),)))
    both.save(spark, str(tmp_path / "c"))
    assert Cartridge.load(spark, str(tmp_path / "c")) == both


@pytest.mark.parametrize("query", ["baseline_no_prep", "baseline_clustering_on_user"])
def test_clique_baselines_equal_removal_from_all_maximal_cliques(spark, query):
    """Groups of raw alerts and of normalised requests, from every pair's words and every maximal clique."""
    from issuetext.plans import queries_study  # noqa: F401
    from issuetext.plans.frames import Frames
    from issuetext.plans.registry import QUERIES

    f = Frames(spark, "/root/testdata/sf0.001")
    if query == "baseline_no_prep":
        texts = {" ".join(r["description"].lower().split()) for r in f.feed("alert").select("description").collect()} - {""}
    else:
        texts = {r["clean"] for r in f.norm().collect()}
    ids = {r["clean"]: r["desc_id"] for r in spark.createDataFrame([(t,) for t in texts], "clean string").select("clean", prepare.text_id(F.col("clean")).alias("desc_id")).collect()}
    texts = sorted(texts, key=ids.get)
    words = [frozenset(t.split()) for t in texts]
    edges = [(i, j) for i, j in itertools.combinations(range(len(texts)), 2) if 10 * len(words[i] & words[j]) >= 4 * (len(words[i]) + len(words[j]))]
    every = [set(c) for c in cliques.maximal_cliques(len(texts), edges)]
    left, sizes = set(range(len(texts))), []
    while left:
        best = min((sorted(c & left) for c in every), key=lambda c: (-len(c), c))
        sizes.append(len(best))
        left -= set(best)
    row = QUERIES[query](spark, "/root/testdata/sf0.001").first()
    assert (row["n_groups"], row["mean_size"], row["n_small"]) == (len(sizes), round(sum(sizes) / len(sizes), 6), sum(s < 10 for s in sizes))


def test_logarithm_of_zero_is_that_of_the_sql(spark, tmp_path):
    """fn_math over values that include zero and null."""
    from issuetext.plans import queries_relational  # noqa: F401
    from issuetext.plans.registry import QUERIES

    events = spark.createDataFrame([(1, 7, 0.0), (2, 8, -0.0), (3, 9, 1.0), (4, 9, None)], "event_id long, user_id long, value double")
    events.write.parquet(str(tmp_path / "events.parquet"))
    found = {r["event_id"]: r["d"] for r in QUERIES["fn_math"](spark, str(tmp_path)).collect()}
    assert found == {1: float("-inf"), 2: float("-inf"), 3: 0.0, 4: None}


def test_shared_counts_equal_the_pairs_of_the_self_join(spark, monkeypatch):
    """Blocks of few sets, lanes or none, sets of very different sizes, empty ones and no sets at all."""
    from collections import Counter

    from issuetext.operators import shared_counts

    pick = random.Random(5)
    texts = sorted({" ".join(sorted({f"w{int(pick.paretovariate(0.6)) % 400}" for _ in range(pick.choice((1, 3, 9, 150)))})) for _ in range(160)})
    desc = spark.createDataFrame([(i, t.split()) for i, t in enumerate(texts)] + [(1000, [])], "desc_id long, words array<string>")
    want = Counter((r["common"], round(r["dice"], 9)) for r in similarity.sharing_pairs(desc).collect())
    for block, lane in ((8192, 0.1), (30, 0.1), (50, 0.0), (50, 1e9)):
        monkeypatch.setattr(shared_counts, "BLOCK", block)
        monkeypatch.setattr(shared_counts, "LANE", lane)
        found = Counter()
        for r in similarity.sharing_counts(desc).collect():
            found[r["common"], round(r["dice"], 9)] += r["n"]
        assert found == want
    assert similarity.sharing_counts(desc.limit(0)).count() == 0
    counts, pairs = similarity.sharing_counts(desc), similarity.sharing_pairs(desc)
    for how in (("median",), ("mean_std",), ("mean_std", 2.0, 900), ("median", 1.0, len(texts))):
        assert similarity.auto_threshold(counts, *how, weight="n").first()[0] == pytest.approx(similarity.auto_threshold(pairs, *how).first()[0], abs=1e-9)


@pytest.mark.parametrize(
    "query", ["m_cost", "sim_distribution", "sim_threshold_mean_std", "sim_threshold_mean_std_all", "sim_threshold_median", "w_threshold_auto"]
)
def test_measures_of_sharing_pairs_make_no_row_for_a_pair(spark, monkeypatch, query):
    from issuetext.plans import queries_prepare, queries_study  # noqa: F401
    from issuetext.plans.registry import QUERIES

    def refused(*_):
        raise AssertionError("rows for pairs")

    monkeypatch.setattr(similarity, "sharing_pairs", refused)
    assert QUERIES[query](spark, "/root/testdata/sf0.001").count() > 0


@pytest.mark.parametrize("keys", ["rarest", "bands"])
def test_set_join_over_blocks_finds_every_pair_once(spark, monkeypatch, keys):
    """Many blocks, hot words and sizes from 1 to 60, at salts of their own."""
    from issuetext.operators import shared_counts

    monkeypatch.setattr(shared_counts, "BLOCK", 40)
    pick = random.Random(8)
    texts = {" ".join(sorted({f"w{int(pick.paretovariate(0.8)) % 300}" for _ in range(pick.choice((1, 4, 8, 60)))})) for _ in range(150)}
    texts = sorted(texts | {" ".join(t.split()[1:] + ["new"]) for t in texts if len(t.split()) > 8})
    words = [frozenset(t.split()) for t in texts]
    desc = spark.createDataFrame([(i, t.split()) for i, t in enumerate(texts)] + [(1000, [])], "desc_id long, words array<string>")
    for tenth in (8,) if keys == "bands" else (2, 4, 8):
        want = sorted((i, j, len(words[i] & words[j])) for i, j in itertools.combinations(range(len(texts)), 2) if 20 * len(words[i] & words[j]) >= tenth * (len(words[i]) + len(words[j])))
        found = similarity.approx_pairs(desc, tenth / 10) if keys == "bands" else similarity.dice_join(desc, tenth / 10, hot=7)
        assert sorted((r["a"], r["b"], r["common"]) for r in found.collect()) == want and len(want) > 20


@pytest.mark.parametrize("tenth", [4, 8])
def test_sets_of_frequent_words_are_counted_against_a_block_at_once(monkeypatch, tenth):
    """As many words are fetched for candidates as the cell has, not as its pairs have; the pairs are those of all comparisons."""
    from fractions import Fraction

    import numpy as np

    from issuetext.operators import set_join

    fetched = []
    whole = set_join.spread
    monkeypatch.setattr(set_join, "spread", lambda starts, counts: fetched.append(int(np.sum(counts))) or whole(starts, counts))
    pick = random.Random(3)
    texts = [sorted({int(pick.paretovariate(0.3)) % 60 for _ in range(12)}) for _ in range(400)] + [[1000 + i, 2000 + i // 2] for i in range(20)]
    held = np.concatenate([np.array(t) for t in texts]), np.array([len(t) for t in texts]), 3000
    limit = Fraction(tenth, 10)
    for one, two in ((np.arange(420), None), (np.arange(0, 420, 2), np.arange(1, 420, 2))):
        two = one if two is None else two
        fetched.clear()
        a, b, common = set_join.matches(held, one, two, set_join.rarest(held, limit), limit, lossless=True)
        assert sum(fetched) <= 4 * len(held[0])
        found = sorted((*sorted(p), n) for *p, n in zip(a.tolist(), b.tolist(), common.tolist(), strict=True))
        pairs = itertools.combinations(one.tolist(), 2) if one is two else itertools.product(one.tolist(), two.tolist())
        shared = {tuple(sorted(p)): len(set(texts[p[0]]) & set(texts[p[1]])) for p in pairs}
        assert found == sorted((*p, n) for p, n in shared.items() if 20 * n >= tenth * (len(texts[p[0]]) + len(texts[p[1]]))) and found


@pytest.mark.parametrize("share", [0, 1 / 16, 2])
def test_clique_removal_is_the_same_however_dense_the_rest_is(monkeypatch, share):
    """Each next clique is a largest one and the least of those, in order of size and then of members."""
    monkeypatch.setattr(cliques, "SPARSE", share)
    monkeypatch.setattr(cliques, "GROWN", 4)
    pick = random.Random(4)
    for p in (0.05, 0.2, 0.5, 0.8):
        n = 26
        edges = [e for e in itertools.combinations(range(n), 2) if pick.random() < p]
        every = [set(c) for c in cliques.maximal_cliques(n, edges)]
        left, want = set(range(n)), []
        while left:
            want.append(min((sorted(c & left) for c in every), key=lambda c: (-len(c), c)))
            left -= set(want[-1])
        assert cliques.clique_partition(n, edges) == want


def test_clique_removal_from_a_dense_component_searches_little(monkeypatch):
    """Texts that agree in one of three parts: a found clique settles its members, so they are not searched one by one."""
    calls = []
    coloured = cliques._coloured
    monkeypatch.setattr(cliques, "_coloured", lambda *a: calls.append(1) or coloured(*a))
    pick = random.Random(6)
    parts = [(pick.choice("aaabbc"), pick.randrange(100), pick.randrange(15)) for _ in range(300)]
    edges = [(i, j) for i, j in itertools.combinations(range(300), 2) if any(x == y for x, y in zip(parts[i], parts[j], strict=True))]
    groups = cliques.clique_partition(300, edges)
    assert sorted(v for g in groups for v in g) == list(range(300)) and len(groups[0]) >= 120
    assert len(calls) < 300


def test_groups_of_raw_alerts_make_no_row_for_a_pair(spark, monkeypatch):
    """The same groups as from all pairs, over several blocks, from links that are no more than a cell has sets."""
    from issuetext.operators import shared_counts

    monkeypatch.setattr(shared_counts, "BLOCK", 40)
    state = ("full", "failed", "slow")
    texts = sorted({f"alert on srv{i % 200} for disk {state[i % 3]} {'high' if i < 200 else 'low'} now today" for i in range(400)} | {"alone", ""})
    desc = spark.createDataFrame([(i, t.split()) for i, t in enumerate(texts)], "desc_id long, words array<string>").cache()
    pairs = similarity.dice_join(desc, 0.8)
    links = similarity.dice_links(desc, 0.8)
    cells = len(texts) // 40 + 1
    assert links.count() <= (cells + 1) * len(texts) < pairs.count()
    assert links.exceptAll(pairs.select("a", "b")).count() == 0
    want = {tuple(r) for r in graph.clique_groups(desc, pairs).collect()}
    assert {tuple(r) for r in graph.dice_clique_groups(desc, links, 0.8).collect()} == want and len(want) == len(texts)


@pytest.mark.parametrize("often", [0, 5, 20, 1000])
def test_links_of_frequent_parts_keep_the_components_without_sets_in_every_block(spark, monkeypatch, often):
    """Words that are all, partly or not frequent; what meets in blocks is classes, not sets."""
    from issuetext.operators import part_links, set_join, shared_counts

    dealt = []
    cells = set_join.cells
    monkeypatch.setattr(set_join, "cells", lambda sets, *a, **b: dealt.append(cells(sets, *a, **b).count()) or cells(sets, *a, **b))
    for module, name, value in ((shared_counts, "BLOCK", 40), (part_links, "OFTEN", often), (part_links, "BUCKET", 50)):
        monkeypatch.setattr(module, name, value)
    pick = random.Random(3)
    texts = {" ".join(sorted({f"w{int(pick.paretovariate(0.8)) % 300}" for _ in range(pick.choice((1, 4, 8, 20)))})) for _ in range(150)}
    texts |= {f"alert on srv{i} for disk {('full', 'failed', 'slow')[i % 3]} now today" for i in range(240)} | {"alert on for disk now today"}
    texts |= {f"alert on for disk now today x{i} y{i}" for i in range(8)}  # not linked with one another, but all with the text before
    texts = sorted(texts | {" ".join(t.split()[1:] + ["new"]) for t in texts if len(t.split()) > 8})
    words = [frozenset(t.split()) for t in texts]
    desc = spark.createDataFrame([(i, t.split()) for i, t in enumerate(texts)] + [(10_000, [])], "desc_id long, words array<string>").cache()
    pairs = {(i, j) for i, j in itertools.combinations(range(len(texts)), 2) if 10 * len(words[i] & words[j]) >= 4 * (len(words[i]) + len(words[j]))}
    found = [(r["a"], r["b"]) for r in similarity.dice_links(desc, 0.8).collect()]

    def components(links):
        up = list(range(len(texts)))
        for _ in up:
            before = list(up)
            for a, b in links:
                up[a] = up[b] = min(up[a], up[b])
            if up == before:
                return up

    assert set(found) <= pairs and len(found) < len(pairs)
    assert components(found) == components(pairs)
    assert often in (0, 1000) or sum(dealt) < 2 * len(texts) and len(found) < 3 * len(texts)


def test_sets_that_all_share_enough_words_are_linked_without_counting_pairs(monkeypatch):
    from fractions import Fraction

    import numpy as np

    from issuetext.operators import set_join

    def refused(*_):
        raise AssertionError("counted")

    codes = np.concatenate([[0, 1, 2, 3, 4 + i] for i in range(50)])
    sets = codes, np.full(50, 5), 54
    with monkeypatch.context() as patch:
        patch.setattr(set_join.Block, "near", refused)
        assert set_join.linked(sets, Fraction(8, 10)) is None
    assert set_join.linked(sets, Fraction(81, 100)) == [0] * 50


def test_clique_baseline_leaves_no_scratch_tables_of_its_links(spark):
    import os

    from issuetext.plans import queries_study  # noqa: F401
    from issuetext.plans.registry import QUERIES
    from issuetext.plans.storage import shared_dir

    top = f"{shared_dir(spark).removeprefix('file:')}/issuetext"
    before = set(os.listdir(top)) if os.path.isdir(top) else set()
    assert QUERIES["baseline_no_prep"](spark, "/root/testdata/sf0.001").count() == 1
    assert sorted(x.rsplit("-", 1)[0] for x in set(os.listdir(top)) - before) == ["components", "raw", "raw-links"]
