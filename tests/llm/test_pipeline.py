"""The pipeline's stages on the smallest tables, each against brute force on its own input."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
import pytest

pytest.importorskip("issuetext._tokenizer_assets")

import corpus_pipeline  # noqa: E402
from issuetext.llm import decontaminate, line_dedup, queries  # noqa: E402
from issuetext.plans.storage import written  # noqa: E402
from tests.llm.test_near_copies import slow_kept  # noqa: E402
from tests.llm.test_operators import library_encoding  # noqa: E402

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def steps(spark):
    docs = [spark.read.parquet(f"{SF}/documents.parquet")]
    for name, stage in corpus_pipeline.STAGES:
        docs.append(written(stage(spark, docs[-1], SF), name))
    return [d.toPandas() for d in docs]


def test_stages_keep_the_columns(steps):
    assert [name for name, _ in corpus_pipeline.STAGES] == ["quality", "line_dedup", "simhash_near_dedup", "decontaminate", "byte_bpe"]
    for after in steps[1:5]:
        assert list(after.columns) == list(steps[0].columns) and len(after)
        assert set(after["doc_id"]) <= set(steps[0]["doc_id"])


def test_quality_follows_the_labels(steps):
    labels = pd.read_parquet(f"{SF}/labels.parquet").set_index("doc_id")["quality"]
    kept = labels.index.isin(steps[1]["doc_id"])
    assert (kept == (labels == 1)).mean() >= 0.95


def test_lines_that_go_are_held_by_an_earlier_document(steps):
    before, after = steps[1].set_index("doc_id")["text"], steps[2].set_index("doc_id")["text"]
    first: dict[tuple, int] = {}
    earlier: set[int] = set()
    for doc in sorted(before.index):
        _, hashes, words = line_dedup.line_hashes(before[doc])
        runs = {tuple(hashes[i:e]) for i, e in enumerate(line_dedup.run_ends(words, line_dedup.LEAST_WORDS))}
        repeated = any(r in first for r in runs)
        assert (doc not in after.index or after[doc] != before[doc]) == repeated
        left = after.get(doc, "")
        gone = set(hashes) - set(line_dedup.line_hashes(left)[1])
        assert gone <= earlier  # a block may go on past its shortest run
        for r in runs:
            first.setdefault(r, doc)
        earlier |= set(hashes)
    assert all(len(t) == n for t, n in zip(steps[2]["text"], steps[2]["n_chars"], strict=True))


def test_one_of_each_near_copy_group_stays(steps):
    rows = list(steps[2].sort_values("doc_id")[["doc_id", "text"]].itertuples(index=False, name=None))
    assert sorted(steps[3]["doc_id"]) == slow_kept(rows)


def test_contaminated_documents_go(steps):
    found = decontaminate.brute_force(steps[3], pd.read_parquet(f"{SF}/benchmark.parquet"))
    assert set(steps[4]["doc_id"]) == {d for d, (_, hit, _) in found.items() if not hit}


def test_encoding_equals_the_library(steps):
    library = library_encoding()
    texts = steps[4].set_index("doc_id")["text"]
    assert len(steps[5]) == len(texts)
    for row in steps[5].itertuples():
        ids = np.array(library.encode_ordinary(texts[row.doc_id]), "<u4")
        assert row.n_tokens == len(ids) and row.ids_sha256 == hashlib.sha256(ids.tobytes()).hexdigest()
        assert row.decoded_sha256 == hashlib.sha256(texts[row.doc_id].encode()).hexdigest()


def test_queries_cover_the_ten_operators():
    assert [q.split("_")[0] for q in queries.QUERIES] == [f"op{n}" for n in range(1, 11)]


ODD = "doc_id long, text string, lang string, source string, n_chars long, score double, node string, removed_lines int"


@pytest.mark.parametrize("stage", corpus_pipeline.STAGES[:-1], ids=[n for n, _ in corpus_pipeline.STAGES[:-1]])
def test_stages_take_odd_rows(spark, stage):
    """Nulls in any column, empty and long texts, repeated rows, clashing names, no rows at all."""
    words = " ".join(f"plain{i}" for i in range(400)) + "."
    rows = [
        (None, None, None, None, None, None, None, None),
        (None, words, "en", None, len(words), 1.0, "n", 3),
        (1, words + " one", "en", "s", None, None, None, None),
        (1, words + " one", "en", "s", None, None, None, None),
        (2, "", None, "s", 0, 0.5, "", 0),
        (3, " \n\n ", "de", "s", 4, 0.5, "x", 1),
        (4, "\n".join([words] * 200), "en", "s", 1, 0.5, "x", 1),
        (5, "漢字 " * 3000, "xx", "s", 9000, 0.5, "x", 1),
    ]
    docs = spark.createDataFrame(rows, ODD)
    out = stage[1](spark, docs, SF)
    assert out.columns == docs.columns
    assert {r["doc_id"] for r in out.collect()} <= {None, 1, 2, 3, 4, 5}
    assert stage[1](spark, docs.limit(0), SF).count() == 0


def test_encoding_takes_odd_rows(spark):
    docs = spark.createDataFrame([(None, None, 1), (1, "", 2), (1, "", 2), (2, "x" * 9000, None)], "doc_id long, text string, n_tokens int")
    found = corpus_pipeline.encode(spark, docs, SF)
    assert sorted((r["n_tokens"] > 0) for r in found.collect()) == [False, False, False, True]
    assert corpus_pipeline.encode(spark, docs.limit(0), SF).count() == 0
