"""Column functions, vectorised functions and table functions of the methods."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.functions.porter import stem


def dice(a: Column, b: Column) -> Column:
    """Dice similarity of two word arrays as sets; 0 for two empty ones."""
    x, y = F.size(F.array_distinct(a)), F.size(F.array_distinct(b))
    return F.when(x + y > 0, 2 * F.size(F.array_intersect(a, b)) / (x + y)).otherwise(0.0)


def cosine(a: Column, b: Column) -> Column:
    """Cosine of two float arrays."""
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda u, v: u.cast("double") * v.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


@F.pandas_udf(T.StringType())
def porter_stem(words: pd.Series) -> pd.Series:
    """Stems of a word column; meant for vocabularies."""
    return words.map(lambda w: None if w is None else stem(w))


@F.udf(returnType=T.StringType(), useArrow=True)
def porter_stem_row(word: str | None) -> str | None:
    """The same a value at a time over Arrow; to compare with porter_stem."""
    return None if word is None else stem(word)


@F.pandas_udf(T.StringType())
def label_of(texts: pd.Series) -> str:
    """Label of a group of cleaned texts: common words by usual first position. An aggregate for SQL users."""
    places: dict[str, list[int]] = {}
    size = 0
    for text in texts.dropna():
        size += 1
        words = text.split(" ")
        for w in dict.fromkeys(words):
            places.setdefault(w, []).append(words.index(w) + 1)
    common = []
    for w, at in places.items():
        if len(at) == size:
            usual = min(set(at), key=lambda p: (-at.count(p), p))
            common.append((usual, round(sum(at) / len(at), 9), w))
    return " ".join(w for *_, w in sorted(common))


@F.udtf(returnType=T.StructType([T.StructField("gram", T.StringType()), T.StructField("pos", T.IntegerType())]))
class WordNgrams:
    """Adjacent n-grams of a text, as a table function."""

    def eval(self, text: str, n: int) -> Iterator[tuple[str, int]]:
        words = (text or "").split()
        for i in range(len(words) - n + 1):
            yield " ".join(words[i : i + n]), i


def arrow_tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """mapInArrow function (clean) -> (clean, n_tokens)."""
    for batch in batches:
        texts = batch.column(0).to_pylist()
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len((t or "").split()) for t in texts], pa.int64())], ["clean", "n_tokens"])
