"""Canonical exact digests, with DataFrame functions only.

Canonical form: compatibility-composed Unicode (NFKC), full case folding, composed again, runs of
white space folded to one blank, ends trimmed. A fingerprint is 128 bits of XXH64 (two seeds) of
that form; texts that share a bucket are compared byte by byte, and a text whose bytes differ from
the least of its bucket gets its rank there as a suffix, so that equal fingerprints of documents mean
equal canonical bytes. An edited text is compared byte by byte with the document it was made from.

Defined results: null text counts as empty; repeated rows share a fingerprint; rows that share a
doc_id follow one another in order of their digests; a row with a null doc_id has no next document
(its edit only drops the end and near_next is 0); an empty table gives an empty one.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from issuetext.plans.storage import written

_ICU = "com.ibm.icu.text.Normalizer"
_FOLD = "com.ibm.icu.lang.UCharacter"


def canonical(text: Column) -> Column:
    """Canonical form of a text column; ICU comes with Spark and is called as a SQL function."""
    composed = F.java_method(F.lit(_ICU), F.lit("compose"), F.coalesce(text, F.lit("")), F.lit(True))
    folded = F.java_method(F.lit(_FOLD), F.lit("foldCase"), composed, F.lit(True))
    again = F.java_method(F.lit(_ICU), F.lit("compose"), folded, F.lit(True))
    return F.trim(F.regexp_replace(again, r"[\t-\r\x{85}\p{Z}]+", " "))


def digest(form: Column) -> Column:
    """128 bits of a canonical form as a struct of two longs: XXH64 under two seeds."""
    return F.struct(F.xxhash64(form).alias("h1"), F.xxhash64(F.lit("second seed"), form).alias("h2"))


def digest_text(d: Column) -> Column:
    return F.lower(F.concat(*[F.lpad(F.hex(d[h]), 16, "0") for h in ("h1", "h2")]))


def bucket_clashes(docs: DataFrame, text: str = "text") -> DataFrame | None:
    """(d, form, rank): forms whose bytes differ from the least of their bucket; None if there are none.

    Only buckets of two rows or more are compared, as minimum and maximum of the bytes, so copies
    collapse before the shuffle and no bucket is gathered.
    """
    forms = docs.select(canonical(F.col(text)).alias("form")).select("form", digest(F.col("form")).alias("d"))
    shared = written(forms.groupBy("d").count().where("count > 1").select(F.col("d").alias("s")), "shared")
    inside = forms.join(shared, forms["d"] == shared["s"], "left_semi")
    ends = inside.groupBy("d").agg(F.min("form").alias("low"), F.max("form").alias("high"))
    unequal = written(ends.where("low <> high").select(F.col("d").alias("s")), "unequal")
    if unequal.isEmpty():
        return None
    differing = forms.join(unequal, forms["d"] == unequal["s"], "left_semi").distinct()
    ranked = differing.withColumn("rank", F.dense_rank().over(W.partitionBy("d").orderBy("form")) - 1)
    return written(ranked.where("rank > 0"), "clashes")


def _named(rows: DataFrame, clash: DataFrame | None, name: str, d: str, form: Column) -> DataFrame:
    """rows with the text of digest column d as column name, and the rank in a clashing bucket as suffix."""
    if clash is None:
        return rows.withColumn(name, digest_text(F.col(d)))
    c = clash.select(F.col("d").alias("__d"), F.col("form").alias("__form"), F.col("rank").alias("__rank"))
    rows = rows.withColumn("__own", form)  # a call of ICU counts as non-deterministic and may not stand in a join
    rows = rows.join(c, (F.col(d) == F.col("__d")) & (F.col("__own") == F.col("__form")), "left")
    suffix = F.coalesce(F.concat(F.lit("-"), F.col("__rank").cast("string")), F.lit(""))
    return rows.withColumn(name, F.concat(digest_text(F.col(d)), suffix)).drop("__d", "__form", "__rank", "__own")


def fingerprint_documents(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with fingerprint STRING: 32 hex digits, and `-rank` where a bucket holds unequal bytes."""
    form = canonical(F.col(text))
    out = docs.drop("fingerprint").withColumn("__digest", digest(form))
    return _named(out, bucket_clashes(docs, text), "fingerprint", "__digest", form).drop("__digest")


def with_next(docs: DataFrame, columns: list[str], parts: int | None = None) -> DataFrame:
    """docs with next_<c> for each of columns: the values of the row with the next larger doc_id, the first's after the last.

    doc_id ranges are cut at actual ids (quantiles, of which the driver sees one for each part), so
    the first row of a range is known before the shuffle and is dealt to the range before it too:
    one shuffle, no task with all rows.
    """
    parts = parts or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    known = docs.where("doc_id is not null")
    shares = [(i + 1) / parts for i in range(parts - 1)]
    asked = [F.min("doc_id").alias("first")]
    if shares:
        asked.append(F.percentile_approx("doc_id", shares, max(10_000, 20 * parts)).alias("cuts"))
    row = known.agg(*asked).first()
    first = row["first"]
    cuts = sorted({c for c in (row["cuts"] or [] if shares else []) if c != first})
    of = _range_of(F.col("doc_id"), cuts)
    seat = lambda part, kind: F.struct(part.cast("int").alias("part"), F.lit(kind).alias("kind"))
    seats = F.array(seat(of, 0))
    if cuts:
        seats = F.when(F.col("doc_id").isin(cuts), F.array(seat(of, 0), seat(of - 1, 1))).otherwise(seats)
    seats = F.when(F.col("doc_id") == F.lit(first), F.array(seat(of, 0), seat(F.lit(len(cuts)), 2))).otherwise(seats)
    dealt = known.select("*", F.explode(seats).alias("__seat")).select("*", "__seat.part", "__seat.kind").drop("__seat")
    order = W.partitionBy("part").orderBy("kind", "doc_id", *[c for c in ("d",) if c in docs.columns])
    led = dealt.select("*", *[F.lead(c).over(order).alias(f"next_{c}") for c in columns])
    led = led.where("kind = 0").drop("part", "kind")
    lone = docs.where("doc_id is null").select("*", *[F.lit(None).cast(docs.schema[c].dataType).alias(f"next_{c}") for c in columns])
    return led.unionByName(lone)


def _range_of(value: Column, cuts: list) -> Column:
    """How many cuts are at or below value, in two short steps over a square array."""
    if not cuts:
        return F.lit(0)
    width = max(1, math.isqrt(len(cuts)))
    rows = [cuts[i : i + width] for i in range(0, len(cuts), width)]
    heads = F.array(*[F.lit(r[0]) for r in rows])
    row = F.size(F.filter(heads, lambda c: c <= value))
    fine = F.get(F.array(*[F.array(*[F.lit(c) for c in r]) for r in rows]), row - 1)
    return F.when(row == 0, 0).otherwise((row - 1) * width + F.size(F.filter(fine, lambda c: c <= value)))


def edit_likeness(docs: DataFrame) -> DataFrame:
    """Every document against an edit of itself and against the next document.

    The edit replaces the last quarter (floor) of the code points by the first as many of the next
    document. Returns doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited,
    near_next; an exact digest's likeness is 1 for equal canonical bytes, else 0.
    """
    base = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    own = base.withColumn("d", digest(canonical(F.col("text"))))
    led = with_next(own, ["text", "d"])
    led = led.withColumn("n_chars", F.length("text").cast("long"))
    cut = "cast(floor(n_chars / 4) as int)"
    edited = F.expr(f"concat(substr(text, 1, cast(n_chars as int) - {cut}), substr(coalesce(next_text, ''), 1, {cut}))")
    led = led.withColumn("edited", edited).withColumn("edited_form", canonical(F.col("edited")))
    led = led.withColumn("e", digest(F.col("edited_form")))
    same = lambda hashes, form: F.when(hashes, (canonical(F.col("text")) == form).cast("double")).otherwise(0.0)
    out = led.withColumns({
        "edited_sha256": F.sha2(F.col("edited").cast("binary"), 256),
        "near_edited": same(F.col("d") == F.col("e"), F.col("edited_form")),
        "near_next": F.coalesce(same(F.col("d") == F.col("next_d"), canonical(F.col("next_text"))), F.lit(0.0)),
    })
    clash = bucket_clashes(base)
    out = _named(out, clash, "fingerprint", "d", canonical(F.col("text")))
    out = _named(out, clash, "edited_fingerprint", "e", F.col("edited_form"))
    return out.select(
        "doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"
    )
