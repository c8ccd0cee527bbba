"""SQL entry points."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from issuetext.functions.columns import WordNgrams, label_of, porter_stem
from issuetext.plans.cartridges import Cartridge


def register(spark: SparkSession, cartridge: Cartridge) -> None:
    """issue_stem, issue_label, issue_ngrams, and the SQL functions issue_dice and issue_clean of a cartridge."""
    spark.udf.register("issue_stem", porter_stem)
    spark.udf.register("issue_label", label_of)
    spark.udtf.register("issue_ngrams", WordNgrams)
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION issue_dice(a ARRAY<STRING>, b ARRAY<STRING>) RETURNS DOUBLE RETURN
      CASE WHEN size(array_distinct(a)) + size(array_distinct(b)) = 0 THEN 0D
           ELSE 2D * size(array_intersect(a, b)) / (size(array_distinct(a)) + size(array_distinct(b))) END""")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION issue_clean(t STRING) RETURNS STRING RETURN {clean_expression('t', cartridge)}")


def clean_expression(text: str, cartridge: Cartridge) -> str:
    """Cleaning as one SQL expression over a string column."""
    quote = lambda words: ", ".join("'" + w.replace("'", "\\'") + "'" for w in sorted(words)) or "''"
    regex = f"^(?:{cartridge.include_regex()})$".replace("\\", "\\\\").replace("'", "\\'")
    bare = "rtrim('.,;:!?', t1)"
    return (
        f"array_join(filter(flatten(transform(split(lower({text}), '\\\\s+'), t1 -> CASE WHEN {bare} RLIKE '{regex}' THEN array({bare}) "
        f"ELSE split(t1, '[^\\\\p{{L}}\\\\p{{N}}_]+') END)), p -> p <> '' AND (p IN ({quote(cartridge.dictionary)}) OR p RLIKE '{regex}') AND p NOT IN ({quote(cartridge.exclude)})), ' ')"
    )


def issue_counts(spark: SparkSession, view: str) -> DataFrame:
    """Cleaned descriptions of a ticket view and their counts, in SQL alone."""
    return spark.sql(f"SELECT clean, count(*) AS n FROM (SELECT issue_clean(description) AS clean FROM {view}) WHERE clean <> '' GROUP BY clean")
