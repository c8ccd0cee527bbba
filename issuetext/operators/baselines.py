"""What the methods are compared with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Recorded category fields, coarse to fine.
PATH = ("category", "type", "item", "summary")


def recorded_category(tickets: DataFrame, columns: tuple[str, ...] = PATH, depth: int | None = None) -> DataFrame:
    """(ticket_id, kind, issue, route, group_key, truth): the category a ticket was filed under is its issue."""
    path = F.concat_ws("/", *columns[: depth or len(columns)])
    return tickets.select("ticket_id", "kind", path.alias("issue"), F.lit("category").alias("route"), path.alias("group_key"), "truth")


def misfiled(tickets: DataFrame, column: str, wrong: Column) -> DataFrame:
    """tickets where `wrong` rows carry the next value of a category column (the last is followed by the first)."""
    values = tickets.select(column).where(F.col(column).isNotNull()).distinct()
    order = W.orderBy(column)  # over the distinct categories only
    turned = values.select(F.col(column).alias("old"), F.coalesce(F.lead(column).over(order), F.first(column).over(order)).alias("new"))
    out = tickets.join(F.broadcast(turned), tickets[column] == turned["old"], "left")
    return out.withColumn(column, F.when(wrong, F.col("new")).otherwise(F.col(column))).drop("old", "new")


def fixlog_issues(conversations: DataFrame) -> DataFrame:
    """(ticket_id, fixlog, kind_of_fix): the reply that follows a user's turn; missing or generic replies are no issue.

    A generic reply is one that more than one ticket got, word for word.
    """
    order = W.partitionBy("conv_id").orderBy("turn")
    follow = conversations.select(
        "conv_id", "turn", "role", F.lead("role").over(order).alias("next_role"), F.lead("text").over(order).alias("next_text")
    ).where("role = 'user'")
    fix = F.when(F.col("next_role") == "assistant", F.trim(F.lower("next_text")))
    rows = follow.select(F.concat_ws(":", F.col("conv_id").cast("string"), F.col("turn").cast("string")).alias("ticket_id"), F.when(fix != "", fix).alias("fixlog"))
    often = rows.where("fixlog is not null").groupBy("fixlog").agg(F.count(F.lit(1)).alias("n"))
    out = rows.join(often, "fixlog", "left")
    return out.select("ticket_id", "fixlog", F.when(F.col("fixlog").isNull(), "missing").when(F.col("n") > 1, "generic").otherwise("own").alias("kind_of_fix"))


def raw_frequency(tickets: DataFrame, k: int = 20) -> DataFrame:
    """(description, n): what one sees by counting raw texts."""
    return tickets.groupBy("description").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "description").limit(k)
