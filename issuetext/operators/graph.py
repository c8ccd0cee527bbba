"""Groups from the threshold graph: cliques, components, partitions, cuts.

Methods that need a whole component at once run on one component in one Python worker; a maximum
clique lies inside a component and what is chosen in one never depends on another, so the groups
equal those of the global loop, at every size of component. Where components are too large or too dense for an exact search, the
greedy method, label propagation and plain components are the variants to choose, and none of them
is chosen silently.
"""

from __future__ import annotations

from collections.abc import Callable
from fractions import Fraction

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from issuetext.operators import cliques, set_join
from issuetext.operators.components import connected_components
from issuetext.plans.storage import settled, written


def component_groups(desc: DataFrame, edges: DataFrame) -> DataFrame:
    """(desc_id, group_id): connected components; a description without an edge is its own group."""
    found = connected_components(edges).select(F.col("node").alias("desc_id"), F.col("component").alias("group_id"))
    return desc.select("desc_id").join(found, "desc_id", "left").select("desc_id", F.coalesce("group_id", "desc_id").alias("group_id"))


def by_component(edges: DataFrame, kernel: Callable[[list[int], list[tuple[int, int, float]]], pd.DataFrame], schema: str) -> DataFrame:
    """Apply kernel(vertices in ascending order, edges between their indices) to every component."""
    found = written(connected_components(edges), "components")
    keyed = edges.join(found.select(F.col("node").alias("a"), "component"), "a").select("component", "a", "b", "dice")

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        names = sorted({*frame["a"], *frame["b"]})
        at = {v: i for i, v in enumerate(names)}
        links = [(at[a], at[b], d) for a, b, d in zip(frame["a"], frame["b"], frame["dice"], strict=True)]
        return kernel([int(v) for v in names], links)

    return keyed.groupBy("component").applyInPandas(one, schema)


_GROUPS = "desc_id long, group_id long, exact boolean"


def clique_groups(desc: DataFrame, edges: DataFrame, method: str = "exact") -> DataFrame:
    """(desc_id, group_id, exact): repeated removal of a maximum clique; group_id is its least member.

    method "greedy" grows each clique by degree instead; exact tells which of the two made a group.
    """
    if method not in ("exact", "greedy"):
        raise ValueError(f"method is exact or greedy, not {method}")
    exact = method == "exact"

    def kernel(names: list[int], links: list) -> pd.DataFrame:
        parts = cliques.clique_partition(len(names), [(a, b) for a, b, _ in links], exact)
        rows = [(names[v], names[part[0]], exact) for part in parts for v in part]
        return pd.DataFrame(rows, columns=["desc_id", "group_id", "exact"])

    return _with_lone(desc, by_component(edges, kernel, _GROUPS))


def dice_clique_groups(desc: DataFrame, links: DataFrame, threshold: float) -> DataFrame:
    """clique_groups() of the pairs with Dice >= threshold, from links that keep their connected components.

    A component's words go to its task, which finds the pairs itself, as bits; they are never rows.
    """
    limit = Fraction(str(threshold))
    found = settled(lambda: connected_components(links), "components").select(F.col("node").alias("desc_id"), "component")
    keyed = desc.select("desc_id", F.array_distinct("words").alias("set")).join(found, "desc_id")

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("desc_id")
        ids, lists = table.column("desc_id").to_numpy(), table.column("set").combine_chunks()
        words = lists.flatten().dictionary_encode()
        codes = words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        near = set_join.linked((codes, np.diff(lists.offsets.to_numpy()).astype(np.int64), len(words.dictionary)), limit)
        parts = [np.arange(len(ids))] if near is None else cliques.partition(near)
        of = np.concatenate([np.full(len(p), p[0]) for p in parts])
        return pa.table({"desc_id": ids[np.concatenate(parts)], "group_id": ids[of], "exact": np.ones(len(of), bool)})

    return _with_lone(desc, keyed.groupBy("component").applyInArrow(run, _GROUPS))


def _with_lone(desc: DataFrame, groups: DataFrame) -> DataFrame:
    out = desc.select("desc_id").join(groups, "desc_id", "left")
    return out.select("desc_id", F.coalesce("group_id", "desc_id").alias("group_id"), F.coalesce("exact", F.lit(True)).alias("exact"))


def cut_groups(desc: DataFrame, edges: DataFrame, least: float) -> DataFrame:
    """(desc_id, group_id, exact): components split along cuts that weigh less than `least`."""

    def kernel(names: list[int], links: list) -> pd.DataFrame:
        weight = {(a, b): d for a, b, d in links}
        parts = cliques.cut_groups(list(range(len(names))), weight, least)
        return pd.DataFrame([(names[v], names[min(p)], True) for p in parts for v in p], columns=["desc_id", "group_id", "exact"])

    return _with_lone(desc, by_component(edges, kernel, _GROUPS))


def maximal_cliques(edges: DataFrame) -> DataFrame:
    """(clique STRING of ascending ids, size LONG): all maximal cliques, overlapping ones too."""

    def kernel(names: list[int], links: list) -> pd.DataFrame:
        found = cliques.maximal_cliques(len(names), [(a, b) for a, b, _ in links])
        return pd.DataFrame([(",".join(str(names[v]) for v in c), len(c)) for c in found], columns=["clique", "size"])

    return by_component(edges, kernel, "clique string, size long")


def largest_clique_size(edges: DataFrame) -> DataFrame:
    """(component, size): the first clique that the loop takes in each component."""

    def kernel(names: list[int], links: list) -> pd.DataFrame:
        near = cliques.adjacency(len(names), [(a, b) for a, b, _ in links])
        size = cliques.clique_size(near, (1 << len(names)) - 1)
        return pd.DataFrame([(names[0], size)], columns=["component", "size"])

    return by_component(edges, kernel, "component long, size long")


def partition_groups(desc: DataFrame, edges: DataFrame, rounds: int = 5, max_size: int = 50) -> DataFrame:
    """(desc_id, group_id): label propagation with a cap on group size.

    Each round every vertex takes the label with most similarity among its neighbours (ties: the
    least label); then a label with more than max_size members is cut into blocks of that size in
    order of id. Rounds are written, so a lost executor costs one round.
    """
    both = written(edges.select("a", "b", "dice").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"), "dice")), "both")
    labels = desc.select("desc_id", F.col("desc_id").alias("label"))
    for _ in range(rounds):
        votes = both.join(labels, both["b"] == labels["desc_id"]).groupBy("a", "label").agg(F.round(F.sum("dice"), 9).alias("w"))
        best = votes.groupBy("a").agg(F.max_by("label", F.struct("w", -F.col("label"))).alias("taken"))
        own = desc.select("desc_id").join(best, F.col("desc_id") == F.col("a"), "left")
        labels = written(own.select("desc_id", F.least(F.coalesce("taken", "desc_id"), F.col("desc_id")).alias("label")), "labels")
    from pyspark.sql import Window as W

    nth = F.row_number().over(W.partitionBy("label").orderBy("desc_id")) - 1
    blocks = labels.withColumn("block", F.floor(nth / max_size))
    return blocks.withColumn("group_id", F.min("desc_id").over(W.partitionBy("label", "block"))).select("desc_id", "group_id")


def degrees(edges: DataFrame) -> DataFrame:
    """(desc_id, degree) of every description with an edge."""
    return edges.select(F.explode(F.array("a", "b")).alias("desc_id")).groupBy("desc_id").agg(F.count(F.lit(1)).alias("degree"))


def triangles(edges: DataFrame) -> DataFrame:
    """(desc_id, triangles): each edge points to its end of higher degree, so hubs are not squared."""
    d = written(degrees(edges), "degrees")
    e = edges.join(d.select(F.col("desc_id").alias("a"), F.col("degree").alias("da")), "a").join(d.select(F.col("desc_id").alias("b"), F.col("degree").alias("db")), "b")
    up = F.struct("da", "a") < F.struct("db", "b")
    e = written(e.select(F.when(up, F.col("a")).otherwise(F.col("b")).alias("u"), F.when(up, F.col("b")).otherwise(F.col("a")).alias("v")), "oriented")
    first, second = e.select("u", F.col("v").alias("p")), e.select("u", F.col("v").alias("q"))
    wedge = first.join(second, "u").where("p <> q")
    closed = wedge.join(e.select(F.col("u").alias("p"), F.col("v").alias("q")), ["p", "q"])
    return closed.select(F.explode(F.array("u", "p", "q")).alias("desc_id")).groupBy("desc_id").agg(F.count(F.lit(1)).alias("triangles"))


def component_profile(desc: DataFrame, edges: DataFrame) -> DataFrame:
    """(group_id, members, links, density): what the clique loop would face."""
    groups = written(component_groups(desc, edges), "groups")
    size = groups.groupBy("group_id").agg(F.count(F.lit(1)).alias("members"))
    links = edges.join(groups, edges["a"] == groups["desc_id"]).groupBy("group_id").agg(F.count(F.lit(1)).alias("links"))
    n = F.col("members")
    out = size.join(links, "group_id", "left").withColumn("links", F.coalesce("links", F.lit(0)))
    return out.withColumn("density", F.when(n > 1, F.round(2 * F.col("links") / (n * (n - 1)), 6)).otherwise(F.lit(0.0)))
