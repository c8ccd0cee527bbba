"""Distributed connected components with DataFrame operators."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from issuetext.plans.storage import forget, written

#: Edges that one task takes, where tasks may run Python; more go through rounds of joins.
SMALL = 16_384


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", native: bool = False) -> DataFrame:
    """(node, component) for every node of an undirected edge list.

    component is the least node reachable. Alternates two contractions: every node hands its
    larger neighbours to its least neighbour, then its smaller ones; after O(log n) rounds every
    component is a star around its least node. The minimum of each node is written first, so the
    join that follows has two plain shuffles and adaptive execution can split a hot node. At most
    SMALL edges, counted, are joined in one task instead of dozens of small jobs, unless native
    asks for DataFrame operators alone; the result is the same.
    Null ends and loops are ignored; repeated edges and an empty list are fine.
    """
    ends = edges.select(F.col(a).alias("x"), F.col(b).alias("y"))
    pairs = written(
        ends.where("x <> y").select(F.greatest("x", "y").alias("u"), F.least("x", "y").alias("v")).distinct(), "pairs"
    )
    seen = _signature(pairs)
    while seen[0]:
        if not native and seen[0] <= SMALL:
            return _joined_in_one_task(pairs)
        both = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = written(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), "least")
        outward = written(
            both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), "out"
        )
        root = written(outward.groupBy("u").agg(F.min("v").alias("m")), "root")
        inward = outward.join(root, "u").select(F.explode(F.array("u", "v")).alias("u"), F.col("m").alias("v"))
        after = written(inward.where("u > v").distinct(), "pairs")
        for old in (least, outward, root, pairs):
            forget(old)
        now, pairs = _signature(after), after
        if now == seen:
            break
        seen = now
    stars = pairs.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return stars.unionByName(pairs.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())


def _joined_in_one_task(pairs: DataFrame) -> DataFrame:
    kind = pairs.schema["u"].dataType

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        up: dict = {}

        def top(x):
            while (above := up.setdefault(x, x)) != x:
                up[x] = up[above]
                x = above
            return x

        for frame in frames:
            for u, v in zip(frame["u"].tolist(), frame["v"].tolist(), strict=True):
                x, y = top(u), top(v)
                if x != y:
                    up[max(x, y)] = min(x, y)
        nodes = list(up)
        yield pd.DataFrame({"node": nodes, "component": [top(x) for x in nodes]})

    schema = T.StructType([T.StructField("node", kind), T.StructField("component", kind)])
    return written(pairs.coalesce(1).mapInPandas(run, schema), "joined")


def _signature(pairs: DataFrame) -> tuple:
    return tuple(pairs.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first())
