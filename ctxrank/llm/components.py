"""Connected components by repeated minimum-neighbour contraction, all in DataFrame operations.

Each round points every node at the least id among itself and its neighbours. Pointers only go down, so they are a
forest; they are doubled until every node points at its root, and edges are rewritten between roots. Loops and repeated
edges vanish. A root that meets no smaller root in the next round has taken in all of its neighbours, so at most half
of the nodes are left after two rounds, and a path of n nodes takes about log2(n) doublings whatever the order of its ids.
The images of a round are kept as a (node, parent) table, and the final labels compose them in reverse. Each step is
written to the shared folder; the driver only ever holds whether rows are left.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise


def roots(parent: DataFrame) -> DataFrame:
    """(node, parent) with every pointer followed to its end; every parent is a node too."""
    while True:
        up = parent.select(F.col("node").alias("parent"), F.col("parent").alias("up"))
        longer = parent.join(up, "parent").where("up <> parent")
        if longer.isEmpty():
            return parent
        before, parent = parent, materialise(parent.join(up, "parent").select("node", F.col("up").alias("parent")), "parents")
        discard(before)


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) for every node of ``edges``; component is the least node reachable.

    Null endpoints and loops are ignored; repeated edges count once; an empty table gives an empty one.
    """
    spark = edges.sparkSession
    live = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u is not null and v is not null and u <> v")
    live = materialise(live.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct(), "edges")
    parents: list[DataFrame] = []
    while not live.isEmpty():
        both = live.union(live.select(F.col("v").alias("u"), F.col("u").alias("v")))
        parent = roots(materialise(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("node"), F.least("u", "m").alias("parent")), "parents"))
        parents.append(parent)
        left = parent.select(F.col("node").alias("u"), F.col("parent").alias("pu"))
        right = parent.select(F.col("node").alias("v"), F.col("parent").alias("pv"))
        moved = live.join(left, "u").join(right, "v").select(F.least("pu", "pv").alias("u"), F.greatest("pu", "pv").alias("v"))
        before, live = live, materialise(moved.where("u <> v").distinct(), "edges")
        discard(before)
    if not parents:
        return spark.createDataFrame([], edges.select(F.col(a).alias("node"), F.col(a).alias("component")).schema)
    labels = parents[-1].select("node", F.col("parent").alias("component"))
    for parent in reversed(parents[:-1]):
        known = labels.select(F.col("node").alias("parent"), "component")
        labels = materialise(parent.join(known, "parent", "left").select("node", F.coalesce("component", "parent").alias("component")), "labels")
    return labels
