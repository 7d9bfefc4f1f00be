"""Connected components of graphs that are apart by evaluation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.plans.stored import drop_stored, stored
from tagsurge.plans.workers import let_workers_import

#: Edges of one evaluation that one task takes; where any has more, all go by rounds.
EDGES_A_TASK = 500_000


def union_find(nodes: list, edges: list[tuple]) -> dict:
    """Smallest node of each node's component."""
    parent = {n: n for n in nodes}
    for a, b in edges:
        parent.setdefault(a, a)
        parent.setdefault(b, b)

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
    return {n: find(n) for n in parent}


def ranked_components(rankings: DataFrame, links: DataFrame) -> DataFrame:
    """(e, node, component) of links (e, src, dst) between the ranks of rankings (e, node). A ranking is of bounded
    length, so its labels are an array: each link gives the larger of its two labels the smaller one's name, wherever it stands."""
    ends = rankings.groupBy("e").agg(F.max("node").alias("last"))
    listed = links.groupBy("e").agg(F.collect_list(F.struct("src", "dst")).alias("links"))

    def join(labels, link):
        a, b = F.element_at(labels, link["src"]), F.element_at(labels, link["dst"])
        return F.transform(labels, lambda x: F.when(x == F.greatest(a, b), F.least(a, b)).otherwise(x))

    start = F.sequence(F.lit(1), F.col("last").cast("int"))
    labels = F.aggregate(F.coalesce("links", F.array().cast("array<struct<src:int,dst:int>>")), start, join)
    named = ends.join(listed, "e", "left").select("e", F.posexplode(labels).alias("at", "component"))
    return named.select("e", (F.col("at") + 1).alias("node"), "component").join(rankings, ["e", "node"], "left_semi")


def components(nodes: DataFrame, edges: DataFrame, edges_a_task: int | None = None) -> DataFrame:
    """(e, node, component): smallest node reachable. The edges are written down and counted first: evaluations
    of up to ``edges_a_task`` are one task's work each, larger graphs go by rounds of joins."""
    edges = stored(edges.select("e", "src", "dst"), "edges")
    most = edges.groupBy("e").count().agg(F.max("count")).first()[0] or 0
    if most > (EDGES_A_TASK if edges_a_task is None else edges_a_task):
        return components_by_rounds(nodes, edges)
    let_workers_import(nodes.sparkSession)
    kind = dict(nodes.dtypes)["node"]
    both = nodes.select("e", F.col("node").alias("a"), F.col("node").alias("b")).unionAll(edges.select("e", F.col("src").alias("a"), F.col("dst").alias("b")))

    def group(key, rows):
        import pandas as pd

        found = union_find([], list(zip(rows["a"], rows["b"], strict=True)))
        return pd.DataFrame({"e": key[0], "node": list(found), "component": list(found.values())})

    return both.groupBy("e").applyInPandas(group, f"e bigint, node {kind}, component {kind}")


def components_by_rounds(nodes: DataFrame, edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """The same for graphs of any size: minimum labels travel along edges and jump along labels,
    a written table a round; raises when labels still change after ``max_rounds``."""
    two = edges.select("e", "src", "dst").unionAll(edges.select("e", F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    labels = stored(nodes.select("e", "node", F.col("node").alias("component"), F.col("node").alias("old")).distinct(), "labels")
    for _ in range(max_rounds):
        heard = two.join(labels.select("e", F.col("node").alias("src"), "component"), ["e", "src"]).groupBy("e", F.col("dst").alias("node")).agg(F.min("component").alias("heard"))
        near = labels.drop("old").join(heard, ["e", "node"], "left").select("e", "node", F.least("component", F.coalesce("heard", "component")).alias("component"), F.col("component").alias("old"))
        jump = near.select("e", F.col("node").alias("component"), F.col("component").alias("beyond"))
        new = stored(near.join(jump, ["e", "component"], "left").select("e", "node", F.least("component", F.coalesce("beyond", "component")).alias("component"), "old"), "labels")
        drop_stored(labels)
        if new.where("component <> old").isEmpty():
            return new.select("e", "node", "component")
        labels = new
    raise RuntimeError(f"labels still change after {max_rounds} rounds")
