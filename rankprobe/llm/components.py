"""Connected components of an edge table, in a few rounds of joins and minima."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankprobe.session import beside, discard, materialise


def _with_least(edges: DataFrame) -> DataFrame:
    """Edges with the least b of all edges of their a; a node with very many edges is dealt to several tasks."""
    return beside(edges, "a", "b", {"m": F.min("b")}, {"m": F.min("m")})


def connected_components(edges: DataFrame) -> DataFrame:
    """Component of every node that has an edge: ``(id, component)``, component the least id in it.

    ``edges`` has two long columns a and b. Alternates two rewrites until nothing changes: each
    node ties its larger neighbours to the least node near it, then its smaller ones and itself.
    Both keep the components and flatten paths by halves, so rounds grow with the logarithm of the
    longest path. Each round is written to the shared folder, and the one before it is removed.
    """
    now = materialise(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), "edges")
    before = None
    while True:
        state = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if state["n"] == 0 or state == before:
            nodes = now.select(F.col("a").alias("id"), F.col("b").alias("component"))
            return nodes.union(now.select("b", "b").distinct()) if state["n"] else nodes
        before = state
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        large = _with_least(both).where("b > a").select(F.col("b").alias("a"), F.least("a", "m").alias("b")).where("a <> b").distinct()
        # a node's least neighbour beside its other ones: the node itself is tied to it as well
        small = _with_least(large).select(F.explode(F.array(F.col("b"), F.col("a"))).alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        last, now = now, materialise(small, "edges")
        discard(last)
