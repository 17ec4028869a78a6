"""Connected components of a large edge table by repeated contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.store import materialise


def components(edges: DataFrame) -> DataFrame:
    """(id, label) for every end of edges(a, b); label is the smallest id of the component.

    Each round hooks every node to its smallest neighbour, shortens the pointers twice and contracts the
    edges; every step is a keyed aggregate or join, and every round's tables are written to the shared
    folder.  Rounds grow with the logarithm of the longest path.  Loops and repeated edges do no harm; an
    empty table gives an empty one.
    """
    live = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"))
    both = live.union(live.select("b", "a"))
    labels = None
    while True:
        parent = materialise(both.groupBy(F.col("a").alias("id")).agg(F.min(F.least("a", "b")).alias("p")))
        for _ in range(2):
            up = parent.select(F.col("id").alias("p"), F.col("p").alias("pp"))
            parent = parent.join(up, "p", "left").select("id", F.coalesce("pp", "p").alias("p"))
        parent = materialise(parent)
        if labels is None:
            labels = parent.select("id", F.col("p").alias("label"))
        else:
            up = parent.select(F.col("id").alias("label"), "p")
            labels = labels.join(up, "label", "left").select("id", F.coalesce("p", "label").alias("label"))
        labels = materialise(labels)
        start = both.where("a < b").join(parent.select(F.col("id").alias("a"), F.col("p").alias("x")), "a")
        moved = start.join(parent.select(F.col("id").alias("b"), F.col("p").alias("y")), "b")
        live = materialise(moved.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())
        if live.isEmpty():
            return labels
        both = live.union(live.select("b", "a"))
