"""Connected components of an edge table, distributed.

Each round a node takes the smallest label among its own and its neighbours', then the label of that
label (pointer jumping), so chains shrink geometrically and stars finish in one round. Every round is
written to the shared folder: lineage stays short and a lost executor recomputes from files. Hubs are
safe: neighbours are reduced by a partial aggregation before the shuffle.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise


def components(edges: DataFrame, left: str = "a", right: str = "b", max_rounds: int = 100) -> DataFrame:
    """(node, component): the smallest node id reachable, for every node that has an edge."""
    both = edges.select(F.col(left).alias("node"), F.col(right).alias("other")).where("node <> other")
    both = materialise(both.union(both.select("other", "node")).distinct(), "cc-edges")
    labels = materialise(both.groupBy("node").agg(F.least("node", F.min("other")).alias("component")), "cc-labels")
    for _ in range(max_rounds):
        offered = both.join(labels.select(F.col("node").alias("other"), "component"), "other").groupBy("node").agg(F.min("component").alias("near"))
        stepped = labels.select("node", "component").join(offered, "node").select("node", F.col("component").alias("was"), F.least("component", "near").alias("component"))
        jump = labels.select(F.col("node").alias("component"), F.col("component").alias("beyond"))
        stepped = stepped.join(jump, "component", "left").select("node", "was", F.least("component", F.coalesce("beyond", "component")).alias("component"))
        stepped = materialise(stepped, "cc-labels")
        changed = stepped.where("was <> component").limit(1).count()
        discard(labels)
        labels = stepped
        if not changed:
            discard(both)
            return labels.drop("was")
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
