"""Connected components over an edge table, by spreading the smallest label."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import checkpointed


def link_forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A star per component of the links ``a``-``b``: (node, smallest node).

    At most one row per touched node, so a task never sends all pairs on.
    """
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, x, low)
        np.minimum.at(new, y, low)
        np.minimum.at(new, label, new)
        new = new[new]
        if np.array_equal(new, label):
            break
        label = new
    keep = label != np.arange(len(nodes))
    return nodes[keep], nodes[label[keep]]


def components(edges: DataFrame, max_rounds: int = 64) -> DataFrame:
    """(id, component_id) of every id in ``edges(a, b)``; component_id is the smallest reachable id.

    Each round takes the smallest label of the neighbours and then the label of
    that label, so long chains shrink geometrically. Sums are merged map-side and
    hub joins are plain equi-joins that adaptive execution may split. Rounds cut
    their lineage with checkpoint(). An empty edge table gives an empty result;
    loops and repeated edges do no harm.
    """
    # both directions of a link from one pass: a union would run the search that finds the links twice
    ways = F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))
    both = checkpointed(edges.where("a <> b").select(F.inline(ways)).distinct())
    label = both.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("low"))
    label = label.select("id", F.least("id", "low").alias("label"))
    label = checkpointed(label)
    for _ in range(max_rounds):
        near = both.join(label, both.b == label.id).groupBy("a").agg(F.min("label").alias("low"))
        step = label.join(near, label.id == near.a).select("id", F.col("label").alias("old"), F.least("label", "low").alias("label"))
        root = label.select(F.col("id").alias("root"), F.col("label").alias("up"))
        step = step.join(root, step.label == root.root, "left").select(
            "id", "old", F.least("label", F.coalesce("up", "label")).alias("label")
        )
        step = checkpointed(step)
        moved = step.where("label < old").limit(1).count()
        label = step.select("id", "label")
        if not moved:
            return label.select("id", F.col("label").alias("component_id"))
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
