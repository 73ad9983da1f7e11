"""Connected components of an edge table, on the executors only."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


#: A node with more edges than this is a hub. Hubs are few (edges / HUB at most); their labels are broadcast up to MOST_HUBS.
HUB, MOST_HUBS = 1_000, 500_000
#: Up to this many edges (16 bytes each) are labelled in one task: rounds of joins would only cost job starts.
ONE_TASK = 500_000


def labelled(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, labels): the smallest node that can be reached from each node of the edges."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while len(x):
        # Roots take the smallest root beside them, then all follow their roots; labels only fall, so this ends.
        p, q = label[x], label[y]
        apart = p != q
        x, y, p, q = x[apart], y[apart], p[apart], q[apart]
        np.minimum.at(label, np.maximum(p, q), np.minimum(p, q))
        while (label != (further := label[label])).any():
            label = further
    return nodes, nodes[label]


def connected_components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, label) for every node of an edge: label is the smallest node that can be reached.

    Few edges are labelled in one task. Of more, labels spread along edges and are then shortened by following the label's
    own label, so chains take a logarithmic number of rounds. Edges of hubs are joined with a broadcast of the hubs' labels,
    so no task gets a hub's edges. Every round ends in a written table; nothing is collected but counts. Self loops are
    allowed.
    """
    given = materialise(edges.select(F.col(a).alias("a"), F.col(b).alias("b")), "edges")
    if given.count() <= ONE_TASK:

        def run(batches: Iterator[pd.DataFrame]):
            held = [b.to_numpy(np.int64) for b in batches]
            if held:
                yield pd.DataFrame(dict(zip(("node", "label"), labelled(*np.concatenate(held).T), strict=True)))

        return materialise(given.coalesce(1).mapInPandas(run, "node bigint, label bigint"), "labels")
    both = materialise(given.unionByName(given.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    labels = materialise(both.groupBy(F.col("a").alias("node")).agg(F.min(F.least("a", "b")).alias("label")), "labels")
    hubs = materialise(both.groupBy(F.col("b").alias("hub")).agg(F.count("*").alias("n")).where(F.col("n") > HUB).select("hub"), "hubs")
    few = 0 < hubs.count() <= MOST_HUBS
    calm = both.join(F.broadcast(hubs), F.col("b") == F.col("hub"), "left_anti") if few else both
    while True:
        seen = calm.join(labels, calm["b"] == labels["node"]).select("a", "label")
        if few:
            named = labels.join(F.broadcast(hubs), F.col("node") == F.col("hub"), "left_semi").select(F.col("node").alias("hub"), "label")
            seen = seen.unionByName(both.join(F.broadcast(named), F.col("b") == F.col("hub")).select("a", "label"))
        near = seen.groupBy("a").agg(F.min("label").alias("near"))
        spread = labels.join(near, labels["node"] == near["a"]).select("node", F.least("label", "near").alias("label"), F.col("label").alias("before"))
        ahead = spread.select(F.col("node").alias("at"), F.col("label").alias("further"))
        jumped = spread.join(ahead, spread["label"] == ahead["at"], "left").select("node", F.least("label", F.coalesce("further", "label")).alias("label"), "before")
        done = materialise(jumped, "labels")
        labels = done.select("node", "label")
        if done.where("label <> before").limit(1).count() == 0:
            return labels
