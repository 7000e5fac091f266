"""Connected components by repeated contraction, and by union-find inside small groups."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coldom.plans.durable import discard, durable


def components(edges: DataFrame, src: str = "src", dst: str = "dst", keys: Sequence[str] = ()) -> DataFrame:
    """``(*keys, node, component)`` of every node that has an edge; ``component`` is the smallest node reachable.

    Each round every node adopts the smallest node around it, twice over, and
    edges are rewritten between the adopted nodes. Nodes that are no local
    minimum vanish, so rounds are logarithmic in the number of nodes. Minima are
    aggregated on the map side: a hub costs one row per task.
    """
    k = list(keys)
    both = edges.select(*k, F.col(src).alias("u"), F.col(dst).alias("v")).where("u != v")
    ways = F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))  # one pass over the edges' plan
    live = durable(both.select(*k, F.explode(ways).alias("way")).select(*k, "way.u", "way.v").distinct())
    maps: list[DataFrame] = []
    while not live.isEmpty():
        near = live.groupBy(*k, "u").agg(F.least(F.col("u"), F.min("v")).alias("p"))
        up = near.select(*k, F.col("u").alias("p"), F.col("p").alias("q"))
        hop = durable(near.join(up, k + ["p"]).select(*k, "u", F.col("q").alias("p")))
        maps.append(hop)
        to = hop.select(*k, F.col("u").alias("v"), F.col("p").alias("w"))
        moved = live.join(hop, k + ["u"]).join(to, k + ["v"]).select(*k, F.col("p").alias("u"), F.col("w").alias("v"))
        done, live = live, durable(moved.where("u != v").distinct())
        discard(done)
    if not maps:
        return live.select(*k, F.col("u").alias("node"), F.col("v").alias("component"))
    out = maps[0].select(*k, F.col("u").alias("node"), F.col("p").alias("component"))
    for m in maps[1:]:
        step = m.select(*k, F.col("u").alias("component"), F.col("p").alias("next"))
        out = out.join(step, k + ["component"], "left").select(*k, "node", F.coalesce("next", "component").alias("component"))
    return out


def components_by_group(edges: DataFrame, src: str, dst: str, keys: Sequence[str]) -> DataFrame:
    """The same result for groups that fit a task: one Arrow batch per key and array union by label spreading."""
    k = list(keys)
    kind = edges.schema[src].dataType.simpleString()
    schema = ", ".join(f"{c} {edges.schema[c].dataType.simpleString()}" for c in k) + f", node {kind}, component {kind}"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        nodes, at = np.unique(pdf[[src, dst]].to_numpy().ravel(), return_inverse=True)
        a, b = at.reshape(-1, 2).T
        label = np.arange(len(nodes))
        while True:
            low = np.minimum(label[a], label[b])
            new = label.copy()
            np.minimum.at(new, a, low)
            np.minimum.at(new, b, low)
            new = new[new]
            if (new == label).all():
                break
            label = new
        return pd.DataFrame({c: pdf[c].iloc[0] for c in k} | {"node": nodes, "component": nodes[label]})[[*k, "node", "component"]]

    return edges.groupBy(*k).applyInPandas(run, schema)
