"""Connected components of a table of links, by alternating large and small stars.

The least neighbours are written before they are joined: Spark splits a hot node's rows in a join of tables, but not
in a join with an aggregate on its key. Few links are settled on the driver, as each round is a dozen small shuffles.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharecube.llm.common import materialize, release


#: Links that come to the driver, 16 bytes each.
DRIVER_LINKS = 200_000


def _distinct(edges: DataFrame) -> DataFrame:
    return edges.where("u <> v").distinct()


def _large_star(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of u is linked to the least of u and its neighbours."""
    both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = materialize(both.groupBy("u").agg(F.min("v").alias("m")), "least")
    lower = least.select("u", F.least("u", "m").alias("m"))
    out = materialize(_distinct(both.join(lower, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))), "stars")
    release(least)
    return out


def _small_star(edges: DataFrame) -> DataFrame:
    """u and its smaller neighbours are linked to the least of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    least = materialize(down.groupBy("u").agg(F.min("v").alias("m")), "least")
    moved = down.join(least, "u")
    out = materialize(_distinct(moved.select(F.col("v").alias("u"), F.col("m").alias("v")).unionAll(least.select("u", F.col("m").alias("v")))), "stars")
    release(least)
    return out


def _local_roots(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, their roots): trees hang on the least root beside them until none is less."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[a], label[b])
        hung = label.copy()
        np.minimum.at(hung, label[a], low)
        np.minimum.at(hung, label[b], low)
        while not np.array_equal(hung, up := hung[hung]):
            hung = up
        if np.array_equal(hung, label):
            return nodes, nodes[label]
        label = hung


def roots(links: DataFrame) -> DataFrame:
    """(node, root) of every node in ``links`` (u, v): root is the smallest node it is connected with."""
    edges = materialize(_distinct(links.select("u", "v")), "links")
    before = None
    while True:
        state = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state == before or not state[0]:
            break
        if before is None and state[0] <= DRIVER_LINKS:
            few = edges.toArrow()
            release(edges)
            node, root = _local_roots(*(few.column(c).to_numpy() for c in ("u", "v")))
            return links.sparkSession.createDataFrame(pa.table({"node": node, "root": root}))
        before = state
        large = _large_star(edges)
        small = _small_star(large)
        release(edges, large)
        edges = small
    own = edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).unionAll(own)
