"""Connected components of an edge table: one pass over the edges that fit a task, else alternating large and small stars, cut by written tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_table, materialise

#: So many distinct edges at most are joined in one task (about 100 MB); more take rounds of stars, with the same result.
TASK_EDGES = 1_000_000


def _with_least(edges: DataFrame, spent: list[DataFrame]) -> DataFrame:
    """edges (u, v) with m, the least v of each u.

    The least ones are summed up before the shuffle and written: a join with a plain table can split a hub's edges over tasks.
    """
    least = materialise(edges.groupBy("u").agg(F.min("v").alias("m")), "components-least")
    spent.append(least)
    return edges.join(least, "u")


def _large_star(edges: DataFrame, spent: list[DataFrame]) -> DataFrame:
    """Larger neighbours of every node go to its least one.  Edges are (u, v) with u > v."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    return _with_least(both, spent).filter("v > u").select(F.col("v").alias("u"), F.least("m", "u").alias("v")).distinct()


def _small_star(edges: DataFrame, spent: list[DataFrame]) -> DataFrame:
    """A node and its smaller neighbours go to the least of these."""
    small = _with_least(edges, spent)
    small = small.select(F.inline(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))))
    return small.filter("u > v").distinct()


def join_edges(u: np.ndarray, v: np.ndarray, n: int) -> np.ndarray:
    """The least node of each node's component, for edges between the nodes 0 to n - 1."""
    least = np.arange(n)
    while True:
        x, y = least[u], least[v]
        apart = x != y
        if not apart.any():
            return least
        np.minimum.at(least, np.maximum(x, y)[apart], np.minimum(x, y)[apart])
        while (least[least] != least).any():
            least = least[least]


def _in_one_task(table: DataFrame) -> DataFrame:
    names = table.select(F.col("u").alias("node"), F.col("v").alias("component"))

    def run(batches):
        filled = [b for b in batches if b.num_rows]
        if not filled:
            return
        t = pa.Table.from_batches(filled)
        ends = pa.chunked_array([*t.column(0).chunks, *t.column(1).chunks]).combine_chunks()
        nodes = pc.unique(ends)
        nodes = nodes.take(pc.sort_indices(nodes))
        at = np.asarray(pc.index_in(ends, value_set=nodes))
        least = join_edges(at[: t.num_rows], at[t.num_rows :], len(nodes))
        own = np.flatnonzero(least != np.arange(len(nodes)))
        yield pa.RecordBatch.from_arrays([nodes.take(pa.array(own)), nodes.take(pa.array(least[own]))], names=["node", "component"])

    return names.coalesce(1).mapInArrow(run, names.schema)


def connected_components(edges: DataFrame, task_edges: int = TASK_EDGES) -> DataFrame:
    """(node, component) for every node of an edge but the least of each component, which stands for it.

    edges has two columns of one orderable type; loops and repeats are allowed.  Rounds end when a step leaves the table as it is.
    """
    a, b = edges.columns[:2]
    state = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).filter("u > v").distinct()
    table, before = materialise(state, "components"), None
    if table.count() <= task_edges:
        out = materialise(_in_one_task(table), "components")
        drop_table(table)
        return out
    while True:
        seen = tuple(table.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first())
        if seen == before or not seen[0]:
            return table.select(F.col("u").alias("node"), F.col("v").alias("component"))
        before = seen
        for step in (_large_star, _small_star):
            spent = [table]
            table = materialise(step(table, spent), "components")
            for used in spent:
                drop_table(used)
