"""Connected components of a link table, by forests within tasks and minima between them."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Tables, ship_package

#: Links of one task, about. Fewer in all than this are settled at once.
TASK_LINKS = 500_000


def smallest_reachable(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of some links, ascending, and the smallest node that each can reach."""
    nodes, place = np.unique(np.concatenate([a, b]), return_inverse=True)
    left, right = place[: len(a)], place[len(a) :]
    low = np.arange(len(nodes))
    while True:
        x, y = low[left], low[right]
        apart = x != y
        if not apart.any():
            return nodes, nodes[low]
        np.minimum.at(low, np.maximum(x[apart], y[apart]), np.minimum(x[apart], y[apart]))
        while not np.array_equal(low, low[low]):
            low = low[low]


def _stars(batches):
    """The nodes of a task's links, each with the smallest node that these links reach."""
    parts = [np.stack([b.column(0).to_numpy(), b.column(1).to_numpy()]) for b in batches]
    both = np.concatenate(parts, axis=1) if parts else np.zeros((2, 0), dtype=np.int64)
    nodes, low = smallest_reachable(*both)
    for at in range(0, len(nodes), 100_000):
        yield pa.RecordBatch.from_arrays([pa.array(nodes[at : at + 100_000]), pa.array(low[at : at + 100_000])], ["node", "low"])


def connected_components(links: DataFrame, task_links: int = TASK_LINKS) -> DataFrame:
    """The smallest node that each linked node can reach.

    In: a, b (long, not null). Out: node, root, for every node that has a link, as a table of the shared folder.

    Each task replaces its links by the smallest node that they reach. Where tasks found different ones for
    a node, the smallest becomes the node's, and links join it to the others: a new level with fewer links,
    among the found ones only. A node's answers are one per task at most, and the smallest node of a
    component stays its own answer on all levels. Levels are settled by following these answers back down.
    """
    spark = links.sparkSession
    ship_package(spark)
    tables, levels = Tables(spark), []
    level = tables.keep(links.where("a <> b").select("a", "b"), "links")
    while n := level.count():
        tasks = -(-n // task_links)
        stars = level.repartition(tasks).mapInArrow(_stars, "node long, low long")
        if tasks > 1:
            stars = stars.groupBy("node").agg(F.min("low").alias("low"), F.collect_set("low").alias("all"))
        found = tables.keep(stars, "levels")
        tables.drop(level)
        levels.append(found)
        if tasks == 1:
            break
        more = found.where(F.size("all") > 1).select(F.col("low").alias("a"), F.explode("all").alias("b")).where("a <> b")
        level = tables.keep(more.distinct(), "links")
    else:
        tables.drop(level)
    if not levels:
        return spark.createDataFrame([], "node long, root long")
    roots = levels.pop().select("node", F.col("low").alias("root"))
    for found in reversed(levels):
        after = roots.withColumnRenamed("node", "low")
        roots = found.join(after, "low", "left").select("node", F.coalesce("root", "low").alias("root"))
    last = tables.keep(roots, "components")
    tables.drop_all(but=last)
    return last
