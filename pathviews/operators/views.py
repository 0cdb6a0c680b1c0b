"""Stored views: writing a selection's results, their catalogue, and reading them back."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from ..plans.plandag import PlanDag
from ..plans.selection import Selection
from ..sources.graph import EdgeGraph
from ..sources.shared import shared_folder
from .algebra import PairSet
from .execute import Evaluator

CATALOG = "view_id string, rpq string, est_card double, card long, bytes long, cost double, step int, path string, has_eps boolean, graph_version string"
PAIRS = "src long, dst long"


def stored_bytes(spark: SparkSession, path: str) -> int:
    """Size of a table's files, asked of the file system that holds them."""
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return int(target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(target).getLength())


def removed(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def _write(df: DataFrame, path: str, buckets: int) -> None:
    """Clustered by source, so that a lookup of sources reads few row groups."""
    df.select("src", "dst").repartition(buckets, "src").sortWithinPartitions("src", "dst").write.mode("overwrite").parquet(path)


def materialize(dag: PlanDag, g: EdgeGraph, picked: Selection, path: str | None = None, budget: float | None = None, buckets: int = 8) -> tuple[DataFrame, dict[str, PairSet]]:
    """Write the picked views, inner ones first, so that later ones read them.

    With a budget of actual pairs, a view that exceeds what is left is deleted again, and the rest goes
    on. Returns the catalogue and the views by key; a view on R* shares its rows with one on R+.
    """
    spark, rows, views, used = g.edges.sparkSession, [], {}, 0
    path = path or f"{shared_folder(spark)}/views-{uuid.uuid4().hex}"
    for step, node in enumerate(sorted(picked.picked, key=lambda n: (n.height, n.key))):
        view_id = f"v{step:04d}"
        place = f"{path}/{view_id}"
        node.materialized = False  # its own plan, over the views below it
        p = Evaluator(dag, g, views).pairs(node)
        node.materialized = True
        _write(p.df, place, buckets)
        stored = spark.read.schema(PAIRS).parquet(place)
        card = stored.count()
        if budget is not None and used + card > budget:
            node.materialized = False
            removed(spark, place)
            continue
        used += card
        views[node.key] = PairSet(stored, p.has_eps, p.steps)
        rows.append((view_id, node.key, float(node.estimate.card), card, stored_bytes(spark, place), float(node.cost), step, place, p.has_eps, g.version))
    return spark.createDataFrame(rows, CATALOG), views


def load_views(catalog: DataFrame, version: str) -> dict[str, PairSet]:
    """The views of a catalogue that belong to a version of the graph."""
    spark = catalog.sparkSession
    rows = catalog.where(catalog.graph_version == version).collect()
    return {r.rpq: PairSet(spark.read.schema(PAIRS).parquet(r.path), r.has_eps) for r in rows}


def pick_whole_queries(dag: PlanDag, g: EdgeGraph, budget_bytes: float, path: str | None = None, on_exceed: str = "stop", buckets: int = 8) -> tuple[DataFrame, dict[str, PairSet]]:
    """Whole workload queries by frequency, until their actual bytes would exceed the budget.

    A query's size is known only once it has run. ``on_exceed='skip'`` goes on with smaller ones.
    """
    spark, rows, views, used = g.edges.sparkSession, [], {}, 0
    path = path or f"{shared_folder(spark)}/views-{uuid.uuid4().hex}"
    for step, node in enumerate(sorted(dag.roots(), key=lambda n: (-n.freq, n.estimate.card, n.key))):
        if not node.operators:
            continue
        place = f"{path}/q{step:04d}"
        p = Evaluator(dag, g).pairs(node)
        _write(p.df, place, buckets)
        size = stored_bytes(spark, place)
        if used + size > budget_bytes:
            if on_exceed == "stop":
                break
            continue
        used += size
        stored = spark.read.schema(PAIRS).parquet(place)
        views[node.key] = PairSet(stored, p.has_eps)
        rows.append((f"q{step:04d}", node.key, float(node.estimate.card), stored.count(), size, float(node.cost), step, place, p.has_eps, g.version))
        node.materialized = True
    return spark.createDataFrame(rows, CATALOG), views


