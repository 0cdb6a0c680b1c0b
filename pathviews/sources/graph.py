"""Edge-labelled graphs as DataFrames, and the graphs derived from the given tables."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Typed node ids are kind * KIND + key.
KIND = 10**12
CUSTOMER, ORDER, PART, SUPPLIER, NATION, REGION = range(6)
GRAPHS = ("H", "C", "B", "T", "U")


@dataclass(frozen=True)
class EdgeGraph:
    """Distinct edges (src, label, dst); nodes are all endpoints unless given.

    ``by_dst`` may hold the same edges clustered by dst, for scans that probe the far end.
    """

    edges: DataFrame
    given_nodes: DataFrame | None = None
    by_dst: DataFrame | None = None
    version: str = ""

    @classmethod
    def from_triples(cls, frame: DataFrame, src: str = "src", label: str = "label", dst: str = "dst") -> EdgeGraph:
        """A graph from user columns; rows with a null are dropped and repeats merged."""
        named = frame.select(F.col(src).cast("long").alias("src"), F.col(label).cast("string").alias("label"), F.col(dst).cast("long").alias("dst"))
        return cls(named.dropna().distinct())

    @property
    def nodes(self) -> DataFrame:
        if self.given_nodes is not None:
            return self.given_nodes.select("id").distinct()
        ends = self.edges.select(F.col("src").alias("id")).union(self.edges.select(F.col("dst").alias("id")))
        return ends.distinct()

    def labels(self) -> list[str]:
        return sorted(r.label for r in self.edges.select("label").distinct().collect())

    def write(self, path: str, buckets: int = 8) -> None:
        """Both clustered layouts: files by label, sorted by the near end within hash partitions of it."""
        for name, key in (("by_src", "src"), ("by_dst", "dst")):
            dealt = self.edges.repartition(buckets, key).sortWithinPartitions("label", key)
            dealt.write.mode("overwrite").partitionBy("label").parquet(f"{path}/{name}")

    @classmethod
    def read(cls, spark: SparkSession, path: str) -> EdgeGraph:
        schema = "src long, dst long, label string"
        load = lambda name: spark.read.schema(schema).parquet(f"{path}/{name}").select("src", "label", "dst")
        return cls(load("by_src"), by_dst=load("by_dst"))


def typed(kind: int, key: str) -> Column:
    return F.col(key).cast("long") + F.lit(kind * KIND)


def _triples(frame: DataFrame, src: Column, label, dst: Column) -> DataFrame:
    named = label if isinstance(label, Column) else F.lit(label)
    return frame.select(src.alias("src"), named.alias("label"), dst.alias("dst"))


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def handoff_edges(events: DataFrame) -> DataFrame:
    """User to the user of the next event, over all events in order of (ts, event_id).

    A window without a key would sort everything in one task. So events are ordered within days, and
    the last event of each day is joined with the first of the next day that has any; days, unlike
    events, are few enough for one window.
    """
    rows = events.select("event_id", "user_id", "event_type", "value", F.col("ts").cast("timestamp").alias("ts"))
    rows = rows.withColumn("day", F.to_date("ts"))
    inside = Window.partitionBy("day").orderBy("ts", "event_id")
    near = rows.withColumn("next_user", F.lead("user_id").over(inside))
    ends = rows.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first_user"))
    after = ends.select("day", F.lead("first_user").over(Window.orderBy("day")).alias("across"))
    joined = near.join(F.broadcast(after), "day").withColumn("next_user", F.coalesce("next_user", "across")).where("next_user IS NOT NULL")
    names = F.array(
        F.col("event_type"),
        F.when(F.col("value") > 100, F.concat("event_type", F.lit("_hi"))),
        F.when(F.col("value") > 150, F.concat("event_type", F.lit("_top"))),
    )
    return joined.select(F.col("user_id").alias("src"), F.explode(names).alias("label"), F.col("next_user").alias("dst")).where("label IS NOT NULL")


def chain_edges(events: DataFrame) -> DataFrame:
    """Event to the next event of the same user."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = events.select(F.col("event_id").alias("src"), F.col("event_type").alias("label"), F.lead("event_id").over(order).alias("dst"))
    return rows.where("dst IS NOT NULL")


def turn_edges(conversations: DataFrame) -> DataFrame:
    """Turn to the next turn of the conversation."""
    order = Window.partitionBy("conv_id").orderBy("turn")
    here = F.col("conv_id") * 100 + F.col("turn")
    rows = conversations.select(here.alias("src"), F.col("role").alias("label"), F.lead(here).over(order).alias("dst"))
    return rows.where("dst IS NOT NULL")


def commerce_edges(t) -> DataFrame:
    """Customers, orders, parts, suppliers, nations and regions; ``t`` loads a table."""
    orders, items = t("orders"), t("lineitem")
    contains = (typed(ORDER, "l_orderkey"), typed(PART, "l_partkey"))
    next_order = F.lead("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    later = orders.select("o_orderkey", "o_orderpriority", next_order.alias("later")).where("later IS NOT NULL")
    return _union(
        [
            _triples(orders, typed(CUSTOMER, "o_custkey"), "places", typed(ORDER, "o_orderkey")),
            _triples(items, contains[0], "contains", contains[1]),
            _triples(items, contains[0], F.concat(F.lit("contains_"), "l_returnflag"), contains[1]),
            _triples(items, typed(PART, "l_partkey"), "offered_by", typed(SUPPLIER, "l_suppkey")),
            _triples(t("customer"), typed(CUSTOMER, "c_custkey"), "buyer_nation", typed(NATION, "c_nationkey")),
            _triples(t("supplier"), typed(SUPPLIER, "s_suppkey"), "seller_nation", typed(NATION, "s_nationkey")),
            _triples(t("nation"), typed(NATION, "n_nationkey"), "in_region", typed(REGION, "n_regionkey")),
            _triples(later, typed(ORDER, "o_orderkey"), F.concat(F.lit("next_"), F.substring("o_orderpriority", 1, 1)), typed(ORDER, "later")),
        ]
    )


def build_graph(spark: SparkSession, sf_dir: str, name: str) -> EdgeGraph:
    """H handoff, C chain, B commerce, T turns, U = H and B."""
    t = lambda table: spark.read.parquet(f"{sf_dir}/{table}.parquet")
    makers = {
        "H": lambda: handoff_edges(t("events")),
        "C": lambda: chain_edges(t("events")),
        "B": lambda: commerce_edges(t),
        "T": lambda: turn_edges(t("conversations")),
        "U": lambda: handoff_edges(t("events")).unionByName(commerce_edges(t)),
    }
    return EdgeGraph(makers[name]().distinct(), version=f"{name}@{sf_dir}")


def similar_edges(embeddings: DataFrame, k: int = 3, block: int = 2048) -> DataFrame:
    """Vector to its k nearest by cosine, labelled by whether both have the same class.

    Every vector queries all others block by block; a block's best are merged, never all pairs kept.
    """
    rows = embeddings.select("vec_id", "label", "embedding")
    blocks = rows.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(max(1, rows.count() // block + 1))))
    norm = lambda v: F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x))
    packed = blocks.groupBy("b").agg(F.collect_list(F.struct("vec_id", "label", "embedding", norm(F.col("embedding")).alias("n"))).alias("others"))
    queries = rows.withColumn("n", norm(F.col("embedding")))
    numbers = packed.select("b").distinct()
    dealt = queries.join(F.broadcast(numbers.agg(F.collect_list("b").alias("bs"))), how="inner").withColumn("b", F.explode("bs")).drop("bs")
    dot = lambda u, v: F.aggregate(F.zip_with(u, v, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda s, x: s + x)
    joined = dealt.join(packed, "b")
    scored = joined.select(
        "vec_id", "label",
        F.slice(F.sort_array(F.transform(F.filter("others", lambda o: o.vec_id != F.col("vec_id")), lambda o: F.struct((dot(F.col("embedding"), o.embedding) / (F.col("n") * o.n)).alias("c"), (-o.vec_id).alias("i"), o.label.alias("l"))), asc=False), 1, k).alias("best"),
    )
    merged = scored.groupBy("vec_id", "label").agg(F.slice(F.sort_array(F.flatten(F.collect_list("best")), asc=False), 1, k).alias("best"))
    flat = merged.select("vec_id", "label", F.explode("best").alias("x"))
    return flat.select(F.col("vec_id").alias("src"), F.when(F.col("x.l") == F.col("label"), "near_same").otherwise("near_other").alias("label"), (-F.col("x.i")).alias("dst"))


def label_stats(g: EdgeGraph, approx: bool = False) -> DataFrame:
    """Edges, distinct sources and distinct targets of each label."""
    count = F.approx_count_distinct if approx else F.count_distinct
    return g.edges.groupBy("label").agg(F.count("*").alias("card"), count("src").alias("n_src"), count("dst").alias("n_dst"))


def graph_stats(g: EdgeGraph) -> DataFrame:
    """Nodes, edges and labels of the whole graph."""
    totals = g.edges.agg(F.count("*").alias("n_edges"), F.count_distinct("label").alias("n_labels"))
    return totals.crossJoin(g.nodes.agg(F.count("*").alias("n_nodes"))).select("n_nodes", "n_edges", "n_labels")


def hubs(g: EdgeGraph, k: int = 10) -> DataFrame:
    """The k nodes of largest out-degree per label, the candidates for salting."""
    ranked = g.edges.groupBy("label", F.col("src").alias("id")).count()
    place = F.row_number().over(Window.partitionBy("label").orderBy(F.desc("count"), "id"))
    return ranked.withColumn("place", place).where(F.col("place") <= k)
