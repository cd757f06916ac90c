"""Directed graphs as edge tables, and what is done to them before ranking."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import RankConfig
from ..session import stored

CHUNK = 4096
HUB = 1 << 16
BANDS = 64


def clean_edges(edges: DataFrame, self_loops: bool = False) -> DataFrame:
    """Distinct (src, dst) longs without nulls; self loops only if asked."""
    e = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).where("src is not null and dst is not null")
    return (e if self_loops else e.where("src <> dst")).distinct()


def symmetrise(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst").unionByName(reverse(edges)).distinct()


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def asymmetric(edges: DataFrame) -> DataFrame:
    """Edges without their opposite."""
    return edges.select("src", "dst").join(reverse(edges), ["src", "dst"], "left_anti")


def degrees(edges: DataFrame) -> DataFrame:
    """id, deg, in_deg of every node of an edge."""
    both = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("x"))
    return both.groupBy(F.col("x.id").alias("id")).agg(F.sum("x.o").cast("int").alias("deg"), F.sum("x.i").cast("int").alias("in_deg"))


def dense_ids(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(edges with ids 0..n-1 in order of the old ids, map id -> new_id). Positions come from counts per id range."""
    ids = stored(degrees(edges).select("id"), "ids")
    spark = edges.sparkSession
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    cuts = ids.approxQuantile("id", [i / parts for i in range(1, parts)], 0.01) if parts > 1 else []
    cuts = sorted({int(c) for c in cuts})
    band = F.expr(f"size(filter(array({', '.join(f'{c}L' for c in cuts)}), c -> id >= c))") if cuts else F.lit(0)
    placed = ids.withColumn("band", band)
    sizes = sorted((r["band"], r["count"]) for r in placed.groupBy("band").count().collect())
    offset, before = F.lit(0), 0
    for b, n in sizes:
        offset = F.when(F.col("band") == b, F.lit(before)).otherwise(offset)
        before += n
    from pyspark.sql import Window as W

    new = placed.withColumn("new_id", (F.row_number().over(W.partitionBy("band").orderBy("id")) - 1 + offset).cast("long")).select("id", "new_id")
    s = edges.join(new.select(F.col("id").alias("src"), F.col("new_id").alias("s")), "src").join(new.select(F.col("id").alias("dst"), F.col("new_id").alias("t")), "dst")
    return s.select(F.col("s").alias("src"), F.col("t").alias("dst")), new


def induced(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges with both ends in nodes(id)."""
    keep = nodes.select("id").distinct()
    return edges.join(keep.withColumnRenamed("id", "src"), "src", "left_semi").join(keep.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst")


def k_core(edges: DataFrame, k: int) -> DataFrame:
    """Largest part of an undirected graph in which every node has k neighbours or more."""
    now, n = edges.select("src", "dst"), None
    while True:
        low = now.groupBy("src").count().where(F.col("count") < k).select(F.col("src").alias("id"))
        keep = now.join(low.withColumnRenamed("id", "src"), "src", "left_anti").join(low.withColumnRenamed("id", "dst"), "dst", "left_anti").select("src", "dst")
        now = stored(keep, "core")
        m = now.count()
        if m == n or m == 0:
            return now
        n = m


def components(edges: DataFrame) -> DataFrame:
    """id, component (least id) of an undirected graph, by min-label rounds with pointer jumping."""
    label = stored(degrees(edges).select("id", F.col("id").alias("component")), "label")
    while True:
        heard = edges.join(label.select(F.col("id").alias("src"), F.col("component").alias("c")), "src").groupBy(F.col("dst").alias("id")).agg(F.min("c").alias("c"))
        step = label.join(heard, "id", "left").select("id", F.least("component", "c").alias("new"), "component")
        jump = step.select(F.col("id").alias("new"), F.col("new").alias("far"))
        new = stored(step.join(jump, "new", "left").select("id", F.least("new", "far").alias("component"), (F.least("new", "far") != F.col("component")).alias("moved")), "label")
        moved = new.where("moved").limit(1).count()
        label = new.select("id", "component")
        if not moved:
            return label


def giant(edges: DataFrame) -> DataFrame:
    """Edges of the component with the most nodes (ties: least label)."""
    label = components(edges)
    top = label.groupBy("component").count().orderBy(F.desc("count"), "component").limit(1).select("component")
    return induced(edges, label.join(F.broadcast(top), "component", "left_semi"))


@dataclass
class Graph:
    """edges(src, dst), nodes(id, deg, in_deg), adjacency(id, chunk, nbrs array<struct<dst, deg>>), n, m."""

    edges: DataFrame
    nodes: DataFrame
    blocks: Callable[[], DataFrame]  # makes the adjacency
    n: int
    m: int
    dangling: bool | None = None
    arrays: object = None  # the broadcast packed arrays, once made (walks.shared)

    @cached_property
    def adjacency(self) -> DataFrame:
        """Made when a relational plan first asks for it."""
        return self.blocks()

    @property
    def limit(self) -> int:
        return int(self.edges.sparkSession.conf.get("nbr_rank.broadcastMaxBytes", str(256 << 20)))

    @property
    def small(self) -> bool:
        """Within the size that may be broadcast (a checked count of arcs)."""
        return 16 * (self.m + self.n) <= self.limit

    @property
    def packed(self) -> bool:
        """Within that size as packed arrays: at most three bytes an arc, an id and an offset a node."""
        return 3 * self.m + 16 * self.n <= self.limit and self.n < 1 << 24

    def check(self, cfg: RankConfig) -> None:
        """Raises if the config forbids nodes without out-neighbours and there are some."""
        if cfg.dangling == "error":
            if self.dangling is None:
                self.dangling = bool(self.nodes.where("deg = 0").limit(1).count())
            if self.dangling:
                raise ValueError("the graph has nodes without out-neighbours")


def build(edges: DataFrame, keep: bool = True, written: bool = False) -> Graph:
    """Graph of clean edges. Tables are written once (keep), so that every method reads the same rows; written: the edges
    are columns of such a table already."""
    edges = stored(edges.select("src", "dst"), "edges") if keep and not written else edges.select("src", "dst")
    nodes = stored(degrees(edges), "nodes") if keep else degrees(edges)
    counts = nodes.agg(F.count("*").alias("n"), F.coalesce(F.sum("deg"), F.lit(0)).alias("m")).first()
    return Graph(edges, nodes, lambda: _adjacency(edges, nodes, keep), counts["n"], counts["m"])


def _adjacency(edges: DataFrame, nodes: DataFrame, keep: bool) -> DataFrame:
    with_deg = edges.join(nodes.select(F.col("id").alias("dst"), F.col("deg").alias("dst_deg")), "dst")
    adjacency = _placed(with_deg, nodes).groupBy(F.col("src").alias("id"), F.floor(F.col("pos") / CHUNK).cast("int").alias("chunk")).agg(
        F.transform(F.array_sort(F.collect_list(F.struct("pos", "dst", "dst_deg"))), lambda x: F.struct(x["dst"].alias("dst"), x["dst_deg"].alias("deg"))).alias("nbrs")
    )
    return stored(adjacency, "adjacency") if keep else adjacency


def _placed(edges: DataFrame, nodes: DataFrame, hub: int = HUB, bands: int = BANDS) -> DataFrame:
    """edges with pos, the place of dst among the neighbours of src in ascending order.

    The neighbours of a source with over `hub` of them are cut into `bands` ranges of dst, each ordered on its own and
    set off by the counts of those before it, so that no hub is sorted in one task.
    """
    hubs = nodes.where(F.col("deg") > hub).select(F.col("id").alias("src"), F.lit(True).alias("hub"))
    from pyspark.sql import Window as W

    if not hubs.limit(1).count():
        return edges.withColumn("pos", F.row_number().over(W.partitionBy("src").orderBy("dst")) - 1)
    own = edges.join(hubs, "src", "left_semi")
    cuts = sorted({int(c) for c in own.approxQuantile("dst", [i / bands for i in range(1, bands)], 0.002)})
    band = F.expr(f"size(filter(array({', '.join(f'{c}L' for c in cuts)}), c -> dst >= c))") if cuts else F.lit(0)
    x = edges.join(hubs, "src", "left").withColumn("band", F.when(F.col("hub"), band).otherwise(0)).drop("hub")
    sizes = own.withColumn("band", band).groupBy("src", "band").agg(F.count("*").alias("n"))  # at most `bands` rows a hub
    before = sizes.select("src", "band", F.coalesce(F.sum("n").over(W.partitionBy("src").orderBy("band").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    x = x.join(before, ["src", "band"], "left")
    return x.withColumn("pos", (F.row_number().over(W.partitionBy("src", "band").orderBy("dst")) - 1 + F.coalesce("before", F.lit(0))).cast("int")).drop("band", "before")


def degree_histogram(edges: DataFrame) -> DataFrame:
    return degrees(edges).groupBy("deg").agg(F.count("*").alias("n_nodes"))


def stats(edges: DataFrame) -> DataFrame:
    d = degrees(edges)
    return d.agg(
        F.count("*").alias("n"),
        F.sum("deg").alias("m"),
        F.max("deg").alias("max_deg"),
        F.round(F.avg("deg"), 6).alias("mean_deg"),
        F.count(F.when(F.col("deg") == 0, 1)).alias("n_dangling"),
    )
