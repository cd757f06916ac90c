"""Graphs and source sets from the given tables, with the same definitions as DuckDB SQL, and edge-list files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

OFFSET = 1_000_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _two_way(pairs: DataFrame) -> DataFrame:
    """Both directions of distinct pairs (a, b)."""
    return pairs.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.col("a").alias("dst")))).alias("e")).select("e.src", "e.dst")


def _bipartite(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", key).distinct()  # per order first: a small shuffle before the join
    return o.join(li, o.o_orderkey == li.l_orderkey).select(F.col("o_custkey").alias("a"), (F.col(key) + OFFSET).alias("b")).distinct()


def customer_supplier(spark, sf_dir):
    return _two_way(_bipartite(spark, sf_dir, "l_suppkey"))


def customer_part(spark, sf_dir):
    return _two_way(_bipartite(spark, sf_dir, "l_partkey"))


def part_copurchase(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    other = li.withColumnRenamed("l_partkey", "dst")
    return li.withColumnRenamed("l_partkey", "src").join(other, "l_orderkey").where("src <> dst").select("src", "dst").distinct()


def next_part(spark, sf_dir):
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"))
    return li.where("dst is not null and src <> dst").select("src", "dst").distinct()


def next_user(spark, sf_dir):
    """Successive users of the event stream; ranges of time are ordered on their own and joined at their ends."""
    ev = table(spark, sf_dir, "events").select("ts", "event_id", "user_id", F.to_date("ts").alias("day"))
    own = W.partitionBy("day").orderBy("ts", "event_id")
    inside = ev.withColumn("dst", F.lead("user_id").over(own)).where("dst is not null").select(F.col("user_id").alias("src"), "dst")
    ends = ev.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    across = ends.withColumn("dst", F.lead("first").over(W.orderBy("day"))).where("dst is not null").select(F.col("last").alias("src"), "dst")  # one row a day
    return inside.unionByName(across).where("src <> dst").distinct()


def page_links(spark, sf_dir):
    """Pages to the paths they link; a path's id is the start of its md5 plus an offset. Every path is dangling."""
    links = table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("path")).distinct()
    paths = links.select("path").distinct()
    ids = paths.select("path", (F.conv(F.substring(F.md5("path"), 1, 12), 16, 10).cast("long") + OFFSET).alias("dst"))
    return links.join(ids, "path").select(F.col("page_id").alias("src"), "dst").distinct()


def skewed(spark, sf_dir):
    """Customer-part graph with the parts folded harmonically, so that few ids absorb most parts."""
    pairs = _bipartite(spark, sf_dir, "l_partkey").withColumn("b", F.col("b") - OFFSET)
    top = table(spark, sf_dir, "lineitem").agg(F.max("l_partkey").alias("top"))
    folded = pairs.crossJoin(F.broadcast(top)).select("a", (F.floor(F.col("top") / (F.col("b") + 1)) + OFFSET).alias("b")).distinct()  # one row on the right
    return _two_way(folded)


def buyer_meetings(spark, sf_dir):
    """a, b, kind, ts: successive buyers of a part, both ways, at the later order; the friends of the sender arms."""
    o, li = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()
    w = W.partitionBy("l_partkey").orderBy("o_orderdate", "o_orderkey")
    x = o.join(li, o.o_orderkey == li.l_orderkey).select(F.col("o_custkey").alias("a"), F.lead("o_custkey").over(w).alias("b"), F.lead("o_orderdate").over(w).alias("ts")).where("b is not null and a <> b")
    return x.unionByName(x.select(F.col("b").alias("a"), F.col("a").alias("b"), "ts")).select("a", "b", F.lit("part").alias("kind"), "ts")


def customer_customer(spark, sf_dir):
    return buyer_meetings(spark, sf_dir).select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()


def embedding_knn(spark, sf_dir, k: int = 10):
    """k nearest by cosine (ties: lower id), by comparing all pairs: for tables of a few thousand vectors."""
    v = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    norm = lambda c: F.sqrt(F.aggregate(c, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")))
    a = v.select(F.col("vec_id").alias("src"), F.col("embedding").alias("x"), norm(F.col("embedding")).alias("nx"))
    b = v.select(F.col("vec_id").alias("dst"), F.col("embedding").alias("y"), norm(F.col("embedding")).alias("ny"))
    dot = F.aggregate(F.zip_with("x", "y", lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, z: s + z)
    both = a.join(b, F.col("src") != F.col("dst")).select("src", "dst", (dot / (F.col("nx") * F.col("ny"))).alias("cos"))
    best = both.withColumn("rank", F.row_number().over(W.partitionBy("src").orderBy(F.desc("cos"), "dst"))).where(F.col("rank") <= k)
    return best.select("src", "dst")


def nation_tree(spark, sf_dir):
    return table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("src"), (F.col("n_regionkey").cast("long") + OFFSET).alias("dst"))


def worked_example(spark):
    """s=0, w=1, u=2, v=3: s leads to w, w to u and v."""
    return spark.createDataFrame([(0, 1), (1, 2), (1, 3)], "src long, dst long")


GRAPHS = {
    "customer_supplier": customer_supplier,
    "customer_part": customer_part,
    "part_copurchase": part_copurchase,
    "next_part": next_part,
    "next_user": next_user,
    "page_links": page_links,
    "skewed": skewed,
}


def all_sources(nodes: DataFrame) -> DataFrame:
    """Every node with an out-neighbour."""
    return nodes.where("deg > 0").select(F.col("id").alias("src"))


def random_sources(nodes: DataFrame, k: int, seed: int = 7) -> DataFrame:
    """k ids with the least md5(seed|id) among nodes with an out-neighbour: uniform, and equal in every engine."""
    return nodes.where("deg > 0").select(F.col("id").alias("src"), F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("id").cast("string"))).alias("h")).orderBy("h").limit(k).select("src")


def inactive_customers(spark, sf_dir, before: str = "2001-01-01") -> DataFrame:
    """Customers whose last order is before the date."""
    return table(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("src")).agg(F.max("o_orderdate").alias("last")).where(F.col("last") < F.lit(before).cast("timestamp")).select("src")


def inactive_users(spark, sf_dir, before: str = "2024-01-30") -> DataFrame:
    return table(spark, sf_dir, "events").groupBy(F.col("user_id").alias("src")).agg(F.max("ts").alias("last")).where(F.col("last") < F.lit(before).cast("timestamp")).select("src")


def read_edges(spark: SparkSession, path: str, format: str = "parquet", sep: str = "\t") -> DataFrame:
    """Edge lists from parquet, orc, json lines, csv, or text lines 'src dst' with '#' comments; cleaned."""
    from ..operators.graph import clean_edges

    if format in ("parquet", "orc"):
        return clean_edges(spark.read.format(format).load(path))
    if format == "json":
        return clean_edges(spark.read.schema("src long, dst long").json(path))
    if format == "csv":
        return clean_edges(spark.read.schema("src long, dst long").csv(path, sep=sep, header=False, comment="#"))
    if format == "text":
        cols = F.split(F.trim("value"), r"\s+")
        lines = spark.read.text(path).where("not (trim(value) like '#%') and trim(value) <> ''")
        return clean_edges(lines.select(F.try_element_at(cols, F.lit(1)).try_cast("long").alias("src"), F.try_element_at(cols, F.lit(2)).try_cast("long").alias("dst")))
    raise ValueError(f"unknown edge format {format!r}")


def write_answer(answer: DataFrame, path: str, buckets: int = 16, format: str = "parquet") -> None:
    """Scores partitioned by a bucket of the source, so that later reads of a source prune."""
    answer.withColumn("bucket", F.pmod(F.xxhash64("src"), F.lit(buckets)).cast("int")).write.mode("overwrite").partitionBy("bucket").format(format).save(path)
