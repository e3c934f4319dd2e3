"""Which resource holds which transaction, and the tree that links resources.

Transactions without an id, and links without an end, take no part; repeated links count once in ``spanning_tree``; empty
tables give no rows.  Trees of fewer than two resources have no links.
"""

from __future__ import annotations

from itertools import count

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrules.functions.columns import MERSENNE, dealt
from gridrules.runtime import released, written
from gridrules.sources.baskets import load


def by_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(tid, resource): the nation of an order's customer."""
    orders, customer = load(spark, sf_dir, "orders"), load(spark, sf_dir, "customer")
    joined = orders.join(customer, orders["o_custkey"] == customer["c_custkey"])
    return joined.select(F.col("o_orderkey").cast("long").alias("tid"), F.col("c_nationkey").cast("long").alias("resource"))


def by_hash(tids: DataFrame, resources: int) -> DataFrame:
    return tids.select("tid", dealt("tid", resources).alias("resource"))


def sampled(tids: DataFrame, resources: int, copies: int, seed: int = 0, keep: tuple[str, ...] = ()) -> DataFrame:
    """(tid, copy, resource, keep...): each transaction goes to ``copies`` resources, drawn by hashes of their own; no shuffle."""
    one = tids.select("tid", *keep, F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("copy"))
    a, b = 1103515245 + 7919 * (F.col("copy") + seed).cast("long"), 12345 + 104729 * F.col("copy").cast("long")
    return one.select("tid", "copy", (((a * (F.col("tid") % MERSENNE) + b) % MERSENNE) % resources).alias("resource"), *keep)


def both_ways(child_parent: DataFrame, most_delay: int = 1) -> DataFrame:
    """edges(src, dst, delay, since_step) in both directions; a link's delay is a hash of its child in 1..most_delay."""
    delay = (dealt("child", most_delay) + 1).cast("int") if most_delay > 1 else F.lit(1)
    up = child_parent.select(F.col("child").alias("src"), F.col("parent").alias("dst"), delay.alias("delay"), F.lit(0).alias("since_step"))
    down = child_parent.select(F.col("parent").alias("src"), F.col("child").alias("dst"), delay.alias("delay"), F.lit(0).alias("since_step"))
    return up.unionByName(down)


def tree(spark: SparkSession, kind: str, resources: int, arity: int = 2, most_delay: int = 1) -> DataFrame:
    """Star, path, dary or random recursive tree over 0..resources - 1, in closed form."""
    child = spark.range(1, max(1, resources)).withColumnRenamed("id", "child")
    return both_ways(child.select("child", parent_of(kind, arity).alias("parent")), most_delay)


def parent_of(kind: str, arity: int = 2) -> Column:
    """The parent of node ``child`` above 0 in a tree of its kind."""
    return {
        "star": F.lit(0).cast("long"),
        "path": F.col("child") - 1,
        "dary": F.floor((F.col("child") - 1) / arity).cast("long"),
        "random": dealt("child", MERSENNE) % F.col("child"),
    }[kind]


def numbered(ids: DataFrame) -> DataFrame:
    """(id, number): the distinct values of the one column of ``ids``, numbered from 0 in their order; nulls have no number.

    A sorted task knows the place of its rows; what lies before it is a sum of the tasks' sizes, a row for each task.
    """
    ordered = ids.toDF("id").where("id IS NOT NULL").distinct().orderBy("id").select("id", F.monotonically_increasing_id().alias("at"))
    ordered = written(ordered, "ordered").select("id", F.shiftright("at", 33).alias("part"), F.col("at").bitwiseAND((1 << 33) - 1).alias("place"))
    before = F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    starts = ordered.groupBy("part").agg(F.count("*").alias("n")).select("part", F.coalesce(before, F.lit(0)).alias("start"))
    return ordered.join(F.broadcast(starts), "part").select("id", (F.col("start") + F.col("place")).alias("number"))


def tree_over(ids: DataFrame, kind: str, arity: int = 2, most_delay: int = 1) -> DataFrame:
    """Star, path, dary or random recursive tree over the distinct values of the one column of ``ids``, by their order.

    The smallest is the root; repeated values count once, nulls take no part.
    """
    nodes = written(numbered(ids), "nodes")
    children = nodes.where("number > 0").select(F.col("id").alias("node"), F.col("number").alias("child"))
    parents = nodes.select(F.col("id").alias("parent"), F.col("number").alias("above"))
    if kind == "star":
        parents = F.broadcast(parents.where("above = 0"))  # one row, so that no task gets all children
    joined = children.withColumn("above", parent_of(kind, arity)).join(parents, "above")
    return both_ways(joined.select(F.col("node").alias("child"), "parent"), most_delay)


def preferential_tree(spark: SparkSession, resources: int, most_delay: int = 1) -> DataFrame:
    """Preferential attachment in its copy form.

    Node i draws an earlier edge and attaches to one of its ends.  Its far end is the parent of that edge's
    child, so chains of such references are resolved by pointer doubling in a logarithmic number of joins.
    """
    nodes = spark.range(1, max(1, resources)).withColumnRenamed("id", "child")
    draw = F.when(F.col("child") == 1, 0).otherwise(dealt("child", MERSENNE) % F.greatest(F.lit(1).cast("long"), 2 * (F.col("child") - 1)))
    edge = F.floor(draw / 2).cast("long") + 1
    # target is a node if done, else the child whose parent is meant.
    now = nodes.select("child", F.when(F.col("child") == 1, 0).otherwise(edge).cast("long").alias("target"), ((F.col("child") == 1) | (draw % 2 == 0)).alias("done"))
    now = written(now, "tree")
    while now.where(~F.col("done")).limit(1).count():
        ahead = now.select(F.col("child").alias("target"), F.col("target").alias("next"), F.col("done").alias("there"))
        step = now.join(ahead, "target", "left").select("child", F.when(F.col("done"), F.col("target")).otherwise(F.col("next")).alias("target"), (F.col("done") | F.col("there")).alias("done"))
        after = written(step, "tree")
        released(now)
        now = after
    return both_ways(now.select("child", F.col("target").alias("parent")), most_delay)


def spanning_tree(graph: DataFrame, root: int = 0, most_rounds: int | None = None) -> DataFrame:
    """Breadth-first spanning tree of ``graph(src, dst)`` from ``root``; each node's parent is the smallest nearest one.

    An error if nodes are still found in round ``most_rounds``.
    """
    spark = graph.sparkSession
    links = graph.select("src", "dst").unionByName(graph.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    reached = written(spark.createDataFrame([(root, -1, 0)], "node long, parent long, depth int"), "reached")
    for depth in count(1):
        rim = reached.where(F.col("depth") == depth - 1).select(F.col("node").alias("src"))
        new = links.join(rim, "src").groupBy(F.col("dst").alias("node")).agg(F.min("src").alias("parent")).join(reached.select("node"), "node", "left_anti")
        new = written(new.withColumn("depth", F.lit(depth)), "rim")
        if not new.limit(1).count():
            break
        if most_rounds is not None and depth >= most_rounds:
            raise RuntimeError(f"nodes are still found in round {depth}")
        reached = written(reached.unionByName(new), "reached")
    return both_ways(reached.where("parent >= 0").select(F.col("node").alias("child"), "parent"))
