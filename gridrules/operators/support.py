"""Counting itemsets, and what each resource votes on each rule.

Item lists are sorted and distinct, as ``as_sets`` makes them; a null list counts as an empty one, a null item as none.
Repeated rows count as often as they come, and cancelling ones take off their weight.  Empty tables give no
rows.  Columns that aren't named here are not read; grouping columns may have any name but those of the result.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridrules.functions.columns import itemset_id, surplus
from gridrules.runtime import released, written


def compressed(sets: DataFrame, by: list[str]) -> DataFrame:
    """Equal item sets of a group as one row with a weight, 0 if they cancel out."""
    weight = F.col("weight") if "weight" in sets.columns else F.lit(1)
    items = F.coalesce(F.filter("items", lambda i: i.isNotNull()), F.array().cast("array<string>"))
    return sets.select(*by, items.alias("items"), weight.alias("weight")).groupBy(*by, "items").agg(F.sum("weight").cast("long").alias("weight"))


def support(sets: DataFrame, itemsets: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(by..., itemset, support): weighted number of rows of ``sets(items, [weight])`` that hold all items.

    A set meets the itemsets that begin with one of its items, by an equi-join on that item: candidates are
    broadcast if their size allows, and dealt by item otherwise, where adaptive execution splits frequent
    items.  Counts are summed in each task before they travel.  Itemsets nobody holds have no row.
    """
    by = by or []
    weight = F.col("weight").cast("long") if "weight" in sets.columns else F.lit(1).cast("long")
    rows = sets.select(*by, F.col("items").alias("held"), weight.alias("heavy"), F.explode("items").alias("first"))
    asked = itemsets.select("items").distinct().where("size(items) > 0")
    asked = asked.select(F.element_at("items", 1).alias("first"), itemset_id(F.col("items")).alias("itemset"), F.expr("slice(items, 2, size(items))").alias("more"))
    whole = F.forall("more", lambda i: F.array_contains("held", i))
    return rows.join(asked, "first").where(whole).groupBy(*by, "itemset").agg(F.sum("heavy").alias("support"))


def frequency(sets: DataFrame, itemsets: DataFrame) -> DataFrame:
    """(itemset, support, total): the share is support / total."""
    weight = F.sum("weight") if "weight" in sets.columns else F.count("*")
    total = sets.agg(F.coalesce(weight, F.lit(0)).cast("long").alias("total"))
    asked = itemsets.select(itemset_id(F.col("items")).alias("itemset")).distinct()
    # total is one row
    return asked.join(support(sets, itemsets), "itemset", "left").join(F.broadcast(total)).select("itemset", F.coalesce("support", F.lit(0)).alias("support"), "total")


def frequent_itemsets(sets: DataFrame, num: int, den: int, most: int | None = None) -> DataFrame:
    """(items, support) of all itemsets with support >= num / den of the transactions, level by level.

    A level's candidates join two frequent sets with a common beginning and must have all their subsets
    frequent before anything is counted.
    """
    weighted = compressed(sets, [])
    weighted = written(weighted, "sets")
    total = weighted.agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0]
    enough = F.col("support") * den >= num * total
    level = weighted.select(F.explode("items").alias("item"), "weight").groupBy("item").agg(F.sum("weight").alias("support"))
    level = written(level.where(enough & (F.col("support") > 0)).select(F.array("item").alias("items"), "support"), "level")
    found, size = [level], 1
    while (most is None or size < most) and level.limit(2).count() == 2:
        candidates = next_level(level)
        counted = support(weighted, candidates)
        candidates = candidates.withColumn("itemset", itemset_id(F.col("items")))
        level = written(candidates.join(counted, "itemset").where(enough).select("items", "support"), "level")
        found.append(level)
        size += 1
    return reduce(DataFrame.unionByName, found)


def next_level(level: DataFrame) -> DataFrame:
    """(items): joins of two sets that differ in their last item, all of whose subsets are in ``level(items)``."""
    size = F.size("items")
    ends = level.select(F.slice("items", 1, F.greatest(size - 1, F.lit(0))).alias("begin"), F.element_at("items", -1).alias("last"))
    pairs = ends.join(ends.withColumnRenamed("last", "later"), "begin").where(F.col("last") < F.col("later"))
    joined = written(pairs.select(F.concat("begin", F.array("last", "later")).alias("items")), "candidates")
    subset = joined.select("items", F.explode("items").alias("i")).select("items", F.expr("filter(items, x -> x <> i)").alias("subset"))
    known = subset.join(level.select(F.col("items").alias("subset")), "subset", "left_semi")
    return known.groupBy("items").count().where(F.col("count") == F.size("items")).select("items")


def needed_itemsets(rules: DataFrame) -> DataFrame:
    """(items): left sides and whole sets of ``rules(lhs, rhs)``; the empty set is known without counting."""
    both = rules.select(F.explode(F.array(F.col("lhs"), F.array_sort(F.concat("lhs", "rhs")))).alias("items"))
    return both.where(F.size("items") > 0).distinct()


def sided_counts(sets: DataFrame, rules: DataFrame, by: list[str]) -> DataFrame:
    """(by..., rule_id, yes, votes) where either is not zero; rules with an empty left side have null votes.

    ``sets(by..., items, weight)`` is compressed.  Voters of the others are the transactions that hold the left side;
    those that hold the right side too say yes.
    """
    counted = written(support(sets, needed_itemsets(rules), by), "counted")
    one = F.lit(1).cast("long")
    left = rules.where(F.size("lhs") > 0).select("rule_id", itemset_id(F.col("lhs")).alias("itemset"), (one - 1).alias("y"), one.alias("v"))
    whole = rules.select("rule_id", itemset_id(F.array_sort(F.concat("lhs", "rhs"))).alias("itemset"), one.alias("y"), F.when(F.size("lhs") > 0, one - 1).alias("v"))
    joined = counted.join(left.unionByName(whole), "itemset")
    return joined.groupBy(*by, "rule_id").agg(F.sum(F.col("y") * F.col("support")).alias("yes"), F.sum(F.col("v") * F.col("support")).alias("votes"))


def local_votes(sets: DataFrame, rules: DataFrame, by: list[str]) -> DataFrame:
    """(by..., rule_id, yes, votes) for every group of ``sets(by..., items)`` and rule; nobody's vote is 0 of 0.

    A vote of nothing is a vote, so the result has a row for each pair.
    """
    sets = written(compressed(sets, by), "sets")
    counted = sided_counts(sets, rules, by)
    totals = sets.groupBy(*by).agg(F.sum("weight").alias("total"))
    ids = rules.select("rule_id", (F.size("lhs") == 0).alias("everyone")).distinct()
    every = totals.crossJoin(ids)  # as many rows as the result
    joined = every.join(counted, [*by, "rule_id"], "left")
    votes = F.when(F.col("everyone"), F.col("total")).otherwise(F.coalesce("votes", F.lit(0)))
    return joined.select(*by, "rule_id", F.coalesce("yes", F.lit(0)).cast("long").alias("yes"), votes.cast("long").alias("votes"))


def slots(members: DataFrame, per_step: int) -> DataFrame:
    """Adds ``slot``: the resource reads ``per_step`` transactions in each step, in the order of their ids."""
    order = Window.partitionBy("resource").orderBy("tid")
    return members.withColumn("slot", F.floor((F.row_number().over(order) - 1) / per_step).cast("int"))


def even_slots(members: DataFrame, steps: int, order: str = "tid") -> DataFrame:
    """Adds ``slot`` from 0 to ``steps`` - 1: every resource reads its transactions, by ``order``, in as many steps.

    A resource with fewer transactions than steps has slots without any.
    """
    rank = F.row_number().over(Window.partitionBy("resource").orderBy(order, "tid")) - 1
    size = F.count("*").over(Window.partitionBy("resource"))
    return members.withColumn("slot", F.floor(rank * steps / size).cast("int"))


def scan_votes(counts: DataFrame, born: int, step: int) -> DataFrame:
    """(resource, rule_id, yes, votes) known at ``step`` of a rule born at ``born``: slots read since, cyclically, each once.

    ``counts(resource, rule_id, slot, yes, votes)`` has every slot of a resource.
    """
    last = counts.groupBy("resource").agg((F.max("slot") + 1).alias("cycle"))
    read = counts.join(last, "resource").where(F.pmod(F.col("slot") - F.lit(born), F.col("cycle")) <= step - born)
    return read.groupBy("resource", "rule_id").agg(F.sum("yes").alias("yes"), F.sum("votes").alias("votes"))


def significance(votes: DataFrame, rules: DataFrame) -> DataFrame:
    """(rule_id, yes, votes, significance) over all resources: yes / (threshold * votes) - 1; null without votes."""
    sums = votes.groupBy("rule_id").agg(F.sum("yes").alias("yes"), F.sum("votes").alias("votes"))
    share = (F.col("lam_den") * F.col("yes")) / F.nullif(F.col("lam_num") * F.col("votes"), F.lit(0)) - 1
    return sums.join(rules.select("rule_id", "lam_num", "lam_den"), "rule_id").select("rule_id", "yes", "votes", share.alias("significance"))


def accepted(votes: DataFrame, rules: DataFrame) -> DataFrame:
    """Rows of ``votes(rule_id, yes, votes)`` whose rule has a majority; nobody's vote is no majority."""
    joined = votes.join(rules.select("rule_id", "lam_num", "lam_den"), "rule_id")
    return joined.where((F.col("votes") > 0) & (surplus(F.col("yes"), F.col("votes"), F.col("lam_num"), F.col("lam_den")) >= 0)).drop("lam_num", "lam_den")
