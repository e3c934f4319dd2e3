"""What the protocols are compared with: central mining, polling, perturbation, secure sums, flooding.

Votes are as in ``vote``, transactions as in ``support``; null counts are 0; empty tables give no rows; repeated rows
count as often as they come unless a function says otherwise.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridrules.functions.columns import dealt
from gridrules.operators.rules import Thresholds, truth_rules
from gridrules.operators.runs import kernel_votes
from gridrules.operators.vote import Protocol
from gridrules.runtime import released, written

FIELD = 2147483647


def central_miner(sets: DataFrame, t: Thresholds) -> DataFrame:
    """All data in one place: the exact rules."""
    return truth_rules(sets, t)


def polling(votes: DataFrame) -> DataFrame:
    """(rule_id, resource, yes, votes): what each resource tells the polling station, and its total (resource null).

    Rows without a resource take no part, so a null one is the total.
    """
    known = votes.where("resource IS NOT NULL AND rule_id IS NOT NULL")
    return known.rollup("rule_id", "resource").agg(F.sum("yes").alias("yes"), F.sum("votes").alias("votes")).where("rule_id IS NOT NULL")


def kept(tid: Column, item_number: int, num: int, den: int, seed: int) -> Column:
    """Whether a transaction reports an item truly; a hash of both decides."""
    return dealt(tid * 131 + item_number * 7919 + seed, den) < num


def perturbed_support(members: DataFrame, items: list[str], keep_num: int, keep_den: int, seed: int = 17) -> DataFrame:
    """(item, reported, total, estimate, stderr): randomised response of every transaction for each of ``items``.

    A bit is reported truly with probability p = keep_num / keep_den and flipped otherwise; (r - (1 - p) n) /
    (2 p - 1) is an unbiased estimate of the true count.  ``members(tid, items)``.
    """
    bits = []
    for i, item in enumerate(items):
        truth = F.array_contains("items", item)
        said = F.when(kept(F.col("tid"), i, keep_num, keep_den, seed), truth).otherwise(~truth)
        bits.append(F.struct(F.lit(item).alias("item"), said.cast("long").alias("said")))
    told = members.select(F.explode(F.array(*bits)).alias("x")).groupBy("x.item").agg(F.sum("x.said").alias("reported"), F.count("*").alias("total"))
    spread = 2 * keep_num - keep_den
    estimate = (F.col("reported") * keep_den - F.col("total") * (keep_den - keep_num)) / spread
    error = F.sqrt(F.col("total") * (keep_num * (keep_den - keep_num))) / abs(spread)
    return told.select("item", "reported", "total", estimate.alias("estimate"), error.alias("stderr"))


def perturbed_pairs(members: DataFrame, pairs: list[tuple[str, str]], keep_num: int, keep_den: int, seed: int = 17) -> DataFrame:
    """(a, b, estimate): supports of pairs from independently perturbed bits, by inverting the 4 x 4 response matrix."""
    names = sorted({i for p in pairs for i in p})
    bits = [F.when(kept(F.col("tid"), i, keep_num, keep_den, seed), F.array_contains("items", item)).otherwise(~F.array_contains("items", item)) for i, item in enumerate(names)]
    asked = members.sparkSession.createDataFrame([(a, b, names.index(a), names.index(b)) for a, b in pairs], "a string, b string, i int, j int")
    # Every transaction answers for every pair; the pairs are given by the caller.
    # Written, as the optimizer would compute the bits anew for each pair.
    told = written(members.select(F.array(*bits).alias("bits")), "bits").join(F.broadcast(asked)).select("a", "b", F.get("bits", F.col("i")).alias("x"), F.get("bits", F.col("j")).alias("y"))
    p, q = keep_num / keep_den, 1 - keep_num / keep_den
    # The inverse of a product of two independent channels is the product of their inverses.
    weight = F.when(F.col("x"), p).otherwise(-q) * F.when(F.col("y"), p).otherwise(-q) / (p - q) ** 2
    return told.groupBy("a", "b").agg(F.sum(weight).alias("estimate"))


def secure_sum(values: DataFrame, modulus: int = FIELD, seed: int = 3, by: list[str] | None = None, most: int = 5_000) -> DataFrame:
    """(by..., receiver, seen, total) for ``values(by..., resource, value)``: every resource deals its value in shares to all.

    A receiver sees sums of shares only; the sum of what all have seen is the total.  Every resource writes to every
    other, as the method asks; the shares are made where a value lies, so nothing is joined.  Their number is the square of
    that of resources, so more than ``most`` resources raise; ``tree_sum`` is the way then.  Repeated rows add up, rows without
    a resource take no part.
    """
    by = by or []
    own = values.where("resource IS NOT NULL").groupBy(*by, "resource").agg(F.sum(F.coalesce("value", F.lit(0))).alias("value"))
    ids = [r["resource"] for r in own.select("resource").distinct().orderBy("resource").limit(most + 1).toLocalIterator()]
    if len(ids) > most:
        raise ValueError(f"over {most} resources: use tree_sum")
    others = [i for i in ids if i != ids[0]]
    shares = F.transform(F.lit(others).cast("array<long>"), lambda r: F.struct(r.alias("receiver"), dealt(F.col("resource") * 4099 + r * 17 + seed, modulus).alias("share")))
    # What is left after all other shares goes to the first resource.
    rest = F.struct(F.lit(ids[0] if ids else None).cast("long").alias("receiver"), F.pmod(F.col("value") - F.aggregate(shares, F.lit(0).cast("long"), lambda a, x: a + x["share"]), F.lit(modulus)).alias("share"))
    dealt_out = own.select(*by, F.explode(F.concat(shares, F.array(rest))).alias("x")).select(*by, "x.receiver", "x.share")
    seen = dealt_out.groupBy(*by, "receiver").agg(F.pmod(F.sum("share"), F.lit(modulus)).alias("seen"))
    total = seen.groupBy(*by).agg(F.pmod(F.sum("seen"), F.lit(modulus)).alias("total"))
    return seen.join(total, by) if by else seen.join(F.broadcast(total))  # a row, or one a group


def tree_sum(edges: DataFrame, values: DataFrame, root: int = 0) -> DataFrame:
    """(total, rounds): the sum of ``values(resource, value)`` passed up a tree from the leaves, a message for each link.

    In every round the resources that have heard from all but one neighbour write their sum to that one; a masked start at
    the root would hide the parts, which changes nothing about the cost.
    """
    held = values.where("resource IS NOT NULL").groupBy(F.col("resource").cast("long").alias("node")).agg(F.sum(F.coalesce("value", F.lit(0))).cast("long").alias("value"))
    nodes = edges.select(F.col("src").cast("long").alias("node")).unionByName(held.select("node")).distinct()
    now = written(nodes.join(held, "node", "left").select("node", F.coalesce("value", F.lit(0)).alias("value")), "sums")
    links = written(edges.select("src", "dst").distinct(), "links")
    rounds = 0
    while links.limit(1).count():
        ends = links.groupBy("src").agg(F.count("*").alias("n"), F.first("dst").alias("to")).where(F.col("n") == 1).where(F.col("src") != root)
        # Of two ends of a last link one writes.
        ends = written(ends.select("src", "to"), "ends")
        if not ends.limit(1).count():
            break
        moved = ends.join(now, ends["src"] == now["node"]).groupBy(F.col("to").alias("node")).agg(F.sum("value").alias("more"))
        left = now.join(ends, now["node"] == ends["src"], "left_anti")
        after = written(left.join(moved, "node", "left").select("node", (F.col("value") + F.coalesce("more", F.lit(0))).alias("value")), "sums")
        gone = ends.select(F.col("src").alias("gone"))
        rest = links.join(gone, links["src"] == gone["gone"], "left_anti").join(gone, F.col("dst") == gone["gone"], "left_anti")
        rest = written(rest, "links")
        released(now, links, ends)
        now, links, rounds = after, rest, rounds + 1
    return now.agg(F.sum("value").cast("long").alias("total")).withColumn("rounds", F.lit(rounds))


def flood_vote(edges: DataFrame, votes: DataFrame) -> DataFrame:
    """Every change is passed on: the most messages a tree vote can need."""
    return kernel_votes(edges, votes, Protocol(flood=True))
