"""The experiment workloads: convergence, scans, scale, significance, k, growth, joins, deletions, attacks.

Local databases are overlapping samples of a table's baskets by pairwise independent hashes; resources hang on a preferential tree
whose links have delays of 1 to 3 steps.  Nothing is drawn that the tables hold: every step reads transactions of its own.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.functions.columns import dealt
from gridrules.operators.metrics import alerts_of, candidate_ratio, cost_log, curve, detection, mean_recall, recall_precision, steps_to
from gridrules.operators.miner import Config, mine, solution_at
from gridrules.operators.partitioning import by_nation, preferential_tree, sampled, tree
from gridrules.operators.rules import Thresholds, closure, seed
from gridrules.operators.runs import new_vote, sealed_votes, tree_arrays
from gridrules.operators.support import even_slots, local_votes
from gridrules.operators.vote import Protocol
from gridrules.runtime import workers_import, written
from gridrules.sources.baskets import as_sets, baskets, load, order_tids

PLAIN = Protocol()
#: A message between two roles of a resource takes a step, as one over a link of delay 1 does.
PASSIVE = Protocol(gate=True, k=3, inner=1)
SEALED = Protocol(gate=True, k=3, inner=1, mask=True, sealed=True)


def at_k(k: int) -> dict[str, Protocol]:
    """The three methods: plain votes, gated ones against curious participants, sealed ones against deviating participants."""
    return {"plain": PLAIN, "passive": Protocol(gate=True, k=k, inner=1), "sealed": Protocol(gate=True, k=k, inner=1, mask=True, sealed=True)}


def members(spark: SparkSession, sf_dir: str, kind: str = "brand", resources: int | None = None) -> DataFrame:
    """(resource, tid, items): by customer's nation, or by hash over ``resources``."""
    tids = order_tids(spark, sf_dir)
    sets = as_sets(baskets(spark, sf_dir, kind), tids)
    held = by_nation(spark, sf_dir) if resources is None else tids.select("tid", dealt("tid", resources).alias("resource"))
    return written(sets.join(held, "tid").select("resource", "tid", "items"), "members")


def user_members(spark: SparkSession, sf_dir: str, resources: int) -> DataFrame:
    """(resource, tid, items): days of users, by user."""
    sets = as_sets(baskets(spark, sf_dir, "userday"))
    return written(sets.select((F.floor(F.col("tid") / 100_000) % resources).alias("resource"), "tid", "items"), "members")


def all_sets(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """(tid, items) of a basket: orders with lines for brand and mixed, else whatever has an item."""
    return as_sets(baskets(spark, sf_dir, kind), order_tids(spark, sf_dir) if kind in ("brand", "mixed") else None)


def sampled_members(sets: DataFrame, resources: int, local: int) -> DataFrame:
    """(resource, tid, items): so many copies of each transaction that a resource has about ``local``."""
    copies = max(1, round(local * resources / max(1, sets.count())))
    return written(sampled(sets.select("tid"), resources, copies).join(sets, "tid").select("resource", "tid", "items"), "members")


def convergence(spark: SparkSession, sf_dir: str, kind: str, t: Thresholds, protocols: dict[str, Protocol], resources: int = 100, local: int = 1000, share: float = 0.9, most_steps: int = 300) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(curves, history, candidates of the closure): mean recall and precision of each method while resources read and talk.

    A scan of a local database takes 100 steps; candidates are looked at every fifth.  A method's run ends at the first look with
    mean recall of ``share``, or when it is quiescent, or after ``most_steps``.
    """
    sets = written(all_sets(spark, sf_dir, kind), "sets")
    held = sampled_members(sets, resources, local)
    truth, candidates = closure(sets.select("items"), t)
    truth, candidates = written(truth, "truth"), written(candidates, "candidates")
    edges = written(preferential_tree(spark, resources, most_delay=3), "edges")

    def enough(epoch: DataFrame, step: int) -> list[str]:
        return [r["run"] for r in mean_recall(epoch, truth, resources).collect() if (r["recall"] or 0) >= share]

    history, _ = mine(held, edges, Config(t, protocols=protocols, most_steps=most_steps), enough)
    everyone = spark.range(resources).withColumnRenamed("id", "resource")
    return written(curve(recall_precision(history, truth, everyone)), "curves"), history, candidates


def growing(spark: SparkSession, sf_dir: str, t: Thresholds, protocol: Protocol, resources: int = 100, local: int = 500, steps: int = 100) -> DataFrame:
    """(run, step, recall, precision) while databases grow by a fifth of what is read in a step, in order of the order date.

    Five in eight of a resource's transactions are there at the start and are read in 100 steps; the others arrive over 300.
    Recall is against the rules of the whole, which is what resources know in the end.
    """
    sets = written(all_sets(spark, sf_dir, "brand"), "sets")
    dates = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("tid"), F.unix_timestamp(F.col("o_orderdate").cast("timestamp")).alias("arrival"))
    held = sampled_members(sets, resources, local).join(dates, "tid", "left").withColumn("arrival", F.coalesce("arrival", F.lit(0)))
    slotted = even_slots(held, 8 * steps // 5, "arrival").select("resource", "slot", "items")
    truth = written(closure(sets.select("items"), t)[0], "truth")
    config = Config(t, protocol, scan_steps=steps, growth=0.2, most_steps=6 * steps)
    history, _ = mine(written(slotted, "members"), written(preferential_tree(spark, resources, most_delay=3), "edges"), config)
    return curve(recall_precision(history, truth, spark.range(resources).withColumnRenamed("id", "resource")))


def joining(spark: SparkSession, sf_dir: str, t: Thresholds, protocol: Protocol, resources: int = 100, new: int = 20, step: int = 60, local: int = 500) -> DataFrame:
    """(run, step, recall, precision) of a run in which the last ``new`` resources join at ``step``, each with shares issued anew.

    Until then they mine by themselves; recall is against the rules of all databases together.
    """
    sets = written(all_sets(spark, sf_dir, "brand"), "sets")
    held = sampled_members(sets, resources, local)
    late = F.greatest("src", "dst") >= resources - new
    edges = tree(spark, "dary", resources, most_delay=3).withColumn("since_step", F.when(late, step).otherwise(0))
    truth = written(closure(sets.select("items"), t)[0], "truth")
    history, _ = mine(held, written(edges, "edges"), Config(t, protocol, most_steps=3 * step))
    return curve(recall_precision(history, truth, spark.range(resources).withColumnRenamed("id", "resource")))


def cancelled(sets: DataFrame) -> DataFrame:
    """``sets(tid, items)`` with weights, and a cancelling row for every tenth transaction."""
    gone = sets.where(dealt("tid", 10) == 0)
    return sets.withColumn("weight", F.lit(1).cast("long")).unionByName(gone.withColumn("weight", F.lit(-1).cast("long")))


def deleting(spark: SparkSession, sf_dir: str, t: Thresholds, protocol: Protocol) -> DataFrame:
    """(run, resource, rule_id) that nations accept in the end when cancelling rows for a tenth of the orders arrive after all others."""
    held = members(spark, sf_dir)
    rows = cancelled(held)
    first = even_slots(rows.where("weight > 0"), 20)
    after = even_slots(rows.where("weight < 0"), 5).withColumn("slot", F.col("slot") + 20)
    slotted = written(first.unionByName(after).select("resource", "slot", "items", "weight"), "members")
    history, _ = mine(slotted, tree(spark, "dary", 25), Config(t, protocol, scan_steps=20, growth=1.0))
    return solution_at(history)


# ---- votes on one itemset ---------------------------------------------------------------------------------


def slot_votes(spark: SparkSession, sf_dir: str, resources: int, slots: int, per_step: int = 100) -> tuple[DataFrame, float]:
    """(resource, slot, yes, votes) on the most frequent brand, and its share: each slot holds about ``per_step`` sampled orders."""
    tids, tx = order_tids(spark, sf_dir), baskets(spark, sf_dir, "brand")
    top = tx.groupBy("item").count().orderBy(F.desc("count"), "item").first()
    n = tids.count()
    copies = max(1, round(per_step * slots * resources / n))
    holds = written(tids.join(tx.where(F.col("item") == top["item"]).select("tid", F.lit(1).alias("has")), "tid", "left"), "holds")
    dealt_out = sampled(holds.select("tid", "has"), resources, copies, keep=("has",))
    slot = dealt(F.col("tid") + F.col("copy") * 7919, slots, 1367130551, 98765)
    counted = dealt_out.groupBy(F.col("resource").cast("int").alias("resource"), slot.cast("int").alias("slot")).agg(F.sum(F.coalesce("has", F.lit(0))).alias("yes"), F.count("*").alias("votes"))
    return written(counted, "slots"), top["count"] / n


def single_votes(spark: SparkSession, sf_dir: str, runs: list[dict], slots: int = 40, every: int = 5) -> DataFrame:
    """(resources, significance, k, seed, steps, agreed, messages) of votes on one itemset, one kernel per run.

    ``runs`` lists resources, significance, k (0: plain) and seed of the tree.  A resource reads a slot of about 100 orders a step, ``slots`` of
    them and then no more, and asks for a verdict every ``every`` steps; steps is the first look from which on
    at least 90 % of the resources hold the right verdict, which is that of all that they read.  The first resources of the
    largest run are those of a smaller one.
    """
    workers_import(spark)
    held, share = slot_votes(spark, sf_dir, max(r["resources"] for r in runs), slots)
    todo = spark.createDataFrame(pd.DataFrame(runs)[["resources", "significance", "k", "seed"]])
    # A row for each run's resource and slot, by the sweep's own size.
    joined = held.join(F.broadcast(todo), held["resource"] < todo["resources"])

    def one(rows: pd.DataFrame) -> pd.DataFrame:
        r = rows.iloc[0]
        size = int(r["resources"])
        yes, votes = np.zeros((size, slots), np.int64), np.zeros((size, slots), np.int64)
        at = rows["resource"].to_numpy(np.int64), rows["slot"].to_numpy(np.int64)
        yes[at], votes[at] = rows["yes"], rows["votes"]
        yes, votes = yes.cumsum(axis=1), votes.cumsum(axis=1)
        # The threshold that gives the itemset this significance.
        num, den = round(share / (1 + r["significance"]) * 1_000_000), 1_000_000
        protocol = Protocol(gate=True, k=int(r["k"]), inner=1) if r["k"] > 0 else PLAIN
        vote = new_vote(tree_arrays("preferential", size, seed=int(r["seed"]), most_delay=3), num, den, protocol)
        vote.join(np.ones(size, bool))
        right = den * yes[:, -1].sum() - num * votes[:, -1].sum() >= 0
        steps, agreed, t = None, 0.0, 0
        while t < 8 * slots and not (t >= slots and vote.idle() and steps is not None):
            vote.step(t, yes[:, min(t, slots - 1)], votes[:, min(t, slots - 1)])
            if t % every == every - 1:
                agreed = float((vote.decide(t) == right).mean())
                steps = (steps or t + 1) if agreed >= 0.9 else None
            t += 1
        return pd.DataFrame([(size, float(r["significance"]), int(r["k"]), int(r["seed"]), steps, agreed, vote.messages)], columns=["resources", "significance", "k", "seed", "steps", "agreed", "messages"])

    dealt_out = joined.repartition(4 * len(runs), "resources", "significance", "k", "seed")
    return dealt_out.groupBy("resources", "significance", "k", "seed").applyInPandas(one, "resources long, significance double, k long, seed long, steps long, agreed double, messages long")


def scalability(spark: SparkSession, sf_dir: str, sizes: list[int], significances: list[float], k: int = 10) -> DataFrame:
    """Steps against the number of resources, for several significances."""
    return single_votes(spark, sf_dir, [{"resources": u, "significance": s, "k": k, "seed": 11} for u in sizes for s in significances])


def k_sweep(spark: SparkSession, sf_dir: str, ks: list[int], resources: int = 1000, significance: float = 0.1) -> DataFrame:
    return single_votes(spark, sf_dir, [{"resources": resources, "significance": significance, "k": k, "seed": s} for k in ks for s in (11, 12, 13)])


# ---- votes on brands --------------------------------------------------------------------------------------


def item_votes(spark: SparkSession, sf_dir: str, num: int, den: int, kind: str = "brand") -> DataFrame:
    """(resource, rule_id, yes, votes, lam_num, lam_den): what nations vote on single items."""
    held = members(spark, sf_dir, kind)
    t = Thresholds(num, den, num, den)
    rules = written(seed(held.select(F.explode("items").alias("item")).distinct(), t), "rules")
    return local_votes(held, rules, ["resource"]).join(rules.select("rule_id", "lam_num", "lam_den"), "rule_id")


def attack_run(spark: SparkSession, sf_dir: str, kind: str, resource: int = 5) -> DataFrame:
    """(rule_id, accused, kind, in_time): reports of votes on all brands in which one broker deviates from a step on.

    Without rule_id for replays: a stamp is the highest clock plus one, so two messages in a row may carry the same one, and then the
    older shows nothing; some rules have no report.

    Values are encrypted where the attack is on ciphertexts; a report is in time if it isn't from before the attack.  Old counters
    come back once messages have ceased: as long as they arrive, the last but one is the newest that the controller has seen.
    """
    step = 9 if kind == "replay" else 4
    votes = item_votes(spark, sf_dir, 1, 10)
    crypto = "paillier" if kind == "forge" else "ideal"
    ran = sealed_votes(tree(spark, "dary", 25), votes, Protocol(gate=True, k=2, quiet=False), crypto, 512, attacks=[(step, resource, kind)], most_steps=40)
    found = ran.select("rule_id", "accused", "kind", (F.col("step") >= step).alias("in_time")).distinct()
    return found.where("kind IS NOT NULL").drop("rule_id").distinct() if kind == "replay" else found


def attacked_miner(spark: SparkSession, sf_dir: str, t: Thresholds, kinds: tuple[str, ...] = ("double_count", "omit", "forge"), resource: int = 5, step: int = 12) -> DataFrame:
    """(kind, delay, false_alerts, accused): how soon a sealed miner halts when a broker deviates while it mines."""
    held, out = members(spark, sf_dir), None
    for kind in kinds:
        config = Config(t, SEALED, scan_steps=20, most_steps=60, attacks=((step, resource, kind),))
        alerts = alerts_of(mine(held, tree(spark, "dary", 25), config)[0])
        injected = spark.createDataFrame([(step, resource, kind)], "step long, resource long, kind string")
        found = detection(alerts, injected).select("kind", "delay", "false_alerts").join(F.broadcast(alerts.select("accused").distinct()))  # the accused of one attack
        out = found if out is None else out.unionByName(found)
    return out


__all__ = ["attack_run", "attacked_miner", "cancelled", "candidate_ratio", "convergence", "cost_log", "deleting", "growing", "item_votes", "joining", "k_sweep", "members", "scalability", "single_votes", "steps_to"]
