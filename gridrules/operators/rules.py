"""Candidate rules, how they grow, and the exact rule sets.

A rule is (rule_id, lhs, rhs, kind, lam_num, lam_den): two sorted disjoint item lists, and a threshold that
is part of the identity: kind F asks whether the whole set is frequent, kind C whether the rule is
confident.

Transactions are as in ``support``.  Repeated rules count once; null sides are not allowed; no rules or no transactions give no
rows.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrules.functions.columns import itemset_id, rule_id, surplus
from gridrules.operators.support import accepted, compressed, frequent_itemsets, local_votes, needed_itemsets, support
from gridrules.runtime import written

RULE = ["rule_id", "lhs", "rhs", "kind", "lam_num", "lam_den"]


@dataclass(frozen=True)
class Thresholds:
    """Two shares as whole numbers, so that every comparison is exact."""

    freq_num: int
    freq_den: int
    conf_num: int
    conf_den: int

    def __post_init__(self) -> None:
        for num, den in ((self.freq_num, self.freq_den), (self.conf_num, self.conf_den)):
            if not 0 <= num <= den or den < 1:
                raise ValueError("a threshold is a share between 0 and 1")


def with_threshold(rules: DataFrame, t: Thresholds) -> DataFrame:
    """Completes (lhs, rhs, kind, ...)."""
    freq = F.col("kind") == "F"
    num, den = F.when(freq, t.freq_num).otherwise(t.conf_num), F.when(freq, t.freq_den).otherwise(t.conf_den)
    return rules.withColumns({"rule_id": rule_id(F.col("lhs"), F.col("rhs"), F.col("kind")), "lam_num": num.cast("long"), "lam_den": den.cast("long")})


def empty_set():
    return F.array().cast("array<string>")


def seed(items: DataFrame, t: Thresholds) -> DataFrame:
    """A frequency rule for each single item of ``items(item)``."""
    return with_threshold(items.select(empty_set().alias("lhs"), F.array("item").alias("rhs"), F.lit("F").alias("kind")).distinct(), t).select(*RULE)


def split(solution: DataFrame, t: Thresholds, by: list[str] | None = None, drop_empty_lhs: bool = False) -> DataFrame:
    """For each frequency rule that was found, a confidence rule towards each of its items."""
    by = by or []
    one = solution.where("kind = 'F'").select(*by, "rhs", F.explode("rhs").alias("i"))
    made = one.select(*by, F.expr("filter(rhs, x -> x <> i)").alias("lhs"), F.array("i").alias("rhs"), F.lit("C").alias("kind"))
    made = made.where(F.size("lhs") > 0) if drop_empty_lhs else made
    return with_threshold(made, t).select(*by, *RULE).distinct()


def widen(solution: DataFrame, t: Thresholds, by: list[str] | None = None) -> DataFrame:
    """Joins rules alike but for the last item of the right side, if all rules in between were found too."""
    by = by or []
    ends = solution.select(*by, "lhs", "kind", F.slice("rhs", 1, F.size("rhs") - 1).alias("begin"), F.element_at("rhs", -1).alias("last"))
    pairs = ends.join(ends.withColumnRenamed("last", "later"), [*by, "lhs", "kind", "begin"]).where(F.col("last") < F.col("later"))
    joined = pairs.select(*by, "lhs", "kind", F.concat("begin", F.array("last", "later")).alias("rhs"))
    # The two joined rules are known; those that leave out an item of the common beginning must be.
    asked = joined.select(*by, "lhs", "kind", "rhs", F.explode_outer(F.slice("rhs", 1, F.size("rhs") - 2)).alias("i"))
    asked = asked.select(*by, "lhs", "kind", "rhs", "i", F.expr("filter(rhs, x -> i IS NULL OR x <> i)").alias("part"))
    known = solution.select(*by, "lhs", "kind", F.col("rhs").alias("part"), F.lit(1).alias("found"))
    checked = asked.join(known, [*by, "lhs", "kind", "part"], "left").groupBy(*by, "lhs", "kind", "rhs")
    whole = checked.agg(F.count("i").alias("needed"), F.count("found").alias("held")).where("held >= needed")
    return with_threshold(whole.select(*by, "lhs", "rhs", "kind"), t).select(*by, *RULE)


def fresh(candidates: DataFrame, known: DataFrame, by: list[str] | None = None) -> DataFrame:
    return candidates.join(known.select(*(by or []), "rule_id"), [*(by or []), "rule_id"], "left_anti")


def grown_by_arrays(rows: pd.DataFrame) -> pd.DataFrame:
    """What grows from rules of one left side and kind: (lhs, rhs, kind, held).

    ``rows(lhs, rhs, kind, accepted, known)`` has the resources that accept and that know each rule as sorted arrays, and so does ``held``
    for what they take up: rules split off from frequency rules, rules widened by an item, and frequency rules of what is known.
    """
    lhs, kind = tuple(rows["lhs"].iloc[0]), rows["kind"].iloc[0]
    accepted = {tuple(r): np.asarray(a) for r, a in zip(rows["rhs"], rows["accepted"], strict=True) if len(a)}
    out: list[tuple] = []
    by_begin: dict[tuple, list] = {}
    for rhs, held in accepted.items():
        by_begin.setdefault(rhs[:-1], []).append(rhs[-1])
        if kind == "F" and not lhs:
            out += [([x for x in rhs if x != i], [i], "C", held) for i in rhs]
    for begin, ends in by_begin.items():
        for last, later in combinations(sorted(ends), 2):
            whole = (*begin, last, later)
            held = np.intersect1d(accepted[*begin, last], accepted[*begin, later], assume_unique=True)
            for i in begin:
                part = accepted.get(tuple(x for x in whole if x != i))
                held = held[:0] if part is None or not len(held) else np.intersect1d(held, part, assume_unique=True)
            if len(held):
                out.append((list(lhs), list(whole), kind, held))
    if kind == "C":
        out += [([], sorted({*lhs, *r}), "F", np.asarray(k)) for r, k in zip(rows["rhs"], rows["known"], strict=True) if len(k)]
    return pd.DataFrame(out, columns=["lhs", "rhs", "kind", "held"])


def derived(solution: DataFrame, rules: DataFrame) -> DataFrame:
    """The rows of ``solution(run, resource, rule_id)`` that grow from others that the same resource accepts in the same run.

    Candidates stay once they are taken up, also those that grew from rules a resource accepted for a while only.  A confident rule
    over an infrequent set is such a candidate: it has its majority, but no exact answers lead to it.
    """
    asked = solution.select("run", "resource", "rule_id").join(rules.select("rule_id", "lhs", "rhs", "kind").dropDuplicates(["rule_id"]), "rule_id")

    def kept(rows: pd.DataFrame) -> pd.DataFrame:
        found, ids = set(), []
        named = [(k, tuple(r), tuple(x), n) for k, r, x, n in zip(rows["kind"], rows["rhs"], rows["lhs"], rows["rule_id"], strict=True)]
        # What a rule grows from has a smaller right side, or is of kind F.
        for kind, rhs, lhs, name in sorted(named, key=lambda r: (r[0] != "F", len(r[1]))):
            if kind == "C" and len(rhs) == 1:
                grows = ("F", tuple(sorted({*lhs, *rhs})), ()) in found
            else:
                grows = len(rhs) == 1 or all((kind, tuple(x for x in rhs if x != i), lhs) in found for i in rhs)
            if grows:
                found.add((kind, rhs, lhs))
                ids.append(name)
        return rows.loc[rows["rule_id"].isin(ids), ["run", "resource", "rule_id"]]

    return asked.groupBy("run", "resource").applyInPandas(kept, "run string, resource long, rule_id string")


def exact_votes(sets: DataFrame, rules: DataFrame, total: int) -> DataFrame:
    """RULE, yes and votes of each rule over the whole of ``sets(items, weight)``, compressed, with ``total`` transactions."""
    counted = written(support(sets, needed_itemsets(rules)), "counted")
    asked = rules.select(*RULE, itemset_id(F.col("lhs")).alias("left"), itemset_id(F.array_sort(F.concat("lhs", "rhs"))).alias("whole"))
    of = lambda name: counted.select(F.col("itemset").alias(name), F.col("support").alias(f"{name}_support"))
    joined = asked.join(of("left"), "left", "left").join(of("whole"), "whole", "left")
    votes = F.when(F.col("left") == "", F.lit(total)).otherwise(F.coalesce("left_support", F.lit(0)))
    return joined.select(*RULE, F.coalesce("whole_support", F.lit(0)).cast("long").alias("yes"), votes.cast("long").alias("votes"))


def closure(sets: DataFrame, t: Thresholds, drop_empty_lhs: bool = False) -> tuple[DataFrame, DataFrame]:
    """(correct rules, all candidates): the least fixpoint of growing candidates under exact answers.

    Both keep yes and votes of the whole database.  Each round counts the candidates that are new.
    """
    sets = written(compressed(sets, []), "sets")
    total = sets.agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0]
    items = sets.select(F.explode("items").alias("item")).distinct()
    new = written(seed(items, t), "rules")
    right, candidates = [], []

    def grown(rows: pd.DataFrame) -> pd.DataFrame:
        return grown_by_arrays(rows)[["lhs", "rhs", "kind"]]

    while new.limit(1).count():
        votes = written(exact_votes(sets, new, total), "votes")
        candidates.append(votes)
        right.append(votes.where((F.col("votes") > 0) & (surplus(F.col("yes"), F.col("votes"), F.col("lam_num"), F.col("lam_den")) >= 0)))
        # One resource that accepts the rules and takes nothing else up.
        solution = reduce(DataFrame.unionByName, right).select("lhs", "rhs", "kind", F.array(F.lit(0).cast("long")).alias("accepted"), F.array().cast("array<long>").alias("known"))
        made = solution.groupBy("lhs", "kind").applyInPandas(grown, "lhs array<string>, rhs array<string>, kind string")
        made = made.where("kind = 'F' OR size(lhs) > 0") if drop_empty_lhs else made
        known = reduce(DataFrame.unionByName, candidates).select("rule_id")
        new = written(fresh(with_threshold(made, t).select(*RULE).dropDuplicates(["rule_id"]), known), "rules")
    if not right:
        none = new.select(*RULE).withColumns({"yes": F.lit(0).cast("long"), "votes": F.lit(0).cast("long")})
        return none, none
    return reduce(DataFrame.unionByName, right), reduce(DataFrame.unionByName, candidates)


def truth_rules(sets: DataFrame, t: Thresholds, scope: str = "closure") -> DataFrame:
    """Correct rules (lhs, rhs, kind, ...) under one of three readings.

    ``closure``: what candidate growth reaches; ``joint``: both sides non-empty and disjoint, the whole
    frequent, the rule confident; ``literal``: both sides frequent by themselves, the rule confident.
    """
    if scope == "closure":
        return closure(sets, t)[0].select(*RULE)
    frequent = written(frequent_itemsets(sets, t.freq_num, t.freq_den), "frequent")
    if scope == "joint":
        # Left sides are the frequent sets inside a frequent set, met by their first item.
        wholes = frequent.where(F.size("items") > 1).select(F.col("items").alias("all"), F.col("support").alias("whole"), F.explode("items").alias("first"))
        lefts = frequent.select(F.col("items").alias("lhs"), F.element_at("items", 1).alias("first"))
        inside = (F.size("lhs") < F.size("all")) & F.forall("lhs", lambda i: F.array_contains("all", i))
        rules = wholes.join(lefts, "first").where(inside).select("lhs", F.array_except("all", "lhs").alias("rhs"), "whole")
    else:
        # All pairs of frequent sets are what this reading asks about; their number is bounded by thresholds, not rows.
        a, b = frequent.select(F.col("items").alias("lhs")), frequent.select(F.col("items").alias("rhs"))
        pairs = written(a.crossJoin(b).where(~F.arrays_overlap("lhs", "rhs")), "pairs")
        asked = with_threshold(pairs.withColumn("kind", F.lit("C")), t)
        votes = local_votes(sets.withColumn("resource", F.lit(0)), asked, ["resource"])
        return accepted(votes, asked).join(asked, "rule_id").select(*RULE)
    left = frequent.select(F.col("items").alias("lhs"), F.col("support").alias("part"))
    confident = rules.join(left, "lhs").where(F.col("whole") * t.conf_den >= F.col("part") * t.conf_num)
    return with_threshold(confident.select("lhs", "rhs", F.lit("C").alias("kind")), t).select(*RULE)


def shown(rules: DataFrame) -> DataFrame:
    """Rules as text columns lhs, rhs, kind."""
    return rules.select(itemset_id(F.col("lhs")).alias("lhs"), itemset_id(F.col("rhs")).alias("rhs"), "kind")
