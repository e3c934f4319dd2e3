"""Release gates and the ideal trusted party they are measured against.

Requests of one tracker or participant at one time are taken in the order of their counts or members; repeated ones
are asked again, which changes nothing. Null counts are refused; rows without a tracker form one of their own; empty tables give no
rows; further columns are not read or go along.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridrules.runtime import map_frames, workers_import


def gate_every_query(requests: DataFrame, k: int, k_votes: int | None = None) -> DataFrame:
    """``requests(tracker, t, resources, votes)`` with ``answered``: growth since the previous request is k on both.

    The reference point moves with every request, as the paper prints it, so this is a window.
    """
    order = Window.partitionBy("tracker").orderBy("t")
    grown = lambda c, least: F.col(c) - F.coalesce(F.lag(c).over(order), F.lit(0)) >= least
    return requests.withColumn("answered", grown("resources", k) & grown("votes", k_votes or k))


def gate_answered_only(requests: DataFrame, k: int, k_votes: int | None = None) -> DataFrame:
    """The same, but only answered requests move the reference point: a fold over each tracker's requests in order.

    The requests stream through a task sorted by tracker and time, with two numbers of state; a tracker's
    requests are never held together.
    """
    workers_import(requests.sparkSession)
    least = k_votes or k
    kind = requests.schema["tracker"].dataType.simpleString()

    def fold(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tracker, resources, votes, begun = None, 0, 0, False
        for batch in batches:
            answered = []
            for name, r, v in zip(batch["tracker"], batch["resources"], batch["votes"], strict=True):
                if not begun or name != tracker and not (pd.isna(name) and pd.isna(tracker)):
                    tracker, resources, votes, begun = name, 0, 0, True
                yes = not (pd.isna(r) or pd.isna(v)) and r - resources >= k and v - votes >= least
                if yes:
                    resources, votes = r, v
                answered.append(bool(yes))
            yield batch.assign(answered=answered)

    rows = requests.select("tracker", F.col("t").cast("long").alias("t"), F.col("resources").cast("long").alias("resources"), F.col("votes").cast("long").alias("votes"))
    return map_frames(rows.repartition("tracker").sortWithinPartitions("tracker", "t", "resources", "votes"), fold, f"tracker {kind}, t long, resources long, votes long, answered boolean", 4096)


def answers(members: frozenset, asked: list[frozenset], k: int) -> bool:
    """Whether the ideal party answers for ``members`` after it has answered for the groups in ``asked``.

    It does if every union of answered groups, the empty one included, differs from the group in k members
    or more.  A union that goes k members or more beyond the group differs enough, so only what unions can have
    beyond it in fewer is gone through; of the unions with the same part beyond, the largest is the nearest.
    """
    beyond = [(g, g - members) for g in asked if len(g - members) < k]
    parts = {frozenset()}
    for _, out in beyond:
        parts |= {p | out for p in parts if len(p | out) < k}
    return all(len(p) + len(members.difference(*[g for g, out in beyond if out <= p])) >= k for p in parts)


def answers_by_subsets(members: frozenset, asked: list[frozenset], k: int) -> bool:
    """The same by going through all subsets of the answered groups; for tests."""
    return all(len(members ^ frozenset().union(*some)) >= k for n in range(len(asked) + 1) for some in combinations(asked, n))


FUNCTIONS = {"sum": F.sum, "min": F.min, "max": F.max, "count": F.count}


def k_ttp(requests: DataFrame, inputs: DataFrame, k: int, function: str = "sum") -> DataFrame:
    """(participant, t, answered, value) for ``requests(participant, t, members)``.

    ``inputs(member, t, value)``: a member's latest value at the time of the request counts, one of ``FUNCTIONS`` over the
    members asked for is returned, and only if the ideal party answers.  Members without a value count as none; the largest of
    several values at one time counts.
    """

    def sessions(rows: pd.DataFrame) -> pd.DataFrame:
        asked, out = [], []
        for row in rows.sort_values("t").itertuples():
            group = frozenset(row.members)
            yes = group not in asked and answers(group, asked, k)
            if yes:
                asked.append(group)
            out.append((row.participant, row.t, yes))
        return pd.DataFrame(out, columns=["participant", "t", "answered"])

    decided = requests.groupBy("participant").applyInPandas(sessions, "participant long, t long, answered boolean")
    asked = decided.where("answered").join(requests, ["participant", "t"]).select("participant", "t", F.explode("members").alias("member"))
    given = inputs.select("member", F.col("t").alias("given"), F.col("value"))
    latest = asked.join(given, (asked["member"] == given["member"]) & (given["given"] <= asked["t"])).groupBy("participant", "t", asked["member"]).agg(F.max_by("value", F.struct("given", "value")).alias("value"))
    values = latest.groupBy("participant", "t").agg(FUNCTIONS[function]("value").cast("long").alias("value"))
    return decided.join(values, ["participant", "t"], "left")


def k_ttp_nested(requests: DataFrame, k: int) -> DataFrame:
    """(participant, t, size, answered) where each group holds all earlier ones: only the last answered size matters."""
    sized = requests.select(F.col("participant").alias("tracker"), "t", F.size("members").cast("long").alias("resources"), F.size("members").cast("long").alias("votes"))
    return gate_answered_only(sized, k).select(F.col("tracker").alias("participant"), "t", F.col("resources").alias("size"), "answered")


def audit(answered: DataFrame, k: int, merged: bool = False, by: tuple[str, ...] = ()) -> DataFrame:
    """Answered requests of ``answered(by..., node, tracker, t, votes, resources)`` that an ideal party would have refused.

    Groups of a tracker grow, so the party compares a size with the last answered one, for votes and for
    resources; ``merged`` takes all trackers of a node as one.
    """
    order = Window.partitionBy(*by, "node", *([] if merged else ["tracker"])).orderBy("t", "tracker")
    early = lambda c: F.col(c) - F.coalesce(F.lag(c).over(order), F.lit(0)) < k
    return answered.withColumn("refused", early("votes") | early("resources")).where("refused")
