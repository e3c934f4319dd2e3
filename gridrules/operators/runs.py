"""Votes of many rules at once: one kernel for each rule, dealt over the cluster by rule.

``votes`` are as in ``vote``: repeated rows add up, rows without a resource or rule take no part, null counts are 0,
resources without a link vote by themselves; no votes give no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from gridrules.operators.sealed import Attack, SealedKernel, SealedVote, counters
from gridrules.operators.vote import Protocol, Tree, Vote, summed_votes, tree_of
from gridrules.runtime import shuffle_partitions, workers_import


def dense(rows: pd.DataFrame, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(yes, votes) by the tree's numbers; every resource of ``rows`` is among ``ids``."""
    resource = rows["resource"].to_numpy(np.int64)
    at = np.searchsorted(ids, resource)
    if (at >= len(ids)).any() or (ids[np.minimum(at, len(ids) - 1)] != resource).any():
        raise ValueError("a vote of a resource that is not in the tree")
    yes, votes = np.zeros(len(ids), np.int64), np.zeros(len(ids), np.int64)
    np.add.at(yes, at, rows["yes"].to_numpy(np.int64))
    np.add.at(votes, at, rows["votes"].to_numpy(np.int64))
    return yes, votes


def spread(votes: DataFrame) -> DataFrame:
    """Votes dealt by rule to a fixed number of tasks: a rule's rows are few, but its votes are much work."""
    return votes.repartition(4 * shuffle_partitions(votes.sparkSession), "rule_id")


def new_vote(tree: Tree, num: int, den: int, protocol: Protocol, attacks: list[Attack] | None = None, seed: int = 0, tagged: bool = True) -> Vote:
    """The kernel that the protocol asks for."""
    return SealedKernel(tree, num, den, protocol, attacks, seed, tagged) if protocol.sealed else Vote(tree, num, den, protocol)


def settled(vote: Vote, yes: np.ndarray, votes: np.ndarray, most_steps: int, every: int = 5, stable: int = 3) -> tuple[int, list[tuple[int, np.ndarray]]]:
    """Runs a vote until it is idle, or for gated ones until verdicts stay; (steps, verdicts by step)."""
    seen: list[tuple[int, np.ndarray]] = []
    for t in range(most_steps):
        said = vote.step(t, yes, votes)
        if t % every == every - 1 or not vote.p.gate:
            seen.append((t + 1, vote.decide(t).copy()))
        still = len(seen) > stable and all((seen[-1][1] == s).all() for _, s in seen[-stable:])
        if vote.halted or not said and vote.idle() and (not vote.p.gate or still):
            break
    return t + 1, seen


def steps_limit(tree: Tree, protocol: Protocol) -> int:
    """More steps than messages can take through a tree several times over."""
    return max(400, 8 * tree.size * (int(tree.delay.max(initial=1)) + 2 * protocol.inner))


def kernel_votes(edges: DataFrame, votes: DataFrame, protocol: Protocol = Protocol(), most_steps: int | None = None) -> DataFrame:
    """(resource, rule_id, verdict, steps, messages, requests, converged); an ungated vote that isn't idle after ``most_steps`` raises.

    ``converged``: no message was on its way at the end, and a gated vote's verdicts had stayed for some time.
    """
    workers_import(votes.sparkSession)
    votes = summed_votes(votes)
    tree, ids = tree_of(edges, votes.select("resource"))
    sent = votes.sparkSession.sparkContext.broadcast((tree, ids))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        tree, ids = sent.value
        vote = new_vote(tree, int(rows["lam_num"].iloc[0]), int(rows["lam_den"].iloc[0]), protocol)
        vote.join(np.ones(len(ids), bool))
        limit = most_steps or steps_limit(tree, protocol)
        steps, seen = settled(vote, *dense(rows, ids), limit)
        if not protocol.gate and not vote.idle():
            raise RuntimeError(f"a vote goes on after {limit} steps")
        return pd.DataFrame({"resource": ids, "rule_id": rows["rule_id"].iloc[0], "verdict": vote.verdict if seen else vote.decide(steps), "steps": steps, "messages": vote.messages, "requests": vote.requests, "converged": steps < limit or vote.idle()})

    return spread(votes).groupBy("rule_id").applyInPandas(run, "resource long, rule_id string, verdict boolean, steps int, messages long, requests long, converged boolean")


SEALED = "resource long, rule_id string, verdict boolean, steps int, messages long, evaluations long, encryptions long, bytes long, converged boolean, step long, accused long, kind string"


def sealed_votes(edges: DataFrame, votes: DataFrame, protocol: Protocol, crypto: str = "ideal", bits: int = 1024, most_steps: int | None = None, attacks: list[Attack] | None = None, seed: int = 5, tagged: bool = True) -> DataFrame:
    """SEALED rows of votes with all three roles of every resource.

    The last three are those of the report that stopped a rule's vote, null if there is none; ``converged`` as in
    ``kernel_votes``.
    """
    workers_import(votes.sparkSession)
    votes = summed_votes(votes)
    tree, ids = tree_of(edges, votes.select("resource"))
    sent = votes.sparkSession.sparkContext.broadcast((tree, ids))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        tree, ids = sent.value
        vote = SealedVote(tree, int(rows["lam_num"].iloc[0]), int(rows["lam_den"].iloc[0]), protocol, counters(crypto, bits, seed, tagged), attacks or [], seed)
        vote.join(np.ones(len(ids), bool))
        yes, count = dense(rows, ids)
        limit, stayed, last = most_steps or steps_limit(tree, protocol), 0, None
        for t in range(limit):
            said = vote.step(t, yes, count)
            if t % 5 == 4:
                now = vote.decide(t).tolist()
                stayed, last = stayed + 1 if now == last else 0, now
            if vote.halted or not said and vote.idle() and stayed:
                break
        alert = vote.alerts[0] if vote.alerts else None
        return pd.DataFrame(
            {"resource": ids, "rule_id": rows["rule_id"].iloc[0], "verdict": vote.verdict, "steps": t + 1, "messages": vote.messages, "evaluations": vote.requests, "encryptions": vote.encryptions, "bytes": vote.bytes, "converged": not alert and t + 1 < limit}
        ).assign(step=pd.array([alert.step if alert else None] * len(ids), dtype="Int64"), accused=pd.array([int(ids[alert.accused]) if alert else None] * len(ids), dtype="Int64"), kind=alert.kind if alert else None)

    return spread(votes).groupBy("rule_id").applyInPandas(run, SEALED)


def tree_arrays(kind: str, size: int, arity: int = 2, seed: int = 1, most_delay: int = 1) -> Tree:
    """A kernel's tree without a session, for sweeps: path, star, dary, random or preferential."""
    rng = np.random.default_rng(seed)
    child = np.arange(1, size)
    if kind == "preferential":
        ends, parent = [0, 1], [0]
        for c in child[1:]:
            p = ends[rng.integers(len(ends))]
            parent.append(p)
            ends += [p, int(c)]
        parent = np.array(parent[: size - 1], dtype=int)
    else:
        parent = {"star": child * 0, "path": child - 1, "dary": (child - 1) // arity, "random": (rng.random(size - 1) * child).astype(int)}[kind]
    delay = rng.integers(1, most_delay + 1, size - 1)
    return Tree(np.r_[child, parent], np.r_[parent, child], np.r_[delay, delay], np.zeros(2 * (size - 1), int), size)


def transcripts(edges: DataFrame, votes: DataFrame, protocol: Protocol, steps: int, crypto: str | None = None, bits: int = 512, seed: int = 5) -> DataFrame:
    """(rule_id, step, sender, receiver) of every message in the first ``steps``: by the kernel, or by roles with ``crypto``."""
    from dataclasses import replace

    workers_import(votes.sparkSession)
    votes = summed_votes(votes)
    tree, ids = tree_of(edges, votes.select("resource"))
    sent, recorded = votes.sparkSession.sparkContext.broadcast((tree, ids)), replace(protocol, record=True, sealed=True)

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        tree, ids = sent.value
        num, den = int(rows["lam_num"].iloc[0]), int(rows["lam_den"].iloc[0])
        vote = new_vote(tree, num, den, recorded, seed=seed) if crypto is None else SealedVote(tree, num, den, recorded, counters(crypto, bits, seed), [], seed)
        vote.join(np.ones(len(ids), bool))
        yes, count = dense(rows, ids)
        for t in range(steps):
            vote.step(t, yes, count)
            if t % 5 == 4:
                vote.decide(t)
        said = np.array(vote.transcript, np.int64).reshape(-1, 3)
        return pd.DataFrame({"rule_id": rows["rule_id"].iloc[0], "step": said[:, 0], "sender": ids[said[:, 1]], "receiver": ids[said[:, 2]]})

    return spread(votes).groupBy("rule_id").applyInPandas(run, "rule_id string, step long, sender long, receiver long")


__all__ = ["dense", "kernel_votes", "new_vote", "sealed_votes", "settled", "transcripts", "tree_arrays"]
