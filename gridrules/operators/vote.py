"""Majority votes along the links of a tree: as joins for any size, and as a kernel for one rule's tree.

A node keeps, for each link, the triple it received last and the one it sent last (yes, votes, resources).
Its surplus is den * yes - num * votes over its own votes and all it received; a link's surplus is the same
over what both ends of the link have exchanged.  A node speaks on first contact and whenever the neighbour
could be misled by silence; what it says is everything it knows but what the neighbour told it.

``votes(resource, rule_id, yes, votes, lam_num, lam_den)``: repeated rows of a resource and rule add up, rows without a resource or a
rule take no part, null counts are 0.  A resource of the tree that has no row for a rule votes 0 of 0 on it and passes messages on; one without a
link votes by itself.  Nobody's vote is a no.  Empty tables give no rows; further columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrules.functions.columns import surplus
from gridrules.runtime import released, written

TRIPLE = ["yes", "votes", "num"]


# ---- as joins ---------------------------------------------------------------------------------------------


def summed_votes(votes: DataFrame) -> DataFrame:
    """One row for each resource and rule."""
    known = votes.where("resource IS NOT NULL AND rule_id IS NOT NULL")
    total = lambda c: F.sum(F.coalesce(c, F.lit(0))).cast("long").alias(c)
    return known.groupBy("resource", "rule_id").agg(total("yes"), total("votes"), F.min("lam_num").alias("lam_num"), F.min("lam_den").alias("lam_den"))


def everywhere(edges: DataFrame, votes: DataFrame) -> DataFrame:
    """Summed votes, with votes of 0 for the resources of the tree that have none: links times rules, as the links' state."""
    rules = votes.groupBy("rule_id").agg(F.min("lam_num").alias("lam_num"), F.min("lam_den").alias("lam_den"))
    silent = edges.select(F.col("src").alias("resource")).distinct().crossJoin(rules)
    zero = F.lit(0).cast("long")
    return summed_votes(votes.select("resource", "rule_id", "yes", "votes", "lam_num", "lam_den").unionByName(silent.select("resource", "rule_id", zero.alias("yes"), zero.alias("votes"), "lam_num", "lam_den")))


def link_state(edges: DataFrame, votes: DataFrame) -> DataFrame:
    """A row for each directed link and rule that its source votes on, all counters zero."""
    zero = [F.lit(0).cast("long").alias(f"{side}_{c}") for side in ("in", "out") for c in TRIPLE]
    rules = votes.select(F.col("resource").alias("src"), "rule_id", "lam_num", "lam_den")
    return edges.select("src", "dst", "delay").join(rules, "src").select("*", *zero, F.lit(False).alias("met"))


def node_totals(votes: DataFrame, links: DataFrame) -> DataFrame:
    """(src, rule_id, s_yes, s_votes, s_num): own votes and all received."""
    own = votes.select(F.col("resource").alias("src"), "rule_id", "yes", "votes", F.lit(1).cast("long").alias("num"))
    got = links.select("src", "rule_id", *[F.col(f"in_{c}").alias(c) for c in TRIPLE])
    return own.unionByName(got).groupBy("src", "rule_id").agg(*[F.sum(c).alias(f"s_{c}") for c in TRIPLE])


def node_surplus(totals: DataFrame, rules: DataFrame) -> DataFrame:
    """(src, rule_id, s_yes, s_votes, s_num, surplus)"""
    joined = totals.join(rules.select("rule_id", "lam_num", "lam_den"), "rule_id")
    return joined.withColumn("surplus", surplus(F.col("s_yes"), F.col("s_votes"), F.col("lam_num"), F.col("lam_den"))).drop("lam_num", "lam_den")


def spoken(votes: DataFrame, links: DataFrame) -> DataFrame:
    """The links that speak now, with what they say (yes, votes, num)."""
    # One sum for each node, less the recipient's part: work in proportion to links, also at hubs.
    joined = links.join(node_totals(votes, links), ["src", "rule_id"])
    node = surplus(F.col("s_yes"), F.col("s_votes"), F.col("lam_num"), F.col("lam_den"))
    both = lambda c: F.col(f"in_{c}") + F.col(f"out_{c}")
    link = surplus(both("yes"), both("votes"), F.col("lam_num"), F.col("lam_den"))
    misled = ((link >= 0) & (link > node)) | ((link < 0) & (link < node))
    said = [(F.col(f"s_{c}") - F.col(f"in_{c}")).alias(c) for c in TRIPLE]
    return joined.where(~F.col("met") | misled).select("src", "dst", "delay", "rule_id", *said)


def tree_vote(edges: DataFrame, votes: DataFrame, most_steps: int | None = None) -> tuple[DataFrame, int, int]:
    """(verdicts, steps, messages) of plain votes that run until nobody speaks; an error if that takes over ``most_steps``.

    ``edges(src, dst, delay)`` has both directions of each link.  Each step is two written tables, links and messages on the
    way; the driver sees how many speak.
    """
    votes = written(everywhere(edges, summed_votes(votes)), "votes")
    links = written(link_state(edges, votes), "links")
    way = None
    sent = step = 0
    while most_steps is None or step < most_steps:
        said = written(spoken(votes, links).withColumn("arrives", F.col("delay") + step), "said")
        n = said.count()
        sent += n
        step += 1
        before = way
        way = said if way is None else written(way.where(F.col("arrives") > step - 1).unionByName(said), "way")
        if n == 0 and not way.where(F.col("arrives") >= step).limit(1).count():
            break
        out = said.select("src", "dst", "rule_id", *[F.col(c).alias(f"new_{c}") for c in TRIPLE])
        arrived = way.where(F.col("arrives") == step).select(F.col("dst").alias("src"), F.col("src").alias("dst"), "rule_id", *[F.col(c).alias(f"got_{c}") for c in TRIPLE])
        joined = links.join(out, ["src", "dst", "rule_id"], "left").join(arrived, ["src", "dst", "rule_id"], "left")
        counters = [F.coalesce(f"{new}_{c}", f"{side}_{c}").alias(f"{side}_{c}") for side, new in (("in", "got"), ("out", "new")) for c in TRIPLE]
        after = written(joined.select("src", "dst", "delay", "rule_id", "lam_num", "lam_den", *counters, (F.col("met") | F.col("new_num").isNotNull()).alias("met")), "links")
        released(links)
        if before is not None and before is not way:
            released(before)
        links = after
    else:
        raise RuntimeError(f"votes go on after {most_steps} steps")
    rules = votes.select("rule_id", "lam_num", "lam_den").distinct()
    done = node_surplus(node_totals(votes, links), rules)
    verdict = (F.col("surplus") >= 0) & (F.col("s_votes") > 0)
    return done.select(F.col("src").alias("resource"), "rule_id", verdict.alias("verdict")), step, sent


# ---- as a kernel ------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Protocol:
    """How the nodes of a tree vote.

    ``gate``: known votes and known resources must both have grown by k before data may decide anything.
    ``memory``: what moves the gate's reference point, ``answered_only`` or ``every_query``.
    ``scope``: a node's links share one request (``round``) or ask one after the other (``sequential``).
    ``output``: a refused output leaves the verdict (``sticky``) or is a no (``conjunction``).
    ``shared``: one reference point for messages and outputs.
    ``mask``: on a change of the own votes, also decide for neighbouring values, and speak if any says so.
    ``flood``: speak whenever there is something new to say.
    ``quiet``: send nothing when neither votes nor resources have changed since the last message.
    ``feed``: also speak until the neighbour has been told of k resources. Otherwise a node behind a neighbour
    that knows enough may never hear of k and so never open; the rule depends on resource counts alone.
    ``inner``: steps that a message between two roles of a resource takes: own votes reach the broker so much later,
    and what it sends waits for a question to the controller and its answer.
    ``sealed``: counters carry shares and clocks, and controllers check them.
    ``record``: keep every answered request for an audit.
    """

    gate: bool = False
    k: int = 1
    k_votes: int | None = None
    memory: str = "answered_only"
    scope: str = "round"
    output: str = "sticky"
    shared: bool = False
    mask: bool = False
    flood: bool = False
    quiet: bool = True
    feed: bool = True
    inner: int = 0
    sealed: bool = False
    record: bool = False

    @property
    def least(self) -> tuple[int, int]:
        """Growth in votes and in resources that a gate asks for."""
        return self.k if self.k_votes is None else self.k_votes, self.k


FOREVER = 2**40


@dataclass
class Tree:
    """Directed links sorted by source; ``back[i]`` is the link of the other direction.

    A link exists from step ``since`` on and before step ``until``.  Nodes need not have a link.
    """

    src: np.ndarray
    dst: np.ndarray
    delay: np.ndarray
    since: np.ndarray
    size: int
    until: np.ndarray | None = None
    back: np.ndarray = field(init=False)

    def __post_init__(self) -> None:
        if self.until is None:
            self.until = np.full(len(self.src), FOREVER)
        order = np.lexsort((self.dst, self.src))
        self.src, self.dst, self.delay, self.since, self.until = (np.asarray(x)[order].astype(np.int64) for x in (self.src, self.dst, self.delay, self.since, self.until))
        key = self.src * self.size + self.dst
        self.back = np.searchsorted(key, self.dst * self.size + self.src)

    def alive(self, t: int) -> np.ndarray:
        return (self.since <= t) & (t < self.until)


@dataclass
class Sent:
    """Messages on the way over ``link``; ``more`` has what goes with the counters of a sealed vote."""

    due: int
    link: np.ndarray
    triple: np.ndarray
    more: np.ndarray | None = None


class Vote:
    """One rule's votes on a tree: all state of all nodes, advanced step by step."""

    def __init__(self, tree: Tree, num: int, den: int, protocol: Protocol):
        self.tree, self.num, self.den, self.p = tree, num, den, protocol
        links, nodes = len(tree.src), tree.size
        self.got, self.said = np.zeros((links, 3), np.int64), np.zeros((links, 3), np.int64)
        self.met = np.zeros(links, bool)
        self.own = np.zeros((nodes, 3), np.int64)
        self.knows = np.zeros(nodes, bool)
        self.way: list[Sent] = []
        self.replies: list[tuple[int, np.ndarray]] = []  # of accountants, on their way to brokers
        self.heard = np.zeros((nodes, 2), np.int64)  # the last reply that has reached them
        self.told, self.shown = np.zeros((nodes, 2), np.int64), np.zeros((nodes, 2), np.int64)
        self.verdict = np.zeros(nodes, bool)
        self.changed = np.zeros(nodes, bool)
        self.messages = self.requests = 0
        self.log: list[tuple[int, int, str, int, int]] = []  # answered: step, node, tracker, votes, resources
        self.transcript: list[tuple[int, int, int]] = []  # recorded: step, sender, receiver
        self.halted = False

    def totals(self) -> np.ndarray:
        return self.own + self._over_links(self.got)

    def _over_links(self, values: np.ndarray) -> np.ndarray:
        summed = np.zeros((self.tree.size, values.shape[1]), np.int64)
        if len(values):
            first = np.flatnonzero(np.r_[True, self.tree.src[1:] != self.tree.src[:-1]])
            summed[self.tree.src[first]] = np.add.reduceat(values, first, axis=0)
        return summed

    def surplus(self, sums: np.ndarray) -> np.ndarray:
        return self.den * sums[:, 0] - self.num * sums[:, 1]

    def join(self, nodes: np.ndarray) -> None:
        """Resources that take up the rule; their own count of resources is 1 from now on."""
        new = nodes & ~self.knows
        self.knows |= nodes
        self.own[new, 2] = 1
        self.changed |= new

    def vote(self, t: int, yes: np.ndarray, votes: np.ndarray) -> np.ndarray:
        """What accountants count; takes over what has reached the brokers, and returns the change in yes."""
        now = np.stack([yes, votes], axis=1)
        if self.p.inner:
            last = self.replies[-1][1] if self.replies else self.heard
            if (now != last).any():
                self.replies.append((t + self.p.inner, now.copy()))
            while self.replies and self.replies[0][0] <= t:
                self.heard = self.replies.pop(0)[1]
            now = self.heard
        new = np.where(self.knows[:, None], now, 0)
        by = new[:, 0] - self.own[:, 0]
        renewed = (new != self.own[:, :2]).any(axis=1)
        self._replied(renewed)
        self.changed |= renewed
        self.own[:, :2] = new
        return by

    def step(self, t: int, yes: np.ndarray, votes: np.ndarray) -> int:
        """Receive, count, decide, send; the number of messages sent."""
        if self.halted:
            return 0
        self._relink(t)
        due = [m for m in self.way if m.due <= t]
        self.way = [m for m in self.way if m.due > t]
        for m in due:
            at = self.tree.back[m.link]
            here = self.tree.alive(t)[at]
            at, triple = at[here], m.triple[here]
            self.changed[self.tree.src[at]] |= (self.got[at] != triple).any(axis=1) | (not self.p.quiet)
            self._received(at, triple, None if m.more is None else m.more[here])
            taken = np.zeros(self.tree.size, bool)
            taken[self.tree.src[at]] = True
            self.join(taken)
        by = self.vote(t, yes, votes)
        sums = self.totals()
        if not self._checked(t, self.changed & self.knows):
            return 0
        fires = self._decide(t, sums, by)
        link = self._allowed(t, np.flatnonzero(fires))
        triple = sums[self.tree.src[link]] - self._counted()[link]
        self.said[link], self.met[link] = triple, True
        more, wait = self._stamped(link), 2 * self.p.inner
        for d in np.unique(self.tree.delay[link]):
            of = self.tree.delay[link] == d
            self.way.append(Sent(t + int(d) + wait, link[of], triple[of], None if more is None else more[of]))
        if self.p.record:
            self.transcript += [(t, int(self.tree.src[i]), int(self.tree.dst[i])) for i in link]
        self.changed[:] = False
        self.messages += len(link)
        return len(link)

    # What sealed votes do besides.

    def _relink(self, t: int) -> None:
        """A link that has ended takes what was heard over it along."""
        gone = self.tree.until == t
        if gone.any():
            self.changed[self.tree.src[gone]] = True
            self.got[gone], self.said[gone], self.met[gone] = 0, 0, False

    def _received(self, at: np.ndarray, triple: np.ndarray, more: np.ndarray | None) -> None:
        self.got[at] = triple

    def _counted(self) -> np.ndarray:
        """The counters that brokers add up."""
        return self.got

    def _replied(self, nodes: np.ndarray) -> None:
        return None

    def _checked(self, t: int, nodes: np.ndarray) -> bool:
        return True

    def _allowed(self, t: int, link: np.ndarray) -> np.ndarray:
        return link

    def _stamped(self, link: np.ndarray) -> np.ndarray | None:
        return None

    def _decide(self, t: int, sums: np.ndarray, by: np.ndarray) -> np.ndarray:
        tree, p = self.tree, self.p
        may = self.knows[tree.src] & tree.alive(t)
        new = ~self.met & may
        rest = sums[tree.src] - self._counted()
        if p.flood:
            return may & (new | (rest != self.said).any(axis=1))
        link = self.surplus(self.got + self.said)
        node = self.surplus(sums)
        misled = misleads(link, node[tree.src])
        if p.mask:
            for change in (-by, np.ones_like(by), -np.ones_like(by), 1 - by, -1 - by):
                misled |= misleads(link, (node + self.den * change)[tree.src]) & (by != 0)[tree.src]
        if not p.gate:
            return may & (new | misled)
        asks = self.changed & self.knows
        self.requests += int(asks.sum())
        open_ = self._open(asks, sums, self.told)
        speaks = np.where(open_[tree.src], misled, True)
        if p.feed:
            speaks |= self.said[:, 2] < p.k
        if p.scope == "sequential":
            first = np.r_[True, tree.src[1:] != tree.src[:-1]]
            speaks = np.where(open_[tree.src] & ~first, True, speaks)
        self._remember(asks, open_, sums, self.told, "message", t)
        news = (rest != self.said)[:, 1:].any(axis=1) if p.quiet else np.ones(len(may), bool)
        return may & (new | (asks[tree.src] & speaks & (news | misled)))

    def _open(self, asks: np.ndarray, sums: np.ndarray, before: np.ndarray) -> np.ndarray:
        return asks & (sums[:, 1:] - before >= np.array(self.p.least)).all(axis=1)

    def _remember(self, asks: np.ndarray, open_: np.ndarray, sums: np.ndarray, before: np.ndarray, tracker: str, t: int) -> None:
        moved = open_ if self.p.memory == "answered_only" else asks
        before[moved] = sums[moved, 1:]
        if self.p.shared:
            self.told[moved] = self.shown[moved] = sums[moved, 1:]
        if self.p.record:
            self.log += [(t, int(n), tracker, int(sums[n, 1]), int(sums[n, 2])) for n in np.flatnonzero(open_)]

    def decide(self, t: int) -> np.ndarray:
        """Verdicts as of now; a verdict needs at least one vote."""
        if self.halted:
            return self.verdict
        sums = self.totals()
        says = (self.surplus(sums) >= 0) & (sums[:, 1] > 0)
        if not self.p.gate:
            self.verdict = says & self.knows
            return self.verdict
        if not self._checked(t, self.knows):
            return self.verdict
        open_ = self._open(self.knows, sums, self.shown)
        self.requests += int(self.knows.sum())
        self._remember(self.knows, open_, sums, self.shown, "output", t)
        self.verdict = np.where(open_, says, self.verdict if self.p.output == "sticky" else False)
        return self.verdict

    def idle(self) -> bool:
        return self.halted or not self.way and not self.replies


def misleads(link: np.ndarray, node: np.ndarray) -> np.ndarray:
    """Whether a neighbour that knows a link's surplus would think wrongly of the node's."""
    return ((link >= 0) & (link > node)) | ((link < 0) & (link < node))


def tree_of(edges: DataFrame, resources: DataFrame | None = None) -> tuple[Tree, np.ndarray]:
    """The kernel's tree and the resources' ids in its order, with those of ``resources(resource)`` that have no link.

    Trees up to a hundred thousand resources; beyond that ``tree_vote`` is the way.  ``edges(src, dst, delay,
    since_step, [until_step])``.
    """
    columns = ["src", "dst", "delay", "since_step", *(c for c in ("until_step",) if c in edges.columns)]
    rows = edges.select(*columns).where("src IS NOT NULL AND dst IS NOT NULL").limit(200_001).toPandas()
    alone = np.zeros(0, np.int64)
    if resources is not None:
        alone = resources.select(F.col("resource").cast("long")).where("resource IS NOT NULL").distinct().limit(100_001).toPandas()["resource"].to_numpy(np.int64)
    ids = np.unique(np.r_[rows["src"], rows["dst"], alone].astype(np.int64))
    if len(rows) > 200_000 or len(ids) > 100_000:
        raise ValueError("the kernel holds a tree of at most 100,000 resources; use tree_vote")
    number = lambda c: np.searchsorted(ids, rows[c].to_numpy(np.int64))
    until = rows["until_step"].fillna(FOREVER).to_numpy(np.int64) if "until_step" in rows else None
    return Tree(number("src"), number("dst"), rows["delay"].to_numpy(np.int64), rows["since_step"].to_numpy(np.int64), len(ids), until), ids
