"""Rule miners that can be asked at any time: one vote for each candidate rule, candidates that grow.

A run is a loop of epochs of a few steps.  A rule's votes on all resources are one row: a kernel's state,
advanced by ``mapInPandas``.  What resources read lies apart, in a table of counts by rule and window of slots
that is written once; an epoch joins the windows it reads.  Between epochs accepted rules grow into
new candidates: a candidate is a row with the array of resources that take it up, so growth is work on rules,
not on resources times rules.  Votes of rules nobody had before are counted in one pass over the compressed
transactions.  Every epoch ends in a written table, so the plan stays short and lost executors cost one epoch.

Several protocols may run side by side on the same counts; each is a run of its own name.

Transactions lie in slots; a resource reads one slot a step, all of them in turn and then from the start again, and
a rule counts each slot once, from the step at which the resource takes the rule up.  With ``growth`` only the
first ``scan_steps`` slots are there at the start and so many arrive with each step.

``members(resource, tid, items, [weight], [slot])``: rows without a resource take no part; repeated rows
count as often as they come; rows of weight -1 cancel others; null items are none.  Resources without a link mine by
themselves.  No members give an empty history.  Further columns are not read.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrules.operators.rules import RULE, Thresholds, derived, fresh, grown_by_arrays, seed, with_threshold
from gridrules.operators.runs import new_vote
from gridrules.operators.sealed import Attack, SealedVote, counters
from gridrules.operators.support import compressed, even_slots, sided_counts
from gridrules.operators.vote import Protocol, Tree, tree_of
from gridrules.runtime import released, shuffle_partitions, workers_import, written


@dataclass(frozen=True)
class Config:
    """``protocol``, or several by name in ``protocols``; ``crypto`` runs sealed votes with all three roles (small trees)."""

    thresholds: Thresholds
    protocol: Protocol = field(default_factory=Protocol)
    protocols: dict[str, Protocol] | None = None
    scan_steps: int = 100  # steps in which a resource reads all it has at the start
    growth: float = 0.0  # slots that arrive in a step
    every: int = 5  # steps between two looks at the candidates
    most_steps: int = 300
    stable: int = 2  # epochs without any change that end a run
    drop_empty_lhs: bool = False
    crypto: str | None = None
    bits: int = 512
    attacks: tuple[Attack, ...] = ()
    seed: int = 5

    @property
    def runs(self) -> dict[str, Protocol]:
        return self.protocols or {"": self.protocol}


class RuleState:
    """A vote, what its resources have read, and the step from which each takes part."""

    def __init__(self, vote, size: int):
        self.vote, self.born = vote, np.full(size, -1)
        self.read_yes, self.read_votes = np.zeros(size, np.int64), np.zeros(size, np.int64)

    def advance(self, t: int, yes: np.ndarray | None, votes: np.ndarray | None, last_visit: int) -> int:
        """One step: the resources that know the rule and took it up after the slot's last visit count the slot."""
        late = self.vote.knows & (self.born < 0)
        self.born[late] = t
        if yes is not None:
            reads = (self.born >= 0) & (self.born > last_visit)
            self.read_yes += np.where(reads, yes, 0)
            self.read_votes += np.where(reads, votes, 0)
        return self.vote.step(t, self.read_yes, self.read_votes)

    def done(self, oldest: int) -> bool:
        """Nothing is on its way, and every slot has been visited since the rule was taken up."""
        return self.vote.idle() and bool((self.born[self.vote.knows] >= 0).all() and (self.born[self.vote.knows] <= oldest).all())

    def dump(self) -> bytes:
        tree, self.vote.tree = self.vote.tree, None
        blob = pickle.dumps(self)
        self.vote.tree = tree
        return blob

    @staticmethod
    def load(blob: bytes, tree: Tree) -> RuleState:
        state = pickle.loads(blob)  # noqa: S301 - written by this run
        state.vote.tree = tree
        return state


class Reader:
    """Which slot is read at each step, and when it was read before."""

    def __init__(self, first: int, growth: float):
        self.first, self.growth, self.total = first, growth, 0
        self.at, self.visits = -1, {}

    def there(self, t: int) -> int:
        return min(self.total, self.first + int(self.growth * t)) if self.growth else self.total

    def read(self, t: int) -> tuple[int | None, int]:
        """(slot, step of the visit before or -1)"""
        if not self.there(t):
            return None, -1
        self.at = self.at + 1 if self.at + 1 < self.there(t) else 0
        before = self.visits.get(self.at, -1)
        self.visits[self.at] = t
        return self.at, before

    def oldest(self, t: int) -> int:
        """The step since which every slot has been visited; -1 as long as more slots will come."""
        if self.there(t) < self.total or len(self.visits) < self.total:
            return -1
        return min(self.visits.values(), default=t)


STATE = "run string, rule_id string, state binary, accepted array<long>, known array<long>, messages long, requests long, done boolean, answered array<struct<step:bigint,node:bigint,tracker:string,votes:bigint,resources:bigint>>, alert struct<step:bigint,detector:bigint,accused:bigint,kind:string>"
HISTORY = ["run", "step", "rule_id", "accepted", "known", "messages", "requests", "answered", "alert"]


class Miner:
    """A run that can be advanced epoch by epoch, and given more transactions in between."""

    def __init__(self, edges: DataFrame, resources: DataFrame, config: Config):
        self.spark, self.config = edges.sparkSession, config
        workers_import(self.spark)
        self.tree, self.ids = tree_of(edges, resources)
        self.sent = self.spark.sparkContext.broadcast((self.tree, self.ids))
        self.reader = Reader(config.scan_steps, config.growth)
        self.totals = np.zeros((len(self.ids), 0), np.int64)
        self.sets: list[DataFrame] = []
        self.counts: list[DataFrame] = []
        self.rules: list[DataFrame] = []
        self.states: DataFrame | None = None
        self.joins: DataFrame | None = None
        self.history: list[DataFrame] = []
        self.step, self.still, self.mark = 0, 0, None
        self.running = list(config.runs)

    # ---- transactions

    def arrive(self, members: DataFrame) -> None:
        """More transactions, ``members(resource, slot, items, [weight])`` in slots of their own."""
        held = members.where("resource IS NOT NULL").withColumn("resource", F.col("resource").cast("long"))
        sets = written(compressed(held, ["resource", "slot"]), "slots")
        self.sets.append(sets)
        totals = sets.groupBy("resource", "slot").agg(F.sum("weight").alias("n")).toPandas()  # a number a resource and slot; trees are bounded
        last = int(totals["slot"].max()) + 1 if len(totals) else 0
        if last > self.totals.shape[1]:
            self.totals = np.pad(self.totals, ((0, 0), (0, last - self.totals.shape[1])))
        np.add.at(self.totals, (np.searchsorted(self.ids, totals["resource"].to_numpy(np.int64)), totals["slot"].to_numpy(np.int64)), totals["n"].to_numpy(np.int64))
        self.reader.total = self.totals.shape[1]
        if self.rules:
            self.counts.append(self._counted(sets, self.all_rules()))
        # Every resource starts with a rule for each item of the domain.
        items = sets.select(F.explode("items").alias("item")).distinct()
        new = seed(items, self.config.thresholds)
        new = written(fresh(new, self.all_rules()) if self.rules else new, "rules")
        everyone = F.lit(self.ids.tolist()).cast("array<long>")
        joins = new.select(*RULE, everyone.alias("joined"), F.explode(F.lit(list(self.config.runs))).alias("run"))
        self._take_up(new, joins)

    def all_rules(self) -> DataFrame:
        return reduce(DataFrame.unionByName, self.rules)

    def _take_up(self, new: DataFrame, joins: DataFrame) -> None:
        """Counts for rules nobody had, over all slots."""
        self.joins = joins if self.joins is None else written(self.joins.unionByName(joins).groupBy("run", *RULE).agg(F.array_distinct(F.flatten(F.collect_list("joined"))).alias("joined")).select(joins.columns), "joins")
        if new.limit(1).count():
            self.rules.append(new)
            self.counts += [self._counted(sets, new) for sets in self.sets]

    def _counted(self, sets: DataFrame, rules: DataFrame) -> DataFrame:
        """(rule_id, window, yes, votes): counts of a window's slots for all resources, packed; votes null where all vote."""
        every, sent = self.config.every, self.sent

        def packed(rows: pd.DataFrame) -> Iterator[pd.DataFrame]:
            """Groups of sorted rows, so many at a time that their arrays have some million numbers."""
            _, ids = sent.value
            if not len(rows):
                return
            first = changes(rows)
            group = np.cumsum(first) - 1
            resource, slot = np.searchsorted(ids, rows["resource"].to_numpy(np.int64)), rows["slot"].to_numpy(np.int64) % every
            begins = np.flatnonzero(first)
            names = rows.iloc[begins][["rule_id", "window"]]
            most = max(1, 2_000_000 // (len(ids) * every))
            for low in range(0, len(begins), most):
                n = min(most, len(begins) - low)
                at = slice(begins[low], begins[low + n] if low + n < len(begins) else len(rows))
                out = names.iloc[low : low + n].copy()
                some = np.bincount(group[at] - low, rows["votes"].iloc[at].notna(), n) > 0
                for column in ("yes", "votes"):
                    of = np.zeros((n, len(ids), every), np.int64)
                    of[group[at] - low, resource[at], slot[at]] = rows[column].iloc[at].fillna(0).to_numpy(np.int64)
                    largest = np.abs(of).max(axis=(1, 2))
                    kind = np.where(largest < 2**7, "i1", np.where(largest < 2**31, "i4", "i8"))  # ``unpacked`` knows them by their lengths
                    kept = some if column == "votes" else np.ones(n, bool)
                    out[column] = [x.astype(k).tobytes() if keep else None for x, k, keep in zip(of, kind, kept, strict=True)]
                yield out

        def changes(rows: pd.DataFrame) -> np.ndarray:
            return ((rows["rule_id"] != rows["rule_id"].shift()) | (rows["window"] != rows["window"].shift())).to_numpy(bool)

        def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            rest = None
            for batch in batches:
                if len(batch):
                    rows = batch if rest is None else pd.concat([rest, batch], ignore_index=True)
                    # The last group may go on in the next batch.
                    last = np.flatnonzero(changes(rows))[-1]
                    yield from packed(rows.iloc[:last])
                    rest = rows.iloc[last:]
            if rest is not None:
                yield from packed(rest)

        sparse = sided_counts(sets, rules, ["resource", "slot"]).withColumn("window", F.floor(F.col("slot") / every).cast("int"))
        # A fixed number of tasks, as in an epoch; by window, so that an epoch skips the pages of others.
        sparse = sparse.repartition(2 * shuffle_partitions(self.spark), "rule_id", "window").sortWithinPartitions("window", "rule_id")
        return written(sparse.mapInPandas(task, "rule_id string, window int, yes binary, votes binary"), "counts")

    # ---- steps

    def _task(self, plan: list[tuple[int, int | None, int]], oldest: int, decide_at: dict[str, int]):
        sent, config, every = self.sent, self.config, self.config.every
        totals = {slot: self.totals[:, slot] for _, slot, _ in plan if slot is not None}

        def begun(run: str, num: int, den: int, tree: Tree) -> RuleState:
            protocol = config.runs[run]
            if config.crypto is not None and protocol.sealed:
                return RuleState(SealedVote(tree, num, den, protocol, counters(config.crypto, config.bits, config.seed), list(config.attacks), config.seed), tree.size)
            return RuleState(new_vote(tree, num, den, protocol, list(config.attacks), config.seed), tree.size)

        def unpacked(blob: bytes | None, size: int) -> np.ndarray | None:
            return None if blob is None else np.frombuffer(blob, f"i{len(blob) // (size * every)}").reshape(size, every)

        def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            tree, ids = sent.value
            nobody = np.zeros(tree.size, np.int64)
            for batch in batches:
                out = []
                for run, rule, blob, joined, everyone, num, den, windows in zip(*(batch[c] for c in ("run", "rule_id", "state", "joined", "everyone", "lam_num", "lam_den", "windows")), strict=True):
                    state = begun(run, int(num), int(den), tree) if blob is None else RuleState.load(blob, tree)
                    vote = state.vote
                    if joined is not None and len(joined):
                        vote.join(np.isin(ids, np.asarray(joined, np.int64)))
                    read: dict[int, tuple] = {}
                    for w in windows if windows is not None else []:
                        some = [unpacked(w[c], tree.size) for c in ("yes", "votes")]
                        # A window may have got slots in several arrivals.
                        other = read.get(w["window"], (None, None))
                        read[w["window"]] = tuple(b if a is None else a if b is None else a.astype(np.int64) + b for a, b in zip(some, other, strict=True))
                    before, verdict = (vote.messages, vote.requests), None
                    for t, slot, last_visit in plan:
                        yes, votes = nobody, nobody
                        if slot is not None:
                            some = read.get(slot // every)
                            yes = nobody if some is None else some[0][:, slot % every]
                            votes = totals[slot] if everyone else nobody if some is None or some[1] is None else some[1][:, slot % every]
                        state.advance(t, yes, votes, last_visit)
                        # The answer to a question of some steps ago has arrived by the epoch's end.
                        if t == decide_at[run]:
                            verdict = vote.decide(t).copy()
                    log, vote.log = getattr(vote, "log", []), []
                    alerts = getattr(vote, "alerts", [])
                    alert = {"step": alerts[0].step, "detector": int(ids[alerts[0].detector]), "accused": int(ids[alerts[0].accused]), "kind": alerts[0].kind} if alerts else None
                    answered = [{"step": s, "node": int(ids[n]), "tracker": k, "votes": v, "resources": r} for s, n, k, v, r in log]
                    out.append((run, rule, state.dump(), ids[verdict], ids[vote.knows], vote.messages - before[0], vote.requests - before[1], state.done(oldest), answered, alert))
                yield pd.DataFrame(out, columns=[f.split()[0] for f in ("run r", "rule_id r", "state r", "accepted r", "known r", "messages r", "requests r", "done r", "answered r", "alert r")])

        return task

    def epoch(self) -> DataFrame:
        """Advances all runs by ``every`` steps; HISTORY rows of this epoch."""
        every, first = self.config.every, self.step
        plan = [(t, *self.reader.read(t)) for t in range(first, first + every)]
        windows = sorted({slot // every for _, slot, _ in plan if slot is not None})
        read = reduce(DataFrame.unionByName, self.counts).where(F.col("window").isin(windows)) if self.counts else None
        lam = [F.col(c).cast("string").alias(c) for c in ("lam_num", "lam_den")]
        joins = self.joins.where(F.col("run").isin(self.running)).select("run", "rule_id", "joined", *lam)
        if self.states is None:
            current = joins.withColumn("state", F.lit(None).cast("binary"))
        else:
            current = self.states.where(F.col("run").isin(self.running)).select("run", "rule_id", "state").join(joins, ["run", "rule_id"], "full")
        everyone = F.col("rule_id").startswith("=>")
        current = current.withColumn("everyone", everyone)
        if read is not None:
            by_rule = read.groupBy("rule_id").agg(F.collect_list(F.struct("window", "yes", "votes")).alias("windows"))
            current = current.join(by_rule, "rule_id", "left")
        else:
            current = current.withColumn("windows", F.lit(None).cast("array<struct<window:int,yes:binary,votes:binary>>"))
        # A fixed number of tasks: the rows are few, but each is much work.
        current = current.repartition(shuffle_partitions(self.spark), "run", "rule_id")
        oldest = self.reader.oldest(first + every - 1)
        decide_at = {name: first + every - 1 - min(every - 1, 2 * p.inner) for name, p in self.config.runs.items()}
        before = self.states
        self.states = written(current.mapInPandas(self._task(plan, oldest, decide_at), STATE), "epoch")
        if before is not None:
            released(before)
        self.step += every
        part = written(self.states.withColumn("step", F.lit(self.step)).select(*HISTORY), "history")
        self.history.append(part)
        return part

    def grow(self) -> bool:
        """New candidates from what is accepted now; whether there are any."""
        t = self.config.thresholds
        rules = self.all_rules()
        now = self.states.where(F.col("run").isin(self.running)).select("run", "rule_id", "accepted", "known").join(rules, "rule_id")

        def grown(rows: pd.DataFrame) -> pd.DataFrame:
            made = grown_by_arrays(rows)
            return made.assign(run=rows["run"].iloc[0])[["run", "lhs", "rhs", "kind", "held"]]

        made = now.groupBy("run", "lhs", "kind").applyInPandas(grown, "run string, lhs array<string>, rhs array<string>, kind string, held array<long>")
        made = made.where("kind = 'F' OR size(lhs) > 0") if self.config.drop_empty_lhs else made
        made = with_threshold(made, t).groupBy("run", "rule_id").agg(*[F.first(c).alias(c) for c in RULE[1:]], F.array_distinct(F.flatten(F.collect_list("held"))).alias("held"))
        joined = F.when(F.col("known").isNull(), F.col("held")).otherwise(F.array_except("held", "known"))
        joins = made.join(now.select("run", "rule_id", "known"), ["run", "rule_id"], "left").select(*RULE, joined.alias("joined"), "run")
        joins = written(joins.where("size(joined) > 0").coalesce(shuffle_partitions(self.spark)), "joins")
        self.joins = None
        if not joins.limit(1).count():
            self.joins = joins
            return False
        new = written(fresh(joins.select(*RULE).dropDuplicates(["rule_id"]), rules.select("rule_id")).coalesce(1), "rules")
        self._take_up(new, joins)
        return True

    def settled(self, grew: bool) -> bool:
        """Whether nothing has changed for some epochs, or a report has halted every run."""
        mark = self.states.agg(F.sum(F.xxhash64("run", "rule_id", "accepted", "known").cast("decimal(38,0)")).alias("h"), F.min("done").alias("done"), F.collect_set(F.when(F.col("alert").isNotNull(), F.col("run"))).alias("halted")).first()
        # A report is broadcast, and its run goes no further.
        self.running = [r for r in self.running if r not in (mark["halted"] or [])]
        self.still = self.still + 1 if self.mark == mark["h"] and not grew else 0
        self.mark = mark["h"]
        # A gated vote may go on writing without any effect; its verdicts tell.
        quiet = mark["done"] or all(self.config.runs[r].gate for r in self.running) and self.reader.oldest(self.step) >= 0
        return not self.running or self.still >= self.config.stable and bool(quiet)


def mine(members: DataFrame, edges: DataFrame, config: Config, until: Callable[[DataFrame, int], list[str]] | None = None) -> tuple[DataFrame, DataFrame]:
    """(history, rules) of a run over ``members(resource, tid, items, [weight], [slot])``.

    HISTORY lists, for every run and epoch, which resources accept and which know a rule; rules has every candidate that came
    up.  ``until(epoch, step)`` names runs that may end.  A run that ``most_steps`` cuts off has no flag of its own:
    its last epoch is ``most_steps``.
    """
    held = members if "slot" in members.columns else even_slots(members.where("resource IS NOT NULL"), config.scan_steps)
    miner = Miner(edges, members.select("resource"), config)
    miner.arrive(held)
    while miner.step < config.most_steps:
        part = miner.epoch()
        if until is not None:
            miner.running = [r for r in miner.running if r not in until(part, miner.step)]
            if not miner.running:
                break
        grew = miner.grow()
        if miner.settled(grew):
            break
    return reduce(DataFrame.unionByName, miner.history), miner.all_rules() if miner.rules else members.sparkSession.createDataFrame([], "rule_id string, lhs array<string>, rhs array<string>, kind string, lam_num long, lam_den long")


def solution_at(history: DataFrame, step: int | None = None, rules: DataFrame | None = None) -> DataFrame:
    """(run, resource, rule_id) accepted at a step, or at the last one of each run; with ``rules``, only what is ``derived``."""
    last = history.groupBy("run").agg(F.max("step").alias("last"))
    at = history.where(F.col("step") == step) if step is not None else history.join(F.broadcast(last), "run").where("step = last")  # a row a run
    found = at.select("run", F.explode("accepted").alias("resource"), "rule_id")
    return found if rules is None else derived(found, rules)


__all__ = ["HISTORY", "Config", "Miner", "Reader", "mine", "solution_at"]
