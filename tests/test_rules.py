"""Oracles on the smallest tables, regression counts, votes against event-by-event simulation, gates, counters."""

import itertools
import random

import numpy as np
import pandas as pd
import pytest
from conftest import SMALL, same_rows
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridrules import catalogue
from gridrules.functions.columns import itemset_id, register_functions
from gridrules.functions.tables import key, register_tables
from gridrules.operators import baselines, crypto, gates, metrics, partitioning, rules, support
from gridrules.operators.miner import Config, Reader, mine, solution_at
from gridrules.operators.runs import kernel_votes, sealed_votes, tree_arrays
from gridrules.operators.sealed import SealedKernel, SealedVote, counters, sign_of
from gridrules.operators.vote import Protocol, Tree, Vote, tree_vote
from gridrules.plans import experiments
from gridrules.sources import baskets

# Whole runs of miners, which take long; the smallest tables are also near ties for the gated ones.
SLOW = {"plain_miner_solution", "gated_miner_solution", "sealed_miner_solution", "sealed_miner_roles", "deletion_miner_solution", "audit_sealed", "attacked_miner", "sealed_vote_encrypted", "attack_forge", "baseline_central", "tree_vote_verdict"}


@pytest.mark.parametrize("name", [n for n in catalogue.ORACLE_SQL if n not in SLOW])
def test_sql(spark, duck, name):
    same_rows(catalogue.QUERIES[name](spark, SMALL), duck, catalogue.ORACLE_SQL[name])


# ---- rules ----


def small_sets(spark, rows):
    return spark.createDataFrame(list(enumerate(rows)), "tid long, items array<string>")


def brute_closure(rows, t):
    """Grows candidates under exact answers, one rule at a time."""
    known, right, new = set(), set(), {((), (i,), "F") for i in {i for r in rows for i in r}}
    while new:
        known |= new
        for lhs, rhs, kind in new:
            voters = [r for r in rows if set(lhs) <= set(r)]
            yes = sum(set(rhs) <= set(r) for r in voters)
            num, den = (t.freq_num, t.freq_den) if kind == "F" else (t.conf_num, t.conf_den)
            if voters and yes * den >= num * len(voters):
                right.add((lhs, rhs, kind))
        grown = {(tuple(x for x in rhs if x != i), (i,), "C") for _, rhs, kind in right if kind == "F" for i in rhs}
        for (l1, r1, k1), (l2, r2, k2) in itertools.product(right, right):
            if (l1, k1) == (l2, k2) and r1[:-1] == r2[:-1] and r1[-1] < r2[-1]:
                both = (*r1, r2[-1])
                if all((l1, tuple(x for x in both if x != i), k1) in right for i in r1[:-1]):
                    grown.add((l1, both, k1))
        new = grown - known
    return right, known


@pytest.mark.parametrize("seed", range(2))
def test_closure_against_brute_force(spark, seed):
    rng = random.Random(seed)
    rows = [sorted({rng.choice("abcdef") for _ in range(rng.randint(0, 6))}) for _ in range(40)]
    t = rules.Thresholds(1, 4, 1, 2)
    right, known = rules.closure(small_sets(spark, rows), t)
    want_right, want_known = brute_closure(rows, t)
    as_set = lambda df: {(tuple(r.lhs), tuple(r.rhs), r.kind) for r in df.collect()}
    assert as_set(right) == want_right and as_set(known) == want_known
    joint = {x[:2] for x in as_set(rules.truth_rules(small_sets(spark, rows), t, "joint"))}
    assert joint <= {x[:2] for x in want_right if x[2] == "C" and x[0]}


def test_joint_agrees_with_fp_growth(spark):
    from pyspark.ml.fpm import FPGrowth

    rng = random.Random(9)
    rows = [sorted({rng.choice("abcde") for _ in range(rng.randint(1, 5))}) for _ in range(60)]
    df = small_sets(spark, rows)
    model = FPGrowth(itemsCol="items", minSupport=0.25, minConfidence=0.5).fit(df)
    ours = {tuple(r["items"]): r.support for r in support.frequent_itemsets(df, 1, 4).collect()}
    assert ours == {tuple(sorted(r["items"])): r.freq for r in model.freqItemsets.collect()}
    joint = {(tuple(r.lhs), tuple(r.rhs)) for r in rules.truth_rules(df, rules.Thresholds(1, 4, 1, 2), "joint").collect()}
    single = {(tuple(sorted(r.antecedent)), tuple(r.consequent)) for r in model.associationRules.collect()}
    assert single == {x for x in joint if len(x[1]) == 1}


def test_thresholds_and_empty_database(spark):
    with pytest.raises(ValueError):
        rules.Thresholds(3, 2, 1, 2)
    assert rules.truth_rules(small_sets(spark, [["a", "b"]] * 3), rules.Thresholds(1, 2, 1, 2), "joint").count() == 2
    empty = spark.createDataFrame([], "tid long, items array<string>")
    assert rules.closure(empty, rules.Thresholds(0, 1, 0, 1))[0].count() == 0
    bare = small_sets(spark, [[], []])
    assert support.frequent_itemsets(bare, 0, 1).count() == 0


ODD = ["a", "b", "a,b", "a=>b", "c#F", "", "\\", "a\\,b", "=", "e"]


@settings(max_examples=8, deadline=None)
@given(st.lists(st.sets(st.sampled_from(ODD), max_size=5).map(sorted), min_size=1, max_size=12))
def test_items_may_hold_anything(spark, rows):
    """Supports and rules against brute force over items with commas, arrows, backslashes and nothing."""
    df = small_sets(spark, rows)
    wanted = [list(c) for n in (1, 2, 3) for c in itertools.combinations(sorted({i for r in rows for i in r}), n)][:60]
    asked = spark.createDataFrame([(w,) for w in wanted], "items array<string>") if wanted else spark.createDataFrame([], "items array<string>")
    got = {r.itemset: r.support for r in support.support(df, asked).collect()}
    names = {r.n: list(r["items"]) for r in asked.withColumn("n", itemset_id(F.col("items"))).collect()}
    assert len(names) == len(wanted) and all(key(tuple(v)) == n for n, v in names.items())
    assert got == {n: c for n, v in names.items() if (c := sum(set(v) <= set(r) for r in rows))}


def test_rules_of_odd_items(spark):
    rows = [["a,b", "b"], ["a,b", "b"], ["a", "a=>b"], ["", "a=>b"], ["\\", "a"]]
    t = rules.Thresholds(1, 5, 1, 2)
    right, known = rules.closure(small_sets(spark, [sorted(r) for r in rows]), t)
    as_set = lambda df: {(tuple(r.lhs), tuple(r.rhs), r.kind) for r in df.collect()}
    assert (as_set(right), as_set(known)) == brute_closure([sorted(r) for r in rows], t)
    assert known.select("rule_id").distinct().count() == known.count()


def test_large_joint_sets(spark):
    """A frequent set of more items than bits of a mask would do: its rules by sides of one item."""
    items = [f"i{n:02d}" for n in range(5)]
    found = rules.truth_rules(small_sets(spark, [items] * 3), rules.Thresholds(1, 1, 1, 1), "joint")
    assert found.where("size(lhs) + size(rhs) = 5").count() == 2**5 - 2


def test_awkward_transactions(spark):
    """Null items and lists, repeats, cancelling rows and clashing columns."""
    df = spark.createDataFrame([(1, ["a", None], 1, "x"), (1, ["a"], 1, "x"), (2, None, 1, "x"), (3, ["a", "b"], -1, "x")], "tid long, items array<string>, weight long, support string")
    asked = spark.createDataFrame([(["a"],), (["b"],), (["a"],)], "items array<string>")
    assert {r.itemset: r.support for r in support.support(support.compressed(df, []), asked).collect()} == {"a": 1, "b": -1}
    assert support.compressed(df.limit(0), []).count() == 0 and support.support(df.limit(0).drop("support"), asked).count() == 0


def test_table_functions(spark):
    register_tables(spark)
    got = {(r.itemset, r.size) for r in spark.sql("SELECT * FROM grid_subsets(array('b', 'a', NULL, 'a'), 5)").collect()}
    assert got == {("a", 1), ("b", 1), ("a,b", 2)} and spark.sql("SELECT * FROM grid_sides(array('a', 'b', 'c'))").count() == 6
    spark.createDataFrame([(1, 1, [1, 2, 3]), (1, 2, [1, 2, 3, 4]), (2, 1, [7]), (1, 3, [1, 2, 3, 4, 5, 6])], "participant long, t long, members array<long>").createOrReplaceTempView("asked")
    rows = spark.sql("SELECT * FROM grid_session(TABLE(asked) PARTITION BY (participant) ORDER BY (t), 3)").collect()
    assert {(r.participant, r.t): r.answered for r in rows} == {(1, 1): True, (1, 2): False, (1, 3): True, (2, 1): False}


def test_registered_functions(spark):
    register_functions(spark)
    row = spark.sql("SELECT grid_group(7L, 25) AS g, grid_rule(array('a'), array('b', 'c'), 'C') AS r, grid_surplus(3L, 10L, 1L, 4L) AS s, grid_contains(array('a', 'b'), array('b')) AS c").first()
    assert spark.sql("SELECT grid_items(array('a,b', '', 'c=>')) AS i").first().i == "a\\,b,\\e,c\\=>"
    assert row.g == (1103515245 * 7 + 12345) % 2147483647 % 25 and row.r == "a=>b,c#C" and row.s == 2 and row.c


def test_solution_is_what_exact_answers_reach(spark):
    """Both items are frequent at first only: the rules split off from them keep their majority, but nothing leads to them."""
    rows = [(r, s, ["a", "b"] if s < 10 else []) for r in range(2) for s in range(24)]
    members = spark.createDataFrame(rows, "resource long, slot int, items array<string>")
    t = rules.Thresholds(1, 2, 1, 2)
    history, found = mine(members, partitioning.tree(spark, "path", 2), Config(t, scan_steps=24))
    want = {(r, rule.rule_id) for rule in rules.closure(members, t)[0].select("rule_id").collect() for r in range(2)}
    assert {(x.resource, x.rule_id) for x in solution_at(history, rules=found).collect()} == want
    assert {(x.resource, x.rule_id) for x in solution_at(history).collect()} > want


@pytest.mark.parametrize("kind", ["star", "path", "dary", "random"])
def test_trees_link_given_ids(spark, kind):
    """Ids with gaps, repeats and nulls over several tasks: the closed form's tree, by the order of the ids."""
    ids = sorted(random.Random(4).sample(range(-1000, 10**12), 60))
    df = spark.createDataFrame([(i,) for i in [*ids, *ids[:20], None, None]], "k long").repartition(7)
    pairs = lambda edges: sorted((r.src, r.dst, r.delay, r.since_step) for r in edges.collect())
    want = sorted((ids[r.src], ids[r.dst], r.delay, r.since_step) for r in partitioning.tree(spark, kind, 60).collect())
    assert pairs(partitioning.tree_over(df, kind)) == want
    assert partitioning.tree_over(df.limit(0), kind).count() == 0 and partitioning.tree_over(df.where(f"k = {ids[0]}"), kind).count() == 0


@pytest.mark.parametrize("name", ["tree_star", "tree_path", "tree_dary", "tree_random", "shares_sum_to_one"])
def test_trees_hold_all_customers(spark, name):
    customers = {r.c_custkey for r in spark.read.parquet(f"{SMALL}/customer.parquet").collect()}
    found = catalogue.QUERIES[name](spark, SMALL)
    assert {r[0] for r in found.select("resource" if name == "shares_sum_to_one" else "src").collect()} == customers


def test_generated_for_given_ids(spark):
    """The draws for an id don't depend on where it comes from; every order with lines has its basket."""
    ids = spark.createDataFrame([(i,) for i in [*range(50), 3, None, -7, 10**12]], "tid long")
    rows = lambda df: {(r.tid, r.item) for r in df.collect()}
    got = baskets.generated(spark, 5, 2, ids)
    assert rows(got.where("tid BETWEEN 0 AND 49")) == rows(baskets.generated(spark, 5, 2, 50)) and got.count() == got.distinct().count()
    assert {r.tid for r in got.collect()} == {*range(50), -7, 10**12}
    orders = {r.l_orderkey for r in spark.read.parquet(f"{SMALL}/lineitem.parquet").collect()}
    assert {r.tid for r in catalogue.QUERIES["basket_generated"](spark, SMALL).collect()} == orders


def test_packed_counts(spark):
    """Counts of one, four and eight bytes, in groups that go on over batches of a few rows, against a plain sum."""
    from gridrules.operators.miner import Miner

    rng = random.Random(8)
    rows = [(r, s, sorted(rng.sample("abc", rng.randint(0, 3))), rng.choice([1, 1, 200, 3_000_000_000])) for r in (4, 7, 9) for s in range(12) for _ in range(2)]
    rows = [(r, s, i, w if s < 5 and r == 9 else min(w, 200) if s < 10 else 1) for r, s, i, w in rows]
    members = spark.createDataFrame(rows, "resource long, slot int, items array<string>, weight long")
    asked = rules.with_threshold(spark.createDataFrame([([], ["a"], "F"), (["a"], ["b"], "C"), (["b"], ["a", "c"], "C")], "lhs array<string>, rhs array<string>, kind string"), rules.Thresholds(1, 2, 1, 2))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 5)
    try:
        miner = Miner(spark.createDataFrame([(4, 7, 1, 0), (7, 4, 1, 0), (7, 9, 1, 0), (9, 7, 1, 0)], "src long, dst long, delay int, since_step int"), members.select("resource"), Config(rules.Thresholds(1, 2, 1, 2)))
        miner.arrive(members)
        packed = miner._counted(miner.sets[0], asked).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    got, sizes = {}, set()
    for row in packed:
        for column in ("yes", "votes"):
            if row[column] is None:
                assert row.rule_id == "=>a#F" and column == "votes"
                continue
            sizes.add(len(row[column]) // 15)
            of = np.frombuffer(row[column], f"i{len(row[column]) // 15}").reshape(3, 5)
            got |= {(row.rule_id, column, (4, 7, 9)[n], row.window * 5 + k): int(of[n, k]) for n, k in zip(*np.nonzero(of), strict=True)}
    want = {}
    for name, lhs, rhs in (("=>a#F", "", "a"), ("a=>b#C", "a", "b"), ("b=>a,c#C", "b", "ac")):
        for r, slot, items, weight in rows:
            for column, needed in (("yes", lhs + rhs), ("votes", lhs)):
                if set(needed) <= set(items) and (column == "yes" or lhs):
                    want[name, column, r, slot] = want.get((name, column, r, slot), 0) + weight
    assert got == want and len(packed) == len({(r.rule_id, r.window) for r in packed}) and sizes == {1, 4, 8}


# ---- votes ----


def simulate(tree, yes, votes, num, den, rng):
    """Plain votes one event at a time, in random order; returns every node's sign."""
    got = {(int(a), int(b)): (0, 0) for a, b in zip(tree.src, tree.dst, strict=True)}
    said, way = {}, []

    def look(u):
        near = [v for a, v in got if a == u]
        total = [yes[u] + sum(got[u, v][0] for v in near), votes[u] + sum(got[u, v][1] for v in near)]
        s = den * total[0] - num * total[1]
        for v in near:
            out = said.get((u, v), (0, 0))
            link = den * (got[u, v][0] + out[0]) - num * (got[u, v][1] + out[1])
            if (u, v) not in said or (link >= 0 and link > s) or (link < 0 and link < s):
                said[u, v] = (total[0] - got[u, v][0], total[1] - got[u, v][1])
                way.append((u, v, said[u, v]))
        return s

    for u in rng.sample(range(tree.size), tree.size):
        look(u)
    while way:
        # Messages of one link keep their order.
        at = rng.randrange(len(way))
        at = next(i for i, m in enumerate(way) if m[:2] == way[at][:2])
        u, v, m = way.pop(at)
        got[v, u] = m
        look(v)
    return [look(u) >= 0 for u in range(tree.size)]


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000))
def test_votes_end_with_the_global_sign(seed):
    rng = random.Random(seed)
    size = rng.randint(1, 30)
    tree = tree_arrays(rng.choice(["path", "star", "dary", "random", "preferential"]), size, seed=seed, most_delay=3)
    votes = [rng.randint(0, 20) for _ in range(size)]
    yes = [rng.randint(0, v) for v in votes]
    if not sum(votes):
        votes[0] = 1
    num, den = rng.randint(0, 4), 4
    want = den * sum(yes) - num * sum(votes) >= 0
    vote = Vote(tree, num, den, Protocol(flood=rng.random() < 0.3))
    vote.join(np.ones(size, bool))
    for t in range(500):
        if not vote.step(t, np.array(yes), np.array(votes)) and vote.idle():
            break
    sums = vote.totals()
    assert ((vote.surplus(sums) >= 0) == want).all() and simulate(tree, yes, votes, num, den, rng) == [want] * size
    # Node surpluses less link surpluses are the global surplus.
    link = vote.surplus(vote.got + vote.said)
    assert vote.surplus(sums).sum() - link.sum() // 2 == den * sum(yes) - num * sum(votes)


def test_joins_and_kernel_agree(spark):
    rng = random.Random(3)
    rows = [(u, f"r{r}", y := rng.randint(0, 9), y + rng.randint(0, 9), 1, 2) for r in range(4) for u in range(12)]
    votes = spark.createDataFrame(rows, "resource long, rule_id string, yes long, votes long, lam_num long, lam_den long")
    edges = partitioning.tree(spark, "random", 12, most_delay=2)
    a, _, messages = tree_vote(edges, votes)
    b = kernel_votes(edges, votes)
    key = lambda df: sorted((r.resource, r.rule_id, r.verdict) for r in df.collect())
    assert key(a) == key(b)
    assert messages == b.groupBy("rule_id").agg(F.first("messages").alias("m")).agg(F.sum("m")).first()[0]


def test_votes_of_strangers_nulls_and_repeats(spark):
    """Resources without a link vote by themselves, repeats add up, silent resources pass messages on."""
    rows = [(0, "r", 1, 2, 1, 2), (0, "r", 3, 3, 1, 2), (2, "r", 0, 9, 1, 2), (7, "r", 5, 5, 1, 2), (None, "r", 99, 99, 1, 2), (0, None, 1, 1, 1, 2), (2, "s", None, 4, 1, 2)]
    votes = spark.createDataFrame(rows, "resource long, rule_id string, yes long, votes long, lam_num long, lam_den long")
    edges = partitioning.tree(spark, "path", 3)
    want = {("r", 0): False, ("r", 1): False, ("r", 2): False, ("r", 7): True, ("s", 0): False, ("s", 1): False, ("s", 2): False}
    for found in (kernel_votes(edges, votes), tree_vote(edges, votes)[0]):
        got = {(r.rule_id, r.resource): r.verdict for r in found.collect()}
        assert {k: v for k, v in got.items() if k in want} == want and not any(v for k, v in got.items() if k not in want)
    assert kernel_votes(edges, votes.limit(0)).count() == 0


def test_nobody_votes_and_single_resource():
    vote = Vote(tree_arrays("path", 1), 0, 1, Protocol())
    vote.join(np.ones(1, bool))
    vote.step(0, np.zeros(1, int), np.zeros(1, int))
    assert not vote.decide(0)[0]
    vote.step(1, np.ones(1, int), np.ones(1, int))
    assert vote.decide(1)[0]


def gated(k, **more):
    vote = Vote(tree_arrays("preferential", 60, seed=2, most_delay=2), 1, 2, Protocol(gate=True, k=k, record=True, **more))
    vote.join(np.ones(60, bool))
    rng = np.random.default_rng(1)
    yes, votes = rng.binomial(400, 0.62, 60), np.full(60, 400)
    for t in range(60):
        part = min(1, (t + 1) / 10)
        vote.step(t, (yes * part).astype(int), (votes * part).astype(int))
        if t % 5 == 4:
            vote.decide(t)
    return vote


@pytest.mark.parametrize("memory", ["answered_only", "every_query"])
@pytest.mark.parametrize("mask", [False, True])
def test_gated_votes_release_nothing_early(spark, memory, mask):
    vote = gated(4, memory=memory, mask=mask)
    log = spark.createDataFrame([(n, k, t, v, r) for t, n, k, v, r in vote.log], "node long, tracker string, t long, votes long, resources long")
    assert gates.audit(log, 4).count() == 0
    assert vote.verdict.all()


def test_gate_policies():
    assert gated(4).verdict.all()
    assert not gated(61).verdict.any() and not [x for x in gated(61).log]
    # As printed, acceptance ends with growth.
    assert not gated(4, output="conjunction").verdict.any()
    assert gated(4, scope="sequential").messages >= gated(4).messages
    shared = gated(4, shared=True)
    assert len(shared.log) <= len(gated(4).log)


# ---- sealed ----


PROTOCOLS = [{"gate": False}, {"gate": True}, {"gate": True, "mask": True, "inner": 1}, {"gate": True, "scope": "sequential", "memory": "every_query", "feed": False}, {"gate": True, "shared": True, "output": "conjunction", "quiet": False}]


def driven(vote, size, steps=24):
    """Votes that change twice; (transcript, verdicts at each look)."""
    vote.join(np.arange(size) > 0)
    seen, rng = [], np.random.default_rng(1)
    yes, votes = rng.integers(2, 6, size), np.full(size, 5)
    for t in range(steps):
        vote.step(t, yes + (t > 3) * 2 - (t > 9) * (np.arange(size) % 2), votes + 3 * (t > 3))
        if t % 4 == 3:
            seen.append(np.asarray(vote.decide(t)).tolist())
    return sorted(vote.transcript), seen


@pytest.mark.parametrize("options", PROTOCOLS)
def test_sealed_transcripts(options):
    """The kernel, the three roles with plain values and with ciphertexts send the same messages and decide alike."""
    tree, p = tree_arrays("random", 7, seed=4, most_delay=2), Protocol(k=2, record=True, sealed=True, **options)
    runs = [driven(SealedKernel(tree, 1, 2, p), 7), driven(SealedVote(tree, 1, 2, p, counters("ideal")), 7), driven(SealedVote(tree, 1, 2, p, counters("paillier", 600, 1)), 7)]
    assert runs[0] == runs[1] == runs[2] and len(runs[0][0]) > 12
    assert driven(Vote(tree, 1, 2, Protocol(k=2, record=True, **options)), 7) == runs[0]


@pytest.mark.parametrize("kind", ["double_count", "omit", "replay", "forge", "withhold"])
def test_attacks_on_kernel_and_roles(kind):
    tree, p = tree_arrays("dary", 9), Protocol(gate=True, k=2, quiet=False, sealed=True)
    expected = {"double_count": [("share", 2)], "omit": [("share", 2)], "replay": [("clock", 0)], "forge": [("tag", 2)], "withhold": []}[kind]
    told = []
    for vote in (SealedKernel(tree, 1, 2, p, [(9, 2, kind)]), SealedVote(tree, 1, 2, p, counters("ideal"), [(9, 2, kind)]), SealedVote(tree, 1, 2, p, counters("paillier", 600, 1), [(9, 2, kind)])):
        driven(vote, 9)
        told.append([(a.kind, a.accused) for a in vote.alerts])
        assert vote.halted == bool(told[-1]) and all(a.step >= 9 for a in vote.alerts)
    # Two messages in a row may carry one stamp, and then the older shows nothing.
    assert told[0] == told[1] == told[2] and (told[0] == expected or kind == "replay" and not told[0])


def test_roles_hold_no_more_than_they_need():
    roles = counters("paillier", 256, 1)
    assert not hasattr(roles.broker, "seal") and not hasattr(roles.broker, "opened") and not hasattr(roles.accountant, "opened")


def test_links_that_come_and_go():
    """Shares still sum to one when a neighbour joins or leaves, and what it said goes with it."""
    base = tree_arrays("path", 6)
    late = np.maximum(base.src, base.dst) == 5
    p = Protocol(flood=True, sealed=True)
    vote = SealedKernel(Tree(base.src, base.dst, base.delay, np.where(late, 10, 0), 6, np.where(late, 30, 2**40)), 1, 2, p)
    vote.join(np.ones(6, bool))
    yes, votes, known = np.array([1, 1, 1, 1, 1, 90]), np.full(6, 100), []
    for t in range(45):
        vote.step(t, yes, votes)
        vote.decide(t)
        known.append(int(vote.totals()[0, 2]))
    assert not vote.alerts and known[9] == 5 and max(known[10:30]) == 6 and known[-1] == 5


def test_blinded_signs():
    key_, rng = crypto.keys(256, 3), crypto.source(4)
    mod = key_.encryption.modulus
    for x in (0, 1, -1, 10**6, -(10**6), 2**60):
        assert {sign_of(mod, key_, key_.encryption.encrypt(x, rng), rng) for _ in range(6)} == {x >= 0}


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(-(2**30), 2**30), min_size=1, max_size=8), st.lists(st.integers(-(2**30), 2**30), min_size=8, max_size=8))
def test_lanes(a, b):
    b = b[: len(a)]
    assert crypto.unpacked(crypto.packed(a, 48) + crypto.packed(b, 48), len(a), 48) == [x + y for x, y in zip(a, b, strict=True)]


def test_encryption():
    key, rng = crypto.keys(256, 3), crypto.source(4)
    enc, mod = key.encryption, key.encryption.modulus
    for x, y in ((5, 7), (-5, 7), (0, -1), (2**60, -(2**61))):
        a, b = enc.encrypt(x, rng), enc.encrypt(y, rng)
        assert key.decrypt(mod.add(a, b)) == x + y and key.decrypt(mod.sub(a, b)) == x - y and key.decrypt(mod.times(a, -3)) == -3 * x
        again = mod.rerandomised(a, rng)
        assert again != a and key.decrypt(again) == x and enc.encrypt(x, rng) != a
    with pytest.raises(ValueError):
        crypto.checked_layout(6, 48, 256)


@pytest.mark.parametrize("degree", range(1, 5))
def test_only_the_full_set_of_shares_passes(spark, degree):
    edges = spark.createDataFrame([(0, v) for v in range(1, degree + 1)], "src long, dst long")
    shares = [r.share for r in crypto.issue_shares(edges).collect()]
    for times in itertools.product(range(3), repeat=degree + 1):
        right = sum(t * s for t, s in zip(times, shares, strict=True)) % 1_000_003 == 1
        assert right == all(t == 1 for t in times)


# ---- trusted party ----


@settings(max_examples=80, deadline=None)
@given(st.integers(0, 10_000))
def test_trusted_party_against_all_subsets(seed):
    rng = random.Random(seed)
    asked, k = [], rng.randint(1, 4)
    for _ in range(7):
        group = frozenset(rng.sample(range(9), rng.randint(0, 9)))
        yes = gates.answers(group, asked, k)
        assert yes == gates.answers_by_subsets(group, asked, k)
        if yes:
            asked.append(group)


def test_trusted_party_edges(spark):
    base = list(range(20))
    rows = [(1, 1, base[:2]), (1, 2, base[:5]), (1, 3, base[:5]), (1, 4, base[:7]), (1, 5, base[10:15]), (1, 6, [*base[:5], *base[10:15]]), (1, 7, [*base[:5], *base[10:18]])]
    requests = spark.createDataFrame(rows, "participant long, t long, members array<long>")
    inputs = spark.createDataFrame([(m, 0, 1) for m in base] + [(0, 2, 100), (0, 9, 999)], "member long, t long, value long")
    got = {r.t: (r.answered, r.value) for r in gates.k_ttp(requests, inputs, 3).collect()}
    assert got == {1: (False, None), 2: (True, 104), 3: (False, None), 4: (False, None), 5: (True, 5), 6: (False, None), 7: (True, 112)}


# ---- miners ----


def test_miners_reach_the_truth(spark):
    """Plain, gated and sealed runs side by side, the sealed one by the kernel and by roles of their own."""
    rng = random.Random(5)
    rows = [sorted({"a", *rng.sample("bcdef", rng.randint(0, 2))} if rng.random() < 0.85 else {"f"}) for _ in range(400)]
    members = spark.createDataFrame([(i % 6, i, r, "x") for i, r in enumerate(rows)], "resource long, tid long, items array<string>, rule_id string")
    t = rules.Thresholds(3, 5, 3, 5)
    sealed = Protocol(gate=True, k=1, inner=1, mask=True, sealed=True)
    protocols = {"plain": Protocol(), "gated": Protocol(gate=True, k=1), "sealed": sealed}
    edges = partitioning.tree(spark, "dary", 6)
    history, known = mine(members, edges, Config(t, protocols=protocols, scan_steps=4))
    truth = rules.closure(members.select("items"), t)[0]
    want = {(u, r.rule_id) for u in range(6) for r in truth.collect()}
    got = [(r.run, r.resource, r.rule_id) for r in solution_at(history).collect()]
    assert {(u, r) for run, u, r in got if run == "plain"} == want and all({(u, r) for n, u, r in got if n == run} for run in ("gated", "sealed"))
    last = metrics.curve(metrics.recall_precision(history, truth, members.select("resource").distinct())).where("run = 'plain'").orderBy(F.desc("step")).first()
    assert last.recall == last.precision == 1.0
    assert metrics.cost_log(history).where("messages > 0").count() > 0 and history.where("alert IS NOT NULL").count() == 0


def test_miner_by_roles_equals_the_kernel(spark):
    rows = [(i % 3, i, ["a", "b"] if i % 5 else ["c"]) for i in range(60)]
    members = spark.createDataFrame([*rows, (None, 99, ["a"])], "resource long, tid long, items array<string>")
    t, sealed = rules.Thresholds(1, 2, 1, 2), Protocol(gate=True, k=1, inner=1, sealed=True)
    found = []
    for crypto_ in (None, "paillier"):
        history, _ = mine(members, partitioning.tree(spark, "path", 3), Config(t, sealed, scan_steps=2, most_steps=30, crypto=crypto_, bits=512))
        found.append(sorted((r.step, r.rule_id, tuple(r.accepted), tuple(r.known), r.messages) for r in history.collect()))
    assert found[0] == found[1] and any(x[2] for x in found[0])


def test_reader_counts_each_slot_once_after_birth():
    reader = Reader(4, 0.5)
    reader.total = 6
    seen = [reader.read(t) for t in range(20)]
    assert [s for s, _ in seen[:10]] == [0, 1, 2, 3, 4, 5, 0, 1, 2, 3]
    for born in range(8):
        read = [s for t, (s, before) in enumerate(seen) if t >= born > before]
        assert sorted(read) == list(range(6))
    assert reader.oldest(19) == 14


def test_reports_halt_a_miner(spark):
    rows = [(i % 3, i, ["a"]) for i in range(30)]
    members = spark.createDataFrame(rows, "resource long, tid long, items array<string>")
    config = Config(rules.Thresholds(1, 2, 1, 2), Protocol(gate=True, k=1, sealed=True), scan_steps=6, most_steps=60, attacks=((3, 1, "omit"),))
    history, _ = mine(members, partitioning.tree(spark, "path", 3), config)
    alerts = metrics.alerts_of(history)
    assert {(r.kind, r.accused) for r in alerts.collect()} == {("share", 1)} and history.agg(F.max("step")).first()[0] <= 10
    found = metrics.detection(alerts, spark.createDataFrame([(3, 1, "omit")], "step long, resource long, kind string")).first()
    assert 0 <= found.delay <= 2 and found.false_alerts == 0


def test_baselines(spark):
    rng = random.Random(1)
    sets = small_sets(spark, [sorted({rng.choice("ab") for _ in range(2)}) for _ in range(3000)])
    true = {r.itemset: r.support for r in support.support(sets, spark.createDataFrame([(["a"],), (["a", "b"],)], "items array<string>")).collect()}
    told = {r["item"]: r for r in baselines.perturbed_support(sets, ["a", "b"], 8, 10).collect()}
    assert abs(told["a"].estimate - true["a"]) < 5 * told["a"].stderr
    pair = baselines.perturbed_pairs(sets, [("a", "b")], 8, 10).first()
    assert abs(pair.estimate - true["a,b"]) < 300


def test_tree_sum_and_secure_sum(spark):
    values = spark.createDataFrame([(i, i * i) for i in range(9)] + [(3, 5), (None, 7)], "resource long, value long")
    total = sum(i * i for i in range(9)) + 5
    for kind in ("path", "star", "dary"):
        assert baselines.tree_sum(partitioning.tree(spark, kind, 9), values).first().total == total
    assert {r.total for r in baselines.secure_sum(values).collect()} == {total}
    with pytest.raises(ValueError):
        baselines.secure_sum(values, most=8)


def test_steps_grow_with_k_and_not_with_size(spark):
    runs = experiments.single_votes(spark, SMALL, [{"resources": u, "significance": 0.1, "k": k, "seed": 1} for u, k in ((100, 5), (400, 5), (100, 1), (100, 50))], slots=10).toPandas()
    by = {(r.resources, r.k): r.steps for r in runs.itertuples()}
    assert by[400, 5] <= by[100, 5] + 10 and by[100, 1] <= by[100, 5] <= by[100, 50]


# ---- trees, sources, streams ----


@pytest.mark.parametrize("kind", ["path", "star", "dary", "random"])
@pytest.mark.parametrize("size", [1, 2, 25])
def test_trees_are_trees(spark, kind, size):
    edges = [(r.src, r.dst) for r in partitioning.tree(spark, kind, size).collect()]
    assert len(edges) == 2 * (size - 1) and {(b, a) for a, b in edges} == set(edges)
    seen, rim = {0}, {0}
    while rim:
        rim = {b for a, b in edges if a in rim} - seen
        seen |= rim
    assert len(seen) == size


def test_transactions_from_files(spark, tmp_path):
    (tmp_path / "a.txt").write_text("x y x\n\nz\n")
    assert sorted(r["item"] for r in baskets.read_transactions(spark, str(tmp_path / "a.txt")).collect()) == ["x", "y", "z"]
    (tmp_path / "a.csv").write_text("x,y\n")
    assert baskets.read_transactions(spark, str(tmp_path / "a.csv"), "csv").count() == 2
    (tmp_path / "a.json").write_text('{"tid": 1, "items": ["x", null, "x"]}\n')
    assert baskets.read_transactions(spark, str(tmp_path / "a.json"), "json").count() == 1


def test_generator_repeats(spark):
    a, b = (baskets.generated(spark, 5, 2, 300, seed=3).repartition(n).collect() for n in (1, 5))
    assert sorted(a) == sorted(b) and 3 < len(a) / 300 < 7


def test_late_events_are_dropped_and_restart_goes_on(spark, tmp_path):
    schema = "event_id long, ts timestamp, user_id long, event_type string"
    day = lambda n: (pd.Timestamp("2024-01-01") + pd.Timedelta(days=n)).to_pydatetime()
    parts = [[(1, day(0), 1, "view"), (2, day(1), 2, "view")], [(3, day(9), 3, "view")], [(4, day(0), 4, "view"), (5, day(9), 5, "view")], [(6, day(20), 1, "view")]]

    def run(upto):
        for i, rows in enumerate(parts[:upto]):
            if not (tmp_path / f"in/{i}").exists():
                spark.createDataFrame(rows, schema).coalesce(1).write.parquet(str(tmp_path / f"in/{i}"))
        stream = spark.readStream.schema(schema).option("recursiveFileLookup", True).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
        counted = stream.withWatermark("ts", "2 days").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
        counted.select("w.start", "n").writeStream.outputMode("append").option("checkpointLocation", str(tmp_path / "state")).format("parquet").option("path", str(tmp_path / "out")).trigger(availableNow=True).start().awaitTermination()
        return {r.start.day: r.n for r in spark.read.parquet(str(tmp_path / "out")).collect()}

    run(2)
    assert run(4) == {1: 1, 2: 1, 10: 2}


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_tree_of_kernel_links_back():
    tree = Tree(np.array([0, 1, 1, 2]), np.array([1, 0, 2, 1]), np.ones(4, int), np.zeros(4, int), 3)
    assert (tree.src[tree.back] == tree.dst).all() and (tree.dst[tree.back] == tree.src).all()


def test_sealed_votes_run_by_rule(spark):
    votes = spark.createDataFrame([(u, f"r{r}", 3, 4, 1, 2) for r in range(2) for u in range(5)], "resource long, rule_id string, yes long, votes long, lam_num long, lam_den long")
    ran = sealed_votes(partitioning.tree(spark, "path", 5), votes, Protocol(gate=True, k=2))
    assert ran.where("verdict").count() == 10 and ran.where("kind IS NOT NULL").count() == 0


def test_ideal_party_over_all_days(spark):
    """Every day's request is judged, and as going through all subsets does."""
    events = spark.read.parquet(f"{SMALL}/events.parquet").select((F.col("user_id") % 3).alias("p"), F.unix_date(F.to_date("ts")).cast("long").alias("t")).distinct()
    got = sorted((r.participant, r.t) for r in catalogue.QUERIES["k_ttp_general"](spark, SMALL).collect())
    assert got == sorted((r.p, r.t) for r in events.collect()) and max(t for _, t in got) > 10
    rng = np.random.default_rng(4)
    seen = set()
    for _ in range(300):
        asked = [frozenset(rng.choice(9, rng.integers(1, 6), replace=False).tolist()) for _ in range(6)]
        group, k = frozenset(rng.choice(9, 5, replace=False).tolist()), int(rng.integers(1, 5))
        seen.add(gates.answers(group, asked, k))
        assert gates.answers(group, asked, k) == gates.answers_by_subsets(group, asked, k)
    assert seen == {True, False}
    many = [frozenset(rng.choice(400, 200, replace=False).tolist()) for _ in range(40)]
    assert gates.answers(frozenset(range(300)), many, 3)


def test_deep_trees_are_gone_through(spark):
    edges = partitioning.spanning_tree(partitioning.tree(spark, "path", 68).select("src", "dst"))
    assert edges.count() == 2 * 67
    with pytest.raises(RuntimeError):
        partitioning.spanning_tree(partitioning.tree(spark, "path", 9).select("src", "dst"), most_rounds=3)
    votes = spark.range(500).select(F.col("id").alias("resource"), F.lit("r").alias("rule_id"), F.when(F.col("id") == 499, 2000).otherwise(0).cast("long").alias("yes"), F.when(F.col("id") == 499, 2000).otherwise(2).cast("long").alias("votes"), F.lit(1).cast("long").alias("lam_num"), F.lit(2).cast("long").alias("lam_den"))
    told = kernel_votes(partitioning.tree(spark, "path", 500), votes).collect()
    assert all(r.verdict for r in told) and told[0].steps > 400
    few = votes.where("resource < 9")
    with pytest.raises(RuntimeError):
        tree_vote(partitioning.tree(spark, "path", 9), few, most_steps=1)
