"""Queries over baskets, rules, votes, gates, baselines and streams, each beside the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrules.functions.columns import dealt, itemset_id, surplus
from gridrules.functions.tables import register_tables
from gridrules.operators import baselines, crypto, gates, metrics, partitioning, rules, support
from gridrules.operators.miner import Config, mine, solution_at
from gridrules.operators.runs import kernel_votes, sealed_votes, transcripts
from gridrules.operators.vote import Protocol, link_state, node_surplus, node_totals, spoken, tree_vote
from gridrules.plans import experiments
from gridrules.runtime import written
from gridrules.sources import baskets
from gridrules.streaming import events as streams

DAYS = "date_diff('day', DATE '1970-01-01', CAST(ts AS DATE))"

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def day() -> Column:
    """Days since 1970, so that months don't mix."""
    return F.datediff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date")).cast("long")


def query(sql: str | None = None):
    """Registers a function of (session, folder) under its name, with the SQL that gives the same rows."""

    def keep(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return keep


# ---- pieces of SQL ----------------------------------------------------------------------------------------

TIDS = "tids AS (SELECT DISTINCT l_orderkey AS tid FROM lineitem)"
BRAND = "tx AS (SELECT DISTINCT l_orderkey AS tid, 'b:' || p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_brand IS NOT NULL)"
MIXED = """tx AS (
  SELECT l_orderkey AS tid, 'b:' || p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_brand IS NOT NULL
  UNION SELECT l_orderkey, 't:' || p_type FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_type IS NOT NULL
  UNION SELECT l_orderkey, 'r:' || l_returnflag FROM lineitem WHERE l_returnflag IS NOT NULL
  UNION SELECT o_orderkey, 's:' || o_orderstatus FROM orders JOIN tids ON o_orderkey = tid WHERE o_orderstatus IS NOT NULL
  UNION SELECT o_orderkey, 'p:' || o_orderpriority FROM orders JOIN tids ON o_orderkey = tid WHERE o_orderpriority IS NOT NULL
)"""
NATION = "held AS (SELECT o_orderkey AS tid, CAST(c_nationkey AS BIGINT) AS resource FROM orders JOIN customer ON o_custkey = c_custkey JOIN tids ON o_orderkey = tid)"


def hashed(x: str, groups: str | int, a: int = 1103515245, b: int = 12345) -> str:
    return f"((({a} * ({x} % 2147483647) + {b}) % 2147483647) % {groups})"


def frequent_sql(num: int, den: int, levels: int) -> str:
    """f1, f2, ...: (items, s) of each size, by joining the long form with itself."""
    out = [f"n AS (SELECT count(*) AS n FROM tids), f1 AS (SELECT [item] AS items, count(*) AS s FROM tx, n GROUP BY item, n HAVING count(*) * {den} >= {num} * n)"]
    for k in range(2, levels + 1):
        aliases = [f"t{i}" for i in range(k)]
        joins = " ".join(f"JOIN tx {a} ON {a}.tid = t0.tid AND {a}.item > {b}.item" for a, b in zip(aliases[1:], aliases[:-1], strict=True))
        keys = ", ".join(f"{a}.item" for a in aliases)
        only = " AND ".join(f"[{a}.item] IN (SELECT items FROM f1)" for a in aliases)
        out.append(f"f{k} AS (SELECT [{keys}] AS items, count(*) AS s FROM tx t0 {joins} CROSS JOIN n WHERE {only} GROUP BY {keys}, n HAVING count(*) * {den} >= {num} * n)")
    out.append("f AS (" + " UNION ALL ".join(f"SELECT * FROM f{k}" for k in range(1, levels + 1)) + ")")
    return ", ".join(out)


T_MIXED = rules.Thresholds(3, 10, 3, 5)
T_BRAND = rules.Thresholds(1, 10, 3, 20)
T_CLEAR = rules.Thresholds(1, 10, 1, 4)
MIXED_F = f"WITH {TIDS}, {MIXED}, {frequent_sql(3, 10, 4)}"
BRAND_F = f"WITH {TIDS}, {BRAND}, {frequent_sql(1, 10, 2)}"
# The closure has a closed form: confident rules whose every right item is frequent together with the left side.
CLOSURE = """, sets AS (SELECT tid, list(item) AS items FROM tx GROUP BY tid),
ends AS (SELECT list_filter(items, lambda x: x <> i) AS lhs, i FROM (SELECT items, unnest(items) AS i FROM f)),
sides AS (SELECT lhs, list(i ORDER BY i) AS can FROM ends GROUP BY lhs),
wanted AS (
  SELECT lhs, list_filter(can, lambda x, k: (m >> (k - 1)) % 2 = 1) AS rhs
  FROM sides, LATERAL (SELECT unnest(range(1, CAST(1 << len(can) AS BIGINT))) AS m) WHERE len(can) <= 12 AND (len(lhs) > 0 OR true)
), counted AS (
  SELECT lhs, rhs, count(*) FILTER (list_has_all(items, lhs)) AS part, count(*) FILTER (list_has_all(items, lhs) AND list_has_all(items, rhs)) AS whole
  FROM wanted, sets WHERE len(rhs) <= 4 GROUP BY lhs, rhs
)"""


def shown_sql(lhs: str, rhs: str, kind: str) -> str:
    return f"array_to_string({lhs}, ',') AS lhs, array_to_string({rhs}, ',') AS rhs, {kind} AS kind"


def sets_of(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return written(baskets.as_sets(baskets.baskets(spark, sf_dir, kind), baskets.order_tids(spark, sf_dir)), "sets")


# ---- baskets ----------------------------------------------------------------------------------------------


@query(f"WITH {TIDS}, {BRAND} SELECT tid, item FROM tx")
def basket_brand(spark, sf_dir):
    return baskets.baskets(spark, sf_dir, "brand")


@query(f"WITH {TIDS}, {MIXED} SELECT tid, item FROM tx")
def basket_mixed(spark, sf_dir):
    return baskets.baskets(spark, sf_dir, "mixed")


@query(r"""WITH said AS (SELECT DISTINCT doc_id AS tid, unnest(string_split_regex(lower(text), '[^\p{L}]+')) AS word FROM documents),
top AS (SELECT word FROM said WHERE word <> '' GROUP BY word ORDER BY count(*) DESC, word LIMIT 60)
SELECT tid, 'w:' || word AS item FROM said JOIN top USING (word)""")
def basket_words(spark, sf_dir):
    return baskets.baskets(spark, sf_dir, "words")


@query("SELECT DISTINCT user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS tid, 'e:' || event_type AS item FROM events WHERE event_type IS NOT NULL")
def basket_userday(spark, sf_dir):
    return baskets.baskets(spark, sf_dir, "userday")


@query("SELECT DISTINCT conv_id AS tid, 'role:' || role AS item FROM conversations WHERE role IS NOT NULL")
def basket_turns(spark, sf_dir):
    return baskets.baskets(spark, sf_dir, "turns")


@query("SELECT DISTINCT user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS tid, 'k:' || CAST(json_extract_string(props, '$.k') AS VARCHAR) AS item FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL")
def json_items(spark, sf_dir):
    return baskets.json_items(spark, sf_dir)


@query()
def basket_generated(spark, sf_dir):
    """T5I2 itself: a transaction of the generator for every order that has lines."""
    return baskets.generated(spark, 5, 2, baskets.order_tids(spark, sf_dir))


# ---- supports and rules -----------------------------------------------------------------------------------


@query(f"WITH {TIDS}, {BRAND} SELECT item, count(*) AS support, (SELECT count(*) FROM tids) AS total FROM tx GROUP BY item")
def item_support(spark, sf_dir):
    sets = sets_of(spark, sf_dir, "brand")
    singles = sets.select(F.explode("items").alias("i")).distinct().select(F.array("i").alias("items"))
    return support.frequency(sets, singles).withColumnRenamed("itemset", "item")


@query(f"WITH {TIDS}, {BRAND} SELECT a.item AS a, b.item AS b, count(*) AS support FROM tx a JOIN tx b ON a.tid = b.tid AND a.item < b.item GROUP BY 1, 2")
def pair_support(spark, sf_dir):
    tx = baskets.baskets(spark, sf_dir, "brand")
    sets = baskets.as_sets(tx)
    # Pairs within one transaction's few items, weighted by equal sets.
    weighted = support.compressed(sets, [])
    a = weighted.select("items", "weight", F.posexplode("items").alias("p", "a"))
    pairs = a.select("weight", "a", F.explode(F.expr("slice(items, p + 2, size(items))")).alias("b"))
    return pairs.groupBy("a", "b").agg(F.sum("weight").alias("support"))


@query(f"WITH {TIDS}, {BRAND}, held AS (SELECT o_orderkey AS tid, n_nationkey AS nation, n_regionkey AS region FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey), r AS (SELECT * FROM tx JOIN held USING (tid)) SELECT region, nation, item, count(*) AS support FROM r GROUP BY ROLLUP (region, nation), item")
def rollup_support(spark, sf_dir):
    orders, customer, nation = (baskets.load(spark, sf_dir, t) for t in ("orders", "customer", "nation"))
    held = orders.join(customer, orders["o_custkey"] == customer["c_custkey"]).join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    held = held.select(F.col("o_orderkey").alias("tid"), F.col("n_nationkey").alias("nation"), F.col("n_regionkey").alias("region"))
    base = baskets.baskets(spark, sf_dir, "brand").join(held, "tid").groupBy("region", "nation", "item").agg(F.count("*").alias("n"))
    rolled = base.withColumn("level", F.explode(F.array(F.lit(0), F.lit(1), F.lit(2))))
    keep = lambda c, least: F.when(F.col("level") >= least, F.col(c)).alias(c)
    return rolled.groupBy("level", keep("region", 1), keep("nation", 2), "item").agg(F.sum("n").alias("support")).drop("level")


@query(f"{MIXED_F} SELECT array_to_string(items, ',') AS itemset, CAST(len(items) AS INTEGER) AS size, s AS support FROM f")
def frequent_itemsets(spark, sf_dir):
    found = support.frequent_itemsets(sets_of(spark, sf_dir, "mixed"), 3, 10)
    return found.select(itemset_id(F.col("items")).alias("itemset"), F.size("items").alias("size"), "support")


@query(f"""{MIXED_F}, sides AS (
  SELECT list_filter(items, lambda x, k: (m >> (k - 1)) % 2 = 1) AS lhs, list_filter(items, lambda x, k: (m >> (k - 1)) % 2 = 0) AS rhs, s
  FROM f, LATERAL (SELECT unnest(range(1, CAST((1 << len(items)) - 1 AS BIGINT))) AS m) WHERE len(items) > 1)
SELECT {shown_sql("lhs", "rhs", "'C'")} FROM sides JOIN f p ON p.items = lhs WHERE sides.s * 5 >= p.s * 3""")
def rules_joint(spark, sf_dir):
    return rules.shown(rules.truth_rules(sets_of(spark, sf_dir, "mixed"), T_MIXED, "joint"))


@query(f"""{BRAND_F}, sets AS (SELECT tid, list(item) AS items FROM tx GROUP BY tid)
SELECT {shown_sql("a.items", "b.items", "'C'")} FROM f a JOIN f b ON NOT list_has_any(a.items, b.items)
WHERE (SELECT count(*) FROM sets x WHERE list_has_all(x.items, a.items) AND list_has_all(x.items, b.items)) * 20 >= a.s * 3""")
def rules_literal(spark, sf_dir):
    return rules.shown(rules.truth_rules(sets_of(spark, sf_dir, "brand"), T_BRAND, "literal"))


def closure_rows(frequent: str, num: int, den: int) -> str:
    """(lhs, rhs, kind, yes, votes) of the closure over ``frequent``, a WITH clause up to f, at the confidence num / den."""
    voters = "CASE WHEN len(lhs) = 0 THEN (SELECT n FROM n) ELSE part END"
    return f"""{frequent}{CLOSURE} SELECT {shown_sql("[]::VARCHAR[]", "items", "'F'")}, CAST(s AS BIGINT) AS yes, (SELECT n FROM n) AS votes FROM f
UNION ALL SELECT {shown_sql("lhs", "rhs", "'C'")}, whole, {voters} AS votes FROM counted WHERE whole * {den} >= {num} * {voters}"""


CLOSURE_ROWS = closure_rows(MIXED_F, 3, 5)


@query(f"SELECT lhs, rhs, kind FROM ({CLOSURE_ROWS})")
def rules_closure(spark, sf_dir):
    return rules.shown(rules.closure(sets_of(spark, sf_dir, "mixed"), T_MIXED)[0])


@query(f"SELECT lhs, rhs, yes, votes, yes / votes AS confidence FROM ({CLOSURE_ROWS}) WHERE kind = 'C'")
def rule_confidence(spark, sf_dir):
    found = rules.closure(sets_of(spark, sf_dir, "mixed"), T_MIXED)[0].where("kind = 'C'")
    return found.select(itemset_id(F.col("lhs")).alias("lhs"), itemset_id(F.col("rhs")).alias("rhs"), "yes", "votes", (F.col("yes") / F.col("votes")).alias("confidence"))


@query(f"WITH {TIDS}, {BRAND} SELECT item, count(*) AS yes, any_value(n) AS votes, (10 * count(*)) / any_value(n) - 1 AS significance FROM tx, (SELECT count(*) AS n FROM tids) GROUP BY item")
def rule_significance(spark, sf_dir):
    votes = experiments.item_votes(spark, sf_dir, 1, 10)
    found = support.significance(votes, votes.select("rule_id", "lam_num", "lam_den").distinct())
    return found.select(F.regexp_extract("rule_id", "^=>(.*)#F$", 1).alias("item"), "yes", "votes", "significance")


@query(f"WITH {TIDS}, {BRAND} SELECT DISTINCT '' AS lhs, item AS rhs, 'F' AS kind FROM tx")
def seed_candidates(spark, sf_dir):
    return rules.shown(rules.seed(baskets.baskets(spark, sf_dir, "brand").select("item").distinct(), T_BRAND))


@query(f"{MIXED_F}, ends AS (SELECT items, unnest(items) AS i FROM f) SELECT DISTINCT {shown_sql('list_filter(items, lambda x: x <> i)', '[i]', chr(39) + 'C' + chr(39))} FROM ends")
def split_candidates(spark, sf_dir):
    found = support.frequent_itemsets(sets_of(spark, sf_dir, "mixed"), 3, 10).select(rules.empty_set().alias("lhs"), F.col("items").alias("rhs"), F.lit("F").alias("kind"))
    return rules.shown(rules.split(found, T_MIXED))


@query(f"""{MIXED_F} SELECT {shown_sql("[]::VARCHAR[]", "list_append(a.items, b.items[-1])", "'F'")} FROM f2 a JOIN f2 b ON a.items[1] = b.items[1] AND a.items[2] < b.items[2]
WHERE [a.items[2], b.items[2]] IN (SELECT items FROM f2)""")
def widen_candidates(spark, sf_dir):
    level = support.frequent_itemsets(sets_of(spark, sf_dir, "mixed"), 3, 10, most=2).where(F.size("items") == 2)
    return rules.shown(rules.widen(level.select(rules.empty_set().alias("lhs"), F.col("items").alias("rhs"), F.lit("F").alias("kind")), T_MIXED))


@query(f"{MIXED_F} SELECT array_to_string(items, ',') AS itemset, s AS support FROM f ORDER BY s DESC, itemset LIMIT 10")
def topk_significant(spark, sf_dir):
    found = support.frequent_itemsets(sets_of(spark, sf_dir, "mixed"), 3, 10).select(itemset_id(F.col("items")).alias("itemset"), "support")
    return found.orderBy(F.desc("support"), "itemset").limit(10)


@query(f"""WITH {TIDS}, {BRAND}, {NATION}, local AS (SELECT resource, item, count(*) AS s FROM tx JOIN held USING (tid) GROUP BY 1, 2),
size AS (SELECT resource, count(*) AS n FROM held GROUP BY 1), claimed AS (SELECT resource, item, s * 100 >= 15 * n AS says FROM local JOIN size USING (resource)),
truth AS (SELECT item FROM tx GROUP BY item HAVING count(*) * 100 >= 15 * (SELECT count(*) FROM tids))
SELECT resource, count(*) FILTER (says AND item IN (SELECT item FROM truth)) AS hits, count(*) FILTER (says AND item NOT IN (SELECT item FROM truth)) AS false_yes,
  (SELECT count(*) FROM truth) - count(*) FILTER (says AND item IN (SELECT item FROM truth)) AS missing FROM claimed GROUP BY resource""")
def set_ops_solution(spark, sf_dir):
    """Local answers of a near-tied threshold against the truth, by set operations."""
    votes = written(experiments.item_votes(spark, sf_dir, 15, 100), "votes")
    asked = votes.select("rule_id", "lam_num", "lam_den").distinct()
    local = support.accepted(votes.select("resource", "rule_id", "yes", "votes"), asked).select("resource", "rule_id")
    truth = support.accepted(votes.groupBy("rule_id").agg(F.sum("yes").alias("yes"), F.sum("votes").alias("votes")), asked).select("rule_id")
    resources = votes.select("resource").distinct()
    should = resources.crossJoin(truth)  # resources times true rules
    tally = lambda df, name: df.groupBy("resource").agg(F.count("*").alias(name))
    parts = [tally(local.intersect(should), "hits"), tally(local.exceptAll(should), "false_yes"), tally(should.exceptAll(local), "missing")]
    out = resources
    for p in parts:
        out = out.join(p, "resource", "left")
    return out.fillna(0)


# ---- partitions and trees ---------------------------------------------------------------------------------


@query(f"WITH {TIDS}, {NATION} SELECT tid, resource FROM held")
def partition_natural(spark, sf_dir):
    return partitioning.by_nation(spark, sf_dir).join(baskets.order_tids(spark, sf_dir), "tid", "left_semi")


@query(f"WITH {TIDS} SELECT tid, {hashed('tid', 25)} AS resource FROM tids")
def partition_hashed(spark, sf_dir):
    return partitioning.by_hash(baskets.order_tids(spark, sf_dir), 25)


@query(f"WITH {TIDS} SELECT tid, CAST(j AS INTEGER) AS copy, (((1103515245 + 7919 * j) * (tid % 2147483647) + 12345 + 104729 * j) % 2147483647) % 100 AS resource FROM tids, range(0, 3) r(j)")
def partition_sampled(spark, sf_dir):
    return partitioning.sampled(baskets.order_tids(spark, sf_dir), 100, 3)


def tree_over_sql(parent: str) -> str:
    """The tree over all customers, numbered ``c`` from 0 by their keys."""
    return f"""WITH n AS (SELECT c_custkey AS node, row_number() OVER (ORDER BY c_custkey) - 1 AS c FROM (SELECT DISTINCT c_custkey FROM customer WHERE c_custkey IS NOT NULL)),
p AS (SELECT a.node AS child, n.node AS parent FROM (SELECT node, CAST({parent} AS BIGINT) AS above FROM n WHERE c > 0) a JOIN n ON n.c = above)
SELECT child AS src, parent AS dst, 1 AS delay, 0 AS since_step FROM p UNION ALL SELECT parent, child, 1, 0 FROM p"""


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baskets.load(spark, sf_dir, "customer").select("c_custkey")


for _name, _kind, _parent in (("tree_star", "star", "0"), ("tree_path", "path", "c - 1"), ("tree_dary", "dary", "(c - 1) // 2"), ("tree_random", "random", f"{hashed('c', 2147483647)} % c")):
    QUERIES[_name] = lambda spark, sf_dir, kind=_kind: partitioning.tree_over(customers(spark, sf_dir), kind)
    SQL[_name] = tree_over_sql(_parent)


@query(f"""WITH RECURSIVE d AS (SELECT c AS child, CASE WHEN c = 1 THEN 0 ELSE {hashed('c', 2147483647)} % greatest(1, 2 * (c - 1)) END AS r FROM range(1, 100) t(c)),
way AS (SELECT child, CASE WHEN child = 1 THEN 0 ELSE r // 2 + 1 END AS target, child = 1 OR r % 2 = 0 AS done FROM d
  UNION ALL SELECT way.child, CASE WHEN d.child = 1 THEN 0 ELSE d.r // 2 + 1 END, d.child = 1 OR d.r % 2 = 0 FROM way JOIN d ON way.target = d.child WHERE NOT way.done),
p AS (SELECT child, target AS parent FROM way WHERE done)
SELECT child AS src, CAST(parent AS BIGINT) AS dst, 1 AS delay, 0 AS since_step FROM p UNION ALL SELECT parent, child, 1, 0 FROM p""")
def tree_preferential(spark, sf_dir):
    return partitioning.preferential_tree(spark, 100)


@query("WITH p AS (SELECT c AS child, CAST((c - 1) // 2 AS BIGINT) AS parent FROM range(1, 100) r(c)) SELECT child AS src, parent AS dst, 1 AS delay, 0 AS since_step FROM p UNION ALL SELECT parent, child, 1, 0 FROM p")
def tree_spanning(spark, sf_dir):
    """Breadth first over a binary tree with some longer links added; the tree comes back."""
    graph = partitioning.tree(spark, "dary", 100).select("src", "dst").unionByName(spark.range(50, 98).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")))
    return partitioning.spanning_tree(graph.where("abs(src - dst) > 1 or src < 50 or dst < 50"))


# ---- votes ------------------------------------------------------------------------------------------------



def verdicts_sql(tx: str, num: int, den: int) -> str:
    """What every nation must find of every single item."""
    return f"""WITH {TIDS}, {tx}, {NATION} SELECT resource, '=>' || item || '#F' AS rule_id, yes * {den} >= {num} * (SELECT count(*) FROM tids) AS verdict
FROM (SELECT DISTINCT resource FROM held) CROSS JOIN (SELECT item, count(*) AS yes FROM tx GROUP BY item)"""


#: Items of mixed baskets are far from two fifths at every size of the tables, so what a gate holds back decides nothing.
CLEAR_VERDICTS = verdicts_sql(MIXED, 2, 5)
LOCAL = f"""WITH {TIDS}, {BRAND}, {NATION}, size AS (SELECT resource, count(*) AS votes FROM held GROUP BY 1), items AS (SELECT DISTINCT item FROM tx),
yes AS (SELECT resource, item, count(*) AS yes FROM tx JOIN held USING (tid) GROUP BY 1, 2),
own AS (SELECT resource, '=>' || item || '#F' AS rule_id, CAST(coalesce(yes, 0) AS BIGINT) AS yes, votes FROM size CROSS JOIN items LEFT JOIN yes USING (resource, item)),
total AS (SELECT rule_id, sum(yes) * 10 >= sum(votes) AS verdict FROM own GROUP BY 1)"""
VERDICTS = f"{LOCAL} SELECT resource, rule_id, verdict FROM (SELECT DISTINCT resource FROM own) CROSS JOIN total"


@query(f"{LOCAL} SELECT resource, rule_id, yes, votes FROM own")
def local_votes_freq(spark, sf_dir):
    return experiments.item_votes(spark, sf_dir, 1, 10).select("resource", "rule_id", "yes", "votes")


@query(f"""WITH {TIDS}, {BRAND}, {NATION}, items AS (SELECT DISTINCT item FROM tx), p AS (SELECT a.item AS a, b.item AS b FROM items a JOIN items b ON a.item <> b.item),
one AS (SELECT resource, item, count(*) AS s FROM tx JOIN held USING (tid) GROUP BY 1, 2),
two AS (SELECT resource, x.item AS a, y.item AS b, count(*) AS s FROM tx x JOIN tx y ON x.tid = y.tid AND x.item <> y.item JOIN held ON held.tid = x.tid GROUP BY 1, 2, 3)
SELECT resource, a || '=>' || b || '#C' AS rule_id, CAST(coalesce(two.s, 0) AS BIGINT) AS yes, CAST(coalesce(one.s, 0) AS BIGINT) AS votes
FROM (SELECT DISTINCT resource FROM held) CROSS JOIN p LEFT JOIN two USING (resource, a, b) LEFT JOIN one ON one.resource = held_resource(resource) AND one.item = a""".replace("LEFT JOIN one ON one.resource = held_resource(resource) AND one.item = a", "LEFT JOIN (SELECT resource, item AS a, s FROM one) one USING (resource, a)"))
def local_votes_conf(spark, sf_dir):
    held = experiments.members(spark, sf_dir)
    items = held.select(F.explode("items").alias("item")).distinct()
    pairs = items.join(items.withColumnRenamed("item", "other"), F.col("item") != F.col("other"))
    asked = rules.with_threshold(pairs.select(F.array("item").alias("lhs"), F.array("other").alias("rhs"), F.lit("C").alias("kind")), T_BRAND)
    return support.local_votes(held, asked, ["resource"])


@query(f"""WITH {TIDS}, {BRAND}, {NATION}, s AS (SELECT tid, resource, (row_number() OVER (PARTITION BY resource ORDER BY tid) - 1) // 6 AS slot FROM held),
c AS (SELECT resource, max(slot) + 1 AS cycle FROM s GROUP BY 1), read AS (SELECT tid, resource FROM s JOIN c USING (resource) WHERE ((slot - 7) % cycle + cycle) % cycle <= 13),
size AS (SELECT resource, count(*) AS votes FROM read GROUP BY 1), yes AS (SELECT resource, item, count(*) AS yes FROM tx JOIN read USING (tid) GROUP BY 1, 2)
SELECT resource, '=>' || item || '#F' AS rule_id, CAST(coalesce(yes, 0) AS BIGINT) AS yes, CAST(votes AS BIGINT) AS votes FROM size CROSS JOIN (SELECT DISTINCT item FROM tx) LEFT JOIN yes USING (resource, item)""")
def scan_votes_step(spark, sf_dir):
    """Votes at step 20 of rules born at step 7, six transactions a step, with wrap-around."""
    held = support.slots(experiments.members(spark, sf_dir), 6)
    asked = rules.seed(held.select(F.explode("items").alias("item")).distinct(), T_BRAND)
    return support.scan_votes(support.local_votes(held, asked, ["resource", "slot"]), 7, 20)


@query(f"WITH {TIDS}, {BRAND} SELECT item, count(*) AS support FROM tx WHERE {hashed('tid', 10)} <> 0 GROUP BY item")
def negated_support(spark, sf_dir):
    sets = experiments.cancelled(sets_of(spark, sf_dir, "brand"))
    singles = sets.select(F.explode("items").alias("i")).distinct().select(F.array("i").alias("items"))
    return support.support(sets, singles).where("support > 0").withColumnRenamed("itemset", "item")


@query(f"{LOCAL} SELECT resource AS src, rule_id, yes * 10 - votes AS surplus FROM own")
def node_surplus_initial(spark, sf_dir):
    votes = experiments.item_votes(spark, sf_dir, 1, 10)
    links = link_state(partitioning.tree(spark, "dary", 25), votes)
    return node_surplus(node_totals(votes, links), votes.select("rule_id", "lam_num", "lam_den").distinct()).select("src", "rule_id", F.col("surplus").cast("long").alias("surplus"))


FIRST = f"{LOCAL}, p AS (SELECT c AS child, CAST((c - 1) // 2 AS BIGINT) AS parent FROM range(1, 25) r(c)), e AS (SELECT child AS src, parent AS dst FROM p UNION ALL SELECT parent, child FROM p)"


@query(f"{FIRST} SELECT src, dst, rule_id FROM e JOIN own ON src = resource")
def speak_initial(spark, sf_dir):
    votes = experiments.item_votes(spark, sf_dir, 1, 10)
    return spoken(votes, link_state(partitioning.tree(spark, "dary", 25), votes)).select("src", "dst", "rule_id")


@query(f"{FIRST} SELECT src, dst, rule_id, yes, votes, 1 AS num FROM e JOIN own ON src = resource")
def first_round_messages(spark, sf_dir):
    votes = experiments.item_votes(spark, sf_dir, 1, 10)
    return spoken(votes, link_state(partitioning.tree(spark, "dary", 25), votes)).select("src", "dst", "rule_id", "yes", "votes", "num")


@query(VERDICTS)
def tree_vote_verdict(spark, sf_dir):
    return tree_vote(partitioning.tree(spark, "dary", 25), experiments.item_votes(spark, sf_dir, 1, 10))[0]


@query(VERDICTS)
def kernel_vote_verdict(spark, sf_dir):
    return kernel_votes(partitioning.tree(spark, "random", 25, most_delay=3), experiments.item_votes(spark, sf_dir, 1, 10)).select("resource", "rule_id", "verdict")


@query(VERDICTS)
def baseline_flood(spark, sf_dir):
    return baselines.flood_vote(partitioning.tree(spark, "dary", 25), experiments.item_votes(spark, sf_dir, 1, 10)).select("resource", "rule_id", "verdict")


def clear_votes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return experiments.item_votes(spark, sf_dir, 2, 5, kind="mixed")


@query(CLEAR_VERDICTS)
def gated_vote_verdict(spark, sf_dir):
    return kernel_votes(partitioning.tree(spark, "dary", 25), clear_votes(spark, sf_dir), Protocol(gate=True, k=3)).select("resource", "rule_id", "verdict")


@query(CLEAR_VERDICTS)
def gated_vote_as_printed(spark, sf_dir):
    """The reference's own policies but for its output rule: every query moves the gate, links ask one after the other."""
    printed = Protocol(gate=True, k=3, memory="every_query", scope="sequential", feed=False)
    return kernel_votes(partitioning.tree(spark, "dary", 25), clear_votes(spark, sf_dir), printed).select("resource", "rule_id", "verdict")


@query(CLEAR_VERDICTS)
def sealed_vote_verdict(spark, sf_dir):
    return sealed_votes(partitioning.tree(spark, "dary", 25), clear_votes(spark, sf_dir), Protocol(gate=True, k=3)).select("resource", "rule_id", "verdict")


@query(CLEAR_VERDICTS)
def sealed_vote_encrypted(spark, sf_dir):
    """The same with ciphertexts and a key far too short for real use."""
    ran = sealed_votes(partitioning.tree(spark, "dary", 25), clear_votes(spark, sf_dir), Protocol(gate=True, k=3), "paillier", 400)
    return ran.select("resource", "rule_id", "verdict")


@query(CLEAR_VERDICTS)
def sealed_kernel_verdict(spark, sf_dir):
    """The kernel with shares and clocks, delays and round trips inside the resources."""
    ran = kernel_votes(partitioning.tree(spark, "dary", 25, most_delay=3), clear_votes(spark, sf_dir), experiments.SEALED)
    return ran.select("resource", "rule_id", "verdict")


@query("SELECT true AS same")
def sealed_transcripts(spark, sf_dir):
    """Whether the kernel and the three roles, with plain values, send the same messages at the same steps for every brand."""
    edges, votes = partitioning.tree(spark, "dary", 25, most_delay=2), written(experiments.item_votes(spark, sf_dir, 1, 10), "votes")
    ways = [written(transcripts(edges, votes, experiments.SEALED, 40, crypto), "said") for crypto in (None, "ideal")]
    apart = ways[0].exceptAll(ways[1]).unionByName(ways[1].exceptAll(ways[0]))
    return apart.agg((F.count("*") == 0).alias("same"))


#: Every resource ends with the rules of the closure: frequency rules of all sizes and confidence rules.
SOLUTION = f"""SELECT resource, lhs || '=>' || rhs || '#' || kind AS rule_id FROM ({CLOSURE_ROWS})
CROSS JOIN (SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS resource FROM orders JOIN customer ON o_custkey = c_custkey JOIN (SELECT DISTINCT l_orderkey FROM lineitem) ON o_orderkey = l_orderkey)"""
USERDAY = f"""WITH tx AS (SELECT DISTINCT user_id * 100000 + {DAYS} AS tid, 'e:' || event_type AS item FROM events WHERE event_type IS NOT NULL),
tids AS (SELECT DISTINCT tid FROM tx), {frequent_sql(1, 10, 3)}"""
#: Rules of user-days are far from these thresholds at every size of the tables.
T_USERDAY = rules.Thresholds(1, 10, 3, 10)
USER_SOLUTION = f"""SELECT r AS resource, lhs || '=>' || rhs || '#' || kind AS rule_id FROM ({closure_rows(USERDAY, 3, 10)}), range(0, 25) t(r)"""


@query(SOLUTION)
def plain_miner_solution(spark, sf_dir):
    """Nations read all they have in 20 steps; the run goes on until nothing changes."""
    held = experiments.members(spark, sf_dir, "mixed")
    history, found = mine(held, partitioning.tree(spark, "dary", 25), Config(T_MIXED, scan_steps=20))
    return solution_at(history, rules=found).select("resource", "rule_id")


def user_miner(spark: SparkSession, sf_dir: str, protocol: Protocol, **options) -> DataFrame:
    """What 25 resources, each with the days of its users, accept at the end of a run.

    They have read their databases before they speak, and k is 1: a gate opens for k more resources, so what the last ones of 25
    say or read later is not looked at any more, and a leaf may stay with an early verdict. ``miner_accuracy`` shows that at k = 3;
    ``convergence_*`` has resources that read as they talk.
    """
    held = experiments.user_members(spark, sf_dir, 25)
    history, found = mine(held, partitioning.tree(spark, "dary", 25), Config(T_USERDAY, protocol, scan_steps=1, **options))
    return solution_at(history, rules=found).select("resource", "rule_id")


@query(USER_SOLUTION)
def gated_miner_solution(spark, sf_dir):
    return user_miner(spark, sf_dir, replace(experiments.PASSIVE, k=1))


@query(USER_SOLUTION)
def sealed_miner_solution(spark, sf_dir):
    """With shares, clocks, masks and checks on every sum."""
    return user_miner(spark, sf_dir, replace(experiments.SEALED, k=1))


@query(USER_SOLUTION)
def sealed_miner_roles(spark, sf_dir):
    """The same by accountants, brokers and controllers of their own."""
    return user_miner(spark, sf_dir, replace(experiments.SEALED, k=1), crypto="ideal")


# ---- gates and the trusted party --------------------------------------------------------------------------


def user_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(tracker, t, resources, votes): users and events of a type known up to each day."""
    rows = baskets.load(spark, sf_dir, "events").select(F.col("event_type").alias("tracker"), day().alias("t"), "user_id")
    first = rows.groupBy("tracker", "user_id").agg(F.min("t").alias("t")).groupBy("tracker", "t").agg(F.count("*").alias("new"))
    days = rows.groupBy("tracker", "t").agg(F.count("*").alias("events"))
    order = Window.partitionBy("tracker").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    joined = days.join(first, ["tracker", "t"], "left")
    return joined.select("tracker", "t", F.sum(F.coalesce("new", F.lit(0))).over(order).alias("resources"), F.sum("events").over(order).alias("votes"))


GROWTH = f"""r AS (SELECT event_type AS tracker, {DAYS} AS t, user_id FROM events), first AS (SELECT tracker, t, count(*) AS new FROM (SELECT tracker, user_id, min(t) AS t FROM r GROUP BY 1, 2) GROUP BY 1, 2),
days AS (SELECT tracker, t, count(*) AS events FROM r GROUP BY 1, 2),
g AS (SELECT tracker, t, CAST(sum(coalesce(new, 0)) OVER w AS BIGINT) AS resources, CAST(sum(events) OVER w AS BIGINT) AS votes FROM days LEFT JOIN first USING (tracker, t) WINDOW w AS (PARTITION BY tracker ORDER BY t))"""
FOLD = f"""WITH RECURSIVE {GROWTH}, o AS (SELECT *, row_number() OVER (PARTITION BY tracker ORDER BY t) AS i FROM g),
fold AS (SELECT tracker, t, resources, votes, i, resources >= 5 AND votes >= 5 AS answered, CASE WHEN resources >= 5 AND votes >= 5 THEN resources ELSE 0 END AS lr, CASE WHEN resources >= 5 AND votes >= 5 THEN votes ELSE 0 END AS lv FROM o WHERE i = 1
  UNION ALL SELECT o.tracker, o.t, o.resources, o.votes, o.i, o.resources - lr >= 5 AND o.votes - lv >= 5, CASE WHEN o.resources - lr >= 5 AND o.votes - lv >= 5 THEN o.resources ELSE lr END, CASE WHEN o.resources - lr >= 5 AND o.votes - lv >= 5 THEN o.votes ELSE lv END
  FROM fold JOIN o ON o.tracker = fold.tracker AND o.i = fold.i + 1)"""


@query(f"WITH {GROWTH} SELECT tracker, t, resources, votes, resources - coalesce(lag(resources) OVER w, 0) >= 5 AND votes - coalesce(lag(votes) OVER w, 0) >= 5 AS answered FROM g WINDOW w AS (PARTITION BY tracker ORDER BY t)")
def gate_every_query(spark, sf_dir):
    return gates.gate_every_query(user_growth(spark, sf_dir), 5)


@query(f"{FOLD} SELECT tracker, t, resources, votes, answered FROM fold")
def gate_answered_only(spark, sf_dir):
    return gates.gate_answered_only(user_growth(spark, sf_dir), 5)


@query(f"{FOLD} SELECT tracker AS event_type, t AS day, resources AS users, votes AS events FROM fold WHERE answered")
def gated_cube(spark, sf_dir):
    """Cumulative users and events by type, released only where the gate answers."""
    shown = gates.gate_answered_only(user_growth(spark, sf_dir), 5).where("answered")
    return shown.select(F.col("tracker").alias("event_type"), F.col("t").alias("day"), F.col("resources").alias("users"), F.col("votes").alias("events"))


def cube_growth(rows: DataFrame, cell: list, who, when) -> DataFrame:
    """(tracker, t, resources, votes): participants and rows of each cell known up to each time."""
    named = rows.select(F.concat_ws("|", *cell).alias("tracker"), when.alias("t"), who.alias("who"))
    first = named.groupBy("tracker", "who").agg(F.min("t").alias("t")).groupBy("tracker", "t").agg(F.count("who").alias("new"))
    total = named.groupBy("tracker", "t").agg(F.count("*").alias("n"))
    order = Window.partitionBy("tracker").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    joined = total.join(first, ["tracker", "t"], "left")
    return joined.select("tracker", "t", F.sum(F.coalesce("new", F.lit(0))).over(order).alias("resources"), F.sum("n").over(order).alias("votes"))


def cube_sql(rows: str, k: int) -> str:
    """Released cells of ``rows(tracker, t, who)``."""
    return f"""WITH RECURSIVE r AS ({rows}), first AS (SELECT tracker, t, count(who) AS new FROM (SELECT tracker, who, min(t) AS t FROM r GROUP BY 1, 2) GROUP BY 1, 2),
n AS (SELECT tracker, t, count(*) AS n FROM r GROUP BY 1, 2),
g AS (SELECT tracker, t, CAST(sum(coalesce(new, 0)) OVER w AS BIGINT) AS resources, CAST(sum(n) OVER w AS BIGINT) AS votes FROM n LEFT JOIN first USING (tracker, t) WINDOW w AS (PARTITION BY tracker ORDER BY t)),
o AS (SELECT *, row_number() OVER (PARTITION BY tracker ORDER BY t) AS i FROM g),
fold AS (SELECT tracker, t, resources, votes, i, resources >= {k} AND votes >= {k} AS answered, CASE WHEN resources >= {k} AND votes >= {k} THEN resources ELSE 0 END AS lr, CASE WHEN resources >= {k} AND votes >= {k} THEN votes ELSE 0 END AS lv FROM o WHERE i = 1
  UNION ALL SELECT o.tracker, o.t, o.resources, o.votes, o.i, o.resources - lr >= {k} AND o.votes - lv >= {k}, CASE WHEN o.resources - lr >= {k} AND o.votes - lv >= {k} THEN o.resources ELSE lr END, CASE WHEN o.resources - lr >= {k} AND o.votes - lv >= {k} THEN o.votes ELSE lv END
  FROM fold JOIN o ON o.tracker = fold.tracker AND o.i = fold.i + 1)
SELECT tracker AS cell, t, resources, votes FROM fold WHERE answered"""


def released_cells(growth: DataFrame, k: int) -> DataFrame:
    shown = gates.gate_answered_only(growth, k).where("answered")
    return shown.select(F.col("tracker").alias("cell"), "t", "resources", "votes")


@query(cube_sql("SELECT CAST(c_nationkey AS VARCHAR) || '|' || l_returnflag AS tracker, CAST(year(o_orderdate) * 12 + month(o_orderdate) AS BIGINT) AS t, o_custkey AS who FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey", 10))
def gated_cube_lines(spark, sf_dir):
    """Customers and lines by nation and return flag, month by month, released where both have grown by 10."""
    lines, orders, customer = (baskets.load(spark, sf_dir, t) for t in ("lineitem", "orders", "customer"))
    rows = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).join(customer, orders["o_custkey"] == customer["c_custkey"])
    month = (F.year("o_orderdate") * 12 + F.month("o_orderdate")).cast("long")
    return released_cells(cube_growth(rows, [F.col("c_nationkey").cast("string"), F.col("l_returnflag")], F.col("o_custkey"), month), 10)


@query(cube_sql(f"SELECT event_type || '|' || CAST({DAYS} AS VARCHAR) AS tracker, CAST(hour(ts) AS BIGINT) AS t, user_id AS who FROM events", 3))
def gated_cube_days(spark, sf_dir):
    """Users and events by type and day, hour by hour, released where both have grown by 3."""
    rows = baskets.load(spark, sf_dir, "events")
    return released_cells(cube_growth(rows, [F.col("event_type"), day().cast("string")], F.col("user_id"), F.hour("ts").cast("long")), 3)


def user_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(participant, t, members): a participant asks for the users seen in its share of days up to t."""
    events = baskets.load(spark, sf_dir, "events").select((F.col("user_id") % 4).alias("participant"), day().alias("t"), "user_id").distinct()
    days = events.select("participant", "t").distinct().withColumnRenamed("t", "until")
    joined = days.join(events, "participant").where("t <= until")  # a group holds all earlier ones, by the request's own size
    return joined.groupBy("participant", F.col("until").alias("t")).agg(F.array_sort(F.collect_set("user_id")).alias("members"))


@query(f"""WITH RECURSIVE r AS (SELECT DISTINCT user_id % 4 AS participant, {DAYS} AS t, user_id FROM events),
g AS (SELECT participant, d.t AS t, count(DISTINCT user_id) AS size FROM r JOIN (SELECT DISTINCT participant, t FROM r) d USING (participant) WHERE r.t <= d.t GROUP BY 1, 2),
o AS (SELECT *, row_number() OVER (PARTITION BY participant ORDER BY t) AS i FROM g),
fold AS (SELECT participant, t, size, i, size >= 3 AS answered, CASE WHEN size >= 3 THEN size ELSE 0 END AS last FROM o WHERE i = 1
  UNION ALL SELECT o.participant, o.t, o.size, o.i, o.size - last >= 3, CASE WHEN o.size - last >= 3 THEN o.size ELSE last END FROM fold JOIN o ON o.participant = fold.participant AND o.i = fold.i + 1)
SELECT participant, t, size, answered FROM fold""")
def k_ttp_nested(spark, sf_dir):
    return gates.k_ttp_nested(user_groups(spark, sf_dir), 3)


@query()
def k_ttp_general(spark, sf_dir):
    """A participant asks, day by day, for the users of its third seen that day; the groups overlap without containing one another."""
    events = baskets.load(spark, sf_dir, "events").select((F.col("user_id") % 3).alias("participant"), day().alias("t"), "user_id", "value")
    asked = events.groupBy("participant", "t").agg(F.array_sort(F.collect_set("user_id")).alias("members"))
    given = events.groupBy(F.col("user_id").alias("member"), "t").agg(F.count("*").alias("value"))
    return gates.k_ttp(asked, given, 3)


@query(f"""WITH q AS (SELECT DISTINCT user_id, {DAYS} AS asked FROM events WHERE event_type = 'purchase'), i AS (SELECT user_id, ts, event_id, value FROM events)
SELECT q.user_id, asked, arg_max(event_id, struct_pack(a := ts, b := event_id)) AS latest FROM q JOIN i ON i.user_id = q.user_id AND {DAYS} <= asked GROUP BY 1, 2""")
def asof_latest_input(spark, sf_dir):
    """The latest event of a user at the end of each day with a purchase: union, then the last one seen in order."""
    events = baskets.load(spark, sf_dir, "events").select("user_id", "ts", "event_id", "event_type", day().alias("day"))
    given = events.select("user_id", "day", "ts", "event_id", F.lit(0).alias("ask"))
    asked = events.where("event_type = 'purchase'").select("user_id", "day").distinct().select("user_id", "day", F.lit(None).cast("timestamp_ntz").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.lit(1).alias("ask"))
    order = Window.partitionBy("user_id").orderBy("day", "ask", "ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return given.unionByName(asked).withColumn("latest", F.last("event_id", ignorenulls=True).over(order)).where("ask = 1").select("user_id", F.col("day").cast("long").alias("asked"), "latest")


@query("SELECT DISTINCT c_custkey AS resource, CAST(1 AS BIGINT) AS total FROM customer WHERE c_custkey IS NOT NULL AND (SELECT count(DISTINCT c_custkey) FROM customer) > 1")
def shares_sum_to_one(spark, sf_dir):
    """Every customer deals shares to its neighbours in a binary tree over all customers."""
    shares = crypto.issue_shares(partitioning.tree_over(customers(spark, sf_dir), "dary"))
    return shares.groupBy("resource").agg(F.pmod(F.sum("share"), F.lit(1_000_003)).alias("total"))


@query("""WITH s AS (SELECT user_id AS resource, event_type AS rule_id, CAST(event_id % 3 AS BIGINT) AS nbr, event_id AS seq, CAST(floor(value) AS BIGINT) AS clock FROM events)
SELECT resource, rule_id, nbr, seq, clock, coalesce(clock < max(clock) OVER (PARTITION BY resource, rule_id, nbr ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), false) AS regress FROM s""")
def clock_trace(spark, sf_dir):
    stamps = baskets.load(spark, sf_dir, "events").select(F.col("user_id").alias("resource"), F.col("event_type").alias("rule_id"), (F.col("event_id") % 3).alias("nbr"), F.col("event_id").alias("seq"), F.floor("value").alias("clock"))
    return crypto.clock_trace(stamps)


@query(f"{LOCAL} SELECT rule_id, CAST(sum(yes) AS BIGINT) AS yes, CAST(sum(votes) AS BIGINT) AS votes FROM own GROUP BY 1")
def cipher_sum_roundtrip(spark, sf_dir):
    """Votes are packed and encrypted, added without a key, and decrypted."""
    key = crypto.keys(256, 11)
    votes = experiments.item_votes(spark, sf_dir, 1, 10).select("rule_id", "yes", "votes")
    sealed = crypto.encrypted(votes, ["yes", "votes"], key.encryption, seed=3).select("rule_id", "cipher")
    return crypto.decrypted(crypto.cipher_sum(sealed, ["rule_id"], key.encryption.modulus), ["yes", "votes"], key)


@query(f"{LOCAL} SELECT rule_id, sum(yes) * 100 >= 16 * sum(votes) AS verdict FROM own GROUP BY 1")
def blinded_verdict(spark, sf_dir):
    """Signs of encrypted global surpluses at a near-tied threshold, by blinded questions that don't show a value to the controller."""
    key = crypto.keys(512, 11)
    votes = experiments.item_votes(spark, sf_dir, 16, 100)
    own = votes.select("rule_id", surplus(F.col("yes"), F.col("votes"), F.col("lam_num"), F.col("lam_den")).cast("long").alias("surplus"))
    sealed = crypto.encrypted(own, ["surplus"], key.encryption, seed=3).select("rule_id", "cipher")
    return crypto.blind_signs(crypto.cipher_sum(sealed, ["rule_id"], key.encryption.modulus), key, seed=5).withColumnRenamed("sign", "verdict")


# ---- baselines --------------------------------------------------------------------------------------------


@query(f"SELECT lhs, rhs, kind FROM ({CLOSURE_ROWS})")
def baseline_central(spark, sf_dir):
    return rules.shown(baselines.central_miner(sets_of(spark, sf_dir, "mixed"), T_MIXED))


@query(f"{LOCAL} SELECT rule_id, resource, CAST(sum(yes) AS BIGINT) AS yes, CAST(sum(votes) AS BIGINT) AS votes FROM own GROUP BY GROUPING SETS ((rule_id, resource), (rule_id))")
def baseline_polling(spark, sf_dir):
    return baselines.polling(experiments.item_votes(spark, sf_dir, 1, 10))


def brands(spark: SparkSession, sf_dir: str) -> list[str]:
    """All brands in baskets, in order; their number is bounded by the domain."""
    return [r["item"] for r in baskets.baskets(spark, sf_dir, "brand").select("item").distinct().orderBy("item").collect()]


_NAMES = "names AS (SELECT item, row_number() OVER (ORDER BY item) - 1 AS n FROM (SELECT DISTINCT item FROM tx))"
_TOLD = hashed("(tid * 131 + n * 7919 + 17)", 10)


@query(f"""WITH {TIDS}, {BRAND}, {_NAMES}, r AS (SELECT names.item, ({_TOLD} < 8) = (tx.tid IS NOT NULL) AS said FROM tids CROSS JOIN names LEFT JOIN tx USING (tid, item))
SELECT item, count(*) FILTER (said) AS reported, count(*) AS total, (count(*) FILTER (said) * 10 - count(*) * 2) / 6 AS estimate FROM r GROUP BY item""")
def baseline_perturbed(spark, sf_dir):
    return baselines.perturbed_support(sets_of(spark, sf_dir, "brand"), brands(spark, sf_dir), 8, 10).drop("stderr")


@query(f"""WITH {TIDS}, {BRAND}, {_NAMES}, r AS (SELECT tids.tid, names.item, ({_TOLD} < 8) = (tx.tid IS NOT NULL) AS said FROM tids CROSS JOIN names LEFT JOIN tx USING (tid, item)),
w AS (SELECT a.item AS a, b.item AS b, CASE WHEN a.said AND b.said THEN 64 WHEN a.said OR b.said THEN -16 ELSE 4 END AS w FROM r a JOIN r b ON a.tid = b.tid AND a.item < b.item)
SELECT a, b, round(sum(w) / 36, 4) AS estimate FROM w GROUP BY a, b""")
def baseline_perturbed_pairs(spark, sf_dir):
    """Supports of all pairs of brands from perturbed bits."""
    names = brands(spark, sf_dir)
    pairs = [(a, b) for i, a in enumerate(names) for b in names[i + 1 :]]
    found = baselines.perturbed_pairs(sets_of(spark, sf_dir, "brand"), pairs, 8, 10)
    return found.select("a", "b", F.round("estimate", 4).alias("estimate"))


@query(f"{LOCAL} SELECT rule_id, CAST(sum(yes) AS BIGINT) AS total FROM own GROUP BY 1")
def baseline_secure_sum(spark, sf_dir):
    """One sum for each brand, from shares that every nation deals to all others."""
    votes = experiments.item_votes(spark, sf_dir, 1, 10).select("rule_id", "resource", F.col("yes").alias("value"))
    return baselines.secure_sum(votes, by=["rule_id"]).select("rule_id", "total").distinct()


@query(f"WITH {TIDS}, {NATION} SELECT CAST(count(*) AS BIGINT) AS total, 4 AS rounds FROM held")
def baseline_tree_sum(spark, sf_dir):
    """The number of all orders, passed up a binary tree of nations."""
    own = experiments.members(spark, sf_dir).groupBy("resource").agg(F.count("*").alias("value"))
    return baselines.tree_sum(partitioning.tree(spark, "dary", 25), own)


# ---- streams ----------------------------------------------------------------------------------------------


@query("SELECT CAST(date_trunc('day', ts) AS DATE) AS day, event_type, count(DISTINCT user_id) AS support FROM events GROUP BY 1, 2")
def stream_userday_support(spark, sf_dir):
    return streams.support_of(streams.drained(streams.userday_support(streams.stream_events(spark, sf_dir)), "userday"))


@query(f"{FOLD} SELECT tracker AS event_type, resources AS users, votes AS events FROM fold WHERE answered")
def stream_gated_release(spark, sf_dir):
    seen = streams.drained(streams.first_seen(streams.stream_events(spark, sf_dir)), "seen")
    return streams.gated_release(seen, 5).select("event_type", "users", "events")


@query("""WITH o AS (SELECT user_id, ts, event_type, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events),
s AS (SELECT *, sum(CASE WHEN before IS NULL OR ts >= before + INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM o)
SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS begin, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM s GROUP BY user_id, n""")
def session_baskets(spark, sf_dir):
    rows = baskets.load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    made = streams.session_baskets(rows)
    return made.select("user_id", F.unix_timestamp("begin").alias("begin"), itemset_id(F.col("items")).alias("items"))


@query("SELECT epoch(b)::BIGINT AS begin, event_type, count(*) AS events FROM events, LATERAL (SELECT unnest(range(0, 7)) AS d), LATERAL (SELECT date_trunc('day', ts) - to_days(CAST(d AS INTEGER)) AS b) GROUP BY 1, 2")
def sliding_window_counts(spark, sf_dir):
    rows = baskets.load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    made = streams.sliding_counts(rows, None)
    return made.select(F.unix_timestamp("begin").alias("begin"), "event_type", "events")


SLIDING = SQL["sliding_window_counts"]


@query(SLIDING)
def stream_sliding_counts(spark, sf_dir):
    """The same from a stream in update mode: the last row of each window."""
    out = streams.drained(streams.sliding_counts(streams.stream_events(spark, sf_dir)), "sliding", "update")
    last = out.groupBy("begin", "event_type").agg(F.max_by("events", "batch").alias("events"))
    return last.select(F.unix_timestamp("begin").alias("begin"), "event_type", "events")


@query("""SELECT v.user_id, CAST(floor(epoch(v.ts)) AS BIGINT) AS viewed, CAST(floor(epoch(p.ts)) AS BIGINT) AS bought FROM events v JOIN events p ON v.user_id = p.user_id
WHERE v.event_type = 'view' AND p.event_type = 'purchase' AND v.ts <= p.ts AND v.ts >= p.ts - INTERVAL 1 HOUR""")
def stream_interval_pairs(spark, sf_dir):
    """Purchases with the user's views in the hour before: a stream joined with itself."""
    views, purchases = (streams.stream_events(spark, sf_dir).where(F.col("event_type") == kind) for kind in ("view", "purchase"))
    out = streams.drained(streams.interval_pairs(views, purchases), "pairs")
    return out.select("user_id", F.unix_timestamp("viewed").alias("viewed"), F.unix_timestamp("bought").alias("bought"))


@query("SELECT event_type, weight, count(*) AS events FROM events JOIN (SELECT 'e:' || event_type AS item, length(event_type) AS weight FROM events GROUP BY event_type) ON item = 'e:' || event_type GROUP BY 1, 2")
def stream_static_join(spark, sf_dir):
    """Events of a stream with what a table knows of their types."""
    known = baskets.load(spark, sf_dir, "events").groupBy("event_type").agg(F.length(F.first("event_type")).cast("long").alias("weight"))
    out = streams.drained(streams.with_catalogue(streams.stream_events(spark, sf_dir), known, "event_type"), "static")
    return out.groupBy("event_type", "weight").agg(F.count("*").alias("events"))


@query(f"""WITH u AS (SELECT DISTINCT user_id, {DAYS} AS d, event_type FROM events), tids AS (SELECT DISTINCT user_id, d FROM u)
SELECT r AS resource, '=>e:' || event_type || '#F' AS rule_id FROM (SELECT event_type FROM u GROUP BY event_type HAVING count(*) * 10 >= (SELECT count(*) FROM tids)), range(0, 5) t(r)""")
def stream_miner_solution(spark, sf_dir):
    """A miner that gets the user-days of a micro-batch at a time; what it accepts of single event types in the end."""
    return streams.stream_mined(streams.stream_events(spark, sf_dir), partitioning.tree(spark, "dary", 5), 5, rules.Thresholds(1, 10, 2, 5)).where("rule_id LIKE '=>e:%#F' AND rule_id NOT LIKE '%,%'").select("resource", "rule_id")


# ---- table functions --------------------------------------------------------------------------------------


@query(f"""{MIXED_F}, parts AS (SELECT list_filter(items, lambda x, k: (m >> (k - 1)) % 2 = 1) AS part FROM f, LATERAL (SELECT unnest(range(1, CAST(1 << len(items) AS BIGINT))) AS m))
SELECT array_to_string(part, ',') AS itemset, count(*) AS n FROM parts GROUP BY 1""")
def subset_counts(spark, sf_dir):
    """In how many frequent sets each of their subsets lies, by a table function in SQL."""
    register_tables(spark)
    support.frequent_itemsets(sets_of(spark, sf_dir, "mixed"), 3, 10).createOrReplaceTempView("grid_frequent")
    return spark.sql("SELECT s.itemset, count(*) AS n FROM grid_frequent f, LATERAL grid_subsets(f.items, 100) s GROUP BY s.itemset")


# ---- experiments ------------------------------------------------------------------------------------------


def _curves(kind: str, t: rules.Thresholds):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return experiments.convergence(spark, sf_dir, kind, t, experiments.at_k(3))[0]

    run.__doc__ = f"(run, step, recall, precision) of the three methods on {kind} baskets: 100 resources with samples of 1,000 transactions, k = 3."
    return run


for _kind, _t in (("brand", T_BRAND), ("mixed", rules.Thresholds(2, 5, 7, 10)), ("words", rules.Thresholds(3, 5, 4, 5))):
    QUERIES[f"convergence_{_kind}"] = _curves(_kind, _t)


@query()
def steps_to_recall(spark, sf_dir):
    """(method, steps, scans) to 90 % mean recall on brand baskets."""
    reached = metrics.steps_to(experiments.convergence(spark, sf_dir, "brand", T_BRAND, experiments.at_k(3))[0])
    return reached.withColumnRenamed("run", "method")


@query()
def convergence_growing(spark, sf_dir):
    """Databases that grow while a sealed miner reads them."""
    return experiments.growing(spark, sf_dir, T_BRAND, experiments.at_k(3)["sealed"])


@query()
def convergence_joining(spark, sf_dir):
    """Twenty of a hundred resources join a sealed miner at step 60."""
    return experiments.joining(spark, sf_dir, T_BRAND, experiments.at_k(3)["sealed"])


@query(f"""WITH tids AS (SELECT DISTINCT l_orderkey AS tid FROM lineitem WHERE {hashed('l_orderkey', 10)} <> 0), {BRAND.replace("WHERE p_brand", f"WHERE {hashed('l_orderkey', 10)} <> 0 AND p_brand")}, {NATION}
SELECT resource, '=>' || item || '#F' AS rule_id FROM (SELECT DISTINCT resource FROM held) CROSS JOIN (SELECT item FROM tx GROUP BY item HAVING count(*) * 10 >= (SELECT count(*) FROM tids))""")
def deletion_miner_solution(spark, sf_dir):
    """What a plain miner accepts of all orders and cancelling rows for a tenth of them."""
    return experiments.deleting(spark, sf_dir, T_CLEAR, experiments.PLAIN).select("resource", "rule_id")


@query("SELECT run, 0 AS refused, true AS asked FROM (VALUES ('each'), ('merged')) t(run)")
def audit_sealed(spark, sf_dir):
    """Answers of a sealed miner that an ideal trusted party would have refused, for each tracker and for those of a node together."""
    protocol = replace(experiments.SEALED, record=True)
    history, _ = mine(experiments.members(spark, sf_dir), partitioning.tree(spark, "dary", 25), Config(T_BRAND, protocol, scan_steps=20, most_steps=60))
    answered = written(history.select("rule_id", F.explode("answered").alias("a")).select("rule_id", "a.node", "a.tracker", F.col("a.step").alias("t"), "a.votes", "a.resources"), "answered")
    shared, _ = mine(experiments.members(spark, sf_dir), partitioning.tree(spark, "dary", 25), Config(T_BRAND, replace(protocol, shared=True), scan_steps=20, most_steps=60))
    together = written(shared.select("rule_id", F.explode("answered").alias("a")).select("rule_id", "a.node", "a.tracker", F.col("a.step").alias("t"), "a.votes", "a.resources"), "answered")
    tally = lambda name, rows, merged: gates.audit(rows, 3, merged, ("rule_id",)).agg(F.count("*").cast("int").alias("refused")).join(rows.agg((F.count("*") > 0).alias("asked"))).select(F.lit(name).alias("run"), "refused", "asked")  # noqa: E731  one row each
    return tally("each", answered, False).unionByName(tally("merged", together, True))


@query()
def cost_curve(spark, sf_dir):
    """(run, step, messages, requests, rules) of the three methods among nations."""
    history, _ = mine(experiments.members(spark, sf_dir, "mixed"), partitioning.tree(spark, "dary", 25), Config(T_MIXED, protocols=experiments.at_k(3), scan_steps=20))
    return metrics.cost_log(history)


@query()
def candidate_ratio_curve(spark, sf_dir):
    """(run, step, ratio): candidates that resources know, by those of the exact closure."""
    history, _ = mine(experiments.members(spark, sf_dir, "mixed"), partitioning.tree(spark, "dary", 25), Config(T_MIXED, protocols=experiments.at_k(3), scan_steps=20))
    return metrics.candidate_ratio(history, rules.closure(sets_of(spark, sf_dir, "mixed"), T_MIXED)[1])


@query()
def miner_accuracy(spark, sf_dir):
    """(run, recall, precision) of the three methods among nations at the end of their runs."""
    held = experiments.members(spark, sf_dir, "mixed")
    history, _ = mine(held, partitioning.tree(spark, "dary", 25), Config(T_MIXED, protocols=experiments.at_k(3), scan_steps=20))
    history = written(history.select("run", "step", "rule_id", "accepted"), "history")
    truth = rules.closure(sets_of(spark, sf_dir, "mixed"), T_MIXED)[0]
    curves = metrics.curve(metrics.recall_precision(history, truth, held.select("resource").distinct()))
    return curves.groupBy("run").agg(F.max_by("recall", "step").alias("recall"), F.max_by("precision", "step").alias("precision"))


@query()
def scalability_sweep(spark, sf_dir):
    return experiments.scalability(spark, sf_dir, [100, 400, 1600, 6400], [0.005, 0.02, 0.1, 0.5, -0.1])


@query()
def locality(spark, sf_dir):
    """(significance, resources, steps, before): steps beside those of the next smaller number of resources."""
    runs = experiments.scalability(spark, sf_dir, [50, 200, 800, 3200], [0.02, 0.1, 0.5])
    return metrics.steps_by_size(runs).select("significance", "resources", "steps", "before")


@query()
def k_sweep(spark, sf_dir):
    return experiments.k_sweep(spark, sf_dir, [1, 2, 5, 10, 20, 50, 100, 200])


@query()
def k_sweep_fit(spark, sf_dir):
    """Slope, intercept and fit of steps on log2 k."""
    return metrics.k_fit(experiments.k_sweep(spark, sf_dir, [1, 2, 5, 10, 20, 50, 100, 200]))


#: What the controllers report of each attack on the broker of resource 5.
REPORTED = {"double_count": "share", "omit": "share", "replay": "clock", "forge": "tag", "withhold": None}


def _attack(kind: str):
    return lambda spark, sf_dir: experiments.attack_run(spark, sf_dir, kind)


for _kind, _told in REPORTED.items():
    QUERIES[f"attack_{_kind}"] = _attack(_kind)
    _accused = "NULL" if _told is None else "CAST(5 AS BIGINT)"
    SQL[f"attack_{_kind}"] = f"WITH {TIDS}, {BRAND} SELECT DISTINCT '=>' || item || '#F' AS rule_id, {_accused} AS accused, {'NULL' if _told is None else repr(_told)} AS kind, {'NULL' if _told is None else 'true'} AS in_time FROM tx"
# A replay is the neighbour's old counter, so the neighbour stands accused.
SQL["attack_replay"] = "SELECT CAST(2 AS BIGINT) AS accused, 'clock' AS kind, true AS in_time"


@query("SELECT kind, CAST(0 AS BIGINT) AS false_alerts, CAST(5 AS BIGINT) AS accused, true AS halted FROM (VALUES ('double_count'), ('omit'), ('forge')) t(kind)")
def attacked_miner(spark, sf_dir):
    """A sealed miner halts when a broker deviates while it mines."""
    found = experiments.attacked_miner(spark, sf_dir, T_BRAND)
    return found.select("kind", "false_alerts", "accused", F.col("delay").isNotNull().alias("halted"))


@query()
def detection_delay(spark, sf_dir):
    """(kind, delay, false_alerts, accused): steps from the first deviation to the report that halts the miner."""
    return experiments.attacked_miner(spark, sf_dir, T_BRAND)


@query(f"{LOCAL} SELECT rule_id, CAST(sum(yes) * 10 - sum(votes) AS BIGINT) AS surplus FROM own GROUP BY 1")
def global_surplus(spark, sf_dir):
    votes = experiments.item_votes(spark, sf_dir, 1, 10)
    sums = votes.groupBy("rule_id").agg(F.sum("yes").alias("yes"), F.sum("votes").alias("votes"))
    return sums.select("rule_id", surplus(F.col("yes"), F.col("votes"), 1, 10).cast("long").alias("surplus"))


@query("""WITH l AS (SELECT CAST(s_nationkey AS BIGINT) AS resource, count(*) FILTER (l_returnflag = 'R') AS yes, count(*) AS votes FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1)
SELECT r AS resource, (SELECT sum(yes) * 4 >= sum(votes) FROM l) AS verdict FROM range(0, 25) t(r)""")
def returns_majority(spark, sf_dir):
    """Is a quarter of all lines returned? Supplier nations vote, and none shows its rate."""
    lines, suppliers = baskets.load(spark, sf_dir, "lineitem"), baskets.load(spark, sf_dir, "supplier")
    own = lines.join(suppliers, lines["l_suppkey"] == suppliers["s_suppkey"]).groupBy(F.col("s_nationkey").cast("long").alias("resource")).agg(F.count_if(F.col("l_returnflag") == "R").alias("yes"), F.count("*").alias("votes"))
    votes = own.select("resource", F.lit("returned").alias("rule_id"), "yes", "votes", F.lit(1).cast("long").alias("lam_num"), F.lit(4).cast("long").alias("lam_den"))
    return kernel_votes(partitioning.tree(spark, "dary", 25), votes, Protocol(gate=True, k=3)).select("resource", "verdict")


@query(f"WITH {TIDS} SELECT {hashed('tid', 7)} AS part, count(*) AS n FROM tids GROUP BY 1")
def hash_groups(spark, sf_dir):
    return baskets.order_tids(spark, sf_dir).groupBy(dealt("tid", 7).alias("part")).agg(F.count("*").alias("n"))
