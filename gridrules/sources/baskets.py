"""Tables, baskets and generated transactions.

A basket is ``tx(tid long, item string)`` of distinct pairs; ``tids`` lists all transactions, with or
without items, since an empty one still votes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.runtime import shuffle_partitions, workers_import

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"no table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _items(df: DataFrame, tid, prefix: str, value) -> DataFrame:
    """Null values are no items."""
    v = F.col(value) if isinstance(value, str) else value
    return df.where(v.isNotNull()).select(tid.cast("long").alias("tid"), F.concat(F.lit(prefix + ":"), v).alias("item"))


def brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brands of an order's parts: about 4 of 25 items."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = load(spark, sf_dir, "part").select("p_partkey", "p_brand")
    joined = lines.join(parts, lines["l_partkey"] == parts["p_partkey"])
    return _items(joined, F.col("l_orderkey"), "b", "p_brand").distinct()


def mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brands, part types, return flags, status and priority of an order: about 11 of 42 items."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag")
    parts = load(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", "o_orderpriority")
    by_part = lines.join(parts, lines["l_partkey"] == parts["p_partkey"], "left")
    # One row for each line, its items exploded at once: a single pass over the lines.
    said = F.array(*[F.concat(F.lit(p + ":"), F.col(c)) for p, c in (("b", "p_brand"), ("t", "p_type"), ("r", "l_returnflag"))])
    of_lines = by_part.select(F.col("l_orderkey").cast("long").alias("tid"), F.explode(said).alias("item"))
    of_orders = orders.join(lines.select("l_orderkey").distinct(), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi")
    said = F.array(*[F.concat(F.lit(p + ":"), F.col(c)) for p, c in (("s", "o_orderstatus"), ("p", "o_orderpriority"))])
    of_orders = of_orders.select(F.col("o_orderkey").cast("long").alias("tid"), F.explode(said).alias("item"))
    return of_lines.unionByName(of_orders).where("item IS NOT NULL").distinct()


def words(spark: SparkSession, sf_dir: str, most: int = 60) -> DataFrame:
    """Of each document's distinct words, the ``most`` that are in most documents (ties by word)."""
    docs = load(spark, sf_dir, "documents")
    said = docs.select(F.col("doc_id").alias("tid"), F.explode(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}]+"))).alias("word")).where("word <> ''")
    top = said.groupBy("word").count().orderBy(F.desc("count"), "word").limit(most).select("word")  # ``most`` rows
    return said.join(F.broadcast(top), "word").select("tid", F.concat(F.lit("w:"), F.col("word")).alias("item"))


def user_day():
    """A transaction for each user and day since 1970."""
    return F.col("user_id") * 100_000 + F.datediff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date"))


def userday(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event types of a user on a day."""
    events = load(spark, sf_dir, "events")
    return _items(events, user_day(), "e", "event_type").distinct()


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Roles of a conversation."""
    return _items(load(spark, sf_dir, "conversations"), F.col("conv_id"), "role", "role").distinct()


KINDS = {"brand": brand, "mixed": mixed, "words": words, "userday": userday, "turns": turns}


def baskets(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    return KINDS[kind](spark, sf_dir)


def order_tids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All transactions of the brand and mixed baskets: orders that have lines."""
    return load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").cast("long").alias("tid")).distinct()


def as_sets(tx: DataFrame, tids: DataFrame | None = None) -> DataFrame:
    """(tid, items): sorted distinct items; transactions of ``tids`` without any item have an empty set."""
    sets = tx.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    if tids is None:
        return sets
    return tids.join(sets, "tid", "left").select("tid", F.coalesce("items", F.array().cast("array<string>")).alias("items"))


def json_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items from the JSON properties of events, keyed as by user and day."""
    events = load(spark, sf_dir, "events")
    return _items(events, user_day(), "k", F.get_json_object("props", "$.k")).distinct()


def read_transactions(spark: SparkSession, path: str, form: str = "text", separator: str = " ") -> DataFrame:
    """Transactions from files: text or csv with one transaction a line, or json with ``tid`` and ``items``."""
    if form == "json":
        rows = spark.read.schema("tid long, items array<string>").json(path)
        return rows.select("tid", F.explode(F.array_distinct("items")).alias("item")).where("item IS NOT NULL")
    separator = "," if form == "csv" else separator
    lines = spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), F.split("value", f"\\Q{separator}\\E").alias("items"))
    return lines.select("tid", F.explode(F.array_distinct(F.transform("items", lambda i: F.trim(i)))).alias("item")).where("item <> ''")


def drawn(ids: np.ndarray, seed: int, number: int) -> np.ndarray:
    """Uniform in [0, 1): the draw of this number for each id, by a mixing of 64 bits; any id has its own draws."""
    x = np.full(1, (seed << 32) + number, np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for more in (np.uint64(0), ids.astype(np.int64).view(np.uint64)):
        x = x ^ more
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        x = x ^ (x >> np.uint64(31))
    return (x >> np.uint64(11)).astype(np.float64) / 2.0**53


def generated(spark: SparkSession, mean_length: int, mean_pattern: int, transactions: int | DataFrame, items: int = 1000, patterns: int = 200, seed: int = 1) -> DataFrame:
    """Synthetic baskets of the public market-basket generator: weighted, overlapping, corrupted patterns.

    A basket for each distinct id in ``transactions(tid)``, or for the numbers below ``transactions``; null ids have none.
    Each transaction depends on its number and the seed alone, so a repeated task gives the same rows.
    """
    workers_import(spark)
    rng = np.random.default_rng(seed)
    weight = rng.exponential(1, patterns)
    weight /= weight.sum()
    keep = np.clip(rng.normal(0.5, 0.1**0.5, patterns), 0, 1)
    made: list[np.ndarray] = []
    for p in range(patterns):
        size = max(1, int(rng.poisson(mean_pattern)))
        old = made[p - 1][: min(size, int(rng.exponential(0.5) * size))] if p else np.zeros(0, int)
        made.append(np.unique(np.r_[old, rng.integers(0, items, size - len(old))]))

    longest = max(len(m) for m in made)
    item_of = np.array([np.pad(m, (0, longest - len(m)), constant_values=-1) for m in made])
    shares, lost = weight.cumsum() / weight.sum(), keep * 0.5
    # Lengths by the inverse of their distribution; its tail beyond the table has no weight in doubles.
    n = np.arange(1, 4 * mean_length + 100)
    lengths = np.exp(-mean_length + np.r_[0.0, np.cumsum(np.log(mean_length / n))]).cumsum()
    names = np.array([f"q:{i:05d}" for i in range(items)], object)

    def filled(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place in ids, item) of the baskets, all of them filled side by side, a pattern a round."""
        size = np.maximum(1, np.searchsorted(lengths, drawn(ids, seed, 0), "right"))
        bought, count = np.zeros((len(ids), items), bool), np.zeros(len(ids), np.int64)
        at, r = np.arange(len(ids)), 0
        while len(at):
            first = 1 + r * (longest + 1)
            p = np.minimum(np.searchsorted(shares, drawn(ids[at], seed, first), "right"), patterns - 1)
            for m in range(longest):
                item = item_of[p, m]
                taken = (item >= 0) & (drawn(ids[at], seed, first + 1 + m) >= lost[p])
                row, item = at[taken], item[taken]
                count[row] += ~bought[row, item]
                bought[row, item] = True
            r += 1
            at = at[(count[at] < size[at]) & (r < 4 * size[at])]
        bare = np.flatnonzero(count == 0)
        bought[bare, (drawn(ids[bare], seed + 1, 0) * items).astype(int)] = True
        return np.nonzero(bought)

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = max(1, 8_000_000 // items)
        for batch in batches:
            ids = batch["id"].to_numpy(np.int64)
            for part in (ids[s : s + rows] for s in range(0, len(ids), rows)):
                at, item = filled(part)
                yield pd.DataFrame({"tid": part[at], "item": names[item]})

    if isinstance(transactions, int):
        ids = spark.range(transactions)
    else:
        # A fixed number of tasks: ids are few bytes, but each is much work.
        ids = transactions.where("tid IS NOT NULL").select(F.col("tid").alias("id")).distinct().repartition(4 * shuffle_partitions(spark), "id")
    return ids.mapInPandas(task, "tid long, item string")
