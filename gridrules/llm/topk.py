"""Exact top-k inner products by a three-phase uniform threshold over score lists.

Each vector is cut into ``lists`` runs of dimensions, stored in columns of their own; the partial inner products
of a query with one run form one score list.  The tasks of a list read its column alone and know no totals.

1. Every list gathers its ``depth`` best entries for each query, and its smallest entry.  The rows so named are
   looked up in the other lists, and their ``k``-th best total is the cutoff: no row of the answer is below it.
2. The cutoff is broadcast.  Counted from the smallest entry of each list, entries are not negative; a total at the
   cutoff has an entry of at least its share, the cutoff over the number of lists.  Every list sends the entries that reach
   the share, and withholds the rest.
3. A row's withheld entries are below the share, which bounds its total from above; rows that can't reach the
   cutoff go, and the withheld entries of the others are looked up in the lists that hold them.  The ``k`` best
   totals of each query are the answer.

Queries are taken in blocks of at most ``block`` vectors, so what is broadcast has a fixed bound.  A lookup is
keyed by row and names at most a block of queries.

Results for special inputs: vectors that are null or hold null or non-finite components take no part, nor
do rows without a ``vec_id``; exact repeats of a row count once; of several vectors under one id each is a
candidate, and as queries they share one ranking; vectors of another length than the query's are no candidates; ties go
to the smaller id; a query with fewer candidates than ``k`` returns all; partial products are held within
``MOST`` of zero, far beyond any that a score of 64 bits could hold with its lists; an empty table gives no rows;
further columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridrules.runtime import released, workers_import, written

CHUNK = 512  # rows whose partial scores are in memory at once
MOST = 2**60
PAIRS = 65536  # looked-up pairs that are in memory at once
ENTRY = "query long, list int, row long, vec_id long, part long"


def quantized(vectors: DataFrame, scale: int = 1024) -> DataFrame:
    """Distinct (vec_id, v array<long>) with v = floor(scale * x) in double precision."""
    whole = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < float("inf")))
    v = F.transform("embedding", lambda x: F.floor(x.cast("double") * F.lit(float(scale))))
    valid = vectors.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & whole)
    return valid.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v")).distinct()


def exact(rows: np.ndarray, other: np.ndarray, product: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> np.ndarray:
    """Products of whole numbers: in doubles while sums stay below 2**53, else in 64-bit or big integers."""
    most = [int(np.abs(x.astype(object)).max()) if x.size else 0 for x in (rows, other)]
    reach = most[0] * most[1] * max(1, rows.shape[-1])
    kind = np.float64 if reach < 2**53 else np.int64 if reach < 2**62 else object
    found = product(rows.astype(kind), other.astype(kind))
    return np.array([min(max(int(x), -MOST), MOST) for x in found.ravel()], dtype=np.int64).reshape(found.shape) if kind is object else np.clip(found.astype(np.int64), -MOST, MOST)


class Block:
    """Queries of one length: their rows, ids and runs, and what a list must know of the cutoff."""

    def __init__(self, rows: np.ndarray, ids: np.ndarray, vectors: np.ndarray, lists: int):
        self.rows, self.ids, self.length = rows, ids, vectors.shape[1]
        cuts = [self.length * j // lists for j in range(lists + 1)]
        self.runs = [vectors[:, a:b] for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        self.place = {int(r): i for i, r in enumerate(rows)}
        self.share: list[np.ndarray] = []  # for each list: what an entry must reach


def stacked(column: pd.Series, width: int) -> np.ndarray:
    return np.stack(column.to_list()).astype(np.int64).reshape(-1, width) if width else np.zeros((len(column), 0), np.int64)


def partials(batches: Iterator[pd.DataFrame], blocks: list[Block], j: int) -> Iterator[tuple[Block, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(block, rows, ids, part, own) of chunks of list ``j``: part has a row for each vector, a column for each query."""
    by_length = {b.length: b for b in blocks}
    for batch in batches:
        lengths = batch["n"].to_numpy()
        for length in np.unique(lengths):
            block = by_length.get(int(length))
            if block is None:
                continue
            at = np.flatnonzero(lengths == length)
            for s in range(0, len(at), CHUNK):
                some = batch.iloc[at[s : s + CHUNK]]
                part = exact(stacked(some["v"], block.runs[j].shape[1]), block.runs[j], lambda a, b: a @ b.T)
                ids = some["vec_id"].to_numpy(np.int64)
                yield block, some["row"].to_numpy(np.int64), ids, part, ids[:, None] == block.ids[None, :]


class Best:
    """The ``depth`` highest entries of every query seen so far by one task."""

    def __init__(self, depth: int):
        self.depth, self.parts, self.held, self.kept = depth, [], 0, 0

    def add(self, *columns: np.ndarray) -> None:
        """query, row, id, entry"""
        self.parts.append(columns)
        self.held += len(columns[0])
        if self.held > 2 * self.kept + 200_000:
            self.trim()

    def trim(self) -> tuple[np.ndarray, ...]:
        if not self.parts:
            return (np.zeros(0, np.int64),) * 4
        query, row, ids, part = (np.concatenate(x) for x in zip(*self.parts, strict=True))
        order = np.lexsort((row, -part, query))
        q = query[order]
        first = np.flatnonzero(np.r_[True, q[1:] != q[:-1]]) if len(q) else np.zeros(0, int)
        rank = np.arange(len(q)) - np.repeat(first, np.diff(np.r_[first, len(q)]))
        at = order[rank < self.depth]
        self.parts = [tuple(x[at] for x in (query, row, ids, part))]
        self.held = self.kept = len(at)
        return self.parts[0]


def heads(batches: Iterator[pd.DataFrame], blocks: list[Block], j: int, depth: int) -> Iterator[pd.DataFrame]:
    """Phase 1 in a task of list ``j``: ENTRY rows of the best entries, and one with row -1 for the smallest of each query."""
    best, least = Best(depth), {}
    for block, rows, ids, part, own in partials(batches, blocks, j):
        low = np.where(own, MOST, part).min(axis=0)
        least[block.length] = np.minimum(least.get(block.length, low), low)
        height = np.where(own, -2 * MOST, part)
        at = np.argpartition(-height, depth - 1, axis=0)[:depth] if len(rows) > depth else np.repeat(np.arange(len(rows))[:, None], len(block.rows), axis=1)
        column = np.broadcast_to(np.arange(len(block.rows)), at.shape)
        other = ~own[at, column]
        at, column = at[other], column[other]
        best.add(block.rows[column], rows[at], ids[at], part[at, column])
    query, row, ids, part = best.trim()
    yield entries(query, j, row, ids, part)
    for block in blocks:
        if block.length in least:
            yield entries(block.rows, j, np.full(len(block.rows), -1), np.zeros(len(block.rows), np.int64), least[block.length])


def entries(query: np.ndarray, j: int, row: np.ndarray, ids: np.ndarray, part: np.ndarray) -> pd.DataFrame:
    return pd.DataFrame({"query": query, "list": np.full(len(query), j, np.int32), "row": row, "vec_id": ids, "part": part})


def sufficient(batches: Iterator[pd.DataFrame], blocks: list[Block], j: int) -> Iterator[pd.DataFrame]:
    """Phase 2 in a task of list ``j``: the entries that reach the share."""
    for block, rows, ids, part, own in partials(batches, blocks, j):
        r, q = np.nonzero((part >= block.share[j][None, :]) & ~own)
        yield entries(block.rows[q], j, rows[r], ids[r], part[r, q])


def looked_up(batches: Iterator[pd.DataFrame], blocks: list[Block], j: int) -> Iterator[pd.DataFrame]:
    """Entries of list ``j`` for rows and the queries that each names."""
    for batch in batches:
        many = batch["queries"].map(len).to_numpy()
        pair_row = np.repeat(np.arange(len(batch)), many)
        query = np.concatenate(batch["queries"].to_list()).astype(np.int64)
        for block in blocks:
            mine = np.flatnonzero(batch["n"].to_numpy()[pair_row] == block.length)
            for s in range(0, len(mine), PAIRS):
                at = mine[s : s + PAIRS]
                used, which = np.unique(pair_row[at], return_inverse=True)
                vectors = stacked(batch["v"].iloc[used], block.runs[j].shape[1])[which]
                part = exact(vectors, block.runs[j][[block.place[int(q)] for q in query[at]]], lambda a, b: (a * b).sum(axis=1))
                ids = batch["vec_id"].to_numpy(np.int64)[pair_row[at]]
                yield entries(query[at], j, batch["row"].to_numpy(np.int64)[pair_row[at]], ids, part)


class Lists:
    """The stored vectors, a column for each run of dimensions."""

    def __init__(self, vectors: DataFrame, lists: int):
        cut = lambda j: F.floor(F.size("v") * j / lists).cast("int")
        runs = [F.slice("v", cut(j) + 1, cut(j + 1) - cut(j)).alias(f"v{j}") for j in range(lists)]
        self.number = lists
        self.table = written(vectors.select(F.monotonically_increasing_id().alias("row"), "vec_id", F.size("v").alias("n"), *runs), "vectors")

    def column(self, j: int) -> DataFrame:
        return self.table.select("row", "vec_id", "n", F.col(f"v{j}").alias("v"))

    def each(self, task: Callable, blocks) -> DataFrame:
        """ENTRY rows that ``task(batches, blocks, j)`` finds in every list, each list in tasks of its own."""
        found = [self.column(j).mapInPandas(lambda it, j=j: task(it, blocks.value, j), ENTRY) for j in range(self.number)]
        return reduce(DataFrame.unionByName, found)

    def lookups(self, wanted: DataFrame, blocks) -> DataFrame:
        """ENTRY rows for ``wanted(query, row, list)``."""
        found = []
        for j in range(self.number):
            named = wanted.where(F.col("list") == j).groupBy("row").agg(F.collect_list("query").alias("queries"))  # a block of queries at most
            found.append(self.column(j).join(named, "row").mapInPandas(lambda it, j=j: looked_up(it, blocks.value, j), ENTRY))
        return reduce(DataFrame.unionByName, found)

    def missing(self, known: DataFrame) -> DataFrame:
        """(query, row, list) that ``known(query, row, seen)`` lacks; ``seen`` has a bit for each list."""
        every = F.explode(F.array(*[F.lit(j) for j in range(self.number)]))
        return known.select("query", "row", "seen", every.alias("list")).where("shiftright(seen, list) & 1 = 0").select("query", "row", "list")


def best_of(df: DataFrame, by: list[str], most: int, *order) -> DataFrame:
    """The first ``most`` rows of every group; each task sends no more than that."""
    ranked = df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order)))
    return ranked.where(F.col("rank") <= most)


def top_k(vectors: DataFrame, is_query, k: int = 10, lists: int = 2, block: int = 2048, depth: int | None = None, log: list[dict] | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score) for the rows of ``vectors(vec_id, v)`` where ``is_query`` holds, against all rows.

    ``depth`` entries of each list are gathered in phase 1 (default 4 k).  ``log`` gets, for each block of
    queries, the numbers of entries that the lists sent in the three phases.
    """
    spark = vectors.sparkSession
    workers_import(spark)
    held = Lists(vectors, lists)
    asked = held.table.where(is_query)
    found, last = [], None
    while True:
        # The next block by row; a bounded sort, so that no block is over its size.
        mine = (asked if last is None else asked.where(F.col("row") > last)).orderBy("row").limit(block).toPandas()
        if not len(mine) and found:
            break
        whole = [np.concatenate([np.asarray(x) for x in r]) if len(r) else np.zeros(0) for r in zip(*(mine[f"v{j}"] for j in range(lists)), strict=True)]
        mine = mine.assign(whole=whole)
        blocks = [Block(g["row"].to_numpy(np.int64), g["vec_id"].to_numpy(np.int64), stacked(g["whole"], int(n)), lists) for n, g in mine.groupby("n")]
        found.append(_block(spark, held, blocks, k, depth or 4 * k, log))
        if len(mine) < block:
            break
        last = int(mine["row"].iloc[-1])
    ranked = reduce(DataFrame.unionByName, found)
    # Several vectors of one id may lie in different blocks.
    return best_of(ranked, ["query_id"], k, F.desc("score"), "vec_id").select("query_id", "rank", "vec_id", "score")


def _block(spark: SparkSession, held: Lists, blocks: list[Block], k: int, depth: int, log: list[dict] | None) -> DataFrame:
    sent = spark.sparkContext.broadcast(blocks)
    first = written(held.each(lambda it, b, j: heads(it, b, j, depth), sent), "heads")
    least = first.where("row < 0").groupBy("query", "list").agg(F.min("part").alias("least"))
    low = {(r["query"], r["list"]): r["least"] for r in least.toLocalIterator()}  # a number for each query of a bounded block and list
    named = written(best_of(first.where("row >= 0"), ["query", "list"], depth, F.desc("part"), "row").drop("rank"), "named")
    bit = F.expr("cast(sum(shiftleft(1, list)) AS int) AS seen")
    rest = held.missing(named.groupBy("query", "row").agg(bit))
    whole = named.unionByName(held.lookups(rest, sent)).groupBy("query", "row").agg(F.sum("part").alias("total"))
    kth = best_of(whole, ["query"], k, F.desc("total"), "row").where(F.col("rank") == k)
    cutoff = {r["query"]: r["total"] for r in kth.toLocalIterator()}  # one number for each query
    limits = []
    for b in blocks:
        b.share = [np.full(len(b.rows), -2 * MOST) for _ in range(held.number)]
        for i, q in enumerate(b.rows.tolist()):
            if q in cutoff:
                base = sum(low[q, j] for j in range(held.number))
                share = -((base - cutoff[q]) // held.number)  # the smallest whole entry that a total at the cutoff must have
                for j in range(held.number):
                    b.share[j][i] = share + low[q, j]
                limits.append((q, cutoff[q], base, max(0, share - 1)))
    told = spark.sparkContext.broadcast(blocks)
    # What a list withholds adds at most ``under`` to its smallest entry.
    bounds = spark.createDataFrame(limits, "query long, cutoff long, base long, under long")
    lows = spark.createDataFrame([(q, j, x) for (q, j), x in low.items()], "query long, list int, least long")
    gathered = written(held.each(sufficient, told), "gathered")
    # A few numbers for each query of a bounded block.
    above = gathered.join(F.broadcast(lows), ["query", "list"]).groupBy("query", "row").agg(F.sum(F.col("part") - F.col("least")).alias("known"), F.count("*").alias("parts"), F.sum("part").alias("total"), F.max("vec_id").alias("vec_id"), bit)
    reach = F.col("known") + (held.number - F.col("parts")) * F.col("under") + F.col("base")
    alive = above.join(F.broadcast(bounds), "query", "left").where(F.col("cutoff").isNull() | (reach >= F.col("cutoff")))
    alive = written(alive.select("query", "row", "vec_id", "total", "seen"), "alive")
    found = written(held.lookups(held.missing(alive), told), "found")
    if log is not None:
        log.append({"heads": named.count(), "looked_up": rest.count(), "sufficient": gathered.count(), "resolved": found.count()})
    scored = alive.select("query", "row", "vec_id", F.col("total").alias("part")).unionByName(found.select("query", "row", "vec_id", "part"))
    scored = scored.groupBy("query", "row", "vec_id").agg(F.sum("part").alias("score"))
    ids = spark.createDataFrame([(int(q), int(i)) for b in blocks for q, i in zip(b.rows, b.ids, strict=True)], "query long, query_id long")
    best = best_of(scored, ["query"], k, F.desc("score"), "vec_id").join(F.broadcast(ids), "query")
    best = written(best.select("query_id", "vec_id", "score"), "best")
    released(first, named, gathered, alive, found)
    return best


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op1: rows whose id is divisible by 100 against all other rows."""
    vectors = quantized(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    return top_k(vectors, F.col("vec_id") % 100 == 0)


SQL = """
WITH valid AS (
  SELECT DISTINCT vec_id, list_transform(embedding, lambda x: floor(1024 * CAST(x AS DOUBLE))) AS v
  FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
), scored AS (
  SELECT a.vec_id AS query_id, b.vec_id AS vec_id, CAST(list_inner_product(a.v, b.v) AS BIGINT) AS score
  FROM valid a JOIN valid b ON a.vec_id % 100 = 0 AND a.vec_id <> b.vec_id
), ranked AS (
  SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM scored
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 10
"""
