"""Near-duplicate vectors by a pivot-permutation index.

A bounded sample of vectors serves as reference points.  Each vector is described by its ``prefix`` nearest
references in order and posted to the inverted list of each of them; vectors that share at least ``shared``
references of their prefixes are candidates, and candidates are verified by their cosine in double
precision.  Lists are dealt by label; a list longer than ``block`` is dealt into salted parts, and each
pair of parts is compared on its own.  A pair that meets in several lists counts in the list of its
smallest common reference only.

Equal vectors of one label are one entry with a multiplicity, so copies are never expanded.  A unit sends
the number of links of its entries and a spanning forest, not the pairs.

The sample holds at most ``most_pivots`` vectors, those with the smallest hashes of their values, twice the
square root of the number of entries or fewer; every vector is indexed.  Recall against brute force is
measured in the tests.

Results for special inputs: vectors that are null, zero or hold null or non-finite components, and those
without a label, link with nothing and are returned; a null ``vec_id`` is no component id, so a component
without any other has a null one and is kept; repeated rows count as further vectors; vectors of different
lengths never link; an empty table gives no rows; columns beyond the three that are read may have any name.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.llm.components import components, forest
from gridrules.runtime import shuffle_partitions, workers_import, written


def units_of(vectors: np.ndarray) -> np.ndarray:
    """Vectors scaled to length one; the largest component is taken out first, so squares can't overflow."""
    scaled = vectors / np.abs(vectors).max(axis=1, keepdims=True)
    return scaled / np.sqrt((scaled * scaled).sum(axis=1, keepdims=True))


def described(batches: Iterator[pd.DataFrame], pivots: dict[int, np.ndarray], prefix: int) -> Iterator[pd.DataFrame]:
    """Adds the numbers of the ``prefix`` nearest pivots, nearest first (-1 where a length has no pivot)."""
    for batch in batches:
        lengths = batch["embedding"].map(len).to_numpy()
        nearest: list = [None] * len(batch)
        for length in np.unique(lengths):
            at = np.flatnonzero(lengths == length)
            if int(length) not in pivots:
                for i in at:
                    nearest[i] = np.array([-1], dtype=np.int32)
                continue
            near = units_of(np.stack(batch["embedding"].iloc[at].to_list()).astype(np.float64)) @ pivots[int(length)].T
            m = min(prefix, near.shape[1])
            best = np.argpartition(-near, m - 1, axis=1)[:, :m]
            best = np.take_along_axis(best, np.argsort(-np.take_along_axis(near, best, axis=1), axis=1, kind="stable"), axis=1)
            for i, row in zip(at, best.astype(np.int32), strict=True):
                nearest[i] = row
        yield batch.assign(nearest=nearest)


def compared(batches: Iterator[pd.DataFrame], least: float, shared: int) -> Iterator[pd.DataFrame]:
    """Links of each unit of a sorted partition: counts (v null) and forest edges (n null)."""
    held: list[pd.DataFrame] = []
    for batch in batches:
        held.append(batch)
        if batch["unit"].iloc[0] == batch["unit"].iloc[-1] and held[0]["unit"].iloc[0] == batch["unit"].iloc[0]:
            continue
        rows = pd.concat(held, ignore_index=True)
        last = rows["unit"].to_numpy() == rows["unit"].iloc[-1]
        held = [rows[last]]
        yield from _units(rows[~last], least, shared)
    if held:
        yield from _units(pd.concat(held, ignore_index=True), least, shared)


def _units(rows: pd.DataFrame, least: float, shared: int) -> Iterator[pd.DataFrame]:
    unit = rows["unit"].to_numpy()
    edge = np.flatnonzero(np.r_[True, unit[1:] != unit[:-1]])
    parts = [x for s, e in zip(edge, np.r_[edge[1:], len(unit)], strict=True) if e - s > 1 and (x := _links(rows.iloc[s:e], least, shared)) is not None]
    if parts:
        yield pd.concat(parts, ignore_index=True)


def _links(rows: pd.DataFrame, least: float, shared: int) -> pd.DataFrame | None:
    """Links between the entries of one unit, whose list is that of pivot ``pivot``.

    Parts ``mine`` of a unit say which pairs belong to it: those of two different parts, or all of one part.
    """
    entry, many, pivot = rows["entry"].to_numpy(), rows["many"].to_numpy(), int(rows["pivot"].iloc[0])
    part = rows["mine"].to_numpy()
    nearest = np.stack(rows["nearest"].to_list())
    # Shared-pivot counts: a pair's common references, from which the smallest says where it counts.
    names, at = np.unique(nearest, return_inverse=True)
    has = np.zeros((len(rows), len(names)), dtype=np.float32)
    has[np.repeat(np.arange(len(rows)), nearest.shape[1]), at.ravel()] = 1
    common = has @ has.T
    before = has[:, names < pivot]
    here = (common >= min(shared, nearest.shape[1])) & ~((before @ before.T) > 0)
    if len(np.unique(part)) > 1:
        here &= part[:, None] != part[None, :]
    i, j = np.nonzero(np.triu(here, 1))
    if not len(i):
        return None
    units = units_of(np.stack(rows["embedding"].to_list()).astype(np.float64))
    cosine = np.concatenate([np.einsum("ij,ij->i", units[i[s : s + 65536]], units[j[s : s + 65536]]) for s in range(0, len(i), 65536)])
    linked = cosine >= least
    i, j = i[linked], j[linked]
    if not len(i):
        return None
    n = np.bincount(i, many[j], len(rows)) + np.bincount(j, many[i], len(rows))
    some = np.flatnonzero(n)
    u, v = forest(entry[i], entry[j])
    counts = pd.DataFrame({"u": entry[some], "v": pd.array([None] * len(some), dtype="Int64"), "n": pd.array(n[some].astype(np.int64), dtype="Int64")})
    edges = pd.DataFrame({"u": u, "v": pd.array(v, dtype="Int64"), "n": pd.array([None] * len(u), dtype="Int64")})
    return pd.concat([counts, edges], ignore_index=True)


def near_duplicates(vectors: DataFrame, least: float = 0.98, prefix: int = 8, shared: int = 2, most_pivots: int = 2048, block: int = 512) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row of ``vectors(vec_id, embedding, label)``."""
    spark = vectors.sparkSession
    workers_import(spark)
    finite = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < float("inf")))
    real = F.col("label").isNotNull() & F.col("embedding").isNotNull() & finite & F.exists("embedding", lambda x: x != 0)
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding"), "label")
    valid = rows.where(real)
    entries = valid.groupBy("label", "embedding").agg(F.min("vec_id").alias("vec_id"), F.count("*").alias("many"))
    entries = written(entries.withColumn("entry", F.monotonically_increasing_id()), "entries")
    total = entries.count()
    wanted = int(min(most_pivots, max(16, 2 * total**0.5)))
    sample = entries.orderBy(F.xxhash64("embedding"), "embedding").limit(wanted).select("embedding").toPandas()  # at most most_pivots rows
    lengths = sample["embedding"].map(len)
    pivots = {int(n): units_of(np.stack(g.to_list())) for n, g in sample["embedding"].groupby(lengths)}
    sent = spark.sparkContext.broadcast(pivots)  # bounded by most_pivots
    schema = f"entry long, many long, label {dict(entries.dtypes)['label']}, embedding array<double>, nearest array<int>"
    indexed = entries.select("entry", "many", "label", "embedding").mapInPandas(lambda it: described(it, sent.value, prefix), schema)
    indexed = written(indexed, "indexed")
    key = F.xxhash64("label", F.size("embedding"), "pivot").alias("list")
    posted = indexed.select("*", F.explode("nearest").alias("pivot"))
    long = written(posted.groupBy(key).count().where(F.col("count") > block).select("list", F.ceil(F.col("count") / block).cast("int").alias("parts")), "long")
    dealt = posted.withColumn("list", key).join(long, "list", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    mine = F.pmod(F.xxhash64(F.lit("part"), "entry"), F.col("parts")).cast("int")
    other = F.explode(F.when(F.col("parts") == 1, F.array(F.lit(0))).otherwise(F.expr("sequence(0, parts - 1)")))
    dealt = dealt.withColumn("mine", mine).withColumn("other", other)
    unit = F.xxhash64("list", F.least("mine", "other"), F.greatest("mine", "other")).alias("unit")
    split = dealt.select(unit, "pivot", "mine", "entry", "many", "embedding", "nearest").repartition(shuffle_partitions(spark), "unit").sortWithinPartitions("unit")
    found = written(split.mapInPandas(lambda it: compared(it, least, shared), "u long, v long, n long"), "links")
    counts = found.where("v is null").groupBy(F.col("u").alias("entry")).agg(F.sum("n").alias("n"))
    roots = components(found.where("v is not null").select("u", "v")).withColumnRenamed("node", "entry")
    member = entries.join(counts, "entry", "left").join(roots, "entry", "left")
    member = member.select("label", "embedding", "vec_id", (F.coalesce("n", F.lit(0)) + F.col("many") - 1).alias("n_links"), F.coalesce("root", "entry").alias("root"))
    member = written(member, "members")
    smallest = written(member.groupBy("root").agg(F.min("vec_id").alias("component_id")), "smallest")
    classes = written(member.join(smallest, "root").select("label", "embedding", "n_links", "component_id", F.lit(True).alias("found")), "classes")
    # Rows that link with nothing have no class.
    linked = valid.join(classes, ["label", "embedding"]).select("vec_id", "n_links", "component_id")
    alone = rows.where(~F.coalesce(real, F.lit(False))).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op3: links and components of all vectors."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


SQL = """
WITH RECURSIVE rows AS (
  SELECT row_number() OVER () AS r, vec_id, label, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings
), valid AS (
  SELECT * FROM rows WHERE label IS NOT NULL AND e IS NOT NULL
    AND len(list_filter(e, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0
), links AS (
  SELECT a.r AS a, b.r AS b, b.vec_id AS vec_id FROM valid a JOIN valid b ON a.label = b.label AND a.r <> b.r AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= 0.98
), reached AS (
  SELECT r AS a, r AS b FROM rows UNION SELECT reached.a, links.b FROM reached JOIN links ON reached.b = links.a
), component AS (
  SELECT a, min(vec_id) AS component_id FROM reached JOIN rows ON b = r GROUP BY a
), counted AS (
  SELECT a, count(*) AS n FROM links GROUP BY a
)
SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, component_id, vec_id IS NOT DISTINCT FROM component_id AS kept
FROM rows JOIN component ON r = component.a LEFT JOIN counted ON r = counted.a
"""
