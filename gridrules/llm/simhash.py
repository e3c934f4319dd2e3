"""SimHash near-duplicates: exact bit-sliced search of all fingerprint pairs within a radius.

Texts become 64-bit fingerprints; from there on only distinct fingerprints travel, so copies of a text cost
one row however many there are.  Two fingerprints that differ in at most ``radius`` bits agree in at least
two of ``radius + 2`` bit groups, so each goes to one list for every pair of groups.  Lists longer than
``block`` are dealt into salted parts and every pair of parts is a unit of work of its own.  A unit stores
its fingerprints as vertical bit planes; 64 comparisons advance with each word operation, carry-save
counters add up the differing bits, and rows of the unit are abandoned once all their distances exceed the
radius.  A unit sends a spanning forest of the links it found, never all pairs; links become classes by
connected components.

Results for special inputs: a null or empty text has fingerprint zero and links like any other; rows with
a null ``doc_id`` are returned with their class, which takes its id from the other members (null if there
are none); repeated rows are returned as often as they come; texts of any length are taken whole; an empty
table gives no rows; columns beyond ``doc_id`` and ``text`` are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.llm.components import components, forest
from gridrules.runtime import map_frames, shuffle_partitions, workers_import, written

SEED = 42
ONES = np.uint64(0xFFFFFFFFFFFFFFFF)


def fingerprint(text: str | None, words_in_shingle: int = 3) -> int:
    """Majority of the bits of XXH64 over the word shingles of a whole text."""
    import xxhash

    words = (text or "").encode().lower().split()  # bytes: A-Z and ASCII white space only
    if not words:
        return 0
    if len(words) < words_in_shingle:
        hashes = [xxhash.xxh64_intdigest(b" ".join(words), SEED)]
    else:
        joined = b" ".join(words)
        ends = np.cumsum([len(w) + 1 for w in words]) - 1
        starts = np.r_[0, ends[:-1] + 1]
        digest = xxhash.xxh64_intdigest
        n = words_in_shingle - 1
        hashes = [digest(joined[a:b], SEED) for a, b in zip(starts[: len(words) - n].tolist(), ends[n:].tolist(), strict=True)]
    values = np.array(hashes, dtype=np.uint64)
    count = np.zeros(64, dtype=np.int64)
    for s in range(0, len(values), 65536):
        part = values[s : s + 65536]
        count += np.unpackbits(part.view(np.uint8).reshape(len(part), 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * count > len(values), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, words_in_shingle: int = 3) -> DataFrame:
    """(doc_id, fp long) for every row."""
    workers_import(docs.sparkSession)

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            values = np.array([fingerprint(t, words_in_shingle) for t in batch["text"]], dtype=np.uint64)
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "fp": values.view(np.int64)})

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return map_frames(rows, task, "doc_id long, fp long")


def close_pairs(values: np.ndarray, radius: int, row_block: int = 256) -> tuple[np.ndarray, np.ndarray]:
    """Positions i < j of all pairs of 64-bit values that differ in at most ``radius`` bits."""
    n = len(values)
    words = -(-n // 64)
    bits = np.zeros((64, 64 * words), dtype=np.uint8)
    bits[:, :n] = np.unpackbits(values.astype("<u8").view(np.uint8).reshape(n, 8), axis=1, bitorder="little").T
    planes = np.packbits(bits, axis=1, bitorder="little").view(np.uint64)
    slices = (radius + 1).bit_length()  # counters hold 0 .. 2**slices - 1, then the overflow plane takes over
    lane = np.arange(64 * words)
    found: list[tuple[np.ndarray, np.ndarray]] = []
    for s in range(0, n, row_block):
        rows = np.arange(s, min(n, s + row_block))
        first = s // 64  # lanes before the rows are done
        part = planes[:, first:]
        dead = (lane[None, 64 * first :] <= rows[:, None]) | (lane[None, 64 * first :] >= n)
        over = np.packbits(dead, axis=1, bitorder="little").view(np.uint64).copy()
        counter = [np.zeros_like(over) for _ in range(slices)]
        for b in range(64):
            carry = part[b][None, :] ^ np.where(bits[b, rows], ONES, np.uint64(0))[:, None]
            for c in counter:
                carry, c[:] = c & carry, c ^ carry
            over |= carry
            if b % 4 == 3:
                over |= _exceeds(counter, radius)
                alive = (over != ONES).any(axis=1)
                if not alive.any():
                    break
                if 2 * alive.sum() < len(rows):
                    rows, over, counter = rows[alive], over[alive], [c[alive] for c in counter]
        else:
            over |= _exceeds(counter, radius)
            near = np.unpackbits((~over).view(np.uint8), axis=1, bitorder="little")
            i, j = np.nonzero(near)
            found.append((rows[i], j + 64 * first))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True)) if found else (np.zeros(0, int), np.zeros(0, int))


def _exceeds(counter: list[np.ndarray], radius: int) -> np.ndarray:
    """Lanes whose counter is above the radius, by comparing bit slices from the top."""
    above, same = np.zeros_like(counter[0]), np.full_like(counter[0], ONES)
    for k in reversed(range(len(counter))):
        if radius >> k & 1:
            same &= counter[k]
        else:
            above |= same & counter[k]
            same &= ~counter[k]
    return above


def group_masks(radius: int) -> list[int]:
    """One bit mask for each pair of the radius + 2 bit groups."""
    cuts = np.linspace(0, 64, radius + 3).astype(int)
    group = [sum(1 << b for b in range(s, e)) for s, e in zip(cuts[:-1], cuts[1:], strict=True)]
    return [a | b for a, b in combinations(group, 2)]


def units(batches: Iterator[pd.DataFrame], radius: int, tile: int) -> Iterator[pd.DataFrame]:
    """Forests of the links in the units of a sorted partition; small units share a comparison."""
    held: list[tuple[np.ndarray, np.ndarray]] = []

    def links(values: np.ndarray) -> pd.DataFrame:
        values = np.unique(values)
        i, j = close_pairs(values, radius)
        u, v = forest(values[i].view(np.int64), values[j].view(np.int64))
        return pd.DataFrame({"u": u, "v": v})

    def closed(key: np.ndarray, fp: np.ndarray) -> Iterator[pd.DataFrame]:
        """Whole units: those of one fingerprint have no pair; the rest is compared in tiles."""
        edge = np.flatnonzero(np.r_[True, key[1:] != key[:-1], True])
        sizes = np.diff(edge)
        start = None
        for s, e, size in zip(edge[:-1], edge[1:], sizes, strict=True):
            if size < 2:
                continue
            if start is not None and len(start) + size > tile:
                yield links(start)
                start = None
            start = fp[s:e] if start is None else np.concatenate([start, fp[s:e]])
        if start is not None:
            yield links(start)

    for batch in batches:
        held.append((batch["unit"].to_numpy(), batch["fp"].to_numpy().view(np.uint64)))
        if sum(len(k) for k, _ in held) < 16 * tile:
            continue
        key, fp = (np.concatenate(x) for x in zip(*held, strict=True))
        cut = int(np.searchsorted(key, key[-1]))  # the last unit may go on
        held = [(key[cut:], fp[cut:])]
        if cut:
            yield from closed(key[:cut], fp[:cut])
    if held:
        yield from closed(*(np.concatenate(x) for x in zip(*held, strict=True)))


def close_links(values: DataFrame, radius: int, block: int) -> DataFrame:
    """Edges (u, v) that span the classes of ``values(fp long)``, distinct, under distance <= radius."""
    spark = values.sparkSession
    masks = group_masks(radius)
    # The list of a fingerprint for one pair of groups: its bits there, and the pair's number.
    keys = F.array(*[F.xxhash64(F.lit(t), F.col("fp").bitwiseAND(F.lit(m - 2**64 if m >= 2**63 else m))) for t, m in enumerate(masks)])
    listed = written(values.select("fp", F.explode(keys).alias("list")), "lists")
    long = written(listed.groupBy("list").count().where(F.col("count") > block).select("list", F.ceil(F.col("count") / block).cast("int").alias("parts")), "long")
    dealt = listed.join(long, "list", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    mine = F.pmod(F.xxhash64(F.lit("part"), "fp"), F.col("parts")).cast("int")
    other = F.explode(F.when(F.col("parts") == 1, F.array(F.lit(0))).otherwise(F.expr("sequence(0, parts - 1)")))
    dealt = dealt.select("list", "fp", mine.alias("mine"), other.alias("other"))
    unit = F.xxhash64("list", F.least("mine", "other"), F.greatest("mine", "other"))
    split = dealt.select(unit.alias("unit"), "fp").repartition(shuffle_partitions(spark), "unit").sortWithinPartitions("unit")
    return split.mapInPandas(lambda it: units(it, radius, 4 * block), "u long, v long")


def near_duplicates(docs: DataFrame, radius: int = 2, words_in_shingle: int = 3, block: int = 256) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row of ``docs(doc_id, text)``.

    Fingerprints link at ``radius`` or fewer differing bits; component_id is the smallest doc_id reachable.
    """
    marked = written(fingerprints(docs, words_in_shingle), "fingerprints")
    classes = written(marked.groupBy("fp").agg(F.min("doc_id").alias("least")), "classes")
    # Written, so that finding links and contracting them don't need workers at the same time.
    linked = components(written(close_links(classes.select("fp"), radius, block), "links"))
    rooted = classes.join(linked.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    rooted = written(rooted, "rooted")
    least = written(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "least")
    member = written(rooted.join(least, "root").select("fp", "component_id"), "members")
    shown = F.lpad(F.lower(F.hex("fp")), 16, "0")
    return marked.join(member, "fp").select("doc_id", shown.alias("fingerprint"), "component_id")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op4: fingerprint and class of every document."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
