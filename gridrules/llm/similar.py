"""Near-duplicates by exact similarity: word-shingle sets whose Jaccard similarity is a share or more.

Each distinct text gets a SimHash fingerprint of its distinct shingles and ``BANDS`` list keys, each over ``ROWS`` minima of
permuted shingle hashes; two texts at similarity 0.8 share no list with a probability of 3 in a million.
Lists of several classes are compared in two steps.  First only fingerprints, sizes and keys travel: members of a list are compared
bit-sliced within ``RADIUS`` bits, where a pair at 0.8 differs in about 10 (texts below ``SHORT`` shingles all), sizes must
allow the similarity, and a pair counts in the first list that it shares.  Then the texts of those that have a partner left are
fetched and pairs of different classes are verified on the shingle sets themselves, so no false link stays.

A first round compares the members of the first lists in parts of ``block``; the second takes every pair of parts of the
lists that still hold more than one class.  Both rounds send forests of links.

Results for special inputs: texts without words link with one another; a text shorter than a shingle is one
shingle; rows without an id link others and take part in no choice; repeated rows go together; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrules.llm.components import components
from gridrules.llm.simhash import SEED, close_pairs
from gridrules.runtime import map_frames, released, shuffle_partitions, workers_import, written

WORDS, SHARE = 5, (4, 5)
BANDS, ROWS, RADIUS = 24, 4, 24
SHORT = 40  # shingles below which fingerprints decide nothing
FIRST_BANDS = 6  # bands of the first round
PAIRS = 65536  # pairs that are looked at together
SENT = 1_000_000  # keys that may be broadcast, 16 bytes each
_DRAWN = np.random.default_rng(SEED)
_FACTOR = _DRAWN.integers(0, 2**63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_OFFSET = _DRAWN.integers(0, 2**63, BANDS * ROWS, dtype=np.uint64)


def shingles(text: str | None, words_in_shingle: int = WORDS) -> np.ndarray:
    """Sorted distinct XXH64 of the word shingles of a whole text."""
    import xxhash

    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    n = min(words_in_shingle, len(words)) - 1
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.r_[0, ends[:-1] + 1]
    digest = xxhash.xxh64_intdigest
    return np.unique(np.array([digest(joined[a:b], SEED) for a, b in zip(starts[: len(words) - n].tolist(), ends[n:].tolist(), strict=True)], dtype=np.uint64))


def majority(values: np.ndarray) -> int:
    """SimHash of a shingle set."""
    count = np.zeros(64, dtype=np.int64)
    for s in range(0, len(values), 65536):
        part = values[s : s + 65536]
        count += np.unpackbits(part.view(np.uint8).reshape(len(part), 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * count > len(values), bitorder="little").view(np.uint64)[0])


def band_keys(values: np.ndarray) -> np.ndarray:
    """One list key a band, of 32 bits."""
    import xxhash

    low = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, dtype=np.uint64)
    for s in range(0, len(values), 4096):
        part = values[None, s : s + 4096] * _FACTOR[:, None] + _OFFSET[:, None]
        part ^= part >> np.uint64(29)
        part *= np.uint64(0xBF58476D1CE4E5B9)
        low = np.minimum(low, part.min(axis=1))
    return np.array([xxhash.xxh32_intdigest(low[ROWS * b : ROWS * b + ROWS].tobytes(), b) for b in range(BANDS)], dtype=np.uint32).view(np.int32)


def similar(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sorted sets have a Jaccard similarity of SHARE or more."""
    num, den = SHARE
    if den * min(len(a), len(b)) < num * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return den * both >= num * (len(a) + len(b) - both)


def partners(fingerprint: np.ndarray, size: np.ndarray, keys: np.ndarray, root: np.ndarray, part: np.ndarray, band: int) -> np.ndarray:
    """Positions of the members of one unit that may have a partner of another class in it."""
    i, j = close_pairs(fingerprint, RADIUS)
    # Fingerprints of few shingles scatter, so short texts are all compared.
    short = np.flatnonzero(size < SHORT)
    x, y = np.triu_indices(len(short), 1)
    i, j = np.concatenate([i, short[x]]), np.concatenate([j, short[y]])
    num, den = SHARE
    across = len(np.unique(part)) > 1
    found = np.zeros(len(size), dtype=bool)
    for s in range(0, len(i), PAIRS):
        a, b = i[s : s + PAIRS], j[s : s + PAIRS]
        may = (root[a] != root[b]) & (den * np.minimum(size[a], size[b]) >= num * np.maximum(size[a], size[b]))
        if across:
            may &= part[a] != part[b]
        a, b = a[may], b[may]
        here = (keys[a] == keys[b]).argmax(axis=1) == band  # members of a list share its key at least
        found[a[here]] = found[b[here]] = True
    return np.flatnonzero(found)


def by_unit(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """The units of a sorted partition, one in memory at a time."""
    held: list[pd.DataFrame] = []
    for batch in batches:
        key = batch["unit"].to_numpy(np.int64)
        edge = np.flatnonzero(np.r_[True, key[1:] != key[:-1], True])
        for s, e in zip(edge[:-1], edge[1:], strict=True):
            if held and held[0]["unit"].iloc[0] != key[s]:
                yield pd.concat(held)
                held.clear()
            held.append(batch.iloc[s:e])
    if held:
        yield pd.concat(held)


def chosen(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """(unit, node, root) of the members that have a partner."""
    out, rows = [], 0
    for unit in by_unit(batches):
        if len(unit) < 2:
            continue
        keys = np.stack(unit["keys"].to_list())
        at = partners(unit["fp"].to_numpy(np.int64).view(np.uint64), unit["size"].to_numpy(np.int64), keys, unit["root"].to_numpy(np.int64), unit["mine"].to_numpy(np.int64), int(unit["band"].iloc[0]))
        if len(at):
            out.append(unit.iloc[at][["unit", "node", "root"]])
            rows += len(at)
        if rows > 10_000:
            yield pd.concat(out)
            out, rows = [], 0
    if out:
        yield pd.concat(out)


def unit_links(texts: list[str], nodes: np.ndarray, roots: np.ndarray | None = None) -> pd.DataFrame:
    """Verified links that span the classes of one unit; members of one root are linked already."""
    sets = [shingles(t) for t in texts]
    i, j = close_pairs(np.array([majority(s) for s in sets], dtype=np.uint64), RADIUS)
    short = np.flatnonzero([len(s) < SHORT for s in sets])
    x, y = np.triu_indices(len(short), 1)
    i, j = np.concatenate([i, short[x]]), np.concatenate([j, short[y]])
    label = np.unique(roots, return_inverse=True)[1] if roots is not None else np.arange(len(sets))
    u, v = [], []
    for s in range(0, len(i), PAIRS):
        a, b = i[s : s + PAIRS], j[s : s + PAIRS]
        apart = label[a] != label[b]
        for x, y in zip(a[apart].tolist(), b[apart].tolist(), strict=True):
            if label[x] != label[y] and similar(sets[x], sets[y]):
                label[label == label[y]] = label[x]
                u.append(nodes[x])
                v.append(nodes[y])
    return pd.DataFrame({"u": np.array(u, np.int64), "v": np.array(v, np.int64)})


def units(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Links of the units of a sorted partition."""
    for unit in by_unit(batches):
        rows = unit.drop_duplicates("node")
        yield unit_links(rows["text"].tolist(), rows["node"].to_numpy(np.int64), rows["root"].to_numpy(np.int64))


def sized(keys: DataFrame) -> DataFrame:
    """``keys`` written, and sent to all tasks if it has no more than ``SENT`` rows of one or two numbers; else it is joined by a shuffle."""
    keys = written(keys, "keys")
    return F.broadcast(keys) if keys.count() <= SENT else keys


def _links(nodes: DataFrame, bands: int, texts: DataFrame, block: int, across: bool) -> DataFrame:
    """Verified links (u, v) between members of the first ``bands`` lists of ``nodes(node, fp, size, keys, root)``; parts meet one another if ``across``."""
    spark = nodes.sparkSession
    tasks = shuffle_partitions(spark)
    # A list is a band's number and its key.
    listed = nodes.select("node", "root", F.posexplode(F.slice("keys", 1, bands)).alias("band", "key"))
    mixed = listed.groupBy("band", "key").agg(F.count("*").alias("n"), F.min("root").alias("low"), F.max("root").alias("high")).where("low < high")
    mixed = written(mixed.select("band", "key", F.ceil(F.col("n") / block).cast("int").alias("parts")), "lists")
    mine = F.pmod(F.xxhash64("band", "key", "node"), F.col("parts")).cast("int")
    dealt = listed.select("node", "band", "key").join(mixed, ["band", "key"]).select("node", "band", "key", "parts", mine.alias("mine"))
    if across:
        dealt = dealt.select("node", "band", "key", "mine", F.explode(F.expr("sequence(0, parts - 1)")).alias("other"))
    else:
        dealt = dealt.select("node", "band", "key", "mine", F.col("mine").alias("other"))
    unit = F.xxhash64("band", "key", F.least("mine", "other"), F.greatest("mine", "other")).alias("unit")
    small = dealt.select(unit, "node", "band", "mine").join(nodes.select("node", "fp", "size", "keys", "root"), "node")
    small = small.repartition(tasks, "unit").sortWithinPartitions("unit")
    wanted = written(map_frames(small, chosen, "unit long, node long, root long", 2048), "wanted")
    asked = written(texts.join(sized(wanted.select("node").distinct()), "node", "left_semi").dropDuplicates(["node"]), "asked")
    rows = wanted.join(asked, "node").select("unit", "node", "root", "text").repartition(tasks, "unit").sortWithinPartitions("unit")
    links = written(map_frames(rows, units, "u long, v long", 64), "links")
    released(mixed, wanted, asked)
    return links


def classes(docs: DataFrame, block: int = 512) -> DataFrame:
    """(doc_id, node, root, component_id) for every row of ``docs(doc_id, text)``; component_id is the smallest doc_id reachable."""
    workers_import(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    node = F.xxhash64("text")

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            sets = [shingles(t) for t in batch["text"]]
            prints = np.array([majority(s) for s in sets], dtype=np.uint64).view(np.int64)
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "node": batch["node"], "fp": prints, "size": [len(s) for s in sets], "keys": [band_keys(s) for s in sets]})

    texts = rows.select(node.alias("node"), "text")
    marked = written(map_frames(rows.select("doc_id", node.alias("node"), "text"), task, "doc_id long, node long, fp long, size int, keys array<int>"), "marked")
    one = written(marked.groupBy("node").agg(F.min("doc_id").alias("least"), *[F.first(c).alias(c) for c in ("fp", "size", "keys")]), "nodes")
    links = _links(one.withColumn("root", F.col("node")), FIRST_BANDS, texts, block, False)
    found = written(components(links), "found")
    rooted = one.join(found, "node", "left").select("node", "fp", "size", "keys", F.coalesce("root", "node").alias("root"))
    every = written(rooted, "every")
    more = _links(every, BANDS, texts, block, True)
    linked = written(components(links.unionByName(more)), "linked")
    rooted = written(one.join(linked, "node", "left").select("node", "least", F.coalesce("root", "node").alias("root")), "rooted")
    least = written(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "least")
    member = written(rooted.join(least, "root").select("node", "root", "component_id"), "members")
    released(one, found, every, links, more, linked, rooted, least)
    return marked.select("doc_id", "node").join(member, "node")


def representatives(docs: DataFrame, block: int = 512) -> DataFrame:
    """One row of ``docs(doc_id, text, ...)`` for each class, that with the smallest id, with all its columns.

    Unrelated texts under one id are of different classes and all stay; of similar texts under one id the one with the smallest hash stays, of
    repeated rows any one.  Rows without an id all stay.
    """
    found = written(classes(docs.select("doc_id", "text"), block), "classes")
    first = found.where(F.col("doc_id") == F.col("component_id")).groupBy("root").agg(F.min(F.struct("doc_id", "node")).alias("least"), F.count("*").alias("rows"))
    first = written(first.select(F.col("least.doc_id").alias("first"), F.col("least.node").alias("its"), "rows"), "first")
    node = F.xxhash64(F.coalesce("text", F.lit("")))
    ends = lambda of: (docs["doc_id"] == of["first"]) & (node == of["its"])
    # Those that go are fewer than those that stay, and those of which only one of several rows stays fewer still.
    pairs = found.where("doc_id IS NOT NULL").select(F.col("doc_id").alias("first"), F.col("node").alias("its"))
    several = first.where(F.col("rows") > 1).select("first", "its")
    gone = sized(pairs.exceptAll(first.select("first", "its")).unionByName(several).distinct())
    kept = docs.where(F.col("doc_id").isNotNull()).join(gone, ends(gone), "left_anti")
    if several.limit(1).count():
        name = "node"
        while name in docs.columns:
            name += "_"
        some = sized(several)
        again = docs.join(some, ends(some), "left_semi").withColumn(name, node).dropDuplicates(["doc_id", name]).drop(name)
        kept = kept.unionByName(again)
    return kept.unionByName(docs.where(F.col("doc_id").isNull()))
