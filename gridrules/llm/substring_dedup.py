"""Removal of byte strings that also start in a document with a smaller id, by suffix arrays over shards.

Only places that can match are sorted.  Every ``window`` bytes have a smallest gram of ``gram`` bytes under
a hash (their anchor), and equal windows have equal anchors; consecutive windows with one anchor form a
block.  Anchors deal blocks to shards:

1. Each task sends, per shard, the anchor and a digest of each block.  A shard learns which anchors lie in
   two documents and which blocks are copies.  Equal blocks share one entry: all but those of the smallest
   document are removed whole, and one representative goes on if another block of its anchor also shares
   the bytes on the left or on the right of it, half of what a common window has beside its anchor.
2. Representatives fetch their bytes from their documents and meet again in their shard.
3. A shard concatenates them, sorts their suffixes by induced sorting and computes the permuted common
   prefixes; runs of suffixes that share ``window`` bytes give each window the smallest document it occurs
   in.
4. Every document collects its removed ranges.

Tables between the steps hold packed arrays, a few rows for each task and shard; there are at least twice as many
shards as shuffle partitions, and one for each ``SHARD`` bytes of input by the optimizer's estimate.  Blocks are compared by 96 bits and more of
digests; what differs is compared byte by byte.

Results for special inputs: a null text is empty; a null ``doc_id`` keeps its whole text and removes nothing
elsewhere; rows with one ``doc_id`` never remove from each other; repeated rows are returned as often as
they come, each with its own result; texts of any length are taken whole; an empty table gives no rows;
other columns are kept as they are, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.llm.suffixes import permuted_common_prefixes, suffix_array
from gridrules.runtime import estimated_bytes, map_frames, shuffle_partitions, workers_import, written

BUFFER = 1 << 17  # bytes of documents that are hashed at once; what they need fits into a core's cache
SENT = 1 << 17  # blocks that are sent at once
SHARD = 1 << 26  # estimated bytes of input that get a shard of their own
MOST_SHARDS = 1 << 22
U = np.uint64
# Odd multipliers of the hashes; any would do.
MIX = [U(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB, 0xD6E8FEB86659FD93)]
BASE = U(0x5851F42D4C957F2D)
# XXH64 primes, so that numpy and Spark's xxhash64 deal documents alike.
P1, P2, P3, P4, P5 = (U(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))

BLOCKS = np.dtype([("near", "<u4"), ("digest", "<u8"), ("left", "<u2"), ("right", "<u2"), ("doc", "<i8"), ("key", "<u4"), ("start", "<u4"), ("size", "u1")])
RANGES = np.dtype([("doc", "<i8"), ("key", "<u4"), ("start", "<u4"), ("end", "<u4")])
ASKED = np.dtype([("doc", "<i8"), ("key", "<u4"), ("start", "<u4"), ("size", "u1"), ("group", "u1"), ("shard", "<u4")])
HELD = np.dtype([("doc", "<i8"), ("key", "<u4"), ("start", "<u4"), ("size", "u1"), ("group", "u1")])
GROUPS = 8  # of anchors in a shard, sorted one after the other: smaller arrays stay in a core's cache


def rotated(x: np.ndarray, r: int) -> np.ndarray:
    return (x << U(r)) | (x >> U(64 - r))


def long_hash(values: np.ndarray) -> np.ndarray:
    """XXH64 with seed 42 of 8-byte integers, as Spark's xxhash64 gives it."""
    with np.errstate(over="ignore"):
        h = np.full(len(values), U(42) + P5 + U(8), dtype=np.uint64)
        h ^= rotated(values.astype(np.int64).view(np.uint64) * P2, 31) * P1
        h = rotated(h, 27) * P1 + P4
        h ^= h >> U(33)
        h *= P2
        h ^= h >> U(29)
        h *= P3
        h ^= h >> U(32)
    return h


def part_of(doc: np.ndarray, parts: int) -> np.ndarray:
    return long_hash(doc).view(np.int64) % parts


def sliding(x: np.ndarray, width: int, least: bool) -> np.ndarray:
    """Minimum (or maximum) of every ``width`` consecutive values."""
    pick = np.minimum if least else np.maximum
    span = 1
    while 2 * span <= width:
        x = pick(x[:-span], x[span:])
        span *= 2
    return pick(x[: len(x) - (width - span)], x[width - span :]) if width > span else x


_POWERS: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i for i < n, modulo 2**64."""
    if len(_POWERS.get("up", ())) < n:
        size = 1 << max(18, (n - 1).bit_length())
        for name, base in (("up", BASE), ("down", U(pow(int(BASE), -1, 2**64)))):
            steps = np.full(size, base, dtype=np.uint64)
            steps[0] = 1
            _POWERS[name] = np.cumprod(steps, dtype=np.uint64)
    return _POWERS["up"][:n], _POWERS["down"][:n]


def blocks_of(texts: list[bytes], window: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text number, anchor hash, BLOCKS without doc and key) for the blocks of the given texts."""
    nothing = np.zeros(0, int), np.zeros(0, np.uint64), np.zeros(0, BLOCKS)
    size = np.array([len(t) for t in texts], dtype=np.int64)
    data = np.frombuffer(b"".join(texts), dtype=np.uint8)
    n = len(data)
    if n < window:
        return nothing
    begin = np.cumsum(size) - size
    grams = window - gram + 1
    wide = np.zeros(n + gram + 8, dtype=np.uint8)
    wide[:n] = data
    words = np.ndarray(n + gram + 1, dtype="<u8", buffer=wide, strides=(1,))
    with np.errstate(over="ignore"):
        x = words[:n] * MIX[0]
        for i, at in enumerate(range(8, gram - 7, 8)):
            x += words[at : at + n] * MIX[1 + i % 3]
            x = rotated(x, 23)
        x += words[gram - 8 : gram - 8 + n] * MIX[3]
        x ^= x >> U(29)
        x *= MIX[1]
        x ^= x >> U(32)
        place = np.arange(n)
        whole = np.repeat(begin + size, size) - place  # bytes left in the text
        x[whole < gram] = U(2**64 - 1)
        least = sliding(x[: n - gram + 1], grams, True)  # of the window that starts here
        valid = whole[: len(least)] >= window
        start = np.flatnonzero(valid)
        if not len(start):
            return nothing
        value = least[start]
        # Anchors: positions that hold the minimum of a valid window; each window's is the first that holds it.
        shown = np.where(valid, least, U(0))
        padded = np.r_[np.zeros(grams - 1, np.uint64), shown, np.zeros(grams - 1, np.uint64)]
        is_anchor = sliding(padded, grams, False) == x[: len(padded) - grams + 1]
        anchor = np.flatnonzero(is_anchor)
        at = np.searchsorted(anchor, start)
        live = np.flatnonzero(x[anchor[at]] != value)
        while len(live):
            at[live] += 1
            live = live[x[anchor[at[live]]] != value[live]]
        owner = anchor[at]
        first = np.flatnonzero(np.r_[True, (owner[1:] != owner[:-1]) | (start[1:] != start[:-1] + 1)])
        s = start[first]
        size_of = np.diff(np.r_[first, len(start)])
        e = s + size_of - 1 + window
        up, down = powers(n + 1)
        sums = np.r_[U(0), np.cumsum((data.astype(np.uint64) * MIX[2] ^ MIX[3]) * up[:n], dtype=np.uint64)]
        digest = (sums[e] - sums[s]) * down[s]
        digest ^= digest >> U(31)
        digest = digest * MIX[2] + size_of.astype(np.uint64) * MIX[0] + (owner[first] - s).astype(np.uint64) * MIX[1]
        digest ^= digest >> U(29)
        place = owner[first]
        half = (window - gram + 1) // 2
        sides = []
        for low, high in ((place - half, place + gram), (place, place + gram + half)):
            inside = (low >= s) & (high <= e)
            low, high = np.where(inside, low, 0), np.where(inside, high, 0)
            side = (sums[high] - sums[low]) * down[low] * MIX[1]
            sides.append(np.where(inside, np.maximum(side >> U(48), U(1)), U(0)))
    number = np.searchsorted(begin, s, side="right") - 1
    found = np.zeros(len(s), BLOCKS)
    found["near"] = (x[owner[first]] & U(0xFFFFFFFF)).astype(np.uint32)
    found["digest"], found["start"], found["size"] = digest, s - begin[number], size_of
    found["left"], found["right"] = sides
    return number, x[owner[first]], found


def packed(part: np.ndarray, rows: np.ndarray) -> Iterator[tuple[int, bytes]]:
    """(part, bytes) for each part; columns are stored one after the other, which compresses better."""
    if not len(part):
        return
    at = np.argsort(part, kind="stable")
    part, rows = part[at], rows[at]
    edge = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
    for s, e in zip(edge, np.r_[edge[1:], len(part)], strict=True):
        yield int(part[s]), b"".join(np.ascontiguousarray(rows[name][s:e]).tobytes() for name in rows.dtype.names)


def unpacked(blob: bytes, kind: np.dtype) -> np.ndarray:
    n = len(blob) // kind.itemsize
    rows, at = np.zeros(n, kind), 0
    for name in kind.names:
        width = kind[name].itemsize * n
        rows[name] = np.frombuffer(blob[at : at + width], dtype=kind[name])
        at += width
    return rows


def text_key(text: bytes) -> int:
    import xxhash

    return xxhash.xxh32_intdigest(text)


def anchored(batches: Iterator[pd.DataFrame], window: int, gram: int, shards: int) -> Iterator[pd.DataFrame]:
    """Step 1 at a document's task: blocks, dealt to shards by anchor."""
    texts: list[bytes] = []
    docs: list[int] = []
    found: list[tuple[np.ndarray, np.ndarray]] = []
    held = blocks = 0

    def hashed() -> int:
        number, anchor, rows = blocks_of(texts, window, gram)
        rows["doc"] = np.array(docs, dtype=np.int64)[number]
        rows["key"] = np.array([text_key(t) for t in texts], dtype=np.uint32)[number]
        found.append(((anchor >> U(32)).astype(np.int64) % shards, rows))
        texts.clear()
        docs.clear()
        return len(rows)

    def sent() -> pd.DataFrame:
        part, rows = (np.concatenate(x) for x in zip(*found, strict=True))
        found.clear()
        return pd.DataFrame(list(packed(part, rows)), columns=["part", "blob"])

    for batch in batches:
        for doc, text in zip(batch["doc_id"], batch["text"], strict=True):
            if len(text) < window:
                continue
            texts.append(text)
            docs.append(int(doc))
            held += len(text)
            if held >= BUFFER:
                blocks += hashed()
                held = 0
            if blocks >= SENT:
                yield sent()
                blocks = 0
    if texts:
        hashed()
    if found:
        yield sent()


def by_part(batches: Iterator[pd.DataFrame], columns: list[str]) -> Iterator[tuple[int, list[list]]]:
    """(part, one list for each column) of batches sorted by part."""
    part, held = None, [[] for _ in columns]
    for batch in batches:
        for row in zip(batch["part"], *(batch[c] for c in columns), strict=True):
            if row[0] != part:
                if part is not None:
                    yield part, held
                part, held = row[0], [[] for _ in columns]
            for into, value in zip(held, row[1:], strict=True):
                into.append(value)
    if part is not None:
        yield part, held


def sorted_shards(batches: Iterator[pd.DataFrame], parts: int) -> Iterator[pd.DataFrame]:
    """Step 1 at a shard: ranges of copied blocks (kind 0) and requests for representatives (kind 1)."""
    for shard, (blobs,) in by_part(batches, ["blob"]):
        rows = np.concatenate([unpacked(b, BLOCKS) for b in blobs])
        rows = rows[np.lexsort((rows["start"], rows["key"], rows["doc"], rows["digest"], rows["near"]))]
        near, digest, doc = rows["near"], rows["digest"], rows["doc"]
        new_near = np.r_[True, near[1:] != near[:-1]]
        new_block = new_near | np.r_[True, digest[1:] != digest[:-1]]
        block = np.cumsum(new_block) - 1
        first = np.flatnonzero(new_block)
        copied = doc > doc[first][block]
        group = np.cumsum(new_near) - 1
        edge = np.flatnonzero(new_near)
        several_docs = np.maximum.reduceat(doc, edge) > np.minimum.reduceat(doc, edge)
        group = group[first]
        beside = np.zeros(len(first), dtype=bool)
        for side in ("left", "right"):
            value = rows[side][first]
            pair = group * 65536 + value
            _, at, count = np.unique(pair, return_inverse=True, return_counts=True)
            beside |= (count[at] > 1) & (value > 0)
        # A block that its smallest document holds several times is asked for at each place.
        wanted = np.flatnonzero((several_docs[group] & beside)[block] & ~copied)
        ranges = np.zeros(int(copied.sum()), RANGES)
        for name in ("doc", "key", "start"):
            ranges[name] = rows[name][copied]
        ranges["end"] = rows["start"][copied] + rows["size"][copied]  # ends of starts; a window follows the last
        asked = np.zeros(len(wanted), ASKED)
        for name in ("doc", "key", "start", "size"):
            asked[name] = rows[name][wanted]
        asked["group"], asked["shard"] = near[wanted] % GROUPS, shard
        out = [(p, k, b) for k, found in ((0, ranges), (1, asked)) for p, b in packed(part_of(found["doc"], parts), found)]
        yield pd.DataFrame(out, columns=["part", "kind", "blob"])


def served(batches: Iterator[pd.DataFrame], window: int) -> Iterator[pd.DataFrame]:
    """Step 2 at a document part: requests come first, then documents; bytes of representatives, dealt to shards."""
    part, asked, out, held = None, None, [], 0
    for batch in batches:
        for p, kind, doc, blob in zip(batch["part"], batch["kind"], batch["doc_id"], batch["blob"], strict=True):
            if p != part:
                part, requests, asked = p, [], None
            if kind == 1:
                requests.append(unpacked(blob, ASKED))
                continue
            if asked is None:
                asked = np.concatenate(requests) if requests else np.zeros(0, ASKED)
                asked = asked[np.argsort(asked["doc"], kind="stable")]
            low, high = np.searchsorted(asked["doc"], [doc, doc + 1])
            if low == high:
                continue
            key = text_key(blob)
            for row in asked[low:high].tolist():
                if row[1] == key:
                    out.append((row[:5], blob[row[2] : row[2] + row[3] - 1 + window], row[5]))
                    held += 1
            if held >= 200_000:
                yield _sent(out)
                out, held = [], 0
    if out:
        yield _sent(out)


def _sent(out: list[tuple]) -> pd.DataFrame:
    rows, shard = np.array([r for r, _, _ in out], HELD), np.array([s for _, _, s in out], dtype=np.int64)
    order = np.argsort(shard, kind="stable")
    texts = [out[i][1] for i in order]
    result, at = [], 0
    for p, blob in packed(shard, rows):
        n = len(blob) // HELD.itemsize
        result.append((p, blob, b"".join(texts[at : at + n])))
        at += n
    return pd.DataFrame(result, columns=["part", "blob", "bytes"])


def smallest_documents(doc: np.ndarray, size: np.ndarray, data: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(block, offset in it, smallest document) of every window of the concatenated blocks of one shard.

    ``size`` counts the windows of a block; its bytes are ``window - 1`` more.
    """
    length = size.astype(np.int64) + window - 1
    begin = np.cumsum(length) - length
    block = np.repeat(np.arange(len(doc)), length)
    # Bytes from 2 on, a separator of 1 after each block, and the closing sentinel.
    text = np.ones(len(data) + len(doc) + 1, dtype=np.int16)
    text[-1] = 0
    text[np.arange(len(data)) + block] = data.astype(np.int16) + 2
    order = suffix_array(text, depth=window)
    # Symbols of UTF-8 fit into bytes, which are compared eight at a time; others are compared as pairs of bytes.
    if len(data) and int(data.max()) > 253:
        wide = np.zeros(2 * len(text), dtype=np.uint8)
        wide[0::2], wide[1::2] = text >> 8, text & 255
        doubled = permuted_common_prefixes(wide, 2 * order, 2 * window)
        shared = doubled[0::2] // 2
    else:
        shared = permuted_common_prefixes(text.astype(np.uint8), order, window)
    owner = np.full(len(text), -1, dtype=np.int64)
    offset = np.zeros(len(text), dtype=np.int64)
    spot = np.repeat(begin + np.arange(len(doc)), size) + (inner := np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size))
    owner[spot] = np.repeat(np.arange(len(doc)), size)
    offset[spot] = inner
    starts = owner[order] >= 0
    # Runs of equal windows: a break wherever fewer than ``window`` symbols are shared with the predecessor.
    run = np.cumsum(shared[order] < window)
    at, run = order[starts], run[starts]
    if not len(at):
        return (np.zeros(0, np.int64),) * 3
    edge = np.flatnonzero(np.r_[True, run[1:] != run[:-1]])
    least = np.minimum.reduceat(doc[owner[at]], edge)
    return owner[at], offset[at], np.repeat(least, np.diff(np.r_[edge, len(at)]))


def compared(batches: Iterator[pd.DataFrame], window: int, parts: int) -> Iterator[pd.DataFrame]:
    """Step 3: ranges of window starts that occur in a smaller document."""
    for _, (blobs, texts) in by_part(batches, ["blob", "bytes"]):
        rows = np.concatenate([unpacked(b, HELD) for b in blobs])
        data = np.frombuffer(b"".join(texts), dtype=np.uint8)
        end = np.cumsum(rows["size"].astype(np.int64) + window - 1)
        begin = np.r_[0, end[:-1]]
        found = []
        for group in range(GROUPS):
            mine = np.flatnonzero(rows["group"] == group)
            length = end[mine] - begin[mine]
            at = np.arange(int(length.sum())) + np.repeat(begin[mine] - (np.cumsum(length) - length), length)
            found.append(repeated(rows[mine], data[at], window))
        found = np.concatenate(found)
        out = list(packed(part_of(found["doc"], parts), found))
        yield pd.DataFrame({"part": [p for p, _ in out], "kind": 0, "blob": [b for _, b in out]})


def repeated(rows: np.ndarray, data: np.ndarray, window: int) -> np.ndarray:
    """RANGES of the window starts of HELD rows that also occur in a smaller document among them."""
    block, offset, least = smallest_documents(rows["doc"], rows["size"].astype(np.int64), data, window)
    hit = least < rows["doc"][block]
    block, offset = block[hit], offset[hit]
    order = np.lexsort((offset, block))
    block, offset = block[order], offset[order]
    edge = np.flatnonzero(np.r_[True, (block[1:] != block[:-1]) | (offset[1:] != offset[:-1] + 1)]) if len(block) else np.zeros(0, int)
    found = np.zeros(len(edge), RANGES)
    found["doc"], found["key"] = rows["doc"][block[edge]], rows["key"][block[edge]]
    found["start"] = rows["start"][block[edge]] + offset[edge]
    found["end"] = found["start"] + np.diff(np.r_[edge, len(block)])
    return found


def kept_bytes(text: bytes, ranges: np.ndarray, window: int) -> tuple[bytes, int, int]:
    """What is left, the number of removed bytes and of removed runs."""
    if not len(ranges):
        return text, 0, 0
    turn = np.zeros(len(text) + 1, dtype=np.int64)
    np.add.at(turn, ranges["start"], 1)
    np.add.at(turn, ranges["end"] - 1 + window, -1)
    gone = np.cumsum(turn[:-1]) > 0
    spans = int(np.count_nonzero(gone[1:] & ~gone[:-1])) + int(gone[0])
    return np.frombuffer(text, dtype=np.uint8)[~gone].tobytes(), int(gone.sum()), spans


def finished(batches: Iterator[pd.DataFrame], window: int, more: list[str], result: Callable[[bytes, bytes, int, int], tuple], names: list[str]) -> Iterator[pd.DataFrame]:
    """Step 4: ranges come first, then documents."""
    part, found = None, None
    for batch in batches:
        at, rows = [], []
        for i, (p, kind, doc, blob) in enumerate(zip(batch["part"], batch["kind"], batch["doc_id"], batch["blob"], strict=True)):
            if p != part:
                part, ranges, found = p, [], None
            if kind == 0:
                ranges.append(unpacked(blob, RANGES))
                continue
            if found is None:
                found = np.concatenate(ranges) if ranges else np.zeros(0, RANGES)
                found = found[np.argsort(found["doc"], kind="stable")]
            mine = found[:0]
            if kind == 2:
                low, high = np.searchsorted(found["doc"], [doc, doc + 1])
                mine = found[low:high]
                if len(mine):
                    mine = mine[mine["key"] == text_key(blob)]
            rows.append(result(blob, *kept_bytes(blob, mine, window)))
            at.append(i)
        if rows:
            done = batch.iloc[at][["doc_id", *more]].reset_index(drop=True)
            done["doc_id"] = done["doc_id"].astype("Int64").mask(batch["kind"].iloc[at].reset_index(drop=True) == 3)
            yield pd.concat([done, pd.DataFrame(rows, columns=names)], axis=1)


def removed(docs: DataFrame, result: Callable[[bytes, bytes, int, int], tuple], fields: str, window: int = 50, gram: int = 20) -> DataFrame:
    """One row per row of ``docs``: doc_id, its other columns as c0, c1, ... and ``result(text, kept, n_removed, n_spans)`` as ``fields``."""
    spark = docs.sparkSession
    workers_import(spark)
    # More tasks and shards for more input, whatever the number of shuffle partitions.
    tasks = max(shuffle_partitions(spark), min(MOST_SHARDS, estimated_bytes(docs) // (2 * SHARD)))
    parts = 2 * tasks
    others = [c for c in docs.columns if c not in ("doc_id", "text")]
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).cast("binary").alias("blob"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(others)])
    extra = [f"c{i}" for i in range(len(others))]
    in_part = F.when(F.col("doc_id").isNull(), F.pmod(F.xxhash64("blob"), F.lit(parts))).otherwise(F.pmod(F.xxhash64("doc_id"), F.lit(parts))).cast("int").alias("part")
    # Kind 2 is a document, kind 3 one without an id; ids are never null on the way, which would turn them into floats.
    kind = F.when(F.col("doc_id").isNull(), 3).otherwise(2).alias("kind")
    dealt = plain.select(in_part, kind, F.coalesce("doc_id", F.lit(0)).alias("doc_id"), "blob", *extra)
    named = plain.where(F.col("doc_id").isNotNull()).select("doc_id", F.col("blob").alias("text"))

    def grouped(df: DataFrame, *order: str) -> DataFrame:
        return df.repartition(tasks, "part").sortWithinPartitions("part", *order)

    blocks = map_frames(named, lambda it: anchored(it, window, gram, parts), "part int, blob binary")
    first = written(map_frames(grouped(blocks), lambda it: sorted_shards(it, parts), "part int, kind int, blob binary"), "blocks")
    asked = first.where("kind = 1").withColumn("doc_id", F.lit(0).cast("long")).select("part", "kind", "doc_id", "blob")
    holders = dealt.where("kind = 2").select("part", "kind", "doc_id", "blob")
    bytes_of = map_frames(grouped(asked.unionByName(holders), "kind"), lambda it: served(it, window), "part int, blob binary, bytes binary")
    second = written(map_frames(grouped(bytes_of), lambda it: compared(it, window, parts), "part int, kind int, blob binary"), "ranges")
    ranges = first.where("kind = 0").unionByName(second).withColumn("doc_id", F.lit(0).cast("long"))
    names = [f.split()[0] for f in fields.split(",")]
    kinds = "".join(f", c{i} {docs.schema[c].dataType.simpleString()}" for i, c in enumerate(others))
    all_rows = ranges.unionByName(dealt, allowMissingColumns=True).select("part", "kind", "doc_id", "blob", *extra)
    return map_frames(grouped(all_rows, "kind"), lambda it: finished(it, window, extra, result, names), f"doc_id long{kinds}, {fields}")


def digests(text: bytes, kept: bytes, n_removed: int, n_spans: int) -> tuple:
    return len(text), n_removed, n_spans, hashlib.sha256(kept).hexdigest()


def kept_text(_: bytes, kept: bytes, n_removed: int, n_spans: int) -> tuple:
    return kept.decode(errors="ignore"), n_removed


def deduplicate(docs: DataFrame, window: int = 50, gram: int = 20) -> DataFrame:
    """The rows of ``docs(doc_id, text, ...)`` with texts that keep only bytes no smaller document has in a window.

    A character that loses some of its bytes goes as a whole.
    """
    others = [c for c in docs.columns if c not in ("doc_id", "text")]
    done = removed(docs, kept_text, "text string, n_removed long", window=window, gram=gram)
    column = {"doc_id": F.col("doc_id"), "text": F.col("text")} | {c: F.col(f"c{i}") for i, c in enumerate(others)}
    return done.select(*[column[c].alias(c) for c in docs.columns])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op6: what is removed from every document, and a digest of the rest."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return removed(docs, digests, "n_bytes long, n_removed long, n_spans long, kept_sha256 string")
