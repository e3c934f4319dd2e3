"""Vector bin packing of token runs under limits on tokens, segments and loss-bearing tokens.

Every row is tokenised whole and ends with one separator id.  Runs longer than a sequence are cut into
full sequences; what is left over competes for the open bins of its task: the run with the largest dot
product between its demand vector and the bin's remaining capacities goes in next, and the last one is
cut where the bin is full.  A bin that other limits leave
unfilled is cut at powers of two, which need no padding, down to ``least`` ids; what is below goes back to the open
runs, and only a task's last ids lie in shorter sequences.  Nothing is shuffled: a task packs its own input split, so a bin never waits
for another task and a lost executor only repeats its split.

Results for special inputs: a null text is an empty one (its only id is the separator), a null or
repeated ``doc_id`` is packed like any other row, an empty table gives no rows, and columns beyond
``doc_id`` and ``text`` are not read, so their names may clash with the output's.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.runtime import map_frames, workers_import

PIECES = (
    "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long,"
    " loss_tokens long, padded_length long"
)
SPECIAL = "<|endoftext|>"


@dataclass(frozen=True)
class Limits:
    """Capacities of one sequence; each is also one axis of the dot product."""

    tokens: int = 1024
    segments: int = 256
    loss_tokens: int = 1024
    separator: int = 0
    least: int = 64  # ids of a sequence that is cut off an unfilled one
    window: int = 512  # runs that compete for a bin at once; bounds the memory of a task


#: Of the contract's query, which packs whole documents: every id but the separator bears loss, and a sequence takes 64 documents.
QUERY_LIMITS = Limits(segments=64)


@dataclass
class Run:
    """Ids of one document that are still to be placed."""

    doc_id: object
    start: int
    ids: np.ndarray
    loss: np.ndarray
    total: int

    def cut(self, n: int) -> tuple[Run, Run | None]:
        if n >= len(self.ids):
            return self, None
        head = replace(self, ids=self.ids[:n], loss=self.loss[:n])
        return head, replace(self, start=self.start + n, ids=self.ids[n:], loss=self.loss[n:])


def power_of_two(n: int) -> bool:
    return n > 0 and n & (n - 1) == 0


class Packer:
    """Packs the runs of one task; ``take`` and ``finish`` return rows of PIECES."""

    def __init__(self, limits: Limits, first_sequence: int):
        self.limits, self.sequence, self.waiting, self.rows = limits, first_sequence, [], []

    def _fits(self, run: Run, tokens: int, loss: int) -> int:
        """How many ids of the run a bin with these capacities left can take."""
        n = min(len(run.ids), tokens)
        carried = np.cumsum(run.loss[:n])
        return int(np.searchsorted(carried, loss, side="right")) if n and carried[-1] > loss else n

    def _emit(self, pieces: list[Run]) -> None:
        total = sum(len(p.ids) for p in pieces)
        padded = total if power_of_two(total) else max(self.limits.tokens, total)
        offset = 0
        for p in pieces:
            crc = zlib.crc32(np.ascontiguousarray(p.ids, dtype="<u4").tobytes())
            self.rows.append((p.doc_id, p.start, len(p.ids), crc, p.total, self.sequence, offset, int(p.loss.sum()), padded))
            offset += len(p.ids)
        self.sequence += 1

    def add(self, run: Run) -> None:
        most = self.limits.tokens
        while len(run.ids) >= most:
            n = self._fits(run, most, self.limits.loss_tokens)
            head, rest = run.cut(max(n, 1))
            self._emit([head])
            if rest is None:
                return
            run = rest
        self.waiting.append(run)
        if len(self.waiting) >= self.limits.window:
            self._pack(keep=self.limits.window // 2)

    def _pack(self, keep: int) -> None:
        """Fill bins until at most ``keep`` runs wait."""
        lim = self.limits
        capacity = np.array([lim.tokens, lim.segments, max(lim.loss_tokens, 1)], dtype=float)
        runs = self.waiting
        demand = np.array([[len(r.ids), 1, int(r.loss.sum())] for r in runs], dtype=float).reshape(-1, 3)
        free = np.ones(len(runs), dtype=bool)
        left = len(runs)
        back: list[Run] = []
        while left + len(back) > keep and left:
            rest, pieces = capacity.copy(), []
            if back:
                run = back.pop()
                head, tail = run.cut(max(1, self._fits(run, lim.tokens, lim.loss_tokens)))
                pieces.append(head)
                rest -= [len(head.ids), 1, int(head.loss.sum())]
                if tail is not None:
                    back.append(tail)
            while left and rest[0] > 0 and rest[1] > 0 and rest[2] > 0:
                # Demands and remaining capacities as shares of a sequence, so that no axis outweighs another.
                score = (demand / capacity) @ (rest / capacity)
                whole = free & (demand <= rest).all(axis=1)
                at = int(np.argmax(np.where(whole if whole.any() else free, score, -1.0)))
                n = self._fits(runs[at], int(rest[0]), int(rest[2]))
                if n == 0:
                    break
                free[at] = False
                left -= 1
                head, tail = runs[at].cut(n)
                pieces.append(head)
                rest -= [len(head.ids), 1, int(head.loss.sum())]
                if tail is not None:
                    back.append(tail)
                    break
            self._close(pieces, back, bool(left or back))
        self.waiting = [r for r, f in zip(runs, free, strict=True) if f] + back

    def _close(self, pieces: list[Run], back: list[Run], more: bool) -> None:
        """Emit a bin; one that neither is full nor has a power of two gives its last ids back if ``more`` runs are open."""
        total = sum(len(p.ids) for p in pieces)
        floor = 1  # the first part of a bin may be of any size, so that each bin gets on
        while pieces:
            most = total if total >= self.limits.tokens else 1 << (total.bit_length() - 1)
            if most < floor and more:
                back.extend(pieces)
                return
            taken, room = [], most
            while pieces and room:
                head, tail = pieces.pop(0).cut(room)
                taken.append(head)
                room -= len(head.ids)
                if tail is not None:
                    pieces.insert(0, tail)
            self._emit(taken)
            total -= most
            floor = self.limits.least

    def drain(self) -> list[tuple]:
        rows, self.rows = self.rows, []
        return rows

    def finish(self) -> list[tuple]:
        while self.waiting:
            self._pack(keep=0)
        return self.drain()


def byte_bpe(path: str):
    """The byte-level BPE of a ``.json`` file or of its twin of ranks beside it; ids are the same."""
    import tiktoken
    from gridrules._tokenizer_assets import PATTERN

    with open(path.removesuffix(".json").removesuffix(".tiktoken") + ".tiktoken", "rb") as lines:
        ranks = {base64.b64decode(word): int(rank) for word, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("byte_bpe", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={SPECIAL: len(ranks)})


def pack(docs: DataFrame, tokenizer_path: str, limits: Limits = Limits(), loss_from: str | None = None) -> DataFrame:
    """Pack every row of ``docs(doc_id, text)``; rows of PIECES.

    ``loss_from`` names an integer column: ids from that position on bear loss (default: all ids); the separator
    bears none.  A sequence id is unique in one result; it is the split's number and a counter.
    """
    workers_import(docs.sparkSession)
    loss = F.lit(0) if loss_from is None else F.coalesce(F.col(loss_from), F.lit(0))
    narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), loss.cast("long").alias("loss_from"))

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        encoder = byte_bpe(tokenizer_path)
        packer = Packer(limits, (TaskContext.get().partitionId() if TaskContext.get() else 0) << 40)
        for batch in batches:
            ids_of = batch["doc_id"].astype(object).where(batch["doc_id"].notna(), None)
            for doc_id, text, start in zip(ids_of, batch["text"], batch["loss_from"], strict=True):
                ids = np.append(encoder.encode_to_numpy(text, allowed_special="all"), np.uint32(limits.separator))
                bears = np.arange(len(ids)) >= start
                bears[-1] = False
                packer.add(Run(doc_id if doc_id is None else int(doc_id), 0, ids, bears, len(ids)))
            yield frame(packer.drain())
        yield frame(packer.finish())

    return map_frames(narrow, task, PIECES)


def frame(rows: list[tuple]) -> pd.DataFrame:
    names = [field.split()[0] for field in PIECES.split(",")]
    # Column by column: from rows, a null would turn its column into floats.
    columns = zip(*rows, strict=True) if rows else [()] * len(names)
    return pd.DataFrame({n: pd.array(list(c), dtype="Int64") for n, c in zip(names, columns, strict=True)})


def pack_conversations(conversations: DataFrame, tokenizer_path: str, limits: Limits = Limits(loss_tokens=512)) -> DataFrame:
    """Instruction data: every conversation as one run whose assistant turns bear loss; rows of PIECES with conv_id as doc_id.

    ``conversations(conv_id, turn, role, text)``; turns go in order, each on lines of its own.  A conversation is
    held whole by one task, as a sequence's reader needs it.
    """
    workers_import(conversations.sparkSession)
    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    whole = conversations.groupBy(F.col("conv_id").cast("long").alias("doc_id")).agg(F.array_sort(F.collect_list(turn)).alias("turns"))

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        encoder = byte_bpe(tokenizer_path)
        packer = Packer(limits, (TaskContext.get().partitionId() if TaskContext.get() else 0) << 40)
        for batch in batches:
            for doc_id, turns in zip(batch["doc_id"].astype(object).where(batch["doc_id"].notna(), None), batch["turns"], strict=True):
                parts = [(encoder.encode_to_numpy(piece, allowed_special="all"), said) for t in turns for piece, said in ((f"{t['role']}\n", False), (t["text"], t["role"] == "assistant"), ("\n", False))]
                ids = np.concatenate([*[p for p, _ in parts], np.array([limits.separator], dtype=np.uint32)])
                bears = np.concatenate([*[np.full(len(p), said) for p, said in parts], np.array([False])])
                packer.add(Run(doc_id if doc_id is None else int(doc_id), 0, ids, bears, len(ids)))
            yield frame(packer.drain())
        yield frame(packer.finish())

    return map_frames(whole, task, PIECES, 64)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op8: all documents into sequences of 1,024 tokens, one row per piece."""
    from gridrules import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), QUERY_LIMITS)
