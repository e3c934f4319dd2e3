"""Piece encoding of texts by the best-scoring segmentation, and decoding.

The pieces and scores come from a SentencePiece model file, read as a unigram lexicon: a text's encoding is
the segmentation with the highest sum of scores, characters without a piece fall back to bytes, and of
equal sums the one with the longest last piece wins, position by position.  Scores are whole numbers, so
sums are exact in whatever order they are added.

Between two characters that stand next to each other in no piece every segmentation has a boundary.  Texts
are cut there into units, and a task remembers the units it has met.  A text longer than ``chunk`` characters
is spread over tasks by a parallel scan in the (max, +) algebra:

1. Each chunk gives a matrix: the best score from ``e`` characters after its begin (what a piece of the
   chunk before it takes) to ``o`` characters after its end.
2. Matrices are combined by an associative scan: products of ``FAN`` neighbours, products of these, and so on up
   to one group for a text, then back down the scores of all entry states of each group and each chunk.  No task
   holds more than ``FAN`` matrices of a text.
3. Each chunk, knowing these, traces back from every exit state on its own: the entry state it leads to,
   and the pieces, of which only the last few depend on the exit.
4. A chunk's exit state is the entry state of the next one; these maps are composed by the same scan, from the last chunk
   backwards, and each chunk then picks its pieces by itself.

With ``rule="merges"`` the pieces are those of the model's own byte-pair merges: within a unit the neighbours
whose union has the highest score are joined, the leftmost of equals first, until no union is a piece.  Units
don't depend on one another, so there is nothing to scan.

Results for special inputs: a null text is an empty one, with no pieces; a null or repeated ``doc_id`` is
encoded like any other; a text longer than a chunk comes in several parts, numbered from 0, whose ids follow one another; an empty table gives no rows;
columns beyond ``doc_id`` and ``text`` are not read.
"""

from __future__ import annotations

import hashlib
import heapq
import re
import struct
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.runtime import map_frames, released, shuffle_partitions, workers_import, written

SPACE = "▁"
NEVER = -(2**60)
MARKS = ".,;:!?"
LETTERS = "A-Za-zÀ-ÖØ-öø-ɏ"
COARSE = f"{SPACE}+[^{SPACE}\n]*|[^{SPACE}\n]+|\n"
WHOLE = r"(?s).+"
REMEMBERED = 1 << 19  # units a task holds; beyond that it starts anew
FAN = 32  # matrices that are combined at once


class Lexicon:
    """Pieces, scores and ids of a model file."""

    def __init__(self, path: str, penalty: int = 10):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        kinds = [(i, model.id_to_piece(i)) for i in range(model.get_piece_size())]
        plain = [(i, p) for i, p in kinds if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i))]
        self.names = [p for _, p in kinds]
        self.ids = {p: i for i, p in plain}
        self.score = {p: round(model.get_score(i)) for i, p in plain}
        self.byte_ids = [model.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.byte_of = {i: bytes([b]) for b, i in enumerate(self.byte_ids)}
        self.first_byte, self.last_byte = min(self.byte_ids), max(self.byte_ids)
        self.unknown = min(self.score.values(), default=0) - penalty
        self.tree: dict[str, tuple] = {}  # character: (tree of what may follow, score if a piece ends here)
        for piece in sorted(self.score, key=len):
            level = self.tree
            for c in piece[:-1]:
                level = level.setdefault(c, ({}, None))[0]
            level[piece[-1]] = (level.get(piece[-1], ({},))[0], self.score[piece])
        self.longest = max(map(len, self.ids), default=1)
        self.pairs = {p[i : i + 2] for p in self.ids for i in range(len(p) - 1)}
        # Units end where no piece goes on: before spaces, at line feeds and between letters and marks.
        coarse = all(a == SPACE or b != SPACE for a, b in self.pairs) and not any("\n" in p for p in self.pairs)
        # Marks: punctuation that stands behind a letter in no piece; a word of letters ends there.
        marks = {c for c in MARKS if not any(b == c and re.match(f"[{LETTERS}]", a) for a, b in self.pairs)}
        word = rf"{SPACE}*[{LETTERS}]++(?=[{''.join(map(re.escape, sorted(marks)))}{SPACE}\n]|\Z)|"
        self.unit = re.compile((word if marks else "") + COARSE if coarse else WHOLE)
        self.met: dict[str, bytes] = {}

    def step(self, text: str, scores: list[int], back: list[int], begin: int, end: int) -> None:
        """Extends best scores from each known position of begin..end - 1; pieces may reach beyond ``end``."""
        tree, unknown = self.tree, self.unknown
        for i in range(begin, end):
            so_far = scores[i]
            if so_far <= NEVER:
                continue
            level, j, single = tree, i, False
            for c in text[i : i + self.longest]:
                found = level.get(c)
                if found is None:
                    break
                j += 1
                level, s = found
                # Earlier starts come first, so of equal scores the longest last piece stays.
                if s is not None:
                    if j == i + 1:
                        single = True
                    if so_far + s > scores[j]:
                        scores[j], back[j] = so_far + s, i
            if not single and so_far + unknown > scores[i + 1]:
                scores[i + 1], back[i + 1] = so_far + unknown, i

    def ids_of(self, piece: str) -> list[int]:
        found = self.ids.get(piece)
        return [found] if found is not None else [self.byte_ids[b] for b in piece.encode()]

    def path(self, text: str, back: list[int], end: int, stop: int) -> tuple[list[int], int]:
        """Ids of the pieces that lead to ``end`` from the first boundary at or before ``stop``, and that boundary."""
        pieces = []
        while end > stop and back[end] >= 0:
            pieces.append(text[back[end] : end])
            end = back[end]
        return [i for p in reversed(pieces) for i in self.ids_of(p)], end

    def best(self, unit: str) -> tuple[list[int], int]:
        scores, back = [0] + [NEVER] * len(unit), [-1] * (len(unit) + 1)
        self.step(unit, scores, back, 0, len(unit))
        return self.path(unit, back, len(unit), 0)[0], scores[-1]

    def bytes_of(self, unit: str) -> bytes:
        """The unit's score and ids, packed and remembered."""
        ids, score = self.best(unit)
        packed = struct.pack(f"<q{len(ids)}i", score, *ids)
        if len(self.met) >= REMEMBERED:
            self.met.clear()
        self.met[unit] = packed
        return packed

    def encode(self, text: str) -> tuple[bytes, int]:
        """Packed ids and score of a text that begins and ends at sure boundaries."""
        met, fresh = self.met.get, self.bytes_of
        parts = [met(u) or fresh(u) for u in self.unit.findall(text)]
        return b"".join([p[8:] for p in parts]), 0 if not parts else _sum_of(parts)

    def encode_ids(self, text: str) -> bytes:
        met, fresh = self.met.get, self.bytes_of
        return b"".join([(met(u) or fresh(u))[8:] for u in self.unit.findall(text)])

    def sure(self, text: str, begin: int, end: int, step: int) -> int | None:
        """The first sure boundary of begin..end, in steps of 1 or -1; at unit ends only, as ``encode`` cuts there."""
        for i in range(begin, end, step):
            a, b = text[i - 1], text[i]
            if (b == SPACE != a or "\n" in (a, b)) and a + b not in self.pairs and self.unit.pattern != WHOLE:
                return i
        return None

    def decode(self, ids: np.ndarray, first: bool) -> str:
        names, byte_of = self.names, self.byte_of
        if not len(ids):
            return ""
        if ((ids >= self.first_byte) & (ids <= self.last_byte)).any():
            out = b"".join([byte_of.get(i) or names[i].encode() for i in ids.tolist()]).decode(errors="replace")
        else:
            out = "".join([names[i] for i in ids.tolist()])
        out = out.replace(SPACE, " ")
        return out.removeprefix(" ") if first else out


class Merges(Lexicon):
    """The same pieces by byte-pair merges."""

    def best(self, unit: str) -> tuple[list[int], int]:
        part = list(unit)
        after, before = list(range(1, len(part) + 1)), list(range(-1, len(part) - 1))
        heap: list[tuple[int, int, str]] = []

        def offer(i: int) -> None:
            j = after[i]
            if j < len(part) and (s := self.score.get(part[i] + part[j])) is not None:
                heapq.heappush(heap, (-s, i, part[i] + part[j]))

        for i in range(len(part) - 1):
            offer(i)
        while heap:
            _, i, whole = heapq.heappop(heap)
            # Stale unless both sides still are what they were; a side taken over by another is empty.
            j = after[i]
            if not part[i] or j >= len(part) or part[i] + part[j] != whole:
                continue
            part[i], part[j], after[i] = whole, "", after[j]
            if after[i] < len(part):
                before[after[i]] = i
            offer(i)
            if before[i] >= 0:
                offer(before[i])
        return [n for p in part if p for n in self.ids_of(p)], 0


_LEXICONS: dict[tuple[str, str], Lexicon] = {}
RULES = {"best": Lexicon, "merges": Merges}


def lexicon(path: str, rule: str = "best") -> Lexicon:
    """One for each file, rule and process: a worker keeps the units it has met for its next task."""
    if (path, rule) not in _LEXICONS:
        _LEXICONS[path, rule] = RULES[rule](path)
    return _LEXICONS[path, rule]


def _sum_of(parts: list[bytes]) -> int:
    return int(np.frombuffer(b"".join([p[:8] for p in parts]), dtype="<i8").sum())


def marked(text: str) -> str:
    """The form that pieces are matched with: a space in front, spaces as SPACE."""
    return (" " + text).replace(" ", SPACE) if text else ""


class Chunk:
    """A stretch of a marked text: ``size`` characters of its own, then up to longest - 1 that follow."""

    def __init__(self, lexicon: Lexicon, before: str, text: str, size: int):
        self.lex, self.text, self.size = lexicon, text, size
        self.states = lexicon.longest
        # A sure boundary near the begin (the character before it decides about position 0) and one near the end.
        joined = before + text
        shift = len(before)
        self.head = 0 if not before else lexicon.sure(joined, shift, shift + size, 1)
        self.head = self.head - shift if before and self.head is not None else self.head
        tail = lexicon.sure(joined, shift + size - 1, shift + (self.head or 0), -1) if self.head is not None else None
        self.tail = self.head if tail is None and self.head is not None else None if tail is None else tail - shift

    def _run(self, entry: list[int], begin: int, end: int, width: int) -> tuple[list[int], list[int]]:
        """Scores and back pointers from ``begin`` on; entry[i] is the score at begin + i, or NEVER."""
        scores, back = [NEVER] * (width + 1), [-1] * (width + 1)
        for i, s in enumerate(entry[: width + 1 - begin]):
            scores[begin + i] = s
        self.lex.step(self.text, scores, back, begin, end)
        return scores, back

    def _exits(self, scores: list[int]) -> list[int]:
        return [scores[self.size + o] if self.size + o < len(scores) else NEVER for o in range(self.states)]

    def matrix(self) -> np.ndarray:
        """Best scores from every entry state to every exit state."""
        found = np.full((self.states, self.states), NEVER, dtype=np.int64)
        reach = len(self.text)
        if self.head is None:
            for e in range(min(self.states, self.size + 1)):
                found[e] = self._exits(self._run([NEVER] * e + [0], 0, self.size, reach)[0])
            return found
        middle = self.lex.encode(self.text[self.head : self.tail])[1]
        ends = np.array(self._exits(self._run([0], self.tail, self.size, reach)[0]), dtype=np.int64)
        for e in range(min(self.states, self.head + 1)):
            start = self._run([NEVER] * e + [0], 0, self.head, self.head)[0][self.head]
            if start > NEVER:
                found[e] = np.where(ends > NEVER, start + middle + ends, NEVER)
        return found

    def traced(self, entry: np.ndarray) -> tuple[bytes, list[bytes], list[int]]:
        """Ids that don't depend on the exit, those that do for each exit, and the entry state of each."""
        alpha = [int(x) for x in entry]
        if self.head is None:
            _, back = self._run(alpha, 0, self.size, len(self.text))
            known = [i for i, x in enumerate(alpha) if x > NEVER]
            paths = [self._back(back, self.size + o, alpha) if self.size + o < len(back) else ([], known[0]) for o in range(self.states)]
            return b"", [pack(p) for p, _ in paths], [e for _, e in paths]
        _, back = self._run(alpha[: self.head + 1], 0, self.head, self.head)
        first, start = self._back(back, self.head, alpha)
        middle = self.lex.encode_ids(self.text[self.head : self.tail])
        _, back = self._run([0], self.tail, self.size, len(self.text))
        last = [self.lex.path(self.text, back, self.size + o, self.tail)[0] if self.size + o < len(back) else [] for o in range(self.states)]
        return pack(first) + middle, [pack(p) for p in last], [start] * self.states

    def _back(self, back: list[int], end: int, alpha: list[int]) -> tuple[list[int], int]:
        """A boundary without a predecessor is an entry state."""
        return self.lex.path(self.text, back, end, -1)


def pack(ids: list[int]) -> bytes:
    return np.array(ids, dtype="<i4").tobytes()


def narrowed(packed: bytes, most: int) -> bytes:
    """Packed ids in two bytes each where all of a lexicon's ids fit."""
    return np.frombuffer(packed, dtype="<i4").astype("<u2").tobytes() if most <= 1 << 16 else packed


def product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """(max, +) product of two matrices, or of a row and a matrix."""
    found = (a[..., :, None] + b).max(axis=-2)
    return np.where(found > NEVER // 2, found, NEVER)


@dataclass(frozen=True)
class Scores:
    """Matrices of best scores; a state has the score of every entry, less the highest, as only differences matter."""

    width: int

    def first(self) -> np.ndarray:
        return np.array([0] + [NEVER] * (self.width - 1), dtype=np.int64)

    def value(self, blob: bytes) -> np.ndarray:
        return np.frombuffer(blob, dtype=np.int64).reshape(self.width, self.width)

    def joined(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return product(a, b)

    def moved(self, state: np.ndarray, value: np.ndarray) -> np.ndarray:
        found = product(state, value)
        return np.where(found > NEVER, found - found.max(), NEVER)


@dataclass(frozen=True)
class Exits:
    """Maps from a chunk's exit state to its entry state, which is the exit state of the chunk before."""

    width: int

    def first(self) -> np.ndarray:
        return np.zeros(1, dtype=np.int64)

    def value(self, blob: bytes) -> np.ndarray:
        return np.frombuffer(blob, dtype=np.int64)

    def joined(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return b[a]

    def moved(self, state: np.ndarray, value: np.ndarray) -> np.ndarray:
        return value[state]


def scan(values: DataFrame, kind: Scores | Exits, backward: bool = False) -> DataFrame:
    """(row, part, state) in front of every part of ``values(row, part, value)``, or behind it if ``backward``.

    Groups of at most FAN parts are joined level by level, so a group fits a task whatever the length of a text.
    """
    group = F.floor(F.col("part") / FAN).cast("int").alias("group")

    def ordered(rows: pd.DataFrame) -> pd.DataFrame:
        return rows.sort_values("part", ascending=not backward)

    def whole(rows: pd.DataFrame) -> pd.DataFrame:
        rows = ordered(rows)
        made = reduce(kind.joined, map(kind.value, rows["value"]))
        return pd.DataFrame({"row": rows["row"].iloc[:1], "part": rows["part"].iloc[:1] // FAN, "value": [made.tobytes()]})

    def states(rows: pd.DataFrame) -> pd.DataFrame:
        rows = ordered(rows)
        state = np.frombuffer(rows["state"].iloc[0], dtype=np.int64)
        out = []
        for blob in rows["value"]:
            out.append(state.tobytes())
            state = kind.moved(state, kind.value(blob))
        return rows[["row", "part"]].assign(state=out)

    levels = [values]
    last = values.agg(F.max("part")).first()[0] or 0  # one number
    while last >= FAN:
        levels.append(written(levels[-1].groupBy("row", group).applyInPandas(whole, "row long, part int, value binary"), "products"))
        last //= FAN
    found = None
    for level in reversed(levels):
        known = F.lit(kind.first().tobytes())
        # The state of a group is that of its first part.
        at = level.withColumn("state", known) if found is None else level.join(found.withColumnRenamed("part", "up"), (level["row"] == found["row"]) & (group == F.col("up"))).select(level["row"], "part", "value", "state")
        found = at.groupBy("row", group).applyInPandas(states, "row long, part int, state binary")
    return found


PIECES = "doc_id long, part int, ids array<int>"
DIGEST = ", decoded_sha256 string"


def encode(docs: DataFrame, model_path: str, chunk: int = 1 << 15, digest: bool = False, rule: str = "best") -> DataFrame:
    """PIECES for every row of ``docs(doc_id, text)``; with ``digest`` also ``decoded_sha256``, of what they decode to."""
    spark = docs.sparkSession
    workers_import(spark)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))

    def short(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lex = lexicon(model_path, rule)
        for some in batches:
            ids = [np.frombuffer(lex.encode_ids(marked(t)), dtype="<i4") for t in some["text"]]
            out = pd.DataFrame({"doc_id": some["doc_id"].astype("Int64"), "part": np.zeros(len(some), np.int32), "ids": ids})
            yield with_digest(out, lex) if digest else out

    if rule == "merges":
        return map_frames(rows, short, PIECES + DIGEST * digest)
    whole = map_frames(rows.where(F.length("text") <= chunk), short, PIECES + DIGEST * digest)
    return whole.unionByName(_long(spark, rows.where(F.length("text") > chunk), model_path, chunk, digest))


def with_digest(pieces: pd.DataFrame, lex: Lexicon) -> pd.DataFrame:
    said = [hashlib.sha256(lex.decode(np.asarray(i), p == 0).encode()).hexdigest() for i, p in zip(pieces["ids"], pieces["part"], strict=True)]
    return pieces.assign(decoded_sha256=said)


def _long(spark: SparkSession, rows: DataFrame, model_path: str, chunk: int, digest: bool) -> DataFrame:
    """The parallel scan over texts longer than a chunk."""
    width = lexicon(model_path).longest
    text = F.concat(F.lit(SPACE), F.translate("text", " ", SPACE)).alias("text")
    numbered = rows.select(F.monotonically_increasing_id().alias("row"), "doc_id", text)
    starts = F.expr(f"sequence(0, CAST(ceil(length(text) / {chunk}) AS INT) - 1)")
    cut = numbered.select("row", "doc_id", F.explode(starts).alias("part"), "text").select(
        "row",
        F.col("doc_id").cast("string").alias("doc_id"),  # as a string: nulls would turn numbers into floats
        "part",
        F.expr(f"substring(text, part * {chunk}, CASE WHEN part = 0 THEN 0 ELSE 1 END)").alias("before"),
        F.expr(f"substring(text, part * {chunk} + 1, {chunk} + {width - 1})").alias("text"),
        F.expr(f"least({chunk}, length(text) - part * {chunk})").alias("size"),
    )
    chunks = written(cut.repartition(shuffle_partitions(spark)), "chunks")

    def matrices(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lex = lexicon(model_path)
        for batch in batches:
            blobs = [Chunk(lex, *c).matrix().tobytes() for c in zip(batch["before"], batch["text"], batch["size"], strict=True)]
            yield batch[["row", "part"]].assign(value=blobs)

    def entered(states: list[int]) -> np.ndarray:
        """Exits that no segmentation reaches have no entry; any number does for them."""
        found = np.array(states, dtype=np.int64)
        return np.where(found < width, found, 0)

    def traces(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lex = lexicon(model_path)
        for batch in batches:
            found = [Chunk(lex, b, t, n).traced(np.frombuffer(e, dtype=np.int64)) for b, t, n, e in zip(batch["before"], batch["text"], batch["size"], batch["state"], strict=True)]
            yield batch[["row", "doc_id", "part"]].assign(same=[narrowed(f[0], len(lex.names)) for f in found], last=[[narrowed(x, len(lex.names)) for x in f[1]] for f in found], value=[entered(f[2]).tobytes() for f in found])

    def picked(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kind = "<u2" if len(lexicon(model_path).names) <= 1 << 16 else "<i4"
        for batch in batches:
            exits = [int(np.frombuffer(s, dtype=np.int64)[0]) for s in batch["state"]]
            ids = [np.frombuffer(same + last[e], dtype=kind).astype("<i4") for same, last, e in zip(batch["same"], batch["last"], exits, strict=True)]
            numbers = pd.array([None if d is None else int(d) for d in batch["doc_id"]], dtype="Int64")
            found = pd.DataFrame({"doc_id": numbers, "part": batch["part"].astype("int32"), "ids": ids})
            yield with_digest(found, lexicon(model_path)) if digest else found

    values = written(map_frames(chunks, matrices, "row long, part int, value binary", 16), "matrices")
    before = scan(values, Scores(width))
    traced = map_frames(chunks.join(before, ["row", "part"]), traces, "row long, doc_id string, part int, same binary, last array<binary>, value binary", 16)
    traced = written(traced, "traced")
    released(chunks, values)
    left = scan(traced.select("row", "part", "value"), Exits(width), backward=True)
    return map_frames(traced.join(left, ["row", "part"]), picked, PIECES + DIGEST * digest, 64)


def decode(pieces: DataFrame, model_path: str) -> DataFrame:
    """PIECES and ``text``, what each part says."""
    workers_import(pieces.sparkSession)

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lex = lexicon(model_path)
        for batch in batches:
            yield batch.assign(doc_id=batch["doc_id"].astype("Int64"), text=[lex.decode(np.asarray(i), p == 0) for i, p in zip(batch["ids"], batch["part"], strict=True)])

    return map_frames(pieces, task, f"{PIECES}, text string")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op7: ids of every part of every document, and a digest of what they decode to."""
    from gridrules import _tokenizer_assets

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return encode(docs, path, digest=True).select("doc_id", "part", F.size("ids").cast("long").alias("n_pieces"), "ids", "decoded_sha256")
