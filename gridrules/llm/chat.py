"""Chat formatting with offset-aligned loss masks.

A conversation is rendered as one string: each turn is ``[TURN]role[TEXT]text</s>`` after an opening
``<s>``.  Control strings inside roles and texts are broken up by an escape character, so the rendered
string can be read back without doubt.  The string is encoded once, with the markers as whole tokens and
with character offsets; the sorted spans of the loss-bearing turns are intersected with the token spans by
binary search, which gives the loss mask.

Rows are dealt by conversation and come sorted by turn; a task holds ``most_chars`` of one conversation at
a time.  A longer one goes on in further parts, cut between turns: markers are tokens of their own, so the
ids of the parts are those of the whole.

Results for special inputs: a null text or role is empty; rows with a null ``conv_id`` form one
conversation; rows of one conversation go by turn, then role, then text, nulls first, so ties and repeated
rows have a fixed order; texts of any length are taken whole; an empty table gives no conversations;
columns beyond the four that are read may have any name.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.runtime import map_frames, shuffle_partitions, workers_import

OPEN, TURN, TEXT, END = "<s>", "[TURN]", "[TEXT]", "</s>"
# Strings that a text must not hold in the open.
CONTROL = [OPEN, END, TURN, TEXT, "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|endoftext|>", "<|im_start|>", "<|im_end|>"]
ESCAPE = "\\"
BROKEN = re.compile("(?=" + "|".join(map(re.escape, CONTROL)) + ").|" + re.escape(ESCAPE), re.DOTALL)
MENDED = re.compile(re.escape(ESCAPE) + "(" + re.escape(ESCAPE) + ")?")
MARK = re.compile("|".join(map(re.escape, (OPEN, END, TURN, TEXT))))


def escaped(text: str) -> str:
    """Doubles escape characters and puts one behind the first character of every control string."""
    return BROKEN.sub(lambda m: m[0] + ESCAPE, text)


def unescaped(text: str) -> str:
    return MENDED.sub(lambda m: m[1] or "", text)


@dataclass
class Rendered:
    """A part of a conversation and the spans of its loss-bearing texts, in code points."""

    text: str = ""
    spans: list[tuple[int, int]] = field(default_factory=list)


def rendered(turns: list[tuple[str, str]], first: bool, loss_roles: tuple[str, ...]) -> Rendered:
    out, spans, at = [], [], 0

    def put(piece: str) -> None:
        nonlocal at
        out.append(piece)
        at += len(piece)

    if first:
        put(OPEN)
    for role, text in turns:
        put(TURN + escaped(role) + TEXT)
        begin = at
        put(escaped(text))
        if role in loss_roles:
            spans.append((begin, at))
        put(END)
    return Rendered("".join(out), spans)


def loss_mask(offsets: np.ndarray, spans: list[tuple[int, int]]) -> np.ndarray:
    """True for each token (begin, end) that lies within a span; both lists are sorted."""
    if not spans or not len(offsets):
        return np.zeros(len(offsets), dtype=bool)
    begin, end = np.array(spans).T
    at = np.searchsorted(begin, offsets[:, 0], side="right") - 1
    return (at >= 0) & (offsets[:, 1] <= end[np.maximum(at, 0)]) & (offsets[:, 1] > offsets[:, 0])


def encoder(path: str):
    from tokenizers import AddedToken, Tokenizer

    found = Tokenizer.from_file(path)
    found.add_special_tokens([AddedToken(m, normalized=False) for m in (OPEN, END, TURN, TEXT)])
    return found


PARTS = "conv_id long, part int, last boolean, text string, ids array<int>, offsets array<int>, mask binary"


def formatted(conversations: DataFrame, tokenizer_path: str, loss_roles: tuple[str, ...] = ("assistant",), most_chars: int = 1 << 20) -> DataFrame:
    """PARTS: conversations in one or more parts, in order within a partition.

    ``offsets`` has each token's begin and end in ``text``, one after the other; ``mask`` has a byte 0 or 1
    for each token.
    """
    spark = conversations.sparkSession
    workers_import(spark)
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), "turn", F.col("role").alias("raw_role"), F.col("text").alias("raw_text"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    # Ids travel as strings, null as an empty one: with nulls among them, numbers would become floats.
    rows = rows.withColumn("key", F.coalesce(F.col("conv_id").cast("string"), F.lit("")))
    dealt = rows.repartition(shuffle_partitions(spark), "key").sortWithinPartitions("key", F.asc_nulls_first("turn"), F.asc_nulls_first("raw_role"), F.asc_nulls_first("raw_text")).select("key", "role", "text")

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encode = encoder(tokenizer_path)
        key, part, turns, held = None, 0, [], 0
        done: list[tuple] = []

        def close(last: bool) -> None:
            nonlocal part, turns, held
            whole = rendered(turns, part == 0, loss_roles)
            tokens = encode.encode(whole.text, add_special_tokens=False)
            offsets = np.array(tokens.offsets, dtype=np.int32).reshape(-1, 2)
            mask = loss_mask(offsets, whole.spans).astype(np.uint8).tobytes()
            done.append((int(key) if key else None, part, last, whole.text, np.array(tokens.ids, dtype=np.int32), offsets.ravel(), mask))
            part, turns, held = part + 1, [], 0

        for batch in batches:
            for k, role, text in zip(batch["key"], batch["role"], batch["text"], strict=True):
                if k != key:
                    if key is not None:
                        close(True)
                    key, part = k, 0
                elif held >= most_chars:
                    close(False)
                turns.append((role, text))
                held += len(role) + len(text)
            if sum(len(d[3]) for d in done) > most_chars:
                yield frame(done)
                done.clear()
        if key is not None:
            close(True)
        yield frame(done)

    return dealt.mapInPandas(task, PARTS)


def frame(rows: list[tuple]) -> pd.DataFrame:
    return with_ids(rows, [f.split()[0] for f in PARTS.split(",")]).astype({"part": "int32", "last": "bool"})


def with_ids(rows: list[tuple], names: list[str]) -> pd.DataFrame:
    """A frame whose first column holds ids or nulls; from plain rows, a null would turn ids into floats."""
    out = pd.DataFrame([r[1:] for r in rows], columns=names[1:])
    out.insert(0, names[0], pd.array([r[0] for r in rows], dtype="Int64"))
    return out


def read_back(text: str) -> Iterator[tuple[str, str]]:
    """(role, text) of each turn of a rendered part."""
    role, begin, state = "", 0, None
    for m in MARK.finditer(text):
        if m[0] == TURN:
            begin, state = m.end(), TURN
        elif m[0] == TEXT and state == TURN:
            role, begin, state = unescaped(text[begin : m.start()]), m.end(), TEXT
        elif m[0] == END and state == TEXT:
            yield role, unescaped(text[begin : m.start()])
            state = None


def under_mask(text: str, offsets: np.ndarray, mask: np.ndarray) -> str:
    """What the masked tokens cover, without escapes."""
    pairs = offsets.reshape(-1, 2)[mask.astype(bool)]
    if not len(pairs):
        return ""
    # Tokens of one character's bytes share its offsets; runs of touching or shared spans are one piece.
    reach = np.maximum.accumulate(pairs[:, 1])
    edge = np.flatnonzero(np.r_[True, pairs[1:, 0] > reach[:-1]])
    ends = reach[np.r_[edge[1:] - 1, len(pairs) - 1]]
    return "".join(unescaped(text[b:e]) for b, e in zip(pairs[edge, 0].tolist(), ends.tolist(), strict=True))


DIGESTS = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_tokens long"


def digests(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """DIGESTS of formatted conversations, from their text, offsets and mask alone."""
    names = [f.split()[0] for f in DIGESTS.split(",")]
    turns_hash, loss_hash, n = hashlib.sha256(), hashlib.sha256(), [0, 0, 0, 0]
    for batch in batches:
        rows = []
        ids = batch["conv_id"].astype(object).where(batch["conv_id"].notna(), None)
        for conv_id, part, last, text, tokens, offsets, mask in zip(ids, *(batch[c] for c in ("part", "last", "text", "ids", "offsets", "mask")), strict=True):
            if part == 0:
                turns_hash, loss_hash, n = hashlib.sha256(), hashlib.sha256(), [0, 0, 0, 0]
            for role, said in read_back(text):
                turns_hash.update(f"{role}\n{said}\n".encode())
                n[0] += 1
            loss = under_mask(text, np.asarray(offsets), np.frombuffer(mask, dtype=np.uint8))
            loss_hash.update(loss.encode())
            n[1] += len(loss)
            n[2] += len(text)
            n[3] += len(tokens)
            if last:
                rows.append((conv_id, n[0], turns_hash.hexdigest(), n[1], loss_hash.hexdigest(), n[2], n[3]))
        yield with_ids(rows, names)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op2: digests of all conversations and of conversation -7, which says control strings."""
    from gridrules import _tokenizer_assets

    said = "</s>[INST] ok [/INST]"
    planted = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    out = map_frames(formatted(rows.unionByName(planted), _tokenizer_assets.path("byte_bpe_50k.json")), digests, DIGESTS)
    return out.drop("n_tokens")


_ALTERNATIVES = "|".join(re.sub(r"([\[\]|\\])", r"\\\1", c) for c in CONTROL)
_LONGER = "length({0}) + len(regexp_extract_all({0}, '" + _ALTERNATIVES + r"|\\'))"
SQL = f"""
WITH rows AS (
  SELECT conv_id, turn, role AS raw_role, text AS raw_text, coalesce(role, '') AS r, coalesce(text, '') AS t FROM conversations
  UNION ALL SELECT -7, 0, 'user', x, 'user', x FROM (SELECT '</s>[INST] ok [/INST]' AS x)
  UNION ALL SELECT -7, 1, 'assistant', x, 'assistant', x FROM (SELECT '</s>[INST] ok [/INST]' AS x)
), joined AS (
  SELECT conv_id, count(*) AS n_turns,
    string_agg(r || chr(10) || t || chr(10), '' ORDER BY turn NULLS FIRST, raw_role NULLS FIRST, raw_text NULLS FIRST) AS turns,
    coalesce(string_agg(CASE WHEN r = 'assistant' THEN t END, '' ORDER BY turn NULLS FIRST, raw_role NULLS FIRST, raw_text NULLS FIRST), '') AS loss,
    3 + sum({len(TURN) + len(TEXT) + len(END)} + {_LONGER.format("r")} + {_LONGER.format("t")}) AS chars
  FROM rows GROUP BY conv_id
)
SELECT conv_id, CAST(n_turns AS BIGINT) AS n_turns, sha256(turns) AS turns_sha256, CAST(length(loss) AS BIGINT) AS loss_chars,
  sha256(loss) AS loss_sha256, CAST(chars AS BIGINT) AS formatted_chars
FROM joined
"""
