"""Toxicity scores: a bidirectional gated recurrent network with attention pooling, in numpy.

Each word of a window enters as two vectors: the scaled sum of hashed embeddings of its character n-grams
and a hashed embedding of the word itself.  A gated recurrent layer reads the window in both directions, a
small attention network weighs its steps, and a logistic unit scores the pooled state.  A text's score is
the highest of its windows; windows of ``width`` words start every ``stride`` words, half a width, and the last one ends with the
text, so any ``width - stride + 1`` words in a row are seen together.  Very long texts are gone through in parts that
share the words of a window across their border, and give the same windows.

The network is trained on the driver from a bounded sample of labelled rows: at most ``most_toxic`` and
``most_clean`` of up to ``most_chars`` characters, those with the smallest hashes of their ids; of several texts under one
id the smallest trains.  Its first embedding dimension starts from
the log-odds of words and n-grams in the sample; training then alternates between picking each text's
highest window and gradient steps on those windows.  Neither labels nor columns other than the text enter a
score.

Results for special inputs: a null or empty text, or one without a word, has score 0; a null ``doc_id``
is scored, is not held out and never trains; a repeated row is scored as often as it comes; null labels
don't train; without labels of both classes all scores are 0; texts of any length are taken whole; an empty
table gives no rows; columns beyond ``doc_id`` and ``text`` are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridrules.runtime import workers_import

U = np.uint64
TABLE = 1 << 14  # rows of each embedding table
CHARS, WORDS, STATE, ATTENTION = 8, 4, 8, 8
GRAMS = (3, 4, 5, 6)
SLICE = 1 << 21  # bytes of texts that are worked on at once
PRIME, MULTIPLY = U(0x9E3779B97F4A7C15), U(0xBF58476D1CE4E5B9)

# Bytes of words: letters, digits, and whatever isn't ASCII; A-Z become a-z.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
IN_WORD = np.zeros(256, dtype=bool)
IN_WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True


@dataclass(frozen=True)
class Settings:
    width: int = 48
    stride: int = 24
    most_toxic: int = 1000
    most_clean: int = 1500
    most_chars: int = 20_000  # of a text that trains
    epochs: int = 6
    batch: int = 128
    rate: float = 0.01
    threshold: float = 0.3
    seed: int = 7


def mixed(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> U(30))
    h = h * MULTIPLY
    return h ^ (h >> U(27))


class Tokens:
    """Words of several texts: ``word`` numbers the distinct ones, ``count`` has the words of each text."""

    def __init__(self, texts: list[bytes]):
        size = np.array([len(t) for t in texts], dtype=np.int64)
        data = LOWER[np.frombuffer(b" ".join(texts) + b" ", dtype=np.uint8)]
        inside = IN_WORD[data]
        edge = np.flatnonzero(np.diff(np.r_[False, inside, False].astype(np.int8)))
        start, end = edge[0::2], edge[1::2]
        text_end = np.cumsum(size + 1)
        self.count = np.diff(np.r_[0, np.searchsorted(start, text_end)])
        with np.errstate(over="ignore"):
            power = np.cumprod(np.full(int((end - start).max(initial=0)) + 1, PRIME, dtype=np.uint64), dtype=np.uint64)
            flat, first, length = spread(start, end)
            letters = data[flat].astype(np.uint64) + U(1)
            hashes = np.add.reduceat(letters * power[np.arange(len(flat)) - np.repeat(first, length)], first, dtype=np.uint64) if len(start) else np.zeros(0, np.uint64)
            hashes = mixed(hashes)
        distinct, at, self.word = np.unique(hashes, return_index=True, return_inverse=True)
        self.bucket = (distinct >> U(40)).astype(np.int64) % TABLE
        self._grams(data, start[at], end[at])

    def _grams(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> None:
        """``gram`` and ``gram_word``: buckets of the n-grams of all distinct words, and whose they are."""
        length = end - start + 2
        first = np.cumsum(length) - length
        total = int(length.sum())
        whose = np.repeat(np.arange(len(start)), length)
        inner = np.arange(total) - first[whose]
        source = np.clip(start[whose] + inner - 1, 0, len(data) - 1)
        text = data[source].astype(np.uint64)
        text[inner == 0], text[inner == length[whose] - 1] = U(1), U(2)
        left = length[whose] - inner
        gram, owner = [], []
        with np.errstate(over="ignore"):
            h = text.copy()
            for n in range(2, GRAMS[-1] + 1):
                h[: max(0, total - n + 1)] = h[: max(0, total - n + 1)] * U(1099511628211) + text[n - 1 :]
                if n in GRAMS:
                    at = np.flatnonzero(left >= n)
                    gram.append(((mixed(h[at] * PRIME + U(n)) >> U(40)).astype(np.int64) % TABLE).astype(np.int32))
                    owner.append(whose[at].astype(np.int32))
        self.gram, self.gram_word = np.concatenate(gram), np.concatenate(owner)
        self.gram_share = 1 / np.sqrt(np.maximum(1, np.bincount(self.gram_word, minlength=len(start))))

    def inputs(self, net: dict[str, np.ndarray]) -> np.ndarray:
        """Input vectors of the distinct words, and a last row of zeros for padding."""
        n = len(self.bucket)
        out = np.zeros((n + 1, CHARS + WORDS), dtype=np.float32)
        for k in range(CHARS):
            out[:n, k] = np.bincount(self.gram_word, net["chars"][self.gram, k], n) * self.gram_share
        out[:n, CHARS:] = net["words"][self.bucket]
        return out

    def by_word(self) -> np.ndarray:
        """Sorts the n-grams by word; where each word's begin, and the end."""
        order = np.argsort(self.gram_word, kind="stable")
        self.gram, self.gram_word = self.gram[order], self.gram_word[order]
        return np.searchsorted(self.gram_word, np.arange(len(self.bucket) + 1))

    def only(self, used: np.ndarray, first: np.ndarray) -> Tokens:
        """The distinct words ``used`` alone, renumbered; ``first`` comes from ``by_word``."""
        part = object.__new__(Tokens)
        flat, _, length = spread(first[used], first[used + 1])
        part.bucket, part.gram, part.gram_share = self.bucket[used], self.gram[flat], self.gram_share[used]
        part.gram_word = np.repeat(np.arange(len(used)), length)
        return part

    def windows(self, s: Settings) -> tuple[np.ndarray, np.ndarray]:
        """(text, words) of every window; positions beyond a text hold the number of the padding row."""
        count = self.count
        many = np.where(count > 0, 1 + np.maximum(0, -(-(count - s.width) // s.stride)), 0)
        text = np.repeat(np.arange(len(count)), many)
        nth = np.arange(len(text)) - np.repeat(np.cumsum(many) - many, many)
        begin = np.cumsum(count) - count
        # The last window ends with the text.
        first = np.minimum(nth * s.stride, np.maximum(count[text] - s.width, 0))
        place = first[:, None] + np.arange(s.width)[None, :]
        inside = place < count[text][:, None]
        words = self.word[np.where(inside, begin[text][:, None] + place, 0)] if len(self.word) else np.zeros(place.shape, int)
        return text, np.where(inside, words, len(self.bucket))


def spread(start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All positions of the ranges one after the other, where each range begins there, and its length."""
    length = end - start
    first = np.cumsum(length) - length
    return np.arange(int(length.sum())) - np.repeat(first - start, length), first, length


def fresh(rng: np.random.Generator) -> dict[str, np.ndarray]:
    def small(*shape: int) -> np.ndarray:
        return (rng.standard_normal(shape) * (0.05 if shape[0] == TABLE else 1 / np.sqrt(shape[0]))).astype(np.float32)

    net = {"chars": small(TABLE, CHARS), "words": small(TABLE, WORDS), "look": small(2 * STATE, ATTENTION), "look_b": np.zeros(ATTENTION, np.float32), "weigh": small(ATTENTION), "out": small(2 * STATE), "out_b": np.full(1, -1, np.float32)}
    for way in ("f", "b"):
        net |= {f"in_{way}": small(CHARS + WORDS, 3 * STATE), f"re_{way}": small(STATE, 3 * STATE), f"bias_{way}": np.zeros(3 * STATE, np.float32)}
    return net


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 + 0.5 * np.tanh(0.5 * x)


def recurrent(entered: np.ndarray, words: np.ndarray, re: np.ndarray, backward: bool, keep: list | None = None) -> np.ndarray:
    """States (step, window, STATE); ``entered`` has each word's share of the gates' inputs."""
    width, n = words.shape[1], len(words)
    states = np.empty((width, n, STATE), dtype=np.float32)
    h = np.zeros((n, STATE), dtype=np.float32)
    for t in reversed(range(width)) if backward else range(width):
        x = entered[words[:, t]]
        own = h @ re
        gates = sigmoid(x[:, : 2 * STATE] + own[:, : 2 * STATE])
        update, reset = gates[:, :STATE], gates[:, STATE:]
        new = np.tanh(x[:, 2 * STATE :] + reset * own[:, 2 * STATE :])
        before = h
        h = new + update * (h - new)
        states[t] = h
        if keep is not None:
            keep.append((t, before, own, update, reset, new))
    return states


def forward(net: dict[str, np.ndarray], inputs: np.ndarray, words: np.ndarray, keep: dict | None = None) -> np.ndarray:
    """Logits of windows."""
    pad = len(inputs) - 1
    ways = []
    for way in ("f", "b"):
        entered = inputs @ net[f"in_{way}"] + net[f"bias_{way}"]
        steps = [] if keep is not None else None
        ways.append(recurrent(entered, words, net[f"re_{way}"], way == "b", steps))
        if keep is not None:
            keep[way] = steps
    states = np.concatenate(ways, axis=2)
    looked = np.tanh(states @ net["look"] + net["look_b"])
    height = looked @ net["weigh"]
    height = np.where(words.T == pad, -30.0, height).astype(np.float32)
    weight = np.exp(height - height.max(axis=0))
    weight /= weight.sum(axis=0)
    pooled = np.einsum("tn,tnd->nd", weight, states)
    if keep is not None:
        keep |= {"states": states, "looked": looked, "weight": weight, "pooled": pooled}
    return pooled @ net["out"] + net["out_b"][0]


def gradients(net: dict[str, np.ndarray], tokens: Tokens, inputs: np.ndarray, words: np.ndarray, target: np.ndarray) -> dict[str, np.ndarray]:
    """Of the mean logistic loss over the windows."""
    keep: dict = {}
    logit = forward(net, inputs, words, keep)
    d_logit = ((sigmoid(logit) - target) / len(words)).astype(np.float32)
    states, looked, weight = keep["states"], keep["looked"], keep["weight"]
    g = {"out": keep["pooled"].T @ d_logit, "out_b": d_logit.sum(keepdims=True)}
    d_pooled = d_logit[:, None] * net["out"]
    d_weight = np.einsum("nd,tnd->tn", d_pooled, states)
    d_height = weight * (d_weight - (weight * d_weight).sum(axis=0))
    d_height[words.T == len(inputs) - 1] = 0
    g["weigh"] = np.einsum("tna,tn->a", looked, d_height)
    d_looked = d_height[:, :, None] * net["weigh"] * (1 - looked**2)
    g["look"], g["look_b"] = np.einsum("tnd,tna->da", states, d_looked), d_looked.sum(axis=(0, 1))
    d_states = weight[:, :, None] * d_pooled + d_looked @ net["look"].T
    d_inputs = np.zeros_like(inputs)
    by_word = np.argsort(words.T.ravel(), kind="stable")
    listed, first = np.unique(words.T.ravel()[by_word], return_index=True)
    for i, way in enumerate(("f", "b")):
        re = net[f"re_{way}"]
        d_re = np.zeros_like(re)
        d_steps = np.empty((words.shape[1], len(words), 3 * STATE), dtype=np.float32)
        d_h = np.zeros((len(words), STATE), dtype=np.float32)
        for t, before, own, update, reset, new in reversed(keep[way]):
            d_h = d_h + d_states[t, :, i * STATE : (i + 1) * STATE]
            d_new = d_h * (1 - update) * (1 - new**2)
            d_update = d_h * (before - new) * update * (1 - update)
            d_reset = d_new * own[:, 2 * STATE :] * reset * (1 - reset)
            d_own = np.concatenate([d_update, d_reset, d_new * reset], axis=1)
            d_x = np.concatenate([d_update, d_reset, d_new], axis=1)
            d_re += before.T @ d_own
            d_steps[t] = d_x
            d_h = d_h * update + d_own @ re.T
        d_entered = np.zeros((len(inputs), 3 * STATE), dtype=np.float32)
        d_entered[listed] = np.add.reduceat(d_steps.reshape(-1, 3 * STATE)[by_word], first)
        g[f"re_{way}"], g[f"in_{way}"], g[f"bias_{way}"] = d_re, inputs.T @ d_entered, d_entered.sum(axis=0)
        d_inputs += d_entered @ net[f"in_{way}"].T
    whose = tokens.gram_word
    g["chars"] = np.stack([np.bincount(tokens.gram, d_inputs[whose, k] * tokens.gram_share[whose], TABLE) for k in range(CHARS)], axis=1)
    g["words"] = np.stack([np.bincount(tokens.bucket, d_inputs[:-1, CHARS + k], TABLE) for k in range(WORDS)], axis=1)
    return g


def log_odds(bucket: np.ndarray, yes: np.ndarray, no: np.ndarray, classes: tuple[int, int]) -> np.ndarray:
    """Smoothed log-odds of each bucket, from the toxic and clean texts that its entries are in."""
    yes, no = np.bincount(bucket, yes, TABLE), np.bincount(bucket, no, TABLE)
    odds = np.log((yes + 0.5) / (classes[0] + 1)) - np.log((no + 0.5) / (classes[1] + 1))
    return np.clip(odds, -3, 3) * np.minimum(1, (yes + no) / 4)


def train(texts: list[bytes], toxic: np.ndarray, s: Settings = Settings()) -> dict[str, np.ndarray] | None:
    """The network, or None unless there are texts of both classes."""
    if not toxic.any() or toxic.all():
        return None
    rng = np.random.default_rng(s.seed)
    net = fresh(rng)
    tokens = Tokens(texts)
    text_of = np.repeat(np.arange(len(texts)), tokens.count)
    pairs = np.unique(text_of * len(tokens.bucket) + tokens.word)
    yes_no = [np.bincount((pairs % len(tokens.bucket))[toxic[pairs // len(tokens.bucket)] == side], minlength=len(tokens.bucket)) for side in (True, False)]
    classes = int(toxic.sum()), int((~toxic).sum())
    first = tokens.by_word()
    net["words"][:, 0] = log_odds(tokens.bucket, *yes_no, classes) * 0.5
    net["chars"][:, 0] = log_odds(tokens.gram, *[n[tokens.gram_word] for n in yes_no], classes) * 0.5
    text, words = tokens.windows(s)
    if not len(text):
        return None
    moments = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in net.items()}
    step = 0
    for epoch in range(s.epochs):
        inputs = tokens.inputs(net)
        logit = inputs[words, CHARS].max(axis=1) if epoch == 0 else logits(net, inputs, words)
        by = np.lexsort((-logit, text))
        top = by[np.r_[True, text[by][1:] != text[by][:-1]]]
        chosen = np.r_[top, rng.permutation(np.flatnonzero(~toxic[text]))[: len(top) // 2]]
        for at in np.array_split(rng.permutation(chosen), max(1, len(chosen) // s.batch)):
            step += 1
            used, local = np.unique(words[at], return_inverse=True)
            used = used[used < len(tokens.bucket)]  # the number of the padding row, the largest, stays behind them
            part = tokens.only(used, first)
            grads = gradients(net, part, part.inputs(net), local.reshape(words[at].shape), toxic[text[at]].astype(np.float32))
            rate = s.rate * (1 - 0.7 * epoch / s.epochs)
            for k, v in net.items():
                m1, m2 = moments[k]
                m1 += 0.1 * (grads[k] - m1)
                m2 += 0.01 * (grads[k] ** 2 - m2)
                v -= (rate * (m1 / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
    return net


def logits(net: dict[str, np.ndarray], inputs: np.ndarray, words: np.ndarray, chunk: int = 2048) -> np.ndarray:
    return np.concatenate([forward(net, inputs, words[s : s + chunk]) for s in range(0, len(words), chunk)]) if len(words) else np.zeros(0, np.float32)


def parts_of(text: bytes, s: Settings, most: int = SLICE) -> list[bytes]:
    """Parts of a long text that together have its windows; each but the last is about ``most`` bytes long."""
    if len(text) <= most:
        return [text]
    inside = IN_WORD[np.frombuffer(text, dtype=np.uint8)]
    start = np.flatnonzero(inside & ~np.r_[False, inside[:-1]])
    end = np.flatnonzero(inside & ~np.r_[inside[1:], False]) + 1
    count, shared = len(start), s.width - s.stride
    if count <= s.width:
        return [text]
    parts, first = [], 0
    while True:
        # The first word of the next part: a whole number of strides on, a part of about ``most`` bytes.
        ahead = int(np.searchsorted(start, start[first] + most))
        after = first + max(1, (ahead - first) // s.stride) * s.stride
        if after + shared >= count:
            parts.append(text[start[max(0, min(first, count - s.width))] : end[-1]])
            return parts
        parts.append(text[start[first] : end[after + shared - 1]])
        first = after


def scores(net: dict[str, np.ndarray] | None, texts: list[bytes], s: Settings = Settings()) -> np.ndarray:
    """The highest window score of each text."""
    found = np.zeros(len(texts))
    if net is None or not any(texts):
        return found
    tokens = Tokens(texts)
    text, words = tokens.windows(s)
    np.maximum.at(found, text, sigmoid(logits(net, tokens.inputs(net), words).astype(np.float64)))
    return found


def score_of_parts(net: dict[str, np.ndarray] | None, text: bytes, s: Settings) -> float:
    return max(float(scores(net, [part], s)[0]) for part in parts_of(text, s))


def labelled(docs: DataFrame, labels: DataFrame, s: Settings) -> pd.DataFrame:
    """The bounded training sample: (text, toxic)."""
    mine = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    mine = mine.where(~held_out("doc_id"))
    order = F.xxhash64("doc_id"), "doc_id"
    parts = [mine.where(F.col("toxic") == side).orderBy(*order).limit(most) for side, most in ((1, s.most_toxic), (0, s.most_clean))]
    sample = parts[0].unionByName(parts[1])
    # At most most_toxic + most_clean rows of two numbers.
    text = F.coalesce("text", F.lit(""))
    texts = docs.select("doc_id", text.alias("text")).where(F.length("text") <= s.most_chars).join(F.broadcast(sample), "doc_id")
    return texts.groupBy("doc_id").agg(F.min("text").alias("text"), F.first("toxic").alias("toxic")).toPandas().sort_values("doc_id")


def held_out(column: str):
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def score(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every row of ``docs(doc_id, text)``."""
    scored = with_scores(docs.select("doc_id", "text"), labels, s, ["doc_id"], "score")
    predicted = F.when(F.col("score") >= s.threshold, 1).otherwise(0)
    return scored.select("doc_id", held_out("doc_id").alias("held_out"), "score", predicted.alias("predicted"))


def clean(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    """The rows of ``docs(doc_id, text, ...)`` that score below the threshold, with all their columns."""
    name = "score"
    while name in docs.columns:
        name += "_"
    return with_scores(docs, labels, s, docs.columns, name).where(F.col(name) < s.threshold).drop(name)


def with_scores(docs: DataFrame, labels: DataFrame, s: Settings, columns: list[str], name: str) -> DataFrame:
    """``columns`` of ``docs``, and the score as ``name``."""
    spark = docs.sparkSession
    workers_import(spark)
    sample = labelled(docs, labels, s)
    net = train([t.encode() for t in sample["text"]], sample["toxic"].to_numpy().astype(bool), s)
    sent = spark.sparkContext.broadcast(net)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # Arrow batches: what isn't read passes through untouched, whatever its type.
        for whole in batches:
            for first in range(0, whole.num_rows, 512):
                batch = whole.slice(first, 512)
                texts = [(t or "").encode() for t in batch.column("text").to_pylist()]
                cuts = np.searchsorted(size := np.cumsum([len(t) + 1 for t in texts]), np.arange(SLICE, int(size[-1]) + SLICE, SLICE)) + 1
                found, begin = [], 0
                for end in np.unique(np.minimum(cuts, len(texts))):
                    # The last of a slice may be long; it is gone through in parts.
                    long = [i for i in range(begin, end) if len(texts[i]) > SLICE]
                    some = scores(sent.value, [b"" if i in long else texts[i] for i in range(begin, end)], s)
                    for i in long:
                        some[i - begin] = score_of_parts(sent.value, texts[i], s)
                    found.append(some)
                    begin = end
                yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in columns], pa.array(np.concatenate(found))], names=[*columns, name])

    schema = docs.select(*columns).schema.add(name, "double")
    return docs.select(*dict.fromkeys([*columns, "text"])).mapInArrow(task, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op9: a score for every document."""
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
