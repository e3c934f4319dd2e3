"""Counters that can be added without being read: Paillier encryption, packed lanes, tags, shares, clocks."""

from __future__ import annotations

import math
import random
import secrets
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridrules.runtime import workers_import


def source(seed: int | None):
    """Reproducible randomness in tests, the system's otherwise."""
    return random.Random(seed) if seed is not None else secrets.SystemRandom()


def probable_prime(bits: int, rng) -> int:
    while True:
        n = rng.getrandbits(bits) | (3 << (bits - 2)) | 1
        if all(n % p for p in (3, 5, 7, 11, 13, 17, 19, 23, 29, 31)) and _witnessed(n, rng):
            return n


def _witnessed(n: int, rng, rounds: int = 24) -> bool:
    odd, twos = n - 1, 0
    while odd % 2 == 0:
        odd, twos = odd // 2, twos + 1
    for _ in range(rounds):
        x = pow(rng.randrange(2, n - 1), odd, n)
        if x in (1, n - 1):
            continue
        for _ in range(twos - 1):
            x = x * x % n
            if x == n - 1:
                break
        else:
            return False
    return True


@dataclass(frozen=True)
class Modulus:
    """What a broker may know: enough to add and subtract, to multiply, and to hide what stays the same."""

    n: int

    @property
    def square(self) -> int:
        return self.n * self.n

    def add(self, a: int, b: int) -> int:
        return a * b % self.square

    def sub(self, a: int, b: int) -> int:
        return a * pow(b, -1, self.square) % self.square

    def times(self, c: int, m: int) -> int:
        """m additions by squaring and multiplying; m may be negative."""
        return pow(c, m, self.square)

    def rerandomised(self, c: int, rng) -> int:
        return c * pow(_unit(self.n, rng), self.n, self.square) % self.square


def _unit(n: int, rng) -> int:
    while True:
        r = rng.randrange(1, n)
        if math.gcd(r, n) == 1:
            return r


@dataclass(frozen=True)
class EncryptionKey:
    """An accountant's key."""

    modulus: Modulus
    alpha: int | None = None  # factor of the tag

    def encrypt(self, m: int, rng) -> int:
        n = self.modulus.n
        return (1 + m % n * n) * pow(_unit(n, rng), n, n * n) % (n * n)


@dataclass(frozen=True)
class DecryptionKey:
    """A controller's key; it also encrypts stamps."""

    encryption: EncryptionKey
    p: int
    q: int

    def _part(self, c: int, p: int) -> int:
        """The plain text modulo one prime: half as long a power of half as long a number."""
        square, n = p * p, self.encryption.modulus.n
        reduced = (pow(c % square, p - 1, square) - 1) // p
        base = (pow(1 + n, p - 1, square) - 1) // p
        return reduced * pow(base, -1, p) % p

    def decrypt(self, c: int) -> int:
        """Centred: values beyond half of the modulus are negative."""
        n = self.encryption.modulus.n
        a, b = self._part(c, self.p), self._part(c, self.q)
        m = (a + (b - a) * pow(self.p, -1, self.q) % self.q * self.p) % n
        return m - n if m > n // 2 else m


def keys(bits: int, seed: int | None = None) -> DecryptionKey:
    rng = source(seed)
    while True:
        p, q = probable_prime(bits // 2, rng), probable_prime(bits - bits // 2, rng)
        if p != q and math.gcd(p * q, (p - 1) * (q - 1)) == 1:
            break
    n = p * q
    return DecryptionKey(EncryptionKey(Modulus(n), rng.randrange(2, n)), p, q)


def packed(values: Sequence[int], width: int) -> int:
    """One integer whose lanes of ``width`` bits hold the values, negative ones too; sums act on every lane."""
    return sum(v << (i * width) for i, v in enumerate(values))


def unpacked(x: int, lanes: int, width: int) -> list[int]:
    out, half = [], 1 << (width - 1)
    for _ in range(lanes):
        low = x & ((1 << width) - 1)
        low = low - (1 << width) if low >= half else low
        out.append(low)
        x = (x - low) >> width
    return out


def checked_layout(lanes: int, width: int, modulus_bits: int) -> None:
    if lanes * width + 1 >= modulus_bits:
        raise ValueError(f"{lanes} lanes of {width} bits don't fit into {modulus_bits} bits")


def issue_shares(edges: DataFrame, field: int = 1_000_003, seed: int = 0) -> DataFrame:
    """(resource, nbr, share): one for each neighbour, and one for itself that makes them sum to 1 modulo ``field``."""
    # Not the pairwise hash: it is linear, and shares in arithmetic progression would hide a neighbour counted for two others.
    share = F.pmod(F.xxhash64(F.lit(seed), "src", "dst"), F.lit(field))
    drawn = edges.select(F.col("src").alias("resource"), F.col("dst").alias("nbr"), share.alias("share"))
    rest = drawn.groupBy("resource").agg(F.sum("share").alias("s")).select("resource", F.col("resource").alias("nbr"), F.pmod(1 - F.col("s"), F.lit(field)).alias("share"))
    return drawn.unionByName(rest)


def clock_trace(stamps: DataFrame) -> DataFrame:
    """``stamps(resource, rule_id, nbr, seq, clock)`` with ``regress``: the clock is below one seen before."""
    before = Window.partitionBy("resource", "rule_id", "nbr").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    return stamps.withColumn("regress", F.coalesce(F.col("clock") < F.max("clock").over(before), F.lit(False)))


def as_bytes(x: int) -> bytes:
    return x.to_bytes((x.bit_length() + 7) // 8 or 1, "big")


def encrypted(df: DataFrame, columns: list[str], key: EncryptionKey, width: int = 48, seed: int | None = None) -> DataFrame:
    """Adds ``cipher`` (binary): the integer columns packed and encrypted; runs where the key may be known."""
    workers_import(df.sparkSession)
    checked_layout(len(columns), width, key.modulus.n.bit_length())

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rng = source(seed)
        for batch in batches:
            rows = zip(*(batch[c].astype(int) for c in columns), strict=True)
            yield batch.assign(cipher=[as_bytes(key.encrypt(packed([int(v) for v in r], width), rng)) for r in rows])

    return df.mapInPandas(task, df.select("*").schema.add("cipher", "binary"))


def cipher_sum(df: DataFrame, by: list[str], modulus: Modulus) -> DataFrame:
    """(by..., cipher): products of ciphertexts, first within each partition and then for each group; no key needed."""
    workers_import(df.sparkSession)
    kinds = {f.name: f.dataType.simpleString() for f in df.schema}
    schema = ", ".join([*(f"{b} {kinds[b]}" for b in by), "cipher binary"])

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sums: dict[tuple, int] = {}
        for batch in batches:
            for row in zip(*(batch[b] for b in by), batch["cipher"], strict=True):
                sums[row[:-1]] = modulus.add(sums.get(row[:-1], 1), int.from_bytes(row[-1], "big"))
        yield pd.DataFrame([(*k, as_bytes(v)) for k, v in sums.items()], columns=[*by, "cipher"])

    partial = df.select(*by, "cipher").mapInPandas(task, schema)
    return partial.repartition(*by).mapInPandas(task, schema)


def decrypted(df: DataFrame, columns: list[str], key: DecryptionKey, width: int = 48) -> DataFrame:
    """Adds the packed columns of ``cipher`` and drops it."""
    workers_import(df.sparkSession)
    others = [c for c in df.columns if c != "cipher"]
    schema = df.select(*others).schema
    for c in columns:
        schema = schema.add(c, "long")

    def task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            values = [unpacked(key.decrypt(int.from_bytes(c, "big")), len(columns), width) for c in batch["cipher"]]
            yield batch[others].assign(**{c: [v[i] for v in values] for i, c in enumerate(columns)})

    return df.mapInPandas(task, schema)


def blind_signs(df: DataFrame, key: DecryptionKey, seed: int | None = None) -> DataFrame:
    """``df`` without ``cipher``, and ``sign``: whether its value is not negative, from blinded questions.

    Two passes as two roles would make them: the first asks with the public modulus alone, the second answers with the
    key; the coin stays with the asker.
    """
    from gridrules.operators.sealed import blind_answer, blinded

    workers_import(df.sparkSession)
    modulus, others = key.encryption.modulus, [c for c in df.columns if c != "cipher"]
    asked = df.select(*others).schema.add("asked", "binary").add("turned", "boolean")

    def ask(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rng = source(seed)
        for batch in batches:
            found = [blinded(modulus, int.from_bytes(c, "big"), rng) for c in batch["cipher"]]
            yield batch[others].assign(asked=[as_bytes(c) for c, _ in found], turned=[t for _, t in found])

    def answer(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield batch.drop(columns="asked").assign(positive=[blind_answer(key, int.from_bytes(c, "big")) for c in batch["asked"]])

    questions = df.mapInPandas(ask, asked)
    answers = questions.mapInPandas(answer, df.select(*others).schema.add("turned", "boolean").add("positive", "boolean"))
    return answers.select(*others, (F.col("positive") != F.col("turned")).alias("sign"))
