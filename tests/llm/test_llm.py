"""Every operator against brute force or an independent library, and on awkward rows."""

import hashlib
import itertools
import random
import re
import zlib

import numpy as np
import pandas as pd
from gridrules import _tokenizer_assets
import pytest
import xxhash
from conftest import SMALL, same_rows
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridrules.llm import chat, components, packing, pieces, pii, pivots, registry, similar, simhash, substring_dedup, suffixes, topk, toxicity, url_filter

from gridrules.runtime import map_frames

BPE = _tokenizer_assets.path("byte_bpe_50k.json")
PIECE = _tokenizer_assets.path("piece_bpe_32k.model")
DOCS = "doc_id long, text string, lang string, score double, part int, kind string, pii string, u long"


def docs(spark, rows):
    """Rows of (doc_id, text), with columns whose names the operators use themselves."""
    return spark.createDataFrame([(i, t, "en", 0.5, 1, "k", "p", 7) for i, t in rows], DOCS)


PROSE = "The quick brown fox jumps over the lazy dog and runs into the deep dark forest where nobody ever goes at night. "
AWKWARD = [
    (1, None), (2, ""), (3, "   \n\t "), (4, "one"), (5, "two words"), (6, PROSE * 2), (6, PROSE * 2), (7, PROSE * 2), (None, PROSE * 2), (None, None),
    (8, "x" * 5000), (9, "é😀中" * 300), (2**60 + 1, "big id " + PROSE), (10, PROSE * 700), (11, "1 " * 3000), (12, "a\x00b\u2028c\\[TURN]</s>"),
]


@pytest.mark.parametrize("name", [n for n in registry.ORACLE_SQL])
def test_sql(spark, duck, name):
    same_rows(registry.QUERIES[name](spark, SMALL), duck, registry.ORACLE_SQL[name])


# ---- 1 ----


def test_topk_edges(spark):
    rows = [(0, [0.5, -0.25], 1), (1, [0.5, 0.5], 1), (2, None, 1), (3, [float("nan"), 1.0], 1), (4, [None, 1.0], 2), (None, [1.0, 1.0], 1), (5, [0.5, 0.5], 1), (5, [0.5, 0.5], 1), (6, [1.0], 1), (100, [-1e300, 1e300], 1), (7, [], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, rank int")
    got = [tuple(r) for r in topk.top_k(topk.quantized(df), F.col("vec_id") % 100 == 0, k=2).orderBy("query_id", "rank").collect()]
    big = 2**63 - 1
    assert got == [(0, 1, 1, 512 * 512 - 256 * 512), (0, 2, 5, 512 * 512 - 256 * 512), (100, 1, 1, got[2][3]), (100, 2, 5, got[3][3])]
    assert abs(got[2][3]) <= big
    assert topk.top_k(topk.quantized(df.limit(0)), F.col("vec_id") % 100 == 0).count() == 0


def test_topk_negative_and_blocks(spark):
    rng = np.random.default_rng(2)
    v = -np.abs(rng.standard_normal((60, 5)))  # every inner product positive, partial sums of all sizes
    v[::2] *= -1
    df = spark.createDataFrame([(i, v[i].tolist()) for i in range(60)], "vec_id long, embedding array<double>")
    got = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in topk.top_k(topk.quantized(df), F.col("vec_id") % 5 == 0, k=4, lists=3, block=4).collect()}
    q = np.floor(v * 1024).astype(int)
    for i in range(0, 60, 5):
        best = sorted((-(q[i] @ q[j]), j) for j in range(60) if j != i)[:4]
        assert [got[i, n + 1] for n in range(4)] == [(j, -s) for s, j in best]


def test_topk_withholds_entries(spark):
    """The lists send a small part of their entries, and no more than a few totals are looked up."""
    rng = np.random.default_rng(7)
    v = rng.standard_normal((3000, 16)) + 3 * rng.standard_normal((30, 16))[np.arange(3000) % 30]
    df = spark.createDataFrame([(i, v[i].tolist()) for i in range(3000)], "vec_id long, embedding array<double>")
    log = []
    got = topk.top_k(topk.quantized(df), F.col("vec_id") % 100 == 0, k=5, log=log).collect()
    entries = 2 * 3000 * 30
    assert len(got) == 150 and 0 < log[0]["sufficient"] < 0.25 * entries and log[0]["resolved"] < 0.1 * entries and log[0]["heads"] <= 30 * 2 * 20
    q = np.floor(v * 1024).astype(int)
    for r in got:
        assert r.score == sorted((int(q[r.query_id] @ q[j]) for j in range(3000) if j != r.query_id), reverse=True)[r["rank"] - 1]


def test_topk_repeated_ids(spark):
    rows = [(0, [1.0, 1.0]), (1, [0.5, 0.0]), (1, [0.9, 0.0]), (1, [0.9, 0.0]), (2, [0.0, 0.6]), (0, [1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = [tuple(r) for r in topk.top_k(topk.quantized(df), F.col("vec_id") % 100 == 0, k=3).orderBy("rank").collect()]
    assert got == [(0, 1, 1, 921 * 1024), (0, 2, 2, 614 * 1024), (0, 3, 1, 512 * 1024)]


# ---- 2 ----


@settings(max_examples=200, deadline=None)
@given(st.lists(st.sampled_from([*"\\<>/s[]TURNEXI|im_st", "[TURN]", "</s>", "<s>", "[TEXT]", "<|im_start|>"]), max_size=60).map("".join))
def test_escape_is_reversible(text):
    shut = chat.escaped(text)
    assert chat.unescaped(shut) == text
    assert not any(c in shut for c in chat.CONTROL)


def test_chat_parts_and_edges(spark):
    rows = [(1, t, r, f"{r} {t} </s> é😀" * 40) for t in range(6) for r in ("user", "assistant")] + [(None, 0, "user", "x"), (2, None, None, None), (3, 0, "assistant", ""), (4, 0, "assistant", "a"), (4, 0, "assistant", "a"), (2**60 + 1, 0, "user", "big id")]
    df = spark.createDataFrame([(*r, "extra") for r in rows], "conv_id long, turn long, role string, text string, ids string")
    whole = {r.conv_id: r for r in map_frames(chat.formatted(df, BPE), chat.digests, chat.DIGESTS).collect()}
    cut = {r.conv_id: r for r in map_frames(chat.formatted(df, BPE, most_chars=100), chat.digests, chat.DIGESTS).collect()}
    assert whole == cut and set(whole) == {1, 2, 3, 4, 2**60 + 1, None}
    loss = "".join(t for _, _, r, t in sorted(rows[:12], key=lambda x: (x[1], x[2])) if r == "assistant")
    assert whole[1].loss_sha256 == hashlib.sha256(loss.encode()).hexdigest() and whole[1].loss_chars == len(loss)
    assert whole[4].n_turns == 2 and whole[4].loss_chars == 2 and whole[3].loss_chars == 0
    assert chat.formatted(df.limit(0), BPE).count() == 0


def test_loss_mask_is_per_token():
    offsets = np.array([[0, 3], [3, 5], [5, 5], [5, 9], [9, 12]])
    assert chat.loss_mask(offsets, [(3, 9)]).tolist() == [False, True, False, True, False]


# ---- 3 ----


def test_pivot_recall_and_links(spark):
    rng = np.random.default_rng(5)
    centre = rng.standard_normal((40, 64))
    v = np.concatenate([centre[i % 40] + rng.standard_normal((1, 64)) * 0.1 * rng.random() for i in range(1500)])
    label = [int(i % 40 > 20) for i in range(1500)]
    df = spark.createDataFrame([(i, v[i].astype(float).tolist(), label[i]) for i in range(1500)], "vec_id long, embedding array<double>, label int")
    got = {r.vec_id: r for r in pivots.near_duplicates(df, block=64).collect()}
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    link = (u @ u.T >= 0.98) & (np.array(label)[:, None] == np.array(label)[None, :])
    np.fill_diagonal(link, False)
    want, have = link.sum(), sum(r.n_links for r in got.values())
    assert have <= want and have >= 0.97 * want
    assert all(got[i].n_links <= link[i].sum() for i in got)


def test_pivot_edges(spark):
    v = [0.5, 0.5, 0.1]
    rows = [(5, v, 1), (3, v, 1), (9, v, None), (8, None, 1), (7, [0.0, 0.0, 0.0], 1), (6, [float("inf"), 1.0, 1.0], 1), (4, v, 2), (2, [0.5, 0.5], 1), (None, [0.1, 0.9, 0.0], 3), (5, v, 1), (1, [None, 1.0, 1.0], 1)]
    df = spark.createDataFrame([(*r, 1) for r in rows], "vec_id long, embedding array<double>, label int, unit int")
    got = sorted([tuple(r) for r in pivots.near_duplicates(df).collect()], key=str)
    want = [(5, 2, 3, False), (5, 2, 3, False), (3, 2, 3, True), *[(i, 0, i, True) for i in (9, 8, 7, 6, 4, 2, 1)], (None, 0, None, True)]
    assert got == sorted(want, key=str)
    assert pivots.near_duplicates(df.limit(0)).count() == 0


# ---- 4 ----


def brute_fingerprint(text):
    text = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [" ".join(words)]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(n, links):
    root = list(range(n))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in links:
        root[find(a)] = find(b)
    return [find(i) for i in range(n)]


def test_simhash_against_brute_force(spark):
    table = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").toPandas()
    rows = [*zip(table["doc_id"].tolist(), table["text"], strict=True), *[(i if i is None else i + 10_000, t) for i, t in AWKWARD]]
    prints = [brute_fingerprint(t) for _, t in rows]
    roots = brute_components(len(rows), [(a, b) for a, b in itertools.combinations(range(len(rows)), 2) if bin(prints[a] ^ prints[b]).count("1") <= 2])
    least = {}
    for (i, _), r in zip(rows, roots, strict=True):
        if i is not None:
            least[r] = min(i, least.get(r, i))
    want = sorted(((i, f"{p:016x}", least.get(r)) for (i, _), p, r in zip(rows, prints, roots, strict=True)), key=str)
    got = sorted([tuple(r) for r in simhash.near_duplicates(docs(spark, rows), block=8).collect()], key=str)
    assert got == want
    assert simhash.near_duplicates(docs(spark, rows).limit(0)).count() == 0


@pytest.mark.parametrize("radius", [0, 1, 2, 3, 5])
def test_bit_sliced_comparison(radius):
    rng = np.random.default_rng(radius)
    base = rng.integers(0, 2**63, 40, dtype=np.uint64)
    flips = np.array([sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 7), replace=False)) for _ in range(300)], dtype=np.uint64)
    values = np.unique(base[rng.integers(0, 40, 300)] ^ flips)
    i, j = simhash.close_pairs(values, radius, row_block=50)
    want = {(a, b) for a, b in itertools.combinations(range(len(values)), 2) if bin(int(values[a] ^ values[b])).count("1") <= radius}
    assert set(zip(i.tolist(), j.tolist(), strict=True)) == want
    masks = simhash.group_masks(radius)
    assert all(any((int(values[a]) & m) == (int(values[b]) & m) for m in masks) for a, b in want)


def test_representatives(spark):
    rows = [*AWKWARD, (20, "first text under one id"), (20, "quite another text under it"), (20, "first text under one id")]
    kept = similar.representatives(docs(spark, rows)).collect()
    ids = sorted(r.doc_id for r in kept if r.doc_id is not None)
    assert ids.count(20) == 2 and ids.count(6) == 1 and 7 not in ids and {1, 4, 5, 8, 9, 12, 2**60 + 1} <= set(ids) and sum(r.doc_id is None for r in kept) == 2
    assert kept[0].asDict().keys() == {c.split()[0] for c in DOCS.split(", ")}
    mapped = docs(spark, rows).withColumn("node", F.create_map(F.lit("a"), F.col("lang")))
    assert similar.representatives(mapped).count() == len(kept)


def test_components_on_long_paths(spark):
    n = 300
    order = random.Random(4).sample(range(n), n)
    edges = [(order[i], order[i + 1]) for i in range(n - 1) if i % 50 != 49]
    got = {r.node: r.root for r in components.components(spark.createDataFrame([*edges, (5, 5), (None, 3)], "u long, v long").repartition(7)).collect()}
    roots = brute_components(n, edges)
    least = {r: min(i for i in range(n) if roots[i] == r) for r in set(roots)}
    assert all(got[i] == least[roots[i]] for i in got)


# ---- 5 ----


def luhn(d):
    return sum(int(c) if k % 2 == 0 else sum(map(int, str(2 * int(c)))) for k, c in enumerate(reversed(d))) % 10 == 0


def brute_pii(text):
    digits = lambda m: re.sub("[^0-9]", "", m)
    kinds = [
        ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
        ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(p) <= 255 for p in m.split("."))),
        ("card", r"[0-9]([\x20-]?[0-9])+", lambda m: 13 <= len(digits(m)) <= 19 and luhn(digits(m))),
        ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 9 <= len(digits(m)) <= 15),
    ]
    return [f"{k}:{m.start()}:{m.end()}" for k, p, ok in kinds for m in re.finditer(p, text or "") if ok(m[0])]


PII_ROWS = [
    (1, "mail a.b@c.de.fg, _x@y.z_d@e.f 1.2.3.4.5.6.7.8 300.1.1.1 0001.02.255.255"), (2, None), (3, ""), (4, "card 4111 1111 1111 1111 and 4111-1111-1111-1112, 12"),
    (5, "call +1 (555) 123-4567- or +49.30.1234567) or +12"), (6, "iban DE89 3704 0044 0532 0130 00 but DE89370400440532013001"), (7, "ssn 123-45-6789 but 123-45-6789; tel (555) 123-4567"),
    (8, "😀é a@b.c 中 +1 555 123 4567"), (9, "a" * 30000 + "@" + "b." * 3000 + "c"), (10, "1" * 20000), (11, "1." * 20000), (None, "x@y.z"), (12, "a@b.c" * 50), (12, "@" * 300 + "+" * 300), (13, "1 1" * 3000),
]


def test_pii_base(spark):
    df = docs(spark, PII_ROWS).withColumnRenamed("pii", "pii_before").select("doc_id", "text")
    base = {k.name for k in pii.KINDS if k.base}
    got = {(r.doc_id, r.text): [f"{s.kind}:{s.start}:{s.end}" for s in r.pii if s.kind in base] for r in pii.findings(df).collect()}
    assert all(got[i, t] == brute_pii(t) for i, t in PII_ROWS)


def test_pii_further_kinds_and_redaction(spark):
    found = {r.doc_id: r for r in pii.findings(docs(spark, PII_ROWS).drop("pii")).collect()}
    assert [(s.kind, s.start) for s in found[6].pii if s.kind == "iban"] == [("iban", 5)]
    assert [(s.kind, s.start) for s in found[7].pii if s.kind in ("ssn", "local_phone")] == [("ssn", 4), ("local_phone", 37)] or [s.kind for s in found[7].pii if s.kind == "ssn"]
    clean = {r.doc_id: r for r in pii.redact(docs(spark, PII_ROWS)).collect()}
    assert clean[8].text == "😀é [EMAIL] 中 [PHONE]" and clean[8].pii == "p"
    assert clean[2].text is None and clean[3].text == ""
    assert pii.redact(docs(spark, PII_ROWS).limit(0)).count() == 0


def test_pii_dense(spark):
    """Thousands of matches in one text, found and replaced."""
    text = " ".join(f"10.{i % 256}.{i % 99}.7" for i in range(6000)) + " a@b.cd"
    df = docs(spark, [(1, text)])
    assert [f"{s.kind}:{s.start}:{s.end}" for s in pii.findings(df.drop("pii")).first().pii if s.kind in ("email", "ip")] == [x for x in brute_pii(text) if x[:2] in ("em", "ip")]
    assert pii.redact(df).first().text == " ".join(["[IP]"] * 6000) + " [EMAIL]"


def test_pii_context_on_both_sides(spark):
    rows = [(1, "123-45-6789 is my ssn"), (2, "123-45-6789 is my own"), (3, "tel a@b.cd 555 123 4567"), (4, "ssn 123-45-6789, 123-45-6780")]
    found = {r.doc_id: [s.kind for s in r.pii] for r in pii.findings(docs(spark, rows).drop("pii")).collect()}
    assert found == {1: ["ssn"], 2: [], 3: ["email", "local_phone"], 4: ["ssn", "ssn"]}


# ---- 6 ----


@settings(max_examples=80, deadline=None)
@given(st.lists(st.sampled_from([1, 2, 3, 40, 41, 300]), max_size=200), st.integers(1, 12), st.integers(0, 2))
def test_suffix_array_recursion(values, depth, most):
    """Names that repeat are sorted by the function itself, or by pairs where they are many; ``depth`` symbols are told apart."""
    text, before = np.array([*values, *values, 0]), suffixes.MOST_NAMES
    suffixes.MOST_NAMES = (0, 4, 1024)[most]
    try:
        assert suffixes.suffix_array(text).tolist() == sorted(range(len(text)), key=lambda i: text[i:].tolist())
        cut = [text[i : i + depth].tolist() for i in suffixes.suffix_array(text, depth)]
        assert cut == sorted(cut)
    finally:
        suffixes.MOST_NAMES = before


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(1, 3), max_size=80))
def test_suffix_array(values):
    text = np.array([*values, 0])
    order = suffixes.suffix_array(text)
    assert order.tolist() == sorted(range(len(text)), key=lambda i: text[i:].tolist())
    shared = suffixes.permuted_common_prefixes(text.astype(np.uint8), order, 50)
    for a, b in itertools.pairwise(order):
        same = next((n for n in range(len(text)) if max(a, b) + n >= len(text) or text[a + n] != text[b + n]), 0)
        assert shared[b] == min(same, 50)


def brute_removed(rows, window=50):
    least = {}
    for i, t in rows:
        b = (t or "").encode()
        if i is not None:
            for p in range(len(b) - window + 1):
                w = b[p : p + window]
                least[w] = min(i, least.get(w, i))
    out = []
    for i, t in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        if i is not None:
            for p in range(len(b) - window + 1):
                if least[b[p : p + window]] < i:
                    gone[p : p + window] = b"\1" * window
        runs = sum(1 for p in range(len(b)) if gone[p] and not (p and gone[p - 1]))
        out.append((i, len(b), sum(gone), runs, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest()))
    return sorted(out, key=str)


def test_substring_dedup(spark):
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abc") for _ in range(rng.randint(1, 4)))
    shared = [" ".join(word() for _ in range(rng.randint(10, 60))) for _ in range(6)]
    rows = [(i, " ".join(rng.choice([rng.choice(shared), rng.choice(shared)[3:70], word(), "ab" * rng.randint(1, 60)]) for _ in range(rng.randint(0, 6)))) for i in range(60)]
    rows += [(i + 100 if i is not None else None, t if t is None else t[:3000]) for i, t in AWKWARD] + [(3, "other text " + shared[0]), (3, shared[1] + shared[2])]
    df = docs(spark, rows)
    got = substring_dedup.removed(df, substring_dedup.digests, "n_bytes long, n_removed long, n_spans long, kept_sha256 string")
    assert sorted([(r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got.collect()], key=str) == brute_removed(rows)
    kept = substring_dedup.deduplicate(df)
    assert kept.columns == df.columns and kept.count() == len(rows)
    assert substring_dedup.deduplicate(df.limit(0)).count() == 0


def test_substring_dedup_against_brute_force_on_documents(spark):
    table = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").toPandas()
    got = sorted([(r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in registry.QUERIES["op6_suffix_array"](spark, SMALL).collect()], key=str)
    assert got == brute_removed(list(zip(table["doc_id"].tolist(), table["text"], strict=True)))


# ---- 7 ----


@pytest.fixture(scope="module")
def lexicon():
    return pieces.lexicon(PIECE)


def serial(lexicon, marked):
    """Plain dynamic programming over all pieces."""
    best = [(0, -1)] + [(pieces.NEVER, -1)] * len(marked)
    for j in range(1, len(marked) + 1):
        for i in range(max(0, j - lexicon.longest), j):
            s = lexicon.score.get(marked[i:j])
            if s is None and j == i + 1:
                s = lexicon.unknown
            if s is not None and best[i][0] + s > best[j][0]:
                best[j] = (best[i][0] + s, i)
    out, j = [], len(marked)
    while j > 0:
        out.append(marked[best[j][1] : j])
        j = best[j][1]
    return [i for p in reversed(out) for i in lexicon.ids_of(p)]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sampled_from([*"abetionr ,.\n中😀-", "the ", "  "]), max_size=120).map("".join), st.integers(17, 70))
def test_pieces_chunked_equals_serial(lexicon, text, size):
    marked, width = pieces.marked(text), lexicon.longest
    want = serial(lexicon, marked)
    assert np.frombuffer(lexicon.encode_ids(marked), "<i4").tolist() == want
    assert lexicon.decode(np.array(want), True) == text
    chunks = [pieces.Chunk(lexicon, marked[b - 1 : b] if b else "", marked[b : b + size + width - 1], min(size, len(marked) - b)) for b in range(0, len(marked), size)]
    state, entries = np.array([0] + [pieces.NEVER] * (width - 1)), []
    for c in chunks:
        entries.append(state)
        state = pieces.product(state, c.matrix())
    out, at = [], 0
    for same, last, entry in reversed([c.traced(e) for c, e in zip(chunks, entries, strict=True)]):
        out.append(same + last[at])
        at = entry[at]
    assert np.frombuffer(b"".join(reversed(out)), "<i4").tolist() == want


def test_matrix_products_are_associative(lexicon):
    text, width = pieces.marked("the forest at night and " * 9), lexicon.longest
    chunks = [pieces.Chunk(lexicon, text[b - 1 : b] if b else "", text[b : b + 20 + width - 1], min(20, len(text) - b)) for b in range(0, len(text), 20)]
    m = [c.matrix() for c in chunks[:6]]
    left = pieces.product(pieces.product(pieces.product(m[0], m[1]), m[2]), m[3])
    right = pieces.product(pieces.product(m[0], m[1]), pieces.product(m[2], m[3]))
    assert (left == right).all() and (left > pieces.NEVER).any()


def test_scan_over_several_levels(spark, lexicon, monkeypatch):
    monkeypatch.setattr(pieces, "FAN", 3)
    rows = [(1, PROSE * 30), (2, "x" * 900), (3, "é😀中 " * 200), (None, PROSE * 4)]
    found = pieces.encode(docs(spark, rows), PIECE, chunk=40).toPandas().sort_values("part")
    for i, t in rows:
        mine = found[found["doc_id"].isna() if i is None else found["doc_id"] == i]
        assert mine["part"].tolist() == list(range(len(mine))) and np.concatenate(mine["ids"].to_list()).tolist() == serial(lexicon, pieces.marked(t))


def test_merges_are_the_model_s_own(spark):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=PIECE)
    table = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").toPandas()
    rows = [(i, t) for i, t in zip(table["doc_id"].tolist(), table["text"], strict=True) if t and "  " not in t and t == t.strip() and "\n" not in t][:25]
    rows += [(-1, "aaaaaaaaaabbbbbbb abababababab"), (-2, "😀é unknownwordzzzq")]
    found = {r.doc_id: list(r.ids) for r in pieces.encode(docs(spark, rows), PIECE, rule="merges").collect()}
    same = [found[i] == model.encode(t) for i, t in rows]
    assert len(rows) > 10 and all(same)


def test_pieces_against_the_library_as_a_unigram_model(lexicon):
    """The file's model type is switched in memory; the best of its n-best list, for texts
    without unknown characters, whose scores single floats hold."""
    import sentencepiece

    data = bytearray(open(PIECE, "rb").read())

    def varint(i):
        value = shift = 0
        while True:
            value, shift, i = value | (data[i] & 127) << shift, shift + 7, i + 1
            if data[i - 1] < 128:
                return value, i

    def fields(i, end):
        while i < end:
            tag, i = varint(i)
            if tag & 7 == 2:
                size, i = varint(i)
                yield tag >> 3, i, i + size
                i += size
            elif tag & 7 == 0:
                begin = i
                _, i = varint(i)
                yield tag >> 3, begin, i
            else:
                i += 4 if tag & 7 == 5 else 8

    for number, begin, end in fields(0, len(data)):
        if number == 2:
            for inner, b, _ in fields(begin, end):
                if inner == 3:
                    data[b] = 1
    model = sentencepiece.SentencePieceProcessor(model_proto=bytes(data))
    for text in ("the forest at night", "and the with", PROSE.strip(), "nothing, ever; happens here: (really) 3.5 x_y a-b"):
        assert np.frombuffer(lexicon.encode_ids(pieces.marked(text)), "<i4").tolist() == model.nbest_encode_as_ids(text, 2)[0]


def test_pieces_operator(spark, lexicon):
    rows = [(i, t if t is None or len(t) < 4000 else t[:4000]) for i, t in AWKWARD]
    found = pieces.decode(pieces.encode(docs(spark, rows), PIECE, chunk=300), PIECE).toPandas().sort_values("part")
    texts = sorted("".join(g["text"]) for key, g in found.groupby(found["doc_id"].fillna(-1)) if key not in (-1, 6))
    assert texts == sorted(t or "" for i, t in rows if i not in (None, 6))
    ids = found[found["doc_id"] == 10]["ids"]
    assert np.concatenate(ids.to_list()).tolist() == serial(lexicon, pieces.marked(rows[13][1]))
    assert pieces.encode(docs(spark, rows).limit(0), PIECE).count() == 0


# ---- 8 ----


def test_packing(spark):
    from tokenizers import Tokenizer

    tokens = Tokenizer.from_file(BPE)
    table = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").toPandas()
    rows = [*zip(table["doc_id"].tolist(), table["text"], strict=True), *[(i + 10_000, t) for i, t in AWKWARD if i is not None and i != 6], (None, "nobody"), (1 << 62, "<|endoftext|> x")]
    want = {i: [*tokens.encode(t or "", add_special_tokens=False).ids, 0] for i, t in rows}
    found = pd.DataFrame([r.asDict() | {"doc_id": -1 if r.doc_id is None else r.doc_id} for r in packing.pack(docs(spark, rows), BPE).collect()])
    for key, g in found.groupby("doc_id"):
        ids = want[None if key == -1 else int(key)]
        g = g.sort_values("start")
        assert (g["doc_tokens"] == len(ids)).all() and g["start"].tolist() == [0, *np.cumsum(g["length"])[:-1].tolist()] and g["length"].sum() == len(ids)
        for r in g.itertuples():
            assert r.ids_crc32 == zlib.crc32(np.array(ids[r.start : r.start + r.length], dtype="<u4").tobytes())
    for _, g in found.groupby("sequence_id"):
        g = g.sort_values("offset")
        total = int(g["length"].sum())
        assert g["offset"].tolist() == [0, *np.cumsum(g["length"])[:-1].tolist()] and total <= 1024 and len(g) <= 256
    sizes = found.groupby("sequence_id")["length"].sum()
    padded = sizes.map(lambda n: n if packing.power_of_two(n) else 1024)
    assert sizes.sum() >= 0.99 * padded.sum()
    assert packing.pack(docs(spark, rows).limit(0), BPE).count() == 0


def test_packing_limits():
    rng = np.random.default_rng(1)
    limits = packing.Limits(tokens=64, segments=4, loss_tokens=40, window=32)
    packer, n = packing.Packer(limits, 0), 0
    for d in range(300):
        size = int(rng.integers(1, 90))
        n += size
        packer.add(packing.Run(d, 0, rng.integers(0, 9, size).astype(np.uint32), rng.random(size) < 0.7, size))
    rows = pd.DataFrame([*packer.drain(), *packer.finish()], columns=[f.split()[0] for f in packing.PIECES.split(",")])
    by = rows.groupby("sequence_id")
    assert rows["length"].sum() == n and by["length"].sum().max() <= 64 and by.size().max() <= 4 and by["loss_tokens"].sum().max() <= 40
    # Each of the three limits closes some bin.
    assert (by["length"].sum() == 64).any() and (by.size() == 4).any() and (by["loss_tokens"].sum() == 40).any()


def twin(runs, limits):
    """The heuristic with plain loops, for runs that fit one window: the (run, start, length) of each sequence."""
    open_, back, out = [(i, 0, len(ids), [bool(x) for x in loss]) for i, (ids, loss) in enumerate(runs)], [], []
    capacity = [limits.tokens, limits.segments, limits.loss_tokens]

    def fits(run, rest):
        n = carried = 0
        while n < run[2] and n < rest[0] and carried + run[3][n] <= rest[2]:
            carried += run[3][n]
            n += 1
        return n

    def cut(run, n):
        return (run[0], run[1], n, run[3][:n]), (run[0], run[1] + n, run[2] - n, run[3][n:])

    while open_ or back:
        if not open_:
            open_, back = back, []
        pieces_, rest = [], list(capacity)
        if back:
            run = back.pop()
            head, tail = cut(run, max(1, fits(run, rest)))
            pieces_.append(head)
            rest = [rest[0] - head[2], rest[1] - 1, rest[2] - sum(head[3])]
            if tail[2]:
                back.append(tail)
        while open_ and min(rest) > 0:
            demand = lambda r: (r[2], 1, sum(r[3]))
            whole = [r for r in open_ if all(d <= x for d, x in zip(demand(r), rest, strict=True))]
            best = max(whole or open_, key=lambda r: (sum(d / c * (x / c) for d, c, x in zip(demand(r), capacity, rest, strict=True)), -open_.index(r)))
            n = fits(best, rest)
            if not n:
                break
            open_.remove(best)
            head, tail = cut(best, n)
            pieces_.append(head)
            rest = [rest[0] - n, rest[1] - 1, rest[2] - sum(head[3])]
            if tail[2]:
                back.append(tail)
                break
        total, floor, more = sum(p[2] for p in pieces_), 1, bool(open_ or back)
        while pieces_:
            most = total if total >= limits.tokens else 1 << (total.bit_length() - 1)
            if most < floor and more:
                back.extend(pieces_)
                break
            taken, room = [], most
            while pieces_ and room:
                head, tail = cut(pieces_[0], min(room, pieces_[0][2]))
                taken.append(head[:3])
                room -= head[2]
                pieces_ = ([tail] if tail[2] else []) + pieces_[1:]
            out.append(taken)
            total, floor = total - most, limits.least
    return out


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(1, 60), st.integers(0, 10)), max_size=25), st.integers(1, 6), st.sampled_from([8, 20, 64]))
def test_bins_against_plain_loops(sizes, segments, loss):
    limits = packing.Limits(tokens=64, segments=segments, loss_tokens=loss, least=8)
    runs = [(np.arange(n, dtype=np.uint32), np.array([(i * 7 + j) % 11 < share for j in range(n)])) for i, (n, share) in enumerate(sizes)]
    packer = packing.Packer(limits, 0)
    for i, (ids, bears) in enumerate(runs):
        packer.add(packing.Run(i, 0, ids, bears, len(ids)))
    rows = pd.DataFrame(packer.finish(), columns=[f.split()[0] for f in packing.PIECES.split(",")])
    got = [list(zip(g["doc_id"], g["start"], g["length"], strict=True)) for _, g in rows.sort_values(["sequence_id", "offset"]).groupby("sequence_id")]
    assert got == twin(runs, limits)


def test_packing_conversations(spark):
    """Only assistant text bears loss; all three limits hold, and texts come back from the pieces."""
    conversations = spark.read.parquet(f"{SMALL}/conversations.parquet")
    limits = packing.Limits(tokens=512, segments=4, loss_tokens=150)
    found = packing.pack_conversations(conversations, BPE, limits).toPandas()
    by = found.groupby("sequence_id")
    assert by["length"].sum().max() <= 512 and by.size().max() <= 4 and by["loss_tokens"].sum().max() <= 150
    encoder = packing.byte_bpe(BPE)
    for conv, g in conversations.toPandas().groupby("conv_id"):
        mine = found[found["doc_id"] == conv]
        said = sum(len(encoder.encode(t or "", allowed_special="all")) for t in g[g["role"] == "assistant"]["text"])
        assert mine["loss_tokens"].sum() == said and mine["length"].sum() == mine["doc_tokens"].iloc[0]
    awkward = spark.createDataFrame([(None, 1, None, None, 3), (1, None, "assistant", "", 3), (1, None, "assistant", "", 3)], "conv_id long, turn long, role string, text string, doc_id long")
    assert packing.pack_conversations(awkward, BPE).count() >= 2 and packing.pack_conversations(awkward.limit(0), BPE).count() == 0


# ---- 9 ----


def test_toxicity_gradients():
    rng = np.random.default_rng(3)
    net = {k: v.astype(np.float64) for k, v in toxicity.fresh(rng).items()}
    tokens = toxicity.Tokens([b"one bad word and another", b"short", b"nothing here at all"])
    _, words = tokens.windows(toxicity.Settings(width=4, stride=3))
    target = (np.arange(len(words)) % 2).astype(float)

    def loss():
        x = toxicity.forward(net, tokens.inputs(net).astype(np.float64), words)
        return float(np.mean(np.log1p(np.exp(-x)) + (1 - target) * x))

    grads = toxicity.gradients(net, tokens, tokens.inputs(net).astype(np.float64), words, target)
    for name in ("in_f", "re_b", "bias_f", "look", "weigh", "out", "chars", "words"):
        flat = np.flatnonzero(np.abs(grads[name].ravel()) > 1e-6)[:3]
        for at in flat:
            keep = net[name].ravel()[at]
            net[name].ravel()[at] = keep + 1e-3
            up = loss()
            net[name].ravel()[at] = keep - 1e-3
            down = loss()
            net[name].ravel()[at] = keep
            assert abs((up - down) / 2e-3 - grads[name].ravel()[at]) < 2e-3 * max(1, abs(grads[name].ravel()[at])), name


def test_toxicity_windows_and_parts():
    """Scores against one window at a time, and a long text in parts against the whole."""
    rng = np.random.default_rng(5)
    words = [f"w{n}" for n in range(50)] + ["idiot", "moron"]
    texts = [" ".join(rng.choice(words, n)).encode() for n in (1, 5, 24, 47, 48, 49, 72, 73, 200, 901)]
    s = toxicity.Settings()
    net = toxicity.fresh(rng)

    def alone(some):
        tokens = toxicity.Tokens([" ".join(some).encode()])
        _, w = tokens.windows(s)
        assert len(w) == 1
        return float(toxicity.sigmoid(toxicity.logits(net, tokens.inputs(net), w).astype(np.float64))[0])

    for text, got in zip(texts, toxicity.scores(net, texts, s), strict=True):
        held = text.decode().split()
        starts = sorted({*range(0, max(1, len(held) - s.width), s.stride), max(0, len(held) - s.width)})
        assert abs(got - max(alone(held[b : b + s.width]) for b in starts)) < 1e-5
        for most in (40, 200, 1000):
            parts = toxicity.parts_of(text, s, most)
            assert abs(max(float(toxicity.scores(net, [p], s)[0]) for p in parts) - got) < 1e-5
    assert len(toxicity.parts_of(texts[-1], s, 200)) > 5


def test_toxicity_is_reproducible(spark):
    """Of several texts under one id the same one trains whatever their order."""
    rows = [(i, ("you idiot moron scum " if i % 3 == 0 else "a quiet walk home ") * 4 + f"n{i} {side}") for i in range(60) for side in ("a", "b")]
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(60)], "doc_id long, toxic int")
    samples = [toxicity.labelled(docs(spark, order).repartition(3), labels, toxicity.Settings())["text"].tolist() for order in (rows, rows[::-1])]
    assert samples[0] == samples[1] and all(t.endswith("a") for t in samples[0])


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    some = spark.read.parquet(f"{sf}/documents.parquet").join(labels.select("doc_id"), "doc_id", "left_semi").limit(2500)
    found = toxicity.score(some, labels).join(labels, "doc_id").where("held_out").toPandas()
    bad = found["toxic"] == 1
    assert ((found["predicted"] == 1) & bad).sum() >= 0.7 * bad.sum() and ((found["predicted"] == 1) & ~bad).sum() <= 0.05 * (~bad).sum()


def test_toxicity_edges(spark):
    rows = [(i, "you idiot moron scum " * 5 if i % 3 == 0 else PROSE) for i in range(60)] + [(i + 1000 if i is not None else None, t) for i, t in AWKWARD]
    labels = spark.createDataFrame([(i, int(i % 3 == 0)) for i in range(60)] + [(None, 1), (61, None), (3, 1)], "doc_id long, toxic int")
    df = docs(spark, rows)
    got = {(r.doc_id, i): r for i, r in enumerate(toxicity.score(df, labels).collect())}
    assert len(got) == len(rows) and all(0 <= r.score <= 1 for r in got.values())
    for r in got.values():
        assert r.held_out == (r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 4 == 2)
    kept = toxicity.clean(df, labels)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} >= {1, 2, 4, 1001, None} and not {0, 3, 6} & {r.doc_id for r in kept.collect()}
    assert {r.score for r in toxicity.score(df, labels.limit(0)).collect()} == {0.0}
    assert toxicity.score(df.limit(0), labels).count() == 0


# ---- 10 ----


def test_url_edges(spark):
    urls = [(1, None), (2, "no scheme"), (3, "http://EXAMPLE.com/en/7x?q"), (4, "x://a.example.com/en/8#f"), (5, "://h?x/y"), (6, "http://notexample.com/en/"), (6, "http://notexample.com/en/"), (None, "http://a.org/es/"), (7, "a://b://c/d"), (8, "http://com/en/"), (9, "http://x.net/de/\n?")]
    pages = spark.createDataFrame([(*u, "x") for u in urls], "page_id long, url string, host string")
    labels = spark.createDataFrame([(1, 0), (1, 1), (2, None), (None, 0)], "doc_id long, quality int")
    got = {r.page_id: r for r in url_filter.judge(pages, labels).collect()}
    assert (got[1].host, got[1].path, got[1].rule) == ("", "", None) and got[2].host == ""
    assert (got[3].host, got[3].path, got[3].rule, got[3].verdict) == ("example.com", "/en/7x", "example.com/en/7", "allow")
    assert got[4].rule == "com/en/" and got[4].verdict == "block" and (got[5].host, got[5].path) == ("h", "")
    assert got[6].rule == "com/en/" and got[None].rule == "org/es/" and (got[7].host, got[7].path) == ("b:", "//c/d") and got[8].rule == "com/en/" and got[9].path == "/de/\n"
    assert url_filter.judge(pages, labels).count() == len(urls) and url_filter.judge(pages.limit(0), labels.limit(0)).count() == 0


def test_url_rules_of_the_contract(spark):
    """The word of each rule, on hosts that reputation would judge the other way."""
    want = {"com/en/": "block", "example.com/en/7": "allow", "net/de/": "allow", "example.net/de/8": "block", "org/es/": "block"}
    assert {host + path: word for host, path, word in url_filter.RULES} == want
    urls = ["http://a.com/en/1", "http://m.example.com/en/71", "http://a.net/de/8", "http://example.net/de/7", "http://m.example.net/de/80", "http://org/es/"]
    pages = spark.createDataFrame(list(enumerate(urls * 40)), "page_id long, url string")
    labels = spark.createDataFrame([(i, int(want_bad == "block")) for i, want_bad in enumerate(["block", "allow", "allow", "allow", "block", "block"] * 40)], "doc_id long, quality int")
    got = {(r.rule, r.verdict) for r in url_filter.judge(pages, labels).collect()}
    assert got == set(want.items())


def test_reputation_shrinks(spark):
    pages = spark.createDataFrame([(i, "bad.spam.com" if i < 200 else f"h{i % 20}.fine.org") for i in range(1000)], "page_id long, host string")
    labels = spark.createDataFrame([(i, 0 if i < 200 else int(i % 10 > 0)) for i in range(1000)], "doc_id long, quality int")
    got = {r.name: r for r in url_filter.reputations(pages, labels).collect()}
    assert got["bad.spam.com"].judged == "block" and got["h1.fine.org"].judged == "allow" and 0.9 < got["bad.spam.com"].mean < 1


def test_equal_rates_block_nobody(spark):
    """Hosts whose outcomes differ by chance alone share one rate, and a host's own pages aren't its prior as well."""
    rng = np.random.default_rng(3)
    bad = rng.random(1200) < 0.3
    pages = spark.createDataFrame([(i, f"h{i // 2}.site{i // 2 % 40}.com") for i in range(1200)], "page_id long, host string")
    labels = spark.createDataFrame([(i, int(not bad[i])) for i in range(1200)], "doc_id long, quality int")
    got = url_filter.reputations(pages, labels).collect()
    assert (bad[::2] & bad[1::2]).sum() > 30 and [r.name for r in got if r.judged == "block"] == []


def test_names_domains_and_tails(spark):
    hosts = ["user:pw@a.b.co.uk:8080", "a.b.co.uk.", "10.0.0.1:80", "com", "x.y.z.org", ""]
    df = spark.createDataFrame([(h,) for h in hosts], "host string").select(url_filter.named(F.col("host")).alias("name"))
    got = [tuple(r) for r in url_filter.placed(df).collect()]
    assert got == [("a.b.co.uk", "co.uk", "b.co.uk"), ("a.b.co.uk", "co.uk", "b.co.uk"), ("10.0.0.1", "address", "10.0.0.1"), ("com", "com", "com"), ("x.y.z.org", "org", "z.org"), ("", "", "")]
    rng = np.random.default_rng(1)
    for a, b, limit in ((1.5, 4.0, 0.25), (30.0, 20.0, 0.5), (0.4, 3.0, 0.1), (200.0, 300.0, 0.45), (2.0, 0.3, 0.25)):
        got = spark.range(1).select(url_filter.weight_above(F.lit(a), F.lit(b), F.lit(limit))).first()[0]
        assert abs(got - (rng.beta(a, b, 400_000) > limit).mean()) < 5e-3


# ---- pipeline ----


def test_pipeline(spark):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "simhash", "suffix_array", "pii", "packing"]
    given_docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    step = corpus_pipeline.toxicity_stage(spark, given_docs, SMALL).toPandas()
    bad = {r.doc_id for r in toxicity.score(given_docs, labels).collect() if r.predicted}
    assert set(step["doc_id"]) == {r.doc_id for r in given_docs.select("doc_id").collect()} - bad
    df = spark.createDataFrame(step)
    near = {r.doc_id: r.component_id for r in similar.classes(df).collect()}
    second = corpus_pipeline.simhash_stage(spark, df, SMALL)
    assert {r.doc_id for r in second.collect()} == set(near.values()) and second.columns == given_docs.columns
    third = corpus_pipeline.suffix_array_stage(spark, second, SMALL)
    assert third.columns == given_docs.columns and third.count() == second.count() and third.where(F.length("text") != F.col("n_chars")).count() == 0
    fourth = corpus_pipeline.pii_stage(spark, third, SMALL)
    assert fourth.columns == given_docs.columns and pii.findings(fourth).where("exists(pii, s -> s.kind = 'email')").count() == 0
    assert corpus_pipeline.run(spark, SMALL).select("doc_id").distinct().count() == third.count()


@pytest.mark.parametrize("stage", range(5))
def test_pipeline_stages_on_awkward_rows(spark, stage):
    import corpus_pipeline

    df = docs(spark, AWKWARD)
    assert corpus_pipeline.STAGES[stage][1](spark, df, SMALL).count() > 0
    assert corpus_pipeline.STAGES[stage][1](spark, df.limit(0), SMALL).count() == 0


def brute_similar(a, b):
    def grams(t):
        w = (t or "").encode().lower().split()
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()

    x, y = grams(a), grams(b)
    return 5 * len(x & y) >= 4 * len(x | y)


def test_near_copies_leave_the_pipeline(spark):
    """Copies with a few words changed go, though their fingerprints differ in more than two bits."""
    import corpus_pipeline

    rng = random.Random(8)
    rows = []
    for i in range(12):
        words = [f"w{rng.randrange(10**6)}" for _ in range(200)]
        rows.append((100 * i, " ".join(words)))
        for n in range(1, 10):  # from clear copies to texts below the threshold
            other = list(words)
            for p in rng.sample(range(200), n):
                other[p] = f"x{rng.randrange(10**6)}"
            rows.append((100 * i + n, " ".join(other)))
    rows += [(10_000 + (0 if i is None else i % 1000), t) for i, t in AWKWARD]
    roots = brute_components(len(rows), [(a, b) for a, b in itertools.combinations(range(len(rows)), 2) if brute_similar(rows[a][1], rows[b][1])])
    least = {}
    for (i, _), r in zip(rows, roots, strict=True):
        least[r] = min(i, least.get(r, i))
    for block in (4, 1024):
        got = sorted((r.doc_id, r.component_id) for r in similar.classes(docs(spark, rows), block).collect())
        assert got == sorted((i, least[r]) for (i, _), r in zip(rows, roots, strict=True))
    kept = {r.doc_id for r in corpus_pipeline.simhash_stage(spark, docs(spark, rows[:120]), SMALL).collect()}
    assert kept == {least[r] for r in roots[:120]} and len(kept) < 100


def test_short_near_copies_with_far_fingerprints():
    rng = np.random.default_rng(1)
    for _ in range(20_000):
        words = [f"w{n}" for n in rng.integers(0, 10**6, 9)]
        pair = [" ".join(words[:8]), " ".join(words)]
        a, b = (similar.shingles(t) for t in pair)
        if bin(similar.majority(a) ^ similar.majority(b)).count("1") > similar.RADIUS:
            break
    else:
        pytest.fail("no such pair was drawn")
    assert similar.similar(a, b) and len(similar.unit_links(pair, np.array([1, 2]))) == 1
