"""Personal data: regular expressions propose spans, checksums confirm them, nearby words adjust the score.

Everything is a column expression.  A pattern's matches and the text between them (``regexp_extract_all``
and ``split``) give the positions of all matches by running sums, so offsets cost no Python and no
exploded rows.  The patterns use possessive quantifiers and start anchors: they find what their plain forms
find, in time linear in the text and without recursion in the regular-expression engine.

Base kinds (email, ip, card, phone) keep every match that passes its validator.  The further kinds need
score ``ACCEPTED``: what the pattern is worth, plus a checksum (IBAN, mod 97), plus a context word among the
40 characters before the match or the 40 after it.  Positions are running sums over blocks of ``BLOCK`` lengths
and over sums of blocks, so the work grows with the number of matches.

Results for special inputs: a null text is an empty one and has no spans; a null or repeated ``doc_id`` is
handled like any other; texts of any length are taken whole; an empty table gives no rows; columns beyond
``doc_id`` and ``text`` are left alone, whatever their names.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NEARBY = 40
BLOCK = 64
ACCEPTED = 0.6
SPAN = "array<struct<kind:string,start:int,end:int,score:double>>"
BYTE = "0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])"


def digits(match: Column) -> Column:
    return F.translate(match, " ().+-", "")


def mod97(match: Column) -> Column:
    """ISO 7064 check of an IBAN: first four characters to the end, letters as 10 to 35, remainder 1."""
    plain = F.translate(match, " ", "")
    turned = F.concat(F.substr(plain, F.lit(5)), F.substr(plain, F.lit(1), F.lit(4)))
    value = F.transform(F.split(turned, "(?!^)(?!$)"), lambda c: F.when(F.ascii(c) < 58, F.ascii(c) - 48).otherwise(F.ascii(c) - 55))
    return F.aggregate(value, F.lit(0), lambda rest, v: (rest * F.when(v < 10, 10).otherwise(100) + v) % 97) == 1


@dataclass(frozen=True)
class Kind:
    """``passes`` validates a match; ``gate`` is a cheap test of the whole text that every match implies."""

    name: str
    pattern: str
    gate: Callable[[Column], Column]
    passes: Callable[[Column], Column]
    base: bool
    worth: float
    checksum: Callable[[Column], Column] | None = None
    words: str = "$^"
    alone: bool = False  # no digit, plus or hyphen may come right before


def contains(piece: str) -> Callable[[Column], Column]:
    return lambda text: F.contains(text, F.lit(piece))


def always(_: Column) -> Column:
    return F.lit(True)


KINDS = [
    Kind("email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", contains("@"), always, True, 0.9, words="mail|contact"),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", lambda t: F.rlike(t, F.lit(r"[0-9]\.[0-9]")), lambda m: F.rlike(m, F.lit(rf"^{BYTE}\.{BYTE}\.{BYTE}\.{BYTE}$")), True, 0.7, words="ip|host|address|server"),
    Kind("card", r"[0-9](?:[ -]?[0-9])++", lambda t: F.rlike(t, F.lit("[0-9][ -]?[0-9]")), lambda m: F.length(digits(m)).between(13, 19) & F.call_function("luhn_check", digits(m)), True, 0.8, words="card|visa|credit|payment"),
    Kind("phone", r"\+[0-9][ ().0-9-]+[0-9]", contains("+"), lambda m: F.length(digits(m)).between(9, 15), True, 0.7, words="phone|tel|call|fax|mobile"),
    Kind("iban", r"[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}", lambda t: F.rlike(t, F.lit("[A-Z]{2}[0-9]{2}")), mod97, False, 0.2, mod97, "iban|account|bank"),
    Kind("ssn", r"[0-9]{3}-[0-9]{2}-[0-9]{4}", lambda t: F.rlike(t, F.lit("[0-9]{3}-[0-9]{2}-")), always, False, 0.3, None, "ssn|social security", True),
    Kind("local_phone", r"\(?[0-9]{3}\)?[ -][0-9]{3}[ -][0-9]{4}", lambda t: F.rlike(t, F.lit("[0-9]{3}[ -][0-9]{4}")), always, False, 0.3, None, "phone|tel|call|fax|mobile", True),
]


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)``, with the value computed once however often the body names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def running(lengths: Column, start: Column, levels: int = 3) -> Column:
    """``start`` plus the sum of all lengths before each one.

    Appending to an array copies it, so blocks are summed first and each is then run through on its own.
    """
    zero = F.array().cast("array<int>")
    if levels == 0:
        state = F.struct(start.cast("int").alias("at"), zero.alias("out"))
        step = lambda s, n: F.struct((s["at"] + n).alias("at"), F.concat(s["out"], F.array(s["at"])).alias("out"))
        return F.aggregate(lengths, state, step, lambda s: s["out"])
    count = F.size(lengths)
    cut = F.when(count > 0, F.transform(F.sequence(F.lit(0), F.floor((count - 1) / BLOCK).cast("int")), lambda b: F.slice(lengths, b * BLOCK + 1, F.lit(BLOCK)))).otherwise(F.array().cast("array<array<int>>"))

    def blocks(parts: Column) -> Column:
        sums = F.transform(parts, lambda p: F.aggregate(p, F.lit(0), lambda a, n: a + n))
        begins = let(sums, lambda x: running(x, start, levels - 1))
        return F.flatten(F.zip_with(parts, begins, lambda p, at: running(p, at, 0)))

    return let(cut, blocks)


def spans_of(text: Column, kind: Kind) -> Column:
    """All accepted spans of one kind, by start; positions are code points, the end exclusive."""
    empty = F.array().cast(SPAN)

    def placed(found: Column) -> Column:
        """Spans or nulls of the matches ``found['match']`` between the ``found['gap']`` pieces."""
        gaps, matches = found["gap"], found["match"]
        # A match begins behind all earlier gaps and matches and its own gap.
        both = F.zip_with(gaps, matches, lambda g, m: F.length(g) + F.coalesce(F.length(m), F.lit(0)))
        begins = let(both, lambda lengths: running(lengths, F.lit(0)))

        def span(begins: Column) -> Column:
            def one(match: Column, i: Column) -> Column:
                gap, after = F.get(gaps, i), F.get(gaps, i + 1)
                begin = F.get(begins, i) + F.length(gap)
                end = begin + F.length(match)
                back = F.when(F.length(gap) >= NEARBY, gap).otherwise(F.concat(F.coalesce(F.right(F.get(gaps, i - 1), F.lit(NEARBY)), F.lit("")), F.coalesce(F.get(matches, i - 1), F.lit("")), gap))
                before = F.lower(F.right(back, F.lit(NEARBY)))
                ahead = F.when(F.length(after) >= NEARBY, after).otherwise(F.concat(after, F.coalesce(F.get(matches, i + 1), F.lit(""))))
                near = F.concat(before, F.lit("\n"), F.lower(F.left(ahead, F.lit(NEARBY))))
                score = F.lit(kind.worth) + F.when(F.rlike(near, F.lit(kind.words)), 0.3).otherwise(0.0)
                if kind.checksum is not None:
                    score = score + F.when(kind.checksum(match), 0.5).otherwise(0.0)
                accepted = kind.passes(match)
                if not kind.base:
                    accepted = accepted & (score >= ACCEPTED)
                if kind.alone:
                    accepted = accepted & ~F.rlike(before, F.lit("[0-9+-]$"))
                made = F.struct(F.lit(kind.name).alias("kind"), begin.alias("start"), end.alias("end"), F.least(score, F.lit(1.0)).alias("score"))
                return F.when(accepted, made)

            return F.filter(F.transform(matches, one), lambda x: x.isNotNull()).cast(SPAN)

        return let(begins, span)

    parts = F.struct(F.split(text, kind.pattern, -1).alias("gap"), F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(0)).alias("match"))
    return F.when(kind.gate(text), let(parts, placed)).otherwise(empty)


def findings(docs: DataFrame) -> DataFrame:
    """``docs(doc_id, text, ...)`` with ``pii``: spans by kind as listed, then start, each with its score."""
    text = F.coalesce("text", F.lit(""))
    return docs.withColumn("pii", F.concat(*[spans_of(text, k) for k in KINDS]))


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with every accepted span replaced by its kind in brackets; overlapping spans by the first's.

    Spans are taken in blocks, each with its own part of the text.
    """
    marked = findings(docs)
    by_start = F.array_sort(F.transform("pii", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind"))))
    empty = F.array().cast("array<struct<start:int,end:int,kind:string>>")

    def alone(state: Column, spans: Column) -> Column:
        """Of a block of spans those that begin behind the end of the last one kept."""
        begin = F.struct(state["at"].alias("at"), empty.alias("kept"))
        step = lambda s, x: F.when(x["start"] >= s["at"], F.struct(x["end"].alias("at"), F.concat(s["kept"], F.array(x)).alias("kept"))).otherwise(s)
        return F.aggregate(spans, begin, step)

    def cut(spans: Column) -> Column:
        blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(spans) - 1) / BLOCK).cast("int")), lambda b: F.slice(spans, b * BLOCK + 1, F.lit(BLOCK)))
        begin = F.struct(F.lit(0).alias("at"), F.array().cast("array<array<struct<start:int,end:int,kind:string>>>").alias("out"))

        def step(state: Column, block: Column) -> Column:
            return let(alone(state, block), lambda s: F.struct(s["at"].alias("at"), F.concat(state["out"], F.array(s["kept"])).alias("out")))

        return F.flatten(F.aggregate(blocks, begin, step, lambda s: s["out"]))

    def filled(text: Column, spans: Column, origin: Column, levels: int) -> Column:
        """``text``, which begins at ``origin`` and ends with the last span, with all spans replaced."""
        if levels:
            size = BLOCK**levels
            blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(spans) - 1) / size).cast("int")), lambda b: F.slice(spans, b * size + 1, F.lit(size)))

            def each(blocks: Column) -> Column:
                def one(block: Column, i: Column) -> Column:
                    begin = F.when(i > 0, F.element_at(F.get(blocks, i - 1), -1)["end"]).otherwise(origin)
                    # A part of the text of its own, so that no span is looked for from the text's begin.
                    part = F.substr(text, begin - origin + 1, F.element_at(block, -1)["end"] - begin)
                    return let(F.struct(part.alias("text"), begin.alias("begin")), lambda x: filled(x["text"], block, x["begin"], levels - 1))

                return F.array_join(F.transform(blocks, one), "")

            return let(blocks, each)

        def piece(span: Column, i: Column) -> Column:
            at = F.when(i > 0, F.get(spans, i - 1)["end"]).otherwise(origin)
            return F.concat(F.substr(text, at - origin + 1, span["start"] - at), F.lit("["), F.upper(span["kind"]), F.lit("]"))

        return F.array_join(F.transform(spans, piece), "")

    def put_together(kept: Column) -> Column:
        return F.concat(filled(F.col("text"), kept, F.lit(0), 2), F.substr("text", F.element_at(kept, -1)["end"] + 1))

    clean = let(let(by_start, cut), put_together)
    return marked.withColumn("text", F.when(F.size("pii") > 0, clean).otherwise(F.col("text"))).drop("pii") if "pii" not in docs.columns else _kept(docs)


def _kept(docs: DataFrame) -> DataFrame:
    """The same where ``docs`` has a column of the working name."""
    return redact(docs.withColumnRenamed("pii", "pii of the input")).withColumnRenamed("pii of the input", "pii").select(docs.columns)


def of_kinds(names: list[str]) -> Callable[[Column], Column]:
    return lambda span: span["kind"].isin(names)


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op5: personal data in every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    base = [k.name for k in KINDS if k.base]
    counts = [F.size(F.filter("pii", of_kinds([n]))).cast("long").alias(f"n_{n}") for n in base]
    digest = F.sha2(joined(F.filter("pii", of_kinds(base))), 256)

    found = findings(docs).select("doc_id", "pii")
    return found.select("doc_id", *counts, digest.alias("base_sha256"), joined(F.col("pii")).alias("spans"))


def _sql_kind(kind: Kind, pattern: str, valid: str) -> str:
    back = f"CASE WHEN length(g[i]) >= {NEARBY} THEN g[i] ELSE coalesce(right(g[i-1], {NEARBY}), '') || coalesce(m[i-1], '') || g[i] END"
    ahead = f"CASE WHEN length(g[i+1]) >= {NEARBY} THEN g[i+1] ELSE g[i+1] || coalesce(m[i+1], '') END"
    return f"""{kind.name} AS (
  SELECT id, list_filter(list_transform(range(1, len(m) + 1), lambda i: {{
      'start': CAST(list_sum(list_transform(g[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0) AS BIGINT),
      'm': m[i], 'b': lower(right({back}, {NEARBY})), 'c': lower(right({back}, {NEARBY})) || chr(10) || lower(left({ahead}, {NEARBY}))}}), lambda s: {valid}) AS found
  FROM (SELECT id, regexp_extract_all(t, '{pattern}') AS m, string_split_regex(t, '{pattern}') AS g FROM texts)
)"""


_PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)",
    "card": r"[0-9](?:[ -]?[0-9])+",
}
_DIGITS = "regexp_replace(s.m, '[^0-9]', '', 'g')"
_LUHN = f"""list_sum(list_transform(range(0, length({_DIGITS})), lambda k:
        CASE WHEN k % 2 = 0 THEN CAST({_DIGITS}[length({_DIGITS}) - k] AS INTEGER)
        ELSE (2 * CAST({_DIGITS}[length({_DIGITS}) - k] AS INTEGER)) // 10 + (2 * CAST({_DIGITS}[length({_DIGITS}) - k] AS INTEGER)) % 10 END)) % 10 = 0"""
_PLAIN_IBAN = "replace(s.m, ' ', '')"
_MOD97 = f"""list_reduce(list_transform(string_split(substr({_PLAIN_IBAN}, 5) || substr({_PLAIN_IBAN}, 1, 4), ''),
        lambda c: CASE WHEN ascii(c) < 58 THEN ascii(c) - 48 ELSE ascii(c) - 55 END), lambda r, v: (r * CASE WHEN v < 10 THEN 10 ELSE 100 END + v) % 97, 0) = 1"""
_VALID = {
    "email": "true",
    "ip": f"regexp_matches(s.m, '^{BYTE}\\.{BYTE}\\.{BYTE}\\.{BYTE}$')",
    "card": f"length({_DIGITS}) BETWEEN 13 AND 19 AND {_LUHN}",
    "phone": f"length({_DIGITS}) BETWEEN 9 AND 15",
    "iban": _MOD97,
    "ssn": "regexp_matches(s.c, 'ssn|social security') AND NOT regexp_matches(s.b, '[0-9+-]$')",
    "local_phone": "regexp_matches(s.c, 'phone|tel|call|fax|mobile') AND NOT regexp_matches(s.b, '[0-9+-]$')",
}
_ALL = " || ".join(f"list_transform({k.name}.found, lambda s: '{k.name}:' || s.start || ':' || (s.start + length(s.m)))" for k in KINDS)
_BASE = " || ".join(f"list_transform({k.name}.found, lambda s: '{k.name}:' || s.start || ':' || (s.start + length(s.m)))" for k in KINDS if k.base)
SQL = (
    "WITH texts AS (SELECT row_number() OVER () AS id, doc_id, coalesce(text, '') AS t FROM documents), "
    + ", ".join(_sql_kind(k, _PLAIN.get(k.name, k.pattern), _VALID[k.name]) for k in KINDS)
    + "\nSELECT doc_id, "
    + ", ".join(f"CAST(len({k.name}.found) AS BIGINT) AS n_{k.name}" for k in KINDS if k.base)
    + f", sha256(array_to_string({_BASE}, ',')) AS base_sha256, array_to_string({_ALL}, ',') AS spans\nFROM texts "
    + " ".join(f"JOIN {k.name} USING (id)" for k in KINDS)
)
