"""Column functions of the rule algebra, and their SQL names."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

MERSENNE = 2147483647


def dealt(x: Column | str, groups: int, a: int = 1103515245, b: int = 12345) -> Column:
    """Pairwise independent hash ((a x + b) mod p) mod groups; x stays below 2**31."""
    column = F.col(x) if isinstance(x, str) else x
    return ((F.lit(a).cast("long") * (column.cast("long") % MERSENNE) + b) % MERSENNE) % groups


def item_key(item: Column) -> Column:
    """An item as it stands in keys: backslashes, commas and equals signs behind a backslash, the empty item as ``\\e``."""
    return F.when(item == "", F.lit("\\e")).otherwise(F.regexp_replace(item, r"([\\,=])", r"\\$1"))


def itemset_id(items: Column) -> Column:
    """Text of a sorted item list; different lists have different texts, whatever their items hold."""
    return F.array_join(F.transform(items, item_key), ",")


def rule_id(lhs: Column, rhs: Column, kind: Column) -> Column:
    """Canonical text of a rule; the kind of its threshold is part of it."""
    return F.concat(itemset_id(lhs), F.lit("=>"), itemset_id(rhs), F.lit("#"), kind)


def surplus(yes: Column, votes: Column, num: Column | int, den: Column | int) -> Column:
    """den * yes - num * votes in decimals wide enough for any 64-bit inputs; not negative means accepted."""
    wide = "decimal(38,0)"
    as_column = lambda x: x if isinstance(x, Column) else F.lit(x)
    return yes.cast("decimal(19,0)").cast(wide) * as_column(den).cast("decimal(18,0)") - votes.cast("decimal(19,0)").cast(wide) * as_column(num).cast("decimal(18,0)")


def register_functions(spark: SparkSession) -> None:
    """SQL functions of the session: grid_group, grid_items, grid_rule, grid_surplus, grid_contains, grid_difference."""
    for name, args, body in (
        ("grid_group", "x BIGINT, n INT", f"((1103515245L * (x % {MERSENNE}) + 12345) % {MERSENNE}) % n"),
        ("grid_items", "items ARRAY<STRING>", r"array_join(transform(items, x -> CASE WHEN x = '' THEN r'\e' ELSE regexp_replace(x, r'([\\,=])', r'\\$1') END), ',')"),
        ("grid_rule", "lhs ARRAY<STRING>, rhs ARRAY<STRING>, kind STRING", "concat(grid_items(lhs), '=>', grid_items(rhs), '#', kind)"),
        ("grid_surplus", "yes BIGINT, votes BIGINT, num BIGINT, den BIGINT", "yes * den - votes * num"),
        ("grid_contains", "items ARRAY<STRING>, wanted ARRAY<STRING>", "size(array_except(wanted, items)) = 0"),
        ("grid_difference", "a ARRAY<BIGINT>, b ARRAY<BIGINT>", "array_union(array_except(a, b), array_except(b, a))"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURN {body}")
