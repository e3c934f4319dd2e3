"""Table functions of the rule algebra for SQL: subsets, splits of a set into two sides, sessions of a trusted party."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from gridrules.runtime import workers_import


def key(items: tuple[str, ...]) -> str:
    """As ``columns.itemset_id``."""
    return ",".join("\\e" if i == "" else i.replace("\\", "\\\\").replace(",", "\\,").replace("=", "\\=") for i in items)


@udtf(returnType="itemset string, size int")
class Subsets:
    """The non-empty subsets of up to ``most`` items; a null or empty list has none."""

    def eval(self, items: list, most: int) -> Iterator[tuple[str, int]]:
        held = sorted({i for i in items or [] if i is not None})
        for n in range(1, min(len(held), most) + 1):
            for some in combinations(held, n):
                yield key(some), n


@udtf(returnType="lhs array<string>, rhs array<string>")
class Sides:
    """All splits of a set into two sides that aren't empty."""

    def eval(self, items: list) -> Iterator[tuple[list, list]]:
        held = sorted({i for i in items or [] if i is not None})
        for n in range(1, len(held)):
            for some in combinations(held, n):
                yield list(some), [i for i in held if i not in some]


@udtf(returnType="participant bigint, t bigint, answered boolean")
class Session:
    """Requests (participant, t, members) of a table partitioned by participant and ordered by t, and whether the ideal party answers."""

    def __init__(self) -> None:
        self.asked: list[frozenset] = []

    def eval(self, row, k: int) -> Iterator[tuple[int, int, bool]]:
        from gridrules.operators.gates import answers

        group = frozenset(row["members"] or [])
        yes = group not in self.asked and answers(group, self.asked, k)
        if yes:
            self.asked.append(group)
        yield row["participant"], row["t"], yes


def register_tables(spark: SparkSession) -> None:
    """Table functions of the session: grid_subsets, grid_sides, grid_session."""
    workers_import(spark)
    for name, made in (("grid_subsets", Subsets), ("grid_sides", Sides), ("grid_session", Session)):
        spark.udtf.register(name, made)
