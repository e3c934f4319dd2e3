"""Every query of the rule-mining side, with the SQL that checks it."""

from __future__ import annotations

from gridrules.plans.queries import QUERIES
from gridrules.plans.queries import SQL as ORACLE_SQL

__all__ = ["ORACLE_SQL", "QUERIES"]
