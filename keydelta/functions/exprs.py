"""SQL expressions as text: which columns they use, and the same expression over other columns."""

from __future__ import annotations

import re
from collections.abc import Iterable, Mapping

_TOKEN = re.compile(r"'(?:[^']|'')*'|`[^`]*`|[A-Za-z_][A-Za-z0-9_]*")
_NONDETERMINISTIC = re.compile(r"\b(rand|randn|uuid|current_timestamp|current_date|now|shuffle|monotonically_increasing_id)\s*\(", re.I)


def columns_of(sql: str, known: Iterable[str]) -> frozenset[str]:
    """Columns among the known ones that the expression names."""
    have = set(known)
    return frozenset(t for t in _TOKEN.findall(sql) if t in have)


def over(sql: str, names: Mapping[str, str]) -> str:
    """The expression with columns replaced; string literals stay."""
    return _TOKEN.sub(lambda m: names.get(m[0], m[0]), sql)


def require_deterministic(sql: str) -> str:
    """Views must not depend on when they are computed."""
    if _NONDETERMINISTIC.search(sql):
        raise ValueError(f"not deterministic: {sql}")
    return sql


def all_of(conditions: Iterable[str]) -> str:
    return " AND ".join(f"({c})" for c in conditions) or "true"


def is_true(sql: str) -> str:
    """Two-valued: unknown counts as false."""
    return f"coalesce({sql}, false)"


def not_true(sql: str) -> str:
    return f"NOT coalesce({sql}, false)"
