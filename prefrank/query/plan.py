"""From SQL text to a conjunction, and from a conjunction to the lists worth reading."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CONDITION = re.compile(r"^\s*([A-Za-z_]\w*)\s*=\s*(?:'((?:[^']|'')*)'|(-?\d+(?:\.\d+)?))\s*$")


def parse_conjunctive(sql: str) -> tuple[str, dict[str, str] | None]:
    """(table, conditions) of SELECT ... FROM one table WHERE a = value AND ...; anything else raises ValueError.

    Two values for one attribute make the answer empty: the conditions are then None.
    """
    m = re.fullmatch(r"\s*select\s+.+?\s+from\s+(\w+)(?:\s+where\s+(.+?))?\s*;?\s*", sql, re.I | re.S)
    if not m:
        raise ValueError("a ranking query selects from one table, with a conjunction of equalities")
    found: dict[str, str] = {}
    empty = False
    # quoted values may hold anything; they are set aside while the text is split at AND
    held: list[str] = []
    masked = re.sub(r"'(?:[^']|'')*'", lambda q: held.append(q[0]) or f"\0{len(held) - 1}\0", m[2] or "")
    for part in re.split(r"\band\b", masked, flags=re.I) if masked.strip() else []:
        text = re.sub(r"\0(\d+)\0", lambda q: held[int(q[1])], part)
        c = CONDITION.match(text)
        if not c:
            raise ValueError(f"not an equality: {text.strip()}")
        value = c[2].replace("''", "'") if c[2] is not None else c[3]
        empty |= found.get(c[1], value) != value
        found[c[1]] = value
    return m[1], None if empty else found


def select_conjunction(r: DataFrame, query: dict[str, str] | None) -> DataFrame:
    """The unranked answer: plain filters that reach the scan."""
    if query is None:
        return r.limit(0)
    for attr, value in query.items():
        r = r.where(F.col(attr) == value)
    return r


def plan_lists(sims: DataFrame) -> list[tuple[str, float]]:
    """(rep_id, weight) of the lists that count for a query: those with similarity above zero. There are few representatives."""
    return [(r["rep_id"], r["sim"]) for r in sims.where("sim > 0").orderBy("rep_id").collect()]
