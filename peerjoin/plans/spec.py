"""Nested window queries as data: a window value computed over a source, and an outer condition on the outcome."""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame

RANKS = ("rank", "dense_rank", "row_number")
AGGREGATES = ("min", "max", "sum", "avg", "count", "count_star", "count_distinct")


class Unsupported(ValueError):
    """A strategy does not apply; the message says why."""


@dataclass(frozen=True)
class OrderKey:
    """nulls_first None: Spark's own place for NULL (first in ascending, last in descending order)."""

    col: str
    asc: bool = True
    nulls_first: bool | None = None

    @property
    def nulls_lead(self) -> bool:
        return self.asc if self.nulls_first is None else self.nulls_first


@dataclass(frozen=True)
class Frame:
    """kind 'rows' or 'range'; bounds count from the current row (negative: before it), None is unbounded."""

    kind: str
    lo: float | str | None
    hi: float | str | None


@dataclass(frozen=True)
class WindowItem:
    func: str
    arg: str | None = None
    partition_by: tuple[str, ...] = ()
    order_by: tuple[OrderKey, ...] = ()
    frame: Frame | None = None
    alias: str = "w"


@dataclass(frozen=True)
class RankTest:
    """`=` n, or `<` n; `<= n` is `< n + 1`."""

    op: str
    n: int


@dataclass(frozen=True)
class TableFacts:
    """What is known of a source. keys: column sets without repeats; non_null: columns without NULL; expensive: the
    source takes joins or aggregation to make, so reading it again costs that again."""

    keys: tuple[frozenset[str], ...] = ()
    non_null: frozenset[str] = frozenset()
    expensive: bool = False

    def is_key(self, cols) -> bool:
        return any(k <= set(cols) for k in self.keys)


@dataclass(frozen=True)
class NestedWindowQuery:
    """carried: condition on carried columns alone. test: on the first item's rank. mixed: on both, or on a window value.
    final_order: the query's own ORDER BY, which evaluate() puts back after a rewrite."""

    source: DataFrame
    carry: tuple[str, ...]
    items: tuple[WindowItem, ...]
    carried: str | None = None
    test: RankTest | None = None
    mixed: str | None = None
    facts: TableFacts = field(default_factory=TableFacts)
    keep_rank: bool = False
    final_order: tuple[OrderKey, ...] = ()

    @property
    def item(self) -> WindowItem:
        return self.items[0]

    @property
    def outputs(self) -> list[str]:
        """Columns of every strategy's result: a tested rank is dropped unless keep_rank asks for it."""
        dropped = {self.item.alias} if self.test and not self.keep_rank else set()
        return [*self.carry, *(i.alias for i in self.items if i.alias not in dropped)]

    def but(self, **changes) -> NestedWindowQuery:
        return replace(self, **changes)


def by(*cols: str) -> tuple[OrderKey, ...]:
    """Order keys from names; a leading '-' means descending, a closing '^' or '_' NULLs first or last."""
    out = []
    for c in cols:
        lead = {"^": True, "_": False}.get(c[-1])
        name = c.lstrip("-")
        out.append(OrderKey(name[:-1] if lead is not None else name, not c.startswith("-"), lead))
    return tuple(out)


def conjuncts(condition: str) -> list[str]:
    """The parts that a condition joins by AND at its top level; the AND of BETWEEN stays."""
    parts, depth, quote, start, between = [], 0, "", 0, 0
    for m in re.finditer(r"'|\"|`|[()]|\b(?:and|between|case|end)\b", condition, re.IGNORECASE):
        t = m[0].lower()
        if quote:
            quote = "" if t == quote else quote
        elif t in "'\"`":
            quote = t
        elif t in ("(", "case"):
            depth += 1
        elif t in (")", "end"):
            depth -= 1
        elif depth == 0 and t == "between":
            # With nothing before it, it is the function of that name.
            between += bool(condition[start : m.start()].strip())
        elif depth == 0 and t == "and":
            if between:
                between -= 1
            else:
                parts.append(condition[start : m.start()].strip())
                start = m.end()
    parts = [p for p in [*parts, condition[start:].strip()] if p]
    if len(parts) == 1 and _enclosed(parts[0]):
        return conjuncts(parts[0][1:-1])
    return [c for p in parts for c in (conjuncts(p) if len(parts) > 1 and _enclosed(p) else [p])]


def _enclosed(text: str) -> bool:
    """Whether one pair of brackets holds all of text."""
    depth = 0
    for i, c in enumerate(text):
        depth += (c == "(") - (c == ")")
        if depth == 0:
            return c == ")" and i == len(text) - 1
    return False


def split_outer(condition: str, items: tuple[WindowItem, ...]) -> tuple[str | None, RankTest | None, str | None]:
    """(on carried columns, rank test of the first item, the rest) of an outer condition."""
    carried, mixed, test = [], [], None
    first = items[0]
    for part in conjuncts(condition):
        used = {i.alias for i in items if re.search(rf"\b{re.escape(i.alias)}\b", part)}
        m = re.fullmatch(rf"\(?\s*{re.escape(first.alias)}\s*(=|<=|<)\s*(\d+)\s*\)?", part)
        if not used:
            carried.append(part)
        elif m and first.func in RANKS and test is None:
            test = RankTest("<", int(m[2]) + 1) if m[1] == "<=" else RankTest(m[1], int(m[2]))
        else:
            mixed.append(part)
    return " AND ".join(f"({c})" for c in carried) or None, test, " AND ".join(f"({c})" for c in mixed) or None


def nested(source: DataFrame, carry, items, outer: str | None = None, facts: TableFacts | None = None, keep_rank: bool = False) -> NestedWindowQuery:
    items = (items,) if isinstance(items, WindowItem) else tuple(items)
    carried, test, mixed = split_outer(outer, items) if outer else (None, None, None)
    return NestedWindowQuery(source, tuple(carry), items, carried, test, mixed, facts or TableFacts(), keep_rank)


def normalize(source: DataFrame, columns: dict[str, str], items, outer: str | None = None, facts: TableFacts | None = None, **more) -> NestedWindowQuery:
    """Pushes every expression that the query uses below the window: columns maps a name to the expression it stands for."""
    from pyspark.sql import functions as F

    alpha = source.select(*[F.expr(e).alias(n) for n, e in columns.items()])
    items = (items,) if isinstance(items, WindowItem) else tuple(items)
    bare = {c for i in items for c in (*i.partition_by, *(k.col for k in i.order_by), *([i.arg] if i.arg else []))}
    if bare - set(columns):
        raise Unsupported(f"not in the normal form: {sorted(bare - set(columns))}")
    carry = more.pop("carry", None) or tuple(columns)
    return nested(alpha, carry, items, outer, facts, **more)
