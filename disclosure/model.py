"""Value types of the engine: principals, rules, conditions, policies, protected tables (§1, A1-A6)."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from enum import Enum
from typing import TYPE_CHECKING

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

if TYPE_CHECKING:
    from disclosure.choices import ChoiceStorage


class PolicyError(ValueError):
    """A policy, or a request made under it, that cannot be accepted."""


class Verdict(Enum):
    """What a principal may see of a category."""

    ALLOW = "allow"
    FORBID = "forbid"
    CONDITION = "condition"


@dataclass(frozen=True)
class Principal:
    """On whose behalf a query runs; the key of all caches."""

    purpose: str
    recipient: str


_OPS: dict[str, Callable[[Column, object], Column]] = {
    "=": lambda c, v: c == v,
    "<>": lambda c, v: c != v,
    "<": lambda c, v: c < v,
    "<=": lambda c, v: c <= v,
    ">": lambda c, v: c > v,
    ">=": lambda c, v: c >= v,
    "in": lambda c, v: c.isin(*v),
    "between": lambda c, v: c.between(*v),
    "like": lambda c, v: c.like(v),
    "is null": lambda c, v: c.isNull(),
}


@dataclass(frozen=True)
class Condition:
    """`table.column op value`; `choice_key` names the columns of the protected table that find the row of another table.

    Unknown hides (T10). With `polarity="opt_out"` an absent or null decision shows (T22). Values are
    literals of the Column API, never text, so they cannot inject SQL.
    """

    table: str
    column: str
    op: str = "="
    value: object = 1
    choice_key: tuple[str, ...] | None = None
    polarity: str = "opt_in"

    def __post_init__(self):
        if self.op not in _OPS:
            raise PolicyError(f"unknown operator {self.op!r}")
        if self.polarity not in ("opt_in", "opt_out"):
            raise PolicyError(f"unknown polarity {self.polarity!r}")
        if isinstance(self.value, list):
            object.__setattr__(self, "value", tuple(self.value))
        if isinstance(self.choice_key, str):
            object.__setattr__(self, "choice_key", (self.choice_key,))

    def to_column(self, scope: Callable[[str, str], Column]) -> Column:
        """Predicate over the column that `scope(table, column)` gives; null where undecided, which counts as hidden."""
        column = scope(self.table, self.column)
        test = _OPS[self.op](column, self.value)
        return test | column.isNull() if self.polarity == "opt_out" else test


@dataclass(frozen=True)
class Rule:
    """One grant: no condition means unconditional."""

    policy_id: str
    purpose: str
    recipient: str
    category: str
    condition: Condition | None = None


@dataclass(frozen=True)
class Policy:
    """Rules plus the category of each (table, column), and the applications with their principals."""

    policy_id: str
    rules: tuple[Rule, ...]
    categories: dict[tuple[str, str], str]
    apps: dict[str, Principal] = field(default_factory=dict)
    semantics: str = "table"


@dataclass(frozen=True)
class ProtectedTable:
    """A relation under protection; `source` is called in the session that needs it, so shadow names cannot recurse."""

    name: str
    key: tuple[str, ...]
    source: Callable[[SparkSession], DataFrame]
    hidden_columns: tuple[str, ...] = ()
    storage: ChoiceStorage | None = None

    def data_columns(self, df: DataFrame) -> list[str]:
        """Columns without the stored choices, which are never shown."""
        return [c for c in df.columns if c not in self.hidden_columns]


def all_of(conditions: list[Column]) -> Column:
    """Conjunction; true where there is none."""
    out = F.lit(True)
    for i, c in enumerate(conditions):
        out = c if i == 0 else out & c
    return out


def any_of(conditions: list[Column]) -> Column:
    """Disjunction; false where there is none."""
    out = F.lit(False)
    for i, c in enumerate(conditions):
        out = c if i == 0 else out | c
    return out
