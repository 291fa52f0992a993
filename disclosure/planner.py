"""Choice of rewrite and of layout by simple statistics."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from disclosure.catalog import MetadataStore
from disclosure.model import Principal, ProtectedTable, Verdict
from disclosure.rewrite_case import resolve


@dataclass(frozen=True)
class Stats:
    """`shares`: selectivity of each projected category's choice; `clustered`: files are laid out by those choices."""

    shares: tuple[float, ...]
    clustered: bool = False
    disjunction_skips: bool = True
    key_co_located: bool = False


@dataclass(frozen=True)
class TableFacts:
    """What is known of a table for one principal: the share of rows that shows each category, and the layout of its files.

    `clustered` names the categories by whose choices the files are laid out; `disjunction_skips`
    tells whether a scan skips files by a disjunction of choices; `key_co_located`, whether branches
    join on the key without a shuffle.
    """

    shares: dict[str, float]
    clustered: frozenset[str] = frozenset()
    disjunction_skips: bool = True
    key_co_located: bool = False

    def of(self, categories: set[str | None]) -> Stats:
        """Statistics of a query that projects some categories; an unknown one counts as always shown."""
        shares = tuple(self.shares.get(c, 1.0) for c in sorted(c for c in categories if c))
        return Stats(shares, all(c in self.clustered for c in categories if c), self.disjunction_skips, self.key_co_located)


def table_facts(table: ProtectedTable, principal: Principal, *, store: MetadataStore, spark: SparkSession | None = None, policy_id: str | None = None, **layout) -> TableFacts:
    """Shares of the categories, by one aggregate over the choices of the whole table; the layout is as given."""
    policy_id = policy_id or store.policy_for(principal)
    got = resolve(table, principal, store, spark, policy_id)
    by = {store.category_of(policy_id, table.name, c): seen for c, seen in got.seen.items()}
    by.pop(None, None)
    tests = {c: v for c, (verdict, v) in by.items() if verdict is Verdict.CONDITION}
    row = got.df.agg(F.count("*"), *[F.avg(F.when(v, 1.0).otherwise(0.0)) for v in tests.values()]).first()
    shares = {c: 1.0 if verdict is Verdict.ALLOW else 0.0 for c, (verdict, _) in by.items()}
    return TableFacts(shares | {c: row[i] or 0.0 for i, c in enumerate(tests, 1)}, **layout)


def choose_rewrite(stats: Stats, semantics: str = "query") -> str:
    """"case" nearly always; "outer" only for few, very selective categories whose disjunction cannot skip files
    while each single choice can, and whose branches join without a shuffle."""
    few = 1 < len(stats.shares) <= 2 and max(stats.shares, default=1.0) <= 0.01
    return "outer" if semantics == "query" and few and stats.clustered and not stats.disjunction_skips and stats.key_co_located else "case"


def choose_layout(n_choices: int, changes_often: bool, co_located: bool) -> str:
    """Columns beside the data for few choices; a bitmap for many; separate tables where choices change without the data."""
    if changes_often:
        return "single_folded" if n_choices > 1 or not co_located else "multi"
    return "internal" if n_choices <= 16 else "bitmap"


def worth_skipping(share: float, clustered: bool) -> bool:
    """Whether a choice filter saves reading: only on a clustered layout and well below all rows."""
    return clustered and share <= 0.5
