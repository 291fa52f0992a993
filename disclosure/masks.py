"""Cell masks."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DataType


def hidden(name: str, kind: DataType) -> Column:
    """A typed null in place of a column."""
    return F.lit(None).cast(kind).alias(name)


def quoted(name: str) -> Column:
    """The column of that very name, whatever characters it has."""
    return F.col(f"`{name.replace('`', '``')}`")


def mask(name: str, kind: DataType, visible: Column | None, forbidden: bool = False, placeholder: str = "null") -> list[Column]:
    """A column as its principal sees it: as it is (`visible` None), null, or null unless visible.

    `placeholder="flag"` adds `<name>__withheld`; `"struct"` gives (value, withheld), so that a
    withheld cell differs from one that is null by nature.
    """
    if forbidden:
        value, withheld = F.lit(None).cast(kind), F.lit(True)
    elif visible is None:
        value, withheld = quoted(name), F.lit(False)
    else:
        value, withheld = F.when(visible, quoted(name)), ~F.coalesce(visible, F.lit(False))
    if placeholder == "null":
        return [value.alias(name)]
    if placeholder == "flag":
        return [value.alias(name), withheld.alias(f"{name}__withheld")]
    if placeholder == "struct":
        return [F.struct(value.alias("value"), withheld.alias("withheld")).alias(name)]
    raise ValueError(f"unknown placeholder {placeholder!r}")


def mask_field(column: str, field: str, visible: Column) -> Column:
    """A struct column with one field hidden."""
    return quoted(column).withField(field, F.when(visible, quoted(column)[field])).alias(column)


def mask_json_key(column: str, key: str, visible: Column) -> Column:
    """A JSON text column without one top-level key unless visible; the other keys stay as text values."""
    parsed = F.from_json(quoted(column), "map<string,string>")
    return F.when(visible, quoted(column)).otherwise(F.to_json(F.map_filter(parsed, lambda k, _: k != key))).alias(column)
