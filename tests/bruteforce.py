"""Definitions 1-3 over rows in plain Python (F8)."""

from collections import Counter


def shown(row: dict, visible: dict) -> dict:
    """A row with hidden cells None; `visible` maps columns to tests."""
    return {c: (v if visible[c](row) else None) for c, v in row.items() if c in visible}


def strict(rows, visible):
    return [shown(r, visible) for r in rows]


def table(rows, visible, key):
    return [shown(r, visible) for r in rows if all(visible[k](r) for k in key)]


def query(rows, visible, columns):
    """Projection of the strict table without results that are null throughout."""
    out = [{c: r[c] for c in columns} for r in strict(rows, visible)]
    return [r for r in out if any(v is not None for v in r.values())]


def bag(rows):
    return Counter(tuple(r.items()) for r in rows)
