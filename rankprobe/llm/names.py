"""Names for working columns."""

from __future__ import annotations

from collections.abc import Iterable


def unused(name: str, columns: Iterable[str]) -> str:
    """``name``, lengthened until no column has it (Spark takes capitals and small letters as the same)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name
