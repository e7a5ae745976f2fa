"""Names of working columns that no column of the input has."""

from __future__ import annotations

from collections.abc import Iterable


def free(columns: Iterable[str], *names: str) -> list[str]:
    """``names``, each with as many underscores behind it as it takes to differ from all ``columns``, whatever their case."""
    taken, out = {c.lower() for c in columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out
