"""Names for columns that an operator adds for itself, which no column of its input has."""

from __future__ import annotations

from collections.abc import Sequence


def unused(taken: Sequence[str], *wanted: str) -> list[str]:
    """A name for each one wanted: itself, or with as many underscores in front as it takes; case does not part names."""
    held, out = {c.lower() for c in taken}, []
    for name in wanted:
        while name.lower() in held:
            name = "_" + name
        held.add(name.lower())
        out.append(name)
    return out
