"""Column names for an operator's own use."""

from __future__ import annotations


def unused(df, *names: str) -> list[str]:
    """The names, with underscores after those that df has already (in any case)."""
    have, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in have:
            name += "_"
        have.add(name.lower())
        out.append(name)
    return out
