"""Names for temporary columns beside a user's own columns."""

from __future__ import annotations

import uuid


def own(*names: str) -> list[str]:
    """A column name for each of `names` that no table has."""
    mark = uuid.uuid4().hex
    return [f"_{name}_{mark}" for name in names]
