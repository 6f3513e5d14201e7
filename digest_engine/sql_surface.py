"""DIGEST '<query>' [USING PROFILE name] [BY method] [LIMIT n] answered with temporary views."""

from __future__ import annotations

import re

from digest_engine.constraints import Constraints
from digest_engine.engine import Engine
from digest_engine.populate.common import Digest

_STATEMENT = re.compile(r"^\s*DIGEST\s+'((?:[^']|'')*)'(?:\s+USING\s+PROFILE\s+(\w+))?(?:\s+BY\s+(\w+))?(?:\s+LIMIT\s+(\d+))?\s*;?\s*$", re.I)


def sql(engine: Engine, statement: str, prefix: str = "digest_") -> tuple[Digest, list[str]]:
    """The digest and the names of its views; LIMIT caps the rows of each relation."""
    m = _STATEMENT.match(statement)
    if not m:
        raise ValueError("expected DIGEST '<query>' [USING PROFILE name] [BY method] [LIMIT n]")
    constraints = Constraints.profile(m[2].lower() if m[2] else "none")
    if m[4]:
        constraints = constraints.override(max_rows_per_relation=int(m[4]))
    digest = engine.digest(m[1].replace("''", "'"), constraints, method=(m[3] or "reduction").lower())
    return digest, digest.register(prefix)
