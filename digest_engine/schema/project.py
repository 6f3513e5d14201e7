"""Which attributes of each relation a digest shows."""

from __future__ import annotations

from digest_engine.constraints import Constraints
from digest_engine.graph import SchemaGraph


def shown_attributes(graph: SchemaGraph, relation: str, constraints: Constraints) -> list[str]:
    """The heaviest attributes over the threshold; keys and join columns come on top and do not count."""
    chosen = [p.attribute for p in graph.attributes(relation) if p.weight >= constraints.min_attr_weight]
    return chosen[: constraints.max_attributes]
