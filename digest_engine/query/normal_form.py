"""Disjunctive normal form: each conjunct is an AND/NOT query of its own, and their answers are united."""

from __future__ import annotations

from dataclasses import dataclass

from digest_engine.query.parser import Node, QueryError, Term, parse

MOST_TERMS = 16


@dataclass(frozen=True)
class Conjunct:
    positive: tuple[Term, ...]
    negative: tuple[Term, ...] = ()


def _terms(node: Node, negated: bool) -> list[tuple[frozenset, frozenset]]:
    if node.kind == "term":
        one = frozenset([node.term])
        return [(frozenset(), one)] if negated else [(one, frozenset())]
    if node.kind == "not":
        return _terms(node.parts[0], not negated)
    each = [_terms(p, negated) for p in node.parts]
    if (node.kind == "or") != negated:
        return [c for x in each for c in x]
    out = [(frozenset(), frozenset())]
    for x in each:
        out = [(p | q, n | m) for p, n in out for q, m in x]
    return out


def conjuncts(query: Node | str) -> list[Conjunct]:
    """Distinct conjuncts without contradictions; a conjunct of NOT terms only is an error, as it has no seed."""
    node = parse(query) if isinstance(query, str) else query
    seen: dict[tuple, Conjunct] = {}
    for pos, neg in _terms(node, False):
        if pos & neg:
            continue
        if not pos:
            raise QueryError("a part of the query has only NOT terms")
        if len(pos) + len(neg) > MOST_TERMS:
            raise QueryError(f"more than {MOST_TERMS} terms in one conjunct")
        seen.setdefault((pos, neg), Conjunct(tuple(sorted(pos)), tuple(sorted(neg))))
    keep = [(p, n) for p, n in seen if not any((q, m) != (p, n) and q <= p and m <= n for q, m in seen)]
    return [seen[k] for k in keep]
