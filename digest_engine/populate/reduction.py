"""Population by reduction: semi-joins from the smallest seed to the next ones, no joint rows.

What a semi-join leaves of a relation (row ids and join columns) is stored before others build on it, so every base
table is read once outwards, and the way back reads the reduced sets only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

from digest_engine.estimate import seed_size
from digest_engine.graph import JoinEdge
from digest_engine.populate.common import Context, Digest, States, across, assignments, finish, reached_by_each_term
from digest_engine.query.parser import Term
from digest_engine.schema.expand import GrownGraph
from digest_engine.storage import stored


def seed_order(ctx: Context, given: dict[str, list[Term]], order: str = "estimate") -> list[str]:
    """Seed relations by estimated rows, smallest first; 'given' is by name, 'largest' the reverse (for comparison)."""
    size = {r: seed_size([ctx.hits[t, r] for t in terms]) for r, terms in given.items()}
    ctx.report.estimates.update(size)
    if order == "given":
        return sorted(given)
    return sorted(given, key=lambda r: (size[r], r), reverse=order == "largest")


def visits(core: list[JoinEdge], seeds: list[str]) -> list[JoinEdge]:
    """The edges of a core, turned outwards from the first seed: the way to the second, then to the third, and so on."""
    came: dict[str, JoinEdge] = {}
    todo, links = [seeds[0]], [x for e in core for x in (e, e.reversed())]
    while todo:
        r = todo.pop()
        for e in links:
            if e.src == r and e.dst != seeds[0] and e.dst not in came:
                came[e.dst] = e
                todo.append(e.dst)
    out: list[JoinEdge] = []
    for r in (*seeds[1:], *sorted(came)):
        way: list[JoinEdge] = []
        while r in came and came[r] not in out:
            way.insert(0, came[r])
            r = came[r].src
        out += way
    return out


def reduce_tree(ctx: Context, g: GrownGraph, given: dict[str, list[Term]], order: str = "estimate") -> dict[str, DataFrame]:
    """The rows of the core that take part in some joint row: outwards from the smallest seed, back, and outwards
    again below a branching, where a row may have lost its partner for another branch."""
    seeds = seed_order(ctx, given, order)
    start = seeds[0]
    _, core = g.core()
    down = visits(core, seeds)
    source = lambda r: ctx.seeds(g, r, given[r]) if r in given else ctx.rows(g, r)
    rows = {start: source(start)}
    for e in down:
        rows[e.dst] = stored(across(ctx, source(e.dst), e, rows[e.src]), "rows")
    for e in reversed(down):
        rows[e.src] = across(ctx, rows[e.src], e.reversed(), rows[e.dst])
    children: dict[str, int] = {}
    for e in down:
        children[e.src] = children.get(e.src, 0) + 1
    again = {r for r, n in children.items() if n > 1}
    for e in down:
        if e.src in again:
            rows[e.dst] = across(ctx, rows[e.dst], e, rows[e.src])
            again.add(e.dst)
    return rows


def expand(ctx: Context, g: GrownGraph, rows: dict[str, DataFrame]) -> None:
    """Fill the relations outside the core, each after all that feed it."""
    rest = g.outward()
    while rest:
        targets = {e.dst for e in rest}
        e = next(e for e in rest if e.src not in targets)
        rest.remove(e)
        if e.src not in rows:
            continue
        got = across(ctx, ctx.rows(g, e.dst), e, rows[e.src])
        got = got if e.dst not in rows else rows[e.dst].unionByName(got).distinct()
        rows[e.dst] = stored(got, "rows") if any(x.src == e.dst for x in rest) else got


def populate_by_reduction(ctx: Context, order: str = "estimate") -> Digest:
    states = States(ctx)
    for g in ctx.schema.graphs:
        if ctx.and_mode == "reach":
            found = reached_by_each_term(ctx, g)
        else:
            found: dict[str, DataFrame] = {}
            for given in assignments(g):
                for r, df in reduce_tree(ctx, g, given, order).items():
                    found[r] = df if r not in found else found[r].unionByName(df).distinct()
            expand(ctx, g, found)
        for r, df in found.items():
            states.mark(r, df, g.sid)
    return finish(ctx, states.of)
