"""Which joins of a digest schema may run: an edge waits until every sid that uses it has filled its source."""

from __future__ import annotations

from digest_engine.graph import JoinEdge
from digest_engine.schema.expand import GrownGraph


class Frontier:
    def __init__(self, graphs: list[GrownGraph], share: bool = True):
        self.share = share
        self.sids: dict[JoinEdge, set[int]] = {}
        self.into: dict[tuple[str, int], set[JoinEdge]] = {}
        for g in graphs:
            for e in g.outward():
                self.sids.setdefault(e, set()).add(g.sid)
                self.into.setdefault((e.dst, g.sid), set()).add(e)
        self.pending = {e: set(s) for e, s in self.sids.items()}
        self.ran: set[tuple[JoinEdge, int]] = set()

    def filled(self, relation: str, sid: int) -> bool:
        """Whether all of a sid's joins into a relation have run; its seed relations have none."""
        return all((e, sid) in self.ran for e in self.into.get((relation, sid), ()))

    def next(self) -> tuple[JoinEdge, set[int], bool] | None:
        """The best join that may run, for which sids, and whether it was forced before all of them were there."""
        waiting = sorted((e for e, s in self.pending.items() if s), key=lambda e: (-e.weight, e.name))
        if not waiting:
            return None
        ready = {e: {s for s in self.pending[e] if self.filled(e.src, s)} for e in waiting}
        for e in waiting:
            if ready[e] == self.pending[e] or (ready[e] and not self.share):
                sids = ready[e] if self.share else {min(ready[e])}
                return e, sids, False
        # each sid's joins form no cycle, so some join has a sid that is there
        e = next(e for e in waiting if ready[e])
        return e, ready[e], True

    def done(self, e: JoinEdge, sids: set[int]) -> None:
        self.pending[e] -= sids
        self.ran |= {(e, s) for s in sids}
