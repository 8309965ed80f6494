"""One lattice of candidates: unique column combinations, or left-hand sides for one right-hand column."""

from __future__ import annotations

from dataclasses import dataclass, field

from depmine.attrset import bits, minimal
from depmine.settrie import SetTrie
from depmine.transversal import extended


@dataclass
class Space:
    """``minima``: exact minimal dependencies so far.  ``covers``: sets below which all is decided.

    A candidate is decided iff it contains a minimum or lies in a cover.  Seeds are the minimal undecided candidates.
    """

    kind: str
    rhs: int
    universe: int
    minima: SetTrie = field(default_factory=SetTrie)
    covers: SetTrie = field(default_factory=SetTrie)
    seeds: list[int] = field(default_factory=list)
    nondeps: set[int] = field(default_factory=set)
    depth: int = 0
    truncated: bool = False

    @staticmethod
    def fresh(kind: str, rhs: int, universe: int) -> Space:
        return Space(kind, rhs, universe, seeds=[1 << b for b in bits(universe)])

    def masks(self, candidate: int) -> list[int]:
        """The sets whose pairs tell the candidate's error."""
        return [candidate] if self.rhs < 0 else [candidate, candidate | 1 << self.rhs]

    def viol(self, candidate: int, pairs: dict[int, int]) -> int:
        return pairs[candidate] - (pairs[candidate | 1 << self.rhs] if self.rhs >= 0 else 0)

    def known_nondep(self, candidate: int) -> bool:
        """Lies in a cover without containing a minimum."""
        return self.covers.covers(candidate) and not self.minima.touches(candidate)

    def decided(self, candidate: int) -> bool:
        return self.minima.touches(candidate) or self.covers.covers(candidate)

    def add_cover(self, cover: int) -> None:
        """Move the seeds that the cover swallows to undecided ground: each needs an attribute outside of it."""
        if not self.covers.insert_maximal(cover):
            return
        self.seeds = [s for s in extended(self.seeds, self.universe & ~cover) if not self.minima.touches(s)]

    def add_minimum(self, mask: int) -> None:
        self.minima.insert_minimal(mask)
        self.seeds = [s for s in self.seeds if s & mask != mask]

    def child(self, summit: int, minima: list[int], failing: list[int]) -> Space:
        """The sets below a summit that neither contain one of its minima nor lie in a failing set."""
        sub = Space(self.kind, self.rhs, summit, nondeps=self.nondeps, depth=self.depth + 1)
        for m in minima:
            sub.minima.insert_minimal(m)
        sub.seeds = [0]
        for f in failing:
            sub.covers.insert_maximal(f)
            sub.seeds = extended(sub.seeds, summit & ~f)
        if not failing:
            sub.seeds = [1 << b for b in bits(summit)]
        sub.seeds = [s for s in minimal(sub.seeds) if s and not sub.minima.touches(s)]
        return sub
