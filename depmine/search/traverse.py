"""The search of one space, written as a generator.

It yields what it needs - ``Need(masks)`` for exact pair counts, ``Draw(focus,
draws)`` for a sample - and goes on once the scheduler has it, so that many
spaces can wait for one Spark job together.  A round:

* *climb*: from the cheapest seed add the attribute of least estimated error
  until an exact check confirms a dependency (the summit), or nothing is left to
  add, when the set is a maximal non-dependency;
* *descend*: walk down from summits along estimates, confirm minimal
  dependencies exactly, and split summits around the ones found;
* *certify*: everything under the summit that avoids the found minima lies in a
  complement of one of their transversals; these few sets are checked exactly,
  all in one request, and where one holds the gap below it is searched;
* *relocate*: the summit becomes a cover, and seeds inside of it move out.

Estimates only order and skip work; exact counts alone decide.
"""

from __future__ import annotations

import heapq
from collections.abc import Generator
from dataclasses import dataclass, field
from fractions import Fraction

from depmine.attrset import bits, minimal
from depmine.search.space import Space
from depmine.settrie import SetTrie
from depmine.spec import holds
from depmine.transversal import transversals


@dataclass
class Need:
    masks: list[int]
    phase: str


@dataclass
class Draw:
    focus: int
    draws: int
    phase: str = "sample"


@dataclass
class Tally:
    """What a run counts: exact calculations (distinct candidates), estimates, exact answers from exhaustive samples."""

    calculations: int = 0
    estimates: int = 0
    exhaustive: int = 0
    redraws: int = 0
    max_depth: int = 0
    maximal_nondeps: int = 0
    by_bound: set[tuple[str, int, int]] = field(default_factory=set)  # candidates that hold by a bound; calculated at the end if they are minimal


@dataclass
class Guide:
    """Everything a search consults: counts and samples, read only between requests."""

    pairs: dict[int, int]
    best: object  # mask -> AgreeSample | None
    total: int
    sample_size: int
    boost: int
    max_lhs: int | None
    tally: Tally = field(default_factory=Tally)


class Search:
    def __init__(self, space: Space, guide: Guide, e_max: Fraction):
        self.space, self.g, self.e_max = space, guide, e_max
        self.exact: dict[int, int] = {}

    # -- errors ---------------------------------------------------------------

    def _draws(self, space: Space) -> int:
        return self.g.sample_size * self.g.boost**space.depth

    def estimate(self, space: Space, mask: int) -> Generator[Need, None, float]:
        """Violating pairs: exact where known, else from the best sample, else by calculation."""
        if mask not in self.exact and all(m in self.g.pairs for m in space.masks(mask)):
            self.exact[mask] = space.viol(mask, self.g.pairs)
        if mask in self.exact:
            return self.exact[mask]
        sample = self.g.best(mask) if self.g.sample_size else None
        if sample is None:
            return (yield from self.calculate(space, mask))
        self.g.tally.estimates += 1
        value = sample.estimate_pairs(mask, space.rhs)
        if sample.exhaustive:
            self.g.tally.exhaustive += 1
            self.exact[mask] = round(value)
            return self.exact[mask]
        return value

    def prepare(self, space: Space, masks: list[int], phase: str = "climb") -> Generator[Need, None, None]:
        """Calculate, in one request, the sets that no sample can estimate."""
        yield from self.calculate_all(space, [m for m in masks if m not in self.exact and not (self.g.sample_size and self.g.best(m) is not None)], phase)

    def calculate(self, space: Space, mask: int, phase: str = "climb") -> Generator[Need, None, int]:
        yield from self.calculate_all(space, [mask], phase)
        return self.exact[mask]

    def calculate_all(self, space: Space, masks: list[int], phase: str) -> Generator[Need, None, None]:
        new = [m for m in masks if m not in self.exact]
        if new:
            # where the set itself is unique enough, what follows from it holds whatever its own count
            open_ = [m for m in new if not self.unique(m)]
            self.g.tally.calculations += len(open_)
            if open_:
                yield Need(sorted({s for m in open_ for s in space.masks(m)}), phase)
            for m in new:
                if m in open_:
                    self.exact[m] = space.viol(m, self.g.pairs)
                else:
                    self.g.tally.by_bound.add((space.kind, space.rhs, m))
                    self.exact[m] = self.g.pairs[m]

    def unique(self, mask: int) -> bool:
        """Whether the pairs that agree on the set are known to be within the threshold: a bound on all of its dependencies' errors."""
        return mask in self.g.pairs and holds(self.g.pairs[mask], self.g.total, self.e_max)

    def passes(self, viol: float) -> bool:
        if isinstance(viol, int):
            return holds(viol, self.g.total, self.e_max)
        return viol <= float(self.e_max) * self.g.total

    def wide(self, mask: int) -> bool:
        return self.g.max_lhs is not None and mask.bit_count() > self.g.max_lhs

    # -- the four steps ---------------------------------------------------------

    def run(self, space: Space) -> Generator[Need | Draw, None, None]:
        """Find all minimal dependencies of the space."""
        self.g.tally.max_depth = max(self.g.tally.max_depth, space.depth)
        while space.seeds:
            summit = yield from self.climb(space)
            if summit is None:
                continue
            found = yield from self.descend(space, summit)
            found = yield from self.certify(space, summit, found)
            for m in found:
                space.add_minimum(m)
            space.add_cover(summit)

    def climb(self, space: Space) -> Generator[Need | Draw, None, int | None]:
        yield from self.prepare(space, space.seeds)
        scored = []
        for s in space.seeds:
            scored.append(((yield from self.estimate(space, s)), s.bit_count(), s))
        at = min(scored)[2]
        while True:
            guess = yield from self.estimate(space, at)
            if self.passes(guess):
                viol = yield from self.calculate(space, at, "climb")
                if self.passes(viol):
                    return at
                yield from self.redraw(space, at)
            free = [at | 1 << b for b in bits(space.universe & ~at) if not space.minima.touches(at | 1 << b) and not self.wide(at | 1 << b)]
            if not free:
                viol = yield from self.calculate(space, at, "climb")
                if self.passes(viol):
                    return at
                self.g.tally.maximal_nondeps += 1
                if self.g.max_lhs is not None and at.bit_count() >= self.g.max_lhs and at != space.universe:
                    self._close(space, at)
                else:
                    space.add_cover(at)
                return None
            yield from self.prepare(space, free)
            scored = []
            for m in free:
                scored.append(((yield from self.estimate(space, m)), m))
            at = min(scored)[1]

    def _close(self, space: Space, at: int) -> None:
        """With a limit on size, a set of that size ends only itself; seeds beyond the limit are dropped."""
        space.add_cover(at)
        space.truncated |= any(self.wide(s) for s in space.seeds)
        space.seeds = [s for s in space.seeds if not self.wide(s)]

    def redraw(self, space: Space, mask: int) -> Generator[Draw, None, None]:
        """A sample focused on a set whose estimate was wrong."""
        if self.g.sample_size:
            self.g.tally.redraws += 1
            yield Draw(mask, self._draws(space))

    def descend(self, space: Space, summit: int) -> Generator[Need | Draw, None, list[int]]:
        found = SetTrie()
        dead: set[int] = set()
        queue, queued = [(0.0, summit)], {summit}
        while queue:
            _, top = heapq.heappop(queue)
            below = [m for m, _ in found.subsets_of(top)]
            if not below:
                one = yield from self.one_below(space, top, dead)
                if one is None:
                    continue
                found.insert_minimal(one)
                below = [one]
            parts = [part for h in transversals(below) if (part := top & ~h) and part not in queued and not space.known_nondep(part)]
            yield from self.prepare(space, parts, "descend")
            for part in parts:
                if part in queued:
                    continue
                guess = yield from self.estimate(space, part)
                if self.passes(guess):
                    queued.add(part)
                    heapq.heappush(queue, (float(guess), part))
        return found.keys()

    def one_below(self, space: Space, top: int, dead: set[int]) -> Generator[Need | Draw, None, int | None]:
        """An exact dependency in ``top`` none of whose next generalizations is believed to be one."""
        if top in dead or space.known_nondep(top):
            return None
        parts = [part for b in bits(top) if (part := top & ~(1 << b)) and part not in dead and not space.known_nondep(part)]
        yield from self.prepare(space, parts, "descend")
        scored = []
        for part in parts:
            scored.append(((yield from self.estimate(space, part)), part))
        for _, part in sorted(scored):
            guess = yield from self.estimate(space, part)  # a sample drawn meanwhile may know better
            if self.passes(guess):
                one = yield from self.one_below(space, part, dead)
                if one is not None:
                    return one
        viol = yield from self.calculate(space, top, "descend")
        if self.passes(viol):
            return top
        dead.add(top)
        yield from self.redraw(space, top)
        return None

    def certify(self, space: Space, summit: int, found: list[int]) -> Generator[Need | Draw, None, list[int]]:
        tops = [summit & ~h for h in transversals(found)]
        tops = [t for t in tops if t]
        open_ = [t for t in tops if not space.known_nondep(t)]
        yield from self.calculate_all(space, open_, "certify")
        passing = [t for t in open_ if self.passes(self.exact[t])]
        if not passing:
            return found
        failing = [t for t in tops if t not in passing]
        sub = space.child(summit, found, failing)
        yield from self.run(sub)
        return minimal([*found, *sub.minima.keys()])
