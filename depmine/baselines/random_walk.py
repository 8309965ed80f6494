"""Random walks: up from non-dependencies, down from dependencies, until the holes are closed.

Walks start at single attributes; when none is left undecided, the minimal
transversals of the complements of the maximal non-dependencies must be the
minimal dependencies found, and those that are not yet known start new walks.
"""

from __future__ import annotations

import random
import time

from depmine.api import Session
from depmine.attrset import bits
from depmine.report import Report
from depmine.search.space import Space
from depmine.settrie import SetTrie
from depmine.spec import Dependency, MineSpec, holds
from depmine.transversal import transversals


def _walk_space(space: Space, viol_of, passes, rng: random.Random, stop) -> SetTrie:
    minima, maxima = SetTrie(), SetTrie()
    todo = [1 << b for b in bits(space.universe)]
    while todo:
        rng.shuffle(todo)
        for start in todo:
            at = start
            trace: list[int] = []
            while not stop():
                is_dep = minima.touches(at) or (not maxima.covers(at) and passes(viol_of(at)))
                if is_dep:
                    below = [at & ~(1 << b) for b in bits(at)]
                    below = [m for m in below if m and not maxima.covers(m)]
                    if minima.get(at) is None and not minima.touches(at) and not any(passes(viol_of(m)) for m in below):
                        minima.insert_minimal(at)
                        break
                    open_ = [m for m in below if passes(viol_of(m))]
                    if not open_ or minima.get(at):
                        break
                    trace.append(at)
                    at = rng.choice(open_)
                else:
                    above = [at | 1 << b for b in bits(space.universe & ~at)]
                    open_ = [m for m in above if not minima.touches(m)]
                    if not open_:
                        maxima.insert_maximal(at)
                        break
                    trace.append(at)
                    at = rng.choice(open_)
            if stop():
                return minima
        holes = transversals([space.universe & ~m for m, _ in maxima.items()]) if len(maxima) else [1 << b for b in bits(space.universe)]
        todo = [h for h in holes if h and h not in minima]
        if not len(maxima):
            todo = [h for h in todo if not minima.touches(h)]
    return minima


def mine_random_walk(session: Session, spec: MineSpec) -> tuple[list[Dependency], Report]:
    began, counts = time.time(), session.counts
    before = (counts.jobs, counts.requested, counts.hits)
    report = Report("random walk", session.enc.rows, session.enc.n, float(spec.e_afd), float(spec.e_aucc))
    rng = random.Random(spec.seed)
    deps = []

    def stop() -> bool:
        over = spec.time_limit is not None and time.time() - began > spec.time_limit
        report.complete &= not over
        return over

    for space in session.spaces(spec):
        known: dict[int, int] = {}

        def viol_of(m: int, space=space, known=known) -> int:
            if m not in known:
                report.calculations += 1
                known[m] = space.viol(m, counts.fill(space.masks(m)))
            return known[m]

        def passes(v: int, space=space) -> bool:
            return holds(v, session.enc.total, spec.threshold(space.kind))

        found = space.minima if 0 in space.minima else _walk_space(space, viol_of, passes, rng, stop)
        deps += [Dependency(space.kind, space.rhs, m, space.viol(m, counts.fill(space.masks(m)))) for m in found.keys()]
    session.finish(report, sorted(deps), began, before)
    return sorted(deps), report
