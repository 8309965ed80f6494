"""Level-wise search: all candidates of one size, in every space, by one batch of counts.

A set stays active in a space while it contains no dependency found there; the
next level joins active sets whose one-smaller subsets are all active.  Only
supersets of dependencies are pruned.  Where X is unique enough for the
threshold of dependencies, X -> A holds for every A (its error is at most that
of X), which needs no further count.
"""

from __future__ import annotations

import time

from depmine.api import Session
from depmine.attrset import bits
from depmine.report import Report
from depmine.spec import Dependency, MineSpec, holds


def _next_level(active: set[int]) -> set[int]:
    by_head: dict[int, list[int]] = {}
    for m in active:
        top = 1 << (m.bit_length() - 1)
        by_head.setdefault(m & ~top, []).append(top)
    out = set()
    for head, tops in by_head.items():
        tops.sort()
        for i, a in enumerate(tops):
            for b in tops[i + 1 :]:
                m = head | a | b
                if all(m & ~(1 << x) in active for x in bits(m)):
                    out.add(m)
    return out


def mine_levelwise(session: Session, spec: MineSpec) -> tuple[list[Dependency], Report]:
    began, counts = time.time(), session.counts
    before = (counts.jobs, counts.requested, counts.hits)
    report = Report("level-wise", session.enc.rows, session.enc.n, float(spec.e_afd), float(spec.e_aucc))
    total = session.enc.total
    spaces = session.spaces(spec)
    active = {id(s): set(s.seeds) for s in spaces}
    deps = [Dependency(s.kind, s.rhs, 0, s.viol(0, counts.memo)) for s in spaces for m in s.minima.keys() if m == 0]
    size = 1
    while any(active.values()):
        if (spec.max_lhs is not None and size > spec.max_lhs) or (spec.time_limit is not None and time.time() - began > spec.time_limit):
            report.complete = False
            break
        wanted: set[int] = set()
        for s in spaces:
            for m in active[id(s)]:
                wanted.update(s.masks(m))
        pairs = counts.fill(wanted)
        for s in spaces:
            left = set()
            for m in active[id(s)]:
                report.calculations += 1
                viol = s.viol(m, pairs)
                if holds(viol, total, spec.threshold(s.kind)):
                    deps.append(Dependency(s.kind, s.rhs, m, viol))
                else:
                    left.add(m)
            active[id(s)] = _next_level(left)
        size += 1
    session.finish(report, sorted(deps), began, before)
    return sorted(deps), report
