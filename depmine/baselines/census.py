"""All-pairs methods: the agree sets of all pairs of rows, each compared once, or counted set by set on many rows.

``exact`` adds up the agree sets above each candidate, so it has every pair
count and gives the true result.  ``naive`` judges each agree set by its own
share of the pairs, as exact methods do when only presence matters: a
non-dependency whose violations are spread over many agree sets then passes, so
its results can be wrong; ``compare`` measures how many are.
"""

from __future__ import annotations

import time

from depmine.api import Session
from depmine.attrset import bits, minimal
from depmine.plans.agree import agree_census
from depmine.report import Report
from depmine.spec import Dependency, MineSpec, holds
from depmine.transversal import transversals


def _all_pairs(session: Session, most_rows: int) -> dict[int, int]:
    return {int(r["mask"]): int(r["cnt"]) for r in agree_census(session.enc, most_rows, session.counts).collect()}


def mine_census(session: Session, spec: MineSpec, mode: str = "exact", most_rows: int = 20_000) -> tuple[list[Dependency], Report]:
    began, counts = time.time(), session.counts
    before = (counts.jobs, counts.requested, counts.hits)
    report = Report(f"all-pairs {mode}", session.enc.rows, session.enc.n, float(spec.e_afd), float(spec.e_aucc))
    census, total, deps = _all_pairs(session, most_rows), session.enc.total, []
    for space in session.spaces(spec):
        e = spec.threshold(space.kind)
        if 0 in space.minima:
            deps.append(Dependency(space.kind, space.rhs, 0, space.viol(0, counts.memo)))
            continue
        # violating agree sets, on the space's columns
        against: dict[int, int] = {}
        for mask, n in census.items():
            if space.rhs < 0 or not mask >> space.rhs & 1:
                against[mask & space.universe] = against.get(mask & space.universe, 0) + n

        def viol(m: int, against=against) -> int:
            return sum(n for a, n in against.items() if a & m == m)

        if mode == "naive":
            bad = [a for a, n in against.items() if not holds(n, total, e)]
            found = [m for m in transversals([space.universe & ~a for a in bad]) if m] if bad else [1 << b for b in bits(space.universe)]
            deps += [Dependency(space.kind, space.rhs, m, viol(m)) for m in found]
            continue
        level, found = {1 << b for b in bits(space.universe)}, []
        while level:
            grown: set[int] = set()
            for m in level:
                report.calculations += 1
                if holds(v := viol(m), total, e):
                    found.append(Dependency(space.kind, space.rhs, m, v))
                else:
                    grown |= {m | 1 << b for b in bits(space.universe & ~m) if b > m.bit_length() - 1}
            level = {m for m in grown if not any(d.lhs & m == d.lhs for d in found)}
        keep = set(minimal(d.lhs for d in found))
        deps += [d for d in found if d.lhs in keep]
    session.finish(report, sorted(deps), began, before)
    return sorted(deps), report
