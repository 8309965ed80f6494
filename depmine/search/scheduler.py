"""Run searches of many spaces over one set of counts and samples.

``parallel``: all spaces advance until each waits; their requests become one
batch.  Otherwise spaces run one after another.  Results are the same: the set
of minimal dependencies is unique.
"""

from __future__ import annotations

import time

from depmine.plans.agree import SampleCache
from depmine.plans.paircount import PairCounts
from depmine.report import Report
from depmine.search.space import Space
from depmine.search.traverse import Guide, Need, Search
from depmine.spec import MineSpec




def run_spaces(spaces: list[Space], spec: MineSpec, counts: PairCounts, samples: SampleCache | None, report: Report, started: float) -> None:
    guide = Guide(counts.memo, samples.best if samples else (lambda _: None), counts.enc.total, spec.sample_size if samples else 0, spec.boost, spec.max_lhs)
    if samples is not None:
        samples_before = time.time()
        focus = {1 << i: spec.sample_size for i in range(counts.enc.n)} if spec.focus else {0: spec.sample_size}
        samples.draw(focus)
        _add(report, "sample", samples_before)
    live = [(s, Search(s, guide, spec.threshold(s.kind)).run(s)) for s in spaces]
    batches = [live] if spec.parallel else [[one] for one in live]
    for batch in batches:
        waiting: dict[int, tuple] = {}
        for k, (_, gen) in enumerate(batch):
            _step(gen, k, waiting)
        while waiting:
            if spec.time_limit is not None and time.time() - started > spec.time_limit:
                report.complete = False
                break
            if spec.max_results is not None and sum(len(s.minima) for s in spaces) >= spec.max_results:
                report.complete = False
                break
            masks, draws, phase = set(), {}, ""
            for _, want in waiting.values():
                if isinstance(want, Need):
                    masks.update(want.masks)
                elif spec.focus:
                    draws[want.focus] = max(want.draws, draws.get(want.focus, 0))
                phase = phase or want.phase
            began = time.time()
            if masks:
                counts.fill_ahead(masks)
                _add(report, phase if phase != "sample" else "climb", began)
            began = time.time()
            if draws:
                samples.draw(draws)
                _add(report, "sample", began)
            again, waiting = list(waiting.items()), {}
            for k, (gen, _) in again:
                _step(gen, k, waiting)
    t = guide.tally
    t.calculations += sum((s.kind, s.rhs, m) in t.by_bound for s in spaces for m in s.minima.keys())
    report.calculations, report.estimates, report.exhaustive, report.redraws, report.max_depth = t.calculations, t.estimates, t.exhaustive, t.redraws, t.max_depth
    report.calc_lower_bound = sum(len(s.minima) for s in spaces) + t.maximal_nondeps
    report.samples = (samples.drawn + samples.exhaustive) if samples else 0


def _step(gen, k: int, waiting: dict[int, tuple]) -> None:
    try:
        waiting[k] = (gen, next(gen))
    except StopIteration:
        pass


def _add(report: Report, phase: str, began: float) -> None:
    report.phases[phase] = report.phases.get(phase, 0.0) + time.time() - began


__all__ = ["run_spaces"]
