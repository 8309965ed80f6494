"""Minimal transversals (hitting sets) of families of attribute sets."""

from __future__ import annotations

from collections.abc import Iterable

from depmine.attrset import bits
from depmine.settrie import SetTrie


def extended(hitting: Iterable[int], edge: int) -> list[int]:
    """The minimal transversals of a family with one more member, from those of the family without it."""
    hit, missed = [], []
    for h in hitting:
        (hit if h & edge else missed).append(h)
    kept = SetTrie()
    for h in hit:
        kept.insert(h)
    grown = sorted({h | 1 << b for h in missed for b in bits(edge)}, key=int.bit_count)
    out = list(hit)
    for g in grown:
        if not kept.touches(g):
            kept.insert(g)
            out.append(g)
    return out


def transversals(family: Iterable[int]) -> list[int]:
    """All minimal sets that meet every member; of the empty family, the empty set; none if a member is empty."""
    out = [0]
    for edge in sorted(family, key=int.bit_count):
        out = extended(out, edge)
    return sorted(out, key=lambda m: (m.bit_count(), m))
