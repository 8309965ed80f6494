"""Attribute sets as integers: bit i stands for column i in schema order."""

from __future__ import annotations

from collections.abc import Iterable, Iterator


def bits(mask: int) -> Iterator[int]:
    """Positions of the set bits, ascending."""
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def of(positions: Iterable[int]) -> int:
    out = 0
    for p in positions:
        out |= 1 << p
    return out


def names(mask: int, columns: list[str]) -> list[str]:
    return [columns[i] for i in bits(mask)]


def minimal(masks: Iterable[int]) -> list[int]:
    """The members that contain no other member, ascending by size and value."""
    out: list[int] = []
    for m in sorted(set(masks), key=lambda x: (x.bit_count(), x)):
        if not any(k & m == k for k in out):
            out.append(m)
    return out
