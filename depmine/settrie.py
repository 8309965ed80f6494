"""A prefix tree over attribute sets, paths in ascending attribute order."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

from depmine.attrset import bits


class SetTrie:
    """Maps attribute sets to values; finds subsets and supersets without visiting the rest."""

    def __init__(self) -> None:
        self._root: dict = {}
        self._size = 0

    def __len__(self) -> int:
        return self._size

    def insert(self, mask: int, value: Any = True) -> None:
        node = self._root
        for b in bits(mask):
            node = node.setdefault(b, {})
        self._size += "value" not in node
        node["value"] = value

    def get(self, mask: int, default: Any = None) -> Any:
        node = self._root
        for b in bits(mask):
            if b not in node:
                return default
            node = node[b]
        return node.get("value", default)

    def __contains__(self, mask: int) -> bool:
        return self.get(mask, self) is not self

    def remove(self, mask: int) -> None:
        path, node = [], self._root
        for b in bits(mask):
            if b not in node:
                return
            path.append((node, b))
            node = node[b]
        if node.pop("value", self) is not self:
            self._size -= 1
        while path and not node:
            node, b = path.pop()
            del node[b]

    def subsets_of(self, mask: int) -> Iterator[tuple[int, Any]]:
        """(set, value) of the stored sets that lie in ``mask``."""
        stack = [(self._root, 0)]
        while stack:
            node, at = stack.pop()
            if "value" in node:
                yield at, node["value"]
            stack += [(child, at | 1 << b) for b, child in node.items() if b != "value" and mask >> b & 1]

    def supersets_of(self, mask: int) -> Iterator[tuple[int, Any]]:
        """(set, value) of the stored sets that contain ``mask``."""
        stack = [(self._root, 0, mask)]
        while stack:
            node, at, left = stack.pop()
            if not left and "value" in node:
                yield at, node["value"]
            first = (left & -left).bit_length() - 1 if left else None
            for b, child in node.items():
                if b != "value" and (first is None or b <= first):
                    stack.append((child, at | 1 << b, left & ~(1 << b)))

    def covers(self, mask: int) -> bool:
        """Whether some stored set contains ``mask``."""
        return next(self.supersets_of(mask), None) is not None

    def touches(self, mask: int) -> bool:
        """Whether some stored set lies in ``mask``."""
        return next(self.subsets_of(mask), None) is not None

    def insert_minimal(self, mask: int, value: Any = True) -> bool:
        """Keep the stored sets an antichain of least sets; False where a subset is there already."""
        if self.touches(mask):
            return False
        for m in [m for m, _ in self.supersets_of(mask)]:
            self.remove(m)
        self.insert(mask, value)
        return True

    def insert_maximal(self, mask: int, value: Any = True) -> bool:
        """Keep the stored sets an antichain of greatest sets; False where a superset is there already."""
        if self.covers(mask):
            return False
        for m in [m for m, _ in self.subsets_of(mask)]:
            self.remove(m)
        self.insert(mask, value)
        return True

    def items(self) -> Iterator[tuple[int, Any]]:
        return self.supersets_of(0)

    def keys(self) -> list[int]:
        return sorted(m for m, _ in self.items())
