"""The two priority queues of the miner; driver metadata only."""

from __future__ import annotations

import heapq


class LhsQueue:
    """Larger antecedents first, then rarer ones."""

    def __init__(self) -> None:
        self._heap: list[tuple[int, int, str]] = []

    def push(self, code: str, level: int, n_occ: int) -> None:
        heapq.heappush(self._heap, (-level, n_occ, code))

    def pop_many(self, width: int) -> list[str]:
        """Up to ``width`` entries of one level."""
        out: list[str] = []
        level = self._heap[0][0] if self._heap else 0
        while self._heap and len(out) < width and self._heap[0][0] == level:
            code = heapq.heappop(self._heap)[2]
            if code not in out:
                out.append(code)
        return out

    def __len__(self) -> int:
        return len(self._heap)


class RhsQueue:
    """More frequent consequents first."""

    def __init__(self) -> None:
        self._heap: list[tuple[int, int, str]] = []
        self.seen: set[str] = set()

    def push(self, code: str, level: int, n_occ: int) -> None:
        if code not in self.seen:
            self.seen.add(code)
            heapq.heappush(self._heap, (-n_occ, level, code))

    def pop_many(self, width: int) -> list[str]:
        """The up to ``width`` most frequent entries, best first."""
        return [heapq.heappop(self._heap)[2] for _ in range(min(width, len(self._heap)))]

    def __len__(self) -> int:
        return len(self._heap)
