"""Cursors over the posting list of one path node inside one document, and the counts of what they do."""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Sequence
from dataclasses import dataclass, field

END = 1 << 62


@dataclass
class Postings:
    """A posting list in document order: begin, end, level, begin of the parent node, and a caller's row number."""

    begin: Sequence[int]
    end: Sequence[int]
    level: Sequence[int]
    parent: Sequence[int]
    row: Sequence[int]
    _outer: list[int] | None = field(default=None, repr=False)

    @property
    def outer(self) -> list[int]:
        """For each posting the place of the nearest enclosing posting of this list, or -1."""
        if self._outer is None:
            open_: list[int] = []
            self._outer = []
            for i, b in enumerate(self.begin):
                while open_ and self.end[open_[-1]] < b:
                    open_.pop()
                self._outer.append(open_[-1] if open_ else -1)
                open_.append(i)
        return self._outer


EMPTY = Postings((), (), (), (), ())


@dataclass
class Moves:
    """Counts for one path node; `skipped` is the postings passed over by seeks."""

    physical: int = 0
    virtual: int = 0
    opens: int = 0
    back: int = 0
    skipped: int = 0
    peak: int = 0


class Cursor:
    """Forward-only cursor. `begin` is the current posting's, or a higher bound after a virtual move; `end` is then stale."""

    __slots__ = ("at", "begin", "end", "list", "moves", "virtual")

    def __init__(self, postings: Postings) -> None:
        self.list, self.moves, self.at, self.virtual = postings, Moves(opens=1), 0, False
        self._read()

    def _read(self) -> None:
        n = self.at < len(self.list.begin)
        self.begin, self.end = (self.list.begin[self.at], self.list.end[self.at]) if n else (END, END)
        self.virtual = False

    @property
    def level(self) -> int:
        return self.list.level[self.at]

    def raise_to(self, bound: int) -> bool:
        """A virtual move: free, and only ever upwards."""
        if bound <= self.begin:
            return False
        self.begin, self.virtual = min(bound, END), bound < END
        if bound >= END:
            self.end = END  # nothing can follow: the list counts as read to its end
        self.moves.virtual += 1
        return True

    def _go(self, place: int) -> None:
        self.moves.physical += 1
        self.moves.skipped += max(0, place - self.at - 1)
        self.at = place
        self._read()

    def seek(self, position: int) -> None:
        """A physical move to the first posting at or after `position`."""
        self._go(bisect_left(self.list.begin, position, self.at))

    def step(self) -> None:
        """A physical move to the next posting."""
        self._go(self.at + 1)

    def seek_ancestor(self, bound: int, inside: int) -> None:
        """To the first posting at or after `bound` that does not end before `inside`: jump there, then step back outwards."""
        begin, end, outer = self.list.begin, self.list.end, self.list.outer
        place = bisect_left(begin, inside, self.at)
        back, best = place - 1, place
        while back >= self.at and begin[back] >= bound:
            self.moves.back += 1
            if end[back] >= inside:
                best = back
            back = outer[back]
        self._go(best)
