"""Query patterns: segments of literals, wild positions and alternatives, parted by gaps, with k replacements."""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass, replace

#: A position accepts the values of a set, or anything (None).
Position = frozenset | None


@dataclass(frozen=True)
class Gap:
    """A run of any elements between two segments; ``most`` None: of any length."""

    least: int = 0
    most: int | None = None


@dataclass(frozen=True)
class Pattern:
    """``segments`` parted by ``gaps`` (one fewer), matching with up to ``k`` replaced elements in all."""

    segments: tuple[tuple[Position, ...], ...]
    gaps: tuple[Gap, ...] = ()
    k: int = 0

    def __post_init__(self):
        if not self.segments or not all(self.segments) or len(self.gaps) != len(self.segments) - 1 or self.k < 0:
            raise ValueError("a pattern needs non-empty segments, a gap between each two, and k >= 0")

    @property
    def only(self) -> tuple[Position, ...]:
        if self.gaps:
            raise ValueError("this operation takes a pattern without gaps")
        return self.segments[0]

    def within(self, k: int) -> Pattern:
        return replace(self, k=k)


def literal(values: Iterable, k: int = 0, wild: Iterable[int] = ()) -> Pattern:
    """Each value at its place; places in ``wild`` (0-based) accept anything."""
    wild = set(wild)
    return Pattern((tuple(None if i in wild else frozenset((v,)) for i, v in enumerate(values)),), k=k)


def text(string: str, k: int = 0, wild: Iterable[int] = ()) -> Pattern:
    """Latin-1 text; a character beyond it stands for any such one, as in ``views.text_sequences``."""
    return literal((ord(c) if ord(c) < 256 else 26 for c in string), k, wild)


def points(string: str, k: int = 0, wild: Iterable[int] = ()) -> Pattern:
    """Text of any script, for sequences of code points."""
    return literal(map(ord, string), k, wild)


_PART = re.compile(r"(\[[^\]]+\]|\.|\*(?:\((\d*),(\d*)\))?|[^\[\].*{}])(?:\{(\d+)\})?")


def motif(notation: str, k: int = 0) -> Pattern:
    """A motif: ``A`` a letter, ``[ABC]`` one of them, ``.`` anything, ``{n}`` repeats, ``*`` or ``*(least,most)`` a gap."""
    segments: list[list[Position]] = [[]]
    gaps, at = [], 0
    while at < len(notation):
        part = _PART.match(notation, at)
        if not part:
            raise ValueError(f"cannot read {notation[at:]!r}")
        at = part.end()
        if part[1].startswith("*"):
            gaps.append(Gap(int(part[2] or 0), int(part[3]) if part[3] else None))
            segments.append([])
            continue
        own = None if part[1] == "." else frozenset(part[1].strip("[]").encode("latin-1"))
        segments[-1] += [own] * int(part[4] or 1)
    return Pattern(tuple(map(tuple, segments)), tuple(gaps), k)
