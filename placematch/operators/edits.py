"""Edits that turn words of one name into words of the other."""

from __future__ import annotations

from dataclasses import dataclass, field


def distance(a: str, b: str, most: int) -> int:
    """Levenshtein distance in characters, or most + 1 where it is more."""
    if abs(len(a) - len(b)) > most:
        return most + 1
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        before, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            before, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, before + (x != y))
        if min(row) > most:
            return most + 1
    return row[-1]


@dataclass(frozen=True)
class Typo:
    """One word for another, different but within a small distance; short words are left alone."""

    pi: float = 0.05
    max_dist: int = 1
    longer_than: int = 4
    kind: str = "typo"
    shapes: tuple = ((1, 1),)

    def fits(self, a: list[str], b: list[str]) -> bool:
        x, y = a[0], b[0]
        return x != y and min(len(x), len(y)) > self.longer_than and distance(x, y, self.max_dist) <= self.max_dist


@dataclass(frozen=True)
class Concat:
    """Two words for the one they make together."""

    pi: float = 0.05
    kind: str = "concat"
    shapes: tuple = ((2, 1),)

    def fits(self, a: list[str], b: list[str]) -> bool:
        return a[0] + a[1] == b[0]


@dataclass(frozen=True)
class Abbreviation:
    """Two to `words` words for their initials, or a phrase for its short form in a dictionary."""

    pi: float = 0.05
    words: int = 3
    short: dict = field(default_factory=dict, hash=False)
    kind: str = "abbreviation"

    @property
    def shapes(self) -> tuple:
        sizes = {*range(2, self.words + 1), *(len(k.split()) for k in self.short)}
        return tuple((n, 1) for n in sorted(sizes))

    def fits(self, a: list[str], b: list[str]) -> bool:
        return (len(a) > 1 and "".join(w[0] for w in a) == b[0]) or (self.short.get(" ".join(a)) == b[0] and a != b)


def all_edits(pi: float = 0.05) -> list:
    return [Typo(pi), Concat(pi), Abbreviation(pi)]
