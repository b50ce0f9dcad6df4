"""Search spaces: products of node sets, split into disjoint spaces around an answer."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Space:
    """Per position either one fixed node or a set of banned ones; everything else of the node set is in."""

    fixed: tuple[int | None, ...]
    banned: tuple[frozenset, ...]

    def holds(self, answer) -> bool:
        return all(v == f if f is not None else v not in b for v, f, b in zip(answer, self.fixed, self.banned))

    def rows(self, space_id: int) -> list[tuple]:
        return [(space_id, p, f, sorted(b)) for p, (f, b) in enumerate(zip(self.fixed, self.banned), 1)]


def whole(l: int) -> Space:  # noqa: E741
    return Space((None,) * l, (frozenset(),) * l)


def split(space: Space, answer) -> list[Space]:
    """Disjoint spaces that together with the answer make up the space: the n-th keeps the answer's first n - 1
    nodes and bans its n-th. Positions already fixed give no space."""
    out = []
    for p, v in enumerate(answer):
        if space.fixed[p] is not None:
            continue
        fixed = tuple(answer[:p]) + (None,) + space.fixed[p + 1 :]
        banned = (frozenset(),) * p + (space.banned[p] | {v},) + space.banned[p + 1 :]
        out.append(Space(fixed, banned))
    return out
