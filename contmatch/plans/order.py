"""Matching orders over the residual of a pattern: any vertex may come first, components may follow each other."""

from __future__ import annotations

from collections.abc import Mapping

Adjacent = Mapping[int, tuple[int, ...]]


def _connected(adjacent: Adjacent, key, first: tuple[int, ...] = ()) -> tuple[int, ...]:
    """Take again and again the vertex with the smallest key(vertex, those taken)."""
    out = list(first)
    while len(out) < len(adjacent):
        out.append(min((u for u in adjacent if u not in out), key=lambda u: key(u, out)))
    return tuple(out)


def _placed(u: int, adjacent: Adjacent, out: list[int]) -> int:
    return sum(w in out for w in adjacent[u])


def _shared(u: int, adjacent: Adjacent, out: list[int]) -> int:
    """Placed vertices that share an unplaced neighbour with u."""
    open_ = [w for w in adjacent[u] if w not in out]
    return sum(any(w in adjacent[p] for w in open_) for p in out)


def _fresh(u: int, adjacent: Adjacent, out: list[int]) -> int:
    """Unplaced neighbours of u that no placed vertex touches."""
    return sum(w not in out and not any(w in adjacent[p] for p in out) for w in adjacent[u])


def greedy(adjacent: Adjacent, sizes: Mapping[int, int] | None = None, first: tuple[int, ...] = ()) -> tuple[int, ...]:
    """Structure alone: most placed neighbours, then most shared, then most fresh ones; the highest degree begins."""
    return _connected(adjacent, lambda u, out: (-_placed(u, adjacent, out), -_shared(u, adjacent, out), -_fresh(u, adjacent, out), u), first)


def greedy_size(adjacent: Adjacent, sizes: Mapping[int, int] | None = None, first: tuple[int, ...] = ()) -> tuple[int, ...]:
    """The structure's order with ties, and the beginning, by the smallest candidate set."""
    sizes = sizes or {}
    return _connected(adjacent, lambda u, out: (-_placed(u, adjacent, out), sizes.get(u, 0), -_shared(u, adjacent, out), -_fresh(u, adjacent, out), u), first)


def candidates(adjacent: Adjacent, sizes: Mapping[int, int] | None = None, first: tuple[int, ...] = ()) -> tuple[int, ...]:
    """Connected, the smallest candidate set first."""
    sizes = sizes or {}
    return _connected(adjacent, lambda u, out: (bool(out) and not _placed(u, adjacent, out), sizes.get(u, 0), u), first)


def pivot_first(adjacent: Adjacent, sizes: Mapping[int, int] | None = None, first: tuple[int, ...] = ()) -> tuple[int, ...]:
    """The order of the earlier methods: both ends of the updated edge, then connected by most placed neighbours."""
    return _connected(adjacent, lambda u, out: (-_placed(u, adjacent, out), u), first)


ORDERS = {"greedy": greedy, "greedy_size": greedy_size, "candidates": candidates, "pivot_first": pivot_first}


def fixed(order: tuple[int, ...]):
    """An order of the user's own."""
    return lambda adjacent, sizes=None, first=(): tuple(first) + tuple(u for u in order if u in adjacent and u not in first)


def delta_sequence(near: list[int], sizes: Mapping[int, int] | None = None) -> list[int]:
    """The pruning order of vertices next to the pivot: ascending candidate counts."""
    return sorted(near, key=lambda u: ((sizes or {}).get(u, 0), u))


def remote_sequence(adjacent: Adjacent, near: list[int]) -> list[int]:
    """The other vertices: most neighbours that have candidates already, first."""
    done, out = list(near), []
    while len(done) < len(adjacent):
        u = min((u for u in adjacent if u not in done), key=lambda u: (-_placed(u, adjacent, done), u))
        done.append(u)
        out.append(u)
    return out
