"""Requests by name or by place, and what a permutation looks like."""

from __future__ import annotations

from math import prod

from runcube.functions.linear import fused


def from_source(names: tuple[str, ...], wanted: tuple[str, ...]) -> tuple[int, ...]:
    """The new order given as source axes: wanted[k] stands at place k."""
    if sorted(names) != sorted(wanted):
        raise ValueError(f"{wanted} is not an order of {names}")
    return tuple(names.index(w) for w in wanted)


def from_destination(places: tuple[int, ...]) -> tuple[int, ...]:
    """The same order from a destination map: source axis i goes to places[i]."""
    return inverse(tuple(places))


def inverse(order: tuple[int, ...]) -> tuple[int, ...]:
    out = [0] * len(order)
    for place, i in enumerate(order):
        out[i] = place
    return tuple(out)


def compose(first: tuple[int, ...], then: tuple[int, ...]) -> tuple[int, ...]:
    """One order that does both."""
    return tuple(first[i] for i in then)


def is_identity(cards: tuple[int, ...], order: tuple[int, ...]) -> bool:
    return len(fused(cards, order)[0]) < 2


def first_moved(order: tuple[int, ...]) -> int:
    return next((k for k, i in enumerate(order) if k != i), len(order))


def slab(cards: tuple[int, ...], order: tuple[int, ...]) -> tuple[int, int]:
    """(fixed prefix points, cells of a slab): axes left of the first moved one, and the rest."""
    cut = first_moved(order)
    return prod(cards[:cut]), prod(cards[cut:])


def unit(cards: tuple[int, ...], order: tuple[int, ...]) -> int:
    """Cells that stay together: the product of the axes right of the last moved one."""
    k = len(order)
    while k and order[k - 1] == k - 1:
        k -= 1
    return prod(cards[k:])


def aligned(cube, order: tuple[int, ...]) -> bool:
    """Do the segments of a cube hold whole slabs before and after?"""
    return cube.seg_cells % max(1, slab(cube.cards, order)[1]) == 0 and cube.permuted(order).seg_cells == cube.seg_cells


def block_swap(cards: tuple[int, ...], order: tuple[int, ...]) -> tuple[int, int, int, int] | None:
    """(P, X, Y, T): the order turns P,X,Y,T into P,Y,X,T; None if it is not of that form."""
    c, o = fused(cards, order)
    head = {(1, 0): 0, (0, 2, 1): 1, (1, 0, 2): 0, (0, 2, 1, 3): 1}.get(o)
    return None if head is None else (prod(c[:head]), c[head], c[head + 1], prod(c[head + 2:]))


def swaps(cards: tuple[int, ...], order: tuple[int, ...], most: int = 2) -> list[tuple[int, ...]] | None:
    """At most ``most`` orders, each a swap of neighbouring groups, that together give ``order``; None if more are needed."""
    n = len(order)
    if is_identity(cards, order):
        return []

    def every(at: tuple[int, ...]):
        for i in range(n):
            for j in range(i + 1, n):
                for k in range(j + 1, n + 1):
                    yield at[:i] + at[j:k] + at[i:j] + at[k:]

    now = {tuple(range(n)): []}
    for _ in range(most):
        new = {}
        for at, steps in now.items():
            for nxt in every(at):
                if nxt not in now and nxt not in new:
                    new[nxt] = [*steps, tuple(at.index(i) for i in nxt)]
        if order in new:
            return new[order]
        now |= new
    return None
