"""Positions and coordinates: row-major linearisation, its inverse, and both in one.

Every function has a form over Columns and one over NumPy arrays. Strides are
constants, so a tag is a short chain of div, mod, multiply and add inside one
generated stage.
"""

from __future__ import annotations

from math import prod

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from runcube.model import LIMIT


def strides(cards: tuple[int, ...]) -> tuple[int, ...]:
    return tuple(prod(cards[i + 1:]) for i in range(len(cards)))


def _whole(x: Column, by: int) -> Column:
    return x if by == 1 else F.call_function("div", x, F.lit(by).cast("bigint"))


def lp(codes: list[Column], cards: tuple[int, ...]) -> Column:
    """Coordinates to position."""
    if prod(cards) > LIMIT:
        raise OverflowError("positions of this cube do not fit in 63 bits: use linear.wide")
    out = codes[0].cast("bigint")
    for code, card in zip(codes[1:], cards[1:]):
        out = out * F.lit(card).cast("bigint") + code.cast("bigint")
    return out


def codes(at: Column, cards: tuple[int, ...]) -> list[Column]:
    """Position to coordinates."""
    out = []
    for i, (card, stride) in enumerate(zip(cards, strides(cards))):
        one = _whole(at, stride)
        out.append(one if i == 0 else one % F.lit(card).cast("bigint"))
    return out


def fused(cards: tuple[int, ...], order: tuple[int, ...]) -> tuple[tuple[int, ...], tuple[int, ...]]:
    """The same permutation over fewer axes: neighbours that stay neighbours become one, axes of one member vanish."""
    keep = [i for i in order if cards[i] != 1]
    groups: list[list[int]] = []
    at = {a: k for k, a in enumerate(sorted(keep))}
    for a in keep:
        if groups and at[a] == at[groups[-1][-1]] + 1:
            groups[-1].append(a)
        else:
            groups.append([a])
    by_source = sorted(range(len(groups)), key=lambda g: groups[g][0])
    place = {g: k for k, g in enumerate(by_source)}
    return tuple(prod(cards[a] for a in groups[g]) for g in by_source), tuple(place[g] for g in range(len(groups)))


def tag(at: Column, cards: tuple[int, ...], order: tuple[int, ...]) -> Column:
    """Position to position in the permuted space; ``order`` lists source axes."""
    c, o = fused(cards, order)
    if o == tuple(range(len(o))):
        return at
    own = codes(at, c)
    return lp([own[i] for i in o], tuple(c[i] for i in o))


def lp_np(z: np.ndarray, cards: tuple[int, ...]) -> np.ndarray:
    return z.astype(np.int64) @ np.array(strides(cards), np.int64)


def codes_np(at: np.ndarray, cards: tuple[int, ...]) -> np.ndarray:
    return at[:, None] // np.array(strides(cards), np.int64) % np.array([max(c, 1) for c in cards], np.int64)


def tag_np(at: np.ndarray, cards: tuple[int, ...], order: tuple[int, ...]) -> np.ndarray:
    c, o = fused(cards, order)
    if o == tuple(range(len(o))):
        return at
    own, new = strides(c), strides(tuple(c[i] for i in o))
    out = np.zeros(len(at), np.int64)
    for place, i in enumerate(o):
        out += at // own[i] % c[i] * new[place]
    return out


def wide(own: list[Column], cards: tuple[int, ...]) -> tuple[Column, Column]:
    """(slab, offset) for spaces beyond 63 bits: cut before the first axis from which the rest fits."""
    cut = next(i for i in range(len(cards) + 1) if prod(cards[i:]) <= LIMIT)
    if prod(cards[:cut]) > LIMIT:
        raise OverflowError("this space needs more than two words")
    one = F.lit(0).cast("bigint")
    return (lp(own[:cut], cards[:cut]) if cut else one), (lp(own[cut:], cards[cut:]) if cut < len(cards) else one)
