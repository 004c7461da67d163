"""From a query to the stored cells that answer it."""

from __future__ import annotations

from dataclasses import dataclass, field
from decimal import Decimal, InvalidOperation
from itertools import product

from ..operators.build import Layout
from .query import CubeQuery, Range


@dataclass
class QueryPlan:
    #: For each fragment used: (frag, mask, keys); the union of a fragment's keys is one list.
    pins: list[tuple[int, int, list[int]]] = field(default_factory=list)
    #: (frag, mask, dimensions in the order of the codes)
    explores: list[tuple[int, int, list[str]]] = field(default_factory=list)
    #: (frag, mask, dimensions in the order of the codes, allowed codes of the pinned ones): pinned and explored at once.
    fused: list[tuple[int, int, list[str], dict[str, list[int]]]] = field(default_factory=list)
    #: A pinned value that no tuple has.
    empty: bool = False


#: Cells that an IN-list or a range over one fragment may name.
MOST_CELLS = 20_000


#: Spark types whose values are compared as numbers.
NUMERIC = ("tinyint", "smallint", "int", "bigint", "float", "double", "decimal")


def number(text) -> Decimal | None:
    try:
        out = Decimal(str(text))
    except InvalidOperation:
        return None
    return None if out.is_nan() else out


def is_numeric(kind: str | None, values) -> bool:
    """Whether a dimension's values are numbers: by its Spark type, or, if that isn't known, by all of them."""
    if kind is None:
        return all(number(v) is not None for v in values)
    return kind.partition("(")[0] in NUMERIC


def within(value: Range, numeric: bool):
    """A test of a value's text against a range; numbers by size, dates, times and texts as they are written; None leaves an end open."""
    turn = number if numeric else str
    low, high = (None if x is None else turn(x) for x in (value.low, value.high))

    def test(v) -> bool:
        v = turn(v)
        return v is not None and (low is None or low <= v) and (high is None or v <= high)

    return test


def text_of(value) -> str:
    """A pinned value as Spark writes it."""
    return str(value).lower() if isinstance(value, bool) else str(value)


def codes_of(layout: Layout, held: dict[str, list[str]] | None, dim: str, value, kind: str | None = None) -> list[int]:
    """Codes that a pin means, of a dimension of a Spark type; none if no tuple has such a value."""
    size = layout.cardinality[layout.dims.index(dim)]
    if isinstance(value, Range):
        values = range(size) if held is None else held.get(dim, [])
        fits = within(value, held is None or is_numeric(kind, values))
        return [c for c, v in enumerate(values, 1) if fits(v)]
    if isinstance(value, (list, tuple, set, frozenset)):
        return sorted({c for v in value for c in codes_of(layout, held, dim, v, kind)})
    if value is None:
        return [0]
    if held is None:
        return [int(value) + 1] if 0 <= int(value) < size else []
    text = text_of(value)
    values = held.get(dim, [])
    if text in values:
        return [values.index(text) + 1]
    if kind is not None and is_numeric(kind, ()) and (wanted := number(text)) is not None:
        return [c for c, v in enumerate(values, 1) if number(v) == wanted]
    return []


def cover(layout: Layout, dims, sizes: dict | None = None) -> list[tuple[int, list[str]]]:
    """Fragments that together hold dims: greedily the one whose list is shortest for each dimension that it adds."""
    left, out = list(dict.fromkeys(dims)), []
    while left:
        best = None
        for f, group in enumerate(layout.plan.groups):
            new = [d for d in group if d in left]
            if not new:
                continue
            length = 1.0
            for d in new:
                length /= max(1, layout.cardinality[layout.dims.index(d)])
            score = (-len(new), length, f) if sizes is None else (sizes.get((f, tuple(new)), length) / len(new), -len(new), f)
            if best is None or score < best[0]:
                best = (score, f, new)
        if best is None:
            raise KeyError(f"no fragment holds {left}")
        out.append((best[1], best[2]))
        left = [d for d in left if d not in best[2]]
    return out


def make_plan(layout: Layout, held: dict[str, list[str]] | None, query: CubeQuery, kinds: dict[str, str] | None = None, fuse: bool = False) -> QueryPlan:
    """Per fragment one cell over all its pinned dimensions, and one cuboid over all its explored ones.

    With fuse, a fragment that has both gives the cells of their joint cuboid
    that have the pinned codes; these hold fewer tids than the two apart.
    """
    plan = QueryPlan()
    codes = {d: codes_of(layout, held, d, v, (kinds or {}).get(d)) for d, v in query.pins.items()}
    if any(not c for c in codes.values()):
        plan.empty = True
        return plan
    left = list(query.pins)
    for frag, dims in cover(layout, query.explore):
        own = [d for d in left if d in layout.plan.groups[frag]] if fuse else []
        mask = layout.plan.mask(frag, [*dims, *own])
        order = layout.plan.dims_of(frag, mask)
        if own:
            plan.fused.append((frag, mask, order, {d: codes[d] for d in own}))
            left = [d for d in left if d not in own]
        else:
            plan.explores.append((frag, mask, order))
    for frag, dims in cover(layout, left):
        mask = layout.plan.mask(frag, dims)
        order = layout.plan.dims_of(frag, mask)
        many = 1
        for d in order:
            many *= len(codes[d])
        if many <= MOST_CELLS:
            plan.pins.append((frag, mask, [layout.key(frag, mask, c) for c in product(*(codes[d] for d in order))]))
        else:  # one list for each dimension, united over its own values
            plan.pins += [(frag, layout.plan.mask(frag, [d]), codes[d]) for d in order]
    return plan
