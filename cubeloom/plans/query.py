"""Query templates: every dimension is pinned, explored or ignored."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

ANY, ASK = "*", "?"


@dataclass(frozen=True)
class CubeQuery:
    """pins: dimension -> value, list of values, or Range; explore: dimensions whose cube is wanted."""

    pins: dict = field(default_factory=dict)
    explore: tuple[str, ...] = ()
    measures: tuple[str, ...] = ("count",)

    def __post_init__(self):
        object.__setattr__(self, "explore", tuple(self.explore))
        object.__setattr__(self, "measures", tuple(self.measures))
        both = set(self.pins) & set(self.explore)
        if both or len(set(self.explore)) < len(self.explore):
            raise ValueError(f"dimensions pinned and explored, or explored twice: {sorted(both) or self.explore}")

    @classmethod
    def parse(cls, slots, dims, measures=("count",)) -> CubeQuery:
        """From a slot per dimension (a list, or text parted by commas): a value, '*' or '?'."""
        if isinstance(slots, str):
            slots = [s.strip() for s in slots.strip("<>{}() ").split(",")]
        if len(slots) != len(dims):
            raise ValueError(f"{len(slots)} slots for {len(dims)} dimensions")
        pairs = list(zip(dims, slots, strict=True))
        return cls({d: s for d, s in pairs if s not in (ANY, ASK)}, tuple(d for d, s in pairs if s == ASK), measures)

    @property
    def kind(self) -> str:
        if not self.explore:
            return "point" if self.pins else "apex"
        return "subcube" if self.pins else "full"

    def drill(self, dim: str) -> CubeQuery:
        return replace(self, explore=(*self.explore, dim))

    def roll(self, dim: str) -> CubeQuery:
        return replace(self, explore=tuple(d for d in self.explore if d != dim), pins={d: v for d, v in self.pins.items() if d != dim})

    def slice(self, dim: str, value) -> CubeQuery:
        return replace(self, explore=tuple(d for d in self.explore if d != dim), pins={**self.pins, dim: value})

    def dice(self, dim: str, values) -> CubeQuery:
        return self.slice(dim, list(values))

    def between(self, dim: str, low, high) -> CubeQuery:
        return self.slice(dim, Range(low, high))


@dataclass(frozen=True)
class Range:
    """Values from low to high, both included."""

    low: object
    high: object


def parse_text(text: str) -> CubeQuery:
    """`pin a=1, b=x; explore c, d; measure count, sum(cents)`."""
    pins, explore, measures = {}, [], ["count"]
    for part in filter(None, (p.strip() for p in text.split(";"))):
        word, _, rest = part.partition(" ")
        items = [i.strip() for i in rest.split(",") if i.strip()]
        if word == "pin":
            pins |= {k.strip(): v.strip() for k, _, v in (i.partition("=") for i in items)}
        elif word == "explore":
            explore += items
        elif word == "measure":
            measures = items
        else:
            raise ValueError(f"not a clause: {part}")
    return CubeQuery(pins, tuple(explore), tuple(measures))
