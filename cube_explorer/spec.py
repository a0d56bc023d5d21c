"""Specifications: dimensions with levels, cubes, views. Plain frozen values with a JSON form; no DataFrame in here."""

from __future__ import annotations

import json
from dataclasses import dataclass, field


@dataclass(frozen=True)
class Dimension:
    """Levels from the finest to the coarsest; each member of a level lies in one member of the next. "All" is implicit."""

    name: str
    levels: tuple[str, ...]

    @property
    def finest(self) -> str:
        return self.levels[0]


@dataclass(frozen=True)
class ViewSpec:
    """What a user looks at: sums for each combination of the shown levels, where the pinned levels have the given members.

    A constraint of the user's own instead says ``where`` (SQL over the levels ``on``) its one sum holds, and may set its ``target``.
    """

    shown: tuple[str, ...] = ()
    pins: tuple[tuple[str, object], ...] = ()
    where: str = ""
    on: tuple[str, ...] = ()
    target: float | None = None

    @staticmethod
    def of(*shown: str, **pins: object) -> ViewSpec:
        return ViewSpec(tuple(shown), tuple(sorted(pins.items())))

    @property
    def columns(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys([*self.shown, *(c for c, _ in self.pins), *self.on]))

    @staticmethod
    def own(where: str, on: tuple[str, ...], target: float | None = None) -> ViewSpec:
        if target is not None and target < 0:
            raise ValueError("a target is not negative")
        return ViewSpec((), (), where, on, target)

    def to_json(self) -> str:
        own = {"where": self.where, "on": self.on, "target": self.target} if self.where else {}
        return json.dumps({"shown": self.shown, "pins": self.pins, **own}, default=str)

    @staticmethod
    def from_json(text: str) -> ViewSpec:
        x = json.loads(text)
        return ViewSpec(tuple(x["shown"]), tuple((c, m) for c, m in x["pins"]), x.get("where", ""), tuple(x.get("on", ())), x.get("target"))


@dataclass(frozen=True)
class CubeSpec:
    name: str
    dimensions: tuple[Dimension, ...]
    support: str = "nonempty"  # or "dense"
    negatives: str = "reject"  # or "split"
    tables: tuple[str, ...] = field(default=())

    def __post_init__(self) -> None:
        seen = [level for d in self.dimensions for level in d.levels]
        if len(seen) != len(set(seen)):
            raise ValueError("a level belongs to one dimension")
        if self.support not in ("nonempty", "dense") or self.negatives not in ("reject", "split"):
            raise ValueError("support is nonempty or dense, negatives reject or split")

    @property
    def finest(self) -> tuple[str, ...]:
        return tuple(d.finest for d in self.dimensions)

    @property
    def levels(self) -> tuple[str, ...]:
        return tuple(level for d in self.dimensions for level in d.levels)

    def dimension_of(self, level: str) -> Dimension:
        return next(d for d in self.dimensions if level in d.levels)

    def validate(self, view: ViewSpec) -> ViewSpec:
        unknown = [c for c in view.columns if c not in self.levels]
        if unknown:
            raise ValueError(f"levels that {self.name} lacks: {unknown}")
        return view

    def level_sets(self, most: int | None = None) -> list[tuple[str, ...]]:
        """All choices of at most one level a dimension (and at most ``most`` levels), the empty one first."""
        out: list[tuple[str, ...]] = [()]
        for d in self.dimensions:
            out += [(*x, level) for x in out for level in d.levels]
        return sorted((x for x in out if most is None or len(x) <= most), key=lambda x: (len(x), x))
