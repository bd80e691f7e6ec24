"""What a skyline is taken over."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace
from functools import cached_property

import numpy as np

from partialsky.domains.labels import LabelReach, LabelTable
from partialsky.domains.order import PoDomain


DENSE = 4096  # values up to which reach is a Boolean matrix (16 MB)


@dataclass(frozen=True, eq=False)
class Attr:
    name: str
    kind: str
    direction: str = "min"
    domain: PoDomain | None = None


def to(name: str, direction: str = "min") -> Attr:
    """A totally ordered attribute; smaller is better unless direction is max."""
    if direction not in ("min", "max"):
        raise ValueError(f"direction {direction!r}")
    return Attr(name, "to", direction)


def po(name: str, domain: PoDomain) -> Attr:
    """A partially ordered attribute: a column of the domain's values (arrays for sets, structs for pairs)."""
    return Attr(name, "po", domain=domain)


@dataclass(frozen=True, eq=False)
class SkylineSpec:
    """Attributes and policies.

    norm: l1, l2 or linf, the score that orders rows.  keep_ties: equal rows all
    stay, else one for each.  nulls (NaN included): error, exclude or worst (beaten
    on that attribute by every value).  unknown values of a domain: error or
    isolated (incomparable to all others).  group_by: a skyline for each group.
    extension, forest: how labels are built; no result depends on them.
    """

    attrs: Sequence[Attr]
    norm: str = "l1"
    keep_ties: bool = True
    nulls: str = "error"
    unknown: str = "error"
    group_by: Sequence[str] = ()
    extension: str = "stable"
    forest: str | Sequence[tuple] = "first"

    def __post_init__(self):
        if not self.attrs:
            raise ValueError("a skyline needs an attribute")
        for value, known in ((self.norm, ("l1", "l2", "linf")), (self.nulls, ("error", "exclude", "worst")), (self.unknown, ("error", "isolated"))):
            if value not in known:
                raise ValueError(f"{value!r} is none of {known}")

    @cached_property
    def to_attrs(self) -> list[Attr]:
        return [a for a in self.attrs if a.kind == "to"]

    @cached_property
    def po_attrs(self) -> list[Attr]:
        return [a for a in self.attrs if a.kind == "po"]

    @cached_property
    def labels(self) -> list[LabelTable]:
        return [LabelTable.build(a.domain, self.extension, self.forest) for a in self.po_attrs]

    @property
    def m(self) -> int:
        return len(self.to_attrs)

    @property
    def k(self) -> int:
        return len(self.po_attrs)

    @cached_property
    def reach(self) -> list[np.ndarray | LabelReach]:
        """For each PO attribute, reach[x, y] over ordinals; the last ordinal stands for null, which every value beats."""
        return [_with_null(t.reach) if t.n <= DENSE else LabelReach(t) for t in self.labels]

    @cached_property
    def tree_reach(self) -> list[np.ndarray]:
        return [_with_null(t.tree_reach) for t in self.labels]

    def with_domains(self, domains: dict[str, PoDomain]) -> SkylineSpec:
        return replace(self, attrs=tuple(replace(a, domain=domains[a.name]) if a.name in domains else a for a in self.attrs))

    def key(self) -> tuple:
        return tuple((a.name, a.kind, a.direction, a.domain.key() if a.domain else None) for a in self.attrs), self.keep_ties, self.nulls, self.unknown, tuple(self.group_by)


def _with_null(reach: np.ndarray) -> np.ndarray:
    n = len(reach)
    out = np.zeros((n + 1, n + 1), dtype=bool)
    out[:n, : reach.shape[1]] = reach[:, :n] if reach.shape[1] >= n else reach
    out[1:, n] = True
    return out
