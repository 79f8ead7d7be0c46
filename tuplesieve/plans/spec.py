"""Index specifications and the compiler from predicates to partly specified tuples."""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import product


class _Any:
    """The wildcard: matches every value, NULL included. It is neither NULL nor a string."""

    def __repr__(self) -> str:
        return "ANY"

    def __reduce__(self):
        return "ANY"


ANY = _Any()


@dataclass(frozen=True)
class IndexSpec:
    """Attributes in slot order. Bit k - 1 - i of a mask is 1 where slot i is a wildcard, as grouping_id counts.

    masks: which masks are keys ("all": every one with at least min_spec specified slots).
    unknown: what a value outside a slot's dictionary means at query time: reject, score or backup."""

    attrs: tuple[str, ...]
    masks: tuple[int, ...] | str = "all"
    min_spec: int = 1
    high_card: float = 500
    slot_dim: int = 8
    hidden: int = 32
    unknown: str = "reject"

    def mask_list(self) -> list[int]:
        return mask_list(len(self.attrs), self.masks, self.min_spec)


def mask_list(k: int, masks="all", min_spec: int = 1) -> list[int]:
    every = range(1 << k) if isinstance(masks, str) else masks
    return sorted(m for m in every if k - m.bit_count() >= min_spec)


def specified(mask: int, attrs) -> list[str]:
    k = len(attrs)
    return [a for i, a in enumerate(attrs) if not mask >> (k - 1 - i) & 1]


def mask_of(attrs, given) -> int:
    """The mask whose specified slots are those in `given`."""
    k = len(attrs)
    return sum(1 << (k - 1 - i) for i, a in enumerate(attrs) if a not in given)


@dataclass(frozen=True)
class Eq:
    attr: str
    value: object


@dataclass(frozen=True)
class In:
    attr: str
    values: tuple = field(default_factory=tuple)


@dataclass(frozen=True)
class IsNull:
    attr: str


class NotAnswerable(ValueError):
    """The predicate is not a conjunction of equalities, so no membership index answers it."""


def compile_predicates(predicates, spec: IndexSpec) -> list[dict]:
    """A conjunction of Eq, In and IsNull as tuples over the spec's slots, ANY where nothing is said; several
    tuples stand for their disjunction. Contradictions give no tuple. Eq(a, None) is SQL's a <=> NULL."""
    choices: dict[str, list] = {}
    for p in predicates:
        if isinstance(p, Eq):
            values = [p.value]
        elif isinstance(p, In):
            values = list(dict.fromkeys(p.values))
        elif isinstance(p, IsNull):
            values = [None]
        else:
            raise NotAnswerable(f"not answerable by a membership index: {p!r}")
        if p.attr not in spec.attrs:
            raise NotAnswerable(f"not an indexed attribute: {p.attr}")
        choices[p.attr] = [v for v in choices.get(p.attr, values) if v in values]
    names = list(choices)
    return [{a: dict(zip(names, pick)).get(a, ANY) if a in names else ANY for a in spec.attrs} for pick in product(*choices.values())]
