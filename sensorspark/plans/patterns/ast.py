"""Pattern expressions."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Prim:
    """One event of a type, bound to a variable; ``where`` is a local condition on the event's columns."""

    type: str
    var: str
    where: str = ""


@dataclass(frozen=True)
class Group:
    parts: tuple = ()
    where: tuple[str, ...] = field(default=(), kw_only=True)  #: conditions written var.column

    def __init__(self, *parts, where: tuple[str, ...] | str = ()):
        object.__setattr__(self, "parts", tuple(parts))
        object.__setattr__(self, "where", (where,) if isinstance(where, str) else tuple(where))


class Seq(Group):
    """Parts in strict time order."""


class And(Group):
    """All parts, in any order."""


class Or(Group):
    """Any one part."""


@dataclass(frozen=True)
class Not:
    part: object


@dataclass(frozen=True)
class Pattern:
    """``within`` in microseconds; ``key`` names a column that all events of a match share; ``returns`` variables to keep."""

    expr: object
    within: int
    key: str = ""
    returns: tuple[str, ...] = ()


def variables(node) -> list[str]:
    """Variables of the positive parts, in order."""
    if isinstance(node, Prim):
        return [node.var]
    if isinstance(node, Not):
        return []
    return [v for p in node.parts for v in variables(p)]


def all_variables(node) -> list[str]:
    if isinstance(node, Prim):
        return [node.var]
    if isinstance(node, Not):
        return all_variables(node.part)
    return [v for p in node.parts for v in all_variables(p)]
