"""Axes as automata over five primitive moves, and token automata of whole paths."""

from __future__ import annotations

from dataclasses import dataclass

from treepaths.lang import Step

SELF, FC, NS, FC_BACK, NS_BACK = "self", "fc", "ns", "fc-", "ns-"
INVERT = {SELF: SELF, FC: FC_BACK, FC_BACK: FC, NS: NS_BACK, NS_BACK: NS}
# Arrows (from, move, to) of each axis; e is entered, f is stable and carries the node test.
_DOWN = (("e", FC, "l"), ("l", FC, "l"), ("l", NS, "l"), ("l", SELF, "f"))
_UP = (("e", SELF, "l"), ("l", FC_BACK, "l"), ("l", NS_BACK, "l"), ("l", FC_BACK, "f"))
ARROWS = {
    "self": (("e", SELF, "f"),),
    "child": (("e", FC, "l"), ("l", NS, "l"), ("l", SELF, "f")),
    "parent": (("e", SELF, "l"), ("l", NS_BACK, "l"), ("l", FC_BACK, "f")),
    "descendant": _DOWN,
    "ancestor": _UP,
    "descendant-or-self": (*_DOWN, ("e", SELF, "f")),
    "ancestor-or-self": (*_UP, ("e", SELF, "f")),
    "following-sibling": (("e", NS, "l"), ("l", NS, "l"), ("l", SELF, "f")),
    "preceding-sibling": (("e", NS_BACK, "l"), ("l", NS_BACK, "l"), ("l", SELF, "f")),
}
for _axis, _move in (("following", NS), ("preceding", NS_BACK)):
    ARROWS[_axis] = (("e", SELF, "m"), ("e", SELF, "u"), ("u", FC_BACK, "u"), ("u", NS_BACK, "u"), ("u", FC_BACK, "m"), ("m", _move, "h"), ("h", _move, "h"), ("h", SELF, "f"), ("h", FC, "d"), ("d", FC, "d"), ("d", NS, "d"), ("d", SELF, "f"))


@dataclass(frozen=True)
class Atom:
    """One step: its arrows; reversed with inverse moves they evaluate the step backwards."""

    axis: str
    test: str

    def arrows(self, back: bool = False) -> tuple[tuple[str, str, str], ...]:
        forward = ARROWS[self.axis]
        return tuple((b, INVERT[m], a) for a, m, b in forward) if back else forward


def regex_of(axis: str) -> str:
    """The axis as a regular expression over moves (alternatives in bars)."""
    down, up = f"{FC}({FC}|{NS})*", f"({FC_BACK}|{NS_BACK})*{FC_BACK}"
    return {"self": SELF, "child": f"{FC} {NS}*", "parent": f"{NS_BACK}* {FC_BACK}", "descendant": down, "ancestor": up, "descendant-or-self": f"{SELF}|{down}", "ancestor-or-self": f"{SELF}|{up}", "following-sibling": f"{NS} {NS}*", "preceding-sibling": f"{NS_BACK} {NS_BACK}*", "following": f"({SELF}|{up}) {NS} {NS}* ({SELF}|{down})", "preceding": f"({SELF}|{up}) {NS_BACK} {NS_BACK}* ({SELF}|{down})"}[axis]


@dataclass(frozen=True)
class TokenAutomaton:
    """Stable states 0 (root) to n of a path; atom i leads from state i - 1 to i; filters hang on states."""

    steps: tuple[Step, ...]

    @property
    def atoms(self) -> tuple[Atom, ...]:
        return tuple(Atom(s.axis, s.test) for s in self.steps)

    def subquery(self, a: int, b: int) -> tuple[Step, ...]:
        return self.steps[a:b]
