"""Model templates: which attribute depends on which, and through what relationship."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class ShiftEdge:
    """``dst = src + a random difference``. ``via`` names the relationship: None stays within the tuple, else the roles that link an end to its start."""

    id: str
    src: str
    dst: str
    via: tuple[str, ...] | None = None
    bounds: tuple[int, int] | None = None


@dataclass(frozen=True)
class LinearModel:
    """``target`` as a sum of its tuple's ``own`` attributes and averages of neighbours' attributes."""

    target: str
    own: tuple[str, ...] = ()
    neighbors: tuple[str, ...] = ()
    aggregate: str = "avg"


@dataclass(frozen=True)
class CpdEdge:
    """A value-by-value conditional table of ``dst`` given ``src``; ``via`` and ``bounds`` (of the difference) as for :class:`ShiftEdge`."""

    id: str
    src: str
    dst: str
    via: tuple[str, ...] | None = None
    bounds: tuple[int, int] | None = None


@dataclass(frozen=True)
class Template:
    """Variables of a tuple and the models that connect them. Cycles are allowed."""

    variables: tuple[str, ...]
    edges: tuple[ShiftEdge, ...] = ()
    linear: tuple[LinearModel, ...] = ()
    tables: tuple[CpdEdge, ...] = ()
    names: dict[str, int] = field(init=False, compare=False, default_factory=dict)

    def __post_init__(self) -> None:
        self.names.update({v: i for i, v in enumerate(self.variables)})
        self.validate()

    @property
    def components(self) -> tuple[ShiftEdge | CpdEdge, ...]:
        """The edges that messages travel along; a message's ``edge`` is a place in it."""
        return (*self.edges, *self.tables)

    def validate(self) -> None:
        if len(set(self.variables)) != len(self.variables) or not self.variables:
            raise ValueError("variables must be named once each")
        ids = [e.id for e in (*self.edges, *self.tables)]
        if len(set(ids)) != len(ids):
            raise ValueError("edge ids must differ")
        ends = [x for e in (*self.edges, *self.tables) for x in (e.src, e.dst)] + [x for m in self.linear for x in (m.target, *m.own, *m.neighbors)]
        if unknown := set(ends) - set(self.variables):
            raise ValueError(f"unknown variables: {sorted(unknown)}")
        for e in self.edges:
            if e.via is None and e.src == e.dst:
                raise ValueError(f"{e.id} links a variable to itself")

    def is_cyclic(self) -> bool:
        """Whether directed edges within the template form a cycle, linear models included. Links from ancestor to child over ``via`` do not."""
        out: dict[str, set[str]] = {v: set() for v in self.variables}
        for e in (*self.edges, *self.tables):
            if e.src != e.dst:
                out[e.src].add(e.dst)
        for m in self.linear:
            if m.neighbors:
                return True
            for own in m.own:
                out[own].add(m.target)
        seen: dict[str, int] = {}

        def visit(v: str) -> bool:
            if v in seen:
                return seen[v] == 1
            seen[v] = 1
            found = any(visit(w) for w in out[v])
            seen[v] = 2
            return found

        return any(visit(v) for v in self.variables)


def lineage(age: tuple[int, int] = (0, 400), gen: tuple[int, int] = (15, 45)) -> Template:
    """Begin and end of a life, and the begin of two ancestors."""
    return Template(("born", "died"), (ShiftEdge("age", "born", "died", None, age), ShiftEdge("gen", "born", "born", ("P1", "P2"), gen)))


def cadence(gen: tuple[int, int] = (0, 80)) -> Template:
    return Template(("born",), (ShiftEdge("gen", "born", "born", ("P1", "P2"), gen),))


def grid() -> Template:
    return Template(("a1", "a2"), linear=(LinearModel("a1", ("a2",), ("a1", "a2")), LinearModel("a2", ("a1",), ("a1", "a2"))))
