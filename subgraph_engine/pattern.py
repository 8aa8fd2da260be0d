"""Patterns: variables, directed edges and predicates on their properties."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from itertools import permutations

from pyspark.sql import Column
from pyspark.sql import functions as F

Value = int | float | bool | str


@dataclass(frozen=True)
class Prop:
    """A property of a variable or named edge; key `id` is a vertex's id."""

    owner: str
    key: str


@dataclass(frozen=True)
class Pred:
    """op: = <> < <= > >= in between like isnull and or not; args: Prop, literals or Preds."""

    op: str
    args: tuple

    def props(self) -> Iterator[Prop]:
        for a in self.args:
            if isinstance(a, Prop):
                yield a
            elif isinstance(a, Pred):
                yield from a.props()

    def owners(self) -> set[str]:
        return {p.owner for p in self.props()}

    def single(self) -> bool:
        """Whether it reads one property only."""
        return len(set(self.props())) == 1

    def column(self, resolve: Callable[[Prop], Column | None]) -> Column:
        """The condition; a missing property makes a comparison null, which accepts nothing."""

        def side(x) -> Column:
            if isinstance(x, Pred):
                return x.column(resolve)
            if isinstance(x, Prop):
                c = resolve(x)
                return F.lit(None) if c is None else c
            return F.lit(x)

        a = [side(x) for x in self.args]
        simple = {"=": lambda: a[0] == a[1], "<>": lambda: a[0] != a[1], "<": lambda: a[0] < a[1], "<=": lambda: a[0] <= a[1], ">": lambda: a[0] > a[1], ">=": lambda: a[0] >= a[1]}
        if self.op in simple:
            return simple[self.op]()
        if self.op == "in":
            return a[0].isin(*self.args[1:])
        if self.op == "between":
            return a[0].between(a[1], a[2])
        if self.op == "like":
            return a[0].like(self.args[1])
        if self.op == "isnull":
            return a[0].isNull()
        if self.op == "not":
            return ~a[0]
        out = a[0]
        for c in a[1:]:
            out = out & c if self.op == "and" else out | c
        return out

    def sql(self, resolve: Callable[[Prop], str]) -> str:
        def side(x) -> str:
            if isinstance(x, Pred):
                return f"({x.sql(resolve)})"
            if isinstance(x, Prop):
                return resolve(x)
            return repr(x).upper() if isinstance(x, bool) else "'" + x.replace("'", "''") + "'" if isinstance(x, str) else repr(x)

        a = [side(x) for x in self.args]
        if self.op == "in":
            return f"{a[0]} IN ({', '.join(a[1:])})"
        if self.op == "between":
            return f"{a[0]} BETWEEN {a[1]} AND {a[2]}"
        if self.op == "like":
            return f"{a[0]} LIKE {a[1]}"
        if self.op == "isnull":
            return f"{a[0]} IS NULL"
        if self.op == "not":
            return f"NOT {a[0]}"
        return f" {self.op.upper()} ".join(a)


@dataclass(frozen=True)
class PEdge:
    name: str
    src: str
    dst: str
    preds: tuple[Pred, ...] = ()


@dataclass(frozen=True)
class PatternGraph:
    """edges in the order of their declaration; vertex predicates by variable; residual predicates read several owners or properties."""

    edges: tuple[PEdge, ...]
    vertex_preds: tuple[tuple[str, Pred], ...] = ()
    residual: tuple[Pred, ...] = ()
    distinct: tuple[tuple[str, str], ...] = ()

    @property
    def variables(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(v for e in self.edges for v in (e.src, e.dst)))

    def degree(self, v: str) -> int:
        return sum((e.src == v) + (e.dst == v) for e in self.edges)

    def between(self, v: str, others: set[str]) -> list[PEdge]:
        return [e for e in self.edges if e.src == v and e.dst in others or e.dst == v and e.src in others]

    def edge(self, name: str) -> PEdge:
        return next(e for e in self.edges if e.name == name)

    def carried(self) -> dict[str, list[str]]:
        """Properties of each edge that residual predicates read."""
        names = {e.name for e in self.edges}
        out: dict[str, list[str]] = {}
        for p in self.residual:
            for q in p.props():
                if q.owner in names and q.key not in out.setdefault(q.owner, []):
                    out[q.owner].append(q.key)
        return out

    def unfused(self) -> PatternGraph:
        """The pattern with the edges' own predicates kept apart, as filters after the step that binds the edge: what fusing them into the lists saves."""
        edges = tuple(PEdge(e.name, e.src, e.dst) for e in self.edges)
        return PatternGraph(edges, self.vertex_preds, self.residual + tuple(p for e in self.edges for p in e.preds), self.distinct)

    def all_distinct(self) -> PatternGraph:
        v = self.variables
        return PatternGraph(self.edges, self.vertex_preds, self.residual, tuple((a, b) for i, a in enumerate(v) for b in v[i + 1 :]))

    def automorphisms(self) -> list[dict[str, str]]:
        """Renamings of the variables under which edges and vertex predicates stay the same."""
        said = {e.name: tuple(sorted(p.sql(lambda q: q.key) for p in e.preds)) for e in self.edges}
        shape = {(e.src, e.dst, said[e.name]) for e in self.edges}
        tests = {(v, p.sql(lambda q: q.key)) for v, p in self.vertex_preds}
        out = []
        for p in permutations(self.variables):
            m = dict(zip(self.variables, p, strict=True))
            if {(m[e.src], m[e.dst], said[e.name]) for e in self.edges} == shape and {(m[v], t) for v, t in tests} == tests:
                out.append(m)
        return out

    def datalog(self) -> str:
        return f"q({', '.join(self.variables)}) :- " + ", ".join(f"{e.name}({e.src}, {e.dst})" for e in self.edges)


@dataclass
class Pattern:
    """Builder: Pattern().edge('a', 'b', type='click').edge('b', 'c').where(...).build()"""

    _edges: list[PEdge] = field(default_factory=list)
    _preds: list[Pred] = field(default_factory=list)
    _distinct: list[tuple[str, str]] = field(default_factory=list)

    def edge(self, src: str, dst: str, name: str | None = None, **equal: Value) -> Pattern:
        name = name or f"e{len(self._edges) + 1}"
        self._edges.append(PEdge(name, src, dst, tuple(Pred("=", (Prop(name, k), v)) for k, v in equal.items())))
        return self

    def where(self, *preds: Pred) -> Pattern:
        self._preds += preds
        return self

    def distinct(self, *pairs: tuple[str, str]) -> Pattern:
        self._distinct += pairs
        return self

    def build(self) -> PatternGraph:
        return assemble(self._edges, self._preds, self._distinct)


def assemble(edges: list[PEdge], preds: list[Pred], distinct: list[tuple[str, str]] = ()) -> PatternGraph:
    """Sort conjuncts: those on one owner go to its edge or vertex, the others stay residual."""
    names = {e.name for e in edges}
    variables = {v for e in edges for v in (e.src, e.dst)}
    if len(names) < len(edges):
        raise ValueError("an edge name is used twice")
    if names & variables:
        raise ValueError(f"used for an edge and a vertex: {sorted(names & variables)}")
    flat: list[Pred] = []
    for p in preds:
        flat += p.args if p.op == "and" else [p]
    per_edge: dict[str, list[Pred]] = {e.name: list(e.preds) for e in edges}
    vertex, residual = [], []
    for p in flat:
        owners = p.owners()
        if unknown := owners - names - variables:
            raise ValueError(f"unbound: {sorted(unknown)}")
        if len(owners) == 1 and p.single() and (own := next(iter(owners))) in names:
            per_edge[own].append(p)
        elif len(owners) == 1 and p.single():
            vertex.append((next(iter(owners)), p))
        else:
            residual.append(p)
    made = tuple(PEdge(e.name, e.src, e.dst, tuple(per_edge[e.name])) for e in edges)
    return PatternGraph(made, tuple(vertex), tuple(residual), tuple(distinct))


def shape(*pairs: str, **equal: Value) -> PatternGraph:
    """A pattern from pairs like 'ab', all with the same property values."""
    p = Pattern()
    for x in pairs:
        p.edge(x[0], x[1], **equal)
    return p.build()


def triangle(**equal: Value) -> PatternGraph:
    return shape("ab", "bc", "ca", **equal)


def diamond(**equal: Value) -> PatternGraph:
    return shape("ab", "ac", "bd", "cd", **equal)


def path(hops: int = 2, **equal: Value) -> PatternGraph:
    return shape(*("abcdefgh"[i : i + 2] for i in range(hops)), **equal)


def cycle(size: int, **equal: Value) -> PatternGraph:
    names = "abcdefgh"[:size]
    return shape(*(names[i] + names[(i + 1) % size] for i in range(size)), **equal)


def clique(size: int = 4, **equal: Value) -> PatternGraph:
    names = "abcdefgh"[:size]
    return shape(*(a + b for i, a in enumerate(names) for b in names[i + 1 :]), **equal)
