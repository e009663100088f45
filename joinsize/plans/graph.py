"""Join graphs: tables, equi-join conditions, and the classes of attributes that must be equal.

Everything here is a few numbers per table and lives on the driver."""

from __future__ import annotations

from dataclasses import dataclass, field


class GraphError(ValueError):
    pass


class UnsupportedByMethod(ValueError):
    """The method asked for can't answer this kind of question."""


class GraphMismatch(ValueError):
    """Synopses were built for another join graph."""


@dataclass(frozen=True)
class JoinGraph:
    edges: tuple[tuple[str, str], ...]
    names: dict[str, str] = field(default_factory=dict, compare=False, hash=False)

    @classmethod
    def of(cls, *conditions: str) -> JoinGraph:
        """From texts like 'orders.o_custkey = customer.c_custkey'."""
        edges = []
        for c in conditions:
            sides = [x.strip() for x in c.split("=")]
            if len(sides) != 2 or any(x.count(".") != 1 for x in sides):
                raise GraphError(f"not an equi-join of two attributes: {c}")
            edges.append(tuple(sides))
        return cls(tuple(edges))

    @property
    def tables(self) -> list[str]:
        return list(dict.fromkeys(a.split(".")[0] for e in self.edges for a in e))

    def classes(self) -> dict[str, str]:
        """Class name by attribute: the connected components of attributes under equality, numbered by first mention."""
        up: dict[str, str] = {}

        def root(a: str) -> str:
            while up.setdefault(a, a) != a:
                up[a] = up[up[a]]
                a = up[a]
            return a

        for a, b in self.edges:
            up[root(b)] = root(a)
        numbers: dict[str, str] = {}
        return {a: numbers.setdefault(root(a), f"k{len(numbers)}") for e in self.edges for a in e}

    def class_names(self) -> list[str]:
        return sorted(set(self.classes().values()), key=lambda k: int(k[1:]))

    def columns(self, table: str) -> dict[str, list[str]]:
        """Columns of a table by class. Several columns of one class must be equal in a row that joins at all."""
        out: dict[str, list[str]] = {}
        for a, k in self.classes().items():
            t, c = a.split(".")
            if t == table:
                out.setdefault(k, []).append(c)
        return out

    def width(self, table: str) -> int:
        """How many hashes decide on a row of the table."""
        return len(self.columns(table))

    def connected(self) -> bool:
        tables, seen, todo = self.tables, set(), self.tables[:1]
        while todo:
            t = todo.pop()
            seen.add(t)
            todo += [u for a, b in self.edges for t_, u in ((a.split(".")[0], b.split(".")[0]), (b.split(".")[0], a.split(".")[0])) if t_ == t and u not in seen]
        return len(seen) == len(tables)

    def signature(self) -> str:
        return " & ".join(sorted(" = ".join(sorted(e)) for e in self.edges))


def plan_probabilities(graph: JoinGraph, anchor: str, p: float) -> dict[str, float]:
    """All tables' probabilities from one: p to the power of the ratio of the tables' numbers of join classes.

    Then every class has the same per-attribute probability in all of its tables, and no sampled row is wasted."""
    if not graph.connected():
        raise GraphError("the join graph is not connected")
    return {t: p ** (graph.width(t) / graph.width(anchor)) for t in graph.tables}


def class_probabilities(graph: JoinGraph, p: dict[str, float]) -> dict[str, float]:
    """Per class, the least per-attribute probability of its tables: that of a value to be in all samples."""
    return {k: min(p[t] ** (1 / graph.width(t)) for t in graph.tables if k in graph.columns(t)) for k in graph.class_names()}


def inclusion_probability(graph: JoinGraph, p: dict[str, float]) -> float:
    """That an output row of the join comes out of the samples."""
    out = 1.0
    for q in class_probabilities(graph, p).values():
        out *= q
    return out


def sampling_waste(graph: JoinGraph, p: dict[str, float], rows: dict[str, int]) -> dict[str, float]:
    """Expected rows of each sample that no other sample can join with, as other tables of a class keep fewer values."""
    q = class_probabilities(graph, p)
    out = {}
    for t in graph.tables:
        useful = 1.0
        for k in graph.columns(t):
            useful *= q[k]
        out[t] = rows[t] * (p[t] - useful)
    return out


def probability_from_size(size: int, total: int) -> float:
    return min(1.0, size / total)
