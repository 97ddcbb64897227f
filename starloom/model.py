"""Query graphs, star queries and search settings: small driver-side values."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

ONE = 1_000_000  # a score of 1.0; all scores are whole millionths, so that sums agree on every engine


@dataclass(frozen=True)
class QueryNode:
    name: str
    kind: str | None = None
    label: str | None = None  # None: a variable that any node (of the kind) fits
    measure: str = "edit_ratio"


@dataclass(frozen=True)
class QueryEdge:
    """relation: the name that an edge must have. like: a name that the edge's own is compared with by `measure`; its similarity is the edge's
    score, cut off at SearchConfig.edge_cutoff. direction: "out" from a to b as stored, "in" from b to a, or "both"."""

    a: str
    b: str
    relation: str | None = None
    like: str | None = None
    measure: str = "edit_ratio"
    direction: str = "both"

    def __post_init__(self):
        if self.direction not in ("both", "out", "in"):
            raise ValueError(self.direction)

    def seen_from(self, name: str) -> QueryEdge:
        """The same edge with `name` first."""
        if name == self.a:
            return self
        return replace(self, a=self.b, b=self.a, direction={"out": "in", "in": "out"}.get(self.direction, "both"))


@dataclass(frozen=True)
class QueryGraph:
    nodes: tuple[QueryNode, ...]
    edges: tuple[QueryEdge, ...]

    def __post_init__(self):
        names = [n.name for n in self.nodes]
        if len(set(names)) != len(names):
            raise ValueError("node names repeat")
        for e in self.edges:
            if e.a == e.b or e.a not in names or e.b not in names:
                raise ValueError(f"edge {e.a}-{e.b} does not join two nodes of the query")

    def node(self, name: str) -> QueryNode:
        return next(n for n in self.nodes if n.name == name)

    def names(self) -> list[str]:
        return [n.name for n in self.nodes]

    def pivots_of_star(self) -> list[str]:
        """Nodes that all edges touch."""
        return [n for n in self.names() if all(n in (e.a, e.b) for e in self.edges)]


@dataclass(frozen=True)
class StarQuery:
    """A pivot and its leaves; weights: share of a node's score, as (numerator alpha, whether it is the rest)."""

    pivot: QueryNode
    leaves: tuple[QueryNode, ...]
    edges: tuple[QueryEdge, ...]  # from the pivot to each leaf
    weights: tuple[tuple[str, tuple[float, ...]], ...] = ()

    @staticmethod
    def from_graph(q: QueryGraph, pivot: str | None = None) -> StarQuery:
        centre = pivot or next(iter(q.pivots_of_star()), None)
        if centre is None or centre not in q.pivots_of_star():
            raise ValueError("the query is no star")
        leaves = [e.b if e.a == centre else e.a for e in q.edges]
        if len(set(leaves)) != len(leaves):
            raise ValueError("two edges join the same nodes")
        return StarQuery(q.node(centre), tuple(q.node(x) for x in leaves), tuple(e.seen_from(centre) for e in q.edges))

    @property
    def relations(self) -> tuple[str | None, ...]:
        return tuple(e.relation for e in self.edges)

    def graph(self) -> QueryGraph:
        return QueryGraph((self.pivot, *self.leaves), self.edges)

    def names(self) -> list[str]:
        return [self.pivot.name, *(x.name for x in self.leaves)]

    def may_collide(self, injective: bool) -> bool:
        kinds = [self.pivot.kind, *(x.kind for x in self.leaves)]
        return injective and (None in kinds or len(set(kinds)) < len(kinds))


@dataclass(frozen=True)
class SearchConfig:
    node_cutoff: int = 400_000
    wildcard_score: int = 500_000
    edge_score: int = ONE  # of an edge that is not compared by name
    edge_cutoff: int = 400_000
    max_hops: int = 1
    decay: tuple[int, ...] = field(default_factory=lambda: geometric_decay(0.8))
    injective: bool = True
    strategy: str = "messages"  # or "traverse"
    prune: str = "dominance"  # or "potential"
    backups: int | None = None  # origins kept per node and slot; None: enough for exact one-to-one answers
    pruning: str = "injective"  # slot lists: "injective", "sum" or "per_list"

    def with_(self, **x) -> SearchConfig:
        return replace(self, **x)


def _checked(values) -> tuple[int, ...]:
    v = tuple(int(x) for x in values)
    if any(b > a for a, b in zip(v, v[1:])) or min(v) < 0:
        raise ValueError("a path's score must not rise with its length")
    return v


def geometric_decay(lam: float, hops: int = 8) -> tuple[int, ...]:
    if not 0 < lam <= 1:
        raise ValueError("0 < lambda <= 1")
    return _checked(round(ONE * lam**h) for h in range(hops))


def harmonic_decay(hops: int = 8) -> tuple[int, ...]:
    return _checked(round(ONE / (h + 1)) for h in range(hops))


def table_decay(values) -> tuple[int, ...]:
    return _checked(round(ONE * x) for x in values)
