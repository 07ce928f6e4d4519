"""Join trees of the schema graph: metadata only, on the driver, whatever the size of the tables."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator
from dataclasses import dataclass, field

from ..sources.catalog import ForeignKey, Publication


@dataclass(frozen=True)
class Edge:
    id: int
    a: str
    b: str
    key: ForeignKey | None = None

    def other(self, node: str) -> str:
        return self.b if node == self.a else self.a


@dataclass(frozen=True)
class JoinTree:
    nodes: frozenset[str]
    edges: frozenset[Edge]

    @property
    def joins(self) -> int:
        return len(self.edges)

    @property
    def signature(self) -> str:
        """Tables and joins, in a fixed order: two trees over the same tables may differ in their edges."""
        return "+".join(sorted(self.nodes)) + ("|" + ",".join(sorted(str(e.key or f"{e.a}-{e.b}") for e in self.edges)) if self.edges else "")

    def degree(self, node: str) -> int:
        return sum(node in (e.a, e.b) for e in self.edges)

    @property
    def leaves(self) -> list[str]:
        return [n for n in self.nodes if self.degree(n) <= 1]


@dataclass
class SchemaGraph:
    nodes: set[str]
    edges: list[Edge]
    around: dict[str, list[Edge]] = field(init=False)

    def __post_init__(self) -> None:
        self.around = {n: [] for n in self.nodes}
        for e in self.edges:
            self.around[e.a].append(e)
            self.around[e.b].append(e)

    @classmethod
    def of(cls, pub: Publication) -> SchemaGraph:
        return cls(set(pub.tables), [Edge(i, k.child, k.parent, k) for i, k in enumerate(pub.keys) if k.child in pub.tables and k.parent in pub.tables])

    @classmethod
    def from_pairs(cls, pairs: list[tuple[str, str]]) -> SchemaGraph:
        return cls({n for p in pairs for n in p}, [Edge(i, *p) for i, p in enumerate(pairs)])

    def within(self, nodes: set[str]) -> SchemaGraph:
        return SchemaGraph(set(nodes), [e for e in self.edges if e.a in nodes and e.b in nodes])


def colours(places: dict[str, set[str]], keywords: list[str]) -> dict[str, int]:
    """Table -> bit mask of the keywords it holds; places: keyword -> tables."""
    out: dict[str, int] = {}
    for i, k in enumerate(keywords):
        for t in places.get(k, ()):
            out[t] = out.get(t, 0) | 1 << i
    return out


def blocks(graph: SchemaGraph) -> list[set[str]]:
    """Biconnected components, as node sets; an edge on no cycle is a block of its own."""
    order: dict[str, int] = {}
    low: dict[str, int] = {}
    out: list[set[str]] = []
    for root in sorted(graph.nodes):
        if root in order:
            continue
        order[root] = low[root] = len(order)
        stack: list[tuple[str, int | None, Iterator[Edge]]] = [(root, None, iter(graph.around[root]))]
        path: list[Edge] = []
        while stack:
            node, via, rest = stack[-1]
            e = next(rest, None)
            if e is None:
                stack.pop()
                if stack:
                    above = stack[-1][0]
                    low[above] = min(low[above], low[node])
                    if low[node] >= order[above]:
                        block: set[str] = set()
                        while True:
                            x = path.pop()
                            block |= {x.a, x.b}
                            if x.id == via:
                                break
                        out.append(block)
                continue
            if e.id == via:
                continue
            to = e.other(node)
            if to not in order:
                order[to] = low[to] = len(order)
                path.append(e)
                stack.append((to, e.id, iter(graph.around[to])))
            elif order[to] < order[node]:
                path.append(e)
                low[node] = min(low[node], order[to])
    return out


def prune(graph: SchemaGraph, matched: set[str]) -> SchemaGraph:
    """Without what no qualifying tree can use: unmatched leaves, then blocks that hang on one node and match nowhere else."""
    while True:
        nodes = set(graph.nodes)
        todo = deque(n for n in sorted(nodes) if n not in matched and len(graph.around[n]) <= 1)
        gone: set[str] = set()
        while todo:
            n = todo.popleft()
            if n in gone:
                continue
            gone.add(n)
            for e in graph.around[n]:
                m = e.other(n)
                if m not in gone and m not in matched and sum(x.other(m) not in gone for x in graph.around[m]) <= 1:
                    todo.append(m)
        graph = graph.within(nodes - gone)
        found = blocks(graph)
        cut = {n for n in graph.nodes if sum(n in b for b in found) > 1}
        loose = [b for b in found if len(b & cut) <= 1 and not (b - cut) & matched and (b & cut or not b & matched)]
        drop = set().union(*(b - cut for b in loose)) if loose else set()
        if not drop:
            return graph
        graph = graph.within(graph.nodes - drop)


def seeds(masks: dict[str, int], n_keywords: int) -> list[str]:
    """Tables of the keyword that the fewest tables hold; every qualifying tree holds one of them."""
    per = [[t for t in sorted(masks) if masks[t] >> i & 1] for i in range(n_keywords)]
    return min(per, key=len) if per else []


@dataclass
class Counters:
    states: int = 0
    trees: int = 0


def qualifies(tree: JoinTree, masks: dict[str, int], full: int, cover: str) -> bool:
    """All leaves are matched, and the tree's tables (cover="leaves": its leaves) hold all keywords together."""
    leaves = tree.leaves
    if any(not masks.get(n) for n in leaves):
        return False
    got = 0
    for n in leaves if cover == "leaves" else tree.nodes:
        got |= masks.get(n, 0)
    return got == full


def reducible(tree: JoinTree, masks: dict[str, int], full: int) -> bool:
    """Whether a leaf can go without losing a keyword."""
    if len(tree.nodes) == 1:
        return False
    for leaf in tree.leaves:
        got = 0
        for n in tree.nodes - {leaf}:
            got |= masks.get(n, 0)
        if got == full:
            return True
    return False


def enumerate_trees(graph: SchemaGraph, masks: dict[str, int], n_keywords: int, cover: str = "nodes", minimal: bool = False, max_joins: int | None = None, pruned: bool = True, all_seeds: bool = False, counters: Counters | None = None) -> Iterator[JoinTree]:
    """Qualifying join trees in order of size, each once.

    States grow by one edge to a new node, so cycles need no care; edges tried before at a state stay out of its later
    branches, and a branch that began at a seed never meets an earlier seed. pruned=False and all_seeds=True are the
    baseline without either rule."""
    full = (1 << n_keywords) - 1
    counters = counters or Counters()
    masks = {t: m for t, m in masks.items() if t in graph.nodes}
    got = 0
    for m in masks.values():
        got |= m
    if not n_keywords or got != full:
        return
    if pruned:
        graph = prune(graph, set(masks))
    start = sorted(graph.nodes) if all_seeds else [s for s in seeds(masks, n_keywords) if s in graph.nodes]
    queue = deque((JoinTree(frozenset([s]), frozenset()), frozenset(), frozenset(start[:i])) for i, s in enumerate(start))
    while queue:
        tree, excluded, barred = queue.popleft()
        counters.states += 1
        good = qualifies(tree, masks, full, cover)
        if good and not (minimal and reducible(tree, masks, full)):
            counters.trees += 1
            yield tree
        if good and minimal and cover == "nodes":
            continue
        if max_joins is not None and tree.joins >= max_joins:
            continue
        tried: list[int] = []
        for e in sorted({e for n in tree.nodes for e in graph.around[n]}, key=lambda e: e.id):
            if e.id in excluded or (e.a in tree.nodes) == (e.b in tree.nodes):
                continue
            new = e.b if e.a in tree.nodes else e.a
            if new in barred:
                continue
            queue.append((JoinTree(tree.nodes | {new}, tree.edges | {e}), excluded | frozenset(tried), barred))
            tried.append(e.id)
