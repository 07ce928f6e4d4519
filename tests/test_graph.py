"""Join trees against brute force over all subtrees."""

import itertools
import random

import pytest

from keyloom.plans.graph import Counters, JoinTree, SchemaGraph, blocks, enumerate_trees, prune, qualifies, reducible, seeds


def subtrees(graph):
    out = [JoinTree(frozenset([n]), frozenset()) for n in graph.nodes]
    for k in range(1, len(graph.nodes)):
        for edges in itertools.combinations(graph.edges, k):
            nodes = {n for e in edges for n in (e.a, e.b)}
            if len(nodes) != k + 1:
                continue
            seen, todo = set(), [edges[0].a]
            while todo:
                n = todo.pop()
                if n not in seen:
                    seen.add(n)
                    todo += [e.other(n) for e in edges if n in (e.a, e.b)]
            if seen == nodes:
                out.append(JoinTree(frozenset(nodes), frozenset(edges)))
    return out


def random_case(rng):
    n = rng.randint(2, 7)
    pairs = {(f"T{rng.randrange(i)}", f"T{i}") for i in range(1, n)}
    for _ in range(rng.randint(0, 3)):
        a, b = rng.sample(range(n), 2)
        pairs.add((f"T{min(a, b)}", f"T{max(a, b)}"))
    k = rng.randint(1, 3)
    masks = {f"T{i}": m for i in range(n) if (m := rng.randrange(1 << k) if rng.random() < 0.7 else 0)}
    return SchemaGraph.from_pairs(sorted(pairs)), masks, k


@pytest.mark.parametrize("cover", ["nodes", "leaves"])
@pytest.mark.parametrize("minimal", [False, True])
def test_enumeration_is_brute_force(cover, minimal):
    rng = random.Random(7)
    for _ in range(150):
        graph, masks, k = random_case(rng)
        full = (1 << k) - 1
        want = {(t.nodes, frozenset(e.id for e in t.edges)) for t in subtrees(graph) if qualifies(t, masks, full, cover) and not (minimal and reducible(t, masks, full))}
        got = list(enumerate_trees(graph, masks, k, cover, minimal))
        assert [t.joins for t in got] == sorted(t.joins for t in got)
        keys = [(t.nodes, frozenset(e.id for e in t.edges)) for t in got]
        assert len(keys) == len(set(keys))
        assert set(keys) == want


def test_pruning_keeps_every_tree_and_saves_states():
    rng = random.Random(8)
    for _ in range(100):
        graph, masks, k = random_case(rng)
        with_, without = Counters(), Counters()
        a = {t.signature for t in enumerate_trees(graph, masks, k, counters=with_)}
        b = {t.signature for t in enumerate_trees(graph, masks, k, pruned=False, all_seeds=True, counters=without)}
        assert a == b
        assert with_.states <= without.states


def test_example_graph():
    graph = SchemaGraph.from_pairs([("T1", "T2"), ("T2", "T3"), ("T3", "T4"), ("T3", "T5")])
    masks = {"T2": 7, "T4": 2, "T5": 4}
    assert "T1" not in prune(graph, set(masks)).nodes
    trees = ["+".join(sorted(t.nodes)) for t in enumerate_trees(graph, masks, 3)]
    assert sorted(trees) == ["T2", "T2+T3+T4", "T2+T3+T4+T5", "T2+T3+T5"]
    assert [sorted(t.nodes) for t in enumerate_trees(graph, masks, 3, minimal=True)] == [["T2"]]
    assert seeds(masks, 3) == ["T2"]
    assert not list(enumerate_trees(graph, {"T4": 2, "T5": 4}, 3))


def test_edge_cases():
    graph = SchemaGraph.from_pairs([("A", "B")])
    assert not list(enumerate_trees(graph, {}, 0))
    assert [sorted(t.nodes) for t in enumerate_trees(graph, {"A": 1}, 1)] == [["A"]]
    assert not list(enumerate_trees(graph, {"C": 1}, 1))


def test_blocks():
    graph = SchemaGraph.from_pairs([("a", "b"), ("b", "c"), ("c", "a"), ("c", "d"), ("d", "e"), ("e", "f"), ("f", "d")])
    assert sorted(map(sorted, blocks(graph))) == [["a", "b", "c"], ["c", "d"], ["d", "e", "f"]]
    assert prune(graph, {"a", "b"}).nodes == {"a", "b", "c"}
