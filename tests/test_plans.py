"""Graph rules, longest paths, trees, schema design on given trees."""

import random
from itertools import permutations

from relshape.plans.attrtree import Tree, build_tree
from relshape.plans.depgraph import ROOT, Graph, exact_longest_paths, longest_paths
from relshape.operators.softfd import Edge
from relshape.plans.entities import pairs, subtrees


def graph(*edges):
    names = sorted({x for a, b, *_ in edges for x in (a, b)})
    return Graph.of(names, [(a, b, s[0] if s else 1.0) for a, b, *s in edges])


def test_rule_one_merges():
    g = graph(("n", "m"), ("m", "n"), ("n", "x"), ("m", "x"), ("r", "n"))
    g.resolve_bidirectional()
    assert ("m", "n") in g.succ and g.succ[("r",)] == {("m", "n"): 1.0}


def test_rule_two_drops_the_edge_of_the_poorer_node():
    g = graph(("a", "b"), ("b", "a"), ("a", "x"), ("a", "y"), ("b", "x"))
    g.resolve_bidirectional()
    assert ("a",) not in g.succ[("b",)] and ("b",) in g.succ[("a",)]
    assert g.log == [("fewer successors", "b", "a")]


def test_rule_three_drops_the_weaker_edge_and_ties_are_seeded():
    g = graph(("a", "b", 0.995), ("b", "a", 0.999), ("a", "x"), ("b", "y"))
    g.resolve_bidirectional()
    assert g.log == [("weaker", "a", "b")]
    logs = []
    for seed in (None, 1, 1, 2, 3):
        g = graph(("a", "b"), ("b", "a"), ("a", "x"), ("b", "y"))
        g.resolve_bidirectional(seed)
        logs.append(g.log)
    assert logs[1] == logs[2] and all(x[0][0] == "tie" for x in logs) and len({str(x) for x in logs}) <= 2


def test_knots_are_broken_at_the_weakest_edge():
    g = graph(("a", "b", 1.0), ("b", "c", 0.991), ("c", "a", 0.995))
    g.resolve_bidirectional()
    g.break_cycles()
    assert g.log == [("cycle", "b", "c")]


def simple_depths(n, edges):
    best = dict.fromkeys(range(n), 1)
    for k in range(2, n + 1):
        for p in permutations(range(n), k):
            if all((a, b) in edges for a, b in zip(p, p[1:])):
                best[p[-1]] = max(best[p[-1]], k)
    return best


def test_longest_paths_equal_brute_force():
    rng = random.Random(7)
    for _ in range(40):
        n = rng.randint(2, 6)
        edges = {(a, b) for a in range(n) for b in range(a + 1, n) if rng.random() < 0.45}
        g = Graph.of([str(i) for i in range(n)], [(str(a), str(b), 1.0) for a, b in edges])
        want = simple_depths(n, edges)
        assert {int(u[0]): d for u, d in longest_paths(g).depth.items()} == want
        assert {int(u[0]): d for u, d in exact_longest_paths(g).depth.items()} == want


def test_exact_paths_in_cycles():
    rng = random.Random(8)
    for _ in range(25):
        n = rng.randint(3, 5)
        edges = {(a, b) for a in range(n) for b in range(n) if a != b and rng.random() < 0.4}
        g = Graph.of([str(i) for i in range(n)], [(str(a), str(b), 1.0) for a, b in edges])
        if len([c for c in g.components() if len(c) > 1]) <= 1 and any(len(c) == n for c in g.components()):
            assert {int(u[0]): d for u, d in exact_longest_paths(g).depth.items()} == simple_depths(n, edges)


def test_ties_take_the_stronger_edge():
    g = graph(("a", "x", 0.992), ("b", "x", 0.999))
    assert longest_paths(g).parent[("x",)] == ("b",)


def chain(*edges):
    return [Edge(a, b, 100, 100, 0, 1.0, 1.0) for a, b in edges]


def test_chain_becomes_a_chain():
    edges = chain(("s", "e"), ("s", "n"), ("s", "i"), ("e", "n"), ("e", "i"), ("i", "n"))
    t = build_tree(["s", "e", "i", "n"], edges)
    assert t.parent == {("s",): ROOT, ("e",): ("s",), ("i",): ("e",), ("n",): ("i",)}
    flat = build_tree(["s", "e", "i", "n"], edges, heuristic="strongest")
    assert flat.height() <= t.height()


JOURNAL_TREE = Tree(
    {
        ("subId",): ROOT, ("title",): ("subId",), ("authEmail",): ("subId",), ("revEmail",): ("subId",), ("authName",): ("authEmail",), ("revName",): ("revEmail",),
        ("authIName", "authINum"): ("authEmail",), ("revIName", "revINum"): ("revEmail",),
    }
)


def test_five_subtrees():
    found = subtrees(JOURNAL_TREE)
    assert len(found) == 5 and len(pairs(found, JOURNAL_TREE)) == 10
    assert len(subtrees(JOURNAL_TREE, "literal")) == 3
    outer = [p for p in pairs(found, JOURNAL_TREE) if p.nested]
    assert all(not (p.attributes_one & p.attributes_two) for p in outer)


def test_tree_text():
    assert "authIName+authINum" in JOURNAL_TREE.text() and '"subId" -> "title"' in JOURNAL_TREE.graphviz()
