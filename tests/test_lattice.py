from itertools import combinations

import pytest

from prefixcube.plans import lattice as L


@pytest.mark.parametrize("d", range(1, 11))
def test_every_group_by_once(d):
    made = [g for nodes in L.forest(d) for node in nodes for g in node.chain()]
    assert sorted(made) == sorted(c for k in range(1, d + 1) for c in combinations(range(d), k))
    assert sum(map(len, L.forest(d))) == L.counts(d)["calls"] and len(made) == L.counts(d)["group_bys"]
    assert [sum(len(n.chain()) for n in nodes) for nodes in L.forest(d)] == [2 ** (d - j - 1) for j in range(d)]


def test_calls_of_five_dims():
    names = ["".join("ABCDE"[i] for i in n.kept) + "/" + "".join("ABCDE"[i] for i in n.kept[: n.fixed]) for nodes in L.forest(5) for n in nodes]
    assert sorted(names) == sorted("ABCDE/ ABCE/ABC ABDE/AB ABE/AB ACDE/A ACE/AC ADE/A AE/A BCDE/ BCE/BC BDE/B BE/B CDE/ CE/C DE/ E/".split(" "))


@pytest.mark.parametrize("d", range(2, 9))
def test_refined_roots_cover_a_tree(d):
    want = sorted(g for n in L.walk(L.root(0, d)) for g in n.chain())
    made = [(0,)] + [g for k in range(1, d) for n in L.walk(L.Node((0, *range(k, d)), 1, 1)) for g in n.chain()]
    assert sorted(made) == want


@pytest.mark.parametrize("d", range(1, 9))
def test_chains_and_subtrees_cover(d):
    cover = [tuple(sorted(g)) for c in L.chains(d) for g in c]
    every = sorted(c for k in range(1, d + 1) for c in combinations(range(d), k))
    assert sorted(cover) == every and len(L.chains(d)) == L.counts(d)["min_chains"]
    for tasks in (1, 3, 8):
        made = [(*p, *s) for p, free in L.subtrees(d, tasks) for k in range(d - free + 1) for s in combinations(range(free, d), k) if (*p, *s)]
        assert sorted(made) == every


def test_masks():
    assert L.mask_of((1, 2, 3, 4), 5) == 16 and L.kept_of(16, 5) == (1, 2, 3, 4)
    assert L.explain_tree(tuple("abc")).count("\n") == 6
