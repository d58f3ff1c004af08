"""Linkage by minimum cuts: the least cuts of all pairs, classes of copies as one node."""

import itertools
import random

import numpy as np
import pytest

from repairspace.knob import Knob
from repairspace.operators import linkage as L
from repairspace.operators.tree import cut_merges, merge_tree

TOP = 500


def _clusters(n, merges):
    order, nodes = merge_tree(n, [(h * TOP, a, b) for h, a, b in merges], 0, TOP)
    return sorted((tuple(sorted(order[left : right + 1])), round(lo, 9), round(hi, 9)) for left, right, lo, hi in nodes)


def _by_all_cuts(n, weights):
    """Heights of all pairs from all divisions of the records."""
    least = {}
    for inside in range(1, 2 ** (n - 1)):
        cut = sum(w for i, j, w in weights if (inside >> i & 1) != (inside >> j & 1))
        for i, j in itertools.combinations(range(n), 2):
            if (inside >> i & 1) != (inside >> j & 1):
                least[i, j] = min(least.get((i, j), cut), cut)
    return [(1 / (1 + w / TOP), i, j) for (i, j), w in least.items() if w > 0]


def _graph(rng):
    """Classes of copies in any order, distances between some of them, and the links of all records."""
    names = [i for i in range(rng.randrange(2, 6)) for _ in range(rng.choice([1, 1, 2, 3]))][:9]
    rng.shuffle(names)
    members = {c: [i for i, x in enumerate(names) if x == c] for c in set(names)}
    dist = {(a, b): rng.randrange(TOP) for a, b in itertools.combinations(sorted(members), 2) if rng.random() < 0.7}
    links = [(i, j, 0) for own in members.values() for i, j in itertools.combinations(own, 2)]
    links += [(i, j, d) for (a, b), d in dist.items() for i in members[a] for j in members[b]]
    between = [(members[a][0], members[b][0], d) for (a, b), d in dist.items()]
    return len(names), links, between, [(own[0], i) for own in members.values() for i in own[1:]]


@pytest.mark.parametrize("seed", range(25))
def test_cuts_with_and_without_classes_against_all_divisions(seed):
    n, links, between, copies = _graph(random.Random(seed))
    want = _clusters(n, _by_all_cuts(n, [(i, j, TOP - d) for i, j, d in links]))
    assert _clusters(n, cut_merges(n, [(i, j, TOP - d) for i, j, d in links], unit=TOP)) == want
    assert _clusters(n, cut_merges(n, [(i, j, TOP - d) for i, j, d in between], copies, TOP)) == want


def test_cuts_of_many_copies():
    """Two near texts with 3,000 copies each: each copy hangs by its own links, all at once."""
    n, k = 6000, 3000
    merges = cut_merges(n, [(0, k, 400)], [(0, i) for i in range(1, k)] + [(k, i) for i in range(k + 1, n)], TOP)
    assert len(merges) == n - 1 and {h for h, _, _ in merges} == {1 / (1 + (k - 1) + k * 400 / TOP)}


def test_cuts_of_sparse_and_dense_parts():
    """Two dense groups that one weak link holds together: flows over longer paths are found."""
    rng = np.random.default_rng(5)
    links = [(g + i, g + j, int(rng.integers(1, 499))) for g in (0, 40) for i in range(40) for j in range(i)]
    merges = cut_merges(80, [*links, (3, 77, 2)], unit=TOP)
    assert len(merges) == 79 and max(h for h, _, _ in merges) == 1 / (1 + 2 / TOP)


def test_table_by_classes_equals_the_one_by_pairs(spark):
    n, links, between, copies = _graph(random.Random(8))
    assert copies and between
    rows = spark.createDataFrame([(i,) for i in range(n + 1)], "id long")
    edges = lambda x: spark.createDataFrame(x, "a long, b long, dist long")
    classes = spark.createDataFrame([*copies, *{(a, a) for a, _ in copies}], "rep long, id long")
    want, got = (
        sorted((r["members"], round(r["p_lo"], 9), round(r["p_hi"], 9)) for r in L.build_linkage(rows, edges(x), id_col="id", knob=Knob("t", 0, TOP), linkage="cut", classes=c).df.collect())
        for x, c in ((links, None), (between, classes))
    )
    assert got == want and len(got) > n
    with pytest.raises(ValueError):
        L.build_linkage(rows, edges(between), id_col="id", knob=Knob("t", 0, TOP), linkage="complete", classes=classes)
