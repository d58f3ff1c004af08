"""Cluster hierarchies inside one component: merges to N-ary nodes with leaf ranges and life times."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterable

import numpy as np


def merge_tree(n: int, merges: Iterable[tuple[float, int, int]], lo: float, hi: float) -> tuple[list[int], list[tuple[int, int, float, float]]]:
    """Leaf order and (left, right, birth, death) of the clusters that live somewhere in the knob's range.

    ``merges`` are (height, i, j) over leaves; those at one height make one N-ary node, those from ``hi`` on are not made.
    Births below ``lo`` are moved to it; clusters without a life time go.
    """
    parent = list(range(n))
    top = list(range(n))  # node of each set's root leaf
    children: list[list[int]] = [[] for _ in range(n)]
    height: list[float] = [float("-inf")] * n
    death: list[float] = [hi] * n

    def find(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    todo = sorted(m for m in merges if m[0] < hi)
    at = 0
    while at < len(todo):
        end = at
        while end < len(todo) and todo[end][0] == todo[at][0]:
            end += 1
        h = todo[at][0]
        touched: dict[int, list[int]] = {}
        for _, i, j in todo[at:end]:
            a, b = find(i), find(j)
            if a == b:
                continue
            parts = touched.pop(a, [top[a]]) + touched.pop(b, [top[b]])
            a, b = min(a, b), max(a, b)
            parent[b] = a
            touched[a] = parts
        for root, parts in touched.items():
            node = len(children)
            children.append(parts)
            height.append(h)
            death.append(hi)
            for c in parts:
                death[c] = h
            top[root] = node
        at = end
    least = list(range(n)) + [0] * (len(children) - n)
    for node in range(n, len(children)):
        least[node] = min(least[c] for c in children[node])
        children[node].sort(key=least.__getitem__)
    order: list[int] = []
    span = [(0, 0)] * len(children)
    for root in sorted({top[find(i)] for i in range(n)}, key=least.__getitem__):
        stack = [(root, False)]
        while stack:
            node, done = stack.pop()
            if node < n:
                span[node] = (len(order), len(order))
                order.append(node)
            elif done:
                span[node] = (span[children[node][0]][0], span[children[node][-1]][1])
            else:
                stack.append((node, True))
                stack.extend((c, False) for c in reversed(children[node]))
    out = []
    for node in range(len(children)):
        birth, end_of = max(height[node], lo), min(death[node], hi)
        if birth < end_of:
            out.append((*span[node], birth, end_of))
    return order, sorted(out)


def agglomerate(d: np.ndarray, linkage: str, hi: float) -> list[tuple[float, int, int]]:
    """Merges (height, leaf, leaf) of complete or average linkage; heights never fall. Ties go to the smaller leaves.

    Each row keeps its nearest later row, so a merge looks at one number for each row and renews only rows that it touches.
    """
    d = d.astype(float).copy()
    n = len(d)
    np.fill_diagonal(d, np.inf)
    later = np.where(np.triu(np.ones((n, n), bool), 1), d, np.inf)
    near = later.argmin(axis=1)
    best = later[np.arange(n), near]
    size, out, last = np.ones(n), [], float("-inf")
    for _ in range(n - 1):
        i = int(best.argmin())
        if not best[i] < hi:
            break
        j = int(near[i])
        last = max(last, float(best[i]))
        out.append((last, i, j))
        row = np.maximum(d[i], d[j]) if linkage == "complete" else (size[i] * d[i] + size[j] * d[j]) / (size[i] + size[j])
        row[i] = row[j] = np.inf
        size[i] += size[j]
        d[i], d[:, i], d[j], d[:, j] = row, row, np.inf, np.inf
        later[j], later[:, j], later[i, i + 1 :], later[:i, i] = np.inf, np.inf, row[i + 1 :], row[:i]
        best[j] = np.inf
        closer = np.flatnonzero((row[:i] < best[:i]) | ((row[:i] == best[:i]) & (i < near[:i])))
        near[closer], best[closer] = i, row[closer]
        for k in {i, *np.flatnonzero(((near == i) | (near == j)) & np.isfinite(best)).tolist()}:
            near[k] = later[k].argmin()
            best[k] = later[k, near[k]]
    return out


def shrunk_representatives(x: np.ndarray, reps: int, shrink: float, hi: float) -> list[tuple[float, int, int]]:
    """Merges of clusters by the closest of a few scattered points drawn towards the mean; heights are made monotone."""

    def scattered(rows: list[int]) -> np.ndarray:
        mean = x[rows].mean(axis=0)
        chosen = [max(rows, key=lambda r: (float(np.linalg.norm(x[r] - mean)), -r))]
        while len(chosen) < min(reps, len(rows)):
            chosen.append(max((r for r in rows if r not in chosen), key=lambda r: (min(float(np.linalg.norm(x[r] - x[c])) for c in chosen), -r)))
        return x[chosen] + shrink * (mean - x[chosen])

    # copies merge first, at height 0, and into the first of them
    first: dict[bytes, int] = {}
    rows_of: dict[int, list[int]] = {}
    out: list[tuple[float, int, int]] = []
    for i in range(len(x)):
        at = first.setdefault((x[i] + 0.0).tobytes(), i)
        rows_of.setdefault(at, []).append(i)
        if at != i and hi > 0:
            out.append((0.0, at, i))
    names = sorted(rows_of)
    n = len(names)
    if n < 2:
        return out
    # representatives of each cluster, filled up with its first one; copies alone are one point
    points = np.repeat(x[names][:, None], reps, axis=1)
    apart = np.full((n, n), np.inf)  # above the diagonal
    for i in range(n - 1):
        apart[i, i + 1 :] = np.linalg.norm(x[names[i + 1 :]] - x[names[i]], axis=1)
    last = 0.0 if out else float("-inf")
    for _ in range(n - 1):
        i, j = divmod(int(np.argmin(apart)), n)
        last = max(last, float(apart[i, j]))
        if not last < hi:
            break
        out.append((last, names[i], names[j]))
        rows_of[names[i]] += rows_of.pop(names[j])
        own = scattered(rows_of[names[i]])
        points[i] = own[[*range(len(own)), *[0] * (reps - len(own))]]
        apart[j], apart[:, j] = np.inf, np.inf
        for others, low in ((np.flatnonzero(apart[:i, i] < np.inf), True), (i + 1 + np.flatnonzero(apart[i, i + 1 :] < np.inf), False)):
            for part in (others[k : k + 1024] for k in range(0, len(others), 1024)):
                d = np.linalg.norm(points[part][:, :, None] - points[i][None, None], axis=3).min(axis=(1, 2))
                if low:
                    apart[part, i] = d
                else:
                    apart[i, part] = d
    return out


def min_cut(capacity: np.ndarray, s: int, t: int) -> tuple[float, np.ndarray]:
    """The value of a minimum cut between two nodes of a symmetric matrix of capacities, and the nodes on the side of ``s``.

    Paths of one and two steps are used at once; the rest is augmented breadth first, all ends of a search after another. A flow
    that reaches the weight of one of the two nodes is the greatest one, and that node alone is a side.
    """
    n = len(capacity)
    most = min(capacity[s].sum(), capacity[t].sum())
    tiny = 1e-12 * max(1.0, float(most))
    left = capacity.copy()
    over = np.minimum(capacity[s], capacity[:, t])
    over[[s, t]] = 0.0
    left[s] -= over
    left[:, s] += over
    left[:, t] -= over
    left[t] += over
    flow = float(capacity[s, t] + over.sum())
    left[t, s] += left[s, t]
    left[s, t] = 0.0
    while flow < most - tiny:
        before = np.full(n, -1)
        before[s] = s
        layer = np.array([s])
        ends = layer[:0]
        while len(layer) and not len(ends):
            open_ = left[layer] > tiny
            ends = layer[open_[:, t]]
            found = np.flatnonzero(open_.any(axis=0) & (before < 0))
            before[found] = layer[open_[:, found].argmax(axis=0)]
            layer = found
        if not len(ends):
            return flow, before >= 0
        for u in ends.tolist():
            path, v = [(u, t)], u
            while v != s:
                path.append((int(before[v]), v))
                v = path[-1][0]
            step = min(left[x, y] for x, y in path)
            if step > tiny:
                for x, y in path:
                    left[x, y] -= step
                    left[y, x] += step
                flow += float(step)
    side = np.arange(n) == s
    if capacity[s].sum() > most + tiny:
        side = np.arange(n) != t
    return float(most), side


def cut_merges(n: int, weights: Iterable[tuple[int, int, float]], copies: Iterable[tuple[int, int]] = (), unit: float = 1.0) -> list[tuple[float, int, int]]:
    """Merges along a tree of minimum cuts: a stronger connection joins at a smaller height, 1 / (1 + cut / unit).

    ``copies`` are (first, record): records that weigh ``unit`` to each other and to all others what their first one does, for which alone
    ``weights`` are given. No least cut between other records parts copies, so they make one node; a cut between a copy and another record
    parts them or takes the copy alone, and so a copy joins its node at the weight of its own links.
    """
    first = list(range(n))
    for i, j in copies:
        first[j] = i
    names = sorted(set(first))
    at = {i: k for k, i in enumerate(names)}
    count = np.bincount([at[i] for i in first], minlength=len(names)).astype(float)
    plain = np.zeros((len(names), len(names)))
    for i, j, w in weights:
        plain[at[i], at[j]] += w
        plain[at[j], at[i]] += w
    own = (count - 1) * unit + plain @ count
    capacity = plain * count[:, None] * count[None]

    towards = np.zeros(len(names), np.int64)
    events = [(-own[at[first[i]]], 1, i, i) for i in range(n)]
    for i in range(1, len(names)):
        t = int(towards[i])
        flow, side = min_cut(capacity, i, t)
        events.append((-flow, 0, i, t))
        later = np.arange(len(names)) > i
        towards[later & side & (towards == t)] = i

    # from the strongest connection down: nodes join, records appear in theirs
    parent = list(range(len(names)))
    shown: list[int | None] = [None] * len(names)

    def find(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    out: list[tuple[float, int, int]] = []
    for less, record, i, j in sorted(events):
        a, b = (find(at[first[i]]), None) if record else (find(i), find(j))
        one, two = shown[a], i if record else shown[b]
        if b is not None:
            parent[b] = a
        shown[a] = two if one is None else one
        if one is not None and two is not None:
            out.append((1 / (1 - float(less) / unit), one, two))
    return out


def merged(values: list, policy: str, ids: list):
    """One value for the members of a cluster; nulls don't count."""
    if policy == "count":
        return len(values)
    if policy.startswith("first_by"):
        return values[min(range(len(values)), key=lambda i: ids[i])]
    own = [v for v in values if v is not None]
    if not own:
        return None
    if policy in ("avg", "sum"):
        total = sum(own)
        return total / len(own) if policy == "avg" else total
    if policy == "min":
        return min(own)
    if policy == "max" or policy == "latest":
        return max(own)
    if policy == "longest":
        return min(own, key=lambda v: (-len(v), v))
    if policy == "majority":
        return min(Counter(own).items(), key=lambda kv: (-kv[1], kv[0]))[0]
    if policy in ("median_low", "median_high"):
        return sorted(own)[(len(own) - 1) // 2 if policy == "median_low" else len(own) // 2]
    if policy == "concat_distinct":
        return ",".join(sorted({str(v) for v in own}))
    raise ValueError(f"unknown merge policy {policy}")
