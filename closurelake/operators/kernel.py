"""Closure of one diagonal block inside a task.

Nodes are numbered in key order. ``close_bits`` visits them column by column, as the second precedence rule demands: when
column k is visited, every row that has k takes over row k. ``close_bits_by_rows`` takes two passes over the rows,
``close_components`` merges cycles first, and values keep a matrix.
"""

from __future__ import annotations

import numpy as np

from closurelake.algebra import Algebra


def close_bits(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Closure of arcs over nodes 0..n-1, by columns over packed rows."""
    m = np.zeros((n, -(-n // 8)), np.uint8)
    np.bitwise_or.at(m, (src, dst // 8), (128 >> (dst % 8)).astype(np.uint8))
    for k in range(n):
        if m[k].any():
            has = np.flatnonzero(m[:, k // 8] & (128 >> (k % 8)))
            if len(has):
                m[has] |= m[k]
    return np.nonzero(np.unpackbits(m, axis=1, count=n))


def close_bits_by_rows(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same by rows in two passes: first the nodes below the diagonal, then those above it."""
    m = np.zeros((n, n), np.bool_)
    m[src, dst] = True
    for low in (True, False):
        for i in range(n):
            k = -1 if low else i
            while True:  # the row grows while it is scanned
                ahead = np.flatnonzero(m[i, k + 1 : i if low else n])
                if not len(ahead):
                    break
                k += 1 + int(ahead[0])
                m[i] |= m[k]
    return np.nonzero(m)


def strong_labels(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, list[int]]:
    """The least node of each node's strong component, and the components' least nodes, those that are reached first.

    One depth-first search with an explicit stack.
    """
    order = np.argsort(src, kind="stable")
    to, first = dst[order].tolist(), np.searchsorted(src[order], np.arange(n + 1)).tolist()
    seen, low, label = [-1] * n, [0] * n, [-1] * n
    open_: list[int] = []
    found: list[int] = []
    clock = 0
    for root in range(n):
        if seen[root] >= 0:
            continue
        seen[root] = low[root] = clock
        clock += 1
        open_.append(root)
        path = [(root, first[root])]
        while path:
            i, at = path.pop()
            if at < first[i + 1]:
                path.append((i, at + 1))
                j = to[at]
                if seen[j] < 0:
                    seen[j] = low[j] = clock
                    clock += 1
                    open_.append(j)
                    path.append((j, first[j]))
                elif label[j] < 0:
                    low[i] = min(low[i], seen[j])
                continue
            if low[i] == seen[i]:
                cut = len(open_) - 1
                while open_[cut] != i:
                    cut -= 1
                least = min(open_[cut:])
                for j in open_[cut:]:
                    label[j] = least
                del open_[cut:]
                found.append(least)
            if path:
                p = path[-1][0]
                low[p] = min(low[p], low[i])
    return np.array(label, np.int64), found


def giant_component(n: int, src: np.ndarray, dst: np.ndarray, levels: int = 64) -> np.ndarray:
    """The strong component of a node of large degree, as a mask; all False if it is not found within ``levels`` steps."""
    none = np.zeros(n, np.bool_)
    degree = np.minimum(np.bincount(src, minlength=n), np.bincount(dst, minlength=n))
    if not len(src) or not degree.max():
        return none
    sides = []
    for a, b in ((src, dst), (dst, src)):
        order = np.argsort(a, kind="stable")
        to, first = b[order], np.searchsorted(a[order], np.arange(n + 1))
        seen, front = none.copy(), np.array([int(degree.argmax())])
        seen[front] = True
        for _ in range(levels):
            size = first[front + 1] - first[front]
            at = np.repeat(first[front] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
            front = distinct(to[at])
            front = front[~seen[front]]
            seen[front] = True
            if not len(front):
                break
        else:
            return none
        sides.append(seen)
    return sides[0] & sides[1]


def strong_nodes(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, least node of its component) of the nodes in strong components of two and more.

    What arcs both ways connect is merged first; then the rest is searched.
    """
    label, src, dst = merged_both_ways(n, src, dst)
    nodes, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
    a, b = _searched(len(nodes), ends[: len(src)], ends[len(src) :])
    rest = np.arange(n)
    rest[nodes[a]] = nodes[b]
    label = rest[label]
    several = np.flatnonzero(np.bincount(label, minlength=n)[label] > 1)
    return several, label[several]


def distinct(values: np.ndarray) -> np.ndarray:
    """The values once each, in order; by a sort, where ``np.unique`` takes a table of hashes that is many times slower."""
    values = np.sort(values)
    return values[np.concatenate([[True], values[1:] != values[:-1]])] if len(values) else values


def merged_both_ways(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The least node of what arcs both ways connect, for each node, and the arcs between those; whole arrays at a time.

    It ends where few arcs have their opposite, so a strong component may still be in several parts. Loops go with the
    first merge.
    """
    label = np.arange(n)
    while True:
        arcs, opposite = distinct(src * n + dst), dst * n + src
        both = (arcs[np.minimum(np.searchsorted(arcs, opposite), len(arcs) - 1)] == opposite) & (src != dst) if len(arcs) else np.zeros(0, np.bool_)
        if np.count_nonzero(both) * 10 <= len(src):  # few: a search is cheaper than another round
            return label, src, dst
        least = weak_labels(n, src[both], dst[both])
        label = least[label]
        arcs = distinct(least[src] * n + least[dst])
        src, dst = arcs // n, arcs % n
        src, dst = src[src != dst], dst[src != dst]


def fewer_arcs(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Arcs with the same closure and the same nodes, no more than there were: what arcs both ways connect becomes a chain both ways."""
    arcs = distinct(src * n + dst)
    src, dst = arcs // n, arcs % n
    label, a, b = merged_both_ways(n, src, dst)
    size = np.bincount(label, minlength=n)
    several = np.flatnonzero(size[label] > 1)
    if not len(several):
        return src, dst
    loops = src[(src == dst) & (size[label[src]] == 1)]
    order = several[np.argsort(label[several], kind="stable")]
    own = label[order[1:]] == label[order[:-1]]
    low, high = order[:-1][own], order[1:][own]
    return np.concatenate([a, low, high, loops]), np.concatenate([b, high, low, loops])


def _searched(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same by a search."""
    label, left = np.arange(n), np.ones(n, np.bool_)
    giant = giant_component(n, src, dst)
    if giant.sum() > 1:
        label[giant], left[giant] = int(np.flatnonzero(giant)[0]), False
    while True:  # a node without arcs in or out is in no cycle
        keep = left[src] & left[dst] & (src != dst)
        src, dst = src[keep], dst[keep]
        live = (np.bincount(src, minlength=n) > 0) & (np.bincount(dst, minlength=n) > 0)
        gone = np.count_nonzero(left) - np.count_nonzero(left & live)
        left &= live
        if gone * 50 <= n:  # few go: the search is cheaper than another round
            break
    keep = left[src] & left[dst]
    nodes = np.flatnonzero(left)
    if len(nodes):
        place = np.zeros(n, np.int64)
        place[nodes] = np.arange(len(nodes))
        own, _ = strong_labels(len(nodes), place[src[keep]], place[dst[keep]])
        label[nodes] = nodes[own]
    several = np.flatnonzero(np.bincount(label, minlength=n)[label] > 1)
    return several, label[several]


def weak_labels(n: int, src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """The least node of each node's weak component: trees are hooked to the least one they meet, then made flat."""
    label = np.arange(n)
    while True:
        a, b = label[src], label[dst]
        if (a == b).all():
            return label
        least = np.minimum(a, b)
        np.minimum.at(label, a, least)
        np.minimum.at(label, b, least)
        while not (label == label[label]).all():
            label = label[label]


def close_components(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Closure of the quotient by strong components (each named by its least node), and every node's component.

    A component comes after all that it reaches, so one union a quotient arc closes it.
    """
    label, found = strong_labels(n, src, dst)
    place = np.zeros(n, np.int64)
    place[found] = np.arange(len(found))
    a, b = place[label[src]], place[label[dst]]
    arcs = distinct(a * max(1, len(found)) + b)
    a, b = arcs // max(1, len(found)), arcs % max(1, len(found))
    m = np.zeros((len(found), -(-len(found) // 8)), np.uint8)
    for i, j in zip(a.tolist(), b.tolist(), strict=True):
        m[i, j >> 3] |= 128 >> (j & 7)
        if i != j:
            m[i] |= m[j]
    i, j = np.nonzero(np.unpackbits(m, axis=1, count=len(found))) if len(found) else (np.zeros(0, np.int64),) * 2
    names = np.array(found, np.int64)
    return names[i], names[j], label


def close_values(n: int, src: np.ndarray, dst: np.ndarray, val: np.ndarray, algebra: Algebra) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Closure with path values of the type of ``val``; also the node where the two halves of each path meet (-1: an arc)."""
    m, via, there = np.zeros((n, n), val.dtype), np.full((n, n), -1), np.zeros((n, n), np.bool_)
    if val.dtype == object:
        m[:] = 0
    for i, j, v in zip(src.tolist(), dst.tolist(), val, strict=True):
        if not there[i, j] or algebra.better(v, m[i, j]):
            m[i, j], there[i, j] = v, True
    for k in range(n):
        has, to = np.flatnonzero(there[:, k]), np.flatnonzero(there[k])
        if not len(has) or not len(to):
            continue
        a, b = m[has, k], m[k, to]
        if val.dtype.kind == "i":
            _fits(a, b, algebra.join)
        new = algebra.along_np(a[:, None], b[None, :])
        at = np.ix_(has, to)
        won = ~there[at] | algebra.better(new, m[at]).astype(np.bool_)
        m[at], there[at] = np.where(won, new, m[at]), True
        via[at] = np.where(won, k, via[at])
        if algebra.acyclic_only and there[k, k]:
            raise ValueError(f"the {algebra.name} algebra needs an acyclic relation")
        if algebra.keep == "min" and algebra.join == "+" and there[k, k] and m[k, k] < 0:
            raise ValueError("negative cycle")
    i, j = np.nonzero(there)
    return i, j, m[i, j], via[i, j]


def _fits(a: np.ndarray, b: np.ndarray, join: str) -> None:
    """Integers beyond 64 bits are an error, as they are in Spark's own arithmetic."""
    ends = [(int(x), int(y)) for x in (a.min(), a.max()) for y in (b.min(), b.max())]
    if join != "min" and any(abs(x + y if join == "+" else x * y) >= 1 << 63 for x, y in ends):
        raise OverflowError("a path value is beyond 64 bits")
