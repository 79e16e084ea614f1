"""An R-tree over count vectors, searched for pairs of sets that can reach a Jaccard threshold.

The elements of a set are hashed into groups; the counts by group are its point, with the more groups the larger the set
(``groups_for``), so that unrelated sets of any size lie apart. A node keeps both corners of its rectangle and
the smallest and largest size in it. For two nodes the sum of the smaller upper corners bounds every overlap between
them, and the gaps between the rectangles bound every distance from below; for two points the first bound is the
sum of the smaller counts. Sets within the threshold differ in size by a quarter at most, so their numbers of groups are
equal or one doubling apart: every number of groups has a tree, in which the points of the next one are folded.
"""

from __future__ import annotations

import numpy as np

NUM, DEN = 4, 5  # threshold 0.8
FOLD = 32  # coordinates looked at when a tree is packed


def groups_for(n: int) -> int:
    """Groups of a set of ``n`` elements, a power of two: about half its size, an eighth for large sets."""
    want = n // 2 if n <= 1024 else max(512, n // 8)
    return max(16, 1 << max(0, want - 1).bit_length())


def count_vector(s: np.ndarray, groups: int) -> np.ndarray:
    return np.bincount((s >> np.uint64(20)).astype(np.int64) & (groups - 1), minlength=groups)


def reaches(overlap, total):
    """Does an overlap reach the threshold, given the sum of the two sizes?"""
    return (NUM + DEN) * overlap >= NUM * total


def sizes_match(a, b):
    return (DEN * a >= NUM * b) & (DEN * b >= NUM * a)


class CountTree:
    """Packed from the top: rows are halved at the median of the coordinate that spreads most (a folded count or the
    size), so that similar points share leaves."""

    def __init__(self, points: np.ndarray, n: np.ndarray, leaf: int = 8, fan: int = 4):
        self.leaf, self.fan, self.visited = leaf, fan, 0
        m, groups = points.shape
        fold = min(FOLD, groups)
        keys = np.c_[points.reshape(m, -1, fold).sum(1), n]
        order, todo = np.arange(m), [(0, m)]
        while todo:
            a, b = todo.pop()
            if b - a > leaf:
                part = keys[order[a:b]]
                order[a:b] = order[a:b][np.argsort(part[:, part.var(0).argmax()], kind="stable")]
                half = a + leaf * (-(-(b - a) // leaf) // 2)
                todo += [(a, half), (half, b)]
        self.order = order
        # by level, points first: upper corner, lower corner, smallest and largest size, first point of each node
        self.levels = [(points[order], points[order], n[order], n[order], np.arange(m))]
        while len(self.levels[-1][0]) > 1:
            top, low, small, large, first = self.levels[-1]
            at = np.arange(0, len(top), leaf if len(self.levels) == 1 else fan)
            self.levels.append((np.maximum.reduceat(top, at), np.minimum.reduceat(low, at), np.minimum.reduceat(small, at), np.maximum.reduceat(large, at), first[at]))
        self.step = max(256, (1 << 21) // groups)

    def _may(self, depth: int, a: np.ndarray, b: np.ndarray, labels: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """The node pairs that can hold a pair looked for, and their bounds."""
        top, low, small, large, first = self.levels[depth]
        ok = (DEN * large[a] >= NUM * small[b]) & (DEN * large[b] >= NUM * small[a])
        for label in labels:  # pairs within one component are not looked for
            mine = label[self.order]
            least, most = np.minimum.reduceat(mine, first), np.maximum.reduceat(mine, first)
            ok &= (least[a] != most[a]) | (least[b] != most[b]) | (least[a] != least[b])
        ok = np.flatnonzero(ok)
        x, y = a[ok], b[ok]
        self.visited += len(x)
        bound = np.minimum(top[x], top[y]).sum(1, dtype=np.int64)
        good = reaches(bound, small[x] + small[y])
        if depth:
            gap = np.maximum(np.maximum(low[x], low[y]) - np.minimum(top[x], top[y]), 0).sum(1, dtype=np.int64)
            good &= (NUM + DEN) * gap <= (DEN - NUM) * (large[x] + large[y])
        return ok[good], bound[good]

    def pairs(self, labels: list[np.ndarray]):
        """Chunks (i, j) of row pairs that can reach the threshold, best bound first, near ones before far ones. ``labels``:
        arrays by row; pairs with an equal label are left out. They may be changed between chunks."""
        zero = np.zeros(1, np.int64)
        todo = [(len(self.levels) - 1, zero, zero)]
        while todo:
            depth, a, b = todo.pop()
            ok, bound = self._may(depth, a, b, labels)
            a, b = a[ok], b[ok]
            if not len(a):
                continue
            if not depth:
                best = np.argsort(-bound, kind="stable")
                yield self.order[a[best]], self.order[b[best]]
                continue
            width, below = self.leaf if depth == 1 else self.fan, len(self.levels[depth - 1][0])
            inner = np.arange(width)
            x = (a[:, None, None] * width + inner[:, None] + 0 * inner).ravel()
            y = (b[:, None, None] * width + inner + 0 * inner[:, None]).ravel()
            keep = (x < below) & (y < below) & ((x < y) if depth == 1 else (x <= y))
            x, y = x[keep], y[keep]
            far = np.argsort(x - y, kind="stable")
            for s in range(0, len(far), self.step):
                todo.append((depth - 1, x[far[s : s + self.step]], y[far[s : s + self.step]]))


def candidate_pairs(n: np.ndarray, vectors: list[np.ndarray], labels: list[np.ndarray], leaf: int = 8):
    """Chunks (i, j) of the pairs of sets whose count vectors can reach the threshold, over the trees of all numbers of groups."""
    size = np.array([len(v) for v in vectors])
    for groups in np.unique(size).tolist():
        rows = np.flatnonzero((size == groups) | (size == 2 * groups))
        if len(rows) < 2:
            continue
        points = np.stack([vectors[k].reshape(-1, groups).sum(0, dtype=np.int64) for k in rows.tolist()])
        points = points.astype(np.int16 if points.max() < 1 << 15 else np.int32)
        if len(rows) <= leaf:
            i, j = np.triu_indices(len(rows), 1)
            ok = sizes_match(n[rows[i]], n[rows[j]])
            for label in labels:
                ok &= label[rows[i]] != label[rows[j]]
            i, j = i[ok], j[ok]
            bound = np.minimum(points[i], points[j]).sum(1, dtype=np.int64)
            ok = reaches(bound, n[rows[i]] + n[rows[j]])
            found = [(rows[i[ok]], rows[j[ok]])]
        else:
            tree = CountTree(points, n[rows], leaf)
            found = ((rows[i], rows[j]) for i, j in tree.pairs(_Rows(labels, rows)))
        for i, j in found:
            own = np.minimum(size[i], size[j]) == groups  # others belong to the next tree
            if own.any():
                yield i[own], j[own]


class _Rows:
    """Labels of chosen rows, read anew each time they are asked for."""

    def __init__(self, labels: list[np.ndarray], rows: np.ndarray):
        self.labels, self.rows = labels, rows

    def __iter__(self):
        return (label[self.rows] for label in self.labels)


def joined(label: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
    """Joins up the components of a label array (smallest row of each) along the pairs (i, j), in place."""
    while True:
        a, b = label[i], label[j]
        if (a == b).all():
            return
        up = np.arange(len(label))
        np.minimum.at(up, np.maximum(a, b), np.minimum(a, b))
        while ((nxt := up[up]) != up).any():
            up = nxt
        label[:] = up[label]


def candidate_groups(n: np.ndarray, vectors: list[np.ndarray], component: np.ndarray) -> np.ndarray:
    """A label for each set: sets that candidate pairs of different components connect share one, the smallest row among them."""
    group = np.arange(len(n))
    for i, j in candidate_pairs(n, vectors, [component, group]):
        joined(group, i, j)
    return group


def overlap(a: np.ndarray, b: np.ndarray) -> int:
    """Common elements of two sorted sets."""
    if len(a) > len(b):
        a, b = b, a
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    return int((b[at] == a).sum())


def joining_links(n: np.ndarray, vectors: list[np.ndarray], sets: list[np.ndarray], component: np.ndarray, batch: int = 64) -> tuple[list[tuple[int, int]], np.ndarray]:
    """(links that join up the sets, one fewer than rows at most; label of each row afterwards). Candidates are verified on the
    sets; pairs already connected, by ``component`` or by links found before, need no look."""
    _, first, which = np.unique(component, return_index=True, return_inverse=True)
    label, out = first[which], []
    for i, j in candidate_pairs(n, vectors, [label]):
        for s in range(0, len(i), batch):
            x, y = i[s : s + batch], j[s : s + batch]
            apart = label[x] != label[y]
            for p, q in zip(x[apart].tolist(), y[apart].tolist()):
                a, b = label[p], label[q]
                if a != b and reaches(overlap(sets[p], sets[q]), int(n[p] + n[q])):
                    label[label == max(a, b)] = min(a, b)
                    out.append((p, q))
    return out, label
