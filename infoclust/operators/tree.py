"""Phase 1 kernel: a height-balanced tree of summaries with at most B entries in a node, within one task.

A summary goes down to the entry that loses least, level by level. In the leaf it is absorbed, or placed in a free slot,
or splits the leaf by the farthest pair, or, where the node budget is spent, the cheaper of two merges makes room.
"""

from __future__ import annotations

import numpy as np

from .summary import h


class Node:
    __slots__ = ("m", "w", "n", "children", "label", "d", "stale", "floor")

    def __init__(self, b: int, columns: int, leaf: bool):
        self.m, self.w, self.n = np.zeros((b + 1, columns)), np.zeros(b + 1), 0
        self.label = np.full(b + 1, -1)  # of leaf entries: names that outlive moves and merges
        self.d: np.ndarray | None = None  # losses of pairs, but for stale rows
        self.stale: set[int] = set()
        self.floor = -np.inf  # no pair of entries loses less
        self.children: list[Node] | None = None if leaf else []


class SummaryTree:
    """tau: absorb while a merge loses at most this (loss-bounded). nodes: node budget (space-bounded; tau then is 0)."""

    def __init__(self, branching: int = 4, tau: float = 0.0, nodes: int | None = None):
        if branching < 2:
            raise ValueError("a node needs two entries at least")
        self.b, self.tau, self.budget = branching, tau, nodes
        self.index: dict[int, int] = {}
        self.columns = 64
        self.root = Node(branching, self.columns, True)
        self.stats = {"nodes": 1, "height": 1, "splits": 0, "distances": 0, "absorbed": 0, "fused": 0, "inserted": 0, "mass": 0.0, "max_loss": 0.0}
        self.became: list[int] = []  # the label that each label was merged into, or itself

    # --- values ---

    def places(self, vids) -> np.ndarray:
        for v in vids:
            if v not in self.index:
                self.index[v] = len(self.index)
        while len(self.index) > self.columns:
            self.columns *= 2
        return np.fromiter((self.index[v] for v in vids), np.int64, len(vids))

    def widened(self, node: Node) -> np.ndarray:
        if node.m.shape[1] < self.columns:
            node.m = np.pad(node.m, ((0, 0), (0, self.columns - node.m.shape[1])))
        return node.m

    def losses(self, node: Node, at: np.ndarray, mass: np.ndarray, w: float) -> np.ndarray:
        part, own = self.widened(node)[: node.n, at], node.w[: node.n]
        self.stats["distances"] += node.n
        shared = np.where(part > 0, h(part + mass) - h(part) - h(mass), 0.0).sum(1)
        return h(own + w) - h(own) - h(np.float64(w)) - shared

    def pairs(self, node: Node) -> np.ndarray:
        """Losses of all pairs of a node's entries; infinite on the diagonal. Only rows that changed are computed anew."""
        m, w, n = self.widened(node)[: node.n], node.w[: node.n], node.n
        if node.d is None or len(node.d) != n:
            node.d, node.stale = np.full((n, n), np.inf), set(range(n))
        for i in node.stale:
            own = np.flatnonzero(m[i])
            part = m[:, own]
            shared = np.where(part > 0, h(part + m[i, own]) - h(part) - h(m[i, own]), 0.0).sum(1)
            row = h(w + w[i]) - h(w) - h(w[i]) - shared
            row[i] = np.inf
            node.d[i], node.d[:, i] = row, row
        self.stats["distances"] += len(node.stale) * (n - 1)
        node.stale = set()
        return node.d

    # --- insertion ---

    def insert(self, vids, mass, w: float) -> int:
        """The label of the leaf entry that took the summary."""
        at, mass = self.places(vids), np.asarray(mass, float)
        path, node = [], self.root
        while node.children is not None:
            k = int(self.losses(node, at, mass, w).argmin())
            path.append((node, k))
            node = node.children[k]
        return self.at_leaf(node, path, at, mass, w)

    def add(self, node: Node, k: int, at: np.ndarray, mass: np.ndarray, w: float, lost: float = np.inf) -> None:
        """lost: what entry k loses by it. A merge with another entry then loses less than before by at most as much, since
        all three together lose the same in any order; so `floor` stays a bound (1e-6 is for rounding)."""
        self.widened(node)[k, at] += mass
        node.w[k] += w
        node.stale.add(k)
        node.floor -= max(lost, 0.0) + 1e-6

    def fresh(self) -> int:
        self.became.append(len(self.became))
        return len(self.became) - 1

    def spent(self) -> bool:
        """Whether no split can be afforded any more."""
        return self.budget is not None and self.stats["nodes"] + 1 > self.budget

    def at_leaf(self, leaf: Node, path: list, at: np.ndarray, mass: np.ndarray, w: float) -> int:
        split = False
        self.stats["inserted"] += 1
        self.stats["mass"] += w
        slack = 1e-9 * max(1.0, self.tau)
        cost = self.losses(leaf, at, mass, w)
        k = int(cost.argmin()) if leaf.n else -1
        if leaf.n and cost[k] <= self.tau + slack:
            self.add(leaf, k, at, mass, w, cost[k])
            label = int(leaf.label[k])
            self.stats["absorbed"] += 1
            self.stats["max_loss"] = max(self.stats["max_loss"], float(cost[k]))
        elif leaf.n < self.b or self.affords(path):
            self.add(leaf, leaf.n, at, mass, w)
            leaf.label[leaf.n] = label = self.fresh()
            leaf.n += 1
            split = leaf.n > self.b
        else:
            if cost[k] > leaf.floor:  # pairs are costly: they are looked at only where the bound doesn't tell
                between = self.pairs(leaf)
                leaf.floor = between.min() if leaf.n > 1 else np.inf
            low = leaf.floor
            self.stats["fused"] += 1
            self.stats["max_loss"] = max(self.stats["max_loss"], float(min(low, cost[k])))
            if cost[k] <= low:
                self.add(leaf, k, at, mass, w, cost[k])
                label = int(leaf.label[k])
            else:
                i, j = sorted(np.unravel_index(int(between.argmin()), between.shape))
                leaf.m[i] += leaf.m[j]
                leaf.w[i] += leaf.w[j]
                leaf.m[j], leaf.w[j] = 0.0, 0.0
                leaf.stale.add(i)
                self.became[leaf.label[j]] = int(leaf.label[i])
                leaf.label[j] = label = self.fresh()
                self.add(leaf, j, at, mass, w)
        for node, k in path:
            self.add(node, k, at, mass, w)
        if split:
            self.split(leaf, path)
        return label

    def affords(self, path: list) -> bool:
        """Whether the budget holds the new nodes of the whole cascade: the leaf, each full ancestor, a new root."""
        if self.budget is None:
            return True
        need = 1
        for node, _ in reversed(path):
            if node.n < self.b:
                break
            need += 1
        else:
            need += 1
        return self.stats["nodes"] + need <= self.budget

    def split(self, node: Node, path: list) -> None:
        while node.n > self.b:
            self.stats["splits"] += 1
            self.stats["nodes"] += 1
            between = self.pairs(node)
            far = np.where(np.isinf(between), -1.0, between)
            i, j = np.unravel_index(int(far.argmax()), far.shape)
            right = np.array([q != i and (q == j or between[q, j] < between[q, i]) for q in range(node.n)])
            m, w, label, children = node.m[: node.n].copy(), node.w[: node.n].copy(), node.label.copy(), node.children
            other = Node(self.b, self.columns, children is None)
            for part, rows in ((node, np.flatnonzero(~right)), (other, np.flatnonzero(right))):
                part.m[:], part.w[:] = 0.0, 0.0
                part.m[: len(rows)], part.w[: len(rows)], part.n = m[rows], w[rows], len(rows)
                part.label[: len(rows)], part.d, part.floor = label[rows], None, -np.inf
                if children is not None:
                    part.children = [children[q] for q in rows]
            if path:
                above, k = path.pop()
            else:
                above, k = Node(self.b, self.columns, False), 0
                above.children, above.n, self.root = [node], 1, above
                self.stats["nodes"] += 1
                self.stats["height"] += 1
            self.widened(above)
            above.m[k], above.w[k], above.d = node.m[: node.n].sum(0), node.w[: node.n].sum(), None
            above.m[above.n], above.w[above.n] = other.m[: other.n].sum(0), other.w[: other.n].sum()
            above.children.append(other)
            above.n += 1
            node = above

    def insert_block(self, vids: np.ndarray, w: np.ndarray) -> np.ndarray:
        """Labels of tuples of one arity (rows of vids): all go down against frozen entries; those that a leaf entry takes
        without a new slot are added at once. The others go one by one: from the root, or, once no split can be afforded,
        into the leaf that they have come to."""
        at = self.places(vids.ravel()).reshape(vids.shape)
        mass = w / vids.shape[1]
        labels = np.full(len(vids), -1)
        left: list[np.ndarray] = []
        slack = 1e-9 * max(1.0, self.tau)
        spent = self.spent()

        def added(node: Node, k: int, got: np.ndarray) -> None:
            np.add.at(self.widened(node), (np.full(at[got].shape, k), at[got]), np.repeat(mass[got][:, None], vids.shape[1], 1))
            node.w[k] += w[got].sum()
            node.stale.add(k)
            node.floor = -np.inf

        def down(node: Node, rows: np.ndarray) -> np.ndarray:
            """The rows that the part of the tree under node took."""
            m = self.widened(node)
            part = m[: node.n][:, at[rows]]  # entries x rows x arity
            x = mass[rows][None, :, None]
            shared = np.where(part > 0, h(part + x) - h(part) - h(x), 0.0).sum(2)
            own = node.w[: node.n, None]
            cost = h(own + w[rows]) - h(own) - h(w[rows]) - shared
            self.stats["distances"] += cost.size
            best = cost.argmin(0)
            if node.children is not None:
                took = []
                for k in np.unique(best):
                    got = down(node.children[k], rows[best == k])
                    added(node, k, got)
                    took.append(got)
                return np.concatenate(took)
            limit = self.tau + slack
            if spent and node.n == self.b:
                limit = max(limit, float(self.pairs(node).min()))
            least = cost[best, np.arange(len(rows))]
            for k in np.unique(best[least <= limit]):
                got = rows[(best == k) & (least <= limit)]
                added(node, k, got)
                labels[got] = node.label[k]
                self.stats["absorbed"] += len(got)
                self.stats["inserted"] += len(got)
                self.stats["mass"] += float(w[got].sum())
                self.stats["max_loss"] = max(self.stats["max_loss"], float(least[(best == k) & (least <= limit)].max()))
            others = rows[least > limit]
            if not spent:
                left.append(others)
                return rows[least <= limit]
            for i in others:
                labels[i] = self.at_leaf(node, [], at[i], np.full(vids.shape[1], mass[i]), float(w[i]))
            return rows

        if self.root.n:
            down(self.root, np.arange(len(vids)))
            rest = np.sort(np.concatenate(left)) if left else np.zeros(0, np.int64)
        else:
            rest = np.arange(len(vids))
        for i in rest:
            labels[i] = self.insert(vids[i].tolist(), np.full(vids.shape[1], mass[i]), float(w[i]))
        return labels

    # --- results ---

    def nodes(self):
        stack = [self.root]
        while stack:
            node = stack.pop()
            yield node
            stack += reversed(node.children or [])

    def leaves(self) -> list[tuple[float, list[int], list[float]]]:
        names = np.array(list(self.index), np.int64)
        out = []
        for node in self.nodes():
            if node.children is None:
                for k in range(node.n):
                    own = np.flatnonzero(node.m[k])
                    order = own[np.argsort(names[own])]
                    out.append((float(node.w[k]), names[order].tolist(), node.m[k, order].tolist()))
        return out

    def leaf_of(self, labels: np.ndarray) -> np.ndarray:
        """Number, in leaves(), of the leaf entry that each label now stands for."""
        to = np.array(self.became, np.int64)
        while len(to) and (to[to] != to).any():
            to = to[to]
        number = np.full(len(to), -1)
        own = np.concatenate([x.label[: x.n] for x in self.nodes() if x.children is None])
        number[own] = np.arange(len(own))
        return number[to[labels]]

    def report(self) -> dict[str, float]:
        every = list(self.nodes())
        leaf = [x for x in every if x.children is None]
        entries = sum(x.n for x in every)
        cells = sum(int((x.m[: x.n] > 0).sum()) for x in every)
        wide = max(1, len(self.index))
        return {k: float(v) for k, v in self.stats.items()} | {
            "leaves": float(sum(x.n for x in leaf)), "occupancy": entries / (self.b * len(every)), "density": cells / (wide * max(1, entries)), "kb": 16 * cells / 1024,
        }
