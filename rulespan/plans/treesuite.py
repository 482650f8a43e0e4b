"""The four prefix trees of each class behind the fast learner.

A tree holds the rows of one class as paths of items, the class's commonest items nearest the root;
each node has the number of rows below it. Of every class there are four: rows that some rule of the
growing set covers (grown) and the others (open), rows that some rule of the shrinking set covers
(counted) and the others (bare). Ends of branches in the counted tree also say how many itemsets of the
shrinking set their path contains.

- gain of adding a rule: rows of the open tree below the places where its itemset is complete;
- loss of dropping it: the drop is simulated on the counted tree, rows whose only itemset it is leave;
- a kept rule moves the sub-trees at these places from the open to the grown tree;
- a dropped rule lowers the reference counts below them; rows at nought move to the bare tree, and
  branches without rows are pruned.

A reference count of nought at an inner node does not free the rows below it while longer itemsets
complete there, so rows leave by the count at the end of their path. Size is that of the pattern table,
bounded like `Domain.collect`; nothing here grows with the rows.
"""

from __future__ import annotations

import numpy as np

from ..operators.prepare import FREE
from .optimise import Domain, State


class Node:
    __slots__ = ("item", "rows", "children", "ref")

    def __init__(self, item):
        self.item, self.rows, self.ref = item, 0, 0
        self.children: dict = {}


class PrefixTree:
    """Paths of item ranks with row counts."""

    def __init__(self):
        self.root = Node(-1)

    def insert(self, path, rows: int, ref: int | None = None) -> Node:
        node = self.root
        node.rows += rows
        for item in path:
            node = node.children.setdefault(item, Node(item))
            node.rows += rows
        if ref is not None:
            node.ref = ref
        return node

    def completed(self, wanted):
        """(path of nodes) to every first node at which the sorted items `wanted` are all met."""
        stack = [((self.root,), 0)]
        while stack:
            path, met = stack.pop()
            if met == len(wanted):
                yield path
                continue
            for item, child in path[-1].children.items():
                if item <= wanted[met]:  # ranks rise along a path: a later one has passed it
                    stack.append(((*path, child), met + (item == wanted[met])))

    def support(self, wanted) -> int:
        return sum(path[-1].rows for path in self.completed(wanted))

    def ends(self, path):
        """(path, node) of each end of a branch at or below a node."""
        stack = [path]
        while stack:
            own = stack.pop()
            if not own[-1].children:
                yield own
            stack.extend((*own, child) for child in own[-1].children.values())

    def remove(self, path, rows: int) -> None:
        """Takes rows from all nodes of a path and prunes those left without any."""
        for parent, node in zip(path, path[1:]):
            node.rows -= rows
            if not node.rows:
                parent.children.pop(node.item, None)
        path[0].rows -= rows

    def nodes(self) -> int:
        count, stack = 0, [self.root]
        while stack:
            node = stack.pop()
            count += len(node.children)
            stack.extend(node.children.values())
        return count


class TreeSuite:
    """grown, open, counted and bare tree of one class."""

    def __init__(self, paths, rows, refs):
        self.grown, self.open, self.counted, self.bare = (PrefixTree() for _ in range(4))
        for path, n, ref in zip(paths, rows, refs):
            if n:
                self.open.insert(path, n)
                if ref:
                    self.counted.insert(path, n, ref)
                else:
                    self.bare.insert(path, n)

    def keep(self, wanted) -> None:
        for path in list(self.open.completed(wanted)):
            for end in list(self.open.ends(path)):
                rows = end[-1].rows
                self.grown.insert([x.item for x in end[1:]], rows)
                self.open.remove(end, rows)

    def simulated_drop(self, wanted) -> int:
        return sum(end[-1].rows for path in self.counted.completed(wanted) for end in self.counted.ends(path) if end[-1].ref == 1)

    def drop(self, wanted) -> None:
        for path in list(self.counted.completed(wanted)):
            for end in list(self.counted.ends(path)):
                end[-1].ref -= 1
                if not end[-1].ref:
                    rows = end[-1].rows
                    self.bare.insert([x.item for x in end[1:]], rows)
                    self.counted.remove(end, rows)

    def sizes(self) -> dict[str, tuple[int, int]]:
        """Nodes and rows of each tree."""
        return {name: (t.nodes(), t.root.rows) for name, t in (("grown", self.grown), ("open", self.open), ("counted", self.counted), ("bare", self.bare))}


class TreeState(State):
    """State of the double greedy whose cover gains come from the trees; overlaps with the chosen rules
    stay with the pattern counters."""

    def __init__(self, d: Domain):
        super().__init__(d)
        m = len(d.features)
        self.pattern_values = np.array(d.pattern_values, object).reshape(-1, m)
        self.suites, self.ranks = [], []
        for c in range(len(d.classes)):
            weight: dict = {}
            for p in np.flatnonzero(d.n_c[:, c]):
                for j in range(m):
                    key = (j, self.pattern_values[p, j])
                    weight[key] = weight.get(key, 0) + int(d.n_c[p, c])
            order = sorted(weight, key=lambda x: (-weight[x], x))
            rank = {x: i for i, x in enumerate(order)}
            own = np.flatnonzero(d.n_c[:, c])
            paths = [sorted(rank[(j, self.pattern_values[p, j])] for j in range(m)) for p in own]
            self.suites.append(TreeSuite(paths, d.n_c[own, c].tolist(), self.left[own, c].tolist()))
            self.ranks.append(rank)
        self.wanted = [sorted(self.ranks[c].get((j, v), len(self.ranks[c])) for j, v in enumerate(own) if v != FREE) for own, c in zip(d.values, d.cls)]

    def gains(self, r: int):
        add, drop = super().gains(r)
        suite = self.suites[self.d.cls[r]]
        add[6], drop[6] = suite.open.support(self.wanted[r]), -suite.simulated_drop(self.wanted[r])
        return add, drop

    def keep(self, r: int) -> None:
        super().keep(r)
        self.suites[self.d.cls[r]].keep(self.wanted[r])

    def drop(self, r: int) -> None:
        super().drop(r)
        self.suites[self.d.cls[r]].drop(self.wanted[r])
