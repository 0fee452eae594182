"""Ordered trees with random priorities over the neighbours of one vertex segment.

A node's key is (neighbour, arrival), its priority a mix of neighbour and label, so the shape
depends on neither the order of updates nor the number of tasks.  ``replay`` applies updates one
by one and counts every node looked at; ``settle`` applies a whole batch at once: what survives
is put in key order and linked in one pass.  Both give the same tree.
"""

from __future__ import annotations

from collections import defaultdict, deque


class Treap:
    """Nodes 0..n-1 in parallel lists; ``visits`` counts nodes looked at by searches, splits and joins."""

    def __init__(self):
        self.key, self.prio, self.left, self.right = [], [], [], []
        self.root, self.visits = -1, 0

    @classmethod
    def linked(cls, keys: list, prios: list) -> "Treap":
        """Tree of sorted keys: every node is put at the end of the right spine once."""
        t = cls()
        t.key, t.prio = list(keys), list(prios)
        t.left, t.right, spine = [-1] * len(keys), [-1] * len(keys), []
        for node in range(len(keys)):
            below = -1
            while spine and t._above(node, spine[-1]):
                below = spine.pop()
            t.left[node] = below
            if spine:
                t.right[spine[-1]] = node
            spine.append(node)
        t.root = spine[0] if spine else -1
        return t

    def _above(self, a: int, b: int) -> bool:
        """Greater priority first; of equal ones the lesser key."""
        return self.prio[a] > self.prio[b] or (self.prio[a] == self.prio[b] and self.key[a] < self.key[b])

    def _hang(self, parent: int, side: int, child: int) -> None:
        if parent < 0:
            self.root = child
        elif side < 0:
            self.left[parent] = child
        else:
            self.right[parent] = child

    def insert(self, key, prio) -> None:
        node = len(self.key)
        self.key.append(key)
        self.prio.append(prio)
        self.left.append(-1)
        self.right.append(-1)
        parent, side, at = -1, 0, self.root
        while at >= 0 and not self._above(node, at):
            self.visits += 1
            parent, side = at, -1 if key < self.key[at] else 1
            at = self.left[at] if side < 0 else self.right[at]
        self._hang(parent, side, node)
        # what was here is split by the key below the new node
        low, low_side, high, high_side = node, -1, node, 1
        while at >= 0:
            self.visits += 1
            if self.key[at] < key:
                self._hang(low, low_side, at)
                low, low_side, at = at, 1, self.right[at]
            else:
                self._hang(high, high_side, at)
                high, high_side, at = at, -1, self.left[at]
        self._hang(low, low_side, -1)
        self._hang(high, high_side, -1)

    def remove(self, least, below):
        """Takes out the first key in [least, below); its node number, or None."""
        parent, side, at, found = -1, 0, self.root, None
        while at >= 0:
            self.visits += 1
            if self.key[at] >= least:
                if self.key[at] < below:
                    found = (parent, side, at)
                parent, side, at = at, -1, self.left[at]
            else:
                parent, side, at = at, 1, self.right[at]
        if found is None:
            return None
        parent, side, node = found
        a, b = self.left[node], self.right[node]
        while a >= 0 and b >= 0:
            self.visits += 1
            if self._above(a, b):
                self._hang(parent, side, a)
                parent, side, a = a, 1, self.right[a]
            else:
                self._hang(parent, side, b)
                parent, side, b = b, -1, self.left[b]
        self._hang(parent, side, a if a >= 0 else b)
        return node

    def in_order(self) -> tuple[list[int], list[int]]:
        """(nodes in key order, their depths)."""
        nodes, depths, stack, at, depth = [], [], [], self.root, 0
        while stack or at >= 0:
            while at >= 0:
                stack.append((at, depth))
                at, depth = self.left[at], depth + 1
            at, depth = stack.pop()
            nodes.append(at)
            depths.append(depth)
            at, depth = self.right[at], depth + 1
        return nodes, depths


def _key(dst: int, row: int) -> int:
    return (dst << 40) + row


def replay(held: int, dst: list, prio: list, op: list) -> tuple[list[int], list[int], int]:
    """(surviving rows in key order, depths, visits): rows 0..held-1 are the tree in key order, the rest updates in order."""
    tree = Treap.linked([_key(dst[i], i) for i in range(held)], prio[:held])
    row_of = list(range(held))
    for i in range(held, len(dst)):
        if op[i] > 0:
            tree.insert(_key(dst[i], i), prio[i])
            row_of.append(i)
        else:
            tree.remove(_key(dst[i], 0), _key(dst[i] + 1, 0))
    nodes, depths = tree.in_order()
    return [row_of[n] for n in nodes], depths, tree.visits


def settle(held: int, dst: list, prio: list, op: list) -> tuple[list[int], list[int], int]:
    """The same by one pass: a queue per neighbour, then a linked tree; visits are the rows passed."""
    queues = defaultdict(deque)
    for i in range(len(dst)):
        if i < held or op[i] > 0:
            queues[dst[i]].append(i)
        elif queues[dst[i]]:
            queues[dst[i]].popleft()
    rows = [i for d in sorted(queues) for i in queues[d]]
    tree = Treap.linked([_key(dst[i], i) for i in rows], [prio[i] for i in rows])
    nodes, depths = tree.in_order()
    return [rows[n] for n in nodes], depths, len(dst)
