"""Small trees built by inserting one object after the other, in memory, one task a partition; and the single-process build.

Nodes live in numpy arrays while a tree grows. An object goes to the child that needs the least enlargement (ties: smaller
area, then lower place); an overfull node is split by the quadratic or the linear rule. The order of insertion is a parameter,
as it decides the tree's quality.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .packed import NODE, RTreeIndex

#: Objects of one in-memory tree, at most, some 60 bytes each: beyond it the number of partitions has to grow.
MOST_IN_TREE = 30_000_000
#: Objects that are looked at together, and rows of a frame that is handed on.
CHUNK, FRAME = 8192, 200_000
NODE_SCHEMA = "part int, level int, node_id long, parent_id long, xmin long, ymin long, xmax long, ymax long, n_children long, n_objects long"
ENTRY_SCHEMA = "part int, leaf_id long, slot int, oid long, x long, y long, z long"


class _Node:
    """An inner node has the rectangles (xmin, ymin, xmax, ymax by column) and areas of its children, a leaf the places of its objects."""

    __slots__ = ("level", "n", "box", "area", "items", "turn", "reach")

    def __init__(self, level: int, capacity: int):
        self.level, self.n, self.turn, self.reach = level, 0, -1, 64
        if level == 1:
            self.items = np.empty(capacity + 1, dtype=np.int64)
        else:
            self.box, self.area, self.items = np.empty((4, capacity + 1)), np.empty(capacity + 1), []

    def put(self, k: int, box: np.ndarray) -> None:
        self.box[:, k] = box
        self.area[k] = (box[2] - box[0]) * (box[3] - box[1])
        self.turn = -1

    def add(self, box, item) -> None:
        if self.level == 1:
            self.items[self.n] = item
        else:
            self.put(self.n, box)
            self.items.append(item)
        self.n += 1

    def include(self, k: int, x: float, y: float) -> None:
        b = self.box
        self.put(k, np.array([min(b[0, k], x), min(b[1, k], y), max(b[2, k], x), max(b[3, k], y)]))


class InsertionTree:
    """Objects are inserted in the order of their arrival, each as if it were alone.

    Above the parents of the leaves, where rectangles seldom change, choices are made for many coming objects at once; a choice
    counts only as long as its node has not changed since and the object does come to that node.
    """

    def __init__(self, capacity: int = 100, least: int = 40, split: str = "quadratic"):
        if not 1 <= least <= (capacity + 1) // 2:
            raise ValueError("the least fill is at most half of the capacity")
        if split not in ("quadratic", "linear"):
            raise ValueError("split is 'quadratic' or 'linear'")
        self.capacity, self.least, self.seeds = capacity, least, self._quadratic if split == "quadratic" else self._linear
        self.root = _Node(1, capacity)
        self.n, self.xs, self.ys, self.turn = 0, np.empty(CHUNK), np.empty(CHUNK), 0

    def extend(self, x: np.ndarray, y: np.ndarray) -> None:
        first, self.n = self.n, self.n + len(x)
        if self.n > len(self.xs):
            self.xs, self.ys = (np.concatenate((v[:first], np.empty(max(self.n, first * 3 // 2) - first))) for v in (self.xs, self.ys))
        self.xs[first : self.n], self.ys[first : self.n] = x, y
        for at in range(first, self.n, CHUNK):
            self._insert(at, min(self.n, at + CHUNK))

    def _insert(self, first: int, stop: int) -> None:
        xs, ys = self.xs[first:stop], self.ys[first:stop]
        guesses: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}  # by level: the node's turn, the child, and whether it grows
        for j, (x, y) in enumerate(zip(xs.tolist(), ys.tolist(), strict=True)):
            path, node, step = [], self.root, None
            while node.level > 2:
                got = guesses.get(node.level)
                if got is None:
                    got = guesses[node.level] = np.zeros(len(xs), dtype=np.int64), np.zeros(len(xs), dtype=np.int64), np.zeros(len(xs), dtype=bool)
                if got[0][j] != node.turn:
                    self._guess(node, j, xs, ys, got, guesses.get(node.level + 1), step)
                k = int(got[1][j])
                path.append((node, k))
                step = node.turn, k
                if got[2][j]:
                    node.include(k, x, y)
                node = node.items[k]
            if node.level == 2:
                k = self._choose(node, x, y)
                b = node.box
                if x < b[0, k] or y < b[1, k] or x > b[2, k] or y > b[3, k]:
                    node.include(k, x, y)
                path.append((node, k))
                node = node.items[k]
            node.items[node.n] = first + j
            node.n += 1
            if node.n > self.capacity:
                self._overflow(node, path)

    def _guess(self, node: _Node, j: int, xs, ys, got, above, step) -> None:
        """The children that the next objects on their way to ``node`` would choose."""
        if node.turn == -1:  # it has changed: what was made before no longer counts
            self.turn += 1
            node.turn, node.reach = self.turn, max(16, node.reach // 2)
        else:
            node.reach = min(CHUNK, node.reach * 2)
        rest = np.arange(j, min(len(xs), j + node.reach)) if step is None else j + np.flatnonzero((above[0][j:] == step[0]) & (above[1][j:] == step[1]))[: node.reach]
        x, y, (x0, y0, x1, y1), area = xs[rest, None], ys[rest, None], node.box[:, : node.n], node.area[: node.n]
        more = (np.maximum(x1, x) - np.minimum(x0, x)) * (np.maximum(y1, y) - np.minimum(y0, y)) - area
        pick = np.where(more == more.min(axis=1, keepdims=True), area, np.inf).argmin(axis=1)
        x, y = x[:, 0], y[:, 0]
        got[0][rest], got[1][rest] = node.turn, pick
        got[2][rest] = (x < x0[pick]) | (y < y0[pick]) | (x > x1[pick]) | (y > y1[pick])

    @staticmethod
    def _choose(node: _Node, x: float, y: float) -> int:
        n = node.n
        x0, y0, x1, y1 = node.box[:, :n]
        more = np.maximum(x1, x)
        more -= np.minimum(x0, x)
        high = np.maximum(y1, y)
        high -= np.minimum(y0, y)
        more *= high
        more -= node.area[:n]
        close = (more == more.min()).nonzero()[0]
        return int(close[0]) if len(close) == 1 else int(close[node.area[close].argmin()])

    def _boxes(self, node: _Node) -> np.ndarray:
        """The rectangles of what a node holds, by column."""
        if node.level > 1:
            return node.box[:, : node.n]
        x, y = self.xs[node.items[: node.n]], self.ys[node.items[: node.n]]
        return np.stack((x, y, x, y))

    def _mbr(self, node: _Node) -> np.ndarray:
        b = self._boxes(node)
        return np.concatenate((b[:2].min(axis=1), b[2:].max(axis=1)))

    def _overflow(self, node: _Node, path: list[tuple[_Node, int]]) -> None:
        while node.n > self.capacity:
            left, right = self._divide(node)
            if not path:
                self.root = _Node(node.level + 1, self.capacity)
                self.root.add(self._mbr(left), left)
                self.root.add(self._mbr(right), right)
                return
            up, k = path.pop()
            up.items[k] = left
            up.put(k, self._mbr(left))
            up.add(self._mbr(right), right)
            node = up

    @staticmethod
    def _quadratic(b: np.ndarray) -> tuple[int, int]:
        area = (b[:, 2] - b[:, 0]) * (b[:, 3] - b[:, 1])
        joint = (np.maximum(b[:, None, 2], b[None, :, 2]) - np.minimum(b[:, None, 0], b[None, :, 0])) * (np.maximum(b[:, None, 3], b[None, :, 3]) - np.minimum(b[:, None, 1], b[None, :, 1]))
        waste = joint - area[:, None] - area[None, :]
        waste[np.tril_indices(len(b))] = -np.inf
        i, j = divmod(int(waste.argmax()), len(b))
        return i, j

    @staticmethod
    def _linear(b: np.ndarray) -> tuple[int, int]:
        best = (-1.0, 0, 1)
        for lo, hi in ((0, 2), (1, 3)):
            i, j = int(b[:, lo].argmax()), int(b[:, hi].argmin())
            width = b[:, hi].max() - b[:, lo].min()
            apart = (b[i, lo] - b[j, hi]) / width if width else 0.0
            if i != j and apart > best[0]:
                best = (apart, j, i)
        return best[1], best[2]

    def _divide(self, node: _Node) -> tuple[_Node, _Node]:
        b = self._boxes(node)
        i, j = self.seeds(b.T)
        x0, y0, x1, y1 = b
        groups, boxes, n = ([i], [j]), [b[:, i].tolist(), b[:, j].tolist()], b.shape[1]
        left = np.ones(n, dtype=bool)
        left[[i, j]] = False
        size = lambda g: (g[2] - g[0]) * (g[3] - g[1])

        def growth(g: list[float]) -> np.ndarray:
            return (np.maximum(x1, g[2]) - np.minimum(x0, g[0])) * (np.maximum(y1, g[3]) - np.minimum(y0, g[1])) - size(g)

        cost = [growth(g) for g in boxes]
        for rest in range(n - 2, 0, -1):
            needy = next((k for k in (0, 1) if len(groups[k]) + rest == self.least), None)
            if needy is not None:  # a group that needs all that is left gets it
                groups[needy].extend(np.flatnonzero(left).tolist())
                break
            pick = int(np.where(left, np.abs(cost[0] - cost[1]), -1.0).argmax())
            a, c = cost[0][pick], cost[1][pick]
            k = 0 if (a, size(boxes[0]), len(groups[0])) <= (c, size(boxes[1]), len(groups[1])) else 1
            groups[k].append(pick)
            left[pick] = False
            g, (px0, py0, px1, py1) = boxes[k], b[:, pick].tolist()
            if px0 < g[0] or py0 < g[1] or px1 > g[2] or py1 > g[3]:
                boxes[k] = [min(g[0], px0), min(g[1], py0), max(g[2], px1), max(g[3], py1)]
                cost[k] = growth(boxes[k])
        made = []
        for own in groups:
            new = _Node(node.level, self.capacity)
            if node.level == 1:
                new.items[: len(own)], new.n = node.items[own], len(own)
            else:
                for k in own:
                    new.add(b[:, k], node.items[k])
            made.append(new)
        return made[0], made[1]

    def rows(self, part: int) -> tuple[list[tuple], list[np.ndarray]]:
        """(node rows, the objects' places of every leaf by its id)."""
        nodes, entries, level = [], [], [(self.root, None)]
        while level:
            below = []
            for k, (node, parent) in enumerate(level):
                box = self._mbr(node).astype(np.int64).tolist()
                nodes.append([part, node.level, k, parent, *box, node.n, 0])
                if node.level > 1:
                    below += [(child, k) for child in node.items]
                else:
                    entries.append(node.items[: node.n])
            level = below
        objects: dict[tuple[int, int], int] = {}
        for row in reversed(nodes):
            n = row[8] if row[1] == 1 else objects[row[1], row[2]]
            row[9] = n
            if row[3] is not None:
                objects[row[1] + 1, row[3]] = objects.get((row[1] + 1, row[3]), 0) + n
        return [tuple(r) for r in nodes], entries


class _Numbers:
    """Growing columns of whole numbers."""

    def __init__(self, *names: str):
        self.parts: dict[str, list[np.ndarray]] = {c: [] for c in names}

    def extend(self, rows: pd.DataFrame) -> None:
        for c, parts in self.parts.items():
            parts.append(rows[c].to_numpy(dtype=np.int64))

    def joined(self) -> dict[str, np.ndarray]:
        return {c: np.concatenate(parts) for c, parts in self.parts.items()}


def _grown(parts: Iterator[pd.DataFrame], capacity: int, least: int, split: str) -> Iterator[tuple[int, InsertionTree, dict[str, np.ndarray]]]:
    """One tree for each value of f in a task, in the order of arrival; rows come sorted by f and are inserted as they come."""
    part = tree = own = None
    for rows in parts:
        for f, some in rows.groupby("f", sort=True):
            if f != part:
                if tree is not None:
                    yield part, tree, own.joined()
                part, tree, own = int(f), InsertionTree(capacity, least, split), _Numbers("oid", "z")
            if tree.n + len(some) > MOST_IN_TREE:
                raise ValueError(f"partition {part} has more than {MOST_IN_TREE} objects: use more partitions")
            own.extend(some)
            tree.extend(some["x"].to_numpy(), some["y"].to_numpy())
    if tree is not None:
        yield part, tree, own.joined()


def build_insertion(assigned: DataFrame, partitions: int, capacity: int = 100, least: int = 40, split: str = "quadratic", order: str = "input") -> RTreeIndex:
    """Small trees over points(f, z, oid, x, y); order: 'input' (by oid), 'curve' or 'random'."""
    keys = {"input": ["oid"], "curve": ["z", "oid"], "random": [F.xxhash64("oid"), F.col("oid")]}[order]
    routed = assigned.where("f IS NOT NULL AND x IS NOT NULL AND y IS NOT NULL").select("f", "z", "oid", "x", "y").repartitionById(partitions, F.col("f") - 1).sortWithinPartitions("f", *keys)

    def both(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part, tree, own in _grown(parts, capacity, least, split):
            nodes, leaves = tree.rows(part)
            for at in range(0, len(nodes), FRAME):
                out = pd.DataFrame(nodes[at : at + FRAME], columns=list(NODE)).astype({"parent_id": "Int64"}).assign(kind=0)
                yield out.assign(leaf_id=None, slot=None, oid=None, x=None, y=None, z=None)
            some = max(1, FRAME // capacity)
            for at in range(0, len(leaves), some):
                sizes = [len(v) for v in leaves[at : at + some]]
                item, slot = np.concatenate(leaves[at : at + some]), np.concatenate([np.arange(n) for n in sizes])
                e = pd.DataFrame({"leaf_id": np.repeat(np.arange(at, at + len(sizes)), sizes), "slot": slot, "oid": own["oid"][item], "x": tree.xs[item].astype(np.int64), "y": tree.ys[item].astype(np.int64), "z": own["z"][item]})
                yield e.assign(part=part, kind=1, **{c: None for c in NODE[1:]})[[*NODE, "kind", "leaf_id", "slot", "oid", "x", "y", "z"]]

    # Nodes and entries come from one pass, which is held on disk: else every tree would be grown once for each of the two tables.
    rows = routed.mapInPandas(both, f"{NODE_SCHEMA}, kind int, leaf_id long, slot int, oid long, x long, y long, z long").persist(StorageLevel.DISK_ONLY)
    return RTreeIndex(rows.where("kind = 0").select(*NODE), rows.where("kind = 1").select("part", "leaf_id", "slot", "oid", "x", "y", "z"), None, capacity, rows)


def build_single(points: DataFrame, capacity: int = 100, least: int = 40, split: str = "quadratic", order: str = "input") -> RTreeIndex:
    """The baseline: one tree in one task, objects in file order."""
    return build_insertion(points.withColumn("f", F.lit(1)), 1, capacity, least, split, order)
