"""M1, M2 and M3 with trees of nodes in Python workers, a root's projected database for each call.

The relational forms of ``mine.trees`` spill and serve any root; these hold one root's tree in a
worker's memory, as the paper does, and are for roots whose distinct paths fit it (checked).
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from contextlib import contextmanager
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgestream.mine import trees
from edgestream.session import save


class Node:
    __slots__ = ("count", "item", "kids", "up")

    def __init__(self, item: int, up: Node | None):
        self.item, self.up, self.count, self.kids = item, up, 0, {}


class Meter:
    """Trees built, and the most of them held at once."""

    def __init__(self) -> None:
        self.built = self.held = self.alive = 0

    @contextmanager
    def tree(self) -> Iterator[None]:
        self.built, self.held = self.built + 1, self.held + 1
        self.alive = max(self.alive, self.held)
        try:
            yield
        finally:
            self.held -= 1


def grow(paths: list[tuple[list[int], int]], counts: Counter) -> tuple[Node, dict[int, list[Node]]]:
    """A prefix tree of the paths in falling count, and its nodes by item."""
    top, header = Node(-1, None), {}
    for path, n in paths:
        at = top
        for item in sorted((i for i in path if i in counts), key=lambda i: (-counts[i], i)):
            if item not in at.kids:
                at.kids[item] = Node(item, at)
                header.setdefault(item, []).append(at.kids[item])
            at = at.kids[item]
            at.count += n
    return top, header


def _counts(paths: list[tuple[list[int], int]]) -> Counter:
    c: Counter = Counter()
    for path, n in paths:
        for i in path:
            c[i] += n
    return c


def _above(node: Node) -> list[int]:
    out = []
    while node.up is not None and node.up.item >= 0:
        node = node.up
        out.append(node.item)
    return out


def recursive(root: int, paths: list, minsup: int, most: int, meter: Meter) -> Iterator[tuple[list[int], int]]:
    """M1: bottom-up, a conditional tree for each frequent set with a projection."""

    def mine(pattern: list[int], paths: list) -> Iterator[tuple[list[int], int]]:
        counts = Counter({i: n for i, n in _counts(paths).items() if n >= minsup})
        if not counts or len(pattern) >= most:
            return
        with meter.tree():
            _, header = grow(paths, counts)
            for item in sorted(counts, key=lambda i: (counts[i], -i)):
                yield [*pattern, item], counts[item]
                below = [(_above(n), n.count) for n in header[item]]
                below = [(p, n) for p, n in below if p]
                if below:
                    yield from mine([*pattern, item], below)

    yield from mine([root], paths)


def _visits(top: Node, order: str) -> Iterator[Node]:
    """Nodes in pre-, in- or postorder (in: the first child's part, the node, the other children's)."""
    stack: list[tuple[Node, bool]] = [(top, False)]
    while stack:
        node, seen = stack.pop()
        if seen:
            yield node
            continue
        kids = [node.kids[k] for k in sorted(node.kids)]
        parts = {"pre": [(node, True), *((k, False) for k in kids)], "post": [*((k, False) for k in kids), (node, True)], "in": [*((k, False) for k in kids[:1]), (node, True), *((k, False) for k in kids[1:])]}[order]
        stack.extend(reversed(parts))


def one_tree(root: int, paths: list, minsup: int, most: int, meter: Meter, order: str = "pre") -> Iterator[tuple[list[int], int]]:
    """M2: each visited node counts its root, its item and every subset of its ancestors."""
    sums: Counter = Counter()
    with meter.tree():
        top, _ = grow(paths, _counts(paths))
        for node in _visits(top, order):
            if node.item >= 0:
                up = _above(node)
                for k in range(min(len(up), most - 2) + 1):
                    for s in combinations(sorted(up), k):
                        sums[tuple(sorted((root, node.item, *s)))] += node.count
    yield from ((list(s), n) for s, n in sums.items() if n >= minsup)


def top_down(root: int, paths: list, minsup: int, most: int, meter: Meter) -> Iterator[tuple[list[int], int]]:
    """M3: one tree, items from the top of the header; a set carries its nodes and their counts upward."""
    def walk(pattern: list[int], places: list[tuple[Node, int]]) -> Iterator[tuple[list[int], int]]:
        n = sum(c for _, c in places)
        if n < minsup:
            return
        yield pattern, n
        if len(pattern) >= most:
            return
        ahead: dict[int, dict[int, tuple[Node, int]]] = {}
        for node, c in places:
            at = node.up
            while at is not None and at.item >= 0:
                held = ahead.setdefault(at.item, {})
                held[id(at)] = (at, held.get(id(at), (at, 0))[1] + c)
                at = at.up
        for item in ahead:
            yield from walk([*pattern, item], list(ahead[item].values()))

    with meter.tree():
        _, header = grow(paths, _counts(paths))
        for item in header:
            yield from walk([root, item], [(n, n.count) for n in header[item]])


def mine(bits: DataFrame, minsup: int, max_edges: int | None = None, method: str = "m1", order: str = "pre", most_paths: int = 2_000_000) -> DataFrame:
    """``(edges, size, support)`` by the trees of each root."""
    singles, found = _rooted(bits, minsup, max_edges, method, order, most_paths)
    found = found.where("support > 0").select("edges", "support")
    return trees._result(singles, [found] if max_edges is None or max_edges > 1 else [])


def trees_held(bits: DataFrame, minsup: int, max_edges: int | None = None, method: str = "m1", order: str = "pre", most_paths: int = 2_000_000) -> tuple[int, int]:
    """Trees built over all roots, and the most that one root's call held at once."""
    _, found = _rooted(bits, minsup, max_edges, method, order, most_paths)
    row = found.where("support = 0").agg(F.sum("built"), F.max("alive")).head()
    return int(row[0] or 0), int(row[1] or 0)


def _rooted(bits: DataFrame, minsup: int, max_edges: int | None, method: str, order: str, most_paths: int) -> tuple[DataFrame, DataFrame]:
    """Frequent edges, and ``(edges, support, built, alive)``: sets by root, and a row of support 0 with each root's measures."""
    most = 1 << 30 if max_edges is None else max_edges
    singles = trees.frequent_singles(bits, minsup)
    rows = save(trees.project(trees.columns(bits, singles)).where(F.size("path") > 0), "projected")
    large = rows.groupBy("root").agg(F.count("*").alias("n")).where(F.col("n") > most_paths)
    if not large.isEmpty():
        raise ValueError(f"a root has over {most_paths} distinct paths; use the relational form in mine.trees")
    own = {"m1": recursive, "m2": lambda r, p, s, m, meter: one_tree(r, p, s, m, meter, order), "m3": top_down}[method]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        paths = [(list(p), int(n)) for p, n in zip(pdf.path, pdf.cnt, strict=True)]
        meter = Meter()
        found = [(sorted(s), n, 0, 0) for s, n in own(int(pdf.root.iloc[0]), paths, minsup, most, meter)]
        return pd.DataFrame([*found, ([], 0, meter.built, meter.alive)], columns=["edges", "support", "built", "alive"])

    return singles, rows.groupBy("root").applyInPandas(run, "edges array<int>, support long, built long, alive long")
