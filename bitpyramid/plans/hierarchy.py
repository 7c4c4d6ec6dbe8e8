"""Planning in one pass over the non-empty nodes: descent with pruning, costs and cut on the way back, plan rows.

Works on arrays, a level at a time, for a whole workload. Queries are followed down only where their border runs;
a node that lies wholly inside a query needs no descent, its leaves' sizes are known. So the work goes with the
perimeters of the queries and the number of nodes, not with the areas.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field

import numpy as np


def deinterleaved(prefix: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """x and y of nodes ``bits`` levels deep."""
    x, y = np.zeros(len(prefix), np.int64), np.zeros(len(prefix), np.int64)
    for i in range(bits):
        x |= (prefix >> (2 * i + 1) & 1) << i
        y |= (prefix >> (2 * i) & 1) << i
    return x, y


@dataclass
class Level:
    """Non-empty nodes of one level by rising prefix, their place in the level above, and what queries do to them."""

    prefix: np.ndarray
    size: np.ndarray
    leaf_sum: np.ndarray
    up: np.ndarray
    x: np.ndarray
    y: np.ndarray
    #: Pairs whose border crosses a node: query, node, place of the pair that led here.
    query: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    node: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    #: Pairs of a query and a node that is wholly inside it while its parent isn't, and the pair that led here.
    in_query: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    in_node: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))
    #: Queries that hold each node wholly, by themselves or by an ancestor.
    inside: np.ndarray | None = None
    icost: np.ndarray | None = None
    exclusive: np.ndarray | None = None
    cost: np.ndarray | None = None
    reads: np.ndarray | None = None
    met: np.ndarray | None = None


@dataclass
class Stats:
    """What planning did: nodes and pairs looked at, pairs that a descent by areas would have had."""

    nodes: int = 0
    border_pairs: int = 0
    inside_pairs: int = 0


class Hierarchy:
    """The catalog's nodes as arrays, level by level from the root."""

    def __init__(self, h: int, level: np.ndarray, prefix: np.ndarray, size: np.ndarray, leaf_sum: np.ndarray):
        self.h, self.levels, self.stats = h, [], Stats()
        above = np.zeros(1, np.int64)
        for k in range(h + 1):
            own = np.flatnonzero(level == k)
            own = own[np.argsort(prefix[own], kind="stable")]
            p = prefix[own].astype(np.int64)
            up = np.searchsorted(above, p >> 2) if k else np.zeros(len(p), np.int64)
            self.levels.append(Level(p, size[own].astype(np.int64), leaf_sum[own].astype(np.int64), up, *deinterleaved(p, k)))
            above = p

    def descend(self, rects: np.ndarray) -> None:
        """Relevance: ``rects`` are rows x0, y0, x1, y1 in leaf cells, queries by place; inverted ones meet nothing."""
        h, self.stats = self.h, Stats()
        x0, y0, x1, y1 = np.asarray(rects, np.int64).reshape(-1, 4).T
        edge = 1 << h
        alive = (x0 <= x1) & (y0 <= y1) & (x1 >= 0) & (y1 >= 0) & (x0 < edge) & (y0 < edge)
        first = self.levels[0]
        query = np.flatnonzero(alive) if len(first.prefix) else np.empty(0, np.int64)
        node, came = np.zeros(len(query), np.int64), np.full(len(query), -1)
        for k, level in enumerate(self.levels):
            s = h - k
            ax, ay = level.x[node] << s, level.y[node] << s
            far = (1 << s) - 1
            meets = (ax <= x1[query]) & (ax + far >= x0[query]) & (ay <= y1[query]) & (ay + far >= y0[query])
            whole = (ax >= x0[query]) & (ax + far <= x1[query]) & (ay >= y0[query]) & (ay + far <= y1[query])
            level.in_query, level.in_node, level.in_came = query[whole], node[whole], came[whole]
            border = meets & ~whole
            level.query, level.node, level.came = query[border], node[border], came[border]
            level.inside = np.bincount(level.in_node, minlength=len(level.prefix)).astype(np.int64)
            if k:
                level.inside += self.levels[k - 1].inside[level.up]
            level.met = (level.inside > 0) | (np.bincount(level.node, minlength=len(level.prefix)) > 0)
            self.stats.nodes += int(level.met.sum())
            self.stats.border_pairs += len(level.query)
            self.stats.inside_pairs += int(level.inside.sum())
            if k == h:
                break
            below = self.levels[k + 1]
            start = np.searchsorted(below.up, np.arange(len(level.prefix)))
            number = np.searchsorted(below.up, np.arange(len(level.prefix)), side="right") - start
            n = number[level.node]
            came = np.repeat(np.arange(len(level.node)), n)
            query = level.query[came]
            node = np.repeat(start[level.node], n) + np.arange(len(came)) - np.repeat(np.cumsum(n) - n, n)

    def estimate(self) -> None:
        """Costs of all met pairs, from the leaves up; exclusive only if strictly cheaper."""
        for k in range(self.h, -1, -1):
            level = self.levels[k]
            level.icost = np.zeros(len(level.query), np.int64)
            if k < self.h:
                below = self.levels[k + 1]
                np.add.at(level.icost, below.in_came, below.leaf_sum[below.in_node])
                np.add.at(level.icost, below.came, below.icost)
            ecost = (level.size + level.leaf_sum)[level.node] - level.icost
            level.exclusive = ecost < level.icost
            # A node wholly inside a query: all its leaves, or its own bitmap.
            alone = level.size < level.leaf_sum
            level.cost = np.bincount(level.node, np.minimum(level.icost, ecost), len(level.prefix)).astype(np.int64) + level.inside * np.minimum(level.size, level.leaf_sum)
            level.reads = (np.bincount(level.node, level.exclusive, len(level.prefix)) > 0) | (alone & (level.inside > 0))

    def nodes(self) -> dict[tuple[int, int], tuple[int, bool]]:
        """Cost of each met internal node, and whether any query reads its bitmap."""
        out = {}
        for k, level in enumerate(self.levels[: self.h]):
            at = np.flatnonzero(level.met)
            out.update(zip(((k, p) for p in level.prefix[at].tolist()), zip(level.cost[at].tolist(), level.reads[at].tolist(), strict=True), strict=True))
        return out

    def cut_without_io(self) -> list[np.ndarray]:
        """Per level which nodes are in the cheapest complete cut; of equals the upper one."""
        best, itself = [None] * self.h, [None] * self.h
        for k in range(self.h - 1, -1, -1):
            level = self.levels[k]
            if k == self.h - 1:
                best[k], itself[k] = level.cost.copy(), level.met.copy()
                continue
            below = self.levels[k + 1]
            stay = np.bincount(below.up, best[k + 1], len(level.prefix)).astype(np.int64)
            itself[k] = level.met & (np.bincount(below.up, below.met, len(level.prefix)) > 0) & (level.cost <= stay)
            best[k] = np.where(itself[k], level.cost, stay)
        out, open_ = [], np.ones(len(self.levels[0].prefix), bool)
        for k in range(self.h):
            out.append(itself[k] & open_)
            if k + 1 < self.h:
                open_ = (open_ & ~itself[k])[self.levels[k + 1].up]
        return out

    def leaves_of(self, k: int, node: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First leaf under each node of level ``k`` and the one after its last, as places."""
        leaf, shift = self.levels[self.h].prefix, 2 * (self.h - k)
        prefix = self.levels[k].prefix[node]
        return np.searchsorted(leaf, prefix << shift), np.searchsorted(leaf, (prefix + 1) << shift)

    def hits(self) -> tuple[np.ndarray, np.ndarray]:
        """Query and leaf (place) of all leaves that meet a query."""
        query, leaf = [], []
        for k, level in enumerate(self.levels):
            lo, hi = self.leaves_of(k, level.in_node)
            q, at = _spread(lo, hi)
            query.append(level.in_query[q])
            leaf.append(at)
        return np.concatenate(query), np.concatenate(leaf)

    def rows(self, cut: list[np.ndarray]) -> dict[str, np.ndarray]:
        """Plan rows ``query, cut_level, cut_prefix, op (0 or, 1 base, 2 andnot), level, prefix`` over a cut; without a cut node -1."""
        h, leaves = self.h, self.levels[self.h].prefix
        query, leaf = self.hits()
        above = np.full(len(leaves), -1)  # the level of the cut node above each leaf
        for k, chosen in enumerate(cut):
            for a, b in zip(*(x.tolist() for x in self.leaves_of(k, np.flatnonzero(chosen))), strict=True):
                above[a:b] = k
        out = {n: [] for n in ("query", "cut_level", "cut_prefix", "op", "level", "prefix")}

        def add(q: np.ndarray, cut_level: np.ndarray, cut_prefix: np.ndarray, op: int, level: int, prefix: np.ndarray) -> None:
            for n, v in zip(out, (q, cut_level, cut_prefix, np.full(len(q), op), np.full(len(q), level), prefix), strict=True):
                out[n].append(v)

        only: list[np.ndarray] = [np.zeros(0, np.int64)]  # pairs query * leaves + leaf that an exclusive node answers
        for k, chosen in enumerate(cut):
            level = self.levels[k]
            # Queries that cross a chosen node, or hold it wholly, themselves or by an ancestor.
            cross = level.exclusive & chosen[level.node]
            q, n = level.query[cross], level.node[cross]
            alone = np.flatnonzero(chosen & (level.size < level.leaf_sum) & (level.inside > 0))
            for j in range(k + 1):
                up = self.levels[j]
                anc = np.searchsorted(up.prefix, level.prefix[alone] >> 2 * (k - j))
                order = np.argsort(up.in_node, kind="stable")
                lo, hi = np.searchsorted(up.in_node[order], anc), np.searchsorted(up.in_node[order], anc, side="right")
                own, at = _spread(lo, hi)
                q, n = np.r_[q, up.in_query[order][at]], np.r_[n, alone[own]]
            add(q, np.full(len(q), k), level.prefix[n], 1, k, level.prefix[n])
            lo, hi = self.leaves_of(k, n)
            own, at = _spread(lo, hi)
            only.append(q[own] * len(leaves) + at)
        inside = query * max(1, len(leaves)) + leaf
        answered = np.concatenate(only)
        rest = ~np.isin(inside, answered)
        found = np.where(above[leaf[rest]] >= 0, above[leaf[rest]], 0)
        none = above[leaf[rest]] < 0
        add(query[rest], np.where(none, -1, found), np.where(none, -1, leaves[leaf[rest]] >> 2 * (h - found)), 0, h, leaves[leaf[rest]])
        less = answered[~np.isin(answered, inside)]
        q, at = less // max(1, len(leaves)), less % max(1, len(leaves))
        add(q, above[at], leaves[at] >> 2 * (h - np.maximum(above[at], 0)), 2, h, leaves[at])
        return {n: np.concatenate(v) for n, v in out.items()}


def _spread(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For ranges lo..hi - 1: which range each number comes from, and the numbers."""
    n = hi - lo
    own = np.repeat(np.arange(len(lo)), n)
    return own, np.repeat(lo, n) + np.arange(len(own)) - np.repeat(np.cumsum(n) - n, n)


def bottom_up_cut(nodes: dict[tuple[int, int], tuple[int, bool]], block_of: dict[tuple[int, int], tuple[int, int]], h: int, io_mode: str = "published", alpha_io: float = 1.0, alpha_cpu: float = 1.0, top: int = 0) -> tuple[dict[tuple[int, int], str], dict]:
    """The cut by one bottom-up pass: ``nodes[level, prefix] = (cost, reads)``, ``block_of[...] = (block, bytes)``.

    Leaf-most nodes stand first. A node replaces the standing nodes below it if its cost and its block's
    reading are no dearer than theirs. ``published`` charges each direct child its block unless something
    standing above the leaf-most level reads it; ``block_exact`` counts the distinct blocks that standing
    nodes read, a block only where an exclusive plan reads it, and keeps the lower nodes where a node that no
    query reads would save nothing: how leaves are grouped is what the buffer lives on. ``none`` charges no blocks.

    Also returns, for nodes of level ``top``, what is needed to go on above: their standing nodes and revised costs.
    """
    if io_mode not in ("published", "block_exact", "none"):
        raise ValueError("io_mode is 'published', 'block_exact' or 'none'")
    return _Pass(nodes, block_of, h, io_mode, alpha_io, alpha_cpu).run(top)


class _Pass:
    def __init__(self, nodes, block_of, h, io_mode, alpha_io, alpha_cpu):  # noqa: ANN001
        self.nodes, self.block_of, self.h, self.exact = nodes, block_of, h, io_mode == "block_exact"
        self.weight, self.alpha_cpu = 0.0 if io_mode == "none" else alpha_io, alpha_cpu
        self.readers: dict[int, int] = defaultdict(int)
        self.revised: dict[tuple[int, int], float] = {}
        #: Standing nodes below or at each node, and those of them that mark their blocks.
        self.standing: dict[tuple[int, int], list[tuple[int, int]]] = {}
        self.marks: dict[tuple[int, int], list[tuple[int, int]]] = {}

    def charge(self, n: tuple[int, int]) -> int:
        block, size = self.block_of.get(n, (-1, 0))
        return 0 if self.readers[block] else size

    def mark(self, n: tuple[int, int]) -> list[tuple[int, int]]:
        if n not in self.block_of or (self.exact and not self.nodes[n][1]):
            return []
        self.readers[self.block_of[n][0]] += 1
        return [n]

    def exact_charges(self, n: tuple[int, int], marked: list[tuple[int, int]]) -> tuple[int, int]:
        own: dict[int, int] = defaultdict(int)
        for m in marked:
            own[self.block_of[m][0]] += 1
        sizes = {self.block_of[m][0]: self.block_of[m][1] for m in marked}
        stay = sum(sizes[b] for b, times in own.items() if self.readers[b] == times)
        block, size = self.block_of.get(n, (-1, 0))
        needed = self.nodes[n][1] and self.readers[block] == own.get(block, 0)
        return stay, size if needed else 0

    def run(self, top: int) -> tuple[dict[tuple[int, int], str], dict]:
        nodes, revised, standing, marks = self.nodes, self.revised, self.standing, self.marks
        children: dict[tuple[int, int], list[tuple[int, int]]] = defaultdict(list)
        for level, prefix in sorted(nodes, key=lambda n: (-n[0], n[1])):
            n = (level, prefix)
            cost, reads = nodes[n]
            children[level - 1, prefix >> 2].append(n)
            if n in revised:  # already decided, below
                continue
            if level == self.h - 1:
                standing[n], revised[n], marks[n] = [n], cost, self.mark(n) if self.exact else []
                continue
            below = children.pop(n, [])
            if not below:  # its leaves are elsewhere
                standing[n], revised[n], marks[n] = [], 0, []
                continue
            stay = sum(revised[c] for c in below)
            marked = [m for c in below for m in marks.pop(c)]
            io_stay, io_go = self.exact_charges(n, marked) if self.exact else (sum(self.charge(c) for c in below), self.charge(n))
            go, keep = self.alpha_cpu * cost + self.weight * io_go, self.alpha_cpu * stay + self.weight * io_stay
            if go < keep or (go == keep and (reads or not self.exact)):
                for m in marked:
                    self.readers[self.block_of[m][0]] -= 1
                standing[n], revised[n], marks[n] = [n], cost, self.mark(n)
            else:
                standing[n], revised[n], marks[n] = [m for c in below for m in standing[c]], stay, marked
            for c in below:
                del standing[c]
        roots = {n: (standing[n], revised[n], marks[n]) for n in nodes if n[0] == top and n in standing}
        return {m: "E" if nodes[m][1] else "I" for s, _, _ in roots.values() for m in s}, roots
