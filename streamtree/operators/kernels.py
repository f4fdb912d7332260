"""One tree in memory: the pure numpy kernels that sub-trees, replays and tests share.

Nodes are numbered by path: the root is 1, and the sides of node n are 2n and 2n + 1. Each node keeps its members with
their pivot distances as of when they were routed, so a change of an object needs no distance but the one between its
old and its new window.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field

import numpy as np

from ..config import TreeConfig
from ..functions.distance import MANY, metric
from ..functions.migration import mixed_values, p_values
from . import tiles

#: Distances of small nodes that are made in one call.
TOGETHER = 1 << 16


@dataclass
class Node:
    """``rows`` are places of member objects; ``d1`` and ``d2`` their pivot distances; ``first`` whether they are on side 1."""

    node_id: int
    level: int
    p1_id: int = -1
    p2_id: int = -1
    p1: np.ndarray | None = None
    p2: np.ndarray | None = None
    cut: float = 0
    rows: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    d1: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    d2: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    leaf: bool = True
    correctness: float = 1.0
    confidence: float = 1.0
    near1: list[int] = field(default_factory=list)
    near2: list[int] = field(default_factory=list)
    changed_at: int = -1

    @property
    def n(self) -> int:
        return len(self.rows)

    @property
    def psi(self) -> np.ndarray:
        return self.d1 - self.d2 if self.p2 is not None else self.d1

    @property
    def first(self) -> np.ndarray:
        return self.psi <= self.cut


def lower_median(x: np.ndarray) -> np.ndarray:
    middle = (x.shape[-1] - 1) // 2
    return np.partition(x, middle)[..., middle]


def pair_order(seed: int, node_id: int, ids: np.ndarray) -> np.ndarray:
    """Places of members in the portable random order of a node."""
    return np.lexsort((ids, mixed_values(seed, node_id, ids)))


class LocalTree:
    """Objects ``ids`` with the window each was indexed by and its current one; ``ledger`` counts distances by phase."""

    def __init__(self, ids: np.ndarray, windows: np.ndarray, config: TreeConfig, root_id: int = 1, level: int = 0, build: bool = True):
        self.config, self.kernel = config, metric(config.metric)
        self.ids = np.asarray(ids, np.int64)
        self.current = np.asarray(windows)
        self.indexed = self.current.copy()
        self.alive = np.ones(len(self.ids), bool)
        self.nodes: dict[int, Node] = {}
        self.root_id, self.root_level, self.update_no = root_id, level, 0
        self.ledger = dict.fromkeys(("build", "select", "shift", "delta", "insert", "query", "audit"), 0)
        self.full_rebuilds = self.partial_rebuilds = self.moved = 0
        if build:
            self.construct(root_id, np.arange(len(self.ids)), level)

    # -- distances

    def dist(self, a: np.ndarray, b: np.ndarray, phase: str) -> np.ndarray:
        a, b = np.atleast_2d(a), np.atleast_2d(b)
        self.ledger[phase] += max(len(a), len(b)) if len(a) and len(b) else 0
        return self.kernel.batch(a, b, self.config.gap)

    # -- pivots

    def spread(self, psi: np.ndarray) -> np.ndarray:
        """How far each row spreads about its cut."""
        gap = np.abs((0 if self.config.cut == "zero" else lower_median(psi)[..., None]) - psi)
        return {"stddev": np.std, "mean": np.mean, "min": np.min}[self.config.objective](gap, axis=-1)

    def _cut(self, psi: np.ndarray) -> float:
        return 0 if self.config.cut == "zero" else lower_median(psi)

    def choose(self, nodes: list[tuple[int, np.ndarray]]) -> dict[int, tuple[int, int, np.ndarray, np.ndarray]]:
        """Pivots (places) of each (node, members), and all members' distances to them. Small nodes are scored together, so that the cost of a call is shared."""
        out, held, size = {}, [], 0
        for node_id, rows in nodes:
            order = rows[pair_order(self.config.seed, node_id, self.ids[rows])]
            pairs = order[: len(order) // 2 * 2].reshape(-1, 2)
            if self.config.pivots == "random":
                a, b = pairs[0]
                out[node_id] = a, b, self.dist(self.current[rows], self.current[a], "build"), self.dist(self.current[rows], self.current[b], "build")
                continue
            pairs = pairs[: self.config.pairs]
            scored = rows if self.config.sample is None else order[: self.config.sample]
            if pairs.size * len(scored) >= MANY:
                parts = (pairs[lo : lo + 16] for lo in range(0, len(pairs), 16))
                out[node_id] = self._best(rows, ((some, tiles.table(self.config.metric, self.current[some.ravel()], self.current[scored], self.config.gap)) for some in parts))
                continue
            held.append((node_id, rows, scored, pairs))
            size += pairs.size * len(scored)
            if size >= TOGETHER:
                out |= self._scored_together(held)
                held, size = [], 0
        return out | self._scored_together(held)

    def _scored_together(self, held: list[tuple[int, np.ndarray, np.ndarray, np.ndarray]]) -> dict[int, tuple[int, int, np.ndarray, np.ndarray]]:
        if not held:
            return {}
        a = np.concatenate([np.repeat(pairs.ravel(), len(scored)) for _, _, scored, pairs in held])
        b = np.concatenate([np.tile(scored, pairs.size) for _, _, scored, pairs in held])
        d = self.kernel.batch(self.current[a], self.current[b], self.config.gap)
        ends = np.cumsum([pairs.size * len(scored) for _, _, scored, pairs in held])[:-1]
        return {n: self._best(rows, [(pairs, part.reshape(pairs.size, len(scored)))]) for (n, rows, scored, pairs), part in zip(held, np.split(d, ends), strict=True)}

    def _best(self, rows: np.ndarray, tables: Iterable[tuple[np.ndarray, np.ndarray]]) -> tuple[int, int, np.ndarray, np.ndarray]:
        """The first pair of the largest spread among tables of distances (two rows a pair)."""
        best, found = -1.0, None
        for some, d in tables:
            self.ledger["select"] += d.size
            spreads = self.spread(d[::2] - d[1::2])
            i = int(np.argmax(spreads))
            if spreads[i] > best:
                best, found = spreads[i], (some[i, 0], some[i, 1], d[2 * i], d[2 * i + 1])
        a, b, d1, d2 = found
        d1, d2 = d1.copy(), d2.copy()  # a node isn't to hold the table that its two rows are from
        if self.config.sample is not None:
            d1, d2 = (self.dist(self.current[rows], self.current[x], "build") for x in (a, b))
        return a, b, d1, d2

    def shift(self, node: Node, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, int, int, np.ndarray, np.ndarray]:
        """Pivot windows, ids and all members' distances after one pivot of a node may have moved to an object near it."""
        place = {int(i): r for i, r in zip(self.ids[rows], rows, strict=True)}
        scored = rows
        if self.config.sample is not None:
            scored = rows[pair_order(self.config.seed, node.node_id, self.ids[rows])[: self.config.sample]]
        d1, d2 = (self.dist(self.current[scored], p, "shift") for p in (node.p1, node.p2))
        sides = []
        for near, other in ((node.near1, d2), (node.near2, d1)):
            best, at = 0.0, None
            for i in near:
                if i in place:
                    d = self.dist(self.current[scored], self.current[place[i]], "shift")
                    s = self.spread(d - other) if near is node.near1 else self.spread(other - d)
                    if s > best:
                        best, at = s, (place[i], d)
            sides.append((best, at))
        (s1, a1), (s2, a2) = sides
        p1, p2, i1, i2 = node.p1, node.p2, node.p1_id, node.p2_id
        if s1 > s2 and a1 is not None:
            p1, i1, d1 = self.current[a1[0]].copy(), int(self.ids[a1[0]]), a1[1]
        elif a2 is not None:
            p2, i2, d2 = self.current[a2[0]].copy(), int(self.ids[a2[0]]), a2[1]
        if self.config.sample is not None:
            d1, d2 = (self.dist(self.current[rows], p, "shift") for p in (p1, p2))
        return p1, p2, i1, i2, d1, d2

    # -- construction

    def construct(self, node_id: int, rows: np.ndarray, level: int, keep: Node | None = None) -> None:
        """Build the sub-tree of a node over given members, a level at a time; ``keep`` is the node whose pivots may be shifted instead of chosen anew."""
        todo = [(node_id, rows)]
        while todo:
            kept = keep is not None and keep.p2 is not None
            chosen = {} if kept or self.config.rule == "ball" else self.choose([(n, at) for n, at in todo if len(at) >= 2])
            below = []
            for n, at in todo:
                self._place(n, at, level, chosen.get(n), keep if kept else None)
                node = self.nodes[n]
                if node.p1 is None:
                    continue
                first = node.first
                if len(at) >= self.config.min_split and first.sum() >= 2 and (~first).sum() >= 2:
                    node.leaf = False
                    below += [(2 * n, at[first]), (2 * n + 1, at[~first])]
            todo, level, keep = below, level + 1, None

    def _place(self, node_id: int, rows: np.ndarray, level: int, chosen: tuple[int, int, np.ndarray, np.ndarray] | None, keep: Node | None) -> None:
        """A node over given members, by pivots that are chosen, or kept but for a shift."""
        node = Node(node_id, level, changed_at=self.update_no)
        self.nodes[node_id] = node
        node.rows = rows
        self.indexed[rows] = self.current[rows]
        if len(rows) < 2:
            node.d1 = node.d2 = np.zeros(len(rows), self.current.dtype)
            return
        if self.config.rule == "ball":
            a = rows[pair_order(self.config.seed, node_id, self.ids[rows])[0]]
            node.p1, node.p1_id = self.current[a].copy(), int(self.ids[a])
            node.d1 = self.dist(self.current[rows], node.p1, "build")
            node.d2 = np.zeros_like(node.d1)
        elif keep is not None:
            node.p1, node.p2, node.p1_id, node.p2_id, node.d1, node.d2 = self.shift(keep, rows)
        else:
            a, b, node.d1, node.d2 = chosen
            node.p1, node.p2 = self.current[a].copy(), self.current[b].copy()
            node.p1_id, node.p2_id = int(self.ids[a]), int(self.ids[b])
        node.cut = self._cut(node.psi)
        self._near(node)

    def _near(self, node: Node) -> None:
        ids = self.ids[node.rows]
        node.near1 = [int(ids[i]) for i in np.lexsort((ids, node.d1))[: self.config.near]]
        node.near2 = [int(ids[i]) for i in np.lexsort((ids, node.d2))[: self.config.near]]

    def subtree(self, node_id: int) -> list[int]:
        out, todo = [], [node_id]
        while todo:
            n = todo.pop()
            if n in self.nodes:
                out.append(n)
                todo += (2 * n, 2 * n + 1)
        return out

    def rebuild(self, node_id: int, first: str = "shift") -> None:
        """Members of a node take their current windows, and its sub-tree is built anew; nodes above keep what they have."""
        old = self.nodes[node_id]
        rows = old.rows
        before = {int(r): n for n in self.subtree(node_id) if self.nodes[n].leaf for r in self.nodes[n].rows}
        for n in self.subtree(node_id):
            del self.nodes[n]
        self.construct(node_id, rows, old.level, old if first == "shift" and node_id != self.root_id else None)
        after = {int(r): n for n in self.subtree(node_id) if self.nodes[n].leaf for r in self.nodes[n].rows}
        self.moved += sum(after[r] != n for r, n in before.items())
        self.refresh(self.ancestors(node_id)[1:])
        if node_id == self.root_id:
            self.full_rebuilds += 1
        else:
            self.partial_rebuilds += 1

    def rebuild_all(self) -> None:
        level = self.root_level
        self.nodes.clear()
        self.construct(self.root_id, np.flatnonzero(self.alive), level)
        self.full_rebuilds += 1

    # -- measures

    def ancestors(self, node_id: int) -> list[int]:
        """The node and those above it, up to the tree's root."""
        out = []
        while node_id >= self.root_id and node_id in self.nodes:
            out.append(node_id)
            if node_id == self.root_id:
                break
            node_id >>= 1
        return out

    def refresh(self, changed: list[int]) -> None:
        """Confidence of given nodes from that of their sides, lowest first; others keep what they have."""
        for n in sorted(set(changed), reverse=True):
            node = self.nodes[n]
            if node.leaf:
                node.confidence = node.correctness
            else:
                a, b = self.nodes[2 * n], self.nodes[2 * n + 1]
                node.confidence = node.correctness * (a.confidence * a.n + b.confidence * b.n) / node.n if node.n else node.correctness

    @property
    def confidence(self) -> float:
        return self.nodes[self.root_id].confidence

    # -- changes

    def observe(self, rows: np.ndarray, new: np.ndarray) -> list[int]:
        """Objects at ``rows`` change to ``new`` but stay where they are; correctness falls by the chance that they crossed. Returns the changed nodes."""
        config = self.config
        old = self.indexed[rows] if config.reference == "indexed" else self.current[rows]
        delta = np.zeros(self.current.shape[0], float)
        delta[rows] = self.dist(old, new, "delta")
        if config.reference == "indexed":
            before = np.zeros(self.current.shape[0], float)
            stale = (self.indexed[rows] != self.current[rows]).any(1)
            before[rows[stale]] = self.kernel.batch(old[stale], self.current[rows[stale]], config.gap) if stale.any() else 0
        self.current[rows] = new
        is_changed = np.zeros(len(self.ids), bool)
        is_changed[rows] = True
        changed = []
        for n, node in self.nodes.items():
            at = is_changed[node.rows]
            if not at.any() or node.p1 is None:
                continue
            loss = self._crossing(node, delta, at).sum()
            if config.reference == "indexed":
                loss -= self._crossing(node, before, at).sum()
            if loss:
                node.correctness = min(1.0, max(0.0, node.correctness - loss / node.n))
                node.changed_at = self.update_no
                changed.append(n)
        above = {a for n in changed for a in self.ancestors(n)}
        self.refresh(list(above))
        for a in above:
            self.nodes[a].changed_at = self.update_no
        return sorted(above)

    def _crossing(self, node: Node, delta: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Chances that the members picked by ``at`` crossed; a ball's boundary is a distance from its one pivot, which a change moves by its own size at most."""
        moved = delta[node.rows[at]]
        if node.p2 is None:
            return p_values(moved / 2, node.d1[at], np.full(at.sum(), node.cut), 0, self.config.with_(form="plain"))
        return p_values(moved, node.d1[at], node.d2[at], node.cut, self.config)

    def route(self, window: np.ndarray, phase: str = "insert") -> list[tuple[int, float, float]]:
        """(node, distance to its first and to its second pivot) from the root to the leaf of a window."""
        out, n = [], self.root_id
        while True:
            node = self.nodes[n]
            d1 = self.dist(window, node.p1, phase)[0] if node.p1 is not None else 0
            d2 = self.dist(window, node.p2, phase)[0] if node.p2 is not None else 0
            out.append((n, d1, d2))
            if node.leaf:
                return out
            n = 2 * n if d1 - d2 <= node.cut else 2 * n + 1

    def insert(self, ids: np.ndarray, windows: np.ndarray, split: bool = True) -> None:
        """New objects go down by the side test and count as correct on every node they pass; a leaf that reaches ``min_split`` is split."""
        ids, windows = np.atleast_1d(ids), np.atleast_2d(windows)
        if len(ids) != len(windows):
            raise ValueError("an object needs an id and a window")
        at = len(self.ids)
        self.ids = np.append(self.ids, ids)
        self.current = np.vstack([self.current, windows]) if len(self.current) else windows.copy()
        self.indexed = np.vstack([self.indexed, windows]) if len(self.indexed) else windows.copy()
        self.alive = np.append(self.alive, np.ones(len(ids), bool))
        for row, w in enumerate(windows, at):
            path = self.route(w)
            for n, d1, d2 in path:
                node = self.nodes[n]
                node.correctness = (node.correctness * node.n + 1) / (node.n + 1)
                node.rows, node.d1, node.d2 = np.append(node.rows, row), np.append(node.d1, d1), np.append(node.d2, d2)
                node.changed_at = self.update_no
            leaf = self.nodes[path[-1][0]]
            self.refresh([n for n, _, _ in path])
            if split and leaf.n >= self.config.min_split:
                self._split(leaf)

    def _split(self, leaf: Node) -> None:
        if leaf.p1 is None:
            self.construct(leaf.node_id, leaf.rows, leaf.level)
        else:
            first = leaf.first
            if first.sum() < 2 or (~first).sum() < 2:
                return
            leaf.leaf = False
            self.construct(2 * leaf.node_id, leaf.rows[first], leaf.level + 1)
            self.construct(2 * leaf.node_id + 1, leaf.rows[~first], leaf.level + 1)
        self.refresh(self.ancestors(leaf.node_id))

    def delete(self, ids: np.ndarray) -> None:
        """Objects leave all their nodes; pivots are snapshots and stay. Correct members are taken to leave in proportion."""
        gone = np.isin(self.ids, ids) & self.alive
        self.alive &= ~gone
        for node in self.nodes.values():
            keep = ~gone[node.rows]
            if not keep.all():
                node.rows, node.d1, node.d2 = node.rows[keep], node.d1[keep], node.d2[keep]
                node.changed_at = self.update_no
        self.refresh(list(self.nodes))

    def reinsert(self, rows: np.ndarray, new: np.ndarray) -> None:
        """The eager way: every changed object is taken out and routed anew by its new window."""
        self.current[rows], self.indexed[rows] = new, new
        moving = np.zeros(len(self.ids), bool)
        moving[rows] = True
        for node in self.nodes.values():
            keep = ~moving[node.rows]
            node.rows, node.d1, node.d2 = node.rows[keep], node.d1[keep], node.d2[keep]
        todo = [(self.root_id, rows)]
        while todo:
            n, some = todo.pop()
            if not len(some):
                continue
            node = self.nodes[n]
            if node.p1 is None:
                d1 = d2 = np.zeros(len(some), self.current.dtype)
            else:
                d1 = self.dist(self.current[some], node.p1, "insert")
                d2 = self.dist(self.current[some], node.p2, "insert") if node.p2 is not None else np.zeros_like(d1)
            node.rows, node.d1, node.d2 = np.r_[node.rows, some], np.r_[node.d1, d1], np.r_[node.d2, d2]
            if not node.leaf:
                left = d1 - d2 <= node.cut
                todo += [(2 * n, some[left]), (2 * n + 1, some[~left])]
        for node in self.nodes.values():
            node.correctness = node.confidence = 1.0
        for n in [n for n, node in self.nodes.items() if node.leaf and node.n >= self.config.min_split]:
            self._split(self.nodes[n])

    # -- audits, with distances of the current windows

    def audit(self) -> dict[int, tuple[float, float]]:
        """Exact (correctness, confidence) of every node against the current windows."""
        ok = {}
        for n, node in self.nodes.items():
            if node.p1 is None:
                ok[n] = np.ones(node.n, bool)
                continue
            d1 = self.dist(self.current[node.rows], node.p1, "audit")
            d2 = self.dist(self.current[node.rows], node.p2, "audit") if node.p2 is not None else 0
            cut = node.cut
            if self.config.boundary == "mirrored":
                ok[n] = np.where(node.first, d1 - d2 <= cut, d1 - d2 > -cut)
            else:
                ok[n] = (d1 - d2 <= cut) == node.first
        out = {}
        wrong = {n: set(self.nodes[n].rows[~ok[n]].tolist()) for n in ok}
        for n in sorted(self.nodes, reverse=True):
            node = self.nodes[n]
            below = wrong[n] if node.leaf else wrong[n] | out[2 * n][2] | out[2 * n + 1][2]
            out[n] = (float(ok[n].mean()) if node.n else 1.0, 1 - len(below) / node.n if node.n else 1.0, below)
        return {n: (e, f) for n, (e, f, _) in out.items()}

    # -- search

    def search(self, query: np.ndarray, k: int, exclude: int | None = None, mode: str = "pruned", budget: int | None = None) -> tuple[list[tuple[float, int]], list[int]]:
        """The k nearest (distance, id) and the nodes visited.

        ``pruned``: a side is left out if the difference of pivot distances is over twice the k-th distance from the cut.
        ``safe`` widens that by how far the members of a node have drifted since they were routed, so a stale tree answers exactly.
        ``descend``: one leaf, climbing until a node has k members. ``budget``: nearer sides first until so many distances are spent.
        """
        found: list[tuple[float, int]] = []
        visited: list[int] = []
        if not self.alive.any() or k < 1:
            return found, visited
        drift = np.zeros(len(self.ids))
        if mode == "safe":
            drift = self.kernel.batch(self.indexed, self.current, self.config.gap).astype(float)
            self.ledger["query"] += len(drift)
        spent = self.ledger["query"]

        def score(rows: np.ndarray) -> None:
            rows = rows[self.ids[rows] != exclude] if exclude is not None else rows
            d = self.dist(self.current[rows], query, "query") if len(rows) else []
            found.extend(zip((x.item() for x in d), self.ids[rows].tolist(), strict=True))
            found.sort()
            del found[k:]

        if mode == "descend":
            path = [n for n, _, _ in self.route(query, "query")]
            enough = [n for n in path if (self.ids[self.nodes[n].rows] != exclude).sum() >= k] or path[:1]
            score(self.nodes[enough[-1]].rows)
            return found, path
        todo: list[tuple[float, int]] = [(0.0, self.root_id)]
        while todo:
            if mode == "budget":
                todo.sort(reverse=True)
            bound, n = todo.pop()
            r = found[-1][0] if len(found) >= k else np.inf
            if bound > r or (budget is not None and self.ledger["query"] - spent >= budget and len(found) >= k):
                continue
            node = self.nodes[n]
            visited.append(n)
            if node.leaf:
                score(node.rows)
                continue
            psi = self.dist(query, node.p1, "query")[0]
            if node.p2 is not None:
                psi = psi - self.dist(query, node.p2, "query")[0]
            wide = 1 if node.p2 is None else 2
            slack = drift[node.rows].max() if mode == "safe" and node.n else 0
            b1 = max(bound, (psi - node.cut) / wide - slack)
            b2 = max(bound, (node.cut - psi) / wide - slack)
            todo += [(b2, 2 * n + 1), (b1, 2 * n)] if psi <= node.cut else [(b1, 2 * n), (b2, 2 * n + 1)]
        return found, visited


def benefit(tree: LocalTree, n: int) -> float:
    node = tree.nodes[n]
    gain = (1 - node.confidence) * node.n
    return gain / (2 * node.n * max(1, int(np.log2(max(2, node.n))))) if tree.config.benefit == "ratio" else gain


def best_candidate(tree: LocalTree, changed: list[int]) -> tuple[int | None, float]:
    """The node whose rebuilding promises most; deeper ones first among equals."""
    config = tree.config
    nodes = changed if config.candidates == "last_update" else [n for n, x in tree.nodes.items() if x.confidence < 1]
    limit = config.max_fraction * tree.nodes[tree.root_id].n
    best, at = 0.0, None
    for n in sorted(nodes, key=lambda n: (-tree.nodes[n].level, n)):
        if (config.exclude_root and n == tree.root_id) or tree.nodes[n].n > limit:
            continue
        gain = benefit(tree, n)
        if gain > best:
            best, at = gain, n
    return at, best


def maintain(tree: LocalTree, rows: np.ndarray, new: np.ndarray) -> None:
    """One update of all changed objects under the tree's policy."""
    config = tree.config
    tree.update_no += 1
    if config.policy == "frozen":
        tree.current[rows] = new
    elif config.policy == "eager":
        tree.reinsert(rows, new)
    elif config.policy == "rebuild":
        tree.current[rows] = new
        tree.rebuild_all()
    else:
        batches = [(rows, new)] if config.granularity == "batch" else [(rows[i : i + 1], new[i : i + 1]) for i in range(len(rows))]
        for some, windows in batches:
            changed = tree.observe(some, windows)
            if config.policy == "threshold" and tree.confidence < config.conf_floor:
                tree.rebuild_all()
                continue
            at, gain = best_candidate(tree, changed)
            if at is not None and (config.policy == "migrate" or gain >= config.benefit_floor):
                tree.rebuild(at)


def arrive(tree: LocalTree, ids: np.ndarray, windows: np.ndarray) -> None:
    """New objects come in; if the root's guard is below the floor, everything is rebuilt."""
    tree.insert(ids, windows)
    root = tree.nodes[tree.root_id]
    guard = root.correctness if tree.config.insert_guard == "correctness" else root.confidence
    if guard < tree.config.conf_floor:
        tree.rebuild_all()
