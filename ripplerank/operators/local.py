"""Queries on neighbour lists that one worker holds.

A graph whose lists fit a worker (``MOST_LISTED`` edges) is sent to all of
them once, and a query is then one row of a map: a hundred sources are a
hundred independent runs, spread over the executors, without a shuffle. The
steps are those of the DataFrame operators: pushes in rounds over all nodes
that are over their threshold, walks whose draws are hashes of (seed, purpose,
source, walk, step), bounds, certificates. Larger graphs go by joins.
"""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np

from ..functions.bounds import log_failure
from ..functions.rng import SLOT, START, STOP, bits_array, hash_array, uniform_array
from ..params import PprParams, loop_schedule, pilot_schedule, rounds_for

#: Cells of a block of reverse states or of walk scores.
CELLS = 1 << 21
#: Walks that are on their way at a time, and those of a round that are kept for several blocks of targets.
WALKS, KEPT_WALKS = 1 << 16, 1 << 18
#: Edges that mass is passed along at a time.
PASSED = 1 << 22
#: Nodes of a graph beyond which states of reverse pushes hold touched cells only.
MOST_DENSE = 8192
#: Walk steps of a round, in edges of the graph, beyond which the forward push goes deeper instead.
MOST_STEPS = 1


def runs(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """All places of the runs, one after another."""
    return np.arange(size.sum()) + np.repeat(start - (np.cumsum(size) - size), size)


class Places:
    """The place of each id among sorted ids; by a table where they lie close enough."""

    def __init__(self, nodes: np.ndarray):
        self.nodes, self.table = nodes, None
        if len(nodes) and nodes[-1] - nodes[0] < 8 * len(nodes):
            self.table = np.zeros(nodes[-1] - nodes[0] + 1, np.int32)
            self.table[nodes - nodes[0]] = np.arange(len(nodes), dtype=np.int32)

    def __call__(self, ids: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.nodes, ids).astype(np.int32) if self.table is None else self.table[ids - self.nodes[0]]


class Neighbours:
    """Out-neighbours of all nodes, 4 bytes an edge; lists are made of what a source reaches, or of all where a task needs them."""

    def __init__(self, nodes: np.ndarray, first: np.ndarray, dst: np.ndarray, undirected: bool):
        self.nodes, self.first, self.dst, self.undirected = nodes, first, dst, undirected
        self._part = None

    @cached_property
    def whole(self) -> Lists:
        """Lists of all nodes, made once in a worker; the neighbours are shared with them."""
        n, deg = len(self.nodes), np.diff(self.first)
        out = Lists.__new__(Lists)
        out.nodes, out.n, out.m, out.every, out.undirected, out._part = self.nodes, n, len(self.dst), None, self.undirected, None
        out.first, out.dst, out.out_deg = self.first, self.dst, deg
        if self.undirected:
            out.back, out.back_first = self.dst, self.first
        else:
            key = np.repeat(np.arange(n), deg)
            key += self.dst.astype(np.int64) * n
            key.sort()
            out.back_first = np.searchsorted(key, np.arange(n + 1) * n)
            key %= n
            out.back = key.astype(np.int32)
        out.in_deg = np.diff(out.back_first)
        return out

    def part(self, source: int) -> Lists:
        """Lists of the nodes that the source reaches and their edges, all of which stay there."""
        part, deg = self._part, np.diff(self.first)
        if part is not None and self.undirected and source in part.nodes:  # nodes of one part reach the same
            return part
        seen, front = np.zeros(len(self.nodes), bool), np.array([np.searchsorted(self.nodes, source)])
        seen[front] = True
        while len(front):
            to = self.dst[runs(self.first[front], deg[front])]
            front = np.unique(to[~seen[to]])
            seen[front] = True
        own = np.flatnonzero(seen)
        if len(own) == len(seen):
            return self.whole
        if part is None or not np.array_equal(part.nodes, self.nodes[own]):
            number = (np.cumsum(seen) - 1).astype(np.int32)
            self._part = part = Lists(self.nodes[own], np.repeat(np.arange(len(own), dtype=np.int32), deg[own]), number[self.dst[runs(self.first[own], deg[own])]], self.nodes, self.undirected)
        return part


class Lists(Neighbours):
    """Neighbours of node i (a place in ``nodes``): dst[first[i]:first[i+1]], in order of id; and the same backwards."""

    def __init__(self, nodes: np.ndarray, src: np.ndarray, dst: np.ndarray, every: np.ndarray | None = None, undirected: bool = False):
        """``src`` and ``dst`` are places, ordered by both; ``every``: ids of the graph that this is a closed part of; ``undirected``: each edge has one back."""
        super().__init__(nodes, np.append(0, np.cumsum(np.bincount(src, minlength=len(nodes)))), np.asarray(dst, np.int32), undirected)
        self.n, self.m, self.every = len(nodes), len(src), every
        self.src = np.asarray(src, np.int32)
        self.out_deg = np.diff(self.first)
        self.back = self.dst if undirected else self.src[np.argsort(self.dst, kind="stable")]
        self.back_first = self.first if undirected else np.append(0, np.cumsum(np.bincount(self.dst, minlength=self.n)))
        self.in_deg = np.diff(self.back_first)

    @cached_property
    def src(self) -> np.ndarray:
        return np.repeat(np.arange(self.n, dtype=np.int32), self.out_deg)

    @property
    def whole(self) -> Lists:
        return self

    def place(self, node: int) -> int:
        return int(np.searchsorted(self.nodes, node))

    def elsewhere(self, count: int) -> np.ndarray:
        """The least ids out of the part: their scores are 0."""
        return np.zeros(0, np.int64) if self.every is None or count <= 0 else np.setdiff1d(self.every[: self.n + count], self.nodes, assume_unique=True)[:count]

    # --- exact ------------------------------------------------------------
    def gathered(self, share: np.ndarray) -> np.ndarray:
        """Of each node, the sum of its in-neighbours' shares."""
        out, some = np.zeros(self.n), np.flatnonzero(self.in_deg)
        start = self.back_first[some]
        cuts = np.unique(np.append(np.searchsorted(start, np.arange(0, self.m, PASSED)), len(some)))
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):  # a bounded number of edges at a time
            a, b = start[lo], self.back_first[some[hi - 1] + 1]
            out[some[lo:hi]] = np.add.reduceat(share[self.back[a:b]], start[lo:hi] - a)
        return out

    def power(self, s: int, alpha: float, rounds: int) -> np.ndarray:
        mass, score = np.zeros(self.n), np.zeros(self.n)
        mass[s] = 1.0
        for _ in range(rounds):
            score += alpha * mass
            mass = self.gathered((1 - alpha) * mass / np.maximum(self.out_deg, 1))
        return score

    def accelerated(self, s: int, alpha: float, k: int, tol: float = 1e-10, most: int = 60) -> tuple[np.ndarray, int, bool]:
        """Chebyshev rounds until the k first are apart: (scores, rounds, separated). For undirected graphs.

        In the norm weighted by 1 / degree the error after i rounds is at most
        2 q^i / (1 + q^2i) of the first, with q = (1 - alpha) / (1 + sqrt(1 -
        (1 - alpha)^2)); so a node's error is at most that times the square
        root of its degree over the source's. Nodes whose upper bound is below
        the k-th lower bound are out of the race.
        """
        rho = 1 - alpha
        q = rho / (1 + math.sqrt(1 - rho * rho))
        cur, prev, w = np.zeros(self.n), np.zeros(self.n), 1.0
        scale = np.sqrt(self.out_deg / max(1, self.out_deg[s]))
        for i in range(most):
            w = 1.0 if i == 0 else 2 / (2 - rho * rho) if i == 1 else 1 / (1 - rho * rho * w / 4)
            sent = self.gathered(rho * cur / np.maximum(self.out_deg, 1))
            sent[s] += alpha
            cur, prev = w * (sent - prev) + prev, cur
            err = 2 * q ** (i + 1) / (1 + q ** (2 * i + 2)) * scale
            low = np.sort(cur - err)[::-1]
            if k < self.n:
                kth = low[k - 1]
                inside = cur - err >= kth - 1e-18
                rival = (cur + err)[~inside].max(initial=0.0)
                if inside.sum() == k and rival < kth:
                    return cur, i + 1, True
            if err.max() < tol:
                return cur, i + 1, k >= self.n
        return cur, most, False

    # --- pushes -----------------------------------------------------------
    def forward(self, residue: np.ndarray, reserve: np.ndarray, alpha: float, r_max: float) -> int:
        """Pushes in place until every residue is at most r_max * degree; the edges visited."""
        work = 0
        while True:
            act = np.flatnonzero(residue > r_max * self.out_deg)
            if not len(act):
                return work
            r = residue[act]
            residue[act] = 0
            reserve[act] += alpha * r
            size = self.out_deg[act]
            edge, share = np.cumsum(size), (1 - alpha) * r / np.maximum(size, 1)
            work += int(edge[-1])
            if edge[-1] > PASSED and 4 * edge[-1] > self.m:  # cheaper by what comes in to each node
                every = np.zeros(self.n)
                every[act] = share
                residue += self.gathered(every)
                continue
            cuts = np.unique(np.append(np.searchsorted(edge, np.arange(0, edge[-1], PASSED)), len(act)))
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                to = self.dst[runs(self.first[act[lo:hi]], size[lo:hi])]
                if len(to):
                    residue += np.bincount(to, np.repeat(share[lo:hi], size[lo:hi]), minlength=self.n)

    def reverse(self, targets: np.ndarray, alpha: float, threshold: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
        """Residues and reserves, a row for each target, and the edges visited."""
        c, n = len(targets), self.n
        residue, reserve, work = np.zeros(c * n), np.zeros(c * n), 0
        act = np.arange(c) * n + targets
        residue[act] = 1.0
        act = act[residue[act] > threshold[targets]]
        while len(act):
            r = residue[act]
            residue[act] = 0
            reserve[act] += alpha * r
            size = self.in_deg[act % n]
            edge = np.cumsum(size)
            if not edge[-1]:
                break
            # A bounded number of edges at a time.
            cuts = np.unique(np.append(np.searchsorted(edge, np.arange(0, edge[-1], CELLS)), len(act)))
            met = []
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                node, many = act[lo:hi] % n, size[lo:hi]
                to = self.back[runs(self.back_first[node], many)]
                key, sent = np.repeat(act[lo:hi] - node, many) + to, np.repeat((1 - alpha) * r[lo:hi], many) / self.out_deg[to]
                if 8 * len(key) < c * n:  # few cells change: only they are looked at
                    key, which = np.unique(key, return_inverse=True)
                    residue[key] += np.bincount(which, sent, minlength=len(key))
                    met.append(key)
                else:
                    residue += np.bincount(key, sent, minlength=c * n)
                    met.append(np.unique(key))
            over = met[0] if len(met) == 1 else np.unique(np.concatenate(met)) if met else act[:0]
            work += int(edge[-1])
            act = over[residue[over] > threshold[over % n]]
        return residue.reshape(c, n), reserve.reshape(c, n), work

    def reverse_some(self, targets: np.ndarray, alpha: float, threshold: np.ndarray, most_rows: int = 1 << 14):
        """``reverse`` without cells that nothing touches, for some targets at a time.

        Yields (targets, row, node, residue, reserve, edges visited), cells in
        order of row and node; as many targets as have at most CELLS of them.
        """
        lo, many = 0, min(256, most_rows)
        while lo < len(targets):
            got = self._reverse_cells(targets[lo : lo + many], alpha, threshold)
            if got is None:
                many = max(1, many // 4)
                continue
            yield targets[lo : lo + many], *got
            lo += many
            many = max(1, min(most_rows, int(many * min(4.0, CELLS / (2 * len(got[0]))))))

    def _reverse_cells(self, targets: np.ndarray, alpha: float, threshold: np.ndarray):
        """The cells of these targets; None if several targets have more than CELLS."""
        key, node = np.arange(len(targets)) * self.n + targets, targets.astype(np.int64)
        residue, reserve, work = np.ones(len(targets)), np.zeros(len(targets)), 0
        while True:
            act = np.flatnonzero(residue > threshold[node])
            if not len(act):
                return key // self.n, node, residue, reserve, work
            r, size = residue[act], self.in_deg[node[act]]
            residue[act] = 0
            reserve[act] += alpha * r
            work += int(size.sum())
            if len(targets) > 1 and (size.sum() > 2 * CELLS or len(key) > CELLS):
                return None
            to = self.back[runs(self.back_first[node[act]], size)]
            new, which = np.unique(np.repeat(key[act] - node[act], size) + to, return_inverse=True)
            sent = np.bincount(which, np.repeat((1 - alpha) * r, size) / self.out_deg[to], minlength=len(new))
            at = np.searchsorted(key, new)
            known = key[np.minimum(at, len(key) - 1)] == new
            residue[at[known]] += sent[known]
            if not known.all():
                at, new = at[~known], new[~known]
                key, node = np.insert(key, at, new), np.insert(node, at, new % self.n)
                residue, reserve = np.insert(residue, at, sent[~known]), np.insert(reserve, at, 0.0)

    # --- walks ------------------------------------------------------------
    def walk(self, at: np.ndarray, source: np.ndarray, name: np.ndarray, alpha: float, kind: str, seed: int, most: int = 240, mode: str = "xx", splice: tuple | None = None, packed: str = ""):
        """(walk, step, place) of the scored nodes: the last of each walk (``endpoint``) or all; and the steps taken.

        ``splice``: (hub number by place or -1, first, ends): a walk that comes
        to a hub takes one of the hub's stored ends instead of going on.
        ``packed``: see ``trails``; ``source`` and ``name`` are then one source
        and its first walk's number.
        """
        if packed:
            return self.trails(at, source, name, alpha, kind, seed, packed == "node", most)
        stop = stop_chance(kind, alpha)
        at, live = at.copy(), np.arange(len(at))
        walks, steps, places = [live], [np.zeros(len(at), np.int32)], [at.copy()]
        last, taken = np.zeros(len(at), np.int32), 0
        for step in range(most):
            if splice is not None and len(live):
                hub = splice[0][at[live]]
                met = live[hub >= 0]
                if len(met):
                    h = hub[hub >= 0]
                    size = splice[1][h + 1] - splice[1][h]
                    pick = np.minimum((uniform_array(seed, 7, source[met], name[met], step, mode=mode) * size).astype(np.int64), size - 1)
                    at[met] = splice[2][splice[1][h] + pick]
                    live = live[hub < 0]
            deg = self.out_deg[at[live]]
            go = (uniform_array(seed, STOP, source[live], name[live], step, mode=mode) >= stop) & (deg > 0)
            live, deg = live[go], deg[go]
            if not len(live):
                break
            slot = (uniform_array(seed, SLOT, source[live], name[live], step, mode=mode) * deg).astype(np.int64)
            at[live] = self.dst[self.first[at[live]] + slot]
            last[live] = step + 1
            taken += len(live)
            if kind != "endpoint":
                walks.append(live)
                steps.append(np.full(len(live), step + 1, np.int32))
                places.append(at[live])
        if kind == "endpoint":
            return np.arange(len(at)), last, at, taken
        return np.concatenate(walks), np.concatenate(steps), np.concatenate(places), taken

    def starts(self, residue: np.ndarray, count: int, seed: int, source: int, first: int = 0) -> np.ndarray:
        """Independent draws by residue, of the walks from number ``first`` on."""
        total = np.cumsum(residue)
        u = uniform_array(seed, START, np.full(count, source), np.arange(first, first + count), 0) * total[-1]
        return np.minimum(np.searchsorted(total, u, side="right"), np.flatnonzero(residue)[-1])

    def trails(self, at: np.ndarray, source: int, lo: int, alpha: float, kind: str, seed: int, by_node: bool, most: int = 240) -> tuple[np.ndarray, int]:
        """``walk`` of one source's walks from number ``lo`` on, at most 65,536 of them, all nodes scored, and the steps taken.

        A scored node is a number: walk, 32 bits for its place, 8 for the step,
        or (not ``by_node``) walk, step, place. They are in no order.

        What is hashed of all steps alike is hashed once, and lengths are drawn
        first, so that walks on their way are a prefix of all. For graphs whose
        nodes all have out-edges, where only draws end a walk.
        """
        name, size, far = np.arange(lo, lo + len(at)), np.zeros(len(at), np.int16), math.ceil(stop_chance(kind, alpha) * (1 << 52))
        live, h = np.arange(len(at), dtype=np.int32), hash_array(seed, STOP, source, name)
        for step in range(most):
            go = np.flatnonzero(bits_array(h, step) >= np.uint64(far))
            live, h = live[go], h[go]
            size[live] = step + 1
            if not len(live):
                break
        order = np.argsort(most - size, kind="stable")
        on = len(at) - np.cumsum(np.bincount(size, minlength=1))[:-1]  # walks that take each step
        walk, at, h, taken = order << 40, at[order], hash_array(seed, SLOT, source, name[order]), int(on.sum())
        out, end = np.empty(len(at) + taken, np.int64), 0
        for step in range(len(on) + 1):
            key = out[end : end + len(at)]
            np.left_shift(at, 8 if by_node else 0, out=key)
            key |= step << (0 if by_node else 32)
            key |= walk[: len(at)]
            end += len(at)
            if step == len(on):
                return out, taken
            at, h = at[: on[step]], h[: on[step]]
            slot = bits_array(h, step).astype(np.float64)
            slot *= 1 / (1 << 52)
            slot *= self.out_deg[at]
            place = slot.astype(np.int64)
            place += self.first[at]
            at = self.dst[place].astype(np.int64)

    def pilot(self, residue: np.ndarray, count: int, source: int, p: PprParams, seed: int, spent: list[int]) -> tuple[np.ndarray, np.ndarray]:
        """``pilot_moments`` of the walks that ``scored`` has."""
        s1, s2 = np.zeros(self.n), np.zeros(self.n)
        if p.walk_kind == "endpoint" or not self.out_deg.all():
            for w, place, x in self.scored(residue, count, source, p, seed, spent):
                a, b = pilot_moments(self, w, place, x)
                s1, s2 = s1 + a, s2 + b
            return s1, s2
        worth = weights(p.walk_kind, p.alpha, np.arange(256))
        for lo in range(0, count, WALKS):
            key, taken = self.walk(self.starts(residue, min(WALKS, count - lo), seed, source, lo), source, lo, p.alpha, p.walk_kind, seed, packed="node")
            spent.append(taken)
            key.sort()
            x = worth[key & 0xFF]
            key >>= 8
            edge = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
            per, node = np.add.reduceat(x, edge), key[edge] & 0xFFFFFFFF
            s1 += np.bincount(node, per, minlength=self.n)
            s2 += np.bincount(node, per * per, minlength=self.n)
        return s1, s2

    def scored(self, residue: np.ndarray, count: int, source: int, p: PprParams, seed: int, spent: list[int]):
        """(walk, place, score) of ``count`` walks from the residues, in order of walk, some at a time; ``spent`` gets the steps."""
        for lo in range(0, count, WALKS):
            size = min(WALKS, count - lo)
            at = self.starts(residue, size, seed, source, lo)
            if p.walk_kind != "endpoint" and self.out_deg.all():
                key, taken = self.walk(at, source, lo, p.alpha, p.walk_kind, seed, packed="step")
                key.sort()
                spent.append(taken)
                yield lo + (key >> 40), key & 0xFFFFFFFF, weights(p.walk_kind, p.alpha, key >> 32 & 0xFF)
                continue
            w, st, place, taken = self.walk(at, np.full(size, source), np.arange(lo, lo + size), p.alpha, p.walk_kind, seed)
            order = np.argsort(w, kind="stable")
            spent.append(taken)
            yield w[order], place[order], weights(p.walk_kind, p.alpha, st[order])


def stop_chance(kind: str, alpha: float) -> float:
    return 1 - math.sqrt(1 - alpha) if kind == "discount" else alpha


def weights(kind: str, alpha: float, step: np.ndarray) -> np.ndarray:
    return alpha * np.sqrt(1 - alpha) ** step if kind == "discount" else np.full(len(step), alpha if kind == "visit" else 1.0)


@dataclass
class Answer:
    node: np.ndarray
    score: np.ndarray
    lower: np.ndarray
    upper: np.ndarray
    certified: np.ndarray
    rounds: int = 0
    forward: int = 0
    reverse: int = 0
    steps: int = 0
    seconds: float = 0.0
    history: list[dict] = field(default_factory=list)


def certificates(lower: np.ndarray, upper: np.ndarray, left: int, fixpoint: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Which open nodes are in and which are out, with ``left`` places; with ``fixpoint`` until nothing changes."""
    n = len(lower)
    inside, outside = np.zeros(n, bool), np.zeros(n, bool)
    while True:
        open_ = ~inside & ~outside
        places, size = left - int(inside.sum()), int(open_.sum())
        if places <= 0:
            return inside, outside | open_
        if size <= places:
            return inside | open_, outside
        bar_in = -np.partition(-upper[open_], places)[places]
        bar_out = -np.partition(-lower[open_], places - 1)[places - 1]
        new_in, new_out = open_ & (lower > bar_in), open_ & (upper < bar_out)
        inside, outside = inside | new_in, outside | new_out
        if not fixpoint or not (new_in | new_out).any():
            return inside, outside


def pilot_moments(g: Lists, walk: np.ndarray, place: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sums over walks of a walk's score of each node, and of its square."""
    key = walk.astype(np.int64) * g.n + place
    order = np.argsort(key, kind="stable")
    key = key[order]
    edge = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    per = np.add.reduceat(x[order], edge)
    node = key[edge] % g.n
    return np.bincount(node, per, minlength=g.n), np.bincount(node, per * per, minlength=g.n)


def reverse_moments(state: np.ndarray, walk: np.ndarray, place: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The same for targets with a row of reverse residues each; ``walk`` is in order."""
    edge = np.flatnonzero(np.append(True, walk[1:] != walk[:-1]))
    s1, s2 = np.zeros(len(state)), np.zeros(len(state))
    step = max(1, CELLS // max(1, len(walk)))
    for lo in range(0, len(state), step):
        per = np.add.reduceat(state[lo : lo + step][:, place] * x, edge, axis=1)
        s1[lo : lo + step], s2[lo : lo + step] = per.sum(axis=1), (per * per).sum(axis=1)
    return s1, s2


def cell_moments(rows: int, row: np.ndarray, node: np.ndarray, residue: np.ndarray, n: int, walk: np.ndarray, place: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``reverse_moments`` of states that hold touched cells only; cells in order of row."""
    order = np.argsort(place, kind="stable")
    first, walk, x = np.searchsorted(place[order], np.arange(n + 1)), walk[order].astype(np.int64), x[order]
    size = first[node + 1] - first[node]
    live = np.flatnonzero((residue > 0) & (size > 0))
    row, node, residue, size = row[live], node[live], residue[live], size[live]
    s1, s2, most = np.zeros(rows), np.zeros(rows), int(walk.max(initial=0)) + 1
    upto = np.cumsum(np.bincount(row, size, minlength=rows))
    lo = 0
    while lo < rows and len(live):  # a bounded number of meetings at a time, one row at least
        hi = max(lo + 1, int(np.searchsorted(upto, (upto[lo - 1] if lo else 0) + CELLS, side="right")))
        a, b = np.searchsorted(row, [lo, hi])
        at = runs(first[node[a:b]], size[a:b])
        key = np.repeat(row[a:b] * most, size[a:b]) + walk[at]
        by = np.argsort(key, kind="stable")
        key = key[by]
        edge = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else key
        if len(edge):
            per, of = np.add.reduceat((np.repeat(residue[a:b], size[a:b]) * x[at])[by], edge), key[edge] // most
            s1 += np.bincount(of, per, minlength=rows)
            s2 += np.bincount(of, per * per, minlength=rows)
        lo = hi
    return s1, s2


def row_states(g: Lists, targets: np.ndarray, alpha: float, limit: np.ndarray, block: int):
    """(targets, what their reserves make of residues, largest residues, moments of walks, edges visited), some targets at a time."""
    for lo in range(0, len(targets), block):
        t = targets[lo : lo + block]
        res, bank, work = g.reverse(t, alpha, limit)
        yield t, lambda r, bank=bank: bank @ r, res.max(axis=1), lambda w, place, x, res=res: reverse_moments(res, w, place, x), work


def cell_states(g: Lists, targets: np.ndarray, alpha: float, limit: np.ndarray):
    """The same by touched cells."""
    for t, row, node, res, bank, work in g.reverse_some(targets, alpha, limit):
        met = lambda r, t=t, row=row, node=node, bank=bank: np.bincount(row, bank * r[node], minlength=len(t))
        moments = lambda w, place, x, t=t, row=row, node=node, res=res: cell_moments(len(t), row, node, res, g.n, w, place, x)
        yield t, met, np.maximum.reduceat(res, np.searchsorted(row, np.arange(len(t)))), moments, work


def half_widths(s2: np.ndarray, walks: int, r_sum: float, top: np.ndarray, n: int, p: PprParams, exponent: float) -> np.ndarray:
    if r_sum <= 0:
        return np.zeros(len(s2))
    reach = np.ones(len(s2)) if p.range_mode == "paper" else top * (1 + math.sqrt(1 - p.alpha) if p.walk_kind == "discount" else 1.0)
    ln = log_failure(n, walks, exponent)
    return r_sum * (np.sqrt(2 * s2 * ln / walks) + 3 * reach * ln / walks)


def precise_topk(g: Lists, source: int, k: int, rho: float = 1.0, p: PprParams | None = None, exclude_source: bool = False) -> Answer:
    """The adaptive method for one source; see ``adaptive``."""
    p, began = p or PprParams(), time.perf_counter()
    if p.walk_kind == "visit":
        raise ValueError("a visit walk's score has no bound, so it certifies nothing")
    n, m, s = g.n, g.m, g.place(source)
    k = min(k, n - int(exclude_source))
    need = math.ceil(rho * k - 1e-12)
    residue, reserve = np.zeros(n), np.zeros(n)
    residue[s] = 1.0
    open_ = np.arange(n)
    if exclude_source:
        open_ = open_[open_ != s]
    pilot_size = pilot_schedule(m, n)
    exponent = p.fail_exponent + (math.log(p.max_rounds) / math.log(max(n, 2)) if p.gate == "budget" else 0.0)
    r_f, fixed_open = pilot_size["r_max_forward"], len(open_)
    kept: list[tuple[np.ndarray, ...]] = []
    out = Answer(*[np.zeros(0)] * 5)
    n_in, loop_no, step, pilot = 0, 0, 0, np.zeros(n)
    while True:
        wide = p.gate == "budget" and len(open_) * math.sqrt(m) > p.reverse_budget * m
        back = p.use_reverse and step > 0 and not wide
        if p.fallback == "power" and step > 0 and len(open_) * math.sqrt(m) * p.growth**loop_no > m * rounds_for(p.alpha, p.gap_min):
            score = g.power(s, p.alpha, rounds_for(p.alpha, p.gap_min))[open_]
            low = up = score
            up = score + p.gap_min
            beta, est = np.full(len(open_), p.gap_min / 8), score
            out.forward += m * rounds_for(p.alpha, p.gap_min)
            walks = 0
        else:
            size = fixed_open if p.fixed_open else len(open_)
            if step == 0 or not back:
                r_f = r_f if step == 0 else r_f / 4
                walks = max(p.least_walks, int(p.walk_factor * pilot_size["n_walks"] * min(1.0, 4.0 ** (step - 3)) if p.gate == "budget" else p.walk_factor * pilot_size["n_walks"] * (1 if step == 0 else 2**step)))
            else:
                plan = loop_schedule(m, n, size, loop_no, p.growth)
                r_f, walks = min(r_f, plan["r_max_forward"]), max(p.least_walks, int(p.walk_factor * plan["n_walks"]))
            if p.use_forward:
                out.forward += g.forward(residue, reserve, p.alpha, r_f)
            r_sum = float(residue.sum())
            if p.gate == "budget" and p.use_forward and step > 0:
                # A share f of the residues with a share f of the walks has bounds as narrow: pushing to there costs some passes over the edges, and walks grow without end.
                scheduled, most = r_sum, max(p.least_walks, int(MOST_STEPS * m * stop_chance(p.walk_kind, p.alpha)))
                planned, deep = walks, r_f
                while r_sum > 0 and planned * (r_sum / scheduled) > most:
                    deep /= 4
                    out.forward += g.forward(residue, reserve, p.alpha, deep)
                    r_sum = float(residue.sum())
                if deep < r_f:
                    walks = max(p.least_walks, math.ceil(planned * (r_sum / scheduled)))
            seed, spent = p.seed * 1009 + step, []
            trails = g.scored(residue, walks if r_sum > 0 else 0, source, p, seed, spent)
            if not back:
                s1, s2 = g.pilot(residue, walks if r_sum > 0 else 0, source, p, seed, spent)
                s1, s2, base, top = s1[open_], s2[open_], reserve[open_], np.ones(len(open_))
            else:
                r_b = loop_schedule(m, n, 1, loop_no, p.growth)["r_max_reverse"]
                limit = np.full(n, r_b) if p.push_rule == "flat" else r_b * np.sqrt(g.in_deg / np.where(pilot > 0, pilot, 1.0 / n))
                s1, s2, base, top = (np.zeros(len(open_)) for _ in range(4))
                block = max(1, CELLS // n)
                states = cell_states(g, open_, p.alpha, limit) if n > MOST_DENSE else row_states(g, open_, p.alpha, limit, block)
                if (n > MOST_DENSE or len(open_) > block) and walks <= KEPT_WALKS:
                    trails = list(trails)
                lo = 0
                for t, met_residue, largest, moments, work in states:
                    at = slice(lo, lo + len(t))
                    out.reverse += work
                    base[at], top[at] = reserve[t] + met_residue(residue), largest
                    if lo and walks > KEPT_WALKS:  # the same walks again
                        trails = g.scored(residue, walks if r_sum > 0 else 0, source, p, seed, [])
                    for w, place, x in trails:
                        a, b = moments(w, place, x)
                        s1[at] += a
                        s2[at] += b
                    lo += len(t)
                loop_no += 1
            out.steps += sum(spent)
            mean, s2 = s1 / walks, s2 / walks
            est = base + r_sum * mean
            spread = s2 if p.spread == "raw" else np.maximum(s2 - mean * mean, 0)
            beta = half_widths(spread, walks, r_sum, top, n, p, exponent)
            low, up = np.maximum(est - beta, 0), np.minimum(est + beta, 1)
            if p.use_envelope:
                # Scores out of a node sum to one, so the walk part is at most r_sum times the largest residue.
                low, up = np.maximum(low, base), np.minimum(up, base + r_sum * top)
                beta = np.minimum(beta, (up - low) / 2)
            if step == 0:
                pilot[open_] = est
        step += 1
        inside, outside = certificates(low, up, k - n_in, p.fixpoint)
        kept.append(tuple(x[inside] for x in (open_, est, low, up)))
        n_in += int(inside.sum())
        still = ~inside & ~outside
        out.history.append({"step": step, "open": int(still.sum()), "accepted": n_in, "walks": walks, "forward": out.forward, "reverse": out.reverse, "steps": out.steps, "r_sum": float(residue.sum()), "beta": float(beta[still].max(initial=0.0)), "backward": back})
        open_, est, low, up, beta = (x[still] for x in (open_, est, low, up, beta))
        spent = out.forward + out.reverse + out.steps
        if n_in >= need or not len(open_) or beta.max() <= p.gap_min / 4 or step >= p.max_rounds or (p.budget_edges and spent > p.budget_edges):
            break
    node, score, lower, upper = (np.concatenate(x) for x in zip(*kept, strict=True))
    fill = np.lexsort((open_, -np.round(est, 12)))[: max(0, k - len(node))]
    certified = np.append(np.ones(len(node), bool), np.zeros(len(fill), bool))
    node, score, lower, upper = (np.append(a, b[fill]) for a, b in ((node, open_), (score, est), (lower, low), (upper, up)))
    order = np.lexsort((node, -np.round(score, 12)))[:k]
    out.node, out.score, out.lower, out.upper, out.certified = node[order].astype(np.int64), score[order], lower[order], upper[order], certified[order]
    out.rounds, out.seconds = step, time.perf_counter() - began
    return out


def push_walk(g: Lists, source: int, eps: float = 0.5, delta: float | None = None, p_fail: float | None = None, alpha: float = 0.2, seed: int = 7, index: tuple | None = None) -> tuple[np.ndarray, int]:
    """Scores by forward push and walks from what is left, and the work. ``index``: (first, ends) of stored walks."""
    from ..baselines.push_walk import walks_needed

    w = walks_needed(eps, delta or 1 / g.n, p_fail or 1 / g.n)
    s, residue, reserve = g.place(source), np.zeros(g.n), np.zeros(g.n)
    residue[s] = 1.0
    work = g.forward(residue, reserve, alpha, 1 / math.sqrt(g.m * w))
    left = np.flatnonzero(residue > 0)
    count = np.ceil(residue[left] * w).astype(np.int64)
    worth = np.repeat(residue[left] / count, count)
    if index is None:
        at = np.repeat(left, count)
        _, _, ends, taken = g.walk(at, np.full(len(at), source), np.arange(len(at)), alpha, "endpoint", seed)
        work += taken
    else:
        ends = index[1][runs(index[0][left], count)]
        work += len(ends)
    return reserve + np.bincount(ends, worth, minlength=g.n), work


def walk_index(g: Lists, eps: float = 0.5, delta: float | None = None, p_fail: float | None = None, alpha: float = 0.2, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """(first, ends): as many stored walks of each node as any query can ask for."""
    from ..baselines.push_walk import walks_needed

    w = walks_needed(eps, delta or 1 / g.n, p_fail or 1 / g.n)
    count = np.ceil(g.out_deg * w / math.sqrt(g.m * w)).astype(np.int64) + 1
    at = np.repeat(np.arange(g.n), count)
    _, _, ends, _ = g.walk(at, g.nodes[at], np.arange(len(at)), alpha, "endpoint", seed)
    return np.append(0, np.cumsum(count)), ends.astype(np.int32)


def hub_index(g: Lists, hubs: int, r_max: float, walks: int, alpha: float = 0.2, seed: int = 9) -> dict:
    """Reverse states of the nodes of largest in-degree, and stored ends of walks from them."""
    chosen = np.sort(np.lexsort((g.nodes, -g.in_deg))[:hubs])
    res, bank, _ = g.reverse(chosen, alpha, np.full(g.n, r_max))
    at = np.repeat(chosen, walks)
    _, _, ends, _ = g.walk(at, g.nodes[at], np.arange(len(at)), alpha, "endpoint", seed)
    number = np.full(g.n, -1, np.int64)
    number[chosen] = np.arange(len(chosen))
    kept = [np.flatnonzero((a > 0) | (b > 0)) for a, b in zip(res, bank, strict=True)]
    return {"number": number, "first": np.arange(len(chosen) + 1) * walks, "ends": ends.astype(np.int32), "states": [(i.astype(np.int32), a[i], b[i]) for i, a, b in zip(kept, res, bank, strict=True)]}


def bidirectional(g: Lists, source: int, eps: float = 0.5, delta: float | None = None, p_fail: float | None = None, alpha: float = 0.2, seed: int = 5, index: dict | None = None) -> tuple[np.ndarray, int]:
    """Scores of all nodes: walks from the source meet reverse pushes from every target; hubs have theirs stored, and end walks."""
    from ..baselines.bidirectional import settings_of

    r_max, walks = settings_of(g.n, g.m, eps, delta, p_fail)
    s, limit = g.place(source), np.full(g.n, r_max)
    splice = None if index is None else (index["number"], index["first"], index["ends"])
    _, _, ends, work = g.walk(np.full(walks, s), np.full(walks, source), np.arange(walks), alpha, "endpoint", seed, splice=splice)
    share, score = np.bincount(ends, minlength=g.n) / walks, np.zeros(g.n)
    live = np.arange(g.n)
    if index is not None:
        for t in np.flatnonzero(index["number"] >= 0):
            i, res, bank = index["states"][index["number"][t]]
            score[t] = res @ share[i] + bank[i == s].sum()
        live = live[index["number"] < 0]
    block = max(1, CELLS // g.n)
    for lo in range(0, len(live), block):
        t = live[lo : lo + block]
        res, bank, more = g.reverse(t, alpha, limit)
        score[t] = res @ share + bank[:, s]
        work += more
    return score, work


def ranked(score: np.ndarray, nodes: np.ndarray, k: int) -> np.ndarray:
    """Places of the first k, by score (12 digits), ties by node."""
    return np.lexsort((nodes, -np.round(score, 12)))[:k]
