"""The learner in one task: the same search, bound, ties and steps as the distributed mode, over numpy arrays.

All series lie in one array of symbol codes, with a border after every segment. A node of the search is a run with the
places at which it starts and its distance there; its children extend it by a symbol. Nodes are kept between rounds, since only
the weights change; those of a level are worked out at once.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from .loss import LOSSES, SCALE, Settings, bound, penalty, slope_at, step_length

BORDER = -1


@dataclass
class Node:
    """A run, the series that have it, and the feature's value there."""

    run: tuple
    series: np.ndarray
    x: np.ndarray


def _ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Places from each start on, so many each, one after the other."""
    return np.repeat(starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())


@dataclass
class Block:
    """Nodes of k symbols. Node i has the places from edges[i] to edges[i + 1] of at and dist, and so its series by cuts."""

    k: int
    edges: np.ndarray
    at: np.ndarray
    dist: np.ndarray
    cuts: np.ndarray
    series: np.ndarray
    least: np.ndarray

    def sizes(self, own: np.ndarray) -> np.ndarray:
        return self.edges[own + 1] - self.edges[own]

    def take(self, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of nodes and distances there, which are not kept: a node is expanded once."""
        sizes = self.sizes(own)
        spot = _ranges(self.edges[own], sizes)
        out = self.at[spot], self.dist[spot]
        rest = np.ones(len(self.at), bool)
        rest[spot] = False
        self.at, self.dist = self.at[rest], self.dist[rest]
        left = np.diff(self.edges)
        left[own] = 0
        self.edges = np.r_[0, np.cumsum(left)]
        return out

    def series_of(self, own: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Series of nodes, least distances there, and where each node begins."""
        if len(own) == len(self.cuts) - 1:
            return self.series, self.least, self.cuts[:-1]
        sizes = self.cuts[own + 1] - self.cuts[own]
        spot = _ranges(self.cuts[own], sizes)
        return self.series[spot], self.least[spot], np.cumsum(sizes) - sizes


@dataclass
class Fit:
    beta: dict[tuple, float] = field(default_factory=dict)
    order: dict[tuple, int] = field(default_factory=dict)
    trace: list[dict] = field(default_factory=list)


class Corpus:
    """segments: for each series a list of sequences of symbols. Symbols are sorted; letters keep their alphabet's order."""

    def __init__(self, segments: list[list], alphabet: list | None = None):
        self.alphabet = alphabet or sorted({s for row in segments for seg in row for s in seg})
        code = {s: i for i, s in enumerate(self.alphabet)}
        flat, owner, word = [], [], 1
        for i, row in enumerate(segments):
            for seg in row:
                flat.extend(code.get(s, BORDER) for s in seg)
                flat.append(BORDER)
                owner.extend([i] * (len(seg) + 1))
                word = max(word, len(seg))
        self.text, self.owner = np.array(flat + [BORDER], dtype=np.int32), np.array(owner + [len(segments)], dtype=np.int32)
        self.n, self.word = len(segments), word

    def names(self, run: tuple) -> list:
        return [self.alphabet[c] for c in run]


class Searcher:
    """Nodes are numbers. A block has the children that one expansion made: of each its series, and its places until it is expanded itself."""

    def __init__(self, corpus: Corpus, settings: Settings):
        self.c, self.s = corpus, settings
        self.max_len = settings.max_len or corpus.word
        n = len(corpus.text) - 1
        root = Block(0, np.array([0, n]), np.arange(n, dtype=np.int32), np.zeros(n, dtype=np.int16), np.zeros(1, int), np.zeros(0, np.int32), np.zeros(0, np.int16))
        self.blocks, self.first = [root], [0]
        # Of every node: parent, symbol, first child (-1 before it is expanded) and number of children.
        self.parent, self.symbol, self.child, self.many = (np.array([x]) for x in (-1, -1, -1, 0))

    def _parts(self, nodes: np.ndarray):
        """(block, which of nodes it has, their places in it); nodes may lie in any order."""
        where = np.searchsorted(self.first, nodes, side="right") - 1
        for b in np.unique(where):
            which = np.flatnonzero(where == b)
            yield self.blocks[b], which, nodes[which] - self.first[b]

    def _expand(self, nodes: np.ndarray, k: int) -> None:
        """Children of nodes of k symbols, in one block."""
        A, theta = len(self.c.alphabet), self.s.theta
        parts = [(np.repeat(which, block.sizes(own)), *block.take(own)) for block, which, own in self._parts(nodes)]
        up, at, dist = (np.concatenate(x) for x in zip(*parts, strict=True))
        nxt = self.c.text[at + k]
        live = nxt != BORDER
        up, at, dist, nxt = up[live], at[live], dist[live], nxt[live]
        if theta:
            made = []
            for sym in range(A):
                d = dist + np.abs(nxt - sym)
                ok = d <= theta
                made.append((up[ok] * A + sym, at[ok], d[ok].astype(np.int16)))
            key, at, dist = (np.concatenate(x) for x in zip(*made, strict=True))
        else:
            key = up * A + nxt
        order = np.argsort(key.astype(np.uint16) if len(nodes) * A <= 1 << 16 else key, kind="stable")
        key, at, dist = key[order], at[order], dist[order]
        cuts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, int)
        if theta and len(cuts):
            # Only runs that occur.
            occurs = np.minimum.reduceat(dist, cuts) == 0
            held = np.repeat(occurs, np.diff(np.r_[cuts, len(key)]))
            key, at, dist = key[held], at[held], dist[held]
            cuts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, int)
        own = self.c.owner[at]
        fresh = np.r_[True, (key[1:] != key[:-1]) | (own[1:] != own[:-1])] if len(key) else np.zeros(0, bool)
        first = np.flatnonzero(fresh)
        least = np.minimum.reduceat(dist, first) if len(first) else dist
        self.first.append(len(self.parent))
        self.blocks.append(Block(k + 1, np.r_[cuts, len(key)], at, dist, np.r_[np.searchsorted(first, cuts), len(first)], own[first], least))
        up, sym = key[cuts] // A, key[cuts] % A
        self.child[nodes] = len(self.parent) + np.searchsorted(up, np.arange(len(nodes)))
        self.many[nodes] = np.bincount(up, minlength=len(nodes))
        fill = np.full(len(cuts), -1)
        self.parent, self.symbol = np.r_[self.parent, nodes[up]], np.r_[self.symbol, sym]
        self.child, self.many = np.r_[self.child, fill], np.r_[self.many, fill + 1]

    def children(self, nodes: np.ndarray, k: int) -> np.ndarray:
        """Those of nodes of k symbols; in the order of runs if nodes are."""
        if k >= self.max_len:
            return np.zeros(0, int)
        new = nodes[self.child[nodes] < 0]
        if len(new):
            self._expand(new, k)
        return _ranges(self.child[nodes], self.many[nodes])

    def run(self, node: int) -> tuple:
        out = []
        while node:
            out.append(int(self.symbol[node]))
            node = self.parent[node]
        return tuple(reversed(out))

    def _masses(self, nodes: np.ndarray, weight: np.ndarray, sign: np.ndarray):
        """Sums of weights over the series of each node, of either class, and those that the bound takes."""
        s, out = self.s, np.zeros((4, len(nodes)), np.int64)
        plain = np.where(sign, weight, 0), np.where(sign, 0, weight)
        for block, which, own in self._parts(nodes):
            series, least, starts = block.series_of(own)
            if s.weight == "indicator":
                sums = [np.add.reduceat(v[series], starts) for v in plain]
                sums += sums
            else:
                mass = np.rint(weight[series] * s.x(np.arange(s.theta + 1), block.k, self.c.word)[least]).astype(np.int64)
                up = sign[series]
                sums = [np.add.reduceat(np.where(side, mass, 0), starts) for side in (up, ~up)]
                sums += [np.add.reduceat(v[series], starts) for v in plain] if s.weight == "similarity_len" else sums
            out[:, which] = sums
        return out

    def best(self, weight: np.ndarray, y: np.ndarray, beta: dict[tuple, float]) -> tuple[float, Node | None, int, int]:
        """The run of largest |derivative|, level by level; runs whose bound does not beat the best so far are not extended."""
        s, found, visited, pruned = self.s, None, 0, 0
        below: dict[tuple, float] = {}
        for run, b in beta.items():
            if b:
                size = abs(s.alpha * np.sign(b) + (1 - s.alpha) * b)
                for k in range(1, len(run) + 1):
                    below[run[:k]] = max(below.get(run[:k], 0.0), size)
        # Runs of the model and what they begin with, as far as they are nodes.
        known = {(): 0}
        level, k, winner = np.zeros(1, int), 0, 0
        while len(level):
            nodes = self.children(level, k)
            k += 1
            if not len(nodes):
                break
            visited += len(nodes)
            p, q, *top = self._masses(nodes, weight, y > 0)
            slope, most = (q - p) / SCALE, np.maximum(*top) / SCALE
            g = np.copysign(np.maximum(np.abs(slope) - s.C * s.alpha, 0.0), slope)
            mu = most - np.minimum(s.C * s.alpha, most)
            for run in {r for r in (*below, *beta) if len(r) == k and r[:-1] in known}:
                up = known[run[:-1]]
                own = np.arange(self.child[up], self.child[up] + self.many[up]) if self.child[up] >= 0 else np.zeros(0, int)
                own = own[self.symbol[own] == run[-1]]
                spot = np.flatnonzero(nodes == own[0]) if len(own) else own
                if len(spot):
                    i = spot[0]
                    known[run] = int(own[0])
                    g[i] = slope_at(float(slope[i]), beta.get(run, 0.0), s.C, s.alpha)
                    mu[i] = bound(int(top[0][i]), int(top[1][i]), below.get(run, 0.0), s.C, s.alpha)
            if k >= s.min_len:
                # Nodes lie in the order of runs, so the first of equals is the one to take.
                i = int(np.argmax(np.abs(g)))
                if g[i] and (found is None or abs(g[i]) > abs(found)):
                    found, winner = float(g[i]), int(nodes[i])
            live = mu > (abs(found) if found else 0.0) if s.prune else np.ones(len(nodes), bool)
            level = nodes[live]
            pruned += len(nodes) - len(level)
        return found or 0.0, (self._node(winner) if found else None), visited, pruned

    def _node(self, node: int) -> Node:
        ((block, _, own),) = self._parts(np.array([node]))
        series, least, _ = block.series_of(own)
        return Node(self.run(node), series, np.asarray(self.s.x(least.astype(int), block.k, self.c.word), dtype=float))


def fit(corpus: Corpus, y: np.ndarray, settings: Settings, searcher: Searcher | None = None) -> Fit:
    """y: +1 or -1 for each series. Greedy coordinate descent: find the steepest run, move along it as far as it pays."""
    loss, out = LOSSES[settings.loss], Fit()
    find = searcher or Searcher(corpus, settings)
    score = np.zeros(corpus.n)
    objective = float(loss.value(y * score).sum())
    for it in range(1, settings.max_iter + 1):
        weight = np.rint(-loss.slope(y * score) * SCALE).astype(np.int64)
        g, node, visited, pruned = find.best(weight, y, out.beta)
        if node is None or abs(g) <= settings.eps:
            break
        old = out.beta.get(node.run, 0.0)
        rest = penalty(out.beta, settings.C, settings.alpha) - penalty({"": old}, settings.C, settings.alpha)
        fixed = objective - penalty(out.beta, settings.C, settings.alpha) - float(loss.value(y[node.series] * score[node.series]).sum())

        def values(changes, node=node, old=old, rest=rest, fixed=fixed):
            m, dx = y[node.series] * score[node.series], y[node.series] * node.x
            return [fixed + float(loss.value(m + d * dx).sum()) + rest + penalty({"": old + d}, settings.C, settings.alpha) for d in changes]

        delta = step_length(values, g)
        fresh = values([delta])[0]
        out.beta[node.run] = old + delta
        out.order.setdefault(node.run, it)
        score[node.series] += delta * node.x
        out.trace.append({"iter": it, "feature": node.run, "grad": g, "step": delta, "objective": fresh, "visited": visited, "pruned": pruned})
        done = objective - fresh <= settings.tol * objective
        objective = fresh
        if done:
            break
    out.beta = {r: b for r, b in out.beta.items() if b}
    return out


def scores(corpus: Corpus, beta: dict[tuple, float], settings: Settings) -> np.ndarray:
    """Of each series of the corpus, which must have the model's alphabet; one pass of its symbols per feature."""
    out = np.zeros(corpus.n)
    text, size = corpus.text, len(corpus.text)
    for run, b in beta.items():
        k = len(run)
        if k >= size:
            continue
        d = np.zeros(size - k, dtype=np.int32)
        for j, sym in enumerate(run):
            c = text[j : size - k + j]
            d += np.where(c == BORDER, 1 << 20, np.abs(c - sym) if settings.theta else (c != sym))
        ok = np.flatnonzero(d <= settings.theta)
        if len(ok):
            own = corpus.owner[ok]
            first = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
            out[own[first]] += b * settings.x(np.minimum.reduceat(d[ok], first), k, corpus.word)
    return out
