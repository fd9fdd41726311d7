"""Gradient-boosted trees of the sampling access pattern: shards ship histograms, trees grow leaf by leaf."""

from __future__ import annotations

from dataclasses import dataclass
from heapq import heapify, heappop, heappush

import numpy as np

#: Fixed values of ours: the weight in leaf values and gains, and the least rows of a leaf.
LAMBDA, LEAST_ROWS = 1.0, 5
LEAST_GAIN = 1e-12
#: Rows that trees are routed over and counted at a time: what a pass makes of them stays in the processor's cache.
CHUNK = 1 << 16


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 0.5 * (1.0 + np.tanh(0.5 * z))


def columns_of(bins_x: np.ndarray) -> np.ndarray:
    """Rows of bins as columns of bytes, each in one piece."""
    return np.ascontiguousarray(bins_x.T, np.uint8)


def paired(columns: np.ndarray) -> np.ndarray | None:
    """Two columns of bins below 16 in one of bytes each, the last alone if there is an odd one; None where bins are more."""
    if columns.max(initial=0) > 15:
        return None
    out = columns[::2] << 4
    out[: len(columns) // 2] |= columns[1::2]
    return out


class Tree:
    """A binary tree by arrays: rows with more than ``bin`` at ``feature`` go right; a node without feature is a leaf."""

    def __init__(self):
        self.feature, self.bin, self.left, self.right, self.value = ([] for _ in range(5))

    def add(self, value: float = 0.0) -> int:
        for column, v in ((self.feature, -1), (self.bin, 0), (self.left, -1), (self.right, -1), (self.value, value)):
            column.append(v)
        return len(self.feature) - 1

    def split(self, node: int, feature: int, at: int, left: int, right: int) -> None:
        self.feature[node], self.bin[node], self.left[node], self.right[node] = feature, at, left, right

    def route(self, columns: np.ndarray) -> np.ndarray:
        """The leaf of each row of ``columns`` (see columns_of): split by split, over whole columns of small numbers."""
        small = np.uint8 if len(self.feature) < 256 else np.uint32
        node = np.zeros(columns.shape[1], small)
        for k, f in enumerate(self.feature):  # a node comes after the one it is a child of
            if f >= 0:
                here = node == k
                right = here & (columns[f] > self.bin[k])
                # Unsigned numbers wrap around, so this moves rows of k to the left child and then on to the right one.
                node += here.view(np.uint8).astype(small, copy=False) * small((self.left[k] - k) % (1 << (8 * node.itemsize)))
                node += right.view(np.uint8).astype(small, copy=False) * small((self.right[k] - self.left[k]) % (1 << (8 * node.itemsize)))
        return node

    def ends(self, asked: list[int] | None = None) -> list[int]:
        """Leaves from left to right; with ``asked``, these nodes and the tops of what leads to none of them."""
        kept = None
        if asked is not None:
            kept = set(asked)
            for k in range(len(self.feature) - 1, -1, -1):  # a node comes after the one it is a child of
                if self.feature[k] >= 0 and (self.left[k] in kept or self.right[k] in kept):
                    kept.add(k)
            kept -= set(asked)
        out, todo = [], [0]
        while todo:
            k = todo.pop()
            if self.feature[k] < 0 or (kept is not None and k not in kept):
                out.append(k)
            else:
                todo += [self.right[k], self.left[k]]
        return out

    def masks(self, ends: list[int], n_features: int, in_pairs: bool) -> np.ndarray:
        """By column and byte in it: which of ``ends`` (at most 64, by bits from the lowest) a row may still reach. The lowest
        bit that all columns of a row leave is its end: a split that sends the row right clears all that lies to the left."""
        kind = next(t for t in (np.uint8, np.uint16, np.uint32, np.uint64) if len(ends) <= 8 * t().itemsize)
        full = (1 << (8 * kind().itemsize)) - 1
        one, below = np.full((n_features, 16 if in_pairs else 256), full, kind), {k: 1 << i for i, k in enumerate(ends)}
        for k in range(len(self.feature) - 1, -1, -1):
            if k not in below and self.feature[k] >= 0 and self.left[k] in below:
                left, right = self.left[k], self.right[k]
                below[k] = below[left] | below[right]
                one[self.feature[k], self.bin[k] + 1 :] &= kind(full ^ below[left])
        if not in_pairs:
            return one
        if n_features % 2:
            one = np.concatenate([one, np.full((1, 16), full, kind)])
        return (one[::2, :, None] & one[1::2, None, :]).reshape(-1, 256)

    def reaching(self, ends: list[int], values: np.ndarray, n_features: int, in_pairs: bool):
        """A function that gives the one of ``values`` that belongs to the end of each row, of columns or, ``in_pairs``, of them."""
        if len(ends) == 1:
            return lambda columns, pairs: np.full(columns.shape[1], values[0])
        if len(ends) > 64:
            at = {k: i for i, k in enumerate(ends)}
            back = np.zeros(len(self.feature), values.dtype)
            for k, f in enumerate(self.feature):  # what lies below an end has its value
                if k in at:
                    back[k] = values[at[k]]
                    if f >= 0:
                        at |= {self.left[k]: at[k], self.right[k]: at[k]}
            return lambda columns, pairs: back[self.route(columns)]
        tables = [(f, t) for f, t in enumerate(self.masks(ends, n_features, in_pairs)) if (t != t[0]).any()]

        def run(columns: np.ndarray, pairs: np.ndarray | None) -> np.ndarray:
            by, on = pairs if in_pairs else columns, None
            for f, table in tables:
                one = np.take(table, by[f])
                on = one if on is None else np.bitwise_and(on, one, out=on)
            on &= -on
            on -= on.dtype.type(1)
            return np.take(values, np.bitwise_count(on))

        return run

    def leaf_values(self) -> list[float]:
        return [v for v, f in zip(self.value, self.feature, strict=True) if f < 0]


@dataclass
class Growing:
    """A tree that is being grown: what is known of its nodes, its present leaves, and whose histograms are asked for.

    Nodes beyond the leaves are expanded ahead of need, as many as may still be wanted, so that a histogram pass serves a
    whole level although leaves are split one by one, the best first.
    """

    tree: Tree
    leaves: list[int]
    asked: list[int]
    total: dict[int, tuple[float, float, float]]
    best: dict[int, tuple | None]


@dataclass
class Boosting:
    """Sampling pattern: trees from merged histograms. A configuration has ``rate`` and ``leaves``.

    Features are bins, whole numbers below 256. Of all leaves the one with the greatest gain is split, until ``leaves`` are
    there; ties go to the lowest leaf, feature and bin. With ``sample`` below 1 a round's histograms and leaf values are
    estimates from a share of the rows, which each shard draws for itself anew in every round.
    """

    bins: int = 16
    sample: float = 1.0
    seed: int = 0
    pattern: str = "sampling"

    def drawn(self, n: int, *key: int) -> np.ndarray:
        """Which of n rows the statistics of ``key`` (group, shard, round) are taken from: the same in every pass of a round."""
        if self.sample >= 1:
            return np.ones(n, bool)
        return np.random.default_rng([self.seed, *(k & 0xFFFFFFFF for k in key)]).random(n) < self.sample

    def histograms(self, bins_x: np.ndarray, leaf: np.ndarray, g: np.ndarray, h: np.ndarray, n_leaves: int, features: int = 0) -> np.ndarray:
        """(leaf, feature, bin, [sum g, sum h, count]): what a shard ships, whatever its number of rows. With ``features``, so many
        are in pairs (see paired): two of them are counted together, and their sums taken apart."""
        by = bins_x.T
        out = np.zeros((n_leaves, features or len(by), self.bins, 3))
        cells = 256 if features else self.bins
        base = leaf.astype(np.intp) * cells
        at = np.empty_like(base)
        for f in range(len(by)):
            np.add(base, by[f], out=at)
            for k, v in enumerate((g, h, None)):
                found = np.bincount(at, v, minlength=n_leaves * cells)[: n_leaves * cells]
                if not features:
                    out[:, f, :, k] = found.reshape(n_leaves, cells)
                    continue
                found = found.reshape(n_leaves, 16, 16)
                out[:, 2 * f, :, k] = found.sum(axis=2)[:, : self.bins]
                if 2 * f + 1 < features:
                    out[:, 2 * f + 1, :, k] = found.sum(axis=1)[:, : self.bins]
        return out / self.sample if self.sample < 1 else out

    def best_splits(self, hist: np.ndarray) -> list[tuple[float, int, int, int]]:
        """(gain, leaf, feature, bin) of each leaf's best split, where there is one; rows up to the bin go left."""
        left = hist.cumsum(axis=2)
        whole = left[:, :, -1:, :]
        right = whole - left
        score = lambda a: a[..., 0] ** 2 / (a[..., 1] + LAMBDA)
        gain = 0.5 * (score(left) + score(right) - score(whole))
        gain[(left[..., 2] < LEAST_ROWS) | (right[..., 2] < LEAST_ROWS)] = -np.inf
        out = []
        for k in range(len(hist)):
            best = int(np.argmax(gain[k]))
            f, b = divmod(best, self.bins)
            if gain[k, f, b] > LEAST_GAIN:
                out.append((float(gain[k, f, b]), k, f, b))
        return out

    def begin(self) -> Growing:
        tree = Tree()
        tree.add()
        return Growing(tree, [0], [0], {}, {})

    def grow(self, state: Growing, hist: np.ndarray, most: int, rate: float) -> Tree | None:
        """Take in the histograms of the nodes asked for; the finished tree, or None where more are asked for."""
        found = {k: (gain, f, b) for gain, k, f, b in self.best_splits(hist)}
        for k, node in enumerate(state.asked):
            state.total.setdefault(node, tuple(hist[k, 0].sum(axis=0)))
            state.best[node] = None
            if k in found:
                gain, f, b = found[k]
                left = hist[k, f, : b + 1].sum(axis=0)
                state.best[node] = (gain, f, b, tuple(left), tuple(np.subtract(state.total[node], left)))
        state.asked = []
        while len(state.leaves) < most and all(k in state.best for k in state.leaves):
            node = max((k for k in state.leaves if state.best[k]), key=lambda k: (state.best[k][0], -k), default=None)
            if node is None:
                return self._finished(state, rate)
            self._expand(state, node)
            state.leaves = [k for k in state.leaves if k != node] + [state.tree.left[node], state.tree.right[node]]
        if len(state.leaves) >= most:
            return self._finished(state, rate)
        # Which nodes can be split at all, were the unknown ones the last to be: of these the children are measured.
        able, children = [(-state.best[k][0], k) for k in state.leaves if state.best.get(k)], []
        heapify(able)
        for _ in range(most - len(state.leaves)):
            if not able:
                break
            _, node = heappop(able)
            self._expand(state, node)
            for child in (state.tree.left[node], state.tree.right[node]):
                children.append(child)
                if state.best.get(child):
                    heappush(able, (-state.best[child][0], child))
        state.asked = sorted(k for k in {*state.leaves, *children} if k not in state.best)
        return None

    @staticmethod
    def _expand(state: Growing, node: int) -> None:
        if state.tree.feature[node] < 0:
            _, f, b, left, right = state.best[node]
            made = [state.tree.add(), state.tree.add()]
            state.total[made[0]], state.total[made[1]] = left, right
            state.tree.split(node, f, b, *made)

    def _finished(self, state: Growing, rate: float) -> Tree:
        """The tree down to its leaves, without what was expanded ahead of need."""
        out, kept = Tree(), set(state.leaves)

        def copy(node: int) -> int:
            g, h, _ = state.total[node]
            at = out.add(-rate * g / (h + LAMBDA) if node in kept else 0.0)
            if node not in kept:
                out.split(at, state.tree.feature[node], state.tree.bin[node], copy(state.tree.left[node]), copy(state.tree.right[node]))
            return at

        copy(0)
        return out

    def statistics(self, state: Growing, margin: np.ndarray, bins_x: np.ndarray, y: np.ndarray, on: np.ndarray, columns: np.ndarray | None = None) -> np.ndarray:
        """Histograms of the nodes that ``state`` asks for, over the rows ``on`` of a shard."""
        columns = columns_of(bins_x) if columns is None else columns
        asked, n = {k: i for i, k in enumerate(state.asked)}, len(state.asked)
        ends = state.tree.ends(state.asked)
        place = np.array([asked.get(k, -1) for k in ends], np.int16 if n < 1 << 15 else np.int64)
        out, every = np.zeros((n, len(columns), self.bins, 3)), bool(on.all())
        both = paired(columns) if self.bins <= 16 else None
        place_of = state.tree.reaching(ends, place, len(columns), both is not None)
        for at in range(0, len(y), CHUNK):
            part = slice(at, at + CHUNK)
            x, z, t = columns[:, part], margin[part], y[part]
            pairs = None if both is None else both[:, part]
            leaf = place_of(x, pairs)
            here = leaf >= 0 if every else (leaf >= 0) & on[part]
            if not here.all():
                here = np.flatnonzero(here)
                z, t, leaf = z[here], t[here], leaf[here]
                x, pairs = (x[:, here], None) if pairs is None else (x, pairs[:, here])
            by, features = (x, 0) if pairs is None else (pairs, len(x))
            with np.errstate(over="ignore"):
                p = 1.0 / (1.0 + np.exp(-z))
            out += self.histograms(by.T, leaf, p - t, p * (1 - p), n, features)
        return out

    @staticmethod
    def margins(trees: list[Tree], bins_x: np.ndarray, columns: np.ndarray | None = None) -> np.ndarray:
        out = np.zeros(len(bins_x))
        if trees:
            columns = columns_of(bins_x) if columns is None else columns
            both = paired(columns)
            known = [tree.reaching(ends, np.asarray(tree.value)[ends], len(columns), both is not None) for tree in trees for ends in [tree.ends()]]
            for at in range(0, len(out), CHUNK):
                part = slice(at, at + CHUNK)
                for value_of in known:
                    out[part] += value_of(columns[:, part], None if both is None else both[:, part])
        return out

    def fit(self, bins_x: np.ndarray, y: np.ndarray, config: dict, rounds: int, group: int = 0) -> list[Tree]:
        """All rounds over one group's rows."""
        trees: list[Tree] = []
        margin, columns = np.zeros(len(y)), columns_of(bins_x)
        for k in range(rounds):
            on, state, tree = self.drawn(len(y), group, 0, k), self.begin(), None
            while tree is None:
                tree = self.grow(state, self.statistics(state, margin, bins_x, y, on, columns), int(config["leaves"]), config["rate"])
            trees.append(tree)
            margin += self.margins([tree], bins_x, columns)
        return trees
