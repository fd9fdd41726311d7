"""Learners of the algebraic and sequential access patterns, over NumPy matrices; all configurations of a group share each pass."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np

from .boost import Boosting, sigmoid

__all__ = ["Boosting", "Glm", "Linear", "Logistic", "Network", "Poisson", "Segmenter", "Softmax", "log_loss", "sigmoid"]


def log_loss(z: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Per row: log(1 + exp(z)) - y z, without overflow."""
    return np.logaddexp(0.0, z) - y * z


@dataclass
class Glm:
    """Algebraic: what shards send adds up. A generalised linear model whose last feature is the constant one.

    ``family`` is 'logistic', 'linear', 'poisson' or 'softmax' (with ``classes``, whose labels are 0, 1, ...). ``solver`` is
    'bgd', 'lbfgs' or 'newton'; steps are ``rate`` times the direction, as the rate is an axis of the search. The loss is the
    mean over the group's training rows, so a step does not depend on how rows are sharded. A configuration's ``l1`` and
    ``l2`` are added to that mean, but not for the constant. The l1 norm has no gradient at zero: its one-sided gradient
    is used, and a step that would carry a coefficient over zero ends there.
    """

    solver: str = "lbfgs"
    history: int = 10
    family: str = "logistic"
    classes: int = 1
    pattern: str = "algebraic"

    def init(self, width: int, configs: list[dict]) -> tuple[np.ndarray, list[dict]]:
        return np.zeros((len(configs), width * self.classes)), [{"pairs": [], "last": None} for _ in configs]

    def _means(self, z: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(mean, loss per row, derivative of the mean) of margins z for labels y that broadcast to it."""
        if self.family == "logistic":
            p = sigmoid(z)
            return p, log_loss(z, y), p * (1 - p)
        if self.family == "linear":
            return z, 0.5 * (z - y) ** 2, np.ones_like(z)
        if self.family == "poisson":
            mean = np.exp(np.minimum(z, 30.0))
            return mean, mean - y * z, mean
        raise ValueError(f"no family {self.family}")

    def partial(self, theta: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(sum of gradients, sum of losses) per configuration: one product evaluates all of them. For Newton's steps the
        flattened sum of Hessians follows the gradient."""
        z = self.scores(theta, x)
        if self.classes > 1:
            top = z.max(axis=2, keepdims=True)
            e = np.exp(z - top)
            total = e.sum(axis=2, keepdims=True)
            at = y.astype(int)
            loss = (np.log(total) + top)[:, :, 0] - np.take_along_axis(z, np.broadcast_to(at[:, None, None], (len(at), z.shape[1], 1)), 2)[:, :, 0]
            resid = e / total
            resid[np.arange(len(at)), :, at] -= 1.0
            grad = (resid.reshape(len(at), -1).T @ x).reshape(len(theta), -1)
        else:
            mean, loss, curve = self._means(z, y[:, None])
            grad = (mean - y[:, None]).T @ x
            if self.solver == "newton":
                grad = np.concatenate([grad, np.stack([(x * c[:, None]).T @ x for c in curve.T]).reshape(len(theta), -1)], axis=1)
        return grad, loss.sum(axis=0)

    def _penalised(self, theta: np.ndarray) -> np.ndarray:
        """1 for coefficients that penalties hold for: all but the constants."""
        free = np.ones((self.classes, len(theta) // self.classes))
        free[:, -1] = 0.0
        return free.ravel()

    def step(self, theta: np.ndarray, state: dict, grad: np.ndarray, n: int, config: dict) -> tuple[np.ndarray, dict]:
        """The next parameters of one configuration from what its group's shards sent in all."""
        d, free = len(theta), self._penalised(theta)
        l1, l2, rate = config.get("l1", 0.0) * free, config.get("l2", 0.0) * free, config["rate"]
        g = grad[:d] / max(n, 1) + l2 * theta
        # The l1 norm's steepest one-sided slope; zero where neither side descends.
        slope = np.where(theta != 0, g + l1 * np.sign(theta), np.where(g + l1 < 0, g + l1, np.where(g - l1 > 0, g - l1, 0.0)))
        if self.solver == "newton":
            hessian = grad[d:].reshape(d, d) / max(n, 1) + np.diag(l2 + 1e-10)
            q, state = np.linalg.solve(hessian, slope), state
        elif self.solver == "bgd":
            q = slope
        else:
            q, state = self._curved(theta, state, g, slope)
        if not l1.any():
            return theta - rate * q, state
        q = np.where((l1 > 0) & (q * slope <= 0), 0.0, q)
        side = np.where(theta != 0, np.sign(theta), -np.sign(slope))
        moved = theta - rate * q
        return np.where((l1 > 0) & (moved * side <= 0), 0.0, moved), state

    def _curved(self, theta: np.ndarray, state: dict, g: np.ndarray, slope: np.ndarray) -> tuple[np.ndarray, dict]:
        """The slope times an inverse Hessian that is known from the last steps, by the two loops over them."""
        pairs, last = list(state["pairs"]), state["last"]
        if last is not None:
            a, r = theta - last[0], g - last[1]
            if a @ r > 1e-10:
                pairs = [*pairs, (a, r)][-self.history :]
        q, alphas = slope.copy(), []
        for a, r in reversed(pairs):
            alphas.append((a @ q) / (a @ r))
            q -= alphas[-1] * r
        if pairs:
            a, r = pairs[-1]
            q *= (a @ r) / (r @ r)
        for (a, r), alpha in zip(pairs, reversed(alphas), strict=True):
            q += a * (alpha - (r @ q) / (a @ r))
        return q, {"pairs": pairs, "last": (theta.copy(), g)}

    def scores(self, theta: np.ndarray, x: np.ndarray) -> np.ndarray:
        """Margins (row, configuration), of several classes (row, configuration, class)."""
        if self.classes > 1:
            return (x @ theta.reshape(len(theta) * self.classes, -1).T).reshape(len(x), len(theta), self.classes)
        return x @ theta.T

    def evaluate(self, theta: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
        """(sum of losses, right labels) per configuration, and how many labels there are.

        A count is right where it is the nearest whole number to the mean, a real label where it is within a half of it.
        """
        if not len(y):
            return np.zeros(len(theta)), np.zeros(len(theta), int), 0
        z = self.scores(theta, x)
        if self.classes > 1:
            right = z.argmax(axis=2) == y.astype(int)[:, None]
            loss = self.partial(theta, x, y)[1]
        else:
            mean, loss, _ = self._means(z, y[:, None])
            loss = loss.sum(axis=0)
            right = (z > 0) == (y > 0.5)[:, None] if self.family == "logistic" else np.abs(mean - y[:, None]) <= 0.5
        return loss, right.sum(axis=0), len(y)


class Logistic(Glm):
    pass


def Linear(solver: str = "newton") -> Glm:
    """Least squares; one Newton step of rate 1 solves its normal equations."""
    return Glm(solver, family="linear")


def Poisson(solver: str = "newton") -> Glm:
    return Glm(solver, family="poisson")


def Softmax(classes: int, solver: str = "lbfgs") -> Glm:
    return Glm(solver, family="softmax", classes=classes)


class Losses:
    """The losses of batches of one size, added up many at a time; ``size`` is a row's number of labels."""

    def __init__(self, configs: int, rows: int, size: int = 1, batches: int = 32):
        self.z, self.t = np.empty((configs, batches, rows * size)), np.empty((batches, rows * size))
        self.size, self.held, self.sums = size, 0, np.zeros(configs)

    def add(self, z: np.ndarray, t: np.ndarray) -> None:
        """Margins, with the configurations first, for labels."""
        if self.held == len(self.t):
            self.lost()
        self.z[:, self.held], self.t[self.held] = z, t
        self.held += 1

    def add_one(self, c: int, z: np.ndarray, t: np.ndarray) -> None:
        """Margins of one configuration, in turn; the last ends the batch."""
        if not c and self.held == len(self.t):
            self.lost()
        self.z[c, self.held], self.t[self.held] = z, t
        self.held += c == len(self.z) - 1

    def lost(self) -> np.ndarray:
        """By configuration: the sum over all rows so far of a row's mean loss."""
        z, t, self.held = self.z[:, : self.held], self.t[: self.held], 0
        self.sums += (np.maximum(z, 0.0) - t * z + np.log1p(np.exp(-np.abs(z)))).sum(axis=(1, 2)) / self.size
        return self.sums


class Sequential:
    """What the mini-batch learners share: passes in order and the optimisers, over all configurations at once.

    Parameters are (configuration, parameter); ``gradients`` gives the mean gradient and loss of a batch for each.
    """

    pattern = "sequential"

    def init(self, width: int, configs: list[dict]) -> tuple[np.ndarray, list[dict]]:
        rng = np.random.default_rng(self.seed)
        flat = np.concatenate([rng.uniform(-1, 1, int(np.prod(s))) / np.sqrt(s[0]) if len(s) > 1 else np.zeros(s[0]) for s in self.shapes(width)]).astype(self.dtype)
        return np.tile(flat, (len(configs), 1)), [{"t": 0, "m": np.zeros_like(flat), "v": np.zeros_like(flat)} for _ in configs]

    def _parts(self, theta: np.ndarray, width: int) -> list[np.ndarray]:
        """Views of the parameters by shape, each with the configurations first."""
        out, k = [], 0
        for s in self.shapes(width):
            size = int(np.prod(s))
            out.append(theta[:, k : k + size].reshape(len(theta), *s))
            k += size
        return out

    def gradient(self, flat: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, float]:
        g, loss = self.gradients(flat[None], x, y)
        return g[0], float(loss[0])

    def gradients(self, theta: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(mean gradient, mean loss) of a batch by configuration."""
        found = self.at(np.ascontiguousarray(theta), x.shape)
        return found(x, y), found.lost() / len(y)

    def moved(self, theta: np.ndarray, memory: dict, g: np.ndarray, rate: np.ndarray, decay: np.ndarray) -> np.ndarray:
        """Parameters after a step; ``memory`` (t, m, v with the configurations first) is updated in place."""
        theta = theta.copy()
        self.move(theta, memory, g.copy(), rate, decay)
        return theta

    def move(self, theta: np.ndarray, memory: dict, g: np.ndarray, rate: np.ndarray, decay: np.ndarray | None) -> None:
        """A step in place; nothing of ``g`` is left. ``t`` of the memory is one number where all configurations have made as many
        steps. Rates and decays that are there for each parameter are faster than one for each configuration."""
        spare = memory.get("spare")
        if spare is None:
            spare = memory["spare"] = np.empty_like(theta)
        if decay is not None:
            g += np.multiply(decay, theta, spare)
        if self.solver == "sgd":
            g *= rate
            theta -= g
            return
        memory["t"] += 1
        m, v, t = memory["m"], memory["v"], memory["t"]
        # Corrections of the means' start are brought under one division: m / first over sqrt(v / second) + 1e-8.
        if isinstance(t, int):
            first, second = 1 - 0.9**t, (1 - 0.999**t) ** 0.5
            least = 1e-8 * second
        else:
            first, second = 1 - 0.9 ** t[:, None], np.sqrt(1 - 0.999 ** t[:, None])
            least = (1e-8 * second).astype(theta.dtype)
        m *= 0.9
        m += np.multiply(g, 0.1, spare)
        g *= g
        g *= 0.001
        v *= 0.999
        v += g
        np.sqrt(v, g)
        g += least
        np.divide(m, g, g)
        grown = second / first
        if isinstance(t, int):
            g *= rate if grown == 1.0 else np.multiply(rate, grown, spare if rate.shape == spare.shape else None)
        else:
            g *= (rate * grown).astype(theta.dtype, copy=False)
        theta -= g

    def visit(self, theta: np.ndarray, states: list[dict], x: np.ndarray, y: np.ndarray, configs: list[dict]) -> tuple[np.ndarray, list[dict]]:
        """One pass over rows in order, for every configuration; a shard's end ends a batch."""
        return self.visit_stream(theta, states, iter([(x, y)]), configs)

    def visit_stream(self, theta: np.ndarray, states: list[dict], rows: Iterator[tuple[np.ndarray, np.ndarray]], configs: list[dict]) -> tuple[np.ndarray, list[dict]]:
        """The same over rows that come in pieces, of which one is held; a piece's end does not end a batch."""
        theta = np.array(theta, self.dtype, order="C")
        t = [s["t"] for s in states]
        memory = {"t": t[0] if len(set(t)) == 1 else np.array(t), "m": np.stack([s["m"] for s in states]), "v": np.stack([s["v"] for s in states])}
        rate, decay = (self.everywhere(name, configs, theta) for name in ("rate", "l2"))
        decay, found = decay if decay.any() else None, {}
        for x, y in self.batches(rows):
            if len(y) not in found:
                found[len(y)] = self.at(theta, x.shape)
            self.move(theta, memory, found[len(y)](x, y), rate, decay)
        loss = sum((f.lost() for f in found.values()), np.array([s.get("loss", 0.0) for s in states]))
        t = np.broadcast_to(memory["t"], len(configs))
        return theta, [{"t": int(t[c]), "m": memory["m"][c], "v": memory["v"][c], "loss": float(loss[c])} for c in range(len(configs))]

    def everywhere(self, name: str, configs: list[dict], theta: np.ndarray) -> np.ndarray:
        """What configurations say of ``name``, for each parameter."""
        return np.repeat(np.array([c.get(name, 0.0) for c in configs], theta.dtype)[:, None], theta.shape[1], axis=1)

    def together(self, theta: np.ndarray, memory: dict, x: np.ndarray, y: np.ndarray, configs: list[dict], epochs: list[int], most: int, add: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
        """Passes in place, beside other workers that have rows of the same group, ``most`` at most: a step is one of the union of
        all workers' batches. ``add`` gives all workers the sum of what they hand in. By configuration: epochs made."""
        rate, decay = (self.everywhere(name, configs, theta) for name in ("rate", "l2"))
        last, sums, found = np.array(epochs, int), np.zeros(theta.size + 1), {}
        for epoch in range(int(last.max(initial=0))):
            over = epoch >= last
            for at in range(0, most, self.batch):
                part = slice(at, at + self.batch)
                sums[0] = n = len(y[part])
                if n:
                    if n not in found:
                        found[n] = self.at(theta, x[part].shape)
                    np.multiply(found[n](x[part], y[part]).ravel(), n, out=sums[1:])
                else:
                    sums[1:] = 0.0
                every = add(sums)
                kept = theta[over]
                self.move(theta, memory, (every[1:] / every[0]).reshape(theta.shape).astype(theta.dtype, copy=False), rate, decay)
                theta[over] = kept
        return last

    def batches(self, rows: Iterator[tuple[np.ndarray, np.ndarray]]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        held: tuple[np.ndarray, np.ndarray] | None = None
        for x, y in rows:
            if held is not None and len(held[1]):
                x, y = np.concatenate([held[0], x]), np.concatenate([held[1], y])
            full = len(y) - len(y) % self.batch
            for at in range(0, full, self.batch):
                yield x[at : at + self.batch], y[at : at + self.batch]
            held = x[full:], y[full:]
        if held is not None and len(held[1]):
            yield held

    def evaluate(self, theta: np.ndarray, x: np.ndarray, y: np.ndarray, rows: int = 2048) -> tuple[np.ndarray, np.ndarray, int]:
        """(sum over rows of mean losses, right labels) per configuration, and how many labels there are."""
        loss, right = np.zeros(len(theta)), np.zeros(len(theta), int)
        for at in range(0, len(y), rows):
            z, t = self.scores(theta, x[at : at + rows]).astype(float), y[at : at + rows]
            t = t[:, None] if t.ndim == 1 else t[:, None, :]
            each = log_loss(z, t)
            loss += (each if each.ndim == 2 else each.mean(axis=2)).sum(axis=0)
            hit = (z > 0) == (t > 0.5)
            right += hit.sum(axis=0) if hit.ndim == 2 else hit.sum(axis=(0, 2))
        return loss, right, int(y.size)


@dataclass
class Network(Sequential):
    """``hidden`` are widths of dense layers with tanh; none gives a linear model.

    ``solver`` is 'sgd' or 'adam'; ``l2`` of a configuration is its weight decay.
    """

    hidden: tuple[int, ...] = (16, 8)
    batch: int = 32
    solver: str = "adam"
    seed: int = 0
    dtype: str = "float64"

    def shapes(self, width: int) -> list[tuple[int, ...]]:
        dims = [width, *self.hidden, 1]
        return [s for a, b in zip(dims, dims[1:], strict=False) for s in ((a, b), (b,))]

    def _forward(self, theta: np.ndarray, x: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
        parts, acts = self._parts(theta, x.shape[1]), [x.astype(theta.dtype)]
        for k in range(0, len(parts), 2):
            z = acts[-1] @ parts[k] + parts[k + 1][:, None]
            acts.append(np.tanh(z) if k < len(parts) - 2 else z)
        return parts, acts

    def at(self, theta: np.ndarray, shape: tuple[int, int]) -> Dense:
        """Gradients at parameters that may change in place, of batches of this shape."""
        return Dense(self, theta, *shape)

    def scores(self, theta: np.ndarray, x: np.ndarray) -> np.ndarray:
        return self._forward(theta, x)[1][-1][:, :, 0].T


class Dense:
    """Gradients of a Network for batches of one size: all arrays are made once.

    An array is (configuration, unit, row). A layer's weights and constants lie next to each other, so both are one matrix,
    and inputs end with ones.
    """

    def __init__(self, learner: Network, theta: np.ndarray, rows: int, width: int):
        s, kind, dims = len(theta), theta.dtype, [width, *learner.hidden, 1]
        self.grad, self.losses = np.empty_like(theta), Losses(s, rows)
        self.x, self.half, self.z = np.ones((width + 1, rows), kind), np.empty(rows, kind), np.empty((s, 1, rows), kind)
        # What all hidden layers give lies in one array, so their slopes are taken at once.
        self.hidden = np.ones((s, sum(learner.hidden) + len(learner.hidden), rows), kind)
        self.slopes, inputs, self.layers, k, at = np.empty_like(self.hidden), self.x, [], 0, 0
        for a, b in zip(dims, dims[1:], strict=False):
            size = (a + 1) * b
            w, g = (v[:, k : k + size].reshape(s, a + 1, b) for v in (theta, self.grad))
            d = np.empty((s, b, rows), kind)
            self.layers.append((inputs, np.swapaxes(w, 1, 2), w[:, :-1], g, self.hidden[:, at : at + b], self.slopes[:, at : at + b], d, np.swapaxes(d, 1, 2)))
            inputs, k, at = self.hidden[:, at : at + b + 1], k + size, at + b + 1

    def __call__(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """The mean gradient by configuration, in an array that the next call fills anew."""
        matmul, tanh, layers, z, half = np.matmul, np.tanh, self.layers, self.z, self.half
        self.x[:-1] = x.T
        for inputs, w, _, _, out, _, _, _ in layers[:-1]:
            matmul(w, inputs, out)
            tanh(out, out)
        inputs, w, back, g, _, _, d, turned = layers[-1]
        matmul(w, inputs, z)
        self.losses.add(z[:, 0], y)
        # The sigmoid less the label, over the number of rows.
        part = 0.5 / len(y)
        np.subtract(part, y / len(y), out=half, casting="same_kind")
        np.multiply(z, 0.5, d)
        tanh(d, d)
        d *= part
        d += half
        matmul(inputs, turned, g)
        if len(layers) > 1:
            np.multiply(self.hidden, self.hidden, self.slopes)
            np.subtract(1.0, self.slopes, self.slopes)
        sent = np.multiply  # one unit's gradients go back by an outer product
        for inputs, _, before, g, _, slope, e, turned in layers[-2::-1]:
            sent(back, d, e)
            e *= slope
            matmul(inputs, turned, g)
            sent, back, d = matmul, before, e
        return self.grad

    def lost(self) -> np.ndarray:
        return self.losses.lost()


@dataclass
class Segmenter(Sequential):
    """A one-dimensional encoder-decoder with skip links: a label per position of a window of classes.

    ``depth`` is how often the encoder halves the window; each decoder level doubles it again and sees its encoder level.
    """

    filters: int = 8
    classes: int = 8
    width: int = 64
    depth: int = 2
    batch: int = 32
    seed: int = 0
    solver: str = "adam"
    dtype: str = "float64"

    def shapes(self, width: int = 0) -> list[tuple[int, ...]]:
        f = self.filters
        down = [s for _ in range(self.depth) for s in ((3 * f, f), (f,))]
        up = [s for _ in range(self.depth) for s in ((6 * f, f), (f,))]
        return [(3 * self.classes, f), (f,), *down, *up, (f, 1), (1,)]

    def at(self, theta: np.ndarray, shape: tuple[int, int]) -> Coder:
        """Gradients at parameters that may change in place, of batches of this shape."""
        return Coder(self, theta, *shape)

    def scores(self, theta: np.ndarray, x: np.ndarray) -> np.ndarray:
        out, found = np.empty((len(x), len(theta), x.shape[1]), theta.dtype), {}
        for at in range(0, len(x), self.batch):  # so many rows that their arrays stay in the processor's cache
            part = x[at : at + self.batch]
            if len(part) not in found:
                found[len(part)] = self.at(np.ascontiguousarray(theta), part.shape)
            for c, z in found[len(part)].margins(part):
                out[at : at + self.batch, c] = z.reshape(x.shape[1], -1).T
        return out


class Coder:
    """Gradients of a Segmenter for batches of one size, one configuration after the other: all arrays are made once.

    An array is (channel, position, row), so a neighbour in position is a fixed step along what lies in one piece. A layer's
    input holds the channels before, at and behind each position, and ones: its weights and constants, which lie next to
    each other, are one matrix. A layer's output goes to its place in the input of the layer that sees it.
    """

    def __init__(self, learner: Segmenter, theta: np.ndarray, rows: int, width: int):
        f, depth, kind = learner.filters, learner.depth, theta.dtype
        self.classes, self.f, self.depth, self.rows, self.width = learner.classes, f, depth, rows, width
        self.grad, self.losses = np.empty_like(theta), Losses(len(theta), rows, width, 4)
        self.w, self.g, k = [], [], 0
        for a, b in learner.shapes(width)[::2]:
            size = (a + 1) * b
            self.w.append(theta[:, k : k + size].reshape(-1, a + 1, b))
            self.g.append(self.grad[:, k : k + size].reshape(-1, a + 1, b))
            k += size
        long = [rows * (width >> k) for k in range(depth + 1)]
        level = [*range(depth + 1), *range(depth - 1, -1, -1)]  # by layer: how often its positions were halved
        self.wide = [learner.classes, *[f] * depth, *[2 * f] * depth]
        self.inputs = [np.zeros((3 * c + 1, long[k]), kind) for c, k in zip(self.wide, level, strict=True)]
        for n in self.inputs:
            n[-1] = 1.0
        self.top = np.ones((f + 1, long[0]), kind)
        # Where each layer's output goes; that of the deepest encoder and of inner decoders is seen upsampled, so it has a place of its own.
        self.outputs = [self.inputs[2 * depth - k][2 * f : 3 * f] for k in range(depth)] + [np.empty((f, long[k]), kind) for k in level[depth:]]
        self.outputs[-1] = self.top[:f]
        self.sides = [np.zeros((3 * f, long[k]), kind) for k in level]
        self.d = [n[f : 2 * f] for n in self.sides]
        self.spare = [np.empty((f, n), kind) for n in long]
        self.level = level
        self.sent = [np.empty((c, long[k]), kind) for c, k in zip(self.wide, level, strict=True)]
        # Weights as gradients go back through them: a position has seen those before, at and behind it, in turn behind, at and before.
        self.turned = [np.empty((len(theta), c, 3 * f), kind) for c in self.wide]
        self.seen = [w[:, :-1].reshape(-1, 3, c, f)[:, ::-1].transpose(0, 2, 1, 3) for w, c in zip(self.w, self.wide, strict=False)]
        self.one, self.z, self.s = np.arange(learner.classes)[:, None, None], np.empty((1, long[0]), kind), np.empty((1, long[0]), kind)

    def _around(self, n: np.ndarray, c: int) -> np.ndarray:
        """Once an array's c channels are there at each position, its neighbours' follow."""
        r = self.rows
        n[:c, r:] = n[c : 2 * c, :-r]
        n[2 * c : 3 * c, :-r] = n[c : 2 * c, r:]
        return n

    def _pairs(self, a: np.ndarray) -> np.ndarray:
        """(channel, half the positions, 2, row)"""
        return a.reshape(len(a), -1, 2, self.rows)

    def _halves(self, a: np.ndarray) -> np.ndarray:
        return a.reshape(len(a), -1, self.rows)

    def margins(self, x: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(configuration, margins by position and row), which hold until the next."""
        f, depth = self.f, self.depth
        at = np.ascontiguousarray(x.T).astype(int).clip(0, self.classes - 1)
        np.equal(at, self.one, out=self.inputs[0][self.classes : 2 * self.classes].reshape(self.classes, *at.shape), casting="unsafe")
        self._around(self.inputs[0], self.classes)
        for c in range(len(self.grad)):
            for k in range(2 * depth + 1):
                if 0 < k <= depth:
                    mid, pairs = self._halves(self.inputs[k][f : 2 * f]), self._pairs(self.outputs[k - 1])
                    np.add(pairs[:, :, 0], pairs[:, :, 1], out=mid)
                    mid *= 0.5
                elif k:
                    self._pairs(self.inputs[k][3 * f : 4 * f])[...] = self._halves(self.outputs[k - 1])[:, :, None]
                n = self._around(self.inputs[k], self.wide[k]) if k else self.inputs[0]
                np.matmul(self.w[k][c].T, n, out=self.outputs[k])
                np.tanh(self.outputs[k], out=self.outputs[k])
            yield c, np.matmul(self.w[-1][c].T, self.top, out=self.z)[0]

    def _from(self, k: int, c: int) -> np.ndarray:
        """Gradients of what a layer's input has at each position, from those of its margins."""
        return np.matmul(self.turned[k][c], self._around(self.sides[k], self.f), out=self.sent[k])

    def __call__(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """The mean gradient by configuration, in an array that the next call fills anew."""
        f, depth, s = self.f, self.depth, self.s
        t = np.ascontiguousarray(y.T, self.grad.dtype).reshape(-1)
        for turned, seen in zip(self.turned, self.seen, strict=True):
            turned.reshape(seen.shape)[...] = seen
        for c, z in self.margins(x):
            self.losses.add_one(c, z, t)
            # The sigmoid less the label, over the number of labels.
            np.multiply(z, 0.5, out=s[0])
            np.tanh(s, out=s)
            s *= 0.5
            s += 0.5
            s -= t
            s /= t.size
            np.matmul(self.top, s.T, out=self.g[-1][c])
            np.multiply(self.w[-1][c][:-1], s, out=self.d[-1])
            skipped = {}
            for k in range(2 * depth, -1, -1):
                d, a, spare = self.d[k], self.outputs[k], self.spare[self.level[k]]
                if k in skipped:
                    d += skipped[k]
                np.multiply(a, a, out=spare)
                np.subtract(1.0, spare, out=spare)
                d *= spare
                np.matmul(self.inputs[k], d.T, out=self.g[k][c])
                if k > depth:
                    mid = self._from(k, c)
                    skipped[2 * depth - k], pairs = mid[:f], self._pairs(mid[f:])
                    np.add(pairs[:, :, 0], pairs[:, :, 1], out=self._halves(self.d[k - 1]))
                elif k:
                    np.multiply(self._halves(self._from(k, c))[:, :, None], 0.5, out=self._pairs(self.d[k - 1]))
        return self.grad

    def lost(self) -> np.ndarray:
        return self.losses.lost()
