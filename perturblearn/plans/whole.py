"""Walks and networks over the whole training part at any size: a task holds the records of all blocks, in a file of its own
that has no name, and no block is walked or gossips by itself.

Orders and releases are functions of a key and a place, so that neither is held however many records there are. Walks of one
kind go side by side, many steps at once: which pull the next records have is guessed, the sums that follow tell the pulls
indeed, and what agrees stands. These are the updates one after the other.
"""

from __future__ import annotations

import tempfile
from collections.abc import Iterator, Sequence

import numpy as np

from perturblearn.operators.losses import array_coefficient

# Rounds of an order, numbers of what goes ahead at once, steps of it at least, guesses up to which more
# goes ahead, how often pulls are guessed at most, how far a guess of the logistic loss may be off, steps of which orders and
# noise are drawn at once, nodes that are updated at once.
ROUNDS, AHEAD, LEAST, FEW, GUESSES, NEAR, DRAWN, NODES = 4, 1 << 15, 16, 6, 12, 1e-12, 1 << 13, 1 << 15
MIX = tuple(np.uint64(v) for v in (0xBF58476D1CE4E5B9, 0x94D049BB133111EB, 0x9E3779B97F4A7C15))


def scratch(shape: Sequence[int], kind: type = float) -> np.ndarray:
    """Zeros in a file without a name, which memory need not hold and which goes with the array."""
    size = int(np.prod(shape))
    with tempfile.TemporaryFile() as file:
        file.truncate(max(1, size) * np.dtype(kind).itemsize)
        return np.memmap(file, kind, "r+", shape=(max(1, size),)).view(np.ndarray)[:size].reshape(shape)


def mixed(v: np.ndarray) -> np.ndarray:
    """64 bits that look like chance, of 64-bit numbers; the array is written over."""
    v ^= v >> np.uint64(30)
    v *= MIX[0]
    v ^= v >> np.uint64(27)
    v *= MIX[1]
    v ^= v >> np.uint64(31)
    return v


def key_of(*parts: int, many: int = 1) -> np.ndarray:
    return np.random.SeedSequence(parts).generate_state(many, np.uint64)


class Order:
    """A random order of n numbers by a key: rounds that mix one half of a number's bits into the other, again where that
    leads to n or beyond."""

    def __init__(self, n: int, *key: int) -> None:
        self.n, bits = n, max(2, int(n - 1).bit_length())
        self.low, self.keys = np.uint64(bits // 2), key_of(*key, many=ROUNDS)
        self.masks = np.uint64((1 << bits // 2) - 1), np.uint64((1 << bits - bits // 2) - 1)

    def _once(self, v: np.ndarray) -> np.ndarray:
        low, high = v & self.masks[0], v >> self.low
        for at, key in enumerate(self.keys):
            told = (low if at % 2 else high) + key
            told *= MIX[2]
            told ^= told >> np.uint64(29)
            told *= MIX[0]
            told >>= np.uint64(32)
            if at % 2:
                high ^= told & self.masks[1]
            else:
                low ^= told & self.masks[0]
        high <<= self.low
        high |= low
        return high

    def __getitem__(self, places: slice) -> np.ndarray:
        out = self._once(np.arange(*places.indices(self.n), dtype=np.uint64))
        beyond = np.flatnonzero(out >= self.n)
        while len(beyond):
            out[beyond] = self._once(out[beyond])
            beyond = beyond[out[beyond] >= self.n]
        return out.astype(np.int64)


def release_noise(key: np.uint64, index: np.ndarray, d: int) -> np.ndarray:
    """Standard Laplace noise (index, dimension) of a release: the same for a record wherever it is read."""
    drawn = mixed((index.astype(np.uint64)[:, None] * np.uint64(d) + np.arange(d, dtype=np.uint64)) * MIX[2] + key)
    u = ((drawn >> np.uint64(11)).astype(float) + 0.5) * 2.0**-53
    return np.where(u < 0.5, np.log(2 * np.minimum(u, 0.5)), -np.log(2 * np.minimum(1 - u, 0.5)))


class Ahead:
    """Walks of as many models of one loss, a record an update: u (see `sgd`) is an array with a column a model."""

    def __init__(self, d: int, models: int, loss: str, lam: float, wanted: Sequence[int] = ()) -> None:
        self.u, self.done, self.loss, self.lam, self.wanted, self.seen = np.zeros((d, models)), 0, loss, lam, set(wanted), {}
        self.most = max(LEAST, AHEAD // (d * models))
        self.ahead = LEAST

    def model(self) -> np.ndarray:
        return self.u / (self.lam * self.done) if self.done else self.u

    def feed(self, z: np.ndarray, noise: np.ndarray | None = None) -> None:
        """z and noise: step, dimension, model."""
        at, lam = 0, self.lam
        while at < len(z):
            rows = z[at : at + self.ahead]
            steps = lam * np.arange(self.done, self.done + len(rows))[:, None]
            if not self.done:
                steps[0] = np.inf
            pulls = array_coefficient(self.loss, np.einsum("ldm,dm->lm", rows, self.u) / steps)
            terms, sums = np.empty((len(rows) + 1, *self.u.shape)), np.empty((len(rows) + 1, *self.u.shape))
            terms[0] = self.u
            for guess in range(GUESSES):
                np.multiply(rows, pulls[:, None, :], out=terms[1:])
                if noise is not None:
                    terms[1:] -= noise[at : at + len(rows)]
                np.cumsum(terms, axis=0, out=sums)
                told = array_coefficient(self.loss, np.einsum("ldm,ldm->lm", sums[:-1], rows) / steps)
                off = (told != pulls) if self.loss == "hinge" else np.abs(told - pulls) > NEAR
                wrong = np.flatnonzero(off.any(1))
                if not len(wrong):
                    break
                pulls = told
            right = int(wrong[0]) if len(wrong) else len(rows)
            for t in [s for s in self.wanted if self.done < s <= self.done + right]:
                self.seen[t] = sums[t - self.done] / (lam * t)
            self.u, self.done, at = sums[right].copy(), self.done + right, at + right
            self.ahead = max(LEAST, min(self.most, self.ahead * 3 // 2 if guess < FEW else self.ahead * 3 // 4))


def walks(x: np.ndarray, signs: Sequence[np.ndarray], jobs: Sequence[tuple], shares: Sequence[float] | None, lam: float, wanted: Sequence[int]) -> Iterator[tuple]:
    """(job, updates, models by updates) for jobs (cell, eps, class) of one method and loss: with `shares`, the budgets of the
    visits of gradient perturbation, else one walk over the records or their release up to the last wanted update."""
    n, d = x.shape
    _, method, loss, *_ = jobs[0][0]
    number = ("hinge", "logistic").index(loss)
    walk = Ahead(d, len(jobs), loss, lam, wanted)
    releases = [(key_of(cell[6], k, 1)[0], 2 / eps) if shares is None and np.isfinite(eps) else None for cell, eps, k in jobs]
    random = np.random.default_rng([*(v for cell, _, k in jobs for v in (cell[6], k)), number, 2])
    last = n * len(shares) if shares else max(wanted)
    for visit in range(-(-last // n) if n else 0):
        orders = [Order(n, cell[6], k, number, visit, 3) for cell, _, k in jobs]
        for at in range(0, min(n, last - visit * n), DRAWN):
            end = min(n, last - visit * n, at + DRAWN)
            z = np.empty((end - at, d, len(jobs)))
            for m, ((_, _, k), order, release) in enumerate(zip(jobs, orders, releases, strict=True)):
                index = order[at:end]
                rows = x.take(index, axis=0) * signs[k].take(index)[:, None]
                z[:, :, m] = rows if release is None else rows + release_noise(release[0], index, d) * release[1]
            drawn = None
            if shares:
                drawn = random.standard_exponential(z.shape)
                drawn -= random.standard_exponential(z.shape)
                drawn *= 2 / shares[visit]
            walk.feed(z, drawn)
    for m in range(len(jobs)):
        yield m, walk.done, {t: w[:, m][None, :].copy() for t, w in walk.seen.items()}


def gossip(z: np.ndarray, loss: str, lam: float, cycles: int, random: np.random.Generator, wanted: Sequence[int], evaluated: int) -> dict[int, np.ndarray]:
    """Models of so many nodes, drawn anew at each wanted cycle, of a network with a node for each record. All nodes send to
    a random other one; arrivals take a step on the local record and are averaged with the own model, in turn. What all nodes
    have is in files; nodes that get their first, second, ... arrival are updated some at once."""
    n, d = z.shape
    w, now, t, older, out = scratch((n, d)), scratch((n, d)), scratch((n,), np.int32), scratch((n,), np.int32), {}
    t += 1
    for c in range(1, cycles + 1):
        to = random.integers(0, max(1, n - 1), n)
        to += np.arange(1, n + 1)
        to %= n
        now[:], older[:] = w, t
        left, first = None, np.empty(n, np.int64)
        while left is None or len(left):
            target = to if left is None else to[left]
            first[target] = -1
            first[target[::-1]] = np.arange(n)[::-1] if left is None else left[::-1]
            senders = np.arange(n) if left is None else left
            comes = first[target] == senders
            at = target[comes]
            senders, left = senders[comes], senders[~comes]
            for some in range(0, len(at), NODES):
                here, source = at[some : some + NODES], senders[some : some + NODES]
                m, a, own = w.take(source, axis=0), t.take(source), z.take(here, axis=0)
                pull = array_coefficient(loss, np.einsum("nd,nd->n", m, own)) / (lam * a)
                m *= (1 - 1 / a)[:, None]
                own *= pull[:, None]
                m += own
                m += now.take(here, axis=0)
                m /= 2
                now[here] = m
                older[here] = np.maximum(a + 1, older.take(here))
        w, now, t, older = now, w, older, t
        if c in wanted:
            out[c] = w[random.permutation(n)[:evaluated]]
    return out


def network(x: np.ndarray, sign: np.ndarray, cell: tuple, eps: float, k: int, lam: float, wanted: Sequence[int], evaluated: int) -> tuple[int, dict[int, np.ndarray]]:
    """Updates, and models by cycles, of one network over the records or their release."""
    n, d = x.shape
    z, key = scratch((n, d)), key_of(cell[6], k, 1)[0]
    for at in range(0, n, NODES):
        some = slice(at, min(n, at + NODES))
        z[some] = x[some] * sign[some, None]
        if np.isfinite(eps):
            z[some] += release_noise(key, np.arange(some.start, some.stop), d) * (2 / eps)
    random = np.random.default_rng([cell[6], k, ("hinge", "logistic").index(cell[2]), 4])
    return n * max(wanted), gossip(z, cell[2], lam, max(wanted), random, wanted, evaluated)
