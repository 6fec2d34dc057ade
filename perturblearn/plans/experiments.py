"""Experiment grids: every cell (method, loss, budget, batch, run) learns from the whole training part and is judged on the
whole test part.

The training part is dealt to hash blocks of about `BLOCK_ROWS` records, each kept as one array. A task walks a block for
a group of cells, those of one kind step by step side by side; a cell's model is the mean over blocks, so a table of any size is walked whole and nothing but models
comes together. Curves (of updates and of cycles) are those of one walk or network over all blocks' records (`whole`). Up to a block's size that is a single walk, as the experiments have it. Models of a grid are few and go to
all test rows, which are counted where they are. Generators are seeded by cell and block, so a lost task draws the same.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from itertools import product

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V
from perturblearn.functions.tables import materialize
from perturblearn.operators import metrics, sgd
from perturblearn.operators.losses import array_coefficient
from perturblearn.operators.privacy import BudgetPolicy, split_classes
from perturblearn.plans import whole
from perturblearn.sources import standins

# The grid of the experiments.
GRID = (1, 5, 10, 50, 100)
RUNS = 10
LOSSES = ("hinge", "logistic")
EVALUATED = 100
#: Records of a block, about; groups of cells that go over a block in tasks of their own at most, where blocks are fewer
#: than cores; visits of a release until the objective is within TOLERANCE of the visit before, or MOST_EPOCHS.
BLOCK_ROWS = 100_000
SPREAD = 48
#: Models of a group side by side, about, from which more groups than there are cores cost nothing and end more evenly.
WIDE = 64
#: Bytes of what models that go side by side hold at once: of the next steps' records, and of noise.
AHEAD, HELD = 1 << 21, 1 << 27
TOLERANCE, MOST_EPOCHS = 0.01, 5
RESULT = "dataset string, method string, loss string, average string, eps double, batch int, run int, updates bigint, accuracy double"
CELL = ["dataset", "method", "loss", "average", "eps", "batch", "run"]

DATASETS = {
    "gauss": (lambda spark, sf: standins.gaussians(spark), 2, (-1, 1)),
    "line_value": (standins.line_value, 4, (-1, 1)),
    "doc_quality": (standins.doc_quality, 57, (-1, 1)),
    "event_weekday": (standins.event_weekday, 19, tuple(range(7))),
    "doc_lang": (standins.doc_language, 57, ("de", "en", "es", "fr")),
    "embed_argmax": (standins.embeddings, 64, tuple(range(10))),
    "embed_label": (lambda spark, sf: standins.embeddings(spark, sf, "given"), 64, tuple(range(10))),
    "line_flag": (lambda spark, sf: standins.line_value(spark, sf, "flag"), 4, (-1, 1)),
    "doc_toxic": (lambda spark, sf: standins.doc_quality(spark, sf, "toxic"), 57, (-1, 1)),
}


def prepared(df: DataFrame, d: int, classes: Sequence, group: str | None = None, bounds: tuple | None = None) -> DataFrame:
    """rec_id, is_test, u, k (number of the class), g (what belongs to one node; null where that is the record). Records
    without label are left out."""
    held = materialize(df.where(F.col("label").isNotNull()), "experiment")
    made = standins.normalized(held, d, bounds=bounds)
    place = (F.array_position(F.array(*[F.lit(c) for c in classes]), F.col("label")) - 1).cast("int")
    return made.select("rec_id", "is_test", "u", place.alias("k"), (F.col(group).cast("string") if group else F.lit(None).cast("string")).alias("g"))


def blocks_of(rows: DataFrame, d: int, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """block, n, x, k, g: the training part as arrays, one row a block; records of a group share a block."""
    part = rows.where(~F.col("is_test"))
    blocks = max(1, -(-part.count() // block_rows))
    dealt = part.select(F.pmod(keyed.hash52("block", F.coalesce("g", "rec_id")), F.lit(blocks)).alias("block"), "rec_id", "u", "k", "g")

    def pack(key: tuple, table: pa.Table) -> pa.Table:
        table = table.sort_by("rec_id")
        x = table.column("u").combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(float)
        own = table.column("g").null_count == table.num_rows
        groups = b"" if own else np.unique(table.column("g").to_numpy(zero_copy_only=False).astype(str), return_inverse=True)[1].astype(np.int64).tobytes()
        return pa.table({"block": pa.array([key[0].as_py()], pa.int64()), "n": pa.array([table.num_rows], pa.int64()), "x": pa.array([x.tobytes()], pa.binary()), "k": pa.array([table.column("k").to_numpy().astype(np.int32).tobytes()], pa.binary()), "g": pa.array([groups], pa.binary())})

    return materialize(dealt.groupBy("block").applyInArrow(pack, "block bigint, n bigint, x binary, k binary, g binary"), "blocks")


def objective(w: np.ndarray, z: np.ndarray, loss: str, lam: float) -> float:
    margin = z @ w
    value = np.maximum(0, 1 - margin) if loss == "hinge" else np.logaddexp(0, -margin)
    return float(value.mean() + lam / 2 * w @ w)


def until_settled(z: np.ndarray, walker: sgd.Walker, random: np.random.Generator) -> None:
    """Goes over all records again, dealt anew, until the objective of an epoch's mean iterate settles."""
    before = None
    for _ in range(MOST_EPOCHS):
        watch = sgd.Walker(len(z[0]), walker.loss, walker.lam, average="suffix", half=walker.done, w=walker.w, done=walker.done)
        order = random.permutation(len(z))
        watch.feed(z[order])
        walker.feed(z[order])
        now = objective(watch.model(), z, walker.loss, walker.lam)
        if before is not None and abs(before - now) <= TOLERANCE * abs(before):
            break
        before = now


def batch_solver(z: np.ndarray, loss: str, lam: float, iters: int = 200) -> np.ndarray:
    """Full gradient descent with falling steps: the same plane by another way than a walk."""
    w = np.zeros(z.shape[1])
    for t in range(1, iters + 1):
        w = w - (1.0 / (lam * t + 1)) * (lam * w - (array_coefficient(loss, z @ w)[:, None] * z).mean(0))
    return w


def gossip(z: np.ndarray, loss: str, lam: float, cycles: int, random: np.random.Generator, wanted: Sequence[int]) -> dict[int, np.ndarray]:
    """Models of 100 nodes, drawn anew at each wanted cycle, of a network with a node for each record."""
    return whole.gossip(z, loss, lam, cycles, random, wanted, EVALUATED)


def one_model(z: np.ndarray, groups: np.ndarray, cell: tuple, eps: float, block: int, k: int, lam: float, wanted: Sequence[int]) -> tuple[int, dict[int, np.ndarray]]:
    """Updates, and models (rows of an array) by number of updates or cycles; 0 is where a cell has one model only."""
    _, method, loss, average, _, batch, run = cell
    n, d = z.shape
    random = np.random.default_rng([run, block, k, LOSSES.index(loss), batch])
    base = np.random.default_rng([run, block, k]).laplace(0, 1, z.shape) if np.isfinite(eps) else None  # one release, whatever learns from it
    noisy = z + base * (2 / eps) if base is not None else z
    if method == "batch":
        return 0, {0: batch_solver(noisy, loss, lam)[None, :]}
    if method in ("data", "noiseless") and not wanted and (method == "data" or batch == 1):
        walker = sgd.Walker(d, loss, lam)
        if average == "suffix":
            rows = np.concatenate([random.permutation(n) for _ in range(3)])
            walker = sgd.Walker(d, loss, lam, average="suffix", half=len(rows) // 2)
            walker.feed(noisy[rows])
        else:
            until_settled(noisy, walker, random)
        return walker.done, {0: walker.model()[None, :]}
    if method == "gradient_groups":
        nodes = np.split(np.argsort(groups, kind="stable"), np.cumsum(np.bincount(groups))[:-1])
    else:
        order = random.permutation(n)
        nodes = [order[i : i + batch] for i in range(0, n, batch)]  # the last can be short
    policy = policy_of(method, batch, eps)
    private = method.startswith("gradient")
    shares = policy.shares(eps) if private else [None] * (-(-max(wanted) // len(nodes)) if wanted else 1)
    rows = noisy if method == "data" else z
    walker = sgd.Walker(d, loss, lam, 1 if private else batch, average, len(nodes) * len(shares) // 2, snapshots=wanted)
    for share in shares:
        turn = random.permutation(len(nodes))
        drawn = random.laplace(0, 1, (len(nodes), d)) * (2 / share) if private else None
        if len(nodes) == n:
            walker.feed(rows[np.concatenate(nodes)[turn]], drawn)
        else:
            for place, i in enumerate(turn):
                walker.update(rows[nodes[i]], drawn[place] / len(nodes[i]) if private else None)
    if wanted:
        return walker.done, {at: np.array(w)[None, :] for at, w in walker.seen.items()}
    return walker.done, {0: walker.model()[None, :]}


class SideBySide:
    """Walks of as many models, of one loss and one batch size each, step by step at once: u (see `sgd`) has a number a model
    and dimension, in the shape that `singly` or `batches` says. The same updates as one walk after the other; a sum may be
    rounded in another order."""

    def __init__(self, shape: tuple, loss: str, lam: float, half: int | None = None, wanted: Sequence[int] = ()) -> None:
        self.u, self.done, self.loss, self.lam, self.half, self.wanted, self.seen = np.zeros(shape), 0, loss, lam, half, set(wanted), {}
        self.total, self.kept = np.zeros(shape), 0

    def model(self) -> np.ndarray:
        return self.total / self.kept if self.half is not None and self.kept else self.u / (self.lam * self.done) if self.done else self.u

    def _note(self) -> None:
        self.done += 1
        if self.half is not None and self.done > self.half:
            self.total += self.u / (self.lam * self.done)
            self.kept += 1
        if self.done in self.wanted:
            self.seen[self.done] = self.model().copy()

    def singly(self, z: np.ndarray, noise: np.ndarray | None = None) -> None:
        """u: dimension, model. z and noise: step, dimension, model."""
        cut = self.half - self.done if self.half is not None and self.done < self.half < self.done + len(z) else 0
        for part in (slice(0, cut), slice(cut, len(z))):
            self._singly(z[part], None if noise is None else noise[part])

    def _singly(self, z: np.ndarray, noise: np.ndarray | None) -> None:
        """Iterates are summed at the end, from what moved them, so that a step has nothing to do for that."""
        u, hinge, lam, first = self.u, self.loss == "hinge", self.lam, self.done
        before, after, summed = u.copy(), first + np.arange(1, len(z) + 1), self.half is not None and first >= self.half
        moved, pulls = np.empty_like(u), np.empty((len(z), u.shape[1]), bool if hinge else float)
        read = [t for t in self.wanted if first < t <= first + len(z)]
        if read and summed:
            raise ValueError("iterates are read, or their mean is")
        with np.errstate(over="ignore"):
            for i, (rows, pull) in enumerate(zip(z, pulls, strict=True)):
                np.multiply(u, rows, out=moved)
                margin = np.add.reduce(moved, axis=0)
                t = first + i
                if hinge:
                    np.less(margin, lam * t if t else np.inf, out=pull)
                    np.add(u, rows, out=u, where=pull)
                else:
                    np.multiply(margin, 1 / (lam * t) if t else 0.0, out=pull)
                    np.exp(pull, out=pull)
                    np.add(pull, 1, out=pull)
                    np.reciprocal(pull, out=pull)
                    np.multiply(rows, pull, out=moved)
                    np.add(u, moved, out=u)
                if noise is not None:
                    np.subtract(u, noise[i], out=u)
                if read and t + 1 in self.wanted:
                    self.seen[t + 1] = u / (lam * (t + 1))
        self.done += len(z)
        if summed and len(z):
            counts = np.cumsum(1 / (lam * after)[::-1])[::-1]  # how much of the sum what moved at a step has
            self.total += before * counts[0] + np.einsum("lm,ldm->dm", pulls * counts[:, None], z)
            if noise is not None:
                self.total -= np.einsum("l,ldm->dm", counts, noise)
            self.kept += len(z)

    def batches(self, z: np.ndarray, sizes: np.ndarray, noise: np.ndarray | None = None) -> None:
        """u: stream, dimension, model of it, which all read the same records. z: step, stream, place in the batch, dimension,
        where places that a short batch lacks are zero; sizes: step, stream; noise: step, stream, dimension, model."""
        for i, rows in enumerate(z):
            margin = rows @ self.u
            if self.done:
                margin /= self.lam * self.done
            pull = array_coefficient(self.loss, margin)
            pull /= sizes[i][:, None, None]
            self.u += rows.transpose(0, 2, 1) @ pull
            if noise is not None:
                self.u -= noise[i]
            self._note()


class Streams:
    """The records of a block as models see them that differ in the budget only and go through them in the same order, by run
    and class: times the sign of the class, with a release's noise if it has one."""

    def __init__(self, x: np.ndarray, signs: Sequence[np.ndarray], bases: Sequence[np.ndarray] | None, scales: Sequence[float]) -> None:
        self.x, self.signs, self.bases, self.scales = x, signs, bases, np.array(scales)

    def batches(self, index: np.ndarray) -> np.ndarray:
        """index: step, stream, place; a place of -1 is a zero."""
        z = self.x.take(index, axis=0)
        sign = np.stack([s.take(index[:, m]) for m, s in enumerate(self.signs)], 1)
        sign[index < 0] = 0
        z *= sign[..., None]
        return z

    def single(self, index: np.ndarray) -> np.ndarray:
        """step, dimension, model: those of a stream beside each other; index: step, stream."""
        steps, streams = index.shape
        z = np.empty((steps, self.x.shape[1], streams, len(self.scales)))
        for m, sign in enumerate(self.signs):
            at = index[:, m]
            rows = self.x.take(at, axis=0)
            rows *= sign.take(at)[:, None]
            if self.bases is None:
                z[:, :, m] = rows[:, :, None]
            else:
                np.multiply(self.bases[m].take(at, axis=0)[:, :, None], self.scales, out=z[:, :, m])
                z[:, :, m] += rows[:, :, None]
        return z.reshape(steps, self.x.shape[1], -1)

    def objectives(self, m: int, w: np.ndarray, loss: str, lam: float) -> np.ndarray:
        """Of a stream's models, the columns of w."""
        margin = (self.x @ w) * self.signs[m][:, None]
        if self.bases is not None:
            margin += (self.bases[m] @ w) * self.scales
        value = np.maximum(0, 1 - margin) if loss == "hinge" else np.logaddexp(0, -margin)
        return value.mean(0) + lam / 2 * (w * w).sum(0)

    def only(self, kept: Sequence[int]) -> Streams:
        return Streams(self.x, [self.signs[m] for m in kept], None if self.bases is None else [self.bases[m] for m in kept], self.scales)


def settled_side_by_side(rows: Streams, loss: str, lam: float, randoms: list) -> tuple[np.ndarray, np.ndarray]:
    """Updates (stream, model) and models (dimension, stream, model): `until_settled`. A model that has settled stays as it
    is, and a stream whose models all have leaves the others."""
    (n, d), each = rows.x.shape, len(rows.scales)
    done, found, before = np.zeros((len(randoms), each), np.int64), np.zeros((d, len(randoms), each)), np.full((len(randoms), each), np.nan)
    active, going = list(range(len(randoms))), np.ones((len(randoms), each), bool)
    walk = SideBySide((d, len(randoms) * each), loss, lam)
    for _ in range(MOST_EPOCHS):
        walk.half, walk.total, walk.kept = walk.done, np.zeros_like(walk.u), 0
        turn = np.stack([randoms[m].permutation(n).astype(np.int32) for m in active], 1)
        ahead = max(1, AHEAD // (8 * d * len(active) * each))
        for at in range(0, n, ahead):
            walk.singly(rows.single(turn[at : at + ahead]))
        means, last = (v.reshape(d, len(active), each) for v in (walk.model(), walk.u / (lam * max(1, walk.done))))
        for place, m in enumerate(active):
            now, on = rows.objectives(place, means[:, place], loss, lam), going[m].copy()
            done[m, on], found[:, m, on] = walk.done, last[:, place, on]
            going[m] &= ~(np.abs(before[m] - now) <= TOLERANCE * np.abs(before[m]))
            before[m] = now
        kept = [place for place, m in enumerate(active) if going[m].any()]
        if not kept:
            break
        walk.u = np.ascontiguousarray(walk.u.reshape(d, len(active), each)[:, kept].reshape(d, -1))
        active, rows = [active[p] for p in kept], rows.only(kept)
    return done, found


def policy_of(method: str, batch: int, eps: float) -> BudgetPolicy:
    return {"gradient_visits": BudgetPolicy.equal(batch), "gradient_equal5": BudgetPolicy.equal(5), "gradient_halving": BudgetPolicy.halving(eps) if np.isfinite(eps) else None}.get(method, BudgetPolicy.once())


def kind_of(cell: tuple, eps: float, wanted: Sequence[int]) -> tuple | None:
    """What cells that can go side by side have in common; None for those that go alone."""
    _, method, loss, average, _, batch, _ = cell
    if method == "batch":
        return None
    if method == "gradient_groups":
        return method, loss, average, 1, 1
    if method in ("data", "noiseless") and not wanted and (method == "data" or batch == 1):
        return ("settled", loss, "settled", 1, 1) if average == "none" else None
    if method == "data" and batch > 1:
        return None
    return method, loss, average, batch, len(policy_of(method, batch, eps).shares(eps)) if method.startswith("gradient") else 0


def many_models(x: np.ndarray, signs: Sequence[np.ndarray], jobs: Sequence[tuple], kind: tuple, block: int, lam: float, wanted: Sequence[int]) -> Iterator[tuple]:
    """(job, updates, models by updates) as `one_model` has them, for jobs (cell, eps, class) of one kind. Those of a run and
    class have one generator, hence one order, one release and one noise before it is scaled: each is drawn once."""
    n, d = x.shape
    method, loss, average, batch, visits = kind
    private = method.startswith("gradient")
    members: dict = {}
    for j, (cell, _, k) in enumerate(jobs):
        members.setdefault((cell[6], k), []).append(j)
    alike: dict = {}
    for key, js in members.items():
        alike.setdefault(tuple(jobs[j][1] for j in js), []).append((key, js))
    for budgets, streams in alike.items():
        released = not private and bool(np.isfinite(budgets).any())
        room = max(1, HELD // (8 * n * (d if released else 1)))
        for some in [streams[i : i + room] for i in range(0, len(streams), room)]:
            bases = [np.random.default_rng([run, block, k]).laplace(0, 1, (n, d)) for (run, k), _ in some] if released else None
            randoms = [np.random.default_rng([run, block, k, LOSSES.index(loss), batch]) for (run, k), _ in some]
            rows = Streams(x, [signs[k] for (_, k), _ in some], bases, [2 / eps if np.isfinite(eps) else 0.0 for eps in budgets])
            if average == "settled":
                done, w = settled_side_by_side(rows, loss, lam, randoms)
                for m, (_, js) in enumerate(some):
                    for e, j in enumerate(js):
                        yield j, int(done[m, e]), {0: w[:, m, e][None, :].copy()}
                continue
            nodes = -(-n // batch)
            turns = visits or (-(-max(wanted) // nodes) if wanted else 1)
            scales = np.array([[2 / share for share in policy_of(method, batch, eps).shares(eps)] for eps in budgets]) if private else None
            orders = np.full((len(some), nodes * batch), -1, np.int32)
            for m, r in enumerate(randoms):
                orders[m, :n] = r.permutation(n)
            orders = orders.reshape(len(some), nodes, batch)
            shape = (d, len(some) * len(budgets)) if batch == 1 else (len(some), d, len(budgets))
            walk = SideBySide(shape, loss, lam, nodes * turns // 2 if average == "suffix" else None, wanted)
            ahead = max(1, AHEAD // (8 * d * len(some) * max(batch, len(budgets))))
            for visit in range(turns):
                turn = [r.permutation(nodes) for r in randoms]
                for at in range(0, nodes, ahead):
                    index = np.stack([o.take(t[at : at + ahead], axis=0) for o, t in zip(orders, turn, strict=True)], 1)
                    sizes = (index >= 0).sum(2).astype(float)
                    drawn = None
                    if private:
                        drawn = np.stack([r.laplace(0, 1, (len(index), d)) for r in randoms], 1)
                        drawn /= sizes[..., None]
                        drawn = drawn[..., None] * scales[:, visit]
                    if batch == 1:
                        walk.singly(rows.single(index[:, :, 0]), None if drawn is None else np.ascontiguousarray(drawn.transpose(0, 2, 1, 3)).reshape(len(index), *shape))
                    else:
                        walk.batches(rows.batches(index), sizes, drawn)
            for at, w in (walk.seen if wanted else {0: walk.model()}).items():
                found = w.reshape(d, len(some), len(budgets)).transpose(1, 0, 2) if batch == 1 else w
                walk.seen[at] = found
            for m, (_, js) in enumerate(some):
                for e, j in enumerate(js):
                    yield j, walk.done, {at: w[m, :, e][None, :].copy() for at, w in walk.seen.items()}


def groups_side_by_side(x: np.ndarray, signs: Sequence[np.ndarray], groups: np.ndarray, jobs: Sequence[tuple], block: int, lam: float) -> Iterator[tuple]:
    """(job, updates, models by updates) as `one_model` has them, for jobs (cell, eps, class) of one loss whose nodes are
    groups of records, few or many: those of a step are filled up with zeros to the largest of them."""
    d, order, sizes = x.shape[1], np.argsort(groups, kind="stable"), np.bincount(groups)
    starts, loss, largest = np.cumsum(sizes) - sizes, jobs[0][0][2], int(sizes.max())
    room = max(1, HELD // (8 * d * largest))
    for first in range(0, len(jobs), room):
        some = jobs[first : first + room]
        randoms = [np.random.default_rng([cell[6], block, k, LOSSES.index(loss), cell[5]]) for cell, _, k in some]
        rows, scales = Streams(x, [signs[k] for _, _, k in some], None, [0.0]), np.array([2 / policy_of(cell[1], cell[5], eps).shares(eps)[0] for cell, eps, _ in some])
        turns = np.stack([r.permutation(len(sizes)) for r in randoms], 1)
        walk, ahead = SideBySide((len(some), d, 1), loss, lam), max(1, AHEAD // (8 * d * len(some) * largest))
        for at in range(0, len(turns), ahead):
            nodes = turns[at : at + ahead]
            size = sizes[nodes]
            place = np.arange(size.max())
            index = np.where(place < size[..., None], order[starts[nodes][..., None] + np.minimum(place, size[..., None] - 1)], -1)
            drawn = np.stack([r.laplace(0, 1, (len(nodes), d)) for r in randoms], 1) * (scales / size)[..., None]
            walk.batches(rows.batches(index), size, drawn[..., None])
        for m, w in enumerate(walk.model()):
            yield first + m, walk.done, {0: w.T.copy()}


MODELS = "cell bigint, block bigint, class bigint, at bigint, member bigint, updates bigint, rows bigint, w array<double>"


def models_of(blocks: DataFrame, cells: list[tuple], d: int, classes: int, lam: float = sgd.LAMBDA, wanted: Sequence[int] = ()) -> DataFrame:
    """cell, class, at, member, updates, w of each cell; updates are those of all blocks."""
    count = blocks.count()
    units = {unit: i for i, unit in enumerate(sorted({(cell[3], cell[2], cell[6]) for cell in cells}))}
    cores, signs_of = blocks.sparkSession.sparkContext.defaultParallelism, 1 if classes == 2 else classes
    enough = max(1, len(units) * signs_of * (len(GRID) + 2) // WIDE)  # parts whose models are still many side by side
    spread = max(1, min(SPREAD, len(units), max(-(-cores // max(1, count)), min(enough, -(-4 * cores // max(1, count))))))
    work = blocks.withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(spread - 1)))).repartition(max(1, min(10_000, count * spread)))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for row in frame.itertuples(index=False):
                x = np.frombuffer(row.x, float).reshape(-1, d)
                labels, groups = np.frombuffer(row.k, np.int32), np.frombuffer(row.g, np.int64) if row.g else np.arange(len(x))
                signs = [np.where(labels == (1 if classes == 2 else k), 1.0, -1.0) for k in range(1 if classes == 2 else classes)]
                kinds: dict = {}
                for number in [i for i, cell in enumerate(cells) if units[cell[3], cell[2], cell[6]] * spread // len(units) == row.chunk]:
                    eps = split_classes(cells[number][4], classes) if np.isfinite(cells[number][4]) else np.inf
                    kinds.setdefault(kind_of(cells[number], eps, wanted), []).extend((number, eps, k) for k in range(len(signs)))
                for kind, jobs in kinds.items():
                    if kind and kind[0] == "gradient_groups" and (len(signs) > 1 or groups.max(initial=-1) + 1 < len(x)):
                        made = groups_side_by_side(x, signs, groups, [(cells[number], eps, k) for number, eps, k in jobs], row.block, lam)
                    elif kind is None or kind[0] == "gradient_groups":
                        made = ((j, *one_model(x * signs[k][:, None], groups, cells[number], eps, row.block, k, lam, wanted)) for j, (number, eps, k) in enumerate(jobs))
                    else:
                        made = many_models(x, signs, [(cells[number], eps, k) for number, eps, k in jobs], kind, row.block, lam, wanted)
                    out = [(jobs[j][0], row.block, jobs[j][2], at, i, done, len(x), w.tolist()) for j, done, seen in made for at, ws in seen.items() for i, w in enumerate(ws)]
                    yield pd.DataFrame(out, columns=[f.split()[0] for f in MODELS.split(", ")])

    made = work.mapInPandas(run, MODELS)
    means = [(F.sum(F.col("w")[j] * F.col("rows")) / F.sum("rows")).alias(f"w{j}") for j in range(d)]
    mixed = made.groupBy("cell", "class", "at", "member").agg(F.sum("updates").alias("updates"), *means)
    return materialize(mixed.select("cell", "class", "at", "member", "updates", F.array(*[f"w{j}" for j in range(d)]).alias("w")), "models")


def together(cells: list[tuple], cores: int) -> list[list[int]]:
    """Cells that go side by side over the whole training part: those of a method and loss, in parts where cores are more;
    a network alone. Those that take longest come first."""
    kinds: dict = {}
    for number, cell in enumerate(cells):
        kinds.setdefault((cell[1], cell[2], number if cell[1].startswith("gossip") else 0), []).append(number)
    parts = max(1, -(-cores // max(1, len(kinds))))
    visits = lambda numbers: len(policy_of(cells[numbers[0]][1], 1, cells[numbers[0]][4]).shares(cells[numbers[0]][4])) if cells[numbers[0]][1].startswith("gradient") else 99
    dealt = [numbers[i::parts] for numbers in kinds.values() for i in range(min(parts, len(numbers)))]
    return sorted(dealt, key=visits, reverse=True)


def whole_models_of(blocks: DataFrame, cells: list[tuple], d: int, classes: int, wanted: Sequence[int], lam: float = sgd.LAMBDA) -> DataFrame:
    """`models_of` for curves: each walk goes over all blocks' records as one, each network has them all, at any size. A task
    reads all blocks for cells that go side by side; nothing is shuffled."""
    starts, n = {}, 0
    for row in blocks.select("block", "n").orderBy("block").collect():
        starts[row.block], n = n, n + row.n
    groups = together(cells, blocks.sparkSession.sparkContext.defaultParallelism)
    chunks = blocks.sparkSession.range(0, len(groups), 1, len(groups)).withColumnRenamed("id", "chunk")
    work = blocks.select("block", "x", "k").coalesce(1).crossJoin(chunks.hint("shuffle_replicate_nl"))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        x, labels, chunk = whole.scratch((n, d)), np.zeros(n, np.int32), None
        for frame in frames:
            for row in frame.itertuples(index=False):
                own = np.frombuffer(row.x, float).reshape(-1, d)
                x[starts[row.block] : starts[row.block] + len(own)] = own
                labels[starts[row.block] : starts[row.block] + len(own)] = np.frombuffer(row.k, np.int32)
                if chunk not in (None, row.chunk):
                    raise ValueError("a task has the cells of one chunk")
                chunk = row.chunk
        if chunk is None:
            return
        signs = [np.where(labels == (1 if classes == 2 else k), 1.0, -1.0) for k in range(1 if classes == 2 else classes)]
        jobs = [(cells[c], split_classes(cells[c][4], classes) if np.isfinite(cells[c][4]) else np.inf, k) for c in groups[chunk] for k in range(len(signs))]
        numbers = [c for c in groups[chunk] for _ in signs]
        method, eps = jobs[0][0][1], jobs[0][1]
        if method.startswith("gossip"):
            made = ((j, *whole.network(x, signs[k], cell, eps, k, lam, wanted, EVALUATED)) for j, (cell, eps, k) in enumerate(jobs))
        else:
            made = whole.walks(x, signs, jobs, policy_of(method, 1, eps).shares(eps) if method.startswith("gradient") else None, lam, wanted)
        out = [(numbers[j], jobs[j][2], at, i, done, w.tolist()) for j, done, seen in made for at, ws in seen.items() for i, w in enumerate(ws)]
        yield pd.DataFrame(out, columns=["cell", "class", "at", "member", "updates", "w"])

    return materialize(work.mapInPandas(run, "cell bigint, class bigint, at bigint, member bigint, updates bigint, w array<double>"), "models")


def judged(models: DataFrame, rows: DataFrame, cells: list[tuple], d: int, classes: int) -> DataFrame:
    """RESULT rows: accuracy over the whole test part, where each partition counts what all models of the grid get right.
    Where a cell has several members (nodes of a network), the mean over them. The models of a grid go to the driver:
    their number is the grid's."""
    found = models.toPandas()
    if found.empty:
        return rows.sparkSession.createDataFrame([], RESULT)
    found = found.sort_values(["cell", "at", "member", "class"], kind="stable")
    keys = found[found["class"] == 0][["cell", "at", "member", "updates"]].to_numpy()
    w = np.array(found["w"].tolist()).reshape(len(keys), -1, d)
    shared = rows.sparkSession.sparkContext.broadcast((w, keys))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, _ = shared.value
        hits, n = np.zeros(len(weights), np.int64), 0
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                x, y = part.column("u").flatten().to_numpy(zero_copy_only=False).reshape(-1, d), part.column("k").to_numpy()
                for first in range(0, len(weights), 512):
                    scores = np.einsum("nd,mcd->nmc", x, weights[first : first + 512])
                    guess = (scores[:, :, 0] > 0).astype(int) if classes == 2 else scores.argmax(2)
                    hits[first : first + 512] += (guess == y[:, None]).sum(0)
                n += len(y)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(hits))), pa.array(hits), pa.array(np.full(len(hits), n))], names=["model", "hits", "n"])

    counted = rows.where("is_test").select("u", "k").mapInArrow(run, "model bigint, hits bigint, n bigint").groupBy("model").agg((F.sum("hits") / F.sum("n")).alias("accuracy"))
    spark = rows.sparkSession
    known = spark.createDataFrame([(i, int(c), int(at), int(u)) for i, (c, at, _, u) in enumerate(keys)], "model long, cell long, at long, updates long")
    grid = spark.createDataFrame([(i, *c) for i, c in enumerate(cells)], "cell long, dataset string, method string, loss string, average string, eps double, batch int, run int")
    joined = counted.join(F.broadcast(known), "model").groupBy("cell", "at").agg(F.max("updates").alias("updates"), F.avg("accuracy").alias("accuracy"))
    return joined.join(F.broadcast(grid), "cell").select(*CELL, F.when(F.col("at") > 0, F.col("at")).otherwise(F.col("updates")).alias("updates"), "accuracy")


def heat_cells(dataset: str, variant: str, runs: int = RUNS, averages: Sequence[str] = ("none",), losses: Sequence[str] = LOSSES, grid: Sequence[int] = GRID) -> list[tuple]:
    """All pairs of budget and batch for the gradient method, the noiseless row and the data-perturbation column."""
    method = {"once": "gradient_once", "visits": "gradient_visits"}[variant]
    cells = [(dataset, method, loss, a, float(e), k, r) for loss, a, e, k, r in product(losses, averages, grid, grid, range(runs))]
    cells += [(dataset, "noiseless", loss, a, float("inf"), k, r) for loss, a, k, r in product(losses, averages, grid, range(runs))]
    return cells + [(dataset, "data", loss, a, float(e), 1, r) for loss, a, e, r in product(losses, averages, (*grid, float("inf")), range(runs))]


def curve_cells(dataset: str, eps: float = 50.0, runs: int = RUNS, losses: Sequence[str] = LOSSES) -> list[tuple]:
    """Budget policies of gradient perturbation beside the noiseless walk and the walk over a release."""
    methods = ("gradient_once", "gradient_equal5", "gradient_halving", "data", "noiseless")
    return [(dataset, m, loss, "none", float("inf") if m == "noiseless" else eps, 1, r) for m, loss, r in product(methods, losses, range(runs))]


def powers(upto: int) -> list[int]:
    return [1 << i for i in range(upto.bit_length()) if 1 << i <= upto]


def experiment(spark: SparkSession, sf: str, dataset: str, kind: str, runs: int = RUNS, averages: Sequence[str] = ("none",), losses: Sequence[str] = LOSSES, grid: Sequence[int] = GRID, block_rows: int = BLOCK_ROWS, records: DataFrame | None = None) -> DataFrame:
    """RESULT rows of a heat map (`once`, `visits`) or of curves (`policies`: updates are where the curve is read)."""
    make, d, classes = DATASETS[dataset]
    rows = prepared(make(spark, sf) if records is None else records, d, classes)
    blocks = blocks_of(rows, d, block_rows)
    if kind == "policies":
        cells = curve_cells(dataset, runs=runs, losses=losses)
        most = blocks.agg(F.sum("n")).first()[0] or 1
        wanted = powers(len(BudgetPolicy.halving(50.0).shares(50.0)) * most)
        return judged(whole_models_of(blocks, cells, d, len(classes), wanted), rows, cells, d, len(classes))
    cells = heat_cells(dataset, kind, runs, averages, losses, grid)
    return judged(models_of(blocks, cells, d, len(classes)), rows, cells, d, len(classes))


def summary(results: DataFrame, *more: str) -> DataFrame:
    """Mean, deviation and interval over runs of each cell."""
    return metrics.over_runs(results, [c for c in CELL if c != "run"] + list(more))


def heat_map(results: DataFrame) -> DataFrame:
    """Mean accuracy by method and budget, a column for each batch size."""
    return results.groupBy("dataset", "method", "loss", "average", "eps").pivot("batch", list(GRID)).agg(F.round(F.avg("accuracy"), 4))


def scale_effect(spark: SparkSession, sf: str, parts: Sequence[int] = (64, 16, 4, 1), eps: Sequence[float] = (1.0, 10.0), batches: Sequence[int] = GRID, runs: int = RUNS, loss: str = "hinge") -> DataFrame:
    """n, method, eps, batch, mean accuracy: a part of the training records, a larger one, all of them; how many there
    are decides which batch is best where each node is used once."""
    make, d, classes = DATASETS["line_value"]
    rows = prepared(make(spark, sf), d, classes)
    out = None
    cells = [("line_value", "gradient_once", loss, "none", float(e), k, r) for e, k, r in product(eps, batches, range(runs))]
    cells += [("line_value", "data", loss, "none", float(e), 1, r) for e, r in product(eps, range(runs))]
    for part in parts:
        some = rows.where(F.col("is_test") | (F.pmod(keyed.hash52("part", F.col("rec_id")), F.lit(part)) == 0))
        blocks = blocks_of(some, d)
        n = blocks.agg(F.sum("n")).first()[0] or 0
        one = judged(models_of(blocks, cells, d, 2), rows, cells, d, 2).withColumn("n", F.lit(n).cast("long"))
        out = one if out is None else out.unionByName(one)
    return metrics.over_runs(out, ["n", "method", "eps", "batch"])


def plane_angles(spark: SparkSession, eps: Sequence[float] = GRID, runs: int = RUNS, rows: int = 22_000) -> DataFrame:
    """eps, solver, mean angle to the symmetry line of the two Gaussians: noise leaves the plane where it is on average."""
    data = prepared(standins.gaussians(spark, rows), 2, (-1, 1), bounds=([-4.0, -4.0], [14.0, 14.0]))
    cells = [("gauss", m, "hinge", "suffix" if m == "data" else "none", float(e), 1, r) for m, e, r in product(("data", "batch"), (*eps, float("inf")), range(runs))]
    models = models_of(blocks_of(data, 2), cells, 2, 2, lam=1e-2)
    grid = spark.createDataFrame([(i, "walk" if c[1] == "data" else "batch", c[4]) for i, c in enumerate(cells)], "cell long, solver string, eps double")
    angle = V.angle(F.col("w"), V.literal([1.0, -1.0]))
    return models.join(F.broadcast(grid), "cell").groupBy("eps", "solver").agg(F.round(F.avg(angle), 4).alias("mean_radians"), F.count("*").alias("runs"))


def gossip_curve(spark: SparkSession, sf: str, dataset: str = "line_value", cycles: int = 256, eps: float = 50.0, losses: Sequence[str] = LOSSES, runs: int = RUNS, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """Mean accuracy at powers of two: gossip over published and over raw records (time is cycles; the mean of 100 nodes
    drawn in each), and single walks over published records, over raw ones, and with perturbed gradients (time is updates)."""
    make, d, classes = DATASETS[dataset]
    rows = prepared(make(spark, sf), d, classes)
    blocks = blocks_of(rows, d, block_rows)
    none = float("inf")
    nets = [(dataset, m, loss, "none", e, 1, r) for (m, e), loss, r in product((("gossip", eps), ("gossip_noiseless", none)), losses, range(runs))]
    walks = [(dataset, m, loss, "none", e, 1, r) for (m, e), loss, r in product((("data", eps), ("noiseless", none), ("gradient_once", eps)), losses, range(runs))]
    most = blocks.agg(F.sum("n")).first()[0] or 1
    out = judged(whole_models_of(blocks, nets, d, len(classes), powers(cycles)), rows, nets, d, len(classes))
    return out.unionByName(judged(whole_models_of(blocks, walks, d, len(classes), powers(most)), rows, walks, d, len(classes)))


def _by_customer(spark: SparkSession, sf: str) -> DataFrame:
    lines = standins.line_value(spark, sf, keep=("l_orderkey",))
    orders = standins.table(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey").dropDuplicates(["l_orderkey"])
    return lines.join(orders, "l_orderkey", "left").withColumn("owner", F.coalesce(F.col("o_custkey").cast("string"), F.col("rec_id")))


#: Records, and what makes some of them one node.
GROUPINGS = {
    "line": ("line_value", lambda spark, sf: standins.line_value(spark, sf), None),
    "order": ("line_value", lambda spark, sf: standins.line_value(spark, sf, keep=("l_orderkey",)), "l_orderkey"),
    "customer": ("line_value", _by_customer, "owner"),
    "supplier": ("line_value", lambda spark, sf: standins.line_value(spark, sf, keep=("l_suppkey",)), "l_suppkey"),
    "event": ("event_weekday", lambda spark, sf: standins.event_weekday(spark, sf), None),
    "user": ("event_weekday", lambda spark, sf: standins.event_weekday(spark, sf, keep=("user_id",)), "user_id"),
}


def group_nodes(spark: SparkSession, sf: str, eps: float = 10.0, losses: Sequence[str] = LOSSES, runs: int = RUNS) -> DataFrame:
    """grouping, loss, nodes, mean_size, accuracy over runs: nodes are lines or events, or all that an order, a customer, a
    supplier or a user has; each gives one noisy mean gradient, whose noise follows the node's own size."""
    out = None
    for name, (dataset, make, group) in GROUPINGS.items():
        _, d, classes = DATASETS[dataset]
        rows = prepared(make(spark, sf), d, classes, group)
        cells = [(dataset, "gradient_groups", loss, "none", eps, 1, r) for loss, r in product(losses, range(runs))]
        size = rows.where("not is_test").groupBy(F.coalesce("g", "rec_id").alias("g")).count().agg(F.count("*").alias("nodes"), F.avg("count").alias("mean")).first()
        one = metrics.over_runs(judged(models_of(blocks_of(rows, d), cells, d, len(classes)), rows, cells, d, len(classes)), ["dataset", "loss"])
        one = one.withColumns({"grouping": F.lit(name), "nodes": F.lit(size.nodes).cast("long"), "mean_size": F.lit(round(size.mean or 0.0, 3))})
        out = one if out is None else out.unionByName(one)
    return out
