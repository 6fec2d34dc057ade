"""Stochastic gradient learners over vectors z = yx, published or raw: one code path, only the table changes.

A walk is serial: `walk` streams its rows through one task, sorted by Spark, the model passing from Arrow batch to batch,
so memory is one batch however long the walk is; walks of several groups (cells of a grid, blocks of a table) go side by
side. `block_average` walks every block of the data at once and averages the models, the form for tables of any size.
`fold` is the same as an array expression, for short walks within a query, or stretch by stretch from where a walk with
`mark` was.

With steps of 1 / (lambda t), t - 1 updates leave the model u / (lambda (t - 1)), u being the sum of all pulls; walks add
up u, which costs nothing where a record does not pull.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V
from perturblearn.functions.tables import materialize
from perturblearn.operators.losses import CLAMP, array_coefficient, coefficient

LAMBDA = 1e-4
SCHEDULES = ("pegasos", "inv_t", "power")
#: Dimensions up to which a walk handles vectors as lists.
SHORT = 12
#: Rows that a hinge walk guesses ahead at least, and how often it guesses.
LEAST_AHEAD, GUESSES = 64, 8
#: Rows of a stretch of `stretches`, which an array expression gathers.
STRETCH = 50_000


def visits(df: DataFrame, seed: int | str, epochs: int = 1, rec_id: str = "rec_id") -> DataFrame:
    """`df` once for each epoch, with `visit` and a hashed order `ord` that deals records anew in each."""
    out = df.withColumn("visit", F.explode(F.sequence(F.lit(1), F.lit(epochs)))) if epochs > 1 else df.withColumn("visit", F.lit(1))
    digest = F.md5(F.concat_ws("|", F.lit("walk"), F.lit(str(seed)), F.col("visit").cast("string"), F.col(rec_id)))
    return out.withColumn("ord", F.concat_ws("|", F.lpad(F.col("visit").cast("string"), 6, "0"), digest))


def first_steps(ordered: DataFrame, steps: int) -> DataFrame:
    """The first rows in walking order: a top-k that each task cuts before anything is shuffled."""
    return ordered.orderBy("ord").limit(steps)


def stretches(ordered: DataFrame, many: int) -> DataFrame:
    """`ordered` (from `visits`) with `block`: each visit in `many` stretches of about as many rows, numbered in order of
    `ord`. The digest tells the stretch, so that nothing is sorted or numbered for it."""
    visit, digest = F.substring("ord", 1, 6).cast("long"), F.conv(F.substring("ord", 8, 8), 16, 10).cast("long")
    return ordered.withColumn("block", visit * many + F.shiftright(digest * many, 32))


def step(acc: Column, e: Column, loss: str, lam: float, d: int, suffix_from: int, project: bool) -> Column:
    """One update: mean pull of a batch, minus noise, at rate 1 / (lam t)."""
    w, t = acc["w"], acc["t"]
    pulls = F.transform(e["b"], lambda z: V.times(z, coefficient(loss, V.dot(w, z))))
    size = F.size(e["b"])
    mean = F.transform(F.sequence(F.lit(0), F.lit(d - 1)), lambda j: F.aggregate(pulls, F.lit(0.0), lambda s, p: s + F.get(p, j)) / size)
    moved = F.zip_with(F.zip_with(mean, e["n"], lambda m, n: m - n), w, lambda g, x: (1 - 1.0 / t) * x + g / (F.lit(lam) * t))
    if project:
        radius = 1 / lam**0.5
        moved = F.get(F.transform(F.array(moved), lambda v: V.times(v, F.least(F.lit(1.0), F.coalesce(F.try_divide(F.lit(radius), V.norm(v, "l2")), F.lit(1.0))))), F.lit(0))
    sums = F.when(t - 1 > suffix_from, V.plus(acc["s"], w)).otherwise(acc["s"])
    return F.struct(moved.alias("w"), sums.alias("s"), (t + 1).cast("long").alias("t"))


def fold(elements: DataFrame, by: Sequence[str], d: int, loss: str = "hinge", lam: float = LAMBDA, average: str = "none", steps: int | None = None, project: bool = False, start: DataFrame | None = None) -> DataFrame:
    """`by` columns, t (updates) and w. `elements`: ord, b (vectors of a step) and n (noise), rows of one walk alike in `by`.

    The rows of a walk are gathered in one task, which is what a serial walk needs: bound them by `first_steps`, or take
    stretches of a walk as `by`. start (`by`, t0, w0): the walk of these `by` goes on after t0 updates from model w0; others
    begin at zero. Without rows and without `by` the model is zero, after 0 updates.
    average='suffix' gives the mean of the iterates of the second half of `steps` updates.
    """
    zero = V.literal([0.0] * d)
    half = (steps or 0) // 2 if average == "suffix" else 1 << 62
    first, done = (zero, F.lit(0)) if start is None else (F.coalesce("w0", zero), F.coalesce("t0", F.lit(0)))
    init = F.struct(first.alias("w"), zero.alias("s"), (done + 1).cast("long").alias("t"))
    out = elements.groupBy(*by).agg(F.array_sort(F.collect_list(F.struct("ord", "b", "n"))).alias("__walk"))
    if start is not None:
        out = out.join(F.broadcast(start.select(*by, "t0", "w0")), [*by], "left")
    out = out.withColumn("__m", F.aggregate("__walk", init, lambda acc, e: step(acc, e, loss, lam, d, half, project)))
    made = F.col("__m.w") if average == "none" else V.times(V.plus(F.col("__m.s"), F.col("__m.w")), F.lit(1.0) / F.lit(float((steps or 0) - half)))
    return out.select(*by, (F.col("__m.t") - 1).alias("t"), made.alias("w"))


class Walker:
    """A walk in progress: `feed` goes on with more rows, in order; `model` is what it has come to.

    batch: rows of an update; the last of a walk can be short. schedule: `pegasos` is 1 / (lambda t); `inv_t` is
    eta / t and `power` eta / t^0.6, over the same pulls and shrinking. average: `suffix` is the mean of the iterates
    after update `half`. snapshots: models after so many updates are kept in `seen`.
    """

    def __init__(self, d: int, loss: str = "hinge", lam: float = LAMBDA, batch: int = 1, average: str = "none", half: int = 0, project: bool = False, schedule: str = "pegasos", eta: float = 1.0, w: Sequence[float] | None = None, done: int = 0, snapshots: Sequence[int] = ()) -> None:
        if loss not in ("hinge", "logistic") or schedule not in SCHEDULES or average not in ("none", "suffix"):
            raise ValueError(f"unknown loss {loss}, schedule {schedule} or average {average}")
        self.d, self.loss, self.lam, self.batch, self.average, self.half, self.schedule, self.eta = d, loss, lam, batch, average, half, schedule, eta
        self.summed = schedule == "pegasos" and not project
        self.radius = 1 / lam**0.5 if project else None
        self.done, self.total, self.kept, self.rest = done, np.zeros(d), 0, np.zeros((0, d))
        w = np.zeros(d) if w is None else np.array(w, float)
        self.state = w * lam * done if self.summed else w
        self.wanted, self.seen, self.ahead = set(snapshots), {}, LEAST_AHEAD

    @property
    def w(self) -> np.ndarray:
        return self.state / (self.lam * self.done) if self.summed and self.done else self.state

    def model(self) -> np.ndarray:
        if len(self.rest):
            rest, self.rest = self.rest, self.rest[:0]
            self.update(rest)
        return self.total / self.kept if self.average == "suffix" and self.kept else self.w

    def update(self, z: np.ndarray, noise: np.ndarray | None = None) -> None:
        """One update: the mean pull of a batch, less noise."""
        w = self.w
        pull = z.T @ array_coefficient(self.loss, z @ w) / len(z)
        if noise is not None:
            pull = pull - noise
        self.done += 1
        if self.summed:
            self.state = self.state + pull
        else:
            rate = {"pegasos": 1 / (self.lam * self.done), "inv_t": self.eta / self.done, "power": self.eta * self.done**-0.6}[self.schedule]
            w = (1 - rate * self.lam) * w + rate * pull
            if self.radius is not None and (length := float(np.sqrt(w @ w))) > self.radius:
                w = w * (self.radius / length)
            self.state = w
        self._note()

    def _note(self) -> None:
        if self.average == "suffix" and self.done > self.half:
            self.total, self.kept = self.total + self.w, self.kept + 1
        if self.done in self.wanted:
            self.seen[self.done] = self.total / self.kept if self.average == "suffix" and self.kept else np.array(self.w)

    def feed(self, z: np.ndarray, noise: np.ndarray | None = None) -> None:
        """Rows of the walk, and noise for each update."""
        if self.batch == 1 and self.summed:
            if self.loss == "hinge" and self.average == "none" and self.d <= SHORT:
                self._guessing(z, noise)
            else:
                self._singly(z, noise)
            return
        if len(self.rest):
            z = np.concatenate([self.rest, z])
        whole = len(z) - len(z) % self.batch
        for i in range(0, whole, self.batch):
            self.update(z[i : i + self.batch], None if noise is None else noise[i // self.batch])
        self.rest = z[whole:].copy()

    def _guessing(self, z: np.ndarray, noise: np.ndarray | None) -> None:
        """The same numbers as `_singly` for the hinge loss, whose pulls are there or not. Which of the next rows pull is
        guessed, sums that follow are made at once, in order, and tell who pulls indeed. What comes before the first wrong
        guess stands; where that is little, rows go singly."""
        at, lam, each = 0, self.lam, 1 if noise is None else 2
        while at < len(z):
            rows = z[at : at + self.ahead]
            steps = lam * np.arange(self.done, self.done + len(rows))
            steps[steps == 0] = np.inf
            pulls = (rows @ self.state) / steps < 1
            terms = np.empty((each * len(rows) + 1, self.d))
            terms[0] = self.state
            if noise is not None:
                terms[2::2] = -noise[at : at + len(rows)]
            for _ in range(GUESSES):
                terms[1::each] = rows * pulls[:, None]
                sums = np.cumsum(terms, axis=0)
                margin = sums[0:-1:each, 0] * rows[:, 0]
                for j in range(1, self.d):
                    margin = margin + sums[0:-1:each, j] * rows[:, j]
                told = margin / steps < 1
                wrong = np.flatnonzero(told != pulls)
                if not len(wrong):
                    break
                pulls = told
            right = int(wrong[0]) if len(wrong) else len(rows)
            for t in sorted(s for s in self.wanted if self.done < s <= self.done + right):
                self.seen[t] = sums[each * (t - self.done)] / (lam * t)
            self.state, self.done, at = sums[each * right].copy(), self.done + right, at + right
            if not len(wrong):
                self.ahead = min(2 * self.ahead, 4096)
            elif right < LEAST_AHEAD:
                few = slice(at, at + 4 * LEAST_AHEAD)
                self._singly(z[few], None if noise is None else noise[few])
                at, self.ahead = min(len(z), at + 4 * LEAST_AHEAD), LEAST_AHEAD
            else:
                self.ahead = max(LEAST_AHEAD, self.ahead // 2)

    def _singly(self, z: np.ndarray, noise: np.ndarray | None) -> None:
        """One record an update. Short vectors go as lists of numbers, which beats an array's calls."""
        from math import exp

        t, lam, hinge, wanted = self.done, self.lam, self.loss == "hinge", self.wanted
        suffix, half, kept = self.average == "suffix", self.half, self.kept
        small = self.d <= SHORT
        u, total = (self.state.tolist(), self.total.tolist()) if small else (self.state, self.total)
        rows = z.tolist() if small else z
        noises = [None] * len(z) if noise is None else noise.tolist() if small else noise
        for row, drawn in zip(rows, noises, strict=True):
            margin = 0.0
            if t:
                if small:
                    for a, b in zip(u, row, strict=True):
                        margin += a * b
                else:
                    margin = float(u @ row)
                margin /= lam * t
            c = (1.0 if margin < 1 else 0.0) if hinge else 1.0 / (1.0 + exp(max(-CLAMP, min(CLAMP, margin))))
            if c:
                u = [a + c * b for a, b in zip(u, row, strict=True)] if small else u + c * row
            if drawn is not None:
                u = [a - b for a, b in zip(u, drawn, strict=True)] if small else u - drawn
            t += 1
            if suffix and t > half:
                share = 1.0 / (lam * t)
                total = [a + b * share for a, b in zip(total, u, strict=True)] if small else total + u * share
                kept += 1
            if t in wanted:
                self.seen[t] = np.array(total) / kept if suffix and kept else np.array(u) / (lam * t)
        self.state, self.total, self.done, self.kept = np.array(u), np.array(total), t, kept


def numpy_walk(rows: np.ndarray, loss: str, lam: float, noise: np.ndarray | None = None, batch: int = 1, average: str = "none", w: np.ndarray | None = None, t: int = 1, snapshots: Sequence[int] = ()) -> tuple[np.ndarray, int, dict[int, np.ndarray]]:
    """Model, number of the next update, and snapshots of a walk over an array of vectors, in order."""
    updates = -(-len(rows) // batch)
    walker = Walker(rows.shape[1], loss, lam, batch, average, t - 1 + updates // 2, w=w, done=t - 1, snapshots=snapshots)
    short = len(rows) % batch
    walker.feed(rows, noise)
    if short and noise is not None:
        rest, walker.rest = walker.rest, walker.rest[:0]
        walker.update(rest, noise[-1])
    return walker.model(), walker.done + 1, walker.seen


def _vectors(column: pa.Array, d: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, d)


def walk(rows: DataFrame, d: int, loss: str = "hinge", lam: float = LAMBDA, by: Sequence[str] = (), batch: int = 1, average: str = "none", steps: int | None = None, project: bool = False, schedule: str = "pegasos", eta: float = 1.0, vec: str = "z", start: tuple[int, Sequence[float]] | None = None, noise: str | None = None, mark: str | None = None) -> DataFrame:
    """`by` columns, t (updates) and w of a walk over all of `rows`, in order of `ord`; one walk for each value of `by`.

    `rows` has `vec`, a vector, or with `noise` (a column of vectors) an array of the vectors of one update. A walk is
    one task, in bounded memory; groups go side by side. Nulls in `vec` are not allowed. `steps` (updates of a walk) is
    needed for average='suffix', the mean of the iterates of its second half. No rows: without `by` the model that
    `start` (updates so far, model) or zero is, with `by` no rows. loss and lam can be columns of `by` called so.

    mark: an integer column that does not fall as `ord` rises. Then there is a row for each of its values, with `mark`, the
    updates and the model before it (t0, w0) and after it (t, w), and no row without rows; only for a record an update.
    """
    if mark and (batch != 1 or average != "none"):
        raise ValueError("a walk is told at marks only with a record an update and no averages")
    names = [*by]
    kinds = {f.name: f.dataType.simpleString() for f in rows.schema}
    picked = rows.select(*names, "ord", F.col(vec).alias("z"), *([F.col(noise).alias("n")] if noise else []), *([F.col(mark).cast("long").alias("m")] if mark else []))
    if by:
        ordered = picked.repartition(*names).sortWithinPartitions(*names, "ord").drop("ord")
    else:
        ordered = picked.orderBy("ord").coalesce(1).drop("ord")
    done, first = start or (0, [0.0] * d)

    def made(key: tuple) -> Walker:
        own = dict(zip(names, key, strict=True))
        return Walker(d, own.get("loss", loss), own.get("lam", lam), batch, average, (steps or 0) // 2, project, schedule, eta, first, done)

    def feed(walker: Walker, part: pa.RecordBatch) -> None:
        if not noise:
            walker.feed(_vectors(part.column("z"), d))
            return
        drawn = _vectors(part.column("n"), d)
        column = part.column("z")
        edges = column.offsets.to_numpy() - column.offsets[0].as_py()
        z = _vectors(column.flatten(), d)
        if len(z) == len(drawn) and walker.batch == 1:
            walker.feed(z, drawn)
        else:
            for i in range(len(drawn)):
                walker.update(z[edges[i] : edges[i + 1]], drawn[i])

    def told(key: tuple, walker: Walker, before: tuple | None = None) -> pa.RecordBatch:
        w = walker.model()
        states = [*([before[1:]] if before else []), (walker.done, w.tolist())]
        columns = [*(pa.array([k], kind) for k, kind in zip(key, types, strict=True)), *([pa.array([before[0]], pa.int64())] if before else [])]
        for t, w in states:
            columns += [pa.array([t], pa.int64()), pa.array([w], pa.list_(pa.float64()))]
        return pa.RecordBatch.from_arrays(columns, names=[*names, *([mark, "t0", "w0"] if before else []), "t", "w"])

    types: list = []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, walker, before = None, None, None
        for part in batches:
            if not part.num_rows:
                continue
            if not types:
                types.extend(part.schema.field(n).type for n in names)
            keys = list(zip(*(part.column(n).to_pylist() for n in names), strict=True)) if names else [()] * part.num_rows
            begin = 0
            while begin < part.num_rows:
                end = begin + 1
                if names:
                    while end < part.num_rows and keys[end] == keys[begin]:
                        end += 1
                else:
                    end = part.num_rows
                if walker is None or keys[begin] != at:
                    if walker is not None:
                        yield told(at, walker, before)
                    at, walker, before = keys[begin], made(keys[begin]), None
                edges = [begin, end]
                if mark:
                    marks = part.column("m").to_numpy()
                    edges[1:1] = (np.flatnonzero(np.diff(marks[begin:end])) + begin + 1).tolist()
                for one, next_ in zip(edges, edges[1:]):
                    if mark and (before is None or before[0] != marks[one]):
                        if before is not None:
                            yield told(at, walker, before)
                        before = (int(marks[one]), walker.done, walker.w.tolist())
                    feed(walker, part.slice(one, next_ - one))
                begin = end
        if walker is not None:
            yield told(at, walker, before)
        elif not names and not mark:
            yield told((), made(()))

    models = ordered.mapInArrow(run, ", ".join([*(f"`{n}` {kinds[n]}" for n in names), *([f"`{mark}` bigint, t0 bigint, w0 array<double>"] if mark else []), "t bigint, w array<double>"]))
    if names or mark:
        return models
    whole = models.agg(F.max(F.struct("t", "w")).alias("m"))  # a table without partitions gives a model as well
    return whole.select(F.coalesce("m.t", F.lit(done).cast("long")).alias("t"), F.coalesce("m.w", V.literal(first)).alias("w"))


def fit(df: DataFrame, d: int, loss: str = "hinge", vec: str = "z", seed: int | str = 0, epochs: int = 1, batch: int = 1, lam: float = LAMBDA, average: str = "none", project: bool = False, schedule: str = "pegasos", eta: float = 1.0) -> DataFrame:
    """One model (t, w) from a walk over all records of `df` (rec_id and `vec`), `epochs` times in orders of their own,
    `batch` records an update."""
    steps = -(-df.count() * epochs // batch) if average == "suffix" else None
    return walk(visits(df, seed, epochs), d, loss, lam, (), batch, average, steps, project, schedule, eta, vec)


def fit_until(df: DataFrame, d: int, tol: float = 1e-3, most_epochs: int = 50, loss: str = "hinge", vec: str = "z", seed: int | str = 0, lam: float = LAMBDA, batch: int = 1) -> tuple[DataFrame, int]:
    """The model (t, w) of as many walks over all records as it takes, and their number: it ends when the objective of an
    epoch's mean iterate is within `tol` of the one before. A release can be read as often as that takes."""
    from perturblearn.operators import metrics

    n, at, before = df.count(), (0, [0.0] * d), None
    for epoch in range(1, most_epochs + 1):
        rows = visits(df, f"{seed}|{epoch}")
        steps = 2 * at[0] - 1 if at[0] else 0  # all iterates of this epoch count
        means = walk(rows, d, loss, lam, (), batch, "suffix", steps, vec=vec, start=at).first()
        last = walk(rows, d, loss, lam, (), batch, vec=vec, start=at).first()
        at = (last.t, last.w)
        now = metrics.objective(V.literal(means.w), df, loss, lam, vec).first().objective or 0.0
        if before is not None and abs(before - now) <= tol * max(abs(before), 1e-12) or n == 0:
            break
        before = now
    return df.sparkSession.createDataFrame([(at[0], [float(x) for x in means.w])], "t long, w array<double>"), epoch


def fit_many(df: DataFrame, d: int, grid: Sequence[tuple[str, float]], vec: str = "z", seed: int | str = 0, epochs: int = 1, batch: int = 1) -> DataFrame:
    """loss, lam, t, w: a learner for each (loss, lambda) of `grid`, all over one release, side by side."""
    cells = F.array(*[F.struct(F.lit(loss).alias("loss"), F.lit(float(lam)).alias("lam")) for loss, lam in grid])
    rows = visits(df, seed, epochs).withColumn("__cell", F.explode(cells)).withColumns({"loss": F.col("__cell.loss"), "lam": F.col("__cell.lam")})
    return walk(rows, d, by=["loss", "lam"], batch=batch, vec=vec)


def block_average(df: DataFrame, blocks: int, d: int, loss: str = "hinge", seed: int | str = 0, lam: float = LAMBDA, vec: str = "z") -> DataFrame:
    """One model: the mean of walks over hash blocks, each over all of its rows; every record is visited once.

    Each block is one task's stream, and d numbers come back from it: take blocks for as many rows as a task should
    walk. One shuffle of the vectors.
    """
    order = keyed.hash52("block", seed, F.col("rec_id"))
    dealt = df.select("rec_id", F.col(vec).alias("z"), order.alias("h")).withColumn("block", F.pmod("h", F.lit(blocks)))
    models = walk(dealt.select("block", "z", F.concat_ws("|", F.lpad(F.col("h").cast("string"), 16, "0"), "rec_id").alias("ord")), d, loss, lam, ["block"])
    return models.agg(F.sum("t").alias("t"), F.array(*[F.avg(F.col("w")[i]) for i in range(d)]).alias("w"))


def gradient_descent(df: DataFrame, d: int, loss: str = "hinge", iters: int = 10, lam: float = LAMBDA, eta: float | None = None, vec: str = "z", tilt: Sequence[float] | None = None, schedule: str = "constant") -> list[float]:
    """Full gradient descent: each iteration is one aggregate of d numbers, with partial sums in every task.

    `tilt` is a linear term of the objective, over the number of rows; schedule: constant, inv_t or power (t^-0.6).
    """
    held = materialize(df.select(vec), "descent")
    n, w = held.count(), [0.0] * d
    for t in range(1, iters + 1):
        pull = coefficient(loss, V.dot(V.literal(w), F.col(vec)))
        row = held.select(*[(pull * F.col(vec)[j]).alias(f"g{j}") for j in range(d)]).agg(*[F.sum(f"g{j}").alias(f"g{j}") for j in range(d)]).first()
        rate = (eta or 1.0) * {"constant": 1.0, "inv_t": 1.0 / t, "power": t**-0.6}[schedule]
        w = [w[j] - rate * (lam * w[j] - (row[f"g{j}"] or 0.0) / max(n, 1) + (tilt[j] / max(n, 1) if tilt else 0.0)) for j in range(d)]
    return w
