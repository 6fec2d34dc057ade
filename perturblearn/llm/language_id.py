"""Language identification by error-correcting output codes.

Each language has a codeword; one linear classifier a bit, over hashed byte trigrams and bigrams of a whole text,
predicts that bit. A text goes to the language whose codeword has the least loss under the classifiers' margins, each
bit weighted by how well it did on its training rows. Close calls are flagged.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from perturblearn.llm.common import lower_ascii, sliced

BUCKETS = 4096
#: Labelled documents that a fit uses at most: a language, and in all. They are drawn by hash; all others are unused.
PER_LANGUAGE = 600
IN_ALL = 4000
EPOCHS = 12
AMBIGUOUS = 0.15
UNKNOWN = "und"


class Model(NamedTuple):
    languages: list[str]
    codes: np.ndarray  # languages x bits, of -1 and 1
    weights: np.ndarray  # buckets x bits
    bias: np.ndarray
    trust: np.ndarray  # of each bit


def codewords(n: int, seed: int = 7) -> np.ndarray:
    """All splits of up to five languages in two, else random ones, the best of some draws by least distance."""
    if n <= 1:
        return np.ones((n, 1), np.int8)
    if n <= 5:
        splits = [[1 if k == 0 or bits >> (k - 1) & 1 else -1 for k in range(n)] for bits in range((1 << (n - 1)) - 1)]
        return np.array(splits, np.int8).T.copy()
    random, best, width = np.random.default_rng(seed), None, int(np.ceil(10 * np.log2(n)))
    for _ in range(200):
        drawn = random.choice(np.array([-1, 1], np.int8), (n, width))
        apart = min(int((drawn[i] != drawn[i + 1 :]).sum(1).min()) for i in range(n - 1))
        if best is None or apart > best[0]:
            best = apart, drawn
    return best[1]


def features(raw: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Rows of unit length with the square roots of gram counts; zeros for texts under two bytes."""
    n = len(at) - 1
    low = lower_ascii(raw).astype(np.uint32)
    out = np.zeros(n * BUCKETS, np.float32)
    owner = np.repeat(np.arange(n, dtype=np.int64) * BUCKETS, np.diff(at))
    for size in (2, 3):
        if len(low) < size:
            continue
        code = low[: len(low) - size + 1].copy()
        for k in range(1, size):
            code = code * np.uint32(257) + low[k : len(low) - size + 1 + k]
        slot = (code * np.uint32(2654435761) >> np.uint32(20)).astype(np.int64)
        same = owner[: len(slot)] == owner[size - 1 :]
        out += np.bincount((owner[: len(slot)] + slot)[same], minlength=n * BUCKETS)
    table = np.sqrt(out.reshape(n, BUCKETS))
    return table / np.maximum(np.sqrt((table * table).sum(1, keepdims=True)), 1e-12)


def blocks(raw: np.ndarray, at: np.ndarray, rows: int = 128) -> Iterator[tuple[int, np.ndarray]]:
    for start in range(0, len(at) - 1, rows):
        part = at[start : start + rows + 1]
        yield start, features(raw[part[0] : part[-1]], part - part[0])


#: Labels that a model tells apart; more stop the fit.
MOST_LANGUAGES = 1000


def fit(docs: DataFrame, train: Column, text: str = "text", label: str = "lang", key: str = "doc_id") -> Model:
    """Fits on labelled rows where `train` holds: at most PER_LANGUAGE a language and IN_ALL in all, by hash of the key."""
    labelled = docs.where(train & F.col(label).isNotNull() & F.col(text).isNotNull())
    counts = {r[0]: r[1] for r in labelled.groupBy(label).count().orderBy(F.desc("count"), label).limit(MOST_LANGUAGES + 1).collect()}
    if len(counts) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages are labelled; a classifier of languages takes no free text as labels")
    languages = sorted(counts)
    if not languages:
        return Model([], codewords(0), np.zeros((BUCKETS, 1), np.float32), np.zeros(1), np.ones(1))
    most = max(1, min(PER_LANGUAGE, IN_ALL // len(languages)))
    share = F.lit(0.0)
    for name in languages:
        share = F.when(F.col(label) == name, F.lit(min(1.0, 1.2 * most / counts[name]))).otherwise(share)
    order = F.xxhash64(F.col(key).cast("string"), F.lit(11))
    near = labelled.select(F.col(label).alias("label"), F.col(text).alias("text"), order.alias("h")).where((F.shiftrightunsigned("h", 11) / F.lit(float(1 << 53))) < share)
    # After the threshold a language has about 1.2 times the bound, whatever the size of the input.
    sample = near.withColumn("n", F.row_number().over(Window.partitionBy("label").orderBy("h"))).where(F.col("n") <= most).select("label", "text", "h")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, raw, at in sliced(batches, "text", 1 << 20):
            made = [row.tobytes() for _, table in blocks(raw, at) for row in table.astype(np.float16)]
            yield pa.RecordBatch.from_arrays([part.column("label"), part.column("h"), pa.array(made, pa.binary())], names=["label", "h", "x"])

    got = sample.mapInArrow(run, "label string, h bigint, x binary").toArrow().sort_by([("h", "ascending"), ("label", "ascending"), ("x", "ascending")])
    if not got.num_rows:
        return Model(languages, codewords(len(languages)), np.zeros((BUCKETS, codewords(len(languages)).shape[1]), np.float32), np.zeros(codewords(len(languages)).shape[1]), np.ones(codewords(len(languages)).shape[1]))
    x = np.frombuffer(b"".join(v.as_buffer() for v in got.column("x")), np.float16).reshape(-1, BUCKETS).astype(np.float32)
    codes = codewords(len(languages))
    place = {name: i for i, name in enumerate(languages)}
    own = np.array([place[v] for v in got.column("label").to_pylist()])
    y = codes[own].astype(np.float32)
    # Rare languages count as much as common ones.
    weight = (1.0 / np.bincount(own, minlength=len(languages)).clip(1))[own]
    weight = (weight / weight.mean()).astype(np.float32)[:, None]
    w, b = np.zeros((BUCKETS, y.shape[1]), np.float32), np.zeros(y.shape[1], np.float32)
    total_w, total_b, steps = np.zeros_like(w), np.zeros_like(b), 0
    random = np.random.default_rng(3)
    for epoch in range(EPOCHS):
        shuffled = random.permutation(len(x))
        for at in range(0, len(x), 64):
            rows_ = shuffled[at : at + 64]
            margin = y[rows_] * (x[rows_] @ w + b)
            pull = weight[rows_] * y[rows_] / (1 + np.exp(np.clip(margin, -30, 30)))
            rate = np.float32(8.0 / (1 + epoch))
            w += rate * (x[rows_].T @ pull) / len(rows_) - rate * np.float32(1e-5) * w
            b += rate * np.float32(0.1) * pull.mean(0)
            if epoch >= EPOCHS // 2:
                total_w += w
                total_b += b
                steps += 1
    w, b = total_w / steps, total_b / steps
    right = ((x @ w + b) * y > 0).mean(0)
    return Model(languages, codes, w, b.astype(np.float64), np.clip(2 * right - 1, 0.01, 1.0))


def decode(model: Model, margins: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Nearest codeword, a score from 0 to 1 and whether the second is close."""
    loss = (np.logaddexp(0, -model.codes[None] * margins[:, None, :]) * model.trust).sum(2)
    share = np.exp(-(loss - loss.min(1, keepdims=True)))
    share /= share.sum(1, keepdims=True)
    best = loss.argmin(1)
    top = np.sort(share, 1)
    close = top[:, -1] - (top[:, -2] if share.shape[1] > 1 else 0.0) < AMBIGUOUS
    return best, share[np.arange(len(best)), best], close


def identify(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """All columns of `docs` with lang_pred, score and ambiguous.

    Null, empty and letterless texts get `und` with score 0; so does every text if nothing was labelled. Texts of any
    length are read whole. Equal texts get equal results. The model is of fixed size. Clashing columns are replaced.
    """
    made = ["lang_pred", "score", "ambiguous"]
    kept = docs.drop(*made)
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema), "lang_pred string, score double, ambiguous boolean"])
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = shared.value
        for part, raw, at in sliced(batches, text):
            names, scores, close = [UNKNOWN] * part.num_rows, np.zeros(part.num_rows), np.zeros(part.num_rows, bool)
            if fitted.languages:
                for start, table in blocks(raw, at):
                    best, score, near = decode(fitted, table @ fitted.weights + fitted.bias)
                    for k, value in enumerate(part.column(text).slice(start, len(best)).to_pylist()):
                        if value and any(map(str.isalpha, value)):
                            names[start + k], scores[start + k], close[start + k] = fitted.languages[best[k]], score[k], near[k]
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array(names, pa.string()), pa.array(scores), pa.array(close)], names=[*part.schema.names, *made])

    return kept.mapInArrow(run, schema)


def in_training(key: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(key).cast("string")) % 5 != 0, F.lit(False))
