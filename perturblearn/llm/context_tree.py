"""Language-model scores by context-tree weighting over bytes.

A text is its words, lower-cased (A-Z), with single spaces between and an end byte. Each byte is eight binary
decisions; each decision has a tree of contexts, the bytes before it, nearest first, `DEPTH` deep. A node's estimate
from its own counts is that of Krichevsky and Trofimov; its weighted probability is half that and half the product of
its children's. After counting, a bit's probability mixes the estimates along its context path with the weights that
the training data left at each node, and minus the logarithm of the product is the text's code length.

All counts are of runs of DEPTH + 1 bytes, taken from all training documents: tasks count their own, slabs of
contexts that share their two nearest bytes merge them and weigh the trees from there down, and the two top levels
are summed for everything (65,280 nodes at most). A slab answers for each run that any document has, so scoring a
byte is one lookup. Word counts for the base score go the same way.

The tables grow with the corpus. Up to `BROADCAST_BYTES` they are broadcast; beyond, blocks of documents ask the
slabs for the runs they have, and memory stays that of one block and one slab.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from perturblearn.llm.common import Lookup, keyed, materialize, mixed, release_memory, run_codes, sliced, summed

DEPTH = 5
#: Levels of the tree that are weighed for all slabs together.
TOP = 2
BROADCAST_BYTES = 192 << 20
SLAB_BYTES = 8 << 20
BLOCK_BYTES = 16 << 20
END = 10
END_CODE = np.uint64(0)
GRAM, WORD = 0, 1

_EXACT = np.concatenate([[0.0], np.cumsum(np.log(np.arange(1, 1 << 13) - 0.5))])
_WHOLE = np.concatenate([[0.0], np.cumsum(np.log(np.arange(1, 1 << 13)))])


def _log_rising(n: np.ndarray, table: np.ndarray, shift: float) -> np.ndarray:
    """Logarithm of (shift)(shift + 1)...(shift + n - 1); a table, then the series of Stirling."""
    small = table[np.minimum(n, len(table) - 1)]
    x = np.maximum(n, len(table) - 1) + shift
    series = lambda y: (y - 0.5) * np.log(y) - y + 1 / (12 * y) - 1 / (360 * y**3)
    return np.where(n < len(table), small, table[-1] + series(x) - series(len(table) - 1 + shift))


def log_estimate(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """Logarithm of the estimate's probability of a sequence with so many zeros and ones."""
    return _log_rising(zeros, _EXACT, 0.5) + _log_rising(ones, _EXACT, 0.5) - _log_rising(zeros + ones, _WHOLE, 1.0)


def canonical(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Padded canonical bytes of all texts on end, and where each begins (its padding), one more for the end."""
    pad, end = bytes([END]) * DEPTH, bytes([END])
    parts = [pad + b" ".join(t.lower().split()) + end for t in texts]
    return np.frombuffer(b"".join(parts), np.uint8), np.concatenate([[0], np.cumsum([len(p) for p in parts], dtype=np.int64)])


def codes_of(stream: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs (nearest context byte highest, the coded byte lowest) and where each text's begin; word codes and where."""
    wide = stream.astype(np.uint64)
    runs = wide[DEPTH:].copy()
    for k in range(1, DEPTH + 1):
        runs |= wide[DEPTH - k : len(wide) - k] << np.uint64(8 * (DEPTH + 1 - k))
    owned = np.ones(len(stream), bool)
    owned[(at[:-1, None] + np.arange(DEPTH)).ravel()] = False
    runs = runs[owned[DEPTH:]]
    words, first = run_codes(stream, (stream != 32) & (stream != END), at)
    return runs, at - DEPTH * np.arange(len(at)), words, first


def texts_of(raw: np.ndarray, at: np.ndarray) -> list[bytes]:
    whole = raw.tobytes()
    return [whole[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


def slab_of(kind: int, codes: np.ndarray, slabs: int) -> np.ndarray:
    """Runs go by their two nearest context bytes."""
    own = codes >> np.uint64(8 * (DEPTH - 1)) if kind == GRAM else codes
    return (mixed(own + np.uint64(77)) % np.uint64(slabs)).astype(np.int64)


def slab_rows(kind: int, codes: np.ndarray, values: np.ndarray, slabs: int) -> Iterator[tuple[int, int, bytes, bytes]]:
    slab = slab_of(kind, codes, slabs)
    order = np.argsort(slab, kind="stable")
    cuts = np.searchsorted(slab[order], np.arange(slabs + 1))
    for k in range(slabs):
        part = order[cuts[k] : cuts[k + 1]]
        if len(part):
            yield kind, k, codes[part].tobytes(), values[part].tobytes()


def _count(slabs: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _CACHE.clear()  # a worker that has scored before still holds those tables
        release_memory()
        held: dict[int, list] = {GRAM: [], WORD: []}

        def fold(kind: int) -> tuple[np.ndarray, np.ndarray]:
            codes, counts = summed(np.concatenate([c for c, _ in held[kind]]), np.concatenate([n for _, n in held[kind]]))
            held[kind] = [(codes, counts)]
            release_memory()
            return codes, counts

        def rows() -> Iterator[pa.RecordBatch]:
            for kind in (GRAM, WORD):
                if held[kind]:
                    made = list(slab_rows(kind, *fold(kind), slabs))
                    held[kind] = []
                    for row in made:
                        yield pa.RecordBatch.from_arrays([pa.array([row[0]]), pa.array([row[1]]), pa.array([row[2]], pa.binary()), pa.array([row[3]], pa.binary())], names=["kind", "slab", "codes", "counts"])

        for part, raw, at in sliced(batches, "t", 2 << 20):
            trains = np.array(part.column("trains").to_pylist(), bool)
            stream, edges = canonical(texts_of(raw, at))
            runs, run_at, words, word_at = codes_of(stream, edges)
            for kind, codes, first in ((GRAM, runs, run_at), (WORD, words, word_at)):
                learns = np.repeat(trains, np.diff(first))
                known = np.sort(codes[learns])
                new = np.flatnonzero(np.concatenate([[True], known[1:] != known[:-1]])) if len(known) else np.zeros(0, np.int64)
                held[kind].append((known[new], np.diff(np.append(new, len(known)))))
                if kind == GRAM:
                    other = np.unique(codes[~learns])
                    held[kind].append((other, np.zeros(len(other), np.int64)))
            held[WORD].append((np.array([END_CODE], np.uint64), np.array([trains.sum()], np.int64)))
            for kind in (GRAM, WORD):
                if sum(len(c) for c, _ in held[kind][1:]) > 1_000_000:
                    fold(kind)
            if sum(len(c) for kind in held for c, _ in held[kind]) > 4_000_000:
                yield from rows()
        yield from rows()
        release_memory()

    return run


def weigh(codes: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, tuple]:
    """For each run the probability of its eight bits from level TOP down; and what level TOP gives the levels above:
    node (nearest byte, prefix), zeros, ones, sum of logarithms of weighted probabilities."""
    context, byte = codes >> np.uint64(8), (codes & np.uint64(255)).astype(np.int64)
    steps = np.arange(8)
    prefix = (1 << steps)[None, :] | (byte[:, None] >> (8 - steps)[None, :])
    bit = (byte[:, None] >> (7 - steps)[None, :]) & 1
    size = len(codes) * 8
    weight = np.repeat(counts, 8).astype(np.float64)
    flat_bit = bit.ravel()
    below = path = None
    for depth in range(DEPTH, TOP - 1, -1):
        key = ((context >> np.uint64(8 * (DEPTH - depth)))[:, None] << np.uint64(8) | prefix.astype(np.uint64)).ravel()
        if depth == DEPTH:
            order = np.argsort(key, kind="stable")
            ordered = key[order]
            new = np.concatenate([[True], ordered[1:] != ordered[:-1]])
            nodes = ordered[new]
            node = np.empty(size, np.int64)
            node[order] = np.cumsum(new) - 1
            zeros = np.bincount(node, weight * (flat_bit == 0), len(nodes)).astype(np.int64)
            ones = np.bincount(node, weight * flat_bit, len(nodes)).astype(np.int64)
            weighted = log_estimate(zeros, ones)
            share = np.ones(len(nodes))
        else:
            # A child's parent drops the farthest byte: bits 8-15 of the child's key.
            up = (below[0] >> np.uint64(16) << np.uint64(8)) | (below[0] & np.uint64(255))
            nodes, parent = np.unique(up, return_inverse=True)
            node = parent[path]
            zeros, ones = (np.bincount(parent, below[k], len(nodes)).astype(np.int64) for k in (1, 2))
            product = np.bincount(parent, below[3], len(nodes))
            own = log_estimate(zeros, ones)
            both = np.logaddexp(own, product)
            weighted, share = both - np.log(2.0), np.exp(own - both)
        says = (np.where(flat_bit == 1, ones[node], zeros[node]) + 0.5) / (zeros[node] + ones[node] + 1.0)
        chance = says if depth == DEPTH else share[node] * says + (1 - share[node]) * chance
        below, path = (nodes, zeros, ones, weighted), node
    top = (below[0] >> np.uint64(16) << np.uint64(8)) | (below[0] & np.uint64(255))
    tops, where = np.unique(top, return_inverse=True)
    return chance.reshape(-1, 8), (tops.astype(np.int64), *(np.bincount(where, below[k], len(tops)) for k in (1, 2, 3)))


def _merge(table: pa.Table) -> pa.Table:
    kind, slab = table.column("kind")[0].as_py(), table.column("slab")[0].as_py()
    codes = np.frombuffer(b"".join(table.column("codes").to_pylist()), np.uint64)
    codes, counts = summed(codes, np.frombuffer(b"".join(table.column("counts").to_pylist()), np.int64))
    if kind == GRAM:
        chance, top = weigh(codes, counts)
        release_memory()
        values, extra = chance.astype(np.float32).tobytes(), b"".join(np.asarray(x, np.float64).tobytes() for x in top)
    else:
        values, extra = np.asarray(counts, np.int64).tobytes(), b""
    known = counts > 0
    return pa.table({"kind": pa.array([kind]), "slab": pa.array([slab]), "codes": pa.array([codes.tobytes()], pa.large_binary()).cast(pa.binary()), "values": pa.array([values], pa.binary()), "top": pa.array([extra], pa.binary()), "size": pa.array([len(codes)]), "tokens": pa.array([int(counts.sum())]), "different": pa.array([int(known.sum())])})


_SLAB = "kind bigint, slab bigint, codes binary, values binary, top binary, size bigint, tokens bigint, different bigint"


def _tops(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for raw in batch.column("top").to_pylist():
            x = np.frombuffer(raw, np.float64).reshape(4, -1)
            yield pa.RecordBatch.from_arrays([pa.array(x[0].astype(np.int64)), pa.array(x[1].astype(np.int64)), pa.array(x[2].astype(np.int64)), pa.array(x[3])], names=["node", "zeros", "ones", "logs"])


def _top_levels(slabs: DataFrame) -> tuple[np.ndarray, ...]:
    """Share and estimates of a one bit at the two top levels, from at most 65,280 summed rows."""
    rows = slabs.where(F.col("kind") == GRAM).select("top").mapInArrow(_tops, "node bigint, zeros bigint, ones bigint, logs double").groupBy("node").agg(F.sum("zeros"), F.sum("ones"), F.sum("logs")).collect()
    zeros, ones, logs = np.zeros((3, 256, 256))
    for node, z, o, s in rows:
        zeros[node >> 8, node & 255], ones[node >> 8, node & 255], logs[node >> 8, node & 255] = z, o, s
    own = log_estimate(zeros.astype(np.int64), ones.astype(np.int64))
    both = np.logaddexp(own, logs)
    share1, one1 = np.exp(own - both), (ones + 0.5) / (zeros + ones + 1.0)
    zeros0, ones0, below = zeros.sum(0), ones.sum(0), (both - np.log(2.0)).sum(0)
    below -= np.where(zeros + ones == 0, both - np.log(2.0), 0.0).sum(0)  # nodes that were never seen weigh nothing
    own0 = log_estimate(zeros0.astype(np.int64), ones0.astype(np.int64))
    return share1, one1, np.exp(own0 - np.logaddexp(own0, below)), (ones0 + 0.5) / (zeros0 + ones0 + 1.0)


def code_lengths(codes: np.ndarray, chance: np.ndarray, top: tuple[np.ndarray, ...]) -> np.ndarray:
    """log10 of each run's last byte's probability, all levels mixed."""
    share1, one1, share0, one0 = top
    byte = (codes & np.uint64(255)).astype(np.int64)
    nearest = (codes >> np.uint64(8 * DEPTH)).astype(np.int64)
    total = np.zeros(len(codes))
    for j in range(8):
        prefix, bit = (1 << j) | (byte >> (8 - j)), (byte >> (7 - j)) & 1
        e1, e0 = one1[nearest, prefix], one0[prefix]
        e1, e0 = np.where(bit == 1, e1, 1 - e1), np.where(bit == 1, e0, 1 - e0)
        level1 = share1[nearest, prefix] * e1 + (1 - share1[nearest, prefix]) * chance[:, j]
        total += np.log10(share0[prefix] * e0 + (1 - share0[prefix]) * level1)
    return total


def _priced(top):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                codes = np.frombuffer(batch.column("codes")[i].as_py(), np.uint64)
                values = batch.column("values")[i].as_py()
                if batch.column("kind")[i].as_py() == GRAM:
                    values = code_lengths(codes, np.frombuffer(values, np.float32).reshape(-1, 8).astype(np.float64), top.value).astype(np.float32).tobytes()
                yield pa.RecordBatch.from_arrays([batch.column("kind").slice(i, 1), batch.column("slab").slice(i, 1), batch.column("codes").slice(i, 1), pa.array([values], pa.binary())], names=["kind", "slab", "codes", "values"])

    return run


def scores_of(stream: np.ndarray, edges: np.ndarray, grams: tuple, words: tuple, tokens: int, different: int) -> list[np.ndarray]:
    """n_tokens, n_known, base_score, score of texts, from (Lookup, values) of runs and of words."""
    runs, run_at, codes, word_at = codes_of(stream, edges)
    price = grams[1].take(grams[0].places(runs))
    score = np.add.reduceat(np.append(price, 0.0), run_at[:-1]) if len(run_at) > 1 else np.zeros(0)
    where = words[0].places(codes)
    count = np.where(where >= 0, words[1].take(np.maximum(where, 0)) if len(words[1]) else 0, 0)
    end = words[0].places(np.array([END_CODE], np.uint64))[0]
    ends = words[1][end] if end >= 0 else 0
    below = np.log10(tokens + 0.1 * (different + 1))
    sums = lambda x: np.diff(np.concatenate([[0], np.cumsum(x)])[word_at])
    base = sums(np.log10(count + 0.1) - below) + np.log10(ends + 0.1) - below
    n = np.diff(word_at) + 1
    return [n, sums(count > 0) + int(ends > 0), base, score]


_OUT = ["n_tokens", "n_known", "train_tokens", "base_score", "score"]
_OUT_TYPES = "n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double"
_CACHE: dict = {}


def _tables(arrays: tuple) -> tuple:
    """Lookups of broadcast tables, made once a worker."""
    if _CACHE.get("of") is not arrays:
        _CACHE.clear()
        grams, prices, words, counts = arrays
        _CACHE.update(of=arrays, made=((Lookup(grams), prices), (Lookup(words), counts)))
        release_memory()
    return _CACHE["made"]


def _joined(found: pa.Table, kind: int, dtype) -> tuple[np.ndarray, np.ndarray]:
    rows = found.filter(pa.compute.equal(found.column("kind"), kind))
    parts = [(mixed(np.frombuffer(c.as_buffer(), np.uint64)), np.frombuffer(v.as_buffer(), dtype)) for c, v in zip(rows.column("codes"), rows.column("values"), strict=True)]
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(0, dtype)
    return keyed(np.concatenate([k for k, _ in parts]), np.concatenate([v for _, v in parts]), mixed_already=True)


def score(docs: DataFrame, train: Column, text: str = "text", broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """All columns of `docs` but the text, with n_tokens, n_known, train_tokens, base_score and score, learnt from the
    rows where `train` holds.

    score: log10 of the model's probability of the text's words and its end. base_score: the same of a smoothed model
    of single words. Null and empty texts are their end alone. Without training rows every byte costs 8 bits. Repeated
    rows count each. Texts of any length are scored whole. A row where `train` is null is not learnt from. No documents
    give no rows. Clashing columns are replaced.
    """
    given = [c for c in docs.columns if c not in (text, *_OUT)]
    names = [f"__c{i}" for i in range(len(given))]  # the columns of `docs` may have any names
    own = [F.col(f"`{c}`").alias(n) for c, n in zip(given, names, strict=True)]
    source = docs.select(*own, F.col(f"`{text}`").alias("t"), F.coalesce(train, F.lit(False)).alias("trains"))
    return _scored(source, names, broadcast_bytes).select(*[F.col(n).alias(c) for c, n in zip(given, names, strict=True)], *_OUT)


def _scored(source: DataFrame, names: list[str], broadcast_bytes: int) -> DataFrame:
    """`names` and results for rows of `names`, t (text) and trains."""
    spark = source.sparkSession
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema if f.name in names]
    total = source.agg(F.sum(F.octet_length("t"))).first()[0] or 0
    slabs = max(12, int(total // SLAB_BYTES) + 1)
    counted = source.select("t", "trains").mapInArrow(_count(slabs), "kind bigint, slab bigint, codes binary, counts binary")
    merged = materialize(counted.groupBy("kind", "slab").applyInArrow(_merge, _SLAB), "context-slabs")
    sizes = {r.kind: r for r in merged.groupBy("kind").agg(F.sum("size").alias("size"), F.sum("tokens").alias("tokens"), F.sum("different").alias("different")).collect()}
    tokens, different = (sizes[WORD].tokens, sizes[WORD].different) if WORD in sizes else (0, 0)
    top = spark.sparkContext.broadcast(_top_levels(merged))
    priced = merged.select("kind", "slab", "codes", "values").mapInArrow(_priced(top), "kind bigint, slab bigint, codes binary, values binary")
    if (sum(r.size for r in sizes.values())) * 16 <= broadcast_bytes:
        grams = _joined(priced.where(F.col("kind") == GRAM).toArrow(), GRAM, np.float32)
        words = _joined(priced.where(F.col("kind") == WORD).toArrow(), WORD, np.int64)
        shared = spark.sparkContext.broadcast((*grams, words[0], words[1] if words[1].max(initial=0) >> 31 else words[1].astype(np.int32)))
        del grams, words

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part, raw, at in sliced(batches, "t", 1 << 20):
                n, known, base, own = scores_of(*canonical(texts_of(raw, at)), *_tables(shared.value), tokens, different)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(n, pa.int64()), pa.array(known, pa.int64()), pa.array([tokens] * len(n), pa.int64()), pa.array(base), pa.array(own, pa.float64())], names=[*names, *_OUT])
            release_memory()

        return source.select(*[F.col(f"`{c}`") for c in names], "t").mapInArrow(run, ", ".join([*fields, _OUT_TYPES]))
    return _by_blocks(source, names, fields, materialize(priced, "context-prices"), slabs, max(1, int(total // BLOCK_BYTES) + 1), tokens, different)


def _by_blocks(source: DataFrame, names: list[str], fields: list[str], priced: DataFrame, slabs: int, blocks: int, tokens: int, different: int) -> DataFrame:
    """Blocks of documents ask slabs for what they need; nothing is broadcast."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze = zstandard.ZstdCompressor(level=1)
        for part, raw, at in sliced(batches, "t"):
            z = [squeeze.compress(t) for t in texts_of(raw, at)]
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), part.column("__block"), pa.array(z, pa.binary())], names=[*names, "__block", "__z"])

    dealt = source.select(*[F.col(f"`{c}`") for c in names], "t", F.pmod(F.xxhash64("t"), F.lit(blocks)).alias("__block"))
    salted = dealt.withColumn("__block", F.pmod(F.col("__block") + F.floor(F.rand(5) * blocks).cast("long"), F.lit(blocks)))
    packed = materialize(salted.mapInArrow(pack, ", ".join([*fields, "__block bigint, __z binary"])), "context-blocks")

    def streams(table: pa.Table) -> Iterator[tuple[pa.Table, np.ndarray, np.ndarray]]:
        unpack = zstandard.ZstdDecompressor()
        for start in range(0, table.num_rows, 256):
            part = table.slice(start, 256)
            yield part, *canonical([unpack.decompress(z) if z else b"" for z in part.column("__z").to_pylist()])

    def ask(table: pa.Table) -> pa.Table:
        block = table.column("__block")[0].as_py()
        need: dict[int, list] = {GRAM: [], WORD: [np.array([END_CODE], np.uint64)]}
        for _, stream, edges in streams(table):
            runs, _, words, _ = codes_of(stream, edges)
            need[GRAM].append(np.unique(runs))
            need[WORD].append(np.unique(words))
        wanted = {kind: np.unique(np.concatenate(parts)) for kind, parts in need.items()}
        rows = [row for kind, codes in wanted.items() for row in slab_rows(kind, codes, codes, slabs)]
        return pa.table({"kind": pa.array([r[0] for r in rows], pa.int64()), "slab": pa.array([r[1] for r in rows], pa.int64()), "asked": pa.array([r[2] for r in rows], pa.binary()), "block": pa.array([block] * len(rows), pa.int64())})

    def answer(asked: pa.Table, known: pa.Table) -> pa.Table:
        kinds, blocks_, codes, values = [], [], [], []
        if known.num_rows:
            kind = known.column("kind")[0].as_py()
            held = np.frombuffer(known.column("codes")[0].as_py(), np.uint64)
            value = np.frombuffer(known.column("values")[0].as_py(), np.float32 if kind == GRAM else np.int64)
            keys, value = keyed(held, value)
            table = Lookup(keys)
            for raw, block in zip(asked.column("asked").to_pylist(), asked.column("block").to_pylist(), strict=True):
                need = np.frombuffer(raw, np.uint64)
                at = table.places(need)
                kinds.append(kind)
                blocks_.append(block)
                codes.append(need[at >= 0].tobytes())
                values.append(value[at[at >= 0]].tobytes())
        return pa.table({"kind": pa.array(kinds, pa.int64()), "block": pa.array(blocks_, pa.int64()), "codes": pa.array(codes, pa.binary()), "values": pa.array(values, pa.binary())})

    def finish(table: pa.Table, found: pa.Table) -> pa.Table:
        grams, words = _joined(found, GRAM, np.float32), _joined(found, WORD, np.int64)
        tables = (Lookup(grams[0]), grams[1]), (Lookup(words[0]), words[1])
        out = []
        for part, stream, edges in streams(table):
            n, known, base, own = scores_of(stream, edges, *tables, tokens, different)
            out.append(pa.Table.from_arrays([*(part.column(c) for c in names), pa.array(n, pa.int64()), pa.array(known, pa.int64()), pa.array([tokens] * len(n), pa.int64()), pa.array(base), pa.array(own, pa.float64())], names=[*names, *_OUT]))
        return pa.concat_tables(out) if out else pa.table({})

    asked = packed.groupBy("__block").applyInArrow(ask, "kind bigint, slab bigint, asked binary, block bigint")
    answers = asked.groupBy("kind", "slab").cogroup(priced.groupBy("kind", "slab")).applyInArrow(answer, "kind bigint, block bigint, codes binary, values binary")
    return packed.groupBy("__block").cogroup(answers.groupBy("block")).applyInArrow(finish, ", ".join([*fields, _OUT_TYPES]))


