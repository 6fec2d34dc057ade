"""Near copies: SimHash fingerprints within two bits bring pairs together by the byte-position index of `simhash`, MinHash
bands bring those that are farther apart, and an exact check of resemblance in 5-word shingles links them.

No pair is looked at whose numbers of shingles alone rule out the resemblance. Two texts whose shingle sets have a resemblance of s agree in some band with probability 1 - (1 - s^ROWS)^BANDS: 0.999997
at 0.8. Pairs off a band's list of up to `LIST` texts are all verified. Of a longer list every text is held against its
centre first, the text of the most and longest lists, which settles a group of near copies in as many comparisons as it
has texts. Where texts of a long list are not all connected by then, all its pairs of different components are compared,
block of texts by block of texts and each pair in one list only, so no pair that agrees in a band is left out. Those
comparisons grow with the square of such a list, rows do not: a block meets another as a whole, and gives links that
connect what it has found, fewer than its texts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.llm import simhash
from perturblearn.llm.common import buffers, lower_ascii, materialize, mixed, release_memory, run_codes, sliced, text_of
from perturblearn.llm.components import components

SHINGLE = 5
LEAST = 0.8
BANDS, ROWS = 24, 4
LIST = 32
#: Texts, and different shingles, that a block of a longer list has at most, about; two blocks are in memory.
BLOCK, CODES = 4096, 1 << 20
#: Numbers of a sketch, 64 bits each.
WORDS = ("w0", "w1", "w2", "w3")
#: Bytes of text that a Python worker of this stage handles at a time; its arrays take some forty times as much.
SLICE, FINGERPRINT_SLICE = 1 << 20, 1 << 18
#: Nodes that are broadcast when their texts are fetched; more are joined by a shuffle.
BROADCAST = 200_000

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_FACTORS = mixed(np.arange(1, BANDS * ROWS + 1) * 7919) | np.uint64(1)


def shingle_codes(raw: np.ndarray, at: np.ndarray, width: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Codes of runs of `width` lower-case words of each text, of all words if there are fewer, and where each text's begin
    (one more for the end); a text without words has one code of its own."""
    low = lower_ascii(raw)
    words, begins = run_codes(low, ~_SPACE[low], at)
    sizes = np.diff(begins)
    counts = np.maximum(sizes - width + 1, 1)
    starts = np.append(0, np.cumsum(counts))
    place = np.repeat(begins[:-1] - starts[:-1], counts) + np.arange(starts[-1])
    end = np.repeat(begins[1:], counts)
    padded = np.append(words, np.zeros(width, np.uint64))
    out = np.zeros(starts[-1], np.uint64)
    for k in range(width):
        out = mixed(out * np.uint64(31) + np.where(place + k < end, padded[np.minimum(place + k, len(words))], np.uint64(0)))
    return out, starts


def band_codes(codes: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """One row a text, BANDS codes each."""
    out = np.tile(np.arange(BANDS, dtype=np.uint64), (len(starts) - 1, 1))
    for k, factor in enumerate(_FACTORS):
        least = np.minimum.reduceat(codes * factor, starts[:-1])
        out[:, k // ROWS] = mixed(out[:, k // ROWS] * np.uint64(1000003) + least)
    return out


def different(codes: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The different codes of each text, text by text, and which text each is of."""
    owner = np.repeat(np.arange(len(starts) - 1), np.diff(starts))
    order = np.lexsort((codes, owner))
    codes, owner = codes[order], owner[order]
    fresh = np.append(True, (codes[1:] != codes[:-1]) | (owner[1:] != owner[:-1]))[: len(owner)]
    return codes[fresh], owner[fresh]


def sketches(codes: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """How many different codes each text has, and which of 256 bits they fall on, as four numbers a text."""
    codes, owner = different(codes, starts)
    bits = np.zeros((len(starts) - 1, 64 * len(WORDS)), np.uint8)
    bits[owner, (codes >> np.uint64(56)).astype(np.int64)] = 1
    return np.bincount(owner, minlength=len(starts) - 1), np.packbits(bits, axis=1).view(np.int64)


def banded(docs: DataFrame) -> DataFrame:
    """(doc_id, node, size, bands) of columns doc_id, node and text; size: how many different shingles, and their sketch."""
    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, node string, size struct<n: bigint, {": bigint, ".join(WORDS)}: bigint>, bands array<bigint>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, raw, at in sliced(batches, "text", SLICE):
            codes, starts = shingle_codes(raw, at)
            found = band_codes(codes, starts).view(np.int64)
            counts, bits = sketches(codes, starts)
            size = pa.StructArray.from_arrays([pa.array(counts, pa.int64()), *(pa.array(bits[:, k]) for k in range(len(WORDS)))], ["n", *WORDS])
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(found) + 1) * BANDS, pa.int32()), pa.array(found.reshape(-1)))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("node"), size, lists], names=["doc_id", "node", "size", "bands"])
        release_memory()

    return docs.mapInArrow(run, schema)


def resemblances(texts_a: pa.Array, texts_b: pa.Array) -> list[float]:
    sides = []
    for texts in (texts_a, texts_b):
        codes, starts = shingle_codes(*buffers(texts))
        sides.append([np.unique(codes[a:b]) for a, b in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)])
    shared = [len(np.intersect1d(a, b, assume_unique=True)) for a, b in zip(*sides, strict=True)]
    return [n / (len(a) + len(b) - n) for n, a, b in zip(shared, *sides, strict=True)]


def texts_of(nodes: DataFrame, docs: DataFrame) -> DataFrame:
    """One row of docs (node, text) for each of `nodes`."""
    nodes = materialize(nodes.distinct(), "near-nodes")
    wanted = F.broadcast(nodes) if nodes.count() <= BROADCAST else nodes
    return docs.join(wanted, "node", "left_semi").dropDuplicates(["node"])


def verified(pairs: DataFrame, docs: DataFrame, least: float = LEAST) -> DataFrame:
    """Those of `pairs` (a, b: nodes) whose texts have a resemblance of `least` or more; docs: node, text."""
    pairs = materialize(pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct(), "near-pairs")
    texts = materialize(texts_of(pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))), docs), "near-texts")
    both = pairs.join(texts.select(F.col("node").alias("a"), F.col("text").alias("text_a")), "a").join(texts.select(F.col("node").alias("b"), F.col("text").alias("text_b")), "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, _, _ in sliced([batch], "text_a", SLICE):
                near = pa.array(np.array(resemblances(part.column("text_a"), part.column("text_b"))) >= least)
                yield pa.RecordBatch.from_arrays([part.column("a").filter(near), part.column("b").filter(near)], names=["a", "b"])
        release_memory()

    return materialize(both.select("a", "b", "text_a", "text_b").mapInArrow(run, "a string, b string"), "near-links")


def lists_of(postings: DataFrame) -> DataFrame:
    """Postings (value, node, ...) of lists of two and more, with n."""
    lengths = postings.groupBy("value").agg(F.count("*").alias("n")).where("n > 1")
    return materialize(postings.join(lengths, "value"), "near-lists")


def alike(one: str, other: str, least: float) -> str:
    """Whether two sizes leave room for a resemblance of `least`. A bit of one sketch that the other has not stands for a
    shingle that is not shared, so what is left of each set bounds what is shared. Rounding is on the side of looking."""
    left = lambda x, y: " - ".join([f"{x}.n", *(f"bit_count({x}.{w} & ~{y}.{w})" for w in WORDS)])
    return f"least({left(one, other)}, {left(other, one)}) * {1 + least!r}D >= {least - 1e-9!r}D * ({one}.n + {other}.n)"


def centred(lists: DataFrame) -> DataFrame:
    """Long lists, each with the node, and its size, whose long lists have the most postings in all."""
    long_ = lists.where(F.col("n") > LIST)
    weights = long_.groupBy("node").agg(F.sum("n").alias("weight"))
    tops = long_.join(weights, "node").groupBy("value").agg(F.max(F.struct("weight", "node", "size")).alias("top"))
    return long_.join(tops.select("value", F.col("top.node").alias("centre"), F.col("top.size").alias("centre_size")), "value")


def pairs_of(lists: DataFrame, least: float = LEAST) -> DataFrame:
    """(a, b): all pairs of short lists whose sizes are alike."""
    short = lists.where(F.col("n") <= LIST).groupBy("value").agg(F.array_sort(F.collect_list(F.struct("node", "size"))).alias("nodes"))
    first = short.select("nodes", F.explode("nodes").alias("one"))
    return first.select(F.col("one.node").alias("a"), F.explode(F.expr(f"transform(filter(nodes, x -> x.node > one.node and {alike('x.size', 'one.size', least)}), x -> x.node)")).alias("b"))


def fingerprint_pairs(texts: DataFrame) -> DataFrame:
    """(a, b): nodes whose SimHash fingerprints differ in two bits at most, as many as connect them all. texts: node, text."""
    marked = materialize(simhash.fingerprints(texts.select("node", "text"), most=FINGERPRINT_SLICE).select("node", "fp"), "near-fingerprints")
    centres = materialize(marked.groupBy("fp").agg(F.min("node").alias("centre")), "near-fingerprint-centres")
    same = marked.join(centres, "fp").select(F.col("centre").alias("a"), F.col("node").alias("b")).where("a <> b")
    near = simhash.links(centres.select("fp")).select(F.col("a").alias("fp_a"), F.col("b").alias("fp_b"))
    named = near.join(centres.select(F.col("fp").alias("fp_a"), F.col("centre").alias("a")), "fp_a").join(centres.select(F.col("fp").alias("fp_b"), F.col("centre").alias("b")), "fp_b")
    return same.unionByName(named.select("a", "b"))


def of_several_roots(lists: DataFrame) -> DataFrame:
    """Rows (value, root, ...) of the lists that hold more than one root."""
    ends = lists.groupBy("value").agg(F.min("root").alias("low"), F.max("root").alias("high"))
    return lists.join(ends.where("low < high").select("value"), "value")


def open_lists(lists: DataFrame, links: DataFrame) -> DataFrame:
    """(value, node, root, size) of the long ones of `lists` that hold more than one component of `links`."""
    rooted = lists.where(F.col("n") > LIST).join(components(links), "node", "left").select("value", "node", F.coalesce("root", "node").alias("root"), "size")
    return materialize(of_several_roots(rooted), "near-open")


def coded(docs: DataFrame) -> DataFrame:
    """(node, codes) of columns node and text; codes: those of the different shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, raw, at in sliced(batches, "text", SLICE):
            codes, starts = shingle_codes(raw, at)
            codes, owner = different(codes, starts)
            ends = np.append(0, np.cumsum(np.bincount(owner, minlength=part.num_rows)))
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(codes.view(np.int64)))
            yield pa.RecordBatch.from_arrays([part.column("node"), lists], names=["node", "codes"])
        release_memory()

    return docs.select("node", "text").mapInArrow(run, "node string, codes array<bigint>")


class Block:
    """Texts of a list: components by number, numbers of shingles, sketches, bands and codes."""

    def __init__(self, rows: pa.Table, roots: np.ndarray) -> None:
        self.nodes, self.roots = rows.column("node"), roots
        size = rows.column("size").combine_chunks()
        self.n = size.field("n").to_numpy()
        self.words = np.stack([size.field(w).to_numpy() for w in WORDS], axis=1).view(np.uint64)
        self.bands = rows.column("bands").combine_chunks().flatten().to_numpy().reshape(len(self.n), -1)
        self.codes = rows.column("codes").combine_chunks().flatten().to_numpy()
        self.at = np.append(0, np.cumsum(self.n))


def block_links(value: int, one: Block, other: Block, least: float) -> Iterator[tuple[int, int]]:
    """Places in two blocks, or twice the same, of texts with a resemblance of `least` or more, as many as connect their
    components. Texts that agree in a band of a smaller value have met there."""
    known, places = np.unique(other.codes, return_inverse=True)
    labels = np.arange(max(one.roots.max(), other.roots.max()) + 1)
    held = np.zeros(len(known), bool)
    for i in range(len(one.n)):
        rest = np.flatnonzero(labels[other.roots] != labels[one.roots[i]])
        if one is other:
            rest = rest[rest > i]
        n, lacks = other.n[rest], lambda a, b: np.bitwise_count(a & ~b).sum(axis=1, dtype=np.int64)
        left = np.minimum(one.n[i] - lacks(one.words[i], other.words[rest]), n - lacks(other.words[rest], one.words[i]))
        rest = rest[left * (1 + least) >= (least - 1e-9) * (one.n[i] + n)]
        before = np.flatnonzero(one.bands[i] < value)
        rest = rest[~(other.bands[np.ix_(rest, before)] == one.bands[i][before]).any(axis=1)]
        if not len(rest):
            continue
        mine = one.codes[one.at[i] : one.at[i + 1]]
        found = np.minimum(np.searchsorted(known, mine), len(known) - 1)
        found = found[known[found] == mine]
        held[found] = True
        n = other.n[rest]
        begins = np.append(0, np.cumsum(n)[:-1])
        shared = np.add.reduceat(held[places[np.repeat(other.at[rest] - begins, n) + np.arange(n.sum())]], begins, dtype=np.int64)
        held[found] = False
        for j in rest[shared / (one.n[i] + n - shared) >= least].tolist():
            if (gone := labels[other.roots[j]]) != (to := labels[one.roots[i]]):
                labels[labels == gone] = to
                yield i, j


def parted_links(lists: DataFrame, distinct: DataFrame, docs: DataFrame, least: float = LEAST) -> DataFrame:
    """(a, b): links that connect all nodes of `lists` (value, node, root, size) that share a list, have different roots and
    a resemblance of `least` or more; distinct: node, bands; docs: node, text."""
    found = materialize(coded(texts_of(lists.select("node"), docs)).join(distinct.select("node", "bands"), "node"), "near-codes")
    parts = lists.groupBy("value").agg(F.ceil(F.greatest(F.count("*") / BLOCK, F.sum("size.n") / CODES)).alias("parts"))
    dealt = lists.join(parts, "value").withColumn("part", F.pmod(F.xxhash64("node"), "parts"))
    meeting = dealt.select("value", "node", "root", "size", "part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("other"))
    cell = ["value", "low", "high"]
    cells = meeting.select("value", F.least("part", "other").alias("low"), F.greatest("part", "other").alias("high"), "part", "node", "root", "size")

    def links(held: list[pa.RecordBatch], value: int, low: int, high: int) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(held)
        part, roots = rows.column("part").to_numpy(), rows.column("root").combine_chunks().dictionary_encode().indices.to_numpy()
        blocks = [Block(rows.filter(pa.array(part == k)), roots[part == k]) for k in sorted({low, high}) if (part == k).any()]
        if len(blocks) == 1 + (low < high):
            one, other = blocks[0], blocks[-1]
            pairs = np.array(list(block_links(value, one, other, least)), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([block.nodes.take(pa.array(at)).combine_chunks() for block, at in ((one, pairs[:, 0]), (other, pairs[:, 1]))], names=["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        at: tuple = ()
        for batch in batches:
            keys = np.stack([batch.column(c).to_numpy() for c in cell], axis=1)
            cuts = np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1
            for begin, end in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows], strict=True):
                if begin < end:
                    if held and at != tuple(keys[begin].tolist()):
                        yield from links(held, *at)
                        held = []
                    at = tuple(keys[begin].tolist())
                    held.append(batch.slice(begin, end - begin))
        if held:
            yield from links(held, *at)
        release_memory()

    rows = cells.join(found.hint("merge"), "node").select(*cell, "part", "node", "root", "size", "bands", "codes")
    return materialize(rows.repartition(*cell).sortWithinPartitions(*cell).mapInArrow(run, "a string, b string"), "near-parted-links")


def deduplicate(docs: DataFrame, key: str = "doc_id", text: str = "text", least: float = LEAST) -> DataFrame:
    """The columns of `docs`; of each component of texts linked by a resemblance of `least` or more, the row with the
    smallest key stays, of several such any one.

    Case and the kind of white space do not count. Null, empty and blank texts are copies of each other, and of no other
    text. A text of less than five words is one shingle. Null keys are the largest. No documents give no rows.
    """
    whole = text_of(F.col(f"`{text}`"))
    # The columns of `docs` may have any names: they travel as one.
    held = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(f"`{key}`").alias("doc_id"), F.md5(whole.cast("binary")).alias("node"))
    plain = docs.select(F.md5(whole.cast("binary")).alias("node"), whole.alias("text"))
    marked = materialize(banded(docs.select(F.col(f"`{key}`").alias("doc_id"), F.md5(whole.cast("binary")).alias("node"), whole.alias("text"))), "near-bands")
    distinct = materialize(marked.groupBy("node").agg(F.min("doc_id").alias("least"), F.first("size").alias("size"), F.first("bands").alias("bands")), "near-distinct")
    lists = lists_of(distinct.select("node", "size", F.explode("bands").alias("value")))
    star = centred(lists).where(alike("size", "centre_size", least)).select(F.col("centre").alias("a"), F.col("node").alias("b"))
    links = verified(fingerprint_pairs(plain.dropDuplicates(["node"])).unionByName(pairs_of(lists, least)).unionByName(star), plain, least)
    if not lists.where(F.col("n") > LIST).isEmpty():
        links = links.unionByName(parted_links(open_lists(lists, links), distinct, plain, least))
    rooted = distinct.join(components(links), "node", "left").select("node", F.coalesce("root", "node").alias("root"), "least")
    best = rooted.groupBy("root").agg(F.min(F.struct(F.col("least").isNull(), F.col("least"), F.col("node"))).alias("best"))
    keep = materialize(best.select(F.col("best.least").alias("least"), F.col("best.node").alias("kept")), "near-kept")
    named = held.where("doc_id is not null").join(keep, (F.col("doc_id") == F.col("least")) & (F.col("node") == F.col("kept")), "left_semi").dropDuplicates(["doc_id", "node"])
    keyless = held.where("doc_id is null").join(keep.where("least is null"), F.col("node") == F.col("kept"), "left_semi").dropDuplicates(["node"])
    return named.unionByName(keyless).select(*[F.col("row").getField(c).alias(c) for c in docs.columns])
