"""Removal of repeated byte strings by column-wise construction over many short strings.

Each string of `LENGTH` bytes is tied to one anchor: the gram in it whose hash is least. Equal strings have equal
anchors at equal offsets, so only strings at anchors that occur again can repeat. The run of strings that share one
anchor is a segment, at most LENGTH - GRAM bytes longer than a string.

1. Anchors and hashes of whole segments are counted. Where a segment occurs again, all its strings repeat; inside
   long copies that settles nearly everything with some 30 shuffled bytes for 150 of text.
2. Other segments of repeated anchors (ends of passages, places of edits) are compared byte by byte: aligned at their
   anchors they form a collection, whose order of suffixes is built column by column from the right. Each round
   inserts one symbol of every segment: the order becomes that of the symbols, stable over the order before, and the
   common prefix of neighbours with one symbol is one more than the least between them before. Neighbours that share
   LENGTH bytes or more repeat. A collection is a bucket of anchors of bounded size, so it sits in memory and Spark's
   exchange stands in for external files.
3. An anchor with more than `MOST` different segments is not collected: its strings are counted by 128-bit hash.

Texts are known by a hash of their bytes and their length, so rows need no id, and equal texts share their results. That
a string occurs twice is all that counts, so a task tells of a text two times at most, however many copies it has.

Two lengths can be asked for at once: every string of `length` bytes that repeats lies in a run of repeated strings of
the shorter `passage` bytes, so the longer one is sought in those runs only.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.llm.common import materialize, mixed, sliced

LENGTH = 400
#: Bytes that hardly any passage of over 50 words falls short of.
PASSAGE = 240
GRAM = 96
MOST = 4096
BUCKET_BYTES = 6 << 20
#: Bytes of text that anchors are sought in at a time; longer texts go by overlapping blocks.
BLOCK = 1 << 20

_TABLE = mixed(np.arange(1000, 1256)) | np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_PLACE = np.uint64((1 << 24) - 1)


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _UP, _DOWN
    if len(_UP) < n:
        back = pow(_BASE, -1, 1 << 64)
        first = np.ones(1, np.uint64)
        _UP = np.concatenate([first, np.cumprod(np.full(n, _BASE, np.uint64))])
        _DOWN = np.concatenate([first, np.cumprod(np.full(n, back, np.uint64))])
    return _UP, _DOWN


_UP = _DOWN = np.ones(1, np.uint64)


def least_in_window(x: np.ndarray, width: int) -> np.ndarray:
    """Least of each `width` consecutive numbers, by doubling."""
    size = 1
    while size < width:
        step = min(size, width - size)
        x = np.minimum(x[:-step], x[step:])
        size += step
    return x


def anchors(raw: np.ndarray, at: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """Of concatenated texts of up to BLOCK + length bytes: first and last start of each segment's strings, the place
    of its anchor and the anchor's hash."""
    n = len(raw)
    nothing = np.zeros(0, np.int64)
    if n < length:
        return nothing, nothing, nothing, np.zeros(0, np.uint64)
    up, down = _powers(BLOCK + 2 * length)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_TABLE[raw] * up[:n])])
    hashed = mixed((sums[gram:] - sums[: n - gram + 1]) * down[: n - gram + 1])
    packed = (hashed & ~_PLACE) | (_PLACE - np.arange(len(hashed), dtype=np.uint64))
    least = least_in_window(packed, length - gram + 1)
    place = (_PLACE - (least & _PLACE)).astype(np.int64)
    sizes = np.diff(at)
    ends = np.repeat(at[1:], sizes)
    starts = np.flatnonzero(np.arange(len(place)) + length <= ends[: len(place)])
    if not len(starts):
        return nothing, nothing, nothing, np.zeros(0, np.uint64)
    at_anchor = place[starts]
    new = np.concatenate([[True], (np.diff(at_anchor) != 0) | (np.diff(starts) != 1)])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(starts)) - 1
    return starts[first], starts[last], at_anchor[first], hashed[at_anchor[first]]


def text_key(raw) -> int:
    return xxhash.xxh3_64_intdigest(raw) - (1 << 63)


def _told(text: tuple[int, int], seen: dict[tuple[int, int], int]) -> int:
    """How often a text was met before."""
    times = seen.get(text, 0)
    seen[text] = times + 1
    return times


def _twice(raw: np.ndarray, at: np.ndarray, seen: dict[tuple[int, int], int]) -> tuple[memoryview, list[int], np.ndarray, np.ndarray]:
    """Texts without those that were met twice before: their bytes, keys, array of bytes and begins."""
    whole = memoryview(raw.tobytes())
    texts = [whole[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
    keys = [text_key(t) for t in texts]
    rows = [i for i, t in enumerate(texts) if _told((keys[i], len(t)), seen) < 2]
    if len(rows) == len(texts):
        return whole, keys, raw, at
    left = b"".join(texts[i] for i in rows)
    return memoryview(left), [keys[i] for i in rows], np.frombuffer(left, np.uint8), np.concatenate([[0], np.cumsum([len(texts[i]) for i in rows], dtype=np.int64)])


def segments(docs: DataFrame, text: str, length: int, gram: int) -> DataFrame:
    """a (anchor), e (segment), key, n_bytes, lo, anchor_at (from lo), span (strings); of a text twice a task at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[tuple[int, int], int] = {}
        for part, raw, at in sliced(batches, "t", BLOCK):
            whole, keys, raw, at = _twice(raw, at, seen)
            if not len(raw):
                continue
            keys = np.array(keys, np.int64)
            blocks = [(0, raw, at)] if len(raw) <= BLOCK + length else [(b, raw[b : b + BLOCK + length - 1], np.array([0, min(BLOCK + length - 1, len(raw) - b)])) for b in range(0, len(raw), BLOCK)]
            for shift, piece, edges in blocks:
                lo, hi, place, hashed = anchors(piece, edges, length, gram)
                if not len(lo):
                    continue
                lo, hi, place = lo + shift, hi + shift, place + shift
                owner = np.searchsorted(at, lo, side="right") - 1
                each = [xxhash.xxh3_64_intdigest(whole[a : b + length], c - a) for a, b, c in zip(lo.tolist(), hi.tolist(), place.tolist(), strict=True)]
                cols = [hashed.view(np.int64), np.array(each, np.uint64).view(np.int64), keys[owner], np.diff(at)[owner], lo - at[owner], place - lo, hi - lo + 1]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["a", "e", "key", "n_bytes", "lo", "anchor_at", "span"])

    return docs.select(F.col(f"`{text}`").alias("t")).mapInArrow(run, "a bigint, e bigint, key bigint, n_bytes bigint, lo bigint, anchor_at bigint, span bigint")


def packed_texts(docs: DataFrame, text: str, keep: list[str], most: int | None = None) -> DataFrame:
    """__key, __n (bytes), __z (compressed text) and the columns to keep; with `most`, of equal texts so many a task."""
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name in keep]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack, seen = zstandard.ZstdCompressor(level=1), {}
        for part, raw, at in sliced(batches, "__t"):
            whole = memoryview(raw.tobytes())
            texts = [whole[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
            keys = [text_key(t) for t in texts]
            rows = [i for i, t in enumerate(texts) if most is None or _told((keys[i], len(t)), seen) < most]
            cols = [pa.array([keys[i] for i in rows], pa.int64()), pa.array([len(texts[i]) for i in rows], pa.int64()), pa.array([pack.compress(texts[i]) for i in rows], pa.binary())]
            yield pa.RecordBatch.from_arrays([*cols, *(part.column(c).take(pa.array(rows, pa.int64())) for c in keep)], names=["__key", "__n", "__z", *keep])

    source = docs.select(F.col(f"`{text}`").alias("__t"), *[F.col(f"`{c}`") for c in keep])
    return source.mapInArrow(run, ", ".join(["__key bigint, __n bigint, __z binary", *fields]))


def repeated_columns(rows: list[np.ndarray], anchor_at: np.ndarray, length: int) -> list[np.ndarray]:
    """For each aligned segment the starts (in it) of strings of `length` bytes that another segment has in the same column."""
    sizes = np.array([len(r) for r in rows])
    left, right = int(anchor_at.max()), int((sizes - anchor_at).max())
    table = np.zeros((left + right, len(rows)), np.uint16)  # a column of the collection is a row here; 0 is no symbol
    for i, row in enumerate(rows):
        table[left - anchor_at[i] : left - anchor_at[i] + len(row), i] = row
        table[left - anchor_at[i] : left - anchor_at[i] + len(row), i] += 1
    order, common = np.arange(len(rows)), np.zeros(len(rows), np.int32)
    hits: list[tuple[int, np.ndarray]] = []
    for column in range(left + right - 1, -1, -1):
        symbols = table[column, order]
        turn = np.argsort(symbols, kind="stable")
        ordered = symbols[turn]
        cuts = np.flatnonzero(np.diff(ordered)) + 1
        new = np.zeros(len(rows), np.int32)
        for a, b in zip(np.concatenate([[0], cuts]).tolist(), np.append(cuts, len(rows)).tolist(), strict=True):
            if b - a > 1 and ordered[a]:
                places = turn[a:b]
                new[a + 1 : b] = np.minimum.reduceat(common[: places[-1] + 1], places[:-1] + 1) + 1
        order, common = order[turn], new
        if len(found := np.flatnonzero(common >= length)):
            hits.append((column, np.unique(order[np.concatenate([found - 1, found])])))
    starts: list[list[int]] = [[] for _ in rows]
    for column, members in reversed(hits):
        for i in members.tolist():
            starts[i].append(column - left + int(anchor_at[i]))
    return [np.array(s, np.int64) for s in starts]


def spans_of(starts: np.ndarray, length: int) -> list[tuple[int, int]]:
    """Bytes covered by strings at ascending starts, as merged ranges."""
    if not len(starts):
        return []
    cut = np.flatnonzero(np.diff(starts) > length) + 1
    return [(int(g[0]), int(g[-1]) + length) for g in np.split(starts, cut)]


_CHANGED = "key bigint, n_bytes bigint, start bigint, stop bigint"


def _compared(length: int):
    def run(table: pa.Table) -> pa.Table:
        raw = [np.frombuffer(b, np.uint8) for b in table.column("bytes").to_pylist()]
        key, size, lo = (table.column(c).to_numpy() for c in ("key", "n_bytes", "lo"))
        found = repeated_columns(raw, table.column("anchor_at").to_numpy(), length)
        out = [(key[i], size[i], lo[i] + a, lo[i] + b) for i, starts in enumerate(found) for a, b in spans_of(starts, length)]
        cols = list(zip(*out, strict=True)) if out else [[], [], [], []]
        return pa.table({n: pa.array(c, pa.int64()) for n, c in zip(("key", "n_bytes", "start", "stop"), cols, strict=True)})

    return run


def _strings(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                n = row["span"]
                each = [xxhash.xxh3_128_digest(row["bytes"][i : i + length]) for i in range(n)]
                yield pa.RecordBatch.from_arrays([pa.array(each, pa.binary()), pa.array([row["key"]] * n), pa.array([row["n_bytes"]] * n), pa.array(range(row["lo"], row["lo"] + n), pa.int64())], names=["h", "key", "n_bytes", "start"])

    return run


def repeats(docs: DataFrame, text: str = "text", length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """key, n_bytes, spans: for each text with repeated strings the merged byte ranges (start, stop, start, ...)."""
    seen = materialize(segments(docs, text, length, gram), "segments")
    counted = seen.groupBy("a", "e").agg(F.count("*").alias("n"), F.min(F.struct("key", "n_bytes", "lo", "anchor_at", "span")).alias("one"))
    by_anchor = counted.groupBy("a").agg(F.count("*").alias("kinds"), F.sum("n").alias("all"))
    again = materialize(counted.join(by_anchor.where("`all` > 1"), "a"), "segments-again")
    whole = seen.join(again.where("n > 1").select("a", "e"), ["a", "e"]).select("key", "n_bytes", F.col("lo").alias("start"), (F.col("lo") + F.col("span") - 1 + length).alias("stop"))
    # Segments that differ at anchors that repeat: their bytes are fetched, one text for each.
    differ = again.where("kinds > 1").select("a", "kinds", "one.*")
    wanted = differ.groupBy("key", "n_bytes").agg(F.collect_list(F.struct("a", "kinds", "lo", "anchor_at", "span")).alias("parts"))
    here = packed_texts(docs, text, [], most=1).join(wanted, (F.col("__key") == F.col("key")) & (F.col("__n") == F.col("n_bytes"))).select("key", "n_bytes", F.col("__z").alias("z"), "parts")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for batch in batches:
            for i in range(batch.num_rows):
                raw = unpack.decompress(batch.column("z")[i].as_py()) if batch.column("n_bytes")[i].as_py() else b""
                key, size = batch.column("key")[i].as_py(), batch.column("n_bytes")[i].as_py()
                parts = batch.column("parts")[i].as_py()
                data = [raw[p["lo"] : p["lo"] + p["span"] - 1 + length] for p in parts]
                cols = {c: [p[c] for p in parts] for c in ("a", "kinds", "lo", "anchor_at", "span")}
                arrays = [*(pa.array(cols[c], pa.int64()) for c in ("a", "kinds", "lo", "anchor_at", "span")), pa.array([key] * len(parts), pa.int64()), pa.array([size] * len(parts), pa.int64()), pa.array(data, pa.binary())]
                yield pa.RecordBatch.from_arrays(arrays, names=["a", "kinds", "lo", "anchor_at", "span", "key", "n_bytes", "bytes"])

    pieces = materialize(here.mapInArrow(cut, "a bigint, kinds bigint, lo bigint, anchor_at bigint, span bigint, key bigint, n_bytes bigint, bytes binary").dropDuplicates(["a", "key", "n_bytes", "lo"]), "pieces")
    few = pieces.where(F.col("kinds") <= MOST)
    buckets = max(1, int((few.agg(F.sum(F.octet_length("bytes"))).first()[0] or 0) // BUCKET_BYTES) + 1)
    compared = few.withColumn("bucket", F.pmod(F.xxhash64("a"), F.lit(buckets))).groupBy("bucket").applyInArrow(_compared(length), _CHANGED)
    strings = pieces.where(F.col("kinds") > MOST).select("span", "bytes", "key", "n_bytes", "lo").mapInArrow(_strings(length), "h binary, key bigint, n_bytes bigint, start bigint")
    twice = strings.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h")
    many = strings.join(twice, "h").select("key", "n_bytes", "start", (F.col("start") + length).alias("stop"))
    every = whole.unionByName(compared).unionByName(many)
    # Copies of one text tell the same ranges: they fold before they meet.
    folded = every.groupBy("key", "n_bytes", "start").agg(F.max("stop").alias("stop"))
    return folded.groupBy("key", "n_bytes").agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias("ranges")).select("key", "n_bytes", F.flatten(F.transform("ranges", lambda r: F.array(r["start"], r["stop"]))).alias("spans"))


def pieces_of(docs: DataFrame, text: str, runs: DataFrame) -> DataFrame:
    """key, n_bytes, lo, piece (bytes), for each run (key, n_bytes, spans) of texts; of equal texts two a task."""
    wanted = runs.select(F.col("key").alias("__k"), F.col("n_bytes").alias("__m"), "spans")
    joined = packed_texts(docs, text, [], most=2).join(wanted, (F.col("__key") == F.col("__k")) & (F.col("__n") == F.col("__m")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for batch in batches:
            for key, size, z, spans in zip(*(batch.column(c).to_pylist() for c in ("__key", "__n", "__z", "spans")), strict=True):
                raw = unpack.decompress(z)
                n = len(spans) // 2
                yield pa.RecordBatch.from_arrays([pa.array([key] * n), pa.array([size] * n), pa.array(spans[::2], pa.int64()), pa.array([raw[a:b] for a, b in zip(spans[::2], spans[1::2], strict=True)], pa.binary())], names=["key", "n_bytes", "lo", "piece"])

    return joined.select("__key", "__n", "__z", "spans").mapInArrow(run, "key bigint, n_bytes bigint, lo bigint, piece binary")


def merged(spans: list[int]) -> list[int]:
    """Ranges in ascending order as the fewest that cover the same."""
    out: list[int] = []
    for a, b in zip(spans[::2], spans[1::2], strict=True):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def words_begun(raw: bytes, start: int, stop: int) -> int:
    """Words that begin in a range of a text."""
    inside = start > 0 and not raw[start - 1 : start].isspace() and not raw[start : start + 1].isspace()
    return len(raw[start:stop].split()) - inside


def _long_runs(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = [[x for a, b in zip(m[::2], m[1::2], strict=True) if b - a >= length for x in (a, b)] for m in map(merged, batch.column("spans").to_pylist())]
            kept = [i for i, s in enumerate(spans) if s]
            rows = pa.array(kept, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("key").take(rows), batch.column("n_bytes").take(rows), pa.array([spans[i] for i in kept], pa.list_(pa.int64()))], names=["key", "n_bytes", "spans"])

    return run


def repeats_within(docs: DataFrame, text: str, found: DataFrame, length: int, gram: int) -> DataFrame:
    """What `repeats` gives for `length`, sought only in the runs of shorter repeated strings that were `found`."""
    runs = found.mapInArrow(_long_runs(length), "key bigint, n_bytes bigint, spans array<bigint>")
    pieces = materialize(pieces_of(docs, text, runs), "repeated-runs")
    inner = materialize(repeats(pieces.select("piece"), "piece", length, gram).select(F.col("key").alias("__p"), F.col("n_bytes").alias("__s"), "spans"), "repeats-in-runs")

    def known(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [memoryview(b.as_buffer()) if len(b.as_buffer()) else memoryview(b"") for b in batch.column("piece")]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("key", "n_bytes", "lo")), pa.array([text_key(t) for t in texts], pa.int64()), pa.array([len(t) for t in texts], pa.int64())], names=["key", "n_bytes", "lo", "__p", "__s"])

    # Copies of one text tell the same: they fold before they meet the results.
    told = pieces.mapInArrow(known, "key bigint, n_bytes bigint, lo bigint, __p bigint, __s bigint").distinct()
    moved = told.join(inner, ["__p", "__s"]).select("key", "n_bytes", F.struct("lo", F.transform("spans", lambda x: x + F.col("lo")).alias("s")).alias("r"))
    return moved.groupBy("key", "n_bytes").agg(F.array_sort(F.collect_list("r")).alias("rs")).select("key", "n_bytes", F.flatten(F.transform("rs", lambda r: r["s"])).alias("spans"))


def remove_repeats(docs: DataFrame, text: str = "text", length: int = LENGTH, gram: int = GRAM, digest: bool = False, passage: int | None = None) -> DataFrame:
    """All columns of `docs` but the text, with n_bytes, n_removed, spans (removed byte ranges: start, stop, start, ...)
    and kept (the remaining bytes; with `digest` their SHA-256 in hexadecimal instead); with `passage` also repeated,
    the byte ranges that strings of so many bytes cover which occur again, longest_words, the most words that begin
    in one such range, and n_passage, the bytes of ranges in which over 50 words begin. They tell of passages that are
    too short to be removed.

    A byte goes if a string of `length` bytes that covers it also starts elsewhere in any text, the same included,
    overlaps too, as the texts were given. Null counts as empty; texts under `length` bytes stay whole; repeated rows
    are repeats of each other; no documents give no rows. Texts of any length are searched whole. Clashing columns of
    `docs` are replaced. `gram` is at most `passage`, which is less than `length`.
    """
    made = ["n_bytes", "n_removed", "spans", "kept", *["repeated", "longest_words", "n_passage"] * bool(passage)]
    names = [c for c in docs.columns if c not in (*made, text)]
    inner = [f"__c{i}" for i in range(len(names))]  # the columns of `docs` may have any names
    source = docs.select(F.col(f"`{text}`").alias("__t"), *[F.col(f"`{c}`").alias(i) for c, i in zip(names, inner, strict=True)])
    found = materialize(repeats(source, "__t", passage or length, gram), "repeats")
    spans = found.select(F.col("key").alias("__k"), F.col("n_bytes").alias("__m"), F.col("spans").alias("__short"))
    if passage:
        long_ = repeats_within(source, "__t", found, length, gram)
        spans = spans.join(long_.select(F.col("key").alias("__k"), F.col("n_bytes").alias("__m"), F.col("spans").alias("__spans")), ["__k", "__m"], "left")
    else:
        spans = spans.withColumn("__spans", F.col("__short"))
    texts = packed_texts(source, "__t", inner)
    joined = texts.join(spans, (F.col("__key") == F.col("__k")) & (F.col("__n") == F.col("__m")), "left").select("__n", "__z", "__spans", "__short", *inner)
    fields = [f"`{i}` {f.dataType.simpleString()}" for c, i in zip(names, inner, strict=True) for f in docs.schema if f.name == c]
    added = ", repeated array<bigint>, longest_words bigint, n_passage bigint" if passage else ""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                sizes, removed, spans, kept, short, longest, bytes_ = part.column("__n").to_pylist(), [], [], [], [], [], []
                for size, z, ranges, shorter in zip(sizes, *(part.column(c).to_pylist() for c in ("__z", "__spans", "__short")), strict=True):
                    raw, gone, rest, upto = unpack.decompress(z) if size else b"", merged(ranges or []), [], 0
                    for a, b in zip(gone[::2], gone[1::2], strict=True):
                        rest.append(raw[upto:a])
                        upto = b
                    rest.append(raw[upto:])
                    left = b"".join(rest)
                    removed.append(size - len(left))
                    spans.append(gone)
                    kept.append(hashlib.sha256(left).hexdigest() if digest else left)
                    if passage:
                        short.append(merged(shorter or []))
                        words = [(words_begun(raw, a, b), b - a) for a, b in zip(short[-1][::2], short[-1][1::2], strict=True)]
                        longest.append(max((w for w, _ in words), default=0))
                        bytes_.append(sum(n for w, n in words if w > 50))
                cols = [pa.array(sizes, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.list_(pa.int64())), pa.array(kept, pa.string() if digest else pa.binary())]
                if passage:
                    cols += [pa.array(short, pa.list_(pa.int64())), pa.array(longest, pa.int64()), pa.array(bytes_, pa.int64())]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in inner), *cols], names=[*inner, *made])

    done = joined.mapInArrow(run, ", ".join([*fields, "n_bytes bigint, n_removed bigint, spans array<bigint>", "kept string" if digest else "kept binary"]) + added)
    return done.select(*[F.col(i).alias(c) for c, i in zip(names, inner, strict=True)], *made)
