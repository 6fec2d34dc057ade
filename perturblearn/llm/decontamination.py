"""Benchmark decontamination with suffix arrays over shards of the training documents.

A shard is a slice of documents in one task. Its words become 64-bit codes, all at once on the bytes; its suffix
array holds the suffixes that begin with words of the benchmark (no other can match), ordered by their first
`window` words. Every benchmark suffix is found in it by binary search, which gives the range of suffixes that begin
with the same window, or, for `longest_matches`, the longest common run of words and where it is.

The benchmark is cut into blocks of at most `BLOCK_BYTES` of text; each is collected and broadcast, and documents
pass through one map a block, so neither the driver nor a worker holds more than its blocks at a time.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.llm.common import buffers, lower_ascii, mixed, run_codes, sliced, text_of

WINDOW = 10
BLOCK_BYTES = 16 << 20
SHARD_BYTES = 8 << 20
#: Words of the gram by which suffixes are kept, at most; and bits of the table that tells them.
GRAM = 3
TABLE_BITS = 22

_WORD = np.zeros(256, bool)
_WORD[0x30:0x3A] = _WORD[0x61:0x7B] = _WORD[0x80:] = True


class Words(NamedTuple):
    codes: np.ndarray  # of all words in turn, never 0
    first: np.ndarray  # where each text's words begin, one more for the end


def words_of(raw: np.ndarray, at: np.ndarray) -> Words:
    """Codes of the words of lower-cased texts; equal words have equal codes in any shard."""
    return Words(*run_codes(raw, _WORD[raw], at))


def grams(codes: np.ndarray, n: int) -> np.ndarray:
    """One code for each run of n words (by its first word; runs over the end are cut off)."""
    out = codes.copy()
    for k in range(1, n):
        out[: len(out) - k] = mixed(out[: len(out) - k] * np.uint64(31) + codes[k:])
    return out[: max(0, len(out) - n + 1)]


def runs(words: Words, places: np.ndarray, n: int) -> np.ndarray:
    """Keys whose order is that of the runs of n words from `places`; after a text's end there are zeros."""
    ends = words.first[np.searchsorted(words.first, places, side="right")]
    index = places[:, None] + np.arange(n)
    table = words.codes[np.minimum(index, len(words.codes) - 1)] if len(places) else np.zeros((0, n), np.uint64)
    table[index >= ends[:, None]] = 0
    return np.ascontiguousarray(table.astype(">u8")).view(f"S{8 * n}").ravel()


class Block:
    """Windows of some benchmark items, each once, and the items that have them."""

    def __init__(self, ids: list[str], texts: list[str], window: int) -> None:
        raw, at = buffers(pa.array(texts, pa.string()))
        words = words_of(lower_ascii(raw), at)
        counts = np.diff(words.first)
        self.window, self.ids, self.words = window, ids, words
        item = np.repeat(np.arange(len(ids)), np.where(counts >= window, counts - window + 1, np.minimum(counts, 1)))
        within = np.arange(len(item)) - np.searchsorted(item, item)
        size = np.minimum(counts[item], window)
        keys = runs(words, words.first[item] + within, window) if len(item) else np.zeros(0, f"S{8 * window}")
        keys, which = np.unique(keys, return_inverse=True)
        self.keys = keys
        self.size = np.zeros(len(keys), np.int64)
        self.size[which] = size
        pairs = np.unique(np.stack([which.ravel(), item], 1), axis=0) if len(item) else np.zeros((0, 2), np.int64)
        self.items = pairs[:, 1]
        self.items_from = np.searchsorted(pairs[:, 0], np.arange(len(keys) + 1))
        self.gram = int(min(GRAM, self.size.min())) if len(keys) else 1
        self.table = np.zeros(1 << TABLE_BITS, bool)
        heads = np.frombuffer(keys.tobytes(), ">u8").astype(np.uint64).reshape(len(keys), window)[:, : self.gram]
        if len(keys):
            self.table[self.slots(grams(heads.ravel(), self.gram)[:: self.gram])] = True

    @staticmethod
    def slots(codes: np.ndarray) -> np.ndarray:
        return (codes >> np.uint64(64 - TABLE_BITS)).astype(np.int64)

    def suffix_array(self, words: Words) -> tuple[np.ndarray, np.ndarray]:
        """Ordered keys and their places, of suffixes whose first words the benchmark has."""
        places = np.flatnonzero(self.table[self.slots(grams(words.codes, self.gram))])
        keys = runs(words, places, self.window)
        order = np.argsort(keys, kind="stable")
        return keys[order], places[order]

    def ranges(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each window, which of the ordered `keys` begin with it."""
        pad = np.arange(self.window)[None, :] >= self.size[:, None]
        high = np.frombuffer(self.keys.tobytes(), ">u8").reshape(len(self.keys), self.window).copy()
        high[pad] = 0xFFFFFFFFFFFFFFFF
        top = np.ascontiguousarray(high).view(f"S{8 * self.window}").ravel()
        return np.searchsorted(keys, self.keys, side="left"), np.searchsorted(keys, top, side="right")

    def match(self, words: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(window, place) of all occurrences, and which words any of them covers."""
        covered = np.zeros(len(words.codes) + 1, np.int64)
        if not len(self.keys) or not len(words.codes):
            return np.zeros(0, np.int64), np.zeros(0, np.int64), covered[:-1] > 0
        keys, places = self.suffix_array(words)
        low, high = self.ranges(keys)
        counts = high - low
        window = np.repeat(np.arange(len(counts)), counts)
        place = places[np.arange(len(window)) - np.repeat(np.cumsum(counts) - counts, counts) + low[window]]
        np.add.at(covered, place, 1)
        np.add.at(covered, place + self.size[window], -1)
        return window, place, np.cumsum(covered)[:-1] > 0


def item_blocks(items: DataFrame, key: str, text: str, window: int, most: int = BLOCK_BYTES) -> list:
    """The benchmark as broadcast blocks of bounded size."""
    spark = items.sparkSession
    rows = items.select(F.coalesce(F.col(f"`{key}`").cast("string"), F.lit("")).alias("id"), text_of(F.col(f"`{text}`")).alias("text")).distinct()
    size = rows.agg(F.sum(F.octet_length("text") + 32)).first()[0] or 0
    count = max(1, -(-size // (most // 2)))  # a hash deals unevenly: half full on average
    found = []
    for k in range(count):
        part = rows if count == 1 else rows.where(F.pmod(F.xxhash64("id", "text"), F.lit(count)) == k)
        got = part.orderBy("id", "text").collect()
        found.append(spark.sparkContext.broadcast(Block([r.id for r in got], [r.text for r in got], window)))
    return found


def mark(docs: DataFrame, items: DataFrame, text: str = "text", item_key: str = "item_id", item_text: str = "text", window: int = WINDOW, block_bytes: int = BLOCK_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """All columns of `docs` with n_words, n_hit, hit_spans (word positions: start, end, start, ...), hit_items (sorted).

    A word is hit if it lies in an occurrence of `window` consecutive words of an item, or of a whole shorter item.
    Null and empty texts have no words; an item without words has no window; a null item id counts as "". Equal items
    and repeated documents are all told. Texts of any length are one shard. Clashing columns are replaced.
    """
    made = ["n_words", "n_hit", "hit_spans", "hit_items"]
    kept = docs.drop(*made)
    names = kept.columns
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema]
    schema = ", ".join([*fields, "n_words bigint, n_hit bigint, hit_spans array<bigint>, hit_items array<string>"])
    out = kept.select("*", F.lit(0).cast("long").alias("n_words"), F.lit(0).cast("long").alias("n_hit"), F.array().cast("array<bigint>").alias("hit_spans"), F.array().cast("array<string>").alias("hit_items"))
    for block in item_blocks(items, item_key, item_text, window, block_bytes):

        def run(batches: Iterator[pa.RecordBatch], block=block) -> Iterator[pa.RecordBatch]:
            bench: Block = block.value
            for part, raw, at in sliced(batches, text, shard_bytes):
                words = words_of(lower_ascii(raw), at)
                window_of, place, covered = bench.match(words)
                for row, spans in enumerate(part.column("hit_spans").to_pylist()):
                    for a, b in zip(spans[::2], spans[1::2], strict=True):
                        covered[words.first[row] + a : words.first[row] + b] = True
                items_of = [set(x) for x in part.column("hit_items").to_pylist()]
                row_of = np.searchsorted(words.first, place, side="right") - 1
                for row, w in np.unique(np.stack([row_of, window_of], 1), axis=0).tolist() if len(place) else ():
                    items_of[row].update(bench.ids[i] for i in bench.items[bench.items_from[w] : bench.items_from[w + 1]].tolist())
                total = np.concatenate([[0], np.cumsum(covered)])
                hits = total[words.first[1:]] - total[words.first[:-1]]
                spans_of: list[list[int]] = [[] for _ in range(part.num_rows)]
                for row in np.flatnonzero(hits).tolist():
                    a, b = int(words.first[row]), int(words.first[row + 1])
                    own = np.diff(np.concatenate([[0], covered[a:b].view(np.int8), [0]]))
                    spans_of[row] = np.stack([np.flatnonzero(own == 1), np.flatnonzero(own == -1)], 1).ravel().tolist()
                cols = [pa.array(np.diff(words.first)), pa.array(hits), pa.array(spans_of, pa.list_(pa.int64())), pa.array([sorted(x) for x in items_of], pa.list_(pa.string()))]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), *cols], names=[*names, *made])

        out = out.mapInArrow(run, schema)
    return out


def decontaminate(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The columns and rows of `docs` without the documents that hold a window of the benchmark."""
    return mark(docs, items, **options).where("n_hit = 0").select(*[F.col(f"`{c}`") for c in docs.columns])


def longest_matches(docs: DataFrame, items: DataFrame, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text", least: int = WINDOW) -> DataFrame:
    """item_id, position, length, doc_id, doc_position: for each suffix of an item the longest run of words that some
    document has (at least `least` words, shorter items and tails never), and one place of it.

    Every shard answers with its best; the best over shards is an aggregate.
    """
    found = None
    source = docs.select(F.col(f"`{key}`").cast("string").alias("doc_id"), F.col(f"`{text}`").alias("__text"))
    for block in item_blocks(items, item_key, item_text, least):

        def run(batches: Iterator[pa.RecordBatch], block=block) -> Iterator[pa.RecordBatch]:
            bench: Block = block.value
            own = bench.words
            for part, raw, at in sliced(batches, "__text", SHARD_BYTES):
                words = words_of(lower_ascii(raw), at)
                rows: list[tuple] = []
                if len(words.codes) and len(bench.keys):
                    keys, places = bench.suffix_array(words)
                    for item in range(len(bench.ids)):
                        a, b = int(own.first[item]), int(own.first[item + 1])
                        if b - a < least or not len(keys):
                            continue
                        wanted = runs(own, np.arange(a, b - least + 1), least)
                        low, high = np.searchsorted(keys, wanted, side="left"), np.searchsorted(keys, wanted, side="right")
                        for k in np.flatnonzero(high > low).tolist():
                            best = (0, 0)
                            for place in places[low[k] : high[k]].tolist():
                                end = int(words.first[np.searchsorted(words.first, place, side="right")])
                                n = min(end - place, b - a - k)
                                same = own.codes[a + k : a + k + n] == words.codes[place : place + n]
                                best = max(best, (n if same.all() else int(np.argmin(same)), -place))
                            doc = int(np.searchsorted(words.first, -best[1], side="right")) - 1
                            rows.append((bench.ids[item], k, best[0], doc, -best[1] - int(words.first[doc])))
                cols = list(zip(*rows, strict=True)) if rows else [[], [], [], [], []]
                docs_ = part.column("doc_id").take(pa.array(cols[3], pa.int64()))
                yield pa.RecordBatch.from_arrays([pa.array(cols[0], pa.string()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.int64()), docs_, pa.array(cols[4], pa.int64())], names=["item_id", "position", "length", "doc_id", "doc_position"])

        part = source.mapInArrow(run, "item_id string, position bigint, length bigint, doc_id string, doc_position bigint")
        found = part if found is None else found.unionByName(part)
    best = found.groupBy("item_id", "position").agg(F.max_by(F.struct("length", "doc_id", "doc_position"), F.struct("length", F.col("doc_id"))).alias("m"))
    return best.select("item_id", "position", "m.length", "m.doc_id", "m.doc_position")


ORACLE = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, COALESCE(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM documents),
b AS (SELECT item_id::VARCHAR AS item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(10, len(w)) AS n, array_to_string(w[i : i + least(10, len(w)) - 1], ' ') AS g FROM (SELECT *, unnest(range(1, greatest(2, len(w) - 8))) AS i FROM b WHERE len(w) > 0)),
dw AS (SELECT rid, n, i, array_to_string(w[i : i + n - 1], ' ') AS g FROM (SELECT rid, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, (SELECT DISTINCT n FROM bw) WHERE len(w) >= n)),
hit AS (SELECT DISTINCT dw.rid, dw.i, dw.n FROM dw JOIN (SELECT DISTINCT n, g FROM bw) u USING (n, g)),
word AS (SELECT rid, count(DISTINCT i + k)::BIGINT AS n_hit FROM (SELECT rid, i, unnest(range(0, n)) AS k FROM hit) GROUP BY rid),
item AS (SELECT rid, count(*)::BIGINT AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT dw.rid, bw.item_id FROM dw JOIN bw USING (n, g)) GROUP BY rid)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, COALESCE(word.n_hit, 0)::BIGINT AS n_hit, COALESCE(item.n_items, 0)::BIGINT AS n_items, sha256(COALESCE(item.ids, '')) AS items_sha256, COALESCE(word.n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN word USING (rid) LEFT JOIN item USING (rid)
"""
