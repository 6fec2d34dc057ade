"""SimHash near-duplicates: a byte-position inverted index with count filtering.

A 64-bit fingerprint is eight positional bytes. Two fingerprints that differ in at most `bits` bits share at least
8 - bits of them, hence all bytes of some `GROUPS - bits` of `GROUPS` equal groups of positions. The index has one
posting for each such choice, so each linked pair meets; pairs that meet are tallied byte by byte, those with fewer
than 8 - bits shared bytes go, and the rest are verified by counting differing bits.

A posting list longer than `LIST` is not paired off. Its fingerprints are indexed by every value within one bit
instead: two that differ in at most two bits share such a value, two that share one differ in at most two, and no
value has more than 65 owners. That is exact and grows with the number of fingerprints alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.llm.common import SLICE_BYTES, materialize, sliced
from perturblearn.llm.components import components

SHINGLE = 3
SEED = 42
GROUPS = 4
BITS = 2
LIST = 32
BLOCK = 1 << 17


def shingle_hashes(raw: bytes, width: int = SHINGLE) -> list[int]:
    words = raw.lower().split()
    if not words:
        return []
    if len(words) < width:
        return [xxhash.xxh64_intdigest(b" ".join(words), SEED)]
    digest = xxhash.xxh64_intdigest
    return [digest(s, SEED) for s in map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))]


def simhashes(texts: list[bytes], width: int = SHINGLE) -> np.ndarray:
    """One 64-bit fingerprint a text: a bit is 1 if it is set in more than half of the shingles' hashes."""
    counts, sizes = np.zeros((len(texts), 64), np.int64), np.zeros(len(texts), np.int64)
    held: list[np.ndarray] = []
    owners: list[int] = []

    def add() -> None:
        if held:
            bits = np.unpackbits(np.concatenate(held).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            starts = np.concatenate([[0], np.cumsum([len(h) for h in held])[:-1]])
            np.add.at(counts, owners, np.add.reduceat(bits, starts, axis=0, dtype=np.int64))
            held.clear()
            owners.clear()

    room = BLOCK
    for i, raw in enumerate(texts):
        hashes = np.array(shingle_hashes(raw, width), np.uint64)
        sizes[i] = len(hashes)
        for at in range(0, len(hashes), BLOCK):
            held.append(part := hashes[at : at + BLOCK])
            owners.append(i)
            room -= len(part)
            if room <= 0:
                add()
                room = BLOCK
    add()
    return np.packbits(counts * 2 > sizes[:, None], axis=1, bitorder="little").view(np.uint64).reshape(-1)


def fingerprints(docs: DataFrame, text: str = "text", name: str = "fp", most: int = SLICE_BYTES) -> DataFrame:
    """All columns of `docs`, with the fingerprint as a signed long in `name`; null text has fingerprint 0, like empty text.
    A worker handles about `most` bytes of text at a time."""
    kept = docs.drop(name)
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema), f"`{name}` bigint"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, raw, at in sliced(batches, text, most):
            whole = raw.tobytes()
            found = simhashes([whole[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)])
            yield pa.RecordBatch.from_arrays([*part.columns, pa.array(found.view(np.int64))], names=[*part.schema.names, name])

    return kept.mapInArrow(run, schema)


def links(distinct: DataFrame, bits: int = BITS) -> DataFrame:
    """(a, b) links of different fingerprints (column fp, one row each) that connect all pairs within `bits` bits."""
    if bits > 2:
        raise ValueError("long posting lists are resolved for up to two bits")
    width = 8 // GROUPS
    masks = [sum(255 << 8 * (g * width + k) for g in chosen for k in range(width)) for chosen in combinations(range(GROUPS), GROUPS - bits)]
    signed = [m - (1 << 64) if m >> 63 else m for m in masks]
    postings = distinct.select("fp", F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(m)) for m in signed])).alias("choice", "value"))
    lengths = postings.groupBy("choice", "value").agg(F.count("*").alias("n")).where("n > 1")
    lists = materialize(postings.join(lengths, ["choice", "value"]), "simhash-postings")
    short = lists.where(F.col("n") <= LIST).groupBy("choice", "value").agg(F.array_sort(F.collect_list("fp")).alias("fps"))
    first = short.select("fps", F.posexplode("fps").alias("at", "a"))
    pairs = first.select("a", F.explode(F.expr("slice(fps, at + 2, size(fps))")).alias("b"))
    differs = F.col("a").bitwiseXOR(F.col("b"))
    shared = sum(((F.shiftrightunsigned(differs, 8 * k).bitwiseAND(F.lit(255)) == 0).cast("int") for k in range(8)), F.lit(0))
    verified = pairs.where((shared >= 8 - bits) & (F.bit_count(differs) <= bits)).distinct()
    long_ = lists.where(F.col("n") > LIST).select("fp").distinct()
    near = F.array(F.col("fp"), *[F.col("fp").bitwiseXOR(F.lit((1 << b) - (1 << 64 if b == 63 else 0))) for b in range(64)])
    if bits < 2:
        near = near if bits else F.array(F.col("fp"))
    owners = long_.select("fp", F.explode(near).alias("value")).groupBy("value").agg(F.min("fp").alias("a"), F.collect_list("fp").alias("fps")).where("size(fps) > 1")
    stars = owners.select("a", F.explode("fps").alias("b")).where("a <> b")
    if bits == 1:
        stars = stars.where(F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= 1)
    return verified.unionByName(stars)


def classes(marked: DataFrame, key: str = "doc_id", bits: int = BITS) -> DataFrame:
    """(fp, root, component_id) for each different fingerprint of `marked`; component_id: its component's smallest key."""
    distinct = materialize(marked.groupBy("fp").agg(F.min(key).alias("least")), "simhash-distinct")
    roots = components(links(distinct.select("fp"), bits))
    rooted = distinct.join(roots, F.col("fp") == F.col("node"), "left").select("fp", F.coalesce("root", "fp").alias("root"), "least")
    return rooted.join(rooted.groupBy("root").agg(F.min("least").alias("component_id")), "root").select("fp", "root", "component_id")


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", bits: int = BITS) -> DataFrame:
    """One row a document: key, fp (long), root (fp), component_id.

    Null and empty texts have fingerprint 0, linked like any other. Null keys are never the smallest; a component of
    null keys alone has a null component_id. Repeated rows each have a row. No documents give no rows.
    """
    marked = materialize(fingerprints(docs.select(F.col(f"`{key}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))).select("doc_id", "fp"), "simhash-fingerprints")
    found = materialize(classes(marked, "doc_id", bits), "simhash-classes")
    return marked.join(found, "fp").select(F.col("doc_id").alias(key), "fp", "root", "component_id")


def deduplicate(docs: DataFrame, key: str = "doc_id", text: str = "text", bits: int = BITS) -> DataFrame:
    """The columns of `docs`; of each component the row with the smallest key stays, of several such any one."""
    found = near_duplicates(docs, key, text, bits)
    ids = materialize(found.where(F.col("component_id").isNotNull()).select(F.col("component_id").alias("__keep")).distinct(), "simhash-kept")
    kept = docs.where(F.col(f"`{key}`").isNotNull()).join(ids, F.col(f"`{key}`") == F.col("__keep"), "left_semi").dropDuplicates([key])
    # Rows without a key: one of each component that has no key at all.
    keyless = fingerprints(docs.where(F.col(f"`{key}`").isNull()).withColumnRenamed(text, "__t"), "__t", "__fp").withColumnRenamed("__t", text)
    orphans = found.where("component_id is null").select(F.col("fp").alias("__f"), "root").distinct()
    rest = keyless.join(orphans, F.col("__fp") == F.col("__f")).dropDuplicates(["root"]).select(*[F.col(f"`{c}`") for c in docs.columns])
    return kept.unionByName(rest)
