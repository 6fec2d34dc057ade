import random
import tracemalloc

import corpus_pipeline
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from perturblearn.llm import decontamination, near_copies, simhash
from tests.llm.helpers import rows, table, words


def shingles(text):
    w = words("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def kept_by_hand(data):
    """Smallest key of each group, all pairs compared."""
    sets, up = [shingles(t) for _, t in data], list(range(len(data)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(data)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                up[find(i)] = find(j)
    least = {}
    for i, (key, _) in enumerate(data):
        least[find(i)] = min([k for k in (key, least.get(find(i))) if k is not None], default=None)
    return sorted(map(str, least.values()))


def edited():
    """Groups of texts around 0.8, chains among them, and texts with half in common."""
    random.seed(11)
    word = lambda: "".join(random.choice("abcdefghij") for _ in range(5))
    shared = [word() for _ in range(60)]
    out = []
    for _ in range(12):
        base = [word() for _ in range(120)]
        for _ in range(8):
            w = list(base)
            for _ in range(random.randrange(4)):
                w[random.randrange(120)] = word()
            out.append(" ".join(w))
            base = w if random.random() < 0.3 else base
    out += [" ".join(shared + [word() for _ in range(60)]) for _ in range(40)]
    random.shuffle(out)
    return list(enumerate(out))


@pytest.mark.parametrize("longest", [32, 2])
def test_near_copies_equal_brute_force(spark, monkeypatch, longest):
    monkeypatch.setattr(near_copies, "LIST", longest)
    data = edited()
    docs = table(spark, [(k, t, "en", "a", len(t)) for k, t in data])
    stage = dict(corpus_pipeline.STAGES)["simhash_near_dedup"]
    assert sorted(str(r.doc_id) for r in stage(spark, docs, "").collect()) == kept_by_hand(data)


def test_near_copies_of_awkward_rows(spark):
    got = near_copies.deduplicate(table(spark, extra=True))
    assert got.columns == table(spark, extra=True).columns
    assert sorted(str(r.doc_id) for r in got.collect()) == kept_by_hand([r[:2] for r in rows()])
    assert near_copies.deduplicate(table(spark, [])).count() == 0


def test_stage_drops_each_near_copy_of_the_given_table(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    stage = dict(corpus_pipeline.STAGES)["simhash_near_dedup"]
    assert sorted(str(r.doc_id) for r in stage(spark, docs, small).collect()) == kept_by_hand([(r.doc_id, r.text) for r in docs.collect()])


def test_stage_links_by_fingerprints_too(spark, monkeypatch):
    """The named method gives pairs in the stage: without any band, texts within two bits that are alike still go."""
    data = edited()[:40] + [(100 + i, t.upper()) for i, t in edited()[:40]]
    docs = table(spark, [(k, t, "en", "a", len(t)) for k, t in data])
    monkeypatch.setattr(near_copies, "pairs_of", lambda lists, least: lists.sparkSession.createDataFrame([], "a string, b string"))
    monkeypatch.setattr(near_copies, "centred", lambda lists: lists.withColumns({"centre": lists["node"], "centre_size": lists["size"]}))
    kept = [r.doc_id for r in near_copies.deduplicate(docs).collect()]
    assert len(kept) <= 40 and max(kept) < 100


def crowd(n):
    """Texts with most words in common, each with one near copy among them, and few pairs that are near by chance."""
    random.seed(3)
    word = lambda: "".join(random.choice("abcdefghij") for _ in range(6))
    shared, out = [word() for _ in range(100)], []
    for _ in range(n // 2):
        base = shared[:85] + [word() for _ in range(30)] + shared[85:]
        near = list(base)
        near[random.randrange(10, 80)] = word()
        near[100] = word()
        out += [" ".join(base), " ".join(near)]
    random.shuffle(out)
    return list(enumerate(out))


def test_pairs_of_a_long_list_that_share_no_other_are_found(spark, monkeypatch):
    """One long list of many components, and no second list to cut it by."""
    banded, data = near_copies.banded, crowd(150)
    monkeypatch.setattr(near_copies, "banded", lambda docs: banded(docs).withColumn("bands", F.expr("array(7L, xxhash64(node))")))
    docs = table(spark, [(k, t, "en", "a", len(t)) for k, t in data])
    expected = kept_by_hand(data)
    assert 50 < len(expected) <= 75
    assert sorted(str(r.doc_id) for r in near_copies.deduplicate(docs).collect()) == expected


@pytest.mark.parametrize("block", [4096, 9])
def test_a_long_list_gives_fewer_links_than_texts_and_block(spark, monkeypatch, block):
    """All pairs of a group are near, and of different roots: no block gives a link for each pair."""
    monkeypatch.setattr(near_copies, "BLOCK", block)
    words_ = [f"w{i}" for i in range(400)]
    data = [(f"n{i}", " ".join([*words_[:i], "odd", *words_[i + 1 :]])) for i in range(40)] + [("far", " ".join(words_[::-1]))]
    docs = spark.createDataFrame(data, "node string, text string")
    marked = near_copies.banded(docs.selectExpr("1L as doc_id", "node", "text")).withColumn("bands", F.expr("array(1L, 2L, abs(xxhash64(node)))"))
    lists = marked.selectExpr("explode(array(1L, 2L)) as value", "node", "node as root", "size")
    got = near_copies.parted_links(lists, marked, docs).collect()
    assert 39 <= len(got) < (40 if block > 40 else 41 * 41 / block + 41)
    linked = {"n0"}
    while grown := {x for r in got for x in (r.a, r.b) if {r.a, r.b} & linked} - linked:
        linked |= grown
    assert linked == {f"n{i}" for i in range(40)}
    assert near_copies.parted_links(lists.where("false"), marked, docs).count() == 0


def test_sizes_that_rule_a_pair_out_are_no_pair(spark):
    """Too few shingles, or too many of one text that the other surely lacks, rule a pair out; nothing else does."""
    sizes = {"a": (100, 0, 0, 0, 0), "b": (80, 0, 0, 0, 0), "c": (79, 0, 0, 0, 0), "d": (100, (1 << 11) - 1, 0, 0, 0), "e": (100, (1 << 12) - 1, 0, 0, 0)}
    lists = spark.createDataFrame([(1, n, size, 5) for n, size in sizes.items()], "value long, node string, size struct<n: long, w0: long, w1: long, w2: long, w3: long>, n long")
    assert sorted("".join(p) for p in near_copies.pairs_of(lists).collect()) == ["ab", "ad", "bc", "bd", "be", "de"]


def test_sketches_lose_no_pair():
    texts = pa.array([t for _, t in edited()])
    sets = [shingles(t) for _, t in edited()]
    codes, starts = near_copies.shingle_codes(*near_copies.buffers(texts))
    counts, bits = near_copies.sketches(codes, starts)
    assert counts.tolist() == [len(x) for x in sets]
    held = [sum((int(w) & (1 << 64) - 1) << 64 * k for k, w in enumerate(row)) for row in bits]
    for i, a in enumerate(sets):
        for j, b in enumerate(sets):
            assert len(a & b) <= len(a) - (held[i] & ~held[j]).bit_count()


class Caught:
    """Stands for a table and keeps the function that workers would run over it."""

    def __init__(self, schema):
        self.schema = schema

    def drop(self, name):
        return self

    def mapInArrow(self, run, schema):  # noqa: N802
        self.run = run
        return self


def test_arrays_of_a_worker_stay_small(spark):
    """An executor's memory is shared by its heap and all workers."""
    random.seed(5)
    texts = [" ".join(random.choices(["lorem", "ipsum", "dolor", "sit", "amet"], k=2000)) for _ in range(1000)]
    batch = pa.RecordBatch.from_pydict({"doc_id": list(range(1000)), "node": [str(i) for i in range(1000)], "text": texts})
    docs = spark.createDataFrame([], "doc_id long, node string, text string")
    for make in (near_copies.banded, lambda d: simhash.fingerprints(d, most=near_copies.FINGERPRINT_SLICE)):
        run = make(Caught(docs.schema)).run
        tracemalloc.start()
        try:
            assert sum(part.num_rows for part in run(iter([batch]))) == 1000
            assert tracemalloc.get_traced_memory()[1] < 80e6
        finally:
            tracemalloc.stop()


def test_slices_change_no_result(spark, monkeypatch):
    """Cut between all texts, the stage's shards give what one shard gives."""
    docs = table(spark)
    plain = docs.selectExpr("doc_id", "md5(text) as node", "text")
    one = {(r.doc_id, r.node): (r.size, r.bands) for r in near_copies.banded(plain).collect()}
    monkeypatch.setattr(near_copies, "SLICE", 1)
    run = near_copies.banded(Caught(plain.schema)).run
    data = plain.toArrow().to_batches()
    cut = {(r["doc_id"], r["node"]): (tuple(r["size"].values()), r["bands"]) for part in run(iter(data)) for r in part.to_pylist()}
    assert cut == {k: (tuple(size), bands) for k, (size, bands) in one.items()}
    bench = spark.createDataFrame([("a", "the lazy dog and runs away from the old barn near"), ("b", "word salad " * 8)], "item_id string, text string")
    marked = [sorted(map(str, decontamination.mark(docs, bench, shard_bytes=n).collect())) for n in (1, 8 << 20)]
    assert marked[0] == marked[1]
