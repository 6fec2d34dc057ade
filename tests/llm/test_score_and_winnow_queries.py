import hashlib
import random
import zlib

import __spark_entry__
import numpy as np
import pytest
from pyspark.sql import functions as F

from perturblearn.llm import context_tree, queries
from tests.llm.helpers import table, words
from tests.llm.test_text_operators import score_by_hand


@pytest.fixture(scope="module")
def fixture(spark, tmp_path_factory):
    random.seed(9)
    pool = ["".join(random.choice("abcé") for _ in range(3)) for _ in range(40)]
    base = [random.choice(pool) for _ in range(40)]
    data = [(i * 7, " ".join(base[: random.randrange(41)] + [random.choice(pool) for _ in range(random.randrange(12))])) for i in range(24)]
    data += [(500, ""), (501, None), (502, "one two"), (503, "a a a a a a a a a a a a a a a a")]
    path = str(tmp_path_factory.mktemp("sf"))
    table(spark, [(k, t, "en", "a", len(t or "")) for k, t in data]).write.parquet(f"{path}/documents.parquet")
    return path, data


def test_checks_are_sql():
    assert all(isinstance(sql, str) for sql in __spark_entry__.oracle_sql().values())


def test_scores_of_the_query(spark, fixture):
    path, data = fixture
    got = {r.doc_id: r for r in queries.op4_score_texts(spark, path).collect()}
    learns = [zlib.crc32(str(k).encode()) % 10 != 0 for k, _ in data]
    assert {False, True} == set(learns) and [not got[k].held_out for k, _ in data] == learns
    assert np.allclose([got[k].score for k, _ in data], score_by_hand([t for _, t in data], learns, context_tree.DEPTH), rtol=1e-5)


def test_fingerprints_of_the_query(spark, fixture):
    path, data = fixture
    edited = [t[: len(t) - len(t) // 4] + (data[(i + 1) % len(data)][1] or "")[: len(t) // 4] for i, t in enumerate([t or "" for _, t in data])]
    own = [t or "" for _, t in data]
    grams = {t: [tuple(words(t)[i : i + 5]) for i in range(max(len(words(t)) - 4, min(len(words(t)), 1)))] for t in own + edited}
    rows = spark.createDataFrame([(list(g),) for g in {g for gs in grams.values() for g in gs}], "g array<string>")
    hashed = {tuple(r.g): r.h & 0xFFFFFFFF for r in rows.select("g", F.xxhash64(*[F.get("g", F.lit(k)) for k in range(5)]).alias("h")).collect()}

    def picked(text):
        h = [hashed[g] for g in grams[text]]
        at = []
        for i in range(max(len(h) - 7, min(len(h), 1))):
            best = min(range(i, min(i + 8, len(h))), key=lambda k: (h[k], -k))
            at += [best] * (best not in at)
        return [h[k] for k in at]

    like = lambda a, b: len(set(a) & set(b)) / len(set(a) | set(b)) if a or b else 1.0
    got = {r.doc_id: r for r in queries.op5_winnow_fingerprints(spark, path).collect()}
    assert len(got) == len(data)
    for i, (key, _) in enumerate(data):
        mine, changed, following = picked(own[i]), picked(edited[i]), picked(own[(i + 1) % len(data)])
        r = got[key]
        assert (r.n_chars, r.edited_sha256) == (len(own[i]), hashlib.sha256(edited[i].encode()).hexdigest())
        assert (r.fingerprint, r.edited_fingerprint) == tuple("".join(f"{h:08x}" for h in hs) for hs in (mine, changed))
        assert (r.near_edited, r.near_next) == pytest.approx((like(mine, changed), like(mine, following)))
