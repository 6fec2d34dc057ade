import random

import duckdb
import numpy as np
from perturblearn import _tokenizer_assets
import pytest
import sentencepiece

from perturblearn.llm import mixing, queries, token_counts
from tests.llm.helpers import LONG, rows, table, words

PATH = _tokenizer_assets.path("piece_bpe_32k.model")


@pytest.fixture(scope="module")
def library():
    return sentencepiece.SentencePieceProcessor(model_file=PATH)


def test_counts_equal_the_library_on_edges(library):
    texts = ["", " ", "a", "     ", " " * 37, "a" * 1500, "\n\t x", "<s></s><unk><0x0A>", "日本語処理", "🙂🙂 é", "\x00\x01", "▁▁ ▁", "====---", "1234567890" * 30, "ab" * 2000, LONG]
    assert token_counts.transducer(PATH).count(texts).tolist() == [len(x) for x in library.encode(texts)]


def test_counts_equal_the_library_on_random_text(library):
    random.seed(4)
    texts = ["".join(random.choice("abcdefght ▁éñ\n日本<>0xAF_-ß🙂") for _ in range(random.randint(0, 90))) for _ in range(600)]
    assert token_counts.transducer(PATH).count(texts).tolist() == [len(x) for x in library.encode(texts)]


def test_full_table_is_emptied_and_counts_stay(library, monkeypatch):
    monkeypatch.setattr(token_counts, "MAX_TRANSITIONS", 50)
    machine = token_counts.Transducer(token_counts.PieceModel(open(PATH, "rb").read()))
    for text in ("some words here", "other text entirely", "some words here"):
        assert machine.count([text]).tolist() == [len(library.encode(text))]


def test_token_table(spark, library):
    got = sorted(map(tuple, token_counts.count_tokens(table(spark, extra=True), PATH).select("doc_id", "n_bytes", "n_tokens").collect()), key=str)
    want = sorted(((r[0], len((r[1] or "").encode()), len(library.encode(r[1] or ""))) for r in rows()), key=str)
    assert got == want
    assert token_counts.count_tokens(table(spark, []), PATH).count() == 0


def mixed_by_hand(data):
    """Sizes, targets by repeated resharing."""
    sizes = [len(words(r[1])) for r in data]
    order = sorted({r[3] for r in data}, key=lambda s: (s is None, s or ""))
    own = {s: sum(n for n, r in zip(sizes, data, strict=True) if r[3] == s) for s in order}
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    target, capped, total = {}, set(), sum(sizes)
    while True:
        free = [s for s in order if s not in capped]
        left = total - sum(3 * own[s] for s in capped)
        target = {s: 3.0 * own[s] if s in capped else left * weight[s] / sum(weight[x] for x in free) for s in order}
        over = {s for s in free if target[s] > 3 * own[s]}
        if not over:
            return sizes, own, target
        capped |= over


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_targets_and_taken(spark, seed):
    random.seed(seed)
    data = [(i, " ".join(["w"] * random.randint(0, 30)), "en", random.choice(["a", "b", "c", "d", None, "é"]) if i % 3 else "hot", 0) for i in range(400)]
    sizes, own, target = mixed_by_hand(data)
    got = {r.doc_id: r for r in mixing.mix(table(spark, data)).collect()}
    assert len(got) == len(data)
    for i, r in enumerate(data):
        assert got[i]["size"] == sizes[i] and got[i].source_size == own[r[3]]
        assert got[i].target == pytest.approx(target[r[3]])
        assert got[i].taken in {k * sizes[i] for k in range(4)}
    for s in own:
        assert abs(sum(got[i].taken for i, r in enumerate(data) if r[3] == s) - target[s]) <= 30


def test_mix_takes_awkward_rows_and_reruns_agree(spark):
    a, b = (sorted(map(str, mixing.mix(table(spark, extra=True)).collect())) for _ in range(2))
    assert a == b and len(a) == len(rows())
    assert mixing.mix(table(spark, [])).count() == 0


def test_mix_equals_sql(spark, small):
    got = sorted(map(tuple, queries.op2_mix_sources(spark, small).collect()))
    con = duckdb.connect()
    con.execute(f"create view documents as select * from read_parquet('{small}/documents.parquet')")
    want = sorted(con.execute(queries.oracle_sql()["op2_mix_sources"]).fetchall())
    assert [x[:3] + x[4:] for x in got] == [x[:3] + x[4:] for x in want]
    assert np.allclose([x[3] for x in got], [x[3] for x in want])
