import hashlib
import random
from collections import Counter

import numpy as np
import pytest
import xxhash

from perturblearn.llm import components, repeats, simhash, winnowing
from tests.llm.helpers import rows, table, words


def one_hash(text):
    w = words("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not w:
        return 0
    hashed = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashed) > len(hashed))


def groups_by_hand(ids, prints, bits=2):
    up = list(range(len(ids)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(len(ids)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= bits:
                up[find(i)] = find(j)
    least = {}
    for i, key in enumerate(ids):
        if key is not None:
            least[find(i)] = min(key, least.get(find(i), key))
    return [least.get(find(i)) for i in range(len(ids))]


@pytest.mark.parametrize("longest", [32, 1])
def test_links_on_clustered_fingerprints(spark, monkeypatch, longest):
    """Both the index and what stands in for long posting lists."""
    monkeypatch.setattr(simhash, "LIST", longest)
    random.seed(5)
    prints = set()
    for _ in range(12):
        base = random.getrandbits(64)
        prints |= {base ^ sum(1 << random.randrange(64) for _ in range(random.randint(0, 4))) & (1 << 64) - 1 for _ in range(25)}
    prints = sorted(prints)
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    marked = spark.createDataFrame([(i, f) for i, f in enumerate(signed)], "doc_id long, fp long")
    got = {r.fp: r.component_id for r in simhash.classes(marked).collect()}
    assert [got[f] for f in signed] == groups_by_hand(list(range(len(prints))), prints)


def test_near_duplicates_of_awkward_rows(spark):
    data = rows()
    prints = [one_hash(r[1]) for r in data]
    got = simhash.near_duplicates(table(spark, extra=True)).collect()
    want = groups_by_hand([r[0] for r in data], prints)
    assert Counter((r.doc_id, r.fp & (1 << 64) - 1, r.component_id) for r in got) == Counter((r[0], p, c) for r, p, c in zip(data, prints, want, strict=True))
    assert simhash.near_duplicates(table(spark, [])).count() == 0


def test_deduplicate_keeps_one_of_each_group(spark):
    kept = simhash.deduplicate(table(spark))
    data = rows()
    want = groups_by_hand([r[0] for r in data], [one_hash(r[1]) for r in data])
    assert sorted(map(str, (r.doc_id for r in kept.collect()))) == sorted(map(str, {c for c in want if c is not None} | ({None} if None in want else set())))
    assert kept.columns == table(spark).columns


def test_components_of_a_long_chain_and_a_star(spark):
    chain = [(i, i + 1) for i in range(100, 160)]
    star = [(7, i) for i in range(1000, 1200)]
    got = dict(map(tuple, components.components(spark.createDataFrame(chain + star + [(5, 5), (None, 3)], "a long, b long")).collect()))
    assert {got[i] for i in range(100, 161)} == {100} and {got[i] for i in range(1000, 1200)} == {7}


def removed_by_hand(texts, length):
    seen = Counter(t[i : i + length] for t in texts for i in range(len(t) - length + 1))
    out = []
    for t in texts:
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - length + 1):
            if seen[t[i : i + length]] > 1:
                gone[i : i + length] = True
        spans = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        out.append((len(t), int(gone.sum()), spans, hashlib.sha256(np.frombuffer(t, np.uint8)[~gone].tobytes()).hexdigest()))
    return out


@pytest.mark.parametrize(("most", "passage"), [(4096, None), (1, None), (4096, 24), (1, 24)])
def test_repeats_equal_brute_force(spark, monkeypatch, most, passage):
    monkeypatch.setattr(repeats, "MOST", most)
    random.seed(6)
    text = lambda n, a="abcdefgh ": "".join(random.choice(a) for _ in range(n))
    shared = [text(60), text(130)]
    data = [text(20) + shared[0] + text(30), shared[0][5:] + text(9), text(50) + shared[1][:90] + text(10), shared[1], shared[1] + shared[1][:70], "x" * 200, "xy" * 80, "x" * 39, "x" * 40, "", None, text(500)]
    data += [shared[1][:k] + text(3) + shared[1][k:] for k in range(5, 120, 9)] + ["é" * 50, "é" * 50, data[-1]]
    got = repeats.remove_repeats(spark.createDataFrame(list(enumerate(data)), "doc_id long, text string"), length=40, gram=12, digest=True, passage=passage).collect()
    got = sorted(got, key=lambda r: r.doc_id)
    want = removed_by_hand([(t or "").encode() for t in data], 40)
    assert [(r.n_bytes, r.n_removed, len(r.spans) // 2, r.kept) for r in got] == want
    if passage:
        shorter = removed_by_hand([(t or "").encode() for t in data], passage)
        assert [(sum(r.repeated[1::2]) - sum(r.repeated[::2]), len(r.repeated) // 2) for r in got] == [w[1:3] for w in shorter]


def test_passages_of_over_fifty_words(spark):
    random.seed(9)
    prose = lambda n: " ".join("".join(random.choice("abcdefghijklm") for _ in range(random.randint(3, 7))) for _ in range(n))
    shared, short = prose(51), prose(30)
    data = [f"{prose(40)} {shared} {prose(20)}", f"{prose(9)} {shared}", f"{prose(60)} {short}", f"{short} {prose(60)}", prose(300)]
    got = repeats.remove_repeats(spark.createDataFrame(list(enumerate(data)), "doc_id long, text string"), passage=repeats.PASSAGE).collect()
    assert {r.doc_id: r.n_passage > 0 for r in got} == {0: True, 1: True, 2: False, 3: False, 4: False}
    assert all(r.longest_words == (51 if r.doc_id < 2 else 0) and r.n_removed == 0 for r in got)


def test_words_begun():
    assert [repeats.words_begun(b"ab cd  ef", a, b) for a, b in ((0, 9), (1, 9), (2, 9), (3, 4), (5, 7))] == [3, 2, 2, 1, 0]


def test_repeats_take_columns_of_any_name(spark):
    data = spark.createDataFrame([(1, "x" * 900, 5, "k"), (2, None, None, None)], "__z long, text string, __key long, `__c1` string")
    got = {r["__z"]: (r["__key"], r["__c1"], r.n_bytes, r.n_removed) for r in repeats.remove_repeats(data).collect()}
    assert got == {1: (5, "k", 900, 900), 2: (None, None, 0, 0)}


def test_repeats_in_texts_longer_than_a_block(spark, monkeypatch):
    monkeypatch.setattr(repeats, "BLOCK", 300)
    random.seed(8)
    long_ = "".join(random.choice("abcd") for _ in range(2000))
    data = [long_ + long_[100:900], long_[300:700]]
    got = repeats.remove_repeats(spark.createDataFrame(list(enumerate(data)), "doc_id long, text string").coalesce(1), length=40, gram=12, digest=True).collect()
    assert [(r.n_bytes, r.n_removed, len(r.spans) // 2, r.kept) for r in sorted(got, key=lambda r: r.doc_id)] == removed_by_hand([t.encode() for t in data], 40)


def test_repeats_of_awkward_rows(spark):
    data = rows()
    got = repeats.remove_repeats(table(spark, extra=True), digest=True).collect()
    want = removed_by_hand([(r[1] or "").encode() for r in data if r[0] != 6], 400)
    assert Counter((r.n_bytes, r.n_removed, len(r.spans) // 2, r.kept) for r in got if r.doc_id != 6) == Counter(want)
    assert next(r for r in got if r.doc_id == 6).n_removed == 330_000
    assert repeats.remove_repeats(table(spark, [])).count() == 0


def picked_by_hand(text, gram, window):
    w = words(text)
    grams = [tuple(w[i : i + gram]) for i in range(max(len(w) - gram + 1, 1 if w else 0))]
    return w, grams


def test_winnowing_guarantee_ties_and_positions(spark):
    texts = ["a b c d e f g h i j k l m n o p q r s t", "x y z a b c d e f g h i j k l m q q", "a a a a a a a a a a a a a a", "one two", "", None]
    got = [r.fingerprint for r in winnowing.fingerprint(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)).collect()]
    # 12 words in a row are shared, so some hash is.
    assert {x.hash for x in got[0]} & {x.hash for x in got[1]}
    # Equal hashes: the rightmost of each window of 8 of the 10 grams.
    assert [x.position for x in got[2]] == [7, 8, 9]
    assert len(got[3]) == 1 and got[4] == [] and got[5] == []
    for text, chosen in zip(texts[:2], got[:2], strict=True):
        at = {x.position for x in chosen}
        n = len(words(text)) - winnowing.GRAM + 1
        assert all(any(p in at for p in range(i, i + winnowing.WINDOW)) for i in range(n - winnowing.WINDOW + 1))


def test_edited_texts_follow_the_order_of_keys(spark, monkeypatch):
    for bucket_rows in (2, 20_000):
        monkeypatch.setattr(winnowing, "BUCKET_ROWS", bucket_rows)
        random.seed(3)
        data = [(random.randrange(10**6) if i % 5 else 500_000 + i, "".join(random.choice("abc é") for _ in range(random.randrange(30)))) for i in range(300)]
        data = list({k: (k, t) for k, t in data}.values())
        got = {r.doc_id: (r.n_chars, r.edited) for r in winnowing.compare_with_edits(spark.createDataFrame(data, "doc_id long, text string")).collect()}
        data.sort()
        for i, (key, text) in enumerate(data):
            q = len(text) // 4
            assert got[key] == (len(text), text[: len(text) - q] + data[(i + 1) % len(data)][1][:q])


def test_edits_of_awkward_rows(spark):
    got = winnowing.compare_with_edits(table(spark, extra=True)).collect()
    assert Counter(r.doc_id for r in got) == Counter(r[0] for r in rows())
    assert winnowing.compare_with_edits(table(spark, [])).count() == 0
