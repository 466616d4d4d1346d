import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from taxalign.llm import repeats as R
from tests.llm.brute import repeats as brute


def expected(texts, width):
    out = {}
    for d, mask in zip(texts, brute(list(texts.values()), width), strict=True):
        raw = np.frombuffer((texts[d] or "").encode(), np.uint8)
        starts = np.diff(np.concatenate([[0], mask.astype(np.int8)])) == 1
        out[d] = (len(raw), int(mask.sum()), int(starts.sum()), hashlib.sha256(raw[~mask].tobytes()).hexdigest())
    return out


def found(df, *args):
    return {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in R.remove_repeats(df, *args, texts=False).collect()}


def test_query_equals_brute_force(docs, texts):
    assert found(docs) == expected(texts, 400)


@pytest.mark.parametrize("bucket", [R.BUCKET, 3000])
def test_short_width_and_small_buckets(docs, texts, bucket):
    """Small buckets deal most anchors to several."""
    assert found(docs, 60, 10, bucket, 1000) == expected(texts, 60)


def test_merge_of_transforms():
    rng = random.Random(2)
    for _ in range(60):
        alphabet = rng.choice(["a", "ab", "abcdefgh"])
        texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 60))).encode() for _ in range(rng.randint(1, 6))]
        off = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
        for gram, steps in ((2, 4), (4, 3), (1, 5)):
            w = gram * steps
            times = Counter(t[i : i + w] for t in texts for i in range(len(t) - w + 1))
            got, lead = R.repeated_places(np.frombuffer(b"".join(texts), np.uint8), off, gram, steps, rng.choice([10, 40, 1000]))
            leads = [t[i : i + w] for t, mask in zip(texts, lead, strict=True) for i in np.flatnonzero(mask)]
            assert sorted(leads) == sorted(times)
            for t, mask in zip(texts, got, strict=True):
                assert mask.tolist() == [i + w <= len(t) and times[t[i : i + w]] > 1 for i in range(len(t))]


def test_times_make_a_lone_text_repeat():
    raw = np.frombuffer(b"abcdefgh" + b"xyzxyz", np.uint8)
    got, _ = R.repeated_places(raw, np.array([0, 8, 14]), 1, 4, 100, np.array([2, 1]))
    assert got[0].tolist() == [True] * 5 + [False] * 3 and not got[1].any()


def test_names_are_bytes_not_hashes(monkeypatch):
    """With a hash that knows two values only, equal names are still equal strings."""
    monkeypatch.setattr(R, "ring_ranges", lambda sums, a, b: (a % 2).astype(np.uint64))
    raw = np.frombuffer(b"abcabcabdabcabd", np.uint8)
    at = np.arange(len(raw) - 2)
    _, names = R._named(raw, at, 3)
    same = names[:, None] == names[None, :]
    strings = [raw[i : i + 3].tobytes() for i in at]
    assert (same == np.array([[x == y for y in strings] for x in strings])).all()


def test_long_texts_are_read_in_pieces(spark, monkeypatch):
    rng = random.Random(5)
    noise = lambda n: "".join(rng.choice("abcdefghij ") for _ in range(n))
    shared = noise(1500)
    rows = [(1, noise(3000) + shared + noise(2000)), (2, noise(100) + shared + noise(50)), (3, noise(5000))]
    monkeypatch.setattr(R, "PIECE", 700)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert found(df) == expected(dict(rows), 400)


def test_common_prefixes_of_the_merge():
    texts = [b"banana", b"bandana", b"ananas"]
    off = np.array([0, 6, 13, 19])
    s = R.Strided(np.frombuffer(b"".join(texts), np.uint8), off, 1)
    shards = [R.Transform(s, int(s.first[k]), int(s.first[k + 1])) for k in range(3)]
    places, common = R.merge(shards, 4)
    suffix = lambda p: texts[s.text[p]][p - s.first[s.text[p]] :]
    for j in range(1, len(places)):
        a, b = suffix(places[j - 1]), suffix(places[j])
        n = 0
        while n < min(len(a), len(b), 4) and a[n] == b[n]:
            n += 1
        assert common[j] == n


def test_periodic_text(spark):
    rows = [(1, "ab" * 700), (2, "x" * 1000), (3, "abc" * 100)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert found(df) == expected(dict(rows), 400)


def test_odd_rows(odd, none):
    rows = R.remove_repeats(odd).collect()
    assert len(rows) == odd.count()
    got = {r.doc_id: r for r in rows}
    assert got[3].n_bytes == got[4].n_bytes == 0 and got[1].n_removed == 0
    assert got[6].n_removed == got[6].n_bytes == 150_000 and got[6].n_spans == 1 and got[6].kept_text == ""
    assert R.remove_repeats(none).count() == 0


def test_long_copies_go_whole(spark):
    text = " ".join(str(i) for i in range(300))
    df = spark.createDataFrame([(1, text), (2, text), (2, text), (3, text[:399])], "doc_id long, text string")
    rows = sorted((r.doc_id, r.n_removed, r.n_spans) for r in R.remove_repeats(df).collect())
    assert rows == [(1, len(text), 1), (2, len(text), 1), (2, len(text), 1), (3, 0, 0)]


def test_merge_orders_by_shard_alike_with_and_without_a_sort(monkeypatch):
    rng = np.random.default_rng(4)
    data = rng.choice(np.frombuffer(b"ab", np.uint8), 3000)
    off = np.array([0, 700, 700, 1500, 1900, 3000])
    by_pass = R.repeated_places(data, off, 4, 2, 100)
    monkeypatch.setattr(R, "FEW_SHARDS", 0)
    by_sort = R.repeated_places(data, off, 4, 2, 100)
    assert all((a == b).all() for x, y in zip(by_pass, by_sort, strict=True) for a, b in zip(x, y, strict=True))
