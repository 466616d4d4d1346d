import random
import zlib

import numpy as np
from taxalign import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from taxalign.llm import pack


def reference(texts):
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    return [[*e.ids, 2] for e in t.encode_batch(texts, add_special_tokens=False)]


def check(rows, texts, capacity=1024):
    ids = dict(zip(texts, reference([t or "" for t in texts.values()]), strict=True))
    by_doc, by_seq = {}, {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_seq.setdefault(r.sequence_id, []).append(r)
    assert set(by_doc) == set(texts)
    for d, pieces in by_doc.items():
        pieces.sort(key=lambda r: r.piece)
        assert [p.piece for p in pieces] == list(range(len(pieces)))
        at = 0
        for k, p in enumerate(pieces):
            part = np.array(ids[d][at : at + p.length], "<u4")
            assert (p.start, p.ids_crc32) == (at, zlib.crc32(part.tobytes()))
            assert p.length == capacity if k else p.length <= capacity
            at += p.length
        assert at == len(ids[d])
    for own in by_seq.values():
        own.sort(key=lambda r: r.offset)
        assert [r.offset for r in own] == [sum(x.length for x in own[:k]) for k in range(len(own))]
        assert sum(r.length for r in own) <= capacity
    return len(by_seq), -(-sum(map(len, ids.values())) // capacity)


def test_packs_all_documents(docs, texts):
    used, bound = check(pack.pack(docs).collect(), texts)
    assert used <= bound + 2


def test_groups_lose_less_than_one_sequence_each(docs, texts):
    used, bound = check(pack.pack(docs, group=40).collect(), texts)
    assert used <= bound + 12


def test_odd_rows(odd, none):
    rows = pack.pack(odd).collect()
    assert sum(r.doc_id == 8 for r in rows) == 2 and {r.length for r in rows if r.doc_id in (3, 4)} == {1}
    assert sum(r.length for r in rows if r.doc_id == 6) == len(reference(["word " * 30_000])[0])
    assert pack.pack(none).count() == 0


def test_added_tokens_as_the_tokenizer_is_loaded(spark):
    texts = ["<|endoftext|>", "a <|endoftext|>b", "x<|endoftext|><|endoftext|> y\n", "<|endoftext| >", "plain", "  <|endoftext|>  "]
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = [[*e.ids, 2] for e in t.encode_batch(texts, add_special_tokens=False)]
    rows = pack.pieces(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    got = {r.doc_id: (r.length, r.ids_crc32) for r in rows}
    assert got == {d: (len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())) for d, ids in enumerate(want)}


def test_local_search_empties_bins():
    # best fit leaves three bins where two do
    lengths = [6, 5, 5, 4, 4, 3, 3]
    bins = pack.local_search([[0, 3], [1, 2], [4, 5], [6]], lengths, 15)
    assert len(bins) == 2 and sorted(i for b in bins for i in b) == list(range(7))


def test_local_search_has_no_limit_of_rounds_or_bins():
    lengths = [6, 5, 5, 4, 4, 3, 3] * 300
    first = [[k + i for i in b] for k in range(0, len(lengths), 7) for b in ([0, 3], [1, 2], [4, 5], [6])]
    # 1,200 bins, bound 600: a step per bin and no limit of 200 gets close
    bins = pack.local_search(first, lengths, 15)
    assert len(bins) <= 640 and sorted(i for b in bins for i in b) == list(range(len(lengths)))
    # the 70 emptiest bins can give nothing, the other two can
    lengths = [60] * 70 + [1] * 122
    first = [[i] for i in range(70)] + [list(range(70, 131)), list(range(131, 192))]
    assert len(pack.local_search(first, lengths, 100)) == 71


@pytest.mark.parametrize("seed", range(5))
def test_local_search_keeps_pieces_and_never_adds_bins(seed):
    rng = random.Random(seed)
    lengths = [rng.randint(1, 60) for _ in range(200)]
    first = pack.best_fit(lengths, 100)
    fill = lambda bins: sum(sum(lengths[i] for i in b) ** 2 for b in bins)
    before, count = fill(first), len(first)
    out = pack.local_search([list(b) for b in first], lengths, 100)
    assert sorted(i for b in out for i in b) == list(range(200))
    assert all(sum(lengths[i] for i in b) <= 100 for b in out) and len(out) <= count and fill(out) >= before
