import re
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from taxalign.llm import quality
from tests.llm.brute import quality_stats


def line_rule(rows, line_docs, share):
    """row -> (removed words, text left), from all rows (doc_id, text, source), by plain counting."""
    words = lambda x: re.findall(r"[^\x20\x09-\x0D]+", x)
    norm = lambda x: " ".join(re.sub("[A-Z]", lambda m: m.group().lower(), w) for w in words(x))
    texts, held = defaultdict(set), Counter()
    for _, text, host in rows:
        if text not in texts[host or ""]:
            texts[host or ""].add(text)
            held.update((host or "", n) for n in {norm(x) for x in (text or "").split("\n")} if n)
    bad = {k for k, n in held.items() if n >= line_docs and n > share * len(texts[k[0]])}
    out = {}
    for doc, text, host in rows:
        lines = (text or "").split("\n")
        gone = [(host or "", norm(x)) in bad for x in lines]
        out[doc] = (sum(len(words(x)) for x, g in zip(lines, gone, strict=True) if g), [x for x, g in zip(lines, gone, strict=True) if not g])
    return out


@pytest.mark.parametrize("line_docs,share", [(20, 0.05), (2, 0.0), (3, 0.1)])
def test_whole_result_equals_brute_force(spark, docs, line_docs, share):
    rows = [(r.doc_id, r.text, r.source) for r in docs.select("doc_id", "text", "source").collect()]
    want = line_rule(rows, line_docs, share)
    text_of = {d: t for d, t, _ in rows}
    kept = {}
    for r in quality.evaluate(docs, line_docs=line_docs, share=share).collect():
        removed, left = want[r.doc_id]
        stats = quality_stats(text_of[r.doc_id])
        failed = stats[0] < 20 or 100 * stats[4] > 30 * stats[0]
        verdict = not failed and stats[0] - removed >= 5 and 4 * (stats[0] - removed) >= stats[0]
        assert (r.removed_words, r.base_failed, r.kept) == (removed, failed, verdict)
        if verdict:
            kept[r.doc_id] = left
    cleaned = {r.doc_id: r.text for r in quality.clean(docs, line_docs=line_docs, share=share).collect()}
    assert set(cleaned) == set(kept)
    solid = lambda lines: [x for x in lines if x.strip()]
    assert all(solid(cleaned[d].split("\n")) == solid(kept[d]) for d in kept)


def test_lines_that_a_plain_polynomial_confuses(spark):
    parity = "".join("ab"[bin(i).count("1") % 2] for i in range(1024))
    other = parity.translate(str.maketrans("ab", "ba"))
    df = spark.createDataFrame([(1, f"{parity}\n{other}", "h"), (2, f"{parity}\n{parity}", "h")], "doc_id long, text string, source string")
    assert {r.doc_id: r.n_dup_lines for r in quality.digest(df).collect()} == {1: 0, 2: 1}


def test_equal_hashes_of_unlike_lines_are_told_apart(monkeypatch):
    monkeypatch.setattr(quality, "ranges", lambda sums, a, b: np.zeros(len(a), np.uint64))
    data = np.frombuffer(b"aa\nbb\naa\ncc", np.uint8)
    lines = quality.Lines(data, np.array([0, len(data)]), np.zeros(1, np.int64))
    assert quality._again(data, lines).tolist() == [False, False, True, False]


def test_statistics_equal_brute_force(docs, texts):
    for r in quality.digest(docs).collect():
        want = quality_stats(texts[r.doc_id])
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (want[0] < 20 or 100 * want[4] > 30 * want[0])
        assert r.kept is False or not r.base_failed


FOOTER = "all rights reserved by the owner of this site since the year it began to be read"


def corpus(spark):
    body = lambda i: " ".join(f"w{i}_{k}" for k in range(30))
    rows = [(i, f"{body(i)}\n{FOOTER.upper() if i % 2 else FOOTER}", "en", "h", 0) for i in range(60)]
    rows += [(100 + i, f"only few words {i}\n{FOOTER}", "en", "h", 0) for i in range(5)]
    rows += [(200 + i, body(999) + "\n" + body(998), "en", "h", 0) for i in range(50)]  # copies are no boilerplate
    rows += [(300 + i, f"{body(2000 + i)}\n{FOOTER}", "en", "other", 0) for i in range(5)]  # rare in its host
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")


def test_frequent_lines(spark):
    got = {r.doc_id: r for r in quality.evaluate(corpus(spark)).collect()}
    assert got[0].removed_words == got[1].removed_words == 17 and got[0].kept and got[1].kept
    assert not got[100].kept and not got[100].base_failed and got[100].removed_words == 17
    assert got[200].kept and got[200].removed_words == 0 and got[300].removed_words == 0


def test_lines_shared_together_count_per_document(spark):
    """Two frequent lines longer than all others of their documents hide neither each other nor a shorter one."""
    first, second, third = (" ".join(f"{c}{k}" for k in range(n)) for c, n in (("f", 20), ("g", 18), ("h", 5)))
    rows = [(i, "\n".join([" ".join(f"w{i}_{k}" for k in range(10)), first, second, third]), "h") for i in range(40)]
    rows += [(100 + i, "\n".join(" ".join(f"c{n}_{k}" for k in range(15)) for n in range(2)), "h") for i in range(40)]
    got = {r.doc_id: r for r in quality.evaluate(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert all(got[i].removed_words == 43 and not got[i].kept for i in range(40))
    assert all(got[100 + i].removed_words == 0 and got[100 + i].kept for i in range(40))


@pytest.mark.parametrize("sent", [2_000_000, 0])
def test_cleaning(spark, monkeypatch, sent):
    """Both ways, with keys sent and with keys joined, give the same texts."""
    monkeypatch.setattr(quality, "MAX_SENT", sent)
    df = corpus(spark)
    df = df.withColumns({"own_key": F.lit(1), "cut_lines": F.lit("x"), "line": F.lit(2)})  # names used inside
    out = quality.clean(df)
    assert out.columns == df.columns
    got = {r.doc_id: r.text for r in out.collect()}
    assert FOOTER not in got[0] and got[0].startswith("w0_0 ") and 100 not in got and len(got) == 115
    assert FOOTER in got[300] and got[200] == got[249]


def test_odd_rows(odd, none):
    got = {r.doc_id: r for r in quality.digest(odd).collect()}
    assert len(quality.digest(odd).collect()) == odd.count()
    assert got[3].n_words == got[4].n_words == got[5].n_words == 0 and got[3].base_failed
    assert got[6].n_words == 30_000 and got[6].n_repeat_words == 30_000 and not got[6].kept
    assert sorted(r.doc_id for r in quality.clean(odd).collect()) == [1, 2]
    assert quality.clean(odd).columns == odd.columns
    assert quality.digest(none).count() == 0 and quality.clean(none).count() == 0
