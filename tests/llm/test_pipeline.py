import re

from tests.llm.brute import base_spans, jaccard_classes, quality_stats
from tests.llm.test_quality import line_rule

import corpus_pipeline as P
from taxalign.llm import pii, quality
from taxalign.session import stage


def words_of(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))


def word_windows(text):
    own = words_of(text)
    wide = min(10, len(own))
    return {tuple(own[i : i + wide]) for i in range(len(own) - wide + 1)} if wide else set()


def held(text, windows):
    own = words_of(text)
    return any(tuple(own[i : i + n]) in windows for n in {len(w) for w in windows} for i in range(len(own) - n + 1))


def test_stages_against_plain_python(spark, sf, docs):
    assert [n for n, _ in P.STAGES] == ["quality_rules", "near_duplicates", "decontamination", "personal_data", "packing"]
    rows = docs
    kept = []
    for name, f in P.STAGES[:-1]:
        rows = stage(f(spark, rows, sf), name)
        assert rows.columns == docs.columns
        kept.append({r.doc_id: r.text for r in rows.select("doc_id", "text").collect()})
    given = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    stats = {d: quality_stats(t) for d, t in given.items()}
    rules = line_rule([(r.doc_id, r.text, r.source) for r in docs.collect()], quality.LINE_DOCS, quality.LINE_SHARE)
    enough = lambda d: stats[d][0] - rules[d][0] >= 5 and 4 * (stats[d][0] - rules[d][0]) >= stats[d][0]
    assert set(kept[0]) == {d for d, s in stats.items() if s[0] >= 20 and 100 * s[4] <= 30 * s[0] and enough(d)}
    classes = jaccard_classes(kept[0])
    assert set(kept[1]) == {c for c, _ in classes.values()}
    items = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    windows = {w for item in items for w in word_windows(item)}
    assert set(kept[2]) == {d for d in kept[1] if not held(kept[1][d], windows)} and set(kept[3]) == set(kept[2])
    spans = {r.doc_id: r.spans for r in pii.detect(spark.createDataFrame(list(kept[2].items()), "doc_id long, text string")).collect()}
    for d, text in kept[2].items():
        out, at = [], 0
        for s, e, k in sorted((x.s, x.e, x.kind) for x in spans[d]):
            if s >= at:
                out += [text[at:s], f"<{pii.KINDS[k]}>"]
            at = max(at, e)
        assert kept[3][d] == "".join([*out, text[at:]])
    assert all(not base_spans(t) for t in kept[3].values())
    packed = P.run(spark, sf).collect()
    assert {r.doc_id for r in packed} == set(kept[3])


def test_odd_rows(spark, sf, odd, none):
    for df in (odd, none):
        rows = df
        for name, f in P.STAGES:
            rows = stage(f(spark, rows, sf), name)
        # rows 1 and 2 alone have words enough; they are copies, so the first is packed
        assert {r.doc_id for r in rows.collect()} == ({1} if df is odd else set())
