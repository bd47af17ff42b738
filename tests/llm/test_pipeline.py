"""The pipeline's stages, one by one, against what each one promises."""

import re
from collections import Counter

import corpus_pipeline
import pytest
from seqlattice.llm import langid, mixing, near_copies, secret_scan, wfst
from seqlattice.llm.queries import tokenizer


def one_of_each(rows):
    """Smallest ids of the groups linked by pairs with five-word Jaccard of 0.8 or more."""
    cut = [near_copies.shingles(t) for _, t in rows]
    root = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if root[i] != root[j] and near_copies.jaccard(cut[i], cut[j]) >= 0.8:
                root = [root[i] if r == root[j] else r for r in root]
    return {min(rows[i][0] for i in range(len(rows)) if root[i] == r) for r in set(root)}


def odd_rows(spark):
    long = " ".join(f"w{i % 89}" for i in range(20_000))
    rows = [(None, None, None, None), (1, "", "en", "a"), (2, " \t\n", "en", None), (3, long, "en", "a"), (3, long, "en", "a"), (4, long + " end", None, "a"), (5, "password = hunter2hunter2x and more words here", "en", "b"), (None, "one two three", "en", "b"), (6, "½ ② 123", "en", "c"), (7, "漢字 <|endoftext|> \x00 ▁", "fr", "(other)")]
    return spark.createDataFrame([(i, t, lang, s, len(t or ""), 1, "x") for i, t, lang, s in rows], "doc_id long, text string, lang string, source string, n_chars long, fp int, key string")


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES])
def test_stage_on_odd_rows(spark, sf, name):
    """Null, empty, long and repeated rows, and columns named like those used inside; then no rows."""
    stage, docs = dict(corpus_pipeline.STAGES)[name], odd_rows(spark)
    got = stage(spark, docs, sf).collect()
    if name == "language_id":  # with letters, and learned from some labels
        assert {r.doc_id for r in got} <= {3, 4, 5, 7, None} and all(r.text and any(c.isalpha() for c in r.text) for r in got)
    if name == "simhash_near_dedup":  # the two long texts are near copies; texts without words are one group
        assert sorted(((r.doc_id, r.text) for r in got), key=str) == sorted([(1, ""), *[(r.doc_id, r.text) for r in docs.collect() if r.text and (r.doc_id in (5, 6, 7) or r.text == "one two three")], (3, docs.where("doc_id = 3").first().text)], key=str)
    if name == "secret_scan":
        assert len(got) == 10 and [r.text for r in got if r.doc_id == 5] == ["[SECRET] and more words here"]
    if name == "mixing":
        assert {r.doc_id for r in got} <= {r.doc_id for r in docs.collect()}
    if name == "sentencepiece":
        assert len(got) == 10 and all(r.n_pieces > 0 or r.doc_id in (None, 1) for r in got)
    empty = stage(spark, docs.limit(0), sf)
    assert empty.count() == 0 and (name == "sentencepiece" or empty.columns == docs.columns)


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    stages = dict(corpus_pipeline.STAGES)

    kept = stages["language_id"](spark, docs, sf)
    good = {r.doc_id for r in langid.identify(docs).where("lang_pred <> 'und' and score >= 0.5").collect()}
    assert kept.columns == columns and {r.doc_id for r in kept.collect()} == good

    single = stages["simhash_near_dedup"](spark, kept, sf)
    assert single.columns == columns and {r.doc_id for r in single.collect()} == one_of_each([(r.doc_id, r.text) for r in kept.collect()])

    clean = stages["secret_scan"](spark, single, sf)
    before, after = {r.doc_id: r.text for r in single.collect()}, {r.doc_id: r for r in clean.collect()}
    spans = {r.doc_id: r.spans for r in secret_scan.scan_secrets(single).collect()}
    assert clean.columns == columns and set(after) == set(before)
    for i, t in before.items():
        assert (after[i].text == t) == (spans[i] == "") and not re.search("AKIA[A-Z0-9]{14,}", after[i].text)

    drawn = stages["mixing"](spark, clean, sf)
    want = {r.doc_id for r in mixing.sample_probabilities(clean).where("kept").collect()}
    assert drawn.columns == columns and {r.doc_id for r in drawn.collect()} == want

    last = stages["sentencepiece"](spark, drawn, sf).collect()
    direct = wfst.encode_documents(drawn, tokenizer("piece_bpe_32k.model")).collect()
    assert Counter(last) == Counter(direct) and all(r.round_trip for r in last)
    assert Counter(corpus_pipeline.run(spark, sf).collect()) == Counter(last)
