"""The pipeline, stage by stage, against the operators' own brute-force versions."""

import hashlib

import pytest

import corpus_pipeline as P
from cliquespark.llm import bpe, line_dedup, quality

from test_operators import dedup_by_hand, joined_by_hand, ngram_join_words


@pytest.fixture(scope="module")
def stages(spark, sf, tmp_path_factory):
    out, root = [], tmp_path_factory.mktemp("stages")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for k, (_, stage) in enumerate(P.STAGES):
        out.append(docs)
        stage(spark, docs, sf).write.parquet(str(root / str(k)))
        docs = spark.read.parquet(str(root / str(k)))
    return [*out, docs]


def rows(df):
    return sorted((tuple(r[c] for c in P.COLUMNS) for r in df.select(*P.COLUMNS).collect()), key=repr)


def test_columns(stages):
    for df in stages[1:-1]:
        assert df.columns == list(P.COLUMNS)
    assert stages[-1].columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]


def test_quality_stage_keeps_clean_rows_untouched(spark, sf, stages):
    before, after = set(rows(stages[0])), rows(stages[1])
    assert set(after) <= before
    label = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    kept = {r[0] for r in after}
    good = [d for d, q in label.items() if q == 1]
    assert sum(d in kept for d in good) >= 0.95 * len(good)


def test_line_stage(stages):
    own = [(r.doc_id, r.text) for r in stages[1].collect()]
    left = dedup_by_hand(own)
    had = lambda t: any(x.strip(line_dedup.BLANK) for x in (t or "").split("\n"))
    want = {d: t for (d, before), t in zip(own, left) if had(t) or not had(before)}
    assert {r.doc_id: r.text for r in stages[2].collect()} == want and len(want) < len(own)
    assert dedup_by_hand([(1, "the same line of text here\nother"), (2, "the same line of text hero")]) == ["the same line of text here\nother", ""]


def test_near_stage(stages):
    own = [(r.doc_id, r.text) for r in stages[2].collect()]
    want = {d for d, (_, c) in joined_by_hand(own, 5, 80).items() if d == c}
    assert {r.doc_id for r in stages[3].collect()} == want


def test_near_stage_keeps_one_row_of_each_class(spark, sf):
    a, b, c = (" ".join(f"{x}{k}" for k in range(40)) for x in "abc")
    rows = [(2, a), (2, b), (3, b + " more"), (1, a), (4, c), (4, c), (None, c + " x"), (None, "z " + a), (None, "only one here"), (None, ""), (None, ""), (9, None), (None, "null twin of nothing else"), (None, "null twin of nothing else")]
    df = spark.createDataFrame([(d, t, "en", None, None) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = sorted(((r.doc_id, r.text) for r in P.drop_near_copies(spark, df, sf).collect()), key=repr)
    want = [(1, a), (2, b), (4, c), (None, "only one here"), (None, ""), (None, ""), (9, None), (None, "null twin of nothing else")]
    assert got == sorted(want, key=repr)


def test_mix_stage_is_in_shards(spark, sf, stages):
    df = P.mix_sources(spark, stages[3], sf)
    assert df.rdd.getNumPartitions() == P.SHARDS


def test_mix_stage(stages):
    size = lambda df: sum(len(ngram_join_words(r.text)) for r in df.collect())
    before, after = size(stages[3]), size(stages[4])
    assert after == pytest.approx(1.5 * before, rel=0.02)


def test_encode_stage(stages):
    ranks, pattern = bpe.public_vocabulary()
    codec = bpe.Codec(ranks, pattern)
    want = sorted((r.doc_id, hashlib.sha256(codec.encode(r.text)).hexdigest()) for r in stages[4].collect())
    assert sorted((r.doc_id, r.ids_sha256) for r in stages[5].collect()) == want


def test_edge_rows(spark, sf):
    ddl = "doc_id long, text string, lang string, source string, n_chars long"
    odd = spark.createDataFrame([(1, None, None, None, None), (None, "x y", None, "s", 3), (2, "", "en", "s", 0), (2, "", "en", "s", 0), (3, "word " * 5000, "en", None, 25000)], ddl)
    for df in (odd, odd.limit(0)):
        for _, stage in P.STAGES:
            df = stage(spark, df, sf)
        assert df.count() >= 0
    assert quality.KEEP_FROM == 0.3
