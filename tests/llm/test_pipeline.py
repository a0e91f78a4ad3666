import hashlib

import pytest

import corpus_pipeline
from provtrail.llm import language, near_dup, queries
from provtrail.llm.license_scan import _words

from .test_corpus import ODD, components_by_hand, frame, lines_by_hand, prose


def by_hand(rows, model, bench):
    """The pipeline on rows (doc_id, text) with different doc_ids."""
    rows = [(i, t) for i, t in rows if model.predict([t])[0][0] in corpus_pipeline.LANGUAGES and model.predict([t])[1][0] >= corpus_pipeline.LEAST_SCORE]
    rows = [(k[0], k[3]) for k in lines_by_hand(rows)]
    part = components_by_hand(rows, 0.8)
    rows = [(i, t) for i, t in rows if part[i][1] == i]
    items = [near_dup.shingle_set(" ".join(_words(t))) for t in bench]
    rows = [(i, t) for i, t in rows if not any(len(s & near_dup.shingle_set(" ".join(_words(t)))) >= 0.8 * len(s) for s in items)]
    return rows


def test_pipeline(spark, tmp_path):
    from tokenizers import Tokenizer

    quote = prose(30, 77)
    line = "Here stands a long line that five documents have in common."
    rows = [(i, prose(60, i) + (f"\n{line}" if i < 6 else "")) for i in range(12)]
    rows += [(20, prose(60, 3)), (21, "12 34 !!"), (22, None), (23, prose(40, 88) + " " + quote), (24, prose(60, 3) + " extra")]
    frame(spark, rows).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, quote), (2, None)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    model = language.fit(frame(spark, rows))
    want = by_hand(rows, model, [quote])
    library = Tokenizer.from_file(queries.vocabulary_path())
    ids = {i: library.encode(t, add_special_tokens=False).ids for i, t in want}
    assert {r.doc_id: r.ids for r in got} == ids
    assert all(r.decoded_sha256 == hashlib.sha256(library.decode(r.ids, skip_special_tokens=False).encode()).hexdigest() for r in got)
    assert 23 not in ids and 21 not in ids and 22 not in ids and 20 not in ids and 24 not in ids and 11 in ids


def test_stages_keep_columns_and_odd_rows(spark, tmp_path):
    docs = frame(spark, ODD)
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, str(tmp_path))
        assert docs.columns == frame(spark, []).columns, name
        docs = docs.cache()
    assert None in [r.doc_id for r in docs.collect()]
    empty = frame(spark, [])
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, str(tmp_path)).isEmpty()


EN, DE = "the cat sat on the mat with a hat", "der hund lief in den wald und bellte"


def language_rows(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")


def test_language_stage_rejects_other_languages(spark, monkeypatch):
    monkeypatch.setattr(corpus_pipeline, "LANGUAGES", ("en", "fr"))
    rows = [(i, EN, "en", "s", 1) for i in range(5)] + [(10 + i, DE, "de", "s", 1) for i in range(5)]
    rows += [(20, EN, None, "s", 1), (21, DE, None, "s", 1), (22, "12 !!", "en", "s", 1), (23, None, "en", "s", 1), (24, DE, "en", "s", 1)]
    got = {r.doc_id: r.lang for r in corpus_pipeline.known_language(spark, language_rows(spark, rows), "").collect()}
    assert got == {**dict.fromkeys(range(5), "en"), 20: "en"}
    monkeypatch.setattr(corpus_pipeline, "LEAST_SCORE", 1.1)
    assert corpus_pipeline.known_language(spark, language_rows(spark, rows), "").isEmpty()
    monkeypatch.setattr(corpus_pipeline, "LANGUAGES", ("xx",))
    with pytest.raises(ValueError):
        corpus_pipeline.known_language(spark, language_rows(spark, rows), "")


def test_language_stage_without_labels(spark):
    rows = [(1, EN, None, "s", 1), (2, DE, None, "s", 1), (3, "12 !!", None, "s", 1), (4, None, None, "s", 1), (5, "漢", None, "s", 1)]
    docs = language_rows(spark, rows)
    kept = corpus_pipeline.known_language(spark, docs, "")
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {1, 2, 5}
