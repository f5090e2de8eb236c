"""Every operator and pipeline stage on nulls, empty and very long texts, repeated rows, clashing columns and an empty table."""

import pytest

import corpus_pipeline
from formharvest.llm import fingerprints, jaccard_join, langid, line_dedup, media, nbest_pieces, packing, quality_knn, secret_scan, toxicity

SAMPLE = [("good plain words in a row", 1), ("### bad *** words", 0), ("more plain words here", 1), ("%%% $$$ &&&", 0)]

PER_ROW = {
    "nbest": lambda d: nbest_pieces.summary(d),
    "encode": lambda d: nbest_pieces.encode(d),
    "langid": lambda d: langid.predict(d, langid.fit(d)),
    "secrets": lambda d: secret_scan.find_secrets(d),
    "fingerprints": lambda d: fingerprints.fingerprint_versions(d),
    "media": lambda d: media.features(media.store_texts(d)),
    "toxicity": lambda d: toxicity.predict(d, toxicity.fit([(t, 1 - y) for t, y in SAMPLE])),
    "jaccard": lambda d: jaccard_join.near_duplicates(d),
    "quality": lambda d: quality_knn.predict(d, quality_knn.fit(SAMPLE)),
}


@pytest.mark.parametrize("name", PER_ROW)
def test_one_row_each(edge, nothing, name):
    ids = lambda df: sorted(str(r["doc_id"]) for r in df.select("doc_id").collect())
    assert ids(PER_ROW[name](edge)) == ids(edge)
    assert PER_ROW[name](nothing).count() == 0


def test_others(edge, nothing):
    for f in (packing.tokenize_and_pack, line_dedup.find):
        assert f(nothing).count() == 0
    assert packing.tokenize_and_pack(edge).select("doc_id").distinct().count() == edge.select("doc_id").distinct().count()
    assert line_dedup.find(edge, 5).select("doc_id").distinct().collect()[0][0] == 2


@pytest.mark.parametrize("name,stage", corpus_pipeline.STAGES[:-1], ids=[n for n, _ in corpus_pipeline.STAGES[:-1]])
def test_stages_keep_the_columns(spark, edge, nothing, name, stage):
    out = stage(spark, edge, "")
    assert out.columns == edge.columns and out.dtypes == edge.dtypes
    rows = out.collect()
    assert all(r["source"] == "s" and r["score"] == 0.5 for r in rows)
    assert stage(spark, nothing, "").count() == 0
    kept = sorted(str(r["doc_id"]) for r in rows)
    if name == "language_id":
        assert kept == sorted(map(str, [1, 2, 7, 7, 8, 9, 10, None]))
    elif name == "ngram_jaccard_join":
        assert kept == sorted(map(str, [1, 3, 4, 5, 6, 7, 8, 9, 10, None]))
    else:
        assert len(kept) == edge.count()


def test_untrained_models(edge):
    assert {r["lang_pred"] for r in langid.predict(edge, ([], langid.np.zeros((0, langid.DIM)))).collect()} == {"und"}
    assert {r["score"] for r in quality_knn.predict(edge, quality_knn.fit([])).collect()} == {0.5}
    assert max(r["expected_severity"] for r in toxicity.predict(edge, toxicity.fit([])).collect()) < 1e-6
    assert min(r["score"] for r in toxicity.predict(edge, toxicity.fit([("a b", 1)])).collect()) > 0.99
