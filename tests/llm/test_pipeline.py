"""The pipeline's stages on odd rows and against brute force."""

import brute
import corpus_pipeline
from splitjoin import _tokenizer_assets

from splitjoin.llm import queries
from splitjoin.llm.common import written


def test_stages(spark, odd):
    docs, kept = odd, []
    for _, stage in corpus_pipeline.STAGES:
        out = written(stage(spark, docs, ""), "test-stage")
        kept.append((docs, out))
        docs = out
    assert all(b.columns == a.columns for a, b in kept[:-1])
    assert kept[-1][1].columns[:-1] == odd.columns
    rows = [[(r.doc_id, r.text) for r in df.collect()] for df in [kept[0][1], kept[1][1]]]
    label = {d: c for d, _, c in brute.jaccard([r for r in dict(rows[0]).items() if r[0] is not None], 5, 80)}
    assert {d for d, _ in rows[1] if d is not None} == {d for d, c in label.items() if d == c}
    words = {r.doc_id: r.text for r in kept[2][1].collect() if r.doc_id}
    for d, n, gone, _ in brute.substring_dedup(rows[1]):
        if d is not None:
            assert (gone == n > 0 and d not in words) or len(brute.words(words[d])) == n - gone


def test_empty_table(spark, empty):
    docs = empty
    for _, stage in corpus_pipeline.STAGES:
        docs = written(stage(spark, docs, ""), "test-stage")
    assert docs.count() == 0


def test_every_operator_is_registered():
    assert sorted(int(k[2:].split("_")[0]) for k in queries.queries()) == list(range(1, 11))
    assert _tokenizer_assets.path(corpus_pipeline.PIECES)


def test_a_memo_that_refers_to_itself_goes_at_once():
    import gc
    import weakref

    from splitjoin.llm import common, sentencepieces

    codec = sentencepieces.codec(_tokenizer_assets.path(corpus_pipeline.PIECES))
    codec.encode("some words of a text")
    ref = weakref.ref(codec)
    del codec
    gc.disable()
    try:
        common.held("labeller", b"", list)
        assert ref() is None
    finally:
        gc.enable()
        common.let_go()


def test_texts_go_to_workers_once(odd):
    from splitjoin.llm import language_id, sentencepieces

    for out in (language_id.label_languages(odd, None, odd.columns, "_"), sentencepieces.encode_texts(odd, _tokenizer_assets.path(corpus_pipeline.PIECES), odd.columns)):
        assert out._jdf.queryExecution().analyzed().children().head().output().size() == len(odd.columns)
        assert sorted(map(str, (r.text for r in out.collect()))) == sorted(map(str, (r.text for r in odd.collect())))
    lang = language_id.label_languages(odd.select("lang", "text", "doc_id"), None, ["doc_id", "lang"])
    assert lang.columns == ["doc_id", "lang", "lang_pred", "score"]
