import pytest

from triplegrid.llm import common, decontamination, quality_classifier, token_shards

DOCS = [(k, "Plain words that go on for a while, number %d of many." % k if k % 3 else "## | %d %d ##" % (k, k) * 5) for k in range(40)] + [(40, None), (41, "")]


@pytest.fixture
def docs(spark):
    return spark.createDataFrame(DOCS, "doc_id bigint, text string").repartition(2)


def sent(df) -> list[str]:
    """The names of the columns that Arrow carries to Python."""
    node = df._jdf.queryExecution().analyzed()
    while "MapInArrow" not in node.nodeName():
        node = node.children().apply(0)
    return list(node.children().apply(0).schema().fieldNames())


def test_a_carried_text_is_sent_once_and_read_all_the_same(spark, docs):
    model = quality_classifier.Gam(0.0)
    x = quality_classifier.features(common.pa.array([t for _, t in DOCS]))
    model.cuts = [quality_classifier.quantiles(x[:, j], 8) for j in range(x.shape[1])]
    model.tables = [quality_classifier.np.linspace(-1, 1, len(c) + 1) for c in model.cuts]
    whole, short = quality_classifier.scored(docs, model), quality_classifier.scored(docs, model, carry=("doc_id",))
    assert sent(whole) == ["_doc"] and sent(short) == ["_doc", "text"]
    got = {r._doc.doc_id: (r._doc.text, r.score) for r in whole.collect()}
    assert got == {r._doc.doc_id: (dict(DOCS)[r._doc.doc_id], r.score) for r in short.collect()} and len({s for _, s in got.values()}) > 1
    items = spark.createDataFrame([("i", " ".join(DOCS[1][1].split()))], "item_id string, text string")
    kept, left = decontamination.hits(docs, items, keep_text=True), decontamination.hits(docs, items)
    assert sent(kept) == ["key"] and sent(left) == ["key", "text"]
    assert sorted((r.key.doc_id, r.n_words, str(r.spans), r["items"]) for r in kept.collect()) == sorted((r.key.doc_id, r.n_words, str(r.spans), r["items"]) for r in left.collect())
    assert {r.key.doc_id: r.key.text for r in kept.collect()} == dict(DOCS)


def test_training_gives_memory_back_too(spark, docs, monkeypatch):
    seen = []
    monkeypatch.setattr(quality_classifier, "trimmed", lambda run, *kind: seen.append(run) or run)
    labels = spark.createDataFrame([(k, int(k % 3 > 0)) for k in range(40)], "doc_id bigint, quality int")
    quality_classifier.train(docs, labels, ~quality_classifier.held_out())
    assert seen == [quality_classifier._numbers]


def test_an_encoder_that_remembers_less_gives_the_same_ids():
    from triplegrid._tokenizer_assets import path

    large, small = (token_shards.Encoder(path(token_shards.TOKENIZER), n) for n in (1000, 1))
    for _, text in DOCS[:6]:
        data = common.pa.array([text])
        a, b = (e.encode(*token_shards.raw(data)) for e in (large, small))
        assert a[0].tolist() == b[0].tolist() and a[1].tolist() == b[1].tolist()
    assert len(small.new.known) < len(large.new.known)
