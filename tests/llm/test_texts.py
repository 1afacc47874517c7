"""Language, quality, packing, codec and pipeline: against direct sums, the library and brute force; repeats, nulls, clashes, empties."""

import numpy as np
import pytest

import corpus_pipeline
from lazydoc.llm import language_id, near_dup, packing, piece_codec, quality_fm
from lazydoc.llm._vocab import public_path


def test_long_words_are_encoded_by_the_same_search():
    import sentencepiece

    path = public_path("piece_bpe_32k.model")
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    codec = piece_codec.piece_model(path)
    rng = np.random.default_rng(1)
    texts = ["".join(rng.choice(list("abcdetionsr"), 5000)), "x" * 3000, "https://" + "a/b?" * 900, "漢字仮名" * 700, "ab" * 2000 + " " + "é" * 900]
    for t in texts:
        assert codec.encode(t) == library.encode(t)


def test_borders_of_pieces_are_tested_without_merging_again(monkeypatch):
    codec = piece_codec.PieceModel(public_path("piece_bpe_32k.model"))
    rng = np.random.default_rng(3)
    pieces = sorted(codec.ids)
    pairs = [(pieces[i], pieces[j]) for i, j in rng.integers(0, len(pieces), (4000, 2))]
    expected = [codec.merged(a + b) == [a, b] for a, b in pairs]
    words = ["".join(rng.choice(["er", "on", "th", "e", "a", "ver", "x"], 5)) for _ in range(300)]
    whole = [codec.merged("▁" + w) for w in words]
    monkeypatch.setattr(piece_codec.PieceModel, "merged", None)
    assert [codec.compatible(a, b) for a, b in pairs] == expected
    assert [codec.backtracked("▁" + w) for w in words] == whole


@pytest.mark.parametrize("text, letter", [("²", False), ("½ ①", False), ("Ⅷ", False), ("123 _", False), ("é", True), ("字", True), ("ª", True)])
def test_what_is_a_letter(text, letter):
    assert bool(language_id._LETTER.search(text)) == letter


def _labelled(spark):
    rng = np.random.default_rng(2)
    words = {"en": "the of and house water where", "xx": "zu qo ri wexa plomi drun"}
    rows = []
    for i in range(160):
        lang = "en" if i % 2 else "xx"
        rows.append((i, " ".join(str(w) for w in rng.choice(words[lang].split(), 20)), lang, "s", 100, "clash"))
    rows += [(200, None, None, "s", 0, "c"), (201, "", "en", "s", 0, "c"), (202, "²²", None, "s", 2, "c"), (5, rows[5][1], "en", "s", 1, "c")]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score string")


def test_language_of_repeats_nulls_and_clashing_columns(spark):
    docs = _labelled(spark)
    model = language_id.train(docs)
    got = language_id.identify(docs, model).collect()
    assert len(got) == docs.count()
    by_id = {r["doc_id"]: r for r in got}
    assert all(by_id[i]["lang_pred"] == ("en" if i % 2 else "xx") for i in range(160)) and all(0 <= r["score"] <= 1 for r in got)
    assert by_id[200]["lang_pred"] == by_id[201]["lang_pred"] == by_id[202]["lang_pred"] == "und"
    assert language_id.identify(docs.limit(0), model).count() == 0


def test_kernel_is_the_set_intersection():
    a, b = (language_id.presence(t) for t in ("where is the house", "the water is here"))
    assert int(a.astype(int) @ b.astype(int)) == int(np.logical_and(a, b).sum()) > 0


def test_quality_of_repeats_and_nulls(spark):
    docs = _labelled(spark)
    labels = spark.createDataFrame([(i, int(i % 2), 0) for i in range(160)], "doc_id long, quality int, toxic int")
    model = quality_fm.train(docs, labels)
    got = quality_fm.score(docs, model).collect()
    assert len(got) == docs.count() and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5) for r in got)
    told = {r["doc_id"]: r["predicted"] for r in got}
    assert sum(told[i] == i % 2 for i in range(160)) >= 150
    assert quality_fm.score(docs.limit(0), model).count() == 0


def test_machine_is_the_explicit_double_sum():
    rng = np.random.default_rng(5)
    n = quality_fm.WIDTH
    model = quality_fm.Machine(0.3, rng.standard_normal(n).astype(np.float32), (0.1 * rng.standard_normal((n, 4))).astype(np.float32), np.zeros(quality_fm.STATS), np.ones(quality_fm.STATS))
    x = np.zeros((3, n), np.float32)
    for row in x:
        row[rng.choice(n, 12, replace=False)] = rng.standard_normal(12)
    for row, got in zip(model.scaled(x), model.scores(x), strict=True):
        some = np.flatnonzero(row)
        raw = model.bias + sum(row[i] * model.linear[i] for i in some) + sum(row[i] * row[j] * float(model.factors[i] @ model.factors[j]) for i in some for j in some if i < j)
        assert got == pytest.approx(1 / (1 + np.exp(-raw)), abs=1e-4)


def test_packing_of_repeats_and_sentences(spark):
    docs = spark.createDataFrame([(i % 5, "One. Two! " * (i * 3), "n") for i in range(12)] + [(None, "x.", "n"), (9, None, "n")], "doc_id long, text string, start string")
    got = packing.pack(docs, public_path("byte_bpe_50k.json")).collect()
    places = {}
    for r in got:
        places.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for rows in places.values():
        at = 0
        for offset, length in sorted(rows):
            assert offset == at and length > 0
            at += length
        assert at <= 2048
    assert packing.pack(docs.limit(0), public_path("byte_bpe_50k.json")).count() == 0


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    rng = np.random.default_rng(3)
    rows, labels = [], []
    for i in range(240):
        good = i % 3 != 0
        text = " ".join(str(w) for w in rng.choice(("the river runs under an old bridge while people walk home".split() if good else "click buy now free $$$ win cash offer !!! deal".split()), 40))
        rows.append((i, text, "en", "web", len(text)))
        labels.append((i, int(good), 0))
    rows += [(1000 + i, rows[i][1], "en", "web", 1) for i in range(1, 30)]  # copies
    rows += [(2000, "²²² ...", "en", "web", 7), (2001, None, None, None, None), (2002, "", "en", "web", 0)]
    folder = tmp_path_factory.mktemp("sf")
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(folder / "documents.parquet"))
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(str(folder / "labels.parquet"))
    return str(folder), rows, dict((i, q) for i, q, _ in labels)


def test_pipeline_stage_by_stage(spark, corpus):
    folder, rows, good = corpus
    docs = spark.read.parquet(folder + "/documents.parquet")
    columns = docs.columns
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language", "quality", "near_duplicates", "packing"]
    kept = corpus_pipeline.language(spark, docs, folder)
    ids = {r["doc_id"] for r in kept.collect()}
    assert kept.columns == columns and {2000, 2001, 2002}.isdisjoint(ids) and len(ids) >= 0.95 * 269
    better = corpus_pipeline.quality(spark, kept, folder)
    ids = {r["doc_id"] for r in better.collect()}
    assert better.columns == columns and sum(good[i] for i in ids if i < 240) >= 150 and sum(not good[i] for i in ids if i < 240) <= 4
    single = corpus_pipeline.near_duplicates(spark, better, folder)
    texts = {}
    for r in better.collect():
        texts.setdefault(r["text"], []).append(r["doc_id"])
    left = {r["doc_id"] for r in single.collect()}
    assert single.columns == columns and left == {min(v) for v in texts.values()}
    packed = corpus_pipeline.pack(spark, single, folder)
    assert {r["doc_id"] for r in packed.collect()} == left
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, folder).collect()} == left


def test_pipeline_of_nothing(spark, corpus, tmp_path):
    folder, _, _ = corpus
    for name in ("documents", "labels"):
        spark.read.parquet(f"{folder}/{name}.parquet").limit(0).write.parquet(str(tmp_path / f"{name}.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_near_duplicates_of_the_pipeline_take_five_words():
    import inspect

    given = inspect.signature(near_dup.near_duplicates).parameters
    assert given["words"].default == 5 and given["percent"].default == 80
