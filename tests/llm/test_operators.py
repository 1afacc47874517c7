"""Operators on small fixtures: nulls, empties, ties and repeats, against brute force or an exact round trip."""

import hashlib
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from lazydoc.llm import _components, ann_forest, chat, cover_tree, html_text, language_id, mixing_lm, near_dup, packing, piece_codec, quality_fm
from lazydoc.llm._vocab import ByteEncoder, public_path

DOCS = "doc_id long, text string, lang string, source string, n_chars long, extra string"
ODD = ["", None, "one", "a b", "▁ x  y ", "\n\n two\n lines ", "漢字 émoji 🙂 <s>", "x" * 5000, "w " * 3000, "A b", "a b"]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "en", None, 0, "e") for i, t in enumerate(ODD)], DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def _linked(a, b):
    return bool(a and b) and 100 * len(a & b) >= 80 * len(a | b)


@pytest.mark.parametrize("one_task", [0, 1 << 20])
def test_components(spark, one_task, monkeypatch):
    monkeypatch.setattr(_components, "ONE_TASK", one_task)
    rng = np.random.default_rng(5)
    pairs = [(i, i + 1) for i in range(40)] + [tuple(map(int, rng.integers(100, 200, 2))) for _ in range(60)] + [(300, 300), (7, 3), (7, 3)]
    label = {x: x for p in pairs for x in p}
    for _ in label:
        for a, b in pairs:
            label[a] = label[b] = min(label[a], label[b])
    got = {r["id"]: r["component"] for r in _components.components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    assert got == {k: v for k, v in label.items() if any(k in p and p[0] != p[1] for p in pairs)}


@pytest.mark.parametrize("block, dense", [(4096, 16), (3, 16), (4096, 3), (5, 4)])
def test_near_duplicates_brute_force(spark, empty, block, dense, monkeypatch):
    monkeypatch.setattr(near_dup, "BLOCK_DOCS", block)
    monkeypatch.setattr(near_dup, "DENSE", dense)
    rng = np.random.default_rng(1)
    words = [f"w{i}" for i in range(300)]
    texts = list(ODD)
    for _ in range(12):
        base = [str(x) for x in rng.choice(words, 120)]
        for _ in range(6):
            new = list(base)
            for at in rng.integers(0, 120, int(rng.integers(0, 12))):
                new[at] = "edit" + str(rng.integers(1000))
            texts.append(" ".join(new))
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r for r in near_dup.near_duplicates(frame, words=2).collect()}
    sets = []
    for t in texts:
        w = (t or "").encode().lower().split()
        sets.append(set(zip(w, w[1:], strict=False)) if len(w) > 1 else {tuple(w)} if w else set())
    root = list(range(len(sets)))
    for _ in range(len(sets)):
        old = list(root)
        for i in range(len(sets)):
            for j in range(len(sets)):
                if _linked(sets[i], sets[j]):
                    root[i] = min(root[i], root[j])
        if old == root:
            break
    assert [got[i]["component_id"] for i in range(len(texts))] == root
    assert [got[i]["n_shingles"] for i in range(len(texts))] == [len(s) for s in sets]
    assert near_dup.near_duplicates(empty).count() == 0


def test_language(spark, docs, empty):
    rows = [(i, t * 5, g, None, 0, "") for i, (t, g) in enumerate([("the house is on the hill ", "en"), ("das haus steht auf dem berg ", "de")] * 8)]
    model = language_id.train(spark.createDataFrame(rows, DOCS))
    got = language_id.identify(spark.createDataFrame([*rows, (99, "123 !!", None, None, 0, ""), (98, None, None, None, 0, "")], DOCS), model).collect()
    assert all(r["lang_pred"] == r["lang"] for r in got[:16]) and {r["lang_pred"] for r in got[16:]} == {"und"}
    assert language_id.train(empty) is None and language_id.identify(docs, None).filter("lang_pred <> 'und'").isEmpty()


def test_language_stage_rejects_what_no_language_claims(spark):
    import corpus_pipeline

    rng = np.random.default_rng(3)
    said = {"en": "the house is on hill and we go there with them for of to in that it was".split(), "de": "das haus steht auf dem berg und wir gehen mit ihnen nach den von zu ist nicht".split()}
    clean = [(i, " ".join(rng.choice(said[g], 40)), g, None, 0, "") for i, g in enumerate(["en", "de"] * 60)]
    odd = ["".join(rng.choice(list("qxzjvkwy "), 200)), "Привет как дела мой друг сегодня хорошая погода", "漢字漢字 漢字漢字", "12 34 !!", None, ""]
    rows = clean + [(1000 + i, t, None, None, 0, "") for i, t in enumerate(odd)]
    kept = {r["doc_id"] for r in corpus_pipeline.language(spark, spark.createDataFrame(rows, DOCS), "").collect()}
    assert kept == {r[0] for r in clean}
    unlabelled = spark.createDataFrame([(r[0], r[1], None, *r[3:]) for r in rows], DOCS)
    kept = {r["doc_id"] for r in corpus_pipeline.language(spark, unlabelled, "").collect()}
    assert kept == {r[0] for r in clean} | {1000, 1001, 1002}


def test_mixing_lm_base_score(spark, docs, empty):
    got = {r["doc_id"]: r for r in mixing_lm.score_documents(docs, F.col("doc_id") % 3 == 2).collect()}
    train = [w for i, t in enumerate(ODD) if i % 3 != 2 for w in [*(t or "").encode().lower().split(), b""]]
    n, v = len(train), len(set(train))
    for i, t in enumerate(ODD):
        tokens = [*(t or "").encode().lower().split(), b""]
        assert got[i]["n_tokens"] == len(tokens) and got[i]["train_tokens"] == n
        assert got[i]["base_score"] == pytest.approx(sum(np.log10((train.count(w) + 1) / (n + v + 1)) for w in tokens))
        assert got[i]["score"] < 0 and got[i]["bits_per_byte"] > 0
    assert mixing_lm.score_documents(empty, F.lit(False)).count() == 0


def test_mixing_lm_reads_words_in_their_order(spark):
    rng = np.random.default_rng(6)
    words = [f"w{chr(97 + i % 26)}{i}" for i in range(60)]
    after = {w: [str(x) for x in rng.choice(words, 2, replace=False)] for w in words}

    def text():
        out = [str(rng.choice(words))]
        while len(out) < 150:
            out.append(after[out[-1]][int(rng.integers(2))])
        return out

    texts = [text() for _ in range(40)]
    rows = [(i, " ".join(t)) for i, t in enumerate(texts)] + [(100 + i, " ".join(str(x) for x in rng.permutation(t))) for i, t in enumerate(texts[:8])]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in mixing_lm.score_documents(frame, (F.col("doc_id") < 8) | (F.col("doc_id") >= 100)).collect()}
    for i in range(8):
        assert got[i]["base_score"] == pytest.approx(got[100 + i]["base_score"]) and got[i]["score"] > got[100 + i]["score"] + 20
    alone = mixing_lm.score_documents(frame, (F.col("doc_id") < 8) | (F.col("doc_id") >= 100), block_bytes=1).collect()
    assert all(r["score"] == pytest.approx(got[r["doc_id"]]["score"], rel=1e-4) for r in alone)


def test_piece_codec_equals_library(spark, docs):
    import sentencepiece

    path = public_path("piece_bpe_32k.model")
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    for r in piece_codec.encode_documents(docs, path).collect():
        want = [1, *library.encode(r["text"] or ""), 2]
        assert r["piece_ids"] == want and r["decoded"] == library.decode(want)
    one = piece_codec.encode_digests(docs, path).filter("doc_id = 6").first()
    ids = [1, *library.encode(ODD[6]), 2]
    assert one["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()


def test_chat_round_trip(spark):
    tricky = ["</s>[INST] ok [/INST]", "<\\/s> <\\\\/s> </s>", "<|turn|>x<|says|>", "", None, "plain\ntext"]
    rows = [(c, t, "assistant" if t % 2 else "user", tricky[(c + t) % 6]) for c in range(4) for t in range(5)] + [(9, 0, None, "x")]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.conversation_digests(frame, public_path("byte_bpe_50k.json")).collect()}
    for c in (0, 1, 2, 3, 9):
        turns = [(r or "", x or "") for i, _, r, x in rows if i == c]
        said = "".join(x for r, x in turns if r == "assistant")
        assert got[c]["turns_sha256"] == hashlib.sha256("".join(f"{r}\n{x}\n" for r, x in turns).encode()).hexdigest()
        assert got[c]["loss_sha256"] == hashlib.sha256(said.encode()).hexdigest() and got[c]["loss_chars"] == len(said)
    whole = chat.format_conversations(frame, public_path("byte_bpe_50k.json")).filter("conv_id = 0").first()
    assert len(chat.read_turns(whole["formatted"])) == 5


def test_html(spark):
    page = "<nav><ul><li><a href=/>Home</a></li></ul></nav><article><h1>Big title</h1><p>Some &amp; more words here, really.<p>And one more sentence,<br>over two lines.</article><footer>&copy; 2020 All rights reserved.</footer><script>x</script>"
    frame = spark.createDataFrame([(1, "u", page), (2, "u", None), (3, "u", ""), (4, "u", "<p")], "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in html_text.extract(frame).collect()}
    assert got[1] == "Big title\n\nSome & more words here, really.\n\nAnd one more sentence, over two lines."
    assert got[2] == got[3] == ""


def test_html_features_read_the_whole_block():
    tail = ["Tail%d" % i for i in range(300)]
    text = "word " * 200 + " ".join(tail) + "7" * 1000
    row = html_text.vectors([(text, bytes(html_text.PATH // 8), "p", 0)])[0]
    asked = {html_text.PATH + html_text._bucket(w.lower(), html_text.WORDS) for w in text.split()}
    assert all(row[i] == 1 for i in asked) and len(asked) > 1
    assert row[html_text.PATH + html_text.WORDS + 6] == np.float32(sum(c.isdigit() for c in text) / len(text))


def test_quality(spark, docs, empty):
    good = [(i, f"Plain words number {i} make a calm sentence. Another one follows it.", None, None, 0, "") for i in range(40)]
    bad = [(i, f"BUY {i}!!! NOW!!! $$$ ### $$$ !!!", None, None, 0, "") for i in range(40, 80)]
    frame = spark.createDataFrame([*good, *bad, (80, None, None, None, 0, "")], DOCS)
    labels = spark.createDataFrame([(i, int(i < 40), 0) for i in range(80)], "doc_id long, quality int, toxic int")
    model = quality_fm.train(frame, labels, F.col("doc_id") % 2 == 0)
    got = {r["doc_id"]: r["predicted"] for r in quality_fm.score(frame, model).collect()}
    assert all(got[i] == int(i < 40) for i in range(80)) and 80 in got
    assert quality_fm.train(empty, labels) is None


def test_packing_covers_all_ids(spark, docs, empty):
    path = public_path("byte_bpe_50k.json")
    encoder = ByteEncoder(path)
    rows = packing.pack(docs, path, window=64).orderBy("sequence_id", "offset").collect()
    pieces = {}
    for r in rows:
        pieces.setdefault(r["doc_id"], []).append(r)
    for i, t in enumerate(ODD):
        ids = np.append(encoder.encode(t or ""), 1).astype("<u4")
        at = 0
        for r in sorted(pieces[i], key=lambda r: r["start"]):
            assert r["start"] == at and r["ids_crc32"] == zlib.crc32(ids[at:at + r["length"]].tobytes()) and r["doc_tokens"] == len(ids)
            at += r["length"]
        assert at == len(ids)
    sizes = {}
    for r in rows:
        assert sizes.get(r["sequence_id"], 0) == r["offset"]
        sizes[r["sequence_id"]] = r["offset"] + r["length"]
    assert max(sizes.values()) <= 64 and packing.pack(empty, path).count() == 0


def test_packing_ids_of_added_tokens(spark):
    from tokenizers import Tokenizer

    path = public_path("byte_bpe_50k.json")
    library, encoder = Tokenizer.from_file(path), ByteEncoder(path)
    end = "<|endoftext|>"
    texts = [end, f"a {end} b.", f"  {end}  \n\n{end}{end} x", f"<|endoftext{end}|>", "<|endoftext|", f"It's{end}'s 12 漢字\t", end * 100 + "tail", *(t for t in ODD if t)]
    want = [np.array(library.encode(t, add_special_tokens=False).ids, "<u4") for t in texts]
    for t, ids in zip(texts, want, strict=True):
        assert encoder.encode_as_library(t).tolist() == ids.tolist()
    assert encoder.encode(end).tolist() != [50256]  # the chat format reads it as plain text
    for r in packing.pack(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), path, window=64).collect():
        ids = np.append(want[r["doc_id"]], 1).astype("<u4")
        assert r["doc_tokens"] == len(ids) and r["ids_crc32"] == zlib.crc32(ids[r["start"]:r["start"] + r["length"]].tobytes())


def test_plan_cuts_is_optimal():
    rng = np.random.default_rng(2)
    for _ in range(30):
        points = np.unique(np.concatenate(([0], rng.integers(1, 80, 14), [80])))
        points = np.unique(np.concatenate((points, np.arange(0, 81, 16))))
        price = rng.integers(0, 6, len(points))
        best = {0: 0}
        for j in range(1, len(points)):
            best[j] = min(best[i] + (0 if (n := points[j] - points[i]) & (n - 1) == 0 else 16 - n) + price[j] for i in range(j) if points[j] - points[i] <= 16)
        cuts = [0, *packing.plan_cuts(points, price, 16)]
        index = {p: k for k, p in enumerate(points.tolist())}
        cost = sum((0 if (n := b - a) & (n - 1) == 0 else 16 - n) + price[index[b]] for a, b in zip(cuts, cuts[1:], strict=False))
        assert cost == best[len(points) - 1]


def _vectors(spark):
    rng = np.random.default_rng(4)
    rows = [(i, rng.standard_normal(8).tolist(), int(i % 3)) for i in range(300)]
    rows += [(300 + i, (np.array(rows[i][1]) * 2 + rng.standard_normal(8) * 0.15).tolist(), rows[i][2]) for i in range(150)]
    rows += [(500, rows[0][1], 0), (501, rows[0][1], 0), (502, None, 0), (503, [0.0] * 8, 0), (504, [float("nan")] * 8, 0), (505, rows[0][1], None), (600, rows[5][1], 2)]
    return rows, spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")


def test_cover_tree_exact(spark):
    rows, frame = _vectors(spark)
    got = {r["vec_id"]: r for r in cover_tree.near_duplicate_vectors(frame, cell_rows=40).collect()}
    usable = {i: np.array(v) for i, v, label in rows if v and label is not None and np.isfinite(v).all() and np.any(v)}
    label = {i: x for i, _, x in rows}
    near = {i: {j for j in usable if j != i and label[i] == label[j] and usable[i] @ usable[j] / np.linalg.norm(usable[i]) / np.linalg.norm(usable[j]) >= 0.93} for i in usable}
    root = {i: i for i in usable}
    for _ in range(50):
        root = {i: min([root[i], *(root[j] for j in near[i])]) for i in usable}
    for i, _, _ in rows:
        assert got[i]["n_links"] == len(near.get(i, ())) and got[i]["component_id"] == root.get(i, i)


def test_forest_recall(spark):
    rows, frame = _vectors(spark)
    got = ann_forest.nearest(frame, every=50, k=5).collect()
    usable = {i: np.array(v) for i, v, _ in rows if v and np.isfinite(v).all() and np.any(v)}
    hits = total = 0
    for q in (i for i in usable if i % 50 == 0):
        want = sorted((float(np.linalg.norm(usable[q] - usable[i])), i) for i in usable if i != q)[:5]
        mine = [(r["score"], r["vec_id"]) for r in sorted(got, key=lambda r: r["rank"]) if r["query_id"] == q]
        hits += len({i for _, i in want} & {i for _, i in mine})
        total += 5
        assert len(mine) == 5 and mine == sorted(mine)
    assert hits >= 0.9 * total
