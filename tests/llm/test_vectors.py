"""Vector operators against brute force: repeated ids, many labels, unusable vectors, empty tables."""

import numpy as np
import pytest

from lazydoc.llm import ann_forest, cover_tree


def _usable(row) -> bool:
    return row[0] is not None and bool(row[1]) and row[2] is not None and np.isfinite(row[1]).all() and bool(np.any(row[1]))


def _brute(rows, cosine):
    near = [[] for _ in rows]
    for i, a in enumerate(rows):
        for j, b in enumerate(rows[:i]):
            if _usable(a) and _usable(b) and a[2] == b[2] and len(a[1]) == len(b[1]):
                u, v = np.array(a[1]), np.array(b[1])
                if u @ v / (np.linalg.norm(u) * np.linalg.norm(v)) >= cosine:
                    near[i].append(j)
                    near[j].append(i)
    least = [r[0] for r in rows]
    for i in range(len(rows)):
        seen, todo = {i}, [i]
        while todo:
            for k in near[todo.pop()]:
                if k not in seen:
                    seen.add(k)
                    todo.append(k)
        least[i] = min((rows[k][0] for k in seen if rows[k][0] is not None), default=None)
    return sorted((r[0] is None, r[0] or 0, len(n), m, r[0] is not None and r[0] == m) for r, n, m in zip(rows, near, least, strict=True))


@pytest.fixture(scope="module")
def rows():
    rng = np.random.default_rng(1)
    x, label = rng.standard_normal((300, 8)), rng.integers(0, 40, 300) % 9
    x, label = np.concatenate((x, x[:20], x[:50] * 2, x[:30] + 0.05)), np.concatenate((label, label[:20], label[:50], label[:30]))
    ids = [*range(300), *range(20), *range(500, 550), *range(5, 35)]  # ids that repeat, with equal and with other vectors
    made = [(int(i), v.tolist(), int(k)) for i, v, k in zip(ids, x, label, strict=True)]
    one = x[0].tolist()
    return [*made, (900, None, 1), (901, [0.0] * 8, 1), (902, [float("nan")] * 8, 1), (903, one, None), (None, one, 1), (904, [1.0, 2.0], 1), (1, [1.0, 2.0], 1), (905, [], 1), (1, one, 77)]


@pytest.mark.parametrize("cell_rows", [4096, 25])
def test_cover_tree_with_repeated_ids(spark, rows, cell_rows):
    frame = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<double>, label int, raw string")
    found = cover_tree.near_duplicate_vectors(frame, cell_rows=cell_rows).collect()
    got = sorted((r["vec_id"] is None, r["vec_id"] or 0, r["n_links"], r["component_id"], r["kept"]) for r in found)
    assert got == _brute(rows, 0.93)


def test_cover_tree_empty(spark):
    assert cover_tree.near_duplicate_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


@pytest.mark.parametrize("spread, groups", [(1.0, 1500), (0.15, 20), (0.001, 2)])
def test_traversal_finds_every_pair(spread, groups):
    rng = np.random.default_rng(3)
    x = np.repeat(rng.standard_normal((groups, 16)), -(-1500 // groups), axis=0)[:1500]
    x = x + spread * rng.standard_normal(x.shape) * (groups < 1500)
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    tree = cover_tree.Tree.unpacked(cover_tree.Tree(unit).packed())
    order = cover_tree.Tree(unit).order
    one = (tree, x[order], unit[order], np.linalg.norm(x[order], axis=1))
    pairs = [(p, q) for p, q in cover_tree._near_rows(*one, *one, True, float(np.sqrt(0.14)) + 1e-9, 0.93)]
    p, q = (np.concatenate([np.zeros(0, int), *z]) for z in zip(*pairs, strict=True)) if pairs else (np.zeros(0, int),) * 2
    got = np.zeros((1500, 1500), int)
    np.add.at(got, (order[p], order[q]), 1)
    assert ((got + got.T)[~np.eye(1500, dtype=bool)] == (unit @ unit.T >= 0.93)[~np.eye(1500, dtype=bool)]).all()


def _recall(frame, **options):
    """(recall against brute force, mean share of the distinct vectors that was ranked), after checking order and scores."""
    rows = {r["vec_id"]: np.array(r["embedding"], float) for r in frame.collect()}
    ids = np.array(sorted(rows))
    x = np.array([rows[i] for i in ids])
    got: dict[int, list] = {}
    for r in ann_forest.nearest(frame, **options).collect():
        got.setdefault(r["query_id"], []).append(r)
    every, k = options.get("every", 100), options.get("k", 10)
    hits = total = ranked = 0
    for q in (i for i in ids.tolist() if i % every == 0):
        gaps = np.sqrt(((x - rows[q]) ** 2).sum(axis=1))
        order = [int(i) for i in np.lexsort((ids, gaps)) if ids[i] != q]
        mine = sorted(got[q], key=lambda r: r["rank"])
        assert [r["rank"] for r in mine] == list(range(1, min(k, len(ids) - 1) + 1))
        assert all(r["score"] == pytest.approx(float(np.linalg.norm(rows[q] - rows[r["vec_id"]])), abs=1e-12) for r in mine)
        assert [(r["score"], r["vec_id"]) for r in mine] == sorted((r["score"], r["vec_id"]) for r in mine)
        hits += len({int(ids[i]) for i in order[:k]} & {r["vec_id"] for r in mine})
        total += min(k, len(order))
        ranked += mine[0]["ranked"]
    return hits / total, ranked / len(got) / len(np.unique(x, axis=0))


def _frame(spark, x):
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")


def test_forest_ranks_few_rows_where_there_is_structure(spark):
    rng = np.random.default_rng(2)
    x = np.repeat(rng.standard_normal((800, 64)), 25, axis=0) + 0.25 * rng.standard_normal((20000, 64))
    recall, share = _recall(_frame(spark, x), every=500)
    assert recall >= 0.95 and share <= 0.15
    recall, share = _recall(_frame(spark, x), every=500, segment_rows=4096)  # small segments each open a leaf a tree at least
    assert recall >= 0.95 and share <= 0.5


def test_forest_keeps_recall_without_structure(spark):
    x = np.random.default_rng(3).standard_normal((3000, 64))
    recall, _ = _recall(_frame(spark, x / np.linalg.norm(x, axis=1, keepdims=True)), every=100)
    assert recall >= 0.9
    poor, share = _recall(_frame(spark, x), every=100, slack=0.0, route=0.0, trees=1)
    assert poor < 0.5 and share < 0.2  # the measure can fail


def test_forest_ties_and_hot_vectors(spark):
    rng = np.random.default_rng(4)
    x = np.concatenate((np.tile(rng.standard_normal(6), (400, 1)), rng.standard_normal((200, 6))))
    recall, _ = _recall(_frame(spark, x), every=50, k=5, segment_rows=64)
    assert recall >= 0.95
    got = [r["vec_id"] for r in ann_forest.nearest(_frame(spark, x), every=300, k=5).filter("query_id = 300").orderBy("rank").collect()]
    assert got == [0, 1, 2, 3, 4]


def test_forest_unusable_rows(spark):
    one = [1.0, 2.0]
    rows = [(0, one), (0, [0.5, 9.0]), (1, [1.0, 2.5]), (2, None), (3, [0.0, 0.0]), (4, [float("inf"), 1.0]), (None, one), (5, [1.0, 2.0, 3.0]), (6, []), (7, [3.0, 1.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("*", "1 AS raw", "2 AS ids")
    got = [(r["query_id"], r["rank"], r["vec_id"]) for r in ann_forest.nearest(frame, every=10, k=10).orderBy("rank").collect()]
    # the id that repeats stands for the vector of the smaller bytes
    kept = min(np.array(v).tobytes() for i, v in rows[:2])
    near = sorted((float(np.linalg.norm(np.frombuffer(kept) - np.array(v))), i) for i, v in (rows[2], rows[9]))
    assert got == [(0, n, i) for n, (_, i) in enumerate(near, 1)]
    assert ann_forest.nearest(frame.limit(0)).count() == 0
