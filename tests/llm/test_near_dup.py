"""Near-duplicate documents: repeated ids, large buckets, sizes of sets, against brute force."""

import numpy as np
import pytest

from lazydoc.llm import near_dup


def _brute(rows, words, percent=80):
    def shingles(text):
        w = (text or "").lower().split()
        return set() if not w else {tuple(w)} if len(w) < words else {tuple(w[i:i + words]) for i in range(len(w) - words + 1)}

    sets = [shingles(t) for _, t in rows]
    n = len(rows)
    near = [[j for j in range(n) if j != i and sets[i] and rows[i][0] is not None and rows[j][0] is not None
             and (100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]) or rows[i][0] == rows[j][0])] for i in range(n)]
    for i in range(n):  # a repeated id without words is still in the id's component
        near[i] += [j for j in range(n) if j != i and rows[i][0] is not None and rows[i][0] == rows[j][0]]
    out = []
    for i in range(n):
        seen, todo = {i}, [i]
        while todo:
            k = todo.pop()
            for j in {*near[k], *(x for x in range(n) if k in near[x])} - seen:
                seen.add(j)
                todo.append(j)
        least = min((rows[k][0] for k in seen if rows[k][0] is not None), default=None)
        out.append((rows[i][0] if rows[i][0] is not None else -1, len(sets[i]), least, rows[i][0] is not None and least == rows[i][0]))
    return sorted(out, key=str)


def _got(frame, **options):
    found = near_dup.near_duplicates(frame, **options).collect()
    return sorted(((r["doc_id"] if r["doc_id"] is not None else -1, r["n_shingles"], r["component_id"], r["kept"]) for r in found), key=str)


def _words(rng, n):
    return " ".join(f"w{i}" for i in rng.integers(0, 5000, n))


def test_rows_that_repeat_an_id_keep_their_own_sets(spark):
    rng = np.random.default_rng(1)
    a, b, c = (_words(rng, 60) for _ in range(3))
    rows = [(1, a), (1, b), (2, a + " more"), (3, b + " more"), (4, c), (4, c), (5, None), (5, c + " x"), (6, ""), (None, a), (7, _words(rng, 60))]
    frame = spark.createDataFrame([(*r, 1, "n") for r in rows], "doc_id long, text string, row int, node string")
    got = _got(frame, words=2)
    assert got == _brute(rows, 2)
    assert {r[2] for r in got if r[0] in (1, 2, 3)} == {1}


@pytest.mark.parametrize("small, block", [(256, 2048), (3, 5)])
def test_large_buckets(spark, monkeypatch, small, block):
    """Documents that share most words, so that buckets are crowded and stay open; small parts of them are dealt."""
    monkeypatch.setattr(near_dup, "SMALL_BUCKET", small)
    monkeypatch.setattr(near_dup, "BUCKET_BLOCK", block)
    monkeypatch.setattr(near_dup, "STAR_ROUNDS", 1)
    rng = np.random.default_rng(2)
    base = _words(rng, 80).split()
    rows = []
    for i in range(60):
        text = list(base)
        for k in rng.choice(80, int(rng.integers(0, 25)), replace=False):
            text[k] = f"x{rng.integers(0, 9)}"
        rows.append((100 - i, " ".join(text)))
    rows += [(200 + i, _words(rng, 50)) for i in range(20)]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    assert _got(frame, words=1) == _brute(rows, 1)


def test_parts_of_a_bucket_find_the_pairs_of_the_whole(spark):
    rng = np.random.default_rng(3)
    base = rng.integers(0, 256, near_dup.PLACES)
    rows = []
    for i in range(40):
        own = base.copy()
        own[rng.choice(near_dup.PLACES, int(rng.integers(0, 20)), replace=False)] = rng.integers(0, 256)
        rows.append((i, i % 7, int(rng.integers(90, 130)), *own.astype(np.uint8).view("<i8").tolist(), 0))
    import pyarrow as pa

    names = ["node", "component", "n", *near_dup.DIGEST, "side"]
    table = pa.table([pa.array(c) for c in zip(*rows, strict=True)], names=names)
    found = near_dup._near_in_unit(80)(table).to_pylist()
    places = {r[0]: np.array(r[3:-1], np.int64).view(np.uint8) for r in rows}
    label = {r[0]: r[0] for r in rows}
    for _ in rows:
        for x in rows:
            for y in rows:
                if x[1] != y[1] and min(x[2], y[2]) * 100 >= max(x[2], y[2]) * 80 and (places[x[0]] != places[y[0]]).sum() <= near_dup.LOOSE_DISTANCE:
                    label[x[0]] = label[y[0]] = min(label[x[0]], label[y[0]])
    assert {(e["b"], e["a"]) for e in found} == {(i, k) for i, k in label.items() if i != k}


def test_empty_table(spark):
    assert near_dup.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_keys_are_spread_once_however_many_rounds(spark, monkeypatch):
    """Crowded buckets of sets that aren't near stay open to the last round; later rounds start from the rows that were open before."""
    rng = np.random.default_rng(7)
    base = _words(rng, 60)
    rows = [(i, f"{base} {_words(rng, 40)}") for i in range(400)]
    rows += [(1000 + i, rows[i][1] + " more") for i in range(5)]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    spread, explode = [], near_dup.F.explode

    def counted(column):
        spread.append(column)
        return explode(column)

    monkeypatch.setattr(near_dup.F, "explode", counted)
    got = _got(frame, words=2)
    assert got == _brute(rows, 2)
    assert sum(isinstance(c, str) and c == "keys" for c in spread) == 2


def test_a_unit_holds_one_matrix_of_pairs():
    import tracemalloc

    import pyarrow as pa

    rng = np.random.default_rng(5)
    n = 2048
    items = [np.unique(np.append(rng.integers(0, 4096, 40), k // 2)).astype(np.int64) for k in range(n)]
    items[7] = items[3]
    rows = pa.table({"id": np.arange(n), "side": np.zeros(n, np.int64), "items": pa.array([x.tolist() for x in items], pa.list_(pa.int64()))})
    tracemalloc.start()
    found = near_dup._linked_in_unit(80)(rows).to_pylist()
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    sets = [set(x.tolist()) for x in items]
    assert {"a": 3, "b": 7} in found
    assert all(100 * len(sets[r["a"]] & sets[r["b"]]) >= 80 * len(sets[r["a"]] | sets[r["b"]]) for r in found)
    assert peak < 3 * n * n * 4, peak
