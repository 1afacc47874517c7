"""Near-duplicate documents: b-bit MinHash signatures, a multi-index Hamming join on them, exact confirmation.

A signature has PLACES values of 16 bits; two documents' distance is the number of places that differ. The
places are cut into CHUNKS chunks. If two signatures differ in at most CHUNKS * (ERRORS + 1) - 1 places, some
chunk of theirs differs in at most ERRORS places (pigeonhole), so with one error enumerated for each chunk (a key
for every place left out) both share a key: all pairs within MAX_DISTANCE are found, whatever else they share.
At a similarity of 0.8 a place differs with probability 0.2, and more than 23 of 48 do with about 2 in a million;
what is found is then confirmed on the full shingle sets.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._components import components
from ._shared import chunks, drop_staged, mix, staged, word_hashes

PLACES, CHUNKS, WIDTH = 48, 12, 4
MAX_DISTANCE = CHUNKS * 2 - 1
LOOSE_DISTANCE = MAX_DISTANCE + 3  # pairs found beyond the guarantee are kept up to here
SET = ["n_shingles", "set_a", "set_b"]  # what names a set of shingles
DIGEST = [f"d{i}" for i in range(PLACES // 8)]  # the low bytes of the places, eight to a long
STAR_ROUNDS = 4
SMALL_BUCKET, BUCKET_BLOCK = 256, 2048  # rows of a bucket whose pairs one join tests, and of a part of a larger one
SENT_IDS = 1 << 21  # ids of loose groups that are broadcast at most, 16 MB
BLOCK_DOCS, BLOCK_SHINGLES = 4096, 1 << 20  # a block of full sets
SLAB = 512  # shingles, and sets, of one of those products
DENSE = 16  # a shingle of so many sets of a unit is counted by matrix products
_U = np.uint64
_FACTORS = mix(np.arange(1, PLACES + 1, dtype=np.uint64) * _U(0xA24BAED4963EE407)) | _U(1)


def shingles(texts: list[bytes | None], words: int) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the texts' shingles, repeats included, and their offsets. A text of fewer than ``words``
    words has one shingle, the whole; one without words has none."""
    hashes, offsets = word_hashes(texts)
    counts = np.diff(offsets)
    rolled = hashes * _U(0x9E3779B97F4A7C15)
    for k in range(1, words):
        nxt = np.concatenate((hashes[k:], np.zeros(min(k, len(hashes)), np.uint64)))
        rolled = mix(rolled, k) + nxt * _U(0xC2B2AE3D27D4EB4F)
    rolled = mix(rolled)
    owner = np.repeat(np.arange(len(counts)), counts)
    left = offsets[1:][owner] - np.arange(len(hashes))  # words from here to the end of the text
    keep = left >= words
    for i in np.flatnonzero((counts > 0) & (counts < words)):
        a, b = offsets[i], offsets[i + 1]
        whole = counts[i:i + 1].astype(np.uint64)
        for k in range(a, b):
            whole = mix(whole * _U(0x9E3779B97F4A7C15) + hashes[k:k + 1])
        rolled[a], keep[a] = whole[0], True
    sizes = np.where(counts >= words, counts - words + 1, np.minimum(counts, 1))
    return rolled[keep], np.concatenate(([0], np.cumsum(sizes)))


def _bucket_keys():
    """For every chunk and place of it that is left out: number of the key, then the other places' values."""
    out = []
    for chunk in range(CHUNKS):
        for drop in range(WIDTH):
            bits = 16 * drop
            low = F.element_at("chunks", chunk + 1).bitwiseAND(F.lit((1 << bits) - 1))
            high = F.lit(0).cast("long") if drop == WIDTH - 1 else F.shiftleft(F.shiftrightunsigned(F.element_at("chunks", chunk + 1), bits + 16), bits)
            out.append(low.bitwiseOR(high).bitwiseOR(F.lit((chunk * WIDTH + drop) << 48)))
    return F.explode(F.array(*out))


def _distance(left: str, right: str):
    """Places whose low bytes differ: never more than the places that differ."""
    total = F.lit(0)
    for d in DIGEST:
        x = F.col(left + d).bitwiseXOR(F.col(right + d))
        for shift in (4, 2, 1):  # the lowest bit of a byte becomes the OR of its bits
            x = x.bitwiseOR(F.shiftrightunsigned(x, shift))
        total = total + F.bit_count(x.bitwiseAND(F.lit(0x0101010101010101)))
    return total


def _fixed(rows: np.ndarray, kind: pa.DataType) -> pa.Array:
    n, width = rows.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * width), pa.array(rows.ravel(), kind))


def _sums(unique: np.ndarray) -> tuple[np.uint64, np.uint64]:
    """Two sums that, with its size, name a set."""
    return unique.sum(dtype=np.uint64), (unique * (unique >> _U(32) | _U(1))).sum(dtype=np.uint64)


def _sketch(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).to_pylist()
            for a, b in chunks([len(t or b"") for t in texts], 1 << 21):
                hashed, offsets = shingles(texts[a:b], words)
                n, begins = np.diff(offsets), offsets[:-1]
                sizes = np.zeros(b - a, np.int64)
                sums = np.zeros((2, b - a), np.uint64)
                for i in np.flatnonzero(n):
                    unique = np.unique(hashed[begins[i]:begins[i] + n[i]])
                    sizes[i] = len(unique)
                    sums[:, i] = _sums(unique)
                full = np.flatnonzero(n)
                signature = np.zeros((b - a, PLACES), np.uint64)
                if len(full):
                    for k in range(PLACES):
                        signature[full, k] = np.minimum.reduceat(hashed * _FACTORS[k], begins[full])
                signature = mix(signature) & _U(0xFFFF)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0)[a:b], pa.array(sizes), pa.array(sums[0].view(np.int64)), pa.array(sums[1].view(np.int64)),
                     _fixed(signature.astype("<u2").view("<i8"), pa.int64()), *(pa.array(d) for d in signature.astype(np.uint8).view("<i8").T)],
                    ["doc_id", "n_shingles", "set_a", "set_b", "chunks", *DIGEST])

    return run


def _sets(words: int):
    """Texts -> the key of their set of shingles, and the set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(0).to_pylist()
            for a, b in chunks([len(t or b"") for t in texts], 1 << 21):
                hashed, offsets = shingles(texts[a:b], words)
                sets = [np.unique(hashed[x:y]) for x, y in zip(offsets[:-1], offsets[1:], strict=True)]
                at = np.concatenate(([0], np.cumsum([len(s) for s in sets]))).astype(np.int32)
                sums = np.array([_sums(s) for s in sets], np.uint64).reshape(-1, 2).view(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.diff(at).astype(np.int64)), pa.array(sums[:, 0]), pa.array(sums[:, 1]), pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(sets).view(np.int64)))], [*SET, "items"])

    return run


def _sunk(p: np.ndarray, q: np.ndarray, n: int) -> np.ndarray:
    """The smallest place each of n places reaches by the edges (p, q)."""
    label = np.arange(n)
    while True:
        x, y = label[p], label[q]
        apart = x != y
        if not apart.any():
            return label
        p, q, x, y = p[apart], q[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while (label[label] != label).any():
            label = label[label]


def _near_in_unit(percent: int):
    """Pairs of a part of a bucket (of two parts, if it has two) whose signatures are near enough, as edges that connect the same."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("node")
        ids, component, n, side = (table.column(c).to_numpy() for c in ("node", "component", "n", "side"))
        digests = [table.column(d).to_numpy().view(np.uint64) for d in DIGEST]
        first, second = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        second = second if len(second) else first
        label = np.arange(len(ids))
        for a in range(0, len(first), 256):
            some = first[a:a + 256]
            far = np.zeros((len(some), len(second)), np.int32)
            for d in digests:
                x = d[some][:, None] ^ d[second][None, :]
                for shift in (4, 2, 1):  # the lowest bit of a byte becomes the OR of its bits
                    x |= x >> _U(shift)
                far += np.bitwise_count(x & _U(0x0101010101010101))
            low, high = np.minimum(n[some][:, None], n[second][None, :]), np.maximum(n[some][:, None], n[second][None, :])
            i, j = np.nonzero((far <= LOOSE_DISTANCE) & (low * 100 >= high * percent) & (component[some][:, None] != component[second][None, :]))
            moved = np.flatnonzero(label != np.arange(len(ids)))
            label = _sunk(np.concatenate((some[i], moved)), np.concatenate((second[j], label[moved])), len(ids))
        moved = np.flatnonzero(label != np.arange(len(ids)))
        return pa.table({"a": ids[label[moved]], "b": ids[moved]})

    run.__annotations__ = {"table": pa.Table, "return": pa.Table}  # Spark reads them, and not as text
    return run


def _linked_in_unit(percent: int):
    """Exact links between the sets of a unit (of its two blocks, if it has two), as edges to the smallest id each set reaches."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("id")
        ids, side = (table.column(c).to_numpy() for c in ("id", "side"))
        held = pa.concat_arrays(table.column("items").chunks)
        sizes = np.diff(held.offsets.to_numpy()).astype(np.int64)
        _, column, spread = np.unique(held.flatten().to_numpy(), return_inverse=True, return_counts=True)
        owner = np.repeat(np.arange(len(ids)), sizes)
        second = np.flatnonzero(side == 1)
        two = len(second) > 0
        first = np.flatnonzero(side == 0)
        second = second if two else first
        place = np.zeros(len(ids), np.int64)
        place[first], place[second] = np.arange(len(first)), np.arange(len(second))
        common = np.zeros((len(first), len(second)), np.float32)  # sizes of intersections, whole below 2^24

        # shingles that many sets hold: products of 0/1 matrices, some columns at a time
        many = np.flatnonzero(spread >= DENSE)
        number = np.full(len(spread), -1)
        number[many] = np.arange(len(many))
        at = number[column]
        dense = np.flatnonzero(at >= 0)
        dense = dense[np.argsort(at[dense], kind="stable")]
        for start in range(0, len(many), SLAB):
            x, y = np.searchsorted(at[dense], (start, start + SLAB))
            part = dense[x:y]
            one = np.zeros((len(ids), min(SLAB, len(many) - start)), np.float32)
            one[owner[part], at[part] - start] = 1
            across = one[second].T
            for a in range(0, len(first), SLAB):  # no second matrix of all pairs
                common[a:a + SLAB] += one[first[a:a + SLAB]] @ across
        # those that few hold: their pairs
        few = np.flatnonzero((spread[column] > 1) & (spread[column] < DENSE))
        few = few[np.argsort(column[few], kind="stable")]
        for step in range(1, DENSE - 1):
            near = np.flatnonzero(column[few[:-step]] == column[few[step:]])
            if not len(near):
                break
            i, j = owner[few[near]], owner[few[near + step]]
            if two:
                apart = side[i] != side[j]
                i, j = np.where(side[i] == 0, i, j)[apart], np.where(side[i] == 0, j, i)[apart]
            np.add.at(common, (place[i], place[j]), 1)
            if not two:
                np.add.at(common, (place[j], place[i]), 1)

        root = np.arange(len(ids))
        for i, row in zip(first, common, strict=True):
            shared = row.astype(np.int64)
            linked = second[(shared * 100 >= (sizes[i] + sizes[second] - shared) * percent) & (shared > 0)]
            roots = np.unique(root[np.append(linked, i)])
            if len(roots) > 1:
                root[np.isin(root, roots)] = roots[0]
        moved = np.flatnonzero(root != np.arange(len(ids)))
        return pa.table({"a": ids[root[moved]], "b": ids[moved]})

    run.__annotations__ = {"table": pa.Table, "return": pa.Table}  # Spark reads them, and not as text
    return run


def _links(loose: DataFrame, reps: DataFrame, docs: DataFrame, words: int, percent: int) -> DataFrame:
    """Edges ``(a, b)`` that connect what the full sets link, of the groups ``loose(id, component)`` of ``reps(node, doc_id, ...)``.

    Small groups share units of bounded size. A larger group is dealt into blocks, and every two blocks are a unit,
    so no task holds more than two blocks and no pair of documents is ever a row.
    """
    sized = staged(loose.join(reps.select(F.col("node").alias("id"), "doc_id", *SET).withColumn("n", F.col("n_shingles")), "id"), "sized")
    groups = sized.groupBy("component").agg(F.count("*").alias("docs"), F.sum("n").alias("shingles"))
    total = sized.agg(F.count("*"), F.coalesce(F.sum("n"), F.lit(0))).first()
    units = max(1, -(-total[0] // BLOCK_DOCS), -(-total[1] // BLOCK_SHINGLES))
    groups = groups.select("component", F.greatest(F.ceil(F.col("docs") / BLOCK_DOCS), F.ceil(F.col("shingles") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
    ids = staged(sized.join(groups, "component").select("id", "doc_id", *SET, "component", "blocks"), "grouped")
    wanted = ids.select("doc_id")
    # a checked number of ids goes to the texts; beyond it the texts are shuffled once
    wanted = F.broadcast(wanted) if total[0] <= SENT_IDS else wanted
    held = staged(docs.join(wanted, "doc_id", "left_semi").select("text").mapInArrow(_sets(words), "n_shingles long, set_a long, set_b long, items array<long>"), "shingle-sets")
    small = F.col("blocks") == 1
    own = F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int")
    dealt = (
        held.dropDuplicates(SET).join(ids.drop("doc_id"), SET)
        .withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        .select(
            "id", "items", small.alias("small"), F.when(small, F.pmod(F.xxhash64("component"), F.lit(units))).otherwise(F.col("component")).alias("unit"),
            F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).cast("int").alias("side"))
    )
    found = staged(dealt.groupBy("small", "unit", "i", "j").applyInArrow(_linked_in_unit(percent), "a long, b long"), "links")
    for done in (sized, ids, held):
        drop_staged(done)
    return found


def _open_pairs(live: DataFrame, near, percent: int) -> DataFrame:
    """Edges that connect all pairs of a bucket which are near enough and in different components. Small buckets are joined with
    themselves; a larger one is dealt into parts, and every two parts are tested in one task, which sends no more edges than rows."""
    sizes = live.groupBy("key").agg(F.count("*").alias("rows"))
    sized = staged(live.join(sizes, "key"), "open-buckets")
    row = [c for c in live.columns if c != "key"]
    left, right = (sized.filter(F.col("rows") <= SMALL_BUCKET).select("key", *(F.col(c).alias(i + c) for c in row)) for i in "ab")
    pairs = left.join(right, "key").filter((F.col("acomponent") < F.col("bcomponent")) & near)
    pairs = pairs.select(F.least("anode", "bnode").alias("a"), F.greatest("anode", "bnode").alias("b"))
    parts = F.ceil(F.col("rows") / BUCKET_BLOCK)
    dealt = sized.filter(F.col("rows") > SMALL_BUCKET).withColumn("own", F.pmod(F.xxhash64("node"), parts)).withColumn("other", F.explode(F.sequence(F.lit(0), parts - 1)))
    dealt = dealt.select(*row, "key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).cast("int").alias("side"))
    return pairs.union(dealt.groupBy("key", "i", "j").applyInArrow(_near_in_unit(percent), "a long, b long")).distinct()


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """``docs(doc_id, text)`` -> ``doc_id, n_shingles, component_id, kept``, one row a row of ``docs``.

    Two documents are linked if ``100 * |A and B| >= percent * |A or B|`` for their sets of distinct shingles of
    ``words`` words. component_id is the smallest doc_id reachable by links, itself included; kept: it is its own.

    Equal sets are one class and are worked on once, through their first row. The Hamming join first gives loose groups:
    components of "signatures near enough and a key in common". Within a key's bucket only pairs that can still join two of
    them are looked at: in rounds, each member against one member of its buckets, the nearest by signature, and
    then all pairs of a bucket whose components differ, the signatures' distance tested within the join. Every link lies within a loose
    group; there the full sets decide, block against block.

    Null or wordless texts have no shingles and are linked with nothing; a null doc_id gives a null component,
    not kept. Rows that repeat a doc_id keep their own sets, each with its own links, and are joined by the id: they are in
    one component. Other columns are ignored.
    """
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    digest = ", ".join(f"{d} long" for d in DIGEST)
    sketches = plain.mapInArrow(_sketch(words), f"doc_id long, n_shingles long, set_a long, set_b long, chunks array<long>, {digest}")
    sketches = staged(sketches.withColumn("row", F.monotonically_increasing_id()), "sketches")
    real = sketches.filter("n_shingles > 0 AND doc_id IS NOT NULL")
    shared = staged(real.groupBy(*SET).agg(F.min("row").alias("rep"), F.count("*").alias("copies")).filter("copies > 1"), "classes").select(
        "rep", F.col("n_shingles").alias("rn"), F.col("set_a").alias("ra"), F.col("set_b").alias("rb"))
    same_set = F.expr("n_shingles = rn AND set_a = ra AND set_b = rb")
    ranked = real.join(shared, same_set, "left")
    reps = staged(ranked.filter("rep IS NULL OR rep = row").select(F.col("row").alias("node"), "doc_id", *SET, F.col("n_shingles").alias("n"), "chunks", *DIGEST), "representatives")
    members = reps.select("node", _bucket_keys().alias("key"))
    crowded = members.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1").select("key")
    # one row a class, with those of its keys that it shares
    kept_keys = members.join(crowded, "key", "left_semi").groupBy("node").agg(F.collect_set("key").alias("keys"))
    buckets = staged(reps.select("node", "n", *DIGEST).join(kept_keys, "node"), "buckets")

    edges = docs.sparkSession.createDataFrame([], "a long, b long")
    known = docs.sparkSession.createDataFrame([], "id long, component long")
    row = ["node", "component", "n", *DIGEST]
    # sets whose sizes are too far apart cannot reach the similarity
    near = (F.least("an", "bn") * 100 >= F.greatest("an", "bn") * percent) & (_distance("a", "b") <= LOOSE_DISTANCE)
    left_open = None  # rows of the keys that were open in the round before; components only grow, so no other key opens again
    for step in range(STAR_ROUNDS + 1):
        held = buckets if left_open is None else left_open.drop("component")
        live = held.join(known.withColumnRenamed("id", "node"), "node", "left").withColumn("component", F.coalesce("component", "node"))
        live = live.select(*row, F.explode("keys").alias("key") if left_open is None else "key")
        every = False
        if step:  # only keys that could still join two components
            open_keys = live.groupBy("key").agg(F.min("component").alias("x"), F.max("component").alias("y")).filter("x < y").select("key")
            live = staged(live.join(open_keys, "key", "left_semi"), "live")
            drop_staged(left_open)
            left_open = live
            shares = live.groupBy("key", "component").agg(F.count("*").cast("double").alias("k")).groupBy("key").agg(
                (F.pow(F.sum("k"), 2) - F.sum(F.col("k") * F.col("k"))).alias("cross"), F.sum("k").alias("k"))
            cross, rows = shares.agg(F.coalesce(F.sum("cross"), F.lit(0.0)), F.coalesce(F.sum("k"), F.lit(0.0))).first()
            if not rows:
                drop_staged(live)
                break
            every = step == STAR_ROUNDS or cross <= 64 * rows
        if every:  # all pairs of a bucket that could still join two components
            pairs = _open_pairs(live, near, percent)
        else:
            left, right = (live.select("key", *(F.col(c).alias(i + c) for c in row)) for i in "ab")
            order = F.struct(F.xxhash64("bnode", F.lit(step)).alias("h"), *(c for c in right.columns if c != "key"))
            lead = right.groupBy("key").agg(F.min(order).alias("lead")).select("key", "lead.*")
            best = left.join(lead, "key").filter((F.col("acomponent") != F.col("bcomponent")) & near)
            best = best.groupBy("anode").agg(F.min(F.struct(_distance("a", "b").alias("far"), "h", "bnode")).alias("to"))
            pairs = best.select(F.least("anode", "to.bnode").alias("a"), F.greatest("anode", "to.bnode").alias("b")).distinct()
        edges = staged(edges.union(pairs) if step else pairs, "near-pairs")
        known = staged(components(edges), "components")
        if every:
            drop_staged(live)
            break

    linked = _links(known, reps, plain, words, percent)
    rows = sketches.join(shared, same_set, "left").select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("rep", "row")).alias("node"))
    again = rows.filter("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("node").alias("a"), F.max("node").alias("b")).filter("a < b")
    again = staged(again.select("doc_id", "a"), "repeated-ids")
    if not again.isEmpty():
        linked = linked.union(rows.join(again, "doc_id").select("a", F.col("node").alias("b")).filter("a < b").distinct())
    known = staged(components(linked), "components")
    # the smallest id of a class, or of a component; most rows are alone and match nothing here
    group = F.coalesce("component", "node")
    named = rows.join(known.withColumnRenamed("id", "node"), "node", "left").withColumn("group", group)
    crowd = shared.select(F.col("rep").alias("group")).union(known.select("component")).distinct()
    least = named.join(crowd, "group", "left_semi").groupBy("group").agg(F.min("doc_id").alias("least"))
    return (
        named.join(least, "group", "left")
        .select("doc_id", "n_shingles", F.coalesce("least", "doc_id").alias("component_id"))
        .withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)))
    )
