"""The mixing model against a slow reading of the same model, bit by bit, with counts from plain dictionaries."""

import math
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from lazydoc.llm import mixing_lm as lm


def _words(text):
    return [w + b" " for w in (text or "").encode().lower().split()] + [b" "]


def _bits(word):
    return [(byte >> (7 - k)) & 1 for byte in word for k in range(8)]


def _contexts(word):
    """For every bit: keys of the two- and three-byte contexts."""
    padded = b"\0\0 " + word
    for j, byte in enumerate(word):
        for k in range(8):
            partial = (1 << k) | byte >> (8 - k)
            yield (2, padded[j + 1:j + 3], partial), (3, padded[j:j + 3], partial)


def _slow(texts, held):
    words, pairs, nodes = Counter(), Counter(), Counter()
    for t, h in zip(texts, held, strict=True):
        last = None
        for w in _words(t) if not h else ():
            words[w] += 1
            pairs[last, w] += 1
            last = w
            for keys, bit in zip(_contexts(w), _bits(w), strict=True):
                for key in keys:
                    nodes[key] += 1
                    nodes[key, 1] += bit
    tokens, taught = sum(words.values()), sum(not h for h in held)
    return [_read(_words(t), words, pairs, nodes, tokens, taught) for t in texts]


def _read(text, words, pairs, nodes, tokens, taught):
    weights = {}
    levels = [[30 / (1 + math.exp(-(v / 2 - 8))), 30.0] for v in range(lm.LEVELS)]
    took = {}
    total = 0.0

    def cell(g):
        a, b, _ = g
        start = [0.9, 0.0, 0.5] if a == 0 else [0.25, 0.75, 0.5]
        return weights.setdefault(g, start)

    follower, right_before, seen = {}, {}, Counter()
    last = None
    for a in range(0, len(text), lm.STEP):
        errors, hits, taken = Counter(), [], Counter()
        for t in range(a, min(a + lm.STEP, len(text))):
            w = text[t]
            guess = follower.get(last)
            sure = 0 if guess is None else 2 if right_before.get(last) else 1
            expected = None if guess is None else _bits(guess)
            spelled, alive = 0.0, guess is not None
            for i, ((two, three), bit) in enumerate(zip(_contexts(w), _bits(w), strict=True)):
                n2, n3 = nodes[two], nodes[three]
                x2, x3 = (math.log((nodes[k, 1] + 0.05) / (n - nodes[k, 1] + 0.05)) for k, n in ((two, n2), (three, n3)))
                now = alive
                if alive and expected[i] != bit:
                    alive = False
                if n3 >= lm.SURE_OF and nodes[three, 1] in (0, n3):
                    spelled += math.log2(1 + math.exp((-1 if (x3 > 0) == (bit == 1) else 1) * abs(x3)))
                    continue
                gate = (sum(n3 > e for e in (0.5, 7.5, 127.5)), sum(n2 > e for e in (0.5, 31.5, 1023.5)), sure if now else 0)
                said = float(lm.SURE[gate[2]]) * (1 if now and expected[i] == 1 else -1)
                x = [x2, x3, said if now else 0.0]
                raw = min(max(sum(u * v for u, v in zip(x, cell(gate), strict=True)), -12), 12)
                p = 1 / (1 + math.exp(-raw))
                level = int(min(max(raw * 2 + 16.5, 0), lm.LEVELS - 1))
                final = min(max((p + levels[level][0] / levels[level][1]) / 2, 1e-6), 1 - 1e-6)
                spelled -= math.log2(final if bit else 1 - final)
                for k in range(3):
                    errors[gate, k] += (bit - p) * x[k]
                hits.append((level, bit))
            n_last = taught if t == 0 else words[last]
            share = sum(n_last > e for e in (0.5, 1.5, 3.5, 15.5, 255.5))
            state = took.setdefault(share, [0.0 if share == 0 else 1.6, 3.6, 1.2, 1.6])
            chances = [min(pairs[last, w] / n_last, 1) if n_last else 0, words[w] / max(tokens, 1), seen[w] / max(t, 1), 2.0**-spelled]
            each = [s / sum(state) * c for s, c in zip(state, chances, strict=True)]
            total -= math.log2(sum(each))
            for k in range(4):
                taken[share, k] += each[k] / sum(each)
            right_before[last] = guess == w
            follower[last] = w
            seen[w] += 1
            last = w
        for (g, k), e in errors.items():
            weights[g][k] += min(max(0.02 * e, -0.1), 0.1)
        for level, bit in hits:
            levels[level][1] += 1
            levels[level][0] += bit
        for (s, k), v in taken.items():
            took[s][k] += v
    return total


def test_costs_equal_a_slow_reading(spark):
    rng = np.random.default_rng(8)
    names = ["ab", "abc", "abd", "b", "élan", "zz" * 9, "x1", "x2", "the", "of"]
    texts = [" ".join(str(x) for x in rng.choice(names, int(n))) for n in rng.integers(0, 90, 14)] + ["ab abc unseen ab abc unseen", "", None, "the of " * 40]
    held = [i % 4 == 1 for i in range(len(texts))]
    frame = spark.createDataFrame([(i, t, "n") for i, t in enumerate(texts)], "doc_id long, text string, key string").repartition(3)
    for size in (1 << 20, 300):
        got = {r["doc_id"]: r for r in lm.score_documents(frame, F.col("doc_id") % 4 == 1, block_bytes=size).collect()}
        for i, want in enumerate(_slow(texts, held)):
            assert got[i]["score"] == pytest.approx(-want * math.log10(2), rel=2e-4), i


def test_word_sources_are_a_distribution():
    """Spelled words share one unit: no two words' bits begin alike, so all words of two letters cost at least that together."""
    letters = [bytes([a, b]) + b" " for a in range(97, 101) for b in range(97, 101)]
    texts = [[*letters, b" "], *([w, b" "] for w in letters)]
    known: dict[bytes, int] = {}
    order = [known.setdefault(w, len(known)) for t in texts for w in t]
    block = lm.Block(list(range(len(texts))), np.array([False] + [True] * len(letters)), np.cumsum([0, *map(len, texts)]), np.array(order), list(known))
    asked = lm._asked(block, 48)
    words = asked.words_n[asked.word_at]
    cost = lm._costs(block, asked, words, asked.keys_n, int(words.sum()), 1)[1:]
    assert np.exp2(-cost).sum() <= 1


def test_hashes_of_words_and_contexts():
    words = [b"abcd ", b"abce ", b"bcd ", b" "]
    block = lm.Block([0], np.array([False]), np.array([0, 4]), np.arange(4), words)
    assert len(set(block.word_hashes().tolist())) == 4
    met = block.bytes_met()
    assert met[0] == ord("a") | 32 << 8 and met[3] == ord("d") | ord("c") << 8 | ord("b") << 16 | ord("a") << 24
    asked = lm._asked(block, 64)
    assert asked.words_n.tolist() == [1] * 4 and asked.keys_n[asked.pair_at].tolist() == [1] * 4
    # the bytes before "d" differ in "abcd" and "bcd" by three, not by two
    two, three = asked.two_at[asked.byte_at], asked.three_at[asked.byte_at]
    assert (two[3] == two[12]).all() and not (three[3] == three[12]).any()


def test_hashes_that_meet_do_no_harm():
    """With far too few bits a context's bits may have been counted more often than itself."""
    rng = np.random.default_rng(9)
    words = [bytes(rng.integers(97, 123, 6).astype(np.uint8)) + b" " for _ in range(300)]
    block = lm.Block([0, 1], np.array([False, True]), np.array([0, 400, 600]), rng.integers(0, 300, 600), words)
    asked = lm._asked(block, 7)
    words_n = asked.words_n[asked.word_at]
    cost = lm._costs(block, asked, words_n, asked.keys_n, int(words_n.sum()), 1)
    assert np.isfinite(cost).all() and (cost > 0).all()


def test_places_are_those_of_a_plain_sort():
    random = np.random.default_rng(5)
    for high in (1 << 20, 1 << 32):  # few halves, and so many that the table is too large
        met = random.integers(0, high, 20_000).astype(np.uint64)
        for found, asked in zip(lm._distinct(met), np.unique(met, return_inverse=True), strict=True):
            assert (found == asked).all()
    for high in (50, 1 << 62):
        key = random.integers(0, high, 5_000)
        assert (lm._ranked(key) == np.argsort(key, kind="stable")).all()


def test_bytes_met_take_half_the_room():
    """Four bytes a byte, the same as a plain reading of every word after a space."""
    words = [b" ", b"a ", b"bc ", "\u00e9t\u00e9 ".encode(), b"x ", b"long-word ", b"z "]
    for some in (words, words[1:], words[:1]):
        block = lm.Block([0], np.array([False]), np.array([0, len(some)]), np.arange(len(some)), some)
        met = block.bytes_met()
        want = []
        for w in some:
            padded = b"\0\0 " + w
            want += [int.from_bytes(padded[j:j + 4], "big") for j in range(len(w))]
        assert met.tolist() == want
        assert met.dtype == np.uint32
