"""The lattice model against plain sums over all segmentations."""

import math
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from nullfuse.llm import lattice_lm
from nullfuse.llm.tokens import tokenizer_path

BYTES = [f"<0x{b:02X}>" for b in range(256)]


def spelled(c):
    return [f"<0x{b:02X}>" for b in c.encode()]


def ways(text, weights, longest=16):
    """Log sums over all ways to reach each place, and its arcs (start, end, pieces, log weight)."""
    reach, arcs = [0.0], []
    for j in range(1, len(text) + 1):
        own = [(i, j, [text[i:j]], weights[text[i:j]]) for i in range(max(0, j - longest), j) if text[i:j] in weights]
        if text[j - 1] not in weights:
            own.append((j - 1, j, spelled(text[j - 1]), sum(weights[b] for b in spelled(text[j - 1]))))
        most = max(reach[i] + w for i, _, _, w in own)
        reach.append(most + math.log(sum(math.exp(reach[i] + w - most) for i, _, _, w in own)))
        arcs.append(own)
    return reach, arcs


def expectations(text, weights, times, into):
    reach, arcs = ways(text, weights)
    share = [0.0] * len(text) + [times]
    for own in reversed(arcs):
        for i, j, pieces, w in own:
            part = share[j] * math.exp(reach[i] + w - reach[j])
            share[i] += part
            for p in pieces:
                into[p] += part


def enumerated(text, weights):
    if not text:
        return 1.0
    return sum(math.exp(weights[text[:k]]) * enumerated(text[k:], weights) for k in range(1, len(text) + 1) if text[:k] in weights)


def test_marginal_is_the_sum_of_all_segmentations():
    pieces = ["▁", "a", "b", "ab", "▁a", "▁ab", "ba", *BYTES]
    weights = np.array([-1.0, -2.0, -2.5, -1.5, -1.2, -3.0, -1.9] + [-6.0] * 256)
    lattice, held = lattice_lm.Lattice(pieces, weights), dict(zip(pieces, weights.tolist(), strict=True))
    words = ["abab", "", "b", "aab", "bababa", "abab"]
    assert lattice.log_marginals(words) == pytest.approx([math.log(enumerated("▁" + w, held)) for w in words])
    assert lattice.log_marginals(["é", "\U0001f600a"]) == pytest.approx([-13.0, math.log(math.exp(-1 - 24 - 2))])
    assert len(lattice.log_marginals([])) == 0
    into = lattice.expected(["ab", "é"], np.array([2.0, 1.0]))
    # every segmentation spells the two letters and the start once, an unknown letter its bytes
    assert sum(n * len(p) for p, n in zip(pieces[:-256], into, strict=False)) == pytest.approx(7.0)
    assert into[-256:].sum() == pytest.approx(2.0)
    long = lattice.log_marginals(["a" * 20_000])[0]
    assert math.isfinite(long) and long < 3 * lattice.log_marginals(["a" * 5000])[0]


def test_scores_of_a_corpus(spark):
    texts = ["the cat sat on the mat", "The dog sat", None, "  ", "un-Ünïcödé 日本 the", "x" * 3000, "the cat sat on the mat", "zebra cat"]
    rows = [(i, t, 1) for i, t in enumerate(texts)] + [(i + 50, "dogs and cats " * i, 1) for i in range(12)] + [(None, "lost id", 1), (1, "the dog sat", 1)]
    got = lattice_lm.score(spark.createDataFrame(rows, "doc_id long, text string, p int").repartition(3)).collect()
    pieces, first = lattice_lm.vocabulary(tokenizer_path("piece_bpe_32k.model"))
    weights = dict(zip(pieces, first.tolist(), strict=True))
    held = [i is not None and zlib.crc32(str(i).encode()) % 5 == 1 for i, _, _ in rows]
    bags = [Counter(w.decode() for w in (t or "").encode().lower().split()) for _, t, _ in rows]
    train = sum((b for b, out in zip(bags, held, strict=True) if not out), Counter())
    ends = held.count(False)
    for _ in range(lattice_lm.ROUNDS):
        into = defaultdict(float)
        for w, c in train.items():
            expectations("▁" + w, weights, c, into)
        total = sum(into.values()) + ends + lattice_lm.FLOOR * (len(pieces) + 1)
        weights = {p: math.log((into[p] + lattice_lm.FLOOR) / total) for p in pieces}
        end = math.log((ends + lattice_lm.FLOOR) / total)
    assert sum(map(math.exp, weights.values())) + math.exp(end) == pytest.approx(1.0)
    want = [(i, out, round((sum(n * ways("▁" + w, weights)[0][-1] for w, n in b.items()) + end) / math.log(10), 6)) for (i, _, _), out, b in zip(rows, held, bags, strict=True)]
    assert Counter((r["doc_id"], r["held_out"], round(r["score"], 6)) for r in got) == Counter(want)
    # a word of the training texts is likelier with an arc of its own than its share alone
    n = sum(train.values()) + ends
    assert all(r["mixed_score"] < 0 and r["train_tokens"] == n for r in got)


def test_nothing_to_learn_from(spark):
    only = spark.createDataFrame([(i, "a b") for i in range(200) if zlib.crc32(str(i).encode()) % 5 == 1], "doc_id long, text string")
    rows = lattice_lm.score(only).collect()
    assert {(r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], r["base_score"]) for r in rows} == {(True, 3, 0, 0, 0.0)}
    assert all(math.isfinite(r["score"]) and math.isfinite(r["mixed_score"]) for r in rows)
