"""Merge-dropout against a plain rewriting of pieces, the library and round trips."""

import random

import numpy as np
import pytest
import sentencepiece

from nullfuse.llm import merge_dropout
from nullfuse.llm.tokens import tokenizer_path

PATH = tokenizer_path("piece_bpe_32k.model")
ALL = (1 << 64) - 1


def stirred(x):
    x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & ALL
    x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & ALL
    return x ^ (x >> 31)


def pieces_of(library, held={}):  # noqa: B006  read once
    if not held:
        held |= {library.id_to_piece(i): i for i in range(library.get_piece_size()) if not (library.is_byte(i) or library.is_control(i) or library.is_unknown(i))}
    return held


def plainly(library, word, key, limit):
    """Merge the best pair, the leftmost of equals, among those whose place and piece are not drawn to be skipped."""
    k = [0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9]
    parts, at = list(word), list(range(len(word) + 1))
    whole = pieces_of(library)
    while True:
        options = []
        for i in range(len(parts) - 1):
            m = whole.get(parts[i] + parts[i + 1])
            if m is not None and parts[i] in whole and parts[i + 1] in whole:
                if stirred((key ^ at[i] * k[0] ^ at[i + 2] * k[1] ^ m * k[2]) & ALL) >= limit:
                    options.append((-library.get_score(m), i))
        if not options:
            return [x for p in parts for x in ([whole[p]] if p in whole else [library.piece_to_id(f"<0x{b:02X}>") for b in p.encode()])]
        _, i = min(options)
        parts[i : i + 2] = [parts[i] + parts[i + 1]]
        del at[i + 1]


def some_texts():
    rng = random.Random(3)
    known = "the of and reading segmentation unbelievable 2026 internationalisation grüße señor données x".split()
    texts = [" ".join(rng.choice(known) + rng.choice(["", "s", ",", "日", "ing"]) for _ in range(40)) for _ in range(6)]
    return [*texts, "", "a", "  two  blanks\n\nlines", "Ünïcödé \U0001f600 text", "literal ▁ mark▁", "q" * 200 + " tail", "▁▁ x"]


@pytest.mark.parametrize("rate", [0.0, 0.1, 0.5])
def test_every_word_against_plain_rewriting(rate):
    library = sentencepiece.SentencePieceProcessor(model_file=PATH)
    encoder = merge_dropout.Encoder(PATH, rate, seed=9)
    limit = int(rate * 2**64)
    texts = some_texts()
    for turn in range(2):  # the second time from the memo
        ids, sizes = encoder.encode(texts, list(range(len(texts))))
        at = 0
        for doc_id, (text, n) in enumerate(zip(texts, sizes.tolist(), strict=True)):
            want = []
            start = stirred(doc_id ^ 9)
            for i, word in enumerate(encoder.parts(text)):
                key = stirred((stirred((start + i) & ALL) * 0x9E3779B97F4A7C15 + 9) & ALL)
                want += [library.piece_to_id(f"<0x{b:02X}>") for b in "▁".encode()] if word == "\0" else plainly(library, word, key, limit)
            assert ids[at : at + n].tolist() == want, (turn, text)
            at += n
        assert at == len(ids)


def test_round_trips_and_the_library(docs_for_dropout):
    library = sentencepiece.SentencePieceProcessor(model_file=PATH)
    docs, rows = docs_for_dropout
    plain = {r["doc_id"]: r["ids"] for r in merge_dropout.encode(docs, dropout=0.0).collect()}
    for doc_id, text in rows:
        if "▁" not in (text or ""):  # the library takes a literal mark for a blank
            assert plain[doc_id] == library.encode(text or ""), doc_id
    varied = merge_dropout.encode(docs)
    assert sorted((r["doc_id"] or -1, r["text"]) for r in merge_dropout.decode(varied).collect()) == sorted((i or -1, t or "") for i, t in rows)
    assert sorted(map(str, varied.collect())) == sorted(map(str, merge_dropout.encode(docs.repartition(3)).collect()))
    assert all(r["lossless"] for r in merge_dropout.round_trips(docs).collect())


@pytest.fixture
def docs_for_dropout(spark):
    rows = [(i, t) for i, t in enumerate([None, *some_texts(), "y " * 3000, "x" * 30_000])] + [(None, "no id")]
    return spark.createDataFrame([(i, t, [1]) for i, t in rows], "doc_id long, text string, ids array<int>"), rows


def test_every_occurrence_draws_its_own_merges():
    encoder = merge_dropout.Encoder(PATH)
    plain = merge_dropout.Encoder(PATH, 0.0)
    whole = plain.encode(["something"], [0])[0].tolist()
    node = plain.root["▁something"]
    steps = int(plain.steps.spans(np.array([node]))[1][0])
    made = [tuple(encoder.encode(["something"], [i])[0].tolist()) for i in range(600)]
    changed = sum(m != tuple(whole) for m in made) / len(made)
    assert 0.5 * (1 - 0.9**steps) < changed <= 1 - 0.9**steps + 0.06
    assert len(set(made)) > 8
    # one text repeats its words, each with draws of its own
    ids, _ = encoder.encode(["something " * 500], [1])
    assert len(ids) > 500 * len(whole) * 1.05


def test_a_full_memo_starts_anew():
    small, large = merge_dropout.Encoder(PATH, 0.3, memo=5), merge_dropout.Encoder(PATH, 0.3)
    for i, text in enumerate(some_texts()):
        assert small.encode([text], [i])[0].tolist() == large.encode([text], [i])[0].tolist()
