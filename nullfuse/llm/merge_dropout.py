"""SentencePiece BPE encoding with seeded merge-dropout, and decoding.

Candidate merges of a word wait in an agenda, best score first, leftmost among
equals. A candidate that comes up is skipped for good if a keyed hash of its
place and piece is under the dropout rate, else it is merged and its new
neighbours join. The key is a hash of seed, document and word number, so every
occurrence draws anew and an encoding can be repeated anywhere. What comes up
depends on the word and on what was skipped before, so a memo holds a tree of
skips for each word: occurrences only draw, and new branches of a batch take
their steps together in numpy.
"""

from __future__ import annotations

import heapq
import re
import zlib
from collections.abc import Callable, Iterable, Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import documents, ids_and_text, slices, texts_of
from .tokens import tokenizer_path
from .words import mixed

DROPOUT = 0.1
SEED = 2026
#: Longer words take their steps one by one.
TOGETHER = 48
#: Nodes of a memo before it starts anew.
MEMO = 400_000
_ALL = (1 << 64) - 1
_NONE = np.int32(2**31 - 1)
_LETTER = 1 << 16  # a character without a piece
_SPACE = "▁"
_LETTERS = "A-Za-zÀ-ÖØ-öø-ÿ"

_K = [np.uint64(k) for k in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)]
_SPREAD = np.int64(0x2545F4914F6CDD1D)


class Pieces:
    """Vocabulary of a SentencePiece BPE model: ids, ranks and the merges that give each piece."""

    def __init__(self, path: str):
        import sentencepiece

        held = sentencepiece.SentencePieceProcessor(model_file=path)
        n = held.get_piece_size()
        self.text = [held.id_to_piece(i) for i in range(n)]
        normal = [i for i in range(n) if not (held.is_control(i) or held.is_unknown(i) or held.is_byte(i) or held.is_unused(i))]
        self.id = {self.text[i]: i for i in normal}
        self.byte = [held.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.value = {i: b for b, i in enumerate(self.byte)}
        if any(_SPACE in p.lstrip(_SPACE) or "\n" in p for p in self.id):
            raise ValueError("pieces of this vocabulary span words")
        # a letter and a mark that no piece joins part as well
        stops = "".join(c for c in ".,!?" if not any(re.search(f"[{_LETTERS}]{re.escape(c)}", p) for p in self.id))
        before = f"[^{_SPACE}\n]*?[{_LETTERS}](?=[{stops}])|" if stops else ""
        self.part = re.compile(f"\n|{_SPACE}*(?:{before}[^{_SPACE}\n]+)|{_SPACE}+")
        pairs = [(self.id[p[:k]] << 17 | self.id[p[k:]], i) for p, i in self.id.items() for k in range(1, len(p)) if p[:k] in self.id and p[k:] in self.id]
        pairs.sort()
        self.pair = dict(pairs)
        self.keys = np.array([k for k, _ in pairs], np.int64)
        self.made = np.array([i for _, i in pairs], np.int32)
        self.maybe = np.zeros(1 << 20, bool)
        self.maybe[(self.keys * _SPREAD) >> 44 & 0xFFFFF] = True
        single = {ord(p): i for p, i in self.id.items() if len(p) == 1}
        self.letter = np.full(max(single) + 2, _LETTER, np.int32)  # the last one stands for all beyond
        self.letter[list(single)] = list(single.values())
        order = sorted(normal, key=lambda i: -held.get_score(i))
        self.rank = np.zeros(n, np.int32)
        self.rank[order] = np.arange(len(order))

    def merged(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Piece of each pair, -1 for none."""
        key = (left.astype(np.int64) << 17 | np.maximum(right, 0)).ravel()
        some = np.flatnonzero(self.maybe[(key * _SPREAD) >> 44 & 0xFFFFF] & (left.ravel() >= 0) & (right.ravel() >= 0))
        at = np.minimum(np.searchsorted(self.keys, key[some]), len(self.keys) - 1)
        out = np.full(len(key), -1, np.int32)
        out[some] = np.where(self.keys[at] == key[some], self.made[at], -1)
        return out.reshape(left.shape)

    def letters(self, word: str) -> list[int]:
        get = self.id.get
        return [get(c, _LETTER) for c in word]

    def letters_of(self, words: list[str]) -> np.ndarray:
        """letters() of all words, one after the other."""
        codes = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4")
        return self.letter[np.minimum(codes, len(self.letter) - 1)]

    def decode(self, ids: Iterable[int]) -> str:
        """Text of ids: the blank put before the first word goes again."""
        out = bytearray()
        for i in ids:
            b = self.value.get(i)
            out += self.text[i].replace(_SPACE, " ").encode() if b is None else bytes((b,))
        text = out.decode("utf-8", "replace")
        return text[1:] if text.startswith(" ") else text


def _salt(start: np.ndarray, end: np.ndarray, piece: np.ndarray) -> np.ndarray:
    """What place and piece of a candidate give to its key."""
    return start.astype(np.uint64) * _K[0] ^ end.astype(np.uint64) * _K[1] ^ piece.astype(np.uint64) * _K[2]


def _draw(key: int, limit: int) -> Callable[[int, int, int], bool]:
    """Whether the word occurrence of that key skips a candidate (start, end, piece)."""

    def skips(start: int, end: int, piece: int) -> bool:
        x = (key ^ (start * int(_K[0])) ^ (end * int(_K[1])) ^ (piece * int(_K[2]))) & _ALL
        x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & _ALL
        x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & _ALL
        return (x ^ (x >> 31)) < limit

    return skips


def agenda(pieces: Pieces, word: str, skips: Callable[[int, int, int], bool], steps: list | None = None) -> list[tuple[int, int]]:
    """(piece, start) of one word, candidate by candidate; each (start, end, piece) that comes up joins ``steps``."""
    ids = pieces.letters(word)
    starts, before, after = list(range(len(ids))), list(range(-1, len(ids) - 1)), list(range(1, len(ids) + 1))
    alive, ends, heap, rank = [True] * len(ids), list(range(1, len(ids) + 1)), [], pieces.rank

    def offer(i: int) -> None:
        j = after[i] if i >= 0 else len(ids)
        if j < len(ids) and (m := pieces.pair.get(ids[i] << 17 | ids[j])) is not None:
            heapq.heappush(heap, (int(rank[m]), i, j, ids[i], ids[j], m))

    for i in range(len(ids) - 1):
        offer(i)
    while heap:
        _, i, j, a, b, m = heapq.heappop(heap)
        if not (alive[i] and alive[j] and after[i] == j and (ids[i], ids[j]) == (a, b)):
            continue
        if steps is not None:
            steps.append((starts[i], ends[j], m))
        if skips(starts[i], ends[j], m):
            continue
        ids[i], ends[i], alive[j], after[i] = m, ends[j], False, after[j]
        if after[i] < len(ids):
            before[after[i]] = i
        if before[i] >= 0:
            offer(before[i])
        offer(i)
    return [(ids[i], starts[i]) for i in range(len(ids)) if alive[i]]


def _packed(start: np.ndarray, end: np.ndarray, piece: np.ndarray) -> np.ndarray:
    """A candidate of a word of at most TOGETHER characters as one number."""
    return (start.astype(np.int64) << 32 | end.astype(np.int64) << 24) | piece.astype(np.int64)


def together(pieces: Pieces, letters: np.ndarray, lengths: np.ndarray, forced: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The pieces that agenda() gives for words of at most TOGETHER known letters, in common steps:
    all pieces one after the other, how many each word has, and rows (word, start, end, piece)
    of what comes up. ``forced`` has a row for each word: the packed candidates to skip."""
    n, width = len(lengths), int(lengths.max())
    wide = width + 2  # a place after the last letter and one before the first
    ids = np.full((n, wide), -1, np.int32)
    ids[np.arange(wide) < lengths[:, None]] = letters
    made = np.full((n, wide), -1, np.int32)
    made[:, :-1] = pieces.merged(ids[:, :-1], ids[:, 1:])
    rank = np.where(made >= 0, pieces.rank[made], _NONE)
    after = np.tile(np.arange(1, wide + 1), (n, 1))
    before = np.tile(np.append(wide - 1, np.arange(wide - 1)), (n, 1))
    flat_ids, flat_made, flat_rank, flat_after, flat_before = (x.reshape(-1) for x in (ids, made, rank, after, before))
    steps = [np.zeros((0, 4), np.int64)]
    row = np.arange(n)
    while True:
        ranks = rank[row]
        at = ranks.argmin(1)
        live = ranks[np.arange(len(row)), at] < _NONE
        row, at = row[live], at[live]
        if not len(row):
            break
        base = row * wide
        here = base + at
        piece, right = flat_made[here], base + flat_after[here]
        end = flat_after[right]
        steps.append(np.stack([row, at, end, piece], axis=1))
        skipped = (forced[row] == _packed(at, end, piece)[:, None]).any(axis=1)
        flat_rank[here[skipped]] = _NONE
        base, at, here, piece, right, end = (x[~skipped] for x in (base, at, here, piece, right, end))
        flat_ids[here], flat_ids[right], flat_rank[right] = piece, -1, _NONE
        flat_after[here], flat_before[base + end] = end, at
        first = base + flat_before[here]
        for where, m in ((here, pieces.merged(piece, flat_ids[base + end])), (first, pieces.merged(flat_ids[first], piece))):
            flat_made[where], flat_rank[where] = m, np.where(m >= 0, pieces.rank[m], _NONE)
    return ids[ids >= 0], (ids >= 0).sum(1), np.concatenate(steps)


def ranges(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """first, first + 1, ... of each range, one range after the other."""
    ends = np.cumsum(size)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(first - ends + size, size)


class _Rows:
    """A growing array of numbers."""

    def __init__(self, kind: type):
        self.held, self.n = np.zeros(1 << 12, kind), 0

    def add(self, values: np.ndarray) -> None:
        while self.n + len(values) > len(self.held):
            self.held = np.concatenate([self.held, np.zeros_like(self.held)])
        self.held[self.n : self.n + len(values)] = values
        self.n += len(values)


class _Lists(_Rows):
    """A growing list of arrays."""

    def __init__(self, kind: type):
        super().__init__(kind)
        self.first = _Rows(np.int64)
        self.first.add(np.zeros(1, np.int64))

    def extend(self, values: np.ndarray, sizes: np.ndarray) -> None:
        self.first.add(self.n + np.cumsum(sizes))
        self.add(values)

    def spans(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        first = self.first.held[at]
        return first, self.first.held[at + 1] - first

    def take(self, at: np.ndarray) -> np.ndarray:
        return self.held[ranges(*self.spans(at))]


class Encoder:
    """Ids of texts with a memo of the ways that words have taken.

    A node of the memo is a word and the candidates it has skipped so far; it holds the ids
    if nothing more is skipped, and the candidates that still come up. Every occurrence
    draws for those by its own key, and the first it skips leads to the next node.
    """

    def __init__(self, path: str, dropout: float = DROPOUT, seed: int = SEED, memo: int = MEMO):
        self.pieces = Pieces(path)
        self.limit = np.uint64(min(int(dropout * 2**64), 2**64 - 1))
        self.seed, self.most = np.uint64(seed), memo
        self.forget()

    def forget(self) -> None:
        self.root: dict[str, int] = {}
        self.odd: dict[int, str] = {}  # words with letters to spell in bytes
        self.letters = _Lists(np.int32)  # of each word
        self.word, self.parent, self.own = _Rows(np.int64), _Rows(np.int64), _Rows(np.int64)  # of each node; own: the last candidate skipped
        self.ids, self.steps = _Lists(np.int32), _Lists(np.int64)
        self.salts, self.next = _Rows(np.uint64), _Rows(np.int64)  # of each step; next: the node that skips it

    def _pack(self, word: str, made: list[tuple[int, int]]) -> list[int]:
        ids: list[int] = []
        for piece, start in made:
            if piece == _LETTER:
                ids += [self.pieces.byte[b] for b in word[start].encode()]
            else:
                ids.append(piece)
        return ids

    def parts(self, text: str) -> list[str]:
        """Words with the blanks before them; a literal ▁ is a part of its own, marked by a leading NUL."""
        if not text:
            return []
        if _SPACE not in text:
            return self.pieces.part.findall(f"{_SPACE}{text.replace(' ', _SPACE)}")
        out = []
        for i, run in enumerate((" " + text).split(_SPACE)):
            if i:
                out.append("\0")
            out += self.pieces.part.findall(run.replace(" ", _SPACE))
        return out

    def _add(self, ids: np.ndarray, sizes: np.ndarray, steps: np.ndarray, counts: np.ndarray) -> None:
        self.ids.extend(ids, sizes)
        self.steps.extend(steps, counts)
        self.salts.add(_salt(steps >> 32, steps >> 24 & 255, steps & 0xFFFFFF))
        self.next.add(np.full(len(steps), -1))

    def _grow(self, word: np.ndarray, parent: np.ndarray, own: np.ndarray) -> np.ndarray:
        """Numbers of new nodes."""
        sizes = self.letters.spans(word)[1]
        odd = np.isin(word, np.fromiter(self.odd, np.int64, len(self.odd)))
        order = np.lexsort([sizes, odd])
        number = np.empty(len(order), np.int64)
        number[order] = self.word.n + np.arange(len(order))
        word, parent, own, sizes = word[order], parent[order], own[order], sizes[order]
        for rows, values in ((self.word, word), (self.parent, parent), (self.own, own)):
            rows.add(values)
        chain, at = [own], parent
        while (at >= 0).any():
            chain.append(np.where(at >= 0, self.own.held[at], -1))
            at = np.where(at >= 0, self.parent.held[at], -1)
        forced = np.stack(chain, axis=1)
        known = len(word) - int(odd.sum())
        for low in range(0, known, 8192):
            part = slice(low, min(low + 8192, known))
            no = forced[part]
            made, n, rows = together(self.pieces, self.letters.take(word[part]), sizes[part], no)
            rows = rows[np.argsort(rows[:, 0], kind="stable")]
            owner, packed = rows[:, 0], _packed(rows[:, 1], rows[:, 2], rows[:, 3])
            # what came up before the last skip is settled
            passed = np.concatenate([np.zeros(1, np.int64), np.cumsum(packed == no[owner, 0])])
            passed = passed[1:] > passed[np.searchsorted(owner, owner)]
            open_ = (passed | (no[owner, 0] < 0)) & ~(no[owner] == packed[:, None]).any(axis=1)
            self._add(made, n, packed[open_], np.bincount(owner[open_], minlength=len(n)))
        for i in range(known, len(word)):
            text, no = self.odd[int(word[i])], forced[i][forced[i] >= 0].tolist()
            up: list = []
            made = self._pack(text, agenda(self.pieces, text, lambda a, b, m, no=no: a << 32 | b << 24 | m in no, up))
            up = [a << 32 | b << 24 | m for a, b, m in up]
            up = [c for c in up[up.index(no[0]) + 1 if no else 0 :] if c not in no]
            self._add(np.array(made, np.int32), np.array([len(made)]), np.array(up, np.int64), np.array([len(up)]))
        return number

    def _learn(self, words: list[str]) -> None:
        """Nodes of words that have not been met."""
        first = self.letters.first.n - 1
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        letters = self.pieces.letters_of(words)
        self.letters.extend(letters, sizes)
        for i in np.unique(np.repeat(np.arange(len(words)), sizes)[letters == _LETTER]).tolist():
            self.odd[first + i] = words[i]
        none = np.full(len(words), -1)
        self.root.update(zip(words, self._grow(first + np.arange(len(words)), none, none).tolist(), strict=True))

    def _first_skips(self, node: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The occurrences that skip a candidate of their node, and the place of the first one."""
        who, step = [], []
        for low in range(0, len(node), 100_000):
            start, n = self.steps.spans(node[low : low + 100_000])
            which, at = np.repeat(np.arange(len(n)), n), ranges(start, n)
            hits = np.flatnonzero(mixed(keys[low + which] ^ self.salts.held[at]) < self.limit)
            hits = hits[np.concatenate([np.ones(min(1, len(hits)), bool), which[hits[1:]] != which[hits[:-1]]])]
            who.append(low + which[hits])
            step.append(at[hits])
        none = np.zeros(0, np.int64)
        return np.concatenate([none, *who]), np.concatenate([none, *step])

    def nodes(self, words: list[str], keys: np.ndarray) -> np.ndarray:
        """The last node of each occurrence."""
        new = set(words).difference(self.root)
        if new:
            self._learn(sorted(new))
        node = np.fromiter(map(self.root.__getitem__, words), np.int64, len(words))
        left = np.arange(len(node) if self.limit else 0)
        while len(left):
            who, step = self._first_skips(node[left], keys[left])
            left = left[who]
            new = np.unique(step[self.next.held[step] < 0])
            if len(new):
                owner = np.searchsorted(self.steps.first.held[: self.steps.first.n], new, "right") - 1
                self.next.held[new] = self._grow(self.word.held[owner], owner, self.steps.held[new])
            node[left] = self.next.held[step]
        return node

    def encode(self, texts: list[str], doc_ids: list[int | None]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, one after the other, and how many each has."""
        if self.word.n > self.most:
            self.forget()
        split = [self.parts(t) for t in texts]
        flat = [w for own in split for w in own]
        starts = mixed(np.array([(i or 0) & _ALL for i in doc_ids], np.uint64) ^ self.seed)
        sizes = np.fromiter(map(len, split), np.int64, len(split))
        ends = np.cumsum(sizes)
        place = (np.arange(len(flat)) - np.repeat(ends - sizes, sizes)).astype(np.uint64)
        keys = mixed(mixed(np.repeat(starts, sizes) + place) * _K[0] + self.seed)
        lengths = np.fromiter(map(len, flat), np.int64, len(flat))
        extra: list[list[int]] = [[self.pieces.byte[b] for b in _SPACE.encode()]]
        which = np.full(len(flat), -1)
        for i in np.flatnonzero(lengths > TOGETHER).tolist():  # rarely alike: one by one
            extra.append(self._pack(flat[i], agenda(self.pieces, flat[i], _draw(int(keys[i]), int(self.limit)))))
            which[i] = len(extra) - 1
        if "\0" in flat:
            which[[i for i, w in enumerate(flat) if w == "\0"]] = 0
        usual = np.flatnonzero(which < 0)
        words = flat if len(usual) == len(flat) else [flat[i] for i in usual.tolist()]
        first, n = np.zeros(len(flat), np.int64), np.zeros(len(flat), np.int64)
        first[usual], n[usual] = self.ids.spans(self.nodes(words, keys[usual]))
        other = np.flatnonzero(which >= 0)
        extra_sizes = np.fromiter(map(len, extra), np.int64, len(extra))
        first[other], n[other] = (self.ids.n + np.cumsum(extra_sizes) - extra_sizes)[which[other]], extra_sizes[which[other]]
        table = np.concatenate([self.ids.held[: self.ids.n], *(np.array(x, np.int32) for x in extra)]) if len(other) else self.ids.held
        totals = np.append(0, np.cumsum(n))
        return table[ranges(first, n)], totals[ends] - totals[ends - sizes]


@cache
def shared_encoder(path: str, dropout: float, seed: int) -> Encoder:
    """One encoder for all tasks of a Python worker."""
    return Encoder(path, dropout, seed)


def encode(docs: DataFrame, dropout: float = DROPOUT, seed: int = SEED, path: str | None = None) -> DataFrame:
    """doc_id, ids (array<int>) for every row; dropout 0 gives the library's encoding.

    Null and empty text has no ids; a null doc_id counts as 0 for the keys; repeated rows are encoded alike; extra columns are not read; an empty
    table gives an empty result. A literal ▁ is spelled in bytes, so that decoding
    gives it back.
    """

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = shared_encoder(path or tokenizer_path("piece_bpe_32k.model"), dropout, seed)
        for part in slices(batches):
            ids, sizes = encoder.encode(texts_of(part), part.column("doc_id").to_pylist())
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes)), pa.int32()), pa.array(ids))], ["doc_id", "ids"])

    return ids_and_text(docs).mapInArrow(own, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text of (doc_id, ids); null ids give null."""

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = Pieces(path or tokenizer_path("piece_bpe_32k.model"))
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([None if i is None else pieces.decode(i) for i in batch.column("ids").to_pylist()], pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(own, "doc_id long, text string")


def round_trips(docs: DataFrame, dropout: float = DROPOUT, seed: int = SEED, path: str | None = None) -> DataFrame:
    """doc_id, n_pieces, ids_crc32, lossless (decoding gives the text) for every row."""

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = path or tokenizer_path("piece_bpe_32k.model")
        varied = shared_encoder(at, dropout, seed)
        back = [bytes((varied.pieces.value[i],)) if i in varied.pieces.value else t.replace(_SPACE, " ").encode() for i, t in enumerate(varied.pieces.text)]
        for part in slices(batches):
            texts = texts_of(part)
            ids, sizes = varied.encode(texts, part.column("doc_id").to_pylist())
            whole = ids.astype("<u4").tobytes()
            spelled = list(map(back.__getitem__, ids.tolist()))
            rows, at = [], 0
            for text, n in zip(texts, sizes.tolist(), strict=True):
                rows.append((n, zlib.crc32(whole[4 * at : 4 * (at + n)]), b"".join(spelled[at : at + n])[1:] == text.encode()))
                at += n
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array(c, k) for c, k in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.bool_()), strict=True))], ["doc_id", "n_pieces", "ids_crc32", "lossless"])

    return ids_and_text(docs).mapInArrow(own, "doc_id long, n_pieces long, ids_crc32 long, lossless boolean")


def op4_merge_dropout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trips(documents(spark, sf_dir))
