"""Secret scans: pattern spans, and values near credential words by guessing cost.

How many guesses a value takes is the least over all ways to cut it into known
words, dates, repeats, keyboard walks and arbitrary rest: a dynamic programme
over positions in log10. Words are ranked common parts of passwords, then the
whole words of the public vocabularies. A value that would be guessed soon is a placeholder.
"""

from __future__ import annotations

import base64
import hashlib
import json
import math
import re
from collections.abc import Iterable, Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nullfuse.shipping import ship

from .common import documents, ids_and_text, slices, texts_of
from .tokens import tokenizer_path

#: The base kinds (fixed values of the contract): pattern, group of the span, least length.
_KEY = "(?:" + "|".join("".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in w) for w in ("password", "passwd", "secret", "token", "api_?key")) + ")"
BASE = (
    ("assign", re.compile(_KEY + r"""["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), 1, 6),
    ("access", re.compile(r"AKIA[A-Z0-9]+"), 0, 20),
    ("hex", re.compile(r"[0-9a-f]+"), 0, 24),
)
_HEX_RUN = re.compile(r"[0-9a-f]{24,}")
#: Contexts that the method adds; group 1 is the value, to its end however long it is.
CONTEXTS = (
    ("guess", re.compile(r"""(?a:\b)(?i:pwd|pass|passphrase|passcode|credentials?|private_?key|access_?key|auth|client_?secret|pin|mot\x20de\x20passe|contrase(?:ñ|n)a|passwort|kennwort)(?a:\b)["']?\x20*[:=]\x20*["']?([^\s"'<>,;]{6,})""")),
    ("said", re.compile(r"""(?a:\b)(?i:password|passwd|pwd|passphrase|passcode)(?a:\b)\x20+(?:is|was)(?::\x20*|\x20+)["'`]?([^\s"'`<>,;]{6,})""")),
    ("url", re.compile(r"""[A-Za-z][A-Za-z0-9+.-]{1,20}://[^\s/:@"']+:([^\s/@"']{6,})@""")),
    ("bearer", re.compile(r"""(?:Bearer|Basic)\x20+([A-Za-z0-9+/_.=-]{12,})""")),
)
#: A value is reported if log10 of its guesses is at least this.
MIN_GUESSES = 8.0
ORDER = {k: i for i, k in enumerate(("assign", "access", "hex", "guess", "said", "url", "bearer"))}

#: Common parts of passwords, most common first (fixed values).
WORDS = (
    "password 123456 12345678 qwerty abc123 monkey letmein dragon 111111 baseball iloveyou trustno1 sunshine master welcome shadow ashley football jesus "
    "michael ninja mustang admin login princess solo starwars secret token key test demo example sample changeme default user root guest pass word love "
    "hello world freedom whatever computer internet summer winter spring autumn monday friday january april june july august september october november "
    "december orange banana cheese coffee pepper flower killer batman superman pokemon jordan harley hunter ranger buster soccer hockey george thomas "
    "charlie andrew michelle jessica daniel matthew joshua robert william maggie ginger cookie tigger snoopy dakota phoenix diamond silver golden purple "
    "yellow blue green black white red none null true false your here insert placeholder redacted xxxx private public access client server database "
    "config local remote staging production release"
).split()
#: Vocabularies whose whole words follow, most common first; ranks count on.
VOCABULARIES = ("byte_bpe_50k.tiktoken", "byte_bpe_multi_50k.tiktoken", "word_bpe_49k.json", "piece_bpe_32k.model")
_ALIKE = str.maketrans("013457@$!", "oieastasi")
_ROWS = ("1234567890", "qwertyuiop", "asdfghjkl", "zxcvbnm")
_NEAR: dict[str, set[str]] = {}
for _r, _row in enumerate(_ROWS):
    for _i, _c in enumerate(_row):
        _NEAR[_c] = {_ROWS[r][i] for r in (_r - 1, _r, _r + 1) if 0 <= r < 4 for i in (_i - 1, _i, _i + 1) if 0 <= i < len(_ROWS[r]) and (r, i) != (_r, _i)}
_DATES = re.compile(r"(?:19|20)\d\d[-/._]?(?:0[1-9]|1[0-2])[-/._]?(?:0[1-9]|[12]\d|3[01])|(?:0[1-9]|[12]\d|3[01])[-/._]?(?:0[1-9]|1[0-2])[-/._]?(?:19|20)\d\d|(?:19|20)\d\d")


def vocabulary_words(name: str) -> list[tuple[int, str]]:
    """(rank, word) of a vocabulary's pieces that are whole words."""
    path = tokenizer_path(name)
    if name.endswith(".tiktoken"):
        with open(path, "rb") as lines:
            pieces = [(int(rank), base64.b64decode(piece).decode("utf-8", "replace")) for piece, rank in map(bytes.split, lines)]
        return [(rank, piece[1:]) for rank, piece in pieces if piece.startswith(" ")]
    if name.endswith(".json"):
        with open(path, encoding="utf-8") as text:
            return [(rank, piece.removesuffix("</w>")) for piece, rank in json.load(text)["model"]["vocab"].items() if piece.endswith("</w>")]
    import sentencepiece

    held = sentencepiece.SentencePieceProcessor(model_file=path)
    return [(rank, piece[1:]) for rank, piece in enumerate(map(held.id_to_piece, range(held.get_piece_size()))) if piece.startswith("▁")]


@cache
def ranks() -> tuple[dict[str, int], int]:
    """Rank of each known word of three letters or more, in lower case, and the length of the longest."""
    words = sorted((rank, i, w.lower()) for i, name in enumerate(VOCABULARIES) for rank, w in vocabulary_words(name))
    rank: dict[str, int] = {}
    for w in [*WORDS, *(w for _, _, w in words if len(w) >= 3 and w.isalpha())]:
        rank.setdefault(w, len(rank) + 1)
    return rank, max(map(len, rank))


def _alphabet(value: str) -> float:
    kinds = ((r"[a-z]", 26), (r"[A-Z]", 26), (r"[0-9]", 10), (r"[^A-Za-z0-9]", 33))
    if re.fullmatch(r"[0-9a-f]+", value):
        return 16.0
    return float(sum(n for p, n in kinds if re.search(p, value))) or 1.0


def _alike_from(codes: np.ndarray, apart: int) -> np.ndarray:
    """For each place the number of places on which the characters equal those ``apart`` further."""
    n = len(codes)
    same = np.zeros(n + 1, bool)
    same[: n - apart] = codes[apart:] == codes[:-apart]
    stop = np.where(same, n, np.arange(n + 1))
    return np.minimum.accumulate(stop[::-1])[::-1][:n] - np.arange(n)


def _run_starts(codes: np.ndarray, unit: int) -> list[int]:
    """For each end the least start of a run of that period which reaches it (itself: none); empty without any run."""
    n = len(codes)
    run = _alike_from(codes, unit)
    if not (run > 0).any():
        return []
    least = np.arange(n + 1)
    starts = np.flatnonzero(run)
    np.minimum.at(least, starts + run[starts] + unit, starts)
    least = least.tolist()
    for j in range(n - 1, 0, -1):  # a run that ends later also ends here
        if least[j + 1] < j:
            least[j] = min(least[j], least[j + 1])
    return least


class _Runs:
    """Least best[i] + log10((j - i) / unit) + price over starts i of a run, ``few`` units or more before j.

    A later start costs less at first, and an earlier one overtakes it at most once and
    for good, since logarithms flatten. So each remainder of the unit has a stack of
    starts, the best now on top, below it those that overtake later: each start comes and
    goes once, and a run of any length takes linear time.
    """

    def __init__(self, starts: list[int], unit: int, few: int, price: float):
        self.starts, self.unit, self.lead, self.price = starts, unit, unit * few, price
        self.at = -1
        self.stacks: list[list[tuple[int, float]]] = []

    def least(self, j: int, best: list[float]) -> float:
        start = self.starts[j]
        i = j - self.lead
        if i < start:
            return math.inf
        if start != self.at:
            self.at, self.stacks = start, [[] for _ in range(self.unit)]
        stack = self.stacks[i % self.unit]  # (start, place from which the one below is better)
        while stack and stack[-1][1] <= j:
            stack.pop()
        while True:
            if not stack:
                stack.append((i, math.inf))
                break
            top, until = stack[-1]
            ahead = best[top] + math.log10(j - top) - best[i] - math.log10(j - i)
            if ahead <= 0:
                break
            more = (best[top] - best[i]) * math.log(10)
            overtakes = math.inf if more >= 0 else i + (i - top) / math.expm1(min(-more, 700.0))
            if overtakes < until:
                stack.append((i, overtakes))
                break
            stack.pop()  # what is below overtakes the new start before the top does
        top = stack[-1][0]
        return best[top] + math.log10((j - top) // self.unit) + self.price


#: Cost of a walk of so many steps, where each is still counted.
_WALKING = [math.log10(47.0 * max(i, 1)) + i * math.log10(2) for i in range(12)]


def guess_cost(value: str) -> float:
    """log10 of the guesses that the cheapest segmentation of the value takes.

    A segment is a known word (its rank, doubled for capitals and for look-alikes), a
    date, a part repeated (the part and the number of times), a walk over neighbouring
    keys, or a character guessed alone. Runs of repeats and walks are tried with every
    start and end, in time that grows with the length, so long values take no cut.
    """
    n, low = len(value), value.lower()
    if len(low) != n:  # a capital that has two small letters
        low = "".join(c.lower() if len(c.lower()) == 1 else c for c in value)
    known, longest = ranks()
    plain = low.translate(_ALIKE)
    each = math.log10(_alphabet(value)) if value else 0.0
    ending: list[list[tuple[int, float]]] = [[] for _ in range(n + 1)]
    for i in range(n):
        for j in range(i + 3, min(n, i + longest) + 1):
            rank = known.get(low[i:j]) or known.get(plain[i:j])
            if rank:
                changed = (value[i:j] != low[i:j]) + (low[i:j] not in known)
                ending[j].append((i, math.log10(rank * 2**changed + 1)))
        if m := _DATES.match(value, i):
            ending[m.end()].append((i, math.log10(365 * 120 * 4) if m.end() - i > 4 else math.log10(120)))
    # walk[j]: least start of a walk over neighbouring keys that ends at j
    walk = list(range(n + 1))
    for j in range(2, n + 1):
        if low[j - 1] in _NEAR.get(low[j - 2], ()):
            walk[j] = walk[j - 1] if walk[j - 1] < j - 1 else j - 2
    # a run's least start for each end; a walk's first twelve steps cost more than their number, so they are tried one by one
    codes = np.frombuffer(value.encode("utf-32-le", "surrogatepass"), "<u4")
    walks = _Runs(walk, 1, 12, math.log10(47.0 * 2**12)) if any(j - s >= 12 for j, s in enumerate(walk)) else None
    repeated = [_Runs(starts, unit, max(2, -(-3 // unit)), unit * each) for unit in range(1, min(8, n // 2) + 1) if (starts := _run_starts(codes, unit))]
    runs = [walks, *repeated] if walks else repeated
    best = [0.0] * (n + 1)
    for j in range(1, n + 1):
        cost = best[j - 1] + each
        for i, c in ending[j]:
            cost = min(cost, best[i] + c)
        for steps in range(3, min(j - walk[j], 11) + 1):
            cost = min(cost, best[j - steps] + _WALKING[steps])
        for run in runs:
            cost = min(cost, run.least(j, best))
        best[j] = cost
    return best[n]


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the base patterns, leftmost and without overlap in a kind."""
    found = []
    if "=" in text or ":" in text:
        kind, pattern, group, least = BASE[0]
        found += [(kind, *m.span(group)) for m in pattern.finditer(text) if m.end(group) - m.start(group) >= least]
    if "AKIA" in text:
        kind, pattern, group, least = BASE[1]
        found += [(kind, *m.span(group)) for m in pattern.finditer(text) if m.end(group) - m.start(group) >= least]
    found += [("hex", *m.span()) for m in _HEX_RUN.finditer(text)]  # a run is matched whole, so short runs can go at once
    return found


def scan(text: str, min_guesses: float = MIN_GUESSES) -> tuple[list[tuple[str, int, int]], list[tuple[str, int, int]], float]:
    """Base spans, all spans, and the greatest guessing cost among credential values."""
    base = sorted(base_spans(text), key=lambda s: (s[1], ORDER[s[0]]))
    most, more = 0.0, []
    for kind, start, end in base:
        if kind == "assign":
            most = max(most, guess_cost(text[start:end]))
    if ":" in text or "=" in text or "earer " in text or "asic " in text or " is" in text or " was" in text:
        known = {(s, e) for _, s, e in base}
        for kind, pattern in CONTEXTS:
            for m in pattern.finditer(text):
                if m.span(1) not in known:
                    cost = guess_cost(m[1])
                    most = max(most, cost)
                    if cost >= min_guesses:
                        more.append((kind, *m.span(1)))
    return base, sorted(base + more, key=lambda s: (s[1], ORDER[s[0]])), most


def _joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def find_secrets(docs: DataFrame, min_guesses: float = MIN_GUESSES) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_spans, guesses_log10 for every row.

    Null text is empty: no spans, the digest of the empty string. Offsets count
    code points, ends excluded. Repeated rows get a row each; a null doc_id stays
    null; extra columns are not read; an empty table gives an empty result.
    """

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            rows: list[tuple] = []
            for text in texts_of(part):
                base, every, most = scan(text, min_guesses)
                kinds = [k for k, _, _ in base]
                rows.append((*map(kinds.count, ("assign", "access", "hex")), hashlib.sha256(_joined(base).encode()).hexdigest(), _joined(every), len(every), most))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.float64())
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True))], ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_spans", "guesses_log10"])

    return ids_and_text(docs).mapInArrow(own, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_spans long, guesses_log10 double")


def redact(docs: DataFrame, min_guesses: float = MIN_GUESSES, mask: str = "[SECRET]") -> DataFrame:
    """docs with every span replaced by the mask (overlapping spans by one); all rows
    and columns stay, n_chars follows the text. Null text stays null; repeated rows
    are masked alike; an empty table gives an empty result."""
    ship(docs.sparkSession)

    def own(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            texts = part.column("text").to_pylist()
            for i, text in enumerate(texts):
                spans = scan(text, min_guesses)[1] if text else []
                pieces, at = [], 0
                for _, start, end in spans:
                    if start >= at:
                        pieces += [text[at:start], mask]
                    at = max(at, end)
                if spans:
                    texts[i] = "".join([*pieces, text[at:]])
            yield part.set_column(part.schema.get_field_index("text"), "text", pa.array(texts, pa.string()))

    done = docs.mapInArrow(own, docs.schema)
    return done.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else done


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_secrets(documents(spark, sf_dir))
