"""Secret scan: three base patterns, and password guess costs in credential contexts.

A value that follows a credential word is segmented by dynamic programming into dictionary words,
dates, repeats, keyboard walks and brute-force spans, at the least total of log2 guesses plus a
small charge for each segment.  A value at or above ``MIN_BITS`` is a span of kind ``guess``.

Costs (log2 of guesses): a word by its rank in the list, plus capitals and look-alike digits; a
date by its span of years; a repeat by its unit and count; a walk by its start, length and turns;
brute force by the alphabet of its characters.  The list is a short one of password words and then
the whole words of a public tokenizer's vocabulary in the order of its ranks.

The least total is exact: each place keeps two states, ending in a brute-force span (which a next
character continues without a new charge) or in another segment, and segments of every length are
offered.  Repeats and walks cost the log of their length, so of two starts in one run that the
earlier once beats, the later can never win again, and in a walk an earlier start with more to pay for
turns never wins over a later one; only unbeaten starts offer their ends, which keeps time in
proportion to the value's length.

Cases: null and empty texts have no spans; values of any length are segmented whole; repeated rows
are scanned alike; an empty table gives no rows.  Offsets are code points, end exclusive.
"""

from __future__ import annotations

import base64
import hashlib
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from meshground.llm.arrow import over_texts, texts_of

# The base patterns and least lengths.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
ASSIGN_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")

# Words whose value is tried by guess cost, also at the end of a name (db_pwd, dbPassword); and authorisation schemes, which a blank ends.
CONTEXT = re.compile(
    r"""(?:(?<![A-Za-z0-9])|(?<=(?-i:[a-z0-9]))(?=(?-i:[A-Z])))(?:"""
    r"""(?:pwd|pass|passphrase|passcode|pin|login|credentials?|auth|bearer|private_?key|access_?key|client_?secret|user_?key|key|password|passwd|secret|token|api_?key)\b["']?[ \t]*(?:is[ \t]+|[:=]{1,2}>?[ \t]*)"""
    r"""|bearer[ \t]+|authorization["']?[ \t]*[:=][ \t]*["']?(?:[a-z]+[ \t]+)?)["'`]?([^\s"'`,;<>]{6,})""",
    re.ASCII | re.IGNORECASE,
)
CONTEXT_WORDS = ("pwd", "pass", "pin", "login", "credential", "auth", "bearer", "key", "secret", "token", "api")
KINDS = ("assign", "access", "hex", "guess")
MIN_BITS, SEGMENT_BITS = 36.0, 1.0

# Frequent password words, commonest first.
WORDS = (
    "password qwerty dragon monkey letmein master login princess welcome shadow sunshine football baseball admin hello "
    "secret love hunter ginger summer winter spring autumn test user guest root super computer internet "
    "changeme default example sample dummy public private token apikey service server client database "
    "the and for with your this that from key pass word life time year day man world work"
).split()
# Lines of keys, and characters written for letters.
LINES = ("1234567890", "qwertyuiop", "asdfghjkl", "zxcvbnm", "abcdefghijklmnopqrstuvwxyz", "1qaz", "2wsx", "3edc", "4rfv", "5tgb", "6yhn", "7ujm")
ALIKE = str.maketrans({"0": "o", "1": "l", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i"})
DATE = re.compile(r"(?:19|20)\d\d(?:[-/.]?(?:0[1-9]|1[0-2])(?:[-/.]?(?:0[1-9]|[12]\d|3[01]))?)?|(?:0[1-9]|[12]\d|3[01])[-/.]?(?:0[1-9]|1[0-2])[-/.]?(?:19|20)?\d\d")
_DIGITS = frozenset("0123456789")
UNITS, LEAST_WALK = range(1, 9), 3
#: A unit that itself repeats a shorter one never costs less than that one, repeated more often.
SHORTER = {u: [d for d in range(1, u) if u % d == 0] for u in UNITS}
WALK_BITS, TURN_BITS = math.log2(47), 2.0


def _ways() -> dict[str, int]:
    """Direction of each step from one key to the next: along a row or the alphabet, or down a column, and back."""
    out: dict[str, int] = {}
    for line in LINES:
        way = 1 if len(line) > 4 else 2
        for a, b in zip(line, line[1:], strict=False):
            out.setdefault(a + b, way)
            out.setdefault(b + a, -way)
    return out


WAY = _ways()


def least_repeats(unit: int) -> int:
    return 3 if unit == 1 else 2


LEAST = tuple((u, least_repeats(u)) for u in UNITS)


def _alphabet_bits(c: str) -> float:
    size = 10 if c.isdigit() else 26 if c.isascii() and c.isalpha() else 33 if c.isascii() else 100
    return math.log2(size)


class Dictionary:
    """Ranked words, with their first letters and lengths for a quick refusal."""

    def __init__(self, words: list[str]) -> None:
        self.rank: dict[str, int] = {}
        for w in words:
            self.rank.setdefault(w, len(self.rank) + 1)
        ends: dict[str, set[int]] = {}
        for w in self.rank:
            ends.setdefault(w[:3], set()).add(len(w))
        self.lengths = {k: sorted(v) for k, v in ends.items()}


def ranked_words(path: str | None = None) -> list[str]:
    """The password words, then the vocabulary's words of three letters or more that follow a blank, by rank."""
    if path is None:
        from meshground import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    more = []
    with open(path, "rb") as f:
        for line in f:
            token = base64.b64decode(line.split()[0])
            if len(token) > 3 and token[:1] == b" " and token[1:].isalpha() and token.isascii():
                more.append(token[1:].decode().lower())
    return WORDS + more


PLAIN = Dictionary(WORDS)


def word_bits(value: str, low: str, plain: str, i: int, j: int, rank: int) -> float:
    swaps = sum(a != b for a, b in zip(plain[i:j], low[i:j], strict=True))
    caps = sum(c.isupper() for c in value[i:j])
    return math.log2(rank + 1) + swaps + (min(caps, 1) + max(0, min(caps, j - i - caps) - 1))


def date_bits(size: int) -> float:
    return math.log2(130) + (math.log2(366) if size >= 6 else 0.0)


def guess_bits(value: str, words: Dictionary = PLAIN) -> tuple[float, list[tuple[int, int, str]]]:
    """Least log2 guesses of a value, with the segments that give it."""
    n, inf = len(value), math.inf
    if not n:
        return 0.0, []
    # lower() may lengthen a character; such a character stays as it is
    low = value.lower()
    if len(low) != n:
        low = "".join(c.lower() if len(c.lower()) == 1 else c for c in value)
    plain = low.translate(ALIKE)
    held: dict[str, float] = {}
    bits = [held[c] if c in held else held.setdefault(c, _alphabet_bits(c)) for c in value]
    upto = [0.0, *np.cumsum(bits).tolist()]
    code = np.frombuffer(value.encode("utf-32-le", "surrogatepass"), np.uint32)
    again: list[list[int]] = []  # for each unit, how many next places equal the place a unit later
    for u in UNITS:
        if n <= u:
            again.append([0] * n)
            continue
        stop = np.append(np.flatnonzero(code[:-u] != code[u:]), n - u)
        at = np.arange(n - u)
        again.append((stop[np.searchsorted(stop, at)] - at).tolist() + [0] * u)
    ways = [WAY.get(low[i : i + 2], 0) for i in range(n - 1)] + [0]
    walk_end, turns = [0] * n, [0] * n  # where the walk that holds a place ends, and turns up to it
    end = n
    for i in range(n - 1, -1, -1):
        if not ways[i]:
            end = i + 1
        walk_end[i] = end
    for i in range(1, n):
        turns[i] = turns[i - 1] + (ways[i - 1] != 0 and ways[i] != 0 and ways[i] != ways[i - 1])
    brute, other = [inf] * (n + 1), [0.0] + [inf] * n
    from_brute, from_other = [False] * (n + 1), [(0, "")] * (n + 1)
    starts: list[list[list]] = [[[] for _ in range(u)] for u in range(len(UNITS) + 1)]  # unbeaten starts of repeats by unit and place
    walks: list[tuple[int, float]] = []  # unbeaten starts of the walk at hand, and their costs less the turns before them
    walk_stop = 0

    def offer(j: int, cost: float, i: int, kind: str) -> None:
        if cost < other[j]:
            other[j], from_other[j] = cost, (i, kind)

    for i in range(n + 1):
        if walks and i <= walk_stop:
            if len(walks) > 1:  # a later start that costs no more is the better one from its third place on
                walks = [w for k, w in enumerate(walks) if not any(b + LEAST_WALK <= i and f <= w[1] for b, f in walks[k + 1 :])]
            for a, f in walks:
                if i - a >= LEAST_WALK:
                    offer(i, f + SEGMENT_BITS + WALK_BITS + math.log2(i - a) + TURN_BITS * turns[i - 2], a, "walk")
        if i == n:
            break
        best = min(brute[i], other[i])
        go_on, anew = brute[i] + bits[i], other[i] + bits[i] + SEGMENT_BITS
        brute[i + 1], from_brute[i + 1] = (go_on, True) if go_on <= anew else (anew, False)
        base = best + SEGMENT_BITS
        for size in words.lengths.get(plain[i : i + 3], ()):
            rank = words.rank.get(plain[i : i + size]) if i + size <= n else None
            if rank:
                offer(i + size, base + word_bits(value, low, plain, i, i + size, rank), i, "word")
        if value[i] in _DIGITS:
            for j in range(i + 4, min(n, i + 10) + 1):
                if DATE.fullmatch(value, i, j):
                    offer(j, base + date_bits(j - i), i, "date")
        for u, least in LEAST:
            same = again[u - 1][i]
            if same < u * (least - 1) or any(again[d - 1][i] >= u - d for d in SHORTER[u]):
                continue
            rivals = starts[u][i % u]
            if rivals and rivals[0][1] != i + same:  # another run
                rivals.clear()
            here = best + math.log2(least)
            if any(f + math.log2((i - a) // u + least) <= here for a, _, f in rivals):
                continue
            rivals.append((i, i + same, best))
            unit = base + upto[i + u] - upto[i]
            for k in range(least, same // u + 2):
                offer(i + k * u, unit + math.log2(k), i, "repeat")
        if walk_end[i] - i >= LEAST_WALK:
            if walk_stop != walk_end[i]:
                walks, walk_stop = [], walk_end[i]
            here = best - TURN_BITS * turns[i]
            if not any(f + math.log2(i + LEAST_WALK - a) <= here + math.log2(LEAST_WALK) for a, f in walks):
                walks.append((i, here))
    parts: list[tuple[int, int, str]] = []
    at, in_brute = n, brute[n] < other[n]
    while at:
        if in_brute:
            first = at
            while from_brute[first]:
                first -= 1
            parts.append((first - 1, at, "brute"))
            at, in_brute = first - 1, False
        else:
            i, kind = from_other[at]
            parts.append((i, at, kind))
            at, in_brute = i, brute[i] < other[i]
    return min(brute[n], other[n]), parts[::-1]


def base_spans(text: str, low: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the base matches."""
    out = []
    if any(w in low for w in ASSIGN_WORDS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(out)


def guessed_spans(text: str, low: str, min_bits: float = MIN_BITS, words: Dictionary = PLAIN) -> list[tuple[int, int, int, float]]:
    """(start, kind, end, bits) of values in credential contexts that are hard to guess."""
    if not any(w in low for w in CONTEXT_WORDS):
        return []
    out = []
    at = upto = 0
    while m := CONTEXT.search(text, at):
        at, value = m.start(1), m.group(1).rstrip(".)")  # a value may itself be a context word
        if len(value) >= 6 and m.start(1) >= upto:
            bits, _ = guess_bits(value, words)
            if bits >= min_bits:
                upto = m.start(1) + len(value)
                out.append((m.start(1), 3, upto, bits))
    return out


def show(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, n_guess long, base_sha256 string, spans string, max_guess_bits double"


def scanned(docs: DataFrame, min_bits: float = MIN_BITS, text: str = "text", words_path: str | None = None) -> DataFrame:
    """One row per document: counts, the digest of the base spans, all spans, the costliest guess.

    ``words_path`` names the rank file whose words are known (read by the driver; at most a vocabulary).
    """
    shared = docs.sparkSession.sparkContext.broadcast(ranked_words(words_path))

    def make():
        words = Dictionary(shared.value)

        def one(t: str) -> tuple:
            low = t.lower()
            base = base_spans(t, low)
            more = guessed_spans(t, low, min_bits, words)
            kinds = [k for _, k, _ in base]
            every = sorted(base + [(a, k, b) for a, k, b, _ in more])
            return (
                kinds.count(0), kinds.count(1), kinds.count(2), len(more), hashlib.sha256(show(base).encode()).hexdigest(), show(every), max((x[3] for x in more), default=0.0),
            )

        names = ["n_assign", "n_access", "n_hex", "n_guess", "base_sha256", "spans", "max_guess_bits"]

        def work(batch: pa.RecordBatch) -> dict:
            cols = list(zip(*[one(t) for t in batch.column("text").to_pylist()], strict=True))
            return {"doc_id": batch.column("doc_id")} | {n: list(c) for n, c in zip(names, cols, strict=True)}

        return work

    return over_texts(texts_of(docs, text), make, SCHEMA)
