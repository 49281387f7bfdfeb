"""Benchmark decontamination by template windows.

A text becomes a row of template tokens: numbers, names (capitalised words, wherever they stand, but
for listed function words) and units (a listed unit right after a number) are typed placeholders,
all else is the lower-cased word.  Every window of ``WINDOW`` tokens is hashed and looked up among
the windows of the benchmark; an item shorter than a window is one window of its own length.  A
window with fewer than ``FIXED`` plain words says too little as a template, so on both sides it is
hashed by what stands in its places: numbers and names must then be the same.

Template windows that agree on one diagonal (place in the document minus place in the item) and
follow each other without a gap form an alignment while their slots are consistent: the same
benchmark value always meets the same value of the document and the other way round.  A clash ends
the alignment.  From the longest on, alignments are taken as long as they fit one mapping of slots for
the document and the item; only their tokens count as covered, besides those of equal literal windows.
So a question with other numbers or names is found, and a chance run of placeholders is not.

A document is contaminated when at least ``COVER`` of an item's tokens are covered, or ``RUN`` in one
piece.

Size: benchmark windows are sent out in blocks of at most ``BLOCK_WINDOWS`` (8 bytes each, sorted);
a larger benchmark takes more passes over the documents.  Documents are never shuffled whole; only
the few hits are.  Hits on one item are joined and reduced per document, so an item that a third of
the documents hold is no hot key; literal windows count once a document, however often it repeats them.

Cases: null and empty texts and items match nothing; a row without doc_id or an item without item_id
matches nothing; repeated items match under each id; repeated documents are judged alike; an empty
benchmark leaves all clean; an empty table gives no rows.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshground.llm import bytewords as bw
from meshground.llm.arrow import free_name, over_texts, texts_of
from meshground.plans.staging import staged

WINDOW, COVER, RUN, FIXED = 8, 0.6, 13, 4
BLOCK_WINDOWS = 4_000_000

# Units, lower case.
UNITS = (
    "mm cm m km in ft yd mi mg g kg t lb lbs oz ml l s sec seconds min minutes h hour hours day days week weeks month months year years "
    "meter meters metre metres kilometers kilometres miles feet inches grams kilograms pounds litres liters percent "
    "dollars euros cents usd eur hz khz mhz ghz kb mb gb tb w kw v"
).split()

# Function words and question words that stay words where a capital begins them.
OPENERS = (
    "a an the this that these those there here it he she we you they i is are was were do does did have has had can could will would should may "
    "if when while after before since because although though so but and or not no in on at of to from by for with as about into over under "
    "what which who whom whose where why how each every all some any both one two three let find given suppose calculate compute determine "
    "der die das den dem des ein eine einen einem einer und oder aber wenn als wie was wer wo wann warum welche welcher ist sind war in im am an auf mit von zu für bei nach "
    "le la les un une des du de et ou mais si quand comme que qui quoi où pourquoi quel quelle est sont dans sur avec pour par en au aux ce cette il elle "
    "el los las una unos y o pero cuando como qué quién dónde por para con es son se su al del lo"
).split()

U = np.uint64
NUMBER, NAME, UNIT = U(0x11), U(0x22), U(0x33)
_LETTER = np.zeros(256, bool)
_LETTER[48:58] = _LETTER[65:91] = _LETTER[97:123] = _LETTER[128:] = True
_DIGIT = np.zeros(256, bool)
_DIGIT[48:58] = True


def _two_byte_tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For characters of two bytes: whether a capital, whether small, and the small form."""
    up, down, small = np.zeros(0x800, bool), np.zeros(0x800, bool), np.arange(0x800)
    for i in range(0x80, 0x800):
        low = chr(i).lower()
        up[i], down[i] = chr(i).isupper(), chr(i).islower()
        if len(low) == 1 and 0x80 <= ord(low) < 0x800:
            small[i] = ord(low)
    return up, down, small


_UP, _DOWN, _SMALL = _two_byte_tables()


def lowered(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes in small letters (ASCII and characters of two bytes), and code points at two-byte leads, else 0."""
    low = bw.LOWER[raw]
    wide = np.zeros(len(raw), np.int64)
    at = np.flatnonzero((raw[:-1] >= 0xC2) & (raw[:-1] <= 0xDF))
    if len(at):
        wide[at] = ((raw[at] & 31).astype(np.int64) << 6) | (raw[at + 1] & 63)
        small = _SMALL[wide[at]]
        low[at], low[at + 1] = 0xC0 | (small >> 6), 0x80 | (small & 63)
    return low, wide


class Tokens:
    """Template tokens of many texts: hash, kind (0 fixed), literal value, byte span, and each text's first token."""

    def __init__(self, raw: np.ndarray, offs: np.ndarray) -> None:
        n = len(raw)
        word = _LETTER[raw]
        if n > 2:
            digit = _DIGIT[raw]
            inner = np.zeros(n, bool)
            inner[1:-1] = ((raw[1:-1] == 46) | (raw[1:-1] == 44)) & digit[:-2] & digit[2:]
            word = word | inner
        self.starts, self.ends, self.first = bw.spans(word, offs)
        m = len(self.starts)
        self.kind = np.zeros(m, np.uint8)
        if m == 0:
            self.hash = self.value = np.zeros(0, U)
            return
        low, wide = lowered(raw)
        self.value = h = bw.word_hash(low, self.starts, self.ends)
        some = np.concatenate([[0], np.cumsum(_DIGIT[raw] | (raw == 46) | (raw == 44))])
        number = (some[self.ends] - some[self.starts]) == self.ends - self.starts
        lead = raw[self.starts]
        two = wide[self.starts]
        capital = ((lead >= 65) & (lead <= 90)) | _UP[two]
        at = self.starts + 1 + (two > 0)
        then = np.minimum(at, n - 1)
        small = ((raw[then] >= 97) & (raw[then] <= 122)) | _DOWN[wide[then]]
        capital &= small & (at < self.ends)  # a word all in capitals is written loud, not a name
        capital[np.flatnonzero(capital)[np.isin(h[capital], OPENER_HASHES)]] = False
        unit = np.zeros(m, bool)
        follows = np.zeros(m, bool)
        follows[1:] = number[:-1]
        follows[self.first[:-1][self.first[:-1] < m]] = False
        at = np.flatnonzero(follows)
        unit[at] = np.isin(h[at], UNIT_HASHES)
        self.kind[capital] = 2
        self.kind[number] = 1
        self.kind[unit] = 3
        self.hash = np.where(self.kind == 0, h, np.array([0, NUMBER, NAME, UNIT], U)[self.kind])

    def windows(self, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(key, first token, literal) of the windows of ``k`` tokens that lie in one text."""
        sizes = np.diff(self.first)
        owner = np.repeat(np.arange(len(sizes)), sizes)
        n = len(owner) - k + 1
        if n <= 0:
            return np.zeros(0, U), np.zeros(0, np.int64), np.zeros(0, bool)
        at = np.flatnonzero(owner[:n] == owner[k - 1 :])
        plain = np.concatenate([[0], np.cumsum(self.kind == 0)])
        literal = (plain[at + k] - plain[at]) < FIXED
        key = np.where(literal, bw.windows(self.value, k, 6)[at], bw.windows(self.hash, k, 5)[at])
        return key ^ U(0 if k == WINDOW else k), at, literal


def _hash_words(words: list[str]) -> np.ndarray:
    raw, offs = bw.buffers(pa.array(words, pa.string()))
    return bw.word_hash(raw, offs[:-1], offs[1:]) if words else np.zeros(0, U)


UNIT_HASHES = np.sort(_hash_words(UNITS))
OPENER_HASHES = np.sort(_hash_words(sorted(set(OPENERS))))


def benchmark_windows(bench: DataFrame, text: str = "text", item: str = "item_id") -> DataFrame:
    """(item_id, h, places, size, n_tokens, kinds and values); a literal window has all its places and no kinds."""
    rows = bench.where(F.col(f"`{item}`").isNotNull()).select(F.col(f"`{item}`").cast("long").alias("doc_id"), F.coalesce(F.col(f"`{text}`").cast("string"), F.lit("")).alias("text"))

    def make():
        def work(batch: pa.RecordBatch) -> dict | None:
            raw, offs = bw.buffers(batch.column("text"))
            tok = Tokens(raw, offs)
            sizes, ids = np.diff(tok.first), batch.column("doc_id").to_pylist()
            out: dict[str, list] = {c: [] for c in ("item_id", "h", "places", "size", "n_tokens", "kinds", "vals")}

            def row(t: int, h: int, places: list[int], k: int, kinds: list[int], vals: list[int]) -> None:
                for c, x in zip(out, (ids[t], h, places, k, int(sizes[t]), kinds, vals), strict=True):
                    out[c].append(x)

            value = tok.value.view(np.int64)
            for k in sorted({WINDOW, *np.unique(sizes[(sizes > 0) & (sizes < WINDOW)]).tolist()}):
                h, at, literal = tok.windows(k)
                owner = np.searchsorted(tok.first, at, "right") - 1
                mine = np.ones(len(at), bool) if k == WINDOW else sizes[owner] == k
                place, h = at - tok.first[owner], h.view(np.int64)
                same: dict[tuple[int, int], list[int]] = defaultdict(list)
                for i in np.flatnonzero(mine).tolist():
                    t, a = int(owner[i]), int(at[i])
                    if literal[i]:
                        same[t, int(h[i])].append(int(place[i]))
                    else:
                        row(t, int(h[i]), [int(place[i])], k, tok.kind[a : a + k].tolist(), value[a : a + k].tolist())
                for (t, key), places in same.items():
                    row(t, key, places, k, [], [])
            return out if out["h"] else None

        return work

    return over_texts(rows, make, "item_id long, h long, places array<int>, size int, n_tokens long, kinds array<int>, vals array<long>")


class Slots:
    """A partial one-to-one mapping between the values of two texts."""

    def __init__(self) -> None:
        self.there: dict = {}
        self.back: dict = {}

    def takes(self, pairs: list[tuple[int, int, int]]) -> bool:
        there, back = {}, {}
        for kind, a, b in pairs:
            x = self.there.get((kind, a), there.get((kind, a), b))
            y = self.back.get((kind, b), back.get((kind, b), a))
            if x != b or y != a:
                return False
            there[kind, a], back[kind, b] = b, a
        self.there |= there
        self.back |= back
        return True

    def pairs(self) -> list[tuple[int, int, int]]:
        return [(kind, a, b) for (kind, a), b in self.there.items()]


Hit = tuple[int, list[int], int, list[int], list[int], list[int]]


def consistent_cover(hits: list[Hit]) -> tuple[int, int]:
    """Tokens of the item covered, and the longest piece, over one (document, item)'s window hits.

    A hit is (place in the document, places in the item, size, kinds, item values, document values).
    """
    lanes: dict[int, list] = defaultdict(list)
    alike: set[int] = set()
    for at, places, size, kinds, mine, theirs in hits:
        if not kinds:
            alike.update(i for p in places for i in range(p, p + size))
        else:
            lanes[at - places[0]].append((places[0], size, [(k, a, b) for k, a, b in zip(kinds, mine, theirs, strict=True) if k]))
    runs: list[tuple[int, int, Slots]] = []  # first token, end, slots
    for lane in lanes.values():
        lane.sort(key=lambda x: x[0])
        first = last = -1
        slots = Slots()
        for place, size, pairs in lane:
            if first >= 0 and (place > last or not slots.takes(pairs)):
                runs.append((first, last, slots))
                first = -1
            if first < 0:
                slots = Slots()
                if not slots.takes(pairs):
                    continue
                first = place
            last = place + size
        if first >= 0:
            runs.append((first, last, slots))
    covered, every = set(alike), Slots()
    for first, last, slots in sorted(runs, key=lambda r: (r[0] - r[1], r[0])):
        if every.takes(slots.pairs()):
            covered.update(range(first, last))
    longest = max((b - a for a, b, _ in runs), default=0)
    piece = 0
    for i in sorted(alike):
        piece = piece + 1 if i - 1 in alike else 1
        longest = max(longest, piece)
    return len(covered), longest


def _hits(docs: DataFrame, table: np.ndarray, lengths: list[int], text: str) -> DataFrame:
    """Windows of the documents whose hash stands in one sorted block of benchmark windows."""
    shared = docs.sparkSession.sparkContext.broadcast(table)

    def make():
        def work(batch: pa.RecordBatch) -> dict | None:
            raw, offs = bw.buffers(batch.column("text"))
            tok = Tokens(raw, offs)
            known, ids = shared.value, np.array(batch.column("doc_id").to_pylist(), object)
            value = tok.value.view(np.int64)
            out: dict[str, list] = {c: [] for c in ("doc_id", "h", "at", "dsize", "dvals")}
            for k in lengths:
                h, at, literal = tok.windows(k)
                if not len(h):
                    continue
                near = np.minimum(np.searchsorted(known, h), len(known) - 1)
                hit = np.flatnonzero(known[near] == h)
                owner = np.searchsorted(tok.first, at[hit], "right") - 1
                once = np.ones(len(hit), bool)
                some = np.flatnonzero(literal[hit])
                if len(some):  # a literal window once a document
                    _, lead = np.unique(np.stack([owner[some].astype(U), h[hit[some]]]), axis=1, return_index=True)
                    once[some] = False
                    once[some[lead]] = True
                for i, t in zip(hit[once].tolist(), owner[once].tolist(), strict=True):
                    a = int(at[i])
                    for c, x in zip(out, (ids[t], int(h[i].view(np.int64)), a - int(tok.first[t]), k, [] if literal[i] else value[a : a + k].tolist()), strict=True):
                        out[c].append(x)
            return out if out["h"] else None

        return work

    return over_texts(texts_of(docs.where("doc_id is not null"), text), make, "doc_id long, h long, at long, dsize int, dvals array<long>")


def matches(docs: DataFrame, bench: DataFrame, text: str = "text", item: str = "item_id") -> DataFrame:
    """(doc_id, item_id, covered, longest, n_tokens) for each pair with a consistent window."""
    wins = staged(benchmark_windows(bench, "text", item), "benchmark-windows")
    total = wins.count()
    lengths = sorted({r["size"] for r in wins.select("size").distinct().toLocalIterator()} | {WINDOW})
    blocks = max(1, -(-total // BLOCK_WINDOWS))
    found = None
    for b in range(blocks):
        mine = wins.where(F.pmod("h", F.lit(blocks)) == b)
        rows = mine.select("h").distinct().toArrow().column("h").to_numpy()
        table = np.sort(rows.view(U)) if len(rows) else np.array([0], U)
        part = _hits(docs, table, lengths, text).join(mine, "h")
        found = part if found is None else found.unionByName(part)
    hits = found.where("dsize = size").select(
        "doc_id", "item_id", "n_tokens", F.struct("at", "places", "size", "kinds", "vals", "dvals").alias("hit")
    )

    def judge(frames):
        import pandas as pd

        out = []
        for (doc, it), g in pd.concat(list(frames)).groupby(["doc_id", "item_id"], sort=False):
            cover, longest = consistent_cover([(x["at"], list(x["places"]), x["size"], list(x["kinds"]), list(x["vals"]), list(x["dvals"])) for x in g["hit"]])
            if cover:
                out.append((doc, it, cover, longest, int(g["n_tokens"].iloc[0])))
        return out

    def partition(batches):
        import pandas as pd

        names = ["doc_id", "item_id", "covered", "longest", "n_tokens"]
        held, key = [], None
        for frame in batches:
            for k, g in frame.groupby(["doc_id", "item_id"], sort=False):
                if key is not None and k != key:
                    yield pd.DataFrame(judge(held), columns=names)
                    held = []
                key = k
                held.append(g)
        if held:
            yield pd.DataFrame(judge(held), columns=names)

    return (
        hits.repartition("doc_id", "item_id")
        .sortWithinPartitions("doc_id", "item_id")
        .mapInPandas(partition, "doc_id long, item_id long, covered long, longest long, n_tokens long")
    )


def judged(docs: DataFrame, bench: DataFrame, text: str = "text") -> DataFrame:
    """Per document: ``n_items`` matched, their ids, the best share covered, ``contaminated``."""
    found = matches(docs, bench, text)
    bad = found.where((F.col("covered") >= COVER * F.col("n_tokens")) | (F.col("longest") >= RUN))
    per_doc = bad.groupBy("doc_id").agg(
        F.count(F.lit(1)).alias("n_items"),
        F.array_sort(F.collect_set("item_id")).alias("items"),
        F.max(F.col("covered") / F.col("n_tokens")).alias("best_share"),
    )
    return docs.select("doc_id").join(per_doc, "doc_id", "left").select(
        "doc_id",
        F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"),
        F.concat_ws(",", F.col("items").cast("array<string>")).alias("items"),
        F.coalesce("best_share", F.lit(0.0)).alias("best_share"),
        F.col("n_items").isNotNull().alias("contaminated"),
    )


def clean_documents(docs: DataFrame, bench: DataFrame) -> DataFrame:
    """The rows whose document is not contaminated, with the columns they came with."""
    name = free_name(docs, "_bad")
    bad = judged(docs, bench).where("contaminated").select(F.col("doc_id").alias(name)).distinct()
    return docs.join(bad, docs["doc_id"] == bad[name], "left_anti")
