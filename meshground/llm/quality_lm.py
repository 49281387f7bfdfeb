"""Quality classifier: an interpolated modified Kneser-Ney word model of trusted text.

Tokens are runs of letters, digits and bytes above 127 (A-Z lowered), and runs of other visible
characters; a text with tokens stands between a beginning and an end mark.  The model is of order
two: every distinct pair of trusted tokens is a row, so the model grows with the trusted text.

Where a pair (c, x) was seen n times, P(x|c) = (n - D(n)) / total(c) + held(c) / total(c) * P(x); where
it wasn't, only the second part is left; P(x) is the discounted share of the distinct pairs that end
in x, mixed with the uniform share 1 / (words + 1).  The log of such a chain is a sum of parts that
belong to one n-gram each:

    log P(x|c) = log P(x) + log(held(c) / total(c)) + [seen] log(1 + (n - D(n)) / (held(c) P(x)))

so a document's log-probability is a sum over its distinct tokens and pairs, each looked up by a
count join on its hash and added up by document; a pair or word that the model lacks adds nothing
(unknown words are charged beforehand).  No document is ever rebuilt, and the texts themselves are
not shuffled for scoring.  The join is dealt by shards of the hash, whose number grows with the model:
a scanning task packs the n-grams of a chunk of documents that belong to a shard into one row, the
shard's task holds the model's rows there (about ``SHARD_ROWS`` at most) and lets all n-grams pass by,
and what each document gets goes back to its chunk, where as many n-grams must come as were sent out.

A trusted document is scored as though its own counts were taken out of the pairs' and words'
counts (the shares below stay as they are); otherwise it would know all its own pairs and thresholds
would be those of texts learnt by heart.

Size: work goes through ``SLICES`` slices of the first token's hash, one after another: all are counted, then
each is modelled and scored and its rows are deleted, so that the disk in use is a fixed part of the input
at every size.
The ``FREQUENT`` commonest rows of the model (a fixed number) are sent to the scanning tasks and added
up there, so the hottest keys never reach the join.  Trusted texts are found by a semi-join.

Cases: null texts are empty; a text without tokens has null perplexity and is not kept; null language is one of
its own, named by an empty string; ties at the threshold are kept; without trusted text perplexity
is 1, thresholds are null and every text with tokens is kept; a language without trusted documents
takes the threshold over all; rows that share a doc_id (nulls too) are scored together, over all
their texts, and get the same score; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from meshground.llm import bytewords as bw
from meshground.llm.arrow import over_texts, release, texts_of
from meshground.llm.bitmaps import rows_of
from meshground.plans.staging import dispose, staged

U = np.uint64
QUANTILE, SLACK = 0.99, 1.25
SLICES, FREQUENT, SPREAD = 4, 1 << 21, 4
BEGIN, END = U(0x5B1D0F2E6A3C9871), U(0x2C7E94B05D18F36B)
FEW_LANGUAGES = 10_000

# Byte classes (0 blank, 1 word, 2 other) and the multipliers of the public 64-bit xxHash.
_KIND = np.full(256, 2, np.uint8)
_KIND[:33] = 0
_KIND[127] = 0
_KIND[48:58] = _KIND[65:91] = _KIND[97:123] = _KIND[128:] = 1
_X1, _X2, _X3, _X4, _X5 = (U(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _xx(x: np.ndarray, seed: np.ndarray | np.uint64) -> np.ndarray:
    turn = lambda v, n: (v << U(n)) | (v >> U(64 - n))
    h = (seed + _X5 + U(8)) ^ (turn(x * _X2, 31) * _X1)
    h = turn(h, 27) * _X1 + _X4
    h = (h ^ (h >> U(33))) * _X2
    h = (h ^ (h >> U(29))) * _X3
    return h ^ (h >> U(32))


def pair_key(c: np.ndarray, x: np.ndarray) -> np.ndarray:
    """What Spark's ``xxhash64(c, x)`` gives for two longs."""
    with np.errstate(over="ignore"):
        return _xx(x, _xx(c, U(42)))


_STEP = U(0x9E3779B97F4A7C15)
_BACK = U(pow(int(_STEP), -1, 1 << 64))
_STRETCH = 1 << 16  # the arrays of a stretch fit a core's cache
_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of a fixed odd number modulo 2**64, and of its inverse; those of a usual stretch are kept."""

    def made(base: np.uint64, size: int) -> np.ndarray:
        out = np.full(size, base, U)
        out[0] = 1
        return np.cumprod(out, dtype=U)

    if n > _STRETCH:
        return made(_STEP, n), made(_BACK, n)
    if not _POWERS:
        _POWERS.update(up=made(_STEP, _STRETCH), down=made(_BACK, _STRETCH))
    return _POWERS["up"], _POWERS["down"]


def token_hash(low: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each run of bytes: a polynomial in a fixed odd number, from running sums over stretches of text."""
    out, a = np.empty(len(starts), U), 0
    with np.errstate(over="ignore"):
        while a < len(starts):
            first = int(starts[a])
            b = max(a + 1, int(np.searchsorted(ends, first + _STRETCH - 1, "right")))
            size = int(ends[b - 1]) - first
            up, down = _powers(size + 1)
            run = np.zeros(size + 1, U)
            np.cumsum(bw.BYTE[low[first : first + size]] * up[:size], out=run[1:])
            s, e = starts[a:b] - first, ends[a:b] - first
            out[a:b] = bw.mix((run[e] - run[s]) * down[s] + (e - s).astype(U) * _STEP)
            a = b
    return out


_WORDS, _MASK = 8, np.array([(1 << 8 * i) - 1 for i in range(9)], U)
_SEEDS = bw.odd(_WORDS, 5)
_KINDS, _LOWS = _KIND.tobytes(), bw.LOWER.tobytes()


def run_hash(low: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each run of bytes: from its words of eight bytes, or by ``token_hash`` if it has more than 64 bytes."""
    sizes = ends - starts
    padded = np.append(low, np.zeros(8, np.uint8))
    words = np.ndarray(len(low) + 1, "<u8", padded, strides=(1,))
    with np.errstate(over="ignore"):
        out = bw.mix((words[starts] & _MASK[np.minimum(sizes, 8)]) + sizes.astype(U) * _STEP)
        more = np.flatnonzero((sizes > 8) & (sizes <= 8 * _WORDS))
        for j in range(1, _WORDS):
            if not len(more):
                break
            word = words[starts[more] + 8 * j] & _MASK[np.minimum(sizes[more] - 8 * j, 8)]
            out[more] = bw.mix(out[more] * _SEEDS[j] + word)
            more = more[sizes[more] > 8 * (j + 1)]
    long = np.flatnonzero(sizes > 8 * _WORDS)
    if len(long):
        out[long] = token_hash(low, starts[long], ends[long])
    return out


def marked_tokens(raw: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes of many texts, each text with tokens between BEGIN and END, and each token's text."""
    held = raw.tobytes()
    kind = np.frombuffer(held.translate(_KINDS), np.uint8)
    if not kind.any():
        return np.zeros(0, U), np.zeros(0, np.int64)
    n = len(kind)
    turn = np.ones(n + 1, bool)
    np.not_equal(kind[1:], kind[:-1], out=turn[1:n])
    turn[offs] = True
    seen = kind.astype(bool)
    starts = np.flatnonzero(turn[:-1] & seen)
    ends = np.flatnonzero(turn[1:] & seen) + 1
    h = run_hash(np.frombuffer(held.translate(_LOWS), np.uint8), starts, ends)
    first = np.searchsorted(starts, offs)
    texts = np.flatnonzero(np.diff(first))
    cut, last = first[texts], first[texts + 1]
    # each text's tokens move on by two marks a text before it and one of its own
    owner = np.repeat(texts, last - cut + 2)
    out = np.empty(len(owner), U)
    at = cut + 2 * np.arange(len(texts))
    end = last + 2 * np.arange(len(texts)) + 1
    inner = np.ones(len(owner), bool)
    inner[at] = inner[end] = False
    out[inner], out[at], out[end] = h, BEGIN, END
    return out, owner


def _signed(h: np.uint64) -> int:
    return int(h.astype(np.int64))


def _share(part: int, slices: int) -> tuple[int, int]:
    """A slice's range of a key's upper 16 bits, the end excluded."""
    return (part << 16) // slices, (part + 1 << 16) // slices


def _mine(c: np.ndarray, part: int, slices: int) -> np.ndarray:
    low, high = _share(part, slices)
    top = (c >> U(48)).astype(np.uint16)
    return np.flatnonzero((top >= low) & (top <= high - 1))


def _of_slice(x: str, part: int, slices: int) -> Column:
    """The same of a column of longs."""
    low, high = _share(part, slices)
    return F.shiftrightunsigned(x, 48).between(low, high - 1)


def pair_counts(texts: DataFrame, part: int, slices: int) -> DataFrame:
    """(c, x, n) of the pairs whose first token belongs to a slice, over all texts (column ``text``)."""

    def make():
        def work(batch: pa.RecordBatch) -> dict | None:
            h, owner = marked_tokens(*bw.buffers(batch.column("text")))
            c, x = h[:-1], h[1:]
            at = _mine(c, part, slices)
            at = at[owner[at] == owner[at + 1]]
            if not len(at):
                return None
            c, x = c[at], x[at]
            # one sort by the upper halves; a pair that it should leave in two places is added up below
            order = np.argsort((c & U(0xFFFFFFFF00000000)) | (x >> U(32)))
            c, x = c[order], x[order]
            new = np.flatnonzero(np.append(True, (c[1:] != c[:-1]) | (x[1:] != x[:-1])))
            return {"c": c[new].view(np.int64), "x": x[new].view(np.int64), "n": np.diff(np.append(new, len(c)))}

        return work

    # rows of one first token lie together, which packs them well; a hot token is spread over some tasks, BEGIN over more
    rows = over_texts(texts, make, "c long, x long, n long").withColumn("s", F.pmod("x", F.when(F.col("c") == _signed(BEGIN), 16 * SPREAD).otherwise(SPREAD)))
    counted = rows.repartition("c", "s").groupBy("c", "s", "x").agg(F.sum("n").alias("n"))
    return counted.sortWithinPartitions("c").select("c", "x", "n")


def discounts(n1: int, n2: int, n3: int, n4: int) -> tuple[float, float, float]:
    """The three modified discounts from counts of counts; 0.5, 1, 1.5 where they are undefined."""
    if min(n1, n2, n3, n4) <= 0:
        return 0.5, 1.0, 1.5
    y = n1 / (n1 + 2 * n2)
    d = (1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3)
    return tuple(min(max(x, 0.01), k - 0.01) for k, x in enumerate(d, 1))


def _cut(n: Column, d: tuple[float, float, float]) -> Column:
    return F.when(n <= 0, 0.0).when(n == 1, d[0]).when(n == 2, d[1]).otherwise(d[2])


def _counts_of_counts(c: Column) -> list[Column]:
    return [F.count_if(c == i).cast("long").alias(f"n{i}") for i in (1, 2, 3, 4)]


class Words:
    """Pairs by slices, their discounts, and probabilities of single tokens from how many distinct pairs end in each."""

    def __init__(self, texts: DataFrame, slices: int) -> None:
        ends, seen = [], np.zeros(4, np.int64)
        self.pairs: list[DataFrame] = []
        for part in range(slices):
            pairs = staged(pair_counts(texts, part, slices), "pairs")
            row = pairs.agg(*_counts_of_counts(F.col("n"))).first()
            seen += np.array([row[f"n{i}"] or 0 for i in (1, 2, 3, 4)])
            ends.append(staged(pairs.groupBy("x").agg(F.count(F.lit(1)).alias("k")), "ends"))
            self.pairs.append(pairs)
        self.cuts = discounts(*seen.tolist())
        self.kinds = staged(reduce(DataFrame.unionByName, ends).groupBy("x").agg(F.sum("k").alias("k")), "words")
        dispose(*ends)
        row = self.kinds.agg(*_counts_of_counts(F.col("k")), F.sum("k").alias("pairs"), F.count(F.lit(1)).alias("words")).first()
        d = discounts(*[row[f"n{i}"] or 0 for i in (1, 2, 3, 4)])
        total = row["pairs"] or 1
        spared = self.kinds.agg(F.sum(_cut(F.col("k"), d)).alias("s")).first()["s"]
        self.unknown = (spared / total if spared else 1.0) / ((row["words"] or 0) + 1)
        self.table = self.kinds.select("x", "k", ((F.col("k") - _cut(F.col("k"), d)) / total + self.unknown).alias("p"))

    def model(self, part: int) -> DataFrame:
        """(g, n, v, lone) of a slice, whose pairs then go: pairs with v = held(c) P(x), single tokens (lone) with v in log units."""
        pairs = self.pairs[part]
        held = staged(pairs.groupBy("c").agg(F.sum(_cut(F.col("n"), self.cuts)).alias("held"), F.sum("n").alias("total")), "held")
        both = pairs.join(held.select("c", "held"), "c").join(self.table.select("x", "p"), "x")
        two = both.select(F.xxhash64("c", "x").alias("g"), "n", (F.col("held") * F.col("p")).alias("v"), F.lit(False).alias("lone"))
        known = self.table.where(_of_slice("x", part, len(self.pairs))).join(held, F.col("x") == F.col("c"), "full")
        worth = F.coalesce(F.log("p") - math.log(self.unknown), F.lit(0.0)) + F.coalesce(F.log(F.col("held") / F.col("total")), F.lit(0.0))
        one = known.select(F.xxhash64(F.coalesce("x", "c"), F.lit(0).cast("long")).alias("g"), F.coalesce("total", "k").alias("n"), worth.alias("v"), F.lit(True).alias("lone"))
        out = staged(two.unionByName(one), "model")
        dispose(pairs, held)
        return out


def worth(n: np.ndarray, v: np.ndarray, lone: np.ndarray, d: tuple[float, float, float]) -> np.ndarray:
    """What n-grams add to a log-probability when the model has them ``n`` times."""
    cut = np.array([0.0, *d])[np.clip(n, 0, 3)]
    return np.where(n <= 0, 0.0, np.where(lone, v, np.log1p(np.maximum(n - cut, 0.0) / np.where(lone, 1.0, v))))


class Rows:
    """Rows of a model by key, with what each adds to a log-probability: as it is, and without one count."""

    def __init__(self, g: np.ndarray, n: np.ndarray, v: np.ndarray, lone: np.ndarray, cuts: tuple[float, float, float]) -> None:
        order = np.argsort(g)
        self.g, self.n, self.v, self.lone, self.cuts = g[order], n[order], v[order], lone[order], cuts
        self.whole, self.less = (worth(self.n - i, self.v, self.lone, cuts) for i in (0, 1))

    def find(self, g: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Which n-grams (seen ``m`` times each) are here, what these add, and what they add without those counts."""
        if not len(self.g):
            return np.zeros(len(g), bool), np.zeros(0), np.zeros(0)
        at = np.minimum(np.searchsorted(self.g, g), len(self.g) - 1)
        hit = self.g[at] == g
        at, m = at[hit], m[hit].astype(np.int64)
        without, more = self.less[at], np.flatnonzero(m > 1)
        few = at[more]
        without[more] = m[more] * worth(self.n[few] - m[more], self.v[few], self.lone[few], self.cuts)
        return hit, m * self.whole[at], without


def _shard(g: np.ndarray, shards: int) -> np.ndarray:
    """A key's shard, by its upper half; shards ascend with keys."""
    return ((g >> U(32)) * U(shards) >> U(32)).astype(np.int64)


def _packed(x: np.ndarray, bounds: np.ndarray, empty: int = 0) -> pa.Array:
    """An array cut at ``bounds`` into binaries, ``empty`` empty ones after them."""
    offs = np.append(bounds, np.repeat(bounds[-1], empty)) * x.itemsize
    return pa.Array.from_buffers(pa.binary(), len(offs) - 1, [None, pa.py_buffer(offs.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(x))])


def _unpacked(col: pa.Array, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """The values of a binary column one after another, and each row's number of values."""
    offs = np.frombuffer(col.buffers()[1], np.int32)[col.offset : col.offset + len(col) + 1]
    data = col.buffers()[2]
    raw = np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None else np.zeros(0, np.uint8)
    return np.frombuffer(raw.tobytes(), kind), np.diff(offs) // np.dtype(kind).itemsize


#: Dealt by shard ``p``.  side 0: rows of the model (g, v, and n, below 0 for single tokens); side 1: n-grams of a chunk ``k`` of
#: documents (g, the document's place, m); side 2: a chunk's documents with the sums of their frequent n-grams and ``sent``.
_DEALT = "p int, side int, k long, g binary, v binary, n binary, ids array<long>, sent long"
_SUMS = "k long, side int, w binary, a binary, b binary, ids array<long>, sent long"
SHARD_ROWS, PACK_ROWS = 1 << 20, 1 << 18


def _empty_lists(n: int) -> pa.Array:
    return pa.nulls(n, pa.list_(pa.int64()))


def occurrences(docs: DataFrame, frequent: tuple[np.ndarray, ...], cuts: tuple[float, float, float], part: int, slices: int, shards: int) -> DataFrame:
    """The n-grams of a slice with their counts by document, packed by chunk of documents and shard of keys, but for the frequent ones.

    Those are added up here, in one row a chunk with each document's (log-probability, the same
    without its own counts, scored tokens), its id, and how many n-grams of the chunk were sent out.
    """
    shared = docs.sparkSession.sparkContext.broadcast(frequent)

    def make():
        from pyspark import TaskContext

        known, task, turn = Rows(*shared.value, cuts), TaskContext.get().partitionId(), iter(range(1 << 62))

        def work(batch: pa.RecordBatch) -> dict | None:
            h, owner = marked_tokens(*bw.buffers(batch.column("text")))
            if not len(h):
                return None
            cut = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
            some, lengths, docs_here = owner[cut], np.diff(np.append(cut, len(owner))), len(cut)
            place = np.repeat(np.arange(docs_here), lengths)
            one = _mine(h, part, slices)
            two = one[h[one] != END]  # END stands last in every text
            g = np.concatenate([pair_key(h[two], h[two + 1]), pair_key(h[one], np.zeros(len(one), U))])
            who = np.concatenate([place[two], place[one]])
            # one sort by key and document: the document stands in the key's lowest bits, and whole keys are compared after it
            low = U((1 << docs_here.bit_length()) - 1)
            order = np.argsort((g & ~low) | who.astype(U))
            g, who = g[order], who[order]
            new = np.flatnonzero(np.append(True, (g[1:] != g[:-1]) | (who[1:] != who[:-1]))) if len(g) else np.zeros(0, np.int64)
            m = np.diff(np.append(new, len(g)))
            g, who = g[new], who[new]
            hit, plain, without = known.find(g, m)
            sums = np.zeros((3, docs_here))
            sums[0], sums[1] = (np.bincount(who[hit], x, docs_here) for x in (plain, without))
            if part == 0:
                sums[2] = lengths - 1
            g, who, m = g[~hit], who[~hit], m[~hit]
            bounds = np.searchsorted(_shard(g, shards), np.arange(shards + 1))
            full = np.flatnonzero(np.diff(bounds))
            bounds = np.append(bounds[full], len(g))
            ids = batch.column("doc_id").take(pa.array(some))
            # a chunk's name: of its task, its turn there and its documents
            with np.errstate(over="ignore"):
                held = bw.mix(pc.fill_null(ids, 0).to_numpy(zero_copy_only=False).view(U) + bw.mix(some.astype(U)))
                k = int(bw.mix(held.sum() + h.sum() + bw.mix(np.array([task << 32 | next(turn)], U))).view(np.int64)[0])
            last = pa.ListArray.from_arrays(pa.array([0, docs_here], pa.int32()), ids.cast(pa.int64()))
            names = who.astype(np.uint16 if docs_here < 1 << 16 else np.uint32)
            r = len(full)
            return {
                "p": np.append(full, k % shards), "side": np.append(np.ones(r, np.int64), 2), "k": np.full(r + 1, k),
                "g": _packed(g, bounds, 1), "v": pa.concat_arrays([_packed(names, bounds), pa.array([sums.tobytes()], pa.binary())]), "n": _packed(m.astype(np.uint32), bounds, 1),
                "ids": pa.concat_arrays([_empty_lists(r), last]), "sent": np.append(np.diff(bounds), len(g)),
            }

        return work

    return over_texts(docs, make, _DEALT)


def _dealt(model: DataFrame, shards: int) -> DataFrame:
    """A model's rows packed by shard, in the columns of ``occurrences``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def packs() -> pa.RecordBatch:
            t = pa.Table.from_batches(held).combine_chunks()
            held.clear()
            g = t["g"].to_numpy().view(U)
            order = np.argsort(g)
            g, v = g[order], t["v"].to_numpy()[order]
            n = np.where(t["lone"].to_numpy(), -t["n"].to_numpy(), t["n"].to_numpy())[order]
            bounds = np.searchsorted(_shard(g, shards), np.arange(shards + 1))
            full = np.flatnonzero(np.diff(bounds))
            bounds = np.append(bounds[full], len(g))
            r = len(full)
            cols = [pa.array(full, pa.int32()), pa.array(np.zeros(r), pa.int32()), pa.array(np.zeros(r), pa.int64()), *(_packed(x, bounds) for x in (g, v, n)), _empty_lists(r), pa.array(np.diff(bounds), pa.int64())]
            return pa.RecordBatch.from_arrays(cols, [x.split()[0] for x in _DEALT.split(", ")])

        rows = 0
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows >= PACK_ROWS:
                yield packs()
                rows = 0
        if rows:
            yield packs()
        release()

    return model.mapInArrow(run, _DEALT)


def _joined(dealt: DataFrame, cuts: tuple[float, float, float]) -> DataFrame:
    """The count join of each shard: what a chunk's documents get from the model's rows there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held, known = -1, [], None
        names = [x.split()[0] for x in _SUMS.split(", ")]
        for batch in batches:
            p, side = batch.column("p").to_numpy(), batch.column("side").to_numpy()
            edges = np.flatnonzero(np.append(True, (p[1:] != p[:-1]) | (side[1:] != side[:-1])))
            for a, b in zip(edges, np.append(edges[1:], len(p)), strict=True):
                rows = batch.slice(a, b - a)
                if p[a] != at:
                    at, held, known = p[a], [], None
                if side[a] == 0:
                    held.append([_unpacked(rows.column(c), kind)[0] for c, kind in (("g", U), ("v", np.float64), ("n", np.int64))])
                    continue
                if side[a] == 2:
                    r = len(rows)
                    none = pa.array([b""] * r, pa.binary())
                    yield pa.RecordBatch.from_arrays([rows.column("k"), pa.array(np.zeros(r), pa.int32()), rows.column("v"), none, none, rows.column("ids"), rows.column("sent")], names)
                    continue
                if known is None:
                    g, v, n = (np.concatenate(x) for x in zip(*held, strict=True)) if held else (np.zeros(0, U), np.zeros(0), np.zeros(0, np.int64))
                    held, known = [], Rows(g, np.abs(n), v, n < 0, cuts)
                g, sizes = _unpacked(rows.column("g"), U)
                m = _unpacked(rows.column("n"), np.uint32)[0]
                w = np.concatenate([np.frombuffer(x.as_buffer(), np.uint16 if len(x.as_buffer()) == 2 * size else np.uint32).astype(np.int64) for x, size in zip(rows.column("v"), sizes, strict=True)])
                hit, plain, without = known.find(g, m)
                # sums by row and document
                key = np.repeat(np.arange(len(sizes), dtype=np.int64) << 32, sizes)[hit] | w[hit]
                order = np.argsort(key)
                key = key[order]
                new = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
                a, b = (np.add.reduceat(x[order], new) if len(new) else np.zeros(0) for x in (plain, without))
                bounds = np.searchsorted(key[new] >> 32, np.arange(len(sizes) + 1))
                w = (key[new] & 0xFFFFFFFF).astype(np.uint32)
                yield pa.RecordBatch.from_arrays(
                    [rows.column("k"), pa.array(np.ones(len(sizes)), pa.int32()), _packed(w, bounds), _packed(a, bounds), _packed(b, bounds), _empty_lists(len(sizes)), rows.column("sent")], names
                )
        release()

    return dealt.mapInArrow(run, _SUMS)


def _by_document(sums: DataFrame) -> DataFrame:
    """(doc_id, a, b, t) of every document of every chunk; the n-grams that came must be those that were sent out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, open_ = None, False
        ids, own, came, sent = None, None, 0, 0

        def closed() -> pa.RecordBatch:
            if came != sent or own is None:
                raise ValueError(f"of {sent} n-grams of a chunk {came} came to its sums")
            return pa.RecordBatch.from_arrays([ids, *(pa.array(x) for x in own)], ["doc_id", "a", "b", "t"])

        for batch in batches:
            k, side = batch.column("k").to_numpy(), batch.column("side").to_numpy()
            edges = np.flatnonzero(np.append(True, (k[1:] != k[:-1]) | (side[1:] != side[:-1])))
            for a, b in zip(edges, np.append(edges[1:], len(k)), strict=True):
                rows = batch.slice(a, b - a)
                if k[a] != at:
                    if open_:
                        yield closed()
                    at, open_, ids, own, came, sent = k[a], True, None, None, 0, 0
                if side[a] == 0:
                    if len(rows) != 1 or own is not None:
                        raise ValueError("two chunks of one name")
                    ids, sent = rows.column("ids").flatten(), rows.column("sent")[0].as_py()
                    own = _unpacked(rows.column("w"), np.float64)[0].reshape(3, -1).copy()
                    continue
                w = _unpacked(rows.column("w"), np.uint32)[0]
                for i, c in enumerate("ab"):
                    own[i] += np.bincount(w, _unpacked(rows.column(c), np.float64)[0], own.shape[1])
                came += int(rows.column("sent").to_numpy().sum())
        if open_:
            yield closed()
        release()

    return sums.mapInArrow(run, "doc_id long, a double, b double, t double")


def commonest(model: DataFrame, most: int) -> tuple[DataFrame, int]:
    """About the ``most`` commonest rows of a model, those of the last class of counts by their keys, and the number of all rows."""
    level = F.floor(F.log2("n") * 32)
    classes = sorted(((r["l"], r["r"]) for r in model.groupBy(level.alias("l")).agg(F.count(F.lit(1)).alias("r")).collect()), reverse=True)
    left, total = most, sum(r for _, r in classes)
    for at, r in classes:
        if r > left:
            below = min((1 << 63) - 1, -(1 << 63) + (left << 64) // r)
            return model.where((level > at) | ((level == at) & (F.col("g") < below))), total
        left -= r
    return model, total


def log_probabilities(docs: DataFrame, words: Words, slices: int = SLICES, frequent: int = FREQUENT) -> DataFrame:
    """(doc_id, n_symbols, logp, without): of every document with tokens; ``without`` leaves its own counts out."""
    base, parts = math.log(words.unknown), []
    for part in range(slices):
        model = words.model(part)
        top, rows = commonest(model, frequent // slices)
        top = top.select("g", "n", "v", "lone").toArrow()
        held = (top["g"].to_numpy().view(U), *(top[c].to_numpy() for c in ("n", "v", "lone")))
        shards = max(2 * docs.sparkSession.sparkContext.defaultParallelism, -(-rows // SHARD_ROWS))
        dealt = _dealt(model, shards).unionByName(occurrences(docs, held, words.cuts, part, slices, shards))
        sums = _joined(dealt.repartitionById(shards, "p").sortWithinPartitions("p", "side"), words.cuts)
        parts.append(staged(_by_document(sums.repartition("k").sortWithinPartitions("k", "side")), "log-sums"))
        dispose(model)
    dispose(words.kinds)
    total = reduce(DataFrame.unionByName, parts).groupBy("doc_id").agg(F.sum("a").alias("a"), F.sum("b").alias("b"), F.sum("t").alias("t"))
    charge = F.col("t") * F.lit(base)
    return total.select("doc_id", F.col("t").cast("long").alias("n_symbols"), (F.col("a") + charge).alias("logp"), (F.col("b") + charge).alias("without"))


def judged(docs: DataFrame, trusted_ids: DataFrame, quantile: float = QUANTILE, slack: float = SLACK, text: str = "text", slices: int = SLICES, frequent: int = FREQUENT) -> DataFrame:
    """(doc_id, lang, trusted, n_symbols, perplexity, threshold, kept) of every document."""
    ids = trusted_ids.select(F.col("doc_id").cast("long").alias("_t")).where("_t is not null").distinct()
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(f"`{text}`").cast("string").alias("text"), F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang"))
    rows = texts_of(plain)
    trusted = staged(rows_of(rows, ids).select("text"), "trusted")
    words = Words(trusted, slices)
    dispose(trusted)
    sums = staged(log_probabilities(rows, words, slices, frequent), "log-probabilities")
    marked = (
        plain.select("doc_id", "lang")
        .join(sums.withColumnRenamed("doc_id", "_d"), F.col("doc_id").eqNullSafe(F.col("_d")), "left")
        .join(ids, F.col("doc_id") == F.col("_t"), "left")
    )
    chosen = F.when(F.col("_t").isNotNull(), F.col("without")).otherwise(F.col("logp"))
    ppl = F.when(F.col("n_symbols").isNotNull(), F.exp(F.least(-chosen / F.col("n_symbols"), F.lit(700.0))))
    marked = staged(marked.select("doc_id", "lang", F.col("_t").isNotNull().alias("trusted"), F.coalesce("n_symbols", F.lit(0)).cast("long").alias("n_symbols"), ppl.alias("perplexity")), "marked")
    limit = F.percentile_approx("perplexity", F.lit(quantile), F.lit(20_000)) * slack
    per_lang = staged(marked.where("trusted").groupBy(F.col("lang").alias("_l")).agg(limit.alias("mine")), "thresholds")
    if per_lang.limit(FEW_LANGUAGES + 1).count() <= FEW_LANGUAGES:
        per_lang = F.broadcast(per_lang)
    overall = marked.where("trusted").agg(limit.alias("every"))
    return (
        marked.join(per_lang, F.col("lang") == F.col("_l"), "left")
        .join(F.broadcast(overall))
        .withColumn("threshold", F.coalesce("mine", "every"))
        .select(
            "doc_id", "lang", "trusted", "n_symbols", "perplexity", "threshold",
            (F.col("perplexity").isNotNull() & F.coalesce(F.col("perplexity") <= F.col("threshold"), F.lit(True))).alias("kept"),
        )
    )
