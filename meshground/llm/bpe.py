"""Byte-level BPE by a rank queue: a hierarchical bitmap over merge ranks with linked-list buckets.

Bytes of all waiting pre-tokens lie in one doubly linked list.  Each adjacent pair that the
vocabulary can join stands in the bucket of its rank; a two-level bitmap says which buckets have
entries and find-first-set names the lowest.  Entries whose pair has changed since are stale and
skipped.  Pre-tokens are independent, so one queue serves many at once; within a pre-token the
lowest rank, and of equal ranks the leftmost, goes first, as sequential encoders do.  Where many
share a queue, ``NEAR`` neighbouring ranks share a bucket: of the lowest bucket each pre-token gives
its least entry by (rank, place), which is its least of all, and the others wait there.

Cases: null and empty texts have no ids; a pre-token of any length is encoded whole (long ones by
the one-by-one queue in O(n log n)); repeated rows are encoded alike; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import hashlib
import heapq

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from meshground.llm.arrow import over_texts, texts_of

CACHE_ENTRIES = 100_000
CHUNK = 1 << 20
LONG = 48
NEAR = 9  # ranks that agree but for so many low bits share a bucket of a common queue
_NONE = np.int64(-1)


def load_ranks(path: str) -> dict[bytes, int]:
    """A rank file: base64 of the token's bytes, a blank, the rank."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class RankBitmap:
    """A set of ranks with find-first-set over two levels of machine words."""

    def __init__(self, size: int) -> None:
        self.words = [0] * ((size >> 6) + 1)
        self.tops = [0] * ((len(self.words) >> 6) + 1)

    def add(self, r: int) -> None:
        w = r >> 6
        self.words[w] |= 1 << (r & 63)
        self.tops[w >> 6] |= 1 << (w & 63)

    def discard(self, r: int) -> None:
        w = r >> 6
        self.words[w] &= ~(1 << (r & 63))
        if not self.words[w]:
            self.tops[w >> 6] &= ~(1 << (w & 63))

    def first(self) -> int:
        """The lowest member, -1 if there is none."""
        for t, top in enumerate(self.tops):
            if top:
                w = (t << 6) + (top & -top).bit_length() - 1
                word = self.words[w]
                return (w << 6) + (word & -word).bit_length() - 1
        return -1


class Vocabulary:
    """Ranks, and which pairs of ids join to which id."""

    def __init__(self, ranks: dict[bytes, int]) -> None:
        self.ranks = ranks
        self.size = max(ranks.values(), default=0) + 1
        self.bytes_of = {i: b for b, i in ranks.items()}
        self.byte_id = np.array([ranks.get(bytes([i]), -1) for i in range(256)], np.int64)
        keys, outs = [], []
        for whole, out in ranks.items():
            for cut in range(1, len(whole)):
                a, b = ranks.get(whole[:cut]), ranks.get(whole[cut:])
                if a is not None and b is not None:
                    keys.append((a << 20) | b)
                    outs.append(out)
        order = np.argsort(np.array(keys, np.int64), kind="stable")
        self.pair_keys = np.append(np.array(keys, np.int64)[order], np.int64(1) << 62)
        self.pair_outs = np.append(np.array(outs, np.int64)[order], _NONE)
        self.pairs = dict(zip(keys, outs, strict=True))
        self.shift = np.uint64(60 - max(len(keys), 1).bit_length())
        self.slots, self.slot_outs = np.full(1 << (64 - int(self.shift)), _NONE), np.full(1 << (64 - int(self.shift)), _NONE)
        slot = self.slot(self.pair_keys[:-1])
        self.slots[slot], self.slot_outs[slot] = self.pair_keys[:-1], self.pair_outs[:-1]
        self.shared = np.zeros(len(self.slots), bool)
        self.shared[slot[self.slots[slot] != self.pair_keys[:-1]]] = True

    def slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).view(np.int64)

    def joined(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of each pair's join, -1 where there is none; pairs whose place in the table another holds are searched for."""
        key = (a << 20) | b
        slot = self.slot(key)
        hit = self.slots[slot] == key
        out = np.where(hit, self.slot_outs[slot], _NONE)
        rest = np.flatnonzero(~hit & self.shared[slot])
        at = np.searchsorted(self.pair_keys, key[rest])
        out[rest] = np.where(self.pair_keys[at] == key[rest], self.pair_outs[at], _NONE)
        return out


def encode_one(piece: bytes, vocab: Vocabulary) -> list[int]:
    """One pre-token, entry by entry; each bucket is a heap of positions."""
    if piece in vocab.ranks:
        return [vocab.ranks[piece]]
    n = len(piece)
    ids = [int(vocab.byte_id[b]) for b in piece]
    nxt, prv, alive = list(range(1, n + 1)), list(range(-1, n - 1)), bytearray(b"\x01") * n
    pairs, queue, buckets = vocab.pairs, RankBitmap(vocab.size), {}

    def offer(i: int) -> None:
        j = nxt[i]
        if j < n:
            r = pairs.get((ids[i] << 20) | ids[j])
            if r is not None:
                heapq.heappush(buckets.setdefault(r, []), i)
                queue.add(r)

    for i in range(n - 1):
        offer(i)
    while (r := queue.first()) >= 0:
        bucket = buckets[r]
        i = heapq.heappop(bucket)
        if not bucket:
            queue.discard(r)
        if not alive[i] or nxt[i] >= n or pairs.get((ids[i] << 20) | ids[nxt[i]]) != r:
            continue
        j = nxt[i]
        ids[i], alive[j], nxt[i] = r, 0, nxt[j]
        if nxt[j] < n:
            prv[nxt[j]] = i
        offer(i)
        if prv[i] >= 0:
            offer(prv[i])
    return [ids[i] for i in range(n) if alive[i]]


def encode_many(pieces: list[bytes], vocab: Vocabulary) -> list[list[int]]:
    """Many short pre-tokens on one queue; the entries of a bucket are handled as arrays.

    An entry is one number: pre-token, rank, place in the pre-token, from high bits to low.
    """
    lens = np.array([len(p) for p in pieces], np.int64)
    raw = np.frombuffer(b"".join(pieces), np.uint8)
    n = len(raw)
    owner = np.repeat(np.arange(len(pieces)), lens)
    ids = vocab.byte_id[raw]
    nxt, prv = np.arange(1, n + 1), np.arange(-1, n - 1)
    ends = np.cumsum(lens)
    starts = ends - lens
    nxt[ends[lens > 0] - 1] = n
    prv[starts[lens > 0]] = -1
    alive = np.ones(n, bool)
    now = np.full(n, _NONE)  # rank of the pair that begins here
    low = int(lens.max(initial=0)).bit_length()
    where, whose, rank_bits = (1 << low) - 1, low + 20, (1 << 20) - 1
    buckets: dict[int, list[np.ndarray]] = {}
    queue = RankBitmap(vocab.size >> NEAR)

    def offer(at: np.ndarray) -> None:
        at = at[nxt[at] < n]
        r = vocab.joined(ids[at], ids[nxt[at]])
        now[at] = r
        some = r >= 0
        at, r = at[some], r[some]
        if not len(at):
            return
        entry = (owner[at] << whose) | (r << low) | (at - starts[owner[at]])
        b = r >> NEAR
        order = np.argsort(b, kind="stable")
        entry, b = entry[order], b[order]
        cuts = [0, *(np.flatnonzero(b[1:] != b[:-1]) + 1).tolist(), len(b)]
        for bucket, i, j in zip(b[cuts[:-1]].tolist(), cuts, cuts[1:], strict=False):
            if bucket in buckets:
                buckets[bucket].append(entry[i:j])
            else:
                buckets[bucket] = [entry[i:j]]
                queue.add(bucket)

    offer(np.arange(n))
    while (b := queue.first()) >= 0:
        parts = buckets.pop(b)
        queue.discard(b)
        entry = np.sort(parts[0] if len(parts) == 1 else np.concatenate(parts))
        who = entry >> whose
        at, r = starts[who] + (entry & where), (entry >> low) & rank_bits
        fresh = now[at] == r
        fresh[1:] &= entry[1:] != entry[:-1]
        entry, who, at, r = entry[fresh], who[fresh], at[fresh], r[fresh]
        if not len(at):
            continue
        lead = np.ones(len(at), bool)
        lead[1:] = who[1:] != who[:-1]
        if not lead.all():
            buckets[b] = [entry[~lead]]
            queue.add(b)
            at, r = at[lead], r[lead]
        gone = nxt[at]
        after = nxt[gone]
        ids[at], alive[gone], nxt[at] = r, False, after
        now[at] = now[gone] = _NONE
        inside = after < n
        prv[after[inside]] = at[inside]
        before = prv[at]
        offer(np.concatenate([before[before >= 0], at]))
    left = ids[alive].tolist()
    counts = np.bincount(owner[alive], minlength=len(pieces))
    stop = np.cumsum(counts).tolist()
    return [left[b - c : b] for b, c in zip(stop, counts.tolist(), strict=True)]


class Encoder:
    """Splits by the pattern and encodes each match; a bounded cache holds what recent ones gave: ids as text, and decoded bytes."""

    def __init__(self, ranks: dict[bytes, int], pattern: str) -> None:
        self.vocab = Vocabulary(ranks)
        self.names = {i: str(i) for i in ranks.values()}
        self.split = regex.compile(pattern).findall
        self.texts: dict[str, str] = {}
        self.decoded: dict[str, bytes] = {}

    def learn(self, pieces: set[str]) -> None:
        ranks, short, raw = self.vocab.ranks, [], []
        for p in pieces:
            b = p.encode("utf-8", "surrogatepass")
            if b in ranks:
                self.keep(p, [ranks[b]])
            elif len(b) > LONG:
                self.keep(p, encode_one(b, self.vocab))
            else:
                short.append(p)
                raw.append(b)
        if len(raw) < 400:
            made = [encode_one(b, self.vocab) for b in raw]
        else:
            made = encode_many(raw, self.vocab)
        for p, ids in zip(short, made, strict=True):
            self.keep(p, ids)

    def keep(self, piece: str, ids: list[int]) -> None:
        names, known = self.names, self.vocab.bytes_of
        self.texts[piece] = " ".join([names[i] for i in ids])
        self.decoded[piece] = b"".join([known[i] for i in ids])

    def rows(self, texts: list[str]) -> tuple[list[str], list[bytes]]:
        """Of each text the ids, joined by blanks, and the decoded bytes."""
        split = [self.split(t) for t in texts]
        need = set().union(*split)
        new = need - self.texts.keys()
        if len(self.texts) + len(new) > CACHE_ENTRIES:
            held = need - new
            self.texts, self.decoded = {p: self.texts[p] for p in held}, {p: self.decoded[p] for p in held}
        self.learn(new)
        text, back = self.texts.__getitem__, self.decoded.__getitem__
        return [" ".join(map(text, s)) for s in split], [b"".join(map(back, s)) for s in split]

    def ids(self, text: str) -> list[int]:
        return [int(x) for x in self.rows([text])[0][0].split()]

    def decode(self, ids: list[int]) -> bytes:
        return b"".join([self.vocab.bytes_of[i] for i in ids])


_ENCODERS: dict[tuple[str, str], Encoder] = {}


def encoder(path: str, pattern: str) -> Encoder:
    """One encoder for each worker process."""
    if (path, pattern) not in _ENCODERS:
        _ENCODERS[path, pattern] = Encoder(load_ranks(path), pattern)
    return _ENCODERS[path, pattern]


def encoded(docs: DataFrame, path: str, pattern: str, with_ids: bool = True, text: str = "text") -> DataFrame:
    """Per document: ``n_tokens``, ``ids_sha256``, ``decoded_sha256`` and, if asked for, ``ids``."""
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids

    def make():
        enc = encoder(path, pattern)
        sha = lambda b: hashlib.sha256(b).hexdigest()

        def work(batch: pa.RecordBatch) -> dict:
            joined, decoded = enc.rows(batch.column("text").to_pylist())
            out = {
                "doc_id": batch.column("doc_id"),
                "n_tokens": [j.count(" ") + 1 if j else 0 for j in joined],
                "ids_sha256": [sha(j.encode()) for j in joined],
                "decoded_sha256": [sha(d) for d in decoded],
            }
            if with_ids:
                flat = np.fromstring(" ".join(j for j in joined if j), np.int32, sep=" ")
                ends = np.concatenate([[0], np.cumsum(out["n_tokens"])]).astype(np.int32)
                out["ids"] = pa.ListArray.from_arrays(pa.array(ends), pa.array(flat, pa.int32()))
            return out

        return work

    return over_texts(texts_of(docs, text), make, schema, CHUNK)
