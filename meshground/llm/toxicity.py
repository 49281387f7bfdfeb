"""Toxicity: a bidirectional gated recurrent network with attention pooling, trained in numpy.

A word's input is a hashed word vector, the mean of hashed character-trigram vectors, and its
association with the label (a smoothed log-odds counted on the training rows, by hash).  Windows
of ``WINDOW`` words overlap by ``WINDOW - STRIDE`` and cover the whole text; a window's score comes
from the attention-pooled states of both directions, and a document's is the highest of its
windows.  Training is by multiple instances: in each epoch a document stands with its best window
and one other.

Training set: at most ``TRAIN_DOCS`` labelled documents per label, those of least hash, of at most
``TRAIN_CHARS`` code points; a documented bound on what the driver holds (the only sampled step).
Scoring reads every word of every document, in array operations over Arrow buffers.

Cases: null and empty texts score the rate of toxic training rows, at most 0.5; texts shorter than
a window are one window; without training rows of both labels every score is that rate (0 if there
are none); repeated rows score alike; an empty table gives no rows; only the text is an input.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshground.llm import bytewords as bw
from meshground.llm.arrow import over_texts, texts_of

WINDOW, STRIDE, HIDDEN = 48, 36, 8
WORD_BITS, CHAR_BITS, WORD_DIM, CHAR_DIM = 15, 12, 6, 4
TRAIN_DOCS, TRAIN_CHARS, EPOCHS, BATCH, RATE, SEED = 2500, 20_000, 8, 128, 0.02, 7
#: Bytes whose trigrams are worked out at once, and windows scored at once.
CHUNK, WINDOWS = 1 << 21, 2048
U = np.uint64
_LETTER = np.zeros(256, bool)
_LETTER[48:58] = _LETTER[65:91] = _LETTER[97:123] = _LETTER[128:] = True


class Words:
    """Word hashes and trigram rows of many texts."""

    def __init__(self, raw: np.ndarray, offs: np.ndarray) -> None:
        low = bw.LOWER[raw]
        self.starts, self.ends, self.first = bw.spans(_LETTER[low], offs)
        self.hash = bw.word_hash(low, self.starts, self.ends)
        self.tri = np.empty(len(low), np.uint16)
        for i in range(0, len(low), CHUNK):
            a, b = max(0, i - 1), min(len(low), i + CHUNK + 1)
            inside = np.where(_LETTER[low[a:b]], low[a:b], 0).astype(np.uint32)
            code = inside * np.uint32(961)
            code[1:] += inside[:-1] * np.uint32(31)
            code[:-1] += inside[1:] * np.uint32(7919)
            self.tri[i : i + CHUNK] = ((code * np.uint32(2654435761)) >> np.uint32(32 - CHAR_BITS))[i - a : i - a + CHUNK]

    def association(self, p: dict, a: int = 0, b: int | None = None) -> np.ndarray:
        """The smoothed log-odds of words a to b; 0 for words that training met too seldom."""
        h = self.hash[a:b]
        at = np.minimum(np.searchsorted(p["keys"], h), len(p["keys"]) - 1)
        return np.where(p["keys"][at] == h, p["assoc"][at], np.float32(0))

    def inputs(self, p: dict, a: int, b: int) -> np.ndarray:
        """A row of inputs for each word from a to b."""
        out = np.empty((b - a, WORD_DIM + CHAR_DIM + 1), np.float32)
        if b == a:
            return out
        out[:, :WORD_DIM] = p["E"][(self.hash[a:b] >> U(64 - WORD_BITS)).astype(np.int64)]
        at, to = self.starts[a:b], self.ends[a:b]
        run = np.zeros((int(to[-1] - at[0]) + 1, CHAR_DIM), np.float64)
        np.cumsum(p["C"][self.tri[at[0] : to[-1]]], axis=0, dtype=np.float64, out=run[1:])
        out[:, WORD_DIM:-1] = (run[to - at[0]] - run[at - at[0]]) / (to - at)[:, None]
        out[:, -1] = self.association(p, a, b)
        return out


def window_starts(first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, first word, length) of the windows of all texts that have a word."""
    sizes = np.diff(first)
    count = np.where(sizes > 0, 1 + np.maximum(0, -(-(sizes - WINDOW) // STRIDE)), 0)
    doc = np.repeat(np.arange(len(sizes)), count)
    nth = np.arange(len(doc)) - np.repeat(np.concatenate([[0], np.cumsum(count)[:-1]]), count)
    start = first[doc] + nth * STRIDE
    return doc, start, np.minimum(WINDOW, first[doc + 1] - start)


def _sig(x: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(x, -30, 30)))


def initial(rng: np.random.Generator, keys: np.ndarray, assoc: np.ndarray, rate: float) -> dict:
    d, h = WORD_DIM + CHAR_DIM + 1, HIDDEN
    r = lambda *s, by=0.3: rng.normal(0, by, s).astype(np.float32)
    p = {"E": r(1 << WORD_BITS, WORD_DIM, by=0.05), "C": r(1 << CHAR_BITS, CHAR_DIM, by=0.05), "keys": keys, "assoc": assoc.astype(np.float32)}
    for s in "fb":
        p |= {f"W{s}": r(d, 3 * h), f"U{s}": r(h, 3 * h), f"b{s}": np.zeros(3 * h, np.float32)}
    return p | {"v": r(2 * h), "w": r(2 * h), "c": np.array([np.log(rate / (1 - rate))], np.float32)}


def _pass(x: np.ndarray, mask: np.ndarray, p: dict, s: str, keep: bool) -> tuple[np.ndarray, list]:
    """States of one direction; x is (steps, windows, gates) and already projected."""
    h = HIDDEN
    steps, n, _ = x.shape
    state, out, kept = np.zeros((n, h), np.float32), np.empty((steps, n, h), np.float32), []
    for t in range(steps) if s == "f" else range(steps - 1, -1, -1):
        a = state @ p[f"U{s}"]
        zr = _sig(x[t, :, : 2 * h] + a[:, : 2 * h])
        z, r = zr[:, :h], zr[:, h:]
        c = np.tanh(x[t, :, 2 * h :] + r * a[:, 2 * h :])
        new = c + z * (state - c)
        new = np.where(mask[t][:, None], new, state)
        if keep:
            kept.append((t, state, z, r, c, a[:, 2 * h :]))
        state = out[t] = new
    return out, kept


def forward(inp: np.ndarray, mask: np.ndarray, p: dict, keep: bool = False) -> tuple[np.ndarray, tuple]:
    """Logits of windows; inp is (steps, windows, inputs), mask (steps, windows)."""
    f, kf = _pass(inp @ p["Wf"] + p["bf"], mask, p, "f", keep)
    b, kb = _pass(inp @ p["Wb"] + p["bb"], mask, p, "b", keep)
    hh = np.concatenate([f, b], axis=2)
    e = np.where(mask, hh @ p["v"], -1e9)
    e = np.exp(e - e.max(axis=0))
    att = e / e.sum(axis=0)
    pooled = (att[:, :, None] * hh).sum(axis=0)
    return pooled @ p["w"] + p["c"][0], (hh, att, pooled, kf, kb)


def gradients(inp: np.ndarray, mask: np.ndarray, p: dict, err: np.ndarray, memo: tuple) -> tuple[dict, np.ndarray]:
    """Gradients of the loss from its derivative by the logits; also by the inputs."""
    hh, att, pooled, kf, kb = memo
    h = HIDDEN
    g = {"w": pooled.T @ err, "c": np.array([err.sum()], np.float32)}
    dp = err[:, None] * p["w"]
    dhh = att[:, :, None] * dp
    da = (hh * dp).sum(axis=2)
    de = att * (da - (att * da).sum(axis=0))
    g["v"] = np.einsum("tn,tnk->k", de, hh)
    dhh += de[:, :, None] * p["v"]
    dinp = np.zeros_like(inp)
    for s, kept, part in (("f", kf, dhh[:, :, :h]), ("b", kb, dhh[:, :, h:])):
        dW, dU, db = np.zeros_like(p[f"W{s}"]), np.zeros_like(p[f"U{s}"]), np.zeros_like(p[f"b{s}"])
        back = np.zeros_like(kept[0][1])
        for t, state, z, r, c, an in reversed(kept):
            m = mask[t][:, None]
            d = part[t] + back
            dn = np.where(m, d, 0)
            dc = dn * (1 - z) * (1 - c * c)
            dz = dn * (state - c) * z * (1 - z)
            dr = dc * an * r * (1 - r)
            dx = np.concatenate([dz, dr, dc], axis=1)
            dh = np.concatenate([dz, dr, dc * r], axis=1)
            dW += inp[t].T @ dx
            dU += state.T @ dh
            db += dx.sum(axis=0)
            dinp[t] += dx @ p[f"W{s}"].T
            back = dh @ p[f"U{s}"].T + np.where(m, dn * z, d)
        g |= {f"W{s}": dW, f"U{s}": dU, f"b{s}": db}
    return g, dinp


def _tiles(rows: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(steps, windows, inputs), mask and word index of windows."""
    steps = int(length.max())
    at = start + np.arange(steps)[:, None]
    mask = np.arange(steps)[:, None] < length
    at = np.where(mask, at, start)
    return rows[at], mask, at


def window_logits(words: Words, p: dict, block: int = WINDOWS) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, first word, length, logit) of all windows; memory holds the inputs of ``4 * block`` windows."""
    doc, start, length = window_starts(words.first)
    out = np.empty(len(doc), np.float32)
    for i in range(0, len(doc), 4 * block):
        part = slice(i, i + 4 * block)
        base = int(start[i])
        rows = words.inputs(p, base, int((start[part] + length[part]).max()))
        order = i + np.argsort(length[part], kind="stable")
        for j in range(0, len(order), block):
            w = order[j : j + block]
            x, m, _ = _tiles(rows, start[w] - base, length[w])
            out[w] = forward(x, m, p)[0]
    return doc, start, length, out


def document_scores(raw: np.ndarray, offs: np.ndarray, p: dict) -> np.ndarray:
    """The highest window score of each text."""
    empty = min(0.5, float(_sig(p["prior"])[0]))
    out = np.full(len(offs) - 1, empty)
    if "w" not in p:
        return out
    doc, _, _, logit = window_logits(Words(raw, offs), p)
    if len(doc):
        heads = np.flatnonzero(np.append(True, doc[1:] != doc[:-1]))
        out[doc[heads]] = _sig(np.maximum.reduceat(logit, heads).astype(np.float64) + p["shift"][0])
    return out


def trained(texts: list[str] | pa.Array, labels: np.ndarray, prior: float, epochs: int = EPOCHS) -> dict:
    """Fit on labelled texts; ``prior`` is the rate of label 1 among all training rows."""
    p0 = {"prior": np.array([np.log(max(prior, 1e-6) / max(1 - prior, 1e-6))])}
    if len(set(labels.tolist())) < 2:
        return p0
    rng = np.random.default_rng(SEED)
    raw, offs = bw.buffers(texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string()))
    words = Words(raw, offs)
    owner = np.repeat(np.arange(len(texts)), np.diff(words.first))
    # association, by presence in the training documents, each one's own label included
    keys, inv = np.unique(words.hash, return_inverse=True)
    pairs = np.unique(inv * len(texts) + owner)
    y = labels[pairs % len(texts)]
    ones, zeros = (np.bincount(pairs // len(texts), z, len(keys)) for z in (y, 1 - y))
    del pairs, inv, owner
    n1, n0 = labels.sum(), (1 - labels).sum()
    odds = np.log((ones + 5 * n1 / (n1 + n0)) / (n1 + 5)) - np.log((zeros + 5 * n0 / (n1 + n0)) / (n0 + 5))
    often = (ones + zeros) >= 8
    keys, odds = keys[often], np.clip(odds[often], -3, 3)
    if not len(keys):
        keys, odds = np.zeros(1, U), np.zeros(1)
    p = initial(rng, keys, odds, 0.5) | p0
    doc, start, length = window_starts(words.first)
    heads = np.flatnonzero(np.append(True, doc[1:] != doc[:-1])) if len(doc) else np.zeros(0, int)
    stops = np.append(heads[1:], len(doc))
    moments = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in p.items() if k not in ("keys", "assoc", "prior")}
    tick = 0
    best_assoc = np.maximum.reduceat(np.append(words.association(p), np.float32(0)), np.stack([start, start + length], 1).reshape(-1))[::2] if len(doc) else np.zeros(0)
    rank = best_assoc.astype(np.float64)
    for epoch in range(epochs):
        if epoch:
            rank = window_logits(words, p)[3].astype(np.float64)
        chosen, target = [], []
        for a, b in zip(heads.tolist(), stops.tolist(), strict=True):
            top = a + int(np.argmax(rank[a:b]))
            chosen.append(top)
            target.append(labels[doc[a]])
            if labels[doc[a]] == 0 and b - a > 1:
                chosen.append(a + int(rng.integers(b - a)))
                target.append(0)
        chosen, target = np.array(chosen), np.array(target, np.float32)
        mix = rng.permutation(len(chosen))
        for i in range(0, len(mix), BATCH):
            w = chosen[mix[i : i + BATCH]]
            rows_at = np.unique((start[w] + np.arange(WINDOW)[:, None]).clip(max=len(words.hash) - 1))
            x, m, at = _batch(words, p, rows_at, start[w], length[w])
            logit, memo = forward(x, m, p, keep=True)
            err = ((_sig(logit) - target[mix[i : i + BATCH]]) / len(w)).astype(np.float32)
            g, dx = gradients(x, m, p, err, memo)
            dx *= m[:, :, None]
            g["E"] = _scatter(p["E"], (words.hash[at] >> U(64 - WORD_BITS)).astype(np.int64), dx[:, :, :WORD_DIM])
            g["C"] = _scatter_chars(p["C"], words, at, m, dx[:, :, WORD_DIM:-1])
            tick += 1
            for k, d in g.items():
                one, two = moments[k]
                one += 0.1 * (d - one)
                two += 0.01 * (d * d - two)
                p[k] = (p[k] - RATE * 0.98**epoch * (one / (1 - 0.9**tick)) / (np.sqrt(two / (1 - 0.99**tick)) + 1e-6)).astype(np.float32)
    # the sample is balanced; the shift puts the cut where the weighted training error is least
    _, _, _, logit = window_logits(words, p)
    top = np.full(len(texts), -20.0)
    top[doc[heads]] = np.maximum.reduceat(logit, heads)
    weight = np.where(labels == 1, prior / max(n1, 1), (1 - prior) / max(n0, 1))
    order = np.argsort(top)
    cost = np.concatenate([[(weight * (labels == 0)).sum()], (weight * (labels == 0)).sum() + np.cumsum(np.where(labels[order] == 1, weight[order], -weight[order]))])
    low = np.flatnonzero(cost <= cost.min() + 1e-12)
    k = int(low[len(low) // 2])
    edges = np.concatenate([[top.min() - 2], top[order], [top.max() + 2]])
    p["shift"] = np.array([-float((edges[k] + edges[k + 1]) / 2)])
    return p


def _batch(words: Words, p: dict, rows_at: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple:
    """Inputs of some windows without working out all words."""
    part = object.__new__(Words)
    part.starts, part.ends, part.hash, part.tri = words.starts[rows_at], words.ends[rows_at], words.hash[rows_at], words.tri
    rows = np.empty((len(rows_at), WORD_DIM + CHAR_DIM + 1), np.float32)
    rows[:, :WORD_DIM] = p["E"][(part.hash >> U(64 - WORD_BITS)).astype(np.int64)]
    flat, cuts = _letters(part.starts, part.ends)
    rows[:, WORD_DIM:-1] = np.add.reduceat(p["C"][words.tri[flat]], cuts, axis=0) / (part.ends - part.starts)[:, None]
    at = np.minimum(np.searchsorted(p["keys"], part.hash), len(p["keys"]) - 1)
    rows[:, -1] = np.where(p["keys"][at] == part.hash, p["assoc"][at], 0)
    steps = int(length.max())
    mask = np.arange(steps)[:, None] < length
    places = np.where(mask, start + np.arange(steps)[:, None], start)
    return rows[np.searchsorted(rows_at, places)], mask, places


def _letters(starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    sizes = ends - starts
    cuts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    return np.arange(sizes.sum()) - np.repeat(cuts, sizes) + np.repeat(starts, sizes), cuts


def _scatter(like: np.ndarray, row: np.ndarray, d: np.ndarray) -> np.ndarray:
    row, d = row.reshape(-1), d.reshape(-1, d.shape[-1])
    return np.stack([np.bincount(row, d[:, j], len(like)) for j in range(d.shape[1])], axis=1).astype(np.float32)


def _scatter_chars(like: np.ndarray, words: Words, at: np.ndarray, m: np.ndarray, d: np.ndarray) -> np.ndarray:
    w, d = at[m], d[m]
    flat, _ = _letters(words.starts[w], words.ends[w])
    sizes = words.ends[w] - words.starts[w]
    return _scatter(like, words.tri[flat], np.repeat(d / sizes[:, None], sizes, axis=0))


def training_rows(docs: DataFrame, labels: DataFrame, per_label: int = TRAIN_DOCS) -> tuple[pa.Array, np.ndarray, float]:
    """At most ``per_label`` texts of each label, of those up to ``TRAIN_CHARS``, and the rate of label 1 among all training rows."""
    marks = labels.where("doc_id is not null and toxic in (0, 1)").where("crc32(cast(doc_id as string)) % 5 <> 0").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    rate = marks.agg(F.avg("toxic").alias("r")).first()["r"]
    fits = docs.where((F.length("text") <= TRAIN_CHARS) & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("_e"))
    eligible, some = marks.join(fits, F.col("doc_id") == F.col("_e"), "left_semi"), None
    for y in (0, 1):
        part = eligible.where(F.col("toxic") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_label)
        some = part if some is None else some.unionByName(part)
    ids = some.select(F.col("doc_id").alias("_i"), F.col("toxic").alias("_y"))
    rows = docs.where(F.length("text") <= TRAIN_CHARS).join(F.broadcast(ids), F.col("doc_id") == F.col("_i")).select("doc_id", "text", "_y").dropDuplicates(["doc_id"]).orderBy("doc_id").toArrow()
    texts = rows["text"].combine_chunks()
    return texts if isinstance(texts, pa.Array) else pa.concat_arrays(texts.chunks), rows["_y"].to_numpy().astype(np.int64), float(rate or 0.0)


def scored(docs: DataFrame, labels: DataFrame, text: str = "text") -> DataFrame:
    """(doc_id, held_out, score, predicted) of every document."""
    plain = docs.select("doc_id", F.col(f"`{text}`").alias("text"))
    model = trained(*training_rows(plain, labels))
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            score = document_scores(*bw.buffers(batch.column("text")), shared.value)
            return {"doc_id": batch.column("doc_id"), "score": score}

        return work

    return over_texts(texts_of(plain), make, "doc_id long, score double").select(
        "doc_id",
        F.coalesce(F.expr("crc32(cast(doc_id as string)) % 5 = 0"), F.lit(False)).alias("held_out"),
        "score",
        (F.col("score") >= 0.5).cast("int").alias("predicted"),
    )
