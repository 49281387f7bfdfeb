"""Removal of repeated 100-byte strings by column-wise sorting of many short contexts.

A byte goes when some ``LENGTH``-byte string over it also starts earlier (smaller doc_id, or the
same document and an earlier start); overlaps count, and all is judged on the input.

1. Anchors: of the 69 hashes of 32 bytes in a string, the first least is its anchor.  Equal strings
   have equal anchors at equal offsets, so only strings of one anchor hash can be equal, at the same
   offset; about one byte in 35 is an anchor.  Anchors whose hash occurs once are passed over.
2. Contexts: an anchor's 68 bytes to each side hold all strings that it stands for.  Equal contexts
   are brought to their first place by an aggregation; the later ones are repeats throughout.
3. Columns: where one anchor hash has several contexts, the first of each are a collection of short
   documents.  One symbol of each is inserted a round, from the last column to the first.  A round
   sorts the suffixes by the inserted symbol and their former order (the symbols waiting in that
   order are the collection's transform), and common prefixes follow from the former ones by range
   minima.  At a column where strings begin, neighbours with a common prefix of ``LENGTH`` or more
   are equal strings, and all but the earliest are repeats.
4. Anchor hashes with more than ``GROUP`` contexts are dealt over several tasks by a salt; one hash
   for each leading string of a task then meets in an aggregation that names the earliest of all.

The columns of a task are read and written in sequence.  Taking whole documents as the collection
would need as many rounds as the longest has bytes, each over all that is sorted so far, and one
task; short contexts need 168 rounds and make independent tasks.

Bitmaps of fixed size (``BITMAP_BITS``) tell a scan which anchors or documents may matter; they
only save work, since all that passes is then joined exactly.

Cases: null and empty texts have nothing to remove; texts under ``LENGTH`` bytes stay whole; repeats
within one document and runs of one byte count; rows with an equal doc_id count as one document
and get equal results; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from meshground.llm import bytewords as bw
from meshground.llm.arrow import over_texts, texts_of
from meshground.llm.bitmaps import bitmap, may_hold
from meshground.plans.shipping import ship
from meshground.plans.staging import dispose, staged

LENGTH, ANCHOR = 100, 32
SIDE = LENGTH - ANCHOR
PIECE = LENGTH + SIDE
GROUP = 2000
BITMAP_BITS = 26
U = np.uint64


def gram_hashes(raw: np.ndarray, k: int = ANCHOR) -> np.ndarray:
    """Hash of every run of ``k`` bytes (a power of two), by doubling."""
    with np.errstate(over="ignore"):
        h, width, by = bw.BYTE[raw], 1, U(0x9E3779B97F4A7C15)
        while width < k:
            if len(h) <= width:
                return np.zeros(0, U)
            h = h[:-width] * by + h[width:]
            width, by = width * 2, by * by
        return bw.mix(h)


def _least(key: np.ndarray, width: int) -> np.ndarray:
    """Least of every window, by doubling."""
    m, w = key, 1
    while 2 * w <= width:
        m, w = np.minimum(m[:-w], m[w:]), 2 * w
    return np.minimum(m[: len(key) - width + 1], m[width - w :]) if w < width else m


def anchors_of(raw: np.ndarray, offs: np.ndarray) -> dict[str, np.ndarray]:
    """Anchors of many texts: owner text, place in it, hash, and the offsets lo..hi of the strings it stands for.

    Offset o means the string that begins ``SIDE - o`` bytes before the anchor.
    """
    out = {k: [] for k in ("doc", "at", "g", "lo", "hi")}
    step, sizes = 1 << 23, np.diff(offs)
    whole = np.zeros(len(raw), bool)  # where a string of full length begins
    long = np.flatnonzero(sizes >= LENGTH)
    mark = np.zeros(len(raw) + 1, np.int8)
    mark[offs[long]] += 1
    mark[offs[long + 1] - LENGTH + 1] -= 1
    np.cumsum(mark[:-1], out=mark[:-1])
    whole = mark[:-1] > 0
    for base in range(0, max(1, len(raw)), step):
        part = raw[base : base + step + LENGTH - 1]
        h = gram_hashes(part)
        n, width = len(h), SIDE + 1
        if n < width:
            continue
        least = _least((h & ~U(0xFFFFFF)) | np.arange(n, dtype=U), width)
        good = np.flatnonzero(whole[base : base + len(least)])
        if not len(good):
            continue
        at = (least[good] & U(0xFFFFFF)).astype(np.int64)
        new = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
        last = np.append(new[1:], len(good)) - 1
        at = at[new]
        doc = np.searchsorted(offs, base + good[new], "right") - 1
        out["doc"].append(doc)
        out["at"].append(base + at - offs[doc])
        out["g"].append(h[at].view(np.int64))
        out["lo"].append(good[new] - at + SIDE)
        out["hi"].append(good[last] - at + SIDE)
    return {k: np.concatenate(v) if v else np.zeros(0, np.int64) for k, v in out.items()}


def column_runs(columns: np.ndarray, group: np.ndarray, need: int = LENGTH) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """Equal strings by column-wise insertion.

    ``columns`` is (contexts, PIECE) of symbols (257 where a context has none) and ``group`` numbers
    contexts that are compared with each other.  Returns for each offset, from the last to the
    first, the order of contexts and whether each equals the one before it over ``need`` symbols.
    """
    m, width = columns.shape
    order = np.argsort(group, kind="stable")
    lcp = np.where(np.append(False, group[order][1:] == group[order][:-1]), 0, -1).astype(np.int32)
    out = []
    for c in range(width - 1, -1, -1):
        waiting = columns[order, c].astype(np.int64)  # the transform of this column: symbols before the sorted suffixes
        key = group[order].astype(np.int64) * 512 + waiting
        turn = np.argsort(key, kind="stable")
        new_key = key[turn]
        same = np.append(False, new_key[1:] == new_key[:-1])
        fresh = np.where(np.append(False, (new_key[1:] >> 9) == (new_key[:-1] >> 9)), 0, -1).astype(np.int32)
        hit = np.flatnonzero(same)
        if len(hit):
            a, b = turn[hit - 1] + 1, turn[hit]
            near = a == b
            value = np.empty(len(hit), np.int32)
            value[near] = lcp[b[near]]
            far = np.flatnonzero(~near)
            if len(far):
                bounds = np.empty(2 * len(far), np.int64)
                bounds[0::2], bounds[1::2] = a[far], b[far] + 1
                padded = np.append(lcp, np.int32(1 << 30))
                value[far] = np.minimum.reduceat(padded, bounds)[0::2]
            fresh[hit] = value + 1
            none = waiting[turn[hit]] > 255
            fresh[hit[none]] = 0
        order, lcp = order[turn], fresh
        if c <= width - need:
            out.append((c, order, lcp >= need))
    return out


def _runs_of(part: pa.Table) -> tuple[dict, dict]:
    """Repeats as ranges of starts, and the leading strings of salted groups, of whole groups."""
    g, salt = part["g"].to_numpy(), part["salt"].to_numpy()
    doc, at = part["doc_id"].to_numpy(), part["at"].to_numpy()
    lo, hi, lead = (part[k].to_numpy() for k in ("lo", "hi", "lead"))
    hot = part["hot"].to_numpy(zero_copy_only=False)
    raw, offs = _binary(part["piece"])
    m = len(g)
    cols = np.full((m, PIECE), 257, np.int16)
    sizes = np.diff(offs)
    row = np.repeat(np.arange(m), sizes)
    cols[row, np.arange(len(raw)) - np.repeat(offs[:-1], sizes) + np.repeat(SIDE - lead, sizes)] = raw
    groups = np.cumsum(np.append(False, (g[1:] != g[:-1]) | (salt[1:] != salt[:-1])))
    rank = np.empty(m, np.int64)
    rank[np.lexsort((at, doc))] = np.arange(m)
    flags = np.zeros((m, SIDE + 3), bool)
    first = {k: [] for k in ("g", "o", "s", "doc_id", "start")}
    weights = bw.odd(LENGTH, 5)
    for o, order, equal in column_runs(cols, groups):
        owns = (lo[order] <= o) & (o <= hi[order])
        mine, run = order[owns], np.cumsum(~equal)[owns]
        if not len(mine):
            continue
        heads = np.flatnonzero(np.append(True, run[1:] != run[:-1]))
        low = np.repeat(np.minimum.reduceat(rank[mine], heads), np.diff(np.append(heads, len(mine))))
        later = rank[mine] > low
        flags[mine[later], o + 1] = True
        who = mine[~later & hot[mine]]
        if len(who):
            with np.errstate(over="ignore"):
                digest = bw.mix((bw.mix(cols[who, o : o + LENGTH].astype(U) + U(1)) * weights).sum(axis=1, dtype=U))
            for k, v in (("g", g[who]), ("o", np.full(len(who), o)), ("s", digest.view(np.int64)), ("doc_id", doc[who]), ("start", at[who] - SIDE + o)):
                first[k].append(v)
    edge = np.diff(flags.astype(np.int8), axis=1)
    r, up = np.nonzero(edge == 1)
    _, down = np.nonzero(edge == -1)
    return (
        {"doc_id": doc[r], "a": at[r] - SIDE + up, "b": at[r] - SIDE + down - 1},
        {k: np.concatenate(v) if v else np.zeros(0, np.int64) for k, v in first.items()},
    )


def _binary(col: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    col = col.combine_chunks().cast(pa.large_binary())
    offs = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + len(col) + 1]
    raw = np.frombuffer(col.buffers()[2], np.uint8) if col.buffers()[2] is not None else np.zeros(0, np.uint8)
    return raw[offs[0] : offs[-1]], offs - offs[0]


def _pieces(key: np.ndarray, size: int = 40_000):
    """Ranges of whole groups, of about ``size`` rows or one larger group."""
    cuts = np.append(np.flatnonzero(np.append(True, key[1:] != key[:-1])), len(key))
    a = 0
    for c in cuts[1:].tolist():
        if c - a >= size:
            yield a, c
            a = c
    if a < len(key):
        yield a, len(key)


def sorted_columns(contexts: DataFrame) -> DataFrame:
    """(kind, doc_id, a, b, g, o, s): kind 0 repeats with starts a..b, kind 1 leaders that start at a."""
    spark = contexts.sparkSession
    ship(spark)
    shape = spark.createDataFrame([], "kind int, doc_id long, a long, b long, g long, o int, s long").schema

    def run(batches):
        arrow = to_arrow_schema(shape)
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held).sort_by([("g", "ascending"), ("salt", "ascending")])
        g, salt, hot = table["g"].to_numpy(), table["salt"].to_numpy(), table["hot"].to_numpy(zero_copy_only=False)
        new = np.append(True, (g[1:] != g[:-1]) | (salt[1:] != salt[:-1]))
        key = np.cumsum(new)
        many = np.bincount(key)[key] > 1
        table, key = table.filter(pa.array(many | hot)), key[many | hot]
        for a, b in _pieces(key):
            rep, first = _runs_of(table.slice(a, b - a))
            for kind, x in ((0, rep), (1, first)):
                n = len(x["doc_id"])
                if n:
                    none = np.zeros(n, np.int64)
                    cols = {"kind": np.full(n, kind), "doc_id": x["doc_id"], "a": x.get("a", x.get("start")), "b": x.get("b", none), "g": x.get("g", none), "o": x.get("o", none), "s": x.get("s", none)}
                    yield pa.RecordBatch.from_arrays([pa.array(cols[f.name]).cast(f.type) for f in arrow], schema=arrow)

    return contexts.repartition("g", "salt").mapInArrow(run, shape)


def _place_key(doc: np.ndarray, at: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return bw.mix(bw.mix(doc.astype(np.int64).view(U)) + at.astype(U)).view(np.int64)


def _scan(docs: DataFrame, schema: str, emit) -> DataFrame:
    """One pass over the texts: ``emit(raw, offs, ids, anchors)`` gives the columns."""

    def make():
        def work(batch: pa.RecordBatch) -> dict | None:
            raw, offs = bw.buffers(batch.column("text"))
            found = anchors_of(raw, offs)
            if not len(found["at"]):
                return None
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            return emit(raw, offs, ids, found)

        return work

    return over_texts(docs, make, schema)


def _digests(raw: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return bw.word_hash(raw, a, b).view(np.int64)


def repeats(docs: DataFrame, group: int = GROUP, bits: int = BITMAP_BITS) -> DataFrame:
    """(doc_id, a, b): strings that begin at a..b are repeats of earlier ones."""
    spark = docs.sparkSession
    send = spark.sparkContext.broadcast
    all_g = _scan(docs, "g long", lambda raw, offs, ids, f: {"g": f["g"]})
    often = all_g.groupBy("g").count().where("count > 1").select(F.col("g").alias("k"))
    known = send(bitmap(often, bits))

    def place(raw, offs, ids, f, hit):
        doc, at = f["doc"][hit], f["at"][hit]
        begin = np.maximum(at - SIDE, 0)
        end = np.minimum(at + ANCHOR + SIDE, np.diff(offs)[doc])
        return doc, at, begin + offs[doc], end + offs[doc], at - begin

    def light(raw, offs, ids, f):
        hit = np.flatnonzero(may_hold(known.value, f["g"], bits))
        if not len(hit):
            return None
        doc, at, a, b, lead = place(raw, offs, ids, f, hit)
        return {"g": f["g"][hit], "p": _digests(raw, a, b) ^ lead, "doc_id": ids[doc], "at": at, "lo": f["lo"][hit], "hi": f["hi"][hit]}

    ctx = staged(_scan(docs, "g long, p long, doc_id long, at long, lo int, hi int", light), "contexts")
    heads = staged(ctx.groupBy("g", "p").agg(F.min(F.struct("doc_id", "at")).alias("f"), F.count(F.lit(1)).alias("n")), "heads")
    per_g = heads.groupBy("g").agg(F.count(F.lit(1)).alias("kinds"))
    wanted = staged(heads.join(per_g.where("kinds > 1"), "g").select("g", "p", "kinds", "f.doc_id", "f.at"), "wanted")

    def keyed(df):  # the bitmap's key of a place, worked out as the scan does
        def make():
            def work(batch):
                return {"k": _place_key(batch.column("doc_id").to_numpy(), batch.column("at").to_numpy())}

            return work

        return over_texts(df.select("doc_id", "at", F.lit("").alias("text")), make, "k long")

    places = send(bitmap(keyed(wanted), bits))

    def heavy(raw, offs, ids, f):
        hit = np.flatnonzero(may_hold(places.value, _place_key(ids[f["doc"]], f["at"]), bits))
        if not len(hit):
            return None
        doc, at, a, b, lead = place(raw, offs, ids, f, hit)
        sizes = b - a
        first = np.concatenate([[0], np.cumsum(sizes)])
        flat = raw[np.arange(first[-1]) - np.repeat(first[:-1], sizes) + np.repeat(a, sizes)]
        piece = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(a), [None, pa.py_buffer(first.astype(np.int64)), pa.py_buffer(flat.tobytes())])
        return {"doc_id": ids[doc], "at": at, "lo": f["lo"][hit], "hi": f["hi"][hit], "lead": lead, "piece": piece.cast(pa.binary())}

    pieces = _scan(docs, "doc_id long, at long, lo int, hi int, lead int, piece binary", heavy).dropDuplicates(["doc_id", "at"])
    parts = F.ceil(F.col("kinds") / group).cast("int")
    contexts = pieces.join(wanted, ["doc_id", "at"]).withColumn("hot", parts > 1).withColumn("salt", F.pmod(F.col("p"), parts.cast("long")).cast("int"))
    found = staged(sorted_columns(contexts.select("g", "salt", "hot", "doc_id", "at", "lo", "hi", "lead", "piece")), "runs")
    dispose(wanted)
    in_task = found.where("kind = 0").select("doc_id", "a", "b")
    leaders = found.where("kind = 1")
    lowest = leaders.groupBy("g", "o", "s").agg(F.min(F.struct("doc_id", "a")).alias("f"), F.count(F.lit(1)).alias("n")).where("n > 1")
    across = leaders.join(lowest, ["g", "o", "s"]).where(F.struct("doc_id", "a") != F.col("f")).select("doc_id", "a", F.col("a").alias("b"))
    later = ctx.join(heads.where("n > 1"), ["g", "p"]).where(F.struct("doc_id", "at") != F.col("f"))
    equal = later.select("doc_id", (F.col("at") - SIDE + F.col("lo")).alias("a"), (F.col("at") - SIDE + F.col("hi")).alias("b"))
    return in_task.unionByName(across).unionByName(equal)


def deduplicated(docs: DataFrame, text: str = "text", with_text: bool = False, group: int = GROUP, bits: int = BITMAP_BITS) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, and ``kept`` bytes if asked for) per document."""
    plain = texts_of(docs, text)
    found = repeats(plain.where("doc_id is not null"), group, bits)
    ranges = staged(found.groupBy("doc_id").agg(F.collect_list("a").alias("a"), F.collect_list("b").alias("b")), "ranges")

    def keyed():
        def work(batch):
            return {"k": _place_key(batch.column("doc_id").to_numpy(), np.zeros(batch.num_rows, np.int64))}

        return work

    some = docs.sparkSession.sparkContext.broadcast(bitmap(over_texts(ranges.select("doc_id", F.lit("").alias("text")), keyed, "k long"), bits))
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"

    def split():
        def work(batch):
            col = batch.column("doc_id")
            ids = col.fill_null(0).to_numpy(zero_copy_only=False)
            hit = may_hold(some.value, _place_key(ids, np.zeros(len(ids), np.int64)), bits) & ~col.is_null().to_numpy(zero_copy_only=False)
            raw, offs = bw.buffers(batch.column("text"))
            view = raw.tobytes()
            sums = [None if x else hashlib.sha256(view[offs[i] : offs[i + 1]]).hexdigest() for i, x in enumerate(hit.tolist())]
            keep_text = [t if x or with_text else None for t, x in zip(batch.column("text").to_pylist(), hit.tolist(), strict=True)]
            return {"doc_id": col, "text": keep_text, "n_bytes": np.diff(offs), "sha": sums}

        return work

    first = over_texts(plain, split, "doc_id long, text string, n_bytes long, sha string")
    joined = first.join(ranges, "doc_id", "left")

    def cut():
        def work(batch):
            out = {k: [] for k in ("n_removed", "n_spans", "kept_sha256", "kept")}
            cols = [batch.column(k).to_pylist() for k in ("text", "sha", "n_bytes", "a", "b")]
            for t, sha, n, a, b in zip(*cols, strict=True):
                body = t.encode() if t is not None else None
                removed = spans = 0
                if a:
                    edge = np.zeros(n + 1, np.int64)
                    np.add.at(edge, np.array(a), 1)
                    np.add.at(edge, np.array(b) + LENGTH, -1)
                    gone = np.cumsum(edge[:-1]) > 0
                    removed = int(gone.sum())
                    spans = int(np.count_nonzero(gone & ~np.append(False, gone[:-1])))
                    body = np.frombuffer(body, np.uint8)[~gone].tobytes()
                    sha = None
                out["n_removed"].append(removed)
                out["n_spans"].append(spans)
                out["kept_sha256"].append(sha or hashlib.sha256(body).hexdigest())
                out["kept"].append(body if with_text else None)
            return {"doc_id": batch.column("doc_id"), "n_bytes": batch.column("n_bytes")} | out

        return work

    rows = joined.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), "sha", "n_bytes", "a", "b")
    done = over_texts(rows, cut, schema)
    return done if with_text else done.drop("kept")
