"""Line dedup by a deletion-neighbourhood join, edit bound 1 in code points.

A line goes when an earlier line (smaller doc_id, or the same document and an earlier place) is
equal to it or one edit away; what counts as earlier is judged on the input, not on what is left,
so the result doesn't depend on any order of work.  With ``every`` all lines that hold a word are
judged, of whatever length (the query and the pipeline do so); without it lines under
``MIN_CHARS`` code points always stay.

Equal lines are brought to their first place by one aggregation.  Two different lines one edit
apart share a deletion variant: for a substitution both give the same variant by deleting the same
place, and for an insertion one line is a variant of the other.  Variants are hashed, those with
a place as (hash, place), those of full lines as (hash, none), and only the earliest line of each
key is kept by an aggregation; it then answers for all others of its key, since all lines of a key
are within one edit of each other (of the full line, for insertions).  Candidates are verified by
edit distance.  No key's lines are gathered or paired with each other.

Before that, halves prune: lines one edit apart agree in their first or their last half, so only a
line that shares a half with another line emits its variants.

Cases: null and empty texts have no lines to remove; a document keeps its blank lines;
repeated rows of one doc_id count as one document read twice; an empty table gives no rows; extra
columns are kept by ``deduplicated`` whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from meshground.llm import bytewords as bw
from meshground.llm.arrow import free_name, over_texts
from meshground.plans.staging import dispose, staged

MIN_CHARS = 24
HAS_WORD = r"[^\x20\x09-\x0D]"
SEND_ROWS = 500_000
U = np.uint64


def lines_of(docs: DataFrame, text: str = "text", every: bool = False) -> DataFrame:
    """(doc_id, place, line) of the lines to be judged."""
    t = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    long = F.length("line") >= MIN_CHARS
    return docs.select("doc_id", F.posexplode(F.split(t, "\n")).alias("place", "line")).where(long | F.col("line").rlike(HAS_WORD) if every else long)


def _digest(line: Column) -> list[Column]:
    return [F.xxhash64(line).alias("h1"), F.xxhash64(F.lit(7), line, F.length(line)).alias("h2")]


def half_keys(length: Column, line: Column) -> Column:
    """Keys of the first and last halves, under either length that the longer of a pair may have."""
    keys = []
    for more in (0, 1):
        n = length + more
        head = F.floor((n - 1) / 2).cast("int")
        keys.append(F.xxhash64(F.lit(0), n, F.substring(line, F.lit(1), head)))
        tail = (n - 1 - head).cast("int")
        keys.append(F.xxhash64(F.lit(1), n, F.substring(line, length - tail + 1, tail)))
    return F.array(*keys)


def _sized(df: DataFrame) -> DataFrame:
    """A staged frame of fixed-width rows, sent whole only while it has few of them; else joined by shuffle."""
    return F.broadcast(df) if df.count() <= SEND_ROWS else df


def variants(lines: DataFrame) -> DataFrame:
    """(id, v, at): hashes of the line itself (at = -1) and of it without each code point."""

    def make():
        m = U(0x9E3779B97F4A7C15) | U(1)

        def work(batch: pa.RecordBatch) -> dict | None:
            ids, out_id, out_v, out_at = batch.column("doc_id").to_pylist(), [], [], []
            for i, t in zip(ids, batch.column("text").to_pylist(), strict=True):
                c = bw.mix(np.frombuffer(t.encode("utf-32-le"), np.uint32).astype(U) + U(1))
                n = len(c)
                with np.errstate(over="ignore"):
                    w = np.ones(n + 1, U)
                    np.cumprod(np.full(n, m, U), out=w[1:])
                    head = np.concatenate([np.zeros(1, U), np.cumsum(c * w[:n], dtype=U)])
                    tail = np.concatenate([np.cumsum((c[1:] * w[: n - 1])[::-1], dtype=U)[::-1], np.zeros(1, U)])
                    whole = bw.mix(head[n : n + 1] + U(n))
                    cut = bw.mix(head[:n] + tail + U(n - 1))
                out_id.append(np.full(n + 1, i, np.int64))
                out_v.append(np.concatenate([whole, cut]))
                out_at.append(np.arange(-1, n, dtype=np.int32))
            if not ids:
                return None
            return {"id": np.concatenate(out_id), "v": np.concatenate(out_v).view(np.int64), "at": np.concatenate(out_at)}

        return work

    return over_texts(lines, make, "id long, v long, at int", 256 << 10)


def removed_lines(docs: DataFrame, text: str = "text", every: bool = False) -> DataFrame:
    """(doc_id, place, near): the lines to go; ``near`` is false where an equal one came earlier."""
    judged = lines_of(docs, text, every).where("doc_id is not null")
    halves = half_keys(F.length("line"), F.col("line")).alias("ks")
    marks = staged(judged.select("doc_id", "place", *_digest(F.col("line")), halves), "line-marks")
    firsts = staged(marks.groupBy("h1", "h2").agg(F.min(F.struct("doc_id", "place")).alias("f")).select("h1", "h2", "f.doc_id", "f.place"), "line-firsts")
    keyed = marks.select("h1", "h2", F.explode("ks").alias("k"))
    shared = keyed.groupBy("k").agg(F.min("h1").alias("lo"), F.max("h1").alias("hi")).where("lo < hi").select("k")
    close = keyed.join(_sized(staged(shared, "shared-halves")), "k").select("h1", "h2").distinct()
    close = staged(close.join(firsts, ["h1", "h2"]).select(F.col("doc_id").alias("_d"), F.col("place").alias("_p")), "close")
    some = judged.join(_sized(close), (F.col("doc_id") == F.col("_d")) & (F.col("place") == F.col("_p")), "left_semi")
    lines = staged(some.dropDuplicates(["doc_id", "place"]).select("doc_id", "place", "line", F.xxhash64("doc_id", "place").alias("id")), "close-lines")
    order = lines.select("id", F.struct("doc_id", "place", "id").alias("o"))
    var = staged(variants(lines.select(F.col("id").alias("doc_id"), F.col("line").alias("text"))), "variants")
    placed = var.join(order, "id")
    # substitutions: the earliest of the lines with the same variant by the same place
    subs = placed.where("at >= 0").groupBy("v", "at").agg(F.min("o").alias("e"), F.count(F.lit(1)).alias("n")).where("n > 1")
    pairs = var.where("at >= 0").join(subs, ["v", "at"]).where("id <> e.id").select("id", F.col("e.id").alias("by"))
    # insertions: a full line against the lines that give it by deleting one place
    full = var.where("at < 0").select("v", F.col("id").alias("fid"))
    longer = var.where("at >= 0").select("v", "id").join(full, "v").join(order, "id")
    by_full = longer.join(order.withColumnsRenamed({"id": "fid", "o": "fo"}), "fid").where("fo < o").select("id", F.col("fid").alias("by"))
    least = longer.groupBy("fid").agg(F.min("o").alias("e")).select(F.col("fid").alias("id"), F.col("e.id").alias("by"), "e")
    by_longer = least.join(order, "id").where("e < o").select("id", "by")
    cand = staged(pairs.union(by_full).union(by_longer).distinct(), "line-pairs")
    mine = lines.select("id", "line", "doc_id", "place")
    theirs = lines.select(F.col("id").alias("by"), F.col("line").alias("other"), F.struct("doc_id", "place").alias("then"))
    near = (
        cand.join(mine, "id")
        .join(theirs, "by")
        .where((F.levenshtein("line", "other", 1) >= 0) & (F.col("then") < F.struct("doc_id", "place")))
        .select("doc_id", "place")
        .distinct()
    )
    near = staged(near, "near-lines")
    dispose(var, cand)
    gone = near.join(firsts, ["doc_id", "place"]).select("h1", "h2", F.lit(True).alias("near"))
    decided = marks.join(firsts.select("h1", "h2", F.col("doc_id").alias("_d"), F.col("place").alias("_p")), ["h1", "h2"]).join(gone, ["h1", "h2"], "left")
    first = (F.col("doc_id") == F.col("_d")) & (F.col("place") == F.col("_p"))
    return decided.where(~first | F.col("near")).select("doc_id", "place", F.coalesce(F.col("near") & first, F.lit(False)).alias("near")).distinct()


def deduplicated(docs: DataFrame, text: str = "text", drop_emptied: bool = False, every: bool = False, counts: bool = True) -> DataFrame:
    """``docs`` with the rewritten text and, with ``counts``, ``n_lines``, ``n_equal_removed``, ``n_near_removed``.

    A count whose name ``docs`` has already takes the name with underscores after it.
    """
    names = list(docs.columns)
    safe = docs.select([F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)])
    key, t = f"c{names.index('doc_id')}", f"c{names.index(text)}"
    gone = removed_lines(docs.select("doc_id", F.col(f"`{text}`").alias("text")), "text", every)
    per_doc = gone.groupBy("doc_id").agg(
        F.array_sort(F.collect_list("place")).alias("_gone"),
        F.count_if(~F.col("near")).alias("_equal"),
        F.count_if("near").alias("_near"),
    )
    both = safe.join(per_doc, F.col(key) == F.col("doc_id"), "left").drop("doc_id")
    lines = F.split(F.coalesce(F.col(t), F.lit("")), "\n")
    runs = F.transform(
        F.arrays_zip(
            F.concat(F.array(F.lit(-1)), "_gone").alias("a"),
            F.concat("_gone", F.array(F.size(lines))).alias("b"),
        ),
        lambda x: F.slice(lines, x["a"] + 2, x["b"] - x["a"] - 1),
    )
    kept = F.array_join(F.flatten(runs), "\n")
    new = F.when(F.col("_gone").isNull(), F.col(t)).otherwise(kept)
    out = both.withColumn("_new", new).withColumn("_n", F.size(lines).cast("long"))
    if drop_emptied:
        out = out.where(F.col("_gone").isNull() | F.col("_new").rlike(HAS_WORD))
    keep = [F.col("_new").alias(c) if c == text else F.col(f"c{i}").alias(c) for i, c in enumerate(names)]
    if not counts:
        return out.select(*keep)
    return out.select(
        *keep, F.col("_n").alias(free_name(docs, "n_lines")), F.coalesce("_equal", F.lit(0)).cast("long").alias(free_name(docs, "n_equal_removed")), F.coalesce("_near", F.lit(0)).cast("long").alias(free_name(docs, "n_near_removed"))
    )
