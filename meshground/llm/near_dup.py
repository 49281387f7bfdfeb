"""Near-duplicate documents by fast similarity sketching, banding and exact verification.

A document's set holds its distinct runs of five words (its whole word sequence if shorter), as
64-bit hashes.  The sketch has ``BINS`` places.  In round i < BINS each element falls, by a hash
of the round, into one bin and offers (i, hash); in round BINS + j every element offers to bin j.
A bin keeps its least offer and rounds end for a document once all its bins are filled, so every
coordinate is filled after at most 2 * BINS rounds, and after one for sets much larger than BINS.
Two sketches agree in a bin with the sets' similarity, concentrated about it.

Bins are grouped in bands; documents that agree in a band are candidates, and a candidate link
counts when 100 * shared >= PERCENT * union on the full sets.  At the default 30 bands of 5 a pair
at the threshold is overlooked with probability 3e-8.

Skew and growth: equal sets are one class with one representative.  In each band bucket every
member is compared with one pivot, the document with the fewest shingles of its own (those that no
other candidate has), not with every other.  Buckets whose members are not all in one component by
then are gone through again with more pivots (32, 1024, ...), until each pair across components was
compared or is ruled out: two sets can share no more than the smaller of their common parts (size
less own shingles), which must reach the overlap that their sizes ask for, and they
differ in at least as many elements as their parity cells do.  Buckets are only ever
reduced by minima and joined, so a group of m variants of one text costs about m comparisons, and
no link between components is lost.

Cases: null and empty texts have no shingles and are linked with nothing; equal texts are linked;
a repeated doc_id is one document per row with the same result; an empty table gives no rows;
extra columns are ignored (``one_of_each`` keeps them).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from meshground.llm import bytewords as bw
from meshground.llm.arrow import free_name, over_texts, texts_of
from meshground.llm.bitmaps import rows_of
from meshground.operators.components import components
from meshground.plans.staging import dispose, staged

WORDS, PERCENT = 5, 85
BANDS, ROWS = 30, 5
BINS = BANDS * ROWS
PARITY = 1024
U = np.uint64


def shingle_sets(raw: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of many texts, and the offsets of each text's."""
    raw = bw.LOWER[raw]
    starts, ends, first = bw.spans(~bw.SPACE[raw], offs)
    h = bw.word_hash(raw, starts, ends)
    full = bw.windows(h, WORDS, 3)
    sets, sizes = [], []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        n = b - a
        if n == 0:
            sizes.append(0)
            continue
        if n < WORDS:
            s = bw.windows(h[a:b], n, 3) ^ U(n)
        else:
            s = np.sort(full[a : b - WORDS + 1])
            if len(s) > 1:
                s = s[np.append(True, s[1:] != s[:-1])]
        sets.append(s)
        sizes.append(len(s))
    offsets = np.concatenate([[0], np.cumsum(np.array(sizes, np.int64))])
    return (np.concatenate(sets) if sets else np.zeros(0, U)), offsets


def sketches(elements: np.ndarray, offsets: np.ndarray, bins: int = BINS) -> np.ndarray:
    """A row of ``bins`` values for each set (all ones where the set is empty)."""
    docs = len(offsets) - 1
    out = np.full(docs * bins, np.iinfo(U).max, U)
    sizes = np.diff(offsets)
    owner = np.repeat(np.arange(docs), sizes)
    left, mine = elements, owner
    for i in range(2 * bins):
        if not len(left):
            break
        with np.errstate(over="ignore"):
            r = bw.mix(left + U(2 * i + 1) * U(0xD1342543DE82EF95))
        value = (r >> U(12)) | (U(i) << U(52))
        if i < bins:
            low = bw.mix(r ^ U(0x5851F42D4C957F2D)) >> U(32)
            place = ((low * U(bins)) >> U(32)).astype(np.int64)
        else:
            place = np.full(len(left), i - bins)
        np.minimum.at(out, mine * bins + place, value)
        if i == 0 or i % 4 == 3 or i >= bins:
            open_docs = (out.reshape(docs, bins) == np.iinfo(U).max).any(axis=1)
            go = open_docs[mine]
            left, mine = left[go], mine[go]
    return out.reshape(docs, bins)


def band_keys(sk: np.ndarray) -> np.ndarray:
    """One key for each band of each sketch."""
    m = bw.odd(ROWS, 9)
    with np.errstate(over="ignore"):
        parts = (bw.mix(sk.reshape(len(sk), BANDS, ROWS)) * m).sum(axis=2, dtype=U)
        return bw.mix(parts + np.arange(BANDS, dtype=U) * U(0x9E3779B97F4A7C15))


def parities(sets: np.ndarray, offsets: np.ndarray, block: int = 2000) -> np.ndarray:
    """For each set, whether each of PARITY hash cells holds an odd number of elements, as machine words.

    An element that only one of two sets has flips one cell, so sets differ in at least as many
    elements as their cells do.
    """
    docs = len(offsets) - 1
    out = np.zeros((docs, PARITY // 64), np.int64)
    for a in range(0, docs, block):
        b = min(docs, a + block)
        part = sets[offsets[a] : offsets[b]]
        owner = np.repeat(np.arange(b - a), np.diff(offsets[a : b + 1]))
        cell = owner * PARITY + (part >> U(64 - PARITY.bit_length() + 1)).astype(np.int64)
        odd = (np.bincount(cell, minlength=(b - a) * PARITY) & 1).astype(np.uint8)
        out[a:b] = np.packbits(odd.reshape(b - a, PARITY), axis=1, bitorder="little").view(np.int64)
    return out


def sketched(docs: DataFrame, text: str = "text") -> DataFrame:
    """(doc_id, n_shingles, d1, d2, bands, parity): set size, 128-bit digest of the set, band keys, cells."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            sets, offs = shingle_sets(*bw.buffers(batch.column("text")))
            keys = band_keys(sketches(sets, offs)).view(np.int64)
            run = lambda s: np.concatenate([[U(0)], np.cumsum(bw.mix(sets ^ U(s)), dtype=U)])
            a, b = run(0x1234567), run(0x7654321)
            with np.errstate(over="ignore"):
                d1, d2 = a[offs[1:]] - a[offs[:-1]], b[offs[1:]] - b[offs[:-1]]
            flat = pa.ListArray.from_arrays(pa.array(np.arange(0, (len(keys) + 1) * BANDS, BANDS), pa.int32()), pa.array(keys.reshape(-1)))
            cells = pa.ListArray.from_arrays(pa.array(np.arange(len(keys) + 1) * (PARITY // 64), pa.int32()), pa.array(parities(sets, offs).reshape(-1)))
            return {"doc_id": batch.column("doc_id"), "n_shingles": np.diff(offs), "d1": d1.view(np.int64), "d2": d2.view(np.int64), "bands": flat, "parity": cells}

        return work

    return over_texts(texts_of(docs, text), make, "doc_id long, n_shingles long, d1 long, d2 long, bands array<long>, parity array<long>")


def full_sets(docs: DataFrame, text: str = "text") -> DataFrame:
    """(doc_id, shingles) with the whole set."""

    def make():
        def work(batch: pa.RecordBatch) -> dict:
            sets, offs = shingle_sets(*bw.buffers(batch.column("text")))
            return {"doc_id": batch.column("doc_id"), "shingles": pa.ListArray.from_arrays(pa.array(offs, pa.int32()), pa.array(sets.view(np.int64)))}

        return work

    return over_texts(texts_of(docs, text), make, "doc_id long, shingles array<long>")


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose full sets are similar enough."""
    one = sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("sa"))
    two = sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("sb"))
    both = pairs.join(one, "a").join(two, "b").withColumn("n", F.size(F.array_intersect("sa", "sb")))
    return staged(both.where(100 * F.col("n") >= percent * (F.size("sa") + F.size("sb") - F.col("n"))).select("a", "b"), "links")


def _candidates(members: DataFrame, lead: DataFrame, percent: int) -> DataFrame:
    """Members against the pivots of their bucket, where sizes and common parts leave a link possible."""
    apart = " + ".join(f"bit_count(parity[{i}] ^ paritya[{i}])" for i in range(PARITY // 64))
    fits = F.expr(
        f"{100 + percent} * ({apart}) <= {100 - percent} * (n_shingles + na) and "
        f"100 * least(n_shingles, na) >= {percent} * greatest(n_shingles, na) and "
        f"{100 + percent} * least(n_shingles - own, na - owna) >= {percent} * (n_shingles + na)"
    )
    return members.join(lead, "key").where("comp <> ca").where(fits).select(F.least("a", "doc_id").alias("a"), F.greatest("a", "doc_id").alias("b")).distinct()


def near_duplicates(docs: DataFrame, percent: int = PERCENT, text: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id, kept, n_class_links) of every document."""
    plain = docs.select("doc_id", F.col(f"`{text}`").alias("text"))
    sk = staged(sketched(plain), "sketches")
    some = sk.where("n_shingles > 0 and doc_id is not null")
    reps = staged(some.groupBy("n_shingles", "d1", "d2").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")), "reps")
    mine = reps.select(F.col("rep").alias("_r"))
    cells = staged(
        some.join(mine, F.col("doc_id") == F.col("_r"), "left_semi")
        .dropDuplicates(["doc_id"])
        .select("doc_id", "n_shingles", F.posexplode("bands").alias("band", "key"))
        .select("doc_id", "n_shingles", F.xxhash64("band", "key").alias("key")),
        "cells",
    )
    full = cells.groupBy("key").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo < hi").select("key")
    held = staged(cells.join(full, "key"), "members")
    dispose(cells)
    ids = held.select(F.col("doc_id").alias("_m")).distinct()
    sets = staged(full_sets(rows_of(plain, ids)).dropDuplicates(["doc_id"]), "sets")
    alone = sets.select("doc_id", F.explode("shingles").alias("s")).groupBy("s").agg(F.min("doc_id").alias("doc_id"), F.count(F.lit(1)).alias("n")).where("n = 1")
    own = alone.groupBy("doc_id").agg(F.count(F.lit(1)).alias("own"))
    cells_of = sk.join(ids, F.col("doc_id") == F.col("_m"), "left_semi").select("doc_id", "parity").dropDuplicates(["doc_id"])
    members = staged(held.join(own, "doc_id", "left").join(cells_of, "doc_id").withColumn("own", F.coalesce("own", F.lit(0))), "members")
    dispose(held)
    links = tried = comp = done = None
    pivots = 1
    while True:
        if comp is None:
            placed = members.withColumn("comp", F.col("doc_id"))
        else:
            placed = members.join(comp.withColumnRenamed("vid", "doc_id"), "doc_id", "left").withColumn("comp", F.coalesce("comp", "doc_id"))
        # in buckets of several components, a member whose common part can't make a link with the
        # smallest set of the bucket is through with it
        if comp is not None:
            mixed = placed.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.min("n_shingles").alias("least")).where("lo < hi").select("key", "least")
            open_ = placed.join(mixed, "key").where(f"{100 + percent} * (n_shingles - own) >= {percent} * (n_shingles + least)")
            placed = staged(open_.drop("least"), "open")
        fresh = placed if done is None else placed.join(done, ["key", "doc_id"], "left_anti")
        lead = staged(
            fresh.groupBy("key", F.pmod(F.xxhash64("doc_id", F.lit(pivots)), F.lit(pivots)).alias("_s"))
            .agg(F.min(F.struct("own", "doc_id", "n_shingles", "comp", "parity")).alias("p"))
            .select("key", F.col("p.doc_id").alias("a"), F.col("p.n_shingles").alias("na"), F.col("p.comp").alias("ca"), F.col("p.own").alias("owna"), F.col("p.parity").alias("paritya")),
            "pivots",
        )
        if comp is not None and lead.isEmpty():
            break
        new = _candidates(placed, lead, percent)
        pairs = staged(new if tried is None else new.join(tried, ["a", "b"], "left_anti"), "pairs")
        tried = pairs if tried is None else tried.unionByName(pairs)
        if comp is None or not pairs.isEmpty():
            found = _verified(pairs, sets, percent)
            links = found if links is None else links.unionByName(found)
            if comp is None or not found.isEmpty():
                comp = staged(components(links.select(F.col("a").alias("u"), F.col("b").alias("v"))), "comp")
        step = lead.select("key", F.col("a").alias("doc_id"))
        done = step if done is None else done.unionByName(step)
        pivots *= 32
    degree = links.select(F.col("a").alias("rep")).union(links.select("b")).groupBy("rep").agg(F.count(F.lit(1)).alias("n_links"))
    table = (
        reps.join(comp.withColumnRenamed("vid", "rep"), "rep", "left")
        .join(degree, "rep", "left")
        .select("n_shingles", "d1", "d2", F.coalesce("comp", "rep").alias("component_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"))
    )
    out = sk.drop("bands", "parity").join(table, ["n_shingles", "d1", "d2"], "left")
    cid = F.when(F.col("n_shingles") > 0, F.coalesce("component_id", "doc_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", cid.alias("component_id"), (F.col("doc_id") == cid).alias("kept"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_class_links"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of one document from each group, with the columns they came with."""
    name = free_name(docs, "_gone")
    gone = near_duplicates(docs).where("not kept").select(F.col("doc_id").alias(name)).distinct()
    return docs.join(gone, docs["doc_id"] == gone[name], "left_anti")
