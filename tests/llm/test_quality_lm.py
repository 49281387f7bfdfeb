"""The word model against a plain Kneser-Ney model in Python, also for two models in turn."""

import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from meshground.llm import quality_lm as q

TOKEN = re.compile(r"[A-Za-z0-9\x80-\U0010ffff]+|[^\x00-\x20\x7fA-Za-z0-9\x80-\U0010ffff]+")
LOWER = {i: i + 32 for i in range(65, 91)}


def tokens(text):
    w = TOKEN.findall((text or "").translate(LOWER))
    return ["<s>", *w, "</s>"] if w else []


def plain_model(rows, trusted):
    """Perplexity of each row; a trusted one is scored without its own counts of pairs and words."""
    n = Counter()
    for d, t in rows:
        if d in trusted:
            w = tokens(t)
            n.update(zip(w, w[1:], strict=False))
    k = Counter(x for _, x in n)
    cuts, low = (q.discounts(*[sum(v == i for v in c.values()) for i in (1, 2, 3, 4)]) for c in (n, k))
    cut = lambda v, d: 0 if v <= 0 else d[min(v, 3) - 1]
    total = sum(k.values()) or 1
    unknown = (sum(cut(v, low) for v in k.values()) / total if k else 1) / (len(k) + 1)
    p = {x: (v - cut(v, low)) / total + unknown for x, v in k.items()}
    assert not k or abs(sum(p.values()) + unknown - 1) < 1e-9
    held, seen = Counter(), Counter()
    for (c, _), v in n.items():
        held[c] += cut(v, cuts)
        seen[c] += v
    out = {}
    for d, t in rows:
        w = tokens(t)
        mine = Counter(zip(w, w[1:], strict=False)) if d in trusted else Counter()
        words = Counter(w) if d in trusted else Counter()
        logp = 0.0
        for c, x in zip(w, w[1:], strict=False):
            px = p[x] if x in p and (seen[x] if x != "</s>" else k[x]) > words[x] else unknown
            logp += math.log(px) + (math.log(held[c] / seen[c]) if seen[c] > words[c] else 0.0)
            v = n[c, x] - mine[c, x]
            logp += math.log1p((v - cut(v, cuts)) / (held[c] * p[x])) if v > 0 else 0.0
        out[d] = math.exp(min(700.0, -logp / (len(w) - 1))) if w else None
    return out


def test_against_a_plain_model(spark):
    r = random.Random(3)
    words = ["".join(r.choice("abcdé") for _ in range(r.randint(1, 3))) for _ in range(60)] + [",", ".", "!!", "Ab"]
    rows = [(i, " ".join(r.choice(words) for _ in range(r.randint(1, 30)))) for i in range(80)] + [(200, None), (201, ""), (202, " \n"), (203, "Zq"), (204, "x" * 3000), (205, "ab, " * 2000)]
    docs = spark.createDataFrame([(i, t, "en" if i % 3 else None, 1) for i, t in rows], "doc_id long, text string, lang string, g int")
    # two models in turn, and the first again; with frequent rows sent out and without
    for trusted, frequent in ((set(range(40)), 1 << 18), (set(range(30, 80)), 0), (set(range(40)), 30), (set(), 30)):
        ids = spark.createDataFrame([(i,) for i in [*trusted, *list(trusted)[:3]]], "doc_id long")
        got = {x.doc_id: x for x in q.judged(docs, ids, slices=2, frequent=frequent).collect()}
        for d, want in plain_model(rows, trusted).items():
            assert got[d].perplexity == (None if want is None else pytest.approx(want, rel=1e-9)), d
            assert got[d].trusted == (d in trusted) and got[d].n_symbols == max(0, len(tokens(dict(rows)[d])) - 1)
            assert got[d].kept == (want is not None and (got[d].threshold is None or got[d].perplexity <= got[d].threshold))


def test_ties_repeats_and_null_ids(spark):
    text = "the cat sat on the mat and the dog ran to the old red barn"
    rows = [(1, text), (1, text), (None, text), (2, text), (3, "zq xv kk")]
    docs = spark.createDataFrame([(i, t, "en") for i, t in rows], "doc_id long, text string, lang string")
    ids = spark.createDataFrame([(2,), (2,), (None,)], "doc_id long")
    got = q.judged(docs, ids, slack=1.0).collect()
    assert len(got) == 5 and len({r.perplexity for r in got if r.doc_id in (1, None)}) == 1
    # a lone trusted document is its language's threshold: a tie, which is kept
    assert [r.kept for r in got if r.doc_id == 2] == [True] and [r.kept for r in got if r.doc_id == 3] == [False]


def test_keys_are_sparks_own(spark):
    a, b = np.array([5, -7, 1 << 62, 0]), np.array([0, 9, -2, 0])
    rows = spark.createDataFrame(list(zip(a.tolist(), b.tolist(), strict=True)), "a long, b long").select(F.xxhash64("a", "b").alias("h")).collect()
    assert q.pair_key(a.view(np.uint64), b.view(np.uint64)).view(np.int64).tolist() == [x.h for x in rows]


def test_hashes_whatever_the_stretch(monkeypatch):
    low = np.frombuffer(b"ab cd " * 40_000 + b"x" * 100_000, np.uint8)
    starts = np.append(np.arange(0, 240_000, 3), 240_000)
    ends = np.append(starts[:-1] + 2, 340_000)
    assert q._STRETCH * 8 <= 1 << 20  # a stretch's 64-bit sums fit a core's cache
    h = q.token_hash(low, starts, ends)
    assert len(set(h.tolist())) == 3 and (h[:-1:2] == h[0]).all()
    monkeypatch.setattr(q, "_STRETCH", 1 << 21)
    monkeypatch.setattr(q, "_POWERS", {})
    assert (h == q.token_hash(low, starts, ends)).all()


def _texts(r, n):
    words = ["".join(r.choice("abcdefg") for _ in range(r.randint(1, 20))) for _ in range(200)]
    return [(i, " ".join(r.choice(words) for _ in range(r.randint(0, 60)))) for i in range(n)]


def test_ngrams_are_packed_by_chunk_and_shard(spark):
    """A join's input has rows by chunk and shard, not by n-gram, and holds every n-gram of every document."""
    rows = _texts(random.Random(5), 300)
    docs = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1)
    none = (np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0), np.zeros(0, bool))
    got, dealt = Counter(), 0
    for part in range(2):
        packed = q.occurrences(docs, none, (0.5, 1.0, 1.5), part, 2, 3).collect()
        dealt += len(packed)
        ids = {x.k: x.ids for x in packed if x.side == 2}
        for x in packed:
            if x.side == 1:
                g, w, m = (np.frombuffer(b, kind).tolist() for b, kind in ((x.g, np.uint64), (x.v, np.uint16), (x.n, np.uint32)))
                assert {int(s) for s in q._shard(np.array(g, np.uint64), 3)} == {x.p} and x.sent == len(g)
                got.update({(ids[x.k][i], key): n for key, i, n in zip(g, w, m, strict=True)})
    want = Counter()
    for d, t in rows:
        h = q.marked_tokens(np.frombuffer(t.encode(), np.uint8), np.array([0, len(t.encode())]))[0]
        assert len(h) == len(tokens(t))
        want.update((d, int(k)) for k in [*q.pair_key(h[:-1], h[1:]), *q.pair_key(h, np.zeros(len(h), np.uint64))])
    assert got == want and dealt <= 2 * 4 * 2  # at most two chunks of one task, by two slices, three shards and a row of sums


def test_lost_ngrams_are_an_error(spark):
    docs = spark.createDataFrame(_texts(random.Random(6), 40), "doc_id long, text string")
    none = (np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0), np.zeros(0, bool))
    cuts = (0.5, 1.0, 1.5)
    dealt = q.occurrences(docs, none, cuts, 0, 1, 3).persist()
    summed = lambda rows: q._by_document(q._joined(rows.repartitionById(3, "p").sortWithinPartitions("p", "side"), cuts).repartition("k").sortWithinPartitions("k", "side")).collect()
    assert all(x.a == x.b == 0.0 for x in summed(dealt))
    with pytest.raises(Exception, match="n-grams of a chunk"):
        summed(dealt.where("side = 2 or p <> 1"))


def test_commonest_rows(spark):
    r = random.Random(7)
    rows = [(r.getrandbits(64) - (1 << 63), n) for n in [1] * 4000 + [2] * 600 + [7] * 50 + [900, 1000]]
    model = spark.createDataFrame(rows, "g long, n long")
    for most in (0, 2, 30, 700, 3000, 9000):
        top, total = q.commonest(model, most)
        held = Counter(x.n for x in top.collect())
        assert total == len(rows) and abs(sum(held.values()) - min(most, total)) <= 0.1 * most
        assert all(held[a] == 0 or held[b] == sum(x[1] == b for x in rows) for a, b in ((1, 2), (2, 7), (7, 900), (7, 1000)))


def test_hashes_of_tokens_of_any_length():
    sizes = [1, 2, 7, 8, 9, 15, 16, 17, 40, 63, 64, 65, 200, 5000]
    words = ["a" * n for n in sizes] + ["a" * (n - 1) + "b" for n in sizes] + ["b" + "a" * (n - 1) for n in sizes[1:]]
    text = " ".join([*words, *(w.upper() for w in reversed(words))]).encode()
    h, owner = q.marked_tokens(np.frombuffer(text, np.uint8), np.array([0, 0, len(text), len(text)]))
    n = len(words)
    assert h[0] == q.BEGIN and h[-1] == q.END and set(owner.tolist()) == {1} and len(h) == 2 * n + 2
    assert len(set(h.tolist())) == n + 2 and (h[1 : n + 1] == h[-2:n:-1]).all()
    alone = [q.marked_tokens(np.frombuffer(w.encode(), np.uint8), np.array([0, len(w)]))[0][1] for w in words]
    assert (h[1 : n + 1] == np.array(alone)).all()
