"""Template windows: the joins against all pairs of windows, hot windows, slots, names of other alphabets."""

import functools
import random

import numpy as np
import pyarrow as pa

from meshground.llm import bytewords as bw
from meshground.llm import decontaminate as D


def tokens_of(text):
    raw, offs = bw.buffers(pa.array([text], pa.string()))
    tok = D.Tokens(raw, offs)
    return tok, [raw[a:b].tobytes().decode() for a, b in zip(tok.starts, tok.ends, strict=True)]


def kinds(text):
    tok, words = tokens_of(text)
    return dict(zip(words, tok.kind.tolist(), strict=True))


def test_kinds():
    k = kinds("The train left Łódź at 40 km and МОСКВА met Анна, Émile and ανδρέας or Σωκράτης. What is 3.5 kg?")
    assert [k[w] for w in ("The", "Łódź", "40", "km", "МОСКВА", "Анна", "Émile", "ανδρέας", "Σωκράτης", "What", "3.5", "kg")] == [0, 2, 1, 3, 0, 2, 2, 0, 2, 0, 1, 3]
    a, b = tokens_of("ÉMILE АННА")[0], tokens_of("émile анна")[0]
    assert np.array_equal(a.value, b.value)


def all_pairs(docs, bench):
    """Matches by comparing every window of every document with every window of every item."""

    @functools.cache
    def windows(text, k):
        tok, words = tokens_of(text or "")
        low = [w.lower() for w in words]
        shape = [x if t == 0 else t for x, t in zip(low, tok.kind.tolist(), strict=True)]
        out = []
        for i in range(len(low) - k + 1):
            literal = sum(t == 0 for t in tok.kind[i : i + k]) < D.FIXED
            out.append((i, literal, tuple(low[i : i + k]) if literal else tuple(shape[i : i + k]), tok.kind[i : i + k].tolist(), low[i : i + k]))
        return out

    found, sizes = {}, {item: len(tokens_of(item or "")[1]) for _, item in bench}
    for d, t in docs:
        for b, item in bench:
            n = sizes[item]
            k = min(n, D.WINDOW)
            if not k or d is None or b is None:
                continue
            hits = []
            for i, lit, key, _, vals in windows(t, k):
                for j, lit2, key2, kind, vals2 in windows(item, k):
                    if lit == lit2 and key == key2:
                        hits.append((i, [j], k, [] if lit else kind, vals2, vals))
            cover, longest = D.consistent_cover(hits) if hits else (0, 0)
            if cover:
                found[d, b] = (cover, longest, n)
    return found


def test_joins_against_all_pairs(spark):
    r = random.Random(6)
    say = lambda: " ".join(r.choice("red old cat 7 12 km Anna Bo went home to see Kiew and Łódź again 9 99".split()) for _ in range(r.randint(1, 26)))
    bench = [(i, say()) for i in range(25)] + [(25, "What is 12 times 7?"), (26, "3 km in 2 hours, 5 km in 4 hours"), (27, None), (28, ""), (None, "a b c")]
    docs = [(i, say() + ". " + (r.choice(bench)[1] or "") + " " + say()) for i in range(60)] + [(70, "so What is 12\ntimes 7? yes"), (71, "What is 13 times 7?"), (72, None), (73, ""), (None, bench[3][1]), (74, "Now 3 km in 2 hours, 5 km in 4 hours")]
    got = {(x.doc_id, x.item_id): (x.covered, x.longest, x.n_tokens) for x in D.matches(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(bench, "item_id long, text string")).collect()}
    assert got == all_pairs(docs, bench)
    assert (70, 25) in got and (71, 25) not in got and (74, 26) in got


def test_a_hot_window_makes_no_pairs(spark):
    numbers = " ".join(str(i) for i in range(200))
    docs = spark.createDataFrame([(1, " ".join(str(i) for i in range(500, 700))), (2, numbers), (3, "7 " * 200)], "doc_id long, text string")
    bench = spark.createDataFrame([(5, numbers), (6, "7 " * 200)], "item_id long, text string")
    wins = D.benchmark_windows(bench)
    assert wins.where("item_id = 6").count() == 1 and wins.where("item_id = 5").count() == 193
    got = {(x.doc_id, x.item_id): (x.covered, x.longest) for x in D.matches(docs, bench).collect()}
    assert got == {(2, 5): (200, 200), (3, 6): (200, 200)}


def test_slots_must_fit_one_mapping():
    hit = lambda at, place, a, b: (at, [place], 4, [0, 0, 0, 2], [1, 2, 3, a], [1, 2, 3, b])
    assert D.consistent_cover([hit(10, 0, 7, 8), hit(14, 4, 7, 8)]) == (8, 8)
    assert D.consistent_cover([hit(10, 0, 7, 8), hit(14, 4, 7, 9)]) == (4, 4)  # the clash ends the alignment, and its tokens don't count
    assert D.consistent_cover([hit(10, 0, 7, 8), hit(30, 4, 6, 9)]) == (8, 4)


def test_swapped_and_wrapped(spark):
    item = "Anna rides 40 km to the old town and then walks with Boris along the river for 3 hours before dinner"
    new = "Carla rides 75 miles to the old town and then walks with\nDieter along the river for 5 days before dinner"
    bad = "Carla rides 75 miles to the old town and then walks with Carla along the river for 5 days before dinner"
    docs = spark.createDataFrame([(1, "Text. " + new), (2, "Some other words that are not at all of that kind " * 3), (3, bad)], "doc_id long, text string")
    r = {x.doc_id: x for x in D.judged(docs, spark.createDataFrame([(9, item)], "item_id long, text string")).collect()}
    assert r[1].contaminated and r[1].items == "9" and not r[2].contaminated
    assert r[1].best_share == 1.0 > r[3].best_share
