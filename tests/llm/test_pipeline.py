"""The whole pipeline against a plain version of its five stages, clashing names, and an empty table."""

import hashlib
import random
import re
import unicodedata
from collections import Counter

import pytest

import corpus_pipeline
from meshground.llm import bpe, entries, quality_rules
from meshground.llm import decontaminate as D

from .test_decontaminate import all_pairs

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def passes(text):
    w = WORD.findall(text or "")
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    if len(w) < 20:
        return False
    windows = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    twice = {p for i in range(len(w) - 7) if windows[tuple(w[i : i + 8])] > 1 for p in range(i, i + 8)}
    chars = sum(map(len, w))
    stops = sum(x.lower() in quality_rules.STOP_WORDS for x in w)
    return (
        100 * len(twice) <= 30 * len(w) and 2 <= chars / len(w) <= 18 and sum(text.count(c) for c in "#*$%&|<>") / len(w) <= 0.25 and (len(lines) - len(set(lines))) / len(lines) <= 0.5
        and sum(unicodedata.category(c)[0] == "L" for c in text) / chars >= 0.6 and (len(w) < 100 or stops / len(w) >= 0.01)
        and sum(bool(re.match(r"\s*[-*•]", x)) for x in lines) / len(lines) <= 0.9 and sum(bool(re.search(r"(\.\.\.|…)\s*$", x)) for x in lines) / len(lines) <= 0.5
    )


def one_edit(a, b):
    if len(a) == len(b):
        return sum(x != y for x, y in zip(a, b, strict=True)) < 2
    a, b = sorted((a, b), key=len)
    return len(b) - len(a) == 1 and any(b[:k] + b[k + 1 :] == a for k in range(len(b)))


def fewer_lines(rows):
    seen, out = [], []
    for d, t in sorted(rows):
        keep = []
        for x in t.split("\n"):
            word = bool(WORD.search(x))
            if not (word and any(one_edit(x, y) for y in seen)):
                keep.append(x)
            if word:
                seen.append(x)
        if len(keep) == len(t.split("\n")) or WORD.search("\n".join(keep)):
            out.append((d, "\n".join(keep)))
    return out


def one_of_group(rows):
    sets = {}
    for d, t in rows:
        w = WORD.findall(t.lower())
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    comp = {d: d for d in sets}
    for _ in range(len(sets)):
        before = dict(comp)
        for a in sets:
            for b in sets:
                if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                    comp[a] = comp[b] = min(comp[a], comp[b])
        if comp == before:
            break
    return [(d, t) for d, t in rows if comp[d] == d]


def uncontaminated(rows, bench):
    bad = {d for (d, _), (cover, longest, n) in all_pairs(rows, bench).items() if cover >= D.COVER * n or longest >= D.RUN}
    return [(d, t) for d, t in rows if d not in bad]


def corpus():
    r = random.Random(11)
    letters = "abcdefghijklmnopqrstuvwxyz"
    word = lambda: "".join(r.choice(letters) for _ in range(r.randint(2, 7)))
    line = lambda n=20: " ".join(word() if r.random() < 0.8 else r.choice(["the", "of", "and"]) for _ in range(n))
    shared, long = [line(8) for _ in range(4)], [line(40) for _ in range(3)]
    bench = [(1, "How far is it when Anna walks 12 km to the old mill and back again before the bells ring at noon"), (2, line(25)), (3, None)]
    rows = []
    for i in range(50):
        lines = [line(r.randint(10, 30)) for _ in range(r.randint(1, 4))]
        if i % 4 == 0:
            lines.append(r.choice(shared))
        if i % 6 == 1:  # a near copy: one word of many, in lines that differ by more than one edit
            lines = [" ".join("changed" if k == i % 7 else w for k, w in enumerate(x.split())) for x in long]
        if i in (5, 17):
            lines.append("so " + bench[0][1].replace("Anna", "Boris").replace("12 km", "7 miles") + " then")
        if i == 23:
            lines.append(bench[1][1])
        if i % 9 == 4:
            lines = ["# $ % & | < > * " + line(6)] * 3
        rows.append((i, "\n".join(lines)))
    return rows + [(60, rows[2][1]), (61, rows[3][1]), (90, None), (91, ""), (92, "one two"), (93, "x " * 500)], bench


def test_run_against_a_plain_version(spark, tmp_path):
    tiktoken = pytest.importorskip("tiktoken")
    rows, bench = corpus()
    spark.createDataFrame([(d, t, "en" if d % 2 else None, None, None) for d, t in rows], SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(bench, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    sizes = [len(rows)]
    want = [(d, t) for d, t in rows if passes(t)]
    for stage in (fewer_lines, one_of_group, lambda x: uncontaminated(x, bench)):
        sizes.append(len(want))
        want = stage(want)
    sizes.append(len(want))
    assert all(a > b for a, b in zip(sizes[:2] + sizes[3:], sizes[1:3] + sizes[4:], strict=False)), sizes
    path, pattern = entries.tokenizer()
    tk = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.load_ranks(path), special_tokens={})
    got = {r.doc_id: (r.ids, r.decoded_sha256) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert got == {d: (tk.encode_ordinary(t), hashlib.sha256(t.encode()).hexdigest()) for d, t in want}


def test_names_that_clash_and_no_rows(spark, tmp_path):
    rows, bench = corpus()
    spark.createDataFrame(bench, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.createDataFrame([(d, t, None, None, 7) for d, t in rows], SCHEMA)
    odd = docs.selectExpr("*", "1 as n_lines", "2 as n_equal_removed", "3 as n_near_removed", "4 as _q_w", "5 as kept", "6 as place", "7 as _gone", "8 as `_bad`", "9 as c0", "10 as at")
    for frame in (odd, odd.limit(0)):
        plain = docs if frame is odd else docs.limit(0)
        for name, stage in corpus_pipeline.STAGES[:4]:
            frame, plain = stage(spark, frame, str(tmp_path)), stage(spark, plain, str(tmp_path))
            assert frame.columns == odd.columns, name
            assert sorted((r.doc_id, r.text) for r in frame.collect()) == sorted((r.doc_id, r.text) for r in plain.collect()), name
            assert all(r.n_lines == 1 and r._q_w == 4 and r.c0 == 9 for r in frame.collect()), name
        assert corpus_pipeline.STAGES[4][1](spark, frame, str(tmp_path)).count() == frame.count()
