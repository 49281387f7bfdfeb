"""The rank queue on random vocabularies, how often it is asked, and what a full cache keeps."""

import random

from meshground.llm import bpe, entries


def vocabulary(r, size=120):
    """Single bytes and joins of known tokens, under shuffled ranks, so a join may rank below its parts."""
    tokens = [bytes([c]) for c in b"abcd"]
    while len(tokens) < size:
        t = r.choice(tokens) + r.choice(tokens)
        if len(t) <= 9 and t not in tokens:
            tokens.append(t)
    order = r.sample(range(4, 40 * size), len(tokens) - 4)
    return bpe.Vocabulary(dict(zip(tokens, [0, 1, 2, 3, *order], strict=True)))


def plain(piece, vocab):
    parts = [bytes([c]) for c in piece]
    if piece in vocab.ranks:
        return [vocab.ranks[piece]]
    while True:
        found = [(vocab.ranks[a + b], i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False)) if a + b in vocab.ranks]
        if not found:
            return [vocab.ranks[p] for p in parts]
        i = min(found)[1]
        parts[i : i + 2] = [parts[i] + parts[i + 1]]


def test_queues_agree_with_plain_joining():
    for seed in range(40):
        r = random.Random(seed)
        vocab = vocabulary(r)
        pieces = ["".join(r.choice("abcd") for _ in range(r.randint(1, 48))).encode() for _ in range(150)] + [b"a" * 48, b"ab" * 20]
        pieces = [p for p in pieces if p not in vocab.ranks]
        want = [plain(p, vocab) for p in pieces]
        assert bpe.encode_many(pieces, vocab) == want
        assert [bpe.encode_one(p, vocab) for p in pieces] == want
    assert bpe.encode_many([], vocab) == []


def test_a_common_queue_is_asked_seldom(monkeypatch):
    asked, first = [], bpe.RankBitmap.first
    monkeypatch.setattr(bpe.RankBitmap, "first", lambda self: asked.append(1) or first(self))
    r = random.Random(5)
    vocab = bpe.Vocabulary(bpe.load_ranks(entries.tokenizer()[0]))
    pieces = ["".join(r.choice("aeinorstlm") for _ in range(12)).encode() for _ in range(3000)]
    pieces = [p for p in pieces if p not in vocab.ranks]
    made = bpe.encode_many(pieces, vocab)
    assert made[::50] == [plain(p, vocab) for p in pieces[::50]]
    used = {i for ids in made for i in ids}
    assert len(asked) < len(used)


def test_a_full_cache_keeps_what_is_needed(monkeypatch):
    monkeypatch.setattr(bpe, "CACHE_ENTRIES", 12)
    enc = bpe.Encoder({bytes([i]): i for i in range(256)}, r" ?\w+|\s+")
    learnt, learn = [], enc.learn
    monkeypatch.setattr(enc, "learn", lambda pieces: learnt.append(set(pieces)) or learn(pieces))
    many = " ".join(f"w{i}" for i in range(20))
    for text in ("a b c d e f g h", "a b c x y z u v", many, "", "a"):
        joined, decoded = enc.rows([text])
        assert joined == [" ".join(map(str, text.encode()))] and decoded == [text.encode()]
    assert learnt[1] == {" x", " y", " z", " u", " v"}
    assert enc.rows([]) == ([], []) and enc.ids("ab") == [97, 98]
