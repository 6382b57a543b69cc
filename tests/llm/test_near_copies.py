import random
from itertools import combinations

import pytest

from driftindex.llm import near_copies, simhash


def brute_kept(texts, shingle=5):
    """Smallest number of each group linked by similarity of 0.8 or more."""
    sets = []
    for t in texts:
        w = t.encode().lower().split()
        sets.append({tuple(w[i : i + shingle]) for i in range(len(w) - shingle + 1)} if len(w) >= shingle else {tuple(w)})
    root = list(range(len(texts)))
    for a, b in combinations(range(len(texts)), 2):
        if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
            x, y = root[a], root[b]
            root = [min(x, y) if r in (x, y) else r for r in root]
    return {i for i, r in enumerate(root) if i == r}


def edited(words, rnd, times):
    words = list(words)
    for _ in range(times):
        words[rnd.randrange(len(words))] = f"new{rnd.randrange(10**6)}"
    return " ".join(words)


@pytest.mark.parametrize("turns", [1, near_copies.TURNS])
def test_near_copies_are_left_once(frame, monkeypatch, turns):
    monkeypatch.setattr(near_copies, "TURNS", turns)
    rnd = random.Random(3)
    texts = []
    for _ in range(12):
        words = [f"w{rnd.randrange(3000)}" for _ in range(120)]
        texts += [" ".join(words)] + [edited(words, rnd, k) for k in (1, 1, 2, 3, 4, 6)]
    shared = [f"s{i}" for i in range(90)]
    texts += [" ".join(shared + [f"o{rnd.randrange(10**6)}" for _ in range(30)]) for _ in range(25)]
    texts += [edited(shared, rnd, rnd.randrange(3)) for _ in range(30)]
    rnd.shuffle(texts)
    kept = {r.doc_id for r in simhash.keep_one(frame(list(enumerate(texts)))).collect()}
    assert kept == brute_kept(texts)


def test_one_word_more_is_a_near_copy(frame):
    """A link that fingerprints of three words within two bits miss."""
    rnd = random.Random(1)
    words = [f"w{i}" for i in range(80)]
    pairs = [edited(words, rnd, 1) for _ in range(40)]
    text = " ".join(words)
    far = next(p for p in pairs if (simhash.fingerprint(p.encode()) ^ simhash.fingerprint(text.encode())).bit_count() > 2)
    got = simhash.keep_one(frame([(1, text), (2, far), (3, "other words altogether")])).collect()
    assert sorted(r.doc_id for r in got) == [1, 3]
