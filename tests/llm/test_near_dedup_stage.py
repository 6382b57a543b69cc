import random

import corpus_pipeline
from driftindex.llm import near_copies, simhash


def test_the_stage_links_by_fingerprints_and_by_shingles(frame, monkeypatch):
    """Fingerprints within two bits whose five-word similarity is below 0.8, and a near copy many bits away."""
    rnd = random.Random(5)
    prints, shingles = lambda t: simhash.fingerprint(t.encode()), lambda t: near_copies.shingle_set(t.encode())
    bits = lambda a, b: (prints(a) ^ prints(b)).bit_count()
    similar = lambda a, b: near_copies.similarity(shingles(a), shingles(b))
    often = " ".join(f"w{i}" for i in range(41))
    tail = [f"t{i}" for i in range(400)]
    base = " ".join([often] * 200 + tail)
    by_bits = " ".join([often] * 200 + [f"u{i}" for i in range(400)])
    short = [f"v{i}" for i in range(90)]

    def edited():
        w = list(short)
        w[rnd.randrange(90)] = f"new{rnd.randrange(10**6)}"
        return " ".join(w)

    text = " ".join(short)
    by_words = next(t for t in (edited() for _ in range(1000)) if bits(t, text) > 2 and similar(t, text) >= 0.8)
    assert bits(by_bits, base) <= 2 and similar(by_bits, base) < 0.8 and bits(base, text) > 2
    docs = frame([(4, base), (2, by_bits), (3, by_words), (1, text), (5, None), (6, "")])
    calls, links = [], simhash.links
    monkeypatch.setattr(simhash, "links", lambda *a: calls.append(a) or links(*a))
    kept = corpus_pipeline.near_dedup(None, docs, "").collect()
    assert sorted(r.doc_id for r in kept) == [1, 2, 5] and calls
    groups = {r.doc_id: r.component_id for r in simhash.near_duplicates(docs).collect()}
    assert groups == {1: 1, 2: 2, 3: 1, 4: 2, 5: 5, 6: 5}
    assert {r.doc_id: r.component_id for r in simhash.near_duplicates(docs, least=None).collect()} == {1: 1, 2: 2, 3: 3, 4: 2, 5: 5, 6: 5}
