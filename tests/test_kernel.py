"""Worked examples, and the program against exhaustive search."""

import itertools
import math
import random

import numpy as np
import pytest

from langseg.operators import kernel, models

SAMPLES = {"x": "abababaabb" * 2, "y": "bbbaabba" * 3, "z": "aacacaba" * 2}


def seg_cost(model, c):
    if model["coder"] == "ppm":
        return lambda s, e, l: int(sum(c[p, min(p - s, c.shape[1] - 1), l] for p in range(s, e)))
    return lambda s, e, l: int(sum(c[p, min(e - p - 1, c.shape[1] - 1), l] for p in range(s, e)))


def exhaustive(cost, n, L, over, allowed, distinct=True, parts=None, least=1):
    best = None
    for mask in range(1 << (n - 1)):
        cuts = [i + 1 for i in range(n - 1) if mask >> i & 1]
        if any(not allowed[c] for c in cuts) or (parts and len(cuts) != parts - 1):
            continue
        b = [0, *cuts, n]
        if min(y - x for x, y in zip(b, b[1:])) < least:
            continue
        for ls in itertools.product(range(L), repeat=len(b) - 1):
            if distinct and any(p == q for p, q in zip(ls, ls[1:])):
                continue
            v = sum(cost(b[i], b[i + 1], l) + over for i, l in enumerate(ls))
            best = v if best is None else min(best, v)
    return best


@pytest.mark.parametrize("coder", ["ppm", "mms"])
@pytest.mark.parametrize("variant", ["plain", "exact", "min_len", "given", "merge", "open"])
def test_program_is_exhaustive_optimum(coder, variant):
    model = models.pack(SAMPLES, coder, 4, max_context=2, longest=4)
    rng = random.Random(variant)
    for _ in range(25):
        n = rng.randint(1, 7)
        text = "".join(rng.choice("abc") for _ in range(n))
        gamma = rng.choice([0.0, 0.5, 2.0])
        allowed = [variant != "given" or rng.random() < 0.5 for _ in range(n)]
        kw = {"exact": {"exact": 2}, "min_len": {"min_len": 2}, "given": {"borders": [[i for i in range(n) if allowed[i]]]}, "merge": {"adjacency": "merge"}, "open": {"boundary": "open"}}.get(variant, {})
        c = kernel.costs(model, text)
        if variant == "open":
            c = np.repeat(c[:, -1:], 1, axis=1)
        total, segs = kernel.segment_texts(model, [text], [gamma], **kw)[0][0]
        over = math.floor(1e6 * (math.log2(n) + math.log2(3) + gamma) + 0.5)
        want = exhaustive(seg_cost(model, c), n, 3, over, allowed, variant != "merge", min(2, n) if variant == "exact" else None, min(n, 2) if variant == "min_len" else 1)
        assert total == want
        assert "".join(text[s:e] for s, e, _, _ in segs) == text
        assert all(a[2] != b[2] for a, b in zip(segs, segs[1:]))
        if variant != "merge":
            assert sum(s[3] for s in segs) == total


def test_worked_example_of_matching():
    model = models.pack({"y": "abab"}, "mms")
    assert (kernel.occurrences(model, "abc")[:, 0] + 1).tolist() == [3, 2, 1]
    c = kernel.costs(model, "abc")
    back = [c[p, min(2 - p, c.shape[1] - 1), 0] for p in range(3)]
    assert sum(back) / 1e6 == pytest.approx(3.666667, abs=2e-6)


def test_worked_example_of_prediction():
    model = models.pack({"y": "abab"}, "ppm", 3, max_context=1)
    c = kernel.costs(model, "ab")
    assert [int(c[0, 0, 0]), int(c[1, 1, 0])] == [1584963, 584963]
    unseen = models.pack({"y": "abab"}, "ppm", 4, max_context=1)
    c = kernel.costs(unseen, "ac")
    assert int(c[1, 1, 0]) / 1e6 == pytest.approx(5.169925, abs=2e-6)


def test_ties_and_edges():
    model = models.pack({"p": "abab", "q": "abab"}, "ppm", 3)
    for text in ("a", "abab", "   ", "é😀b"):
        _, segs = kernel.segment_texts(model, [text], [1.0])[0][0]
        assert [(s[0], s[1], s[2]) for s in segs] == [(0, len(text), 0)]
    assert kernel.segment_texts(model, [""], [1.0]) == [[(0, [])]]
    one = models.pack({"p": "abab"}, "ppm", 3)
    assert len(kernel.segment_texts(one, ["abcabc"], [0.0])[0][0][1]) == 1


def test_more_penalty_never_more_segments():
    model = models.pack(SAMPLES, "ppm", 4)
    text = "ababaacacababbbaabba" * 2
    counts = [len(s) for _, s in kernel.segment_texts(model, [text], [0.0, 1.0, 4.0, 16.0, 256.0])[0]]
    assert counts == sorted(counts, reverse=True)


def test_batches_equal_single_texts():
    model = models.pack(SAMPLES, "mms")
    texts = ["abab", "", "bbbaabbaaacacab", "c", "abababaabbaacacaba"]
    together = kernel.segment_texts(model, texts, [0.5])
    assert together == [kernel.segment_texts(model, [t], [0.5])[0] for t in texts]


def test_short_segments_are_priced_by_their_own_context():
    """A least length below the number of ages."""
    model = models.pack(SAMPLES, "ppm", 4, max_context=5)
    rng = random.Random(2)
    for _ in range(40):
        n = rng.randint(1, 8)
        text = "".join(rng.choice("abc") for _ in range(n))
        c = kernel.costs(model, text)
        total, segs = kernel.segment_texts(model, [text], [0.0], min_len=2)[0][0]
        over = math.floor(1e6 * (math.log2(n) + math.log2(3)) + 0.5)
        assert total == exhaustive(seg_cost(model, c), n, 3, over, [True] * n, least=min(2, n))
        assert sum(s[3] for s in segs) == total


def test_matches_of_any_length():
    rng = random.Random(3)
    sample = "".join(rng.choice("abcd") for _ in range(900))
    text = "dd" + sample[100:170] + "a" + sample[400:440]
    model = models.pack({"y": sample, "z": "abcd" * 30}, "mms")
    want = [[max(k for k in range(len(text) - p + 1) if text[p : p + k] in y) for y in model["samples"]] for p in range(len(text))]
    assert kernel.occurrences(model, text).tolist() == want and max(map(max, want)) >= 70
    c = kernel.costs(model, text)
    assert c.shape[1] == max(map(max, want))


def test_large_alphabets_and_many_languages():
    rng = random.Random(4)
    letters = [chr(0x4E00 + i) for i in range(3000)]
    samples = {f"l{i:03}": "".join(rng.choice(letters[12 * i : 12 * i + 40]) for _ in range(300)) for i in range(240)}
    for coder in ("ppm", "mms"):
        model = models.pack(samples, coder)
        text = samples["l007"][:40] + samples["l200"][50:100]
        segs = kernel.segment_texts(model, [text], [16.0])[0][0][1]
        assert [(s, e, model["langs"][l]) for s, e, l, _ in segs] == [(0, 40, "l007"), (40, 90, "l200")]
        assert kernel.segment_texts(model, [text], [16.0], slack=0.5)[0][0] == kernel.segment_texts(model, [text], [16.0])[0][0]


def test_blocks_of_costs_change_nothing(monkeypatch):
    rng = random.Random(6)
    texts = ["".join(rng.choice("abc") for _ in range(rng.randint(1, 400))) for _ in range(12)]
    for coder in ("ppm", "mms"):
        model = models.pack(SAMPLES, coder)
        for kw in ({}, {"boundary": "open"}, {"adjacency": "merge"}, {"min_len": 7}, {"prior": {"x": 0.5, "y": 0.3, "z": 0.2}}):
            monkeypatch.setattr(kernel, "CELLS", 3_000_000)
            want = kernel.segment_texts(model, texts, [0.0, 4.0], **kw)
            monkeypatch.setattr(kernel, "CELLS", 500)
            assert kernel.segment_texts(model, texts, [0.0, 4.0], **kw) == want


def test_tables_without_savings():
    from langseg.operators import brute

    model = models.pack(SAMPLES, "ppm", 4)
    rng = random.Random(8)
    for _ in range(15):
        n = rng.randint(1, 6)
        cost = brute.pricing(model, "".join(rng.choice("abc") for _ in range(n)))
        best = brute.enumerated(cost, n, 3, 2_000_000)
        assert brute.naive_table(cost, n, 3, 2_000_000) == (best, 9 * n * (n + 1) * (n + 2) // 6)
        assert brute.incremental_table(cost, n, 3, 2_000_000) == (best, 9 * n * (n + 1) // 2)


def test_packed_models_travel_as_samples():
    import pickle

    model = models.pack({k: v * 40 for k, v in SAMPLES.items()}, "ppm", 4)
    data = pickle.dumps(model)
    assert len(data) < 3000 and (kernel.costs(pickle.loads(data), "abcab") == kernel.costs(model, "abcab")).all()
