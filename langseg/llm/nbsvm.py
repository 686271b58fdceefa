"""Quality by naive Bayes support vectors.

A text's features are indicators of n-grams: words and pairs of words, runs of
character classes (lower, upper, digit, marks, symbols, white space) of one to four,
each at three levels of frequency, and words that repeat the one before. Each indicator is scaled
by the log ratio of its smoothed counts in the two classes (naive Bayes), and a linear
hinge-loss model is fitted to the scaled indicators by dual coordinate descent. A
logistic fit on texts that the model has not seen turns margins into scores.

The fit takes at most `MOST_FIT` labelled texts of each class, the first by the
hash of their ids, none longer than `LONGEST_FIT` characters. Scoring reads whole texts.

Defined cases: a null or blank text has no n-grams and is scored by the
intercept; labels that are null or not 0 or 1 are left out, and of several labels of one id the largest counts; without both
classes the score is the share of label 1, or 0.5 without labels; repeated rows
are scored alike; ids may be of any type, and a null id is never held out; an empty table gives an empty result.
"""

from __future__ import annotations

from itertools import repeat

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from langseg.llm.common import crc_mod, in_arrow, schema_of
from langseg.llm.toxicity import _sigmoid, platt, sample

MOST_FIT = 2000
LEAST_TEXTS = 4
ALPHA = 1.0
COST = 0.1
PASSES = 12
LEVELS = (0.0, 0.02, 0.2)
N_CLASSES = 8


def _class_table() -> np.ndarray:
    """Class of each byte: 0 space, 1 line end, 2 lower case and bytes above ASCII, 3 upper case, 4 digit, 5 sentence mark, 6 exclamation and question, 7 other."""
    t = np.full(256, 7, np.uint8)
    t[[32, 9, 11, 12, 13]] = 0
    t[10] = 1
    t[97:123] = 2
    t[128:] = 2
    t[65:91] = 3
    t[48:58] = 4
    t[list(b".,;:'\"-()")] = 5
    t[list(b"!?")] = 6
    return t


_CLASS = _class_table()
#: How many runs of one to four classes there are, and where each length's codes begin.
_BASES = [0, *np.cumsum([N_CLASSES**n for n in (1, 2, 3, 4)]).tolist()]
N_SHAPES = _BASES[-1] * len(LEVELS)
N_FIXED = N_SHAPES + 2 * len(LEVELS)


def shapes(text: str, words: list[bytes]) -> np.ndarray:
    """Indices of the fixed features a text has: class runs and repeated words, by level."""
    c = _CLASS[np.frombuffer(text.encode("utf-8", "replace"), np.uint8)]
    # upper-case letters that only open a word count as lower case
    if len(c) > 1:
        opens = (c == 3) & (np.concatenate([[0], c[:-1]]) != 3) & (np.concatenate([c[1:], [0]]) == 2)
        c = np.where(opens, 2, c)
        c = c[np.concatenate([[True], c[1:] != c[:-1]])]  # a run counts once
    out = []
    c = c.astype(np.int64)
    code = np.zeros(len(c), np.int64)
    for n in (1, 2, 3, 4):
        if len(c) < n:
            break
        code = code[: len(c) - n + 1] * N_CLASSES + c[n - 1 :]
        counts = np.bincount(code, minlength=1)
        seen = np.nonzero(counts)[0]
        share = counts[seen] / len(code)
        for level, least in enumerate(LEVELS):
            out.append((seen[share > least] + _BASES[n - 1]) * len(LEVELS) + level)
    if len(words) > 1:
        same = sum(map(bytes.__eq__, words[1:], words)) / (len(words) - 1)
        distinct = 1 - len(set(words)) / len(words)
        out.append(N_SHAPES + np.nonzero(same > np.array(LEVELS))[0])
        out.append(N_SHAPES + len(LEVELS) + np.nonzero(distinct > np.array([0.25, 0.5, 0.75]))[0])
    return np.concatenate(out) if out else np.zeros(0, np.int64)


def grams(text: str, vocab: dict[bytes, int], pairs: np.ndarray, pair_index: np.ndarray) -> np.ndarray:
    """Indices of all features of a text. vocab numbers words from 0; pairs: sorted codes of known word pairs."""
    words = text.encode("utf-8", "replace").split()
    ids = np.fromiter(map(vocab.get, words, repeat(-1)), np.int64, len(words))
    out = [shapes(text, words), np.unique(ids[ids >= 0]) + N_FIXED]
    if len(pairs) and len(ids) > 1:
        code = np.unique((ids[:-1] * len(vocab) + ids[1:])[(ids[:-1] >= 0) & (ids[1:] >= 0)])
        at = np.searchsorted(pairs, code)
        at[at == len(pairs)] = 0
        out.append(pair_index[at[pairs[at] == code]] if len(code) else code)
    return np.concatenate(out)


def dual_descent(rows: list[np.ndarray], r: np.ndarray, y: np.ndarray, cost: float = COST, passes: int = PASSES, seed: int = 42) -> tuple[np.ndarray, float]:
    """Weights on the plain indicators and intercept of the hinge-loss model on indicators scaled by r; y is -1 or 1."""
    rng = np.random.default_rng(seed)
    w, bias = np.zeros(len(r)), 0.0
    scaled = [r[x] for x in rows]
    norm = np.array([v @ v + 1.0 for v in scaled])
    share = np.where(y > 0, 0.5 * len(y) / max(1, (y > 0).sum()), 0.5 * len(y) / max(1, (y < 0).sum()))
    a, most = np.zeros(len(rows)), cost * share
    for _ in range(passes):
        moved = 0.0
        for i in rng.permutation(len(rows)):
            x, v = rows[i], scaled[i]
            slope = y[i] * (w[x] @ v + bias) - 1
            new = min(max(a[i] - slope / norm[i], 0.0), most[i])
            if new != a[i]:
                d = (new - a[i]) * y[i]
                w[x] += d * v
                bias += d
                moved = max(moved, abs(new - a[i]))
                a[i] = new
        if moved < 1e-4:
            break
    return w * r, bias


def fit(texts: list[str], labels: list[int], seed: int = 42) -> dict:
    y = np.array(labels, np.float64)
    if not len(y) or y.min() == y.max():
        return {"constant": float(y.mean()) if len(y) else 0.5}
    tokens = [t.encode("utf-8", "replace").split() for t in texts]
    df: dict[bytes, int] = {}
    for ws in tokens:
        for w in set(ws):
            df[w] = df.get(w, 0) + 1
    vocab = {w: i for i, w in enumerate(sorted(w for w, n in df.items() if n >= LEAST_TEXTS))}
    found = []
    for ws in tokens:
        ids = np.fromiter(map(vocab.get, ws, repeat(-1)), np.int64, len(ws))
        found.append(np.unique((ids[:-1] * len(vocab) + ids[1:])[(ids[:-1] >= 0) & (ids[1:] >= 0)]))
    codes, n = np.unique(np.concatenate(found), return_counts=True)
    pairs = codes[n >= LEAST_TEXTS]
    pair_index = np.arange(len(pairs)) + N_FIXED + len(vocab)
    size = N_FIXED + len(vocab) + len(pairs)
    rows = [grams(t, vocab, pairs, pair_index) for t in texts]

    def model(which: np.ndarray) -> tuple[np.ndarray, float]:
        p, q = np.full(size, ALPHA), np.full(size, ALPHA)
        for i in which:
            (p if y[i] == 1 else q)[rows[i]] += 1
        r = np.log(p / ((y[which] == 1).sum() + 2 * ALPHA)) - np.log(q / ((y[which] == 0).sum() + 2 * ALPHA))
        return dual_descent([rows[i] for i in which], r, np.where(y[which] == 1, 1.0, -1.0), seed=seed)

    margin = lambda wb, i: float(wb[0][rows[i]].sum() + wb[1])
    order = np.random.default_rng(seed).permutation(len(y))
    unseen = np.zeros(len(y))
    for part in range(3):
        held = order[part::3]
        rest = np.setdiff1d(order, held)
        if y[rest].min() == y[rest].max():
            unseen[held] = 0.0
            continue
        wb = model(rest)
        unseen[held] = [margin(wb, i) for i in held]
    w, bias = model(np.arange(len(y)))
    return {"vocab": vocab, "pairs": pairs, "pair_index": pair_index, "w": w.astype(np.float64), "bias": bias, "scale": platt(unseen, y)}


def score(model: dict, text: str) -> float:
    if "constant" in model:
        return model["constant"]
    a, b = model["scale"]
    x = grams(text, model["vocab"], model["pairs"], model["pair_index"])
    return float(_sigmoid(a * (model["w"][x].sum() + model["bias"]) + b))


def train(docs: DataFrame, labels: DataFrame, most: int = MOST_FIT) -> dict:
    """The model of labelled rows outside the held-out quarter."""
    return fit(*sample(docs, labels, "quality", lambda c: crc_mod(c, 4) != 2, most, 1))


def judged(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """One row per row of docs: doc_id, held_out, score, predicted."""
    shipped = docs.sparkSession.sparkContext.broadcast(train(docs, labels))  # bounded by the fit's sample

    def scores(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([score(shipped.value, t.as_py() or "") for t in b.column(1)], pa.float64())], names=["doc_id", "score"])

    s = in_arrow(docs.select("doc_id", "text"), scores, schema_of(docs, ["doc_id"], "score double"))
    return s.select("doc_id", F.coalesce(crc_mod("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
