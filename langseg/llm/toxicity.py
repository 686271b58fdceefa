"""Toxicity by a bidirectional gated recurrent network over overlapping windows, trained in numpy.

Each word enters as a word vector beside the mean of its character trigrams'
vectors. A forward and a backward gated recurrent layer read windows of `WINDOW`
words that overlap by half and cover the whole text; attention pools a window's
states, and a text's score is that of its worst window.

The fit takes at most `MOST_FIT` labelled toxic texts and twice as many others, the first by the hash of
their ids, none longer than `LONGEST_FIT` characters; that bound is a parameter of
the fit alone. It needs no labels of windows: a toxic text is first represented by the window
with the highest log odds of its words, later by the one the network rates
highest; other texts by random windows and the highest rated. A last
one-dimensional logistic fit on texts' worst windows sets the 0.5 point. Scoring reads
every window of every text.

Defined cases: a null or blank text is one window of no words, and gets a score like
any other; labels that are null or not 0 or 1 are left out, and of several labels of one id the largest counts; without both classes every score is 0; repeated rows are
scored alike; ids may be of any type, and a null id is never held out; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from langseg.llm.common import crc_mod, in_arrow, schema_of

WINDOW, STRIDE = 32, 16
MOST_FIT = 700
LONGEST_FIT = 200_000
D_WORD, D_CHAR, HIDDEN, D_ATT = 8, 8, 8, 8
N_TRIGRAMS = 4096
#: Words get a vector of their own if the classes differ in it by this likelihood ratio (G squared, p about 0.001); others enter by their characters.
TELLING = 10.8
EPOCHS, WARM, BATCH, RATE, DECAY = 10, 4, 128, 0.02, 2e-3
SHARES = (0.8, 0.2)
MOST_CACHED = 80_000
MOST_TOGETHER = 20_000
#: Marks that end a word, beside white space.
_MARKS = bytes.maketrans(b".,;:!?\"'()[]{}<>*-_", b" " * 19)


def words_of(text: str) -> list[bytes]:
    """Words in lower case; marks count as white space."""
    return text.lower().encode("utf-8", "replace").translate(_MARKS).split()


def trigram_vectors(words: list[bytes], table: np.ndarray) -> np.ndarray:
    """The mean vector of each word's trigrams, its ends marked by spaces."""
    ids, starts = trigrams(words)
    sums = np.add.reduceat(table[ids], starts, axis=0)
    return sums / np.diff(np.append(starts, len(ids)))[:, None].astype(np.float32)


def trigrams(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashed trigrams of all words in a row, and where each word's begin; a word of n bytes has max(n, 1)."""
    data = np.frombuffer(b" " + b" ".join(w or b"\x01" for w in words) + b" ", np.uint8).astype(np.int64)
    lens = np.fromiter((len(w) or 1 for w in words), np.int64, len(words))
    codes = (data[:-2] * 7919 + data[1:-1] * 104729 + data[2:] * 1299709) % N_TRIGRAMS
    ends = np.cumsum(lens + 1)
    keep = np.ones(len(codes), bool)
    keep[ends[:-1] - 1] = False  # trigrams whose middle is the space between two words
    return codes[keep], np.cumsum(lens) - lens


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def start(rng: np.random.Generator, n_vocab: int) -> dict[str, np.ndarray]:
    d = D_WORD + D_CHAR
    g = lambda *s: (rng.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
    p = {"word": (0.1 * rng.standard_normal((n_vocab + 1, D_WORD))).astype(np.float32), "char": (0.3 * rng.standard_normal((N_TRIGRAMS, D_CHAR))).astype(np.float32)}
    p["word"][0] = 0
    for k in "fb":
        p |= {f"W{k}": g(d, 3 * HIDDEN), f"U{k}": g(HIDDEN, 3 * HIDDEN), f"c{k}": np.zeros(3 * HIDDEN, np.float32)}
    return p | {"A": g(2 * HIDDEN, D_ATT), "a": np.zeros(D_ATT, np.float32), "v": g(D_ATT), "o": g(2 * HIDDEN), "bias": np.zeros(1, np.float32)}


def _layer(gx: np.ndarray, U: np.ndarray, keep: bool) -> tuple[np.ndarray, list]:
    """States of one direction over gx [steps, windows, 3 * HIDDEN], the input's share of the gates."""
    steps, n, _ = gx.shape
    h, H = np.zeros((n, HIDDEN), np.float32), HIDDEN
    states, memo = np.empty((steps, n, H), np.float32), []
    for t in range(steps):
        zr = _sigmoid(gx[t, :, : 2 * H] + h @ U[:, : 2 * H])
        z, r = zr[:, :H], zr[:, H:]
        rh = r * h
        c = np.tanh(gx[t, :, 2 * H :] + rh @ U[:, 2 * H :])
        if keep:
            memo.append((h, z, r, rh, c))
        h = h + z * (c - h)
        states[t] = h
    return states, memo


def _layer_back(d_states: np.ndarray, memo: list, U: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Gradients of gx and U."""
    steps, n, H = d_states.shape
    d_gx, d_U, dh = np.empty((steps, n, 3 * H), np.float32), np.zeros_like(U), np.zeros((n, H), np.float32)
    for t in reversed(range(steps)):
        h, z, r, rh, c = memo[t]
        dh = dh + d_states[t]
        dc = dh * z * (1 - c * c)
        d_rh = dc @ U[:, 2 * H :].T
        dz, dr = dh * (c - h) * z * (1 - z), d_rh * h * r * (1 - r)
        d_zr = np.concatenate([dz, dr], axis=1)
        d_U[:, : 2 * H] += h.T @ d_zr
        d_U[:, 2 * H :] += rh.T @ dc
        d_gx[t] = np.concatenate([d_zr, dc], axis=1)
        dh = dh * (1 - z) + d_rh * r + d_zr @ U[:, : 2 * H].T
    return d_gx, d_U


def forward(p: dict, gf: np.ndarray, gb: np.ndarray, mask: np.ndarray, keep: bool = False):
    """Logit of each window; gf, gb [steps, windows, 3 * HIDDEN] in reading order of the text, mask [steps, windows]."""
    sf, mf = _layer(gf, p["Uf"], keep)
    sb, mb = _layer(gb[::-1], p["Ub"], keep)
    s = np.concatenate([sf, sb[::-1]], axis=2)
    u = np.tanh(s @ p["A"] + p["a"])
    e = np.where(mask, u @ p["v"], np.float32(-30))
    w = np.exp(e - e.max(axis=0))
    w /= w.sum(axis=0)
    pooled = np.einsum("tn,tnh->nh", w, s)
    return pooled @ p["o"] + p["bias"][0], (s, u, w, pooled, mf, mb)


def gradients(p: dict, words: np.ndarray, rows: np.ndarray, vectors: np.ndarray, mask: np.ndarray, y: np.ndarray, weight: np.ndarray, grams: tuple) -> tuple[dict, np.ndarray]:
    """Of the weighted log loss of a batch. words: vocabulary ids [steps, windows]; rows: index into vectors (and grams) of each place."""
    x = np.concatenate([p["word"][words], vectors[rows]], axis=2) * mask[:, :, None]
    logit, (s, u, w, pooled, mf, mb) = forward(p, x @ p["Wf"] + p["cf"], x @ p["Wb"] + p["cb"], mask, True)
    d_logit = ((_sigmoid(logit) - y) * weight / len(y)).astype(np.float32)
    g = {"o": pooled.T @ d_logit, "bias": np.array([d_logit.sum()], np.float32)}
    d_pooled = d_logit[:, None] * p["o"]
    d_w = np.einsum("nh,tnh->tn", d_pooled, s)
    d_e = w * (d_w - (w * d_w).sum(axis=0))
    d_u = d_e[:, :, None] * p["v"] * (1 - u * u)
    g["v"], g["a"] = np.einsum("tn,tnd->d", d_e, u), d_u.sum(axis=(0, 1))
    flat = lambda z: z.reshape(-1, z.shape[-1])
    g["A"] = flat(s).T @ flat(d_u)
    d_s = w[:, :, None] * d_pooled + d_u @ p["A"].T
    d_gf, g["Uf"] = _layer_back(d_s[:, :, :HIDDEN], mf, p["Uf"])
    d_gb, g["Ub"] = _layer_back(d_s[::-1, :, HIDDEN:], mb, p["Ub"])
    d_gb = d_gb[::-1]
    for k, d in (("f", d_gf), ("b", d_gb)):
        g[f"W{k}"], g[f"c{k}"] = flat(x).T @ flat(d), d.sum(axis=(0, 1))
    d_x = (d_gf @ p["Wf"].T + d_gb @ p["Wb"].T) * mask[:, :, None]
    g["word"] = np.zeros_like(p["word"])
    np.add.at(g["word"], words.ravel(), flat(d_x)[:, :D_WORD])
    g["word"][0] = 0
    d_vec = np.zeros_like(vectors)
    np.add.at(d_vec, rows.ravel(), flat(d_x)[:, D_WORD:])
    ids, starts = grams
    n = np.diff(np.append(starts, len(ids)))
    g["char"] = np.zeros_like(p["char"])
    np.add.at(g["char"], ids, np.repeat(d_vec / n[:, None].astype(np.float32), n, axis=0))
    return g, logit


def windows_of(n: int) -> list[int]:
    """Where the windows of a text of n words begin; together they cover it."""
    return list(range(0, max(1, n - WINDOW + STRIDE), STRIDE)) or [0]


def gates(p: dict, vocab: dict[bytes, int], words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The input's share of each direction's gates for each word; update and reset gates halved, as infer() takes them."""
    x = np.concatenate([p["word"][np.fromiter((vocab.get(w, 0) for w in words), np.int64, len(words))], trigram_vectors(words, p["char"])], axis=1)
    return tuple(((x @ p[f"W{k}"] + p[f"c{k}"]) * _HALVED).astype(np.float32) for k in "fb")


#: sigmoid(x) is (1 + tanh(x / 2)) / 2.
_HALVED = np.concatenate([np.full(2 * HIDDEN, 0.5, np.float32), np.ones(HIDDEN, np.float32)])


def infer(p: dict, tables: tuple[np.ndarray, np.ndarray], idx: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """forward() without memory, over rows of the words' gate tables."""
    steps, n = idx.shape
    H, states = HIDDEN, np.empty((steps, n, 2 * HIDDEN), np.float32)
    for k, table, order, side in (("f", tables[0], range(steps), slice(0, H)), ("b", tables[1], range(steps - 1, -1, -1), slice(H, 2 * H))):
        U = p[f"U{k}"]
        U_gates, U_new, h = U[:, : 2 * H] * np.float32(0.5), np.ascontiguousarray(U[:, 2 * H :]), np.zeros((n, H), np.float32)
        for t in order:
            gx = table.take(idx[t], axis=0)
            zr = h @ U_gates
            zr += gx[:, : 2 * H]
            np.tanh(zr, out=zr)
            zr *= np.float32(0.5)
            zr += np.float32(0.5)
            c = (zr[:, H:] * h) @ U_new
            c += gx[:, 2 * H :]
            np.tanh(c, out=c)
            c -= h
            c *= zr[:, :H]
            h = h + c
            states[t, :, side] = h
    u = states.reshape(-1, 2 * H) @ p["A"]
    u += p["a"]
    np.tanh(u, out=u)
    e = np.where(mask, (u @ p["v"]).reshape(steps, n), np.float32(-30))
    w = np.exp(e - e.max(axis=0))
    w /= w.sum(axis=0)
    # pooled @ o, with o taken inside
    return (w * (states.reshape(-1, 2 * H) @ p["o"]).reshape(steps, n)).sum(axis=0) + p["bias"][0]


class _Known(dict):
    """Words numbered from 1 as they are first asked for."""

    def __init__(self) -> None:
        self.new: list[bytes] = []

    def __missing__(self, word: bytes) -> int:
        self.new.append(word)
        self[word] = n = len(self) + 1
        return n


class Scorer:
    """Window logits with a bounded cache of words' gates."""

    def __init__(self, model: dict) -> None:
        self.p, self.vocab = model["p"], model["vocab"]
        self.clear()

    def clear(self) -> None:
        self.known = _Known()
        self.tables = [np.zeros((1024, 3 * HIDDEN), np.float32) for _ in "fb"]
        for k, t in zip("fb", self.tables):
            t[0] = self.p[f"c{k}"] * _HALVED  # row 0: no word

    def rows(self, words: list[bytes]) -> np.ndarray:
        """Rows of the gate tables; the cache holds at most MOST_CACHED words and those of one call."""
        if len(self.known) > MOST_CACHED:
            self.clear()
        base = len(self.known) + 1
        found = np.fromiter(map(self.known.__getitem__, words), np.int32, len(words))
        if new := self.known.new:
            if base + len(new) > len(self.tables[0]):
                self.tables = [np.concatenate([t, np.zeros((max(len(t), len(new)), 3 * HIDDEN), np.float32)]) for t in self.tables]
            for t, g in zip(self.tables, gates(self.p, self.vocab, new)):
                t[base : base + len(new)] = g
            self.known.new = []
        return found

    def windows(self, words: list[bytes]) -> np.ndarray:
        """Logits of the windows of one text's words, in order; long texts by blocks of windows."""
        starts = windows_of(len(words))
        out = []
        for at in range(0, len(starts), 4096):
            part = starts[at : at + 4096]
            lo, hi = part[0], min(len(words), part[-1] + WINDOW)
            out.append(self.batch([self.rows(words[lo:hi])], [[s - lo for s in part]]))
        return np.concatenate(out)

    def batch(self, rows: list[np.ndarray], starts: list[list[int]]) -> np.ndarray:
        """Logits of windows of several texts, in one go."""
        bases = np.cumsum([0, *map(len, rows)])
        flat = np.concatenate([*rows, np.zeros(WINDOW, np.int32)])
        at = np.concatenate([np.array(s, np.int64) + b for s, b in zip(starts, bases)])
        end = np.concatenate([np.full(len(s), b) for s, b in zip(starts, bases[1:])])
        place = at[None, :] + np.arange(WINDOW)[:, None]
        mask = place < end
        idx = np.where(mask, flat[np.minimum(place, len(flat) - 1)], 0)
        return infer(self.p, self.tables, idx, mask)

    def worst(self, texts: list[str]) -> list[float]:
        """The highest window logit of each text; short texts share a pass through the network."""
        out: list[float] = []
        held: list[list[bytes]] = []

        def flush() -> None:
            flat = self.rows([w for words in held for w in words])
            rows = np.split(flat, np.cumsum([len(w) for w in held])[:-1])
            starts = [windows_of(len(w)) for w in held]
            out.extend(np.maximum.reduceat(self.batch(rows, starts), np.cumsum([0, *map(len, starts)])[:-1]).tolist())
            held.clear()

        n = 0
        for text in texts:
            words = words_of(text)
            if n + len(words) > MOST_TOGETHER and held:
                flush()
                n = 0
            if len(words) > MOST_TOGETHER:  # what was held is flushed: results keep their order
                out.append(float(self.windows(words).max()))
            else:
                held.append(words)
                n += len(words)
        if held:
            flush()
        return out


def _g_squared(a: int, b: int, n0: float, n1: float) -> float:
    """Likelihood ratio of a word that a of n0 and b of n1 texts have."""
    x = np.array([a, n0 - a, b, n1 - b], np.float64)
    share = (a + b) / (n0 + n1)
    e = np.array([n0 * share, n0 * (1 - share), n1 * share, n1 * (1 - share)])
    return 2 * float((x * np.log(np.maximum(x, 1e-12) / np.maximum(e, 1e-12))).sum())


def fit(texts: list[str], labels: list[int], seed: int = 42) -> dict | None:
    """The model, or None without both classes."""
    y = np.array(labels, np.float32)
    if not len(y) or y.min() == y.max():
        return None
    rng = np.random.default_rng(seed)
    tokens = [words_of(t) for t in texts]
    df: dict[bytes, list[int]] = {}
    for ws, k in zip(tokens, labels):
        for w in set(ws):
            df.setdefault(w, [0, 0])[k] += 1
    n1 = float(y.sum())
    n0 = len(y) - n1
    odds = {w: np.log((b + 0.5) / (n1 + 1)) - np.log((a + 0.5) / (n0 + 1)) for w, (a, b) in df.items() if a + b > 1 and _g_squared(a, b, n0, n1) >= TELLING}
    vocab = {w: i + 1 for i, w in enumerate(sorted(odds))}
    p = start(rng, len(vocab))
    names = sorted(df)
    index = {w: i for i, w in enumerate(names)}
    names = names or [b""]
    ids = [np.fromiter((index[w] for w in ws), np.int64, len(ws)) for ws in tokens]
    word_of = np.fromiter((vocab.get(w, 0) for w in names), np.int64, len(names))
    weight_of = np.fromiter((odds.get(w, 0.0) for w in names), np.float64, len(names))
    all_starts = [windows_of(len(w)) for w in ids]

    def by_odds(i: int) -> int:
        """The start of the window around the word with the highest log odds, moved a little."""
        if not len(ids[i]):
            return 0
        return max(0, int(weight_of[ids[i]].argmax()) - int(rng.integers(2, WINDOW - 2)))

    momentum = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in p.items()}
    step = 0
    worst: list[int] = [0] * len(ids)
    for epoch in range(EPOCHS):
        if epoch >= WARM and (epoch - WARM) % 3 == 0:
            scorer = Scorer({"p": p, "vocab": vocab})
            worst = [windows_of(len(t))[int(scorer.windows(t).argmax())] for t in tokens]
        jobs = [(i, worst[i] if epoch >= WARM else by_odds(i)) for i in np.nonzero(y == 1)[0]]
        for i in np.nonzero(y == 0)[0]:
            jobs.append((i, int(rng.choice(all_starts[i]))))
            jobs.append((i, worst[i] if epoch >= WARM else by_odds(i)))
        order = rng.permutation(len(jobs))
        share = len(jobs) / (2 * n1)
        for at in range(0, len(order), BATCH):
            part = [jobs[j] for j in order[at : at + BATCH]]
            place = np.array([s for _, s in part])[None, :] + np.arange(WINDOW)[:, None]
            lens = np.array([len(ids[i]) for i, _ in part])
            mask = place < lens
            lex = np.zeros(place.shape, np.int64)
            for c, (i, s) in enumerate(part):
                w = ids[i][s : s + WINDOW]
                lex[: len(w), c] = w
            unique, rows = np.unique(lex, return_inverse=True)
            rows = rows.reshape(lex.shape)
            batch_words = [names[u] for u in unique]
            grams = trigrams(batch_words)
            vectors = trigram_vectors(batch_words, p["char"])
            yy = y[[i for i, _ in part]]
            g, _ = gradients(p, word_of[lex] * mask, rows, vectors, mask, yy, np.where(yy == 1, min(share, 20), 1).astype(np.float32), grams)
            step += 1
            for k in p:
                m, v = momentum[k]
                m += 0.1 * (g[k] - m)
                v += 0.001 * (g[k] * g[k] - v)
                if k in ("word", "char"):
                    p[k] *= 1 - DECAY
                p[k] -= (RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    model = {"p": p, "vocab": vocab}
    logits = np.array(Scorer(model).worst(texts))
    model["scale"] = platt(logits, y)
    return model


def platt(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2) -> tuple[float, float]:
    """Slope and offset of a logistic fit with smoothed targets; the classes weigh `SHARES`."""
    n1, n0 = float(y.sum()), float((1 - y).sum())
    t = np.where(y == 1, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    w = np.where(y == 1, SHARES[1] / n1, SHARES[0] / n0)
    mid, span = float(np.median(x)), float(x.std()) or 1.0
    z = np.stack([(x - mid) / span, np.ones_like(x)], axis=1)
    b = np.zeros(2)
    for _ in range(50):
        q = _sigmoid(z @ b)
        grad = z.T @ (w * (q - t)) + ridge * 0.01 * b
        hess = (z * (w * q * (1 - q))[:, None]).T @ z + np.eye(2) * ridge * 0.01
        b -= np.clip(np.linalg.solve(hess, grad), -2, 2)
    return float(b[0] / span), float(b[1] - b[0] * mid / span)


def sample(docs: DataFrame, labels: DataFrame, label: str, usable, most: int = MOST_FIT, zeros: int = 2) -> tuple[list[str], list[int]]:
    """At most `most` texts labelled 1 and `zeros` times as many labelled 0, the first by the hash of their ids.

    An id with several labels has the largest, one with several texts the first in order.
    """
    known = labels.select(F.col("doc_id").alias("l_id"), F.col(label).cast("int").alias("y")).filter(F.col("l_id").isNotNull() & F.col("y").isin(0, 1) & usable("l_id")).groupBy("l_id").agg(F.max("y").alias("y"))
    picked = None
    for k in (0, 1):
        one = known.filter(F.col("y") == k).orderBy(F.xxhash64("l_id"), "l_id").limit(most * (1 if k else zeros))
        picked = one if picked is None else picked.unionByName(one)
    chosen = {r["l_id"]: r["y"] for r in picked.collect()}  # (1 + zeros) * most rows
    if not chosen:
        return [], []
    wanted = docs.sparkSession.createDataFrame([(i,) for i in chosen], T.StructType([T.StructField("w_id", labels.schema["doc_id"].dataType)]))
    rows = docs.join(F.broadcast(wanted), F.col("doc_id") == F.col("w_id")).filter(F.length("text") <= LONGEST_FIT).groupBy("w_id").agg(F.min("text").alias("text")).orderBy("w_id").collect()
    return [r["text"] for r in rows], [chosen[r["w_id"]] for r in rows]


def train(docs: DataFrame, labels: DataFrame, most: int = MOST_FIT) -> dict | None:
    """The model of labelled rows outside the held-out fifth."""
    return fit(*sample(docs, labels, "toxic", lambda c: crc_mod(c, 5) != 0, most))


def scored(docs: DataFrame, model: dict | None, keep: list[str]) -> DataFrame:
    """The kept columns and __score, of every row."""
    if model is None:
        return docs.select(*keep, F.lit(0.0).alias("__score"))
    shipped = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the fit's sample

    read = keep if "text" in keep else [*keep, "text"]  # the text travels once
    at = read.index("text")

    def score(batches):
        import pyarrow as pa

        scorer, (a, b) = Scorer(shipped.value), shipped.value["scale"]
        for batch in batches:
            x = np.array(scorer.worst([t or "" for t in batch.column(at).to_pylist()]), np.float64)
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(keep))), pa.array(_sigmoid(a * x + b), pa.float64())], names=[*keep, "__score"])

    return in_arrow(docs.select(*read), score, schema_of(docs, keep, "__score double"))


def judged(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """One row per row of docs: doc_id, held_out, score, predicted."""
    s = scored(docs, train(docs, labels), ["doc_id"])
    return s.select("doc_id", F.coalesce(crc_mod("doc_id", 5) == 0, F.lit(False)).alias("held_out"), F.col("__score").alias("score"), (F.col("__score") >= 0.5).cast("int").alias("predicted"))


def accepted(docs: DataFrame, labelled: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of docs that a model fitted on the labelled texts doesn't reject."""
    return scored(docs, train(labelled, labels), docs.columns).filter("__score < 0.5").select(*docs.columns)
