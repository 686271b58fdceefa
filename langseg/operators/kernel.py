"""Costs and the dynamic program in numpy, for whole Arrow batches of texts.

A model is packed once. For each language and each length the different
substrings of the sample are numbered; a substring's code is the number of what stands
before its last character, times the alphabet, plus that character. So codes are exact for any
alphabet, and one walk along a text finds what each place has in common with the
sample. Costs come out as c[position, age, language] in micro-bits, a block of
positions at a time, so a long text's costs never stand in memory at once.

The program runs over time for all texts of a group at once. age is the number of
characters of the own segment before the current one, cut at the last that makes a
difference; matching needs the distance to the segment's end, so it runs over the
reversed text. Ties: least cost, then staying before opening, then the smaller language
number, then the older segment.
"""

from __future__ import annotations

import numpy as np

INF = np.int64(1) << 60
#: What a language that a text may not use costs for each character.
BARRED = INF >> 24
#: States of the texts that are segmented together, cost cells held at once, and places whose best segments are held.
STATES, CELLS, TRACES = 60_000, 3_000_000, 2_000_000

#: Hit and escape arguments of the schemes, as in the relational tables.
SCHEMES = {
    "C": (lambda n, total, types: (total + types) / n, lambda total, types: (total + types) / types),
    "A": (lambda n, total, types: (total + 1) / n, lambda total, types: total + 1.0),
    "D": (lambda n, total, types: 2 * total / (2 * n - 1), lambda total, types: 2 * total / types),
}


def mbits(x: np.ndarray | float) -> np.ndarray:
    return np.floor(1e6 * np.log2(x) + 0.5).astype(np.int64)


def _numbered(samples: dict[str, str]) -> tuple[list[str], dict[str, int]]:
    chars = sorted({c for s in samples.values() for c in s})
    return chars, {c: i + 1 for i, c in enumerate(chars)}


def _classes(y: np.ndarray, base: int, most: int):
    """For each length up to most: the sorted codes of the different substrings, and the number of the one at each place."""
    number = np.zeros(len(y), np.int64)
    for k in range(min(most, len(y))):
        codes, number = np.unique(number[: len(y) - k] * base + y[k:], return_inverse=True)
        yield codes, number


def pack_ppm(langs: list[str], samples: dict[str, str], alphabet: int, max_context: int = 5, escape: str = "C") -> dict:
    chars, num = _numbered(samples)
    base = len(chars) + 1
    hit, esc = SCHEMES[escape]
    tables = []
    for name in langs:
        y = np.fromiter((num[c] for c in samples[name]), np.int64, len(samples[name]))
        levels, known = [], 1  # known: how many contexts of the order there are
        for codes, number in _classes(y, base, max_context + 1):
            n, parent = np.bincount(number, minlength=len(codes)), codes // base
            total, types = np.bincount(parent, weights=n, minlength=known).astype(np.int64), np.bincount(parent, minlength=known)
            miss = np.where(types > 0, mbits(esc(np.maximum(total, 1), np.maximum(types, 1))), 0)
            levels.append((codes, mbits(hit(n, total[parent], types[parent])), miss))
            known = len(codes)
        tables.append(levels)
    return {"coder": "ppm", "langs": langs, "chars": chars, "base": base, "m": max_context, "uniform": int(mbits(alphabet)), "tables": tables, "samples": [samples[x] for x in langs], "params": {"alphabet": alphabet, "max_context": max_context, "escape": escape}}


def pack_mms(langs: list[str], samples: dict[str, str], longest: int = 16) -> dict:
    """longest: length of the substrings that are numbered; matches that reach it are followed further in the sample itself."""
    chars, num = _numbered(samples)
    base = len(chars) + 1
    tables = [([codes for codes, _ in _classes(np.fromiter((num[c] for c in samples[name]), np.int64, len(samples[name])), base, longest)], len(samples[name])) for name in langs]
    return {"coder": "mms", "langs": langs, "chars": chars, "base": base, "m": longest - 1, "longest": longest, "tables": tables, "samples": [samples[x] for x in langs], "params": {"longest": longest}}


def numbers(model: dict, text: str) -> np.ndarray:
    num = model.get("_num")
    if num is None:
        num = model["_num"] = {c: i + 1 for i, c in enumerate(model["chars"])}
    return np.fromiter((num.get(c, 0) for c in text), np.int64, len(text))


def _walk(codes: np.ndarray, number: np.ndarray, nxt: np.ndarray, base: int) -> tuple[np.ndarray, np.ndarray]:
    """Of each place, given the number of what is matched so far (-1: nothing): whether the next character belongs to it, and its number then."""
    if not len(codes):
        return np.zeros(len(nxt), bool), np.zeros(len(nxt), np.int64)
    want = number * base + nxt
    at = np.searchsorted(codes, want)
    at[at == len(codes)] = 0
    return (codes[at] == want) & (number >= 0) & (nxt > 0), at


def _ppm_costs(model: dict, x: np.ndarray) -> np.ndarray:
    m, base, n = model["m"], model["base"], len(x)
    out = np.empty((n, m + 1, len(model["langs"])), np.int64)
    none = np.zeros(0, np.int64)
    for l, levels in enumerate(model["tables"]):
        below, number = np.full(n, model["uniform"], np.int64), np.zeros(n, np.int64)
        for k in range(m + 1):
            if k < n:
                codes, hits, escapes = levels[k] if k < len(levels) else (none, none, none)
                number = number[: n - k]  # of the k characters from each place
                ok, at = _walk(codes, number, x[k:], base)
                miss = np.where(number >= 0, escapes[number], 0) if len(escapes) else 0
                now = below.copy()  # fewer than k characters before: the shorter context
                now[k:] = np.where(ok, hits[at] if len(hits) else 0, miss + below[k:])
                below, number = now, np.where(ok, at, -1)
            out[:, k, l] = below
    return out


def occurrences(model: dict, text: str) -> np.ndarray:
    """occ[position, language]: the longest prefix from each position that occurs in the sample."""
    x = numbers(model, text)
    n, base = len(x), model["base"]
    out = np.zeros((n, len(model["langs"])), np.int32)
    for l, (levels, _) in enumerate(model["tables"]):
        at, cls = np.arange(n), np.zeros(n, np.int64)
        for k, codes in enumerate(levels):
            go = at + k < n
            at, cls = at[go], cls[go]
            if not len(at):
                break
            hit, found = _walk(codes, cls, x[at + k], base)
            at, cls = at[hit], found[hit]
            out[at, l] = k + 1
        sample, before = model["samples"][l], 0
        for p in np.nonzero(out[:, l] == model["longest"])[0].tolist():
            k = max(model["longest"], int(out[p - 1, l]) - 1 if p and before == p - 1 else 0)
            while p + k < n and text[p : p + k + 1] in sample:
                k += 1
            out[p, l], before = k, p
    return out


class Costs:
    """c[position, age, language] of one text, in the program's direction; part(a, b) computes positions a to b."""

    def __init__(self, model: dict, text: str, boundary: str = "strict", languages: list[str] | None = None, prior: dict[str, float] | None = None) -> None:
        self.model, self.n = model, len(text)
        self.open, self.back = boundary == "open", model["coder"] == "mms" and boundary == "strict"
        if model["coder"] == "ppm":
            self.x, ages = numbers(model, text), model["m"] + 1
        else:
            self.occ = occurrences(model, text)
            self.size, ages = np.log2(np.array([y for _, y in model["tables"]], np.float64)), max(1, int(self.occ.max(initial=0)))
        self.use = np.arange(len(model["langs"]))
        self.bar = np.array([bool(languages) and name not in languages for name in model["langs"]])
        self.prior = None if prior is None else np.array([int(np.floor(-1e6 * np.log2(prior[name]) + 0.5)) for name in model["langs"]], np.int64)
        self.ages = 1 if self.open else ages
        if self.prior is not None:
            self.ages = max(2, self.ages)
        self.held: np.ndarray | None = None

    @property
    def shape(self) -> tuple[int, int, int]:
        return self.n, self.ages, len(self.use)

    def _raw(self, a: int, b: int) -> np.ndarray:
        if self.model["coder"] == "ppm":
            lead = min(a, self.model["m"])
            c = _ppm_costs(self.model, self.x[a - lead : b])[lead:]
        else:
            most = max(1, int(self.occ.max(initial=0)))
            length = np.minimum(self.occ[a:b, None, :], np.arange(most)[None, :, None] + 1) + 1
            c = np.floor(1e6 * self.size / length + 0.5).astype(np.int64)
        return c[:, -1:] if self.open else c

    def _part(self, a: int, b: int) -> np.ndarray:
        c = self._raw(self.n - b, self.n - a)[::-1] if self.back else self._raw(a, b)
        if self.bar.any():
            c = c.copy()
            c[:, :, self.bar] = BARRED
        if self.prior is not None:
            c = c.copy() if c.shape[1] > 1 else np.concatenate([c, c], axis=1)
            c[:, 0] += self.prior
        return c if len(self.use) == c.shape[2] else c[:, :, self.use]

    def part(self, a: int, b: int) -> np.ndarray:
        if self.held is None and self.n * self.ages * len(self.use) <= CELLS // 8:
            self.held = self._part(0, self.n)
        return self._part(a, b) if self.held is None else self.held[a:b]

    def blocks(self):
        """(a, part) over the whole text."""
        step = max(1, CELLS // (self.ages * len(self.model["langs"])))
        for a in range(0, self.n, step):
            yield a, self.part(a, min(self.n, a + step))

    def prune(self, window: int, slack: float) -> None:
        """Keep the languages that lie within `slack` bits a character of the best on some window."""
        near = np.zeros(len(self.use), bool)
        kept = [] if self.n * self.ages * len(self.use) <= 8 * CELLS and not self.bar.any() else None  # costs fit 32 bits but for barred languages
        for _, c in self.blocks():
            if kept is not None:
                kept.append(c.astype(np.int32))
            c = c[:, -1]
            starts = np.arange(0, max(1, len(c) - window // 2), window // 2)
            sums = np.add.reduceat(c, starts, axis=0)
            size = np.diff(np.append(starts, len(c)))
            near |= (sums - sums.min(axis=1, keepdims=True) <= slack * 1e6 * size[:, None]).any(axis=0)
        self.use = self.use[near]
        self.held = np.concatenate([c[:, :, near] for c in kept]).astype(np.int64) if kept else None

    def price(self, s: int, e: int, l: int) -> int:
        """The characters of a segment in language l of those in use."""
        total = 0
        for a in range(s, e, 65_536):
            b = min(e, a + 65_536)
            c = self.part(a, b)
            total += int(c[np.arange(b - a), np.minimum(np.arange(a - s, b - s), c.shape[1] - 1), l].sum())
        return total

    def sums(self) -> np.ndarray:
        """The whole text's cost in each language."""
        return sum(c[np.arange(len(c)), np.minimum(np.arange(a, a + len(c)), c.shape[1] - 1)].sum(axis=0) for a, c in self.blocks())


def costs(model: dict, text: str) -> np.ndarray:
    """c[position, age, language]; for the matching coder age counts the characters up to the segment's end."""
    c = Costs(model, text)
    out = c._part(0, len(text))
    return out[::-1] if c.back else out


def _program(c: list[Costs], overhead: np.ndarray, allowed: list[np.ndarray], same_ok: bool, least: int = 1) -> list[tuple[int, list[tuple[int, int, int, int]]]]:
    """For each text (bits, [(start, end, language, bits of the segment)]). allowed: whether a segment may begin at each time; least: characters that a segment must have, and every text has."""
    B, A, L = len(c), max(least, *(x.shape[1] for x in c)), max(x.shape[2] for x in c)
    n = np.array([x.n for x in c])
    T = int(n.max())
    rows = np.arange(B)
    order = np.argsort(-n, kind="stable")
    c, overhead, allowed, n = [c[i] for i in order], overhead[order], [allowed[i] for i in order], n[order]
    F, S = np.full((B, L, A), INF, np.int64), np.zeros((B, L, A), np.int32)
    top = np.zeros((T, B, 4), np.int32)  # best language and its start, next best and its start, of what ends at each time
    worth = np.zeros((T, B, 2), np.int64)  # and their costs
    done: list = [None] * B
    may = np.zeros((T, B), bool)
    for b in range(B):
        may[: n[b], b] = allowed[b]
    live, held, until = B, None, 0
    step = max(1, CELLS // (B * A * L))

    def block(t: int) -> np.ndarray:
        pad = np.full((min(step, T - t), live, A, L), BARRED, np.int64)
        for b in range(live):
            if t < n[b]:
                x = c[b].part(t, min(int(n[b]), t + step))
                pad[: len(x), b, : x.shape[1], : x.shape[2]] = x
                if x.shape[1] < A:
                    pad[: len(x), b, x.shape[1] :, : x.shape[2]] = x[:, -1:]
        return pad

    def summit() -> tuple:
        """Of the live texts: best and second cost, their languages and starts. Among ages the oldest wins, among languages the first."""
        f = F[:live, :, least - 1 :][:, :, ::-1]  # too short a segment can't end
        age = f.argmin(axis=2)
        per = np.take_along_axis(f, age[:, :, None], 2)[:, :, 0]
        st = np.take_along_axis(S[:live, :, ::-1], age[:, :, None], 2)[:, :, 0]
        r = rows[:live]
        l1 = per.argmin(axis=1)
        c1, s1 = per[r, l1], st[r, l1]
        rest = per.copy()
        rest[r, l1] = INF + 1
        l2 = rest.argmin(axis=1)
        return c1, l1, s1, rest[r, l2], l2, st[r, l2]

    for t in range(T):
        while live and n[live - 1] <= t:
            live -= 1
        if t == until:
            held, until = block(t), t + step
        cost = held[t - (until - step), :live]
        if not t:
            F[:, :, 0] = cost[:, 0] + overhead[:, None]
        else:
            F, S = F[:live], S[:live]
            c1, l1, s1, c2, l2, s2 = best
            c1, l1, c2 = c1[:live], l1[:live], c2[:live]
            NF, NS = np.full_like(F, INF), np.empty_like(S)
            if A > 1:
                NF[:, :, 1:] = F[:, :, :-1]
                NS[:, :, 1:] = S[:, :, :-1]
                older = F[:, :, -1] <= NF[:, :, -1]
                NF[:, :, -1] = np.where(older, F[:, :, -1], NF[:, :, -1])
                NS[:, :, -1] = np.where(older, S[:, :, -1], NS[:, :, -1])
                NF[:, :, 1:] += cost.transpose(0, 2, 1)[:, :, 1:]
            other = np.repeat(c1[:, None], L, 1)
            if not same_ok:
                other[rows[:live], l1] = c2
            opened = np.where(may[t, :live, None], other + overhead[:live, None] + cost[:, 0], INF)
            if A > 1:
                NF[:, :, 0], NS[:, :, 0] = opened, t
            else:
                stay = F[:, :, 0] + cost[:, 0]
                go = opened < stay
                NF[:, :, 0] = np.where(go, opened, stay)
                NS[:, :, 0] = np.where(go, t, S[:, :, 0])
            np.minimum(NF, INF, out=NF)
            F, S = NF, NS
        best = summit()
        top[t, :live, 0], top[t, :live, 1], top[t, :live, 2], top[t, :live, 3] = best[1], best[2], best[4], best[5]
        worth[t, :live, 0], worth[t, :live, 1] = best[0], best[3]
        b = live - 1
        while b >= 0 and n[b] == t + 1:
            segments, end, lang, s, cum = [], t + 1, int(best[1][b]), int(best[2][b]), int(best[0][b])
            while True:
                if s == 0:
                    segments.append((s, end, lang, cum))
                    break
                l1, s1, l2, s2 = top[s - 1, b]
                k = 1 if l1 == lang and not same_ok else 0
                segments.append((s, end, lang, cum - int(worth[s - 1, b, k])))
                end, cum = s, int(worth[s - 1, b, k])
                lang, s = (int(l2), int(s2)) if k else (int(l1), int(s1))
            done[order[b]] = (int(best[0][b]), segments[::-1])
            b -= 1
    return done


def _exactly(c: np.ndarray, overhead: int, allowed: np.ndarray, parts: int) -> tuple[int, list[tuple[int, int, int]]]:
    """The best segmentation into exactly `parts` segments, or as many as the borders allow if that is fewer."""
    T, A, L = c.shape
    parts = min(parts, 1 + int(allowed[1:].sum())) if L > 1 else 1
    F = np.full((parts, L, A), INF, np.int64)
    S = np.zeros((parts, L, A), np.int32)
    F[0, :, 0] = c[0, 0] + overhead
    top = np.zeros((T, parts, 4), np.int64)
    for t in range(T):
        if t:
            NF, NS = np.full_like(F, INF), np.zeros_like(S)
            if A > 1:
                NF[:, :, 1:], NS[:, :, 1:] = F[:, :, :-1], S[:, :, :-1]
                older = F[:, :, -1] <= NF[:, :, -1]
                NF[:, :, -1] = np.where(older, F[:, :, -1], NF[:, :, -1])
                NS[:, :, -1] = np.where(older, S[:, :, -1], NS[:, :, -1])
                NF[:, :, 1:] += c[t].T[None, :, 1:]
            else:
                NF[:, :, 0], NS[:, :, 0] = F[:, :, 0] + c[t, 0], S[:, :, 0]
            if allowed[t]:
                for j in range(1, parts):
                    l1, c1, l2, c2 = int(top[t - 1, j - 1, 0]), best[j - 1][0], 0, best[j - 1][1]
                    other = np.full(L, c1)
                    other[l1] = c2
                    new = other + overhead + c[t, 0]
                    go = new < NF[j, :, 0]
                    NF[j, :, 0] = np.where(go, new, NF[j, :, 0])
                    NS[j, :, 0] = np.where(go, t, NS[j, :, 0])
            F, S = np.minimum(NF, INF), NS
        best = []
        for j in range(parts):
            f = F[j, :, ::-1]
            age = f.argmin(axis=1)
            per, st = f[np.arange(L), age], S[j, :, ::-1][np.arange(L), age]
            l1 = int(per.argmin())
            rest = per.copy()
            rest[l1] = INF + 1
            l2 = int(rest.argmin())
            best.append((per[l1], min(rest[l2], INF)))
            top[t, j] = l1, st[l1], l2, st[l2]
    j = max((j for j in range(parts) if best[j][0] < INF // 2))
    cost, out, end, lang, s = int(best[j][0]), [], T, int(top[T - 1, j, 0]), int(top[T - 1, j, 1])
    while True:
        out.append((s, end, lang))
        if s == 0:
            return cost, out[::-1]
        j -= 1
        l1, s1, l2, s2 = (int(v) for v in top[s - 1, j])
        end = s
        lang, s = (l2, s2) if l1 == lang else (l1, s1)


def border_mask(n: int, text: str, borders: str | list[int], border_chars: str = " ") -> np.ndarray:
    """Whether a segment may begin at each offset."""
    ok = np.ones(n, bool)
    if borders == "space":
        ok[1:] = [c in border_chars for c in text[:-1]]
    elif not isinstance(borders, str):
        ok[:] = False
        ok[[b for b in borders if 0 <= b < n]] = True
    return ok


def segment_texts(model: dict, texts: list[str], gammas: list[float], borders="any", boundary: str = "strict", adjacency: str = "top2", exact: int | None = None, languages: list | None = None, prior: dict[str, float] | None = None, min_len: int = 1, border_chars: str = " ", slack: float | None = None, window: int = 64) -> list[list[tuple[int, list[tuple[int, int, int, int]]]]]:
    """For each text, for each gamma, (bits of the optimum, [(start, end, language number, bits of the segment)]).

    slack: languages that on no window of the text come within so many bits a character of the best are left out first.
    """
    out: list = [[(0, []) for _ in gammas] for _ in texts]
    jobs = sorted((i for i, t in enumerate(texts) if t), key=lambda i: -len(texts[i]))
    if min_len > 1 and exact is None and (few := [i for i in jobs if len(texts[i]) < min_len]):  # shorter than a segment: one segment
        pick = lambda x: x if x is None or isinstance(x, str) else [x[i] for i in few]
        for i, r in zip(few, segment_texts(model, [texts[i] for i in few], gammas, pick(borders), boundary, adjacency, 1, pick(languages), prior)):
            out[i] = r
        jobs = [i for i in jobs if len(texts[i]) >= min_len]
    L = len(model["langs"])
    together = max(1, STATES // (max(model["m"] + 1, min_len) * (L if slack is None else min(L, 16)) * len(gammas)))
    while jobs:
        k = max(1, min(together, TRACES // (len(texts[jobs[0]]) * len(gammas))))
        group, jobs = jobs[:k], jobs[k:]
        tensors, masks = [], []
        for i in group:
            t = texts[i]
            c = Costs(model, t, boundary, languages[i] if languages is not None else None, prior)
            if slack is not None:
                c.prune(window, slack)
            mask = border_mask(len(t), t, borders if isinstance(borders, str) else borders[i], border_chars)
            tensors.append(c), masks.append(np.concatenate([[True], mask[1:][::-1]]) if c.back else mask)
        own = [1e6 * (np.log2(c.n) + (np.log2(L) if prior is None else 0.0)) for c in tensors]
        over = np.array([int(np.floor(o + 1e6 * g + 0.5)) for g in gammas for o in own], np.int64)
        use, masks = tensors * len(gammas), masks * len(gammas)
        if exact is not None:
            solved = [_exactly(c.part(0, c.n), int(o), k, exact) for c, o, k in zip(use, over, masks)]
        else:
            solved = _program(use, over, masks, adjacency == "merge", min_len)
        for at, (c, o, (total, segs)) in enumerate(zip(use, over, solved)):
            i = group[at % len(group)]
            if exact is not None:
                segs = [(s, e, l, c.price(s, e, l) + int(o)) for s, e, l in segs]
            elif adjacency == "merge":
                segs = [(s, e, l, c.price(s, e, l) + int(o)) for s, e, l in merged([x[:3] for x in segs])]
            segs = [(s, e, int(c.use[l]), b) for s, e, l, b in segs]
            if c.back:
                segs = [(c.n - e, c.n - s, l, b) for s, e, l, b in reversed(segs)]
            out[i][at // len(group)] = (total, segs)
    return out


def merged(segs: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Neighbours of the same language as one."""
    out: list[tuple[int, int, int]] = []
    for s, e, l in segs:
        if out and out[-1][2] == l:
            out[-1] = (out[-1][0], e, l)
        else:
            out.append((s, e, l))
    return out
