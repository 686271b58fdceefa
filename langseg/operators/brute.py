"""The optimum by definition: every segmentation tried, and the program's table without its savings.

For short texts only: these are what the kernel is checked against, and what its
work is compared with. Costs are given as cost(start, end, language) in micro-bits.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Callable

from pyspark.sql import DataFrame

from langseg.operators import kernel
from langseg.operators.segment import in_batches

INF = 1 << 60


def pricing(model: dict, text: str) -> Callable[[int, int, int], int]:
    """The code length of a stretch of the text in a language, added up character by character."""
    c = kernel.costs(model, text).tolist()
    last = len(c[0]) - 1
    if model["coder"] == "mms":
        return lambda s, e, l: sum(c[p][min(e - p - 1, last)][l] for p in range(s, e))
    return lambda s, e, l: sum(c[p][min(p - s, last)][l] for p in range(s, e))


def enumerated(cost: Callable, n: int, langs: int, over: int, distinct: bool = True) -> int:
    """The least cost of all choices of borders and languages, one after the other."""
    best = INF
    memo = {(s, e, l): cost(s, e, l) + over for s in range(n) for e in range(s + 1, n + 1) for l in range(langs)}
    for cuts in itertools.chain.from_iterable(itertools.combinations(range(1, n), k) for k in range(n)):
        ends = [0, *cuts, n]
        for names in itertools.product(range(langs), repeat=len(ends) - 1):
            if not distinct or all(a != b for a, b in zip(names, names[1:])):
                best = min(best, sum(memo[ends[i], ends[i + 1], l] for i, l in enumerate(names)))
    return best


def naive_table(cost: Callable, n: int, langs: int, over: int) -> tuple[int, int]:
    """(least cost, characters priced): each cell looks at every start and every language before it, and prices the whole stretch each time."""
    table = [[INF] * langs for _ in range(n + 1)]
    work = 0
    for e in range(1, n + 1):
        for l in range(langs):
            for s in range(e):
                for before in range(langs):
                    stretch = cost(s, e, l)
                    work += e - s
                    if s == 0:
                        table[e][l] = min(table[e][l], stretch + over)
                    elif before != l:
                        table[e][l] = min(table[e][l], table[s][before] + stretch + over)
    return min(table[n]), work


def incremental_table(cost: Callable, n: int, langs: int, over: int) -> tuple[int, int]:
    """(least cost, cells read): the same table from its starts onwards, a stretch priced by one more character at a time.

    cost must be additive from the start: a coder whose stretches stop at their end is passed mirrored.
    """
    table = [[INF] * langs for _ in range(n + 1)]
    work = 0
    for s in range(n):
        running = [0] * langs
        for e in range(s + 1, n + 1):
            for l in range(langs):
                running[l] += cost(s, e, l) - (cost(s, e - 1, l) if e - 1 > s else 0)
                for before in range(langs):
                    work += 1
                    if s == 0:
                        table[e][l] = min(table[e][l], running[l] + over)
                    elif before != l:
                        table[e][l] = min(table[e][l], table[s][before] + running[l] + over)
    return min(table[n]), work


def compared(texts: DataFrame, models: dict[int, dict], gamma: float) -> DataFrame:
    """(doc_id, enumerated, naive, incremental, kernel, naive_work, incremental_work) for texts (doc_id, fold, text) of a few characters."""
    shipped = texts.sparkSession.sparkContext.broadcast(models)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            rows = []
            for doc_id, fold, text in zip(*(b.column(k).to_pylist() for k in range(3))):
                model = shipped.value[fold]
                n, langs = len(text), len(model["langs"])
                over = math.floor(1e6 * (math.log2(n) + math.log2(langs) + gamma) + 0.5)
                cost = pricing(model, text)
                (naive, w1), (step, w2) = naive_table(cost, n, langs, over), incremental_table(cost, n, langs, over)
                rows.append((doc_id, enumerated(cost, n, langs, over), naive, step, kernel.segment_texts(model, [text], [gamma])[0][0][0], w1, w2))
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64()) for k in range(7)], names=["doc_id", "enumerated", "naive", "incremental", "kernel", "naive_work", "incremental_work"])

    return in_batches(texts.select("doc_id", "fold", "text"), run, "doc_id long, enumerated long, naive long, incremental long, kernel long, naive_work long, incremental_work long")
