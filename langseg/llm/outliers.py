"""Quality rules by robust multivariate outliers.

Five statistics of each text are transformed to roughly symmetric scales. For
each language and source the minimum covariance determinant is sought by
concentration steps: the `CORE` share of rows that lie nearest by Mahalanobis
distance gives the next mean and covariance. Steps begin from several starts (medians and quartiles, mean and covariance of
all rows, and `DRAWN` hashed draws of about `DRAW` rows); after `TRIAL` steps each group goes
on from the start with the least determinant, as long as its determinant falls.
Covariances count with their `FLOOR`, for which such steps never raise the determinant either. Every step is one aggregation over all rows of the slim statistics
table: the distance that bounds the core comes from a fixed histogram of
distances, so no group is ever collected, however large. Rows of groups with
fewer than `LEAST_GROUP` usable rows are measured by their language's estimate,
and by that of all rows where the language is small as well.

A row is rejected when its squared distance exceeds `CUTOFF`. Scatter below the
`FLOOR` of a scale is not told apart: most clean texts have no symbols and no
repeated lines at all, and a covariance without scatter would reject the first
text that has one.

Defined cases: null texts have no words and fail the base rules; null language
or source is a group of its own; rows that fail the base rules are not used in
estimates; repeated rows weigh as often as they occur; an empty table gives an
empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from langseg.llm.common import cut, in_arrow, map_texts, schema_of

P = 5
CORE = 0.75
#: Steps end when no determinant falls any more, or here.
STEPS = 30
#: Steps of every start; draws among the starts, and rows of each.
TRIAL, DRAWN, DRAW = 2, 3, 24
#: A core's covariance understates scatter: CORE / P(chi-square with 7 <= the CORE quantile of chi-square with 5).
CONSISTENCY = 1.412
#: Estimates of more groups than this are joined by shuffle, not broadcast (a row is about 300 bytes).
MOST_BROADCAST = 20_000
LEAST_GROUP = 50
#: Chi-square, five degrees of freedom: about one in ten million of normal rows.
CUTOFF = 42.0
#: Smallest standard deviation of each transformed statistic, in its own unit.
FLOOR = (0.35, 0.25, 0.35, 0.8, 0.8)
BASE = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long"
_SYMBOLS = str.maketrans({c: None for c in "#*$%&|<>"})


def statistics(text: str) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of one text."""
    words = text.encode("utf-8", "replace").split()  # of bytes, split() knows ASCII white space only
    n = len(words)
    joined = b"".join(words)
    word_chars = len(joined) - int(np.count_nonzero((np.frombuffer(joined, np.uint8) & 0xC0) == 0x80))  # all but continuation bytes
    seen: set[str] = set()
    dup = 0
    for line in text.split("\n"):
        if line in seen:
            dup += 1
        elif line.strip(" \t\n\r\x0b\x0c"):
            seen.add(line)
    ids: dict[bytes, int] = {}
    w = np.fromiter((ids.setdefault(x, len(ids)) for x in words), np.int64, n)
    repeat = 0
    if n > 3:
        _, pairs = np.unique(w[:-1] * len(ids) + w[1:], return_inverse=True)
        _, at, times = np.unique(pairs[:-1] * len(ids) + w[2:], return_inverse=True, return_counts=True)
        hit = np.zeros(n + 1, np.int64)
        twice = np.nonzero(times[at] > 1)[0]
        np.add.at(hit, twice, 1)
        np.add.at(hit, twice + 3, -1)
        repeat = int(np.count_nonzero(np.cumsum(hit)[:n]))
    return n, word_chars, len(text) - len(text.translate(_SYMBOLS)), dup, repeat


def measured(docs: DataFrame, keep: list[str], text: str = "text") -> DataFrame:
    """The kept columns, the base statistics and base_failed."""
    s = map_texts(docs, keep, text, BASE, lambda t: [statistics(t)])
    return s.withColumn("base_failed", F.expr("n_words < 50 OR 100 * n_repeat_words > 50 * n_words"))


def transformed() -> list[Column]:
    """The statistic vector: log length, mean word length, and three shares on a log scale that starts at 0."""
    words = F.greatest(F.col("n_words"), F.lit(1))
    share = lambda c: F.log2(1 + 100 * F.col(c) / words)
    return [F.log2(words.cast("double")), F.col("word_chars") / words, share("n_symbols"), share("n_dup_lines"), share("n_repeat_words")]


X = [f"x{i}" for i in range(P)]
PAIRS = [(i, j) for i in range(P) for j in range(i, P)]
_MODEL = ", ".join([*(f"m{i} double" for i in range(P)), *(f"v{i}{j} double" for i, j in PAIRS), "logdet double"])


def _distance() -> Column:
    d = [F.col(x) - F.col(f"m{i}") for i, x in enumerate(X)]
    return sum((d[i] * d[j] * F.col(f"v{i}{j}") * (1 if i == j else 2) for i, j in PAIRS), F.lit(0.0))


def _models(moments: DataFrame, keys: list[str]) -> DataFrame:
    """keys, mean, inverse covariance and log determinant of each row of moments (n, s_i, q_ij)."""
    names = [*keys, "n", *(f"s{i}" for i in range(P)), *(f"q{i}{j}" for i, j in PAIRS)]
    at = len(keys)

    def solve(batches):
        for b in batches:
            t = [b.column(k).to_numpy(zero_copy_only=False) for k in range(at, b.num_columns)]
            n, out = t[0], []
            for r in range(b.num_rows):
                mean = np.array([t[1 + i][r] for i in range(P)]) / n[r]
                cov = np.zeros((P, P))
                for k, (i, j) in enumerate(PAIRS):
                    cov[i, j] = cov[j, i] = t[1 + P + k][r] / n[r] - mean[i] * mean[j]
                cov = CONSISTENCY * cov + np.diag(np.square(FLOOR))
                inv = np.linalg.inv(cov)
                out.append([*mean, *(inv[i, j] for i, j in PAIRS), np.linalg.slogdet(cov)[1]])
            yield pa.RecordBatch.from_arrays([*(b.column(k) for k in range(at)), *(pa.array([float(x[k]) for x in out], pa.float64()) for k in range(P + len(PAIRS) + 1))], names=[*keys, *(x.split()[0] for x in _MODEL.split(", "))])

    return in_arrow(moments.select(*names), solve, schema_of(moments, keys, _MODEL))


def _moments(rows: DataFrame, *keys: str) -> DataFrame:
    return rows.groupBy(*keys).agg(F.count("*").alias("n"), *[F.sum(x).alias(f"s{i}") for i, x in enumerate(X)], *[F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"q{i}{j}") for i, j in PAIRS])


def _step(rows: DataFrame, model: DataFrame, key: str) -> DataFrame:
    """Concentration: for every (key, start) of model the estimate of the `CORE` share of its rows that lie nearest."""
    small = F.broadcast if model.count() <= MOST_BROADCAST else (lambda x: x)
    near = rows.join(small(model.withColumnRenamed(key, "__k")), F.col(key) == F.col("__k"))
    near = near.withColumn("bin", F.least(F.floor(64 * F.log2(1 + _distance())), F.lit(4096)).cast("int"))
    hist = near.groupBy(key, "start", "n", "bin").agg(F.count("*").alias("c"))
    # at most 4 097 bins of a group
    ranked = hist.groupBy(key, "start", "n").agg(F.array_sort(F.collect_list(F.struct("bin", "c"))).alias("b"))
    upto = F.aggregate("b", F.struct(F.lit(0).cast("bigint").alias("sum"), F.lit(0).alias("bin")), lambda a, x: F.when(a["sum"] >= CORE * F.col("n"), a).otherwise(F.struct((a["sum"] + x["c"]).alias("sum"), x["bin"].alias("bin"))), lambda a: a["bin"])
    bound = ranked.select(F.col(key).alias("__b"), F.col("start").alias("__s"), upto.alias("most"))
    core = near.join(small(bound), (F.col(key) == F.col("__b")) & (F.col("start") == F.col("__s"))).filter("bin <= most").select(key, "start", *X)
    sizes = model.select(F.col(key).alias("__k"), F.col("start").alias("__t"), "n")
    return _models(_moments(core, key, "start"), [key, "start"]).join(sizes, (F.col(key) == F.col("__k")) & (F.col("start") == F.col("__t"))).drop("__k", "__t")


def _starts(rows: DataFrame, key: str) -> DataFrame:
    """(key, start, n, estimate) of every start of every group."""
    mid = rows.groupBy(key).agg(F.count("*").alias("n"), *[F.percentile_approx(x, [0.25, 0.5, 0.75], 1000).alias(f"h{i}") for i, x in enumerate(X)])
    scale = lambda i: 1 / (F.pow((F.col(f"h{i}")[2] - F.col(f"h{i}")[0]) / 1.349, 2) + FLOOR[i] ** 2)
    medians = mid.select(key, F.lit(0).alias("start"), "n", *[F.col(f"h{i}")[1].alias(f"m{i}") for i in range(P)], *[(scale(i) if i == j else F.lit(0.0)).alias(f"v{i}{j}") for i, j in PAIRS], F.lit(None).cast("double").alias("logdet"))
    sizes = cut(medians.select(F.col(key).alias("__k"), "n"))
    # start 1 is all rows; the draws take each row with the same chance, by a hash of its statistics
    small = F.broadcast if sizes.count() <= MOST_BROADCAST else (lambda x: x)
    sized = rows.join(small(sizes), F.col(key) == F.col("__k"))
    chance = lambda d: F.pmod(F.xxhash64(F.lit(d), *X), F.lit(1 << 20)) < F.ceil(F.lit(float((1 << 20) * DRAW)) / F.col("n"))
    drawn = F.filter(F.array(F.lit(1), *[F.when(chance(d), d) for d in range(2, 2 + DRAWN)]), lambda x: x.isNotNull())
    some = _models(_moments(sized.select(key, F.explode(drawn).alias("start"), *X), key, "start"), [key, "start"]).join(sizes, F.col(key) == F.col("__k")).drop("__k")
    return medians.unionByName(some.select(*medians.columns))


def mcd(rows: DataFrame, key: str, steps: int = STEPS) -> DataFrame:
    """One estimate for each value of key over rows (key, x0..x4): n, mean, inverse covariance and the least log determinant found."""
    model = cut(_starts(rows, key))
    for _ in range(TRIAL):
        model = cut(_step(rows, model, key))
    least = F.min(F.struct("logdet", "start")).over(W.partitionBy(key))["start"]  # a handful of starts each
    model = cut(model.withColumn("__l", least).filter("start = __l").drop("__l"))
    done = None
    for _ in range(steps):
        was = model.select(F.col(key).alias("__w"), "logdet", *[F.col(c) for c in model.columns if c not in (key, "logdet")]).select("__w", F.struct(*[c for c in model.columns if c != key]).alias("was"))
        now = _step(rows, model, key).select(F.col(key).alias("__k"), F.struct(*[c for c in model.columns if c != key]).alias("now"))
        both = cut(was.join(now, F.col("__w") == F.col("__k")).select("__w", "was", "now", (F.col("now.logdet") < F.col("was.logdet") - 1e-9).alias("falls")))
        settled = both.filter("NOT falls").select(F.col("__w").alias(key), "was.*")
        done = settled if done is None else done.unionByName(settled)
        model = cut(both.filter("falls").select(F.col("__w").alias(key), "now.*"))
        if not model.take(1):
            break
    return done.unionByName(model).drop("start")


def judged(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", source: str = "source", cutoff: float = CUTOFF) -> DataFrame:
    """One row per row of docs: base statistics, base_failed, the squared distance and kept."""
    plain = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), F.to_json(F.struct(F.col(lang).cast("string").alias("l"), F.col(source).cast("string").alias("s"))).alias("g"), F.to_json(F.struct(F.col(lang).cast("string").alias("l"))).alias("l"))
    stats = measured(plain, ["doc_id", "g", "l"])
    stats = cut(stats.select("*", *[x.alias(n) for n, x in zip(X, transformed())], F.lit("*").alias("a")))
    used = stats.filter("NOT base_failed")
    keys = F.array(*[F.concat(F.lit(f"{rank}:"), k) for rank, k in enumerate("gla")])
    models = mcd(used.select(F.explode(keys).alias("key"), *X), "key").filter(F.col("key").startswith("2:") | (F.col("n") >= LEAST_GROUP))
    # which estimate each group uses: a row per group, not per text
    groups = stats.select("g", "l", "a").distinct()
    best = groups.select("g", F.explode(keys).alias("key")).join(models, "key").groupBy("g").agg(F.min_by(F.struct(*[c for c in models.columns if c != "key"]), "key").alias("m")).select(F.col("g").alias("__g"), "m.*")
    best = cut(best)
    d = stats.join(F.broadcast(best) if best.count() <= MOST_BROADCAST else best, F.col("g") == F.col("__g"), "left")
    d2 = F.round(_distance(), 6)
    return d.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & (F.coalesce(d2, F.lit(0.0)) <= cutoff)).alias("kept"), d2.alias("distance"))
