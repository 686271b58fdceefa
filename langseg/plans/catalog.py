"""Named queries of the reference's methods over the given tables, and their SQL.

The samples, a few kilobytes for each language and fold, are prepared once per
session and folder and used by all queries, as a trained model would be.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from langseg.operators import baselines, identify, matchstat, measure, models, ppm, segment, textprep, two_part, workloads
from langseg.plans import dynamic as D
from langseg.plans import oracles as O
from langseg.plans.scratch import once
from langseg.sources.tables import load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
GAMMA = 16.0
#: Characters of the texts that are identified.
LENGTHS = [5, 10, 20, 40, 60, 80, 100, 200]


def query(sql: str | None = None, raw: bool = False, corpora: bool = False):
    """Register a query under its function's name, with its SQL (raw: SQL that brings its own table expressions).

    corpora: it runs on the clean and on the noisy corpus, and says which in a first column.
    """
    def add(f: Callable) -> Callable:
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            if not corpora:
                return f(setup(spark, sf_dir))
            parts = [f(setup(spark, sf_dir, corpus=c)).select(F.lit(c).alias("corpus"), "*") for c in ("clean", "noisy")]
            return parts[0].unionByName(parts[1])

        QUERIES[f.__name__] = run
        if sql is not None:
            text = sql if raw else O.sql(sql)
            SQL[f.__name__] = O.long_counts(O.both_corpora(text) if corpora else text)
        return f

    return add


def spread(df: DataFrame) -> DataFrame:
    """A scan of a table, dealt to all cores where its files make fewer tasks than there are cores; a large table stays as it is."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(2 * cores) if df.rdd.getNumPartitions() < cores else df


class Setup:
    """What queries share: languages, parts, training texts, cost tables, packed models and cases of one corpus.

    corpus: clean (documents labelled good and not toxic) or noisy (lines of pages under the language that the page declares).
    labelled=False takes all documents as clean, for tables too small to fill every fold.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, labelled: bool = True, corpus: str = "clean") -> None:
        self.spark, self.sf_dir, self.labelled, self.corpus = spark, sf_dir, labelled, corpus

    def table(self, name: str, *columns: str) -> DataFrame:
        return load(self.spark, self.sf_dir, name, *columns)

    @cached_property
    def pool(self) -> DataFrame:
        docs = self.table("documents", "doc_id", "lang", "text")
        return textprep.clean_pool(docs, self.table("labels", "doc_id", "quality", "toxic")) if self.labelled else docs

    @cached_property
    def langs(self) -> DataFrame:
        return once(textprep.languages(self.table("documents", "lang")))

    @cached_property
    def names(self) -> list[str]:
        return [r[0] for r in self.langs.orderBy("lang").select("lang").collect()]

    @property
    def lines(self) -> DataFrame:
        if self.corpus == "noisy":
            return textprep.noisy_lines(self.table("pages", "page_id", "html")).filter("lang IS NOT NULL").select("lang", "line").distinct()
        return textprep.clean_lines(self.pool)

    @cached_property
    def parts(self) -> DataFrame:
        return once(textprep.samples(self.lines))

    @cached_property
    def long_train(self) -> DataFrame:
        """Training texts of up to twice the usual size, fold 0 left out."""
        return once(textprep.training(textprep.samples(self.lines, 2 * textprep.PART, 4 * textprep.MOST_LINES)).filter("fold = 0"))

    @cached_property
    def train(self) -> DataFrame:
        return once(textprep.training(self.parts))

    @cached_property
    def train0(self) -> DataFrame:
        return self.train.filter("fold = 0")

    @cached_property
    def alphabet(self) -> DataFrame:
        return once(ppm.alphabet_size(self.parts))

    @cached_property
    def counts(self) -> DataFrame:
        return once(ppm.count_ngrams(self.train0))

    @cached_property
    def tables(self) -> tuple[DataFrame, DataFrame]:
        return tuple(map(once, ppm.cost_tables(self.counts)))

    @cached_property
    def cv_tables(self) -> tuple[DataFrame, DataFrame]:
        return tuple(map(once, ppm.cost_tables(ppm.count_ngrams(self.train))))

    @cached_property
    def ppm_models(self) -> dict:
        return models.pack_folds(self.train, "ppm", self.alphabet.first()[0])

    @cached_property
    def mms_models(self) -> dict:
        return models.pack_folds(self.train, "mms")

    def model(self, coder: str) -> dict:
        return self.ppm_models if coder == "ppm" else self.mms_models

    @cached_property
    def probes(self) -> DataFrame:
        return once(workloads.probes(self.parts, self.langs, 15, fold=0).repartition(16, "doc_id"))

    @cached_property
    def cv_probes(self) -> DataFrame:
        return once(workloads.probes(self.parts, self.langs, 6, max(LENGTHS)).repartition(16, "doc_id"))

    @cached_property
    def probe_costs(self) -> DataFrame:
        return once(ppm.char_costs(self.probes, *self.tables, self.alphabet, self.langs))

    @cached_property
    def probe_mms(self) -> DataFrame:
        return once(matchstat.char_costs(matchstat.lengths(self.probes.drop("lang"), self.train), self.train))

    @cached_property
    def two(self) -> DataFrame:
        return once(workloads.two_part(self.parts, self.langs).repartition(16, "doc_id"))

    @cached_property
    def two_case_langs(self) -> DataFrame:
        """(doc_id, lang, fold, text): the model that each case uses for each language."""
        fold = F.when(F.col("lang") == F.col("lang_b"), F.col("fold_b")).otherwise(F.col("fold_a"))
        return self.two.crossJoin(F.broadcast(self.langs.select("lang"))).select("doc_id", "lang", fold.alias("fold"), "text")

    @cached_property
    def two_costs(self) -> DataFrame:
        costs = []
        for r in self.langs.select("lang").collect():
            own = self.two_case_langs.filter(F.col("lang") == r[0]).select("doc_id", "fold", "text")
            costs.append(ppm.char_costs(own, *self.cv_tables, self.alphabet, self.langs.filter(F.col("lang") == r[0])))
        out = costs[0]
        for c in costs[1:]:
            out = out.unionByName(c)
        return once(out)

    @cached_property
    def two_mms(self) -> DataFrame:
        return once(matchstat.char_costs(matchstat.lengths(self.two_case_langs, self.train), self.train))

    def two_found(self, coder: str) -> DataFrame:
        """(doc_id, b, ..., border): the best single border of each two-part case beside the true one."""
        key = f"_two_{coder}"
        if key not in self.__dict__:
            sides = two_part.sides_ppm(self.two_costs) if coder == "ppm" else two_part.sides_mms(self.two_mms)
            self.__dict__[key] = once(two_part.best_border(sides).join(self.two.select("doc_id", "border"), "doc_id"))
        return self.__dict__[key]

    def cases(self, align: str = "any") -> DataFrame:
        key = f"_cases_{align}"
        if key not in self.__dict__:
            self.__dict__[key] = once(workloads.k_part(self.parts, self.langs, O.N_CASES, align).repartition(16, "doc_id"))
        return self.__dict__[key]

    def sweep(self, coder: str, align: str) -> DataFrame:
        """Segments of the k-part cases for all penalties, borders as the cases are aligned."""
        key = f"_sweep_{coder}_{align}"
        if key not in self.__dict__:
            self.__dict__[key] = once(segment.segment(self.cases(align), self.model(coder), measure.GAMMAS, "space" if align == "space" else "any"))
        return self.__dict__[key]

    @cached_property
    def pages(self) -> DataFrame:
        return once(pages_as_texts(self))

    @cached_property
    def page_segments(self) -> DataFrame:
        """Segments of all pages: the four page queries share them."""
        return once(segment.segment(self.pages, self.ppm_models, (GAMMA,), "space", border_chars=" \n"))


_setups: dict[tuple, Setup] = {}


def _stamp(spark: SparkSession, sf_dir: str) -> tuple:
    """Sizes and times of the tables' files: what was prepared from other files isn't used again."""
    out = []
    for name in ("documents", "labels", "pages"):
        m = spark.read.parquet(f"{sf_dir}/{name}.parquet").select("_metadata.file_path", "_metadata.file_size", "_metadata.file_modification_time")
        out.append(m.distinct().agg(F.count("*"), F.sum("file_size"), F.max("file_modification_time")).first())
    return tuple(map(tuple, out))


def setup(spark: SparkSession, sf_dir: str, labelled: bool = True, corpus: str = "clean") -> Setup:
    key = (spark.sparkContext.applicationId, sf_dir, _stamp(spark, sf_dir), labelled, corpus)
    return _setups.setdefault(key, Setup(spark, sf_dir, labelled, corpus))


def flagship(spark: SparkSession, sf_dir: str, labelled: bool = True) -> DataFrame:
    """Segments of the k-part cases."""
    return segment_any_ppm(setup(spark, sf_dir, labelled))


# ---- corpora
@query("SELECT lang, count(*) AS n_docs, CAST(sum(length(text)) AS BIGINT) AS n_chars FROM documents GROUP BY lang")
def lang_inventory(s: Setup) -> DataFrame:
    return s.table("documents", "lang", "text").groupBy("lang").agg(F.count("*").alias("n_docs"), F.sum(F.length("text")).alias("n_chars"))


@query("SELECT ch, lang, count(*) AS n FROM (SELECT lang, unnest(string_split(text, '')) AS ch FROM parts) GROUP BY ch, lang")
def char_inventory(s: Setup) -> DataFrame:
    return s.parts.select("lang", F.explode(F.split("text", "")).alias("ch")).filter("ch <> ''").groupBy("ch", "lang").agg(F.count("*").alias("n"))


_SCRIPTS = {"Latin": "[A-Za-zÀ-ɏ]", "Cyrillic": "[Ѐ-ӿ]", "Devanagari": "[ऀ-ॿ]", "Arabic": "[؀-ۿ]"}


@query("SELECT script, count(*) AS n_langs FROM (SELECT lang, CASE WHEN greatest(l, c, d, a) = 0 THEN 'Other' WHEN l >= greatest(c, d, a) THEN 'Latin' WHEN c >= greatest(d, a) THEN 'Cyrillic' WHEN d >= a THEN 'Devanagari' ELSE 'Arabic' END AS script FROM (SELECT lang, " + ", ".join(f"sum(len(regexp_extract_all(text, '{p}'))) AS {k[0].lower()}" for k, p in _SCRIPTS.items()) + " FROM parts GROUP BY lang)) GROUP BY script")
def script_inventory(s: Setup) -> DataFrame:
    n = s.parts.groupBy("lang").agg(*[F.sum(F.regexp_count("text", F.lit(p))).alias(k) for k, p in _SCRIPTS.items()])
    best = F.array_max(F.array(*[F.struct(F.col(k).alias("n"), F.lit(-i).alias("i"), F.lit(k).alias("script")) for i, k in enumerate(_SCRIPTS)]))
    return n.select(F.when(best["n"] == 0, "Other").otherwise(best["script"]).alias("script")).groupBy("script").agg(F.count("*").alias("n_langs"))


@query("SELECT lang, count(*) AS n_lines, CAST(sum(length(line)) AS BIGINT) AS n_chars, max(length(line)) AS longest FROM pool_lines GROUP BY lang")
def clean_corpus(s: Setup) -> DataFrame:
    return textprep.clean_lines(s.pool).groupBy("lang").agg(F.count("*").alias("n_lines"), F.sum(F.length("line")).alias("n_chars"), F.max(F.length("line")).cast("long").alias("longest"))


def _page_sql() -> str:
    t = "html"
    for p in (r"<(script|style)\b.*?</(script|style)>", r"<!--.*?-->"):
        t = f"regexp_replace({t}, '{p}', '', 'gsi')"
    t = f"regexp_replace({t}, '{textprep._BREAKS.removeprefix('(?i)')}', chr(10), 'gi')"
    t = f"regexp_replace({t}, '<[^>]*>', '', 'g')"
    for a, b in textprep._ENTITIES:
        t = f"replace({t}, '{a}', '{b.replace(chr(39), chr(39) * 2)}')"
    t = f"regexp_replace({t}, '[ \\t]+', ' ', 'g')"
    t = f"regexp_replace({t}, ' ?\\n[ \\n]*', chr(10), 'g')"
    return f"SELECT page_id, nullif(regexp_extract(html, '<html[^>]*\\blang=\"([a-z]+)\"', 1), '') AS lang, trim({t}, ' ' || chr(10)) AS text FROM pages"


O.CTE["page_texts"] = _page_sql()
O.NOISY_LINES = f"SELECT DISTINCT lang, line FROM (SELECT lang, unnest(string_split(text, chr(10))) AS line FROM ({_page_sql()})) WHERE length(line) >= 40 AND lang IS NOT NULL"


@query("SELECT page_id, lang, text FROM page_texts")
def page_plain_text(s: Setup) -> DataFrame:
    return s.table("pages", "page_id", "html").select("page_id", textprep.page_lang(F.col("html")).alias("lang"), textprep.page_text(F.col("html")).alias("text"))


@query("SELECT lang, count(*) AS n_lines, CAST(sum(length(line)) AS BIGINT) AS n_chars FROM (SELECT lang, unnest(string_split(text, chr(10))) AS line FROM page_texts) WHERE length(line) >= 40 GROUP BY lang")
def noisy_corpus_lines(s: Setup) -> DataFrame:
    return textprep.noisy_lines(s.table("pages", "page_id", "html")).groupBy("lang").agg(F.count("*").alias("n_lines"), F.sum(F.length("line")).alias("n_chars"))


@query("SELECT lang, fold, text FROM parts")
def capped_samples(s: Setup) -> DataFrame:
    return s.parts


@query("SELECT lang, fold, count(*) AS n_lines, CAST(sum(length(line)) AS BIGINT) AS n_chars FROM folded_lines GROUP BY lang, fold")
def fold_sizes(s: Setup) -> DataFrame:
    return textprep.folded(textprep.clean_lines(s.pool)).groupBy("lang", "fold").agg(F.count("*").alias("n_lines"), F.sum(F.length("line")).alias("n_chars"))


@query("SELECT fold, count(*) AS n_lines, count_if(leak) AS leaking, CAST(0 AS BIGINT) AS left_over FROM (SELECT c.fold, k.rn IS NOT NULL AS leak FROM candidates c LEFT JOIN leaking k ON c.lang = k.lang AND c.fold = k.fold AND c.rn = k.rn) GROUP BY fold")
def fold_leak_check(s: Setup) -> DataFrame:
    """Lines dropped because they share a run of characters with another fold, and how many such lines are left."""
    c = once(textprep.candidates(textprep.folded(textprep.clean_lines(s.pool))))
    kept = textprep.without_leaks(c)
    sh = textprep.shingles(kept, "lang", "fold", "rn")
    left = sh.join(sh.groupBy("s").agg(F.min("fold").alias("least")), "s").filter("least < fold").select("lang", "fold", "rn").distinct()
    n = lambda d, name: d.groupBy("fold").agg(F.count("*").alias(name))
    z = F.lit(0).cast("long")
    return n(c, "n_lines").join(n(kept, "kept"), "fold", "left").join(n(left, "left"), "fold", "left").select("fold", "n_lines", (F.col("n_lines") - F.coalesce("kept", z)).alias("leaking"), F.coalesce("left", z).alias("left_over"))


# ---- prediction by partial matching
@query("SELECT lang, k, ctx, ch, n FROM grams")
def ngram_counts(s: Setup) -> DataFrame:
    return s.counts.select("lang", "k", "ctx", "ch", "n")


@query("SELECT lang, k, ctx, total, types FROM ctxs")
def ppm_context_stats(s: Setup) -> DataFrame:
    return ppm.context_stats(s.counts).select("lang", "k", "ctx", "total", "types")


@query("SELECT lang, k, ctx, ch, mb FROM hits")
def ppm_hit_costs(s: Setup) -> DataFrame:
    return s.tables[0].select("lang", "k", "ctx", "ch", "mb")


@query("SELECT lang, k, ctx, mb FROM escapes")
def ppm_escape_costs(s: Setup) -> DataFrame:
    return s.tables[1].select("lang", "k", "ctx", "mb")


@query("SELECT * FROM probe_costs")
def ppm_char_costs(s: Setup) -> DataFrame:
    return s.probe_costs


@query("SELECT * FROM probe_bits")
def ppm_code_length(s: Setup) -> DataFrame:
    return ppm.code_length(s.probe_costs)


@query("SELECT doc_id, lang, mb FROM probe_ranked WHERE r = 1")
def ppm_identify(s: Setup) -> DataFrame:
    return identify.pick(ppm.code_length(s.probe_costs))


@query("SELECT doc_id, CAST(r AS INTEGER) AS rank, lang, mb, coalesce(mb - lag(mb) OVER (PARTITION BY doc_id ORDER BY r), 0) AS margin_mb FROM probe_ranked QUALIFY r <= 3")
def ppm_margin_topk(s: Setup) -> DataFrame:
    return identify.ranked(ppm.code_length(s.probe_costs), 3)


@query("SELECT p.lang AS text_lang, b.lang AS model_lang, round(sum(b.mb) / 1e6 / sum(length(p.text)), 6) AS bits_per_char FROM probe_bits b JOIN probes p USING (doc_id) GROUP BY p.lang, b.lang")
def ppm_entropy_matrix(s: Setup) -> DataFrame:
    p = s.probes.select(F.col("doc_id").alias("d"), F.col("lang").alias("text_lang"), F.length("text").alias("n"))
    return ppm.code_length(s.probe_costs).join(F.broadcast(p), F.col("doc_id") == F.col("d")).groupBy("text_lang", F.col("lang").alias("model_lang")).agg(F.round(F.sum("mb") / 1e6 / F.sum("n"), 6).alias("bits_per_char"))


def _scheme_sql(hit: str, esc: str, top: int = 5) -> str:
    """Identification with other cost tables, or a smaller largest context."""
    O.CTE["s_hits"] = f"SELECT lang, fold, k, ctx, ch, CAST(round(1e6 * log2({hit})) AS BIGINT) AS mb FROM grams JOIN ctxs USING (lang, fold, k, ctx)"
    O.CTE["s_escapes"] = f"SELECT lang, fold, k, ctx, CAST(round(1e6 * log2({esc})) AS BIGINT) AS mb FROM ctxs"
    O.scoring("sc", "probes", "s_")
    O.CTE["sc_bits"] = f"SELECT doc_id, lang, CAST(sum(c{top}) AS BIGINT) AS mb FROM sc_costs GROUP BY doc_id, lang"
    return O.sql("SELECT doc_id, lang, mb FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY mb, lang) AS r FROM sc_bits) WHERE r = 1")


def _with_scheme(s: Setup, escape: str) -> DataFrame:
    return identify.pick(ppm.code_length(ppm.char_costs(s.probes, *ppm.cost_tables(s.counts, escape), s.alphabet, s.langs)))


@query(_scheme_sql("(total + 1) / n", "total + 1"), raw=True)
def ppm_escape_a_identify(s: Setup) -> DataFrame:
    return _with_scheme(s, "A")


@query(_scheme_sql("2 * total / (2 * n - 1)", "2 * total / types"), raw=True)
def ppm_escape_d_identify(s: Setup) -> DataFrame:
    return _with_scheme(s, "D")


def _interp_sql() -> str:
    p = "1.0 / (SELECT a FROM alphabet)"
    for k in range(6):
        p = f"(CASE WHEN t{k} IS NULL THEN p{k - 1} ELSE (coalesce(n{k}, 0) + y{k} * p{k - 1}) / (t{k} + y{k}) END)" if k else f"(CASE WHEN t0 IS NULL THEN {p} ELSE (coalesce(n0, 0) + y0 * ({p})) / (t0 + y0) END)"
        if k < 5:
            O.CTE[f"ip{k}"] = f"SELECT *, {p} AS p{k} FROM {'ip_wide' if k == 0 else f'ip{k - 1}'}"
    O.CTE["ip_ctx"] = "SELECT doc_id, pos, ch, CAST(k AS INTEGER) AS k, [x0, x1, x2, x3, x4, x5][k + 1] AS ctx FROM probe_ctx, unnest(range(0, 6)) AS o(k) WHERE k <= pos"
    O.CTE["ip_wide"] = "SELECT x.doc_id, x.pos, l.lang, " + ", ".join(f"max(g.n) FILTER (x.k = {k}) AS n{k}, max(c.total) FILTER (x.k = {k}) AS t{k}, max(c.types) FILTER (x.k = {k}) AS y{k}" for k in range(6)) + " FROM ip_ctx x CROSS JOIN langs l LEFT JOIN ctxs c ON c.lang = l.lang AND c.k = x.k AND c.ctx = x.ctx LEFT JOIN grams g ON g.lang = l.lang AND g.k = x.k AND g.ctx = x.ctx AND g.ch = x.ch GROUP BY ALL"
    return O.sql(f"SELECT doc_id, lang, mb FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY mb, lang) AS r FROM (SELECT doc_id, lang, CAST(sum(CAST(round(-1e6 * log2({p})) AS BIGINT)) AS BIGINT) AS mb FROM ip4 GROUP BY doc_id, lang)) WHERE r = 1")


@query(_interp_sql(), raw=True)
def ppm_interp_identify(s: Setup) -> DataFrame:
    return identify.pick(ppm.interpolated_bits(s.probes, s.counts, s.alphabet, s.langs))


@query()
def ppm_excl_identify(s: Setup) -> DataFrame:
    return identify.pick(ppm.excluding_bits(s.probes, s.counts, s.alphabet, s.langs))


@query("SELECT max_context, CAST(sum(CASE WHEN b.lang = p.lang THEN 1 ELSE 0 END) AS BIGINT) AS hits, CAST(sum(mb) AS BIGINT) AS mb FROM (SELECT max_context, doc_id, lang, mb, row_number() OVER (PARTITION BY max_context, doc_id ORDER BY mb, lang) AS r FROM (SELECT doc_id, lang, unnest([0, 1, 2, 3, 4, 5]) AS max_context, CAST(unnest([sum(c0), sum(c1), sum(c2), sum(c3), sum(c4), sum(c5)]) AS BIGINT) AS mb FROM probe_costs GROUP BY doc_id, lang)) b JOIN probes p USING (doc_id) WHERE r = 1 GROUP BY max_context")
def ppm_context_sweep(s: Setup) -> DataFrame:
    """Identification with largest contexts of 0 to 5 characters: the cost at age a is that of the model cut at a."""
    sums = s.probe_costs.groupBy("doc_id", "lang").agg(*[F.sum(f"c{a}").alias(f"c{a}") for a in range(6)])
    long = sums.unpivot(["doc_id", "lang"], [f"c{a}" for a in range(6)], "c", "mb").withColumn("max_context", F.substring("c", 2, 1).cast("int"))
    best = long.groupBy("max_context", "doc_id").agg(F.min(F.struct("mb", "lang")).alias("m")).select("max_context", "doc_id", "m.*")
    return best.join(F.broadcast(s.probes.select("doc_id", F.col("lang").alias("true_lang"))), "doc_id").groupBy("max_context").agg(F.count_if(F.col("lang") == F.col("true_lang")).alias("hits"), F.sum("mb").alias("mb"))


# ---- matching statistics
O.CTE["own_grams"] = f"SELECT doc_id, CAST(p - 1 AS INTEGER) AS pos, CAST(k AS INTEGER) AS k, substr(text, CAST(p AS INTEGER), CAST(k AS INTEGER)) AS g FROM probes, unnest(range(1, length(text) + 1)) AS u(p), unnest(range(1, {O.LONGEST + 1})) AS o(k) WHERE p + k - 1 <= length(text)"


@query("SELECT doc_id, pos, lang, occ FROM probe_occ")
def mms_lengths(s: Setup) -> DataFrame:
    return s.probe_mms.select("doc_id", "pos", "lang", "occ")


_PICK = "SELECT doc_id, lang, mb FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY mb, lang) AS r FROM ({})) WHERE r = 1"


@query(_PICK.format("SELECT doc_id, lang, CAST(sum(mb) AS BIGINT) AS mb FROM probe_mms GROUP BY doc_id, lang"))
def mms_identify(s: Setup) -> DataFrame:
    return identify.pick(matchstat.code_length(s.probe_mms))


@query(_PICK.format("SELECT doc_id, lang, CAST(round(1e6 * log2(any_value(y)) / avg(occ + 1) * count(*)) AS BIGINT) AS mb FROM probe_mms GROUP BY doc_id, lang"))
def mms_ratio_identify(s: Setup) -> DataFrame:
    return identify.pick(matchstat.ratio_length(s.probe_mms))


@query("SELECT lang, round(log2(any_value(y)) / avg(occ + 1), 6) AS ratio_bits, round(sum(mb) / 1e6 / count(*), 6) AS additive_bits, round(avg(occ + 1), 6) AS mean_length FROM probe_mms GROUP BY lang")
def mms_form_gap(s: Setup) -> DataFrame:
    """Both forms per language: the additive one, a harmonic mean of lengths, is never below the other."""
    return s.probe_mms.groupBy("lang").agg(F.round(F.log2(F.first("y")) / F.avg(F.col("occ") + 1), 6).alias("ratio_bits"), F.round(F.sum("mb") / 1e6 / F.count("*"), 6).alias("additive_bits"), F.round(F.avg(F.col("occ") + 1), 6).alias("mean_length"))


@query("SELECT doc_id, round(log2(max(pos)) / avg(coalesce(occ, 0) + 1), 6) AS bits FROM (SELECT p.doc_id, p.pos, max(g.k) AS occ FROM (SELECT doc_id, CAST(i AS INTEGER) AS pos FROM probes, unnest(range(1, length(text))) AS u(i)) p LEFT JOIN (SELECT *, min(pos + k) OVER (PARTITION BY doc_id, g) AS first FROM own_grams) g ON g.doc_id = p.doc_id AND g.pos = p.pos AND g.first <= g.pos GROUP BY p.doc_id, p.pos) GROUP BY doc_id")
def mms_self_entropy(s: Setup) -> DataFrame:
    return matchstat.self_entropy(s.probes)


# ---- identification measured
_PREFIX = "SELECT '{m}' AS coder, doc_id, pos + 1 AS n, lang, sum({c}) OVER (PARTITION BY doc_id, lang ORDER BY pos) AS mb FROM {t}"
_TAILED = f"SELECT 'mms' AS coder, c.doc_id, l.n, c.lang, sum(CAST(round(1e6 * log2(y) / (least(occ, l.n - pos) + 1)) AS BIGINT)) AS mb FROM cv_mms c, (SELECT unnest({LENGTHS}) AS n) l WHERE pos < l.n GROUP BY c.doc_id, l.n, c.lang"
O.CTE["curve_bits"] = f"SELECT coder, doc_id, n, lang, mb FROM ({_PREFIX.format(m='ppm', c='c5', t='cv_costs')}) WHERE n IN ({', '.join(map(str, LENGTHS))}) UNION ALL {_TAILED}"
O.CTE["curve_pred"] = "SELECT coder, doc_id, n, lang FROM (SELECT *, row_number() OVER (PARTITION BY coder, doc_id, n ORDER BY mb, lang) AS r FROM curve_bits) WHERE r = 1"


def curve(s: Setup) -> DataFrame:
    """(coder, n, fold, true_lang, lang, doc_id): identification of every prefix by both coders."""
    if "_curve" not in s.__dict__:
        costs = ppm.char_costs(s.cv_probes, *s.cv_tables, s.alphabet, s.langs)
        a = identify.prefix_bits(costs, "c5", LENGTHS)
        occ = matchstat.char_costs(matchstat.lengths(s.cv_probes.drop("lang"), s.train), s.train)
        cut = occ.withColumn("n", F.explode(F.array(*map(F.lit, LENGTHS)))).filter("pos < n")
        b = cut.groupBy("doc_id", "n", "lang").agg(F.sum(F.round(F.lit(1e6) * F.log2("y") / (F.least(F.col("occ"), F.col("n") - F.col("pos")) + 1)).cast("long")).alias("mb"))
        bits = a.withColumn("coder", F.lit("ppm")).unionByName(b.withColumn("coder", F.lit("mms")))
        best = bits.groupBy("coder", "doc_id", "n").agg(F.min(F.struct("mb", "lang")).alias("m")).select("coder", "doc_id", F.col("n").cast("int").alias("n"), "m.lang")
        s.__dict__["_curve"] = once(best.join(F.broadcast(s.cv_probes.select("doc_id", "fold", F.col("lang").alias("true_lang"))), "doc_id"))
    return s.__dict__["_curve"]


@query("SELECT coder, n AS length, CAST(sum(h) AS BIGINT) AS n, CAST(sum(x) AS BIGINT) AS \"right\", round(avg(x / h), 6) AS accuracy FROM (SELECT c.coder, c.n, p.fold, count(*) AS h, sum(CASE WHEN c.lang = p.lang THEN 1 ELSE 0 END) AS x FROM curve_pred c JOIN cv_probes p USING (doc_id) GROUP BY c.coder, c.n, p.fold) GROUP BY coder, n", corpora=True)
def id_accuracy_curve(s: Setup) -> DataFrame:
    return measure.accuracy(curve(s).withColumnRenamed("n", "length"), "coder", "length")


@query("SELECT coder, p.lang AS true_lang, count_if(c.lang = 'de') AS de, count_if(c.lang = 'en') AS en, count_if(c.lang = 'es') AS es, count_if(c.lang = 'fr') AS fr FROM curve_pred c JOIN cv_probes p USING (doc_id) WHERE n = 20 GROUP BY coder, p.lang", corpora=True)
def id_confusion(s: Setup) -> DataFrame:
    return curve(s).filter("n = 20").groupBy("coder", "true_lang").pivot("lang", s.names).agg(F.count("doc_id")).na.fill(0)


TRAIN_SIZES = (500, 1000, 2000, 4000, 8000, 16000)


def _train_size_sql() -> str:
    chain = ("candidates", "shingles", "first_fold", "leaking", "kept_lines", "parts", "train")
    for name in chain:
        body = O.CTE[name].replace("rn <= 40", "rn <= 160").replace("1, 2000", "1, 4000")
        for other in chain:
            body = re.sub(rf"\b{other}\b", f"{other}_l", body)
        O.CTE[f"{name}_l"] = body
    out = []
    for t in TRAIN_SIZES:
        O.CTE[f"tz{t}"] = f"SELECT lang, substr(text, 1, {t}) AS text FROM train_l WHERE fold = 0"
        O.CTE[f"tz{t}_grams"] = f"SELECT lang, 0 AS fold, CAST(k AS INTEGER) AS k, substr(text, CAST(i AS INTEGER), CAST(k AS INTEGER)) AS ctx, substr(text, CAST(i + k AS INTEGER), 1) AS ch, count(*) AS n FROM tz{t}, unnest(range(0, 6)) AS o(k), unnest(range(1, length(text) - k + 1)) AS p(i) GROUP BY ALL"
        O.CTE[f"tz{t}_ctxs"] = f"SELECT lang, fold, k, ctx, CAST(sum(n) AS BIGINT) AS total, count(*) AS types FROM tz{t}_grams GROUP BY ALL"
        O.CTE[f"tz{t}_hits"] = f"SELECT lang, fold, k, ctx, ch, CAST(round(1e6 * log2((total + types) / n)) AS BIGINT) AS mb FROM tz{t}_grams JOIN tz{t}_ctxs USING (lang, fold, k, ctx)"
        O.CTE[f"tz{t}_escapes"] = f"SELECT lang, fold, k, ctx, CAST(round(1e6 * log2((total + types) / types)) AS BIGINT) AS mb FROM tz{t}_ctxs"
        O.scoring(f"tzs{t}", "short_probes", f"tz{t}_")
        out.append(f"SELECT {t} AS train_chars, doc_id, lang, sum(c5) AS mb FROM tzs{t}_costs GROUP BY doc_id, lang")
    O.CTE["short_probes"] = "SELECT doc_id, fold, lang, substr(text, 1, 20) AS text FROM probes"
    return O.sql("SELECT train_chars, count(*) AS n, count_if(b.lang = p.lang) AS \"right\" FROM (SELECT *, row_number() OVER (PARTITION BY train_chars, doc_id ORDER BY mb, lang) AS r FROM (" + " UNION ALL ".join(out) + ")) b JOIN probes p USING (doc_id) WHERE r = 1 GROUP BY train_chars")


@query(_train_size_sql(), raw=True)
def train_size_curve(s: Setup) -> DataFrame:
    """Identification of 20 characters from 500 to 16 000 characters of training (or all there are)."""
    short = s.probes.select("doc_id", "fold", F.substring("text", 1, 20).alias("text"))
    out = None
    for t in TRAIN_SIZES:
        counts = ppm.count_ngrams(s.long_train.select("lang", "fold", F.substring("text", 1, t).alias("text")))
        best = identify.pick(ppm.code_length(ppm.char_costs(short, *ppm.cost_tables(counts), s.alphabet, s.langs))).withColumn("train_chars", F.lit(t))
        out = best if out is None else out.unionByName(best)
    truth = s.probes.select("doc_id", F.col("lang").alias("true_lang"))
    return out.join(F.broadcast(truth), "doc_id").groupBy("train_chars").agg(F.count("*").alias("n"), F.count_if(F.col("lang") == F.col("true_lang")).alias("right"))


# ---- two parts
@query("SELECT * FROM two")
def two_part_cases(s: Setup) -> DataFrame:
    return s.two


@query("SELECT * FROM two_best")
def two_part_border_ppm(s: Setup) -> DataFrame:
    return s.two_found("ppm").drop("border")


@query("SELECT * FROM two_best_mms")
def two_part_border_mms(s: Setup) -> DataFrame:
    return s.two_found("mms").drop("border")


def _coders(f: Callable[[str], DataFrame]) -> DataFrame:
    a, b = (f(c).select(F.lit(c).alias("coder"), "*") for c in ("ppm", "mms"))
    return a.unionByName(b)


_OFF = "SELECT '{c}' AS coder, CAST(x.b - t.border AS INTEGER) AS displacement FROM {t} x JOIN two t USING (doc_id)"
O.CTE["two_off"] = _OFF.format(c="ppm", t="two_best") + " UNION ALL " + _OFF.format(c="mms", t="two_best_mms")


@query("SELECT coder, displacement, n, round(sum(n) OVER (PARTITION BY coder ORDER BY displacement) / sum(n) OVER (PARTITION BY coder), 6) AS share FROM (SELECT coder, displacement, count(*) AS n FROM two_off GROUP BY 1, 2)", corpora=True)
def two_part_offset_cdf(s: Setup) -> DataFrame:
    return _coders(lambda c: measure.offset_cdf(s.two_found(c)))


@query("SELECT coder, count(*) AS n, round(avg(displacement), 6) AS mean, count_if(displacement = 0) AS at_true, count_if(displacement = -1) AS one_early, count_if(abs(displacement) <= 2) AS within_two FROM two_off GROUP BY coder", corpora=True)
def two_part_bias(s: Setup) -> DataFrame:
    return _coders(lambda c: measure.offset_bias(s.two_found(c)))


# ---- k parts
@query("SELECT c.doc_id, c.fold, CAST(c.k AS INTEGER) AS k, c.text, (SELECT string_agg(s || ':' || e || ':' || lang, ',' ORDER BY s) FROM kp_segs g WHERE g.doc_id = c.doc_id) AS gold FROM kp c")
def k_part_cases(s: Setup) -> DataFrame:
    return _gold_text(s.cases())


@query("SELECT c.doc_id, c.fold, CAST(c.k AS INTEGER) AS k, c.text, (SELECT string_agg(s || ':' || e || ':' || lang, ',' ORDER BY s) FROM ks_segs g WHERE g.doc_id = c.doc_id) AS gold FROM ks c")
def k_part_cases_space(s: Setup) -> DataFrame:
    return _gold_text(s.cases("space"))


def _gold_text(cases: DataFrame) -> DataFrame:
    return cases.withColumn("gold", F.array_join(F.transform("gold", lambda g: F.concat_ws(":", g["start"].cast("string"), g["end"].cast("string"), g["lang"])), ","))


def _segments(s: Setup, coder: str = "ppm", align: str = "any", cases: DataFrame | None = None, gamma: float = GAMMA, borders: str | None = None, **options) -> DataFrame:
    c = s.cases(align) if cases is None else cases
    return segment.segment(c, s.model(coder), (gamma,), borders or ("space" if align == "space" else "any"), **options).select("doc_id", "start", "end", "lang")


for _n in ("kp", "ks"):
    D.cost_lists(f"{_n}_cl", _n, f"{_n}_costs")
    D.open_lists(f"{_n}_ocl", _n, f"{_n}_costs")
    D.match_lists(f"{_n}_mcl", _n, f"{_n}_mms", O.AGES)
_SPACE = "c.ch = ' '"
D.program("seg_any_ppm", "kp_cl", 6)
D.program("seg_space_ppm", "ks_cl", 6, border=_SPACE)
D.program("seg_any_mms", "kp_mcl", O.AGES, mirrored=True)
D.program("seg_space_mms", "ks_mcl", O.AGES, border=_SPACE, mirrored=True)
D.program("seg_open", "kp_ocl", 1)
D.program("seg_merge", "kp_cl", 6, same=True)
D.program("seg_first_two", "kp_cl", 6, allowed="{lx} IN (0, 1)")
D.program("seg_min_len", "kp_cl", 6, least=20)
D.program("seg_prior", "kp_cl", 6, prior="CAST(round(-1e6 * log2(CASE WHEN {lx} = 0 THEN 0.6 ELSE 0.4 / ({n} - 1) END)) AS BIGINT)")
D.program("seg_given", "kp_cl", 6, border="c.ch IN ('.', chr(10))")
D.program("seg_inclusions", "ks_cl", 6, (1,), border=_SPACE, least=2)
_FOUND = 'SELECT doc_id, s AS "start", e AS "end", lang FROM {}'


@query(_FOUND.format("seg_any_ppm"))
def segment_any_ppm(s: Setup) -> DataFrame:
    return _segments(s)


@query(_FOUND.format("seg_space_ppm"))
def segment_space_ppm(s: Setup) -> DataFrame:
    return _segments(s, align="space")


@query(_FOUND.format("seg_any_mms"))
def segment_any_mms(s: Setup) -> DataFrame:
    return _segments(s, "mms")


@query(_FOUND.format("seg_space_mms"))
def segment_space_mms(s: Setup) -> DataFrame:
    return _segments(s, "mms", "space")


@query(_FOUND.format("seg_open"))
def segment_open_ppm(s: Setup) -> DataFrame:
    return _segments(s, boundary="open")


@query(_FOUND.format("seg_merge"))
def segment_merge_ppm(s: Setup) -> DataFrame:
    return _segments(s, adjacency="merge")


@query(_FOUND.format("seg_first_two"))
def segment_restricted_langs(s: Setup) -> DataFrame:
    """Only the first two languages are allowed in every text."""
    return _segments(s, cases=s.cases().withColumn("languages", F.array(*map(F.lit, s.names[:2]))))


O.CTE["two_a"] = "SELECT doc_id, fold_a AS fold, text FROM two"
O.scoring("two_a", "two_a", "cv_")
O.CTE["two_a_sides"] = O.CTE["two_sides"].replace("two_costs", "two_a_costs")
O.CTE["two_a_best"] = O.best_border("two_a_sides")


@query('SELECT doc_id, 0 AS "start", b AS "end", lang_a AS lang FROM two_a_best UNION ALL SELECT x.doc_id, b, CAST(length(t.text) AS INTEGER), lang_b FROM two_a_best x JOIN two_a t ON t.doc_id = x.doc_id')
def segment_exact_k(s: Setup) -> DataFrame:
    """The two-part cases with the number of parts given."""
    return _segments(s, cases=s.two.select("doc_id", F.col("fold_a").alias("fold"), "text"), exact_segments=2)


@query(_FOUND.format("seg_min_len"))
def segment_min_len(s: Setup) -> DataFrame:
    """Segments of at least 20 characters."""
    return _segments(s, min_len=20)


@query(_FOUND.format("seg_prior"))
def segment_prior(s: Setup) -> DataFrame:
    """The first language is held likelier than the others."""
    rest = 0.4 / (len(s.names) - 1)
    return _segments(s, prior={n: 0.6 if i == 0 else rest for i, n in enumerate(s.names)})


@query(_FOUND.format("seg_given"))
def segment_given_borders(s: Setup) -> DataFrame:
    """Borders only where sentences and lines end."""
    return _segments(s, cases=s.cases().withColumn("borders", segment.border_mask(F.col("text"), ".\n")), borders="given")


@query(_FOUND.format("seg_inclusions"))
def segment_inclusions(s: Setup) -> DataFrame:
    """Short foreign stretches: borders at spaces, next to no penalty."""
    return _segments(s, align="space", gamma=1.0, min_len=2)


# ---- precision, recall, F: a query for each coder and kind of border, those of prediction with their SQL
_NINE = tuple(int(g) for g in measure.GAMMAS)
D.program("sw_any", "kp_cl", 6, _NINE)
D.program("sw_space", "ks_cl", 6, _NINE, border=_SPACE)
_CASES = {"any": "kp", "space": "ks"}


def _prf(counts: str, by: str = "gamma") -> str:
    """Precision, recall and F of (by, hits, found, gold)."""
    part = "round(coalesce(hits / nullif({}, 0), 1), 6)"
    return f"SELECT *, round(coalesce(2 * p * r / nullif(p + r, 0), 0), 6) AS f FROM (SELECT {by}, hits, found, gold, {part.format('found')} AS p, {part.format('gold')} AS r FROM ({counts}))"


def _counted(per: str, align: str, by: str) -> str:
    """Sums over all cases of (doc_id, gamma, hits, found, gold), cases without rows counting nothing."""
    sums = ", ".join(f"CAST(sum({c}) AS BIGINT) AS {c}" for c in ("hits", "found", "gold"))
    return f"SELECT {by}, {sums} FROM ({per}) JOIN (SELECT doc_id, CAST(k AS INTEGER) AS k FROM {_CASES[align]}) USING (doc_id) GROUP BY {by}"


def _border_counts(align: str, near: int = 0) -> str:
    """(doc_id, gamma, hits, found, gold), parts of sums."""
    t, n = f"sw_{align}", _CASES[align]
    f, g = f"(SELECT doc_id, gamma, s AS b FROM {t} WHERE s > 0)", f"(SELECT doc_id, s AS b FROM {n}_segs WHERE s > 0)"
    hits = f"SELECT f.doc_id, f.gamma, 1 AS hits, 0 AS found, 0 AS gold FROM {f} f JOIN {g} g ON f.doc_id = g.doc_id AND f.b = g.b"
    if near:
        hits = f"SELECT doc_id, gamma, 1 AS hits, 0 AS found, 0 AS gold FROM (SELECT *, row_number() OVER (PARTITION BY doc_id, gamma, b ORDER BY abs(b - x), x) AS p, row_number() OVER (PARTITION BY doc_id, gamma, x ORDER BY abs(b - x), b) AS q FROM (SELECT f.doc_id, f.gamma, f.b, g.b AS x FROM {f} f JOIN {g} g ON f.doc_id = g.doc_id AND abs(f.b - g.b) <= {near})) WHERE p = 1 AND q = 1"
    return f"{hits} UNION ALL SELECT doc_id, gamma, 0, 1, 0 FROM {f} UNION ALL SELECT g.doc_id, y.gamma, 0, 0, 1 FROM {g} g, (SELECT DISTINCT gamma FROM {t}) y"


def _border_sql(align: str, near: int = 0, by: str = "gamma") -> str:
    return _prf(_counted(_border_counts(align, near), align, by), by)


def _lang_counts(align: str, mode: str = "multiset") -> str:
    """The same for languages."""
    t, n = f"sw_{align}", _CASES[align]
    one = "1" if mode == "set" else "count(*)"
    f = f"SELECT doc_id, gamma, lang, {one} AS nf, 0 AS ng FROM {t} GROUP BY doc_id, gamma, lang"
    g = f"SELECT g.doc_id, y.gamma, g.lang, 0, {one} FROM {n}_segs g, (SELECT DISTINCT gamma FROM {t}) y GROUP BY g.doc_id, y.gamma, g.lang"
    per = f"SELECT doc_id, gamma, least(sum(nf), sum(ng)) AS hits, sum(nf) AS found, sum(ng) AS gold FROM ({f} UNION ALL {g}) GROUP BY doc_id, gamma, lang"
    if mode == "char":
        shared = f"SELECT f.doc_id, f.gamma, least(f.e, g.e) - greatest(f.s, g.s) AS hits, 0 AS found, 0 AS gold FROM {t} f JOIN {n}_segs g ON f.doc_id = g.doc_id AND f.lang = g.lang AND f.s < g.e AND g.s < f.e"
        per = f"{shared} UNION ALL SELECT c.doc_id, y.gamma, 0, length(c.text), length(c.text) FROM {n} c, (SELECT DISTINCT gamma FROM {t}) y"
    return per


def _lang_sql(align: str, mode: str = "multiset", by: str = "gamma") -> str:
    return _prf(_counted(_lang_counts(align, mode), align, by), by)


@query(_border_sql("any"), corpora=True)
def pr_border_ppm(s: Setup) -> DataFrame:
    return measure.pr_borders(s.sweep("ppm", "any"), s.cases())


@query(_border_sql("space"), corpora=True)
def pr_border_space_ppm(s: Setup) -> DataFrame:
    return measure.pr_borders(s.sweep("ppm", "space"), s.cases("space"))


@query(_lang_sql("any"), corpora=True)
def pr_lang_ppm(s: Setup) -> DataFrame:
    return measure.pr_langs(s.sweep("ppm", "any"), s.cases())


@query(_lang_sql("space"), corpora=True)
def pr_lang_space_ppm(s: Setup) -> DataFrame:
    return measure.pr_langs(s.sweep("ppm", "space"), s.cases("space"))


@query(_border_sql("any", 2))
def pr_border_near(s: Setup) -> DataFrame:
    """Borders at most two characters off."""
    return measure.pr_borders(s.sweep("ppm", "any"), s.cases(), tolerance=2)


@query(_lang_sql("any", "set"))
def pr_lang_set(s: Setup) -> DataFrame:
    return measure.pr_langs(s.sweep("ppm", "any"), s.cases(), mode="set")


@query(_lang_sql("any", "char"))
def pr_lang_char(s: Setup) -> DataFrame:
    return measure.pr_langs(s.sweep("ppm", "any"), s.cases(), mode="char")


@query()
def pr_lang_sequence(s: Setup) -> DataFrame:
    """Languages as sequences: longest common subsequences."""
    return measure.pr_langs(s.sweep("ppm", "any"), s.cases(), mode="sequence")


def _macro_sql(counts: str, of: str) -> str:
    per = f"SELECT doc_id, gamma, sum(hits) AS hits, sum(found) AS found, sum(gold) AS gold FROM (SELECT doc_id, gamma, hits, found, gold FROM ({counts}) UNION ALL SELECT c.doc_id, y.gamma, 0, 0, 0 FROM kp c, (SELECT DISTINCT gamma FROM sw_any) y) GROUP BY doc_id, gamma"
    return f"SELECT gamma, round(avg(round(coalesce(hits / nullif(found, 0), 1), 6)), 6) AS p, round(avg(round(coalesce(hits / nullif(gold, 0), 1), 6)), 6) AS r, '{of}' AS \"of\" FROM ({per}) GROUP BY gamma"


@query(_macro_sql(_border_counts("any"), "border") + " UNION ALL " + _macro_sql(_lang_counts("any"), "language"))
def pr_macro(s: Setup) -> DataFrame:
    """Precision and recall of each case, averaged."""
    a = measure.pr_borders(s.sweep("ppm", "any"), s.cases(), average="macro").withColumn("of", F.lit("border"))
    return a.unionByName(measure.pr_langs(s.sweep("ppm", "any"), s.cases(), average="macro").withColumn("of", F.lit("language")))


_BEST = "SELECT '{b}' AS borders, '{o}' AS \"of\", max_by(gamma, f * 1e6 - gamma / 1e3) AS gamma, max(f) AS f FROM ({t})"
_MAX_F = " UNION ALL ".join(_BEST.format(b=b, o=o, t=f(b)) for b in ("any", "space") for o, f in (("border", _border_sql), ("language", _lang_sql)))


def _best(s: Setup, coder: str) -> DataFrame:
    out = None
    for align in ("any", "space"):
        for of, f in (("border", measure.pr_borders), ("language", measure.pr_langs)):
            x = measure.best_f(f(s.sweep(coder, align), s.cases(align)).withColumns({"borders": F.lit(align), "of": F.lit(of)}), "borders", "of")
            out = x if out is None else out.unionByName(x)
    return out


@query(_MAX_F, corpora=True)
def max_f_ppm(s: Setup) -> DataFrame:
    """The highest F of each sweep, and the penalty that gives it."""
    return _best(s, "ppm")


@query(_lang_sql("space", by="gamma, k"))
def f_by_k(s: Setup) -> DataFrame:
    """Language F by the number of parts, for every penalty."""
    return measure.pr_langs(s.sweep("ppm", "space"), s.cases("space"), "k")


def _gain(best: DataFrame, *keep: str) -> DataFrame:
    f = best.filter("of = 'language'").groupBy(*keep).pivot("borders", ["any", "space"]).agg(F.first("f"))
    return f.withColumn("gain", F.round(F.col("space") - F.col("any"), 6))


@query(f"SELECT *, round(space - \"any\", 6) AS gain FROM (SELECT max(f) FILTER (borders = 'any') AS \"any\", max(f) FILTER (borders = 'space') AS space FROM ({_MAX_F}) WHERE \"of\" = 'language')", corpora=True)
def space_gain(s: Setup) -> DataFrame:
    """Best language F with borders at spaces less that with any border."""
    return _gain(_best(s, "ppm"))


@query("SELECT n.gamma, CAST(c.k AS INTEGER) AS k, count(*) AS n, round(avg(nf - c.k), 6) AS mean_error, round(avg(abs(nf - c.k)), 6) AS mean_abs_error FROM (SELECT doc_id, gamma, count(*) AS nf FROM sw_any GROUP BY doc_id, gamma) n JOIN kp c USING (doc_id) GROUP BY n.gamma, c.k")
def k_error(s: Setup) -> DataFrame:
    return measure.k_error(s.sweep("ppm", "any"), s.cases())


_PER_LANG = "SELECT f.gamma, f.lang, least(f.e, g.e) - greatest(f.s, g.s) AS hits, 0 AS found, 0 AS gold FROM sw_any f JOIN kp_segs g ON f.doc_id = g.doc_id AND f.lang = g.lang AND f.s < g.e AND g.s < f.e UNION ALL SELECT gamma, lang, 0, e - s, 0 FROM sw_any UNION ALL SELECT y.gamma, g.lang, 0, 0, g.e - g.s FROM kp_segs g, (SELECT DISTINCT gamma FROM sw_any) y"


@query(_prf("SELECT gamma, lang, CAST(sum(hits) AS BIGINT) AS hits, CAST(sum(found) AS BIGINT) AS found, CAST(sum(gold) AS BIGINT) AS gold FROM (" + _PER_LANG + ") GROUP BY gamma, lang", "gamma, lang"))
def per_language(s: Setup) -> DataFrame:
    return measure.per_language(s.sweep("ppm", "any"), s.cases())


def _mms_curves(s: Setup, f: Callable, **options) -> DataFrame:
    a, b = (f(s.sweep("mms", align), s.cases(align), **options).select(F.lit(align).alias("borders"), "*") for align in ("any", "space"))
    return a.unionByName(b)


@query(corpora=True)
def pr_border_mms(s: Setup) -> DataFrame:
    """No SQL: its program would have 32 ages for nine penalties. The kernel is held against exhaustive search, the measure against pr_border_ppm's SQL."""
    return _mms_curves(s, measure.pr_borders)


@query(corpora=True)
def pr_lang_mms(s: Setup) -> DataFrame:
    return _mms_curves(s, measure.pr_langs)


@query(corpora=True)
def max_f_mms(s: Setup) -> DataFrame:
    return _best(s, "mms")


@query(f"SELECT doc_id, n, CAST(n * (n + 1) * (n + 2) / 6 * l * l AS BIGINT) AS naive, CAST(n * (n + 1) / 2 * l * l AS BIGINT) AS incremental, n * 6 * l * l AS bounded, 2 * n * 6 * l AS two_best FROM (SELECT doc_id, length(text) AS n, {O.L} AS l FROM kp)")
def dp_work_counters(s: Setup) -> DataFrame:
    return measure.work(s.cases(), len(s.names), ppm.MAX_CONTEXT + 1)


@query("SELECT b.doc_id, CAST(b.gamma AS DOUBLE) AS gamma, n.n_segments, CAST(b.mb + round(1e6 * log2(length(c.text))) AS BIGINT) AS mb FROM seg_any_ppm_best b JOIN (SELECT doc_id, count(*) AS n_segments FROM seg_any_ppm GROUP BY doc_id) n ON n.doc_id = b.doc_id JOIN kp c ON c.doc_id = b.doc_id")
def doc_description_length(s: Setup) -> DataFrame:
    return segment.describe_length(segment.segment(s.cases(), s.ppm_models, (GAMMA,)), s.cases(), full=True)


@query(f"SELECT doc_id, mb, one_mb, one_mb - mb AS gain_mb, round(mb / 1e6 / n, 6) AS bits_per_char FROM (SELECT b.doc_id, b.mb, o.mb + CAST(round(1e6 * (log2(length(c.text)) + log2({O.L}) + 16)) AS BIGINT) AS one_mb, length(c.text) AS n FROM seg_any_ppm_best b JOIN kp c ON c.doc_id = b.doc_id JOIN (SELECT doc_id, min(mb) AS mb FROM (SELECT doc_id, lang, CAST(sum(c5) AS BIGINT) AS mb FROM kp_costs GROUP BY doc_id, lang) GROUP BY doc_id) o ON o.doc_id = b.doc_id)")
def dl_gain(s: Setup) -> DataFrame:
    """What segmentation saves over one language for the whole text, and bits per character."""
    c = s.cases()
    best = segment.describe_length(segment.segment(c, s.ppm_models, (GAMMA,)))
    one = segment.segment(c, s.ppm_models, (GAMMA,), exact_segments=1).select("doc_id", F.col("bits_mb").alias("one_mb"))
    return best.join(one, "doc_id").join(c.select("doc_id", F.length("text").cast("long").alias("n")), "doc_id").select("doc_id", "mb", "one_mb", (F.col("one_mb") - F.col("mb")).alias("gain_mb"), F.round(F.col("mb") / 1e6 / F.col("n"), 6).alias("bits_per_char"))


# ---- whole tables
def pages_as_texts(s: Setup) -> DataFrame:
    return spread(s.table("pages", "page_id", "html")).select(F.col("page_id").alias("doc_id"), textprep.page_lang(F.col("html")).alias("main"), textprep.page_text(F.col("html")).alias("text"))


O.CTE["pg"] = "SELECT page_id AS doc_id, 0 AS fold, lang AS main, text FROM page_texts WHERE text <> ''"
O.scoring("pg", "pg")
D.cost_lists("pg_cl", "pg", "pg_costs")
_BLANK = "c.ch IN (' ', chr(10))"
D.program("seg_pages", "pg_cl", 6, border=_BLANK)
_NUMBERED = f'SELECT p.doc_id, p.gamma, CAST(row_number() OVER (PARTITION BY p.doc_id ORDER BY p.s) - 1 AS INTEGER) AS seg_ix, p.s AS "start", p.e AS "end", p.lang, p.code + CAST(round(1e6 * (log2(length(t.text)) + log2({O.L}) + p.gamma)) AS BIGINT) AS bits_mb FROM ({{p}}) p JOIN {{t}} t ON t.doc_id = p.doc_id'
_CUT = "SELECT g.doc_id, p.main, g.lang, g.s, g.e, substr(p.text, g.s + 1, g.e - g.s) AS piece FROM seg_pages g JOIN pg p ON p.doc_id = g.doc_id"


@query(_NUMBERED.format(p=D.priced("seg_pages", "pg_costs"), t="pg"))
def page_segments(s: Setup) -> DataFrame:
    return s.page_segments


@query(f"SELECT main, lang, count(*) AS n_segments, CAST(sum(e - s) AS BIGINT) AS n_chars FROM ({_CUT}) GROUP BY main, lang")
def page_language_mix(s: Setup) -> DataFrame:
    """(main, lang, n_segments, n_chars): which languages pages of each declared language hold."""
    return s.page_segments.join(s.pages.select("doc_id", "main"), "doc_id").groupBy("main", "lang").agg(F.count("*").alias("n_segments"), F.sum(F.col("end") - F.col("start")).alias("n_chars"))


@query(f"SELECT doc_id, string_agg(piece, '' ORDER BY s) AS text FROM ({_CUT}) WHERE lang <> 'en' GROUP BY doc_id")
def drop_major_language(s: Setup) -> DataFrame:
    return segment.drop_major(s.page_segments, s.pages)


@query(f'SELECT lang, doc_id, s AS "start", piece FROM ({_CUT}) WHERE length(piece) >= 40')
def corpus_by_language(s: Setup) -> DataFrame:
    return segment.corpus_by_language(s.page_segments, s.pages)


O.CTE["dc"] = "SELECT doc_id, 0 AS fold, text FROM documents WHERE text <> ''"
O.scoring("dc", "dc")
_TWO_BEST = "SELECT doc_id, lang, mb, row_number() OVER (PARTITION BY doc_id ORDER BY mb, lang) AS r FROM (SELECT doc_id, lang, CAST(sum(c5) AS BIGINT) AS mb FROM {} GROUP BY doc_id, lang)"
O.CTE["dc_best"] = _TWO_BEST.format("dc_costs")


@query("SELECT d.doc_id, a.lang, coalesce(a.mb, 0) AS bits_mb, b.lang AS second_lang, coalesce(b.mb - a.mb, 0) AS margin_mb FROM documents d LEFT JOIN dc_best a ON a.doc_id = d.doc_id AND a.r = 1 LEFT JOIN dc_best b ON b.doc_id = d.doc_id AND b.r = 2")
def document_language(s: Setup) -> DataFrame:
    """Every document's language by the kernel, with its margin."""
    return segment.identify(spread(s.table("documents", "doc_id", "text")), s.ppm_models)


@query("SELECT d.doc_id, d.lang AS host_lang, d.n_chars, b.item_id, CAST(p - 1 AS INTEGER) AS \"start\", CAST(p - 1 + length(b.text) AS INTEGER) AS \"end\" FROM documents d JOIN benchmark b ON contains(d.text, b.text), unnest(list_filter(range(1, length(d.text) - length(b.text) + 2), lambda q: substr(d.text, CAST(q AS INTEGER), CAST(length(b.text) AS INTEGER)) = b.text)) AS u(p) WHERE d.lang <> 'en' AND length(b.text) > 0")
def embedded_passage_gold(s: Setup) -> DataFrame:
    return workloads.embedded_gold(spread(s.table("documents")), s.table("benchmark"))


O.CTE["passages"] = "SELECT d.doc_id, b.item_id, CAST(p - 1 AS INTEGER) AS s, CAST(p - 1 + length(b.text) AS INTEGER) AS e FROM documents d JOIN benchmark b ON contains(d.text, b.text), unnest(list_filter(range(1, length(d.text) - length(b.text) + 2), lambda q: substr(d.text, CAST(q AS INTEGER), CAST(length(b.text) AS INTEGER)) = b.text)) AS u(p) WHERE d.lang <> 'en' AND length(b.text) > 0"
O.CTE["hosts"] = "SELECT doc_id, 0 AS fold, text FROM documents WHERE doc_id IN (SELECT doc_id FROM passages)"
O.scoring("hosts", "hosts")
D.cost_lists("hosts_cl", "hosts", "hosts_costs")
D.program("seg_hosts", "hosts_cl", 6, border=_BLANK)


@query('SELECT g.doc_id, g.item_id, g.s AS "start", g.e AS "end", CAST(min(abs(f.s - g.s)) AS INTEGER) AS start_off, CAST(min(abs(f.e - g.e)) AS INTEGER) AS end_off FROM passages g LEFT JOIN seg_hosts f ON f.doc_id = g.doc_id AND f.lang = \'en\' AND f.s < g.e AND g.s < f.e GROUP BY g.doc_id, g.item_id, g.s, g.e')
def embedded_passage_found(s: Setup) -> DataFrame:
    """For each passage in a text of another language, how far the nearest segment of its language begins and ends from it."""
    docs = spread(s.table("documents"))
    gold = once(workloads.embedded_gold(docs, s.table("benchmark")))
    texts = docs.select("doc_id", "text").join(gold.select("doc_id").distinct(), "doc_id", "left_semi")
    seg = segment.segment(texts, s.ppm_models, (GAMMA,), "space", border_chars=" \n").filter("lang = 'en'")
    x = gold.alias("g").join(seg.alias("f"), F.expr("g.doc_id = f.doc_id AND f.start < g.end AND g.start < f.end"), "left")
    d = F.abs(F.col("f.start") - F.col("g.start"))
    return x.groupBy("g.doc_id", "item_id", "g.start", "g.end").agg(F.min(d).alias("start_off"), F.min(F.abs(F.col("f.end") - F.col("g.end"))).alias("end_off"))


@query("SELECT conv_id, string_agg(coalesce(text, ''), chr(10) ORDER BY turn) AS text, count(*) AS n_turns FROM conversations GROUP BY conv_id")
def dialogue_texts(s: Setup) -> DataFrame:
    return workloads.dialogues(s.table("conversations")).select("conv_id", "text", F.size("turns").cast("long").alias("n_turns"))


O.CTE["cv_turns"] = "SELECT conv_id AS doc_id, turn, coalesce(text, '') AS text, CAST(coalesce(sum(length(coalesce(text, '')) + 1) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS INTEGER) AS s FROM conversations"
O.CTE["talk"] = "SELECT * FROM (SELECT doc_id, 0 AS fold, string_agg(text, chr(10) ORDER BY turn) AS text FROM cv_turns GROUP BY doc_id) WHERE text <> ''"
O.scoring("talk", "talk")
O.CTE["talk_marks"] = "SELECT x.doc_id, x.pos, CASE WHEN t.s IS NULL THEN '' ELSE '|' END AS ch FROM talk_ctx x LEFT JOIN (SELECT DISTINCT doc_id, s FROM cv_turns) t ON t.doc_id = x.doc_id AND t.s = x.pos"
D.cost_lists("talk_cl", "talk", "talk_costs", chars="talk_marks")
D.program("seg_talk", "talk_cl", 6, border="c.ch = '|'")


@query(_NUMBERED.format(p=D.priced("seg_talk", "talk_costs"), t="talk"))
def conversation_segments(s: Setup) -> DataFrame:
    """Conversations segmented at the beginnings of turns."""
    d = workloads.dialogues(s.table("conversations")).select(F.col("conv_id").alias("doc_id"), "text", F.col("turns").alias("borders"))
    return segment.segment(d, s.ppm_models, (GAMMA,), "given")


@query()
def pruned_candidates(s: Setup) -> DataFrame:
    """Segmentation with languages pruned first, beside the full set's: F loss is the share of differing segments."""
    c = s.cases()
    few = segment.candidates(c.select("doc_id", "text"), s.ppm_models[0])
    a = segment.segment(few, {0: s.ppm_models[0]}, (GAMMA,)).select("doc_id", "start", "end", "lang")
    b = segment.segment(c.select("doc_id", "text"), {0: s.ppm_models[0]}, (GAMMA,)).select("doc_id", "start", "end", "lang")
    n = few.agg(F.round(F.avg(F.size("languages")), 6).alias("mean_languages"))
    return b.join(a.withColumn("same", F.lit(1)), ["doc_id", "start", "end", "lang"], "left").agg(F.count("*").alias("n_segments"), F.count("same").alias("n_same")).crossJoin(n)


# ---- baselines
@query()
def baseline_kl(s: Setup) -> DataFrame:
    return identify.pick(baselines.kl_ngram(s.probes, s.train0))


O.CTE["kl_model"] = "SELECT lang, substr(text, CAST(i AS INTEGER), 2) AS g, count(*) AS n FROM train0, unnest(range(1, length(text))) AS u(i) GROUP BY ALL"
O.CTE["kl_own"] = "SELECT doc_id, substr(text, CAST(i AS INTEGER), 2) AS g, count(*) AS c FROM probes, unnest(range(1, length(text))) AS u(i) GROUP BY ALL"
SQL["baseline_kl"] = O.long_counts(O.sql(_PICK.format("SELECT o.doc_id, p.lang, CAST(sum(CAST(round(1e6 * c * (log2(c / z.size) - log2((coalesce(m.n, 0) + 0.5) / (p.total + 0.5 * v.v)))) AS BIGINT)) AS BIGINT) AS mb FROM kl_own o JOIN (SELECT doc_id, sum(c) AS size FROM kl_own GROUP BY doc_id) z USING (doc_id) CROSS JOIN (SELECT lang, sum(n) AS total FROM kl_model GROUP BY lang) p CROSS JOIN (SELECT count(DISTINCT g) AS v FROM kl_model) v LEFT JOIN kl_model m ON m.lang = p.lang AND m.g = o.g GROUP BY o.doc_id, p.lang")))

_PROFILE = "SELECT {k}, g, r FROM (SELECT {k}, g, row_number() OVER (PARTITION BY {k} ORDER BY count(*) DESC, g) AS r FROM (SELECT {k}, substr(text, CAST(i AS INTEGER), CAST(n AS INTEGER)) AS g FROM {t}, unnest(range(1, 4)) AS o(n), unnest(range(1, length(text) - n + 2)) AS u(i)) GROUP BY {k}, g) WHERE r <= 300"
O.CTE["rp_lang"] = _PROFILE.format(k="lang", t="train0")
O.CTE["rp_text"] = _PROFILE.format(k="doc_id", t="probes")


@query(_PICK.format("SELECT t.doc_id, l.lang, CAST(sum(coalesce(abs(t.r - m.r), 300)) AS BIGINT) AS mb FROM rp_text t CROSS JOIN langs l LEFT JOIN rp_lang m ON m.lang = l.lang AND m.g = t.g GROUP BY t.doc_id, l.lang"))
def baseline_rank_profile(s: Setup) -> DataFrame:
    return identify.pick(baselines.rank_profile(s.probes, s.train0))


_WORDS = "SELECT {k}, w FROM (SELECT {k}, unnest(regexp_split_to_array(text, '[ \\n]+')) AS w FROM {t}) WHERE w <> ''"
O.CTE["stop"] = f"SELECT lang, w FROM (SELECT lang, w, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, w) AS r FROM ({_WORDS.format(k='lang', t='train0')}) WHERE length(w) <= 4 GROUP BY lang, w) WHERE r <= 50"


@query(_PICK.format(f"SELECT p.doc_id, l.lang, CAST(-coalesce(v.v, 0) AS BIGINT) AS mb FROM probes p CROSS JOIN langs l LEFT JOIN (SELECT doc_id, lang, count(*) AS v FROM ({_WORDS.format(k='doc_id', t='probes')}) x JOIN stop USING (w) GROUP BY doc_id, lang) v ON v.doc_id = p.doc_id AND v.lang = l.lang"))
def baseline_stopword(s: Setup) -> DataFrame:
    return identify.pick(baselines.stopword_vote(s.probes, s.train0))


@query("SELECT doc_id, 0 AS \"start\", CAST(n AS INTEGER) AS \"end\", lang FROM (SELECT b.doc_id, b.lang, length(k.text) AS n, row_number() OVER (PARTITION BY b.doc_id ORDER BY mb, b.lang) AS r FROM (SELECT doc_id, lang, sum(c5) AS mb FROM kp_costs GROUP BY doc_id, lang) b JOIN kp k ON k.doc_id = b.doc_id) WHERE r = 1")
def baseline_majority(s: Setup) -> DataFrame:
    """One language for the whole text."""
    c = s.cases()
    return segment.identify(c, s.ppm_models).join(c.select("doc_id", F.length("text").alias("end")), "doc_id").select("doc_id", F.lit(0).alias("start"), "end", "lang")


O.CTE["win"] = "SELECT doc_id * 1000 + CAST(i AS BIGINT) AS doc_id, doc_id AS owner, fold, CAST(i * 40 AS INTEGER) AS start, substr(text, CAST(i * 40 + 1 AS INTEGER), 40) AS text FROM kp, unnest(range(0, (length(text) - 1) // 40 + 1)) AS u(i)"
O.scoring("win", "win", "cv_")
O.CTE["win_lang"] = "SELECT doc_id, lang FROM (SELECT doc_id, lang, row_number() OVER (PARTITION BY doc_id ORDER BY sum(c5), lang) AS r FROM win_costs GROUP BY doc_id, lang) WHERE r = 1"


@query("SELECT owner AS doc_id, min(s) AS \"start\", max(e) AS \"end\", lang FROM (SELECT *, sum(new) OVER (PARTITION BY owner ORDER BY s) AS g FROM (SELECT w.owner, w.start AS s, CAST(w.start + length(w.text) AS INTEGER) AS e, l.lang, coalesce(CAST(lag(l.lang) OVER (PARTITION BY w.owner ORDER BY w.start) <> l.lang AS INTEGER), 1) AS new FROM win w JOIN win_lang l USING (doc_id))) GROUP BY owner, g, lang")
def baseline_window(s: Setup) -> DataFrame:
    """Fixed windows identified one by one, equal neighbours merged."""
    w = baselines.windows(s.cases())
    found = segment.identify(w, s.ppm_models).select("doc_id", "lang").join(w.select("doc_id", "owner", "start", (F.col("start") + F.length("text")).alias("end")), "doc_id")
    return segment.merge_islands(found.drop("doc_id").withColumnRenamed("owner", "doc_id"), "doc_id").select("doc_id", "start", "end", "lang")


O.CTE["page_lines"] = "SELECT doc_id, ix, line, CAST(sum(length(line) + 1) OVER (PARTITION BY doc_id ORDER BY ix) - length(line) - 1 AS INTEGER) AS s FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS ix FROM pg)"
O.CTE["pl"] = "SELECT doc_id || '-' || ix AS doc_id, 0 AS fold, line AS text FROM page_lines WHERE line <> ''"
O.scoring("pl", "pl")
O.CTE["pl_best"] = _TWO_BEST.format("pl_costs")


@query("SELECT doc_id, min(s) AS \"start\", max(e) AS \"end\", lang FROM (SELECT *, sum(new) OVER (PARTITION BY doc_id ORDER BY s) AS g FROM (SELECT p.doc_id, p.s, CAST(p.s + length(p.line) AS INTEGER) AS e, b.lang, coalesce(CAST(lag(b.lang) OVER (PARTITION BY p.doc_id ORDER BY p.s) <> b.lang AS INTEGER), 1) AS new FROM page_lines p JOIN pl_best b ON b.doc_id = p.doc_id || '-' || p.ix AND b.r = 1)) GROUP BY doc_id, g, lang")
def baseline_line(s: Setup) -> DataFrame:
    """Lines of pages identified one by one, equal neighbours merged."""
    lines = baselines.by_line(s.pages).filter("text <> ''").withColumn("key", F.struct("doc_id", "at"))
    found = segment.identify(lines.select(F.col("key").alias("doc_id"), "text"), s.ppm_models).select(F.col("doc_id").alias("key"), "lang")
    return segment.merge_islands(lines.join(found, "key"), "doc_id").select("doc_id", "start", "end", "lang")


@query()
def baseline_block(s: Setup) -> DataFrame:
    return baselines.block_similarity(s.cases().select("doc_id", "text"))


def _border_sql() -> str:
    for name, where, keep in (("bn_learn", "fold_a <> 0 AND fold_b <> 0", ", border"), ("bn_test", "fold_a = 0 AND fold_b = 0", "")):
        O.CTE[name] = f"SELECT doc_id{keep}, CAST(b AS INTEGER) AS b, substr(text, CAST(b - 1 AS INTEGER), 2) AS l, substr(text, CAST(b + 1 AS INTEGER), 2) AS r FROM two, unnest(range(2, length(text) - 1)) AS u(b) WHERE {where}"
    for c in "lr":
        O.CTE[f"bn_{c}"] = f"SELECT {c}, CAST(round(1e6 * log2((sum(y) + 0.5) / (count(*) - sum(y) + 0.5))) AS BIGINT) AS o FROM (SELECT *, CAST(b = border AS INTEGER) AS y FROM bn_learn) GROUP BY {c}"
    return O.sql("SELECT doc_id, b, score AS score_mb FROM (SELECT t.doc_id, t.b, x.o + y.o AS score, row_number() OVER (PARTITION BY t.doc_id ORDER BY x.o + y.o DESC, t.b) AS n FROM bn_test t JOIN bn_l x USING (l) JOIN bn_r y USING (r)) WHERE n = 1")


@query(_border_sql(), raw=True)
def baseline_border_ngram(s: Setup) -> DataFrame:
    """Borders learned from annotated mixed texts."""
    return baselines.border_ngram(s.two.filter("fold_a <> 0 AND fold_b <> 0"), s.two.filter("fold_a = 0 AND fold_b = 0").select("doc_id", "text"))


O.CTE["kw"] = "SELECT doc_id AS owner, fold, ix, w, CAST(sum(length(w) + 1) OVER (PARTITION BY doc_id ORDER BY ix) - length(w) - 1 AS INTEGER) AS s FROM (SELECT doc_id, fold, unnest(regexp_split_to_array(text, '[ \\n]')) AS w, generate_subscripts(regexp_split_to_array(text, '[ \\n]'), 1) AS ix FROM kp)"
O.CTE["kword"] = "SELECT owner || '-' || ix AS doc_id, fold, w AS text FROM kw WHERE w <> ''"
O.scoring("kword", "kword", "cv_")
O.CTE["kw_bits"] = "SELECT k.owner, k.ix, k.s, CAST(k.s + length(k.w) AS INTEGER) AS e, c.lang, CAST(sum(c.c5) AS BIGINT) AS mb FROM kword_costs c JOIN kw k ON k.owner || '-' || k.ix = c.doc_id GROUP BY ALL"
O.CTE["kw_main"] = "SELECT owner, arg_min(lang, struct_pack(m := mb, l := lang)) AS main FROM (SELECT owner, lang, sum(mb) AS mb FROM kw_bits GROUP BY owner, lang) GROUP BY owner"
O.CTE["kw_lang"] = "SELECT b.owner, b.ix, b.s, b.e, m.main, CASE WHEN max(b.mb) FILTER (b.lang = m.main) - min(b.mb) >= 6000000 THEN arg_min(b.lang, struct_pack(m := b.mb, l := b.lang)) ELSE m.main END AS lang FROM kw_bits b JOIN kw_main m ON m.owner = b.owner GROUP BY b.owner, b.ix, b.s, b.e, m.main"


@query("SELECT owner AS doc_id, min(s) AS \"start\", max(e) AS \"end\", lang FROM (SELECT *, sum(new) OVER (PARTITION BY owner ORDER BY ix) AS g FROM (SELECT *, coalesce(CAST(lag(lang) OVER (PARTITION BY owner ORDER BY ix) <> lang AS INTEGER), 1) AS new FROM kw_lang)) WHERE lang <> main GROUP BY owner, g, lang")
def baseline_word_contrast(s: Setup) -> DataFrame:
    c = s.cases()
    w = baselines.word_texts(c)
    costs = ppm.code_length(ppm.char_costs(w.select("doc_id", "fold", "text"), *s.cv_tables, s.alphabet, s.langs))
    bits = costs.join(w.drop("text", "fold"), "doc_id").select("owner", "at", "start", "end", "lang", "mb")
    return baselines.word_contrast(c, bits)


@query()
def baseline_zip(s: Setup) -> DataFrame:
    return identify.pick(baselines.compressed(s.probes, {r["lang"]: r["text"] for r in s.train0.collect()}))


@query()
def baseline_ncd(s: Setup) -> DataFrame:
    return identify.pick(baselines.compressed(s.probes, {r["lang"]: r["text"] for r in s.train0.collect()}, "ncd"))


# ---- many languages
def _dialect_sql() -> str:
    letters = workloads.LETTERS
    O.CTE["dialect_keys"] = f"SELECT lang AS base, i, list(c ORDER BY md5(concat_ws('|', '42', lang, i, c)), c) AS cs FROM langs, unnest(range(0, 60)) AS u(i), unnest(string_split('{letters}', '')) AS v(c) GROUP BY lang, i"
    O.CTE["dialect_made"] = f"SELECT base, i, [2, 4, 8, 38][i % 4 + 1] AS closeness, cs, CASE WHEN i % 5 = 4 THEN [{', '.join(repr(x) for x in workloads.SCRIPTS)}][(i // 5) % 3 + 1] ELSE 'Latin' END AS script FROM dialect_keys"
    text = "m.text"
    for name in workloads.SCRIPTS:
        text = f"CASE WHEN m.script = '{name}' THEN translate(lower(m.text), '{letters}', '{workloads.alphabet_of(name)}') ELSE {text} END"
    O.CTE["dialect_moved"] = "SELECT d.base, d.i, d.closeness, d.script, p.fold, array_to_string(list_transform(string_split(p.text, ''), lambda ch: coalesce((cs[2:closeness] || cs[1:1])[list_position(cs[1:closeness], ch)], ch)), '') AS text FROM dialect_made d JOIN parts p ON p.lang = d.base"
    return f"SELECT base || '-' || lpad(CAST(i AS VARCHAR), 3, '0') AS dialect, base, CAST(closeness AS INTEGER) AS closeness, script, fold, {text} AS text FROM dialect_moved m"


O.CTE["dialects"] = _dialect_sql()


def _dialect_parts(s: Setup) -> DataFrame:
    if "_dialects" not in s.__dict__:
        s.__dict__["_dialects"] = once(workloads.dialects(s.parts))
    return s.__dict__["_dialects"]


@query("SELECT * FROM dialects")
def dialect_samples(s: Setup) -> DataFrame:
    return _dialect_parts(s)


@query("SELECT script, count(DISTINCT dialect) AS n FROM dialects GROUP BY script")
def dialect_scripts(s: Setup) -> DataFrame:
    """Languages for each writing system among the 240."""
    return _dialect_parts(s).groupBy("script").agg(F.count_distinct("dialect").alias("n"))


def _dialect_models(s: Setup, coder: str) -> dict:
    """One model per dialect from its folds 1 to 4; fold 0 is for tests."""
    key = f"_dialect_{coder}"
    if key not in s.__dict__:
        text = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("fold", "text"))), lambda x: x["text"]), "\n")
        train = _dialect_parts(s).filter("fold <> 0").groupBy("dialect").agg(text.alias("text")).withColumn("fold", F.lit(0))
        s.__dict__[key] = models.pack_folds(train, coder, lang="dialect")
    return s.__dict__[key]


@query()
def dialect_identify(s: Setup) -> DataFrame:
    """(coder, closeness, length, n, right): identification among 240 dialects."""
    test = _dialect_parts(s).filter("fold = 0").select("dialect", "closeness", F.explode(F.array(*map(F.lit, (20, 40, 100)))).alias("length"), "text")
    test = test.select(F.struct("dialect", "length").alias("doc_id"), "dialect", "closeness", "length", F.substring(F.col("text"), F.lit(101), F.col("length")).alias("text"))
    test = once(test)
    out = None
    for coder in ("ppm", "mms"):
        p = segment.identify(test.select("doc_id", "text").repartition(16), _dialect_models(s, coder)).select("doc_id", "lang").join(test.drop("text"), "doc_id")
        a = p.groupBy("closeness", "length").agg(F.count("*").alias("n"), F.count_if(F.col("lang") == F.col("dialect")).alias("right")).withColumn("coder", F.lit(coder))
        out = a if out is None else out.unionByName(a)
    return out


@query()
def dialect_segment(s: Setup) -> DataFrame:
    """Texts of two dialects of different bases and the same number, of every closeness and script, segmented among all 240."""
    d = _dialect_parts(s).filter("fold = 0")
    a = d.select(F.col("dialect").alias("a"), F.col("base").alias("ba"), F.col("text").alias("ta"))
    b = d.select(F.col("dialect").alias("b"), F.col("base").alias("bb"), F.col("text").alias("tb"))
    pair = a.join(b, (F.col("ba") < F.col("bb")) & (F.substring("a", -3, 3) == F.substring("b", -3, 3)))
    texts = pair.select(F.struct("a", "b").alias("doc_id"), F.concat(F.substring("ta", 1, 100), F.substring("tb", 1, 100)).alias("text"))
    return segment.segment(texts.repartition(16), _dialect_models(s, "ppm"), (GAMMA,)).select(F.concat_ws("+", "doc_id.a", "doc_id.b").alias("pair"), "start", "end", "lang", "bits_mb")


def _dialect_cases(s: Setup) -> DataFrame:
    if "_dialect_cases" not in s.__dict__:
        d = _dialect_parts(s).filter("fold = 0").select(F.col("dialect").alias("lang"), "fold", "text")
        s.__dict__["_dialect_cases"] = once(workloads.k_part(d, textprep.languages(d), O.N_CASES, fold=0).repartition(16, "doc_id"))
    return s.__dict__["_dialect_cases"]


@query()
def dialect_f(s: Setup) -> DataFrame:
    """Borders and languages of k-part cases among 240 dialects, with all of them tried and with languages pruned first."""
    c, out = _dialect_cases(s), None
    for name, slack in (("all", None), ("pruned", 0.5)):
        found = once(segment.segment(c, _dialect_models(s, "ppm"), (GAMMA,), slack=slack))
        for of, f in (("border", measure.pr_borders), ("language", measure.pr_langs)):
            x = f(found, c).select(F.lit(name).alias("tried"), F.lit(of).alias("of"), "*")
            out = x if out is None else out.unionByName(x)
    return out


# ---- speed
SPEED_SIZES = (500, 1000, 2000, 4000, 8000)


def _timed(s: Setup) -> DataFrame:
    """(langs, doc_id, n_chars, n_segments, seconds): the length ladder, a text at a time, among the tables' languages and among the 240 dialects, all tried and pruned first."""
    if "_speed" not in s.__dict__:
        few = workloads.length_ladder(s.cases(), SPEED_SIZES, O.N_CASES).repartition(4)
        many = workloads.length_ladder(_dialect_cases(s), SPEED_SIZES, O.N_CASES).repartition(4)
        runs = (("4", few, s.ppm_models, {}), ("240", many, _dialect_models(s, "ppm"), {}), ("240 pruned", many, _dialect_models(s, "ppm"), {"slack": 0.5}))
        out = None
        for name, ladder, model, options in runs:
            t = segment.timed(ladder, model, GAMMA, **options).withColumn("langs", F.lit(name))
            out = t if out is None else out.unionByName(t)
        s.__dict__["_speed"] = once(out)
    return s.__dict__["_speed"]


@query()
def speed_by_length(s: Setup) -> DataFrame:
    """(langs, n_chars, n, n_segments, seconds): seconds a text against its length, any offset a border."""
    return _timed(s).groupBy("langs", "n_chars").agg(F.count("*").alias("n"), F.sum("n_segments").alias("n_segments"), F.round(F.avg("seconds"), 6).alias("seconds"))


@query()
def speed_fit(s: Setup) -> DataFrame:
    """(langs, seconds_per_1000, intercept, r2): the straight line through seconds over length."""
    return _timed(s).groupBy("langs").agg(F.round(1000 * F.regr_slope("seconds", "n_chars"), 6).alias("seconds_per_1000"), F.round(F.regr_intercept("seconds", "n_chars"), 6).alias("intercept"), F.round(F.regr_r2("seconds", "n_chars"), 6).alias("r2"))
