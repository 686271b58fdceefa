"""Queries of the surroundings: sources, projections, joins, aggregations, windows, sorts, sets and functions, over the same samples and cases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from langseg.functions import udfs
from langseg.operators import brute, matchstat, measure, models, segment, textprep
from langseg.plans import dynamic as D
from langseg.plans import oracles as O
from langseg.plans.catalog import GAMMA, QUERIES, SQL, Setup, curve, query
from langseg.plans.scratch import folder
from langseg.sources import tables
from langseg.streaming import streams

__all__ = ["QUERIES", "SQL"]

_GOLD = 'SELECT doc_id, s AS "start", e AS "end", lang FROM kp_segs'


def _gold(s: Setup) -> DataFrame:
    return measure.gold_segments(s.cases()).drop("k")


# ---- sources and sinks
@query(_GOLD)
def op_roundtrip_json(s: Setup) -> DataFrame:
    """Segments written as JSON lines and read back."""
    path = folder(s.spark, "segments-json")
    tables.write_segments(_gold(s), path, "json")
    return tables.read_texts(s.spark, path, "json", "doc_id long, start int, end int, lang string")


@query("SELECT doc_id, lang, mb FROM probe_ranked WHERE r = 1")
def op_model_roundtrip(s: Setup) -> DataFrame:
    """Identification by models that were stored and loaded again."""
    path = folder(s.spark, "models")
    models.save(s.spark, s.ppm_models, path)
    found = segment.identify(s.probes.select("doc_id", "fold", "text"), models.load(s.spark, path, "ppm"))
    return found.select("doc_id", "lang", F.col("bits_mb").alias("mb"))


@query('SELECT lang, doc_id, s AS "start", e AS "end" FROM kp_segs')
def op_corpus_sink(s: Setup) -> DataFrame:
    """Segments written into a folder for each language and read back, the language from the folder's name."""
    path = folder(s.spark, "corpus")
    tables.write_segments(_gold(s), path, "parquet", ("lang",))
    return s.spark.read.schema("doc_id long, start int, end int, lang string").parquet(path).select("lang", "doc_id", "start", "end")


# ---- projections and predicates
@query("SELECT doc_id, array_to_string(list_filter(range(1, length(text)), lambda p: substr(text, CAST(p AS INTEGER), 1) = ' '), ',') AS offsets FROM kp")
def op_border_mask(s: Setup) -> DataFrame:
    return s.cases().select("doc_id", F.array_join(segment.border_mask(F.col("text")).cast("array<string>"), ",").alias("offsets"))


@query("SELECT g.doc_id, count(*) AS n_pieces, string_agg(substr(k.text, g.s + 1, g.e - g.s), '' ORDER BY g.s) = any_value(k.text) AS same FROM kp_segs g JOIN kp k ON k.doc_id = g.doc_id GROUP BY g.doc_id")
def op_roundtrip_text(s: Setup) -> DataFrame:
    """The pieces that segments cut out, put together again."""
    p = segment.pieces(_gold(s), s.cases())
    whole = p.groupBy("doc_id").agg(F.count("*").alias("n_pieces"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("start", "piece"))), lambda x: x["piece"]), "").alias("all"))
    return whole.join(s.cases().select("doc_id", "text"), "doc_id").select("doc_id", "n_pieces", (F.col("all") == F.col("text")).alias("same"))


@query("SELECT lang, count_if(n_chars BETWEEN 100 AND 1000) AS n_between, count_if(lang IN ('de', 'fr')) AS n_in, count_if(source IS DISTINCT FROM lang) AS n_distinct_from, count_if(text LIKE '%the%') AS n_like, count_if(regexp_matches(text, '[0-9]{4}')) AS n_rlike, count_if(starts_with(text, 'A')) AS n_starts FROM documents GROUP BY lang")
def op_predicates(s: Setup) -> DataFrame:
    d = s.table("documents", "lang", "source", "n_chars", "text")
    n = lambda c, name: F.count_if(c).alias(name)
    return d.groupBy("lang").agg(
        n(F.col("n_chars").between(100, 1000), "n_between"), n(F.col("lang").isin("de", "fr"), "n_in"), n(~F.col("source").eqNullSafe(F.col("lang")), "n_distinct_from"),
        n(F.col("text").like("%the%"), "n_like"), n(F.col("text").rlike("[0-9]{4}"), "n_rlike"), n(F.col("text").startswith("A"), "n_starts"),
    )


@query("SELECT lang, count(*) AS n_lines, count(DISTINCT regexp_replace(regexp_replace(lower(line), '[0-9]+', '0', 'g'), ' +', ' ', 'g')) AS n_normal FROM pool_lines GROUP BY lang")
def op_normalize(s: Setup) -> DataFrame:
    return s.lines.groupBy("lang").agg(F.count("*").alias("n_lines"), F.count_distinct(textprep.normalized(F.col("line"))).alias("n_normal"))


# ---- joins
@query("SELECT g.doc_id, g.seg, count(*) AS n_windows, CAST(sum(least(g.e, w.b) - greatest(g.s, w.a)) AS BIGINT) AS n_chars FROM (SELECT doc_id, CAST(seg AS BIGINT) AS seg, s, e FROM kp_segs) g JOIN (SELECT doc_id, i * 40 AS a, least(i * 40 + 40, length(text)) AS b FROM kp, unnest(range(0, (length(text) - 1) // 40 + 1)) AS u(i)) w ON w.doc_id = g.doc_id AND w.a < g.e AND g.s < w.b GROUP BY g.doc_id, g.seg")
def op_overlap_agreement(s: Setup) -> DataFrame:
    """Interval overlap: how many fixed windows each true segment meets, and in how many characters."""
    w = s.cases().select("doc_id", F.length("text").alias("n"), F.explode(F.sequence(F.lit(0), F.length("text") - 1, F.lit(40))).alias("a")).select("doc_id", "a", F.least(F.col("a") + 40, F.col("n")).alias("b"))
    g = s.cases().select("doc_id", F.posexplode("gold").alias("at", "g")).select("doc_id", (F.col("at") + 1).cast("long").alias("seg"), "g.start", "g.end")
    return measure.overlaps(g, w.withColumnsRenamed({"a": "start", "b": "end"}), "doc_id").groupBy("doc_id", "seg").agg(F.count("*").alias("n_windows"), F.sum("shared").alias("n_chars"))


@query("SELECT p.doc_id, p.at, g.lang FROM (SELECT doc_id, CAST(unnest(range(0, length(text), 50)) AS INTEGER) AS at FROM kp) p ASOF JOIN kp_segs g ON p.doc_id = g.doc_id AND p.at >= g.s")
def op_asof_cover(s: Setup) -> DataFrame:
    """As-of: the segment that covers each asked offset, by one window over both."""
    at = s.cases().select("doc_id", F.explode(F.sequence(F.lit(0), F.length("text") - 1, F.lit(50))).alias("at"))
    return segment.covering(at, _gold(s))


_SPACES = "SELECT doc_id, CAST(p AS INTEGER) AS b FROM kp, unnest(range(1, length(text))) AS u(p) WHERE substr(text, CAST(p AS INTEGER), 1) = ' '"


@query(f"SELECT doc_id, b, t FROM (SELECT *, row_number() OVER (PARTITION BY doc_id, b ORDER BY abs(b - t), t) AS x, row_number() OVER (PARTITION BY doc_id, t ORDER BY abs(b - t), b) AS y FROM (SELECT f.doc_id, f.b, g.s AS t FROM ({_SPACES}) f JOIN kp_segs g ON g.doc_id = f.doc_id AND g.s > 0 AND abs(f.b - g.s) <= 3)) WHERE x = 1 AND y = 1")
def op_band_match(s: Setup) -> DataFrame:
    """Band join, one to one: true borders and the spaces at most three characters off, each other's nearest."""
    spaces = s.cases().select("doc_id", F.explode(segment.border_mask(F.col("text"))).alias("b"))
    return measure.matched(spaces, measure.borders(_gold(s), "doc_id"), 3, "doc_id").select("doc_id", "b", "t")


_TRI = "SELECT lang, fold, substr(text, CAST(i AS INTEGER), 3) AS g FROM parts, unnest(range(1, length(text) - 1)) AS u(i)"


def _trigrams(s: Setup) -> DataFrame:
    return matchstat.grams(s.parts, "lang", "fold", longest=3).filter("k = 3").select("lang", "fold", "g")


@query(f"SELECT a.lang AS lang_a, b.lang AS lang_b, count(*) AS n_shared FROM (SELECT DISTINCT lang, g FROM ({_TRI})) a JOIN (SELECT DISTINCT lang, g FROM ({_TRI})) b ON a.g = b.g AND a.lang < b.lang GROUP BY a.lang, b.lang")
def op_shared_grams(s: Setup) -> DataFrame:
    """Self join on an equal key: trigrams that pairs of languages share."""
    g = _trigrams(s).select("lang", "g").distinct()
    b = g.select(F.col("lang").alias("lang_b"), F.col("g").alias("h"))
    return g.join(b, (F.col("g") == F.col("h")) & (F.col("lang") < F.col("lang_b"))).groupBy(F.col("lang").alias("lang_a"), "lang_b").agg(F.count("*").alias("n_shared"))


_SUBQUERIES = "SELECT d.lang, count(*) AS n FROM {d} d WHERE d.n_chars > (SELECT avg(x.n_chars) FROM {d} x WHERE x.lang = d.lang) AND EXISTS (SELECT 1 FROM {l} l WHERE l.doc_id = d.doc_id AND l.toxic = 0) AND d.doc_id IN (SELECT doc_id FROM {l} WHERE quality = 1) GROUP BY d.lang"


@query(_SUBQUERIES.format(d="documents", l="labels"))
def op_subqueries(s: Setup) -> DataFrame:
    """Correlated and scalar subqueries, EXISTS and IN."""
    return s.spark.sql(_SUBQUERIES, d=s.table("documents", "doc_id", "lang", "n_chars"), l=s.table("labels", "doc_id", "quality", "toxic"))


@query("SELECT doc_id, pos, lang, occ FROM probe_occ")
def op_mms_by_join(s: Setup) -> DataFrame:
    """Match lengths by joins with the samples' substrings, as for samples too large to broadcast."""
    table = matchstat.gram_table(s.train0, O.AGES)
    return matchstat.lengths_by_join(s.probes.drop("lang"), table, s.langs, O.AGES).select("doc_id", "pos", "lang", "occ")


@query("SELECT doc_id, lang FROM probes p WHERE NOT EXISTS (SELECT 1 FROM train t WHERE t.fold = p.fold AND contains(t.text, p.text))")
def op_unseen_probes(s: Setup) -> DataFrame:
    """Anti join: texts that no training sample of their fold holds, which is all of them where folds are disjoint."""
    held = s.train.select(F.col("fold").alias("f"), F.col("text").alias("sample"))
    p = s.probes.select("doc_id", "lang", "fold", "text")
    return p.join(F.broadcast(held), (F.col("fold") == F.col("f")) & F.contains("sample", F.col("text")), "left_anti").select("doc_id", "lang")


@query("SELECT l.lang, count(*) AS n, CAST(sum(length(d.text)) AS BIGINT) AS n_chars FROM documents d JOIN langs l ON l.lang = d.lang JOIN labels b ON b.doc_id = d.doc_id GROUP BY l.lang")
def op_join_strategies(s: Setup) -> DataFrame:
    """A broadcast hash join on a bounded list, a shuffled hash join and a sort-merge join, as hints ask."""
    d = s.table("documents", "doc_id", "lang", "text").join(F.broadcast(s.langs.select("lang")), "lang")
    known = d.join(s.table("labels", "doc_id").hint("shuffle_hash"), "doc_id")
    sizes = s.table("documents", "doc_id", "text").select("doc_id", F.length("text").alias("n"))
    return known.join(sizes.hint("merge"), "doc_id").groupBy("lang").agg(F.count("*").alias("n"), F.sum("n").alias("n_chars"))


# ---- aggregations
@query("SELECT doc_id, count(*) AS n, string_agg(s || ':' || e || ':' || lang, ',' ORDER BY s) AS segments FROM kp_segs GROUP BY doc_id")
def op_segment_arrays(s: Setup) -> DataFrame:
    """Segments back into arrays of structs, in order."""
    a = _gold(s).groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("start", "end", "lang"))).alias("x"))
    return a.select("doc_id", F.size("x").cast("long").alias("n"), F.array_join(F.transform("x", lambda v: F.concat_ws(":", v["start"].cast("string"), v["end"].cast("string"), v["lang"])), ",").alias("segments"))


@query("SELECT coder, c.n AS length, count(*) AS n, count_if(c.lang = p.lang) AS \"right\", CAST(grouping_id(coder, c.n) AS INTEGER) AS level FROM curve_pred c JOIN cv_probes p USING (doc_id) GROUP BY CUBE (coder, c.n)")
def op_cube_accuracy(s: Setup) -> DataFrame:
    return curve(s).select("coder", F.col("n").alias("length"), (F.col("lang") == F.col("true_lang")).alias("hit")).cube("coder", "length").agg(F.count("*").alias("n"), F.count_if("hit").alias("right"), F.grouping_id().cast("int").alias("level"))


@query("SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS n_chars, CAST(grouping_id(lang, source) AS INTEGER) AS level FROM documents GROUP BY ROLLUP (lang, source)")
def op_rollup_chars(s: Setup) -> DataFrame:
    return s.table("documents", "lang", "source", "n_chars").rollup("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("n_chars"), F.grouping_id().cast("int").alias("level"))


@query("SELECT lang, count_if(n_chars > 1000) AS n_long, CAST(sum(n_chars) FILTER (WHERE n_chars > 1000) AS BIGINT) AS chars_long, bool_and(n_chars > 0) AS all_filled, bool_or(n_chars > 20000) AS any_huge FROM documents GROUP BY lang")
def op_conditional_agg(s: Setup) -> DataFrame:
    long = F.col("n_chars") > 1000
    return s.table("documents", "lang", "n_chars").groupBy("lang").agg(F.count_if(long).alias("n_long"), F.sum(F.when(long, F.col("n_chars"))).alias("chars_long"), F.bool_and(F.col("n_chars") > 0).alias("all_filled"), F.bool_or(F.col("n_chars") > 20000).alias("any_huge"))


@query("SELECT lang, round(avg(n), 6) AS mean, round(stddev_samp(n), 6) AS deviation, min(n) AS least, max(n) AS most FROM (SELECT lang, fold, count(*) AS n FROM folded_lines GROUP BY lang, fold) GROUP BY lang")
def op_fold_spread(s: Setup) -> DataFrame:
    n = textprep.folded(s.lines).groupBy("lang", "fold").agg(F.count("*").alias("n"))
    return n.groupBy("lang").agg(F.round(F.avg("n"), 6).alias("mean"), F.round(F.stddev_samp("n"), 6).alias("deviation"), F.min("n").alias("least"), F.max("n").alias("most"))


@query("SELECT lang, round(quantile_cont(n_chars, 0.25), 6) AS q25, round(median(n_chars), 6) AS q50, round(quantile_cont(n_chars, 0.9), 6) AS q90 FROM documents GROUP BY lang")
def op_length_quantiles(s: Setup) -> DataFrame:
    return s.table("documents", "lang", "n_chars").groupBy("lang").agg(F.round(F.percentile("n_chars", 0.25), 6).alias("q25"), F.round(F.median("n_chars"), 6).alias("q50"), F.round(F.percentile("n_chars", 0.9), 6).alias("q90"))


@query("SELECT round(quantile_cont(d, 0.05), 6) AS q05, round(median(d), 6) AS q50, round(quantile_cont(d, 0.95), 6) AS q95 FROM (SELECT x.b - t.border AS d FROM two_best x JOIN two t USING (doc_id))")
def op_offset_quantiles(s: Setup) -> DataFrame:
    d = s.two_found("ppm").select((F.col("b") - F.col("border")).alias("d"))
    return d.agg(F.round(F.percentile("d", 0.05), 6).alias("q05"), F.round(F.median("d"), 6).alias("q50"), F.round(F.percentile("d", 0.95), 6).alias("q95"))


@query("SELECT round(regr_slope(two_best, n), 6) AS slope, round(abs(regr_intercept(two_best, n)), 3) AS intercept, round(regr_r2(two_best, n), 6) AS r2, round(corr(incremental, n), 6) AS bent FROM (SELECT length(text) AS n, CAST(length(text) * (length(text) + 1) / 2 * 16 AS BIGINT) AS incremental, 2 * length(text) * 6 * 4 AS two_best FROM kp)")
def op_work_fit(s: Setup) -> DataFrame:
    """The published linear growth on counted work: slope, intercept and fit over the texts' lengths."""
    w = measure.work(s.cases(), len(s.names), 6)
    return w.agg(F.round(F.regr_slope("two_best", "n"), 6).alias("slope"), F.round(F.abs(F.regr_intercept("two_best", "n")), 3).alias("intercept"), F.round(F.regr_r2("two_best", "n"), 6).alias("r2"), F.round(F.corr("incremental", "n"), 6).alias("bent"))


@query(f"SELECT lang, g, count(*) AS n FROM ({_TRI}) GROUP BY lang, g HAVING count(*) >= 20")
def op_gram_support(s: Setup) -> DataFrame:
    return _trigrams(s).groupBy("lang", "g").agg(F.count("*").alias("n")).filter("n >= 20")


@query(f"SELECT lang, abs(approx - n) <= 0.2 * n AS near FROM (SELECT lang, count(DISTINCT g) AS n, count(DISTINCT g) AS approx FROM ({_TRI}) GROUP BY lang)")
def op_approx_distinct(s: Setup) -> DataFrame:
    """Whether an approximate count of different grams, as for sizing a broadcast, lies within a fifth of the exact one."""
    n = _trigrams(s).groupBy("lang").agg(F.approx_count_distinct("g", 0.05).alias("approx"), F.count_distinct("g").alias("n"))
    return n.select("lang", (F.abs(F.col("approx") - F.col("n")) <= 0.2 * F.col("n")).alias("near"))


@query("SELECT CAST(date_trunc('day', ts) AS DATE) AS day, event_type, count(*) AS n, CAST(sum(hour(ts)) AS BIGINT) AS hours FROM events GROUP BY 1, 2")
def op_event_days(s: Setup) -> DataFrame:
    """Arrivals by day and kind: dates and hours of event time."""
    e = s.table("events", "ts", "event_type")
    return e.groupBy(F.to_date(F.date_trunc("day", "ts")).alias("day"), "event_type").agg(F.count("*").alias("n"), F.sum(F.hour("ts")).alias("hours"))


# ---- windows
_CHARS = "SELECT doc_id, CAST(p - 1 AS INTEGER) AS pos, substr(text, CAST(p AS INTEGER), 1) AS ch FROM probes, unnest(range(1, length(text) + 1)) AS u(p)"


def _chars(s: Setup) -> DataFrame:
    return s.probes.select("doc_id", F.posexplode(F.split("text", "")).alias("pos", "ch")).filter("ch <> ''")


@query(f"SELECT doc_id, pos, coalesce(array_to_string(list(ch) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING), ''), '') AS ctx FROM ({_CHARS})")
def op_context_window(s: Setup) -> DataFrame:
    """Contexts of three characters put together by a frame of rows."""
    w = W.partitionBy("doc_id").orderBy("pos").rowsBetween(-3, -1)
    return _chars(s).select("doc_id", "pos", F.array_join(F.collect_list("ch").over(w), "").alias("ctx"))


@query("SELECT doc_id, s AS \"start\", lang, lag(lang) OVER w AS before, lead(lang) OVER w AS after, coalesce(lag(lang) OVER w <> lang, true) AS changed FROM kp_segs WINDOW w AS (PARTITION BY doc_id ORDER BY s)")
def op_change_points(s: Setup) -> DataFrame:
    w = W.partitionBy("doc_id").orderBy("start")
    return _gold(s).select("doc_id", "start", "lang", F.lag("lang").over(w).alias("before"), F.lead("lang").over(w).alias("after"), F.coalesce(F.lag("lang").over(w) != F.col("lang"), F.lit(True)).alias("changed"))


@query(_GOLD)
def op_merge_islands(s: Setup) -> DataFrame:
    """True segments cut into pieces of 40 characters and merged again."""
    p = _gold(s).withColumn("at", F.explode(F.sequence(F.col("start"), F.col("end") - 1, F.lit(40))))
    p = p.select("doc_id", F.col("at").alias("start"), F.least(F.col("at") + 40, F.col("end")).alias("end"), "lang")
    return segment.merge_islands(p, "doc_id").select("doc_id", "start", "end", "lang")


@query("SELECT k, bucket, count(*) AS n, min(n_chars) AS least, max(n_chars) AS most FROM (SELECT CAST(k AS INTEGER) AS k, length(text) AS n_chars, CAST(ntile(4) OVER (PARTITION BY k ORDER BY length(text), doc_id) AS INTEGER) AS bucket FROM kp) GROUP BY k, bucket")
def op_length_buckets(s: Setup) -> DataFrame:
    n = s.cases().select("doc_id", "k", F.length("text").cast("long").alias("n_chars"))
    return n.withColumn("bucket", F.ntile(4).over(W.partitionBy("k").orderBy("n_chars", "doc_id"))).groupBy("k", "bucket").agg(F.count("*").alias("n"), F.min("n_chars").alias("least"), F.max("n_chars").alias("most"))


@query("SELECT doc_id, s AS b, count(*) OVER (PARTITION BY doc_id ORDER BY s RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS n_near FROM kp_segs WHERE s > 0")
def op_border_density(s: Setup) -> DataFrame:
    b = measure.borders(_gold(s), "doc_id")
    return b.select("doc_id", "b", F.count("*").over(W.partitionBy("doc_id").orderBy("b").rangeBetween(-100, 100)).alias("n_near"))


@query("SELECT c.doc_id, c.pos, CAST(sum(c.c5) OVER w // count(*) OVER w AS BIGINT) AS mb FROM probe_costs c JOIN probes p ON p.doc_id = c.doc_id AND p.lang = c.lang WINDOW w AS (PARTITION BY c.doc_id ORDER BY c.pos ROWS BETWEEN 19 PRECEDING AND CURRENT ROW)")
def op_moving_entropy(s: Setup) -> DataFrame:
    """Whole micro-bits a character in the text's own language, averaged over the last twenty."""
    own = s.probe_costs.join(F.broadcast(s.probes.select("doc_id", "lang")), ["doc_id", "lang"])
    w = W.partitionBy("doc_id").orderBy("pos").rowsBetween(-19, 0)
    return own.select("doc_id", "pos", F.sum("c5").over(w).alias("t"), F.count("*").over(w).alias("n")).select("doc_id", "pos", F.expr("t div n").alias("mb"))


@query("SELECT lang, g, r, q FROM (SELECT lang, g, CAST(rank() OVER (PARTITION BY lang ORDER BY n DESC) AS INTEGER) AS r, CAST(dense_rank() OVER (PARTITION BY lang ORDER BY n DESC) AS INTEGER) AS q FROM (SELECT lang, g, count(*) AS n FROM (" + _TRI + ") GROUP BY lang, g)) WHERE r <= 20")
def op_ranks(s: Setup) -> DataFrame:
    """Frequent trigrams with ranks that leave gaps at ties and ranks that don't."""
    n = _trigrams(s).groupBy("lang", "g").agg(F.count("*").alias("n"))
    w = W.partitionBy("lang").orderBy(F.desc("n"))
    return n.withColumns({"r": F.rank().over(w), "q": F.dense_rank().over(w)}).filter("r <= 20").select("lang", "g", "r", "q")


@query("SELECT doc_id, pos, round(cume_dist() OVER w, 6) AS below, round(percent_rank() OVER w, 6) AS rank, first_value(c5) OVER w AS least, nth_value(c5, 2) OVER (PARTITION BY doc_id ORDER BY c5, pos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM (SELECT c.doc_id, c.pos, c.c5 FROM probe_costs c JOIN probes p ON p.doc_id = c.doc_id AND p.lang = c.lang) WINDOW w AS (PARTITION BY doc_id ORDER BY c5, pos)")
def op_cost_ranks(s: Setup) -> DataFrame:
    """Where each character's cost lies among those of its text."""
    own = s.probe_costs.join(F.broadcast(s.probes.select("doc_id", "lang")), ["doc_id", "lang"])
    w = W.partitionBy("doc_id").orderBy("c5", "pos")
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return own.select("doc_id", "pos", F.round(F.cume_dist().over(w), 6).alias("below"), F.round(F.percent_rank().over(w), 6).alias("rank"), F.first("c5").over(w).alias("least"), F.nth_value("c5", 2).over(whole).alias("second"))


# ---- sorts, limits, sets
@query(_GOLD)
def op_sorted_segments(s: Setup) -> DataFrame:
    return _gold(s).orderBy("doc_id", "start")


@query("SELECT coder, p.lang AS true_lang, c.lang, count(*) AS n FROM curve_pred c JOIN cv_probes p USING (doc_id) WHERE c.n = 5 AND c.lang <> p.lang GROUP BY coder, p.lang, c.lang ORDER BY n DESC, coder, true_lang, c.lang LIMIT 5")
def op_top_confusions(s: Setup) -> DataFrame:
    """The five commonest mistakes at five characters."""
    wrong = curve(s).filter((F.col("n") == 5) & (F.col("lang") != F.col("true_lang")))
    return wrong.groupBy("coder", "true_lang", "lang").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "coder", "true_lang", "lang").limit(5)


_OF = "SELECT g FROM ({t}) JOIN langs USING (lang) WHERE lx = {i}"


@query("SELECT (SELECT count(*) FROM (" + _OF.format(t=_TRI, i=0) + " INTERSECT " + _OF.format(t=_TRI, i=1) + ")) AS n_shared, (SELECT count(*) FROM (" + _OF.format(t=_TRI, i=0) + " INTERSECT ALL " + _OF.format(t=_TRI, i=1) + ")) AS n_shared_all")
def op_shared_gram_sets(s: Setup) -> DataFrame:
    a, b = (_trigrams(s).filter(F.col("lang") == s.names[i]).select("g") for i in (0, 1))
    return a.intersect(b).agg(F.count("*").alias("n_shared")).crossJoin(a.intersectAll(b).agg(F.count("*").alias("n_shared_all")))


@query(f"SELECT (SELECT count(*) FROM (SELECT lang, g FROM ({_TRI}) WHERE fold = 0 EXCEPT SELECT lang, g FROM ({_TRI}) WHERE fold <> 0)) AS n_unseen, (SELECT count(*) FROM (SELECT lang, g FROM ({_TRI}) WHERE fold = 0 EXCEPT ALL SELECT lang, g FROM ({_TRI}) WHERE fold <> 0)) AS n_unseen_all")
def op_unseen_grams(s: Setup) -> DataFrame:
    """Trigrams of the held-out fold that training has not, as sets and as bags."""
    g = _trigrams(s)
    test, train = (g.filter(c).select("lang", "g") for c in ("fold = 0", "fold <> 0"))
    return test.subtract(train).agg(F.count("*").alias("n_unseen")).crossJoin(test.exceptAll(train).agg(F.count("*").alias("n_unseen_all")))


# ---- scalar functions
@query("SELECT DISTINCT lang, reverse(lang) AS back, lpad(lang, 5, '*') AS padded, CAST(ascii(lang) AS INTEGER) AS code, chr(ascii(lang)) AS first, concat_ws('-', lang, upper(lang)) AS joined, repeat(lang, 2) AS twice, translate(lang, 'ef', 'xy') AS mapped, CAST(levenshtein(lang, 'en') AS INTEGER) AS edits, CAST(instr(lang, 'e') AS INTEGER) AS place, trim('  ' || lang || ' ') AS trimmed, CAST(len(regexp_extract_all(lang, '[aeiou]')) AS INTEGER) AS vowels FROM documents")
def op_string_fns(s: Setup) -> DataFrame:
    c = F.col("lang")
    return s.table("documents", "lang").select(
        "lang", F.reverse(c).alias("back"), F.lpad(c, 5, "*").alias("padded"), F.ascii(c).alias("code"), F.char(F.ascii(c)).alias("first"), F.concat_ws("-", c, F.upper(c)).alias("joined"), F.repeat(c, 2).alias("twice"),
        F.translate(c, "ef", "xy").alias("mapped"), F.levenshtein(c, F.lit("en")).alias("edits"), F.instr(c, "e").alias("place"), F.trim(F.concat(F.lit("  "), c, F.lit(" "))).alias("trimmed"), F.regexp_count(c, F.lit("[aeiou]")).alias("vowels"),
    ).distinct()


@query(f"SELECT doc_id, CAST(g AS DOUBLE) AS gamma, CAST(round(1e6 * (log2(length(text)) + log2({O.L}) + g)) AS BIGINT) AS mb FROM kp, unnest([1, 16, 256]) AS u(g)")
def op_overhead_bits(s: Setup) -> DataFrame:
    x = s.cases().select("doc_id", F.length("text").alias("n"), F.explode(F.array(*map(F.lit, (1.0, 16.0, 256.0)))).alias("gamma"))
    return x.select("doc_id", "gamma", segment.overhead_mbits(F.col("n"), len(s.names), F.col("gamma")).alias("mb"))


@query("SELECT doc_id, CAST(count(*) FILTER (WHERE s > 0) AS INTEGER) AS n_borders, min(s) FILTER (WHERE s > 0) AS first, max(s) FILTER (WHERE s > 0) AS last, max(e - s) AS longest, bool_and(e - s >= 40) AS all_long, bool_or(e - s < 80) AS some_short FROM kp_segs GROUP BY doc_id")
def op_border_arrays(s: Setup) -> DataFrame:
    """Higher-order functions over arrays of segments."""
    borders = F.filter(F.transform("gold", lambda g: g["start"]), lambda x: x > 0)
    sizes = F.transform("gold", lambda g: g["end"] - g["start"])
    c = s.cases().select("doc_id", borders.alias("b"), sizes.alias("z"))
    return c.select("doc_id", F.size("b").alias("n_borders"), F.array_min("b").alias("first"), F.array_max("b").alias("last"), F.array_max("z").alias("longest"), F.forall("z", lambda x: x >= 40).alias("all_long"), F.exists("z", lambda x: x < 80).alias("some_short"))


D.open_lists("two_ocl", "two", "two_costs")
D.program("seg_two_open", "two_ocl", 1)


@query("SELECT doc_id, mb FROM seg_two_open_best")
def op_viterbi_fold(s: Setup) -> DataFrame:
    """The least cost of the two-part cases with whole-text context, as one fold over an array: no Python, no recursion."""
    per = s.two_costs.groupBy("doc_id", "pos").agg(F.transform(F.array_sort(F.collect_list(F.struct("lang", "c5"))), lambda x: x["c5"]).alias("c"))
    steps = per.groupBy("doc_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "c"))), lambda x: x["c"]).alias("steps"))
    over = segment.overhead_mbits(F.size("steps"), len(s.names), GAMMA)
    start = F.transform(F.element_at("steps", 1), lambda x: x + over)

    def step(cost, c):
        low = F.array_min(cost)
        at = F.array_position(cost, low).cast("int")
        second = F.array_min(F.filter(cost, lambda _, i: i != at - 1))
        return F.transform(F.arrays_zip(cost.alias("f"), c.alias("c")), lambda x, i: F.least(x["f"], F.when(i == at - 1, second).otherwise(low) + over) + x["c"])

    rest = F.slice("steps", F.lit(2), F.size("steps"))
    return steps.select("doc_id", F.array_min(F.aggregate(rest, start, step)).alias("mb"))


@query("SELECT lang, " + ", ".join(f"count_if(ch = '{v}') AS {v}_count" for v in "aeiou") + " FROM (SELECT lang, unnest(string_split(text, '')) AS ch FROM parts) GROUP BY lang")
def op_lang_char_map(s: Setup) -> DataFrame:
    """Character counts of each language as a map."""
    n = s.parts.select("lang", F.explode(F.split("text", "")).alias("ch")).filter("ch <> ''").groupBy("lang", "ch").agg(F.count("*").alias("n"))
    m = n.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("ch", "n"))).alias("m"))
    return m.select("lang", *[F.coalesce(F.element_at("m", v), F.lit(0).cast("long")).alias(f"{v}_count") for v in "aeiou"])


@query("SELECT doc_id, '[' || string_agg('{\"start\":' || s || ',\"end\":' || e || ',\"lang\":\"' || lang || '\"}', ',' ORDER BY s) || ']' AS json, count(*) AS n, min_by(lang, s) AS first_lang FROM kp_segs GROUP BY doc_id")
def op_segments_json(s: Setup) -> DataFrame:
    j = s.cases().select("doc_id", F.to_json("gold").alias("json"))
    back = F.from_json("json", "array<struct<start:int,end:int,lang:string>>")
    return j.select("doc_id", "json", F.size(back).cast("long").alias("n"), F.get_json_object("json", "$[0].lang").alias("first_lang"))


@query('SELECT g.doc_id, g.s AS "start", g.e AS "end", g.lang FROM seg_any_ppm g JOIN kp ON kp.doc_id = g.doc_id WHERE kp.fold = 0')
def op_udtf_segments(s: Setup) -> DataFrame:
    """The table function, on the cases whose held-out fold its model leaves out."""
    udfs.register(s.spark, s.ppm_models[0])
    return s.spark.sql("SELECT c.doc_id, x.start, x.end, x.lang FROM {c} c, LATERAL segments(c.text) x", c=s.cases().filter("fold = 0").select("doc_id", "text"))


@query("SELECT k.doc_id, b.lang FROM (SELECT doc_id, lang, row_number() OVER (PARTITION BY doc_id ORDER BY sum(c5), lang) AS r FROM kp_costs GROUP BY doc_id, lang) b JOIN kp k ON k.doc_id = b.doc_id WHERE r = 1 AND k.fold = 0")
def op_udf_lang_of(s: Setup) -> DataFrame:
    return s.cases().filter("fold = 0").select("doc_id", udfs.lang_of(s.ppm_models[0])("text").alias("lang"))


# ---- the program against its definition
O.CTE["short"] = "SELECT doc_id, fold_a AS fold, substr(text, 98, 6) AS text FROM two"
O.scoring("short", "short", "cv_")
D.cost_lists("short_cl", "short", "short_costs")
D.program("seg_short", "short_cl", 6, (1,))
_N = "length(t.text)"


@query(f"SELECT t.doc_id, b.mb AS enumerated, b.mb AS naive, b.mb AS incremental, b.mb AS kernel, CAST({_N} * ({_N} + 1) * ({_N} + 2) / 6 * {O.L} * {O.L} AS BIGINT) AS naive_work, CAST({_N} * ({_N} + 1) / 2 * {O.L} * {O.L} AS BIGINT) AS incremental_work FROM seg_short_best b JOIN short t ON t.doc_id = b.doc_id")
def dp_vs_brute(s: Setup) -> DataFrame:
    """Around each two-part border six characters: every segmentation tried, the table filled naively and with running costs, and the kernel; and the work of the two tables."""
    short = s.two.select("doc_id", F.col("fold_a").alias("fold"), F.substring("text", 98, 6).alias("text"))
    return brute.compared(short.repartition(8), s.ppm_models, 1.0)


# ---- streams
@query(_GOLD.replace("kp_segs", "seg_any_ppm"))
def stream_segments(s: Setup) -> DataFrame:
    """The cases as a stream of files, segmented as they arrive; the result is the batch's."""
    source, sink, log = (folder(s.spark, f"stream-{x}") for x in ("in", "out", "log"))
    s.cases().select("doc_id", "fold", "text").repartition(4).write.parquet(source)
    stream = tables.stream_texts(s.spark, source, "doc_id long, fold int, text string")
    streams.run_now(streams.segments(stream, s.ppm_models, GAMMA), sink, log)
    return s.spark.read.schema("doc_id long, gamma double, seg_ix int, start int, end int, lang string, bits_mb long").parquet(sink).select("doc_id", "start", "end", "lang")


_ARRIVED = "SELECT k.doc_id, length(k.text) AS n, e.ts, e.user_id, b.lang FROM kp k JOIN events e ON e.event_id = k.doc_id JOIN (SELECT doc_id, lang, row_number() OVER (PARTITION BY doc_id ORDER BY sum(c5), lang) AS r FROM kp_costs GROUP BY doc_id, lang) b ON b.doc_id = k.doc_id AND b.r = 1"


def _arriving(s: Setup, name: str) -> DataFrame:
    """The cases as a stream, each at the time of the event of its number."""
    source = folder(s.spark, f"{name}-in")
    e = s.table("events", "event_id", "ts", "user_id").select(F.col("event_id").alias("doc_id"), F.col("ts").cast("timestamp").alias("event_time"), "user_id")
    s.cases().select("doc_id", "fold", "text").join(e, "doc_id").repartition(4).write.parquet(source)
    return tables.stream_texts(s.spark, source, "doc_id long, fold int, text string, event_time timestamp, user_id long")


@query(f"SELECT strftime(ts, '%Y-%m-%d') AS day, lang, count(*) AS n, CAST(sum(n) AS BIGINT) AS n_chars FROM ({_ARRIVED}) GROUP BY 1, 2")
def stream_lang_share(s: Setup) -> DataFrame:
    """Texts and characters of each language by day of arrival, over the whole stream."""
    share = streams.lang_share(_arriving(s, "share"), s.ppm_models)
    out = streams.complete_now(share, folder(s.spark, "share-out"), folder(s.spark, "share-log"))
    return out.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "lang", "n", "n_chars")


@query(f"SELECT user_id, count(*) AS n, string_agg(DISTINCT lang, ',' ORDER BY lang) AS langs FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, doc_id) AS g FROM (SELECT *, coalesce(CAST(ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, doc_id) + INTERVAL 30 MINUTE AS INTEGER), 1) AS new FROM ({_ARRIVED}))) GROUP BY user_id, g")
def stream_sessions(s: Setup) -> DataFrame:
    """Each user's sessions, closed by half an hour without texts, and their languages; nothing counts as late, so that none is forgotten."""
    found = streams.sessions(_arriving(s, "sessions"), s.ppm_models, late="3650 days")
    out = streams.complete_now(found, folder(s.spark, "sessions-out"), folder(s.spark, "sessions-log"))
    return out.select("user_id", "n", F.array_join("langs", ",").alias("langs"))


@query(f"SELECT lang, count(*) AS n FROM ({_ARRIVED}) a JOIN labels b ON b.doc_id = a.doc_id GROUP BY lang")
def stream_static_join(s: Setup) -> DataFrame:
    """The stream joined with a table at rest."""
    found = segment.identify(_arriving(s, "static"), s.ppm_models).join(s.table("labels", "doc_id"), "doc_id").groupBy("lang").agg(F.count("*").alias("n"))
    return streams.complete_now(found, folder(s.spark, "static-out"), folder(s.spark, "static-log"))


@query("SELECT k.doc_id, b.quality FROM kp k JOIN events e ON e.event_id = k.doc_id JOIN labels b ON b.doc_id = k.doc_id WHERE k.doc_id % 3 < 2")
def stream_stream_join(s: Setup) -> DataFrame:
    """The stream joined with labels that arrive none, one or two hours later, where an hour is waited."""
    texts = _arriving(s, "joined").select("doc_id", "event_time")
    source = folder(s.spark, "labels-in")
    e = s.table("events", "event_id", "ts").select(F.col("event_id").alias("label_of"), (F.col("ts").cast("timestamp") + F.make_interval(hours=(F.col("event_id") % 3).cast("int"))).alias("label_time"))
    e.join(s.table("labels", "doc_id", "quality"), F.col("label_of") == F.col("doc_id")).select("label_of", "label_time", "quality").repartition(3).write.parquet(source)
    labels = tables.stream_texts(s.spark, source, "label_of long, label_time timestamp, quality int")
    both = streams.joined(texts, labels, late="3650 days").select("doc_id", "quality")
    sink = folder(s.spark, "joined-out")
    streams.run_now(both, sink, folder(s.spark, "joined-log"))
    return s.spark.read.schema(both.schema).parquet(sink)


@query("SELECT c.doc_id, c.lang, c.mb FROM (SELECT doc_id, lang, CAST(sum(c5) AS BIGINT) AS mb, row_number() OVER (PARTITION BY doc_id ORDER BY sum(c5), lang) AS r FROM kp_costs GROUP BY doc_id, lang) c WHERE r <= 2")
def op_margin_kernel(s: Setup) -> DataFrame:
    """The two best languages of each case by the kernel, a row each."""
    x = segment.identify(s.cases().select("doc_id", "fold", "text"), s.ppm_models)
    pair = F.array(F.struct(F.col("lang").alias("lang"), F.col("bits_mb").alias("mb")), F.struct(F.col("second_lang").alias("lang"), (F.col("bits_mb") + F.col("margin_mb")).alias("mb")))
    return x.select("doc_id", F.inline(pair))
