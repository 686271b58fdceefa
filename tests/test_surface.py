"""SQL functions, streams, model store, sources."""

from langseg.functions import udfs
from langseg.operators import models, segment
from langseg.sources import tables
from langseg.streaming import streams

MODEL = models.pack({"x": "abababaabb" * 4, "y": "cdcdccdd" * 4}, "ppm", 5)


def test_sql_functions(spark):
    udfs.register(spark, MODEL)
    spark.createDataFrame([(1, "abab" * 10 + "cdcd" * 10), (2, ""), (3, None)], "doc_id long, text string").createOrReplaceTempView("t")
    rows = spark.sql("SELECT t.doc_id, s.start, s.end, s.lang FROM t, LATERAL segments(t.text) s ORDER BY 1, 2").collect()
    assert [(r[0], r[1], r[2], r[3]) for r in rows] == [(1, 0, 40, "x"), (1, 40, 80, "y")]
    assert spark.sql("SELECT lang_of('abab')").first()[0] == "x"
    assert spark.sql("SELECT code_length_agg(text) FROM t").first()[0] > 0
    assert [r[0] for r in spark.sql("SELECT segment_json(text, 16D) FROM t ORDER BY doc_id").collect()] == ['[{"start": 0, "end": 40, "lang": "x"}, {"start": 40, "end": 80, "lang": "y"}]', "[]", None]
    assert spark.sql("SELECT f_score(0.5D, 0.5D), overhead_mb(8L, 4, 16D)").first() == (0.5, 21_000_000)


def test_stream_equals_batch(spark, tmp_path):
    rows = [(i, "abab" * (5 + i) + "cdcd" * 8) for i in range(8)]
    for i in range(4):
        spark.createDataFrame(rows[2 * i : 2 * i + 2], "doc_id long, text string").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    s = tables.stream_texts(spark, str(tmp_path / "in"), "doc_id long, text string")
    streams.run_now(streams.segments(s, {0: MODEL}), str(tmp_path / "out"), str(tmp_path / "cp"))
    got = sorted(map(tuple, spark.read.parquet(str(tmp_path / "out")).collect()))
    want = sorted(map(tuple, segment.segment(spark.read.parquet(str(tmp_path / "in")), {0: MODEL}).collect()))
    assert got == want and len(got) == 16


def test_model_store(spark, tmp_path):
    models.save(spark, {0: MODEL}, str(tmp_path / "m"))
    back = models.load(spark, str(tmp_path / "m"), "ppm")
    t = spark.createDataFrame([(1, "ababcdcd" * 5)], "doc_id long, text string")
    assert segment.segment(t, back).collect() == segment.segment(t, {0: MODEL}).collect()


def test_sources(spark, tmp_path):
    df = spark.createDataFrame([(1, 'a "b"\nc'), (2, "é")], tables.TEXT_SCHEMA)
    for fmt in ("parquet", "json"):
        tables.write_segments(df, str(tmp_path / fmt), fmt)
        assert sorted(map(tuple, tables.read_texts(spark, str(tmp_path / fmt), fmt).collect())) == [(1, 'a "b"\nc'), (2, "é")]


def test_copies_in_streams_and_growing_texts(spark, tmp_path):
    from pyspark.sql import functions as F

    rows = [(i, "abab" * 4 if i % 3 else "cdcd" * 4, f"2024-01-01 0{i}:00:00") for i in range(6)]
    spark.createDataFrame(rows, "doc_id long, text string, at string").select("doc_id", "text", F.to_timestamp("at").alias("event_time")).coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = tables.stream_texts(spark, str(tmp_path / "in"), "doc_id long, text string, event_time timestamp")
    streams.run_now(streams.without_copies(stream, "2 days"), str(tmp_path / "out"), str(tmp_path / "log"))
    assert sorted(r["text"] for r in spark.read.parquet(str(tmp_path / "out")).collect()) == ["abab" * 4, "cdcd" * 4]
    turns = [(1, t, text) for t, text in enumerate(["abab" * 200, "cdcd" * 150, "abab" * 100, "cdcd" * 1200, ""])]
    for t in turns:
        spark.createDataFrame([t], "conv_id long, turn long, text string").coalesce(1).write.mode("append").parquet(str(tmp_path / "turns"))
    grown = streams.growing(tables.stream_texts(spark, str(tmp_path / "turns"), "conv_id long, turn long, text string"), MODEL)
    streams.run_now(grown, str(tmp_path / "grown"), str(tmp_path / "log2"))
    got = sorted(map(tuple, spark.read.parquet(str(tmp_path / "grown")).select("start", "end", "lang").collect()))
    whole = "".join(t[2] + "\n" for t in turns[:-1])
    assert got[0][0] == 0 and got[-1][1] == len(whole) and all(a[1] == b[0] for a, b in zip(got, got[1:]))
    want = segment.segment(spark.createDataFrame([(1, whole)], "doc_id long, text string"), {0: MODEL}).collect()
    lang = lambda segs: "".join(x[2] * (x[1] - x[0]) for x in segs)
    same = sum(a == b for a, b in zip(lang(got), lang(sorted((r["start"], r["end"], r["lang"]) for r in want))))
    assert same >= 0.99 * len(whole)


def test_every_occurrence_of_a_passage(spark):
    from langseg.operators import workloads

    docs = spark.createDataFrame([(1, "fr", 20, "un deux un deux deux"), (2, "en", 3, "un"), (3, "de", 0, None)], "doc_id long, lang string, n_chars long, text string")
    items = spark.createDataFrame([(7, "un"), (8, "deux"), (9, "deux"), (10, "")], "item_id long, text string")
    got = sorted(map(tuple, workloads.embedded_gold(docs, items).collect()))
    assert got == [(1, "fr", 20, 7, 0, 2), (1, "fr", 20, 7, 8, 10)] + [(1, "fr", 20, i, s, s + 4) for i in (8, 9) for s in (3, 11, 16)]


def test_models_change_between_batches_and_late_rows_count(spark, tmp_path):
    from pyspark.sql import functions as F

    def arrive(i):
        spark.createDataFrame([(i, "abab" * 10 + "cdcd" * 10)], "doc_id long, text string").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        stream = tables.stream_texts(spark, str(tmp_path / "in"), "doc_id long, text string")
        streams.refreshed_now(stream, str(tmp_path / "m"), "ppm", str(tmp_path / "out"), str(tmp_path / "log"))

    models.save(spark, {0: MODEL}, str(tmp_path / "m"), "1")
    arrive(1)
    models.save(spark, {0: models.pack({"p": "abababaabb" * 4, "q": "cdcdccdd" * 4}, "ppm", 5)}, str(tmp_path / "m"), "2")
    arrive(2)
    got = sorted((r["doc_id"], r["model_version"], r["lang"]) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    assert got == [(1, "1", "x"), (1, "1", "y"), (2, "2", "p"), (2, "2", "q")]
    for i, at in enumerate(["2024-01-05 00:00:00", "2024-01-09 00:00:00", "2024-01-01 00:00:00", "2024-01-10 00:00:00"]):
        spark.createDataFrame([(i, "abab", at)], "doc_id long, text string, at string").select("doc_id", "text", F.to_timestamp("at").alias("event_time")).coalesce(1).write.mode("append").parquet(str(tmp_path / "timed"))
    share = streams.lang_share(tables.stream_texts(spark, str(tmp_path / "timed"), "doc_id long, text string, event_time timestamp"), {0: MODEL})
    q = streams.run_now(share.select(F.col("window.start").alias("day"), "lang", "n"), str(tmp_path / "share"), str(tmp_path / "log3"))
    days = {str(r["day"])[:10] for r in spark.read.parquet(str(tmp_path / "share")).collect()}
    assert streams.late_rows(q) == 1 and "2024-01-01" not in days and "2024-01-05" in days


def test_other_sources(spark, tmp_path):
    (tmp_path / "t").mkdir()
    (tmp_path / "t" / "a.txt").write_text("one\ntwo\n")
    assert sorted(r["text"] for r in tables.read_texts(spark, str(tmp_path / "t"), "text").collect()) == ["one", "two"]
    spark.createDataFrame([(1, 'a "b"\nc'), (2, "é")], tables.TEXT_SCHEMA).write.option("header", True).option("escape", '"').csv(str(tmp_path / "c"))
    assert sorted(map(tuple, tables.read_texts(spark, str(tmp_path / "c"), "csv").collect())) == [(1, 'a "b"\nc'), (2, "é")]
    s = tables.stream_rate(spark, 5)
    assert s.isStreaming and s.columns == ["doc_id", "event_time", "text"]


def test_ends_of_matches(spark):
    """The whole rest of a text occurs: with a sentinel the length is one more than what remains, clipped it is what remains."""
    from pyspark.sql import functions as F

    from langseg.operators import matchstat

    df = spark.createDataFrame([(2, 2), (1, 1)], "occ int, remaining int")
    for tail, want in (("sentinel", [3, 2]), ("clip", [2, 1])):
        assert [r[0] for r in df.select(matchstat.length(F.col("occ"), F.col("remaining"), tail)).collect()] == want
