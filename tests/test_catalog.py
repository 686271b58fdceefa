"""The catalogue against its SQL on the smallest tables, and the behaviour that the methods are known for."""

import duckdb
import pytest

from langseg.plans import catalog as C
from langseg.plans import surface  # noqa: F401

DIR = "/root/testdata/sf0.01"
CHECKED = ["capped_samples", "ppm_identify", "ppm_context_sweep", "mms_identify", "two_part_border_ppm", "k_part_cases", "segment_any_ppm", "segment_space_mms", "baseline_kl", "page_plain_text", "segment_inclusions", "segment_prior", "segment_exact_k", "dp_vs_brute", "dialect_samples", "embedded_passage_gold", "op_asof_cover", "op_band_match", "op_viterbi_fold", "op_cube_accuracy", "stream_segments", "stream_sessions"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.sql("SET memory_limit = '4GB'")
    for t in ("documents", "labels", "pages", "benchmark", "conversations", "events"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{DIR}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, duck, name):
    got = C.QUERIES[name](spark, DIR)
    cols = sorted(got.columns)
    rows = sorted(tuple(str(r[c]) for c in cols) for r in got.collect())
    found = duck.sql(C.SQL[name])
    at = sorted(range(len(found.columns)), key=lambda i: found.columns[i])
    assert [found.columns[i] for i in at] == cols
    assert rows == sorted(tuple(str(r[i]) for i in at) for r in found.fetchall())


def test_parts_are_full_and_do_not_leak(spark):
    s = C.setup(spark, DIR)
    assert all(r["n"] == 2000 for r in s.parts.selectExpr("length(text) AS n").collect())
    left = C.QUERIES["fold_leak_check"](spark, DIR).collect()
    assert sum(r["left_over"] for r in left) == 0


def test_forms_of_matching(spark):
    for r in C.QUERIES["mms_form_gap"](spark, DIR).collect():
        assert r["additive_bits"] >= r["ratio_bits"]


def test_both_paths_agree(spark):
    from langseg.operators import ppm, segment

    s = C.setup(spark, DIR)
    relational = {r["doc_id"]: (r["lang"], r["mb"]) for r in C.QUERIES["ppm_identify"](spark, DIR).collect()}
    kernel = {r["doc_id"]: (r["lang"], r["bits_mb"]) for r in segment.identify(s.probes.select("doc_id", "fold", "text"), s.ppm_models).collect()}
    assert relational == kernel


def test_identification_and_segmentation_are_good(spark):
    acc = {(r["corpus"], r["coder"], r["length"]): r["accuracy"] for r in C.QUERIES["id_accuracy_curve"](spark, DIR).collect()}
    assert acc["clean", "ppm", 40] >= 0.95 and acc["clean", "mms", 40] >= 0.95 and acc["clean", "ppm", 5] < acc["clean", "ppm", 100]
    assert acc["noisy", "ppm", 40] <= acc["clean", "ppm", 40]
    best = {(r["borders"], r["of"]): r["f"] for r in C.QUERIES["max_f_ppm"](spark, DIR).filter("corpus = 'clean'").collect()}
    assert best["space", "border"] > best["any", "border"]
    assert best["space", "language"] >= 0.95 and best["space", "border"] >= 0.9


def test_segments_cover_texts(spark):
    s = C.setup(spark, DIR)
    n = {r["doc_id"]: len(r["text"]) for r in s.cases().collect()}
    assert len(n) == 1000
    seen = {}
    for r in sorted(C.QUERIES["segment_any_ppm"](spark, DIR).collect(), key=lambda r: (r["doc_id"], r["start"])):
        end, lang = seen.get(r["doc_id"], (0, None))
        assert r["start"] == end and r["lang"] != lang
        seen[r["doc_id"]] = (r["end"], r["lang"])
    assert {d: e for d, (e, _) in seen.items()} == n


def test_matches_between_folds_are_short(spark):
    """What the relational path looks for and the SQL's ages are beyond any match of the clean corpus."""
    s = C.setup(spark, DIR)
    assert s.two_mms.agg({"occ": "max"}).first()[0] < 32


def test_changed_tables_are_read_again(spark, tmp_path):
    def write(n):
        spark.range(n).selectExpr("id AS doc_id", "'en' AS lang", "'some text' AS text").write.mode("overwrite").parquet(str(tmp_path / "documents.parquet"))

    spark.createDataFrame([(0, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(0, "<p>x</p>")], "page_id long, html string").write.parquet(str(tmp_path / "pages.parquet"))
    write(3)
    a = C.setup(spark, str(tmp_path))
    assert C.setup(spark, str(tmp_path)) is a
    write(5)
    assert C.setup(spark, str(tmp_path)) is not a


def test_measures_on_a_worked_example(spark):
    from langseg.operators import measure

    gold = "array<struct<start:int,end:int,lang:string>>"
    cases = spark.createDataFrame([(1, "x" * 10, 2, [(0, 4, "a"), (4, 10, "b")]), (2, "x" * 6, 1, [(0, 6, "a")])], f"doc_id long, text string, k int, gold {gold}")
    found = spark.createDataFrame([(1, 1.0, 0, 3, "a"), (1, 1.0, 3, 8, "b"), (1, 1.0, 8, 10, "c"), (2, 1.0, 0, 6, "b")], "doc_id long, gamma double, start int, end int, lang string")
    one = lambda d: tuple(d.select("hits", "found", "gold").first())
    assert one(measure.pr_borders(found, cases)) == (0, 2, 1) and one(measure.pr_borders(found, cases, tolerance=1)) == (1, 2, 1)
    assert one(measure.pr_langs(found, cases)) == (2, 4, 3) and one(measure.pr_langs(found, cases, mode="sequence")) == (2, 4, 3)
    assert one(measure.pr_langs(found, cases, mode="char")) == (7, 16, 16)
    m = measure.pr_langs(found, cases, average="macro").first()
    assert (m["p"], m["r"]) == (pytest.approx(1 / 3, abs=1e-6), 0.5)
