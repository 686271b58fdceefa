"""The pipeline's stages, each on what the one before it kept."""

import itertools

from pyspark.sql import functions as F

import corpus_pipeline
from langseg.llm import buckets, mixing, templates, toxicity
from langseg.llm.common import stored, table

DIR = "/root/testdata/sf0.01"


def test_stages(spark):
    docs = table(spark, DIR, "documents")
    kept = [docs]
    for name, stage in corpus_pipeline.STAGES:
        kept.append(stored(stage(spark, kept[-1], DIR), f"test-{name}"))
    _, clean, lines, one, mix, packed = kept
    for df in (clean, lines, one, mix):
        assert df.columns == docs.columns and df.dtypes == docs.dtypes
    # toxicity: what the fitted model rejects goes, and nothing else
    judged = toxicity.judged(docs, table(spark, DIR, "labels", "doc_id", "toxic")).filter("predicted = 0")
    ids = lambda df: sorted(r[0] for r in df.select("doc_id").collect())
    assert ids(clean) == ids(judged)
    # lines: the operator's texts, those left without a word gone
    want = {r["doc_id"]: r["text"] for r in templates.without_recurring_lines(clean).collect() if r["n_dropped"] == 0 or (r["text"] or "").split()}
    assert {r["doc_id"]: r["text"] for r in lines.collect()} == want
    # near duplicates: the smallest id of each component of pairs at 0.8 or more
    texts = dict(sorted((r["doc_id"], r["text"]) for r in lines.select("doc_id", "text").collect()))
    words = {i: (t or "").lower().split() for i, t in texts.items()}
    sets = {i: {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set() for i, w in words.items()}
    by: dict = {}
    for i, x in sets.items():
        for g in x or {()}:
            by.setdefault(g, []).append(i)
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for group in by.values():
        for a, b in itertools.combinations(group, 2):
            if find(a) != find(b) and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]) - 1e-9:
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    assert ids(one) == sorted({find(i) for i in sets})
    # mixing: the words that the operator takes of each text
    taken = {r["doc_id"]: r["taken"] for r in mixing.taken(one).collect()}
    got = {r["doc_id"]: r["n"] for r in mix.select("doc_id", F.size(F.filter(F.split("text", r"[\x20\x09-\x0D]+"), lambda x: x != "")).alias("n")).groupBy("doc_id").agg(F.sum("n").alias("n")).collect()}
    assert got == {i: n for i, n in taken.items() if n}
    # packing: every word has a place, no batch exceeds its budget
    assert packed.agg(F.sum("n_tokens")).first()[0] == sum(taken.values())
    assert packed.select("bucket_len", "batch", "slot").distinct().count() == packed.count()
    assert packed.groupBy("bucket_len", "batch").agg((F.count("*") * F.max("bucket_len")).alias("n")).agg(F.max("n")).first()[0] <= max(buckets.BUDGET, buckets.LONGEST)
