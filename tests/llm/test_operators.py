"""Each operator against brute force or an exact round trip, and on awkward tables."""

import hashlib
import itertools
import random
import re
import time
import zlib

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from langseg.llm import buckets, chunkstore, disclosure, interleaved, mixing, nbsvm, outliers, simhash, templates, toxicity

DIR = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DIR}/documents.parquet")


@pytest.fixture(scope="module")
def awkward(spark):
    """Nulls in every column, empty and blank texts, a long one, repeated rows and ids, clashing extra columns."""
    long = " ".join(f"word{i % 977}" for i in range(30_000))
    rows = [
        (1, "one two three four five six seven", "en", "a", 3), (1, "one two three four five six seven", "en", "a", 3), (2, None, None, None, None), (3, "", "en", "a", 0),
        (4, " \n\t ", "de", None, 4), (None, "no id here at all", "en", "b", 5), (5, long, "fr", "b", 6), (6, "mail a@b.co and call +1 (555) 555-0100", "en", "a", 7), (7, "x", "es", "c", 1), (8, "é😀 ü\nline two\nline two", "es", "c", 1),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    return df.select("*", F.lit("z").alias("fp"), F.lit(1).alias("row"), F.lit(2).alias("drop"), F.lit(3).alias("size"), F.lit(0.5).alias("score"), F.lit("q").alias("label"))


def unsigned(h: str) -> int:
    return int(h, 16)


def brute_fingerprint(text: str) -> int:
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), text))
    if not words:
        return 0
    sh = [" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(spark, docs):
    rows = simhash.near_duplicates(docs.select("doc_id", "text")).collect()
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    fp = {r["doc_id"]: unsigned(r["fingerprint"]) for r in rows}
    assert all(fp[i] == brute_fingerprint(texts[i]) for i in list(texts)[:150])
    parent = {i: i for i in fp}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sorted(fp), 2):
        if (fp[a] ^ fp[b]).bit_count() <= 4:
            x, y = sorted((find(a), find(b)))
            parent[y] = x
    assert all(r["component_id"] == find(r["doc_id"]) for r in rows)


def test_dense_cloud_of_fingerprints(spark):
    """Chains and clouds in which most members are linked through others only."""
    rng = random.Random(3)
    base, fps = rng.getrandbits(64), set()
    for _ in range(400):
        x = base
        for b in rng.sample(range(64), rng.randint(0, 9)):
            x ^= 1 << b
        fps.add(x)
    for _ in range(200):
        fps.add(rng.getrandbits(64))
    fps = sorted(fps)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    got = {r["fp"]: r["label"] for r in simhash.link_fingerprints(spark.createDataFrame([(signed(x),) for x in fps], "fp long")).collect()}
    parent = {x: x for x in fps}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(fps, 2):
        if (a ^ b).bit_count() <= 4:
            parent[find(a)] = find(b)
    for a, b in itertools.combinations(fps, 2):
        assert (find(a) == find(b)) == (got[signed(a)] == got[signed(b)])


def test_masks_lose_no_link():
    for n in (10, 10**8, 10**10):
        masks = simhash._masks(n, 4)
        rng = random.Random(n)
        for _ in range(300):
            diff = sum(1 << b for b in rng.sample(range(64), 4))
            assert any(not (diff & m & (2**64 - 1)) for m in masks)


def test_near_copies_at_similarity(spark):
    """All pairs of Jaccard 0.8 or more are found, no others are: pairs by number of replaced words, and a chain."""
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    sets = lambda t: {tuple(t.split()[i : i + 5]) for i in range(len(t.split()) - 4)}
    rows, want = [], {}
    for i in range(120):
        a = [word() for _ in range(rng.randint(200, 600))]
        b = list(a)
        for at in rng.sample(range(len(b)), 1 + i % 12):
            b[at] = word()
        x, y = " ".join(a), " ".join(b)
        rows += [(2 * i, x), (2 * i + 1, y)]
        want[i] = len(sets(x) & sets(y)) / len(sets(x) | sets(y))
    a = [word() for _ in range(300)]
    rows += [(1000 + k, " ".join(a[20 * k : 20 * k + 200])) for k in range(4)]
    got = dict(map(tuple, simhash.similar_groups(spark.createDataFrame(rows, "doc_id long, text string")).select("doc_id", "component_id").collect()))
    assert sum(j >= 0.8 for j in want.values()) > 40 and sum(j < 0.8 for j in want.values()) > 10
    for i, j in want.items():
        assert (got[2 * i + 1] == 2 * i) == (j >= 0.8)
    assert [got[1000 + k] for k in range(4)] == [1000] * 4
    kept = {r["doc_id"] for r in simhash.one_of_each_group(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert kept == {i for i, c in got.items() if i == c}


def test_copies_of_copies(spark):
    """A text changed more and more: light copies are alike, heavy ones are alike to none though they share bands with all, and copies of heavy ones are found."""
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    base = [word() for _ in range(150)]
    rows = []
    for i in range(160):
        t = list(base)
        for at in rng.sample(range(150), [0, 1, 2, 5, 8, 12][i % 6]):
            t[at] = word()
        rows.append((i, " ".join(t)))
    rows += [(1000 + i, rows[i][1] + " " + word()) for i in range(0, 160, 7)]
    sets = {i: {tuple(t.split()[j : j + 5]) for j in range(len(t.split()) - 4)} for i, t in rows}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
            x, y = sorted((find(a), find(b)))
            parent[y] = x
    got = dict(map(tuple, simhash.similar_groups(spark.createDataFrame(rows, "doc_id long, text string")).select("doc_id", "component_id").collect()))
    assert got == {i: find(i) for i in sets} and 20 < len(set(got.values())) < 120


def test_interleaved(spark, docs):
    for t in ("", "a", "x" * 64, "a<b>&amp; ü\n\nline"):
        p = interleaved.payload(t)
        assert len(p) % 64 == 0 and len(p) > 0 and interleaved.from_png(interleaved.to_png(p)) == p
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in interleaved.documents_with_media(docs.select("doc_id", "text")).collect():
        p = interleaved.payload(texts[r["doc_id"]])
        png = interleaved.to_png(p)
        assert (r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert (r["n_bytes"], r["media_bytes"], r["media_sha256"]) == (len(texts[r["doc_id"]].encode()), len(png), hashlib.sha256(png).hexdigest())
        assert r["caption"] == interleaved.caption_of(texts[r["doc_id"]]) and r["position"] in (0, 1)


def test_sequences_keep_order(spark):
    html = '<p>one</p><figure><img src="media:sha256:ab"><figcaption>cap &amp; tion</figcaption></figure><script>x</script><p>two <b>bold</b></p><img src="u" alt="alt">'
    items = interleaved.parse(html)
    assert items == [(0, "text", "one", None, None), (1, "media", None, "ab", "cap & tion"), (2, "text", "two bold", None, None), (3, "media", None, None, "alt")]
    seqs = interleaved.sequences(spark.createDataFrame([(1, html), (2, None)], "page_id long, html string"))
    store = spark.createDataFrame([("ab", bytearray(b"png"))], "digest string, media binary")
    got = sorted((r["position"], r["digest"], r["caption"], r["media"]) for r in interleaved.resolve(seqs, store, "page_id").collect())
    assert got == [(1, "ab", "cap & tion", bytearray(b"png")), (3, None, "alt", None)]


def brute_statistics(t: str):
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    lines, dup = t.split("\n"), 0
    for i, x in enumerate(lines):
        dup += bool(re.search(r"[^\x20\x09-\x0D]", x)) and x in lines[:i]
    windows = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    hit = {j for i, x in enumerate(windows) if windows.count(x) > 1 for j in range(i, i + 3)}
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), dup, len(hit)


def test_outliers(spark, docs):
    texts = ["", "a", "a a a a", "a b c a b c d\nx\nx\n\n\n", "é # <b> é # <b> q"] + [r["text"] for r in docs.limit(60).collect() if len(r["text"]) < 2500]
    for t in texts:
        assert outliers.statistics(t) == brute_statistics(t)
    rows = outliers.judged(docs).join(spark.read.parquet(f"{DIR}/labels.parquet"), "doc_id").collect()
    fine = [r for r in rows if r["quality"] == 1 and not r["base_failed"]]
    bad = [r for r in rows if r["quality"] == 0]
    assert sum(r["kept"] for r in fine) >= 0.99 * len(fine) and sum(not r["kept"] for r in bad) >= 0.9 * len(bad)
    assert not any(r["kept"] and r["base_failed"] for r in rows)


def test_each_share_can_reject(spark):
    """In a group without scatter, texts that are extreme in one share alone: symbols, lines or repeats."""
    rng = random.Random(8)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(5))
    text = lambda n: [word() for _ in range(n)]
    rows = [(i, " ".join(text(rng.randint(150, 250)))) for i in range(120)]
    w = text(100)
    rows += [(1000, " ".join(f"{x}#" if i % 2 else x for i, x in enumerate(text(200)))), (1001, "\n".join([word()] * 2 + [x for y in text(99) for x in (y, y)])), (1002, " ".join(w[:50] + w[:50] + text(100)))]
    got = {r["doc_id"]: r for r in outliers.judged(spark.createDataFrame(rows, "doc_id long, text string").withColumns({"lang": F.lit("en"), "source": F.lit("a")})).collect()}
    assert all(got[i]["kept"] for i in range(120)) and not any(r["base_failed"] for r in got.values())
    assert not any(got[i]["kept"] for i in (1000, 1001, 1002))


def test_least_determinant(spark):
    """On small groups the estimate's determinant is the least of all subsets of its size, or nearly: bins may add a row."""
    rng, rows, data = np.random.default_rng(5), [], {}
    for g in range(6):
        x = rng.normal(size=(14, 5)) * [1, 0.5, 2, 3, 3]
        x[: 2 + g % 2] += 25
        data[f"g{g}"] = x
        rows += [(f"g{g}", *map(float, r)) for r in x]
    got = {r["key"]: r for r in outliers.mcd(spark.createDataFrame(rows, "key string, x0 double, x1 double, x2 double, x3 double, x4 double"), "key").collect()}
    det = lambda x: np.linalg.slogdet(outliers.CONSISTENCY * np.cov(x.T, bias=True) + np.diag(np.square(outliers.FLOOR)))[1]
    near = 0
    for k, x in data.items():
        n = int(np.ceil(outliers.CORE * len(x)))
        least = min(det(x[list(c)]) for c in itertools.combinations(range(len(x)), n))
        assert got[k]["n"] == len(x) and got[k]["logdet"] >= least - 1e-6
        near += got[k]["logdet"] <= least + 0.7
        assert abs(got[k]["m0"]) < 2  # planted rows are no part of it
    assert near >= 5


def test_entities(docs):
    def brute(t):
        spans = [("email", *m.span()) for m in disclosure.EMAIL.finditer(t)]
        spans += [("ip", *m.span()) for m in disclosure.IP.finditer(t) if all(int(p) <= 255 for p in m.group().split("."))]
        for m in disclosure.CARD.finditer(t):
            d = [int(c) for c in m.group() if c.isdigit()][::-1]
            if 13 <= len(d) <= 19 and (sum(d[::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0:
                spans.append(("card", *m.span()))
        return spans + [("phone", *m.span()) for m in disclosure.PHONE.finditer(t) if 9 <= sum(c.isdigit() for c in m.group()) <= 15]

    odd = ["a@b@c.de x@y", "1.2.3.4.5.6.7.8 999.1.1.1 01.2.3.256", "4041 8949 7460 8795x +1 (988) 555-2485", "@.a@b.c.d. é@f.gh", "%a+b@x-y.z-w", "1" * 40, "+12 3+456 7890 12"]
    for t in odd + [r["text"] for r in docs.collect()]:
        assert disclosure.entities(t) == brute(t)


def test_disclosing_terms(spark):
    rows = [(i, f"common words stand here with zyxxy near me@site.org and others {i}") for i in range(4)] + [(10 + i, "common words stand here with others near and nothing else") for i in range(60)]
    got = {r["doc_id"]: r["spans"] for r in disclosure.disclosures(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    a = rows[0][1].index("zyxxy")
    assert f"term:{a}:{a + 5}" in got[0] and got[0].startswith("email:") and got[12] == "" and "term:0:" not in got[0]
    clean = {r["doc_id"]: r["text"] for r in disclosure.sanitised(spark.createDataFrame(rows + [(99, None)], "doc_id long, text string")).collect()}
    assert "[email]" in clean[0] and "[term]" in clean[0] and "zyxxy" not in clean[0] and "me@" not in clean[0] and clean[12] == rows[6][1] and clean[99] == ""
    assert disclosure.redact("call me@x.org now", [("email", 5, 13)]) == "call [email] now"


def test_terms_of_rare_entities(spark):
    """Entities of one and of two texts; terms on other lines, far away, repeated, and in a text without the entity."""
    far = " plain" * 12
    rows = [(1, f"Zyxxy stood first\nplain{far} me@site.org{far}\nand zyxxy again"), (2, f"call +1 (988) 555-2485 plain\nplain{far} quorvo"), (3, f"quorvo{far}\n+1 988 555-2485"), (4, "zyxxy plain")]
    rows += [(10 + i, "plain and first stood again call") for i in range(1600)]
    got = {r["doc_id"]: r["spans"].split(",") for r in disclosure.disclosures(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, word in ((1, "zyxxy"), (2, "quorvo"), (3, "quorvo")):
        assert [x for x in got[i] if x.startswith("term")] == [f"term:{m.start()}:{m.end()}" for m in re.finditer(word, rows[i - 1][1].lower())]
    assert got[4] == [""] and got[10] == [""]
    assert list(disclosure.terms_of("abc a@bcd.efg hij", [(4, 13)])) == [("abc", 0, 3), ("hij", 14, 17)]


def test_templates_equal_sql(spark, docs):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{DIR}/documents.parquet'")
    got = sorted(map(tuple, templates.digest(docs).collect()))
    assert got == sorted(con.sql(templates.SQL).fetchall())


def test_template_rules(spark):
    rows = [(1, "Page 12 of the annual report\nown words of the first text"), (2, "Page 7 of the annual report\nshort"), (3, None), (4, "a b c\na b c"), (5, "a b c")]
    r = {x["doc_id"]: x["text"] for x in templates.without_recurring_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert r == {1: rows[0][1], 2: "short", 3: None, 4: rows[3][1], 5: rows[4][1]}
    short = templates.without_recurring_lines(spark.createDataFrame(rows, "doc_id long, text string").withColumn("DROP", F.lit(1)), least_tokens=1).collect()
    assert {x["doc_id"]: x["text"] for x in short} == {1: rows[0][1], 2: "short", 3: None, 4: rows[3][1], 5: ""}
    gone = templates.without_recurring_lines(spark.createDataFrame(rows[:2], "doc_id long, text string"), keep_first=False).collect()
    assert {x["doc_id"]: x["text"] for x in gone} == {1: "own words of the first text", 2: "short"}


def test_gradients_and_windows():
    rng = np.random.default_rng(1)
    p = {k: v.astype(np.float64) for k, v in toxicity.start(rng, 5).items()}
    names, mask = [b"ab", b"c", b"xyz"], np.arange(toxicity.WINDOW)[:, None] < np.array([32, 10, 5])
    words, rows = rng.integers(0, 6, (toxicity.WINDOW, 3)) * mask, rng.integers(0, 3, (toxicity.WINDOW, 3))
    y, w, grams = np.array([1.0, 0, 1]), np.ones(3), toxicity.trigrams(names)
    g, _ = toxicity.gradients(p, words, rows, toxicity.trigram_vectors(names, p["char"]), mask, y, w, grams)

    def loss():
        _, z = toxicity.gradients(p, words, rows, toxicity.trigram_vectors(names, p["char"]), mask, y, w, grams)
        return float(np.log1p(np.exp(-np.where(y == 1, z, -z))).mean())

    for k in p:
        i = np.unravel_index(np.abs(g[k]).argmax(), p[k].shape)
        p[k][i] += 1e-3
        up = loss()
        p[k][i] -= 2e-3
        down = loss()
        p[k][i] += 1e-3
        assert g[k][i] == pytest.approx((up - down) / 2e-3, rel=2e-2, abs=1e-5)
    for n in range(1, 200):
        assert set().union(*(range(s, s + toxicity.WINDOW) for s in toxicity.windows_of(n))) >= set(range(n))


def test_scoring_equals_training_passes():
    """infer() over gate tables gives the logits of forward()."""
    rng = np.random.default_rng(3)
    p = toxicity.start(rng, 4)
    vocab = {b"one": 1, b"two": 2, b"bad": 3, b"x": 4}
    texts = [" ".join(rng.choice(["one", "two", "bad", "x", "other", "words"], size=n)) for n in (1, 5, 32, 33, 100)]
    scorer = toxicity.Scorer({"p": p, "vocab": vocab})
    for t in texts:
        words = toxicity.words_of(t)
        starts = toxicity.windows_of(len(words))
        place = np.array(starts)[None, :] + np.arange(toxicity.WINDOW)[:, None]
        mask = place < len(words)
        x = np.concatenate([p["word"][[vocab.get(w, 0) for w in words]], toxicity.trigram_vectors(words, p["char"])], axis=1)
        x = np.where(mask[:, :, None], x[np.minimum(place, len(words) - 1)], 0).astype(np.float32)
        logit, _ = toxicity.forward(p, x @ p["Wf"] + p["cf"], x @ p["Wb"] + p["cb"], mask)
        assert scorer.windows(words) == pytest.approx(logit, abs=1e-4)


def test_dual_descent_is_the_optimum():
    """The dual solution's primal objective against many small moves of it, and the duality gap."""
    rng = np.random.default_rng(2)
    rows = [np.unique(rng.integers(0, 12, 5)) for _ in range(60)]
    y = np.where(rng.random(60) < 0.4, 1.0, -1.0)
    r = rng.normal(size=12)
    w, bias = nbsvm.dual_descent(rows, r, y, cost=0.5, passes=4000)
    u = w / r  # weights on the scaled indicators
    share = np.where(y > 0, 0.5 * len(y) / (y > 0).sum(), 0.5 * len(y) / (y < 0).sum())
    X = np.zeros((60, 13))
    for i, x in enumerate(rows):
        X[i, x] = r[x]
    X[:, 12] = 1

    def primal(v):
        return 0.5 * v @ v + 0.5 * float((share * np.maximum(0, 1 - y * (X @ v))).sum())

    best = primal(np.append(u, bias))
    assert all(best <= primal(np.append(u, bias) + 0.02 * rng.normal(size=13)) + 1e-4 for _ in range(300))


def labelled(n: int, bad: str):
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abdefgilmnorstu") for _ in range(rng.randint(2, 7)))
    out = []
    for i in range(n):
        w = [word() for _ in range(rng.randint(40, 200))]
        if i % 3 == 0:
            for _ in range(3):
                w[rng.randrange(len(w))] = rng.choice(bad.split())
        out.append((" ".join(w), int(i % 3 == 0)))
    return out


def test_toxicity_learns():
    train, test = labelled(360, "zork quux vexy"), labelled(90, "zork quux vexy")
    model = toxicity.fit([t for t, _ in train], [y for _, y in train])
    a, b = model["scale"]
    z = np.array(toxicity.Scorer(model).worst([t for t, _ in test]))
    assert ((a * z + b >= 0) == np.array([y for _, y in test])).mean() >= 0.9
    long = " ".join(t for t, _ in test) * 4
    s = toxicity.Scorer(model)
    assert s.worst(["", long, "x"])[1] == pytest.approx(float(s.windows(toxicity.words_of(long)).max()), abs=1e-4)
    assert toxicity.fit(["a", "b"], [0, 0]) is None


def test_toxicity_held_out(spark, docs):
    labels = spark.read.parquet(f"{DIR}/labels.parquet")
    rows = toxicity.judged(docs, labels).join(labels, "doc_id").filter("held_out").collect()
    assert sum(r["predicted"] == r["toxic"] for r in rows) >= 0.9 * len(rows)  # 349 labelled rows to learn from: 65 of 70 measured


def test_quality_held_out(spark, docs):
    labels = spark.read.parquet(f"{DIR}/labels.parquet")
    rows = nbsvm.judged(docs, labels).join(labels, "doc_id").filter("held_out").collect()
    assert sum(r["predicted"] == r["quality"] for r in rows) >= 0.95 * len(rows)
    assert nbsvm.fit([], []) == {"constant": 0.5}


def test_mix(spark, docs):
    assert mixing.targets([10, 10, 10], [5, 2, 1]) == pytest.approx([18.75, 7.5, 3.75])
    assert mixing.targets([1, 100], [5, 2]) == pytest.approx([3.0, 98.0])
    for n in (1, 2, 7, 1000):
        assert sorted(mixing.permuted(np.arange(n), n, np.full(n, 9, np.uint64)).tolist()) == list(range(n))
    assert mixing.multinomial_plan([5000, 30, 9000]).sum(axis=0).tolist() == [5000, 30, 9000]
    rows = mixing.taken(docs).collect()
    assert sorted(map(tuple, rows)) == sorted(map(tuple, mixing.taken(docs).collect()))
    source = {r["doc_id"]: r["source"] for r in docs.collect()}
    by: dict = {}
    for r in rows:
        assert r["taken"] <= 3 * r["size"]
        by.setdefault(source[r["doc_id"]], []).append(r)
    for rs in by.values():
        assert sum(r["taken"] for r in rs) == pytest.approx(rs[0]["target"], rel=0.02)
    words = sum(len(r["text"].split()) for r in mixing.mixed(docs).collect())
    assert words == sum(r["taken"] for r in rows)


def test_taken_by_a_second_computation(spark, docs):
    """Words laid out in blocks and slots drawn one by one."""
    few = docs.filter("doc_id < 200")
    rows = {r["doc_id"]: r for r in mixing.taken(few).collect()}
    texts, sources, _ = mixing.mix(few)
    at = {r["doc_id"]: (r["source_ix"], r["start"], r["size"]) for r in texts.collect()}
    n = {r["source_ix"]: r["source_size"] for r in sources.collect()}
    goal = {r["source_ix"]: r["target"] for r in sources.collect()}
    blocks = {i: -(-size // mixing.BLOCK) for i, size in n.items()}
    slots = [min(round(goal[i] / n[i] * blocks[i]), 3 * blocks[i]) if n[i] else 0 for i in sorted(n)]
    read: dict = {}
    for i, count in enumerate(slots):
        for k in range(count):
            turn = k // blocks[i]
            key = np.array([((i + 1) * 1_000_003 + turn) * 1_000_033 + mixing.SEED], np.uint64)
            b = int(mixing.permuted(np.array([k % blocks[i]]), blocks[i], key)[0])
            read[i, b] = read.get((i, b), 0) + 1
    for d, (i, start, size) in at.items():
        want = sum(read.get((i, w // mixing.BLOCK), 0) for w in range(start, start + size))
        assert rows[d]["taken"] == want
    for i in n:  # each source's words are laid out without gaps
        spans = sorted((s, s + z) for j, s, z in at.values() if j == i and z)
        assert spans[0][0] == 0 and spans[-1][1] == n[i] and all(a[1] == b[0] for a, b in zip(spans, spans[1:]))


def test_shards_in_levels(spark, monkeypatch):
    monkeypatch.setattr(mixing, "FAN", 4)
    slots = [40_000, 0, 300, 190_000]
    got = sorted(mixing.shards(spark, slots).collect())
    total = sum(slots)
    assert [r["shard"] for r in got] == list(range(-(-total // mixing.SLOTS_PER_SHARD)))
    counts, first = np.array([r["counts"] for r in got]), np.array([r["first"] for r in got])
    assert counts.sum(axis=0).tolist() == slots and (counts.sum(axis=1)[:-1] == mixing.SLOTS_PER_SHARD).all()
    assert (np.cumsum(counts, axis=0) - counts == first).all()
    assert sorted(mixing.shards(spark, slots).collect()) == got


def test_mix_keeps_columns_with_inner_names(spark, docs):
    few = docs.filter("doc_id < 60").withColumns({"spans": F.lit(1), "row": F.lit(2), "block": F.lit(3), "start": F.lit("s")})
    assert mixing.mixed(few).columns == few.columns and mixing.mixed(few).count() >= 1


def test_places_do_not_follow_partitions(spark, docs):
    a, b = (sorted(map(tuple, buckets.packed(docs.repartition(n)).collect())) for n in (3, 7))
    assert a == b
    sized = spark.createDataFrame([(1, 5000), (2, 0), (3, None), (4, 2048)], "doc_id long, tokens long")
    got = sorted((r["doc_id"], r["piece"], r["start"], r["n_tokens"]) for r in buckets.packed(sized, lengths="tokens").collect())
    assert got == [(1, 0, 0, 2048), (1, 1, 2048, 2048), (1, 2, 4096, 904), (2, 0, 0, 0), (3, 0, 0, 0), (4, 0, 0, 2048)]


def test_ids_of_other_types(spark, docs):
    labels = spark.read.parquet(f"{DIR}/labels.parquet").withColumn("doc_id", F.concat(F.lit("d"), "doc_id"))
    few = docs.filter("doc_id < 300").withColumn("doc_id", F.concat(F.lit("d"), "doc_id"))
    for f in (toxicity.judged, nbsvm.judged):
        rows = f(few, labels).collect()
        assert len(rows) == 300 and all(r["doc_id"].startswith("d") and 0 <= r["score"] <= 1 for r in rows)


def test_distances_by_hand(spark, docs):
    """judged()'s distances against its estimates, group by group, in numpy."""
    plain = docs.select("doc_id", "text", F.lit("en").alias("lang"), F.lit("one").alias("source"))
    rows = outliers.judged(plain).collect()
    x = np.array([[np.log2(max(r["n_words"], 1)), r["word_chars"] / max(r["n_words"], 1), *(np.log2(1 + 100 * r[c] / max(r["n_words"], 1)) for c in ("n_symbols", "n_dup_lines", "n_repeat_words"))] for r in rows])
    used = np.array([not r["base_failed"] for r in rows])
    d = np.array([r["distance"] for r in rows])
    # the estimate is that of the nearest CORE of the rows in use, found again from the distances themselves
    core = x[used][np.argsort(d[used], kind="stable")[: int(np.ceil(outliers.CORE * used.sum()))]]
    cov = outliers.CONSISTENCY * np.cov(core.T, bias=True) + np.diag(np.square(outliers.FLOOR))
    mine = np.einsum("ni,ij,nj->n", x - core.mean(axis=0), np.linalg.inv(cov), x - core.mean(axis=0))
    assert np.corrcoef(mine, d)[0, 1] > 0.999 and np.median(np.abs(mine - d) / (1 + d)) < 0.05
    assert all(r["kept"] == (not r["base_failed"] and r["distance"] <= outliers.CUTOFF) for r in rows)


def test_chunk_store(spark, docs, tmp_path):
    from tokenizers import Tokenizer

    untouched = Tokenizer.from_file(chunkstore.tokenizer_path())
    plain = lambda t: untouched.encode(t or "", add_special_tokens=False).ids
    enc = chunkstore.Encoder(chunkstore.tokenizer_path())
    odd = ["", " ", "  a", "a  b ", "a \n b c\n\n d", "it's we'll 12 3a $%x  y ", "\ta b\t c", "é x ü  z", "a b c   d", "a\x1c b", "a <|endoftext|> b", "x<|endoftext|>y z", "日本 語 text", "×÷ ÿ'RE don't '' 's\x0b\x0c\r\n", "a\xa0b ª² \x00 c", "\n", "a\n"]
    assert [np.frombuffer(x, np.uint16).tolist() for x in enc.encode(odd)] == [plain(t) for t in odd]
    rng = random.Random(4)
    wild = ["".join(rng.choice("ab '\n\t12.,é÷$sd") for _ in range(rng.randint(0, 60))) for _ in range(2000)]
    assert [np.frombuffer(x, np.uint16).tolist() for x in enc.encode(wild)] == [plain(t) for t in wild]
    extra = [(5, "a <|endoftext|> b"), (-1, "two words"), (-1, "two words"), (-1, "other words here"), (700, None)]
    few = docs.select("doc_id", "text").unionByName(spark.createDataFrame(extra, "doc_id long, text string"))
    texts = [(r["doc_id"], r["text"]) for r in few.collect()]
    got = sorted(chunkstore.measured(few).collect(), key=lambda r: r["start"])
    start, by_id = 0, {}
    for r in got:
        assert r["start"] == start
        start += r["n_tokens"]
        by_id.setdefault(r["doc_id"], []).append((r["n_tokens"], r["ids_crc32"]))
    assert [r["doc_id"] for r in got] == sorted(i for i, _ in texts)
    want: dict = {}
    for i, t in texts:
        ids = plain(t) + [0]
        want.setdefault(i, []).append((len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
    assert {i: sorted(x) for i, x in by_id.items()} == {i: sorted(x) for i, x in want.items()}
    path = str(tmp_path / "store")
    some = docs.filter("doc_id < 120").select("doc_id", "text")
    chunkstore.write(some, path)
    of = {r["doc_id"]: r["text"] for r in some.collect()}
    for r in chunkstore.reconstructed(spark, path).collect():
        assert np.frombuffer(bytes(r["data"]), np.uint16).tolist() == plain(of[r["doc_id"]]) + [0]
    digests = [r["digest"] for r in chunkstore.read_chunks(spark, path).collect()]
    assert len(digests) == len({bytes(d) for d in digests})
    assert spark.read.parquet(f"{path}/manifest").agg(F.sum("n_docs")).first()[0] == len(of)
    a, b = b"some bytes", b"and some more"
    assert chunkstore.crc_shift(zlib.crc32(a), len(b)) ^ zlib.crc32(b) == zlib.crc32(a + b)
    leaves = [bytes([i]) * 32 for i in range(7)]
    h = lambda x: hashlib.sha256(x).digest()
    l = [h(b"\0" + x) for x in leaves]
    node = lambda x, y: h(b"\1" + x + y)
    assert chunkstore.merkle(leaves) == node(node(node(l[0], l[1]), node(l[2], l[3])), node(node(l[4], l[5]), l[6]))


def test_pieces_of_many_texts():
    """Pieces of texts that stand one after the other are the library's own, and known ones cost less than a pass of a regular expression."""
    import pyarrow as pa
    from tokenizers import Tokenizer, pre_tokenizers

    split = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=True).pre_tokenize_str
    rng = random.Random(11)
    texts = ["'", "s", " '", "'s", "a'", "re", "'l", "l", "\n'll 'tis", "", "  ", "don't's \r\n x"]
    texts += ["".join(rng.choice(letters) for _ in range(rng.randint(0, 20))) for letters in ("'stmdrvel ", "ab '\n\t12.é÷", "a\x00 \x7f'é日\xa0") for _ in range(700)]
    data, ends = chunkstore.joined(pa.array(texts))
    starts, plain = chunkstore.piece_starts(data, ends)
    assert data == "".join(texts).encode() and plain.tolist() == [all(c in "\t\n\x0b\x0c\r" or " " <= c <= "~" or "À" <= c <= "ÿ" for c in t) for t in texts]
    for t, lo, hi, ok in zip(texts, [0, *ends.tolist()], ends.tolist(), plain):
        mine = [lo, *(x for x in starts.tolist() if lo < x < hi), hi] if t else []
        if ok:
            assert [data[a:b].decode() for a, b in zip(mine, mine[1:])] == [t[a:b] for _, (a, b) in split(t)]

    untouched = Tokenizer.from_file(chunkstore.tokenizer_path())
    enc = chunkstore.Encoder(chunkstore.tokenizer_path())
    mixed = pa.array(["of the past", *(x or None for x in texts), "a <|endoftext|> b", None])
    part = mixed.slice(3)  # begins inside its buffers
    assert [np.frombuffer(x, np.uint16).tolist() for x in enc.encode(part)] == [untouched.encode(t or "", add_special_tokens=False).ids for t in part.to_pylist()]

    words = ["".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(2, 9))) for _ in range(20_000)]
    long = [" ".join(rng.choices(words, k=300)) for _ in range(1000)]
    rule = re.compile(r"'(?:[stmd]|re|ve|ll)| ?[A-Za-z]+| ?[0-9]+|[^A-Za-z0-9]")

    def least(run):
        times = []
        for _ in range(5):
            begin = time.process_time()
            run()
            times.append(time.process_time() - begin)
        return min(times)

    enc.encode(long)  # all pieces known from here on
    assert least(lambda: enc.encode(long)) < least(lambda: [rule.findall(t) for t in long])


def test_crcs_of_many_chunks():
    rng = random.Random(12)
    parts = [rng.randbytes(rng.choice((0, 1, 3, 4, 500, 9000))) for _ in range(300)]
    after = np.cumsum([len(x) for x in parts][::-1])[::-1] - [len(x) for x in parts]
    moved = chunkstore.crc_shift(np.array([zlib.crc32(x) for x in parts]), after)
    assert np.bitwise_xor.reduce(moved) == zlib.crc32(b"".join(parts))
    assert chunkstore.crc_shift(zlib.crc32(b"a"), 3 << 33)[0] == chunkstore.crc_shift(chunkstore.crc_shift(zlib.crc32(b"a"), 1 << 33), 1 << 34)[0]


def test_pieces_are_remembered(monkeypatch):
    """What returns in each batch is asked of the library once, however much else goes by."""
    monkeypatch.setattr(chunkstore, "MOST_PIECES", 40)
    enc = chunkstore.Encoder(chunkstore.tokenizer_path())
    asked, learn = [], enc.learn
    monkeypatch.setattr(enc, "learn", lambda new: asked.extend(new) or learn(new))
    for i in range(30):
        text = "of the " + " ".join(f"w{'abcdefghij'[i % 10]}{'abc'[i // 10]}{c}" for c in "klmno")
        assert np.frombuffer(enc.encode([text])[0], np.uint16).tolist() == enc.t.encode(text, add_special_tokens=False).ids
        assert len(enc.known) + len(enc.older) <= 40
    assert len(asked) == len(set(asked))


def test_best_buckets(spark, docs):
    rng = random.Random(2)
    for _ in range(20):
        x = sorted(rng.sample(range(1, 30), rng.randint(1, 7)))
        c = [rng.randint(1, 9) for _ in x]
        want = min(sum(n * (min(u for u in up if u >= v) - v) for v, n in zip(x, c)) for k in range(1, 4) for up in itertools.combinations(x, min(k, len(x))) if up[-1] == x[-1])
        assert buckets.best_bounds(x, c, 3)[1] == want
    rows = buckets.packed(docs, with_text=True).collect()
    texts = {r["doc_id"]: r["text"].split() for r in docs.collect()}
    got: dict = {}
    for r in sorted(rows, key=lambda r: (r["doc_id"], r["piece"])):
        got.setdefault(r["doc_id"], []).extend(r["words"].split())
        assert r["padding"] == r["bucket_len"] - r["n_tokens"] >= 0
    assert got == texts
    assert len({(r["bucket_len"], r["batch"], r["slot"]) for r in rows}) == len(rows)
    size: dict = {}
    for r in rows:
        size[r["bucket_len"], r["batch"]] = size.get((r["bucket_len"], r["batch"]), 0) + r["bucket_len"]
    assert max(size.values()) <= max(buckets.BUDGET, buckets.LONGEST)


OPERATORS = {
    "simhash": lambda d, l: simhash.near_duplicates(d), "one": lambda d, l: simhash.one_of_each_group(d), "media": lambda d, l: interleaved.documents_with_media(d), "outliers": lambda d, l: outliers.judged(d),
    "pii": lambda d, l: disclosure.disclosures(d), "lines": lambda d, l: templates.without_recurring_lines(d), "toxic": lambda d, l: toxicity.judged(d, l), "accepted": lambda d, l: toxicity.accepted(d, d, l), "taken": lambda d, l: mixing.taken(d),
    "mixed": lambda d, l: mixing.mixed(d), "chunks": lambda d, l: chunkstore.measured(d), "packed": lambda d, l: buckets.packed(d), "quality": lambda d, l: nbsvm.judged(d, l),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_awkward_and_empty_tables(spark, awkward, name):
    labels = spark.createDataFrame([(1, 1, 0), (3, 0, 1), (None, None, None), (5, None, 7)], "doc_id long, quality int, toxic int")
    rows = OPERATORS[name](awkward, labels).collect()
    least = {"one": 7, "mixed": 1, "packed": 10, "accepted": 0}.get(name)
    assert len(rows) == 10 if least is None else len(rows) >= least
    assert OPERATORS[name](awkward.limit(0), labels).collect() == []
    assert OPERATORS[name](awkward, labels.limit(0)).count() == len(rows) or name in ("toxic", "accepted", "quality")
