"""The catalogue's queries in DuckDB SQL, put together from named table expressions."""

from __future__ import annotations

import re

L = "(SELECT count(*) FROM langs)"
HEX = "CAST('0x' || substr(md5({}), 1, 8) AS BIGINT)"


def draw(*what: str) -> str:
    """A number drawn by hash from what is named."""
    return HEX.format("concat_ws('|', " + ", ".join(what) + ")")


#: name -> body; a body may use the names before it.
CTE: dict[str, str] = {}
#: name -> what stands between the name of a recursive expression and its body.
HEAD: dict[str, str] = {}
#: Characters of the longest match looked for; no match between folds is that long.
LONGEST = 64
#: Characters of a segment after which a match's end makes no difference in the clean corpus.
AGES = 32

CTE["langs"] = "SELECT lang, CAST(row_number() OVER (ORDER BY lang) - 1 AS INTEGER) AS lx FROM (SELECT DISTINCT lang FROM documents WHERE lang IS NOT NULL)"
CTE["pool"] = "SELECT d.doc_id, d.lang, d.text FROM documents d JOIN labels b ON d.doc_id = b.doc_id WHERE b.quality = 1 AND b.toxic = 0"
CTE["pool_lines"] = "SELECT DISTINCT lang, line FROM (SELECT lang, unnest(string_split(text, chr(10))) AS line FROM pool) WHERE length(line) >= 40"
CTE["hashed_lines"] = "SELECT lang, line, md5(lower(regexp_replace(line, ' +', ' ', 'g'))) AS h FROM pool_lines"
CTE["folded_lines"] = "SELECT lang, line, h, CAST(CAST('0x' || substr(h, 1, 8) AS BIGINT) % 5 AS INTEGER) AS fold FROM hashed_lines"
CTE["candidates"] = "SELECT lang, fold, rn, line FROM (SELECT lang, fold, substr(line, 1, 400) AS line, row_number() OVER (PARTITION BY lang, fold ORDER BY h, line) AS rn FROM folded_lines) WHERE rn <= 40"
CTE["shingles"] = "SELECT lang, fold, rn, substr(line, CAST(i AS INTEGER), 30) AS s FROM candidates, unnest(range(1, length(line) - 28)) AS u(i)"
CTE["first_fold"] = "SELECT s, min(fold) AS least FROM shingles GROUP BY s"
CTE["leaking"] = "SELECT DISTINCT lang, fold, rn FROM shingles JOIN first_fold USING (s) WHERE least < fold"
CTE["kept_lines"] = "SELECT c.* FROM candidates c LEFT JOIN leaking k ON c.lang = k.lang AND c.fold = k.fold AND c.rn = k.rn WHERE k.rn IS NULL"
CTE["parts"] = "SELECT lang, fold, substr(string_agg(line, chr(10) ORDER BY rn), 1, 2000) AS text FROM kept_lines GROUP BY lang, fold"
CTE["train"] = "SELECT a.lang, f.fold, string_agg(a.text, chr(10) ORDER BY a.fold) AS text FROM parts a JOIN (SELECT DISTINCT fold FROM parts) f ON a.fold <> f.fold GROUP BY a.lang, f.fold"
CTE["train0"] = "SELECT lang, text FROM train WHERE fold = 0"
CTE["alphabet"] = "SELECT count(DISTINCT ch) + 1 AS a FROM (SELECT unnest(string_split(text, '')) AS ch FROM parts)"


def model(prefix: str, where: str) -> None:
    """Gram counts and cost tables of the folds that are asked for."""
    CTE[f"{prefix}grams"] = f"SELECT lang, fold, CAST(k AS INTEGER) AS k, substr(blk, CAST(j AS INTEGER), CAST(k AS INTEGER)) AS ctx, substr(blk, CAST(j + k AS INTEGER), 1) AS ch, count(*) AS n FROM train_blocks, unnest(range(0, 6)) AS o(k), unnest(range(1, 101)) AS p(j) WHERE i * 100 + j + k <= n AND {where} GROUP BY ALL"
    CTE[f"{prefix}ctxs"] = f"SELECT lang, fold, k, ctx, CAST(sum(n) AS BIGINT) AS total, count(*) AS types FROM {prefix}grams GROUP BY ALL"
    CTE[f"{prefix}hits"] = f"SELECT lang, fold, k, ctx, ch, CAST(round(1e6 * log2((total + types) / n)) AS BIGINT) AS mb FROM {prefix}grams JOIN {prefix}ctxs USING (lang, fold, k, ctx)"
    CTE[f"{prefix}escapes"] = f"SELECT lang, fold, k, ctx, CAST(round(1e6 * log2((total + types) / types)) AS BIGINT) AS mb FROM {prefix}ctxs"


# places in long texts are slow to reach: grams are read from pieces of 100 characters and what follows them
CTE["train_blocks"] = "SELECT lang, fold, i, substr(text, CAST(i * 100 + 1 AS INTEGER), 117) AS blk, length(text) AS n FROM train, unnest(range(0, (length(text) - 1) // 100 + 1)) AS u(i)"
model("", "fold = 0")
model("cv_", "true")
CTE["base"] = "SELECT CAST(round(1e6 * log2(a)) AS BIGINT) AS mb FROM alphabet"


def probes(name: str, where: str, n: int, chars: int = 100) -> None:
    """n texts of `chars` characters at drawn places of each part."""
    CTE[name] = f"SELECT lx * 1000 + fold * 100 + CAST(j AS INTEGER) AS doc_id, lang, fold, substr(text, CAST({draw("'42'", 'lang', 'fold', 'j')} % (length(text) - {chars - 1}) AS INTEGER) + 1, {chars}) AS text FROM parts JOIN langs USING (lang), unnest(range(0, {n})) AS u(j) WHERE {where}"


probes("probes", "fold = 0", 15)
probes("cv_probes", "true", 6, 200)


def scoring(name: str, texts: str, prefix: str = "", fold: str = "x.fold") -> None:
    """name_costs: c0..c5 of every character of texts (doc_id, fold, text) in every language; fold: whose model language l takes for text x."""
    before = ", ".join(["'' AS x0", *(f"CASE WHEN p > {k} THEN substr(text, CAST(p - {k} AS INTEGER), {k}) END AS x{k}" for k in range(1, 6))])
    CTE[f"{name}_ctx"] = f"SELECT * EXCLUDE (text, p), CAST(p - 1 AS INTEGER) AS pos, substr(text, CAST(p AS INTEGER), 1) AS ch, {before} FROM (SELECT * FROM {texts}, unnest(range(1, length(text) + 1)) AS u(p))"
    CTE[f"{name}_chars"] = f"SELECT doc_id, pos, x1 AS ch FROM {name}_ctx"
    tables = " ".join(f"LEFT JOIN (SELECT * FROM {prefix}hits WHERE k = {k}) h{k} ON h{k}.lang = x.lang_of AND h{k}.fold = x.fold_of AND h{k}.ctx = x.x{k} AND h{k}.ch = x.ch LEFT JOIN (SELECT * FROM {prefix}escapes WHERE k = {k}) e{k} ON e{k}.lang = x.lang_of AND e{k}.fold = x.fold_of AND e{k}.ctx = x.x{k}" for k in range(6))
    ages = ", ".join(["coalesce(h0.mb, z.mb + coalesce(e0.mb, 0)) AS c0", *(f"CASE WHEN x.pos < {k} THEN c{k - 1} ELSE coalesce(h{k}.mb, c{k - 1} + coalesce(e{k}.mb, 0)) END AS c{k}" for k in range(1, 6))])
    CTE[f"{name}_costs"] = f"SELECT x.doc_id, x.pos, x.lang_of AS lang, {ages} FROM (SELECT x.*, l.lang AS lang_of, {fold} AS fold_of FROM {name}_ctx x CROSS JOIN langs l) x CROSS JOIN base z {tables}"


scoring("probe", "probes")
scoring("cv", "cv_probes", "cv_")
CTE["probe_bits"] = "SELECT doc_id, lang, CAST(sum(c5) AS BIGINT) AS mb FROM probe_costs GROUP BY doc_id, lang"
CTE["probe_ranked"] = "SELECT doc_id, lang, mb, row_number() OVER (PARTITION BY doc_id ORDER BY mb, lang) AS r FROM probe_bits"

# matching statistics, matches of at most LONGEST characters
CTE["sizes"] = "SELECT lang, fold, length(text) AS y FROM train"


def matching(name: str, texts: str, pair: str = "{t}.fold = {x}.fold") -> None:
    # what occurs at k characters occurs at fewer: halving steps find the most
    CTE[f"{name}_m0"] = f"SELECT x.doc_id, t.fold, t.lang, CAST(p - 1 AS INTEGER) AS pos, substr(x.text, CAST(p AS INTEGER), {LONGEST}) AS rest, t.text AS y, 0 AS occ FROM {texts} x JOIN train t ON {pair.format(x='x', t='t')}, unnest(range(1, length(x.text) + 1)) AS u(p)"
    before = f"{name}_m0"
    for step in (32, 16, 8, 4, 2, 1, 1):
        now = f"{name}_m{step}" if f"{name}_m{step}" not in CTE else f"{name}_mm"
        CTE[now] = f"SELECT * REPLACE (CASE WHEN length(rest) >= occ + {step} AND contains(y, substr(rest, 1, occ + {step})) THEN occ + {step} ELSE occ END AS occ) FROM {before}"
        before = now
    CTE[f"{name}_occ"] = f"SELECT doc_id, pos, lang, fold, occ FROM {before}"
    CTE[f"{name}_mms"] = f"SELECT o.doc_id, o.pos, o.lang, o.occ, s.y, CAST(round(1e6 * log2(s.y) / (o.occ + 1)) AS BIGINT) AS mb FROM {name}_occ o JOIN sizes s ON s.lang = o.lang AND s.fold = o.fold"


matching("probe", "probes")
matching("cv", "cv_probes")


#: What stands in place of the clean corpus's lines where the noisy corpus is asked for; the catalogue sets it.
NOISY_LINES = ""


def both_corpora(text: str) -> str:
    """text over the clean and over the noisy corpus."""
    noisy = text.replace(CTE["pool_lines"], NOISY_LINES)
    return f"SELECT 'clean' AS corpus, * FROM ({text})\nUNION ALL SELECT 'noisy' AS corpus, * FROM ({noisy})"


def long_counts(text: str) -> str:
    """count_if(...) as a count with a filter: of type BIGINT, as in Spark."""
    while (at := text.find("count_if(")) >= 0:
        depth, end = 1, at + 9
        while depth:
            depth += {"(": 1, ")": -1}.get(text[end], 0)
            end += 1
        text = text[:at] + "count(*) FILTER (WHERE " + text[at + 9 : end - 1] + ")" + text[end:]
    return text


def sql(body: str) -> str:
    """body with the expressions it needs, and only those, before it."""
    need: list[str] = []
    seen: set[str] = set()

    def walk(text: str) -> None:
        for w in dict.fromkeys(re.findall(r"\b[a-z_0-9]+\b", text)):
            if w in CTE and w not in seen:
                seen.add(w)
                walk(CTE[w])
                need.append(w)

    walk(body)
    return ("WITH RECURSIVE " + ",\n".join(f"{n}{HEAD.get(n, '')} AS ({CTE[n]})" for n in need) + "\n" if need else "") + body


# ---- two-part cases, every ordered pair of languages and pair of folds
def _at(side: str) -> str:
    return f"CAST({draw("'42'", f"'{side}'", 'a.lang', 'b.lang', 'a.fold', 'b.fold', "'0'")} % (length({side}.text) - 99) AS INTEGER) + 1"


CTE["lparts"] = "SELECT p.*, lx FROM parts p JOIN langs USING (lang)"
CTE["two"] = f"SELECT CAST(((a.lx * 1000 + b.lx) * 5 + a.fold) * 5 + b.fold AS BIGINT) AS doc_id, a.lang AS lang_a, b.lang AS lang_b, a.fold AS fold_a, b.fold AS fold_b, substr(a.text, {_at('a')}, 100) || substr(b.text, {_at('b')}, 100) AS text, 100 AS border FROM lparts a, lparts b WHERE a.lang <> b.lang"
# each language's model leaves out the fold that its own part comes from, all others the first part's
CTE["two_texts"] = "SELECT doc_id, lang_b, fold_b, fold_a AS fold, text FROM two"
scoring("two", "two_texts", "cv_", "CASE WHEN l.lang = x.lang_b THEN x.fold_b ELSE x.fold END")
matching("two", "two_texts", "{t}.fold = CASE WHEN {t}.lang = {x}.lang_b THEN {x}.fold_b ELSE {x}.fold END")
_W = "(PARTITION BY doc_id, lang ORDER BY pos {})"
CTE["two_sides"] = f"SELECT doc_id, pos AS b, lang, sum(c5) OVER {_W.format('ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING')} AS pre, coalesce(sum(c5) OVER {_W.format('ROWS BETWEEN 5 FOLLOWING AND UNBOUNDED FOLLOWING')}, 0) + c0 + " + " + ".join(f"coalesce(lead(c{a}, {a}) OVER {_W.format('')}, 0)" for a in range(1, 5)) + " AS suf FROM two_costs"
CTE["two_mms_sides"] = f"SELECT doc_id, pos AS b, lang, coalesce(sum(mb) OVER {_W.format(f'ROWS BETWEEN UNBOUNDED PRECEDING AND {LONGEST + 1} PRECEDING')}, 0) + " + " + ".join(f"coalesce(CASE WHEN lag(occ, {d}) OVER {_W.format('')} IS NULL THEN 0 ELSE CAST(round(1e6 * log2(y) / (least(lag(occ, {d}) OVER {_W.format('')}, {d}) + 1)) AS BIGINT) END, 0)" for d in range(1, LONGEST + 1)) + f" AS pre, sum(mb) OVER {_W.format('ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING')} AS suf FROM two_mms"


def best_border(sides: str) -> str:
    return f"SELECT doc_id, b, lang_a, lang_b, mb FROM (SELECT l.doc_id, CAST(l.b AS INTEGER) AS b, l.lang AS lang_a, r.lang AS lang_b, CAST(l.pre + r.suf AS BIGINT) AS mb, row_number() OVER (PARTITION BY l.doc_id ORDER BY l.pre + r.suf, l.b, l.lang, r.lang) AS r FROM {sides} l JOIN {sides} r ON l.doc_id = r.doc_id AND l.b = r.b AND l.lang <> r.lang WHERE l.b >= 1) WHERE r = 1"


CTE["two_best"] = best_border("two_sides")
CTE["two_best_mms"] = best_border("two_mms_sides")


# ---- k-part cases
def k_cases(name: str, n: int, space: bool) -> None:
    d = lambda what, *more: draw("'42'", f"'{what}'", *more)
    CTE[f"{name}_slots"] = f"SELECT c.doc_id, c.fold, CAST(j AS INTEGER) AS j, CAST({d('lang', 'doc_id', 'j')} % {L} AS INTEGER) AS lx, [40, 80, 120, 160][CAST({d('length', 'doc_id', 'j')} % 4 AS INTEGER) + 1] AS n, {d('place', 'doc_id', 'j')} AS place, {d('order', 'doc_id', 'j')} AS ord FROM (SELECT i AS doc_id, CAST({d('fold', 'i')} % 5 AS INTEGER) AS fold, {d('k', 'i')} % 5 + 1 AS k0 FROM unnest(range(0, {n})) AS u(i)) c, unnest(range(0, k0)) AS v(j)"
    raw = "substr(text, CAST(place % (length(text) - n + 1) AS INTEGER) + 1, n)"
    CTE[f"{name}_raw"] = f"SELECT doc_id, s.fold, j, ord, s.lx, p.lang, {raw} AS raw FROM {name}_slots s JOIN lparts p ON p.lx = s.lx AND p.fold = s.fold"
    if space:
        CTE[f"{name}_raw"] = f"SELECT * REPLACE (CASE WHEN contains(raw, ' ') THEN substr(raw, 1, CAST(length(raw) - instr(reverse(raw), ' ') + 1 AS INTEGER)) ELSE raw END AS raw) FROM ({CTE[f'{name}_raw']})"
    CTE[f"{name}_ends"] = f"SELECT *, sum(length(raw)) OVER (PARTITION BY doc_id ORDER BY ord, j) AS e, coalesce(CAST(lag(lang) OVER (PARTITION BY doc_id ORDER BY ord, j) <> lang AS INTEGER), 1) AS new FROM {name}_raw"
    CTE[f"{name}_segs"] = f"SELECT doc_id, fold, seg, CAST(min(e - length(raw)) AS INTEGER) AS s, CAST(max(e) AS INTEGER) AS e, min(lang) AS lang FROM (SELECT *, sum(new) OVER (PARTITION BY doc_id ORDER BY ord, j) AS seg FROM {name}_ends) GROUP BY doc_id, fold, seg"
    CTE[name] = f"SELECT r.doc_id, r.fold, (SELECT count(*) FROM {name}_segs g WHERE g.doc_id = r.doc_id) AS k, r.text FROM (SELECT doc_id, fold, string_agg(raw, '' ORDER BY ord, j) AS text FROM {name}_raw GROUP BY doc_id, fold) r"


#: Cases for each plotted point, as published, at every scale of the tables.
N_CASES = 1000
k_cases("kp", N_CASES, False)
k_cases("ks", N_CASES, True)
for _n in ("kp", "ks"):
    scoring(_n, _n, "cv_")
    matching(_n, _n)
