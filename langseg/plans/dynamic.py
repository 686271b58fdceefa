"""The dynamic program in DuckDB SQL: one row of lists for each text and penalty, one step per character.

A row holds, for each language and age, the least cost so far and the path that
reaches it. Only the newest row of each text is kept (USING KEY), so a run
needs memory for one step, not for all.
"""

from __future__ import annotations

from langseg.plans import oracles as O

INF = 10**15


def cost_lists(name: str, texts: str, costs: str, ages: int = 6, chars: str | None = None) -> None:
    """name: (doc_id, t, n, ch, c): the costs of all languages and ages at each step, and the character before it, or what chars (doc_id, pos, ch) has in its place."""
    c = ", ".join(f"c{a}" for a in range(ages))
    O.CTE[name] = f"SELECT doc_id, pos AS t, n, ch, flatten(list([{c}] ORDER BY lx)) AS c FROM {costs} JOIN langs USING (lang) JOIN {chars or costs.replace('_costs', '_chars')} USING (doc_id, pos) JOIN (SELECT doc_id, length(text) AS n FROM {texts}) z USING (doc_id) GROUP BY doc_id, pos, n, ch"


def priced(name: str, costs: str, ages: int = 6) -> str:
    """(doc_id, gamma, s, e, lang, code): the segments of `name` with the code length of each."""
    at = f"CASE least(c.pos - g.s, {ages - 1}) " + " ".join(f"WHEN {a} THEN c.c{a}" for a in range(ages)) + " END"
    return f"SELECT g.doc_id, g.gamma, g.s, g.e, g.lang, CAST(sum({at}) AS BIGINT) AS code FROM {name} g JOIN {costs} c ON c.doc_id = g.doc_id AND c.lang = g.lang AND c.pos >= g.s AND c.pos < g.e GROUP BY ALL"


def open_lists(name: str, texts: str, costs: str) -> None:
    """The same with the whole text as context."""
    O.CTE[name] = f"SELECT doc_id, pos AS t, n, substr(text, pos, 1) AS ch, list(c5 ORDER BY lx) AS c FROM {costs} JOIN langs USING (lang) JOIN (SELECT doc_id, text, length(text) AS n FROM {texts}) t USING (doc_id) GROUP BY doc_id, pos, n, text"


def match_lists(name: str, texts: str, costs: str, ages: int) -> None:
    """The same for matching, which runs from a text's end: the character itself stands before the border."""
    O.CTE[name] = f"SELECT doc_id, n - 1 - pos AS t, n, substr(text, pos + 1, 1) AS ch, flatten(list(list_transform(range(0, {ages}), lambda a: CAST(round(1e6 * log2(y) / (least(occ, a + 1) + 1)) AS BIGINT)) ORDER BY lx)) AS c FROM {costs} JOIN langs USING (lang) JOIN (SELECT doc_id, text, length(text) AS n FROM {texts}) t USING (doc_id) GROUP BY doc_id, pos, n, text"


def program(name: str, lists: str, ages: int, gammas: tuple[int, ...] = (16,), border: str = "true", same: bool = False, allowed: str = "true", mirrored: bool = False, least: int = 1, prior: str | None = None) -> None:
    """name: (doc_id, gamma, s, e, lang), the best segments; name_best: (doc_id, gamma, mb), what they cost.

    border: a condition on c.ch; allowed: one on {lx}; prior: the code length of language {lx} of {n} in place of log2 of their number;
    least: characters that a segment must have.
    """
    A = max(ages, least)
    lx = "(i // %d)" % A
    first, extra = (f" + {prior.format(lx=lx, n=n)}" if prior else "" for n in (f"(len(c.c) // {ages})", f"(len(f) // {A})"))
    cost = f"c[{lx} * {ages} + least(i % {A}, {ages - 1}) + 1]"
    ok = allowed.format(lx=lx)
    over = f"CAST(round(1e6 * (log2(c.n) + {'0' if prior else f'log2(len(c.c) // {ages})'} + g.gamma)) AS BIGINT)"
    cells = f"range(0, len(c.c) // {ages} * {A})"
    O.CTE[f"{name}_dp"] = f"""
  SELECT c.doc_id, g.gamma, 0::BIGINT AS t, c.n, {over} AS ov,
    list_transform({cells}, lambda i: CASE WHEN i % {A} = 0 AND {ok} THEN c.{cost} + {over}{first} ELSE {INF} END) AS f, list_transform({cells}, lambda i: '0:' || {lx}) AS p
  FROM {lists} c, (SELECT unnest([{', '.join(map(str, gammas))}]) AS gamma) g WHERE c.t = 0
  UNION
  SELECT doc_id, gamma, t, n, ov,
    list_transform(range(0, len(f)), lambda i: {_cost_step(A, cost, extra, ok, same)}) AS f,
    list_transform(range(0, len(f)), lambda i: {_path_step(A, cost, extra, same)}) AS p
  FROM ({_best_two(f"SELECT d.doc_id, d.gamma, c.t::BIGINT AS t, d.n, d.ov, d.f, d.p, c.c, ({border}) AS may FROM {name}_dp d JOIN {lists} c ON c.doc_id = d.doc_id AND c.t = d.t + 1", A, least)})"""
    O.HEAD[f"{name}_dp"] = "(doc_id, gamma, t, n, ov, f, p) USING KEY (doc_id, gamma)"
    O.CTE[f"{name}_end"] = _best_two(f"SELECT doc_id, gamma, n, f, p FROM {name}_dp", A, least)
    O.CTE[f"{name}_best"] = f"SELECT doc_id, gamma, CAST(m1 AS BIGINT) AS mb FROM {name}_end"
    O.CTE[f"{name}_cuts"] = f"SELECT doc_id, gamma, n, CAST(split_part(x, ':', 1) AS INTEGER) AS s, CAST(split_part(x, ':', 2) AS INTEGER) AS lx FROM (SELECT doc_id, gamma, n, unnest(string_split(p1, '|')) AS x FROM {name}_end)"
    segs = f"SELECT doc_id, gamma, n, s, CAST(coalesce(lead(s) OVER (PARTITION BY doc_id, gamma ORDER BY s), n) AS INTEGER) AS e, lang FROM {name}_cuts JOIN langs USING (lx)"
    if mirrored:
        segs = f"SELECT doc_id, gamma, n, CAST(n - e AS INTEGER) AS s, CAST(n - s AS INTEGER) AS e, lang FROM ({segs})"
    if same:
        segs = f"SELECT doc_id, gamma, min(s) AS s, max(e) AS e, lang FROM (SELECT *, sum(new) OVER (PARTITION BY doc_id, gamma ORDER BY s) AS g FROM (SELECT *, coalesce(CAST(lag(lang) OVER (PARTITION BY doc_id, gamma ORDER BY s) <> lang AS INTEGER), 1) AS new FROM ({segs}))) GROUP BY doc_id, gamma, g, lang"
    O.CTE[name] = f"SELECT doc_id, CAST(gamma AS DOUBLE) AS gamma, s, e, lang FROM ({segs})"


def _best_two(rows: str, A: int, least: int) -> str:
    """rows with the two best languages: m1, l1, p1, and m2, p2; among languages the first wins, among ages the oldest."""
    path = f"p[{{l}} * {A} + {A} - list_position(list_reverse(f[{{l}} * {A} + 1 : ({{l}} + 1) * {A}]), {{m}}) + 1]"
    q = f"SELECT *, list_transform(range(0, len(f) // {A}), lambda l: list_min(f[l * {A} + {least} : (l + 1) * {A}])) AS pl FROM ({rows})"
    q = f"SELECT *, list_min(pl) AS m1, list_position(pl, list_min(pl)) - 1 AS l1 FROM ({q})"
    q = f"SELECT *, list_transform(pl, lambda x, j: CASE WHEN j - 1 = l1 THEN {4 * INF} ELSE x END) AS po FROM ({q})"
    q = f"SELECT *, list_min(po) AS m2, list_position(po, list_min(po)) - 1 AS l2 FROM ({q})"
    return f"SELECT *, {path.format(l='l1', m='m1')} AS p1, {path.format(l='l2', m='m2')} AS p2 FROM ({q})"


def _other(A: int, same: bool, of: str) -> str:
    return f"{of}1" if same else f"(CASE WHEN i // {A} = l1 THEN {of}2 ELSE {of}1 END)"


def _cost_step(A: int, cost: str, extra: str, ok: str, same: bool) -> str:
    opened = f"CASE WHEN may AND {ok} THEN {_other(A, same, 'm')} + ov + {cost}{extra} ELSE {INF} END"
    if A == 1:
        return f"least(f[i + 1] + {cost}, {opened})"
    return f"CASE WHEN i % {A} = 0 THEN {opened} WHEN i % {A} = {A - 1} THEN least(f[i + 1], f[i]) + {cost} ELSE f[i] + {cost} END"


def _path_step(A: int, cost: str, extra: str, same: bool) -> str:
    opened = f"{_other(A, same, 'p')} || '|' || t || ':' || (i // {A})"
    if A == 1:
        return f"CASE WHEN may AND {_other(A, same, 'm')} + ov + {cost}{extra} < f[i + 1] + {cost} THEN {opened} ELSE p[i + 1] END"
    return f"CASE WHEN i % {A} = 0 THEN {opened} WHEN i % {A} = {A - 1} AND f[i + 1] <= f[i] THEN p[i + 1] ELSE p[i] END"
