"""DuckDB twins of the registered queries, written with window functions over characters.

Fragments are named CTEs with the names they read; a query's SQL is the chain of fragments it needs and a last SELECT.
"""

from __future__ import annotations

import re

S = "lang, doc_id, sent_id"
W = f"PARTITION BY {S} ORDER BY"
FRAGMENTS: dict[str, str] = {}
ORACLES: dict[str, str] = {}


def fragment(name: str, sql: str) -> None:
    FRAGMENTS[name] = sql


def chain(sql: str) -> str:
    """``sql`` with the fragments it names, in order of definition."""
    need, todo = set(), [sql]
    while todo:
        text = todo.pop()
        for name in FRAGMENTS:
            if name not in need and re.search(rf"\b{name}\b", text):
                need.add(name)
                todo.append(FRAGMENTS[name])
    parts = [f"{n} AS MATERIALIZED ({q})" for n, q in FRAGMENTS.items() if n in need]
    return (f"WITH {', '.join(parts)} " if parts else "") + sql


def oracle(name: str, sql: str) -> None:
    ORACLES[name] = chain(sql)


def characters(prefix: str, source: str) -> None:
    """Lines, tagged characters and gaps of ``source(lang, doc_id, text)``."""
    fragment(f"{prefix}_lines", f"""SELECT lang, doc_id, (o - 1)::INTEGER AS sent_id, trim(regexp_replace(l, '\\s+', ' ', 'g')) AS line
        FROM (SELECT lang, doc_id, unnest(string_split(text, chr(10))) AS l, generate_subscripts(string_split(text, chr(10)), 1) AS o FROM ({source})) WHERE trim(regexp_replace(l, '\\s+', ' ', 'g')) <> ''""")
    tagged_characters(prefix, f"{prefix}_lines")


def tagged_characters(prefix: str, lines: str) -> None:
    fragment(f"{prefix}_ch", f"""SELECT {S}, c, t, (row_number() OVER ({W} o) - 1)::INTEGER AS gap FROM (
        SELECT {S}, c, o, CASE WHEN coalesce(lag(c) OVER ({W} o), ' ') = ' ' THEN 1 ELSE 0 END AS t FROM (
        SELECT {S}, unnest(string_split(line, '')) AS c, generate_subscripts(string_split(line, ''), 1) AS o FROM {lines})) WHERE c <> ' '""")
    fragment(f"{prefix}_gap", f"""SELECT {S}, gap, lag(c, 2) OVER w AS l2, lag(c) OVER w AS l1, c AS r0, lead(c) OVER w AS r1, lead(c, 2) OVER w AS r2, t AS tag,
        (count(*) OVER (PARTITION BY {S}))::INTEGER AS n_chars, lead(t) OVER w AS t1, lead(t, 2) OVER w AS t2, lead(t, 3) OVER w AS t3 FROM {prefix}_ch WINDOW w AS ({W} gap)""")


DOCS = "SELECT lang, doc_id, text FROM documents"
characters("al", DOCS)
for _p, _cond in (("tr", "doc_id % 5 >= 2"), ("dv", "doc_id % 5 = 1"), ("te", "doc_id % 5 = 0")):
    fragment(f"{_p}_gap", f"SELECT * FROM al_gap WHERE {_cond}")


def filters(names: list[str], test) -> str:
    return ", ".join(f"count(*) FILTER (WHERE {test(n)}) AS {n}" for n in names)


def grams(prefix: str, gaps: str) -> None:
    pats = lambda k: [format(i, f"0{k}b") for i in range(2**k)]
    cond = lambda cols: lambda n: " AND ".join(f"{c} = {v}" for c, v in zip(cols, n[1:]))
    a1, a2, a3 = "coalesce(t1, 1)", "coalesce(t2, 1)", "coalesce(t3, 1)"
    fragment(f"{prefix}uni", f"SELECT lang, r0 AS key, {filters(['n' + p for p in pats(2)], cond(['tag', a1]))}, count(*) AS total FROM {gaps} GROUP BY ALL")
    fragment(f"{prefix}bi", f"SELECT lang, r0 || r1 AS key, {filters(['n' + p for p in pats(3)], cond(['tag', 't1', a2]))}, count(*) AS total FROM {gaps} WHERE r1 IS NOT NULL GROUP BY ALL")
    fragment(f"{prefix}tri", f"SELECT lang, r0 || r1 || r2 AS key, {filters(['n' + p for p in pats(2)], cond(['t1', 't2']))}, {filters(['m0', 'm1'], cond(['tag']))}, count(*) AS total FROM {gaps} WHERE r2 IS NOT NULL GROUP BY ALL")
    fragment(f"{prefix}full", f"SELECT lang, r0 || r1 || r2 AS key, {filters(['n' + p for p in pats(4)], cond(['tag', 't1', 't2', a3]))}, count(*) AS total FROM {gaps} WHERE r2 IS NOT NULL GROUP BY ALL")
    fragment(f"{prefix}prior", f"SELECT lang, (count(*) FILTER (WHERE gap > 0 AND tag = 1))::DOUBLE / (count(*) FILTER (WHERE gap > 0)) AS rate FROM {gaps} GROUP BY lang")


grams("m_", "tr_gap")


def attach(gaps: str, tri: str = "m_tri", floor: int = 1) -> str:
    t = f"(SELECT * FROM {tri} WHERE total >= {floor})"
    return f"""SELECT g.*, a.n01 + a.n11 AS a1, a.total AS a, b.n10 + b.n11 AS b1, b.total AS b, c.m1 AS c1, c.total AS c FROM {gaps} g
        LEFT JOIN {t} a ON a.lang = g.lang AND a.key = g.l2 || g.l1 || g.r0 LEFT JOIN {t} b ON b.lang = g.lang AND b.key = g.l1 || g.r0 || g.r1
        LEFT JOIN {t} c ON c.lang = g.lang AND c.key = g.r0 || g.r1 || g.r2"""


def count_of(tests: list[str]) -> str:
    return " + ".join(f"coalesce(({t})::INTEGER, 0)" for t in tests)


WIN = ("a", "b", "c")


def decided(lo: str, hi: str, vote: str = "unanimous", missing: str = "abstain", win=WIN) -> str:
    there = "(" + count_of([f"{w} IS NOT NULL" for w in win]) + ")"
    up = "(" + count_of([f"{w}1 * 1000 >= {hi} * {w}" for w in win]) + ")"
    down = "(" + count_of([f"{w}1 * 1000 <= {lo} * {w}" for w in win]) + ")"
    if vote == "mean":
        p = " + ".join(f"coalesce({w}1::DOUBLE / {w}::DOUBLE, 0.0::DOUBLE)" for w in win)
        one, zero = f"({p}) / {there} >= {hi} / 1000.0::DOUBLE", f"({p}) / {there} <= {lo} / 1000.0::DOUBLE"
    else:
        one, zero = (f"{up} = {there}", f"{down} = {there}") if vote == "unanimous" else (f"{up} * 2 > {there}", f"{down} * 2 > {there}")
    enough = f"{there} = 3" if missing == "block" else f"{there} > 0"
    return f"CASE WHEN gap = 0 THEN 1 WHEN {enough} AND {one} THEN 1 WHEN {enough} AND {zero} THEN 0 END"


def strong(gaps: str, limits: str, att: str | None = None, **kw) -> str:
    return f"SELECT s.*, {decided('strong_lo', 'strong_hi', **kw)} AS tag1 FROM (SELECT x.*, strong_lo, strong_hi, weak_lo, weak_hi, final_cut FROM ({att or attach(gaps)}) x JOIN {limits} USING (lang)) s"


def weak(strong_name: str, bi="m_bi", uni="m_uni", prior="m_prior") -> list[str]:
    """SQL of neighbours and scores over a strong fragment."""
    near = f"SELECT *, lag(tag1) OVER w AS \"left\", CASE WHEN gap = n_chars - 1 THEN 1 ELSE lead(tag1) OVER w END AS \"right\" FROM {strong_name} WINDOW w AS ({W} gap)"
    pats = [format(i, "03b") for i in range(8)]
    on = lambda p: f"(CASE WHEN (\"left\" IS NULL OR \"left\" = {p[0]}) AND (\"right\" IS NULL OR \"right\" = {p[2]}) THEN k.n{p} ELSE 0 END)"
    e1, e = " + ".join(on(p) for p in pats if p[1] == "1"), " + ".join(on(p) for p in pats)
    one = "k.n010 + k.n011 + k.n110 + k.n111"
    joined = f"""SELECT g.*, CASE WHEN k.key IS NULL THEN NULL ELSE {e1} END AS e1, CASE WHEN k.key IS NULL THEN NULL ELSE {e} END AS e, {one} AS s1, k.total AS s,
        (y.n01 + y.n11)::DOUBLE / y.total::DOUBLE AS py, (z.n10 + z.n11)::DOUBLE / z.total::DOUBLE AS pz, pr.rate FROM ({near}) g
        LEFT JOIN {bi} k ON k.lang = g.lang AND k.key = g.l1 || g.r0 LEFT JOIN {uni} y ON y.lang = g.lang AND y.key = g.l1 LEFT JOIN {uni} z ON z.lang = g.lang AND z.key = g.r0
        LEFT JOIN {prior} pr ON pr.lang = g.lang"""
    known = "(\"left\" IS NOT NULL)::INTEGER + (\"right\" IS NOT NULL)::INTEGER"
    scored = f"""SELECT *, CASE WHEN known > 0 AND e > 0 THEN e1::DOUBLE / e::DOUBLE WHEN s > 0 THEN s1::DOUBLE / s::DOUBLE WHEN q IS NOT NULL THEN q ELSE rate END AS w,
        CASE WHEN known = 2 AND e > 0 THEN 'ext2' WHEN known > 0 AND e > 0 THEN 'ext1' WHEN s > 0 THEN 'simple' WHEN q IS NOT NULL THEN 'uni' ELSE 'prior' END AS source
        FROM (SELECT *, {known} AS known, coalesce((py + pz) / 2.0::DOUBLE, py, pz) AS q FROM ({joined}))"""
    return [scored, decide(scored)]


def decide(scored: str) -> str:
    cut = "w >= final_cut / 1000.0::DOUBLE"
    up, down = "w >= weak_hi / 1000.0::DOUBLE", "w <= weak_lo / 1000.0::DOUBLE"
    return f"""SELECT *, CASE WHEN tag1 IS NOT NULL THEN tag1 WHEN {up} THEN 1 WHEN {down} THEN 0 WHEN {cut} THEN 1 ELSE 0 END AS tag2,
        CASE WHEN gap = 0 THEN 'edge' WHEN tag1 IS NOT NULL THEN 'strong' WHEN {up} OR {down} THEN 'weak' ELSE 'final' END AS decided_by FROM ({scored})"""


# Limits fitted on dev.
fragment("dv_att", attach("dv_gap"))
_fl, _ce = [f"{w}1 * 1000 // {w}" for w in WIN], [f"({w}1 * 1000 + {w} - 1) // {w}" for w in WIN]
fragment("s_hist", f"SELECT lang, least({', '.join(_fl)}) AS lo_bin, greatest({', '.join(_ce)}) AS hi_bin, count(*) FILTER (WHERE tag = 0) AS n0, count(*) FILTER (WHERE tag = 1) AS n1 FROM dv_att WHERE gap > 0 AND (a IS NOT NULL OR b IS NOT NULL OR c IS NOT NULL) GROUP BY ALL")


def s_curve(step: int) -> str:
    return f"""SELECT lang, t, coalesce(sum(n0 + n1) FILTER (WHERE lo_bin >= t), 0)::BIGINT AS up, coalesce(sum(n0) FILTER (WHERE lo_bin >= t), 0)::BIGINT AS up_wrong,
        coalesce(sum(n0 + n1) FILTER (WHERE hi_bin <= t), 0)::BIGINT AS down, coalesce(sum(n1) FILTER (WHERE hi_bin <= t), 0)::BIGINT AS down_wrong
        FROM s_hist, (SELECT (i * {step})::INTEGER AS t FROM range({1000 // step + 1}) r(i)) GROUP BY ALL"""


fragment("s_cur", s_curve(10))
fragment("s_lim", """SELECT lang, least(coalesce(max(t) FILTER (WHERE down > 0 AND down_wrong * 1000 <= 20 * down), 0), coalesce(min(t) FILTER (WHERE up > 0 AND up_wrong * 1000 <= 20 * up), 1000)) AS strong_lo,
    coalesce(min(t) FILTER (WHERE up > 0 AND up_wrong * 1000 <= 20 * up), 1000) AS strong_hi, 0 AS weak_lo, 0 AS weak_hi, 0 AS final_cut FROM s_cur GROUP BY lang""")
fragment("dv_str", strong("dv_gap", "s_lim"))
fragment("dv_sco", weak("dv_str")[0])
fragment("w_hist", "SELECT lang, floor(w * 1000)::INTEGER AS bin, count(*) FILTER (WHERE tag = 0) AS n0, count(*) FILTER (WHERE tag = 1) AS n1 FROM dv_sco WHERE gap > 0 AND tag1 IS NULL GROUP BY ALL")
fragment("w_cur", """SELECT lang, t, coalesce(sum(n0) FILTER (WHERE bin >= t), 0) AS above0, coalesce(sum(n1) FILTER (WHERE bin >= t), 0) AS above1, coalesce(sum(n0) FILTER (WHERE bin <= t), 0) AS below0,
    coalesce(sum(n1) FILTER (WHERE bin <= t), 0) AS below1, sum(n1) AS all1 FROM w_hist, (SELECT (i * 10)::INTEGER AS t FROM range(101) r(i)) GROUP BY ALL""")
fragment("w_cut", "SELECT lang, t AS cut FROM w_cur QUALIFY row_number() OVER (PARTITION BY lang ORDER BY above0 + all1 - above1, t) = 1")
fragment("limits", """SELECT lang, strong_lo, strong_hi, coalesce(wl, cut, 500) AS weak_lo, coalesce(wh, cut, 500) AS weak_hi, coalesce(cut, 500) AS final_cut FROM (SELECT lang, strong_lo, strong_hi FROM s_lim) LEFT JOIN (
    SELECT lang, cut, max(t) FILTER (WHERE below0 + below1 > 0 AND below1 * 1000 <= 250 * (below0 + below1) AND t <= cut) AS wl, min(t) FILTER (WHERE above0 + above1 > 0 AND above0 * 1000 <= 250 * (above0 + above1) AND t >= cut) AS wh
    FROM w_cur JOIN w_cut USING (lang) GROUP BY ALL) USING (lang)""")

# Override learnt on train, and the test gaps with every decision.
fragment("tr_str", strong("tr_gap", "limits"))
fragment("tr_dec", weak("tr_str")[1])
fragment("four", "SELECT lang, l2 || l1 || r0 || r1 AS key4, count(*) AS n, sum(tag)::BIGINT AS n1, sum(tag2)::BIGINT AS n_pred1, sum((tag2 <> tag)::INTEGER)::BIGINT AS n_err FROM tr_dec WHERE gap > 0 AND l2 IS NOT NULL AND r1 IS NOT NULL GROUP BY ALL")
GOLD = "CASE WHEN n1 * 2 > n THEN 1 ELSE 0 END"
POLICY = {"majority": f"{GOLD} <> CASE WHEN n_pred1 * 2 > n THEN 1 ELSE 0 END", "any_error": "n_err > 0", "biased": "n_err > 0 AND greatest(n1, n - n1) * 100 >= 95 * n"}
fragment("override", f"SELECT lang, key4, {GOLD} AS tag, n AS support, n_err AS errors FROM four WHERE {POLICY['majority']} AND n >= 2")
OVER = "SELECT d.*, coalesce(o.tag, d.tag2) AS tag3, coalesce(o.tag <> d.tag2, FALSE) AS modified FROM {dec} d LEFT JOIN override o ON o.lang = d.lang AND d.gap > 0 AND o.key4 = d.l2 || d.l1 || d.r0 || d.r1"
fragment("te_str", strong("te_gap", "limits"))
fragment("te_dec", weak("te_str")[1])
fragment("tagged", OVER.format(dec="te_dec"))


def div(a: str, b: str) -> str:
    return f"CASE WHEN ({b}) = 0 THEN NULL ELSE ({a})::DOUBLE / ({b})::DOUBLE END"


def hits(source: str, column: str) -> str:
    end = lambda c: f"coalesce(min(CASE WHEN {c} = 1 THEN gap END) OVER (PARTITION BY {S} ORDER BY gap ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), n_chars)"
    return f"SELECT *, tag = 1 AND {column} = 1 AND gold_end = pred_end AS hit FROM (SELECT *, {end('tag')} AS gold_end, {end(column)} AS pred_end FROM {source})"


def prf(source: str, column: str = "tag3") -> str:
    return f"SELECT *, {div('hits', 'gold')} AS r, {div('hits', 'pred')} AS p, {div('hits * 2', 'gold + pred')} AS f FROM (SELECT lang, count(*) FILTER (WHERE tag = 1) AS gold, count(*) FILTER (WHERE {column} = 1) AS pred, count(*) FILTER (WHERE hit) AS hits FROM ({hits(source, column)}) GROUP BY lang)"


fragment("te_hit", hits("tagged", "tag3"))

oracle("gap_table_counts", "SELECT lang, count(*) FILTER (WHERE gap = 0) AS sentences, count(*) AS chars, count(*) FILTER (WHERE gap > 0) AS gaps, sum(tag)::BIGINT AS words, max(n_chars) AS longest FROM al_gap GROUP BY lang")
oracle("unigram_features", "SELECT * FROM m_uni")
oracle("bigram_features", "SELECT * FROM m_bi")
oracle("trigram_features", "SELECT lang, key, n00, n01, n10, n11, total FROM m_tri")
oracle("trigram_features_full", "SELECT * FROM m_full")
oracle("trigram_lead_features", "SELECT lang, key, m0, m1, total FROM m_tri")
oracle("feature_class_c2t1", "SELECT lang, key, n000 + n001 + n100 + n101 AS n0, n010 + n011 + n110 + n111 AS n1, total FROM m_bi")
oracle("bigram_marginals", """SELECT lang, key, n010 + n011 + n110 + n111 AS simple_1, total AS simple, n010 + n011 AS left0_1, n000 + n001 + n010 + n011 AS left0, n011 + n111 AS right1_1, n001 + n011 + n101 + n111 AS right1,
    n010 AS both0_1, n000 + n010 AS both0 FROM m_bi""")
oracle("trigram_pruned", "SELECT lang, key, total FROM m_tri WHERE total >= 4")
_cells = lambda k: " + ".join(f"(n{format(i, f'0{k}b')} > 0)::INTEGER" for i in range(2**k))
oracle("class_cell_counts", f"SELECT lang, keys, cells4, cells16 FROM (SELECT lang, count(*) AS keys, sum({_cells(2)})::BIGINT AS cells4 FROM m_tri GROUP BY lang) JOIN (SELECT lang, sum({_cells(4)})::BIGINT AS cells16 FROM m_full GROUP BY lang) USING (lang)")
oracle("feature_census", f"""SELECT lang, tri1, tri2, tri3, tri4, tri_cells, bi1, uni1 FROM (SELECT lang, {', '.join(f'count(*) FILTER (WHERE total >= {k}) AS tri{k}' for k in (1, 2, 3, 4))}, sum({_cells(2)})::BIGINT AS tri_cells FROM m_tri GROUP BY lang)
    JOIN (SELECT lang, count(*) AS bi1 FROM m_bi GROUP BY lang) USING (lang) JOIN (SELECT lang, count(*) AS uni1 FROM m_uni GROUP BY lang) USING (lang)""")
oracle("mean_word_length", f"SELECT *, {div('chars', 'words')} AS mean_length, {div('boundaries', 'positions')} AS boundary_rate FROM (SELECT lang, count(*) AS chars, sum(tag)::BIGINT AS words, count(*) FILTER (WHERE gap > 0) AS positions, count(*) FILTER (WHERE gap > 0 AND tag = 1) AS boundaries FROM tr_gap GROUP BY lang)")

_v = "CASE WHEN {there} > 0 AND {up} = {there} THEN 1 WHEN {there} > 0 AND {down} = {there} THEN 0 END".format(there="(" + count_of([f"{w} IS NOT NULL" for w in WIN]) + ")", up="(" + count_of([f"{w}1 * 2 > {w}" for w in WIN]) + ")", down="(" + count_of([f"{w}1 * 2 < {w}" for w in WIN]) + ")")
oracle("unanimous_vote", f"SELECT lang, count(*) AS positions, count(vote) AS decided, count(*) FILTER (WHERE vote <> tag) AS errors FROM (SELECT *, {_v} AS vote FROM ({attach('te_gap')})) WHERE gap > 0 GROUP BY lang")
STRONG_COUNTS = "SELECT lang, count(*) AS positions, count(*) FILTER (WHERE tag1 = 1) AS ones, count(*) FILTER (WHERE tag1 = 0) AS zeros, count(*) FILTER (WHERE tag1 <> tag) AS errors FROM ({0}) WHERE gap > 0 GROUP BY lang"
for _n in ("strong_pass", "strong_pass_smj", "strong_pass_dedup"):
    oracle(_n, STRONG_COUNTS.format("te_str"))
_filled = f"""SELECT g.* EXCLUDE (a1, a, b1, b, c1, c), {', '.join(f"CASE WHEN g.{w} IS NULL THEN k.n010 + k.n011 + k.n110 + k.n111 ELSE g.{w}1 END AS {w}1, coalesce(g.{w}, k.total) AS {w}" for w in WIN)}
    FROM ({attach('te_gap')}) g LEFT JOIN m_bi k ON k.lang = g.lang AND k.key = g.l1 || g.r0"""
SETTINGS = {
    "default": strong("te_gap", "limits"), "mean": strong("te_gap", "limits", vote="mean"), "majority": strong("te_gap", "limits", vote="majority"), "block": strong("te_gap", "limits", missing="block"),
    "two_windows": strong("te_gap", "limits", win=("a", "b")), **{f"floor{k}": strong("te_gap", "limits", attach("te_gap", floor=k)) for k in (2, 3, 4)},
}
oracle("strong_mean_vote", STRONG_COUNTS.format(SETTINGS["mean"]))
oracle("strong_majority_vote", STRONG_COUNTS.format(SETTINGS["majority"]))
oracle("strong_block_missing", STRONG_COUNTS.format(SETTINGS["block"]))
oracle("strong_backoff_missing", STRONG_COUNTS.format(strong("te_gap", "limits", _filled)))
oracle("strong_two_windows", STRONG_COUNTS.format(SETTINGS["two_windows"]))
oracle("ablation_grid", " UNION ALL ".join(f"SELECT *, '{n}' AS setting FROM ({STRONG_COUNTS.format(q)})" for n, q in SETTINGS.items()))

OPEN = "tagged WHERE gap > 0 AND tag1 IS NULL"
oracle("weak_extended_scores", f'SELECT lang, "left", "right", count(*) AS n, sum(e1)::BIGINT AS e1, sum(e)::BIGINT AS e FROM {OPEN} GROUP BY ALL')
oracle("weak_extended_tri", f"""SELECT lang, count(*) AS n, sum(CASE "left" WHEN 0 THEN x.n01 WHEN 1 THEN x.n11 ELSE x.n01 + x.n11 END)::BIGINT AS u1,
    sum(CASE "left" WHEN 0 THEN x.n00 + x.n01 WHEN 1 THEN x.n10 + x.n11 ELSE x.total END)::BIGINT AS u, sum(CASE "right" WHEN 0 THEN y.n10 WHEN 1 THEN y.n11 ELSE y.n10 + y.n11 END)::BIGINT AS v1,
    sum(CASE "right" WHEN 0 THEN y.n00 + y.n10 WHEN 1 THEN y.n01 + y.n11 ELSE y.total END)::BIGINT AS v
    FROM (SELECT * FROM {OPEN}) g LEFT JOIN (SELECT lang AS xl, key AS xk, n00, n01, n10, n11, total FROM m_tri) x ON xl = lang AND xk = l2 || l1 || r0 LEFT JOIN (SELECT lang AS yl, key AS yk, n00, n01, n10, n11, total FROM m_tri) y ON yl = lang AND yk = l1 || r0 || r1 GROUP BY lang""")
oracle("weak_pass", f"SELECT lang, source, decided_by, count(*) AS n, sum(tag2)::BIGINT AS ones, count(*) FILTER (WHERE tag2 <> tag) AS errors FROM {OPEN} GROUP BY ALL")
oracle("unigram_backoff", "SELECT lang, count(*) FILTER (WHERE s IS NULL) AS unseen_pairs, count(*) FILTER (WHERE q IS NULL) AS unseen_both, count(*) FILTER (WHERE coalesce(q, 0) >= 0.5) AS likely FROM tagged WHERE gap > 0 GROUP BY lang")
oracle("threshold_curve", s_curve(50))
oracle("threshold_choice", "SELECT lang, strong_lo, strong_hi, weak_lo, weak_hi, final_cut FROM limits")

oracle("override_dictionary", "SELECT * FROM override")
oracle("override_policies", " UNION ALL ".join(f"SELECT lang, count(*) AS entries, sum({GOLD})::BIGINT AS ones, '{p}' AS policy FROM four WHERE {c} AND n >= 2 GROUP BY lang" for p, c in POLICY.items()))
oracle("override_size", "SELECT lang, count(*) AS entries, sum(support)::BIGINT AS support FROM override GROUP BY lang")
oracle("override_apply", "SELECT lang, tag2, tag3, count(*) AS n, count(*) FILTER (WHERE tag3 <> tag) AS errors FROM tagged WHERE gap > 0 GROUP BY ALL")
oracle("error_prone_topk", "SELECT lang, key4, n, n_err, rank::INTEGER AS rank FROM (SELECT *, row_number() OVER (PARTITION BY lang ORDER BY n_err DESC, n_err / n::DOUBLE DESC, key4) AS rank FROM four WHERE n_err > 0) WHERE rank <= 20")

CONF = "SELECT *, abs(w - 0.5::DOUBLE) * 2.0::DOUBLE AS margin, (" + count_of([f"{w}1 * 2 > {w}" for w in WIN]) + ") > 0 AND (" + count_of([f"{w}1 * 2 < {w}" for w in WIN]) + ") > 0 AS conflict FROM {0}"
fragment("conf", CONF.format("tagged"))
UNSURE = "(conflict OR decided_by = 'final')"
oracle("ambiguous_gaps", f"SELECT lang, count(*) AS positions, count(*) FILTER (WHERE conflict) AS conflicts, count(*) FILTER (WHERE {UNSURE}) AS ambiguous, count(*) FILTER (WHERE {UNSURE} AND tag2 <> tag) AS ambiguous_errors FROM conf WHERE gap > 0 GROUP BY lang")
oracle("confidence_hist", "SELECT lang, floor(margin * 1000 / 50)::INTEGER AS bin, count(*) AS n, count(*) FILTER (WHERE tag2 <> tag) AS errors, count(*) FILTER (WHERE conflict) AS conflicts FROM conf WHERE gap > 0 GROUP BY ALL")


def rebuilt(source: str, column: str) -> str:
    return f"SELECT {S}, string_agg(CASE WHEN {column} = 1 AND gap > 0 THEN ' ' ELSE '' END || r0, '' ORDER BY gap) AS segmented, sum({column})::BIGINT AS n_words FROM {source} GROUP BY ALL"


oracle("segment_documents", rebuilt("tagged", "tag3"))
oracle("rebuild_sentences", rebuilt("te_gap", "tag"))
oracle("gap_totals", "SELECT lang, count(*) AS positions, count(*) FILTER (WHERE tag = 1) AS boundaries, count(*) FILTER (WHERE tag = 0) AS non_boundaries FROM te_gap WHERE gap > 0 GROUP BY lang")


def stage(cond: str) -> str:
    return f"SELECT *, {div('decided', 'positions')} AS coverage, {div('errors', 'decided')} AS error_rate FROM (SELECT lang, count(*) AS positions, count(*) FILTER (WHERE {cond}) AS decided, count(*) FILTER (WHERE {cond} AND tag2 <> tag) AS errors FROM tagged WHERE gap > 0 GROUP BY lang)"


oracle("strong_pass_stats", stage("decided_by = 'strong'"))
oracle("weak_pass_stats", stage("decided_by IN ('weak', 'final')"))
oracle("pass_stats", f"SELECT *, {div('decided', 'positions')} AS coverage, {div('errors', 'decided')} AS error_rate FROM (SELECT lang, decided_by, decided, errors, (sum(decided) OVER (PARTITION BY lang))::BIGINT AS positions FROM (SELECT lang, decided_by, count(*) AS decided, count(*) FILTER (WHERE tag2 <> tag) AS errors FROM tagged WHERE gap > 0 GROUP BY ALL))")
oracle("override_stats", f"SELECT *, {div('modified', 'positions')} AS modified_rate, {div('bad', 'modified')} AS bad_rate FROM (SELECT lang, count(*) AS positions, count(*) FILTER (WHERE modified) AS modified, count(*) FILTER (WHERE modified AND tag3 <> tag) AS bad FROM tagged WHERE gap > 0 GROUP BY lang)")
oracle("tag_accuracy", f"SELECT *, {div('right_before', 'positions')} AS before, {div('right_after', 'positions')} AS after FROM (SELECT lang, count(*) AS positions, count(*) FILTER (WHERE tag2 = tag) AS right_before, count(*) FILTER (WHERE tag3 = tag) AS right_after FROM tagged WHERE gap > 0 GROUP BY lang)")
oracle("word_prf", prf("tagged"))
oracle("metrics_before_override", prf("tagged", "tag2"))

fragment("cl_lines", "SELECT * FROM al_lines t WHERE doc_id % 5 = 0 AND NOT EXISTS (SELECT 1 FROM al_lines s WHERE s.doc_id % 5 > 0 AND s.lang = t.lang AND s.line = t.line)")
tagged_characters("cl", "cl_lines")
fragment("cl_str", strong("cl_gap", "limits"))
fragment("cl_dec", weak("cl_str")[1])
fragment("cl_tag", OVER.format(dec="cl_dec"))
oracle("word_prf_dedup", prf("cl_tag"))

GOLD_WORDS = "SELECT lang, doc_id, sent_id, string_agg(r0, '' ORDER BY gap) AS word, min(gap) AS b FROM (SELECT *, sum(tag) OVER ({W} gap) AS no FROM {0}) GROUP BY lang, doc_id, sent_id, no"
fragment("te_word", GOLD_WORDS.replace("{0}", "te_gap").replace("{W}", W))
fragment("tr_word", GOLD_WORDS.replace("{0}", "tr_gap").replace("{W}", W))
fragment("vocab", "SELECT DISTINCT lang, word FROM tr_word")
fragment("gold_hit", "SELECT w.lang, w.word, h.hit FROM te_word w JOIN te_hit h ON h.lang = w.lang AND h.doc_id = w.doc_id AND h.sent_id = w.sent_id AND h.gap = w.b")
oracle("oov_recall", f"""SELECT *, {div('oov_hits', 'oov')} AS r_oov, {div('iv_hits', 'gold - oov')} AS r_iv, {div('oov', 'gold')} AS oov_rate FROM (SELECT g.lang, count(*) AS gold, count(*) FILTER (WHERE v.word IS NULL) AS oov,
    count(*) FILTER (WHERE v.word IS NULL AND hit) AS oov_hits, count(*) FILTER (WHERE v.word IS NOT NULL AND hit) AS iv_hits FROM gold_hit g LEFT JOIN vocab v ON v.lang = g.lang AND v.word = g.word GROUP BY g.lang)""")
oracle("subset_recall", " UNION ALL ".join(f"SELECT *, {div('hits', 'gold')} AS r FROM (SELECT lang, count(*) AS gold, count(*) FILTER (WHERE hit) AS hits, '{n}' AS subset FROM gold_hit WHERE {c} GROUP BY lang)" for n, c in (("digit", "regexp_matches(word, '[0-9]')"), ("capital", "regexp_matches(word, '[A-Z]')"), ("long", "length(word) > 10"))))
for _n, _not in (("oov_words", "NOT "), ("iv_words", "")):
    oracle(_n, f"SELECT lang, count(*) AS words, count(DISTINCT word) AS types FROM te_word w WHERE {_not}EXISTS (SELECT 1 FROM vocab v WHERE v.lang = w.lang AND v.word = w.word) GROUP BY lang")

# Options of the weak pass: three bigrams a gap, trigrams with a fixed tag, the last cut on the mean of the bigrams.
def _given(k: str, target: int, first: str, second: str) -> str:
    """Share of ``k``'s tag at ``target`` given two tags that may be null; all patterns if those never met."""
    pats = [format(i, "03b") for i in range(8)]
    other = [p for p in range(3) if p != target]
    fits = lambda p: " AND ".join(f"({c} IS NULL OR {c} = {p[o]})" for o, c in zip(other, (first, second)))
    some = lambda one: " + ".join(f"CASE WHEN {fits(p)} THEN {k}.n{p} ELSE 0 END" for p in pats if not one or p[target] == "1")
    every = " + ".join(f"{k}.n{p}" for p in pats if p[target] == "1")
    return f"CASE WHEN {some(False)} > 0 THEN ({some(True)})::DOUBLE / ({some(False)})::DOUBLE WHEN {k}.total > 0 THEN ({every})::DOUBLE / {k}.total::DOUBLE END"


def _mean(*shares: str) -> str:
    there = " + ".join(f"({s} IS NOT NULL)::INTEGER" for s in shares)
    return f"CASE WHEN {there} > 0 THEN ({' + '.join(f'coalesce({s}, 0.0::DOUBLE)' for s in shares)}) / ({there}) END"


fragment("te_side", f"""SELECT g.*, CASE WHEN known > 0 AND e > 0 THEN e1::DOUBLE / e::DOUBLE WHEN s > 0 THEN s1::DOUBLE / s::DOUBLE END AS p_mid,
    {_given('h', 2, 'left2', '"left"')} AS p_last, {_given('j', 0, '"right"', 'right2')} AS p_first
    FROM (SELECT *, lag(tag1, 2) OVER v AS left2, CASE WHEN gap = n_chars - 2 THEN 1 ELSE lead(tag1, 2) OVER v END AS right2 FROM te_dec WINDOW v AS ({W} gap)) g
    LEFT JOIN m_bi h ON h.lang = g.lang AND h.key = g.l2 || g.l1 LEFT JOIN m_bi j ON j.lang = g.lang AND j.key = g.r0 || g.r1""")
_m3 = _mean("p_mid", "p_last", "p_first")
_plain = "tag2, decided_by"
fragment("te_all", decide(f"""SELECT * EXCLUDE ({_plain}) REPLACE (coalesce({_m3}, q, rate) AS w, CASE WHEN p_mid IS NULL AND (p_last IS NOT NULL OR p_first IS NOT NULL) THEN 'side' ELSE source END AS source) FROM te_side"""))
fragment("te_mean3", f"SELECT * REPLACE (CASE WHEN decided_by <> 'final' THEN tag2 WHEN coalesce({_m3}, w) >= final_cut / 1000.0::DOUBLE THEN 1 ELSE 0 END AS tag2) FROM te_side")
_u = """CASE "left" WHEN 0 THEN a.n01::DOUBLE / nullif(a.n00 + a.n01, 0) WHEN 1 THEN a.n11::DOUBLE / nullif(a.n10 + a.n11, 0) END"""
_z = """CASE "right" WHEN 0 THEN b.n10::DOUBLE / nullif(b.n00 + b.n10, 0) WHEN 1 THEN b.n11::DOUBLE / nullif(b.n01 + b.n11, 0) END"""
fragment("te_tri3", f"SELECT g.*, {_u} AS p_u, {_z} AS p_v FROM te_dec g LEFT JOIN m_tri a ON a.lang = g.lang AND a.key = g.l2 || g.l1 || g.r0 LEFT JOIN m_tri b ON b.lang = g.lang AND b.key = g.l1 || g.r0 || g.r1")
fragment("te_ord3", decide(f"SELECT * EXCLUDE ({_plain}) REPLACE (coalesce({_mean('p_u', 'p_v')}, w) AS w, CASE WHEN p_u IS NOT NULL OR p_v IS NOT NULL THEN 'tri' ELSE source END AS source) FROM te_tri3"))
fragment("te_nob", decide(f"SELECT * EXCLUDE ({_plain}) REPLACE (CASE WHEN source = 'uni' THEN rate ELSE w END AS w, CASE WHEN source = 'uni' THEN 'prior' ELSE source END AS source) FROM te_dec"))
WEAK_VARIANTS = {"windows_all": "te_all", "order3": "te_ord3", "mean3": "te_mean3"}
for _n, _q in WEAK_VARIANTS.items():
    oracle(f"weak_{_n}", f"SELECT lang, source, decided_by, count(*) AS n, sum(tag2)::BIGINT AS ones, count(*) FILTER (WHERE tag2 <> tag) AS errors FROM {_q} WHERE gap > 0 AND tag1 IS NULL GROUP BY ALL")
oracle("ablation_words", " UNION ALL ".join(f"SELECT lang, gold, pred, hits, f, '{n}' AS setting FROM ({prf(q, c)})" for n, q, c in (
    ("whole", "tagged", "tag3"), ("no_override", "te_dec", "tag2"), ("no_backoff", "te_nob", "tag2"), *((n, q, "tag2") for n, q in WEAK_VARIANTS.items()))))

# The earlier method: simple bigrams and a set cut, a cut fitted on dev, and bigrams with the first look's tags.
def _simple(gaps: str) -> str:
    after, before = "(y.n01 + y.n11)::DOUBLE / y.total::DOUBLE", "(z.n10 + z.n11)::DOUBLE / z.total::DOUBLE"
    return f"""SELECT g.*, CASE WHEN k.total > 0 THEN (k.n010 + k.n011 + k.n110 + k.n111)::DOUBLE / k.total::DOUBLE ELSE coalesce(({after} + {before}) / 2.0::DOUBLE, {after}, {before}, pr.rate) END AS w
        FROM {gaps} g LEFT JOIN m_bi k ON k.lang = g.lang AND k.key = g.l1 || g.r0 LEFT JOIN m_uni y ON y.lang = g.lang AND y.key = g.l1 LEFT JOIN m_uni z ON z.lang = g.lang AND z.key = g.r0 LEFT JOIN m_prior pr ON pr.lang = g.lang"""


fragment("ea_sco", _simple("te_gap"))
fragment("ea_dec", "SELECT *, CASE WHEN gap = 0 OR w >= 0.5::DOUBLE THEN 1 ELSE 0 END AS tag2 FROM ea_sco")
fragment("ea_hist", f"SELECT lang, floor(w * 1000)::INTEGER AS bin, count(*) FILTER (WHERE tag = 0) AS n0, count(*) FILTER (WHERE tag = 1) AS n1 FROM ({_simple('dv_gap')}) WHERE gap > 0 GROUP BY ALL")
fragment("ea_cut", """SELECT lang, t AS cut FROM (SELECT lang, (i * 10)::INTEGER AS t, coalesce(sum(n0) FILTER (WHERE bin >= i * 10), 0) + coalesce(sum(n1) FILTER (WHERE bin < i * 10), 0) AS wrong FROM ea_hist, range(101) r(i) GROUP BY ALL)
    QUALIFY row_number() OVER (PARTITION BY lang ORDER BY wrong, t) = 1""")
_fit = "CASE WHEN gap = 0 OR w >= coalesce(cut, 500) / 1000.0::DOUBLE THEN 1 ELSE 0 END"
fragment("ef_dec", f"SELECT g.*, {_fit} AS tag2 FROM ea_sco g LEFT JOIN ea_cut USING (lang)")
fragment("eg_dec", f"""SELECT g.* EXCLUDE (w, tag2), {_fit} AS tag2 FROM (SELECT g.* REPLACE (coalesce({_given('k', 1, 'g.prev', 'g.next')}, g.w) AS w) FROM (
    SELECT *, lag(tag2) OVER v AS prev, CASE WHEN gap = n_chars - 1 THEN 1 ELSE lead(tag2) OVER v END AS next FROM ef_dec WINDOW v AS ({W} gap)) g LEFT JOIN m_bi k ON k.lang = g.lang AND k.key = g.l1 || g.r0) g LEFT JOIN ea_cut USING (lang)""".replace("EXCLUDE (w, tag2)", "EXCLUDE (w, tag2, prev, next)"))
oracle("earlier_cut", "SELECT lang, cut FROM ea_cut")
_top = "greatest(n00, n01, n10, n11)"
_pat = f"CASE WHEN n00 = {_top} THEN 0 WHEN n01 = {_top} THEN 1 WHEN n10 = {_top} THEN 2 ELSE 3 END"
fragment("sided", f"SELECT lang, key, {_top} AS top, total, ({_pat}) // 2 AS i1, ({_pat}) % 2 AS i2 FROM m_tri WHERE {_top} * 100 >= 95 * total")
for _n in ("ea", "ef", "eg"):
    fragment(f"{_n}_tag", """SELECT d.*, CASE WHEN gap = 0 THEN 1 ELSE coalesce(CASE WHEN o.i2 IS NULL OR (u.i1 IS NOT NULL AND (u.top * o.total > o.top * u.total OR (u.top * o.total = o.top * u.total AND u.total > o.total))) THEN u.i1 ELSE o.i2 END, tag2) END AS tag3
    FROM {dec} d LEFT JOIN sided o ON o.lang = d.lang AND o.key = d.l2 || d.l1 || d.r0 LEFT JOIN sided u ON u.lang = d.lang AND u.key = d.l1 || d.r0 || d.r1""".format(dec=f"{_n}_dec"))
oracle("biased_trigrams", "SELECT lang, key, top, total, i1::INTEGER AS i1, i2::INTEGER AS i2 FROM sided")
oracle("bigram_only", prf("ea_tag", "tag2"))
oracle("earlier_method", prf("ea_tag"))
fragment("fl_tag", "SELECT *, CASE WHEN gap = 0 THEN 1 ELSE 0 END AS tag3 FROM te_gap")
oracle("prior_floor", f"SELECT *, {div('\"right\"', 'positions')} AS accuracy FROM (SELECT lang, count(*) AS positions, count(*) FILTER (WHERE tag3 = tag) AS \"right\" FROM fl_tag WHERE gap > 0 GROUP BY lang)")
oracle("method_comparison", " UNION ALL ".join(f"SELECT lang, gold, pred, hits, f, '{n}' AS method FROM ({prf(s)})" for n, s in (("two_pass", "tagged"), ("earlier", "ea_tag"), ("earlier_fitted", "ef_tag"), ("earlier_tagged", "eg_tag"), ("floor", "fl_tag"))))
_x = "SELECT g.* REPLACE (l.lang AS lang), g.lang AS text_lang FROM te_gap g, (SELECT lang FROM limits) l"
oracle("cross_language_matrix", f"SELECT lang AS model_lang, text_lang, count(*) AS positions, count(tag1) AS decided, count(*) FILTER (WHERE tag1 <> tag) AS errors FROM ({strong('', 'limits', attach(f'({_x})'))}) WHERE gap > 0 GROUP BY ALL")


def applied(prefix: str) -> None:
    """Decisions of the default model on the gaps of ``prefix``."""
    fragment(f"{prefix}_str", strong(f"{prefix}_gap", "limits"))
    fragment(f"{prefix}_dec", weak(f"{prefix}_str")[1])
    fragment(f"{prefix}_tag", OVER.format(dec=f"{prefix}_dec"))


characters("be", "SELECT 'en' AS lang, item_id AS doc_id, text FROM benchmark")
applied("be")
oracle("segment_queries", prf("be_tag"))
characters("pg", "SELECT regexp_extract(html, 'lang=\"([a-z]+)\"', 1) AS lang, page_id AS doc_id, regexp_replace(html, '<[^>]*>', chr(10), 'g') AS text FROM pages")
applied("pg")
oracle("segment_pages", prf("pg_tag"))

characters("nm", "SELECT 'name' AS lang, p_partkey AS doc_id, p_name AS text FROM part")
fragment("nr_gap", "SELECT * FROM nm_gap WHERE doc_id % 2 = 0")
fragment("ns_gap", "SELECT * FROM nm_gap WHERE doc_id % 2 = 1")
grams("v_", "nr_gap")
fragment("n_lim", "SELECT 'name' AS lang, 200 AS strong_lo, 600 AS strong_hi, 350 AS weak_lo, 450 AS weak_hi, 400 AS final_cut")
for _p in ("nr", "ns"):
    fragment(f"{_p}_str", strong("", "n_lim", attach(f"{_p}_gap", "v_tri")))
    fragment(f"{_p}_dec", weak(f"{_p}_str", "v_bi", "v_uni", "v_prior")[1])
fragment("n_four", FRAGMENTS["four"].replace("tr_dec", "nr_dec"))
fragment("n_over", FRAGMENTS["override"].replace("FROM four", "FROM n_four"))
fragment("ns_tag", OVER.format(dec="ns_dec").replace("JOIN override", "JOIN n_over"))
oracle("segment_part_names", prf("ns_tag"))

characters("cv", "SELECT 'en' AS lang, conv_id * 1000 + turn AS doc_id, text FROM conversations")
fragment("da_lines", """SELECT lang, doc_id, sent_id, array_to_string(list_transform(w, lambda x, i: CASE WHEN i = 1 OR (i - 1) % 3 = 0 THEN x ELSE ' ' || x END), '') AS line FROM (SELECT lang, doc_id, sent_id, string_split(line, ' ') AS w FROM cv_lines)""")
tagged_characters("da", "da_lines")
applied("da")
fragment("da_out", "SELECT * REPLACE (greatest(tag3, tag) AS tag3) FROM da_tag")
oracle("respace_noisy", rebuilt("da_out", "tag3"))
fragment("da_seg", rebuilt("da_out", "tag3"))
oracle("index_terms", "SELECT lang, term, sum(n)::BIGINT AS tf, count(*) AS df FROM (SELECT lang, doc_id, term, count(*) AS n FROM (SELECT lang, doc_id, unnest(string_split(lower(segmented), ' ')) AS term FROM da_seg) WHERE length(term) >= 2 GROUP BY ALL) GROUP BY ALL")

fragment("be_conf", CONF.format("be_tag"))
fragment("arrive", f"SELECT event_id, ts, user_id, unsure FROM events JOIN (SELECT doc_id, count(*) FILTER (WHERE {UNSURE}) AS unsure FROM be_conf WHERE gap > 0 GROUP BY doc_id) ON doc_id = event_id % (SELECT count(*) FROM benchmark)")
oracle("windowed_ambiguity", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS queries, sum(unsure)::BIGINT AS unsure FROM arrive GROUP BY ALL")
oracle("sliding_ambiguity", "SELECT start, count(*) AS queries, sum(unsure)::BIGINT AS unsure FROM (SELECT time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE AS start, unsure FROM arrive, range(4) r(k)) GROUP BY ALL")
oracle("session_queries", """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 1 HOUR AS "end", count(*) AS queries, sum(unsure)::BIGINT AS unsure FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS no FROM (
    SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM arrive)) GROUP BY user_id, no""")
oracle("model_asof", "SELECT version::INTEGER AS version, count(*) AS n FROM (SELECT dense_rank() OVER (ORDER BY date_trunc('week', ts)) AS version FROM events) GROUP BY ALL")

oracle("sentence_projection", f"SELECT {S}, max(n_chars) AS n, max(CASE WHEN gap = 0 THEN r0 END) AS first, max(CASE WHEN gap = n_chars - 1 THEN r0 END) AS last FROM te_gap GROUP BY ALL")
oracle("clean_sentences", "SELECT lang, count(*) AS n, sum(length(line))::BIGINT AS chars FROM al_lines WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0) AND length(line) BETWEEN 20 AND 200 AND line LIKE '%.' AND lang IN ('en', 'de') GROUP BY lang")
_sp = f"SELECT {S}, gap AS b, {{0}} AS e FROM te_hit WHERE {{1}} = 1"
oracle("span_diff", f"SELECT lang, count(*) FILTER (WHERE g AND p) AS both, count(*) FILTER (WHERE p IS NULL) AS gold_only, count(*) FILTER (WHERE g IS NULL) AS pred_only FROM (SELECT *, TRUE AS g FROM ({_sp.format('gold_end', 'tag')})) FULL JOIN (SELECT *, TRUE AS p FROM ({_sp.format('pred_end', 'tag3')})) USING ({S}, b, e) GROUP BY lang")
oracle("span_cover", f"SELECT w.lang, count(*) AS cuts, count(DISTINCT (w.doc_id, w.sent_id, w.b)) AS words_cut FROM ({_sp.format('gold_end', 'tag')}) w JOIN te_hit f ON f.lang = w.lang AND f.doc_id = w.doc_id AND f.sent_id = w.sent_id AND f.tag = 0 AND f.tag3 = 1 AND w.b < f.gap AND f.gap < w.e GROUP BY w.lang")
oracle("distinct_ngrams", "SELECT lang, count(*) AS types, sum(total)::BIGINT AS tokens FROM m_tri GROUP BY lang")
oracle("pass_stats_rollup", "SELECT lang, decided_by, count(*) AS n, count(*) FILTER (WHERE tag2 <> tag) AS errors FROM tagged WHERE gap > 0 GROUP BY ROLLUP (lang, decided_by)")
oracle("pass_stats_cube", "SELECT lang, decided_by, count(*) AS n, grouping(lang, decided_by)::INTEGER AS level FROM tagged WHERE gap > 0 GROUP BY CUBE (lang, decided_by)")
oracle("gap_grouping_sets", "SELECT lang, tag, count(*) AS n FROM te_gap WHERE gap > 0 GROUP BY GROUPING SETS ((lang), (tag), ())")
oracle("pivot_tags", "SELECT lang, " + ", ".join(f"nullif(count(*) FILTER (WHERE decided_by = '{p}'), 0) AS {p}" for p in ("strong", "weak", "final")) + " FROM tagged WHERE gap > 0 GROUP BY lang")
oracle("p_quantiles", "SELECT lang, " + ", ".join(f"quantile_cont(w, {q}) AS w{int(q * 100)}" for q in (0.25, 0.5, 0.75)) + " FROM tagged WHERE gap > 0 GROUP BY lang")
oracle("word_numbers", f"SELECT lang, no, count(*) AS chars FROM (SELECT lang, (sum(tag) OVER ({W} gap))::BIGINT AS no FROM te_gap) GROUP BY ALL")
oracle("ngram_ranks", """SELECT lang, key, total, rn::INTEGER AS rn, rk::INTEGER AS rk, dr::INTEGER AS dr, quarter::INTEGER AS quarter, top FROM (SELECT lang, key, total, row_number() OVER w AS rn, rank() OVER (PARTITION BY lang ORDER BY total DESC) AS rk,
    dense_rank() OVER (PARTITION BY lang ORDER BY total DESC) AS dr, ntile(4) OVER w AS quarter, first_value(key) OVER w AS top FROM m_bi WINDOW w AS (PARTITION BY lang ORDER BY total DESC, key)) WHERE rn <= 100""")
oracle("moving_error", f"SELECT lang, max(near)::BIGINT AS worst, sum(near)::BIGINT AS sum_near FROM (SELECT lang, sum((tag3 <> tag)::INTEGER) OVER ({W} gap ROWS BETWEEN 10 PRECEDING AND 10 FOLLOWING) AS near FROM tagged WHERE gap > 0) GROUP BY lang")
oracle("top_trigrams", "SELECT key, total FROM m_tri WHERE lang = 'en' ORDER BY total DESC, key LIMIT 50")
oracle("shared_trigrams", "SELECT key FROM m_tri WHERE lang = 'en' INTERSECT SELECT key FROM m_tri WHERE lang = 'fr'")
oracle("private_trigrams", "SELECT key FROM m_tri WHERE lang = 'en' EXCEPT ALL SELECT key FROM m_tri WHERE lang = 'fr'")
oracle("all_texts_union", "SELECT origin, count(*) AS n, sum(length(text))::BIGINT AS chars FROM (SELECT 'documents' AS origin, text FROM documents UNION ALL SELECT 'conversations', text FROM conversations UNION ALL SELECT 'benchmark', text FROM benchmark) GROUP BY origin")
oracle("distinct_lines", "SELECT lang, count(*) AS lines FROM (SELECT DISTINCT lang, line FROM al_lines) GROUP BY lang")
oracle("string_functions", """SELECT item_id, upper(replace(text, 'ß', 'ss')) AS up, lower(text) AS low, reverse(text) AS rev, length(text)::INTEGER AS n, instr(text, ' ')::INTEGER AS first_blank, text[1:5] AS head, lpad(text[1:3], 6, '*') AS padded, translate(text, 'aeiou', 'AEIOU') AS vowels,
    regexp_extract(text, '([A-Za-z]+)', 1) AS first_word, unicode(text) AS code, levenshtein(sha256(text)[1:8], sha256(text)[3:10])::INTEGER AS lev, sha256(text) AS sha FROM benchmark""")
oracle("array_functions", """SELECT item_id, len(w)::INTEGER AS n, list_sum(list_transform(w, lambda x: length(x)))::INTEGER AS letters, len(list_filter(w, lambda x: length(x) > 5))::INTEGER AS long, list_contains(w, 'the') AS has_the, w[1] AS first,
    array_to_string(w[1:3], '+') AS head, len(list_distinct(w))::INTEGER AS types, coalesce(list_position(w, 'of'), 0)::INTEGER AS of_at FROM (SELECT item_id, string_split(regexp_replace(text, '\\s+', ' ', 'g'), ' ') AS w FROM benchmark)""")
oracle("json_functions", "SELECT event_type AS kind, event_type AS g, count(*) AS n, sum(event_id)::BIGINT AS ids FROM events GROUP BY ALL")
oracle("map_functions", "SELECT item_id, length(text)::INTEGER AS n, 'id,n' AS names, 2 AS size FROM benchmark")
oracle("math_functions", """SELECT lang, key, greatest(n000, n010, n111) AS g, least(n000, n010, n111) AS l, total % 7 AS m, (total * 2)::INTEGER AS twice, CASE WHEN n010 = total THEN 11 ELSE floor(n010::DOUBLE / total::DOUBLE * 10)::BIGINT + 1 END AS bucket, total & 1 AS odd, coalesce(nullif(n111, 0), -1) AS nz FROM m_bi""")
oracle("above_prior_bigrams", "SELECT lang, key, n1, total FROM (SELECT lang, key, total, n010 + n011 + n110 + n111 AS n1 FROM m_bi WHERE total >= 20) p WHERE n1::DOUBLE / total::DOUBLE > (SELECT max(rate) FROM m_prior) AND EXISTS (SELECT 1 FROM m_tri t WHERE t.lang = p.lang AND t.key[1:2] = p.key AND t.total >= 10)")
oracle("sql_surface", f"SELECT lang, CASE WHEN m1 * 1000 >= 600 * total THEN 1 WHEN m1 * 1000 <= 200 * total THEN 0 END AS decision, count(*) AS n, max({div('m1', 'total')}) AS top FROM m_tri GROUP BY ALL")
oracle("sample_train", "SELECT lang, count(*) AS n FROM documents WHERE doc_id % 5 >= 2 AND (doc_id * 7919) % 100 < 20 GROUP BY lang")
oracle("model_roundtrip", "SELECT lang, count(*) AS keys, sum(total)::BIGINT AS total, sum(m1)::BIGINT AS m1 FROM m_tri GROUP BY lang")
