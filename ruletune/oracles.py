"""DuckDB SQL for the catalogue's queries, written on its own: brute force where the library filters, plain definitions where it is fast.

Pieces are common table expressions that are put together by name.
"""

from __future__ import annotations

from .operators.baselines import all_exact, expert_rules
from .plans.rules import BoundTest, OpenTest, RuleSet, parse_rules, score_name
from .queries import DOCS_BOUND, PARTS_BOUND, PEOPLE_BOUND, RULES
from .sources import running
from .sources.dirty import SYLLABLES

# --- scores ------------------------------------------------------------------------------------------------------


def tok(x: str) -> str:
    return rf"list_distinct(list_filter(regexp_split_to_array({x}, '\s+'), lambda t: t <> ''))"


def grams(x: str) -> str:
    return f"(CASE WHEN length({x}) >= 2 THEN list_distinct(list_transform(range(1, length({x})), lambda i: substr({x}, i, 2))) WHEN {x} IS NOT NULL THEN list_filter([{x}], lambda t: t <> '') END)"


def edit(a: str, b: str) -> str:
    return f"(CASE WHEN {a} IS NULL OR {b} IS NULL THEN NULL WHEN greatest(length({a}), length({b})) = 0 THEN 1.0::DOUBLE ELSE 1.0::DOUBLE - levenshtein({a}, {b})::DOUBLE / greatest(length({a}), length({b}))::DOUBLE END)"


def _sets(a: str, b: str, value: str, lone: str | None = None) -> str:
    both, n, m = f"len(list_intersect({a}, {b}))::DOUBLE", f"len({a})::DOUBLE", f"len({b})::DOUBLE"
    extra = f"WHEN len({a}) = 0 OR len({b}) = 0 THEN {lone}" if lone else ""
    return f"(CASE WHEN {a} IS NULL OR {b} IS NULL THEN NULL WHEN len({a}) + len({b}) = 0 THEN 1.0::DOUBLE {extra} ELSE {value.format(both=both, n=n, m=m)} END)"


def jaccard(a: str, b: str) -> str:
    return _sets(a, b, "{both} / ({n} + {m} - {both})")


def cosine(a: str, b: str) -> str:
    return _sets(a, b, "least(1.0::DOUBLE, {both} / sqrt({n} * {m}))", "0.0::DOUBLE")


def dice(a: str, b: str) -> str:
    return _sets(a, b, "2.0::DOUBLE * {both} / ({n} + {m})")


def overlap(a: str, b: str) -> str:
    return _sets(a, b, "{both} / least({n}, {m})", "0.0::DOUBLE")


def number(a: str, b: str) -> str:
    wide = f"greatest(abs({a}::DOUBLE), abs({b}::DOUBLE))"
    return f"(CASE WHEN {a} IS NULL OR {b} IS NULL THEN NULL WHEN {wide} = 0 THEN 1.0::DOUBLE ELSE greatest(0.0::DOUBLE, 1.0::DOUBLE - abs({a}::DOUBLE - {b}::DOUBLE) / {wide}) END)"


#: Function key -> (form of an attribute, score of two forms).
FNS = {
    "eq": (lambda x: x, lambda a, b: f"(CASE WHEN {a} = {b} THEN 1.0::DOUBLE WHEN {a} <> {b} THEN 0.0::DOUBLE END)"), "edit": (lambda x: x, edit), "jac_tok": (tok, jaccard), "gram2": (grams, jaccard), "cos_tok": (tok, cosine),
    "dice_gram": (grams, dice), "num_rel": (lambda x: x, number),
}


def _form(attr: str, fn: str) -> str:
    return f"{attr}__{ {tok: 'tok', grams: 'gram'}.get(FNS[fn][0], 'raw') }"


def forms(table: str, scores: list[tuple[str, str]]) -> str:
    made = {_form(a, fn): FNS[fn][0](a) for a, fn in scores}
    return "SELECT rid, " + ", ".join(f"{v} AS {k}" for k, v in made.items()) + f" FROM {table}"


def score(attr: str, fn: str, a: str = "a", b: str = "b") -> str:
    return FNS[fn][1](f"{a}.{_form(attr, fn)}", f"{b}.{_form(attr, fn)}")


# --- relations ---------------------------------------------------------------------------------------------------


def draw(tag: str) -> str:
    return f"('0x' || substr(md5(k::VARCHAR || '|' || c::VARCHAR || '|{tag}'), 1, 4))::INT"


def cut(x: str, at: str) -> str:
    return f"(substr({x}, 1, {at}) || substr({x}, {at} + 2))"


def put(x: str, at: str, char: str) -> str:
    return f"(substr({x}, 1, {at}) || '{char}' || substr({x}, {at} + 2))"


_PARTS = f"""
parts_clean AS (
  SELECT k, c, p_name || ' ' || lower(p_type) || ' ' || substr(md5(k::VARCHAR), 1, 3) AS t, substr(md5('m' || k::VARCHAR), 1, 8) AS m, p_brand, p_size
  FROM (SELECT p_partkey AS k, p_name, p_type, p_brand, p_size, unnest([0, 1, 2]) AS c FROM part) WHERE c = 0 OR {draw("keep")} % 100 < 50),
rel AS (
  SELECT (k * 10 + c)::BIGINT AS rid, k::BIGINT AS eid,
    CASE WHEN c > 0 AND {draw("t")} % 100 < 20 THEN substr(t, instr(t, ' ') + 1) || ' ' || substr(t, 1, instr(t, ' ') - 1)
      WHEN c > 0 AND {draw("t")} % 100 < 35 THEN substr(t, 1, length(t) - 4)
      WHEN c > 0 AND {draw("t")} % 100 < 70 THEN {cut("t", f"({draw('tp')} % length(t))")} ELSE t END AS title,
    CASE WHEN c > 0 AND {draw("m")} % 100 < 30 THEN {cut("m", f"({draw('mp')} % 8)")} WHEN c > 0 AND {draw("m")} % 100 < 60 THEN {put("m", f"({draw('mp')} % 8)", "z")} ELSE m END AS model,
    CASE WHEN c > 0 AND {draw("b")} % 100 < 15 THEN NULL ELSE p_brand END AS brand,
    (CASE WHEN c > 0 AND {draw("s")} % 100 < 15 THEN p_size % 50 + 1 ELSE p_size END)::INT AS size
  FROM parts_clean)"""


def _word(i: int, tag: str, of: str) -> str:
    one = lambda j: f"([{', '.join(repr(x) for x in SYLLABLES)}])[('0x' || substr(md5('{tag}' || ({of})::VARCHAR), {j}, 1))::INT + 1]"
    return " || ".join(one(j) for j in range(i, i + 3))


_PEOPLE = f"""
people_clean AS (
  SELECT *, CASE WHEN c > 0 THEN {draw("profile")} % 100 ELSE 0 END AS p, {_word(1, "n", "k")} AS w1, {_word(1, "h", "k // 3")} AS w2, {_word(4, "h", "k // 3")} AS w3
  FROM (SELECT c_custkey AS k, c_nationkey, unnest([0, 1]) AS c FROM customer) JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
  WHERE c = 0 OR {draw("keep")} % 100 < 30),
people_full AS (
  SELECT *, w1 || ' ' || w2 AS n0, substr(md5('t' || k::VARCHAR), 1, 8) AS t0, w1 || '@' || substr(md5('e' || k::VARCHAR), 1, 4) AS e0,
    lower(w3 || ' street ' || (k // 3 % 97)::VARCHAR || ' ' || r_name) AS a0 FROM people_clean),
rel AS (
  SELECT (k * 10 + c)::BIGINT AS rid, k::BIGINT AS eid,
    CASE WHEN p BETWEEN 25 AND 49 THEN substr(w1, 1, 2) || ' ' || w2 WHEN p >= 75 THEN {put("(w2 || ' ' || w1)", f"({draw('np')} % length(n0))", "x")} ELSE n0 END AS name,
    CASE WHEN p BETWEEN 50 AND 74 THEN NULL WHEN p >= 75 THEN {cut("t0", f"({draw('tp')} % length(t0))")} ELSE t0 END AS tel,
    CASE WHEN p BETWEEN 50 AND 74 THEN NULL WHEN p >= 75 THEN {cut("e0", f"({draw('ep')} % length(e0))")} ELSE e0 END AS email,
    CASE WHEN p BETWEEN 25 AND 49 THEN w3 || ' st ' || (k // 3 % 97)::VARCHAR WHEN p >= 75 THEN {put("a0", f"({draw('ap')} % length(a0))", "x")} ELSE a0 END AS addr,
    CASE WHEN k % 2 = 0 THEN 'f' ELSE 'm' END AS gender
  FROM people_full)"""

_DOCS = """
rel AS (
  SELECT doc_id AS rid, substr(t, 1, 40) AS head, right(t, 40) AS tail, n_chars::BIGINT AS n_chars, lang
  FROM (SELECT doc_id, regexp_replace(text, '[^ -~]', '', 'g') AS t, n_chars, lang FROM documents))"""

RELATIONS = {"parts": _PARTS, "people": _PEOPLE, "docs": _DOCS}

# --- example pairs -----------------------------------------------------------------------------------------------


def neighbours(name: str, block: list[str], k: int, seed: str, buckets: int) -> str:
    """Two expressions: rows with their leads, and the distinct pairs."""
    keys = ", ".join(f"{b} AS b{i}" for i, b in enumerate(block))
    over = f"(PARTITION BY {', '.join(f'b{i}' for i in range(len(block)))}, bucket ORDER BY d, k)"
    leads = ", ".join(f"lead(k, {i}) OVER {over}" for i in range(1, k + 1))
    return f"""
{name}_rows AS (SELECT rid AS k, {keys}, md5(rid::VARCHAR || '|{seed}') AS d, ('0x' || substr(md5(rid::VARCHAR || '|{seed}'), 1, 4))::INT % {buckets} AS bucket FROM rel),
{name} AS (SELECT DISTINCT least(k, o) AS lid, greatest(k, o) AS rid FROM (SELECT k, unnest([{leads}]) AS o FROM {name}_rows) WHERE o IS NOT NULL AND o <> k)"""


_EID = "pos AS (SELECT a.rid AS lid, b.rid AS rid FROM rel a JOIN rel b ON a.eid = b.eid AND a.rid < b.rid)"
_COPIES = r"""
dw AS (SELECT doc_id AS rid, list_filter(regexp_split_to_array(lower(text), '\s+'), lambda t: t <> '') AS w FROM documents WHERE text IS NOT NULL),
sh AS (SELECT rid, unnest(list_distinct(CASE WHEN len(w) < 5 THEN [md5(array_to_string(w, ' '))] ELSE list_transform(list_zip(w, w[2:], w[3:], w[4:], w[5:])[1:len(w) - 4], lambda x: md5(concat_ws(' ', x[1], x[2], x[3], x[4], x[5]))) END)) AS d FROM dw),
shn AS (SELECT rid, count(*) AS n FROM sh GROUP BY rid),
pos AS (
  SELECT x.lid, x.rid FROM (SELECT a.rid AS lid, b.rid AS rid, count(*) AS c FROM sh a JOIN sh b ON a.d = b.d AND a.rid < b.rid GROUP BY 1, 2) x
  JOIN shn p ON p.rid = x.lid JOIN (SELECT rid AS r2, n AS m FROM shn) q ON q.r2 = x.rid WHERE c >= 0.5 * (n + m - c))"""
_NEAR = {
    "parts": [neighbours("na", ["brand", "size"], 4, "bs", 1), neighbours("nb", ["split_part(title, ' ', 1)"], 3, "fw", 16)],
    "people": [neighbours("na", ["split_part(addr, ' ', 1) || ' ' || split_part(addr, ' ', 2)", "gender"], 3, "pl", 4), neighbours("nb", ["substr(name, 1, 2)"], 3, "sy", 8)],
    "docs": [neighbours("na", ["lang"], 3, "la", 16), neighbours("nb", ["lang", "floor(log2(n_chars + 1) * 2)"], 3, "le", 1)],
}
_EX = "ex AS (SELECT lid, rid, true AS label FROM pos UNION ALL SELECT lid, rid, false FROM (SELECT * FROM na UNION SELECT * FROM nb) WHERE (lid, rid) NOT IN (SELECT (lid, rid) FROM pos))"


def pairs(data: str) -> list[str]:
    """Expressions up to `ex` (lid, rid, label)."""
    return [RELATIONS[data], _COPIES if data == "docs" else _EID, *_NEAR[data], _EX]


def scores(data: str, wanted: list[tuple[str, str]] | None = None) -> list[str]:
    """Expressions up to `sc` (lid, rid, label, s__attr__fn...)."""
    wanted = wanted or RULES[data].scores
    columns = ", ".join(f"{score(a, fn)} AS {score_name(a, fn)}" for a, fn in wanted)
    return [*pairs(data), f"fm AS MATERIALIZED ({forms('rel', wanted)})", f"sc AS MATERIALIZED (SELECT lid, ex.rid, label, {columns} FROM ex JOIN fm a ON a.rid = lid JOIN fm b ON b.rid = ex.rid)"]


def long(tests: list[OpenTest]) -> str:
    parts = [f"SELECT lid, rid, label, '{t.tid}' AS tid, '{fn}' AS fn, {i} AS place, {t.lo!r}::DOUBLE AS lo, {t.hi!r}::DOUBLE AS hi, {score_name(t.attr, fn)} AS score FROM sc" for t in tests for i, fn in enumerate(t.fns)]
    return "lg AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")"


_CANDS = [
    "th AS (SELECT DISTINCT tid, fn, score AS theta FROM lg WHERE label AND score BETWEEN lo AND hi UNION SELECT DISTINCT tid, fn, hi FROM lg)",
    """ds AS (SELECT tid, fn, score, count(*) FILTER (label) AS p, count(*) FILTER (NOT label) AS n FROM lg WHERE score IS NOT NULL GROUP BY ALL)""",
    """cv AS MATERIALIZED (
  SELECT th.tid, th.fn, theta, any_value(place) AS place, coalesce(sum(p), 0)::BIGINT AS cov_pos, coalesce(sum(n), 0)::BIGINT AS cov_neg
  FROM th JOIN (SELECT DISTINCT tid, fn, place FROM lg) pl USING (tid, fn) LEFT JOIN ds ON ds.tid = th.tid AND ds.fn = th.fn AND score >= theta GROUP BY th.tid, th.fn, theta)""",
]
_CANDIDATES = """SELECT tid, fn, theta, (row_number() OVER w)::INT AS rk, (cov_pos - coalesce(lag(cov_pos) OVER w, 0))::BIGINT AS n_pos, (cov_neg - coalesce(lag(cov_neg) OVER w, 0))::BIGINT AS n_neg, cov_pos, cov_neg
FROM cv WINDOW w AS (PARTITION BY tid, fn ORDER BY theta DESC)"""
_T = "ta AS MATERIALIZED (SELECT * FROM cv c WHERE NOT EXISTS (SELECT 1 FROM cv d WHERE d.tid = c.tid AND d.fn = c.fn AND d.theta < c.theta AND d.cov_neg = c.cov_neg))"
_F = [
    "du AS MATERIALIZED (SELECT a.tid, a.fn AS f1, b.fn AS f2, a.label, a.score AS s1, b.score AS s2 FROM lg a JOIN lg b ON a.tid = b.tid AND a.lid = b.lid AND a.rid = b.rid AND a.fn <> b.fn GROUP BY ALL)",
    """ag AS (
  SELECT c.tid, c.fn, c.theta FROM ta c JOIN ta d ON c.tid = d.tid AND c.fn <> d.fn
  WHERE NOT (c.cov_pos = d.cov_pos AND c.cov_neg = d.cov_neg AND c.place < d.place)
    AND NOT EXISTS (SELECT 1 FROM du WHERE du.tid = c.tid AND f1 = c.fn AND f2 = d.fn AND (
      (label AND coalesce(s1 >= c.theta, false) AND NOT coalesce(s2 >= d.theta, false)) OR (NOT label AND coalesce(s2 >= d.theta, false) AND NOT coalesce(s1 >= c.theta, false)))))""",
    "kp AS MATERIALIZED (SELECT * FROM ta WHERE (tid, fn, theta) NOT IN (SELECT (tid, fn, theta) FROM ag))",
]


def sql(ctes: list[str], query: str) -> str:
    return "WITH " + ",\n".join(x.strip() for x in ctes) + "\n" + query


# --- the queries -------------------------------------------------------------------------------------------------


def _wx() -> dict[str, str]:
    values = ", ".join(f"({a}, {b}, {str(y).lower()}, {e!r}::DOUBLE, {g!r}::DOUBLE)" for a, b, y, e, g in running.rows())
    small = [f"sc AS (SELECT lid::BIGINT AS lid, rid::BIGINT AS rid, label, s__name__edit, s__name__gram2 FROM (VALUES {values}) AS v(lid, rid, label, s__name__edit, s__name__gram2))", long(running.RULES.open_tests), *_CANDS]
    base = [*scores("people", running.RULES.scores), long(running.RULES.open_tests), *_CANDS]
    lists = """SELECT tid, fn, theta, coalesce(string_agg(p, ',' ORDER BY p) FILTER (label), '') AS pos, coalesce(string_agg(p, ',' ORDER BY p) FILTER (NOT label), '') AS neg
FROM th LEFT JOIN (SELECT lg.tid, lg.fn, max(th.theta) AS theta, label, lid || '-' || rid AS p FROM lg JOIN th ON th.tid = lg.tid AND th.fn = lg.fn AND theta <= score GROUP BY lg.tid, lg.fn, lid, rid, label) x USING (tid, fn, theta) GROUP BY ALL"""
    printed, threshold, function = sql([*small, _T, *_F], "SELECT tid, fn, theta FROM kp"), sql([*base, _T], "SELECT tid, fn, theta FROM ta"), sql([*base, _T, *_F], "SELECT tid, fn, theta FROM kp")
    quality = lambda v: sql(base, f"SELECT tid, fn, theta, cov_pos AS tp, cov_neg AS fp, {v} AS value FROM cv")
    return {
        "wx_scores": sql(base, "SELECT lid, rid, label, tid, fn, score FROM lg"), "wx_candidates": sql(base, _CANDIDATES), "wx_buckets": sql(base, lists),
        "wx_prune_threshold": threshold, "wx_prune_threshold_naive": threshold, "wx_prune_function": printed, "wx_prune_function_naive": function, "wx_kept": printed, "wx_kept_function_first": printed, "wx_skyline": function,
        "wx_quality_linear": quality("cov_pos::DOUBLE - 0.5::DOUBLE * cov_neg::DOUBLE"), "wx_quality_f": quality("2.0::DOUBLE * cov_pos / ((SELECT count(*) FROM sc WHERE label)::DOUBLE + cov_pos + cov_neg)"),
    }


def _sims() -> dict[str, str]:
    parts = """p AS (SELECT p_partkey AS lid, p_name || ' ' || lower(p_type) AS a, p_retailprice AS x FROM part),
n AS (SELECT p.lid, p.a, q.a AS b, p.x, q.x AS y FROM p JOIN p q ON q.lid = p.lid + 1)"""
    docs = f"p AS (SELECT doc_id AS lid, {tok('lower(text)')} AS a FROM documents), n AS (SELECT p.lid, p.a, q.a AS b FROM p JOIN p q ON q.lid = p.lid + 1)"
    gram = f"g AS (SELECT lid, {grams('a')} AS a, {grams('b')} AS b FROM n)"
    date = "n AS (SELECT o_orderkey AS lid, o_orderdate::DATE AS a, (lead(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderkey))::DATE AS b FROM orders)"
    vector = "p AS (SELECT vec_id AS lid, embedding AS a, label AS la FROM embeddings), n AS (SELECT p.lid, p.a, q.a AS b, p.la, q.la AS lb FROM p JOIN p q ON q.lid = p.lid + 1)"
    total = lambda x: f"list_reduce(list_prepend(0.0::DOUBLE, {x}), lambda s, t: s + t)"
    dot = lambda a, b: total(f"list_transform(range(1, len({a}) + 1), lambda i: {a}[i]::DOUBLE * {b}[i]::DOUBLE)")
    vec = f"greatest(0.0::DOUBLE, least(1.0::DOUBLE, (1.0::DOUBLE + {dot('a', 'b')} / (sqrt({dot('a', 'a')}) * sqrt({dot('b', 'b')}))) / 2.0::DOUBLE))"
    return {
        "udtf_gram_rows": f"SELECT gram, count(*) AS n FROM (SELECT unnest({grams('p_name')}) AS gram FROM part) GROUP BY gram",
        "udtf_candidate_rows": sql(scores("people", running.RULES.scores), "SELECT theta, (row_number() OVER (ORDER BY theta DESC))::INT AS rk FROM (SELECT s__name__edit AS theta FROM sc WHERE label AND s__name__edit IS NOT NULL UNION SELECT 1.0::DOUBLE)"),
        "sim_edit_parts": sql([parts], f"SELECT lid, {edit('a', 'b')} AS score FROM n"),
        "sim_within_edit_parts": sql([parts], f"SELECT lid, {edit('a', 'b')} >= 0.6::DOUBLE AS within FROM n"),
        "sim_gram_parts": sql([parts, gram], f"SELECT lid, {jaccard('a', 'b')} AS score FROM g"),
        "sim_dice_parts": sql([parts, gram], f"SELECT lid, {dice('a', 'b')} AS score FROM g"),
        "sim_combined_parts": sql([parts, f"g AS (SELECT lid, a, b, {grams('a')} AS ga, {grams('b')} AS gb FROM n)"], f"SELECT lid, ({edit('a', 'b')} * 2.0::DOUBLE + {jaccard('ga', 'gb')} * 1.0::DOUBLE) / 3.0::DOUBLE AS score FROM g"),
        "sim_num_parts": sql([parts], f"SELECT lid, {number('x', 'y')} AS score FROM n"),
        "sim_sql_functions": sql([parts, f"g AS (SELECT lid, a, b, {tok('a')} AS ta, {tok('b')} AS tb, {grams('a')} AS ga, {grams('b')} AS gb FROM n)"], f"SELECT lid, {edit('a', 'b')} AS edit, {jaccard('ta', 'tb')} AS jac, {dice('ga', 'gb')} AS dice FROM g"),
        "sim_jaccard_docs": sql([docs], f"SELECT lid, {jaccard('a', 'b')} AS score FROM n"),
        "sim_cosine_docs": sql([docs], f"SELECT lid, {cosine('a', 'b')} AS score FROM n"),
        "sim_overlap_docs": sql([docs], f"SELECT lid, {overlap('a', 'b')} AS score FROM n"),
        "sim_contain_bench": f"WITH i AS (SELECT item_id AS rid, {tok('lower(text)')} AS a FROM benchmark), d AS (SELECT doc_id AS lid, {tok('lower(text)')} AS b, doc_id % (SELECT count(*) FROM benchmark) AS rid FROM documents) SELECT lid, rid, CASE WHEN len(a) = 0 THEN 1.0::DOUBLE ELSE len(list_intersect(a, b))::DOUBLE / len(a)::DOUBLE END AS score FROM d JOIN i USING (rid)",
        "sim_date_orders": sql([date], "SELECT lid, greatest(0.0::DOUBLE, 1.0::DOUBLE - abs(date_diff('day', a, b))::DOUBLE / 365.0::DOUBLE) AS score FROM n WHERE b IS NOT NULL"),
        "sim_vec_embeddings": sql([vector], f"SELECT lid, round({vec}, 9) AS score FROM n"),
        "control_vectors": sql([vector], f"SELECT la = lb AS same, count(*) AS n, count(*) FILTER ({vec} >= 0.55) AS near FROM n GROUP BY 1"),
    }


def _examples() -> dict[str, str]:
    blocked = "bl AS (SELECT a.rid AS lid, b.rid AS rid FROM rel a JOIN rel b ON a.brand = b.brand AND a.size = b.size AND a.rid < b.rid)"
    canopy = [*matched(_PARTS, parse_rules("title jac_tok >= 0.6")), "ca AS (SELECT DISTINCT lid, rid FROM mt)"]
    check = "SELECT count(*) AS n, 0::BIGINT AS n_null, count(*) FILTER (lid = rid) AS n_self, count(*) FILTER (lid > rid) AS n_flipped, (SELECT count(*) FROM (SELECT lid, rid FROM ex GROUP BY ALL HAVING count(*) > 1)) AS n_duplicate, (SELECT count(*) FROM (SELECT lid, rid FROM ex GROUP BY ALL HAVING count(DISTINCT label) > 1)) AS n_both, count(*) FILTER (lid NOT IN (SELECT rid FROM rel) OR rid NOT IN (SELECT rid FROM rel)) AS n_unknown FROM ex"
    return {
        "dirty_parts": sql([_PARTS], "SELECT * FROM rel"), "dirty_people": sql([_PEOPLE], "SELECT * FROM rel"), "docs_keys": sql([_DOCS], "SELECT * FROM rel"),
        "pairs_positive": sql([_PARTS, _EID], "SELECT lid, rid FROM pos"),
        "pairs_blocked": sql([_PARTS, _EID, blocked], "SELECT (SELECT count(*) FROM bl) AS n_pairs, (SELECT count(*) FROM pos) AS n_pos, (SELECT count(*) FROM pos JOIN bl USING (lid, rid)) AS n_kept"),
        "pairs_sampled": sql([_PARTS, _EID, blocked], "SELECT lid, rid FROM bl WHERE (lid * 7919 + rid * 104729) % 5 < 2 AND (lid, rid) NOT IN (SELECT (lid, rid) FROM pos)"),
        "pairs_canopy": sql(canopy, "SELECT lid, rid FROM ca"),
        "canopy_recall": sql([*canopy, _EID], "SELECT (SELECT count(*) FROM ca) AS n_pairs, (SELECT count(*) FROM pos) AS n_pos, (SELECT count(*) FROM pos JOIN ca USING (lid, rid)) AS n_kept"),
        "pairs_copied_documents": sql([_COPIES], "SELECT lid, rid FROM pos"),
        **{f"{d}_examples": sql(pairs(d), "SELECT lid, rid, label FROM ex") for d in RULES},
        "examples_check": sql(pairs("parts"), check),
        "folds": sql(pairs("parts"), "SELECT (('0x' || substr(md5(lid::VARCHAR || '|' || rid::VARCHAR), 1, 4))::INT % 5)::INT AS fold, label, count(*) AS n FROM ex GROUP BY ALL"),
    }


def _elimination(data: str) -> dict[str, str]:
    base = [*scores(data), long(RULES[data].open_tests)]
    cands = [*base, *_CANDS]
    threshold, function = sql([*cands, _T], "SELECT tid, fn, theta FROM ta"), sql([*cands, _T, *_F], "SELECT tid, fn, theta FROM kp")
    count = lambda t, n: f"(SELECT tid, fn, count(*) AS {n} FROM {t} GROUP BY ALL)"
    return {
        f"{data}_scores": sql(base, "SELECT lid, rid, label, tid, fn, score FROM lg"),
        f"{data}_candidates": sql(cands, "SELECT tid, fn, theta, (row_number() OVER (PARTITION BY tid, fn ORDER BY theta DESC))::INT AS rk FROM cv"),
        f"{data}_buckets": sql(cands, _CANDIDATES),
        f"{data}_threshold_fast": threshold, f"{data}_threshold_naive": threshold, f"{data}_function_fast": function, f"{data}_function_naive": function,
        f"{data}_prune_report": sql([*cands, _T, *_F], f"SELECT tid, fn, n_candidates, coalesce(n_after_threshold, 0) AS n_after_threshold, coalesce(n_kept, 0) AS n_kept FROM {count('cv', 'n_candidates')} LEFT JOIN {count('ta', 'n_after_threshold')} USING (tid, fn) LEFT JOIN {count('kp', 'n_kept')} USING (tid, fn)"),
    }


def _signature(data: str, rules: RuleSet, kept: str = "kp") -> list[str]:
    """Expressions up to `sg` (l__tid__fn..., x__j..., n_pos, n_neg)."""
    levels = [f"(SELECT count(*) FROM {kept} WHERE tid = '{t.tid}' AND fn = '{fn}' AND theta <= {score_name(t.attr, fn)})::INT AS l__{t.tid}__{fn}" for t in rules.open_tests for fn in t.fns]
    exact = [f"coalesce({score_name(b.attr, b.fn)} >= {b.theta!r}::DOUBLE, false) AS x__{j}" for j, b in enumerate(rules.bound_tests)]
    return [f"lv AS (SELECT {', '.join([*levels, *exact])}, label FROM sc)", "sg AS MATERIALIZED (SELECT * EXCLUDE (label), count(*) FILTER (label) AS n_pos, count(*) FILTER (NOT label) AS n_neg FROM lv GROUP BY ALL)"]


def _search() -> dict[str, str]:
    def stages(data: str, rules: RuleSet | None = None) -> list[str]:
        return [*scores(data), long((rules or RULES[data]).open_tests), *_CANDS, _T, *_F]

    def product(data: str, rules: RuleSet, kept: str) -> str:
        """The best F-measure over all assignments, and their number."""
        tests = rules.open_tests
        options = [f"o{i} AS (SELECT fn AS f{i}, theta AS t{i}, row_number() OVER (PARTITION BY fn ORDER BY theta) AS v{i} FROM {kept} WHERE tid = '{t.tid}')" for i, t in enumerate(tests)]
        place = {t.tid: i for i, t in enumerate(tests)}
        number = {b: j for j, b in enumerate(rules.bound_tests)}

        def holds(t) -> str:
            if isinstance(t, BoundTest):
                return f"x__{number[t]}"
            i = place[t.tid]
            return "(CASE f{0} {1} END >= v{0})".format(i, " ".join(f"WHEN '{fn}' THEN l__{t.tid}__{fn}" for fn in t.fns))

        won = " OR ".join("(" + " AND ".join(map(holds, r.tests)) + ")" for r in rules.rules)
        keys = ", ".join(f"f{i}, t{i}" for i in range(len(tests)))
        counted = f"cc AS (SELECT {keys}, coalesce(sum(n_pos) FILTER ({won}), 0) AS tp, coalesce(sum(n_neg) FILTER ({won}), 0) AS fp FROM {', '.join(f'o{i}' for i in range(len(tests)))}, sg GROUP BY {keys})"
        value = "SELECT max(2.0::DOUBLE * tp::DOUBLE / ((SELECT sum(n_pos) FROM sg)::DOUBLE + tp::DOUBLE + fp::DOUBLE)) AS value{} FROM cc"
        return sql([*stages(data, rules), *_signature(data, rules, kept), *options, counted], value)

    two = RuleSet(RULES["people"].rules[:2])
    return {
        "parts_signature": sql([*stages("parts"), *_signature("parts", RULES["parts"])], "SELECT * FROM sg"),
        "parts_level_histogram": sql(stages("parts"), "SELECT tid, fn, theta, cov_pos AS tp, cov_neg AS fp FROM kp"),
        "search_exhaustive": product("people", RULES["people"], "kp").format(", count(*) AS combinations"),
        "search_exhaustive_unpruned": product("people", two, "cv").format(", count(*) AS combinations"),
        "search_exhaustive_pruned": product("people", two, "cv").format(""),
    }


def predicate(rules: RuleSet) -> str:
    return " OR ".join("(" + " AND ".join(f"coalesce({score_name(t.attr, t.fn)} >= {t.theta!r}::DOUBLE, false)" for t in r.tests) + ")" for r in rules.rules)


_MEASURES = "tp, fp, n_pos, n_neg, coalesce(tp::DOUBLE / nullif(tp + fp, 0)::DOUBLE, 0) AS precision, coalesce(tp::DOUBLE / nullif(n_pos, 0)::DOUBLE, 0) AS recall, coalesce(2.0::DOUBLE * tp / nullif(tp + fp + n_pos, 0)::DOUBLE, 0) AS f"


def _counts(won: str) -> str:
    return f"count(*) FILTER (({won}) AND label) AS tp, count(*) FILTER (({won}) AND NOT label) AS fp, count(*) FILTER (label) AS n_pos, count(*) FILTER (NOT label) AS n_neg"


def _experiments() -> dict[str, str]:
    def fixed(rules_of) -> str:
        parts = []
        for data, rules in RULES.items():
            bound = rules_of(rules)
            inner = sql(scores(data, list(dict.fromkeys(bound.scores))), f"SELECT {_counts(predicate(bound))} FROM sc")
            parts.append(f"SELECT '{data}' AS dataset, {_MEASURES} FROM ({inner})")
        return " UNION ALL ".join(parts)

    bound = all_exact(RULES["parts"])
    fold = lambda k: f"SELECT {k}::INT AS k, fold, {_MEASURES} FROM (SELECT (('0x' || substr(md5(lid::VARCHAR || '|' || rid::VARCHAR), 1, 4))::INT % {k})::INT AS fold, {_counts(predicate(bound))} FROM sc GROUP BY 1)"
    return {
        "base_all_exact": fixed(all_exact),
        **{f"base_expert_{i}": fixed(lambda r, i=i: expert_rules(r, i)) for i in (1, 2, 3)},
        "cv_all_exact": sql(scores("parts", bound.scores), f"{fold(2)} UNION ALL {fold(5)}"),
    }


def matched(relation: str, rules: RuleSet, condition: str = "a.rid < b.rid", missing: bool = False) -> list[str]:
    """Expressions up to `mt` (lid, rid, rule): every pair that each rule's scores admit, by brute force within exact keys."""
    made = [relation, f"fm AS MATERIALIZED ({forms('rel', rules.scores)})"]
    parts = []
    for i, rule in enumerate(rules.rules):
        held = [f"a.{t.attr}__raw = b.{t.attr}__raw" if t.fn == "eq" else f"{score(t.attr, t.fn)} >= {t.theta!r}::DOUBLE" for t in rule.tests]
        if missing:
            held = [f"coalesce({h}, true)" for h in held]
        parts.append(f"SELECT a.rid AS lid, b.rid AS rid, {i} AS rule FROM fm a JOIN fm b ON {condition} AND " + " AND ".join(held))
    return [*made, "mt AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")"]


_GROUPED = "SELECT lid, rid, string_agg(rule::VARCHAR, ',' ORDER BY rule) AS rules FROM mt GROUP BY lid, rid"


def _matching() -> dict[str, str]:
    one = lambda text: parse_rules(text)
    parts = lambda text: sql(matched(_PARTS, one(text)), _GROUPED)
    band = one("price num_rel >= 0.999 & brand = & kind =")
    part = "rel AS (SELECT p_partkey AS rid, p_retailprice AS price, p_brand AS brand, p_type AS kind FROM part)"
    page = r"rel AS (SELECT page_id AS rid, nullif(regexp_extract(url, '^[a-z]+://([^/]+)', 1), '') AS host, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages)"
    turn = "rel AS (SELECT min(conv_id * 1000 + turn) AS rid, role, text FROM conversations GROUP BY role, text)"
    order = "rel AS (SELECT o_orderkey AS rid, o_custkey AS cust, o_orderpriority AS priority, o_orderdate::DATE AS day, o_totalprice AS price FROM orders JOIN customer ON o_custkey = c_custkey)"
    orders = f"SELECT a.rid AS lid, b.rid AS rid, '0' AS rules FROM rel a JOIN rel b ON a.rid < b.rid AND a.cust = b.cust AND a.priority = b.priority WHERE greatest(0.0::DOUBLE, 1.0::DOUBLE - abs(date_diff('day', a.day, b.day))::DOUBLE / 365.0::DOUBLE) >= 0.75 AND {number('a.price', 'b.price')} >= 0.5"
    contained = f"i AS (SELECT item_id AS rid, {tok('lower(text)')} AS a FROM benchmark), d AS (SELECT doc_id AS lid, {tok('lower(text)')} AS b FROM documents)"
    reach = "ed AS (SELECT DISTINCT lid AS a, rid AS b FROM mt UNION SELECT DISTINCT rid, lid FROM mt), rc AS (SELECT a AS node, b AS to_ FROM ed UNION SELECT rc.node, ed.b FROM rc JOIN ed ON rc.to_ = ed.a)"
    return {
        "match_rules_parts": sql(matched(_PARTS, PARTS_BOUND), _GROUPED), "match_rules_people": sql(matched(_PEOPLE, PEOPLE_BOUND), _GROUPED), "match_rules_docs": sql(matched(_DOCS, DOCS_BOUND), _GROUPED),
        "match_prefix_jaccard": parts("title jac_tok >= 0.75"), "match_prefix_cosine": parts("title cos_tok >= 0.85"), "match_prefix_dice": parts("title dice_gram >= 0.9"),
        "match_edit_join": parts("model edit >= 0.8"), "match_equi": parts("model edit >= 0.6 & brand = & size ="),
        "match_numeric_band": sql(matched(part, band), _GROUPED),
        "match_cross_source": sql(matched(_PARTS, one("title jac_tok >= 0.6 & size ="), "a.rid % 10 > 0 AND b.rid % 10 = 0"), _GROUPED),
        "match_votes": sql(matched(_PEOPLE, PEOPLE_BOUND), _GROUPED + " HAVING count(*) >= 2"),
        "match_missing_pass": sql(matched(_PEOPLE, one("name edit >= 0.9 & tel = & email ="), missing=True), _GROUPED),
        "match_clusters": "WITH RECURSIVE " + ",\n".join(x.strip() for x in [*matched(_PARTS, PARTS_BOUND), reach]) + "\nSELECT node AS rid, min(least(node, to_)) AS cluster FROM rc GROUP BY node",
        "match_pages": sql(matched(page, one("title jac_tok >= 0.5 & host =")), _GROUPED),
        "match_turns": sql(matched(turn, one("text jac_tok >= 0.8 & role =")), _GROUPED),
        "match_contained_items": sql([contained], "SELECT lid, rid FROM d, i WHERE CASE WHEN len(a) = 0 THEN false ELSE len(list_intersect(a, b))::DOUBLE / len(a)::DOUBLE >= 0.9 END"),
        "match_orders": sql([order], orders),
    }


def _operators() -> dict[str, str]:
    found = [*matched(_PARTS, PARTS_BOUND), "fd AS (SELECT DISTINCT lid, rid FROM mt)", _EID]
    audit = "au AS (SELECT coalesce(p.lid, f.lid) AS lid, coalesce(p.rid, f.rid) AS rid, CASE WHEN p.lid IS NOT NULL AND f.lid IS NOT NULL THEN 'tp' WHEN f.lid IS NOT NULL THEN 'fp' ELSE 'fn' END AS verdict FROM pos p FULL JOIN fd f ON p.lid = f.lid AND p.rid = f.rid)"
    dims = "dm AS (SELECT au.*, coalesce(brand, 'none') AS brand, floor(size / 10)::BIGINT AS band FROM au JOIN (SELECT rid AS r, brand, size FROM rel) x ON x.r = au.lid)"
    counts = "count(*) FILTER (verdict = 'tp') AS tp, count(*) FILTER (verdict = 'fp') AS fp, count(*) FILTER (verdict = 'fn') AS fn"
    grouped = lambda by: sql([*found, audit, dims], f"SELECT brand, band, grouping(brand, band)::BIGINT AS grouped, {counts} FROM dm GROUP BY {by}")
    model, title = (matched(_PARTS, parse_rules(x)) for x in ("model edit >= 0.75 & brand =", "title edit >= 0.7 & size ="))
    both = [_PARTS, *(x.replace("fm AS", f"fm{i} AS").replace("FROM fm a JOIN fm b", f"FROM fm{i} a JOIN fm{i} b").replace("mt AS", f"mt{i} AS") for i, made in enumerate((model, title)) for x in made[1:])]
    examples, lg = [*pairs("parts"), *matched(_PARTS, PARTS_BOUND)[1:]], [*scores("parts"), long(RULES["parts"].open_tests), *_CANDS]
    w = "OVER (PARTITION BY tid, fn ORDER BY theta DESC)"
    price = "(SELECT avg(o_totalprice) FROM orders)"
    hard = sql(scores("parts", [("title", "gram2")]), "SELECT lid, rid, s__title__gram2 AS score FROM sc WHERE NOT label AND s__title__gram2 IS NOT NULL ORDER BY score DESC, lid, rid LIMIT 50")
    return {
        "audit_full_outer": sql([*found, audit], "SELECT * FROM au"), "audit_cube": grouped("CUBE (brand, band)"), "audit_rollup": grouped("ROLLUP (brand, band)"), "audit_grouping_sets": grouped("GROUPING SETS ((brand), (band), ())"),
        "audit_pivot": sql([*found, audit, dims], f"SELECT brand, {counts} FROM dm GROUP BY brand"), "hardest_negatives_topk": hard,
        "lost_pairs_except": sql(both, "SELECT lid, rid FROM mt0 EXCEPT ALL SELECT lid, rid FROM mt1"), "agreed_pairs_intersect": sql(both, "SELECT lid, rid FROM mt0 INTERSECT SELECT lid, rid FROM mt1"),
        "covered_semi": sql(examples, "SELECT lid, rid, label FROM ex WHERE (lid, rid) IN (SELECT (lid, rid) FROM mt)"), "uncovered_semi": sql(examples, "SELECT lid, rid, label FROM ex WHERE (lid, rid) NOT IN (SELECT (lid, rid) FROM mt)"),
        "unmatched_anti": sql(found, "SELECT rid, eid FROM rel WHERE rid NOT IN (SELECT lid FROM mt UNION ALL SELECT rid FROM mt)"),
        "theta_asof": sql(lg, "SELECT ds.tid, ds.fn, score, max(theta) AS theta FROM ds LEFT JOIN th ON th.tid = ds.tid AND th.fn = ds.fn AND theta <= score GROUP BY ds.tid, ds.fn, score"),
        "theta_ntile": sql(lg, f"SELECT tid, fn, theta, (row_number() {w})::INT AS rk, (dense_rank() {w})::INT AS dense, (ntile(4) {w})::INT AS quarter, round(percent_rank() {w}, 9) AS part FROM cv"),
        "nearest_k": "SELECT * FROM (SELECT o_orderkey AS id, o_custkey, o_totalprice, (row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey))::INT AS rank FROM orders) WHERE rank <= 3",
        "band_join": "SELECT a.p_partkey AS a_id, a.p_retailprice AS a_price, b.p_partkey AS b_id, b.p_retailprice AS b_price FROM part a JOIN part b ON a.p_partkey < b.p_partkey AND abs(a.p_retailprice - b.p_retailprice) <= 0.25",
        "within_interval": "SELECT a.event_id AS a_id, b.event_id AS b_id, a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000",
        "lateral_top_orders": "SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM customer JOIN orders ON o_custkey = c_custkey) WHERE r <= 2",
        "subquery_customers": f"SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > {price}) AND c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice < {price} / 10)",
        "events_json": "SELECT event_type, date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n, max((props->>'k')::INT) AS k, count(DISTINCT user_id) AS users FROM events GROUP BY 1, 2",
        "scores_unpivot": sql(scores("parts"), "SELECT score_name, count(score) AS n, max(score) AS top FROM (UNPIVOT (SELECT * EXCLUDE (lid, rid, label) FROM sc) ON * INTO NAME score_name VALUE score) GROUP BY 1"),
        "normalise_docs": r"SELECT doc_id, md5(t) AS digest, length(t)::BIGINT AS n FROM (SELECT doc_id, trim(regexp_replace(lower(regexp_replace(text, '[^ -~\n]', '', 'g')), '\s+', ' ', 'g')) AS t FROM documents)",
        "null_safe_pairs": sql([_PARTS], "SELECT a.rid AS lid, b.rid AS rid, a.brand IS NOT DISTINCT FROM b.brand AS same FROM rel a JOIN rel b ON a.eid = b.eid AND a.rid < b.rid"),
    }


def _streams() -> dict[str, str]:
    bins = lambda width, slide: f"SELECT begins, begins + INTERVAL {width} AS ends, event_type, count(*) AS n, max(value) AS top FROM (SELECT *, unnest(generate_series(time_bucket(INTERVAL {slide}, ts) - INTERVAL {width} + INTERVAL {slide}, time_bucket(INTERVAL {slide}, ts), INTERVAL {slide})) AS begins FROM events) GROUP BY ALL"
    session = """WITH m AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 10 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM m)
SELECT min(ts) AS begins, max(ts) + INTERVAL 10 MINUTE AS ends, user_id, count(*) AS n, max(value) AS top FROM g GROUP BY user_id, s"""
    return {
        "stream_match": sql(matched(_PARTS, PARTS_BOUND, "a.rid % 10 > 0 AND b.rid % 10 = 0"), "SELECT DISTINCT lid, rid, rule::INT AS rule FROM mt"),
        "stream_dedup": "SELECT event_id, ts, user_id, event_type, value FROM events",
        "stream_interval_pairs": "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND b.ts BETWEEN a.ts - INTERVAL 10 MINUTE AND a.ts + INTERVAL 10 MINUTE",
        "stream_windows_tumbling": bins("1 HOUR", "1 HOUR"),
        "stream_windows_sliding": bins("1 HOUR", "30 MINUTE"),
        "stream_windows_session": session,
    }


def oracle_sql() -> dict[str, str]:
    made = _wx() | _sims() | _examples()
    for data in RULES:
        made |= _elimination(data)
    return made | _search() | _experiments() | _matching() | _operators() | _streams()
