"""DuckDB SQL for the queries of ``workloads``.

Rule queries are generated: each predicate becomes its set of pairs (shared elements counted by
an equi-join on the element, or all pairs of texts for edit distances), a clause their
intersection, a rule the union. Nothing of it uses prefixes or filters, so it is a check on them.
"""

from __future__ import annotations

from . import relational
from .plans.rules import SET_MEASURES, Predicate, Rule
from .workloads import RULES, SWEEP

_WORDS = r"list_distinct(list_filter(string_split_regex(lower({c}), '[^\p{{L}}\p{{N}}]+'), lambda y: y <> ''))"
_ASCII = "regexp_replace(lower({c}), '[^a-z0-9]+', ' ', 'g')"

VIEWS = {
    "documents": (
        "documents",
        {
            "id": "doc_id",
            "headline": "string_split(text, chr(10))[1]",
            "body": "text",
            "opening": r"list_filter(string_split_regex(lower(text), '[^\p{L}\p{N}]+'), lambda y: y <> '')[1:30]",
            "closing": r"list_filter(string_split_regex(lower(text), '[^\p{L}\p{N}]+'), lambda y: y <> '')[-30:]",
            "key": f"left({_ASCII.format(c='text')}, 24)",
        },
    ),
    "pages": (
        "pages",
        {
            "id": "page_id",
            "title": "regexp_extract(html, '<title>(.*?)</title>', 1, 's')",
            "article": "regexp_replace(regexp_extract(html, '<article>(.*?)</article>', 1, 's'), '<[^>]*>', ' ', 'g')",
            "url": "regexp_replace(lower(regexp_replace(url, '^[a-z]+://', '')), '[^a-z0-9]+', ' ', 'g')",
        },
    ),
    "part": ("part", {"id": "p_partkey", "p_name": "p_name", "p_brand": "p_brand", "p_type": "p_type"}),
    "customer": ("customer", {"id": "c_custkey", "c_name": "c_name", "c_mktsegment": "c_mktsegment"}),
    "supplier": ("supplier", {"id": "s_suppkey", "s_name": "s_name"}),
    "benchmark": ("benchmark", {"id": "item_id", "body": "text"}),
}


def _elements(p: Predicate, c: str) -> str:
    return f"list_distinct({c})" if p.elements == "array" else _WORDS.format(c=c)


def _similarity(measure: str, o: str = "o", a: str = "na", b: str = "nb") -> str:
    return {
        "jaccard": f"{o}::DOUBLE / ({a} + {b} - {o})",
        "dice": f"2.0::DOUBLE * {o} / ({a} + {b})",
        "cosine": f"{o}::DOUBLE / sqrt({a}::DOUBLE * {b}::DOUBLE)",
        "overlap": f"{o}::DOUBLE",
        "containment": f"{o}::DOUBLE / {a}",
        "overlap_coefficient": f"{o}::DOUBLE / least({a}, {b})",
    }[measure]


def predicate_sql(p: Predicate, left: str, right: str | None, mapping: dict[str, str], value: bool = False) -> str:
    """(id_l, id_r[, similarity]) of the pairs that meet one predicate."""
    (lt, lc), (rt, rc) = VIEWS[left], VIEWS[right or left]
    a, b = lc[p.attr], rc[mapping.get(p.attr, p.attr)]
    own = "" if right else " AND x.id < y.id"
    if p.measure in SET_MEASURES:
        s = _similarity(p.measure)
        return f"""SELECT id_l, id_r{f', {s} AS similarity' if value else ''} FROM (
 SELECT x.id AS id_l, y.id AS id_r, count(*) AS o, any_value(x.n) AS na, any_value(y.n) AS nb
 FROM (SELECT id, unnest(e) AS el, len(e) AS n FROM (SELECT {lc['id']}::BIGINT AS id, {_elements(p, a)} AS e FROM {lt})) x
 JOIN (SELECT id, unnest(e) AS el, len(e) AS n FROM (SELECT {rc['id']}::BIGINT AS id, {_elements(p, b)} AS e FROM {rt})) y ON x.el = y.el{own}
 GROUP BY 1, 2) WHERE {s} >{'' if p.strict else '='} {p.threshold!r}"""
    if p.measure == "edit":
        test = f"abs(length(x.v) - length(y.v)) <= {p.bound} AND levenshtein(x.v, y.v) <= {p.bound}"
        out = ", levenshtein(x.v, y.v)::DOUBLE AS similarity" if value else ""
    else:
        test, out = "x.v = y.v", ", 1.0::DOUBLE AS similarity" if value else ""
    return f"""SELECT x.id AS id_l, y.id AS id_r{out} FROM (SELECT {lc['id']}::BIGINT AS id, {a} AS v FROM {lt}) x
 JOIN (SELECT {rc['id']}::BIGINT AS id, {b} AS v FROM {rt}) y ON {test}{own}"""


def rule_sql(rule: Rule, left: str, right: str | None = None, mapping: dict[str, str] | None = None) -> str:
    clauses = [" INTERSECT ".join(f"(SELECT * FROM ({predicate_sql(p, left, right, mapping or {})}))" for p in c.predicates) for c in rule.clauses]
    return "SELECT id_l, id_r FROM (" + " UNION ".join(f"(SELECT * FROM ({c}))" for c in clauses) + ")"


def _rule(name: str) -> str:
    left, right, mapping, rule = RULES[name]
    return rule_sql(rule, left, right, mapping)


ORACLES: dict[str, str] = {name: _rule(name) for name in RULES}
for _n in ("w1_and", "w2_or", "w3_mixed", "w4_edit"):
    for _v in ("chained", "kernel", "shuffle", "broadcast"):
        ORACLES[f"{_n}_{_v}"] = _rule(_n)
ORACLES |= {"w1_chained_canonical": _rule("w1_and"), "w1_chained_semi": _rule("w1_and"), "w2_no_or_pruning": _rule("w2_or"), "w3_no_and_pruning": _rule("w3_mixed"), "w4_no_filters": _rule("w4_edit"), "w6_cost_order": _rule("w6_or_edit")}

_H8 = Predicate("headline", "jaccard", 0.8)
_DOC = VIEWS["documents"][1]


def _doc(expr: str, cols: str) -> str:
    return f"SELECT doc_id::BIGINT AS id, {cols} FROM (SELECT doc_id, {expr} AS e FROM documents)"


def _measure(name: str) -> str:
    pairs = predicate_sql(_H8, "documents", None, {})
    if name == "edit":
        s = "levenshtein(a.k, b.k)::DOUBLE"
    else:
        s = _similarity(name, "len(list_intersect(a.e, b.e))", "len(a.e)", "len(b.e)")
    side = f"(SELECT doc_id AS id, {_elements(_H8, _DOC['headline'])} AS e, {_DOC['key']} AS k FROM documents)"
    return f"SELECT id_l, id_r, round({s}, 6) AS similarity FROM ({pairs}) JOIN {side} a ON a.id = id_l JOIN {side} b ON b.id = id_r"


def _attribute(p: Predicate, view: str) -> str:
    return f"SELECT id_l, id_r, round(similarity, 6) AS similarity FROM ({predicate_sql(p, view, None, {}, True)})"


_PREFIX = {"jaccard": "n * 0.8", "dice": "n * (0.8 / (2 - 0.8))", "cosine": "n * (0.8 * 0.8)"}


def _index(p: Predicate, name: str) -> str:
    """The exact-order prefix index of one set or edit predicate, as (id, el)."""
    c = _DOC[p.attr]
    if p.measure == "edit":
        q = p.q
        e = f"CASE WHEN length({c}) >= {q} THEN list_distinct(list_transform(range(1, length({c}) - {q} + 2), lambda i: substring({c}, i, {q}))) ELSE [] END"
        many, keep = f"least(n, {q * p.bound + 1})", f"WHERE n > {q * p.bound}"
    else:
        e, many, keep = _elements(p, c), f"n - ceil(n * {p.threshold!r} - 1e-9)::BIGINT + 1", ""
    return f"""SELECT id, el, n FROM (SELECT id, el, n, row_number() OVER (PARTITION BY id ORDER BY df, el) AS r FROM (
 SELECT id, el, n, count(*) OVER (PARTITION BY el) AS df FROM (SELECT doc_id AS id, unnest(e) AS el, len(e) AS n FROM (SELECT doc_id, {e} AS e FROM documents))) {keep}) WHERE r <= {many}"""


def _enumerations() -> str:
    out = []
    for name in ("w1_and", "w2_or", "w3_mixed", "w4_edit"):
        parts = " UNION ALL ".join(f"SELECT count(*) AS b FROM ({_index(p, name)}) GROUP BY el" for p in RULES[name][3].predicates)
        out.append(f"SELECT coalesce(sum(b * (b - 1) // 2), 0)::BIGINT AS enumerations, '{name}' AS workload FROM ({parts})")
    return " UNION ALL ".join(out)


def _duplicates(p: Predicate) -> str:
    """Pairs that the exact-order index of a Jaccard predicate emits under the length filter."""
    return f"""WITH i AS ({_index(p, "")}), j AS (SELECT a.id AS x, b.id AS y FROM i a JOIN i b ON a.el = b.el AND a.id < b.id
 AND least(a.n, b.n) >= ceil(greatest(a.n, b.n) * {p.threshold!r} - 1e-9))
 SELECT emitted::BIGINT AS emitted, pairs::BIGINT AS pairs, (emitted - pairs)::BIGINT AS duplicates FROM (SELECT count(*) AS emitted, count(DISTINCT (x, y)) AS pairs FROM j)"""


def _sharers(p: Predicate) -> str:
    """(x, y, good): the pairs that one exact-order index proposes, and whether they pass its filters."""
    if p.measure == "edit":
        text = f"coalesce({_DOC[p.attr]}, '')"
        grams = f"CASE WHEN length({text}) >= {p.q} THEN len(list_distinct(list_transform(range(1, length({text}) - {p.q} + 2), lambda i: substring({text}, i, {p.q})))) ELSE 0 END"
        size = f"(SELECT doc_id AS id, length({text}) AS n, ({grams}) <= {p.q * p.bound} AS short FROM documents)"
        near = f"abs(a.n - b.n) <= {p.bound}"
        index = _index(p, "").replace(f"WHERE n > {p.q * p.bound}", "")  # the kernel's index holds short texts too
        return f"""SELECT x, y, bool_or(good) AS good FROM (SELECT a.id AS x, b.id AS y, {near} AS good FROM ({index}) i JOIN ({index}) k ON i.el = k.el AND i.id < k.id
 JOIN {size} a ON a.id = i.id JOIN {size} b ON b.id = k.id UNION ALL SELECT a.id, b.id, true FROM {size} a JOIN {size} b ON a.id < b.id AND {near} AND (a.short OR b.short)) GROUP BY 1, 2"""
    t = p.threshold
    ranked = f"(SELECT id, el, n, row_number() OVER (PARTITION BY id ORDER BY r) - 1 AS pos FROM ({_index(p, '').replace('SELECT id, el, n FROM (', 'SELECT id, el, n, r FROM (', 1)}))"
    sizes = f"least(nx, ny) >= ceil(greatest(nx, ny) * {t!r} - 1e-9)"
    places = f"least(nx - i - 1, ny - j - 1) + 1 >= ceil((nx + ny) * ({t!r} / (1 + {t!r})) - 1e-9)"
    return f"SELECT x, y, {sizes} AND {places} AS good FROM (SELECT a.id AS x, b.id AS y, any_value(a.n) AS nx, any_value(b.n) AS ny, min(a.pos) AS i, min(b.pos) AS j FROM {ranked} a JOIN {ranked} b ON a.el = b.el AND a.id < b.id GROUP BY 1, 2)"


def _candidates(name: str) -> str:
    """The record kernel's counters as sets of pairs: what each index proposes, less the pairs that an
    earlier clause accepted, of those that the clause's earlier predicates left."""
    rule = RULES[name][3]
    steps, probes, by_or, by_and, accepted = [], [], [], [], []
    for c, clause in enumerate(rule.clauses):
        taken = " UNION ".join(f"SELECT x, y FROM {a}" for a in accepted) or "SELECT 0 AS x, 0 AS y WHERE false"
        steps.append(f"t{c} AS MATERIALIZED ({taken})")
        alive = ""
        for k, p in enumerate(clause.predicates):
            n = f"{c}_{k}"
            steps.append(f"s{n} AS MATERIALIZED ({_sharers(p)})")
            steps.append(f"f{n} AS MATERIALIZED (SELECT * FROM s{n} ANTI JOIN t{c} USING (x, y))")
            steps.append(f"h{n} AS MATERIALIZED (SELECT * FROM f{n}" + (f" SEMI JOIN {alive} USING (x, y))" if alive else ")"))
            steps.append(f"g{n} AS MATERIALIZED (SELECT x, y FROM h{n} WHERE good)")
            size = lambda t: f"(SELECT count(*) FROM {t})"
            probes.append(size(f"h{n}"))
            by_or.append(f"{size(f's{n}')} - {size(f'f{n}')}")
            by_and.append(f"{size(f'f{n}')} - {size(f'h{n}')}")
            alive = f"g{n}"
        accepted.append(alive)
    every = " UNION ".join(f"SELECT x, y FROM {a}" for a in accepted)
    cols = [(probes, "probes"), ([f"(SELECT count(*) FROM ({every}))"], "candidates"), (by_or, "pruned_or"), (by_and, "pruned_and")]
    return f"WITH {', '.join(steps)} SELECT {', '.join(f'({" + ".join(v)})::BIGINT AS {n}' for v, n in cols)}, '{name}' AS workload"


_W5 = _rule("w5_single")


def _explain() -> str:
    rule = RULES["w7_fig"][3]
    names = [f"p{k + 1}" for k in range(len(rule.predicates))]
    sets = ", ".join(f"q{k + 1} AS ({predicate_sql(p, 'documents', None, {})})" for k, p in enumerate(rule.predicates))
    flags = ", ".join(f"(id_l, id_r) IN (SELECT (id_l, id_r) FROM q{k + 1}) AS {n}" for k, n in enumerate(names))
    one = "p1 AND p2 AND p3"
    cols = [("p1", "false"), ("p2", "NOT p1"), ("p3", "NOT (p1 AND p2)"), ("p4", one), ("p5", f"({one}) OR NOT p4")]
    told = ", ".join(f"CASE WHEN {skip} THEN 'skipped' WHEN {p} THEN 'passed' ELSE 'failed' END AS {p}" for p, skip in cols)
    return f"WITH {sets} SELECT id_l, id_r, {told} FROM (SELECT id_l, id_r, {flags} FROM ({_W5}))"


ORACLES |= {
    "w13_sweep": f"SELECT t.threshold, count(s.similarity)::BIGINT AS matches FROM (SELECT unnest([{', '.join(f'{t}::DOUBLE' for t in SWEEP)}]) AS threshold) t LEFT JOIN ({predicate_sql(Predicate('body', 'jaccard', min(SWEEP)), 'documents', None, {}, True)}) s ON s.similarity >= t.threshold GROUP BY 1",
    **{f"m_{m}": _measure(m) for m in ("jaccard", "dice", "cosine", "overlap", "containment", "overlap_coefficient", "edit")},
    "e_words": _doc(_WORDS.format(c="text"), "len(e)::INTEGER AS n"),
    "e_ngrams": _doc(f"list_distinct(list_filter(list_transform(range(1, greatest(length({_DOC['key']}) - 2, 1) + 1), lambda i: substring({_DOC['key']}, i, 3)), lambda y: y <> ''))", "len(e)::INTEGER AS n"),
    "e_positional_grams": _doc(f"greatest(length({_DOC['key']}) - 1, 1)", "e::INTEGER AS n"),
    "e_items": "SELECT p_partkey::BIGINT AS id, len(list_distinct(list_filter(string_split(p_name, ' '), lambda y: trim(y) <> '')))::INTEGER AS n FROM part",
    "e_whole": "SELECT p_partkey::BIGINT AS id, 1::INTEGER AS n FROM part",
    "e_element_df": f"SELECT element, count(*)::BIGINT AS df FROM (SELECT unnest({_WORDS.format(c=_DOC['headline'])}) AS element FROM documents) GROUP BY 1",
    "i_prefix_len": " UNION ALL ".join(f"SELECT id, '{m}' AS measure, n, greatest(n - ceil({b} - 1e-9)::BIGINT + 1, 0) AS prefix_len FROM (SELECT doc_id::BIGINT AS id, len({_WORDS.format(c='text')})::BIGINT AS n FROM documents)" for m, b in _PREFIX.items()),
    "i_entry_histogram": f"SELECT b, count(*)::BIGINT AS entries FROM (SELECT count(*)::BIGINT AS b FROM ({_index(Predicate('headline', 'jaccard', 0.9), '')}) GROUP BY el) GROUP BY 1",
    "c_enumerations": _enumerations(),
    "c_candidates": " UNION ALL ".join(f"SELECT * FROM ({_candidates(n)})" for n in ("w1_and", "w2_or", "w3_mixed", "w4_edit")),
    "c_duplicates": _duplicates(_H8),
    "c_matches": " UNION ALL ".join(f"SELECT count(*)::BIGINT AS matches, '{n}' AS workload FROM ({_rule(n)})" for n in ("w1_and", "w2_or", "w3_mixed", "w4_edit")),
    "a_set_prefix_join": _attribute(_H8, "documents"),
    "a_set_prefix_join_late": _attribute(_H8, "documents"),
    "a_dice_join": _attribute(Predicate("headline", "dice", 0.8), "documents"),
    "a_cosine_join": _attribute(Predicate("headline", "cosine", 0.8), "documents"),
    "a_edit_prefix_join": _attribute(Predicate("c_name", "edit", 1), "customer"),
    "a_edit_prefix_join_late": _attribute(Predicate("c_name", "edit", 1), "customer"),
    "a_entry_join": rule_sql(Rule.single(Predicate("headline", "jaccard", 0.9)), "documents"),
    "x_explain": _explain(),
    "g_candidate_graph": f"SELECT id, count(DISTINCT other)::INTEGER AS degree FROM (SELECT id_l AS id, id_r AS other FROM ({_rule('w1_and')}) UNION ALL SELECT id_r, id_l FROM ({_rule('w1_and')})) GROUP BY 1",
    "g_clusters": f"WITH RECURSIVE m AS MATERIALIZED ({_rule('w1_and')}), e AS (SELECT id_l AS a, id_r AS b FROM m UNION SELECT id_r, id_l FROM m), r(id, other) AS (SELECT a, b FROM e UNION SELECT r.id, e.b FROM r JOIN e ON r.other = e.a) SELECT id, least(id, min(other)) AS cluster FROM r GROUP BY id",
    "q_best_match": f"WITH p AS ({predicate_sql(Predicate('headline', 'jaccard', 0.5), 'documents', None, {}, True)}), b AS (SELECT id_l AS id, id_r AS partner, similarity FROM p UNION ALL SELECT id_r, id_l, similarity FROM p) SELECT id, partner, round(similarity, 6) AS similarity FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY similarity DESC, partner) AS r FROM b) WHERE r = 1",
    "q_topk_pairs": f"SELECT id_l, id_r, round(similarity, 6) AS similarity FROM ({predicate_sql(Predicate('body', 'jaccard', 0.5), 'documents', None, {}, True)}) ORDER BY similarity.* DESC LIMIT 100".replace("similarity.* DESC", "3 DESC, 1, 2"),
    "q_join_anti": f"WITH m AS ({_rule('w1_and')}) SELECT doc_id::BIGINT AS id FROM documents WHERE doc_id NOT IN (SELECT id_l FROM m UNION SELECT id_r FROM m)",
    **relational.ORACLES,
}

_W1 = _rule("w1_and")
ORACLES |= {
    "s_tumbling": "SELECT date_trunc('day', ts)::TIMESTAMP AS start, (date_trunc('day', ts) + INTERVAL 1 DAY)::TIMESTAMP AS \"end\", event_type, count(*)::BIGINT AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2, 3",
    "s_sliding": "SELECT d::TIMESTAMP AS start, (d + INTERVAL 2 DAY)::TIMESTAMP AS \"end\", event_type, count(*)::BIGINT AS n, round(sum(value), 4) AS total FROM (SELECT event_type, value, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS d FROM events) GROUP BY 1, 2, 3",
    "s_session": "SELECT min(ts)::TIMESTAMP AS start, (max(ts) + INTERVAL 30 MINUTE)::TIMESTAMP AS \"end\", event_type, count(*)::BIGINT AS n, round(sum(value), 4) AS total FROM (SELECT event_type, ts, value, sum(fresh) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT event_type, ts, value, CASE WHEN ts >= lag(ts) OVER (PARTITION BY event_type ORDER BY ts) + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS fresh FROM events)) GROUP BY event_type, g",
    "s_late": "SELECT start::TIMESTAMP AS start, count(*)::BIGINT AS n FROM (SELECT date_trunc('day', ts) AS start FROM events) WHERE start + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 1 HOUR GROUP BY 1",
    "s_dedup": "SELECT DISTINCT user_id, event_type FROM events",
    "s_state": "SELECT user_id, count(*)::BIGINT AS n, round(sum(value), 4) AS total FROM events GROUP BY 1",
    "s_interval_join": "SELECT v.event_id AS view_id, b.event_id AS purchase_id FROM events v JOIN events b ON v.event_type = 'view' AND b.event_type = 'purchase' AND v.user_id = b.user_id AND b.ts BETWEEN v.ts AND v.ts + INTERVAL 1 HOUR",
    "s_stream_match": f"SELECT CASE WHEN id_l % 2 = 0 THEN id_l ELSE id_r END AS id_l, CASE WHEN id_l % 2 = 0 THEN id_r ELSE id_l END AS id_r FROM ({_W1}) WHERE (id_l + id_r) % 2 = 1",
    "s_incremental_match": _W1,
}
