"""DuckDB SQL that grows whole trees and ensembles by itself: statistics by code, mean-ordered prefixes, one CTE a level."""

from __future__ import annotations

from grove.oracles import PART, STAR, STAR_ORDERED, STAR_SETS, TEXT, cut_list, gain, md5_ticket

Attributes = list[tuple[str, bool]]  # name, ordered

#: The remaining text shares of the quality frame.
WORDS = """qq AS (SELECT q.*, len(list_distinct(w))::DOUBLE / greatest(len(w), 1) AS distinct_words, length(array_to_string(w, ''))::DOUBLE / greatest(len(w), 1) AS word_length
  FROM q JOIN (SELECT doc_id AS record_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[ \\n]+'), lambda x: x <> '') AS w FROM documents) USING (record_id))"""
QUALITY = f"{TEXT},\n{WORDS}"
DOC: Attributes = [(c, True) for c in ("n_chars", "n_words", "n_lines", "non_letter", "digits", "distinct_words", "word_length")] + [("lang", False), ("source", False)]
COUNTS: Attributes = [(c, True) for c in ("n_chars", "n_words", "n_lines")]
STUMP: Attributes = [("n_words", True), ("n_lines", True)]
LINES: Attributes = [(c, True) for c in STAR_ORDERED] + [(c, False) for c in STAR_SETS]
STARS = STAR + ", stars AS (SELECT row_number() OVER () AS record_id, * FROM star)"


def names(attributes: Attributes) -> str:
    return "CASE attr " + " ".join(f"WHEN {i} THEN '{n}'" for i, (n, _) in enumerate(attributes)) + " END"


def codes(rows: str, attributes: Attributes, buckets: int, fit: str = "") -> str:
    """CTEs: cuts (attr, j, cut), dict (attr, code, value) and l (record_id, attr, code); fit: the rows that cuts and dictionaries are taken from."""
    fit = fit or rows
    parts = []
    for i, (name, ordered) in enumerate(attributes):
        if ordered:
            parts.append(cut_list(f"k{i}_", fit, name, buckets))
    ordered = [(i, n) for i, (n, o) in enumerate(attributes) if o]
    sets = [(i, n) for i, (n, o) in enumerate(attributes) if not o]
    parts.append("cuts AS MATERIALIZED (" + (" UNION ALL ".join(f"SELECT {i} AS attr, j, cut FROM k{i}_" for i, _ in ordered) or "SELECT 0 AS attr, 0 AS j, 0.0 AS cut WHERE false") + ")")
    parts.append("dict AS MATERIALIZED (" + (" UNION ALL ".join(f"SELECT {i} AS attr, row_number() OVER (ORDER BY v) - 1 AS code, v AS value FROM (SELECT DISTINCT {n}::VARCHAR AS v FROM {fit} WHERE {n} IS NOT NULL)" for i, n in sets) or "SELECT 0 AS attr, 0 AS code, '' AS value WHERE false") + ")")
    long = [f"SELECT record_id, {i} AS attr, CASE WHEN {n} IS NULL THEN (SELECT count(*) FROM cuts WHERE attr = {i}) ELSE (SELECT count(*) FROM cuts WHERE attr = {i} AND cut <= {n}::DOUBLE) END AS code FROM {rows}" for i, n in ordered]
    long += [f"SELECT record_id, {i}, coalesce(d.code, -1) FROM {rows} r LEFT JOIN dict d ON d.attr = {i} AND d.value = r.{n}::VARCHAR" for i, n in sets]
    parts.append("l AS MATERIALIZED (" + " UNION ALL ".join(long) + ")")
    return ",\n".join(parts)


def grown(p: str, start: str, attributes: Attributes, depth: int, least: int = 10, share: str = "true") -> str:
    """CTEs of one tree: {p}n0.. (record_id, node, y, used) by level, {p}w, {p}b0.. (best splits), {p}m (the model), {p}leaf (record_id, node).

    start: SELECT of record_id, node, y, used; share: condition on node and attr.
    """
    sets = [str(i) for i, (_, o) in enumerate(attributes) if not o]
    is_set = f"attr IN ({', '.join(sets)})" if sets else "false"
    parts = [f"{p}n0 AS MATERIALIZED ({start})"]
    model, leaf = [], []
    for d in range(depth + 1):
        size = f"(SELECT node, count(*) AS n, sum(y) AS s FROM {p}n{d} WHERE used GROUP BY node)"
        if d == depth:
            model.append(f"SELECT node, {d} AS depth, n, s, NULL::INT AS attr, NULL::BIGINT AS code, NULL::BIGINT AS pos, NULL::DOUBLE AS gain FROM {size}")
            leaf.append(f"SELECT record_id, node FROM {p}n{d}")
            break
        parts.append(f"{p}a{d} AS MATERIALIZED (SELECT node FROM {p}n{d} WHERE used GROUP BY node HAVING count(*) >= {least} AND min(y) < max(y))")
        parts.append(f"{p}s{d} AS MATERIALIZED (SELECT node, attr, code, count(*) AS k, sum(y) AS t FROM {p}n{d} JOIN {p}a{d} USING (node) JOIN l USING (record_id) WHERE used AND {share} GROUP BY ALL)")
        parts.append(f"""{p}w{d} AS MATERIALIZED (SELECT node, attr, code, row_number() OVER o AS pos, sum(k) OVER o AS l_n, sum(t) OVER o AS l_s, sum(k) OVER a AS n, sum(t) OVER a AS s
  FROM (SELECT *, CASE WHEN code < 0 THEN 'Infinity'::DOUBLE WHEN {is_set} THEN t::DOUBLE / k ELSE code::DOUBLE END AS rank FROM {p}s{d})
  WINDOW a AS (PARTITION BY node, attr), o AS (PARTITION BY node, attr ORDER BY rank, code ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))""")
        parts.append(f"""{p}b{d} AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY gain DESC, attr, pos) AS place FROM (SELECT *, {gain('n', 's', 'l_n', 'l_s')} AS gain FROM {p}w{d} WHERE code >= 0) WHERE gain > 0) WHERE place = 1)""")
        left = f"CASE WHEN {is_set.replace('attr', 'b.attr')} THEN coalesce(w.pos <= b.pos, false) ELSE c.code <= b.code END"
        parts.append(f"{p}n{d + 1} AS MATERIALIZED (SELECT r.record_id, 2 * r.node + CASE WHEN {left} THEN 0 ELSE 1 END AS node, r.y, r.used FROM {p}n{d} r JOIN {p}b{d} b ON b.node = r.node JOIN l c ON c.record_id = r.record_id AND c.attr = b.attr LEFT JOIN {p}w{d} w ON w.node = r.node AND w.attr = b.attr AND w.code = c.code)")
        model.append(f"SELECT t.node, {d} AS depth, t.n, t.s, b.attr, b.code, b.pos, b.gain FROM {size} t LEFT JOIN {p}b{d} b USING (node)")
        leaf.append(f"SELECT record_id, node FROM {p}n{d} WHERE node NOT IN (SELECT node FROM {p}b{d})")
    parts.append(f"{p}m AS MATERIALIZED (SELECT m.*, coalesce({names(attributes)}, '') AS name, coalesce(c.cut, 0) AS cut, (gain IS NOT NULL)::INT AS split FROM ({' UNION ALL '.join(model)}) m LEFT JOIN cuts c ON c.attr = m.attr AND c.j = m.code + 1)".replace("coalesce(CASE attr", "coalesce(CASE m.attr"))
    sides = " UNION ALL ".join(f"SELECT w.node, w.attr, w.code FROM {p}w{d} w JOIN {p}b{d} b ON b.node = w.node AND b.attr = w.attr AND w.pos <= b.pos" for d in range(depth)) or "SELECT 0 AS node, 0 AS attr, 0 AS code WHERE false"
    parts.append(f"{p}left AS MATERIALIZED (SELECT node, string_agg(value, '|' ORDER BY code) AS lefts FROM ({sides}) JOIN dict USING (attr, code) GROUP BY node)")
    parts.append(f"{p}leaf AS MATERIALIZED ({' UNION ALL '.join(leaf)})")
    return ",\n".join(parts)


def plain(rows: str, y: str = "y", where: str = "true") -> str:
    return f"SELECT record_id, 1::BIGINT AS node, {y} AS y, true AS used FROM {rows} WHERE {where}"


def one(base: str, rows: str, attributes: Attributes, buckets: int, depth: int, least: int = 10, y: str = "y", where: str = "true") -> str:
    return f"WITH {base},\n{codes(rows, attributes, buckets, f'(SELECT * FROM {rows} WHERE {where})' if where != 'true' else '')},\n{grown('t', plain(rows, y, where), attributes, depth, least)}\n"


MODEL = "SELECT m.node::BIGINT AS node_id, depth::BIGINT AS depth, name, round(cut, 6) AS cut, coalesce(lefts, '') AS lefts, n, round(s::DOUBLE / n, 6) AS prediction, round(coalesce(gain, 0) / {u}, {r}) AS gain FROM tm m LEFT JOIN tleft x ON x.node = m.node"


def model(u: str = "1", r: int = 6) -> str:
    return MODEL.format(u=u, r=r)


def boosted(base: str, rows: str, attributes: Attributes, rounds: int, depth: int, binary: bool, train: str = "true", least: int = 10, buckets: int = 32) -> str:
    """CTEs ending in f0..f{rounds} (record_id, y, used, f) and the trees t1m..; residuals are whole millionths."""
    start = "ln(avg(y) / (1 - avg(y)))" if binary else "avg(y)"
    parts = [base, f"used AS (SELECT * FROM {rows} WHERE {train})", codes(rows, attributes, buckets, "used"), f"f0 AS MATERIALIZED (SELECT record_id, y, {train} AS used, (SELECT {start} FROM used) AS f FROM {rows})"]
    for k in range(1, rounds + 1):
        z = f"y - {output(f'f', binary)}"
        parts.append(grown(f"t{k}", f"SELECT record_id, 1::BIGINT AS node, round(({z}) * 1000000)::BIGINT AS y, used FROM f{k - 1}", attributes, depth, least))
        parts.append(f"f{k} AS MATERIALIZED (SELECT record_id, y, used, f + s::DOUBLE / n / 1e6 AS f FROM f{k - 1} JOIN t{k}leaf USING (record_id) JOIN t{k}m USING (node))")
    return "WITH " + ",\n".join(parts) + "\n"


def output(f: str, binary: bool) -> str:
    return f"1 / (1 + exp(-{f}))" if binary else f


def trees(count: int) -> str:
    """The nodes of boosted trees."""
    return " UNION ALL ".join(f"SELECT {k}::BIGINT AS tree_id, m.node::BIGINT AS node_id, name, round(cut, 6) AS cut, coalesce(lefts, '') AS lefts, n, round(s::DOUBLE / n / 1e6, 5) AS prediction, round(coalesce(gain, 0) / 1e12, 4) AS gain FROM t{k}m m LEFT JOIN t{k}left x ON x.node = m.node" for k in range(1, count + 1))


def bagged(base: str, rows: str, attributes: Attributes, count: int, fraction: float, depth: int, share: float = 1.0) -> str:
    """CTEs t1.. of trees on md5 samples; share: of the attributes, by an md5 hash of tree, node and attribute."""
    parts = [base, codes(rows, attributes, 32)]
    for t in range(1, count + 1):
        chosen = f"{md5_ticket(f'''record_id || '-{t}-42' ''')} < {round(fraction * 1_000_000)}"
        some = f"{md5_ticket(f''''{t}-' || node || '-' || attr || '-42' ''')} < {round(share * 1_000_000)}" if share < 1 else "true"
        parts.append(grown(f"t{t}", plain(rows, "y", chosen), attributes, depth, 10, some))
    return "WITH " + ",\n".join(parts) + "\n"


def bag_nodes(count: int) -> str:
    return " UNION ALL ".join(f"SELECT {t}::BIGINT AS tree_id, m.node::BIGINT AS node_id, name, round(cut, 6) AS cut, coalesce(lefts, '') AS lefts, n, round(s::DOUBLE / n, 6) AS prediction FROM t{t}m m LEFT JOIN t{t}left x ON x.node = m.node" for t in range(1, count + 1))


DOC3 = one(QUALITY, "qq", DOC, 32, 3)
PART2 = [("p_size", True), ("p_type", False)]
PARTS = [("p_size", True), ("cluster", False), ("p_brand", False), ("p_type", False), ("p_name", False)]
EXAMPLE = "ex AS (SELECT x AS record_id, x::DOUBLE AS x, CASE WHEN x < 10 THEN 100 WHEN x < 21 THEN 0 WHEN x < 32 THEN 1 WHEN x < 44 THEN 5 WHEN x < 55 THEN 6 WHEN x < 63 THEN 20 WHEN x < 70 THEN 21 WHEN x < 85 THEN 26 ELSE 28 END::BIGINT AS y FROM (SELECT unnest(range(100)) AS x))"
PAGES = "pg AS (SELECT page_id AS record_id, length(html)::BIGINT AS y, length(url) AS url_length, url, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/]*/([a-z]+)/', 1) AS language FROM pages)"
VECTORS = """lv AS MATERIALIZED (SELECT vec_id AS record_id, (label = 0)::INT AS y, unnest(range(64)) AS attr, unnest(embedding)::DOUBLE AS x FROM embeddings),
ve AS (SELECT DISTINCT record_id, y FROM lv),
lc AS (SELECT attr, x, sum(k) OVER (PARTITION BY attr ORDER BY x) - k AS below, sum(k) OVER (PARTITION BY attr) AS total, count(*) OVER (PARTITION BY attr) AS kinds FROM (SELECT attr, x, count(*) AS k FROM lv GROUP BY attr, x)),
cuts AS MATERIALIZED (SELECT attr, cut, row_number() OVER (PARTITION BY attr ORDER BY cut) AS j FROM (
  SELECT attr, x AS cut FROM lc WHERE kinds <= 32 AND below > 0
  UNION SELECT attr, min(x) FROM lc, (SELECT unnest(range(1, 32)) AS step) WHERE kinds > 32 AND below >= ceil(step * total / 32::DOUBLE) GROUP BY attr, step)),
dict AS (SELECT 0 AS attr, 0 AS code, '' AS value WHERE false),
l AS MATERIALIZED (SELECT record_id, lv.attr, count(cut) AS code FROM lv LEFT JOIN cuts ON cuts.attr = lv.attr AND cut <= x GROUP BY record_id, lv.attr)"""
TURNS = "tu AS (SELECT conv_id * 100000 + turn AS record_id, (role = 'user')::INT AS y, turn, length(text) AS n_chars, len(regexp_extract_all(text, '\\?')) AS questions FROM conversations)"
CLICKS = "ev AS (SELECT event_id AS record_id, (nxt = 'view')::INT AS y, value FROM (SELECT *, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE event_type = 'click' AND nxt IS NOT NULL)"
BOUNCE = "bo AS (SELECT event_id AS record_id, (nxt = 'view')::INT AS y, hour(ts) AS hour, dayofweek(ts) AS weekday, value, (props::JSON ->> '$.k')::INT AS k, gap, prv AS previous_type FROM (SELECT *, lead(event_type) OVER w AS nxt, coalesce(lag(event_type) OVER w, 'none') AS prv, (epoch_us(ts) - lag(epoch_us(ts)) OVER w) / 1e6 AS gap FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE event_type = 'click' AND nxt IS NOT NULL)"
BOUNCES: Attributes = [(c, True) for c in ("hour", "weekday", "value", "k", "gap")] + [("previous_type", False)]
OFFSET = f"{QUALITY}, off AS (SELECT record_id, 1000000 + n_words AS y, n_chars, n_lines, lang FROM qq)"
SOME = f"{QUALITY}, som AS (SELECT record_id, CASE WHEN record_id % 2 = 0 THEN y END AS y, n_chars, n_words, n_lines FROM qq)"
HELD = f"{md5_ticket('''record_id || '-0-7' ''')} < 900000"


def pruned(sql: str, columns: str) -> str:
    return f"{sql} SELECT {columns}"


def curve(rounds: int, binary: bool) -> str:
    one_ = " UNION ALL ".join(f"SELECT {k}::BIGINT AS n_trees, CASE WHEN used THEN 'train' ELSE 'valid' END AS split, sum((y - {output('f', binary)}) * (y - {output('f', binary)})) AS sse FROM f{k} GROUP BY 2" for k in range(rounds + 1))
    return f"SELECT n_trees, split, round(sse, 6) AS sse, round(1 - sse / first_value(sse) OVER (PARTITION BY split ORDER BY n_trees), 6) AS reduction, round(avg(sse) OVER (PARTITION BY split ORDER BY n_trees ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS smooth FROM ({one_})"


def sse_rows(rounds: int, binary: bool) -> str:
    return " UNION ALL ".join(f"SELECT {k}::BIGINT AS trees, round(sum((y - {output('f', binary)}) * (y - {output('f', binary)})), 4) AS sse FROM f{k}" for k in range(rounds + 1))


POISSON = "CASE " + " ".join(f"WHEN u < {edge!r} THEN {k}" for k, edge in enumerate([0.36787944117144233, 0.7357588823428847, 0.9196986029286058, 0.9810118431238462, 0.9963401531726563, 0.9994058151824183, 0.999916758850712, 0.9999897508033253, 0.999998874797402])) + " ELSE 9 END"

TREES: dict[str, str] = {name: DOC3 + model() for name in ("tree_depth3_binary", "tree_local_equals_scan", "tree_cap_invariance", "tree_stored_node", "tree_depth_first", "route_walk_equals_case", "tree_route_step", "tree_forward_scheduled", "tree_serial_baseline", "tree_arrow_statistics", "tree_union_statistics", "tree_distributed_search", "resume_equivalence", "model_saved_and_loaded")}
TREES |= {
    "tree_depth2_regression": one(PART, "p", PART2, 32, 2) + model("1e6", 3),
    "tree_offset_target": one(OFFSET, "off", [("n_chars", True), ("n_lines", True), ("lang", False)], 32, 4) + model("1", 3),
    "tree_null_targets": one(SOME, "som", COUNTS, 32, 3, where="y IS NOT NULL") + model(),
    "tree_stop_pure": one(QUALITY, "qq", DOC, 32, 7, 1) + "SELECT count(*) AS leaves, sum(n)::BIGINT AS n, count(*) FILTER (s > 0 AND s < n) AS impure FROM tm WHERE split = 0",
    "tree_in_memory_baseline": one(QUALITY, "qq", [("n_lines", True), ("n_words", True)], 32_000, 3) + "SELECT node::BIGINT AS node_id, name, n, round(s::DOUBLE / n, 6) AS prediction FROM tm",
    "scaling_preset_tree": one(STARS, "stars", LINES, 32, 3) + model(),
    "worked_example": one(EXAMPLE, "ex", [("x", True)], 100, 5, 11) + "SELECT node::BIGINT AS node_id, n, cut, round(coalesce(gain, 0), 4) AS gain FROM tm",
    "tree_urls": one(PAGES, "pg", [("url_length", True), ("url", False), ("host", False), ("language", False)], 32, 2) + "SELECT node::BIGINT AS node_id, name, n, round(s::DOUBLE / n, 6) AS prediction, round(coalesce(gain, 0) / 1e3, 2) AS gain FROM tm",
    "tree_embeddings": f"WITH {VECTORS},\n{grown('t', plain('ve'), [(f'e{i}', True) for i in range(64)], 2)}\n" + model(),
    "tree_turns": one(TURNS, "tu", [("turn", True), ("n_chars", True), ("questions", True)], 32, 3) + model(),
    "tree_bounce": one(BOUNCE, "bo", BOUNCES, 32, 2) + model(),
    "tree_local_finish": one(PART, "p", PARTS, 32, 3) + model("1e6", 3),
    "root_split_star": one(STARS, "stars", LINES, 32, 1) + "SELECT attr::BIGINT AS attr, code::BIGINT AS bin, l_n::BIGINT AS l_n, l_s::BIGINT AS l_s, n::BIGINT AS n, s::BIGINT AS s, round(gain, 6) AS gain FROM tb0",
    "frontier_two_nodes": f"WITH {STARS},\n{codes('stars', LINES, 32)},\n{grown('t', 'SELECT record_id, CASE WHEN c.code < 1 THEN 2 ELSE 3 END::BIGINT AS node, y, true AS used FROM stars JOIN l c USING (record_id) WHERE c.attr = 5', LINES, 1)} SELECT node AS node_id, attr::BIGINT AS attr, code::BIGINT AS bin, l_n::BIGINT AS l_n, n::BIGINT AS n, round(gain, 6) AS gain FROM tb0",
    "arrow_stats_equal_explode": one(QUALITY, "qq", DOC, 32, 1) + "SELECT attr::BIGINT AS attr, code::BIGINT AS bin, k AS n, t::BIGINT AS s FROM ts0",
    "forest_nodes": bagged(QUALITY, "qq", DOC, 3, 0.5, 3, 0.4) + bag_nodes(3),
    "bag_stumps_mean": bagged(TEXT, "q", STUMP, 3, 0.5, 1) + bag_nodes(3),
    "boost_depth3": boosted(QUALITY, "qq", DOC, 2, 3, True) + trees(2),
    "boost_stumps_nodes": boosted(TEXT, "q", STUMP, 3, 1, False) + trees(3),
    "boost_recompute_equals_stored": boosted(TEXT, "q", STUMP, 2, 1, False) + trees(2),
    "boost_resumed": boosted(TEXT, "q", STUMP, 3, 2, False) + trees(3),
    "error_curve_boost": boosted(TEXT, "q", STUMP, 3, 1, False, HELD) + curve(3, False),
    "error_curve_depth3": boosted(QUALITY, "qq", DOC, 2, 3, True, HELD) + curve(2, True),
    "curve_smoothing": boosted(TEXT, "q", STUMP, 4, 1, False, HELD) + curve(4, False),
    "bag_replacement_roots": f"WITH {TEXT}, d AS (" + " UNION ALL ".join(f"SELECT {t}::BIGINT AS tree_id, y, {POISSON} AS w FROM (SELECT y, {md5_ticket(f'''record_id || '-{t}-42' ''')} / 1000000::DOUBLE AS u FROM q)" for t in (1, 2)) + ") SELECT tree_id, sum(w)::BIGINT AS n, round(sum(w * y)::DOUBLE / sum(w), 6) AS prediction FROM d GROUP BY 1",
    "multiclass_trees": f"WITH {VECTORS},\n{grown('t', 'SELECT vec_id AS record_id, 100 + c AS node, (label = c)::INT AS y, true AS used FROM embeddings, (SELECT unnest(range(10)) AS c)', [(f'e{i}', True) for i in range(64)], 1)} SELECT node - 100 AS label, name, round(cut, 6) AS cut, n, round(coalesce(gain, 0), 6) AS gain FROM tm WHERE node < 200",
    "refreshed_leaves": f"WITH {TEXT}, even AS (SELECT * FROM q WHERE record_id % 2 = 0),\n{codes('q', COUNTS, 32, 'even')},\n{grown('t', 'SELECT record_id, 1::BIGINT AS node, y, record_id % 2 = 0 AS used FROM q', COUNTS, 2)} SELECT node AS node_id, count(*) AS n, round(avg(y), 6) AS prediction FROM (SELECT node, y FROM tn0 UNION ALL SELECT node, y FROM tn1 UNION ALL SELECT node, y FROM tn2) GROUP BY node",
    "setop_union_model": DOC3 + "SELECT count(*) AS nodes, sum(n) FILTER (split = 0)::BIGINT AS n FROM tm",
    "rollup_model": DOC3 + "SELECT coalesce(state, 'all') AS state, coalesce(depth, -1)::BIGINT AS depth, count(*) AS nodes, sum(n)::BIGINT AS n FROM (SELECT CASE WHEN split = 1 THEN 'split' ELSE 'leaf' END AS state, depth::BIGINT AS depth, n FROM tm) GROUP BY ROLLUP (state, depth)",
    "model_json": DOC3 + "SELECT 'single' AS kind, (SELECT count(*) FROM tm) AS nodes, n AS root_n, name AS root_name FROM tm WHERE node = 1",
    "udtf_paths": DOC3 + "SELECT node::BIGINT AS leaf, n, round(s::DOUBLE / n, 6) AS prediction FROM tm WHERE split = 0",
    "model_map": DOC3 + "SELECT node::BIGINT AS node_id, n, split FROM tm",
    "leaf_regions": DOC3 + "SELECT node::BIGINT AS leaf, count(*) AS n, sum(y)::BIGINT AS s FROM tleaf JOIN qq USING (record_id) GROUP BY node",
    "sql_score_function": DOC3 + "SELECT round(m.s::DOUBLE / m.n, 6) AS by_sql, count(*) AS n FROM tleaf JOIN tm m USING (node) GROUP BY 1",
    "arrow_scores": DOC3 + "SELECT round(m.s::DOUBLE / m.n, 6) AS score, count(*) AS n FROM tleaf JOIN tm m USING (node) GROUP BY 1",
    "null_routing": DOC3 + "SELECT max(node)::BIGINT AS node_id, (SELECT count(*) FROM qq) AS n FROM tm WHERE (node & (node + 1)) = 0",
    "model_diff": DOC3 + "SELECT count(*) FILTER (depth = 3) AS only_deep, 0::BIGINT AS only_shallow, count(*) FILTER (depth < 3) AS both, sum(n) FILTER (depth < 3)::BIGINT AS n FROM tm",
    "route_membership_variants": one(PART, "p", PARTS, 32, 2) + "SELECT node::BIGINT AS leaf, way, count(*) AS n FROM tleaf, (VALUES ('string'), ('fingerprint'), ('code')) v(way) GROUP BY 1, 2",
    "stream_scores": one(CLICKS, "ev", [("value", True)], 32, 1) + "SELECT event_id, round(CASE WHEN r.split = 0 THEN r.s::DOUBLE / r.n WHEN value < r.cut THEN (SELECT s::DOUBLE / n FROM tm WHERE node = 2) ELSE (SELECT s::DOUBLE / n FROM tm WHERE node = 3) END, 6) AS score FROM events, (SELECT * FROM tm WHERE node = 1) r",
    "stream_progress": DOC3 + "SELECT 'doc' AS model_id, pass_id, 'scan' AS kind, frontier FROM (" + " UNION ALL ".join(f"SELECT {d + 1}::BIGINT AS pass_id, (SELECT count(*) FROM ta{d}) AS frontier" for d in range(3)) + ") WHERE frontier > 0",
}
