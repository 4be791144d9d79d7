"""DuckDB SQL for the registered queries, written apart from the engine (no shared code)."""

from __future__ import annotations


def gain(n: str, s: str, ln: str, ls: str) -> str:
    d = "::DOUBLE"
    return f"(CASE WHEN {ln} > 0 AND {n} > {ln} THEN {ls}{d} * {ls}{d} / {ln}{d} + ({s} - {ls}){d} * ({s} - {ls}){d} / ({n} - {ln}){d} - {s}{d} * {s}{d} / {n}{d} END)"


TEXT = """q AS (SELECT d.doc_id AS record_id, l.quality AS y, d.n_chars, d.lang, d.source,
  len(list_filter(regexp_split_to_array(coalesce(d.text, ''), '[ \\n]+'), lambda w: w <> '')) AS n_words,
  len(string_split(coalesce(d.text, ''), chr(10))) AS n_lines,
  len(regexp_extract_all(coalesce(d.text, ''), '[^\\p{L}\\s]'))::DOUBLE / greatest(length(d.text), 1) AS non_letter,
  len(regexp_extract_all(coalesce(d.text, ''), '[0-9]'))::DOUBLE / greatest(length(d.text), 1) AS digits
  FROM documents d JOIN labels l USING (doc_id))"""

STAR = """star AS (SELECT (l_extendedprice * (1 - l_discount) >= 50000)::INT AS y, l_quantity, l_extendedprice, l_discount, l_tax, l_linestatus, l_returnflag, o_orderpriority, p_type, n_name,
  'k' || (l_partkey % 500) AS part_cluster
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey)"""

PART = """p AS (SELECT p_partkey AS record_id, round(p_retailprice * 100)::BIGINT AS y, p_size, 'k' || (p_partkey % 500) AS cluster, p_brand, p_type, p_name FROM part)"""


def cut_list(name: str, rows: str, column: str, buckets: int) -> str:
    """CTE of the least values with ceil(j R / B) or more records below, or all values but the least if they are few."""
    return f"""{name}v AS (SELECT {column}::DOUBLE AS v, count(*) AS k FROM {rows} WHERE {column} IS NOT NULL GROUP BY 1),
{name}c AS (SELECT v, coalesce(sum(k) OVER (ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS below FROM {name}v),
{name} AS (SELECT v AS cut, row_number() OVER (ORDER BY v) AS j FROM (
  SELECT v FROM {name}c WHERE below > 0 AND (SELECT count(*) FROM {name}v) <= {buckets}
  UNION SELECT min(v) FROM {name}c, (SELECT unnest(range(1, {buckets})) AS step) WHERE (SELECT count(*) FROM {name}v) > {buckets} AND below >= ceil(step * (SELECT sum(k) FROM {name}v) / {buckets}::DOUBLE) GROUP BY step))"""


def tree(rows: str, columns: list[str], buckets: int, depth: int, least: int = 10, y: str = "y") -> str:
    """CTEs r0..r{depth} (record, node, y, attributes) and b0.. (best split of each node of a level) over ordered attributes."""
    parts = [cut_list(f"k{i}_", rows, c, buckets) for i, c in enumerate(columns)]
    cuts = " UNION ALL ".join(f"SELECT {i} AS attr, '{c}' AS name, cut, j FROM k{i}_" for i, c in enumerate(columns))
    parts.append(f"cuts AS ({cuts})")
    xs = ", ".join(f"{c}::DOUBLE AS x{i}" for i, c in enumerate(columns))
    parts.append(f"r0 AS (SELECT record_id, 1 AS node, {y} AS y, {xs} FROM {rows})")
    case = "CASE attr " + " ".join(f"WHEN {i} THEN x{i}" for i in range(len(columns))) + " END"
    for d in range(depth):
        parts.append(f"""c{d} AS (SELECT node, attr, name, cut, count(*) AS n, sum(y) AS s, count(*) FILTER ({case} < cut) AS ln, coalesce(sum(y) FILTER ({case} < cut), 0) AS ls, min(y) AS lo, max(y) AS hi FROM r{d}, cuts GROUP BY ALL)""")
        parts.append(f"""g{d} AS (SELECT *, {gain('n', 's', 'ln', 'ls')} AS gain FROM c{d} WHERE n >= {least} AND lo < hi)""")
        parts.append(f"""b{d} AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY gain DESC, attr, cut) AS place FROM g{d} WHERE gain > 0) WHERE place = 1)""")
        keep = ", ".join(f"x{i}" for i in range(len(columns)))
        parts.append(f"""r{d + 1} AS (SELECT record_id, 2 * r.node + CASE WHEN {case} < cut THEN 0 ELSE 1 END AS node, y, {keep} FROM r{d} r JOIN b{d} USING (node))""")
    return ",\n".join(parts)


def tree_model(rows: str, columns: list[str], buckets: int, depth: int) -> str:
    body = tree(rows, columns, buckets, depth)
    levels = []
    for d in range(depth + 1):
        sizes = f"(SELECT node, count(*) AS n, avg(y) AS p FROM r{d} GROUP BY node) t"
        join = f"LEFT JOIN b{d} b USING (node)" if d < depth else "LEFT JOIN (SELECT 0 AS node, '' AS name, 0.0 AS cut, 0.0 AS gain) b USING (node)"
        levels.append(f"SELECT t.node::BIGINT AS node_id, {d}::BIGINT AS depth, coalesce(b.name, '') AS name, round(coalesce(b.cut, 0), 6) AS cut, t.n, round(t.p, 6) AS prediction, round(coalesce(b.gain, 0), 6) AS gain FROM {sizes} {join}")
    return f"{body}\n{' UNION ALL '.join(levels)}"


def stump_boost(rounds: int, binary: bool) -> str:
    """Unrolled rounds of stumps on residuals; residuals are summed as whole millionths like the engine's."""
    columns = ["n_words", "n_lines"]
    parts = [cut_list(f"k{i}_", "q", c, 32) for i, c in enumerate(columns)]
    parts.append("cuts AS (" + " UNION ALL ".join(f"SELECT {i} AS attr, cut, j FROM k{i}_" for i in range(2)) + ")")
    start = "ln(avg(y) / (1 - avg(y)))" if binary else "avg(y)"
    link = (lambda f: f"1 / (1 + exp(-{f}))") if binary else (lambda f: f)
    parts.append(f"f0 AS (SELECT record_id, y, n_words::DOUBLE AS x0, n_lines::DOUBLE AS x1, (SELECT {start} FROM q) AS f FROM q)")
    sums = [f"SELECT 0::BIGINT AS trees, round(sum((y - {link('f')}) * (y - {link('f')})), 4) AS sse FROM f0"]
    x = "CASE attr WHEN 0 THEN x0 ELSE x1 END"
    for k in range(rounds):
        parts.append(f"z{k} AS (SELECT *, round((y - {link('f')}) * 1000000)::BIGINT AS z FROM f{k})")
        parts.append(f"c{k} AS (SELECT attr, cut, count(*) AS n, sum(z) AS s, count(*) FILTER ({x} < cut) AS cl, coalesce(sum(z) FILTER ({x} < cut), 0) AS sl FROM z{k}, cuts GROUP BY ALL)")
        parts.append(f"b{k} AS (SELECT * FROM (SELECT *, {gain('n', 's', 'cl', 'sl')} AS gain FROM c{k}) WHERE gain > 0 ORDER BY gain DESC, attr, cut LIMIT 1)")
        parts.append(f"f{k + 1} AS (SELECT record_id, y, x0, x1, f + CASE WHEN {x} < cut THEN sl / cl::DOUBLE / 1e6 ELSE (s - sl) / (n - cl)::DOUBLE / 1e6 END AS f FROM z{k}, b{k})")
        sums.append(f"SELECT {k + 1}::BIGINT, round(sum((y - {link('f')}) * (y - {link('f')})), 4) FROM f{k + 1}")
    return f"WITH {TEXT},\n" + ",\n".join(parts) + "\n" + " UNION ALL ".join(sums)


def along(rows: str, column: str, y: str = "y") -> str:
    """CTEs ending in e: cut, l_n, l_s, n, s of every cut of a column."""
    return f"""e0 AS (SELECT {column} AS cut, count({y}) AS k, sum({y}) AS t FROM {rows} WHERE {column} IS NOT NULL GROUP BY 1),
e1 AS (SELECT cut, sum(k) OVER (ORDER BY cut ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS l_n, sum(t) OVER (ORDER BY cut ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS l_s, sum(k) OVER () AS n, sum(t) OVER () AS s FROM e0),
e AS (SELECT * FROM e1 WHERE l_n IS NOT NULL)"""


def binned(rows: str, columns: list[str], buckets: int, y: str = "y") -> str:
    """CTEs ending in s: attr, bin, l_n, l_s, n, s and gain of every bucketed candidate."""
    parts = [cut_list(f"k{i}_", rows, c, buckets) for i, c in enumerate(columns)]
    stats = " UNION ALL ".join(f"SELECT {i} AS attr, (SELECT count(*) FROM k{i}_ WHERE cut <= {c}) AS bin, {y} AS y FROM {rows}" for i, c in enumerate(columns))
    parts.append(f"s0 AS (SELECT attr, bin, count(*) AS k, sum(y) AS t FROM ({stats}) GROUP BY ALL)")
    parts.append("s1 AS (SELECT attr, bin, sum(k) OVER w AS l_n, sum(t) OVER w AS l_s, sum(k) OVER (PARTITION BY attr) AS n, sum(t) OVER (PARTITION BY attr) AS s FROM s0 WINDOW w AS (PARTITION BY attr ORDER BY bin))")
    parts.append(f"s AS (SELECT *, {gain('n', 's', 'l_n', 'l_s')} AS gain FROM s1)")
    return ",\n".join(parts)


def prefixes(rows: str, column: str, y: str = "y") -> str:
    """CTEs ending in u: the mean-ordered prefixes of an unordered attribute, with codes by value order."""
    return f"""u0 AS (SELECT {column} AS v, count(*) AS k, sum({y}) AS t FROM {rows} GROUP BY 1),
u1 AS (SELECT *, row_number() OVER (ORDER BY v) - 1 AS code FROM u0),
u2 AS (SELECT *, row_number() OVER w AS pos, sum(k) OVER w AS l_n, sum(t) OVER w AS l_s, sum(k) OVER () AS n, sum(t) OVER () AS s FROM u1 WINDOW w AS (ORDER BY t::DOUBLE / k, code)),
u AS (SELECT *, {gain('n', 's', 'l_n', 'l_s')} AS gain FROM u2)"""


def md5_ticket(expr: str) -> str:
    return f"(('0x' || substr(md5({expr}), 1, 8))::BIGINT % 1000000)"


IN = lambda t, f: f"{md5_ticket(f'''event_id || '-{t}-42' ''')} < {round(f * 1_000_000)}"
SPLIT = "CASE WHEN " + md5_ticket("record_id || '-0-7'") + " < 900000 THEN 'train' ELSE 'valid' END"
SCORED = TEXT + ", w AS (SELECT *, n_words / (n_words + 100)::DOUBLE AS score FROM q)"
GRAMS = """(SELECT {key}, unnest([array_to_string(w[i:i + 7], ' ') FOR i IN range(1, len(w) - 6)]) AS g FROM (SELECT {key}, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[ \\n]+'), lambda x: x <> '') AS w FROM {table}))"""

ORACLES: dict[str, str] = {
    "moments_by_flag": "SELECT l_returnflag, count(*) AS n, sum(y)::BIGINT AS s, sum(y * y)::BIGINT AS q FROM (SELECT l_returnflag, round(l_quantity * 100)::BIGINT AS y FROM lineitem) GROUP BY 1",
    "variance_identity": "SELECT l_returnflag, l_linestatus, round(var_pop(l_quantity) * count(*), 6) AS by_variance, round(sum(l_quantity * l_quantity) - sum(l_quantity) * sum(l_quantity) / count(*), 6) AS by_moments FROM lineitem GROUP BY 1, 2",
    "gain_all_cuts_quality": f"WITH {TEXT}, {along('q', 'n_words')} SELECT cut::BIGINT AS cut, l_n::BIGINT AS l_n, l_s::BIGINT AS l_s, (n - l_n)::BIGINT AS r_n, (s - l_s)::BIGINT AS r_s, round({gain('n', 's', 'l_n', 'l_s')}, 6) AS gain FROM e",
    "gini_equals_twice_variance": f"WITH {TEXT}, {along('q', 'n_chars')} SELECT cut, round(2 * s::DOUBLE * (1 - s::DOUBLE / n) - 2 * l_s::DOUBLE * (1 - l_s::DOUBLE / l_n) - 2 * (s - l_s)::DOUBLE * (1 - (s - l_s)::DOUBLE / (n - l_n)), 6) AS gini, round(2 * {gain('n', 's', 'l_n', 'l_s')}, 6) AS twice_variance FROM e",
    "cuts_exact_equidepth": f"WITH {cut_list('a', 'lineitem', 'l_extendedprice', 32)}, {cut_list('b', 'lineitem', 'l_quantity', 32)} SELECT 0 AS attr, j, cut FROM a UNION ALL SELECT 1, j, cut FROM b",
    "cuts_degenerate_small_domain": "SELECT DISTINCT l_discount AS cut FROM lineitem WHERE l_discount > (SELECT min(l_discount) FROM lineitem)",
    "bin_codes": f"WITH {cut_list('a', 'lineitem', 'l_extendedprice', 16)} SELECT bin, count(*) AS n FROM (SELECT (SELECT count(*) FROM a WHERE cut <= l_extendedprice) AS bin FROM lineitem) GROUP BY 1",
    "bin_range_join": f"WITH {cut_list('a', 'lineitem', 'l_extendedprice', 16)} SELECT bin, count(*) AS n FROM (SELECT (SELECT count(*) FROM a WHERE cut <= l_extendedprice) AS bin FROM lineitem) GROUP BY 1",
    "attribute_cardinality": f"WITH {STAR} SELECT " + ", ".join(f"count(DISTINCT {c}) AS {c}" for c in ("l_linestatus", "l_returnflag", "o_orderpriority", "p_type", "n_name", "part_cluster")) + ", count(*) AS rows, sum(y)::BIGINT AS ones FROM star",
    "value_dictionary": "SELECT row_number() OVER (ORDER BY p_type) - 1 AS code, p_type AS value FROM (SELECT DISTINCT p_type FROM part)",
    "ntile_buckets": "SELECT c_mktsegment, b, count(*) AS n, min(c_acctbal) AS lo FROM (SELECT *, ntile(8) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS b FROM customer) GROUP BY 1, 2",
    "split_exact_ordered": f"WITH {TEXT}, {along('q', 'non_letter')} SELECT round(cut, 6) AS cut, l_n::BIGINT AS l_n, n::BIGINT AS n, round(g, 6) AS gain FROM (SELECT *, {gain('n', 's', 'l_n', 'l_s')} AS g FROM e) ORDER BY g DESC, cut LIMIT 1",
    "split_theta_bruteforce": f"WITH {PART}, {along('p', 'p_size')} SELECT cut, l_n::BIGINT AS l_n, l_s::BIGINT AS l_s, round({gain('n', 's', 'l_n', 'l_s')} / 1e6, 3) AS gain FROM e",
    "split_bucketed_ordered": f"WITH {TEXT}, {binned('q', ['n_chars'], 32)} SELECT bin, l_n::BIGINT AS l_n, l_s::BIGINT AS l_s, round(gain, 6) AS gain FROM s WHERE gain IS NOT NULL",
    "split_topk_candidates": f"WITH {TEXT}, {binned('q', ['n_chars', 'n_words', 'n_lines'], 32)}, t AS (SELECT *, row_number() OVER (ORDER BY gain DESC, attr, bin) AS rank FROM s WHERE gain IS NOT NULL) SELECT rank, attr::BIGINT AS attr, bin, round(gain, 6) AS gain FROM t WHERE rank <= 5",
    "top_gain_attributes": f"WITH {TEXT}, {binned('q', ['n_chars', 'n_words', 'n_lines'], 32)} SELECT attr::BIGINT AS attr, round(max(gain), 6) AS gain FROM s WHERE gain IS NOT NULL GROUP BY 1",
    "split_regret": f"WITH {TEXT}, {binned('q', ['n_words'], 8)}, {along('q', 'n_words')} SELECT round(1 - (SELECT max(gain) FROM s) / (SELECT max({gain('n', 's', 'l_n', 'l_s')}) FROM e), 6) AS regret",
    "split_unordered_prefix": f"WITH {PART}, {prefixes('p', 'p_brand')} SELECT pos, code, l_n::BIGINT AS l_n, l_s::BIGINT AS l_s, round(gain / 1e6, 3) AS gain FROM u WHERE gain IS NOT NULL",
    "split_unordered_500": f"WITH {PART}, {prefixes('p', 'cluster')} SELECT l_n::BIGINT AS l_n, n::BIGINT AS n, round(gain / 1e6, 3) AS gain, pos AS left_values FROM u WHERE gain IS NOT NULL ORDER BY u.gain DESC, pos LIMIT 1",
    "split_unordered_bruteforce": f"WITH {PART}, {prefixes('p', 'p_type')}, m AS (SELECT unnest(range(1, (1 << (SELECT count(*) FROM u1)::INT) - 1)) AS mask), pw AS (SELECT mask, sum(k) AS l_n, sum(t) AS l_s FROM m, u1 WHERE (mask >> code) & 1 = 1 GROUP BY mask), tot AS (SELECT sum(k) AS n, sum(t) AS s FROM u1) SELECT count(*) AS subsets, round(max({gain('n', 's', 'l_n', 'l_s')}) / 1e6, 3) AS power, round((SELECT max(gain) FROM u) / 1e6, 3) AS prefix FROM pw, tot",
    "left_sets": f"WITH {PART}, a AS (WITH {prefixes('p', 'p_type')} SELECT 0 AS attr, * FROM u), b AS (WITH {prefixes('p', 'p_brand')} SELECT 1 AS attr, * FROM u), c AS (SELECT * FROM a UNION ALL SELECT * FROM b), best AS (SELECT attr, pos FROM c WHERE gain IS NOT NULL ORDER BY gain DESC, attr, pos LIMIT 1) SELECT c.attr::BIGINT AS attr, code FROM c JOIN best ON c.attr = best.attr AND c.pos <= best.pos",
    "tree_depth2_binary": f"WITH {TEXT}, {tree_model('q', ['n_chars', 'n_words', 'n_lines'], 32, 2)}",
    "sample_sizes": " UNION ALL ".join(f"SELECT {t}::BIGINT AS tree_id, count(*) AS n FROM events WHERE {IN(t, 0.5)}" for t in (1, 2, 3)),
    "sample_overlap": f"SELECT {IN(1, 0.5)} AS in_1, {IN(2, 0.5)} AS in_2, count(*) AS n FROM events GROUP BY 1, 2",
    "setop_sample_intersect": f"SELECT event_id FROM events WHERE {IN(1, 0.3)} AND {IN(2, 0.3)}",
    "f0_logodds": f"WITH {TEXT} SELECT round(ln(avg(y) / (1 - avg(y))), 6) AS log_odds, round(avg(y), 6) AS mean FROM q",
    "residuals_round1": f"WITH {TEXT} SELECT y, count(*) AS n, round(y - (SELECT avg(y) FROM q), 6) AS z FROM q GROUP BY y",
    "boost_stumps_regression": stump_boost(3, False),
    "boost_stumps_binary": stump_boost(2, True),
    "holdout_split": f"WITH {TEXT} SELECT {SPLIT} AS split, count(*) AS n, sum(y)::BIGINT AS ones FROM q GROUP BY 1",
    "net_loss": f"WITH {SCORED} " + " UNION ALL ".join(f"SELECT '{k}' AS loss, count(*) AS n, round(sum({e}), 4) AS value FROM w" for k, e in (("squared", "(y - score) * (y - score)"), ("absolute", "abs(y - score)"), ("logistic", "-(y * ln(greatest(score, 1e-15)) + (1 - y) * ln(greatest(1 - score, 1e-15)))"), ("zero_one", "CASE WHEN (score >= 0.5)::INT = y THEN 0.0::DOUBLE ELSE 1.0::DOUBLE END"))),
    "confusion": f"WITH {SCORED} SELECT y, (score >= 0.5)::INT AS predicted, count(*) AS n FROM w GROUP BY 1, 2",
    "pr_curve": f"WITH {SCORED}, t AS (SELECT round(score, 2) AS threshold, sum(y) AS p, count(*) AS n FROM w GROUP BY 1), c AS (SELECT threshold, sum(p) OVER o AS tp, sum(n - p) OVER o AS fp, (SELECT sum(y) FROM w) AS all_p FROM t WINDOW o AS (ORDER BY threshold DESC)) SELECT threshold, tp::BIGINT AS tp, fp::BIGINT AS fp, round(tp::DOUBLE / (tp + fp), 6) AS precision, round(tp::DOUBLE / all_p, 6) AS recall FROM c",
    "pivot_error": f"WITH {SCORED} SELECT lang, round(sum((y - score) * (y - score)) FILTER ({SPLIT} = 'train'), 4) AS train, round(sum((y - score) * (y - score)) FILTER ({SPLIT} = 'valid'), 4) AS valid FROM w GROUP BY 1",
    "constant_baseline": f"WITH {TEXT} SELECT count(*) AS n, round(avg(y), 6) AS prediction, round(var_pop(y) * count(*), 6) AS sse FROM q",
    "pass_counts": "SELECT h AS depth, (SELECT sum(ceil((1 << l)::DOUBLE / 4)) FROM range(0, h) t(l))::BIGINT AS cap4, h AS uncapped, (1 << h) - 1 AS cap1, (SELECT sum(ceil((1 << l)::DOUBLE / 4)) FROM range(0, least(h, 5)) t(l))::BIGINT AS local5 FROM (SELECT unnest(range(1, 11)) AS h)",
    "emitted_pairs": "SELECT f::BIGINT AS frontier, f * 20::BIGINT AS totals, f * 4 * 255::BIGINT AS cuts, f * 541::BIGINT AS \"values\", f * (4 * 256 + 541)::BIGINT AS ours FROM (VALUES (1), (4), (64)) t(f)",
    "sql_gain_function": f"WITH t AS (SELECT p_type, count(*) AS l_n, sum(p_size) AS l_s FROM part GROUP BY 1), tot AS (SELECT sum(l_n) AS n, sum(l_s) AS s FROM t) SELECT p_type, round({gain('n', 's', 'l_n', 'l_s')}, 6) AS gain FROM t, tot",
    "udaf_variance_gain": f"WITH t AS (SELECT p_brand, count(*) AS n, sum(p_size) AS s, count(*) FILTER (p_type < 'M') AS l_n, sum(p_size) FILTER (p_type < 'M') AS l_s FROM part GROUP BY 1) SELECT p_brand, round({gain('n', 's', 'l_n', 'l_s')}, 6) AS gain FROM t",
    "star_features": f"WITH {STAR} SELECT o_orderpriority, p_type, count(*) AS n, sum(y)::BIGINT AS ones FROM star GROUP BY 1, 2",
    "star_features_merge": f"WITH {STAR} SELECT n_name, count(*) AS n, sum(y)::BIGINT AS ones FROM star GROUP BY 1",
    "star_price_cents": "SELECT l_returnflag, count(*) AS n, sum(round(l_extendedprice * (1 - l_discount) * (1 + l_tax) * 100)::BIGINT)::BIGINT AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey GROUP BY 1",
    "noise_labels": "SELECT l_linestatus, count(*) AS n, sum((l_returnflag = 'R')::INT)::BIGINT AS ones FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey GROUP BY 1",
    "bounce_label": "WITH t AS (SELECT *, lead(event_type) OVER w AS nxt, coalesce(lag(event_type) OVER w, 'none') AS prv FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) SELECT event_id AS record_id, (nxt = 'view')::INT AS y, hour(ts) AS hour, dayofweek(ts) AS weekday, (props::JSON ->> '$.k')::BIGINT AS k, prv AS previous_type FROM t WHERE event_type = 'click' AND nxt IS NOT NULL",
    "document_features": f"WITH {TEXT} SELECT record_id, n_words, n_lines, round(non_letter, 6) AS non_letter, round(digits, 6) AS digits FROM q",
    "part_cluster_features": f"WITH {PART} SELECT cluster, count(*) AS cluster_n, round(avg(y), 4) AS cluster_mean FROM p GROUP BY 1",
    "url_parts": "SELECT page_id AS record_id, length(url) AS url_length, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/]*/([a-z]+)/', 1) AS language FROM pages",
    "embedding_long": "SELECT dim, count(*) AS n, round(sum(v::DOUBLE), 3) AS total FROM (SELECT unnest(embedding) AS v, unnest(range(0, len(embedding))) AS dim FROM embeddings) GROUP BY 1",
    "conversation_features": "SELECT (role = 'user')::INT AS y, count(*) AS n, sum(length(text))::BIGINT AS chars, sum(len(regexp_extract_all(text, '\\?')))::BIGINT AS questions FROM conversations GROUP BY 1",
    "time_attributes": "SELECT hour(ts) AS hour, dayofweek(ts) AS weekday, count(*) AS n, min(epoch_us(ts)) AS first_micros FROM events GROUP BY 1, 2",
    "json_props": "SELECT (props::JSON ->> '$.k')::BIGINT AS k, count(*) AS n FROM events GROUP BY 1",
    "anti_holdout": f"SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT d.doc_id FROM {GRAMS.format(key='doc_id', table='documents')} d WHERE d.g IN (SELECT g FROM {GRAMS.format(key='item_id', table='benchmark')}))",
    "outer_unlabelled": "SELECT lang, count(*) AS n, count(quality) AS labelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1",
    "scores_join": f"WITH {SCORED} SELECT y, count(*) AS n, round(sum(round(score, 6)), 3) AS score FROM w GROUP BY 1",
    "asof_prev_event": "WITH t AS (SELECT *, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS c FROM events) SELECT event_id, coalesce(c, -1) AS click_id FROM t WHERE event_type = 'purchase'",
    "interval_click_pairs": "SELECT c.user_id, c.event_id AS click_id, v.event_id AS view_id FROM events c JOIN events v ON c.user_id = v.user_id AND v.ts >= c.ts AND v.ts <= c.ts + INTERVAL 12 HOUR WHERE c.event_type = 'click' AND v.event_type = 'view'",
    "cube_flags": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
    "window_frames": "SELECT o_orderkey, row_number() OVER w AS nth, round(sum(o_totalprice) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS last3, coalesce(lag(o_orderkey) OVER w, -1) AS previous, first_value(o_orderkey) OVER w AS first_key FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "unpivot_numeric": "SELECT attr, count(*) AS n, round(sum(v), 2) AS total FROM (UNPIVOT (SELECT l_quantity, l_discount, l_tax FROM lineitem) ON l_quantity, l_discount, l_tax INTO NAME attr VALUE v) GROUP BY 1",
    "stream_tumbling_clicks": "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) FILTER (event_type = 'click') AS clicks, count(*) AS n FROM events GROUP BY 1",
    "stream_dedupe": "SELECT event_type, count(*) AS n FROM events GROUP BY 1",
    "stream_click_return": "SELECT c.user_id, c.event_id AS click_id, v.event_id AS view_id FROM events c JOIN events v ON c.user_id = v.user_id AND v.ts >= c.ts AND v.ts <= c.ts + INTERVAL 12 HOUR WHERE c.event_type = 'click' AND v.event_type = 'view'",
    "stream_incremental_moments": "SELECT event_type, count(value) AS n, sum(round(value * 100)::BIGINT)::BIGINT AS s FROM events GROUP BY 1",
    "stream_bounce_state": "WITH t AS (SELECT *, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) SELECT user_id, count(*) FILTER (event_type = 'click' AND nxt IS NOT NULL) AS clicks, count(*) FILTER (event_type = 'click' AND nxt = 'view') AS bounced FROM t GROUP BY 1",
    "stream_session_users": "WITH t AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events) SELECT user_id, sum(fresh)::BIGINT AS sessions, count(*) AS n, count(*) FILTER (event_type = 'click') AS clicks FROM t GROUP BY 1",
    "stream_sliding_value": "WITH t AS (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start, value FROM events) SELECT start::TIMESTAMP AS start, count(*) AS n, round(sum(value), 2) AS total FROM t GROUP BY 1",
}


def entropy_sql(x: str) -> str:
    return f"(CASE WHEN {x} > 0 THEN -({x}) * log2({x}) ELSE 0 END + CASE WHEN {x} < 1 THEN -(1 - {x}) * log2(1 - {x}) ELSE 0 END)"


ORACLES["entropy_gain"] = f"WITH {TEXT}, {along('q', 'n_lines')}, p AS (SELECT *, s::DOUBLE / n AS p0, l_s::DOUBLE / l_n AS p1, (s - l_s)::DOUBLE / (n - l_n) AS p2 FROM e) SELECT cut::INT AS cut, round(n * {entropy_sql('p0')} - l_n * {entropy_sql('p1')} - (n - l_n) * {entropy_sql('p2')}, 6) AS gain FROM p"


COUNTS = ["n_chars", "n_words", "n_lines"]


def levels(depth: int, least: int = 10) -> str:
    """CTE m: node, depth, n, s, split (0/1) of every node of a tree on the counts."""
    parts = []
    for d in range(depth + 1):
        split = f"(t.node IN (SELECT node FROM b{d}))::INT" if d < depth else "0"
        parts.append(f"SELECT t.node, {d} AS depth, t.n, t.s, {split} AS split FROM (SELECT node, count(*) AS n, sum(y) AS s FROM r{d} GROUP BY node) t")
    return f"WITH {TEXT}, {tree('q', COUNTS, 32, depth, least)}, m AS ({' UNION ALL '.join(parts)})"


ORACLES |= {
    "tree_stop_min_records": levels(2, 100) + " SELECT node::BIGINT AS node_id, n, CASE WHEN split = 1 THEN 'split' ELSE 'leaf' END AS state FROM m",
    "tree_stop_depth": levels(1) + " SELECT node::BIGINT AS node_id, n, CASE WHEN split = 1 THEN 'split' ELSE 'leaf' END AS state FROM m",
    "route_records": levels(2) + " SELECT node::BIGINT AS leaf, n, s::BIGINT AS s FROM m WHERE split = 0",
    "predict_tree": levels(2) + " SELECT round(s::DOUBLE / n, 6) AS score, sum(n)::BIGINT AS n, sum(s)::BIGINT AS ones FROM m WHERE split = 0 GROUP BY 1",
    "wasted_input": levels(2) + " SELECT depth::BIGINT AS depth, sum(n)::BIGINT AS used, (SELECT count(*) FROM q) AS read FROM m WHERE split = 1 GROUP BY 1",
    "semi_frontier": levels(3) + " SELECT node::BIGINT AS node_id, n FROM m WHERE split = 1 AND depth = 2",
    "queue_rebuild": levels(1) + ", o AS (SELECT node, count(*) AS n FROM r1 GROUP BY node HAVING count(*) >= 10 AND min(y) < max(y)) SELECT count(*) AS scan, 0::BIGINT AS local, sum(n)::BIGINT AS n FROM o",
}

STAR_ORDERED = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
STAR_SETS = ["l_linestatus", "l_returnflag", "o_orderpriority", "p_type", "n_name", "part_cluster"]
ORACLES["grouping_sets_stats"] = f"WITH {STAR}, " + ", ".join(cut_list(f"k{i}_", "star", c, 32) for i, c in enumerate(STAR_ORDERED)) + " " + " UNION ALL ".join(
    [f"SELECT {i}::BIGINT AS attr, count(DISTINCT (SELECT count(*) FROM k{i}_ WHERE cut <= {c})) AS bins, count(*) AS n, sum(y)::BIGINT AS s FROM star" for i, c in enumerate(STAR_ORDERED)]
    + [f"SELECT {i + 4}::BIGINT, count(DISTINCT {c}), count(*), sum(y)::BIGINT FROM star" for i, c in enumerate(STAR_SETS)]
)

ORACLES |= {
    "split_guards": f"WITH t AS (SELECT p_size, count(*) AS l_n, sum(p_partkey) AS l_s FROM part GROUP BY 1), tot AS (SELECT sum(l_n) AS n, sum(l_s) AS s FROM t) SELECT p_size, {gain('l_n', 'l_s', 'l_n', 'l_s')} AS no_right, {gain('l_n', 'l_s', '0', '0')} AS no_left, round({gain('n', 's', 'l_n', 'l_s')} / 1e3, 3) AS gain FROM t, tot",
    "cuts_rank_error": f"WITH {cut_list('a', 'lineitem', 'l_extendedprice', 16)} SELECT j, round(16 * (SELECT count(*) FROM lineitem WHERE l_extendedprice < cut) / n::DOUBLE)::BIGINT AS sixteenths, n FROM a, (SELECT count(*) AS n FROM lineitem)",
    "cuts_midpoint": f"WITH {cut_list('a', 'orders', 'o_totalprice', 16)}, e AS (SELECT cut FROM a UNION SELECT min(o_totalprice) FROM orders UNION SELECT max(o_totalprice) FROM orders), m AS (SELECT (cut + lead(cut) OVER (ORDER BY cut)) / 2 AS middle FROM e) SELECT row_number() OVER (ORDER BY middle) AS j, round(middle, 6) AS middle FROM m WHERE middle IS NOT NULL",
    "setop_except": "SELECT event_type, count(*) AS n, sum(user_id)::BIGINT AS users FROM (SELECT event_type, user_id FROM events EXCEPT ALL SELECT event_type, user_id FROM events WHERE user_id % 2 = 0) GROUP BY 1",
    "url_fingerprints": "SELECT count(DISTINCT url) AS urls, count(DISTINCT url) AS fingerprints, 0::BIGINT AS collisions FROM pages",
}

ORACLES |= {
    "split_two_values": f"WITH v AS (SELECT * FROM (VALUES (1.0, 0), (1.0, 0), (2.0, 1), (2.0, 1)) t(x, y)), {along('v', 'x')} SELECT cut::DOUBLE AS cut, l_n::BIGINT AS l_n, l_s::BIGINT AS l_s, n::BIGINT AS n, round({gain('n', 's', 'l_n', 'l_s')}, 6) AS gain FROM e",
    "udtf_candidates": f"WITH c AS (SELECT p_brand, p_size, count(*) AS k, sum(p_partkey) AS t FROM part GROUP BY 1, 2), w AS (SELECT p_brand, row_number() OVER o AS pos, sum(k) OVER o AS l_n, sum(t) OVER o AS l_s, sum(k) OVER b AS n, sum(t) OVER b AS s FROM c WINDOW b AS (PARTITION BY p_brand), o AS (PARTITION BY p_brand ORDER BY p_size)) SELECT p_brand, pos, l_n::BIGINT AS l_n, round({gain('n', 's', 'l_n', 'l_s')} / 1e3, 3) AS gain FROM w WHERE l_n < n",
    "stream_late_rows": ORACLES["stream_tumbling_clicks"],
}


def all_oracles() -> dict[str, str]:
    from grove.oracles_trees import TREES

    return ORACLES | TREES
