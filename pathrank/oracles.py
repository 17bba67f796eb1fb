"""DuckDB SQL that repeats the queries: graph derivations, dense ids, and walks replayed by a recursive query."""

from __future__ import annotations

WORD = r"[^\s.,]+"


def _distinct(a: str, b: str, source: str) -> str:
    return f"SELECT DISTINCT a, b FROM (SELECT {a} AS a, {b} AS b FROM {source}) AS raw WHERE a IS NOT NULL AND b IS NOT NULL AND a <> b"


def _beside(table: str) -> str:
    words = f"(SELECT regexp_extract_all(lower(text), '{WORD}') AS w FROM {table})"
    steps = f"(SELECT unnest(list_zip(w[1:len(w)-1], w[2:len(w)])) AS p FROM {words} AS ws WHERE len(w) > 1)"
    return f"(SELECT least(p[1], p[2]) AS x, greatest(p[1], p[2]) AS y FROM {steps} AS ps WHERE p[1] <> p[2]) AS beside"


def _runs(table: str, name: str) -> str:
    words = f"(SELECT {name} AS n, regexp_extract_all(lower(text), '{WORD}') AS w FROM {table})"
    return f"(SELECT DISTINCT n, unnest(list_transform(range(1, len(w) - 6), lambda i: array_to_string(w[i:i+7], ' '))) AS run FROM {words} AS ws WHERE len(w) >= 8)"


_SALES = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_HREF = "(SELECT page_id, 'h' || regexp_extract(url, '://([^/]+)', 1) AS host, 't' || unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages) AS links"
_DOT = "(SELECT a.vec_id AS x, b.vec_id AS y, round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / sqrt(list_dot_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[]) * list_dot_product(b.embedding::DOUBLE[], b.embedding::DOUBLE[])), 9) AS cos FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id)"
_TREES = _distinct("'r' || n_regionkey", "'n' || n_nationkey", "nation") + " UNION ALL " + _distinct("'n' || s_nationkey", "'s' || s_suppkey", "supplier")

#: name: SQL of its key pairs
PAIRS = {
    "supply": _distinct("'s' || l_suppkey", "'p' || l_partkey", "lineitem"),
    "cust_supp": _distinct("'c' || o_custkey", "'s' || l_suppkey", _SALES),
    "cust_part": _distinct("'c' || o_custkey", "'p' || l_partkey", _SALES),
    "copurchase": _distinct("'p' || x.l_partkey", "'p' || y.l_partkey", "(SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) x JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey"),
    "geo": _TREES + " UNION ALL " + _distinct("'n' || c_nationkey", "'c' || c_custkey", "customer"),
    "geo_small": _TREES,
    "trade": _distinct("'n' || least(c_nationkey, s_nationkey)", "'n' || greatest(c_nationkey, s_nationkey)", f"{_SALES} JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey"),
    "user_type": _distinct("'u' || user_id", "'e' || event_type", "events"),
    "user_next": _distinct("'u' || least(user_id, later)", "'u' || greatest(user_id, later)", "(SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS later FROM events) AS led WHERE later IS NOT NULL"),
    "user_key": _distinct("'u' || user_id", "'k' || json_extract_string(props, '$.k')", "events"),
    "words": _distinct("'w' || x", "'w' || y", _beside("documents")),
    "conv_words": _distinct("'w' || x", "'w' || y", _beside("conversations")),
    "doc_word": _distinct("'d' || doc_id", "'w' || w", f"(SELECT doc_id, unnest(regexp_extract_all(lower(text), '{WORD}')) AS w FROM documents) AS dw"),
    "page_href": _distinct("'p' || page_id", "target", _HREF),
    "host_href": _distinct("host", "target", _HREF),
    "host_page": _distinct("'h' || regexp_extract(url, '://([^/]+)', 1)", "'p' || page_id", "pages"),
    "doc_source": _distinct("'d' || doc_id", "'s' || source", "documents"),
    "clean_doc_source": _distinct("'d' || doc_id", "'s' || source", "documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1 AND toxic = 0)"),
    "doc_item": _distinct("'d' || d.n", "'b' || i.n", f"{_runs('documents', 'doc_id')} d JOIN {_runs('benchmark', 'item_id')} i ON d.run = i.run"),
    "vec_knn": _distinct("'v' || least(x, y)", "'v' || greatest(x, y)", f"(SELECT x, y, row_number() OVER (PARTITION BY x ORDER BY cos DESC, y) AS rank FROM {_DOT} AS dots) AS near WHERE rank <= 5"),
}


def graph(pairs: str) -> str:
    """Common table expressions: pairs, ids, e (src, dst), both_ways, deg, adj (v, d, nb)."""
    return f"""pairs AS ({pairs}),
ids AS (SELECT key, row_number() OVER (ORDER BY key) - 1 AS v FROM (SELECT a AS key FROM pairs UNION SELECT b FROM pairs) AS k),
e AS (SELECT DISTINCT least(x.v, y.v) AS src, greatest(x.v, y.v) AS dst FROM pairs JOIN ids x ON x.key = a JOIN ids y ON y.key = b),
both_ways AS (SELECT src AS v, dst AS u FROM e UNION ALL SELECT dst, src FROM e),
adj AS (SELECT v, count(*) AS d, list(u ORDER BY u) AS nb FROM both_ways GROUP BY v)"""


def draw(seed: int, walk: str, tag: str, attempt: str) -> str:
    return f"CAST('0x' || substr(md5(concat_ws('|', '{seed}', {walk}, {tag}, {attempt})), 1, 8) AS BIGINT)"


def seeds(kappa: int, samples: int, seed: int, source: int | None = None, least: int = 1) -> str:
    first = f"{draw(seed, 'range', repr('S'), '0')} % (SELECT count(*) FROM ids)" if source is None else str(source)
    return f"seeds AS (SELECT range AS walk, {least} + {draw(seed, 'range', repr('L'), '0')} % {kappa} AS len, {first} AS source FROM range({samples}))"


def walks(
    pairs: str,
    kappa: int,
    samples: int,
    seed: int = 7,
    max_draws: float = 2.0,
    hub_degree: int = 1 << 62,
    inclusive: bool = False,
    simple: bool = True,
    attempts: int = 64,
    restart: int = 0,
    pattern: list[str] | None = None,
    weights: str | None = None,
    source: int | None = None,
    tight: bool = False,
    least: int = 1,
) -> str:
    """WITH ... up to the expression `w` (walk, len, path, cur), one row per arrival, and `adj`, `ids`, `e`, `seeds`."""
    unseen = "NOT list_contains(path, x)" if simple else "true"
    by_draw = f"list_filter(list_transform(range({attempts}), lambda t: nb[1 + {draw(seed, 'walk', 'len(path)', 't')} % d]), lambda x: {unseen})[1]"
    size = "len(path)"
    compare = "<=" if inclusive else "<"
    rejects = f"(d >= {hub_degree} AND d > {size} OR d > {size} AND d {compare} {max_draws} * (d - {size}{' + 1' if tight else ''}))" if simple else "true"
    left = "list_filter(nb, lambda x: NOT list_contains(path, x))"
    more = ""
    if pattern is not None:
        more = f""",
kinds AS (SELECT v AS kv, substr(key, 1, 1) AS kind FROM ids),
typed AS (SELECT v, list(u ORDER BY u) AS nb, list(kind ORDER BY u) AS ks FROM both_ways JOIN kinds ON kv = u GROUP BY v)"""
        left = f"list_filter(nb, lambda x, i: NOT list_contains(path, x) AND ks[i] = {pattern}[1 + {size} % {len(pattern)}])"
        nxt = f"{left}[1 + {draw(seed, 'walk', size, '0')} % greatest(len({left}), 1)]"
    elif weights is not None:
        more = f""",
wp AS ({weights}),
we AS (SELECT x.v AS p, y.v AS q, weight FROM wp JOIN ids x ON x.key = a JOIN ids y ON y.key = b),
weighed AS (SELECT v, list(u ORDER BY u) AS nb, list(weight ORDER BY u) AS ws FROM (SELECT p AS v, q AS u, weight FROM we UNION ALL SELECT q, p, weight FROM we) AS wb GROUP BY v)"""
        open_ws = "list_transform(nb, lambda x, i: CASE WHEN list_contains(path, x) THEN 0 ELSE ws[i] END)"
        running = f"list_transform({open_ws}, lambda y, j: list_sum({open_ws}[1:j]))"
        nxt = f"nb[list_position(list_transform({running}, lambda z: z > {draw(seed, 'walk', size, '0')} % greatest(list_sum({open_ws}), 1)), true)]"
    else:
        nxt = f"CASE WHEN {rejects} THEN {by_draw} ELSE {left}[1 + {draw(seed, 'walk', size, '0')} % greatest(len({left}), 1)] END"
    if restart:
        nxt = f"CASE WHEN {draw(seed, 'walk', repr('R'), size)} % 100 < {restart} THEN path[1] ELSE {nxt} END"
    lists = "typed" if pattern is not None else "weighed" if weights is not None else "adj"
    return f"""WITH RECURSIVE {graph(pairs)}{more},
{seeds(kappa, samples, seed, source, least)},
w(walk, len, path, cur) AS (
SELECT walk, len, [source], source FROM seeds
UNION ALL
SELECT walk, len, list_append(path, nxt), nxt FROM (SELECT walk, w.len AS len, path, {nxt} AS nxt FROM w JOIN {lists} ON v = cur WHERE len(path) < w.len) AS moved WHERE nxt IS NOT NULL)"""


def walk_rows(*args, **more) -> str:
    return walks(*args, **more) + """
SELECT walk, CAST(max(len) AS INTEGER) AS len, array_to_string(arg_max(path, len(path)), '>') AS path FROM w GROUP BY walk"""


def visit_rows(*args, **more) -> str:
    return walks(*args, **more) + "\nSELECT cur AS v, count(*) AS visits FROM w GROUP BY cur"


def edge_visit_rows(*args, **more) -> str:
    return walks(*args, **more) + """
SELECT least(path[len(path) - 1], cur) AS src, greatest(path[len(path) - 1], cur) AS dst, count(*) AS visits FROM w WHERE len(path) > 1 GROUP BY 1, 2"""


def exact_ctes(pairs: str, kappa: int, edges: bool = False) -> str:
    longest = kappa + edges
    weight = f"least({kappa}, {longest} - len(path) + 1)"
    return f"""WITH RECURSIVE {graph(pairs)},
pre(path, cur, p) AS (
SELECT [v], v, CAST(1 AS DOUBLE) FROM ids
UNION ALL
SELECT list_append(path, u), u, p / len(open) FROM (SELECT path, p, open, unnest(open) AS u FROM (SELECT path, p, list_filter(nb, lambda x: NOT list_contains(path, x)) AS open FROM pre JOIN adj ON v = cur WHERE len(path) < {longest}) AS o) AS moved),
exact AS (SELECT cur AS v, sum(p * {weight} / {kappa}) AS centrality FROM pre GROUP BY cur)"""


def betweenness(pairs: str, limit: int, sources: int | None = None, seed: int = 7) -> str:
    some, scale = "", "2"
    if sources is not None:  # the first ones in a drawn order
        some = f" AND a.s IN (SELECT v FROM ids ORDER BY {draw(seed, 'v', repr('B'), '0')}, v LIMIT {sources})"
        scale = f"2 * (SELECT count(*) FROM ids) / {sources}.0::DOUBLE"
    return f"""WITH RECURSIVE {graph(pairs)},
reach(s, v, d) AS (SELECT v, v, 0 FROM ids UNION SELECT s, u, d + 1 FROM reach r JOIN both_ways b ON b.v = r.v WHERE d < {limit}),
dist AS (SELECT s, v, min(d) AS d FROM reach GROUP BY s, v),
trail(s, v, d) AS (SELECT v, v, 0 FROM ids UNION ALL SELECT t.s, b.u, t.d + 1 FROM trail t JOIN both_ways b ON b.v = t.v JOIN dist x ON x.s = t.s AND x.v = b.u AND x.d = t.d + 1),
sigma AS (SELECT s, v, d, count(*) AS n FROM trail GROUP BY s, v, d),
gain AS (SELECT a.v AS v, sum(CAST(a.n AS DOUBLE) * b.n / c.n) / {scale} AS g FROM sigma a JOIN sigma b ON b.s = a.v JOIN sigma c ON c.s = a.s AND c.v = b.v AND c.d = a.d + b.d WHERE a.d > 0 AND b.d > 0{some} GROUP BY a.v)
SELECT ids.v AS v, round(coalesce(g, 0), 6) AS betweenness FROM ids LEFT JOIN gain ON gain.v = ids.v"""


def tried(pairs: str, kappa: int, samples: int, seed: int, hub_degree: int, shards: int = 4, batch: int = 3, max_draws: float = 2.0) -> str:
    """WITH ... up to `tried` (walk, size, cur, branch, shard, draws): one row per superstep that a walk is worked on, its retries included."""
    size = "len(path)"
    at = f"{draw(seed, 'walk', size, 't')} % d"
    fresh = f"list_filter(range(64), lambda t: nb[1 + {at}] = later)[1]"
    accepted = f"CASE WHEN later IS NULL THEN 1 ELSE 1 + {fresh} END"
    kind = f"CASE WHEN d >= {hub_degree} THEN 'hub' WHEN d > {size} AND d < {max_draws} * (d - {size}) THEN 'reject' WHEN later IS NULL THEN 'dead_end' ELSE 'scan' END"
    return walks(pairs, kappa, samples, seed, max_draws, hub_degree) + f""",
met AS (SELECT w.*, d, nb, {kind} AS branch FROM (SELECT *, lead(cur) OVER (PARTITION BY walk ORDER BY len(path)) AS later FROM w) AS w JOIN adj ON v = cur WHERE len(path) < w.len),
used AS (SELECT *, CASE WHEN branch IN ('hub', 'reject') THEN {accepted} ELSE 1 END AS draws FROM met),
tried AS (SELECT walk, {size} AS size, cur, branch, CASE WHEN branch = 'hub' THEN ({at} + cur % {shards}) % {shards} ELSE 0 END AS shard, CASE WHEN branch = 'reject' THEN least({batch}, draws - t) ELSE 1 END AS draws
FROM (SELECT *, unnest(CASE branch WHEN 'hub' THEN range(draws) WHEN 'reject' THEN range(0, draws, {batch}) ELSE [0] END) AS t FROM used) AS each_try)"""


def whole(sql: str) -> str:
    """A query with common table expressions as a table of its own."""
    return f"SELECT * FROM ({sql}) AS part"
