"""DuckDB SQL for the registered queries, over the same tables. Each is written from the definition of what a query returns
(sums over pairs of rows), not from the engine's plans."""

from __future__ import annotations

from .catalog import CUTS_CUST_PART, CUTS_DOC_TOKEN, CUTS_RATING, LIST, NEIGHBORS, SEED, TAIL_POINTS, THRESHOLD

LINES = "lineitem JOIN orders ON l_orderkey = o_orderkey"


def _tokens(key: str, table: str, text: str) -> str:
    return f"SELECT {key} AS \"user\", t AS item, count(*)::DOUBLE AS value FROM (SELECT {key}, unnest(string_split(lower({text}), ' ')) AS t FROM {table}) WHERE t <> '' GROUP BY 1, 2"


VIEWS = {
    "cust_part": f'SELECT o_custkey AS "user", l_partkey AS item, sum(l_quantity) AS value FROM {LINES} GROUP BY 1, 2',
    "cust_supp": f'SELECT o_custkey AS "user", l_suppkey AS item, sum(l_quantity) AS value FROM {LINES} GROUP BY 1, 2',
    "order_part": 'SELECT l_orderkey AS "user", l_partkey AS item, sum(l_quantity) AS value FROM lineitem GROUP BY 1, 2',
    "cust_brand": f'SELECT o_custkey AS "user", p_brand AS item, sum(l_quantity) AS value FROM {LINES} JOIN part ON l_partkey = p_partkey GROUP BY 1, 2',
    "user_event": 'SELECT user_id AS "user", event_type AS item, count(*)::DOUBLE AS value FROM events GROUP BY 1, 2',
    "user_k": "SELECT user_id AS \"user\", CAST(json_extract_string(props, '$.k') AS BIGINT) AS item, count(*)::DOUBLE AS value FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY 1, 2",
    "doc_token": _tokens("doc_id", "documents", "text"),
    "conv_token": _tokens("conv_id", "conversations", "text"),
    "bench_token": _tokens("item_id", "benchmark", "text"),
    "page_token": _tokens("page_id", "pages", "regexp_replace(html, '<[^>]*>', ' ', 'g')"),
    "dim_vector": 'SELECT d - 1 AS "user", vec_id AS item, x::DOUBLE AS value FROM (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) AS d FROM embeddings)',
    "rating": f'SELECT o_custkey AS "user", l_suppkey AS item, avg(ceil(l_quantity / 10)) AS value FROM {LINES} GROUP BY 1, 2',
}


def r(x: str, digits: int = 6) -> str:
    return f"round({x}, {digits}) + 0.0"


def swap(sql: str) -> str:
    return f'SELECT item AS "user", "user" AS item, value FROM ({sql})'


def cut(sql: str, p: int | None, order: str | None = None) -> str:
    if p is None:
        return sql
    order = order or f"md5(concat_ws('|', '{SEED}', \"user\"::VARCHAR, item::VARCHAR))"
    return f'SELECT "user", item, value FROM ({sql}) QUALIFY row_number() OVER (PARTITION BY "user" ORDER BY {order}, item) <= {p}'


ONE, SQUARE = "count(*)::DOUBLE", "sum(v * v)"
XLX = lambda x: f"(CASE WHEN {x} > 0 THEN ({x}) * ln({x}) ELSE 0 END)"
SHARE = "(m * c / (ni * nj * nj))"
#: Of each measure: preprocessed value, norm, similarity over c, d, ni, nj, m.
MEASURES = {
    "cosine": ("value / nullif(sqrt(square), 0)", "0.0", "d"),
    "pearson": ("CASE WHEN spread > 0 THEN (value - mean) / sqrt(spread) END", "0.0", "d"),
    "euclidean": ("value", SQUARE, "sqrt(greatest(ni + nj - 2 * d, 0))"),
    "common_neighbors": ("1.0", "0.0", "c"),
    "jaccard": ("1.0", ONE, "c / (ni + nj - c)"),
    "manhattan": ("1.0", ONE, "ni + nj - 2 * c"),
    "pmi": ("1.0", ONE, "c / m * ln(c / (ni * nj))"),
    "pmi_standard": ("1.0", ONE, "c / m * ln(m * c / (ni * nj))"),
    "salton_idf": ("1.0", ONE, f"{SHARE} * -ln(nj / m)"),
    "log_odds": ("1.0", ONE, f"CASE WHEN {SHARE} > 0 AND {SHARE} < 1 THEN ln({SHARE} / nullif(1 - {SHARE}, 0)) END"),
    "log_likelihood": ("1.0", ONE, f"greatest(2 * ({XLX('c')} + {XLX('nj - c')} + {XLX('ni - c')} + {XLX('m - ni - nj + c')} - {XLX('nj')} - {XLX('m - nj')} - {XLX('ni')} - {XLX('m - ni')} + {XLX('m')}), 0)"),
    "cosine_binary": ("1.0", ONE, "c / sqrt(ni * nj)"),
    "overlap": ("1.0", ONE, "c / least(ni, nj)"),
    "euclidean_similarity": ("value", SQUARE, "1 / (1 + sqrt(greatest(ni + nj - 2 * d, 0)))"),
    "manhattan_similarity": ("1.0", ONE, "1 / (1 + ni + nj - 2 * c)"),
}
ASYMMETRIC = ("salton_idf", "log_odds")
DISTANCES = ("euclidean", "manhattan")


def sims(view: str, measure: str, extra: str = "") -> str:
    """item_i, item_j, s of all pairs (both directions of an asymmetric measure)."""
    pre, norm, value = MEASURES[measure]
    halves = f"SELECT i AS item_i, j AS item_j, {value} AS s FROM p"
    if measure in ASYMMETRIC:
        halves += f" UNION ALL SELECT j, i, {value} FROM (SELECT i, j, c, d, nj AS ni, ni AS nj, m FROM p)"
    return f"""SELECT * FROM (WITH a AS ({view}),
t AS (SELECT item, sum(value * value) AS square, avg(value) AS mean, var_pop(value) * count(*) AS spread FROM a GROUP BY item),
q AS (SELECT a."user" AS u, a.item, {pre} AS v FROM a JOIN t USING (item)),
n AS (SELECT item, {norm} AS nn FROM q GROUP BY item),
o AS (SELECT x.item AS i, y.item AS j, count(*)::DOUBLE AS c, sum(x.v * y.v) AS d FROM q AS x JOIN q AS y ON x.u = y.u AND x.item < y.item GROUP BY 1, 2),
p AS (SELECT o.*, f.nn AS ni, g.nn AS nj, (SELECT count(DISTINCT "user") FROM a)::DOUBLE AS m FROM o JOIN n AS f ON f.item = i JOIN n AS g ON g.item = j)
{halves})"""


def sim(view: str, measure: str) -> str:
    return f"SELECT item_i, item_j, {r('s')} AS similarity FROM ({sims(view, measure)})"


def top(view: str, measure: str, k: int, threshold: float | None = None) -> str:
    """item, neighbor, s, rank."""
    base = f"({sims(view, measure)})"
    both = f"SELECT item_i AS item, item_j AS neighbor, s FROM {base}" if measure in ASYMMETRIC else f"SELECT unnest([item_i, item_j]) AS item, unnest([item_j, item_i]) AS neighbor, s FROM {base}"
    where = "s IS NOT NULL" + (f" AND s >= {threshold}" if threshold is not None else "")
    way = "ASC" if measure in DISTANCES else "DESC"
    return f"SELECT * FROM (SELECT item, neighbor, s, row_number() OVER (PARTITION BY item ORDER BY round(s, 9) {way}, neighbor) AS rank FROM ({both}) WHERE {where}) WHERE rank <= {k}"


def cooc(view: str) -> str:
    return f'WITH a AS ({view}) SELECT x.item AS item_i, y.item AS item_j, count(*) AS cooc FROM a AS x JOIN a AS y ON x."user" = y."user" AND x.item < y.item GROUP BY 1, 2'


V = VIEWS
SQL: dict[str, str] = {f"inter_{k}": f'SELECT "user", item, {r("value")} AS value FROM ({v})' for k, v in V.items()}
SQL |= {f"sim_{m}": sim(V["order_part" if m == "log_odds" else "cust_supp"], m) for m in MEASURES}
SQL |= {
    "sim_embedding_cosine": sim(V["dim_vector"], "cosine"), "sim_jaccard_brand": sim(V["cust_brand"], "jaccard"), "sim_llr_user_event": sim(V["user_event"], "log_likelihood"),
    "sim_jaccard_shuffled_norms": sim(V["cust_supp"], "jaccard"), "sim_jaccard_broadcast_norms": sim(V["cust_supp"], "jaccard"),
    "sim_user_jaccard": sim(swap(V["cust_brand"]), "jaccard"), "sim_graph_jaccard": sim(V["cust_supp"], "jaccard"), "sim_bruteforce_jaccard": sim(V["cust_brand"], "jaccard"),
    "histories_cust_supp": f"""SELECT "user", count(*)::INTEGER AS length, md5(string_agg(item::VARCHAR || ':' || value::BIGINT::VARCHAR, ',' ORDER BY item)) AS digest FROM ({V['cust_supp']}) GROUP BY 1""",
    "binarize_cust_supp": f'SELECT "user", item, 1.0::DOUBLE AS value FROM ({V["cust_supp"]})',
    "transpose_cust_supp": f'SELECT item AS "user", count(*) AS n, sum(value) AS total FROM ({V["cust_supp"]}) GROUP BY 1',
    "item_stats_cust_supp": f"SELECT item, count(*) AS n_users, {r('sum(value)', 4)} AS total, {r('sum(value * value)', 4)} AS square, {r('avg(value)', 4)} AS mean, {r('var_pop(value) * count(*)', 4)} AS spread FROM ({V['cust_supp']}) GROUP BY 1",
    "user_cooccurrence_user_event": cooc(swap(V["user_event"])),
    "worked_jaccard": sim('SELECT * FROM (VALUES (1, 1::BIGINT, 1.0), (3, 1, 3.0), (1, 2, 2.0), (2, 2, 1.0), (3, 2, 5.0)) AS w("user", item, value)', "jaccard"),
    "sim_jaccard_carried_norms": sim(V["cust_supp"], "jaccard"), "sim_euclidean_carried_norms": sim(V["cust_supp"], "euclidean"),
    "cooccurrence_order_part": cooc(V["order_part"]), "cooccurrence_brand": cooc(V["cust_brand"]), "cooccurrence_cust_part": cooc(V["cust_part"]),
}
SQL |= {f"cooccurrence_{k}": cooc(V["cust_supp"]) for k in ("cust_supp", "selfjoin", "stripes", "blocked", "full", "auto", "rarity", "sequential", "raw", "spread")}
for _name, _view in (("dots_cust_supp", "cust_supp"), ("udtf_pairs", "user_k")):
    SQL[_name] = f"WITH a AS ({V[_view]}) SELECT x.item AS item_i, y.item AS item_j, count(*) AS cooc, {r('sum(x.value * y.value)')} AS dot FROM a AS x JOIN a AS y ON x.\"user\" = y.\"user\" AND x.item < y.item GROUP BY 1, 2"
_fused = ["jaccard", "manhattan", "pmi", "log_likelihood"]
SQL["sim_fused"] = "SELECT item_i, item_j, " + ", ".join(f"{r(f'{m}.s')} AS {m}" for m in _fused) + f" FROM ({sims(V['cust_supp'], _fused[0])}) AS {_fused[0]} " + " ".join(f"JOIN ({sims(V['cust_supp'], m)}) AS {m} USING (item_i, item_j)" for m in _fused[1:])

# thinning
SQL["threshold_jaccard"] = SQL["pruned_jaccard"] = f"SELECT item_i, item_j, {r('s')} AS similarity FROM ({sims(V['cust_part'], 'jaccard')}) WHERE s >= 0.1"
SQL["pruned_doc_token"] = f"SELECT count(*) AS pairs, {r('sum(s)', 3)} AS total FROM ({sims(V['doc_token'], 'jaccard')}) WHERE s >= 0.5"
SQL["topk_jaccard_brand"] = f"SELECT item, neighbor, {r('s')} AS similarity, rank::INTEGER AS rank FROM ({top(V['cust_brand'], 'jaccard', 5)})"
SQL["topk_pearson_cut"] = f"SELECT item, neighbor, {r('s')} AS similarity, rank::INTEGER AS rank FROM ({top(cut(V['rating'], 20), 'pearson', 50, THRESHOLD)})"
SQL["top_pairs"] = f"SELECT item_i, item_j, {r('s')} AS similarity FROM ({sims(V['cust_part'], 'jaccard')}) ORDER BY round(s, 9) DESC, item_i, item_j LIMIT 100"
SQL |= {f"topk_{m}": f"SELECT item, neighbor, {r('s')} AS similarity, rank::INTEGER AS rank FROM ({top(V['cust_supp'], m, 10)})" for m in ("cosine", "euclidean", "jaccard", "salton_idf")}

# cut
SQL["cut_cust_part_p30"] = cut(V["cust_part"], 30)
SQL["cut_doc_token_p100"] = cut(V["doc_token"], 100)
SQL["cut_strongest"] = cut(V["cust_part"], 30, "value DESC")
SQL["cut_latest"] = f'SELECT "user", item, value FROM (SELECT o_custkey AS "user", l_partkey AS item, sum(l_quantity) AS value, max(l_shipdate) AS d FROM {LINES} GROUP BY 1, 2) QUALIFY row_number() OVER (PARTITION BY "user" ORDER BY d DESC, item) <= 10'
SQL["cut_items_p100"] = f"SELECT \"user\", item, value FROM ({V['cust_supp']}) QUALIFY row_number() OVER (PARTITION BY item ORDER BY md5(concat_ws('|', '{SEED}', \"user\"::VARCHAR, item::VARCHAR)), \"user\") <= 100"
SQL["cost_by_cut"] = f'WITH h AS (SELECT count(*) AS h FROM ({V["doc_token"]}) GROUP BY "user") ' + " UNION ALL ".join(
    f"SELECT {p}::INTEGER AS p, sum({x})::DOUBLE AS interactions, sum({x} * ({x} - 1) / 2)::DOUBLE AS emissions, (count(*) * {p} * {p})::DOUBLE AS bound FROM h" for p, x in [*((p, f"least(h, {p})::DOUBLE") for p in CUTS_DOC_TOKEN), (0, "h::DOUBLE")]
)
_cp = V["cust_part"]
SQL["cut_sensitivity_cust_part"] = f"WITH a AS ({_cp}), k AS (SELECT item, row_number() OVER (ORDER BY count(*) DESC, item)::INTEGER AS rank FROM a GROUP BY item) " + " UNION ALL ".join(
    f'SELECT {p or 0}::INTEGER AS p, rank, item, {r("coalesce(n, 0) / m")} AS probability FROM k LEFT JOIN (SELECT item, count(*) AS n FROM ({cut("SELECT * FROM a", p)}) GROUP BY item) USING (item), (SELECT count(DISTINCT "user")::DOUBLE AS m FROM ({cut("SELECT * FROM a", p)}))' for p in [*CUTS_CUST_PART, None]
)
SQL["cut_sensitivity_doc_token"] = f"WITH a AS ({V['doc_token']}), k AS (SELECT item, count(*) AS before FROM a GROUP BY item) " + " UNION ALL ".join(
    f"SELECT {p or 0}::INTEGER AS p, {r('corr(before, coalesce(n, 0))')} AS correlation FROM k LEFT JOIN (SELECT item, count(*) AS n FROM ({cut('SELECT * FROM a', p)}) GROUP BY item) USING (item)" for p in [*CUTS_DOC_TOKEN, None]
)

# recommendation
SQL["score_item_based"] = SQL["score_user_based"] = f'WITH a AS ({V["cust_brand"]}), s AS (SELECT x.item AS i, y.item AS j, count(*) AS c FROM a AS x JOIN a AS y ON x."user" = y."user" GROUP BY 1, 2) SELECT "user", j AS item, sum(c)::BIGINT AS score FROM a JOIN s ON item = i GROUP BY 1, 2'
WEIGHTED = "sum(s * v) / nullif(sum(abs(s)), 0)"


def ranked(scored: str, n: int) -> str:
    return f'SELECT "user", item, {r("score", 8)} AS score, rank::INTEGER AS rank FROM (SELECT *, row_number() OVER (PARTITION BY "user" ORDER BY round(score, 9) DESC, item) AS rank FROM ({scored}) WHERE score IS NOT NULL) WHERE rank <= {n}'


def scored(inter: str, neighbors: str, estimate: str = WEIGHTED, unseen: bool = True) -> str:
    seen = f'WHERE NOT EXISTS (SELECT 1 FROM ({inter}) AS b WHERE b."user" = z."user" AND b.item = z.item)' if unseen else ""
    return f'SELECT * FROM (SELECT a."user", k.item, {estimate} AS score FROM (SELECT "user", item, value AS v FROM ({inter})) AS a JOIN ({neighbors}) AS k ON a.item = k.neighbor GROUP BY 1, 2) AS z {seen}'


_near = top(_cp, "jaccard", NEIGHBORS)
SQL |= {k: ranked(scored(_cp, _near), LIST) for k in ("recommend_broadcast", "recommend_repartition", "recommend_unseen")}
SQL["recommend_all_items"] = ranked(scored(_cp, _near, unseen=False), LIST)
SQL["recommend_sum"] = ranked(scored(_cp, _near, "sum(s * v)"), LIST)
SQL["recommend_diversified"] = ranked(f'SELECT "user", z.item, score FROM ({scored(_cp, _near)}) AS z JOIN part ON p_partkey = z.item QUALIFY row_number() OVER (PARTITION BY "user", p_brand ORDER BY round(score, 9) DESC, z.item) <= 1', LIST)
SQL["recommend_filtered_docs"] = f"WITH docs AS ({swap(V['doc_token'])}) " + ranked(f"SELECT * FROM ({scored('SELECT * FROM docs', top('SELECT * FROM docs', 'jaccard', 10))}) WHERE item IN (SELECT doc_id FROM labels WHERE toxic = 0)", 5)
SQL["recommend_own_code"] = f'SELECT "user", item, {r("score", 8)} AS score FROM ({scored(V["cust_supp"], top(V["cust_supp"], "jaccard", NEIGHBORS), "max(s * v)")})'
_old, _new = f'SELECT * FROM ({_cp}) WHERE "user" % 10 <> 0', f'SELECT * FROM ({_cp}) WHERE "user" % 10 = 0'
SQL["recommend_new_users"] = ranked(scored(_new, top(_old, "jaccard", NEIGHBORS)), LIST)
_cb = V["cust_brand"]
_near5 = top(_cb, "jaccard", 5)
SQL["explain_recommendation"] = f"""WITH a AS ({_cb}), k AS ({_near5}), l AS ({ranked(scored('SELECT * FROM a', 'SELECT * FROM k'), 3)})
SELECT "user", item, reason, {r('s')} AS similarity, {r('value')} AS value, n::INTEGER AS reason_rank FROM (
SELECT l."user", l.item, k.neighbor AS reason, k.s, a.value, row_number() OVER (PARTITION BY l."user", l.item ORDER BY round(abs(k.s * a.value), 9) DESC, k.neighbor) AS n
FROM l JOIN k ON k.item = l.item JOIN a ON a."user" = l."user" AND a.item = k.neighbor) WHERE n <= 2"""

_parts = [f'SELECT "user", item, {w} * coalesce(score / nullif(max(abs(score)) OVER (PARTITION BY "user"), 0), 0) AS score FROM (SELECT *, row_number() OVER (PARTITION BY "user" ORDER BY round(score, 9) DESC, item) AS rank FROM ({scored(_cb, top(_cb, m, 5), unseen=False)}) WHERE score IS NOT NULL) WHERE rank <= 25' for m, w in (("jaccard", 0.7), ("cosine", 0.3))]
SQL["blend_measures"] = ranked('SELECT "user", item, sum(score) AS score FROM (' + " UNION ALL ".join(_parts) + ") GROUP BY 1, 2", 5)

# prediction
_rt = V["rating"]
_draw = f"md5(concat_ws('|', '{SEED}', \"user\"::VARCHAR, item::VARCHAR))"
_drawn = f"SELECT *, row_number() OVER (PARTITION BY \"user\" ORDER BY {_draw}, item) AS k, count(*) OVER (PARTITION BY \"user\") AS h FROM ({{}})"
_held = "k <= floor(h * 0.2::DOUBLE)"


def train(view: str, held: str = _held) -> str:
    return f'SELECT "user", item, value FROM ({_drawn.format(view)}) WHERE NOT ({held})'


def test(view: str, held: str = _held) -> str:
    return f'SELECT "user", item, value FROM ({_drawn.format(view)}) WHERE {held}'


def _bucket(*keys: str) -> str:
    key = ", ".join(f"{k}::VARCHAR" for k in keys)
    return f"(('0x' || substr(md5(concat_ws('|', '{SEED}', {key})), 1, 7))::BIGINT % 1000)"


_modes = {"within_user": _held, "by_rating": f"{_bucket(chr(34) + 'user' + chr(34), 'item')} < 200", "by_user": f"{_bucket(chr(34) + 'user' + chr(34))} < 200 AND {_bucket(chr(34) + 'user' + chr(34), 'item')} < 500"}
SQL |= {f"split_{k}": f"SELECT CASE WHEN {x} THEN 'test' ELSE 'train' END AS part, count(*) AS n, sum(item)::BIGINT AS items, {r('sum(value)', 3)} AS total FROM ({_drawn.format(_rt)}) GROUP BY 1" for k, x in _modes.items()}


def biases(rows: str) -> str:
    """CTEs mu, bi, bu over rows named by a table."""
    return f"""mu AS (SELECT avg(value) AS mu FROM {rows}), bi AS (SELECT item, avg(value - mu) AS b FROM {rows}, mu GROUP BY item),
bu AS (SELECT "user", avg(value - mu - bi.b) AS b FROM {rows} JOIN bi USING (item), mu GROUP BY "user")"""


SQL["biases_user"] = f'WITH a AS ({_rt}), {biases("a")} SELECT "user", {r("b")} AS bias FROM bu'
SQL["biases_item"] = f'WITH a AS ({_rt}), {biases("a")} SELECT item, {r("b")} AS bias FROM bi'
BASE = "mu + coalesce(bu.b, 0) + coalesce(bi.b, 0)"
JOINS = 'LEFT JOIN bu ON bu."user" = x."user" LEFT JOIN bi ON bi.item = x.item, mu'
SQL["predict_baseline"] = f'WITH a AS ({train(_rt)}), {biases("a")} SELECT x."user", x.item, {r(BASE)} AS baseline FROM ({test(_rt)}) AS x {JOINS}'


def predicted(known: str, asked: str, k: int, weight: str = "sum(s)", measure: str = "pearson", threshold: float = THRESHOLD) -> str:
    """user, item, actual, baseline, predicted, n_neighbors."""
    return f"""SELECT * FROM (WITH a AS ({known}), {biases("a")},
nb AS ({top('SELECT * FROM a', measure, k, threshold)}),
e AS (SELECT x."user", x.item, x.value - ({BASE}) AS v FROM a AS x {JOINS}),
q AS ({asked}),
t AS (SELECT q."user", q.item, sum(s * v) / nullif({weight}, 0) AS term, count(*) AS n FROM q JOIN nb ON nb.item = q.item JOIN e ON e."user" = q."user" AND e.item = nb.neighbor GROUP BY 1, 2)
SELECT x."user", x.item, x.value AS actual, {BASE} AS baseline, {BASE} + coalesce(term, 0) AS predicted, coalesce(n, 0) AS n_neighbors FROM q AS x LEFT JOIN t ON t."user" = x."user" AND t.item = x.item {JOINS})"""


_pred = predicted(train(_rt), test(_rt), 50)
SQL["predict_neighborhood"] = f'SELECT "user", item, n_neighbors, {r("actual")} AS actual, {r("baseline")} AS baseline, {r("predicted")} AS predicted FROM ({_pred})'
SQL["baseline_local_knn"] = f'SELECT "user", item, {r("predicted")} AS predicted FROM ({_pred})'
SQL["predict_user_based"] = f'SELECT item AS "user", "user" AS item, n_neighbors, {r("predicted", 4)} AS predicted FROM ({predicted(swap(train(_rt)), swap(test(_rt)), 50, threshold=0.1)})'
SQL["prediction_quality"] = f"SELECT count(*) AS n, count(*) FILTER (n_neighbors = 0) AS no_neighbor, {r('avg(n_neighbors)')} AS mean_neighbors, count(*) FILTER (predicted IS NULL) AS null_predictions FROM ({_pred})"
ERRORS = f"{r('avg(abs(actual - predicted))')} AS mae, {r('sqrt(avg((actual - predicted) * (actual - predicted)))')} AS rmse, {r('avg(CASE WHEN n_neighbors > 0 THEN 1.0 ELSE 0.0 END)')} AS coverage"
SQL["errors_of_methods"] = " UNION ALL ".join(
    f"SELECT '{name}' AS method, count(*) AS n, {ERRORS} FROM ({rows})"
    for name, rows in (
        ("bias_only", f"SELECT actual, baseline AS predicted, 0 AS n_neighbors FROM ({_pred})"),
        ("global_mean", f"SELECT value AS actual, mu AS predicted, 0 AS n_neighbors FROM ({test(_rt)}), (SELECT avg(value) AS mu FROM ({train(_rt)}))"),
        ("neighborhood", _pred),
        ("neighborhood_abs", predicted(train(_rt), test(_rt), 50, "sum(abs(s))")),
    )
)


def curve(k: int, held: str = _held) -> str:
    return " UNION ALL ".join(f"SELECT {p or 0}::INTEGER AS p, (SELECT count(*) FROM ({cut(train(_rt, held), p)})) AS interactions, {ERRORS} FROM ({predicted(cut(train(_rt, held), p), test(_rt, held), k)})" for p in [*CUTS_RATING, None])


SQL["mae_by_cut"] = f"SELECT p, interactions, mae FROM ({curve(80)})"
SQL["mae_rmse_by_cut"] = curve(50)
SQL["mae_by_cut_of_users"] = curve(80, _modes["by_user"])
SQL["errors_by_user"] = f'SELECT "user", count(*) AS n, {r("max(abs(actual - predicted))", 4)} AS error FROM ({_pred}) GROUP BY 1'
SQL["recommend_baseline_weighted"] = f"""WITH a AS ({_rt}), {biases("a")}, nb AS ({top('SELECT * FROM a', 'pearson', NEIGHBORS, THRESHOLD)}),
e AS (SELECT x."user", x.item, x.value - ({BASE}) AS v FROM a AS x {JOINS}),
z AS (SELECT e."user", nb.item, {WEIGHTED} AS term FROM e JOIN nb ON e.item = nb.neighbor GROUP BY 1, 2),
w AS (SELECT x."user", x.item, term + {BASE} AS score FROM z AS x {JOINS})
{ranked('SELECT * FROM w WHERE NOT EXISTS (SELECT 1 FROM a WHERE a."user" = w."user" AND a.item = w.item)', LIST)}"""
_tr = train(_cp)
SQL["ranking_metrics"] = f"""WITH tr AS ({_tr}), te AS ({test(_cp)}), l AS ({ranked(scored('SELECT * FROM tr', top('SELECT * FROM tr', 'jaccard', NEIGHBORS)), LIST)}),
w AS (SELECT te."user", count(*) AS wanted, count(l.item) AS hits FROM te LEFT JOIN l ON l."user" = te."user" AND l.item = te.item GROUP BY 1)
SELECT count(*) AS users, {r(f'avg(hits / {LIST}.0::DOUBLE)')} AS precision, {r('avg(hits / wanted)')} AS recall, (SELECT count(DISTINCT item) FROM l) AS catalog FROM w"""

# cost
_six = ("cust_part", "cust_supp", "order_part", "user_event", "user_k", "doc_token")
SQL["pair_cost_views"] = " UNION ALL ".join(
    f"SELECT count(*) AS users, sum(h)::BIGINT AS interactions, sum(h * h)::DOUBLE AS cost_sq, sum(h * (h - 1) / 2)::DOUBLE AS emissions, max(h)::BIGINT AS max_history, count(*) * 900.0::DOUBLE AS bound, '{v}' AS view FROM (SELECT least(count(*), 30)::DOUBLE AS h FROM ({V[v]}) GROUP BY \"user\")" for v in _six
)
SQL["growth_emissions"] = f'WITH h AS (SELECT "user", count(*)::DOUBLE AS h FROM ({_cp}) GROUP BY 1) ' + " UNION ALL ".join(f'SELECT {n}::INTEGER AS step, count(*) AS users, sum(h * (h - 1) / 2) AS emissions FROM h WHERE "user" % 9 < {n}' for n in range(1, 10))
SQL["density_views"] = " UNION ALL ".join(f"SELECT count(*) AS interactions, count(DISTINCT \"user\") AS users, count(DISTINCT item) AS items, {r('count(*)::DOUBLE / (count(DISTINCT chr(34)) * 0 + count(DISTINCT u) * count(DISTINCT item))', 9)} AS density, '{v}' AS view FROM (SELECT *, \"user\" AS u FROM ({V[v]}))" for v in _six).replace("count(DISTINCT chr(34)) * 0 + ", "")
SQL |= {f"tail_curve_{v}": f'WITH h AS (SELECT count(*) AS h FROM ({V[v]}) GROUP BY "user") ' + " UNION ALL ".join(f"SELECT {n}::INTEGER AS n, {r(f'avg(CASE WHEN h > {n} THEN 1.0 ELSE 0.0 END)')} AS share FROM h" for n in TAIL_POINTS) for v in ("doc_token", "cust_part", "order_part", "user_k")}

# around
_people = f'SELECT c_mktsegment, n_name, value FROM ({_rt}) JOIN customer ON "user" = c_custkey JOIN nation ON c_nationkey = n_nationkey'
SQL |= {f"cohort_{how}": f"SELECT c_mktsegment, n_name, grouping(c_mktsegment, n_name)::BIGINT AS level, count(*) AS n, {r('avg(value)')} AS mean FROM ({_people}) GROUP BY {by}" for how, by in (("rollup", "ROLLUP (c_mktsegment, n_name)"), ("cube", "CUBE (c_mktsegment, n_name)"), ("grouping_sets", "GROUPING SETS ((c_mktsegment), (n_name), ())"))}
SQL["asof_last_order"] = "SELECT e.event_id, e.user_id, o.o_orderkey FROM events AS e ASOF LEFT JOIN (SELECT o_custkey, o_orderdate, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2) AS o ON e.user_id = o.o_custkey AND e.ts >= o.o_orderdate"
_sec = "floor(epoch_us(ts) / 1000000)::BIGINT"
SQL["session_windows"] = f"""WITH e AS (SELECT user_id, event_id, {_sec} AS s FROM events), g AS (SELECT *, CASE WHEN s - lag(s) OVER w > 3600 OR lag(s) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM e WINDOW w AS (PARTITION BY user_id ORDER BY s, event_id)),
n AS (SELECT user_id, s, sum(fresh) OVER (PARTITION BY user_id ORDER BY s, event_id)::BIGINT AS session FROM g) SELECT user_id, session, count(*) AS n, min(s) AS began, max(s) AS ended FROM n GROUP BY 1, 2"""
SQL["range_join_sessions"] = f"WITH e AS (SELECT user_id, event_id, event_type, {_sec} AS s FROM events) SELECT b.event_id AS buy_id, count(*) AS n FROM e JOIN e AS b ON b.user_id = e.user_id AND e.s >= b.s AND e.s < b.s + 36000 WHERE b.event_type = 'purchase' GROUP BY 1"
SQL["tumbling_counts"] = "SELECT (epoch_us(ts) // 86400000000) * 86400000000 AS start_us, event_type, count(*) AS n FROM events GROUP BY 1, 2"
SQL["sliding_counts"] = "SELECT (epoch_us(ts) // 86400000000 - k) * 86400000000 AS start_us, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1"
_a, _b = (f"SELECT item, neighbor FROM ({top(V['cust_supp'], m, 5)})" for m in ("jaccard", "cosine_binary"))
SQL |= {"set_union": f"{_a} UNION ALL {_b}", "set_intersect": f"{_a} INTERSECT ALL {_b}", "set_except": f"{_a} EXCEPT ALL {_b}"}
SQL["streaming_cooccurrence"] = cooc(V["user_k"])
