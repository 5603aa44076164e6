"""DuckDB statements that say the same as the queries of ``catalogue``; composed from shared CTEs."""

from __future__ import annotations

import re

N_LINES = 14
_LINE_KEY = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"
_F = ", ".join(f"f_{k}" for k in range(N_LINES))
_LIST = "[" + _F + "]"
SPLIT = "CASE WHEN query_id % 10 <= 5 THEN 'train' WHEN query_id % 10 <= 7 THEN 'valid' ELSE 'test' END AS split, (query_id % 5)::INTEGER AS fold, (row_id % 4)::INTEGER AS worker_id"


def graded(score: str, bounds: tuple[float, ...]) -> str:
    return "(" + " + ".join(f"CASE WHEN {score} >= {b}e0 THEN 1 ELSE 0 END" for b in bounds) + ")::INTEGER"


_LINES_SCORE = """(CASE WHEN l_discount >= 0.05e0 THEN 1e0 ELSE 0e0 END) * 1.2e0 * l_quantity / 50e0 + (CASE WHEN p_size <= 20 THEN 1e0 ELSE 0e0 END) * 0.9e0 + 0.6e0 * s_acctbal / 10000e0
  + (CASE WHEN o_totalprice < 200000e0 AND l_tax < 0.04e0 THEN 1e0 ELSE 0e0 END) * 0.5e0 + 0.4e0 * (((7919 * l_orderkey + 104729 * l_linenumber + 31 * l_partkey) % 1000) / 1000e0)"""
_LINES_COLUMNS = ("p_size", "p_retailprice", "regexp_extract(p_brand, '(\\d+)', 1)", "type_rank", "s_acctbal", "s_nationkey", "o_totalprice", "isodow(o_orderdate)", "c_acctbal", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "date_diff('day', o_orderdate::DATE, l_shipdate::DATE)")


def lines_cte(name: str = "lines", query: str = "l_partkey") -> str:
    cols = ", ".join(f"({c})::DOUBLE AS f_{k}" for k, c in enumerate(_LINES_COLUMNS))
    return f"""
{name}_s AS (
  SELECT *, {_LINES_SCORE} AS score FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey
  JOIN customer ON o_custkey = c_custkey JOIN (SELECT p_type, dense_rank() OVER (ORDER BY p_type) AS type_rank FROM (SELECT DISTINCT p_type FROM part)) USING (p_type)
), {name}_r AS (
  SELECT row_number() OVER (ORDER BY {_LINE_KEY}) - 1 AS row_id, ({query})::BIGINT AS query_id, {graded("score", (1.15, 1.6, 2.05, 2.5))} AS label, {cols} FROM {name}_s
), {name} AS (SELECT *, {SPLIT} FROM {name}_r)"""


def wide_cte() -> str:
    return lines_cte("wide", "6 * l_suppkey + 2 * (strpos('ANR', l_returnflag) - 1) + strpos('FO', l_linestatus) - 1")


def events_cte() -> str:
    types = ("click", "error", "purchase", "signup", "view")
    cols = ["value", "k", "hour(ts)", "isodow(ts)", *(f"CASE WHEN event_type = '{t}' THEN 1e0 ELSE 0e0 END" for t in types), "epoch_us(ts) / 1000000e0 - lag(epoch_us(ts) / 1000000e0) OVER (PARTITION BY user_id ORDER BY ts, event_id)"]
    score = """(CASE WHEN event_type IN ('purchase', 'click') THEN 1e0 ELSE 0e0 END) * 0.8e0 + 0.7e0 * least(value, 150e0) / 150e0 + (CASE WHEN k < 30 THEN 1e0 ELSE 0e0 END) * 0.5e0
      + (CASE WHEN hour(ts) BETWEEN 9 AND 17 THEN 1e0 ELSE 0e0 END) * 0.4e0 + 0.4e0 * (((7919 * event_id + 31 * user_id) % 1000) / 1000e0)"""
    return f"""
ev AS (SELECT *, (json_extract_string(props, '$.k'))::DOUBLE AS k FROM events), ev_s AS (SELECT *, {score} AS score FROM ev),
ev_r AS (SELECT event_id AS row_id, user_id AS query_id, {graded("score", (1.0, 1.3, 1.65, 2.0))} AS label, {", ".join(f"({c})::DOUBLE AS f_{i}" for i, c in enumerate(cols))} FROM ev_s),
ev_set AS (SELECT *, {SPLIT} FROM ev_r)"""


def vectors_cte() -> str:
    score = "(CASE WHEN e[1] > 0.05e0 THEN 1e0 ELSE 0e0 END) + (CASE WHEN e[2] < 0 AND e[3] > 0 THEN 1e0 ELSE 0e0 END) * 0.7e0 + 2e0 * abs(e[4]) + 0.3e0 * (((7919 * vec_id) % 1000) / 1000e0)"
    return f"""vec AS (SELECT vec_id, label AS cls, embedding::DOUBLE[] AS e FROM embeddings), vec_set AS (SELECT vec_id AS row_id, cls::BIGINT AS query_id, {graded("(" + score + ")", (0.6, 1.1, 1.4, 1.9))} AS label, e FROM vec)"""


def docs_cte() -> str:
    n = "length(text)::DOUBLE"
    words = "len(list_filter(regexp_split_to_array(text, '[ \\n]'), lambda w: w <> ''))::DOUBLE"
    count = lambda rx: f"len(regexp_extract_all(text, '{rx}'))::DOUBLE"
    lines = "string_split(text, chr(10))"
    cols = ["n_chars::DOUBLE", words, f"len({lines})::DOUBLE", f"{n} / nullif({words}, 0)", f"{count('[0-9]')} / nullif({n}, 0)", f"{count('[.,]')} / nullif({n}, 0)", f"{count('[A-Z]')} / nullif({n}, 0)", f"len(list_distinct({lines}))::DOUBLE / len({lines})::DOUBLE", count("http"), "copies::DOUBLE"]
    return f"""
labelled AS (SELECT * FROM documents JOIN labels USING (doc_id)), copy AS (SELECT md5(text) AS h, count(*) AS copies FROM documents GROUP BY 1),
grp AS (SELECT lang, source, dense_rank() OVER (ORDER BY lang, source) AS query_id FROM (SELECT DISTINCT lang, source FROM labelled)),
doc_set AS (SELECT doc_id AS row_id, query_id, (3 * quality + 1 - toxic)::INTEGER AS label, {", ".join(f"{c} AS f_{k}" for k, c in enumerate(cols))} FROM labelled JOIN copy ON h = md5(text) JOIN grp USING (lang, source))"""


def pairs_cte() -> str:
    cols = ["o_totalprice", "dayofyear(o_orderdate)", "strpos('FOP', o_orderstatus)", "c_acctbal"]
    return f"""ord AS (SELECT o_orderkey AS row_id, o_custkey AS query_id, (5 - substr(o_orderpriority, 1, 1)::INTEGER)::INTEGER AS label, {", ".join(f"({c})::DOUBLE AS f_{k}" for k, c in enumerate(cols))} FROM orders JOIN customer ON o_custkey = c_custkey)"""


def hist_cte(name: str, items: str, bins: int) -> str:
    """Recursive: every group of ``items`` (g, n, x, w, r) takes its n-th item; the last states are ``name`` (g, h)."""
    return f"""
{name}_t AS (
  SELECT g, 0::BIGINT AS n, []::STRUCT(p DOUBLE, m DOUBLE, r DOUBLE)[] AS h FROM (SELECT DISTINCT g FROM {items})
  UNION ALL
  SELECT g, n, CASE WHEN len(a) > {bins} THEN list_concat(list_concat(a[1:k - 1], [{{'p': (a[k].m * a[k].p + a[k + 1].m * a[k + 1].p) / (a[k].m + a[k + 1].m), 'm': a[k].m + a[k + 1].m, 'r': a[k].r + a[k + 1].r}}]), a[k + 2:]) ELSE a END AS h
  FROM (SELECT g, n, a, list_position(d, list_min(d)) AS k FROM (
    SELECT g, n, a, list_transform(range(1, len(a)), lambda i: a[i + 1].p - a[i].p) AS d FROM (
      SELECT t.g, t.n + 1 AS n, list_sort(list_concat(list_filter(t.h, lambda e: e.p <> i.x), [{{'p': i.x, 'm': i.w + coalesce(list_sum(list_transform(list_filter(t.h, lambda e: e.p = i.x), lambda e: e.m)), 0e0), 'r': i.r + coalesce(list_sum(list_transform(list_filter(t.h, lambda e: e.p = i.x), lambda e: e.r)), 0e0)}}])) AS a
      FROM {name}_t t JOIN {items} i ON i.g = t.g AND i.n = t.n + 1)))
), {name} AS (SELECT t.g, t.h FROM {name}_t t JOIN (SELECT g, max(n) AS n FROM {items} GROUP BY g) z ON z.g = t.g AND z.n = t.n),
{name}_b AS (SELECT g, (i - 1)::INTEGER AS bin, h[i].p AS p, h[i].m AS m, h[i].r AS r FROM (SELECT g, h, unnest(range(1, len(h) + 1)) AS i FROM {name}))"""


_STREAM_ORDER = "l_orderkey, l_linenumber, l_partkey, l_extendedprice"
SUPPLIER_ITEMS = f"items AS (SELECT l_suppkey AS g, row_number() OVER (PARTITION BY l_suppkey ORDER BY {_STREAM_ORDER}) AS n, l_extendedprice AS x, 1e0 AS w, l_quantity AS r FROM lineitem)"
PART_ITEMS = SUPPLIER_ITEMS.replace("l_suppkey", "l_partkey")
WORKER_ITEMS = f"witems AS (SELECT l_suppkey * 4 + l_orderkey % 4 AS g, row_number() OVER (PARTITION BY l_suppkey, l_orderkey % 4 ORDER BY {_STREAM_ORDER}) AS n, l_extendedprice AS x, 1e0 AS w, l_quantity AS r FROM lineitem)"
ROUNDED_BINS = "bin, round(p, 6) AS p, m::BIGINT AS m, round(r, 6) AS r"


def merged_workers(bins: int) -> str:
    return f"{WORKER_ITEMS}, {hist_cte('part_h', 'witems', bins)}, items AS (SELECT g // 4 AS g, row_number() OVER (PARTITION BY g // 4 ORDER BY g % 4, bin) AS n, p AS x, m AS w, r FROM part_h_b), {hist_cte('hist', 'items', bins)}"


def pairwise_workers(bins: int) -> str:
    return f"""{WORKER_ITEMS}, {hist_cte('part_h', 'witems', bins)},
two AS (SELECT g // 2 AS g, row_number() OVER (PARTITION BY g // 2 ORDER BY g % 2, bin) AS n, p AS x, m AS w, r FROM part_h_b), {hist_cte('half', 'two', bins)},
items AS (SELECT g // 2 AS g, row_number() OVER (PARTITION BY g // 2 ORDER BY g % 2, bin) AS n, p AS x, m AS w, r FROM half_b), {hist_cte('hist', 'items', bins)}"""


GAPS = """
gaps AS (SELECT *, coalesce(sum(m) OVER w, 0) + m / 2 AS m_left, coalesce(sum(r) OVER w, 0) + r / 2 AS l_left, lead(p) OVER o AS p2, lead(m) OVER o AS m2, lead(r) OVER o AS r2,
  sum(m) OVER e AS m_all, sum(r) OVER e AS l_all, row_number() OVER o AS pos FROM hist_b
  WINDOW o AS (PARTITION BY g ORDER BY p), w AS (PARTITION BY g ORDER BY p ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), e AS (PARTITION BY g))"""


def uniform_cte(k: int) -> str:
    return f"""
tgt AS (SELECT *, j * m_all / {k}e0 AS target, m_left + (m + m2) / 2 AS m_next FROM gaps, (SELECT unnest(range(1, {k})) AS j)),
uni AS (SELECT g, j::INTEGER AS j, CASE WHEN target < m_left OR p2 IS NULL THEN p ELSE p + (p2 - p) * (CASE WHEN m2 = m THEN (target - m_left) / m ELSE (-m + sqrt(greatest(0e0, m * m + (m2 - m) * 2 * (target - m_left)))) / (m2 - m) END) END AS s
  FROM tgt WHERE (target >= m_left AND (p2 IS NULL OR target < m_next)) OR (pos = 1 AND target < m_left))"""


CUM = """
cum AS (SELECT u.g, u.j, u.s, m_all, l_all, m_left + coalesce(x * (2 * m + x * (m2 - m)) / 2, 0) AS m_at, l_left + coalesce(x * (2 * r + x * (r2 - r)) / 2, 0) AS l_at
  FROM (SELECT u.*, b.*, (u.s - b.p) / (b.p2 - b.p) AS x FROM uni u JOIN gaps b ON b.g = u.g AND u.s >= b.p AND (b.p2 IS NULL OR u.s < b.p2)) u)"""
GAIN = "{l} * {l} / {m} + ({L} - {l}) * ({L} - {l}) / ({M} - {m}) - {L} * {L} / {M}"


def gain(l: str, m: str, L: str, M: str) -> str:  # noqa: E741, N803
    return GAIN.format(l=l, m=m, L=L, M=M)


def layer_ctes(rows: str, out: str, n_features: int = N_LINES) -> str:
    """From ``rows`` (row_id, leaf, r, fs): ``out``_best per leaf, and ``out`` with the rows routed one layer on."""
    return f"""
{out}_e AS (SELECT leaf, feature, x, count(*)::DOUBLE AS c, sum(r)::DOUBLE AS v FROM (SELECT leaf, r, unnest(range(0, {n_features})) AS feature, unnest(fs) AS x FROM {rows}) GROUP BY ALL),
{out}_c AS (SELECT leaf, feature, (x + lead(x) OVER w) / 2 AS s, sum(c) OVER w AS m, sum(v) OVER w AS l, sum(c) OVER e AS m_all, sum(v) OVER e AS l_all FROM {out}_e
  WINDOW w AS (PARTITION BY leaf, feature ORDER BY x), e AS (PARTITION BY leaf, feature)),
{out}_g AS (SELECT *, {gain("l", "m", "l_all", "m_all")} AS gain FROM {out}_c WHERE s IS NOT NULL),
{out}_best AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY leaf ORDER BY round(gain, 9) DESC, feature, s) AS pos FROM {out}_g) WHERE pos = 1 AND gain > 0),
{out} AS (SELECT a.row_id, CASE WHEN b.leaf IS NULL THEN a.leaf ELSE 2 * a.leaf + CASE WHEN a.fs[b.feature + 1] < b.s THEN 1 ELSE 2 END END AS leaf, a.r, a.fs FROM {rows} a LEFT JOIN {out}_best b ON b.leaf = a.leaf)"""


def hist_layer_ctes(rows: str, out: str, bins: int, features: int, workers: int = 4) -> str:
    """``layer_ctes`` by histograms: a summary per leaf, feature and worker, merged in worker order, thresholds of
    equal mass, interpolated counts and sums.  For a layer whose leaves are all open."""
    scan = re.sub(r"\b(gaps|tgt|uni|cum|hist_b)\b", rf"{out}_\1", f"{GAPS}, {uniform_cte(bins)}, {CUM}")
    return f"""
{out}_i AS (SELECT (leaf * {features} + f) * {workers} + worker AS g, row_number() OVER (PARTITION BY leaf, f, worker ORDER BY row_id) AS n, x, 1e0 AS w, r
  FROM (SELECT row_id, leaf, row_id % {workers} AS worker, r, unnest(range(0, {features})) AS f, unnest(fs) AS x FROM {rows})), {hist_cte(f"{out}_part", f"{out}_i", bins)},
{out}_j AS (SELECT g // {workers} AS g, row_number() OVER (PARTITION BY g // {workers} ORDER BY g % {workers}, bin) AS n, p AS x, m AS w, r FROM {out}_part_b), {hist_cte(f"{out}_hist", f"{out}_j", bins)}, {scan},
{out}_best AS (SELECT g // {features} AS leaf, g % {features} AS feature, s, gain, m_all FROM (
  SELECT *, row_number() OVER (PARTITION BY g // {features} ORDER BY round(gain, 9) DESC, g, s) AS pos FROM (SELECT *, {gain("l_at", "m_at", "l_all", "m_all")} AS gain FROM {out}_cum WHERE m_at > 0 AND m_at < m_all))
  WHERE pos = 1 AND gain > 0 AND least(m_at, m_all - m_at) >= 1),
{out} AS (SELECT a.row_id, CASE WHEN b.leaf IS NULL THEN a.leaf ELSE 2 * a.leaf + CASE WHEN a.fs[b.feature + 1] < b.s THEN 1 ELSE 2 END END AS leaf, a.r, a.fs FROM {rows} a LEFT JOIN {out}_best b ON b.leaf = a.leaf)"""


def hist_boosted_ctes(trees: int, bins: int, step: float = 0.1) -> str:
    """Trees of two layers from histograms on VECTORS, one after the other; ``h``n has (row_id, label, fs, h) after n trees."""
    out = ["h0 AS (SELECT row_id, label, 0e0 AS h, e AS fs FROM vec_set)"]
    for k in range(trees):
        out.append(f"b{k} AS (SELECT row_id, 0 AS leaf, label - h AS r, fs FROM h{k}), {hist_layer_ctes(f'b{k}', f'b{k}x', bins, 64)}, {hist_layer_ctes(f'b{k}x', f'b{k}y', bins, 64)}")
        out.append(f"h{k + 1} AS (SELECT a.row_id, label, h + {step}e0 * value AS h, a.fs FROM h{k} a JOIN b{k}y z ON z.row_id = a.row_id JOIN (SELECT leaf, avg(r) AS value FROM b{k}y GROUP BY leaf) v ON v.leaf = z.leaf)")
    return ", ".join(out)


TRAIN_ROWS = f"t0 AS (SELECT row_id, 0 AS leaf, label::DOUBLE AS r, {_LIST} AS fs FROM lines WHERE split = 'train')"
WITH = "WITH RECURSIVE "


def tree_ctes(depth: int, first: str = "t0", tag: str = "t") -> str:
    names = [first, *(f"{tag}{k + 1}x" for k in range(depth))]
    return ",".join(layer_ctes(a, b) for a, b in zip(names, names[1:]))


def boosted_ctes(trees: int, depth: int, step: float = 0.1) -> str:
    """Exact trees one after the other over the training rows; ``h``n has (row_id, label, fs, h) after n trees."""
    out = [f"h0 AS (SELECT row_id, label, query_id, 0e0 AS h, {_LIST} AS fs FROM lines WHERE split = 'train')"]
    for k in range(trees):
        out.append(f"b{k} AS (SELECT row_id, 0 AS leaf, label - h AS r, fs FROM h{k})")
        out.append(tree_ctes(depth, f"b{k}", f"b{k}_"))
        last = f"b{k}_{depth}x"
        out.append(f"h{k + 1} AS (SELECT a.row_id, label, query_id, h + {step}e0 * value AS h, a.fs FROM h{k} a JOIN {last} z ON z.row_id = a.row_id JOIN (SELECT leaf, avg(r) AS value FROM {last} GROUP BY leaf) v ON v.leaf = z.leaf)")
    return ", ".join(out)


def metric_ctes(rows: str, k: int = 10) -> str:
    """``err`` and ``ndcg`` by query of ``rows`` (query_id, row_id, label, score)."""
    return f"""
rk AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, row_id) AS rank, row_number() OVER (PARTITION BY query_id ORDER BY label DESC, row_id) AS best, (power(2e0, label) - 1) AS g FROM {rows}),
pst AS (SELECT *, g / 16e0 AS c, exp(coalesce(sum(ln(1 - g / 16e0)) OVER (PARTITION BY query_id ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0e0)) AS past FROM rk),
err AS (SELECT query_id, sum(c * past / rank) AS err FROM pst GROUP BY query_id),
dcg AS (SELECT query_id, sum(CASE WHEN rank <= {k} THEN g / log2(rank + 1) ELSE 0 END) AS d, sum(CASE WHEN best <= {k} THEN g / log2(best + 1) ELSE 0 END) AS i FROM rk GROUP BY query_id),
ndcg AS (SELECT query_id, CASE WHEN i > 0 THEN d / i ELSE 0e0 END AS ndcg FROM dcg)"""


SCORED = "scored AS (SELECT row_id, query_id, label, f_11 * 10 + f_9 / 50 + f_4 / 10000 AS score FROM lines WHERE split = 'test')"
