"""The driver queries of this subpackage, and the SQL that says the same where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .code_search import code_search
from .kn_quality import quality_scores
from .near_vectors import near_vectors
from .quote_threads import reply_ordered
from .secret_scan import secret_spans
from .shingle_join import shingle_components
from .slack_packing import packed_sequences
from .source_mixing import mix_sources, word_tokens
from .token_counts import token_counts
from .url_rules import url_verdicts

#: Folder of the public vocabulary files; None asks the installed package that holds them.
TOKENIZER_FOLDER: str | None = None


def vocabulary(name: str) -> str:
    if TOKENIZER_FOLDER:
        return f"{TOKENIZER_FOLDER}/{name}"
    from histboost import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_near_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(table(spark, sf_dir, "embeddings"))


def op2_code_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return code_search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


#: Mixing: four domains by the source's number, integer weights by level, budget as a share of all tokens.
DOMAINS = ("reference", "forum", "code", "news")
MIX_WEIGHTS = {"domain": {"reference": 4, "forum": 3, "code": 2, "news": 1}, "lang": {"en": 5, "de": 2, "fr": 2, "es": 1}, "source": {}}


def source_domain() -> Column:
    number = F.expr("try_cast(regexp_extract(source, '([0-9]+)$', 1) AS int)")
    return F.when(number.isNull(), "other").otherwise(F.element_at(F.array(*map(F.lit, DOMAINS)), (F.floor(number / 5) % len(DOMAINS) + 1).cast("int")))


def op3_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents"), source_domain(), word_tokens(F.col("text")), F.expr("total * 6 div 10"), MIX_WEIGHTS)


def op4_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_verdicts(table(spark, sf_dir, "pages"))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op6_secret_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_spans(table(spark, sf_dir, "documents"), vocabulary=vocabulary("byte_bpe_50k.json"))


def op7_slack_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed_sequences(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op8_quote_threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reply_ordered(table(spark, sf_dir, "conversations"))


def op9_shingle_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shingle_components(table(spark, sf_dir, "documents"), width=4, percent=85)


def op10_kn_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = (op1_near_vectors, op2_code_search, op3_source_mixing, op4_url_rules, op5_token_counts, op6_secret_spans, op7_slack_packing, op8_quote_threads, op9_shingle_join, op10_kn_quality)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {"op1_near_vectors": NEAR_VECTORS_SQL, "op3_source_mixing": mixing_sql(), "op4_url_rules": URL_RULES_SQL, "op8_quote_threads": QUOTE_THREADS_SQL}


def mixing_sql(epochs: int = 4, seed: int = 11) -> str:
    def weight(level: str) -> str:
        cases = " ".join(f"WHEN {level} = '{k}' THEN {v}" for k, v in MIX_WEIGHTS[level].items())
        return f"CASE {cases} ELSE 1 END" if cases else "1"

    def level(name: str, nodes: str, parent: str, child: str) -> str:
        part = f"PARTITION BY {parent}" if parent else ""
        return f"""
{name}_a AS (
  SELECT *, (budget - coalesce(sum(capacity) OVER ({part} ORDER BY capacity::DOUBLE / weight::DOUBLE, {child} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
    / (sum(weight) OVER ({part} ORDER BY capacity::DOUBLE / weight::DOUBLE, {child} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS rate FROM {nodes}
), {name} AS (
  SELECT * EXCLUDE (budget), CASE WHEN capacity <= weight * rate THEN capacity
    ELSE floor(weight * max(CASE WHEN capacity > weight * rate THEN rate END) OVER ({part}))::BIGINT END AS share FROM {name}_a
)"""

    domain = " ".join(f"WHEN n // 5 % {len(DOMAINS)} = {k} THEN '{d}'" for k, d in enumerate(DOMAINS))
    return rf"""
WITH d AS (
  SELECT doc_id, CASE WHEN n IS NULL THEN 'other' {domain} END AS domain, lang, source, n_tokens FROM (
    SELECT doc_id, coalesce(lang, '') AS lang, coalesce(source, '') AS source, try_cast(regexp_extract(source, '([0-9]+)$', 1) AS INTEGER) AS n,
      len(regexp_extract_all(coalesce(text, ''), '[^ 	-
]+'))::BIGINT AS n_tokens FROM documents)
), leaf AS (SELECT domain, lang, source, sum(n_tokens)::BIGINT AS tokens, (sum(n_tokens) * {epochs})::BIGINT AS capacity FROM d GROUP BY ALL),
n1 AS (SELECT domain, sum(capacity)::BIGINT AS capacity, ({weight("domain")})::BIGINT AS weight, (SELECT sum(tokens)::BIGINT * 6 // 10 FROM leaf) AS budget FROM leaf GROUP BY domain),
{level("l1", "n1", "", "domain")},
n2 AS (SELECT x.*, l1.share AS budget FROM (SELECT domain, lang, sum(capacity)::BIGINT AS capacity, ({weight("lang")})::BIGINT AS weight FROM leaf GROUP BY ALL) x JOIN l1 USING (domain)),
{level("l2", "n2", "domain", "lang")},
n3 AS (SELECT x.*, l2.share AS budget FROM (SELECT *, ({weight("source")})::BIGINT AS weight FROM leaf) x JOIN l2 USING (domain, lang)),
{level("l3", "n3", "domain, lang", "source")},
plan AS (SELECT domain, lang, source, whole, share - whole * tokens AS rest FROM (SELECT *, CASE WHEN tokens > 0 THEN share // tokens ELSE 0 END AS whole FROM l3)),
placed AS (
  SELECT *, coalesce(sum(n_tokens) OVER (PARTITION BY domain, lang, source ORDER BY md5('{seed}:' || whole || ':' || doc_id), doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS start
  FROM d JOIN plan USING (domain, lang, source)
), epochs AS (SELECT unnest(generate_series(0, {epochs}))::INTEGER AS epoch)
SELECT doc_id, domain, lang, source, epoch, n_tokens, CASE WHEN epoch = whole THEN least(n_tokens, rest - start) ELSE n_tokens END AS take_tokens
FROM placed JOIN epochs ON epoch < whole OR (epoch = whole AND start < rest)
"""


URL_RULES_SQL = r"""
WITH u AS (
  SELECT page_id, translate(CASE WHEN contains(url, '://') THEN regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1) ELSE '' END, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    CASE WHEN contains(url, '://') THEN regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1) ELSE '' END AS path FROM pages
), r AS (
  SELECT *, CASE
    WHEN ends_with('.' || host, '.example.com') AND starts_with(path, '/en/7') THEN 'example.com/en/7'
    WHEN ends_with('.' || host, '.example.net') AND starts_with(path, '/de/8') THEN 'example.net/de/8'
    WHEN ends_with('.' || host, '.com') AND starts_with(path, '/en/') THEN 'com/en/'
    WHEN ends_with('.' || host, '.net') AND starts_with(path, '/de/') THEN 'net/de/'
    WHEN ends_with('.' || host, '.org') AND starts_with(path, '/es/') THEN 'org/es/' END AS rule FROM u
)
SELECT page_id, coalesce(host, '') AS host, coalesce(path, '') AS path, rule, CASE
    WHEN rule IN ('example.com/en/7', 'net/de/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block'
    WHEN contains(host, 'casino') OR contains(host, 'cheap-pills') OR contains(host, 'free-bets') OR contains(path, '/wp-login') THEN 'block' ELSE 'allow' END AS verdict
FROM r
"""

QUOTE_THREADS_SQL = r"""
WITH RECURSIVE m AS (SELECT row_number() OVER () AS rid, conv_id, turn, role, coalesce(text, '') AS text FROM conversations),
raw AS (SELECT rid, generate_subscripts(l, 1) AS i, unnest(l) AS x FROM (SELECT rid, string_split(translate(text, chr(1) || chr(2) || chr(13), '  '), chr(10)) AS l FROM m)),
lines AS (
  SELECT rid, i, length(regexp_replace(regexp_extract(x, '^[ 	]*>[ 	>]*'), '[ 	]', '', 'g')) AS level,
    trim(regexp_replace(regexp_replace(x, '^[ 	]*>[ 	>]*', ''), '[ 	-
]+', ' ', 'g')) AS line FROM raw
), kept AS (SELECT * FROM lines WHERE NOT (level = 0 AND regexp_matches(line, '^On .+ wrote:[ 	]*$'))),
flags AS (SELECT *, CASE WHEN line = '' THEN 0 WHEN level IS DISTINCT FROM lag(level) OVER w OR lag(line) OVER w = '' THEN 1 ELSE 0 END AS starts FROM kept WINDOW w AS (PARTITION BY rid ORDER BY i)),
runs AS (SELECT *, sum(starts) OVER (PARTITION BY rid ORDER BY i) AS run FROM flags),
passage AS (SELECT rid, run, min(level) AS level, md5(translate(string_agg(line, ' ' ORDER BY i), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS hash FROM runs WHERE line <> '' GROUP BY rid, run),
each AS (SELECT m.conv_id, m.turn, p.level, p.hash FROM passage p JOIN m USING (rid) WHERE m.conv_id IS NOT NULL AND m.turn IS NOT NULL),
wrote AS (SELECT conv_id, hash, min(turn) AS origin FROM each WHERE level = 0 GROUP BY ALL),
found AS (SELECT DISTINCT q.conv_id, q.turn, q.level, q.hash, w.origin FROM each q JOIN wrote w USING (conv_id, hash) WHERE q.level > 0 AND w.origin < q.turn),
links AS (SELECT conv_id, turn, arg_min(origin, level * 1e12::DOUBLE - origin) AS parent_turn, count(DISTINCT hash) AS n_linked FROM found GROUP BY ALL),
up AS (
  SELECT conv_id, turn, parent_turn AS root_turn, 1 AS depth FROM links
  UNION ALL
  SELECT u.conv_id, u.turn, l.parent_turn, u.depth + 1 FROM up u JOIN links l ON l.conv_id = u.conv_id AND l.turn = u.root_turn
), threads AS (SELECT conv_id, turn, min(root_turn) AS root_turn, max(depth) AS depth FROM up GROUP BY ALL),
bodies AS (
  SELECT rid, regexp_replace(coalesce(string_agg(x, chr(10) ORDER BY i), ''), '^[ 	-
]+|[ 	-
]+$', '', 'g') AS body FROM (
    SELECT rid, generate_subscripts(l, 1) AS i, unnest(l) AS x FROM (SELECT rid, string_split(translate(text, chr(13), ''), chr(10)) AS l FROM m))
  WHERE NOT regexp_matches(x, '^[ 	]*>') AND NOT regexp_matches(x, '^On .+ wrote:[ 	]*$') GROUP BY rid
), all_ AS (
  SELECT m.conv_id, m.turn, m.role, coalesce(t.root_turn, m.turn) AS root_turn, l.parent_turn, coalesce(t.depth, 0)::BIGINT AS depth,
    (SELECT count(*) FROM passage p WHERE p.rid = m.rid AND p.level > 0) AS n_quotes, coalesce(l.n_linked, 0)::BIGINT AS n_linked, coalesce(b.body, '') AS body
  FROM m LEFT JOIN bodies b USING (rid) LEFT JOIN links l ON l.conv_id = m.conv_id AND l.turn = m.turn LEFT JOIN threads t ON t.conv_id = m.conv_id AND t.turn = m.turn
)
SELECT conv_id, turn, role, (row_number() OVER (PARTITION BY conv_id ORDER BY root_turn NULLS FIRST, turn NULLS FIRST, role NULLS FIRST, body) - 1)::BIGINT AS position, root_turn, parent_turn, depth, n_quotes, n_linked, body,
  '<|' || coalesce(role, '') || '|>' || chr(10) || body || chr(10) || '<|end|>' AS formatted
FROM all_
"""

NEAR_VECTORS_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, embedding::DOUBLE[] AS e, list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[]) AS s,
    list_max(list_transform(embedding::DOUBLE[], lambda c: abs(c))) AS most,
    coalesce(list_bool_and(list_transform(embedding::DOUBLE[], lambda c: c IS NOT NULL AND isfinite(c))), false) AS finite FROM embeddings
), usable AS (
  SELECT vec_id, CASE WHEN s > 1e-200 AND s < 1e200 THEN e ELSE list_transform(e, lambda c: c / most) END AS e FROM v WHERE finite AND most > 0
), good AS (SELECT vec_id, e, list_inner_product(e, e) AS s FROM usable),
links AS (
  SELECT a.vec_id AS u, b.vec_id AS w FROM good a JOIN good b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_inner_product(a.e, b.e) >= 0.95e0 * sqrt(a.s) * sqrt(b.s)
), reach AS (
  SELECT vec_id AS u, vec_id AS w FROM v
  UNION
  SELECT r.u, l.w FROM reach r JOIN links l ON r.w = l.u
), comp AS (SELECT u, min(w) AS component_id FROM reach GROUP BY u),
degree AS (SELECT u, count(*) AS n FROM links GROUP BY u)
SELECT v.vec_id, coalesce(d.n, 0)::BIGINT AS n_links, c.component_id, v.vec_id = c.component_id AS kept
FROM v LEFT JOIN comp c ON c.u = v.vec_id LEFT JOIN degree d ON d.u = v.vec_id
"""
