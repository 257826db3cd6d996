"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import bpe, embeddings, html_text, neardup, packing, preferences, quality, sharding, suffixes, url_rules
from .session import table


def op1_quality_rules(spark, sf_dir):
    return quality.judge(table(spark, sf_dir, "documents"))


def op2_token_automaton(spark, sf_dir):
    return bpe.encode_decode(table(spark, sf_dir, "documents"))


def op3_feistel_shards(spark, sf_dir):
    return sharding.shard(table(spark, sf_dir, "documents"))


def op4_embedding_near_duplicates(spark, sf_dir):
    return embeddings.near_duplicates(table(spark, sf_dir, "embeddings"))


def op5_html_extraction(spark, sf_dir):
    return html_text.extract(table(spark, sf_dir, "pages"))


def op6_suffix_dedup(spark, sf_dir):
    return suffixes.dedup(table(spark, sf_dir, "documents"))


def op7_url_rules(spark, sf_dir):
    return url_rules.filter_urls(table(spark, sf_dir, "pages")).drop("n_patterns_run")


def op8_preference_pairs(spark, sf_dir):
    spans = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws("-", s["start"], s["end"])), ",")
    return preferences.adjacent_pairs(table(spark, sf_dir, "conversations")).withColumns({c: spans(c) for c in ("chosen_spans", "rejected_spans")})


def op9_pattern_packing(spark, sf_dir):
    return packing.pack(table(spark, sf_dir, "documents"))


def op10_minhash_near_duplicates(spark, sf_dir):
    return neardup.near_duplicates(table(spark, sf_dir, "documents"))


def queries():
    return {f.__name__: f for f in (
        op1_quality_rules, op2_token_automaton, op3_feistel_shards, op4_embedding_near_duplicates, op5_html_extraction,
        op6_suffix_dedup, op7_url_rules, op8_preference_pairs, op9_pattern_packing, op10_minhash_near_duplicates,
    )}


_HOST = r"translate(regexp_extract(url, '^[\s\S]*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def _url_sql() -> str:
    fits = " ".join(
        f"UNION ALL SELECT page_id, url, '{r.name}' AS rule, '{r.verdict}' AS verdict, {len(r.host) + len(r.path)} AS size FROM cut WHERE (host = '{r.host}' OR ends_with(host, '.{r.host}')) AND starts_with(path, '{r.path}')"
        for r in url_rules.HOST_RULES
    ).removeprefix("UNION ALL ")
    low = "translate(cut.url, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    t, q = ("|".join(x) for x in (url_rules.TOPICS, url_rules.QUALIFIERS))
    joined, trackers = f"(({q})-({t})|({t})-({q}))", "|".join(f"{x}-{y}" for x, y in url_rules.TRACKERS)
    fits_one = [rf"://([^/?#]*\.)?({t})\.", rf"://[^/?#]*\b({joined}|{trackers})\b", rf"://[^/?#]*/[^?#]*\b{joined}\b", "[/?&]torrent(=|/|$)"]
    own = " OR ".join(f"regexp_matches({low}, '{p}')" for p in fits_one)
    return f"""
WITH cut AS (
  SELECT page_id, url, CASE WHEN url LIKE '%://%' THEN {_HOST} ELSE '' END AS host,
         CASE WHEN url LIKE '%://%' THEN regexp_extract(url, '^[\\s\\S]*?://[^/?#]*([^?#]*)', 1) ELSE '' END AS path
  FROM pages),
fit AS (SELECT page_id, url, arg_max(rule, size) AS rule, arg_max(verdict, size) AS verdict FROM ({fits}) GROUP BY page_id, url)
SELECT cut.page_id, cut.host, cut.path, fit.rule,
       coalesce(fit.verdict, CASE WHEN {own} THEN 'block' ELSE 'allow' END) AS verdict
FROM cut LEFT JOIN fit ON cut.page_id = fit.page_id AND cut.url = fit.url"""


_SHOWN = "'<|' || coalesce(t.role, '') || '|>' || chr(10) || coalesce(t.text, '') || chr(10) || '<|end|>' || chr(10)"


def _preference_sql() -> str:
    def side(name: str, odd: int) -> str:
        return f"""{name} AS (
  SELECT conv_id // 2 AS pair_id, any_value(conv_id) AS conv_id, count(*) AS n FROM conversations WHERE conv_id % 2 = {odd} GROUP BY 1)"""

    def text(name: str, odd: int, where: str) -> str:
        return f"""{name} AS (
  SELECT t.conv_id // 2 AS pair_id, string_agg({_SHOWN}, '' ORDER BY t.turn, t.role, t.text) AS shown,
         string_agg(CASE WHEN t.role = 'assistant' THEN (t.upto - length(coalesce(t.text, '')) - 9)::BIGINT || '-' || (t.upto - 9)::BIGINT END, ',' ORDER BY t.turn, t.role, t.text) AS spans
  FROM (SELECT t.*, sum(length({_SHOWN})) OVER (PARTITION BY t.conv_id ORDER BY t.turn, t.role, t.text ROWS UNBOUNDED PRECEDING) AS upto
        FROM numbered t JOIN common USING (pair_id) WHERE t.conv_id % 2 = {odd} AND {where}) t GROUP BY 1)"""

    return f"""
WITH numbered AS (
  SELECT *, conv_id // 2 AS pair_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS k FROM conversations WHERE conv_id IS NOT NULL),
{side('a', 0)}, {side('b', 1)},
same AS (
  SELECT x.pair_id, x.k, x.role IS NOT DISTINCT FROM y.role AND x.text IS NOT DISTINCT FROM y.text AS ok
  FROM numbered x JOIN numbered y ON x.pair_id = y.pair_id AND x.k = y.k AND x.conv_id % 2 = 0 AND y.conv_id % 2 = 1),
common AS (
  SELECT p.pair_id, coalesce(min(CASE WHEN NOT same.ok THEN same.k END) - 1, count(same.k)) AS n
  FROM (SELECT DISTINCT pair_id FROM numbered) p LEFT JOIN same ON p.pair_id = same.pair_id GROUP BY 1),
{text('head', 0, 't.k <= common.n')}, {text('x', 0, 't.k > common.n')}, {text('y', 1, 't.k > common.n')}
SELECT common.pair_id, a.conv_id AS chosen_id, b.conv_id AS rejected_id, common.n::INTEGER AS n_prompt_turns, coalesce(head.shown, '') AS prompt,
       coalesce(x.shown, '') AS chosen, coalesce(y.shown, '') AS rejected, coalesce(x.spans, '') AS chosen_spans, coalesce(y.spans, '') AS rejected_spans
FROM common LEFT JOIN a USING (pair_id) LEFT JOIN b USING (pair_id) LEFT JOIN head USING (pair_id) LEFT JOIN x USING (pair_id) LEFT JOIN y USING (pair_id)"""


def oracle_sql():
    return {"op7_url_rules": _url_sql(), "op8_preference_pairs": _preference_sql()}
