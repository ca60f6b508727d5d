"""One query per operator of this subpackage, each over its whole table, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reachlab.llm import chat, decontaminate, language, media, near_dup, packing, pii, substring_dedup, token_count, url_filter
from reachlab.llm.common import table


def op1_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = media.media_columns(table(spark, sf_dir, "documents"))
    feature = F.concat_ws(":", "n_frames", F.size("fingerprint"), F.md5(F.array_join("fingerprint", ",")))
    return found.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", feature.alias("feature"), "fingerprint")


#: Stands for a secret that a real run reads from its own store.
PII_KEY = pii.Key("example key, replace in production")


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return pii.pseudonymize(docs, PII_KEY, count_col="n_replaced")


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = language.train(docs, usable=~language.held_out())
    found = language.identify(docs, model)
    return found.select("doc_id", language.held_out().alias("held_out"), "lang_pred", "score")


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_sequences(table(spark, sf_dir, "documents"))


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_count.count_edited(token_count.sample_edits(table(spark, sf_dir, "documents")))


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.dedup_substrings(table(spark, sf_dir, "documents"))


def op8_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents"))


def op9_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    linked = chat.link_calls(chat.conversations_as_calls(table(spark, sf_dir, "conversations")), chat.REPLY_SCHEMA)
    return linked.select("conv_id", "turn", "kind", "call_id", "status", "valid", "level", "place", "line")


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.filter_urls(table(spark, sf_dir, "pages"))


#: The same rules, tried one after the other: explicit ones from the longest, then the method's own.
OP10_SQL = r"""
WITH parts AS (
  SELECT page_id,
         translate(regexp_extract(coalesce(url, ''), '^.*?://([^/?#]*)', 1, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(coalesce(url, ''), '^.*?://[^/?#]*([^?#]*)', 1, 's') AS path
  FROM pages
), judged AS (
  SELECT page_id, host, path,
         CASE WHEN (host = 'example.net' OR host LIKE '%.example.net') AND starts_with(path, '/en/') THEN 'example.net/en/'
              WHEN (host = 'example.com' OR host LIKE '%.example.com') AND starts_with(path, '/de/') THEN 'example.com/de/'
              WHEN (host = 'org' OR host LIKE '%.org') AND starts_with(path, '/fr/') THEN 'org/fr/'
              WHEN (host = 'net' OR host LIKE '%.net') AND starts_with(path, '/') THEN 'net/' END AS rule
  FROM parts
)
SELECT page_id, host, path, rule,
       CASE WHEN rule IN ('net/', 'example.com/de/') THEN 'block'
            WHEN rule IS NOT NULL THEN 'allow'
            WHEN regexp_matches(host, '(^|[./-])({words})([.-]|$)') THEN 'block'
            ELSE 'allow' END AS verdict
FROM judged
""".replace("{words}", "|".join(url_filter.WORDS))


#: Calls and results from the table as chat.conversations_as_calls() says; all else is computed from these.
OP9_SQL = r"""
WITH RECURSIVE v AS (
  SELECT conv_id, turn, role, text, coalesce(text, '') AS t, role = 'user' AS is_call, role = 'assistant' AS is_result, variant
  FROM (SELECT *, (instr('0123456789abcdef', substr(md5(coalesce(text, '')), 1, 1)) - 1) % 8 AS variant FROM conversations)
), m AS (
  SELECT conv_id, turn, role, text,
         CASE WHEN is_call THEN 'call' WHEN is_result THEN 'result' ELSE 'message' END AS kind,
         CASE WHEN is_call THEN concat('call-', CASE WHEN variant = 1 AND turn >= 2 THEN turn - 2 ELSE turn END)
              WHEN is_result THEN concat('call-', CASE variant WHEN 1 THEN turn WHEN 2 THEN turn - 3 ELSE turn - 1 END) END AS call_id,
         CASE WHEN is_call THEN CASE WHEN length(t) % 11 = 0 THEN 'other' ELSE 'reply' END END AS name,
         CASE WHEN is_call THEN concat('{', concat_ws(',',
           CASE WHEN variant IN (2, 3) THEN concat('"after":"$result:call-', turn - 2, '"')
                WHEN variant = 4 THEN concat('"after":"$result:call-', turn + 2, '"')
                WHEN variant = 5 THEN concat('"after":["$result:call-', turn - 2, '","$result:call-', turn - 4, '"]') END,
           CASE WHEN variant = 6 THEN concat('"chars":"', length(t), '"') ELSE concat('"chars":', length(t)) END,
           CASE WHEN variant <> 7 THEN concat('"prompt":', to_json(t)) END), '}') END AS arguments
  FROM v
), first AS (
  SELECT c.conv_id, c.call_id, min(c.turn) AS call_turn, (SELECT min(r.turn) FROM m r WHERE r.kind = 'result' AND r.conv_id = c.conv_id AND r.call_id = c.call_id) AS result_turn
  FROM m c WHERE kind = 'call' GROUP BY c.conv_id, c.call_id
), links AS (
  SELECT DISTINCT f.conv_id, f.call_id, n.call_id AS needs, greatest(n.call_turn, n.result_turn) AS ready
  FROM first f JOIN m ON m.conv_id = f.conv_id AND m.call_id = f.call_id AND m.turn = f.call_turn AND m.kind = 'call',
       unnest(regexp_extract_all(m.arguments, '"\$result:([^"]*)"', 1)) u(needed) JOIN first n ON n.conv_id = f.conv_id AND n.call_id = needed
), walk AS (
  SELECT conv_id, call_id, call_id AS start, 0 AS depth, CAST(NULL AS BIGINT) AS ready FROM first
  UNION
  SELECT w.conv_id, l.needs, w.start, w.depth + 1, l.ready
  FROM walk w JOIN links l ON l.conv_id = w.conv_id AND l.call_id = w.call_id
  WHERE w.depth < (SELECT count(*) FROM first f WHERE f.conv_id = w.conv_id)
), chains AS (
  SELECT conv_id, start AS call_id, max(depth) AS depth, max(ready) AS ready FROM walk GROUP BY conv_id, start
), calls AS (
  SELECT f.*, CASE WHEN depth < n THEN CAST(depth AS INTEGER) END AS level, CASE WHEN depth < n THEN greatest(call_turn, ready) ELSE call_turn END AS call_place
  FROM first f JOIN chains USING (conv_id, call_id) JOIN (SELECT conv_id, count(*) AS n FROM first GROUP BY conv_id) USING (conv_id)
), j AS (
  SELECT m.*, c.call_turn, c.result_turn, c.level, c.call_place,
         CASE WHEN kind = 'call' THEN CASE WHEN turn > call_turn THEN 'repeated' WHEN result_turn IS NOT NULL THEN 'answered' ELSE 'unanswered' END
              WHEN kind = 'result' THEN CASE WHEN call_turn IS NULL THEN 'orphan' WHEN turn > result_turn THEN 'repeated' ELSE 'linked' END END AS status
  FROM m LEFT JOIN calls c ON m.kind <> 'message' AND m.conv_id = c.conv_id AND m.call_id = c.call_id
)
SELECT conv_id, turn, kind, call_id, status,
       CASE WHEN kind = 'call' THEN name = 'reply' AND coalesce(json_type(arguments, '$.chars') IN ('UBIGINT', 'BIGINT'), false) AND coalesce(json_type(arguments, '$.prompt') = 'VARCHAR', false)
            AND coalesce(json_type(arguments, '$.after') = 'VARCHAR', true) AND len(list_filter(json_keys(arguments), lambda k: k NOT IN ('after', 'chars', 'prompt'))) = 0 END AS valid,
       level, CASE WHEN kind = 'message' THEN turn ELSE greatest(turn, call_place) END AS place,
       concat('{', concat_ws(',',
         CASE WHEN kind = 'call' THEN concat('"arguments":', arguments) END,
         CASE WHEN kind <> 'call' AND text IS NOT NULL THEN concat('"content":', to_json(text)) END,
         CASE WHEN kind <> 'message' THEN concat('"id":"', call_id, '"') END,
         CASE WHEN name IS NOT NULL THEN concat('"name":"', name, '"') END,
         concat('"role":', to_json(role)), CASE WHEN status IS NOT NULL THEN concat('"status":"', status, '"') END, concat('"turn":', turn)), '}') AS line
FROM j
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_media_columns, op2_pii, op3_language, op4_packing, op5_decontamination, op6_token_counts, op7_substring_dedup, op8_near_duplicates, op9_chat, op10_url_filter)}


def oracle_sql() -> dict[str, str]:
    return {"op9_chat": OP9_SQL, "op10_url_filter": OP10_SQL}
