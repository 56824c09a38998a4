"""The registered queries of this package and, where SQL can say it, their SQL."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat_format, decontaminate, line_dedup, ngram_join, quality_classifier, quality_rules, shards, source_mix, token_store, warc_store

WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3
MIX_SEED = 17
SHARDS = 8
TOKENIZER = "word_bpe_49k.json"
END_ID = 1
PROBE_TEXT = "</s>[INST] ok [/INST]"


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    labels = _table(spark, sf_dir, "labels").select("doc_id", F.col("quality").alias("label"))
    known = labels.where(~quality_classifier.held_out(F.col("doc_id")))
    scored = quality_classifier.score(docs, quality_classifier.fit(docs, known))
    return scored.select("doc_id", quality_classifier.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op2_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    from series_speech import _tokenizer_assets

    manifest, path = token_store.store(spark, _table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER), END_ID)
    return token_store.read_tokens(manifest, path)


def op3_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.createDataFrame([(-7, 0, "user", PROBE_TEXT), (-7, 1, "assistant", PROBE_TEXT)], rows.schema)
    formatted = chat_format.format_turns(chat_format.to_turns(rows.unionByName(extra)))
    return chat_format.digest(formatted)


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality_rules.judge(_table(spark, sf_dir, "documents"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op5_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = source_mix.mix_plan(_table(spark, sf_dir, "documents"), WEIGHTS, MAX_EPOCHS, MIX_SEED)
    return plan.select("doc_id", "size", "source_size", "target", "taken")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.drop_lines(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return done.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.similarity_components(_table(spark, sf_dir, "documents"))


def op8_jump_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = shards.shard_manifest(_table(spark, sf_dir, "documents"), SHARDS)
    return manifest.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    files, path = warc_store.archive(spark, _table(spark, sf_dir, "pages"))
    back = warc_store.read_archives(files, path, payloads=False)
    return back.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def chat_layouts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations told in five layouts, with other spellings and further
    fields, as JSON records; which mapping each fingerprint selects, and the turns."""
    rows = _table(spark, sf_dir, "conversations").where("conv_id is not null").select("conv_id", "turn", "role", F.coalesce("text", F.lit("")).alias("text"))
    turns = rows.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("m"))  # a conversation
    said = lambda role: F.coalesce(F.get(F.filter("m", lambda t: t["role"] == role), F.lit(0))["text"], F.lit(""))
    listed = lambda role, text: F.transform("m", lambda t: F.struct(t["role"].alias(role), t["text"].alias(text)))
    user, assistant, extra = said("user"), said("assistant"), F.lit("more").alias("note")
    layouts = [
        F.to_json(F.struct(extra, listed("role", "content").alias("messages"))), F.to_json(F.struct(listed("From", "value").alias("Conversations"))),
        F.to_json(F.struct(user.alias("Prompt"), assistant.alias("Response"), F.lit("x").alias("input"))), F.to_json(F.struct(user.alias("instruction"), assistant.alias("output"), extra)),
        F.to_json(F.struct(user.alias("text"))),
    ]
    record = layouts[-1]
    for k, layout in enumerate(layouts[:-1]):
        record = F.when(F.pmod("conv_id", F.lit(len(layouts))) == k, layout).otherwise(record)
    found = chat_format.json_to_turns(turns.select("conv_id", record.alias("j")), "j", "conv_id")
    whole = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return found.select("conv_id", "layout", F.size("turns").cast("bigint").alias("n_turns"), F.sha2(whole, 256).alias("turns_sha256"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_quality_classifier": op1_quality_classifier,
    "op2_token_store": op2_token_store,
    "op3_chat_format": op3_chat_format,
    "op4_quality_rules": op4_quality_rules,
    "op5_source_mix": op5_source_mix,
    "op6_line_dedup": op6_line_dedup,
    "op7_ngram_join": op7_ngram_join,
    "op8_jump_shards": op8_jump_shards,
    "op9_decontaminate": op9_decontaminate,
    "op10_warc": op10_warc,
    "chat_layouts": chat_layouts,
}

_WORDS = r"list_filter(string_split_regex(coalesce({t}, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')"


def _broken_sql() -> str:
    tests = []
    for r in quality_rules.RULES:
        if r.least is not None:
            tests.append(f"({r.under} > 0 AND {r.over}::DOUBLE < {r.least}::DOUBLE * {r.under}::DOUBLE)")
        if r.most is not None:
            tests.append(f"({r.under} > 0 AND {r.over}::DOUBLE > {r.most}::DOUBLE * {r.under}::DOUBLE)")
    return " OR ".join(tests)


_STOP = ", ".join(f"'{w}'" for w in sorted(set(quality_rules.STOP_WORDS)))
_MEASURED = rf"""
    w AS (SELECT doc_id, coalesce(text, '') AS t, {_WORDS.format(t='text')} AS ws,
                 list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls
          FROM {{docs}}),
    windows AS (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS g
                FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w)),
    covered AS (SELECT doc_id, count(DISTINCT p) AS n FROM (
                    SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM (
                        SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM windows) WHERE c > 1)
                GROUP BY doc_id),
    m AS (SELECT w.doc_id, len(ws)::BIGINT AS n_words,
                 length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
                 length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
                 (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
                 coalesce(covered.n, 0)::BIGINT AS n_repeat_words, len(ls) AS n_lines,
                 len(list_filter(ws, lambda x: lower(x) IN ({_STOP}))) AS n_stop_words,
                 len(list_filter(ws, lambda x: length(x) > 1 AND upper(x) = x AND lower(x) <> x)) AS n_caps_words,
                 len(list_filter(ls, lambda x: regexp_matches(x, '^ *([-*] |•)'))) AS n_bullet_lines,
                 len(list_filter(ls, lambda x: regexp_matches(x, '(\.\.\.|…) *$'))) AS n_ellipsis_lines
          FROM w LEFT JOIN covered USING (doc_id)),
    judged AS (SELECT *, n_words < {quality_rules.MIN_WORDS} OR 100 * n_repeat_words > {quality_rules.REPEAT_SHARE} * n_words AS base_failed,
                      NOT (n_words < {quality_rules.MIN_WORDS} OR 100 * n_repeat_words > {quality_rules.REPEAT_SHARE} * n_words OR {_broken_sql()}) AS kept
               FROM m)"""

_OP4 = f"""WITH {_MEASURED.format(docs='documents')}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept FROM judged"""


def _mix_sql(docs: str) -> str:
    """Common table expressions that end in mixed(doc_id, source, size, source_size, target, whole, more)."""
    weight = "CASE " + " ".join(f"WHEN (rank - 1) % {len(WEIGHTS)} = {i} THEN {w}::DOUBLE" for i, w in enumerate(WEIGHTS)) + " END"
    return f"""
    sized AS (SELECT doc_id, source, len({_WORDS.format(t='text')})::BIGINT AS size,
                     ('0x' || substr(md5('{MIX_SEED}:' || coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS h FROM {docs}),
    totals AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS rank FROM sized GROUP BY source),
    weighed AS (SELECT source, source_size, {weight} AS weight, {MAX_EPOCHS} * source_size AS cap FROM totals),
    levels AS (SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER upto, 0))::DOUBLE
                         / (sum(weight) OVER () - coalesce(sum(weight) OVER upto, 0)) AS level
               FROM weighed WINDOW upto AS (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
    fair AS (SELECT min_by(level, cap / weight) AS level FROM levels WHERE level * weight < cap),
    targets AS (SELECT source, source_size, CASE WHEN fair.level IS NULL OR fair.level * weight >= cap THEN cap::DOUBLE ELSE fair.level * weight END AS target
                FROM weighed CROSS JOIN fair),
    parts AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS whole FROM targets),
    mixed AS (SELECT doc_id, s.source, size, source_size, target, whole,
                     CASE WHEN size > 0 AND coalesce(sum(size) OVER (PARTITION BY s.source ORDER BY h, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)
                               + size / 2 <= target - whole * source_size THEN 1 ELSE 0 END AS more
              FROM sized s JOIN parts p ON s.source IS NOT DISTINCT FROM p.source)"""


_OP5 = f"""WITH {_mix_sql('documents')}
SELECT doc_id, size, source_size, target, ((whole + more) * size)::BIGINT AS taken FROM mixed"""


def _jump_sql(docs: str, shards_: int) -> str:
    """Recursive expressions that end in placed(doc_id, shard, grown_shard): each key's walk."""
    return f"""
    walk(doc_id, k, b, j) AS (
        SELECT DISTINCT doc_id, (CASE WHEN doc_id < 0 THEN doc_id::HUGEINT + 18446744073709551616 ELSE coalesce(doc_id, 0)::HUGEINT END), 0::BIGINT, 0::BIGINT FROM {docs}
        UNION ALL
        SELECT doc_id, k2, j, floor((j + 1)::DOUBLE * (2147483648.0::DOUBLE / ((k2 // 8589934592) + 1)::DOUBLE))::BIGINT
        FROM (SELECT doc_id, j, (k * {shards.MULTIPLIER} + 1) % 18446744073709551616 AS k2 FROM walk WHERE j < {shards_ + 1})),
    placed AS (SELECT doc_id, (max(j) FILTER (WHERE j < {shards_}))::INTEGER AS shard, (max(j) FILTER (WHERE j < {shards_ + 1}))::INTEGER AS grown_shard FROM walk GROUP BY doc_id)"""


_OP8 = f"""WITH RECURSIVE {_jump_sql('documents', SHARDS)},
    crc_table AS (SELECT list(c ORDER BY i) AS tab FROM (
        SELECT i, list_reduce(list_prepend(i::BIGINT, range(8)), lambda c, _: CASE WHEN c % 2 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END) AS c FROM range(256) r(i))),
    bytes AS (SELECT doc_id, octet_length(encode(coalesce(text, ''))) + 1 AS size, hex(encode(coalesce(text, ''))) AS hx FROM documents),
    sums AS (SELECT doc_id, size, xor(list_reduce(list_prepend(4294967295::BIGINT,
                 list_transform(range(1, 2 * size - 1, 2), lambda p: ('0x' || substr(hx, p, 2))::BIGINT)),
                 lambda c, b: xor(c >> 8, tab[xor(c & 255, b) + 1])), 4294967295) AS text_crc32
             FROM bytes CROSS JOIN crc_table)
SELECT s.doc_id, s.size::BIGINT AS size, s.text_crc32::BIGINT AS text_crc32, 'key' AS law, shard,
       row_number() OVER (PARTITION BY shard ORDER BY s.doc_id NULLS FIRST, text_crc32, size) - 1 AS slot, grown_shard
FROM sums s JOIN placed ON s.doc_id IS NOT DISTINCT FROM placed.doc_id"""

_CONTROL_REST = "|".join(sorted((re.escape(c[1:]) for c in chat_format.CONTROL), key=len, reverse=True))
_ESCAPED = rf"regexp_replace({{t}}, '([<\[])(\\*)({_CONTROL_REST})', '\1\\\2\3', 'g')"
_OP3 = f"""WITH c AS (
    SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
    UNION ALL SELECT -7, 0, 'user', '{PROBE_TEXT}' UNION ALL SELECT -7, 1, 'assistant', '{PROBE_TEXT}'),
g AS (SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS LAST, role, text) AS whole,
             coalesce(string_agg(text, '' ORDER BY turn NULLS LAST, text) FILTER (WHERE role = 'assistant'), '') AS learnt,
             sum({len(chat_format.TURN_START) + 1 + len(chat_format.TURN_END)} + length(role) + length({_ESCAPED.format(t='text')})) AS formatted_chars
      FROM c GROUP BY conv_id)
SELECT conv_id, n_turns, sha256(whole) AS turns_sha256, length(learnt)::BIGINT AS loss_chars, sha256(learnt) AS loss_sha256, formatted_chars::BIGINT AS formatted_chars FROM g"""

_LAYOUTS = """WITH t AS (SELECT conv_id, turn, role, coalesce(text, '') AS text FROM conversations WHERE conv_id IS NOT NULL),
g AS (SELECT conv_id, ((conv_id % 5) + 5) % 5 AS k, count(*) AS n, string_agg(coalesce(role, '') || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role NULLS FIRST, text) AS whole,
             coalesce(first(text ORDER BY turn NULLS FIRST, text) FILTER (WHERE role = 'user'), '') AS q, coalesce(first(text ORDER BY turn NULLS FIRST, text) FILTER (WHERE role = 'assistant'), '') AS a
      FROM t GROUP BY conv_id)
SELECT conv_id, CASE k WHEN 0 THEN 'messages' WHEN 1 THEN 'conversations' WHEN 2 THEN 'prompt and response' WHEN 3 THEN 'instruction alone' END AS layout,
       CASE WHEN k < 2 THEN n WHEN k < 4 THEN 2 ELSE NULL END::BIGINT AS n_turns,
       CASE WHEN k < 2 THEN sha256(whole) WHEN k < 4 THEN sha256('user' || chr(10) || q || chr(10) || 'assistant' || chr(10) || a || chr(10)) END AS turns_sha256 FROM g"""

_OP6 = f"""WITH raw AS (SELECT doc_id, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS place FROM documents WHERE text IS NOT NULL),
worded AS (SELECT doc_id, place, line, {_WORDS.format(t="lower(line)")} AS ws FROM raw),
l AS (SELECT doc_id, place, array_to_string(ws, ' ') AS k, ws FROM worded WHERE len(ws) > 0),
numbered AS (SELECT *, row_number() OVER (PARTITION BY k ORDER BY doc_id NULLS FIRST, place) AS nth FROM l),
classes AS (SELECT k, ws, doc_id, place FROM numbered WHERE nth = 1),
sets AS (SELECT k, doc_id, place, CASE WHEN len(ws) < 5 THEN [k] ELSE list_distinct(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) END AS s FROM classes),
tokens AS (SELECT k, doc_id, place, len(s) AS n, unnest(s) AS t FROM sets),
several AS (SELECT * FROM tokens WHERE t IN (SELECT t FROM tokens GROUP BY t HAVING count(*) > 1)),
matched AS (SELECT DISTINCT k FROM (
    SELECT b.k, a.n AS na, b.n AS nb, count(*) AS c FROM several a JOIN several b ON a.t = b.t AND (coalesce(a.doc_id, -9223372036854775808), a.place) < (coalesce(b.doc_id, -9223372036854775808), b.place)
    GROUP BY a.k, b.k, a.n, b.n) WHERE 100 * c >= 80 * (na + nb - c)),
gone AS (SELECT doc_id, place FROM numbered WHERE nth > 1 OR k IN (SELECT k FROM matched)),
kept AS (SELECT r.doc_id, count(*) AS n_lines, count(g.place) AS n_removed, coalesce(string_agg(line, chr(10) ORDER BY r.place) FILTER (WHERE g.place IS NULL), '') AS t
         FROM raw r LEFT JOIN gone g ON r.doc_id IS NOT DISTINCT FROM g.doc_id AND r.place = g.place GROUP BY r.doc_id)
SELECT d.doc_id, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(t, '')) AS text_sha256
FROM documents d LEFT JOIN kept k ON d.doc_id IS NOT DISTINCT FROM k.doc_id"""

_OP10 = """WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
b AS (SELECT page_id, octet_length(encode(html)) AS n, sha1(html) AS d, min(page_id) OVER (PARTITION BY html) AS first FROM p),
bits AS (SELECT DISTINCT d, list_aggregate(list_transform(range(1, 41), lambda i: lpad(bin(('0x' || substr(d, i, 1))::BIGINT), 4, '0')), 'string_agg', '') AS s FROM b),
named AS (SELECT d, list_aggregate(list_transform(range(1, 161, 5), lambda i:
              substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ('0b' || substr(s, i, 5))::INTEGER + 1, 1)), 'string_agg', '') AS payload_digest FROM bits)
SELECT page_id, n::BIGINT AS payload_bytes, payload_digest, CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id <> first THEN first END AS refers_to
FROM b JOIN named USING (d)"""

ORACLES: dict[str, str] = {"chat_layouts": _LAYOUTS, "op3_chat_format": _OP3, "op4_quality_rules": _OP4, "op5_source_mix": _OP5, "op6_line_dedup": _OP6, "op8_jump_shards": _OP8, "op10_warc": _OP10}
