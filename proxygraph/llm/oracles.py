"""DuckDB SQL of the operators that SQL can express."""

from __future__ import annotations

from .chat import CHUNK
from .quality import MIN_GROUP, REACH, RULES, SKETCH_BITS, SYMBOLS

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"


def _quality() -> str:
    def value(e: str) -> str:
        return e.replace(" div ", " // ")

    rules = " UNION ALL ".join(f"SELECT lang, source, '{k}' AS rule, {value(e)} AS v FROM m WHERE NOT base_failed" for k, (e, _, _) in RULES.items())
    facts = ", ".join(f"('{k}', {slack}, {str(low).lower()})" for k, (_, slack, low) in RULES.items())

    def fence(name: str, keys: str) -> str:
        by = f"PARTITION BY {keys + ', ' if keys else ''}rule"
        return f"""{name} AS (SELECT {keys + ', ' if keys else ''}rule, docs, CASE WHEN low THEN q1 - wide ELSE -1 END AS lo, q3 + wide AS hi FROM (
  SELECT *, {REACH} * greatest(q3 - q1, slack) AS wide FROM (
    SELECT {keys + ', ' if keys else ''}rule, max(docs) AS docs, min(bucket) FILTER (cum * 4 >= docs) AS q1, min(bucket) FILTER (cum * 4 >= docs * 3) AS q3 FROM (
      SELECT *, sum(n) OVER ({by} ORDER BY bucket) AS cum, sum(n) OVER ({by}) AS docs FROM (SELECT {keys + ', ' if keys else ''}rule, bucket, sum(n) AS n FROM sk GROUP BY ALL)) GROUP BY ALL)
  JOIN facts USING (rule)))"""

    fails = " OR ".join(f"(x.rule = '{k}' AND {value(e)} NOT BETWEEN x.lo AND x.hi)" for k, (e, _, _) in RULES.items())
    return rf"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t, lang, source, {_WORDS} AS w FROM documents),
win AS (SELECT rid, i, array_to_string(w[i:i + 7], ' ') AS s FROM (SELECT rid, w, unnest(range(1, len(w) - 6)) AS i FROM d)),
twice AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, s) AS c FROM win) WHERE c > 1),
steps AS (SELECT rid, least(8, lead(i, 1, i + 8) OVER (PARTITION BY rid ORDER BY i) - i) AS x FROM twice),
rep AS (SELECT rid, CAST(sum(x) AS BIGINT) AS r FROM steps GROUP BY rid),
m AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM (
  SELECT d.rid, doc_id, lang, source, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars,
    length(t) - length(translate(t, '{SYMBOLS}', '')) AS n_symbols, len(ln) AS n_lines, CAST(len(ln) - len(list_distinct(ln)) AS BIGINT) AS n_dup_lines, coalesce(r, 0) AS n_repeat_words
  FROM (SELECT *, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ln FROM d) d LEFT JOIN rep USING (rid))),
facts(rule, slack, low) AS (VALUES {facts}),
sk AS (SELECT lang, source, rule, (v >> drop_) << drop_ AS bucket, count(*) AS n FROM (SELECT *, greatest(length(bin(v)) - {SKETCH_BITS}, 0) AS drop_ FROM ({rules})) GROUP BY ALL),
{fence("fa", "lang, source")},
{fence("fb", "lang")},
{fence("fc", "")},
th AS (SELECT fa.lang, fa.source, fa.rule,
    CASE WHEN fa.docs >= {MIN_GROUP} THEN fa.lo WHEN fb.docs >= {MIN_GROUP} THEN fb.lo ELSE fc.lo END AS lo,
    CASE WHEN fa.docs >= {MIN_GROUP} THEN fa.hi WHEN fb.docs >= {MIN_GROUP} THEN fb.hi ELSE fc.hi END AS hi
  FROM fa JOIN fb ON fa.lang IS NOT DISTINCT FROM fb.lang AND fa.rule = fb.rule JOIN fc ON fa.rule = fc.rule),
bad AS (SELECT DISTINCT rid FROM m JOIN th x ON m.lang IS NOT DISTINCT FROM x.lang AND m.source IS NOT DISTINCT FROM x.source WHERE NOT base_failed AND ({fails}))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND rid NOT IN (SELECT rid FROM bad) AS kept FROM m"""


_CHAT = f"""WITH t AS (SELECT conv_id, translate(replace(coalesce(role, 'unknown'), '<|', '< |'), chr(10) || chr(13), '  ') AS speaker, replace(coalesce(text, ''), '<|', '< |') AS said, turn FROM conversations),
p AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS LAST, speaker, said) AS place FROM t),
who AS (SELECT DISTINCT conv_id, speaker AS perspective FROM t WHERE speaker <> 'system'),
r AS (SELECT p.conv_id, perspective, (place - 1) // {CHUNK} AS chunk, place, speaker = perspective AS mine,
  '<|im_start|>' || CASE WHEN speaker = 'system' THEN 'system' WHEN speaker = perspective THEN 'assistant' ELSE 'user name=' || speaker END || chr(10) AS head,
  said || '<|im_end|>' || chr(10) AS body FROM p JOIN who ON p.conv_id IS NOT DISTINCT FROM who.conv_id),
s AS (SELECT *, CAST(sum(length(head) + length(body)) OVER (PARTITION BY conv_id, perspective, chunk ORDER BY place) AS BIGINT) AS hi FROM r)
SELECT conv_id, perspective, chunk, count(*) AS n_turns, string_agg(head || body, '' ORDER BY place) AS text,
  coalesce(string_agg((hi - length(body)) || '-' || (hi - 1), ' ' ORDER BY place) FILTER (mine), '') AS mask
FROM s GROUP BY conv_id, perspective, chunk"""

_MIX = f"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, source, CAST(len({_WORDS}) AS BIGINT) AS size, substring(md5('7:' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 16) AS token FROM documents),
s0 AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
s1 AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS rank FROM s0),
s2 AS (SELECT *, CAST(CASE (rank - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS DOUBLE) AS weight FROM s1),
s3 AS (SELECT *, row_number() OVER o AS place,
  CAST((SELECT sum(source_size) FROM s0) - 3 * coalesce(sum(source_size) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE)
  / sum(weight) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM s2 WINDOW o AS (ORDER BY source_size / weight, rank)),
s4 AS (SELECT source, source_size, rank, coalesce(least(CAST(3 * source_size AS DOUBLE), (SELECT arg_min(level, place) FROM s3 WHERE level * weight <= 3 * source_size) * weight), 0) AS target FROM s3),
c AS (SELECT d.*, source_size, rank, target, CAST(sum(size) OVER (PARTITION BY rank ORDER BY token, doc_id NULLS FIRST, size ROWS UNBOUNDED PRECEDING) AS BIGINT) AS cum
  FROM d JOIN s4 ON d.source IS NOT DISTINCT FROM s4.source),
q AS (SELECT *, copy * source_size + cum AS ends FROM c, range(3) x(copy) WHERE size > 0),
line AS (SELECT *, sum(size) OVER (ORDER BY ends / target, rank, token, doc_id NULLS FIRST, size, copy ROWS UNBOUNDED PRECEDING) AS running FROM q WHERE 2 * ends - size <= 2 * target),
took AS (SELECT rid, CAST(sum(size) AS BIGINT) AS taken FROM line WHERE running - size < (SELECT sum(source_size) FROM s0) GROUP BY rid)
SELECT doc_id, size, source_size, target, coalesce(taken, 0) AS taken FROM c LEFT JOIN took USING (rid)"""

_WINDOWS = f"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, {_WORDS} AS w FROM documents),
win AS (SELECT rid, i, array_to_string(w[i:i + 34], ' ') AS s FROM (SELECT rid, w, unnest(range(1, len(w) - 33)) AS i FROM d)),
rpt AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY s) AS c FROM win) WHERE c > 1),
tok AS (SELECT rid, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS i FROM d),
cov AS (SELECT tok.rid, word, tok.i, coalesce(tok.i - max(rpt.i) OVER (PARTITION BY tok.rid ORDER BY tok.i) < 35, FALSE) AS gone FROM tok LEFT JOIN rpt ON rpt.rid = tok.rid AND rpt.i = tok.i),
sums AS (SELECT rid, count(*) FILTER (gone) AS n_removed, coalesce(string_agg(word, ' ' ORDER BY i) FILTER (NOT gone), '') AS kept FROM cov GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN sums USING (rid)"""

SQL: dict[str, str] = {"op2_quality_rules": _quality(), "op7_chat_formatting": _CHAT, "op8_source_mixing": _MIX, "op10_substring_dedup": _WINDOWS}
