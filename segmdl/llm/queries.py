"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from segmdl import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import op1_packing, op2_jaccard, op3_html, op4_mixing, op5_media, op6_token_counts, op7_quality, op8_chat, op9_suffix_dedup, op10_cotraining
from .common import table

PATHS = (_tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op1_packing_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op1_packing.pack_documents(table(spark, sf_dir, "documents"), PATHS)


def op2_jaccard_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op2_jaccard.jaccard_components(table(spark, sf_dir, "documents"))


def op3_html_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op3_html.main_texts(table(spark, sf_dir, "pages"))


def op4_mixing_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op4_mixing.mix_counts(table(spark, sf_dir, "documents"))


def op5_media_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op5_media.media_digest(table(spark, sf_dir, "documents"))


def op6_token_counts_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op6_token_counts.token_counts(table(spark, sf_dir, "documents"), PATHS[0])


def op7_quality_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op7_quality.quality_rules(table(spark, sf_dir, "documents"))


def op8_chat_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op8_chat.rotate(table(spark, sf_dir, "conversations"))


def op9_suffix_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op9_suffix_dedup.suffix_dedup(table(spark, sf_dir, "documents"))


def op10_cotraining_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return op10_cotraining.cotrained_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def queries() -> dict:
    return {
        "op1_best_fit_packing": op1_packing_query,
        "op2_jaccard_join": op2_jaccard_query,
        "op3_html_extraction": op3_html_query,
        "op4_mix_sources": op4_mixing_query,
        "op5_media_columns": op5_media_query,
        "op6_token_counts": op6_token_counts_query,
        "op7_quality_rules": op7_quality_query,
        "op8_chat_rotation": op8_chat_query,
        "op9_suffix_dedup": op9_suffix_query,
        "op10_quality_classifier": op10_cotraining_query,
    }


_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

MIX_SQL = f"""
WITH d AS (
  SELECT doc_id, source, len({_WORDS})::BIGINT AS size,
         ('0x' || substr(md5('mix|' || coalesce(doc_id::VARCHAR, '')), 1, 14))::BIGINT AS h
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 WHEN 0 THEN 5.0 WHEN 1 THEN 2.0 ELSE 1.0 END::DOUBLE AS w,
             source_size * 3.0::DOUBLE AS most FROM s),
r AS (SELECT *, sum(source_size) OVER ()::DOUBLE AS total, sum(w) OVER () AS all_w,
             coalesce(sum(most) OVER o, 0)::DOUBLE AS filled, coalesce(sum(w) OVER o, 0)::DOUBLE AS used
      FROM w WINDOW o AS (ORDER BY most / w, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
l AS (SELECT max(CASE WHEN most >= (total - filled) / (all_w - used) * w THEN (total - filled) / (all_w - used) END) AS level FROM r),
t AS (SELECT source AS src, source_size, least(most, level * w) AS target FROM r, l),
b AS (SELECT d.*, source_size, target, floor(target / nullif(source_size, 0)) AS times,
             target - floor(target / nullif(source_size, 0)) * source_size AS budget
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.src),
c AS (SELECT *, sum(size) OVER (PARTITION BY source ORDER BY h RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)
                 - sum(size) OVER (PARTITION BY source, h) AS below,
             sum(size) OVER (PARTITION BY source, h) AS n FROM b)
SELECT doc_id, size, source_size, target,
       (size * (coalesce(times, 0) + CASE WHEN below + n <= budget OR (below <= budget AND budget - below > below + n - budget) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM c
"""

_STATS = """
  least(CASE WHEN word_chars > 0 THEN floor(n_symbols * 1000 / word_chars) ELSE 0 END, 1000)::BIGINT AS symbols,
  least(CASE WHEN n_lines > 0 THEN floor(n_dup_lines * 1000 / n_lines) ELSE 0 END, 1000)::BIGINT AS lines,
  least(CASE WHEN n_words > 0 THEN floor(word_chars * 10 / n_words) ELSE 0 END, 1000)::BIGINT AS length
"""


def _quantiles(keys: str) -> str:
    comma = keys + ", " if keys else ""
    return f"""
  SELECT {comma}rule, max(docs) AS docs, min(CASE WHEN up * 4 >= docs THEN bin END) AS q25, min(CASE WHEN up * 2 >= docs THEN bin END) AS q50
  FROM (SELECT {comma}rule, bin, sum(n) OVER (PARTITION BY {comma}rule ORDER BY bin) AS up, sum(n) OVER (PARTITION BY {comma}rule) AS docs
        FROM (SELECT {comma}rule, bin, count(*) AS n FROM stats GROUP BY {comma}rule, bin)) GROUP BY {comma}rule"""


QUALITY_SQL = f"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, lang, source, coalesce(text, '') AS text, {_WORDS} AS words,
                  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls FROM documents),
win AS (SELECT rid, unnest(range(0, len(words) - 4)) AS i FROM d WHERE len(words) >= 5),
wh AS (SELECT win.rid, i, array_to_string(words[(i + 1):(i + 5)], ' ') AS g FROM win JOIN d USING (rid)),
rep AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, g) AS c FROM wh) WHERE c > 1),
cov AS (SELECT rid, sum(least(5, coalesce(nxt - i, 5)))::BIGINT AS n FROM (SELECT rid, i, lead(i) OVER (PARTITION BY rid ORDER BY i) AS nxt FROM rep) GROUP BY rid),
base AS (SELECT d.rid, doc_id, lang, source, len(words)::BIGINT AS n_words, length(array_to_string(words, ''))::BIGINT AS word_chars,
                length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, len(ls)::BIGINT AS n_lines,
                (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines, coalesce(cov.n, 0)::BIGINT AS n_repeat_words
         FROM d LEFT JOIN cov USING (rid)),
x AS (SELECT *, (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed, {_STATS} FROM base),
stats AS (SELECT lang, source, rule, bin FROM (SELECT lang, source, symbols, lines, length FROM x WHERE NOT base_failed) UNPIVOT (bin FOR rule IN (symbols, lines, length))),
own AS ({_quantiles("lang, source")}), bylang AS ({_quantiles("lang")}), everything AS ({_quantiles("")}),
g AS (SELECT DISTINCT lang, source FROM stats),
q AS (SELECT g.lang, g.source, e.rule,
        CASE WHEN o.docs >= 200 THEN o.q25 WHEN b.docs >= 200 THEN b.q25 ELSE e.q25 END AS q25,
        CASE WHEN o.docs >= 200 THEN o.q50 WHEN b.docs >= 200 THEN b.q50 ELSE e.q50 END AS q50
      FROM g CROSS JOIN everything e LEFT JOIN own o ON o.lang IS NOT DISTINCT FROM g.lang AND o.source IS NOT DISTINCT FROM g.source AND o.rule = e.rule
      LEFT JOIN bylang b ON b.lang IS NOT DISTINCT FROM g.lang AND b.rule = e.rule),
lim AS (SELECT lang, source, rule, q50, greatest(q50 - q25, CASE rule WHEN 'symbols' THEN 10 WHEN 'lines' THEN 30 ELSE 5 END) * 6 AS spread FROM q),
bad AS (SELECT x.rid FROM x JOIN lim ON x.lang IS NOT DISTINCT FROM lim.lang AND x.source IS NOT DISTINCT FROM lim.source
        WHERE abs(CASE rule WHEN 'symbols' THEN symbols WHEN 'lines' THEN lines ELSE length END - q50) > spread)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       (NOT base_failed AND rid NOT IN (SELECT rid FROM bad)) AS kept FROM x
"""

CHAT_SQL = """
WITH t AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations),
o AS (SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text) - 1 AS seq FROM t),
p AS (SELECT DISTINCT conv_id, role AS perspective FROM t WHERE role <> 'system'),
r AS (SELECT o.conv_id, perspective, seq, turn, role, text, role = perspective AND role <> 'system' AS own,
             CASE WHEN role = 'system' THEN '<|system|>' WHEN role = perspective THEN '<|assistant|>' ELSE '<|user ' || role || '|>' END || chr(10) AS head
      FROM o JOIN p ON o.conv_id IS NOT DISTINCT FROM p.conv_id),
s AS (SELECT *, head || text || '<|end|>' || chr(10) AS segment FROM r),
c AS (SELECT *, length(segment) AS length, coalesce(sum(length(segment)) OVER (PARTITION BY conv_id, perspective ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM s)
SELECT conv_id, perspective, seq, turn, role, segment, start::BIGINT AS start, length,
       (CASE WHEN own THEN start + length(head) ELSE 0 END)::BIGINT AS mask_start,
       (CASE WHEN own THEN length - length(head) ELSE 0 END)::BIGINT AS mask_length FROM c
"""


#: Windows of 400 bytes as hexadecimal digits, in blocks, so that no window is counted off from far; windows of 50 words for the last column.
SUFFIX_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, strlen(coalesce(text, ''))::BIGINT AS n_bytes, hex(encode(coalesce(text, ''))) AS hx, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents),
blocks AS (SELECT rid, b, substr(hx, 2 * b + 1, 2 * 2399) AS part, least(2000, n_bytes - 399 - b) AS n FROM (SELECT *, unnest(range(0, n_bytes - 399, 2000)) AS b FROM d WHERE n_bytes >= 400)),
windows AS (SELECT rid, b + i AS p, md5(substr(part, 2 * i + 1, 800)) AS h FROM (SELECT *, unnest(range(0, n)) AS i FROM blocks)),
twice AS (SELECT rid, p FROM (SELECT rid, p, count(*) OVER (PARTITION BY h) AS c FROM windows) WHERE c > 1),
steps AS (SELECT rid, p, CASE WHEN p - lag(p) OVER w <= 400 THEN 0 ELSE 1 END AS fresh FROM twice WINDOW w AS (PARTITION BY rid ORDER BY p)),
spans AS (SELECT rid, min(p) AS a, max(p) + 400 AS z FROM (SELECT rid, p, sum(fresh) OVER (PARTITION BY rid ORDER BY p) AS k FROM steps) GROUP BY rid, k),
gone AS (SELECT rid, sum(z - a)::BIGINT AS n_removed, count(*) AS n_spans FROM spans GROUP BY rid),
edges AS (SELECT rid, a, z FROM spans UNION ALL SELECT rid, n_bytes, n_bytes FROM d),
rest AS (SELECT rid, coalesce(lag(z) OVER w, 0) AS f, a AS t FROM edges WINDOW w AS (PARTITION BY rid ORDER BY a, z)),
kept AS (SELECT rid, string_agg(substr(hx, 2 * f + 1, 2 * (t - f)), '' ORDER BY f) AS k FROM rest JOIN d USING (rid) WHERE t > f GROUP BY rid),
ww AS (SELECT rid, i, md5(array_to_string(words[i + 1:i + 50], ' ')) AS h FROM (SELECT rid, words, unnest(range(0, len(words) - 49)) AS i FROM d WHERE len(words) >= 50)),
wt AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY h) AS c FROM ww) WHERE c > 1),
wc AS (SELECT rid, sum(least(50, coalesce(nxt - i, 50)))::BIGINT AS n FROM (SELECT rid, i, lead(i) OVER (PARTITION BY rid ORDER BY i) AS nxt FROM wt) GROUP BY rid)
SELECT doc_id, n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(k, ''))) AS kept_sha256, coalesce(wc.n, 0)::BIGINT AS n_passage_words
FROM d LEFT JOIN gone USING (rid) LEFT JOIN kept USING (rid) LEFT JOIN wc USING (rid)
"""

JACCARD_SQL = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, md5(array_to_string(w[i + 1:i + 5], ' ')) AS h FROM (SELECT doc_id, w, unnest(range(0, greatest(1, len(w) - 4))) AS i FROM d WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.h = b.h AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (SELECT x, y FROM c JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * c >= 80 * (p.n + q.n - c)),
two AS (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach AS (SELECT doc_id AS x, doc_id AS y FROM n UNION SELECT reach.x, two.y FROM reach JOIN two ON two.x = reach.y),
comp AS (SELECT x, min(y) AS m FROM reach GROUP BY x)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, coalesce(m, d.doc_id) AS component_id FROM d LEFT JOIN n USING (doc_id) LEFT JOIN comp ON x = d.doc_id
"""


def oracle_sql() -> dict:
    return {"op2_jaccard_join": JACCARD_SQL, "op9_suffix_dedup": SUFFIX_SQL, "op4_mix_sources": MIX_SQL, "op7_quality_rules": QUALITY_SQL, "op8_chat_rotation": CHAT_SQL}
