"""The corpora that queries use, made from the given tables: in Spark, and the same in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import corpora
from ..sources.tables import table

LANGS = ("de", "en", "es", "fr")


def part_all(spark: SparkSession, sf: str) -> DataFrame:
    return corpora.from_text(table(spark, sf, "part"), "p_partkey", "p_name", "part_all", case="lower")


def part_desc(spark: SparkSession, sf: str) -> DataFrame:
    p = table(spark, sf, "part").select("p_partkey", F.concat_ws(" ", "p_brand", "p_type", "p_name").alias("t"))
    return corpora.from_text(p, "p_partkey", "t", "part_desc")


def events_user(spark: SparkSession, sf: str) -> DataFrame:
    return corpora.from_symbols(table(spark, sf, "events"), "user_id", ["ts", "event_id"], F.col("event_type"), "events")


def orders_prio(spark: SparkSession, sf: str) -> DataFrame:
    return corpora.from_symbols(table(spark, sf, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], F.col("o_orderpriority"), "orders")


def user_turns(spark: SparkSession, sf: str) -> DataFrame:
    c = table(spark, sf, "conversations").where("role = 'user'")
    return c.select((F.col("conv_id") * 1024 + F.col("turn")).alias("id"), "text")


def conv_known(spark: SparkSession, sf: str) -> DataFrame:
    """Lines of users' turns: every break between lines known."""
    return corpora.from_text(user_turns(spark, sf), "id", "text", "conv_B", breaks="line", case="lower")


def conv_chain(spark: SparkSession, sf: str, chunk: int = 1 << 12) -> DataFrame:
    """The same text as one chain with nothing known."""
    lines = conv_known(spark, sf).withColumn("corpus", F.lit("conv_N"))
    return corpora.chain(lines, chunk)


def docs_lang(spark: SparkSession, sf: str, langs: tuple = LANGS, case: str = "lower") -> DataFrame:
    d = table(spark, sf, "documents").where(F.col("lang").isin(*langs))
    return corpora.from_text(d, "doc_id", "text", F.concat(F.lit("docs_"), F.col("lang")), breaks="line", case=case)


def bench_small(spark: SparkSession, sf: str) -> DataFrame:
    return corpora.from_text(table(spark, sf, "benchmark"), "item_id", "text", "benchmark", case="lower")


def names(spark: SparkSession, sf: str) -> DataFrame:
    """Two short names of two words each: few enough gaps to try every hypothesis."""
    r = table(spark, sf, "region").where("r_regionkey in (0, 1, 2)").select("r_regionkey", F.substring("r_name", 1, 5).alias("t"))
    return corpora.from_text(r, "r_regionkey", "t", "names", case="lower")


RAW = {
    "part_all": r"SELECT 'part_all' AS corpus, p_partkey AS seq_id, string_split_regex(lower(p_name), '\s+') AS words FROM part",
    "part_desc": r"SELECT 'part_desc' AS corpus, p_partkey AS seq_id, string_split_regex(p_brand || ' ' || p_type || ' ' || p_name, '\s+') AS words FROM part",
    "events": r"SELECT 'events' AS corpus, user_id AS seq_id, list(regexp_replace(event_type, '\s+', '', 'g') ORDER BY ts, event_id) AS words FROM events GROUP BY user_id",
    "orders": r"SELECT 'orders' AS corpus, o_custkey AS seq_id, list(regexp_replace(o_orderpriority, '\s+', '', 'g') ORDER BY o_orderdate, o_orderkey) AS words FROM orders GROUP BY o_custkey",
    "conv_B": r"SELECT 'conv_B' AS corpus, id * 1048576 + line AS seq_id, string_split_regex(lower(raw), '\s+') AS words FROM (SELECT conv_id * 1024 + turn AS id, unnest(string_split(text, chr(10))) AS raw, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS line FROM conversations WHERE role = 'user')",
    "docs": r"SELECT 'docs_' || lang AS corpus, doc_id * 1048576 + line AS seq_id, string_split_regex(lower(raw), '\s+') AS words FROM (SELECT lang, doc_id, unnest(string_split(text, chr(10))) AS raw, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS line FROM documents)",
    "docs_kept": r"SELECT 'docs_' || lang AS corpus, doc_id * 1048576 + line AS seq_id, string_split_regex(raw, '\s+') AS words FROM (SELECT lang, doc_id, unnest(string_split(text, chr(10))) AS raw, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS line FROM documents)",
    "docs_fr": r"SELECT 'docs_fr' AS corpus, doc_id * 1048576 + line AS seq_id, string_split_regex(lower(raw), '\s+') AS words FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS raw, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS line FROM documents WHERE lang = 'fr')",
    "benchmark": r"SELECT 'benchmark' AS corpus, item_id AS seq_id, string_split_regex(lower(text), '\s+') AS words FROM benchmark",
    "names": r"SELECT 'names' AS corpus, r_regionkey AS seq_id, string_split_regex(lower(substr(r_name, 1, 5)), '\s+') AS words FROM region WHERE r_regionkey IN (0, 1, 2)",
    "pages": r"SELECT 'pages' AS corpus, page_id AS seq_id, string_split_regex(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<script.*?</script>|<style.*?</style>|<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '&[#A-Za-z0-9]+;', ' ', 'g'), '\s+') AS words FROM pages",
}


def seqs_sql(corpus: str) -> str:
    """CTEs raw and seqs (corpus, seq_id, text, gold)."""
    return f"""raw AS ({RAW[corpus]}),
clean AS (SELECT corpus, seq_id, list_filter(words, lambda x: x <> '') AS w FROM raw),
seqs AS (SELECT corpus, seq_id, array_to_string(w, '') AS text,
         list_transform(range(1, len(w)), lambda i: list_sum(list_transform(w[1:i], lambda x: length(x)))::INT) AS gold FROM clean WHERE len(w) > 0)"""


def ngrams_sql(n_max: int, least: int = 1) -> str:
    """CTEs grams (corpus, len, gram, cnt) and ng (corpus, n, side, ctx, sym, cnt), after seqs."""
    return f"""grams AS (SELECT corpus, (n + 1)::INT AS len, substr(text, p, n + 1) AS gram, count(*) AS cnt
  FROM (SELECT corpus, text, n, unnest(range(1, length(text) - n + 1)) AS p FROM seqs, (SELECT unnest(range({least}, {n_max + 1})) AS n)) GROUP BY ALL),
ng AS (SELECT corpus, len - 1 AS n, 'F' AS side, substr(gram, 1, len - 1) AS ctx, substr(gram, len, 1) AS sym, cnt FROM grams
  UNION ALL SELECT corpus, len - 1, 'B', substr(gram, 2, len - 1), substr(gram, 1, 1), cnt FROM grams)"""


ENTROPY_SQL = """ent AS (SELECT corpus, n, side, ctx, sum(cnt)::BIGINT AS total, count(*) AS branches,
  round((log2(sum(cnt)) - sum(cnt * log2(cnt)) / sum(cnt)) * 1000000)::BIGINT AS h_q FROM ng GROUP BY ALL)"""


def scores_sql(orders: list[int], sides: str = "FB") -> str:
    """CTE sc (corpus, seq_id, gap, h_q), after seqs and ent."""
    parts = []
    for n in orders:
        if "F" in sides:
            parts.append(f"SELECT corpus, seq_id, gap, {n} AS n, 'F' AS side, CASE WHEN gap >= {n} THEN substr(text, gap - {n} + 1, {n}) END AS ctx FROM gaps")
        if "B" in sides:
            parts.append(f"SELECT corpus, seq_id, gap, {n} AS n, 'B' AS side, CASE WHEN length(text) - gap >= {n} THEN substr(text, gap + 1, {n}) END AS ctx FROM gaps")
    return f"""gaps AS (SELECT corpus, seq_id, text, unnest(range(1, length(text)))::INT AS gap FROM seqs),
sc AS (SELECT g.corpus, seq_id, gap, sum(coalesce(h_q, 0))::BIGINT AS h_q FROM ({" UNION ALL ".join(parts)}) g
  LEFT JOIN ent e ON e.corpus = g.corpus AND e.n = g.n AND e.side = g.side AND e.ctx = g.ctx GROUP BY ALL)"""


def scored_ctes(corpus: str, orders: list[int], sides: str = "FB") -> str:
    return ",\n".join([seqs_sql(corpus), ngrams_sql(max(orders)), ENTROPY_SQL, scores_sql(orders, sides)])


CUTS_SQL = """seg AS (SELECT s.corpus, s.seq_id, s.text, s.gold, coalesce(c.cuts, []::INT[]) AS cuts FROM seqs s
  LEFT JOIN (SELECT corpus, seq_id, list(gap ORDER BY gap) AS cuts FROM sc WHERE h_q > {beta} GROUP BY ALL) c ON c.corpus = s.corpus AND c.seq_id = s.seq_id)"""

LEXICON_SQL = """tok AS (SELECT corpus, unnest(list_transform(range(0, len(cuts) + 1), lambda i: substr(text, (CASE WHEN i = 0 THEN 0 ELSE cuts[i] END) + 1,
  (CASE WHEN i = len(cuts) THEN length(text) ELSE cuts[i + 1] END) - (CASE WHEN i = 0 THEN 0 ELSE cuts[i] END)))) AS word FROM seg),
lex AS (SELECT corpus, word, count(*) AS cnt FROM tok GROUP BY ALL)"""

DL_SQL = """chars AS (SELECT corpus, c, count(*) AS k FROM (SELECT corpus, unnest(string_split(word, '')) AS c FROM lex) WHERE c <> '' GROUP BY ALL),
dt AS (SELECT corpus, sum(cnt)::BIGINT AS n_tokens, count(*) AS n_types, sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt)) AS text_bits, sum(cnt * length(word)) AS n_chars FROM lex GROUP BY corpus),
dc AS (SELECT corpus, sum(k)::BIGINT AS lex_chars, count(*) AS n_syms, sum(k) * log2(sum(k)) - sum(k * log2(k)) AS lex_bits FROM chars GROUP BY corpus),
dl AS (SELECT corpus, n_tokens, n_types, lex_chars, n_syms, text_bits, lex_bits,
  (n_types - 1) / 2 * log2(n_chars) + (n_syms - 1) / 2 * log2(lex_chars) AS param_bits, text_bits + lex_bits AS dl_code FROM dt JOIN dc USING (corpus))"""

GOLD_SEG_SQL = "seg AS (SELECT corpus, seq_id, text, gold, gold AS cuts FROM seqs)"


def pooled_sql(corpora: tuple) -> str:
    """CTEs raw, clean and seqs over several corpora."""
    union = " UNION ALL ".join(f"SELECT corpus, seq_id::BIGINT AS seq_id, words FROM ({RAW[c]})" for c in corpora)
    return seqs_sql(corpora[0]).replace(RAW[corpora[0]], union)


def pooled_ctes(corpora: tuple, orders: list[int], sides: str = "FB") -> str:
    return ",\n".join([pooled_sql(corpora), ngrams_sql(max(orders)), ENTROPY_SQL, scores_sql(orders, sides)])


#: The halving search as a recursion over (position in the sorted scores, step, direction, best code length): a turn counts the code length at its probes only.
HALVING_SQL = """hist AS (SELECT corpus, h_q, count(*) AS n FROM sc GROUP BY ALL),
ranks AS MATERIALIZED (SELECT corpus, h_q, sum(n) OVER (PARTITION BY corpus ORDER BY h_q)::BIGINT AS upto FROM hist),
sizes AS (SELECT corpus, max(upto) AS m FROM ranks GROUP BY corpus),
scored AS MATERIALIZED (SELECT s.corpus, s.text, coalesce(list(struct_pack(g := gap, h := h_q) ORDER BY gap) FILTER (WHERE gap IS NOT NULL), []) AS gs FROM seqs s LEFT JOIN sc USING (corpus, seq_id) GROUP BY s.corpus, s.seq_id, s.text),
halving AS (
  SELECT corpus, 0 AS turn, m // 2 AS pos, m // 4 AS step, 1 AS up, 'Infinity'::DOUBLE AS best FROM sizes
  UNION ALL
  (WITH p AS (SELECT h.corpus, k, greatest(0, least(m - 1, CASE k WHEN 0 THEN pos ELSE pos + (CASE k WHEN 1 THEN 1 ELSE -1 END) * up * step END)) AS place
       FROM halving h JOIN sizes USING (corpus), (SELECT unnest([0, 1, 2]) AS k) WHERE (turn = 0 AND k = 0) OR (turn > 0 AND k > 0 AND step > 0)),
   b AS (SELECT p.corpus, k, place, (SELECT min(h_q) FROM ranks r WHERE r.corpus = p.corpus AND r.upto > place) AS beta FROM p),
   c AS (SELECT b.corpus, k, text, list_transform(list_filter(gs, lambda x: x.h > beta), lambda x: x.g) AS cuts FROM scored JOIN b USING (corpus)),
   t AS (SELECT corpus, k, unnest(list_transform(range(0, len(cuts) + 1), lambda i: substr(text, (CASE WHEN i = 0 THEN 0 ELSE cuts[i] END) + 1,
     (CASE WHEN i = len(cuts) THEN length(text) ELSE cuts[i + 1] END) - (CASE WHEN i = 0 THEN 0 ELSE cuts[i] END)))) AS word FROM c),
   l AS (SELECT corpus, k, word, count(*) AS cnt FROM t GROUP BY ALL),
   ch AS (SELECT corpus, k, c, count(*) AS n FROM (SELECT corpus, k, unnest(string_split(word, '')) AS c FROM l) WHERE c <> '' GROUP BY ALL),
   tb AS (SELECT corpus, k, sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt)) AS x FROM l GROUP BY ALL),
   cb AS (SELECT corpus, k, sum(n) * log2(sum(n)) - sum(n * log2(n)) AS y FROM ch GROUP BY ALL),
   d AS (SELECT corpus, k, place, x + y AS dl FROM tb JOIN cb USING (corpus, k) JOIN b USING (corpus, k)),
   w AS (SELECT h.corpus, turn, pos, step, up, best, max(dl) FILTER (WHERE k = 0) AS d0, max(dl) FILTER (WHERE k = 1) AS d1, max(dl) FILTER (WHERE k = 2) AS d2,
           max(place) FILTER (WHERE k = 1) AS p1, max(place) FILTER (WHERE k = 2) AS p2 FROM halving h JOIN d USING (corpus) GROUP BY ALL)
   SELECT corpus, turn + 1, CASE WHEN turn = 0 THEN pos WHEN d1 < best - 1e-6 THEN p1 WHEN d2 < best - 1e-6 THEN p2 ELSE pos END, CASE WHEN turn = 0 THEN step ELSE step // 2 END,
     CASE WHEN turn = 0 OR d1 < best - 1e-6 OR d2 >= best - 1e-6 THEN up ELSE -up END, CASE WHEN turn = 0 THEN d0 WHEN d1 < best - 1e-6 THEN d1 WHEN d2 < best - 1e-6 THEN d2 ELSE best END FROM w)),
halved AS (SELECT corpus, turn - 1 AS turn, (SELECT min(h_q) FROM ranks r WHERE r.corpus = h.corpus AND r.upto > pos)::BIGINT AS beta_q, best AS dl FROM halving h WHERE turn > 0),
chosen AS (SELECT corpus, max_by(beta_q, turn) AS beta_q, max_by(dl, turn) AS dl FROM halved GROUP BY corpus)"""


def halving_sql(corpora: tuple, orders: list[int], select: str) -> str:
    return f"WITH RECURSIVE {pooled_ctes(corpora, orders)},\n{HALVING_SQL}\n{select}"


_TOKEN_SPANS = "list_transform(range(0, len({c}) + 1), lambda i: [CASE WHEN i = 0 THEN 0 ELSE {c}[i] END, CASE WHEN i = len({c}) THEN length(text) ELSE {c}[i + 1] END])"
_TOKENS = "list_transform(range(0, len({c}) + 1), lambda i: substr(text, (CASE WHEN i = 0 THEN 0 ELSE {c}[i] END) + 1, (CASE WHEN i = len({c}) THEN length(text) ELSE {c}[i + 1] END) - (CASE WHEN i = 0 THEN 0 ELSE {c}[i] END)))"

#: The table of measures of segs (corpus, method, seq_id, text, gold, cuts).
MEASURED_SQL = f"""mb AS (SELECT corpus, method, 'boundary' AS unit, sum(len(list_intersect(cuts, gold)))::BIGINT AS correct, sum(len(cuts))::BIGINT AS output, sum(len(gold))::BIGINT AS gold FROM segs GROUP BY ALL),
mt AS (SELECT corpus, method, 'token' AS unit, sum(len(list_intersect({_TOKEN_SPANS.format(c="cuts")}, {_TOKEN_SPANS.format(c="gold")})))::BIGINT AS correct, sum(len(cuts) + 1)::BIGINT AS output, sum(len(gold) + 1)::BIGINT AS gold FROM segs GROUP BY ALL),
mlex AS (SELECT corpus, method, word, count(*) AS cnt FROM (SELECT corpus, method, unnest({_TOKENS.format(c="cuts")}) AS word FROM segs) GROUP BY ALL),
mgold AS (SELECT corpus, method, word, count(*) AS cnt FROM (SELECT corpus, method, unnest({_TOKENS.format(c="gold")}) AS word FROM segs) GROUP BY ALL),
ml AS (SELECT corpus, method, 'lexicon' AS unit, count(*) FILTER (WHERE a.word IS NOT NULL AND b.word IS NOT NULL) AS correct, count(a.word) AS output, count(b.word) AS gold
  FROM mlex a FULL JOIN mgold b USING (corpus, method, word) GROUP BY ALL),
mu AS (SELECT corpus, method, unit, coalesce(correct / nullif(output, 0), 0) AS p, coalesce(correct / nullif(gold, 0), 0) AS r FROM (FROM mb UNION ALL FROM mt UNION ALL FROM ml)),
mw AS (SELECT corpus, method, {", ".join(f"round(max(CASE WHEN unit = '{u}' THEN {e} END), 6) AS {u}_{n}" for u in ("boundary", "token", "lexicon") for n, e in (("p", "p"), ("r", "r"), ("f", "coalesce(2 * p * r / nullif(p + r, 0), 0)")))} FROM mu GROUP BY ALL),
dlof AS (SELECT corpus, method, which, sum(n_tokens)::BIGINT AS n_tokens, sum(n_types)::BIGINT AS n_types, sum(bits) AS dl FROM (
  SELECT corpus, method, 'mine' AS which, sum(cnt) AS n_tokens, count(*) AS n_types, sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt)) AS bits FROM mlex GROUP BY ALL
  UNION ALL SELECT corpus, method, 'gold', sum(cnt), count(*), sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt)) FROM mgold GROUP BY ALL
  UNION ALL SELECT corpus, method, which, 0, 0, sum(k) * log2(sum(k)) - sum(k * log2(k)) FROM (SELECT corpus, method, which, c, count(*) AS k FROM (
    SELECT corpus, method, 'mine' AS which, unnest(string_split(word, '')) AS c FROM mlex UNION ALL SELECT corpus, method, 'gold', unnest(string_split(word, '')) FROM mgold) WHERE c <> '' GROUP BY ALL) GROUP BY ALL) GROUP BY ALL),
measured AS (SELECT mw.*, a.n_tokens, a.n_types, round(a.dl, 4) AS dl_code, round(b.dl, 4) AS dl_gold, round(a.dl / b.dl, 6) AS dl_ratio FROM mw JOIN dlof a USING (corpus, method) JOIN dlof b USING (corpus, method) WHERE a.which = 'mine' AND b.which = 'gold')"""
