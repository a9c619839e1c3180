"""Relational operators round the methods, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..sources.tables import broadcast_if_small, table
from .registry import query

D = "documents"


def t(spark, sf, name):
    return table(spark, sf, name)


@query("rel_filter", "SELECT doc_id, lang, length(text)::INT AS n, CASE WHEN length(text) > 2000 THEN 'long' WHEN length(text) BETWEEN 500 AND 2000 THEN 'middle' ELSE 'short' END AS size FROM documents WHERE lang IN ('de', 'fr') AND text LIKE '%en%' AND NOT regexp_matches(text, '[0-9]')")
def rel_filter(spark, sf):
    n = F.length("text")
    d = t(spark, sf, D).where(F.col("lang").isin("de", "fr") & F.col("text").like("%en%") & ~F.col("text").rlike("[0-9]"))
    return d.select("doc_id", "lang", n.alias("n"), F.when(n > 2000, "long").when(n.between(500, 2000), "middle").otherwise("short").alias("size"))


@query("rel_nulls", "SELECT d.doc_id, coalesce(l.quality, -1) AS quality, l.quality IS NOT DISTINCT FROM l.toxic AS same FROM documents d LEFT JOIN labels l USING (doc_id)")
def rel_nulls(spark, sf):
    j = t(spark, sf, D).join(t(spark, sf, "labels"), "doc_id", "left")
    return j.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.col("quality").eqNullSafe(F.col("toxic")).alias("same"))


_JOIN = "SELECT n_name, o_orderpriority, count(*) AS n, sum(l_quantity) AS qty FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL"


def _joined(spark, sf, hint):
    """Orders by the way that hint names; they are broadcast only if they are few, like customers, and else merged."""
    li, o, c, n = (t(spark, sf, x) for x in ("lineitem", "orders", "customer", "nation"))
    way = broadcast_if_small if hint == "broadcast" else lambda x: x.hint(hint)
    j = li.join(way(o), li["l_orderkey"] == o["o_orderkey"]).join(broadcast_if_small(c) if hint == "broadcast" else c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    return j.groupBy("n_name", "o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"))


for _name, _hint in (("rel_join_broadcast", "broadcast"), ("rel_join_merge", "merge"), ("rel_join_hash", "shuffle_hash")):
    query(_name, _JOIN)(lambda spark, sf, h=_hint: _joined(spark, sf, h))


@query("rel_outer", "SELECT coalesce(a.k, b.k) AS k, a.n AS n_de, b.n AS n_fr FROM (SELECT source AS k, count(*) AS n FROM documents WHERE lang = 'de' GROUP BY 1) a FULL JOIN (SELECT source AS k, count(*) AS n FROM documents WHERE lang = 'fr' GROUP BY 1) b ON a.k = b.k")
def rel_outer(spark, sf):
    d = t(spark, sf, D)
    a = d.where("lang = 'de'").groupBy(F.col("source").alias("k")).agg(F.count("*").alias("n_de"))
    b = d.where("lang = 'fr'").groupBy(F.col("source").alias("k")).agg(F.count("*").alias("n_fr"))
    return a.join(b, "k", "full").select("k", "n_de", "n_fr")


@query("rel_right_outer", "SELECT r_name, n_name FROM nation RIGHT JOIN region ON n_regionkey = r_regionkey AND n_name LIKE 'A%'")
def rel_right_outer(spark, sf):
    n, r = t(spark, sf, "nation"), t(spark, sf, "region")
    return n.join(r, (n["n_regionkey"] == r["r_regionkey"]) & n["n_name"].like("A%"), "right").select("r_name", "n_name")


@query("rel_semi", "SELECT doc_id, lang FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND quality = 1)")
def rel_semi(spark, sf):
    return t(spark, sf, D).join(t(spark, sf, "labels").where("quality = 1"), "doc_id", "left_semi").select("doc_id", "lang")


@query("rel_anti", "SELECT doc_id, lang FROM documents d WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def rel_anti(spark, sf):
    return t(spark, sf, D).join(t(spark, sf, "labels"), "doc_id", "left_anti").select("doc_id", "lang")


@query("rel_theta", "SELECT b.lim, count(*) AS n FROM documents d JOIN (SELECT unnest([100, 1000, 10000])::BIGINT AS lim) b ON d.n_chars > b.lim GROUP BY 1")
def rel_theta(spark, sf):
    lim = spark.createDataFrame([(100,), (1000,), (10000,)], "lim bigint")
    return t(spark, sf, D).crossJoin(F.broadcast(lim)).where("n_chars > lim").groupBy("lim").agg(F.count("*").alias("n"))


@query("rel_range", "SELECT e.event_id AS first_id, c.event_id AS then_id FROM events e JOIN events c ON e.user_id = c.user_id AND c.ts > e.ts AND c.ts <= e.ts + INTERVAL 1 HOUR WHERE e.event_type = 'error' AND c.event_type = 'click'")
def rel_range(spark, sf):
    """An interval join as an equi-join on the hour and its next: no user's events all meet each other."""
    e = t(spark, sf, "events").withColumn("s", F.unix_timestamp(F.col("ts").cast("timestamp")))
    a = e.where("event_type = 'error'").select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("t0"), F.explode(F.array(F.floor(F.col("s") / 3600), F.floor(F.col("s") / 3600) + 1)).alias("h"))
    b = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("then_id"), F.col("ts").alias("t1"), F.floor(F.col("s") / 3600).alias("h"))
    return a.join(b, ["user_id", "h"]).where("t1 > t0 and t1 <= t0 + interval 1 hour").select("first_id", "then_id")


@query("rel_asof", "SELECT p.event_id, (SELECT max(s.ts) FROM events s WHERE s.user_id = p.user_id AND s.event_type = 'signup' AND s.ts <= p.ts) AS last_signup FROM events p WHERE p.event_type = 'purchase'")
def rel_asof(spark, sf):
    """The last signup at or before each purchase: one sorted pass for each user."""
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    e = t(spark, sf, "events").withColumn("last_signup", F.max(F.when(F.col("event_type") == "signup", F.col("ts"))).over(w))
    return e.where("event_type = 'purchase'").select("event_id", "last_signup")


@query("rel_agg", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS qty, round(avg(l_extendedprice), 4) AS price, round(stddev_samp(l_discount), 6) AS sd, min_by(l_orderkey, l_orderkey * 10 + l_linenumber) AS first_key, count(*) FILTER (WHERE l_tax > 0.05) AS taxed, median(l_quantity) AS med FROM lineitem GROUP BY ALL")
def rel_agg(spark, sf):
    g = t(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus")
    return g.agg(
        F.count("*").alias("n"), F.sum("l_quantity").alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("price"), F.round(F.stddev_samp("l_discount"), 6).alias("sd"),
        F.min_by("l_orderkey", F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("first_key"), F.count(F.when(F.col("l_tax") > 0.05, 1)).alias("taxed"), F.median("l_quantity").alias("med"),
    )


@query("rel_distinct", "SELECT lang, count(DISTINCT source) AS sources, count(DISTINCT text) AS texts FROM documents GROUP BY lang")
def rel_distinct(spark, sf):
    return t(spark, sf, D).groupBy("lang").agg(F.count_distinct("source").alias("sources"), F.count_distinct("text").alias("texts"))


@query("rel_approx", "SELECT 'ok' AS verdict")
def rel_approx(spark, sf):
    """Sketches stay within their error of the exact values."""
    d = t(spark, sf, D).agg(F.approx_count_distinct("text", 0.02).alias("a"), F.count_distinct("text").alias("b"), F.percentile_approx("n_chars", 0.5, 10000).alias("p"), F.median("n_chars").alias("q"))
    return d.select(F.when((F.abs(F.col("a") / F.col("b") - 1) < 0.1) & (F.abs(F.col("p") / F.col("q") - 1) < 0.05), "ok").otherwise("off").alias("verdict"))


@query("rel_collect", "SELECT user_id, list(event_type ORDER BY ts, event_id) AS types, len(list_distinct(list(event_type))) AS kinds FROM events GROUP BY user_id")
def rel_collect(spark, sf):
    e = t(spark, sf, "events").groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("x"), F.size(F.collect_set("event_type")).cast("bigint").alias("kinds"))
    return e.select("user_id", F.transform("x", lambda r: r["event_type"]).alias("types"), "kinds")


@query("rel_grouping_sets", "SELECT lang, source, count(*) AS n, grouping_id(lang, source)::BIGINT AS gid FROM documents GROUP BY GROUPING SETS ((lang, source), (lang), ())")
def rel_grouping_sets(spark, sf):
    t(spark, sf, D).createOrReplaceTempView("segmdl_documents")
    return spark.sql("SELECT lang, source, count(*) AS n, grouping_id(lang, source) AS gid FROM segmdl_documents GROUP BY lang, source GROUPING SETS ((lang, source), (lang), ())")


@query("rel_cube", "SELECT lang, source, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY CUBE (lang, source)")
def rel_cube(spark, sf):
    return t(spark, sf, D).cube("lang", "source").agg(F.sum("n_chars").alias("chars"))


@query("rel_rollup", "SELECT lang, source, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def rel_rollup(spark, sf):
    return t(spark, sf, D).rollup("lang", "source").agg(F.sum("n_chars").alias("chars"))


@query("rel_pivot", "SELECT source, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'en') AS en FROM documents GROUP BY source")
def rel_pivot(spark, sf):
    return t(spark, sf, D).groupBy("source").pivot("lang", ["de", "en"]).agg(F.count(F.lit(1))).na.fill(0).select("source", "de", "en")


@query("rel_unpivot", "SELECT doc_id, 'quality' AS kind, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def rel_unpivot(spark, sf):
    return t(spark, sf, "labels").unpivot("doc_id", ["quality", "toxic"], "kind", "value")


@query("rel_win_rank", "SELECT doc_id, row_number() OVER w AS rn, rank() OVER (PARTITION BY lang ORDER BY n_chars) AS rk, dense_rank() OVER (PARTITION BY lang ORDER BY n_chars) AS dr, round(percent_rank() OVER (PARTITION BY lang ORDER BY n_chars), 6) AS pr, round(cume_dist() OVER (PARTITION BY lang ORDER BY n_chars), 6) AS cd, ntile(4) OVER w AS q FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars, doc_id)")
def rel_win_rank(spark, sf):
    w, v = Window.partitionBy("lang").orderBy("n_chars", "doc_id"), Window.partitionBy("lang").orderBy("n_chars")
    return t(spark, sf, D).select("doc_id", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"), F.ntile(4).over(w).alias("q"))


@query("rel_win_lag", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after, first_value(event_type) OVER w AS first, nth_value(event_type, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def rel_win_lag(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(spark, sf, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"), F.first("event_type").over(w).alias("first"), F.nth_value("event_type", 2).over(w).alias("second"))


@query("rel_win_frame_rows", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS s FROM events")
def rel_win_frame_rows(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return t(spark, sf, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("s"))


@query("rel_win_frame_range", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY epoch(o_orderdate)::BIGINT RANGE BETWEEN 2592000 PRECEDING AND CURRENT ROW) AS n FROM orders")
def rel_win_frame_range(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy(F.unix_timestamp(F.col("o_orderdate").cast("timestamp"))).rangeBetween(-2592000, 0)
    return t(spark, sf, "orders").select("o_orderkey", F.count("*").over(w).alias("n"))


@query("rel_topk", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC NULLS LAST, p_partkey LIMIT 10")
def rel_topk(spark, sf):
    return t(spark, sf, "part").orderBy(F.col("p_retailprice").desc_nulls_last(), "p_partkey").limit(10).select("p_partkey", "p_retailprice")


@query("rel_topk_group", "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS r FROM part) WHERE r <= 3")
def rel_topk_group(spark, sf):
    w = Window.partitionBy("p_brand").orderBy(F.col("p_retailprice").desc(), "p_partkey")
    return t(spark, sf, "part").withColumn("r", F.row_number().over(w)).where("r <= 3").select("p_brand", "p_partkey")


@query("rel_union", "SELECT p_brand AS x FROM part UNION ALL SELECT p_type FROM part")
def rel_union(spark, sf):
    p = t(spark, sf, "part")
    return p.select(F.col("p_brand").alias("x")).unionByName(p.select(F.col("p_type").alias("x")))


def _sides(spark, sf):
    """Nations of customers and of suppliers: two tables, with repeats."""
    return t(spark, sf, "customer").select(F.col("c_nationkey").alias("nation")), t(spark, sf, "supplier").select(F.col("s_nationkey").alias("nation"))


_A, _B = "SELECT c_nationkey AS nation FROM customer", "SELECT s_nationkey AS nation FROM supplier"
for _name, _op, _word in (("rel_intersect", "intersect", "INTERSECT"), ("rel_intersect_all", "intersectAll", "INTERSECT ALL"), ("rel_except", "subtract", "EXCEPT"), ("rel_except_all", "exceptAll", "EXCEPT ALL")):
    query(_name, f"{_A} {_word} {_B}")(lambda spark, sf, op=_op: (lambda a, b: getattr(a, op)(b))(*_sides(spark, sf)))


@query("rel_strings", r"SELECT p_partkey, upper(p_name) AS up, substr(p_name, 2, 3) AS sub, replace(p_name, 'e', '3') AS rep, regexp_extract(p_name, '([a-z]+) ([a-z]+)', 2) AS second, instr(p_name, 'o')::INT AS at, reverse(p_name) AS rev, repeat('ab', 2) AS ab, trim('  x ') AS tr, translate(p_name, 'abc', 'xyz') AS tl, levenshtein(p_brand, p_type)::INT AS lev, strlen(p_name)::INT AS bytes, concat_ws('-', p_brand, p_type) AS cw FROM part")
def rel_strings(spark, sf):
    n = F.col("p_name")
    return t(spark, sf, "part").select(
        "p_partkey", F.upper(n).alias("up"), F.substring(n, 2, 3).alias("sub"), F.replace(n, F.lit("e"), F.lit("3")).alias("rep"), F.regexp_extract(n, "([a-z]+) ([a-z]+)", 2).alias("second"), F.instr(n, "o").alias("at"),
        F.reverse(n).alias("rev"), F.repeat(F.lit("ab"), 2).alias("ab"), F.trim(F.lit("  x ")).alias("tr"), F.translate(n, "abc", "xyz").alias("tl"), F.levenshtein("p_brand", "p_type").alias("lev"), F.octet_length(n).alias("bytes"), F.concat_ws("-", "p_brand", "p_type").alias("cw"),
    )


@query("rel_math", "SELECT l_orderkey, l_linenumber, round(log2(l_quantity), 6) AS lg, floor(l_extendedprice)::BIGINT AS fl, round(pow(l_discount, 2), 8) AS pw, greatest(l_discount, l_tax) AS gr, round(exp(-l_tax), 8) AS ex, (l_orderkey % 7)::BIGINT AS md, (l_linenumber << 2)::BIGINT AS sh, bit_count(l_linenumber::BIGINT)::INT AS bc, abs(l_discount - l_tax) < 0.02 AS near FROM lineitem")
def rel_math(spark, sf):
    c = F.col
    return t(spark, sf, "lineitem").select(
        "l_orderkey", "l_linenumber", F.round(F.log2("l_quantity"), 6).alias("lg"), F.floor("l_extendedprice").alias("fl"), F.round(F.pow("l_discount", F.lit(2)), 8).alias("pw"), F.greatest("l_discount", "l_tax").alias("gr"), F.round(F.exp(-c("l_tax")), 8).alias("ex"),
        F.pmod("l_orderkey", F.lit(7)).cast("bigint").alias("md"), F.shiftleft(c("l_linenumber").cast("bigint"), 2).alias("sh"), F.bit_count(c("l_linenumber").cast("bigint")).alias("bc"), (F.abs(c("l_discount") - c("l_tax")) < 0.02).alias("near"),
    )


@query("rel_dates", "SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS m, year(o_orderdate)::INT AS y, count(*) AS n, min(date_diff('day', DATE '1990-01-01', o_orderdate::DATE))::INT AS d FROM orders GROUP BY ALL")
def rel_dates(spark, sf):
    d = F.col("o_orderdate")
    g = t(spark, sf, "orders").groupBy(F.date_trunc("month", d).cast("timestamp_ntz").alias("m"), F.year(d).alias("y"))
    return g.agg(F.count("*").alias("n"), F.min(F.datediff(d.cast("date"), F.lit("1990-01-01").cast("date"))).alias("d"))


@query("rel_arrays", "SELECT p_partkey, w, len(w)::INT AS n, list_sort(w) AS s, list_contains(w, 'red') AS has, list_transform(w, lambda x: length(x))::INT[] AS ls, list_sum(list_transform(w, lambda x: length(x)))::INT AS total, w[1] AS first, list_filter(w, lambda x: length(x) > 4) AS long FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part)")
def rel_arrays(spark, sf):
    p = t(spark, sf, "part").select("p_partkey", F.split("p_name", " ").alias("w"))
    return p.select(
        "p_partkey", "w", F.size("w").alias("n"), F.array_sort("w").alias("s"), F.array_contains("w", "red").alias("has"), F.transform("w", F.length).alias("ls"),
        F.aggregate("w", F.lit(0), lambda a, x: a + F.length(x)).alias("total"), F.element_at("w", 1).alias("first"), F.filter("w", lambda x: F.length(x) > 4).alias("long"),
    )


@query("rel_maps", "SELECT lang, list_sort(list(source)) AS ks, max(n) AS top FROM (SELECT lang, source, count(*) AS n FROM documents GROUP BY ALL) GROUP BY lang")
def rel_maps(spark, sf):
    g = t(spark, sf, D).groupBy("lang", "source").agg(F.count("*").alias("n"))
    m = g.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "n"))).alias("m"))
    return m.select("lang", F.array_sort(F.map_keys("m")).alias("ks"), F.array_max(F.map_values(F.transform_values("m", lambda k, v: v))).alias("top"))


@query("rel_json", "SELECT event_id, json_extract_string(props, '$.' || k) AS v FROM events, (SELECT json_keys(props)[1] AS k FROM events LIMIT 1)")
def rel_json(spark, sf):
    e = t(spark, sf, "events")
    key = F.element_at(F.json_object_keys("props"), 1)
    k = e.select(key.alias("k")).limit(1)
    return e.crossJoin(F.broadcast(k)).select("event_id", F.element_at(F.from_json("props", "map<string,string>"), F.col("k")).alias("v"))


@query("rel_subquery_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o_totalprice > 200000)")
def rel_subquery_exists(spark, sf):
    for n in ("customer", "orders"):
        t(spark, sf, n).createOrReplaceTempView(f"segmdl_{n}")
    return spark.sql("SELECT c_custkey FROM segmdl_customer c WHERE EXISTS (SELECT 1 FROM segmdl_orders o WHERE o.o_custkey = c.c_custkey AND o_totalprice > 200000)")


@query("rel_subquery_scalar", "SELECT p_partkey FROM part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part)")
def rel_subquery_scalar(spark, sf):
    t(spark, sf, "part").createOrReplaceTempView("segmdl_part")
    return spark.sql("SELECT p_partkey FROM segmdl_part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM segmdl_part)")


_CTE = """WITH lex AS (SELECT word, count(*) AS cnt FROM (SELECT {explode} AS word FROM {part}) GROUP BY word),
t AS (SELECT sum(cnt) * log2(sum(cnt)) - sum(cnt * log2(cnt)) AS text_bits, count(*) AS n_types FROM lex),
c AS (SELECT c, count(*) AS k FROM (SELECT {letters} AS c FROM lex) WHERE c <> '' GROUP BY c),
l AS (SELECT sum(k) * log2(sum(k)) - sum(k * log2(k)) AS lex_bits FROM c)
SELECT n_types, round(text_bits + lex_bits, 4) AS dl_code FROM t CROSS JOIN l"""


@query("rel_cte", _CTE.format(explode="unnest(string_split(p_name, ' '))", part="part", letters="unnest(string_split(word, ''))"))
def rel_cte(spark, sf):
    """The code length of a lexicon in one SQL statement."""
    t(spark, sf, "part").createOrReplaceTempView("segmdl_part")
    return spark.sql(_CTE.format(explode="explode(split(p_name, ' '))", part="segmdl_part", letters="explode(split(word, ''))"))


@query("rel_explode", "SELECT p_partkey, i::INT AS pos, w[i + 1] AS word FROM (SELECT p_partkey, string_split(p_name, ' ') AS w, unnest(range(0, len(string_split(p_name, ' ')))) AS i FROM part)")
def rel_explode(spark, sf):
    return t(spark, sf, "part").select("p_partkey", F.posexplode(F.split("p_name", " ")).alias("pos", "word"))


@query("rel_stack", "SELECT n_name, 'key' AS what, n_nationkey AS v FROM nation UNION ALL SELECT n_name, 'region', n_regionkey FROM nation")
def rel_stack(spark, sf):
    return t(spark, sf, "nation").selectExpr("n_name", "stack(2, 'key', n_nationkey, 'region', n_regionkey) AS (what, v)")


@query("rel_sample_hash", "SELECT doc_id FROM documents WHERE ('0x' || substr(md5(doc_id::VARCHAR), 1, 8))::BIGINT < 429496729")
def rel_sample_hash(spark, sf):
    return t(spark, sf, D).where(F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 8), 16, 10).cast("bigint") < 429496729).select("doc_id")


@query("rel_repartition", "SELECT lang, count(*) AS n FROM documents GROUP BY lang")
def rel_repartition(spark, sf):
    """Range and hash partitioning, and fewer partitions, leave results alone."""
    d = t(spark, sf, D).select("doc_id", "lang").repartitionByRange(4, "doc_id").sortWithinPartitions("doc_id").repartition(6, "lang").coalesce(3)
    return d.groupBy("lang").agg(F.count("*").alias("n"))
