"""Operators, functions, sources and streams around the methods, registered like the experiments."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexigram import schemas
from lexigram.functions import codes
from lexigram.operators import lexicon as lex
from lexigram.operators import postings, search
from lexigram.operators.postings import STRETCH
from lexigram.plans.storage import scratch, table
from lexigram.sources import files, gram_index
from lexigram.streaming import jobs
from lexigram.workloads import documents, lex_sql, lexicon, pairs_sql, register, with_

MONEY = "decimal(18,2)"


def _t(name: str):
    return lambda s, d: table(s, d, name)


# Scans, filters and projections.


@register("scan_parquet", "SELECT l_orderkey, l_quantity::BIGINT AS quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_returnflag = 'R'")
def scan_parquet(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").where("l_shipdate >= timestamp '1998-01-01' and l_returnflag = 'R'")
    return rows.select("l_orderkey", F.col("l_quantity").cast("long").alias("quantity"))


@register("filter_like", "SELECT p_partkey, p_name FROM part WHERE (p_name LIKE '%ring' OR lower(p_name) LIKE 'small%' OR regexp_matches(p_name, 'w.dg')) AND p_size BETWEEN 5 AND 20 AND p_type IN ('ECONOMY', 'STANDARD')")
def filter_like(spark: SparkSession, sf_dir: str) -> DataFrame:
    name = F.col("p_name")
    rows = table(spark, sf_dir, "part").where((name.like("%ring") | name.ilike("small%") | name.rlike("w.dg")) & F.col("p_size").between(5, 20) & F.col("p_type").isin("ECONOMY", "STANDARD"))
    return rows.select("p_partkey", "p_name")


@register("filter_case", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band FROM orders WHERE o_orderstatus IS NOT DISTINCT FROM 'F'")
def filter_case(spark: SparkSession, sf_dir: str) -> DataFrame:
    price = F.col("o_totalprice")
    band = F.when(price > 200000, "high").when(price > 100000, "mid").otherwise("low")
    return table(spark, sf_dir, "orders").where(F.col("o_orderstatus").eqNullSafe("F")).select("o_orderkey", band.alias("band"))


# Joins.


@register("join_broadcast", "SELECT n_name, r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def join_broadcast(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")  # 25 and 5 rows by definition
    joined = table(spark, sf_dir, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("n_name", "r_name").agg(F.count("*").alias("customers"))


@register("join_smj", "SELECT o_orderpriority, count(*) AS lines, sum(l_quantity)::BIGINT AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority")
def join_smj(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy("o_orderpriority").agg(F.count("*").alias("lines"), F.sum("l_quantity").cast("long").alias("quantity"))


def _two(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    a = lex.vocabulary(lex.tokens(documents(spark, sf_dir))).select("word", "occ")
    return a, lex.vocabulary(lex.tokens(table(spark, sf_dir, "conversations"), "text", "conv_id")).select("word", F.col("occ").alias("occ_b"))


_TWO_SQL = "a AS (SELECT word, count(*) AS occ FROM (SELECT unnest(regexp_extract_all(text, '[A-Za-z]+')) AS word FROM documents) GROUP BY word), b AS (SELECT word, count(*) AS occ_b FROM (SELECT unnest(regexp_extract_all(text, '[A-Za-z]+')) AS word FROM conversations) GROUP BY word)"
for _how, _sql in (
    ("left", "SELECT word, occ, occ_b FROM a LEFT JOIN b USING (word)"),
    ("full", "SELECT word, occ, occ_b FROM a FULL JOIN b USING (word)"),
    ("semi", "SELECT word, occ FROM a WHERE word IN (SELECT word FROM b)"),
    ("anti", "SELECT word, occ_b FROM b WHERE word NOT IN (SELECT word FROM a)"),
):
    register(f"join_{_how}", with_(_TWO_SQL, select=_sql))(lambda s, d, h=_how: (lambda a, b: b.join(a, "word", "left_anti") if h == "anti" else a.join(b, "word", {"semi": "left_semi", "full": "full"}.get(h, h)))(*_two(s, d)))


@register("asof_events", "SELECT event_id, (SELECT max(e2.event_id) FROM events e2 WHERE e2.user_id = e.user_id AND e2.event_type = 'view' AND e2.ts = (SELECT max(e3.ts) FROM events e3 WHERE e3.user_id = e.user_id AND e3.event_type = 'view' AND e3.ts < e.ts)) AS last_view FROM events e WHERE event_type = 'purchase'")
def asof_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last view before each purchase of a user: a union in time order and the last value seen, no inequality join."""
    e = table(spark, sf_dir, "events").where("event_type in ('view', 'purchase')")
    before = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    view = F.when(F.col("event_type") == "view", F.struct("ts", "event_id"))
    return e.withColumn("v", F.max(view).over(before)).where("event_type = 'purchase'").select("event_id", F.col("v.event_id").alias("last_view"))


@register("join_interval", "SELECT count(*) AS pairs_ FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def join_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events within an hour of each other: both sides meet in hour buckets, so the inequality runs within (user, hour)."""
    e = table(spark, sf_dir, "events").select("user_id", F.col("ts"), F.floor(F.unix_timestamp("ts") / 3600).alias("h"))
    a = e.select("user_id", F.col("ts").alias("t"), F.explode(F.array(F.col("h"), F.col("h") + 1)).alias("h"))
    return a.join(e, ["user_id", "h"]).where("ts > t and ts <= t + interval 1 hour").agg(F.count("*").alias("pairs_"))


@register("join_lateral", "SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM customer JOIN orders ON o_custkey = c_custkey) WHERE r <= 2")
def join_lateral(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two dearest orders of each customer."""
    table(spark, sf_dir, "customer").createOrReplaceTempView("customer")
    table(spark, sf_dir, "orders").createOrReplaceTempView("orders")
    return spark.sql("SELECT c_custkey, o.o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) o")


@register("join_salted", "SELECT l_returnflag, count(*) AS lines FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_returnflag")
def join_salted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A join whose large side is spread over salts and whose small side is repeated for each."""
    salts = 8
    big = table(spark, sf_dir, "lineitem").withColumn("salt", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(salts)))
    small = table(spark, sf_dir, "part").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return big.join(small, (F.col("l_partkey") == F.col("p_partkey")) & (big["salt"] == small["salt"])).groupBy("l_returnflag").agg(F.count("*").alias("lines"))


# Aggregates.


@register("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity)::BIGINT AS quantity, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DECIMAL(18,2)) AS price, count(DISTINCT l_suppkey) AS suppliers, count(*) FILTER (WHERE l_discount > 0.05) AS discounted FROM lineitem GROUP BY ALL HAVING count(*) > 10")
def agg_basic(spark: SparkSession, sf_dir: str) -> DataFrame:
    return (
        table(spark, sf_dir, "lineitem")
        .groupBy("l_returnflag", "l_linestatus")
        .agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("quantity"), F.sum(F.col("l_extendedprice").cast(MONEY)).cast(MONEY).alias("price"), F.count_distinct("l_suppkey").alias("suppliers"), F.count_if(F.col("l_discount") > 0.05).alias("discounted"))
        .where("n > 10")
    )


@register("agg_min_max_by", "SELECT lang, min(n_chars) AS shortest, arg_max(doc_id, n_chars * 1000000 + doc_id) AS longest_doc FROM documents GROUP BY lang")
def agg_min_max_by(spark: SparkSession, sf_dir: str) -> DataFrame:
    return documents(spark, sf_dir).groupBy("lang").agg(F.min("n_chars").alias("shortest"), F.max_by("doc_id", F.col("n_chars") * 1000000 + F.col("doc_id")).alias("longest_doc"))


@register("agg_listagg", "SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) AS nations FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def agg_listagg(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name").agg(F.expr("listagg(n_name, ',') within group (order by n_name)").alias("nations"))


@register("agg_percentile", "SELECT lang, quantile_disc(n_chars, 0.5) AS median, quantile_disc(n_chars, 0.9) AS p90 FROM documents GROUP BY lang")
def agg_percentile(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = lambda x: F.expr(f"cast(percentile_disc({x}) within group (order by n_chars) as bigint)")
    return documents(spark, sf_dir).groupBy("lang").agg(q(0.5).alias("median"), q(0.9).alias("p90"))


@register("approx_vocabulary")
def approx_vocabulary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Estimated vocabulary per language, from sketches that merge."""
    words = documents(spark, sf_dir).select("lang", F.explode(F.regexp_extract_all("text", F.lit("[A-Za-z]+"), F.lit(0))).alias("word"))
    return words.groupBy("lang").agg(F.approx_count_distinct("word", 0.01).alias("about"), F.hll_sketch_estimate(F.hll_sketch_agg("word")).alias("sketch"))


for _kind, _sql in (("rollup", "ROLLUP (lang, source)"), ("cube", "CUBE (lang, source)"), ("grouping_sets", "GROUPING SETS ((lang), (source), ())")):
    register(f"{_kind}_lang_source", f"SELECT lang, source, count(*) AS docs, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY {_sql}")(
        lambda s, d, k=_kind: (
            documents(s, d).groupingSets([["lang"], ["source"], []], "lang", "source") if k == "grouping_sets" else getattr(documents(s, d), k)("lang", "source")
        ).agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))
    )


@register("pivot_events", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view_ FROM events WHERE event_type IN ('click', 'view') GROUP BY user_id")
def pivot_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).withColumnRenamed("view", "view_")
    return p.where("click is not null or view_ is not null").na.fill(0)


@register("unpivot_parts", "SELECT p_partkey, 'size' AS what, p_size::BIGINT AS n FROM part UNION ALL SELECT p_partkey, 'cents', (p_retailprice * 100)::BIGINT FROM part")
def unpivot_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = table(spark, sf_dir, "part").select("p_partkey", F.col("p_size").cast("long").alias("size"), F.round(F.col("p_retailprice") * 100).cast("long").alias("cents"))
    return wide.unpivot("p_partkey", ["size", "cents"], "what", "n")


# Windows, sorting and sets.


@register("win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, ntile(4) OVER w AS tile FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def win_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    by = Window.partitionBy("o_custkey")
    w, v = by.orderBy("o_orderdate", "o_orderkey"), by.orderBy("o_orderpriority")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("tile"))


@register("win_offset", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first_, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_ FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_offset(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first_"), F.nth_value("event_id", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second_"))


@register("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS last_hour, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS last_four FROM events")
def win_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    by = Window.partitionBy("user_id")
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    return table(spark, sf_dir, "events").withColumn("m", micros).select("event_id", F.count("*").over(by.orderBy("m").rangeBetween(-3_600_000_000, 0)).alias("last_hour"), F.count("*").over(by.orderBy("m", "event_id").rowsBetween(-3, 0)).alias("last_four"))


@register("topk_grams", with_(lex_sql(), pairs_sql(3), select="SELECT gram, count(*) AS p FROM pairs GROUP BY gram ORDER BY p DESC, gram LIMIT 50"))
def topk_grams(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = postings.pairs(lexicon(spark, sf_dir), 3).groupBy("gram").agg(F.count("*").alias("p"))
    return counted.orderBy(F.desc("p"), "gram").limit(50)


@register("topk_per_lang", "SELECT lang, word, n FROM (SELECT lang, word, n, row_number() OVER (PARTITION BY lang ORDER BY n DESC, word) AS r FROM (SELECT lang, word, count(*) AS n FROM (SELECT lang, unnest(regexp_extract_all(text, '[A-Za-z]+')) AS word FROM documents) GROUP BY ALL)) WHERE r <= 10")
def topk_per_lang(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = documents(spark, sf_dir).select("lang", F.explode(F.regexp_extract_all("text", F.lit("[A-Za-z]+"), F.lit(0))).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))
    return words.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))).where("r <= 10").select("lang", "word", "n")


@register("offset_page", "SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 20 OFFSET 30")
def offset_page(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select("c_custkey").orderBy("c_custkey").offset(30).limit(20)


for _kind, _op in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("union_all", "UNION ALL"), ("except_all", "EXCEPT ALL"), ("intersect_all", "INTERSECT ALL")):
    register(f"set_{_kind}", f"SELECT source AS v FROM documents {_op} SELECT 'src' || (event_id % 30) FROM events")(
        lambda s, d, k=_kind: (
            lambda a, b: {"union": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "except": lambda: a.subtract(b), "union_all": lambda: a.unionByName(b), "except_all": lambda: a.exceptAll(b), "intersect_all": lambda: a.intersectAll(b)}[k]()
        )(documents(s, d).select(F.col("source").alias("v")), table(s, d, "events").select(F.concat(F.lit("src"), (F.col("event_id") % 30).cast("string")).alias("v")))
    )


# Functions.


@register("fn_string", with_(lex_sql(), select="SELECT word, upper(word) AS up, reverse(word) AS rev, lpad(word, 12, '.') AS padded, instr(word, 'th') AS at_, replace(word, 'e', '3') AS rep, translate(word, 'ae', 'xy') AS tr, levenshtein(word, 'other') AS dist, md5(word) AS digest, strlen(word) AS bytes, contains(word, 'in') AS has, regexp_replace(word, '[aeiou]', '', 'g') AS cons FROM lex"))
def fn_string(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = F.col("word")
    return lexicon(spark, sf_dir).select(
        "word", F.upper(w).alias("up"), F.reverse(w).alias("rev"), F.lpad(w, 12, ".").alias("padded"), F.instr(w, "th").cast("long").alias("at_"), F.replace(w, F.lit("e"), F.lit("3")).alias("rep"), F.translate(w, "ae", "xy").alias("tr"),
        F.levenshtein(w, F.lit("other")).cast("long").alias("dist"), F.md5(w).alias("digest"), F.octet_length(w).cast("long").alias("bytes"), w.contains("in").alias("has"), F.regexp_replace(w, "[aeiou]", "").alias("cons"),
    )


@register("fn_bits", "SELECT x, length(bin(x)) AS digits, bit_count(x) AS ones, x & 12 AS a, x | 12 AS o, xor(x, 12) AS e, x << 3 AS l, x >> 2 AS r FROM (SELECT unnest(range(1, 1000)) AS x)")
def fn_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = F.col("x")
    return spark.range(1, 1000).select(F.col("id").alias("x")).select("x", F.length(F.bin(x)).alias("digits"), F.bit_count(x).alias("ones"), x.bitwiseAND(12).alias("a"), x.bitwiseOR(12).alias("o"), x.bitwiseXOR(12).alias("e"), F.shiftleft(x, 3).alias("l"), F.shiftright(x, 2).alias("r"))


@register("fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month, year(o_orderdate) AS y, dayofyear(o_orderdate) AS doy, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS days, (o_orderdate + INTERVAL 2 MONTH)::DATE AS later FROM orders")
def fn_date(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.date_trunc("month", d).cast("timestamp_ntz").alias("month"), F.year(d).alias("y"), F.dayofyear(d).alias("doy"), F.date_diff(d.cast("date"), F.lit("1995-01-01").cast("date")).alias("days"), F.add_months(d.cast("date"), 2).alias("later"))


@register("fn_array", with_(lex_sql(), select="SELECT word, len(list_distinct(string_split(word, ''))) AS letters, list_sum(list_transform(list_filter(string_split(word, ''), lambda c: c <> 'e'), lambda c: ascii(c)))::BIGINT AS total FROM lex"))
def fn_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    chars = F.filter(F.split("word", ""), lambda c: c != "")
    rest = F.transform(F.filter(chars, lambda c: c != "e"), lambda c: F.ascii(c).cast("long"))
    total = F.aggregate(rest, F.lit(0).cast("long"), lambda a, x: a + x)
    return lexicon(spark, sf_dir).select("word", F.size(F.array_distinct(chars)).alias("letters"), F.when(F.size(rest) > 0, total).alias("total"))


@register("fn_map", "SELECT event_type, map_extract_value(m, 'n') AS n FROM (SELECT event_type, map {'n': count(*)} AS m FROM events GROUP BY event_type)")
def fn_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = table(spark, sf_dir, "events").groupBy("event_type").agg(F.count("*").alias("c"))
    return counted.select("event_type", F.map_from_entries(F.array(F.struct(F.lit("n"), F.col("c")))).alias("m")).select("event_type", F.try_element_at("m", F.lit("n")).alias("n"))


@register("fn_json", "SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY event_type")
def fn_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    parsed = table(spark, sf_dir, "events").withColumn("j", F.from_json("props", "k bigint"))
    return parsed.groupBy("event_type").agg(F.sum("j.k").alias("k"))


@register("vector_neighbours")
def vector_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cosine likeness of each vector and the one after it."""
    v = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("a"))
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, t: s + t)
    pairs_ = v.join(v.select((F.col("vec_id") - 1).alias("vec_id"), F.col("a").alias("b")), "vec_id")
    return pairs_.select("vec_id", F.try_divide(dot("a", "b"), F.sqrt(dot("a", "a") * dot("b", "b"))).alias("cosine"))


# Time windows, in batch and as streams.

TUMBLING_SQL = "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL"
SLIDING_SQL = "SELECT start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR * k AS start FROM events, (VALUES (0), (1)) v(k)) GROUP BY start"
SESSION_SQL = "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s"
FOLLOW_SQL = "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE WHERE a.event_type = 'click' AND b.event_type = 'purchase'"

for _name, _make, _sql in (("tumbling", jobs.tumbling, TUMBLING_SQL), ("sliding", jobs.sliding, SLIDING_SQL), ("session", jobs.sessions, SESSION_SQL)):
    register(f"win_{_name}", _sql)(lambda s, d, m=_make: m(table(s, d, "events")))
    register(f"stream_{_name}", _sql)(lambda s, d, m=_make: jobs.run(m(jobs.stream(s, d, "events")), "complete"))

register("stream_follow_ups", FOLLOW_SQL)(lambda s, d: jobs.run(jobs.follow_ups(jobs.stream(s, d, "events"), jobs.stream(s, d, "events")), "append"))
register("stream_lexicon", "SELECT DISTINCT unnest(regexp_extract_all(text, '[A-Za-z]+')) AS word FROM conversations EXCEPT SELECT unnest(regexp_extract_all(text, '[A-Za-z]+')) FROM documents")(lambda s, d: jobs.run(jobs.lexicon_growth(jobs.stream(s, d, "conversations"), _two(s, d)[0]), "append"))
register("stream_known_tokens", "SELECT role, count(*) AS n FROM (SELECT role, unnest(regexp_extract_all(text, '[A-Za-z]+')) AS word FROM conversations) WHERE word IN (SELECT unnest(regexp_extract_all(text, '[A-Za-z]+')) FROM documents) GROUP BY role")(lambda s, d: jobs.run(jobs.known_tokens(jobs.stream(s, d, "conversations"), _two(s, d)[0]), "complete"))


@register("stream_user_totals", "SELECT user_id, count(*) AS n, CAST(sum(round(value * 100)) AS BIGINT) AS cents FROM events GROUP BY user_id")
def stream_user_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last total of each user from a stream with custom state."""
    totals = jobs.run(jobs.user_totals(jobs.stream(spark, sf_dir, "events")), "update")
    return totals.groupBy("user_id").agg(F.max("n").alias("n"), F.max_by("cents", "n").alias("cents"))


def _instants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@register("stream_late", TUMBLING_SQL.replace("FROM events", "FROM events WHERE ts >= TIMESTAMP '2024-01-10'"))
def stream_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The third batch lies behind the watermark that the first has set when the second begins, so nothing of it counts."""
    events = _instants(spark, sf_dir)
    recent = F.col("ts") >= F.lit("2024-01-10").cast("timestamp")
    counted = jobs.run(jobs.tumbling(jobs.stream_of([events.where(recent & (F.col("event_id") % 2 == i)) for i in (0, 1)] + [events.where(~recent)])), "update")
    return counted.groupBy("start", "event_type").agg(F.max("n").alias("n"))


@register("stream_once", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def stream_once(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event comes in two batches and counts once."""
    events = _instants(spark, sf_dir)
    return jobs.run(jobs.once(jobs.stream_of([events, events]), delay="60 days"), "append").groupBy("event_type").agg(F.count("*").alias("n"))


@register("stream_index", "SELECT unnest(regexp_extract_all(text, '[A-Za-z]+')) AS word FROM conversations UNION SELECT unnest(regexp_extract_all(text, '[A-Za-z]+')) FROM benchmark")
def stream_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An index of one table's words that a stream of another's texts makes grow, batch by batch."""
    texts = table(spark, sf_dir, "conversations")
    index = search.GramIndex.write(lex.build(table(spark, sf_dir, "benchmark"), doc="item_id"), "first_seen", 3, 1, "delta", shards=2)
    return jobs.grow_index(jobs.stream_of([texts.where(F.col("conv_id") % 3 == i) for i in range(3)]), index, "conv_id").words().select("word")


# Sources.


@register("ds_contains", with_(lex_sql("sorted"), select="SELECT ord, word FROM lex WHERE word LIKE '%tion%' AND word LIKE 'th%'"))
def ds_contains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conditions pushed into the index source."""
    gram_index.register(spark)
    index = search.GramIndex.write(lexicon(spark, sf_dir, "sorted"), "sorted", 3, 8, "doubling", shards=3)
    return gram_index.where_matches(spark.read.format("gramindex").load(index.uri), "word", "th*tion*")


def _source(spark: SparkSession, sf_dir: str) -> DataFrame:
    gram_index.register(spark)
    return spark.read.format("gramindex").load(search.GramIndex.write(lexicon(spark, sf_dir, "sorted"), "sorted", 3, 8, "doubling", shards=3).uri)


@register("ds_no_filter", with_(lex_sql("sorted"), select="SELECT ord, word FROM lex"))
def ds_no_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _source(spark, sf_dir)


@register("ds_short_literal", with_(lex_sql("sorted"), select="SELECT ord, word FROM lex WHERE contains(word, 'th') AND ends_with(word, 'e')"))
def ds_short_literal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conditions shorter than a gram."""
    return _source(spark, sf_dir).where(F.contains("word", F.lit("th")) & F.endswith("word", F.lit("e")))


@register("ds_bracket", "SELECT word FROM (SELECT DISTINCT url || '[' || page_id % 3 || ']' AS word FROM pages) WHERE contains(word, '[2]')")
def ds_bracket(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Literals with brackets are no classes."""
    gram_index.register(spark)
    urls = table(spark, sf_dir, "pages").select(F.concat("url", F.lit("["), (F.col("page_id") % 3).cast("string"), F.lit("]")).alias("u"))
    index = search.GramIndex.write(lex.of_column(urls, "u"), "sorted", 3, 4, "uniform", shards=2)
    return spark.read.format("gramindex").load(index.uri).where(F.contains("word", F.lit("[2]"))).select("word")


@register("sink_bucketed", with_(lex_sql(), select="SELECT a.word, a.occ FROM lex a JOIN lex b ON a.word = b.word"))
def sink_bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A bucketed lexicon joined with itself, without an exchange."""
    at = scratch(spark, "bucketed")
    name = "lexicon_" + at[-32:]
    files.save_bucketed(lexicon(spark, sf_dir), name, "word", 4, at)
    return spark.table(name).select("word", "occ").join(spark.table(name).select("word"), "word")


for _kind in ("text", "csv", "json", "orc", "parquet"):
    register(f"format_{_kind}", with_(lex_sql(), select="SELECT word FROM lex" if _kind == "text" else "SELECT ord, word, occ FROM lex"))(
        lambda s, d, k=_kind: (lambda p: (files.write(lexicon(s, d), p, k), files.read(s, p, k, schemas.LEXICON))[1].select(*(["word"] if k == "text" else ["ord", "word", "occ"])))(scratch(s, f"lexicon-{k}"))
    )


# User functions and SQL.


@register("udf_code_round_trip", with_(lex_sql(), pairs_sql(3), select="SELECT gram, count(*) AS p, CAST(sum(item) AS BIGINT) AS s FROM pairs GROUP BY gram"))
def udf_code_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries of stretches of ordinals coded and decoded again, in batches."""
    words = lexicon(spark, sf_dir)
    n = words.count()
    local = postings.pairs(words, 3).withColumn("shard", F.floor(F.col("item") / STRETCH).cast("int")).withColumn("item", F.col("item") % STRETCH)
    coded = postings.entries(local, "doubling", min(n, STRETCH), ("shard", "gram"))

    def back(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            items = [codes.decode_array(x, "doubling", p, w).cumsum() - 1 for x, p, w in zip(b.column(3).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True)]
            sums = [int(i.sum()) + len(i) * s * STRETCH for i, s in zip(items, b.column(4).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(sums, pa.int64())], ["gram", "p", "s"])

    decoded = coded.select("gram", "p", "b", "payload", "shard").mapInArrow(back, "gram string, p long, s long")
    return decoded.groupBy("gram").agg(F.sum("p").alias("p"), F.sum("s").alias("s"))


@register("udf_bits_total", with_(lex_sql(), select="SELECT length(word) AS n, CAST(sum(2 * length(bin(ord + 1)) - 1) AS BIGINT) AS bits FROM lex GROUP BY ALL"))
def udf_bits_total(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A grouped aggregate in pandas."""

    @F.pandas_udf("long")
    def bits_total(x: pd.Series) -> int:
        return int(sum(2 * int(v).bit_length() - 1 for v in x))

    return lexicon(spark, sf_dir).select(F.char_length("word").cast("long").alias("n"), (F.col("ord") + 1).alias("x")).groupBy("n").agg(bits_total("x").alias("bits"))


@register("udtf_pattern_grams", "SELECT 'th*ing' AS pattern, unnest(['|th', 'ing', 'ng|']) AS gram")
def udtf_pattern_grams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A table function in SQL that gives the grams of a pattern."""

    @F.udtf(returnType="pattern string, gram string")
    class PatternGrams:
        def eval(self, pattern: str, n: int):
            from lexigram.functions import patterns

            for alternatives in patterns.clauses(pattern, n):
                for gram in sorted(set().union(*alternatives)):
                    yield pattern, gram

    spark.udtf.register("pattern_grams", PatternGrams)
    return spark.sql("SELECT * FROM pattern_grams('th*ing', 3)")


SQL_TWIN = """SELECT word FROM words WHERE word LIKE :shape"""


@register("sql_parameters", with_(lex_sql(), select="SELECT word FROM lex WHERE word LIKE 'an%ing'"))
def sql_parameters(spark: SparkSession, sf_dir: str) -> DataFrame:
    lexicon(spark, sf_dir).createOrReplaceTempView("words")
    return spark.sql(SQL_TWIN, {"shape": "an%ing"})


@register("sql_function", with_(lex_sql(), select="SELECT word, 2 * length(bin(ord + 1)) - 1 AS bits FROM lex"))
def sql_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    lexicon(spark, sf_dir).createOrReplaceTempView("words")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION gamma_bits(x BIGINT) RETURNS INT RETURN 2 * length(bin(x)) - 1")
    return spark.sql("SELECT word, gamma_bits(ord + 1) AS bits FROM words")


@register("sql_gram_query", with_(lex_sql(), select="SELECT word FROM lex WHERE word LIKE '%the%n'"))
def sql_gram_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A whole gram query in SQL: postings, intersection, verification."""
    lexicon(spark, sf_dir).createOrReplaceTempView("words")
    return spark.sql(
        """WITH pairs AS (SELECT DISTINCT ord, gram FROM (SELECT ord, explode(transform(sequence(1, greatest(length(word), 1)), i -> substr(concat('|', word, '|'), i, 3))) AS gram FROM words)),
        asked AS (SELECT explode(array('the')) AS gram),
        cands AS (SELECT ord FROM pairs JOIN asked USING (gram) GROUP BY ord HAVING count(*) = (SELECT count(*) FROM asked))
        SELECT word FROM words JOIN cands USING (ord) WHERE word LIKE '%the%n'"""
    )


@register("side_data", with_(lex_sql(), select="SELECT word, count(DISTINCT doc) AS docs, count(DISTINCT doc) FILTER (WHERE quality = 1) AS good FROM tok JOIN labels ON labels.doc_id = tok.doc GROUP BY word"))
def side_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Columns beside the words: labelled documents that have each, and those of quality."""
    seen = lex.tokens(documents(spark, sf_dir)).select("word", "doc").distinct()
    joined = seen.join(table(spark, sf_dir, "labels").select(F.col("doc_id").alias("doc"), "quality"), "doc")
    return joined.groupBy("word").agg(F.count("*").alias("docs"), F.count_if(F.col("quality") == 1).alias("good"))


@register("word_lengths", with_(lex_sql(), select="SELECT length(word) AS letters, count(*) AS words FROM lex GROUP BY ALL"))
def word_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words by length."""
    return lexicon(spark, sf_dir).groupBy(F.char_length("word").cast("long").alias("letters")).agg(F.count("*").alias("words"))


