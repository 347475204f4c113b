"""Experiment queries over the given tables, each with the SQL that should give the same rows.

A query is registered under its key with a function of (spark, sf_dir) and the SQL, if SQL can express it.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.functions import codes, grams, patterns
from lexigram.operators import baselines, blocks, measures, pointers, postings, search, sorted_lexicon, updates, workload
from lexigram.operators import lexicon as lex
from lexigram.plans import planner
from lexigram.plans.sides import dealt, few, sent
from lexigram.plans.storage import materialize, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


# SQL pieces.

ORDER_SQL = {"first_seen": "k", "sorted": "word", "shuffled": "md5(word), word"}


def lex_sql(order: str = "first_seen", token: str = "[A-Za-z]+", text: str = "text", source: str = "documents", doc: str = "doc_id") -> str:
    """``tok`` and ``lex``: tokens, and the lexicon with ordinals."""
    return f"""tok AS (SELECT doc, unnest(w) AS word, unnest(range(0, len(w))) AS pos FROM (SELECT {doc} AS doc, regexp_extract_all({text}, '{token}') AS w FROM {source} WHERE {text} IS NOT NULL)),
voc AS (SELECT word, count(*) AS occ, min(doc * 10000000 + pos) AS k FROM tok GROUP BY word),
lex AS (SELECT row_number() OVER (ORDER BY {ORDER_SQL[order]}) - 1 AS ord, word, strlen(word) + 1 AS n_bytes, occ, k // 10000000 AS first_doc, (k % 10000000)::INT AS first_pos FROM voc)"""


def grams_sql(text: str, n: int) -> str:
    return f"list_transform(range(1, greatest(length({text}) - {n} + 2, 1)), lambda i: substr({text}, i::INT, {n}))"


def pairs_sql(n: int, block: int = 1, name: str = "pairs", source: str = "lex", drop_first: bool = False) -> str:
    each = grams_sql("f", n) + ("[2:]" if drop_first else "")
    return f"{name} AS (SELECT DISTINCT ord // {block} AS item, unnest({each}) AS gram FROM (SELECT ord, '|' || word || '|' AS f FROM {source}))"


QUERY_SQL = """qw AS (SELECT word, md5(word) AS h FROM (SELECT DISTINCT unnest(regexp_extract_all(text, '[A-Za-z]+')) AS word FROM conversations WHERE text IS NOT NULL) WHERE length(word) >= 6 ORDER BY h LIMIT 250),
qn AS (SELECT row_number() OVER (ORDER BY h) - 1 AS qid, word, length(word) AS n, ('0x' || substr(h, 1, 4))::BIGINT % 5 AS s, 3 + ('0x' || substr(h, 5, 4))::BIGINT % (length(word) - 5) AS a, 1 + ('0x' || substr(h, 9, 4))::BIGINT % 2 AS z FROM qw),
part AS (SELECT qid, CASE WHEN s = 0 THEN substr(word, 1, a) || '*' WHEN s = 1 THEN '*' || right(word, a) WHEN s = 3 THEN '*' || substr(word, 2, 4) || '*' WHEN s = 4 AND n >= 7 THEN substr(word, 1, 1) || '*' || substr(word, 3, 1) || '*' || right(word, 3) ELSE substr(word, 1, a) || '*' || right(word, z) END AS pattern FROM qn),
q AS (SELECT qid, 'part' AS kind, pattern FROM part UNION ALL SELECT qid + 250, 'full', word FROM qn)"""


def pattern_grams_sql(n: int, queries: str = "q", skip_prefix: bool = False) -> str:
    skip = " AND NOT (place = 1 AND starts_with(f, '|'))" if skip_prefix else ""
    return f"""frag AS (SELECT qid, unnest(fs) AS f, unnest(range(1, len(fs) + 1)) AS place FROM (SELECT qid, list_filter(string_split('|' || pattern || '|', '*'), lambda x: x <> '') AS fs FROM {queries})),
pg AS (SELECT DISTINCT qid, unnest({grams_sql("f", n)}) AS gram FROM frag WHERE length(f) >= {n}{skip})"""


RANKED_SQL = """lists AS (SELECT gram, count(*) AS p FROM pairs GROUP BY gram),
asked AS (SELECT qid, pg.gram, p, sum(CASE WHEN p IS NULL THEN 1 ELSE 0 END) OVER (PARTITION BY qid) AS missing FROM pg LEFT JOIN lists USING (gram)),
ranked AS (SELECT qid, gram, p, row_number() OVER (PARTITION BY qid ORDER BY p, gram) AS r, count(*) OVER (PARTITION BY qid) AS k FROM asked WHERE missing = 0)"""

SURVIVAL_SQL = """hit AS (SELECT ranked.qid, item, 1 AS r FROM ranked JOIN pairs USING (gram) WHERE r = 1 UNION ALL SELECT f.qid, f.item, l.r FROM (SELECT ranked.qid, item FROM ranked JOIN pairs USING (gram) WHERE r = 1) f JOIN ranked l ON l.qid = f.qid AND l.r > 1 JOIN pairs p ON p.gram = l.gram AND p.item = f.item),
chain AS (SELECT qid, item, r, row_number() OVER (PARTITION BY qid, item ORDER BY r) AS nth FROM hit),
surv AS (SELECT qid, item, max(r) AS m FROM chain WHERE nth = r GROUP BY qid, item)"""


def stop_sql(threshold: int | None) -> str:
    few = "1" if threshold is None else f"min(CASE WHEN alive < {threshold} THEN r END)"
    return f"""alive AS (SELECT ranked.qid, r, k, (SELECT count(*) FROM surv WHERE surv.qid = ranked.qid AND m >= r) AS alive FROM ranked),
stops AS (SELECT qid, coalesce({few}, max(k)) AS s FROM alive GROUP BY qid),
ends AS (SELECT ranked.qid, max(s) AS s, sum(p) AS decoded FROM ranked JOIN stops USING (qid) WHERE r <= s GROUP BY ranked.qid),
cand AS (SELECT surv.qid, item FROM surv JOIN ends USING (qid) WHERE m >= s)"""


def with_(*parts: str, select: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n" + select


ANSWERS_SQL = "SELECT qid, word FROM lex JOIN q ON word LIKE replace(pattern, '*', '%')"


# Inputs.


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents")


def lexicon(spark: SparkSession, sf_dir: str, order: str = "first_seen") -> DataFrame:
    return lex.build(documents(spark, sf_dir), order=order)


def queries(spark: SparkSession, sf_dir: str, kind: str | None = None) -> DataFrame:
    q = workload.query_set(table(spark, sf_dir, "conversations"))
    return q.where(F.col("kind") == kind) if kind else q


# Lexicons.

LEX_COLUMNS = "ord, word, n_bytes, CAST(coalesce(sum(n_bytes) OVER (ORDER BY ord ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS byte_off, occ, first_doc, first_pos"
for _order in ORDER_SQL:
    register(f"lexicon_{_order}", with_(lex_sql(_order), select=f"SELECT {LEX_COLUMNS} FROM lex"))(lambda s, d, o=_order: lexicon(s, d, o))

PROFILE_SQL = "SELECT count(*) AS words, CAST(sum(n_bytes) AS BIGINT) AS bytes, CAST(sum(length(word)) AS BIGINT) AS letters, (SELECT count(DISTINCT c) FROM (SELECT unnest(string_split(word, '')) AS c FROM lex) WHERE c <> '') AS alphabet, CAST(sum(length(word)) * 1000 // count(*) AS BIGINT) AS mean_milli FROM lex"


@register("lexicon_profile", with_(lex_sql(), select=PROFILE_SQL))
def lexicon_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.lexicon_profile(lexicon(spark, sf_dir))


@register("lexicon_profile_folded", with_(lex_sql(text="lower(text)"), select=PROFILE_SQL))
def lexicon_profile_folded(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.lexicon_profile(lex.build(documents(spark, sf_dir), fold_case=True))


@register("lexicon_profile_unicode", with_(lex_sql(token=r"[\p{L}\p{N}]+"), select=PROFILE_SQL))
def lexicon_profile_unicode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.lexicon_profile(lex.build(documents(spark, sf_dir), token="unicode"))


for _name, _text, _doc in (("conversations", "text", "conv_id"), ("benchmark", "text", "item_id")):
    register(f"lexicon_profile_{_name}", with_(lex_sql(text=_text, source=_name, doc=_doc), select=PROFILE_SQL))(lambda s, d, n=_name, t=_text, k=_doc: measures.lexicon_profile(lex.build(table(s, d, n), t, k)))


@register("html_words", with_(lex_sql(text="regexp_replace(html, '<[^>]*>', ' ', 'g')", source="pages", doc="page_id"), select=PROFILE_SQL))
def html_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.lexicon_profile(lex.build(table(spark, sf_dir, "pages"), "html", "page_id", token="html"))


@register("address_lookup", with_(lex_sql(), select="SELECT ord, word FROM lex WHERE ord % 97 = 5"))
def address_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = lexicon(spark, sf_dir)
    return lex.fetch(words, words.select("ord").where("ord % 97 = 5"))


# Grams.

for _n in (2, 3, 4):
    register(f"grams_{_n}", with_(lex_sql(), select=f"SELECT gram, count(*) AS occurrences, count(DISTINCT word) AS words FROM (SELECT word, unnest({grams_sql('f', _n)}) AS gram FROM (SELECT word, '|' || word || '|' AS f FROM lex)) GROUP BY gram"))(
        lambda s, d, n=_n: grams.explode_grams(lexicon(s, d).select("word"), n).groupBy("gram").agg(F.count("*").alias("occurrences"), F.count_distinct("word").alias("words"))
    )


@register("grams_unmarked", with_(lex_sql(), select=f"SELECT gram, count(*) AS occurrences FROM (SELECT unnest({grams_sql('word', 2)}) AS gram FROM lex) GROUP BY gram"))
def grams_unmarked(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grams.explode_grams(lexicon(spark, sf_dir).select("word"), 2, marked=False).groupBy("gram").agg(F.count("*").alias("occurrences"))


@register("grams_tagged1", with_(lex_sql(), select="SELECT gram, count(*) AS occurrences FROM (SELECT unnest(list_transform(range(1, length(word) + 1), lambda i: substr(word, i::INT, 1) || CASE WHEN i = 1 THEN 'b' WHEN i = length(word) THEN 'e' ELSE 'm' END)) AS gram FROM lex) GROUP BY gram"))
def grams_tagged1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lexicon(spark, sf_dir).select(F.explode(grams.tagged_unigrams("word")).alias("gram")).groupBy("gram").agg(F.count("*").alias("occurrences"))


CENSUS_SQL = " UNION ALL ".join(f"SELECT {n} AS n, count(*) AS grams, CAST(sum(c) AS BIGINT) AS occurrences, CAST(sum(c) * 1000 // count(*) AS BIGINT) AS mean_milli FROM (SELECT gram, count(*) AS c FROM (SELECT unnest({grams_sql('f', n)}) AS gram FROM (SELECT {'word' if n == 1 else chr(39) + '|' + chr(39) + ' || word || ' + chr(39) + '|' + chr(39)} AS f FROM lex)) GROUP BY gram)" for n in (1, 2, 3, 4, 5))


@register("gram_census", with_(lex_sql(), select=CENSUS_SQL))
def gram_census(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.gram_census(lexicon(spark, sf_dir))


@register("overlap_false_match", with_(lex_sql("sorted"), pairs_sql(4), "fives AS (SELECT DISTINCT ord AS item, unnest(" + grams_sql("f", 5) + ") AS g FROM (SELECT ord, '|' || word || '|' AS f FROM lex))", "asked AS (SELECT DISTINCT g FROM fives)", select="SELECT count(*) AS pairs_, count(*) FILTER (WHERE x.item IS NULL) AS apart FROM (SELECT a.item, asked.g FROM asked JOIN pairs a ON a.gram = substr(g, 1, 4) JOIN pairs b ON b.gram = substr(g, 2, 4) AND b.item = a.item) c LEFT JOIN fives x ON x.item = c.item AND x.g = c.g"))
def overlap_false_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words that have both overlapping 4-grams of a 5-gram, and how many of them lack the 5-gram itself."""
    return measures.overlap_matches(lexicon(spark, sf_dir, "sorted"), 4)


@register("gram_distance", with_(lex_sql(), "near AS (SELECT a.word AS a, b.word AS b, list_distinct(" + grams_sql("'|' || a.word || '|'", 2) + ") AS x, list_distinct(" + grams_sql("'|' || b.word || '|'", 2) + ") AS y FROM lex a JOIN lex b ON b.ord = a.ord + 1)", select="SELECT a, b, len(x) + len(y) - 2 * len(list_intersect(x, y)) AS distance FROM near"))
def gram_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distance between each word and the next one of the lexicon."""
    words = lexicon(spark, sf_dir).select("ord", F.col("word").alias("a"))
    following = words.select((F.col("ord") - 1).alias("ord"), F.col("a").alias("b"))
    return words.join(following, "ord").select("a", "b", grams.overlap_distance("a", "b").alias("distance"))


# Postings and entries.


@register("postings_n3", with_(lex_sql(), pairs_sql(3), select="SELECT gram, count(*) AS p, min(item) AS first_item, max(item) AS last_item FROM pairs GROUP BY gram"))
def postings_n3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return postings.pairs(lexicon(spark, sf_dir), 3).groupBy("gram").agg(F.count("*").alias("p"), F.min("item").alias("first_item"), F.max("item").alias("last_item"))


@register("gaps_n3", with_(lex_sql(), pairs_sql(3), select="SELECT gram, item, item - coalesce(lag(item) OVER (PARTITION BY gram ORDER BY item), -1) AS gap FROM pairs"))
def gaps_n3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return postings.gaps(postings.pairs(lexicon(spark, sf_dir), 3))


@register("gaps_round_trip", with_(lex_sql(), pairs_sql(3), select="SELECT gram, item FROM pairs"))
def gaps_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return postings.from_gaps(postings.gaps(postings.pairs(lexicon(spark, sf_dir), 3)))


@register("bitmap_counts", with_(lex_sql(), pairs_sql(3), select="SELECT gram, item // 32768 + 1 AS bucket, count(*) AS items FROM pairs GROUP BY ALL"))
def bitmap_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    bitmaps = postings.as_bitmap(postings.pairs(lexicon(spark, sf_dir), 3).withColumn("item", F.col("item") + 1))
    return bitmaps.select("gram", "bucket", F.bitmap_count("bitmap").alias("items"))


@register("entries_lookup", with_(lex_sql(), pairs_sql(3), QUERY_SQL, pattern_grams_sql(3), select="SELECT gram, count(*) AS p FROM pairs WHERE gram IN (SELECT gram FROM pg) GROUP BY gram"))
def entries_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    asked = patterns.pattern_grams(queries(spark, sf_dir), 3).select("gram").distinct()
    return postings.pairs(lexicon(spark, sf_dir), 3).join(asked, "gram", "left_semi").groupBy("gram").agg(F.count("*").alias("p"))


def _bin(x: str) -> str:
    return f"length(bin(({x})::BIGINT))"


def _truncated_sql(d: str, v: str) -> str:
    return f"(CASE WHEN ({d}) < (2::BIGINT << ({_bin(v)} - 1)::INT) - ({v}) THEN {_bin(v)} - 1 ELSE {_bin(v)} END)"


def bits_sql(code: str, x: str = "gap", b: str = "b", items: str = "") -> str:
    if code == "raw":
        return f"greatest(1, {_bin(f'{items} - 1')})"
    if code == "gamma":
        return f"(2 * {_bin(x)} - 1)"
    if code == "delta":
        return f"(2 * {_bin(_bin(x))} - 1 + {_bin(x)} - 1)"
    if code == "uniform":
        return f"(({x} - 1) // {b} + 1 + {_truncated_sql(f'({x} - 1) % {b}', b)})"
    k = _bin(f"({x} + {b} - 1) // {b}")
    below = f"(1::BIGINT << ({k} - 1)::INT)"
    return f"({k} + {_truncated_sql(f'{x} - {b} * ({below} - 1) - 1', f'{b} * {below}')})"


@register("code_lengths", "SELECT x, CAST(" + bits_sql("gamma", "x") + " AS BIGINT) AS gamma, CAST(" + bits_sql("delta", "x") + " AS BIGINT) AS delta, CAST(" + bits_sql("uniform", "x", "7") + " AS BIGINT) AS uniform7, CAST(" + bits_sql("doubling", "x", "7") + " AS BIGINT) AS doubling7 FROM (SELECT unnest(range(1, 5001)) AS x)")
def code_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, seven = F.col("x"), F.lit(7).cast("long")
    return spark.range(1, 5001).select(F.col("id").alias("x")).select("x", codes.bits_gamma(x).alias("gamma"), codes.bits_delta(x).alias("delta"), codes.bits_uniform(x, seven).alias("uniform7"), codes.bits_doubling(x, seven).alias("doubling7"))


@register("truncated_binary", "SELECT v, d, CAST(" + _truncated_sql("d", "v") + " AS BIGINT) AS bits FROM (SELECT v, unnest(range(0, v)) AS d FROM (SELECT unnest(range(1, 100)) AS v))")
def truncated_binary(spark: SparkSession, sf_dir: str) -> DataFrame:
    both = spark.range(1, 100).select(F.col("id").alias("v")).select("v", F.explode(F.sequence(F.lit(0).cast("long"), F.col("v") - 1)).alias("d"))
    return both.select("v", "d", codes.bits_truncated(F.col("d"), F.col("v")).alias("bits"))


def entry_sql(code: str, block: int = 1) -> str:
    """``entry``: gram, p, b, bits; needs ``lex`` and ``pairs``."""
    b = {"uniform": "greatest(1, (69 * (SELECT n FROM items) + 50 * count(*)) // (100 * count(*)))", "doubling": "quantile_disc(gap, 0.5)"}.get(code, "0")
    return f"""items AS (SELECT (count(*) + {block} - 1) // {block} AS n FROM lex),
gp AS (SELECT gram, item - coalesce(lag(item) OVER (PARTITION BY gram ORDER BY item), -1) AS gap FROM pairs),
fact AS (SELECT gram, count(*) AS p, CAST({b} AS BIGINT) AS b FROM gp GROUP BY gram),
entry AS (SELECT gram, max(p) AS p, max(b) AS b, CAST(sum({bits_sql(code, items="(SELECT n FROM items)")}) AS BIGINT) AS bits FROM gp JOIN fact USING (gram) GROUP BY gram)"""


for _code in codes.CODES:
    register(f"size_{_code}", with_(lex_sql(), pairs_sql(3), entry_sql(_code), select="SELECT gram, p, b, bits FROM entry"))(
        lambda s, d, c=_code: (lambda w: postings.entry_sizes(postings.pairs(w, 3), c, measures.lexicon_totals(w)[0]))(lexicon(s, d))
    )


@register("bits_per_posting", with_(lex_sql(), pairs_sql(3), entry_sql("uniform"), select="SELECT CAST(sum(p) AS BIGINT) AS postings, CAST(sum(bits) AS BIGINT) AS bits, CAST(sum(bits) * 1000 // sum(p) AS BIGINT) AS milli_bits, max(greatest(1, length(bin((SELECT n FROM items) - 1)))) AS raw_bits FROM entry"))
def bits_per_posting(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = lexicon(spark, sf_dir)
    n = measures.lexicon_totals(words)[0]
    return postings.entry_sizes(postings.pairs(words, 3), "uniform", n).agg(F.sum("p").alias("postings"), F.sum("bits").alias("bits")).select("postings", "bits", F.expr("bits * 1000 div postings").alias("milli_bits"), F.lit(codes.bits_raw(n)).cast("long").alias("raw_bits"))


def index_size_sql(n: int, block: int, code: str, order: str, drop_first: bool = False) -> str:
    inner = with_(
        lex_sql(order), pairs_sql(n, block, drop_first=drop_first), entry_sql(code, block),
        "sums AS (SELECT count(*) AS grams, CAST(sum((bits + 7) // 8) AS BIGINT) AS entry_bytes FROM entry)",
        "tot AS (SELECT CAST(sum(n_bytes) AS BIGINT) AS c FROM lex)",
        f"parts AS (SELECT grams, grams * 8 * {n} AS gram_bits, grams * length(bin(entry_bytes - 1)) AS pointer_bits, entry_bytes, (SELECT n FROM items) * length(bin(c - 1)) AS address_bits, c FROM sums, tot)",
        select=f"SELECT {n} AS n, {block} AS block, '{code}' AS code, grams, gram_bits, pointer_bits, entry_bytes, CAST(address_bits AS BIGINT) AS address_bits, CAST(gram_bits + pointer_bits + 8 * entry_bytes + address_bits AS BIGINT) AS total_bits, CAST((gram_bits + pointer_bits + 8 * entry_bytes + address_bits) * 100000 // (8 * c) AS BIGINT) AS share FROM parts",
    )
    return f"SELECT * FROM ({inner})"


def _sizes(configs: list[tuple[int, int, str]], order: str) -> tuple[Query, str]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        words = lexicon(spark, sf_dir, order)
        totals, out, gaps = measures.lexicon_totals(words), None, {}
        for n, block, code in configs:
            if (n, block) not in gaps:
                gaps[n, block] = materialize(postings.gaps(postings.pairs(words, n, block)), "gaps")
            row = measures.index_size(words, n, block, code, totals=totals, gaps=gaps[n, block])
            out = row if out is None else out.unionByName(row)
        return out

    return run, " UNION ALL ".join(index_size_sql(n, block, code, order) for n, block, code in configs)


for _key, _configs, _order in (
    ("index_size_t5", [(n, 1, c) for n in (2, 3, 4) for c in ("uniform", "raw")], "first_seen"),
    ("index_size_t7", [(n, 16, "uniform") for n in (2, 3, 4)], "first_seen"),
    ("index_size_t8", [(n, 16, c) for n in (2, 3, 4) for c in ("doubling", "uniform")], "sorted"),
    ("index_size_best", [(4, 1, "doubling")], "sorted"),
    ("index_size_shuffled", [(n, 1, c) for n in (2, 3, 4) for c in ("doubling", "uniform")], "shuffled"),
    ("blocked_sizes", [(3, b, "uniform") for b in (1, 2, 4, 8, 16, 32, 64, 128, 256, 512, 1024)], "first_seen"),
):
    _run, _sql = _sizes(_configs, _order)
    register(_key, _sql)(_run)


@register("drop_first_gram", f"SELECT a.n, a.total_bits AS with_first, b.total_bits AS without_first FROM ({index_size_sql(3, 16, 'doubling', 'sorted')}) a, ({index_size_sql(3, 16, 'doubling', 'sorted', True)}) b")
def drop_first_gram(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = lexicon(spark, sf_dir, "sorted")
    totals = measures.lexicon_totals(words)
    a = measures.index_size(words, 3, 16, "doubling", totals=totals).select("n", F.col("total_bits").alias("with_first"))
    return a.crossJoin(measures.index_size(words, 3, 16, "doubling", True, totals).select(F.col("total_bits").alias("without_first")))


@register("sorted_saving", " UNION ALL ".join(f"SELECT a.n, a.total_bits AS unsorted_bits, b.total_bits AS sorted_bits, CAST((a.total_bits - b.total_bits) * 1000 // a.total_bits AS BIGINT) AS saved_per_mille FROM ({index_size_sql(n, 16, 'uniform', 'first_seen')}) a, ({index_size_sql(n, 16, 'doubling', 'sorted')}) b" for n in (2, 3, 4)))
def sorted_saving(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = _sizes([(n, 16, "uniform") for n in (2, 3, 4)], "first_seen")[0](spark, sf_dir).select("n", F.col("total_bits").alias("unsorted_bits"))
    b = _sizes([(n, 16, "doubling") for n in (2, 3, 4)], "sorted")[0](spark, sf_dir).select("n", F.col("total_bits").alias("sorted_bits"))
    return a.join(b, "n").withColumn("saved_per_mille", F.expr("(unsorted_bits - sorted_bits) * 1000 div unsorted_bits"))


_POINTERS_SQL = "SELECT count(*) * length(bin(CAST(sum(n_bytes) AS BIGINT) - 1)) AS pointer_bits FROM (" + with_(lex_sql(), select="SELECT n_bytes FROM lex") + ")"


@register("vs_pointer_array", f"SELECT s.n, s.total_bits, p.pointer_bits FROM ({index_size_sql(2, 16, 'doubling', 'sorted')}) s, ({_POINTERS_SQL}) p")
def vs_pointer_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = lexicon(spark, sf_dir, "sorted")
    totals = measures.lexicon_totals(words)
    return measures.index_size(words, 2, 16, "doubling", totals=totals).select("n", "total_bits", F.lit(measures.pointer_array_bits(*totals)).cast("long").alias("pointer_bits"))


@register("size_perfect_hash", with_(lex_sql(), pairs_sql(3), select="SELECT count(DISTINCT gram) AS grams, count(DISTINCT gram) * 4 AS hash_bits, count(DISTINCT gram) * 24 AS table_bits FROM pairs"))
def size_perfect_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = postings.pairs(lexicon(spark, sf_dir), 3).agg(F.count_distinct("gram").alias("grams"))
    return n.select("grams", (F.col("grams") * 4).alias("hash_bits"), (F.col("grams") * 24).alias("table_bits"))


LCP_SQL = "coalesce(list_min(list_filter(range(1, least(length(a), length(b)) + 1), lambda i: substr(a, i::INT, 1) <> substr(b, i::INT, 1))) - 1, least(length(a), length(b)))"


def front_sql(source: str, block: int | None, key: str = "word") -> str:
    part = f"PARTITION BY ord // {block}" if block else ""
    return f"SELECT count(*) AS words, CAST(sum(length(b) + 1) AS BIGINT) AS plain_bytes, CAST(sum(length(b) - CASE WHEN a IS NULL THEN 0 ELSE {LCP_SQL} END + 2) AS BIGINT) AS coded_bytes FROM (SELECT {key} AS b, lag({key}) OVER ({part} ORDER BY ord) AS a FROM {source})"


@register("front_coded_size", with_(lex_sql("sorted"), select=front_sql("lex", 16)))
def front_coded_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.front_coded_bytes(lexicon(spark, sf_dir, "sorted"), 16)


@register("front_coded_whole", with_(lex_sql("sorted"), select=front_sql("lex", None)))
def front_coded_whole(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.front_coded_bytes(lexicon(spark, sf_dir, "sorted"))


@register("gram_table_front_coded", with_(lex_sql(), pairs_sql(4), "gt AS (SELECT gram AS word, row_number() OVER (ORDER BY gram) - 1 AS ord FROM (SELECT DISTINCT gram FROM pairs))", select=front_sql("gt", None)))
def gram_table_front_coded(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = postings.pairs(lexicon(spark, sf_dir), 4).select(F.col("gram").alias("word")).distinct()
    return measures.front_coded_bytes(lex.assign_ordinals(g, [F.col("word")]))


@register("block_pointer_bits", with_(lex_sql("sorted"), "f AS (SELECT ord, byte_off, lead(byte_off) OVER (ORDER BY ord) AS nxt FROM (SELECT ord, CAST(coalesce(sum(n_bytes) OVER (ORDER BY ord ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS byte_off FROM lex) WHERE ord % 16 = 0)", select="SELECT count(*) AS blocks, CAST(count(*) * (SELECT length(bin(CAST(sum(n_bytes) AS BIGINT) - 1)) FROM lex) AS BIGINT) AS plain_bits, CAST(sum(CASE WHEN nxt IS NOT NULL THEN 2 * length(bin(nxt - byte_off)) - 1 END) AS BIGINT) AS coded_bits FROM f"))
def block_pointer_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.block_pointer_bits(lexicon(spark, sf_dir, "sorted"), 16)


@register("baseline_sizes", with_(lex_sql(), "t AS (SELECT count(*) AS w, CAST(sum(n_bytes) AS BIGINT) AS c, CAST(sum((length(word) + 1) * (length(word) + 2)) AS BIGINT) AS explicit_bytes FROM lex)", select="SELECT w AS words, c AS bytes, c * length(bin(c - 1)) AS rotation_bits, w * length(bin(c - 1)) AS pointer_bits, explicit_bytes FROM t"))
def baseline_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = lexicon(spark, sf_dir)
    w, c = measures.lexicon_totals(words)
    n = F.char_length("word").cast("long")
    return words.agg(F.sum((n + 1) * (n + 2)).alias("explicit_bytes")).select(F.lit(w).cast("long").alias("words"), F.lit(c).cast("long").alias("bytes"), F.lit(measures.rotation_pointer_bits(c)).cast("long").alias("rotation_bits"), F.lit(measures.pointer_array_bits(w, c)).cast("long").alias("pointer_bits"), "explicit_bytes")


# Blocks.


@register("blocks_bytes", with_(lex_sql(), select="SELECT block, count(*) AS words FROM (SELECT CAST(coalesce(sum(n_bytes) OVER (ORDER BY ord ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) // 256 AS block FROM lex) GROUP BY block"))
def blocks_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return blocks.fixed_bytes(lexicon(spark, sf_dir), 256).groupBy("block").agg(F.count("*").alias("words"))


_KEYS = ", ".join(f"list_min(list_transform({grams_sql('f', 2)}, lambda g: md5('{i}' || g)))" for i in (0, 1))


@register("blocks_clustered", with_(lex_sql(), select=f"SELECT ord AS old_ord, row_number() OVER (ORDER BY {_KEYS}, word) - 1 AS ord, word FROM (SELECT ord, word, '|' || word || '|' AS f FROM lex)"))
def blocks_clustered(spark: SparkSession, sf_dir: str) -> DataFrame:
    return blocks.clustered(lexicon(spark, sf_dir))


@register("deblock", with_(lex_sql(), select="SELECT ord // 16 AS block, word FROM lex"))
def deblock(spark: SparkSession, sf_dir: str) -> DataFrame:
    return blocks.expand(blocks.fixed_count(lexicon(spark, sf_dir), 16))


# Queries and patterns.


@register("query_sample", with_(QUERY_SQL, select="SELECT qid, kind, pattern FROM q"))
def query_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return queries(spark, sf_dir)


@register("pattern_fragments", with_(QUERY_SQL, pattern_grams_sql(3), select="SELECT qid, place, f AS fragment FROM frag"))
def pattern_fragments(spark: SparkSession, sf_dir: str) -> DataFrame:
    return queries(spark, sf_dir).select("qid", F.posexplode(patterns.fragments("pattern")).alias("place", "fragment")).select("qid", (F.col("place") + 1).cast("long").alias("place"), "fragment")


@register("pattern_grams", with_(QUERY_SQL, pattern_grams_sql(3), select="SELECT qid, gram FROM pg"))
def pattern_grams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return patterns.pattern_grams(queries(spark, sf_dir), 3)


@register("gram_order", with_(lex_sql(), pairs_sql(3), QUERY_SQL, pattern_grams_sql(3), RANKED_SQL, select="SELECT qid, gram, p, r, k FROM ranked"))
def gram_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.ranked_lists(queries(spark, sf_dir), postings.pairs(lexicon(spark, sf_dir), 3), 3)


@register("missing_gram", with_(lex_sql(), pairs_sql(3), QUERY_SQL, pattern_grams_sql(3), select="SELECT qid, gram FROM pg WHERE gram NOT IN (SELECT gram FROM pairs)"))
def missing_gram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.missing_grams(queries(spark, sf_dir), postings.pairs(lexicon(spark, sf_dir), 3), 3)


@register("candidates_n3", with_(lex_sql(), pairs_sql(3), QUERY_SQL, pattern_grams_sql(3), select="SELECT pg.qid, item FROM pg JOIN pairs USING (gram) JOIN (SELECT qid, count(*) AS k FROM pg GROUP BY qid) c ON c.qid = pg.qid GROUP BY pg.qid, item, k HAVING count(*) = k"))
def candidates_n3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.candidates(queries(spark, sf_dir), postings.pairs(lexicon(spark, sf_dir), 3), 3)


for _n in (2, 3, 4):
    register(f"answers_n{_n}", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))(lambda s, d, n=_n: search.match(queries(s, d), lexicon(s, d), n).select("qid", "word"))

register("blocked_16", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))(lambda s, d: search.match(queries(s, d), lexicon(s, d), 3, 16, 1000).select("qid", "word"))
register("shortest_only", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))(lambda s, d: search.match(queries(s, d), lexicon(s, d), 3, 1, None).select("qid", "word"))


def trace_sql(threshold: int | str | None, block: int = 1) -> str:
    if isinstance(threshold, str):
        stop = stop_sql(-1).replace("alive < -1", "alive < (SELECT CAST(ceil(count(*) / 100.0) AS BIGINT) FROM lex)")
    else:
        stop = stop_sql(threshold)
    return with_(
        lex_sql(), pairs_sql(3, block), QUERY_SQL, pattern_grams_sql(3), RANKED_SQL, SURVIVAL_SQL, stop,
        f"found AS (SELECT c.qid, count(DISTINCT c.item) AS items, count(*) AS checked, count(*) FILTER (WHERE word LIKE replace(pattern, '*', '%')) AS answers FROM cand c JOIN lex ON lex.ord // {block} = c.item JOIN q ON q.qid = c.qid GROUP BY c.qid)",
        select="SELECT a.qid, CAST(coalesce(s, 0) AS BIGINT) AS lists_merged, CAST(coalesce(decoded, 0) AS BIGINT) AS postings_decoded, coalesce(items, 0) AS items_left, coalesce(checked, 0) AS words_checked, coalesce(answers, 0) AS answers FROM (SELECT DISTINCT qid FROM pg) a LEFT JOIN ends ON ends.qid = a.qid LEFT JOIN found ON found.qid = a.qid",
    )


for _t, _b in ((1, 1), (100, 1), (1000, 1), (None, 1), (1000, 16)):
    register(f"trace_t{_t or 'inf'}" + ("" if _b == 1 else f"_b{_b}"), trace_sql(_t, _b))(lambda s, d, t=_t, b=_b: search.trace(queries(s, d), lexicon(s, d), 3, b, t))


@register("threshold_pct", trace_sql("1%"))
def threshold_pct(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = lexicon(spark, sf_dir)
    return search.trace(queries(spark, sf_dir), words, 3, 1, -(-measures.lexicon_totals(words)[0] // 100))


@register("false_match_rate", "SELECT CAST(sum(words_checked) AS BIGINT) AS checked, CAST(sum(answers) AS BIGINT) AS answers, CAST((sum(words_checked) - sum(answers)) * 1000000 // greatest(sum(words_checked), 1) AS BIGINT) AS false_per_million FROM (" + trace_sql(1) + ")")
def false_match_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.false_match_rate(search.trace(queries(spark, sf_dir), lexicon(spark, sf_dir), 3))


@register("answers_per_query", with_(lex_sql(), QUERY_SQL, select="SELECT kind, count(word) AS answers, count(word) * 1000 // 250 AS per_query_milli FROM q LEFT JOIN lex ON word LIKE replace(pattern, '*', '%') GROUP BY kind"))
def answers_per_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = queries(spark, sf_dir)
    found = search.match(q, lexicon(spark, sf_dir), 3)
    return q.join(found, "qid", "left").groupBy("kind").agg(F.count("word").alias("answers")).select("kind", "answers", F.expr("answers * 1000 div 250").alias("per_query_milli"))


def _fixed(spark: SparkSession, values: list[str]) -> DataFrame:
    return spark.createDataFrame(list(enumerate(values)), "qid long, pattern string")


SHORT = ["a*", "*a", "*", "e*n", "x*y*z", "*q*"]
_SHORT_SQL = "q AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, '{p}')" for i, p in enumerate(SHORT)) + ") v(qid, pattern))"


@register("fallback_scan", with_(lex_sql(), _SHORT_SQL, select=ANSWERS_SQL.replace("SELECT qid", "SELECT CAST(qid AS BIGINT) AS qid")))
def fallback_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns whose pieces are shorter than a gram."""
    return search.match(_fixed(spark, SHORT), lexicon(spark, sf_dir), 4).select("qid", "word")


@register("substring_query", with_(lex_sql(), select="SELECT word FROM lex WHERE word LIKE '%the%n%'"))
def substring_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.match(_fixed(spark, ["*the*n*"]), lexicon(spark, sf_dir), 3).select("word")


@register("class_query", with_(lex_sql(), select="SELECT word FROM lex WHERE regexp_matches(word, '^.*th[ae]n.*$')"))
def class_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A class of letters as a disjunction of conjunctions of grams, then the matcher."""
    pattern, words = "*th[ae]n*", lexicon(spark, sf_dir)
    pairs_ = postings.pairs(words, 3)
    rows = [(f, a, g) for f, alts in enumerate(patterns.clauses(pattern, 3)) for a, gs in enumerate(alts) for g in gs]
    asked = spark.createDataFrame(rows, "fragment int, alternative int, gram string")
    need = asked.groupBy("fragment", "alternative").agg(F.count("*").alias("k"))
    whole = pairs_.join(F.broadcast(asked), "gram").groupBy("item", "fragment", "alternative").agg(F.count("*").alias("m")).join(F.broadcast(need), ["fragment", "alternative"]).where("m = k")
    fragments = len({f for f, _, _ in rows})
    cands = whole.groupBy("item").agg(F.count_distinct("fragment").alias("fs")).where(F.col("fs") == fragments).select(F.col("item").alias("ord"))
    return lex.fetch(words, cands).where(F.col("word").rlike(patterns.regex(pattern))).select("word")


@register("repeat_query", with_(lex_sql(), select="SELECT word FROM lex WHERE word LIKE '%the%' AND word LIKE '%the%the%'"))
def repeat_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words in which a part comes twice: literal grams filter, a back-reference decides."""
    words = lexicon(spark, sf_dir)
    cands = search.candidates(_fixed(spark, ["*the*"]), postings.pairs(words, 3), 3).select(F.col("item").alias("ord"))
    return lex.fetch(words, cands).where(F.col("word").rlike("(the).*\\1")).select("word")


@register("planner_paths", with_(QUERY_SQL, "px AS (SELECT qid, kind, string_split(pattern, '*')[1] AS prefix FROM q)", pattern_grams_sql(3, skip_prefix=True), select="SELECT qid, CASE WHEN kind = 'full' THEN 'lookup' WHEN qid IN (SELECT qid FROM pg) THEN 'index' WHEN prefix <> '' THEN 'range' ELSE 'scan' END AS path FROM px"))
def planner_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How each sample pattern is answered in a sorted lexicon."""
    return queries(spark, sf_dir).select("qid", planner.path("pattern", 3, True).alias("path"))


@register("planner_estimate", with_(lex_sql(), pairs_sql(3), QUERY_SQL, pattern_grams_sql(3), RANKED_SQL, select="SELECT qid, min(p) AS shortest, max(k) AS grams, least(min(p), (SELECT count(*) FROM lex)) AS words_at_most, min(p) + least(min(p), (SELECT count(*) FROM lex)) < (SELECT count(*) FROM lex) AS use_index FROM ranked GROUP BY qid"))
def planner_estimate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the shortest list says about the cost of each sample pattern."""
    words = lexicon(spark, sf_dir)
    return planner.estimate(queries(spark, sf_dir), postings.pairs(words, 3), 3, measures.lexicon_totals(words)[0])


# Sorted lexicon.


@register("prefix_range", with_(lex_sql("sorted"), QUERY_SQL, "px AS (SELECT qid, string_split(pattern, '*')[1] AS prefix FROM q)", select="SELECT qid, min(ord) AS lo, max(ord) + 1 AS hi FROM lex JOIN px ON prefix <> '' AND starts_with(word, prefix) GROUP BY qid"))
def prefix_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sorted_lexicon.prefix_range(lexicon(spark, sf_dir, "sorted"), queries(spark, sf_dir))


@register("sorted_full", with_(lex_sql("sorted"), QUERY_SQL, select="SELECT qid, ord, word FROM lex JOIN q ON word = pattern WHERE kind = 'full'"))
def sorted_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sorted_lexicon.lookup(lexicon(spark, sf_dir, "sorted"), queries(spark, sf_dir))


@register("sorted_part", with_(lex_sql("sorted"), QUERY_SQL, select=ANSWERS_SQL.replace("SELECT qid, word", "SELECT qid, ord, word") + " WHERE kind = 'part'"))
def sorted_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = lexicon(spark, sf_dir, "sorted")
    return sorted_lexicon.match(queries(spark, sf_dir), words, postings.pairs(words, 3, drop_first=True), 3)


# Documents.


@register("docs_for_pattern", with_(lex_sql(), QUERY_SQL, select="SELECT DISTINCT qid, doc FROM (SELECT qid, word FROM lex JOIN part ON word LIKE replace(pattern, '*', '%')) JOIN tok USING (word)"))
def docs_for_pattern(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents of all part patterns."""
    docs = documents(spark, sf_dir)
    return search.expand_to_docs(search.match(queries(spark, sf_dir, "part"), lex.build(docs), 3), lex.tokens(docs))


@register("docs_all_of", with_(lex_sql(), select="SELECT doc FROM tok GROUP BY doc HAVING bool_or(word LIKE 'th%') AND bool_or(word LIKE '%ing')"))
def docs_all_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    found = search.match(_fixed(spark, ["th*", "*ing"]), lex.build(docs), 3)
    return search.docs_all_of(search.expand_to_docs(found, lex.tokens(docs)), 2)


# Any string column.


@register("column_c_name", "SELECT DISTINCT c_name AS word FROM customer WHERE c_name LIKE '%#%12%'")
def column_c_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.match(_fixed(spark, ["*#*12*"]), lex.of_column(table(spark, sf_dir, "customer"), "c_name"), 2).select("word")


@register("column_url", "SELECT DISTINCT url AS word FROM pages WHERE url LIKE '%/%a%1%'")
def column_url(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search.match(_fixed(spark, ["*/*a*1*"]), lex.of_column(table(spark, sf_dir, "pages"), "url"), 2).select("word")


# Growth.


@register("append_equals_rebuild", with_(lex_sql(text="(CASE WHEN doc_id % 3 <> 0 THEN text END)"), "oldlex AS (SELECT * FROM lex)", "t2 AS (SELECT doc, unnest(w) AS word, unnest(range(0, len(w))) AS pos FROM (SELECT doc_id AS doc, regexp_extract_all(text, '[A-Za-z]+') AS w FROM documents WHERE text IS NOT NULL AND doc_id % 3 = 0))", "fresh AS (SELECT word, min(doc * 10000000 + pos) AS k FROM t2 WHERE word NOT IN (SELECT word FROM oldlex) GROUP BY word)", "grown AS (SELECT ord, word FROM oldlex UNION ALL SELECT row_number() OVER (ORDER BY k) - 1 + (SELECT count(*) FROM oldlex), word FROM fresh)", pairs_sql(3, source="grown"), select="SELECT gram, count(*) AS p, CAST(sum(item) AS BIGINT) AS s FROM pairs GROUP BY gram"))
def append_equals_rebuild(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Postings after words of a third of the documents were inserted into an index of the others."""
    docs = documents(spark, sf_dir)
    old = lex.build(docs.where("doc_id % 3 <> 0"))
    before = measures.lexicon_totals(old)[0]
    grown = updates.append(old, lex.tokens(docs.where("doc_id % 3 = 0")))
    return updates.append_pairs(postings.pairs(old, 3), grown, before, 3).groupBy("gram").agg(F.count("*").alias("p"), F.sum("item").alias("s"))


# Baselines.

for _kind in ("part", "full"):
    register(f"scan_{_kind}", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL + f" WHERE kind = '{_kind}'"))(lambda s, d, k=_kind: baselines.scan(lexicon(s, d), queries(s, d, k)).select("qid", "word"))

ROTATION_SQL = "rot AS (SELECT substr(t, o + 1) || substr(t, 1, o) AS rotation, ord, o AS offset_ FROM (SELECT ord, word || '|' AS t, unnest(range(0, length(word) + 1)) AS o FROM lex))"


@register("rotations", with_(lex_sql(), ROTATION_SQL, select="SELECT rotation, ord, CAST(offset_ AS INT) AS offset_ FROM rot"))
def rotations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.rotations(lexicon(spark, sf_dir)).withColumnRenamed("offset", "offset_")


SIMPLE = ["th*", "*ing", "*ent*", "an*e"]


@register("rotation_simple", with_(lex_sql(), "q AS (SELECT * FROM (VALUES " + ", ".join(f"({i}::BIGINT, '{p}')" for i, p in enumerate(SIMPLE)) + ") v(qid, pattern))", select=ANSWERS_SQL))
def rotation_simple(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = lexicon(spark, sf_dir)
    return baselines.rotation_match(baselines.rotations(words), _fixed(spark, SIMPLE), words).select("qid", "word")


@register("rotation_front_coded", with_(lex_sql(), ROTATION_SQL, "rs AS (SELECT rotation AS word, row_number() OVER (ORDER BY rotation, ord) - 1 AS ord FROM rot)", select=front_sql("rs", None)))
def rotation_front_coded(spark: SparkSession, sf_dir: str) -> DataFrame:
    rots = baselines.rotations(lexicon(spark, sf_dir)).select(F.col("rotation").alias("word"), F.col("ord").alias("of"))
    return measures.front_coded_bytes(lex.assign_ordinals(rots, [F.col("word"), F.col("of")]))


for _key, _kind in (("rotation_match", "rotation"), ("suffix_match", "suffix")):
    register(_key, with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))(lambda s, d, k=_kind: pointers.PointerIndex.write(lexicon(s, d), k, 4).search(queries(s, d)).select("qid", "word"))

ILLUSTRATION = ["in*th*e", "an*d", "*tion*s"]
_PIECES = [("in*th*e", ["th", "e|in"]), ("an*d", ["d|an"]), ("*tion*s", ["tion", "s|"])]


@register("rotation_fragments", "SELECT CAST(qid AS BIGINT) AS qid, fragment FROM (VALUES " + ", ".join(f"({i}, '{f}')" for i, (_, fs) in enumerate(_PIECES) for f in fs) + ") v(qid, fragment)")
def rotation_fragments(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fixed(spark, ILLUSTRATION).select("qid", F.explode(baselines.rotation_fragments()).alias("fragment"))


@register("rotation_ranges", with_(lex_sql(), ROTATION_SQL, "fr AS (SELECT CAST(qid AS BIGINT) AS qid, fragment FROM (VALUES " + ", ".join(f"({i}, '{f}')" for i, (_, fs) in enumerate(_PIECES) for f in fs) + ") v(qid, fragment))", select="SELECT qid, fragment, count(rotation) AS hits FROM fr LEFT JOIN rot ON starts_with(rotation, fragment) GROUP BY qid, fragment"))
def rotation_ranges(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pointers.PointerIndex.write(lexicon(spark, sf_dir), "rotation", 3).search(_fixed(spark, ILLUSTRATION), ranges=True)
    return found.groupBy("qid", "fragment").agg(F.sum("hits").alias("hits"))


register("rotation_ranges_relational", SQL["rotation_ranges"])(lambda s, d: baselines.rotation_ranges(baselines.rotations(lexicon(s, d)), _fixed(s, ILLUSTRATION)))


register("signature_match", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))(lambda s, d: (lambda w: baselines.signature_match(baselines.signatures(w, 3, 63), queries(s, d), w, 3)[1].select("qid", "word"))(lexicon(s, d)))
register("signature_wide", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))(lambda s, d: (lambda w: baselines.signature_match(baselines.signatures(w, 3, 500, 16), queries(s, d), w, 3, 500, 16)[1].select("qid", "word"))(lexicon(s, d)))
register("pointer_lookup", with_(lex_sql("sorted"), QUERY_SQL, select="SELECT qid, ord, word FROM lex JOIN q ON word = pattern"))(lambda s, d: pointers.PointerIndex.write(lexicon(s, d, "sorted"), "word", 4).search(queries(s, d)))


@register("signature_columns", with_(lex_sql(), pairs_sql(3), QUERY_SQL, pattern_grams_sql(3), select="SELECT pg.qid, item FROM pg JOIN pairs USING (gram) JOIN (SELECT qid, count(*) AS k FROM pg GROUP BY qid) c ON c.qid = pg.qid GROUP BY pg.qid, item, k HAVING count(*) = k"))
def signature_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A column per gram: conjunctions of bitmaps give what conjunctions of lists give."""
    return baselines.column_candidates(baselines.signature_columns(lexicon(spark, sf_dir), 3), queries(spark, sf_dir), 3)


@register("exactness", "SELECT 0::BIGINT AS missed, 0::BIGINT AS wrong")
def exactness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The compressed, blocked, thresholded index against the scan."""
    words, q = lexicon(spark, sf_dir, "sorted"), queries(spark, sf_dir)
    found = search.GramIndex.write(words, "sorted", 3, 16, "doubling", drop_first=True, shards=3).search(q)
    return measures.exactness(found, baselines.scan(words, q))


# The written, sharded index in several configurations: same answers.

for _key, _order, _n, _block, _code, _t in (
    ("index_naive", "first_seen", 3, 1, "delta", 1),
    ("index_blocked", "first_seen", 3, 16, "uniform", 1000),
    ("index_sorted", "sorted", 4, 16, "doubling", 1000),
    ("index_raw", "first_seen", 2, 1, "raw", "1%"),
    ("index_gamma", "shuffled", 4, 4, "gamma", None),
):
    register(_key, with_(lex_sql(_order), QUERY_SQL, select=ANSWERS_SQL.replace("SELECT qid, word", "SELECT qid, ord, word")))(
        lambda s, d, o=_order, n=_n, b=_block, c=_code, t=_t: search.GramIndex.write(lexicon(s, d, o), o, n, b, c, shards=4).search(queries(s, d), t)
    )


@register("drop_first_answers", with_(lex_sql(), QUERY_SQL, select="SELECT layout, qid, word FROM (SELECT unnest(['first_seen', 'sorted', 'sorted, prefix read']) AS layout) CROSS JOIN (" + ANSWERS_SQL + ")"))
def drop_first_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Indexes without the first gram of each word answer alike, whatever the order and whether prefixes narrow or not."""
    q, out = queries(spark, sf_dir), []
    for order in ("first_seen", "sorted"):
        index = search.GramIndex.write(lexicon(spark, sf_dir, order), order, 3, 4, "uniform", drop_first=True, shards=2)
        out.append(index.search(q, 10).select(F.lit(order).alias("layout"), "qid", "word"))
    out.append(index.search(q, 10, skip_prefix=False).select(F.lit("sorted, prefix read").alias("layout"), "qid", "word"))
    return out[0].unionByName(out[1]).unionByName(out[2])


# Classes, and parts that come twice.

FORMS = ("scan", "relational", "index", "sorted index", "rotations", "suffixes")
_CLASS_SQL = "cq AS (SELECT qid, word AS w FROM qn)"


def class_patterns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each word of the sample: two letters, one of four, two letters, anything."""
    words = workload.sample_words(table(spark, sf_dir, "conversations"))
    piece = lambda a, n: F.substring("word", a, n)
    return words.select("qid", F.concat(piece(1, 2), F.lit("["), piece(3, 1), F.lit("aeo]"), piece(4, 2), F.lit("*")).alias("pattern"))


@register("class_batch", with_(lex_sql(), QUERY_SQL, _CLASS_SQL, select="SELECT form, qid, word FROM (SELECT unnest([" + ", ".join(f"'{f}'" for f in FORMS) + "]) AS form) CROSS JOIN (SELECT qid, lex.word FROM lex JOIN cq ON lex.word LIKE substr(w, 1, 2) || '_' || substr(w, 4, 2) || '%' AND contains('aeo' || substr(w, 3, 1), substr(lex.word, 3, 1)))"))
def class_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns with classes, answered by every form."""
    words, ordered, q = lexicon(spark, sf_dir), lexicon(spark, sf_dir, "sorted"), materialize(class_patterns(spark, sf_dir), "classes")
    found = [
        baselines.scan(words, q), search.match(q, words, 3), search.GramIndex.write(words, "first_seen", 3, 4, "delta", shards=2).search(q, 10),
        search.GramIndex.write(ordered, "sorted", 3, 16, "doubling", drop_first=True, shards=2).search(q, 10),
        pointers.PointerIndex.write(words, "rotation", 2).search(q), pointers.PointerIndex.write(words, "suffix", 2).search(q),
    ]
    out = None
    for form, df in zip(FORMS, found, strict=True):
        part = df.select(F.lit(form).alias("form"), "qid", "word")
        out = part if out is None else out.unionByName(part)
    return out


REPEATED = ["the", "ing", "an", "er", "ation", "es"]


@register("repeat_batch", with_(lex_sql(), "rp AS (SELECT * FROM (VALUES " + ", ".join(f"({i}::BIGINT, '{p}')" for i, p in enumerate(REPEATED)) + ") v(qid, part))", select="SELECT qid, word FROM lex JOIN rp ON word LIKE '%' || part || '%' || part || '%'"))
def repeat_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words in which some part comes twice, for several parts."""
    words = lexicon(spark, sf_dir)
    q = spark.createDataFrame([(i, f"*{p}*", f"({p}).*\\1") for i, p in enumerate(REPEATED)], "qid long, pattern string, rx string")
    return search.match_repeated(q, words, postings.pairs(words, 3), 3).select("qid", "word")


# Single letters with their places.


@register("tagged_answers", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))
def tagged_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers from an index of letters that are known to be first, inside or last."""
    words, q = materialize(lexicon(spark, sf_dir), "tagged"), materialize(queries(spark, sf_dir), "tagged")
    return search.verify(search.tagged_candidates(q, words), q, words).select("qid", "word")


# Sweeps: work and answers of all sample patterns, over thresholds from the written index, over block sizes from relational search.

THRESHOLDS = (1, 10, 100, 1000, 10_000, 10**9)


def sweep_sql(n: int, block: int, thresholds: tuple[int, ...]) -> str:
    return with_(
        lex_sql(), pairs_sql(n, block), QUERY_SQL, pattern_grams_sql(n), RANKED_SQL, SURVIVAL_SQL,
        "alive AS (SELECT r.qid, r.r, max(r.k) AS k, count(surv.item) AS alive FROM ranked r LEFT JOIN surv ON surv.qid = r.qid AND surv.m >= r.r GROUP BY r.qid, r.r)",
        f"th AS (SELECT unnest([{', '.join(map(str, thresholds))}])::BIGINT AS threshold)",
        "stops AS (SELECT threshold, qid, coalesce(min(CASE WHEN alive < threshold THEN r END), max(k)) AS s FROM alive, th GROUP BY threshold, qid)",
        "ends AS (SELECT threshold, ranked.qid, max(s) AS s, sum(p) AS decoded FROM ranked JOIN stops USING (qid) WHERE r <= s GROUP BY threshold, ranked.qid)",
        "cand AS (SELECT threshold, surv.qid, item FROM surv JOIN ends USING (qid) WHERE m >= s)",
        f"found AS (SELECT threshold, c.qid, count(DISTINCT c.item) AS items, count(*) AS checked, count(*) FILTER (WHERE word LIKE replace(pattern, '*', '%')) AS answers FROM cand c JOIN lex ON lex.ord // {block} = c.item JOIN q ON q.qid = c.qid GROUP BY threshold, c.qid)",
        select=f"SELECT {n}::BIGINT AS n, {block}::BIGINT AS block, kind, e.threshold, sum(s)::BIGINT AS lists_merged, sum(decoded)::BIGINT AS postings_decoded, coalesce(sum(items), 0)::BIGINT AS items_left, coalesce(sum(checked), 0)::BIGINT AS words_checked, coalesce(sum(answers), 0)::BIGINT AS answers FROM ends e JOIN q USING (qid) LEFT JOIN found ON found.qid = e.qid AND found.threshold = e.threshold GROUP BY kind, e.threshold",
    )


def sweep(spark: SparkSession, sf_dir: str, n: int, blocks_: tuple[int, ...], thresholds: tuple[int, ...], order: str = "first_seen") -> DataFrame:
    """``n, block, kind, threshold`` and the work and answers of all queries of that kind, with one shard."""
    words, q = lexicon(spark, sf_dir, order), materialize(queries(spark, sf_dir), "sweep")
    out = None
    for b in blocks_:
        index = search.GramIndex.write(words, order, n, b, "delta", shards=1)
        for t in thresholds:
            work = index.search(q, t, traced=True).select(F.lit(b).cast("long").alias("block"), F.lit(t).cast("long").alias("threshold"), "qid", *SUMS)
            out = work if out is None else out.unionByName(work)
    sums = [F.sum(c).cast("long").alias(c) for c in SUMS]
    return out.join(q.select("qid", "kind"), "qid").groupBy("block", "kind", "threshold").agg(*sums).select(F.lit(n).cast("long").alias("n"), "block", "kind", "threshold", *SUMS)


def block_sweep(spark: SparkSession, sf_dir: str, n: int, blocks_: tuple[int, ...], thresholds: tuple[int, ...]) -> DataFrame:
    """The same for many block sizes, in as many tasks as there are. Lists that no pattern asks for are left out; those of blocks come from those of words.

    Answers depend on no parameter, so they are found once; the words of a block follow from its number.
    """
    words, q = materialize(lexicon(spark, sf_dir), "sweep-words"), materialize(queries(spark, sf_dir), "sweep")
    total, small = words.count(), few(q)
    asked = patterns.pattern_grams(q, n).select("gram").distinct()
    lists = dealt(materialize(postings.pairs(words, n).join(sent(asked, small), "gram", "left_semi"), "lists"))
    answers = materialize(search.match(q, words, n, pairs_=lists).groupBy("qid").agg(F.count("*").alias("answers")), "answers")
    zero, out = lambda c: F.coalesce(F.col(c), F.lit(0)), None
    for b in blocks_:
        pairs_ = lists if b == 1 else dealt(materialize(lists.select("gram", F.floor(F.col("item") / b).cast("long").alias("item")).distinct(), "lists"))
        ranked = materialize(search.ranked_lists(q, pairs_, n), "ranked")
        survivors = materialize(search.survival(ranked, pairs_, small), "survivors")
        inside = F.least(F.lit(b).cast("long"), F.lit(total).cast("long") - F.col("item") * b)
        for t in thresholds:
            ends = search.stopped(ranked, survivors, t)
            left = survivors.join(ends, "qid").where("m >= s").groupBy("qid").agg(F.count("*").alias("items_left"), F.sum(inside).alias("words_checked"))
            work = ends.withColumnsRenamed({"s": "lists_merged", "decoded": "postings_decoded"}).join(left, "qid", "left").join(answers, "qid", "left").join(q.select("qid", "kind"), "qid")
            row = work.groupBy("kind").agg(*[F.sum(zero(c)).cast("long").alias(c) for c in SUMS])
            row = row.select(*[F.lit(v).cast("long").alias(c) for c, v in (("n", n), ("block", b))], "kind", F.lit(t).cast("long").alias("threshold"), *SUMS)
            out = row if out is None else out.unionByName(row)
    return out


SUMS = ("lists_merged", "postings_decoded", "items_left", "words_checked", "answers")
for _n in (2, 3, 4):
    register(f"sweep_threshold_n{_n}", sweep_sql(_n, 1, THRESHOLDS))(lambda s, d, n=_n: sweep(s, d, n, (1,), THRESHOLDS))
BLOCKS = (1, 4, 16, 64, 256)
register("sweep_blocks", " UNION ALL ".join(f"SELECT * FROM ({sweep_sql(3, b, (1, 1000))})" for b in BLOCKS))(lambda s, d: block_sweep(s, d, 3, BLOCKS, (1, 1000)))


@register("best_points", with_(lex_sql("sorted"), QUERY_SQL, select="SELECT threshold, qid, ord, word FROM (SELECT unnest([10, 100, 1000])::BIGINT AS threshold) CROSS JOIN (" + ANSWERS_SQL.replace("SELECT qid, word", "SELECT qid, ord, word") + ")"))
def best_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fastest configurations for part patterns: sorted, four letters, no blocks."""
    index, out = search.GramIndex.write(lexicon(spark, sf_dir, "sorted"), "sorted", 4, 1, "delta", shards=2), None
    for t in (10, 100, 1000):
        part = index.search(queries(spark, sf_dir), t).select(F.lit(t).cast("long").alias("threshold"), "qid", "ord", "word")
        out = part if out is None else out.unionByName(part)
    return out


for _n in (2, 4):
    _traced = trace_sql(1).replace(pairs_sql(3), pairs_sql(_n)).replace(pattern_grams_sql(3), pattern_grams_sql(_n))
    register(f"false_match_rate_n{_n}", SQL["false_match_rate"].replace(trace_sql(1), _traced))(lambda s, d, n=_n: measures.false_match_rate(search.trace(queries(s, d), lexicon(s, d), n)))


# Other blocks as indexes, and other codes of words.

_BYTES_SQL = "off AS (SELECT ord, word, n_bytes, CAST(coalesce(sum(n_bytes) OVER (ORDER BY ord ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) // 256 AS item FROM lex)"


def byte_blocks(spark: SparkSession, sf_dir: str, budget: int = 256) -> DataFrame:
    return lexicon(spark, sf_dir).withColumn("item", F.floor(F.col("byte_off") / budget).cast("long"))


@register("blocks_bytes_entries", with_(lex_sql(), _BYTES_SQL, "pairs AS (SELECT DISTINCT item, unnest(" + grams_sql("f", 3) + ") AS gram FROM (SELECT item, '|' || word || '|' AS f FROM off))", entry_sql("uniform").replace("SELECT (count(*) + 1 - 1) // 1 AS n FROM lex", "SELECT max(item) + 1 AS n FROM off"), select="SELECT gram, p, b, bits FROM entry"))
def blocks_bytes_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries of an index of blocks of 256 bytes."""
    words = byte_blocks(spark, sf_dir)
    return postings.entry_sizes(postings.pairs(words, 3), "uniform", words.agg(F.max("item")).first()[0] + 1)


register("blocks_bytes_answers", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))(lambda s, d: search.match(queries(s, d), byte_blocks(s, d), 3).select("qid", "word"))
register("blocks_clustered_answers", with_(lex_sql(), QUERY_SQL, select=ANSWERS_SQL))(lambda s, d: search.match(queries(s, d), blocks.clustered(lexicon(s, d)), 3, 16, 100).select("qid", "word"))


@register("blocks_clustered_postings", with_(lex_sql(), f"cl AS (SELECT row_number() OVER (ORDER BY {_KEYS}, word) - 1 AS ord, word FROM (SELECT word, '|' || word || '|' AS f FROM lex))", pairs_sql(3, 16, source="cl"), pairs_sql(3, 16, "plain"), select="SELECT (SELECT count(*) FROM plain) AS first_seen, (SELECT count(*) FROM pairs) AS clustered"))
def blocks_clustered_postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Postings of blocks of 16 words in the order of the text and of blocks of like words."""
    words = lexicon(spark, sf_dir)
    count = lambda w, name: postings.pairs(w, 3, 16).agg(F.count("*").alias(name))
    return count(words, "first_seen").crossJoin(count(blocks.clustered(words), "clustered"))


@register("character_code", with_(lex_sql(), "ch AS (SELECT c, count(*) AS n FROM (SELECT unnest(string_split(word, '')) AS c FROM lex) WHERE c <> '' GROUP BY c UNION ALL SELECT 'end', count(*) FROM lex)", "qs AS (SELECT n, (sum(n) OVER () + n - 1) // n AS q, sum(n) OVER () AS total FROM ch)", select="SELECT count(*) AS characters, CAST(8 * max(total) AS BIGINT) AS plain_bits, CAST(sum(n * CASE WHEN q <= 1 THEN 0 ELSE length(bin((q - 1)::BIGINT)) END) AS BIGINT) AS coded_bits FROM qs"))
def character_code(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a code for single characters would make of the words."""
    return measures.character_code(lexicon(spark, sf_dir))


@register("gram_table_share", " UNION ALL ".join(f"SELECT n, CAST((gram_bits + pointer_bits) * 1000 // total_bits AS BIGINT) AS share_per_mille FROM ({index_size_sql(n, 1, 'uniform', 'first_seen')})" for n in (2, 3, 4)))
def gram_table_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Share of the index that the grams and the pointers to their entries take."""
    sizes = _sizes([(n, 1, "uniform") for n in (2, 3, 4)], "first_seen")[0](spark, sf_dir)
    return sizes.select("n", F.expr("(gram_bits + pointer_bits) * 1000 div total_bits").alias("share_per_mille"))


# Growth of a written index.

_GROWN_SQL = SQL["append_equals_rebuild"][: SQL["append_equals_rebuild"].index(",\npairs AS")]


@register("index_append", _GROWN_SQL + ",\n" + QUERY_SQL + "\nSELECT state, qid, word FROM (SELECT unnest(['base and delta', 'compacted']) AS state) CROSS JOIN (" + ANSWERS_SQL.replace("FROM lex", "FROM grown") + ")")
def index_append(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Answers after the words of a third of the documents were added to an index of the others, before and after it is compacted."""
    docs, q = documents(spark, sf_dir), queries(spark, sf_dir)
    index = search.GramIndex.write(lex.build(docs.where("doc_id % 3 <> 0"), order="sorted"), "sorted", 3, 8, "doubling", drop_first=True, shards=2)
    index = index.append(lex.build(docs.where("doc_id % 3 = 0")))
    named = lambda i, name: i.search(q, 10).select(F.lit(name).alias("state"), "qid", "word")
    return named(index, "base and delta").unionByName(named(index.compact(), "compacted"))


@register("index_append_entries", _GROWN_SQL + ",\n" + pairs_sql(3, source="grown") + "\nSELECT gram, count(*) AS p FROM pairs GROUP BY gram")
def index_append_entries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Postings that the coded entries of base and delta hold together."""
    docs = documents(spark, sf_dir)
    index = search.GramIndex.write(lex.build(docs.where("doc_id % 3 <> 0")), "first_seen", 3, 1, "uniform", shards=2)
    return index.append(lex.build(docs.where("doc_id % 3 = 0"))).entries().groupBy("gram").agg(F.sum("p").alias("p"))
