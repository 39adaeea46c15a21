"""The relational surface around the methods, as registered queries with SQL counterparts.

Where DataFrame code adds nothing, a query is one SQL text over the views of the
tables (``shared``); elsewhere the DataFrame form and its SQL stand side by side.
"""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import sqlfuncs
from ..functions.text import initials, normalized, uniform
from ..plans import choose
from ..sources import tables

QUERIES: list[tuple] = []


def add(name, build, sql=None) -> None:
    QUERIES.append((name, build, sql))


def t(s: SparkSession, d: str, table: str, *columns: str) -> DataFrame:
    return tables.load(s, d, table, columns or None)


def shared(name: str, text: str, spark_text: str | None = None) -> None:
    """One SQL text for both engines (or a Spark spelling of its own)."""

    def build(spark: SparkSession, d: str) -> DataFrame:
        tables.register(spark, d)
        return spark.sql(spark_text or text)

    add(name, build, text)


# sources and sinks ---------------------------------------------------------------

add("o1_scan", lambda s, d: t(s, d, "lineitem", "l_orderkey", "l_quantity").filter("l_quantity > 49"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 49")


def _round_trip(fmt: str):
    def build(s, d):
        df = t(s, d, "nation", "n_nationkey", "n_name", "n_regionkey")
        base = s.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="biblio-formats-")
        path = f"{base}/formats-{fmt}-{abs(hash(d)) % 10**9}"
        out = df.select(F.to_json(F.struct("*")).alias("value")) if fmt == "text" else df
        out.write.mode("overwrite").format(fmt).option("header", True).save(path)
        back = tables.read_any(s, fmt, path, "value string" if fmt == "text" else df.schema)
        return back.select(F.from_json("value", df.schema).alias("r")).select("r.*") if fmt == "text" else back

    return build


for fmt in ("csv", "json", "orc", "parquet", "text"):
    add(f"o2_{fmt}", _round_trip(fmt), "SELECT n_nationkey, n_name, n_regionkey FROM nation")
shared("o3_views", "SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
add("o5_pages", lambda s, d: tables.segment_pages(t(s, d, "pages")).select("page_id", "host", "title", "n_links"), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, trim(regexp_extract(html, '(?is)<title>(.*?)</title>', 1)) AS title, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::INTEGER AS n_links FROM pages")


def _segmented(s, d):
    line = F.concat(F.lit("A. "), F.initcap("n_name"), F.lit(" and B. Two: On "), F.col("n_name"), F.lit(". Press ("), (F.col("n_nationkey") + 1990).cast("string"), F.lit(")"))
    return t(s, d, "nation").select("n_nationkey", tables.segment_citation(line).alias("c")).select("n_nationkey", F.size("c.authors").alias("n_authors"), "c.title", "c.venue", "c.year")


add("o6_citations", _segmented, "SELECT n_nationkey, 2::INTEGER AS n_authors, 'On ' || n_name AS title, 'Press' AS venue, (n_nationkey + 1990)::INTEGER AS year FROM nation")

# projection and filter --------------------------------------------------------------

add(
    "o10_projection",
    lambda s, d: t(s, d, "customer").select(F.col("c_custkey").alias("id"), F.round(F.col("c_acctbal") * 1.1, 2).alias("more"), F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "some").otherwise("much").alias("kind")),
    "SELECT c_custkey AS id, round(c_acctbal * 1.1::DOUBLE, 2) AS more, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'some' ELSE 'much' END AS kind FROM customer",
)
add(
    "o11_predicates",
    lambda s, d: t(s, d, "documents", "doc_id", "lang", "source").filter(F.col("source").between("src1", "src18") & F.col("lang").isin("en", "de") & F.col("source").like("src1%") & F.col("source").rlike("[0-5]$") & F.col("lang").eqNullSafe(F.lit("en"))),
    "SELECT doc_id, lang, source FROM documents WHERE source BETWEEN 'src1' AND 'src18' AND lang IN ('en', 'de') AND source LIKE 'src1%' AND regexp_matches(source, '[0-5]$') AND lang IS NOT DISTINCT FROM 'en'",
)
shared("o12_scalar", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5D FROM orders)")
shared("o12_in", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')")
shared("o12_not_exists", "SELECT o_orderkey FROM orders o WHERE NOT EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey)")
shared("o12_correlated", "SELECT c_custkey, (SELECT max(o_orderkey) FROM orders WHERE o_custkey = c_custkey) AS last_order FROM customer")
add("o13_distinct", lambda s, d: t(s, d, "lineitem").dropDuplicates(["l_returnflag", "l_linestatus"]).select("l_returnflag", "l_linestatus"), "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
add("o14_hash_sample", lambda s, d: t(s, d, "orders", "o_orderkey").filter(uniform(F.lit("s"), F.col("o_orderkey").cast("string")) < 0.1), "SELECT o_orderkey FROM orders WHERE ('0x' || substr(md5('s|' || o_orderkey), 1, 8))::BIGINT / 4294967296.0::DOUBLE < 0.1")

SHARES = {"en": 0.1, "de": 0.5}
add("o14_sample_by", lambda s, d: t(s, d, "documents", "doc_id", "lang").filter(uniform(F.lit("by"), F.col("doc_id").cast("string")) < F.coalesce(*[F.when(F.col("lang") == k, v) for k, v in SHARES.items()], F.lit(0.0))), "SELECT doc_id, lang FROM documents WHERE ('0x' || substr(md5('by|' || doc_id), 1, 8))::BIGINT / 4294967296.0::DOUBLE < CASE lang WHEN 'en' THEN 0.1 WHEN 'de' THEN 0.5 ELSE 0 END")

# joins --------------------------------------------------------------------------------

ORDERS = "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment"


def _joined(hint: str):
    return lambda s, d: t(s, d, "orders").join(t(s, d, "customer").hint(hint), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


add("o20_broadcast_join", lambda s, d: t(s, d, "customer").join(choose.broadcast_if_small(t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"), "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
add("o21_merge_join", _joined("merge"), ORDERS)
add("o22_shuffle_hash_join", _joined("shuffle_hash"), ORDERS)
for how, sql in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    add(f"o23_{how}_join", lambda s, d, h=how: t(s, d, "documents", "doc_id", "lang").filter("lang = 'en'").select("doc_id").join(t(s, d, "labels", "doc_id", "quality", "toxic").filter("quality = 1").select("doc_id", "toxic"), "doc_id", h), f"SELECT doc_id, toxic FROM (SELECT doc_id FROM documents WHERE lang = 'en') {sql} JOIN (SELECT doc_id, toxic FROM labels WHERE quality = 1) USING (doc_id)")
add("o24_semi_join", lambda s, d: t(s, d, "documents", "doc_id").join(t(s, d, "labels"), "doc_id", "left_semi"), "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
add("o24_anti_join", lambda s, d: t(s, d, "documents", "doc_id").join(t(s, d, "labels"), "doc_id", "left_anti"), "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
add("o25_theta_join", lambda s, d: choose.guarded_cross(t(s, d, "nation", "n_nationkey").withColumnRenamed("n_nationkey", "a"), t(s, d, "nation", "n_nationkey").withColumnRenamed("n_nationkey", "b")).filter("a * 2 < b"), "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a, nation b WHERE a.n_nationkey * 2 < b.n_nationkey")


def _ranged(s, d):
    """Prices into bands of supplier balances: both sides are cut into bins, then joined on bins."""
    width = 500
    band = t(s, d, "supplier", "s_suppkey", "s_acctbal").withColumn("hi", F.col("s_acctbal") + 300)
    band = band.withColumn("bin", F.explode(F.sequence(F.floor(F.col("s_acctbal") / width), F.floor(F.col("hi") / width))))
    price = t(s, d, "part", "p_partkey", "p_retailprice").withColumn("bin", F.floor(F.col("p_retailprice") / width))
    return price.join(band, "bin").filter("p_retailprice >= s_acctbal and p_retailprice < hi").groupBy("s_suppkey").agg(F.count("*").alias("n"))


add("o26_range_join", _ranged, "SELECT s_suppkey, count(*) AS n FROM part JOIN supplier ON p_retailprice >= s_acctbal AND p_retailprice < s_acctbal + 300 GROUP BY s_suppkey")


def _as_of(s, d):
    """The last purchase before each error of a user: one union and one window, no pairs."""
    e = t(s, d, "events", "event_id", "ts", "user_id", "event_type")
    mark = F.when(F.col("event_id") % 3 == 0, F.struct("ts", "event_id"))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("last", F.last(mark, ignorenulls=True).over(w)).filter("event_id % 3 = 1").select("event_id", F.col("last.event_id").alias("before"))


add("o27_as_of_join", _as_of, "SELECT event_id, before FROM (SELECT event_id, last_value(CASE WHEN event_id % 3 = 0 THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM events) WHERE event_id % 3 = 1")
add("o29_salted_join", lambda s, d: choose.salted_join(t(s, d, "lineitem", "l_orderkey", "l_suppkey"), t(s, d, "supplier", "s_suppkey", "s_name").withColumnRenamed("s_suppkey", "l_suppkey"), "l_suppkey", hot=50).groupBy("s_name").agg(F.count("*").alias("n")), "SELECT s_name, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_name")
shared("o30_self_join", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")
shared("o31_lateral", "SELECT n_nationkey, c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) x")

# aggregation --------------------------------------------------------------------------

shared("o40_aggregate", "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS quantity, min(l_shipdate) AS first_ship, round(avg(l_extendedprice), 4) AS mean_price FROM lineitem GROUP BY l_returnflag")
add("o40_collect_set", lambda s, d: t(s, d, "customer").groupBy("c_nationkey").agg(F.array_join(F.array_sort(F.collect_set("c_mktsegment")), ",").alias("segments")), "SELECT c_nationkey, string_agg(DISTINCT c_mktsegment, ',' ORDER BY c_mktsegment) AS segments FROM customer GROUP BY 1")
shared("o41_count_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_returnflag")
add("o41_approximate", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("orders")))
shared("o42_cube", "SELECT lang, source, count(*) AS n, grouping(lang) * 2 + grouping(source) AS gid FROM documents GROUP BY CUBE (lang, source)", "SELECT lang, source, count(*) AS n, CAST(grouping_id() AS BIGINT) AS gid FROM documents GROUP BY CUBE (lang, source)")
shared("o42_rollup", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
shared("o42_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
add("o43_pivot", lambda s, d: t(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count("event_id")).fillna(0), "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view FROM events GROUP BY 1")
add("o43_unpivot", lambda s, d: t(s, d, "labels").unpivot("doc_id", ["quality", "toxic"], "label", "value"), "SELECT doc_id, 'quality' AS label, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
add("o44_statistics", lambda s, d: t(s, d, "lineitem").groupBy("l_linestatus").agg(F.expr("percentile(l_quantity, 0.5)").alias("median"), F.round(F.stddev("l_quantity"), 6).alias("deviation"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("correlation")), "SELECT l_linestatus, median(l_quantity) AS median, round(stddev(l_quantity), 6) AS deviation, round(corr(l_quantity, l_extendedprice), 6) AS correlation FROM lineitem GROUP BY 1")
# Of equal balances the least key, as an engine that keeps the first row of the file has it.
shared(
    "o45_arg_max",
    "SELECT c_nationkey, max_by(c_custkey, c_acctbal) AS richest, min_by(c_custkey, c_acctbal) AS poorest FROM customer GROUP BY c_nationkey",
    "SELECT c_nationkey, max_by(c_custkey, struct(c_acctbal, -c_custkey)) FILTER (WHERE c_acctbal IS NOT NULL) AS richest, min_by(c_custkey, struct(c_acctbal, c_custkey)) FILTER (WHERE c_acctbal IS NOT NULL) AS poorest FROM customer GROUP BY c_nationkey",
)
shared("o46_filtered", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS finished, count(*) AS every FROM orders GROUP BY o_orderpriority")
add("o47_sketches", lambda s, d: t(s, d, "lineitem").agg(F.percentile_approx("l_quantity", 0.5, 10000).alias("median"), F.expr("approx_top_k(l_suppkey, 3)").alias("top")).select("median", F.size("top").alias("n")))

# windows, order, sets --------------------------------------------------------------------

shared("o50_ranking", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_custkey)")
shared("o51_analytic", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(event_id) OVER w AS first_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
shared("o51_nth", "SELECT event_id, nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_id FROM events")
shared("o52_frames", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS moving, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS near FROM orders")
shared("o53_order_limit", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC NULLS LAST, c_custkey LIMIT 10 OFFSET 5")
add("o54_group_top_k", lambda s, d: t(s, d, "orders").withColumn("rn", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).filter("rn <= 3").select("o_custkey", "o_orderkey", "rn"), "SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)::INTEGER AS rn FROM orders QUALIFY rn <= 3")
for name, op in (("union_all", "UNION ALL"), ("union", "UNION"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):
    shared(f"o55_{name}", f"SELECT c_nationkey AS k FROM customer {op} SELECT s_nationkey FROM supplier WHERE s_acctbal > 5000")

# functions --------------------------------------------------------------------------------

shared("o60_strings", "SELECT s_suppkey, upper(s_name) AS u, trim(concat('  ', s_name, ' ')) AS tr, regexp_replace(s_name, '[0-9]+', 'N') AS rr, substr(s_name, 3, 4) AS sub, concat_ws('-', 'a', s_name) AS cw, translate(s_name, 'Se', '5E') AS tl, length(s_name) AS n, reverse(s_name) AS rev, repeat('ab', 2) AS rep, levenshtein(s_name, 'Supplier') AS lev FROM supplier")


def _named(s, d):
    raw = t(s, d, "customer", "c_custkey").withColumn("name", F.concat(F.lit("Müller-"), F.col("c_custkey").cast("string"), F.lit(", Ána B.")))
    return raw.select("c_custkey", normalized(F.col("name")).alias("folded"), initials(normalized(F.col("name"))).alias("letters"))


add("o61_names", _named, "SELECT c_custkey, 'ana b muller ' || c_custkey AS folded, 'abm' || substr(c_custkey::VARCHAR, 1, 1) AS letters FROM customer")
shared("o62_dates", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS month_start, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS month_start, CAST(datediff(CAST(o_orderdate AS DATE), DATE '1992-01-01') AS BIGINT) AS days FROM orders")
shared("o63_math", "SELECT c_custkey, round(ln(c_custkey + 1), 6) AS l, round(sqrt(c_custkey), 6) AS r, floor(c_acctbal) AS f, greatest(c_acctbal, 0) AS g, c_custkey / nullif(c_nationkey, 0) AS q FROM customer", "SELECT c_custkey, round(ln(c_custkey + 1), 6) AS l, round(sqrt(c_custkey), 6) AS r, CAST(floor(c_acctbal) AS DOUBLE) AS f, greatest(c_acctbal, 0) AS g, try_divide(c_custkey, c_nationkey) AS q FROM customer")


def _arrays(s, d):
    e = t(s, d, "embeddings").select("vec_id", F.transform(F.slice("embedding", 1, 4), lambda x: F.floor(x * 10).cast("long")).alias("a"), F.transform(F.slice("embedding", 5, 4), lambda x: F.floor(x * 10).cast("long")).alias("b"))
    return e.select("vec_id", F.size(F.array_distinct("a")).alias("n_distinct"), F.size(F.array_intersect("a", "b")).alias("common"), F.aggregate("a", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"), F.aggregate(F.zip_with("a", "b", lambda x, y: x * y), F.lit(0).cast("long"), lambda s, x: s + x).alias("dot"), F.size(F.filter("a", lambda x: x > 0)).alias("positive"))


add("o64_arrays", _arrays, "SELECT vec_id, len(list_distinct(a))::INTEGER AS n_distinct, len(list_distinct(list_intersect(a, b)))::INTEGER AS common, list_sum(a)::BIGINT AS total, list_sum(list_transform(list_zip(a, b), lambda z: z[1] * z[2]))::BIGINT AS dot, len(list_filter(a, lambda x: x > 0))::INTEGER AS positive FROM (SELECT vec_id, list_transform(embedding[1:4], lambda x: floor(x * 10)::BIGINT) AS a, list_transform(embedding[5:8], lambda x: floor(x * 10)::BIGINT) AS b FROM embeddings)")


def _maps(s, d):
    """Sparse dot product of two users' event counts held as maps."""
    n = t(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))  # five kinds
    a, b = m.select(F.col("user_id").alias("a"), F.col("m").alias("ma")), m.select((F.col("user_id") - 1).alias("a"), F.col("m").alias("mb"))
    both = F.map_values(F.map_zip_with("ma", "mb", lambda k, x, y: F.coalesce(x, F.lit(0)) * F.coalesce(y, F.lit(0))))
    return a.join(b, "a").select("a", F.aggregate(both, F.lit(0).cast("long"), lambda s, x: s + x).alias("dot"))


add("o65_maps", _maps, "WITH n AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2), u AS (SELECT DISTINCT user_id FROM events) SELECT u.user_id AS a, coalesce(sum(x.n * y.n), 0)::BIGINT AS dot FROM u JOIN u v ON v.user_id = u.user_id + 1 LEFT JOIN n x ON x.user_id = u.user_id LEFT JOIN n y ON y.user_id = v.user_id AND y.event_type = x.event_type GROUP BY 1")
add("o66_json", lambda s, d: t(s, d, "events").select("event_id", F.from_json("props", "k int").alias("j"), F.get_json_object("props", "$.k").alias("g")).select("event_id", "j.k", F.col("g").cast("int").alias("g"), F.try_variant_get(F.parse_json(F.to_json("j")), "$.k", "int").alias("v")), "SELECT event_id, (props->>'$.k')::INTEGER AS k, (props->>'$.k')::INTEGER AS g, (props->>'$.k')::INTEGER AS v FROM events")
add("o67_hash", lambda s, d: t(s, d, "supplier").select("s_suppkey", F.md5(F.col("s_name")).alias("m"), F.round(uniform(F.col("s_name")), 9).alias("u")), "SELECT s_suppkey, md5(s_name) AS m, round(('0x' || substr(md5(s_name), 1, 8))::BIGINT / 4294967296.0::DOUBLE, 9) AS u FROM supplier")

# functions of users -------------------------------------------------------------------------


def _with(s, d):
    tables.register(s, d)
    sqlfuncs.register(s)
    return s


add("o70_jaro_sql", lambda s, d: _with(s, d).sql("SELECT a.n_nationkey AS a, b.n_nationkey AS b, round(jaro(a.n_name, b.n_name), 6) AS j, round(jaro_winkler(a.n_name, b.n_name), 6) AS jw FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey"), "SELECT a.n_nationkey AS a, b.n_nationkey AS b, round(jaro_similarity(a.n_name, b.n_name), 6) AS j, round(jaro_similarity(a.n_name, b.n_name) + (CASE WHEN substr(a.n_name, 1, 1) <> substr(b.n_name, 1, 1) THEN 0 WHEN substr(a.n_name, 1, 2) <> substr(b.n_name, 1, 2) THEN 1 WHEN substr(a.n_name, 1, 3) <> substr(b.n_name, 1, 3) THEN 2 WHEN substr(a.n_name, 1, 4) <> substr(b.n_name, 1, 4) THEN 3 ELSE least(4, length(a.n_name), length(b.n_name)) END) / 10.0::DOUBLE * (1 - jaro_similarity(a.n_name, b.n_name)), 6) AS jw FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey")
add("o71_centroid", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(sqlfuncs.weighted_mean("l_extendedprice", "l_quantity"), 4).alias("center")), "SELECT l_returnflag, round(sum(l_extendedprice * l_quantity) / sum(l_quantity), 4) AS center FROM lineitem GROUP BY 1")
add("o72_qgrams_udtf", lambda s, d: _with(s, d).sql("SELECT n_nationkey, gram FROM nation, LATERAL qgrams(n_name, 3)"), "SELECT n_nationkey, substr(p, i, 3) AS gram FROM (SELECT n_nationkey, p, unnest(generate_series(1, length(p) - 2)) AS i FROM (SELECT n_nationkey, '##' || lower(n_name) || '$$' AS p FROM nation))")
add("o72_variants_udtf", lambda s, d: _with(s, d).sql("SELECT n_nationkey, kind, variant FROM nation, LATERAL variants_of(concat('anna b ', lower(n_name)))"), "SELECT n_nationkey, v.kind AS kind, v.variant AS variant FROM (SELECT n_nationkey, unnest([{'kind': 'abbreviation', 'variant': 'a b ' || lower(n_name)}, {'kind': 'alternation', 'variant': lower(n_name) || ', anna b'}, {'kind': 'contraction', 'variant': 'annab ' || lower(n_name)}, {'kind': 'omission', 'variant': 'anna ' || lower(n_name)}]) AS v FROM nation)")
add("o73_sql_function", lambda s, d: _with(s, d).sql("SELECT a.n_nationkey AS a, b.n_nationkey AS b, round(set_jaccard(split(a.n_name, ''), split(b.n_name, '')), 6) AS j FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey"), "SELECT a.n_nationkey AS a, b.n_nationkey AS b, round(len(list_distinct(list_intersect(string_split(a.n_name, ''), string_split(b.n_name, ''))))::DOUBLE / len(list_distinct(list_concat(string_split(a.n_name, ''), string_split(b.n_name, '')))), 6) AS j FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey")


def _table_function(which: str):
    def build(s, d):
        sqlfuncs.register_methods(s, d)
        return s.sql({"split": "SELECT x, y, rnk FROM split_variants WHERE rnk <= 3", "mixed": "SELECT citation_id, owner, guess FROM mixed_suspects WHERE is_false"}[which])

    return build


add("o74_split_variants", _table_function("split"))
add("o74_mixed_suspects", _table_function("mixed"))
