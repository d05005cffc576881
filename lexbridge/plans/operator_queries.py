"""The surrounding relational operators, each as one query on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexbridge.functions.text import hash_number, tokens
from lexbridge.plans import sqltext as Q
from lexbridge.plans.book import Book
from lexbridge.sources.tables import table
from lexbridge.storage import Scratch

_book = Book()
QUERIES, ORACLES = _book.queries, _book.oracles


@_book.add("op_filter_case", "SELECT l_returnflag, CASE WHEN l_quantity BETWEEN 10 AND 20 THEN 'mid' WHEN l_quantity < 10 THEN 'low' ELSE 'high' END AS band, count(*) AS n FROM lineitem WHERE l_linestatus IN ('O', 'X') OR l_returnflag LIKE 'R%' GROUP BY ALL")
def op_filter_case(s: SparkSession, d: str) -> DataFrame:
    band = F.when(F.col("l_quantity").between(10, 20), "mid").when(F.col("l_quantity") < 10, "low").otherwise("high")
    return table(s, d, "lineitem", "l_returnflag", "l_quantity", "l_linestatus").where("l_linestatus in ('O', 'X') or l_returnflag like 'R%'").groupBy("l_returnflag", band.alias("band")).agg(F.count("*").alias("n"))


@_book.add("op_broadcast_join", "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")
def op_broadcast_join(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "nation", "n_name", "n_regionkey").join(F.broadcast(table(s, d, "region", "r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", "r_name")


@_book.add("op_inner_join", "SELECT c_nationkey, count(*) AS n, round(sum(o_totalprice)::DOUBLE, 2) AS total FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY c_nationkey")
def op_inner_join(s: SparkSession, d: str) -> DataFrame:
    both = table(s, d, "orders", "o_custkey", "o_totalprice").join(table(s, d, "customer", "c_custkey", "c_nationkey"), F.col("c_custkey") == F.col("o_custkey"))
    return both.groupBy("c_nationkey").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice").cast("double"), 2).alias("total"))


@_book.add("op_left_join", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def op_left_join(s: SparkSession, d: str) -> DataFrame:
    orders = table(s, d, "orders", "o_custkey").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("k"))
    return table(s, d, "customer", "c_custkey").join(orders, "c_custkey", "left").select("c_custkey", F.coalesce("k", F.lit(0)).alias("n"))


@_book.add("op_right_join", "SELECT d.doc_id, l.quality FROM labels l RIGHT JOIN documents d ON l.doc_id = d.doc_id")
def op_right_join(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "labels", "doc_id", "quality").join(table(s, d, "documents", "doc_id"), "doc_id", "right").select("doc_id", "quality")


@_book.add("op_full_join", "SELECT coalesce(a.k, b.k) AS k, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def op_full_join(s: SparkSession, d: str) -> DataFrame:
    a = table(s, d, "customer", "c_nationkey").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    return a.join(table(s, d, "supplier", "s_nationkey").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers")), "k", "full")


@_book.add("op_semi_join", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def op_semi_join(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "doc_id").join(table(s, d, "labels", "doc_id", "toxic").where("toxic = 1"), "doc_id", "left_semi")


@_book.add("op_anti_join", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels WHERE doc_id IS NOT NULL)")
def op_anti_join(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "doc_id").join(table(s, d, "labels", "doc_id"), "doc_id", "left_anti")


@_book.add("op_cross_join", "SELECT a.r_name AS a, b.r_name AS b FROM region a CROSS JOIN region b")
def op_cross_join(s: SparkSession, d: str) -> DataFrame:
    r = table(s, d, "region", "r_name")
    return r.select(F.col("r_name").alias("a")).crossJoin(r.select(F.col("r_name").alias("b")))


_RANGE = "SELECT d.day, count(*) AS n FROM (SELECT DISTINCT CAST(ts AS DATE) AS day FROM events) d JOIN events e ON CAST(e.ts AS DATE) BETWEEN d.day - 2 AND d.day + 2 GROUP BY d.day"


@_book.add("op_range_join", f"SELECT CAST(day AS VARCHAR) AS day, n FROM ({_RANGE})")
def op_range_join(s: SparkSession, d: str) -> DataFrame:
    """Events within two days of each day: neighbouring buckets make an equi-join of the range."""
    days = table(s, d, "events", "ts").select(F.to_date("ts").alias("day")).groupBy("day").agg(F.count("*").alias("k"))
    spread = days.select("k", F.explode(F.sequence(F.date_sub("day", 2), F.date_add("day", 2))).alias("day"))
    return spread.join(days.select("day"), "day").groupBy(F.col("day").cast("string").alias("day")).agg(F.sum("k").alias("n"))


@_book.add("op_asof_join", "SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY ALL) v ON p.user_id = v.user_id AND p.ts >= v.ts")
def op_asof_join(s: SparkSession, d: str) -> DataFrame:
    """The latest view of the same user at or before each purchase: one sort of the union per user."""
    e = table(s, d, "events", "event_id", "ts", "user_id", "event_type").where("event_type in ('purchase', 'view')")
    order = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id")
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(order)
    return e.withColumn("view_id", seen).where("event_type = 'purchase'").select("event_id", "view_id")


@_book.add("op_lateral_topk", "SELECT c.c_custkey, o.o_orderkey FROM customer c, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c.c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) o")
def op_lateral_topk(s: SparkSession, d: str) -> DataFrame:
    o = table(s, d, "orders", "o_orderkey", "o_custkey", "o_totalprice")
    top = o.withColumn("r", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey"))).where("r <= 2")
    return table(s, d, "customer", "c_custkey").join(top, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


@_book.add("op_distinct", "SELECT DISTINCT lang, source FROM documents")
def op_distinct(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "lang", "source").distinct()


@_book.add("op_approx_distinct")
def op_approx_distinct(s: SparkSession, d: str) -> DataFrame:
    """Distinct words by sketch beside the exact number."""
    w = table(s, d, "documents", "lang", "text").select("lang", F.explode(tokens(F.col("text"))).alias("w"))
    return w.groupBy("lang").agg(F.approx_count_distinct("w", 0.02).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("w")).alias("hll"), F.count_distinct("w").alias("exact"))


@_book.add("op_heavy_hitters")
def op_heavy_hitters(s: SparkSession, d: str) -> DataFrame:
    """Stop-key detection: the most frequent words by a bounded sketch, exact enough for heavy keys."""
    w = table(s, d, "documents", "text").select(F.explode(tokens(F.col("text"))).alias("w"))
    return w.groupBy().agg(F.expr("approx_top_k(w, 10)").alias("top")).select(F.explode("top").alias("x")).select("x.item", "x.count")


@_book.add("op_cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
def op_cube(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "lang", "source").cube("lang", "source").agg(F.count("*").alias("n"))


@_book.add("op_rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def op_rollup(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "lineitem", "l_returnflag", "l_linestatus").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_book.add("op_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def op_grouping_sets(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "lang", "source").groupingSets([["lang"], ["source"], []], "lang", "source").agg(F.count("*").alias("n"))


@_book.add("op_pivot", "SELECT source, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'es') AS es, count(*) FILTER (lang = 'fr') AS fr FROM documents GROUP BY source")
def op_pivot(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "source", "lang").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count("lang")).fillna(0)


@_book.add("op_unpivot", "SELECT doc_id, 'quality' AS label, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def op_unpivot(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "labels", "doc_id", "quality", "toxic").unpivot("doc_id", ["quality", "toxic"], "label", "value")


@_book.add("op_min_max_by", "SELECT lang, min(doc_id) AS first_doc, arg_max(doc_id, n_chars * 1000000000 + doc_id) AS longest FROM documents GROUP BY lang")
def op_min_max_by(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "lang", "doc_id", "n_chars").groupBy("lang").agg(F.min("doc_id").alias("first_doc"), F.max_by("doc_id", F.struct("n_chars", "doc_id")).alias("longest"))


@_book.add("op_listagg", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")
def op_listagg(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "nation", "n_regionkey", "n_name").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


@_book.add("op_statistics", "SELECT l_returnflag, round(corr(l_quantity::DOUBLE, l_extendedprice::DOUBLE), 6) AS r, round(stddev_samp(l_quantity::DOUBLE), 6) AS sd, round(quantile_cont(l_quantity::DOUBLE, 0.5), 6) AS median FROM lineitem GROUP BY l_returnflag")
def op_statistics(s: SparkSession, d: str) -> DataFrame:
    x = table(s, d, "lineitem", "l_returnflag", F.col("l_quantity").cast("double").alias("q"), F.col("l_extendedprice").cast("double").alias("p"))
    return x.groupBy("l_returnflag").agg(F.round(F.corr("q", "p"), 6).alias("r"), F.round(F.stddev_samp("q"), 6).alias("sd"), F.round(F.percentile("q", 0.5), 6).alias("median"))


_RANKS = "rank() OVER w AS rk, dense_rank() OVER w AS dr, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey) AS rn, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey) AS nt"


@_book.add("op_window_ranks", f"SELECT s_suppkey, {_RANKS} FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal DESC)")
def op_window_ranks(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("s_nationkey").orderBy(F.col("s_acctbal").desc())
    u = Window.partitionBy("s_nationkey").orderBy(F.col("s_acctbal").desc(), "s_suppkey")
    long = lambda c, n: c.cast("long").alias(n)
    return table(s, d, "supplier", "s_suppkey", "s_nationkey", "s_acctbal").select("s_suppkey", long(F.rank().over(w), "rk"), long(F.dense_rank().over(w), "dr"), long(F.row_number().over(u), "rn"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), long(F.ntile(4).over(u), "nt"))


@_book.add("op_window_frames", "SELECT o_orderkey, lag(o_orderkey) OVER w AS prev, lead(o_orderkey) OVER w AS next, first_value(o_orderkey) OVER w AS first, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS around, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING) AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def op_window_frames(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    c = F.count("*")
    return table(s, d, "orders", "o_orderkey", "o_custkey").select("o_orderkey", F.lag("o_orderkey").over(w).alias("prev"), F.lead("o_orderkey").over(w).alias("next"), F.first("o_orderkey").over(w).alias("first"), c.over(w.rowsBetween(-2, 2)).alias("around"), c.over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


@_book.add("op_window_range", "SELECT CAST(day AS VARCHAR) AS day, CAST(sum(n) OVER (ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM (SELECT CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY 1)")
def op_window_range(s: SparkSession, d: str) -> DataFrame:
    """Events of each day and the six before it; one row a day, so the single window partition stays small."""
    days = table(s, d, "events", "ts").groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("n")).withColumn("x", F.datediff("day", F.lit("2024-01-01")))
    return days.select(F.col("day").cast("string").alias("day"), F.sum("n").over(Window.orderBy("x").rangeBetween(-6, 0)).alias("week"))


@_book.add("op_top_k", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20")
def op_top_k(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "doc_id", "n_chars").orderBy(F.col("n_chars").desc(), "doc_id").limit(20)


@_book.add("op_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 25")
def op_offset(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders", "o_orderkey").orderBy("o_orderkey").offset(25).limit(10)


@_book.add("op_set_operations", "SELECT 'union' AS op, count(*) AS n FROM (SELECT c_nationkey FROM customer UNION SELECT s_nationkey FROM supplier) UNION ALL SELECT 'intersect', count(*) FROM (SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'except', count(*) FROM (SELECT n_nationkey FROM nation EXCEPT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'union_all', count(*) FROM (SELECT c_nationkey FROM customer UNION ALL SELECT s_nationkey FROM supplier)")
def op_set_operations(s: SparkSession, d: str) -> DataFrame:
    c, p, n = (table(s, d, t, k).withColumnRenamed(k, "k") for t, k in (("customer", "c_nationkey"), ("supplier", "s_nationkey"), ("nation", "n_nationkey")))
    parts = [("union", c.union(p).distinct()), ("intersect", c.intersect(p)), ("except", n.subtract(p)), ("union_all", c.union(p))]
    out = None
    for name, rows in parts:
        one = rows.agg(F.count("*").alias("n")).select(F.lit(name).alias("op"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@_book.add("op_strings", "SELECT p_partkey, upper(p_name) AS up, length(p_name) AS len, reverse(p_name) AS rev, replace(p_name, ' ', '_') AS rep, substr(p_name, 2, 4) AS sub, md5(p_name) AS h, string_split(p_name, ' ')[1] AS first FROM part")
def op_strings(s: SparkSession, d: str) -> DataFrame:
    n = F.col("p_name")
    return table(s, d, "part", "p_partkey", "p_name").select("p_partkey", F.upper(n).alias("up"), F.length(n).cast("long").alias("len"), F.reverse(n).alias("rev"), F.replace(n, F.lit(" "), F.lit("_")).alias("rep"), F.substring(n, 2, 4).alias("sub"), F.md5(n).alias("h"), F.split(n, " ")[0].alias("first"))


@_book.add("op_dates", "SELECT CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS month, count(*) AS n, CAST(max(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))) AS BIGINT) AS age FROM (SELECT CAST(o_orderdate AS DATE) AS o_orderdate FROM orders) GROUP BY 1")
def op_dates(s: SparkSession, d: str) -> DataFrame:
    day = F.to_date("o_orderdate")
    return table(s, d, "orders", "o_orderdate").groupBy(F.date_trunc("month", day).cast("date").cast("string").alias("month")).agg(F.count("*").alias("n"), F.max(F.datediff(day, F.lit("1992-01-01"))).cast("long").alias("age"))


@_book.add("op_math", "SELECT s_suppkey, round(sqrt(abs(s_acctbal::DOUBLE)), 6) AS root, round(ln(abs(s_acctbal::DOUBLE) + 1), 6) AS log, greatest(s_suppkey, s_nationkey) AS hi, least(s_suppkey, s_nationkey) AS lo, round(pow(s_nationkey::DOUBLE, 2), 6) AS sq FROM supplier")
def op_math(s: SparkSession, d: str) -> DataFrame:
    b = F.abs(F.col("s_acctbal").cast("double"))
    return table(s, d, "supplier", "s_suppkey", "s_nationkey", "s_acctbal").select("s_suppkey", F.round(F.sqrt(b), 6).alias("root"), F.round(F.ln(b + 1), 6).alias("log"), F.greatest("s_suppkey", "s_nationkey").alias("hi"), F.least("s_suppkey", "s_nationkey").alias("lo"), F.round(F.pow(F.col("s_nationkey").cast("double"), F.lit(2.0)), 6).alias("sq"))


@_book.add("op_arrays", "SELECT vec_id, round(list_aggregate(list_transform(embedding, lambda x: x::DOUBLE * x), 'sum'), 4) AS sq, len(list_filter(embedding, lambda x: x > 0)) AS pos, round(embedding[1]::DOUBLE, 6) AS head FROM embeddings")
def op_arrays(s: SparkSession, d: str) -> DataFrame:
    v = F.transform("embedding", lambda x: x.cast("double"))
    return table(s, d, "embeddings", "vec_id", "embedding").select("vec_id", F.round(F.aggregate(v, F.lit(0.0), lambda a, x: a + x * x), 4).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos"), F.round(F.col("embedding")[0].cast("double"), 6).alias("head"))


@_book.add("op_maps", "SELECT lang, CAST(sum(n) FILTER (source = 'src0') AS BIGINT) AS src0, count(*) AS keys FROM (SELECT lang, source, count(*) AS n FROM documents GROUP BY ALL) GROUP BY lang")
def op_maps(s: SparkSession, d: str) -> DataFrame:
    counts = table(s, d, "documents", "lang", "source").groupBy("lang", "source").agg(F.count("*").alias("n"))
    held = counts.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "n"))).alias("m"))
    return held.select("lang", F.element_at("m", "src0").alias("src0"), F.size("m").cast("long").alias("keys"))


@_book.add("op_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def op_json(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events", "event_id", "props").select("event_id", F.from_json("props", "k BIGINT")["k"].alias("k"))


@_book.add("op_sample", f"SELECT doc_id FROM documents WHERE {Q.HASH.format('CAST(doc_id AS VARCHAR)')} % 10 < 3")
def op_sample(s: SparkSession, d: str) -> DataFrame:
    """A sample that depends on ids only: the same rows in any engine and any order."""
    return table(s, d, "documents", "doc_id").where(hash_number(F.col("doc_id").cast("string")) % 10 < 3)


@_book.add("op_subqueries", "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o.o_orderkey AND l_quantity > 45) AND o_totalprice = (SELECT max(o_totalprice) FROM orders x WHERE x.o_custkey = o.o_custkey)")
def op_subqueries(s: SparkSession, d: str) -> DataFrame:
    for t in ("orders", "lineitem"):
        table(s, d, t).createOrReplaceTempView(f"lb_{t}")
    return s.sql("SELECT o_orderkey FROM lb_orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM lb_orders) AND EXISTS (SELECT 1 FROM lb_lineitem WHERE l_orderkey = o.o_orderkey AND l_quantity > 45) AND o_totalprice = (SELECT max(o_totalprice) FROM lb_orders x WHERE x.o_custkey = o.o_custkey)")


_WALK = "t AS (SELECT n, c AS total FROM q WHERE n = 1 UNION ALL SELECT q.n, t.total + q.c FROM t JOIN q ON q.n = t.n + 1) SELECT n, total FROM t"


@_book.add("op_recursive_cte", "WITH RECURSIVE q AS (SELECT row_number() OVER (ORDER BY d) AS n, c FROM (SELECT date_trunc('quarter', o_orderdate) AS d, count(*) AS c FROM orders WHERE o_orderdate IS NOT NULL GROUP BY 1)), " + _WALK)
def op_recursive_cte(s: SparkSession, d: str) -> DataFrame:
    """Orders up to each quarter, by a walk from quarter to quarter; the quarters are counted once and not at each step."""
    days = table(s, d, "orders", "o_orderdate").where("o_orderdate is not null")
    quarters = days.groupBy(F.date_trunc("quarter", "o_orderdate").alias("d")).agg(F.count("*").alias("c"))
    numbered = quarters.select(F.row_number().over(Window.orderBy("d")).cast("long").alias("n"), "c")  # four rows a year
    Scratch(s, "walk").table(numbered, "quarters").createOrReplaceTempView("lb_quarters")
    return s.sql("WITH RECURSIVE q AS (SELECT * FROM lb_quarters), " + _WALK)


@_book.add("op_null_safe_join", "SELECT count(*) AS n FROM (SELECT nullif(doc_id % 50, 0) AS k FROM labels) a JOIN (SELECT nullif(n_nationkey, 0) AS k FROM nation) b ON a.k IS NOT DISTINCT FROM b.k")
def op_null_safe_join(s: SparkSession, d: str) -> DataFrame:
    a = table(s, d, "labels", "doc_id").select(F.nullif(F.col("doc_id") % 50, F.lit(0)).alias("k"))
    b = table(s, d, "nation", "n_nationkey").select(F.nullif(F.col("n_nationkey"), F.lit(0)).alias("j"))
    return a.join(F.broadcast(b), F.col("k").eqNullSafe(F.col("j"))).agg(F.count("*").alias("n"))


@_book.add("op_udf", "SELECT n_nationkey, length(n_name) * 2 AS v FROM nation")
def op_udf(s: SparkSession, d: str) -> DataFrame:
    twice = F.pandas_udf(lambda x: x.str.len() * 2, "long", F.PandasUDFType.SCALAR)
    return table(s, d, "nation", "n_nationkey", "n_name").select("n_nationkey", twice("n_name").alias("v"))


@_book.add("op_udtf", f"SELECT item_id, count(*) AS n FROM (SELECT item_id, unnest(range(len(w) - 1)) FROM (SELECT item_id, {Q.words('text')} AS w FROM benchmark)) GROUP BY item_id")
def op_udtf(s: SparkSession, d: str) -> DataFrame:
    """A registered table function that cuts a text into n-grams."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="gram: string")
    class NGrams:
        def eval(self, words: list, n: int):
            for i in range(len(words) - n + 1):
                yield (" ".join(words[i : i + n]),)

    s.udtf.register("lb_ngrams", NGrams)
    table(s, d, "benchmark", "item_id", "text").select("item_id", tokens(F.col("text")).alias("w")).createOrReplaceTempView("lb_items")
    return s.sql("SELECT item_id, count(*) AS n FROM lb_items, LATERAL lb_ngrams(w, 2) GROUP BY item_id")


@_book.add("op_sql_functions", "SELECT a.n_name AS a, b.n_name AS b, round(levenshtein(lower(a.n_name), lower(b.n_name)) / ((length(a.n_name) + length(b.n_name)) / 2.0::DOUBLE), 6) AS d FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_name < b.n_name")
def op_sql_functions(s: SparkSession, d: str) -> DataFrame:
    """The normalised edit distance as a SQL function."""
    s.sql("CREATE OR REPLACE TEMPORARY FUNCTION lb_edit_norm(a STRING, b STRING) RETURNS DOUBLE RETURN levenshtein(a, b) / ((length(a) + length(b)) / 2.0D)")
    table(s, d, "nation").createOrReplaceTempView("lb_nation")
    return s.sql("SELECT a.n_name AS a, b.n_name AS b, round(lb_edit_norm(lower(a.n_name), lower(b.n_name)), 6) AS d FROM lb_nation a JOIN lb_nation b ON a.n_regionkey = b.n_regionkey AND a.n_name < b.n_name")


@_book.add("op_skew_salting", "SELECT source, CAST(sum(n_chars) AS BIGINT) AS n FROM documents GROUP BY source")
def op_skew_salting(s: SparkSession, d: str) -> DataFrame:
    """A sum over a hot key in two steps, by key and salt, then by key."""
    salted = table(s, d, "documents", "doc_id", "source", "n_chars").groupBy("source", F.pmod(F.xxhash64("doc_id"), F.lit(16)).alias("salt")).agg(F.sum("n_chars").alias("n"))
    return salted.groupBy("source").agg(F.sum("n").alias("n"))


@_book.add(
    "op_near_lines",
    "WITH l AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents WHERE lang = 'en') WHERE length(line) >= 60) SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n FROM l a JOIN l b ON a.line = b.line AND a.doc_id < b.doc_id GROUP BY ALL HAVING count(*) >= 3",
)
def op_near_lines(s: SparkSession, d: str) -> DataFrame:
    """Self join: documents that share three long lines or more."""
    lines = table(s, d, "documents", "doc_id", "lang", "text").where("lang = 'en'").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where("length(line) >= 60").select("doc_id", F.md5("line").alias("h")).distinct()
    a, b = lines.withColumnRenamed("doc_id", "a"), lines.withColumnRenamed("doc_id", "b")
    return a.join(b, "h").where("a < b").groupBy("a", "b").agg(F.count("*").alias("n")).where("n >= 3")


@_book.add("w_part_word_time", f"SELECT w, CAST(CAST(date_trunc('month', CAST(l_shipdate AS DATE)) AS DATE) AS VARCHAR) AS month, count(*) AS n FROM (SELECT p_partkey, unnest({Q.words('p_name')}) AS w FROM part) JOIN lineitem ON l_partkey = p_partkey GROUP BY ALL")
def w_part_word_time(s: SparkSession, d: str) -> DataFrame:
    """Temporal signatures of the words of part names, by month of shipping; counted per part before the join."""
    shipped = table(s, d, "lineitem", "l_partkey", "l_shipdate").groupBy("l_partkey", F.date_trunc("month", F.to_date("l_shipdate")).cast("date").cast("string").alias("month")).agg(F.count("*").alias("k"))
    names = table(s, d, "part", "p_partkey", "p_name").select(F.col("p_partkey").alias("l_partkey"), F.explode(tokens(F.col("p_name"))).alias("w"))
    return shipped.join(names, "l_partkey").groupBy("w", "month").agg(F.sum("k").alias("n"))


@_book.add("w_contamination", f"SELECT DISTINCT d.doc_id, b.item_id FROM (SELECT doc_id, unnest(list_transform(range(1, len(w) - 6), lambda i: array_to_string(w[i : i + 7], ' '))) AS g FROM (SELECT doc_id, {Q.words('text')} AS w FROM documents) WHERE len(w) >= 8) d JOIN (SELECT item_id, unnest(list_transform(range(1, len(w) - 6), lambda i: array_to_string(w[i : i + 7], ' '))) AS g FROM (SELECT item_id, {Q.words('text')} AS w FROM benchmark) WHERE len(w) >= 8) b ON d.g = b.g")
def w_contamination(s: SparkSession, d: str) -> DataFrame:
    """Leakage guard of the experiments: documents that share eight words in a row with an evaluation item."""
    def grams(name: str, key: str) -> DataFrame:
        w = table(s, d, name, key, "text").select(key, tokens(F.col("text")).alias("w")).where("size(w) >= 8")
        return w.select(key, F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - 7), lambda i: F.xxhash64(F.array_join(F.slice("w", i, 8), " ")))).alias("g"))

    return grams("documents", "doc_id").join(grams("benchmark", "item_id"), "g").select("doc_id", "item_id").distinct()
