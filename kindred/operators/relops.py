"""The relational operators around the methods, each as one query on the given tables with its DuckDB SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..params import MinwiseParams
from ..sources import views as V
from . import blocks, exact, minwise
from .kmi_queries import RECORDS, ASKED, index_sql, probe_sql

Q: dict = {}
O: dict[str, str] = {}
P = MinwiseParams()


def reg(name: str, sql: str | None = None):
    def wrap(fn):
        Q[name] = fn
        if sql:
            O[name] = sql
        return fn

    return wrap


def sql_query(name: str, text: str, oracle: str | None = None) -> None:
    """A query given as Spark SQL over the tables; the same text is the oracle unless another is given."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        for t in V.TABLES:
            V.table(spark, d, t).createOrReplaceTempView(t)
        return spark.sql(text)

    Q[name], O[name] = run, oracle or text


def scratch(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/kindred-rel-{uuid.uuid4().hex}"


T = V.table
reg("scan_parquet", " UNION ALL ".join(f"SELECT '{t}' AS tbl, count(*) AS n FROM {t}" for t in V.TABLES))(
    lambda s, d: __import__("functools").reduce(DataFrame.unionByName, [T(s, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("tbl"), "n") for t in V.TABLES])
)
_NATION = "SELECT n_nationkey, n_name, n_regionkey FROM nation"


def _round_trip(fmt: str):
    def run(s, d):
        rows, path = T(s, d, "nation"), scratch(s)
        rows.write.format(fmt).option("header", "true").save(path)
        return s.read.format(fmt).schema(rows.schema).option("header", "true").load(path)

    return run


for _f in ("csv", "json", "orc"):
    reg(f"scan_{_f}_roundtrip", _NATION)(_round_trip(_f))


@reg("scan_text", "SELECT replace(text, chr(10), ' ') AS value FROM benchmark")
def _(s, d):
    path = scratch(s)
    T(s, d, "benchmark").select(F.translate("text", "\n", " ").alias("value")).write.text(path)
    return s.read.text(path)


@reg("scan_range_memory", "SELECT o_orderkey, i AS id, i * i AS square FROM orders JOIN range(1000) t(i) ON o_orderkey % 1000 = i")
def _(s, d):
    """A range of Spark's own joined with the orders by the remainder of their keys."""
    own = s.range(1000).select("id", (F.col("id") * F.col("id")).alias("square"))
    return T(s, d, "orders").join(own, F.col("o_orderkey") % 1000 == F.col("id")).select("o_orderkey", "id", "square")


@reg("sink_partitioned_index", f"{index_sql()} SELECT slot, rec_id FROM idx WHERE tbl = 3")
def _(s, d):
    path = scratch(s)
    minwise.save(minwise.build(V.full_documents(s, d), P), path)
    return s.read.parquet(path).where("tbl = 3").select("slot", "rec_id")


@reg("sink_bucketed", f"{probe_sql(0)} SELECT q_id, rec_id, CAST(votes AS BIGINT) AS votes FROM hits")
def _(s, d):
    name = f"kindred_slots_{uuid.uuid4().hex[:12]}"
    rows = V.full_documents(s, d)
    minwise.build(rows, P).write.bucketBy(8, "tbl", "slot").sortBy("tbl", "slot").saveAsTable(name)
    looked = minwise.reads(minwise.prepare(V.every_50th(rows), P), P).repartition(8, "tbl", "slot")
    hits = s.table(name).join(looked.hint("merge"), ["tbl", "slot"])
    return hits.groupBy("q_id", "rec_id").agg(F.count_distinct("tbl").alias("votes"))


sql_query("proj_cast_struct", "SELECT o_orderkey, CAST(o_totalprice AS BIGINT) AS whole, concat(o_orderstatus, '-', o_orderpriority) AS tag, year(o_orderdate) AS y FROM orders",
          "SELECT o_orderkey, CAST(trunc(o_totalprice) AS BIGINT) AS whole, concat(o_orderstatus, '-', o_orderpriority) AS tag, CAST(year(o_orderdate) AS INTEGER) AS y FROM orders")
sql_query("filt_compound", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_discount BETWEEN 0.02 AND 0.06 AND l_returnflag IN ('A', 'R')")
sql_query("filt_null_safe", "SELECT c.c_custkey FROM customer c LEFT JOIN (SELECT DISTINCT o_custkey FROM orders) o ON c.c_custkey = o.o_custkey WHERE o.o_custkey IS NULL")
sql_query("filt_like", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%' AND p_type IS NOT NULL")


@reg("join_inner_hash", "SELECT c_mktsegment, round(sum(o_totalprice), 2) AS revenue, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def _(s, d):
    return T(s, d, "orders").join(T(s, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.round(F.sum("o_totalprice"), 2).alias("revenue"), F.count("*").alias("n"))


@reg("join_sort_merge", "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def _(s, d):
    return T(s, d, "lineitem").join(T(s, d, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@reg("join_broadcast", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def _(s, d):
    # nation and region have 25 and 5 rows at every scale factor
    small = F.broadcast(T(s, d, "nation").join(F.broadcast(T(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")))
    return T(s, d, "customer").join(small, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("n"))


sql_query("join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
sql_query("join_full", "SELECT d.doc_id AS doc, l.doc_id AS labelled, l.quality FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
sql_query("join_semi", "SELECT doc_id, lang FROM documents d WHERE EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")


@reg("join_anti", f"{probe_sql(0)} SELECT rec_id FROM r WHERE rec_id NOT IN (SELECT rec_id FROM hits)")
def _(s, d):
    rows = V.full_documents(s, d)
    return rows.join(minwise.search(V.every_50th(rows), rows, P), "rec_id", "left_anti").select("rec_id")


@reg("join_theta", "WITH e AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings) SELECT a.vec_id AS a, b.vec_id AS b, round(list_distance(a.v, b.v), 6) AS dist FROM e a JOIN e b ON a.vec_id < b.vec_id AND list_distance(a.v, b.v) <= 1.19")
def _(s, d):
    # A theta join is quadratic by nature: every block of points meets every point.
    e = T(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    return blocks.near(e, 1.19, exact.MOST_QUERIES).withColumn("dist", F.round("dist", 6))


sql_query("join_cross", "SELECT r_name, segment FROM region CROSS JOIN (SELECT DISTINCT c_mktsegment AS segment FROM customer) x")


@reg("join_range_slots", f"{index_sql()}, {ASKED}, qs AS (SELECT q_id, tbl, slot FROM q JOIN idx ON q_id = rec_id) SELECT qs.q_id, qs.tbl, i.rec_id, i.slot - qs.slot AS gap FROM qs JOIN idx i ON qs.tbl = i.tbl AND abs(i.slot - qs.slot) <= 8")
def _(s, d):
    rows = V.full_documents(s, d)
    own = minwise.reads(minwise.prepare(V.every_50th(rows), P), P).withColumnRenamed("slot", "own")
    looked = own.select("*", F.explode(F.sequence(F.greatest(F.col("own") - 8, F.lit(0)), F.least(F.col("own") + 8, F.lit(P.slots - 1)))).alias("slot"))
    return minwise.build(rows, P).join(looked, ["tbl", "slot"]).select("q_id", "tbl", "rec_id", (F.col("slot") - F.col("own")).alias("gap"))


@reg("join_interval_bins", "SELECT p.event_id AS purchase, e.event_id AS near FROM events p JOIN events e ON p.user_id = e.user_id AND p.event_type = 'purchase' AND e.event_id <> p.event_id AND abs(epoch_us(e.ts) - epoch_us(p.ts)) <= 300000000")
def _(s, d):
    e = T(s, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    width = 300_000_000
    bin_ = F.floor(F.col("us") / width)
    left = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("us").alias("at"), F.explode(F.array(bin_ - 1, bin_, bin_ + 1)).alias("bin"))
    right = e.select(F.col("event_id").alias("near"), "user_id", "us", bin_.alias("bin"))
    return left.join(right, ["user_id", "bin"]).where((F.abs(F.col("us") - F.col("at")) <= width) & (F.col("near") != F.col("purchase"))).select("purchase", "near")


@reg("join_asof", "SELECT p.event_id AS purchase, max(v.ts) AS last_view FROM events p LEFT JOIN events v ON v.user_id = p.user_id AND v.event_type = 'view' AND v.ts < p.ts WHERE p.event_type = 'purchase' GROUP BY 1")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    e = T(s, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), "ts")
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(Window.unboundedPreceding, -1)
    seen = e.withColumn("last_view", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w))
    return seen.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "last_view")


@reg("join_self_pairs", f"{index_sql()} SELECT x.rec_id AS a, y.rec_id AS b, count(*) AS n FROM idx x JOIN idx y ON x.tbl = y.tbl AND x.slot = y.slot AND x.rec_id < y.rec_id GROUP BY 1, 2 HAVING count(*) >= 2")
def _(s, d):
    i = minwise.build(V.full_documents(s, d), P)
    return i.join(i.withColumnRenamed("rec_id", "b"), ["tbl", "slot"]).where("rec_id < b").groupBy(F.col("rec_id").alias("a"), "b").agg(F.count("*").alias("n")).where("n >= 2")


sql_query("agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity, round(avg(l_discount), 6) AS discount FROM lineitem GROUP BY l_returnflag, l_linestatus")
sql_query("agg_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey")
reg("agg_approx_distinct")(lambda s, d: V.full_documents(s, d).select(F.explode("keywords").alias("k")).agg(F.approx_count_distinct("k", 0.02).alias("vocabulary")))
reg("agg_percentile", "SELECT lang, quantile_cont(n_chars, 0.25) AS q1, quantile_cont(n_chars, 0.5) AS q2, quantile_cont(n_chars, 0.75) AS q3 FROM documents GROUP BY lang")(
    lambda s, d: T(s, d, "documents").groupBy("lang").agg(*[F.percentile("n_chars", q).alias(n) for n, q in (("q1", 0.25), ("q2", 0.5), ("q3", 0.75))])
)


@reg("agg_bitxor_minby", f"WITH {RECORDS}, k AS (SELECT rec_id, CAST('0x' || substr(sha1(w), 1, 8) AS BIGINT) & 2147483647 AS h FROM (SELECT rec_id, unnest(kw) AS w FROM r)), c AS (SELECT rec_id, bit_xor(h) AS checksum FROM k GROUP BY 1) SELECT source, arg_max(doc_id, n_chars * 1000000 - doc_id) AS longest, bit_xor(checksum) AS checksum FROM documents JOIN c ON rec_id = doc_id GROUP BY source")
def _(s, d):
    from ..functions.tokens import keyword_hash

    c = V.full_documents(s, d).select("rec_id", F.explode("keywords").alias("k")).groupBy("rec_id").agg(F.bit_xor(keyword_hash(F.col("k"))).alias("checksum"))
    rows = T(s, d, "documents").join(c, F.col("doc_id") == F.col("rec_id"))
    return rows.groupBy("source").agg(F.max_by("doc_id", F.col("n_chars") * 1_000_000 - F.col("doc_id")).alias("longest"), F.bit_xor("checksum").alias("checksum"))


@reg("agg_collect", f"WITH {RECORDS}, k AS (SELECT DISTINCT toxic, quality, w FROM (SELECT rec_id, unnest(list_slice(kw, 1, 1)) AS w FROM (SELECT rec_id, list_sort(kw) AS kw FROM r)) JOIN labels ON doc_id = rec_id) SELECT toxic, quality, string_agg(w, '|' ORDER BY encode(w)) AS firsts FROM k GROUP BY 1, 2")
def _(s, d):
    rows = V.full_documents(s, d).select("rec_id", F.array_min("keywords").alias("w")).join(T(s, d, "labels"), F.col("doc_id") == F.col("rec_id"))
    return rows.groupBy("toxic", "quality").agg(F.concat_ws("|", F.sort_array(F.collect_set("w"))).alias("firsts"))


sql_query("agg_having_filter", "SELECT source, count(*) AS n, count(*) FILTER (WHERE n_chars > 2000) AS long_ones FROM documents GROUP BY source HAVING avg(n_chars) > (SELECT avg(n_chars) FROM documents)")
sql_query("agg_rollup", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
sql_query("agg_cube", "SELECT lang, quality, count(*) AS n FROM documents d JOIN labels l ON d.doc_id = l.doc_id GROUP BY CUBE (lang, quality)")
sql_query("agg_gsets", "SELECT lang, toxic, quality, count(*) AS n FROM documents d JOIN labels l ON d.doc_id = l.doc_id GROUP BY GROUPING SETS ((lang), (toxic, quality), ())")
_PIVOT = ", ".join(f"count(*) FILTER (WHERE event_type = '{t}') AS {t}" for t in ("view", "click", "purchase"))
reg("agg_pivot", f"SELECT CAST(ts AS DATE) AS day, {_PIVOT} FROM events WHERE event_type IN ('view', 'click', 'purchase') GROUP BY 1")(
    lambda s, d: T(s, d, "events").where(F.col("event_type").isin("view", "click", "purchase")).groupBy(F.to_date("ts").alias("day")).pivot("event_type", ["view", "click", "purchase"]).count().na.fill(0)
)
reg("agg_unpivot", "SELECT l_orderkey, l_linenumber, 'l_discount' AS measure, l_discount AS value FROM lineitem UNION ALL SELECT l_orderkey, l_linenumber, 'l_tax', l_tax FROM lineitem")(
    lambda s, d: T(s, d, "lineitem").unpivot(["l_orderkey", "l_linenumber"], ["l_discount", "l_tax"], "measure", "value")
)
sql_query("win_rank", "SELECT doc_id, CAST(row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS BIGINT) AS rn, CAST(rank() OVER (PARTITION BY lang ORDER BY n_chars DESC) AS BIGINT) AS rk, CAST(dense_rank() OVER (PARTITION BY lang ORDER BY n_chars DESC) AS BIGINT) AS dr, round(percent_rank() OVER (PARTITION BY lang ORDER BY n_chars), 9) AS pr, CAST(ntile(4) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS BIGINT) AS nt FROM documents")
sql_query("win_lag_lead", "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS after FROM events")
sql_query("win_running", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS running FROM orders")
sql_query("win_rows_frame", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS mean3 FROM events")
sql_query("win_range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL '7' DAY PRECEDING AND CURRENT ROW) AS week FROM orders")
sql_query("win_first_last", "SELECT event_id, first_value(event_type) OVER w AS first_type, last_value(event_type) OVER w AS last_type FROM events WINDOW w AS (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
sql_query("sort_multi", "SELECT doc_id, lang, n_chars FROM documents ORDER BY lang DESC, n_chars, doc_id")
sql_query("topk_global", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20")
sql_query("topk_per_group", "SELECT source, doc_id, n_chars FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS rn FROM documents) x WHERE rn <= 3")
sql_query("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 30")
_TWO = f"{index_sql()}, {ASKED}, c AS (SELECT DISTINCT x.tbl, i.rec_id FROM q JOIN idx x ON x.rec_id = q_id JOIN idx i ON i.tbl = x.tbl AND i.slot = x.slot WHERE x.tbl < 2), c0 AS (SELECT rec_id FROM c WHERE tbl = 0), c1 AS (SELECT rec_id FROM c WHERE tbl = 1)"


def _two(s, d):
    rows = V.full_documents(s, d)
    hits = minwise.build(rows, P).where("tbl < 2").join(F.broadcast(minwise.reads(minwise.prepare(V.every_50th(rows), P), P)), ["tbl", "slot"]).select("tbl", "rec_id").distinct()
    return hits.where("tbl = 0").select("rec_id"), hits.where("tbl = 1").select("rec_id")


for _n, _op, _sql in (("union", lambda a, b: a.union(b).distinct(), "UNION"), ("union_all", lambda a, b: a.unionAll(b), "UNION ALL"), ("intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("except", lambda a, b: a.subtract(b), "EXCEPT"), ("except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL")):
    reg(f"set_{_n}", f"{_TWO} SELECT rec_id FROM c0 {_sql} SELECT rec_id FROM c1")(lambda s, d, op=_op: op(*_two(s, d)))

sql_query("fn_str_basic", "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substr(p_name, 2, 3) AS part, concat_ws('/', p_brand, p_type) AS joined, reverse(p_brand) AS rev, lpad(p_brand, 12, '*') AS padded FROM part",
          "SELECT p_partkey, upper(p_name) AS u, CAST(length(p_name) AS INTEGER) AS n, substr(p_name, 2, 3) AS part, concat_ws('/', p_brand, p_type) AS joined, reverse(p_brand) AS rev, lpad(p_brand, 12, '*') AS padded FROM part")
sql_query("fn_str_regexp", r"SELECT doc_id, sha1(lang) AS digest, regexp_replace(source, '[0-9]+', '#') AS masked, translate(lang, 'en', 'EN') AS moved FROM documents",
          r"SELECT doc_id, sha1(lang) AS digest, regexp_replace(source, '[0-9]+', '#', 'g') AS masked, translate(lang, 'en', 'EN') AS moved FROM documents")
sql_query("fn_str_split", "SELECT c_custkey, element_at(split(c_name, '#'), 2) AS number, instr(c_name, '#') AS at FROM customer",
          "SELECT c_custkey, split(c_name, '#')[2] AS number, CAST(instr(c_name, '#') AS INTEGER) AS at FROM customer")
sql_query("fn_math_basic", "SELECT l_orderkey, l_linenumber, mod(l_orderkey, 7) AS m, floor(l_extendedprice) AS f, round(sqrt(l_quantity), 9) AS s, round(ln(l_extendedprice), 9) AS lg, round(cos(l_tax), 9) AS c, round(power(l_quantity, 2), 6) AS p FROM lineitem",
          "SELECT l_orderkey, l_linenumber, l_orderkey % 7 AS m, CAST(floor(l_extendedprice) AS BIGINT) AS f, round(sqrt(l_quantity), 9) AS s, round(ln(l_extendedprice), 9) AS lg, round(cos(l_tax), 9) AS c, round(power(l_quantity, 2), 6) AS p FROM lineitem")
sql_query("fn_math_bits", "SELECT o_orderkey, o_orderkey & 255 AS low, o_orderkey | 1 AS odd, o_orderkey ^ o_custkey AS mixed, bit_count(o_orderkey) AS ones FROM orders",
          "SELECT o_orderkey, o_orderkey & 255 AS low, o_orderkey | 1 AS odd, xor(o_orderkey, o_custkey) AS mixed, CAST(bit_count(o_orderkey) AS INTEGER) AS ones FROM orders")
sql_query("fn_date_basic", "SELECT o_orderkey, date_trunc('month', o_orderdate) AS month, datediff(o_orderdate, DATE '1992-01-01') AS days, o_orderdate + INTERVAL '3' DAY AS due, dayofyear(o_orderdate) AS doy FROM orders",
          "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS month, CAST(datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, o_orderdate + INTERVAL '3' DAY AS due, CAST(dayofyear(o_orderdate) AS INTEGER) AS doy FROM orders")


@reg("fn_arr_sets", f"WITH {RECORDS}, p AS (SELECT a.rec_id, a.kw AS x, b.kw AS y FROM r a JOIN r b ON b.rec_id = a.rec_id + 1) SELECT rec_id, CAST(len(list_intersect(x, y)) AS INTEGER) AS both_n, CAST(len(list_distinct(list_concat(x, y))) AS INTEGER) AS any_n, CAST(len(x) - len(list_intersect(x, y)) AS INTEGER) AS only_n FROM p")
def _(s, d):
    r = V.full_documents(s, d)
    both = r.join(r.select((F.col("rec_id") - 1).alias("rec_id"), F.col("keywords").alias("y")), "rec_id")
    return both.select("rec_id", F.size(F.array_intersect("keywords", "y")).alias("both_n"), F.size(F.array_union("keywords", "y")).alias("any_n"), F.size(F.array_except("keywords", "y")).alias("only_n"))


@reg("fn_arr_lambdas", f"WITH {RECORDS} SELECT rec_id, CAST(list_sum(list_transform(kw, lambda k: length(k))) AS BIGINT) AS letters, CAST(len(list_filter(kw, lambda k: length(k) > 5)) AS INTEGER) AS long_n, list_min(kw) AS low, list_max(kw) AS high FROM r")
def _(s, d):
    k = F.col("keywords")
    return V.full_documents(s, d).select("rec_id", F.aggregate(F.transform(k, lambda x: F.length(x).cast("bigint")), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("letters"), F.size(F.filter(k, lambda x: F.length(x) > 5)).alias("long_n"), F.array_min(k).alias("low"), F.array_max(k).alias("high"))


@reg("fn_arr_sequence", "SELECT n_nationkey, unnest(range(0, n_regionkey + 1)) AS step FROM nation")
def _(s, d):
    return T(s, d, "nation").select("n_nationkey", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("n_regionkey").cast("bigint"))).alias("step"))


_PROPS = "CAST(json_extract_string(props, '$.{0}') AS VARCHAR)"
reg("fn_json_map", "SELECT event_id, CAST(len(json_keys(props)) AS INTEGER) AS n_keys, array_to_string(list_sort(json_keys(props)), ',') AS keys FROM events")(
    lambda s, d: T(s, d, "events").withColumn("m", F.from_json("props", "map<string,string>")).select("event_id", F.size("m").alias("n_keys"), F.array_join(F.array_sort(F.map_keys("m")), ",").alias("keys"))
)
reg("fn_map_roundtrip", "SELECT event_id, CAST(len(json_keys(props)) AS INTEGER) AS n FROM events")(
    lambda s, d: T(s, d, "events").select("event_id", F.size(F.map_from_entries(F.map_entries(F.from_json(F.to_json(F.from_json("props", "map<string,string>")), "map<string,string>")))).alias("n"))
)
reg("fn_url_html", r"SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, regexp_replace(html, '<[^>]*>', '', 'g') AS stripped FROM pages")(
    lambda s, d: T(s, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.regexp_replace("html", "<[^>]*>", "").alias("stripped"))
)
reg("samp_every_50th", f"WITH {RECORDS}, {ASKED} SELECT q_id FROM q")(lambda s, d: V.every_50th(V.full_documents(s, d)).select("q_id"))
reg("samp_stratified", "SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY sha1(doc_id || 's'), doc_id) AS n FROM documents) x WHERE n <= 10")(
    lambda s, d: T(s, d, "documents").select("lang", "doc_id", F.row_number().over(Window.partitionBy("lang").orderBy(F.sha1(F.concat(F.col("doc_id").cast("string"), F.lit("s"))), "doc_id")).alias("n")).where("n <= 10").drop("n")
)
reg("samp_bernoulli")(lambda s, d: T(s, d, "documents").sampleBy("lang", {"en": 0.1, "de": 0.5}, seed=7).select("doc_id", "lang"))
sql_query("sql_scalar_sub", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
sql_query("sql_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'O')")
sql_query("sql_correlated", "SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(x.c_acctbal) FROM customer x WHERE x.c_nationkey = c.c_nationkey)")
sql_query("sql_cte", "WITH per AS (SELECT o_custkey, sum(o_totalprice) AS total FROM orders GROUP BY o_custkey), top AS (SELECT * FROM per WHERE total > 1000000) SELECT c_mktsegment, count(*) AS n FROM top JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
