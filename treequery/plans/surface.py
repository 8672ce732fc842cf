"""The operators around the queries, one key each, on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treequery.plans.workloads import LINE_ORDER, RN, Workload, ledger, table
from treequery.sources.texts import markup_nodes
from treequery.streaming import events as streams

SURFACE: dict[str, Workload] = {}


def operator(name: str, sql: str):
    def keep(f):
        SURFACE[name] = (f, sql)
        return f

    return keep


def cents(c: str):
    return F.sum(F.col(c).cast("decimal(18,2)")).cast("double")


@operator(
    "o01_scan_project_filter",
    "SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderstatus IN ('F', 'O') AND o_totalprice BETWEEN 1000 AND 50000 AND o_orderpriority LIKE '%-%' AND o_custkey IS NOT NULL",
)
def _o01(s, d):
    o = table(s, d, "orders")
    return o.where(o.o_orderstatus.isin("F", "O") & o.o_totalprice.between(1000, 50000) & o.o_orderpriority.like("%-%") & o.o_custkey.isNotNull()).select("o_orderkey", "o_orderpriority")


@operator(
    "o02_join_inner_left_full",
    "SELECT c_mktsegment, count(*) AS n_rows, count(o_orderkey) AS n_orders FROM customer FULL JOIN orders ON c_custkey = o_custkey GROUP BY 1",
)
def _o02(s, d):
    joined = table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "full")
    return joined.groupBy("c_mktsegment").agg(F.count("*").alias("n_rows"), F.count("o_orderkey").alias("n_orders"))


@operator("o03_semi_anti", "SELECT o_orderkey, EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R') AS returned FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 45)")
def _o03(s, d):
    o, l = table(s, d, "orders"), table(s, d, "lineitem")
    same = F.col("o_orderkey") == F.col("l_orderkey")
    small = o.join(l.where("l_quantity > 45"), same, "left_anti")
    yes = small.join(l.where("l_returnflag = 'R'"), same, "left_semi").select("o_orderkey", F.lit(True).alias("returned"))
    no = small.join(l.where("l_returnflag = 'R'"), same, "left_anti").select("o_orderkey", F.lit(False).alias("returned"))
    return yes.union(no)


@operator("o04_interval_join", "SELECT o_custkey AS c_custkey, count(*) AS n_lines FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
def _o04(s, d):
    """Ancestors and descendants by their intervals of numbers, within a document."""
    n = ledger(s, d, line=[]).nodes
    top = n.where("name = 'customer'").select("doc_id", F.col("node_id").alias("low"), F.col("end_id").alias("high"), F.col("key").alias("c_custkey"))
    below = n.where("name = 'line'").select("doc_id", "node_id")
    return top.join(below, "doc_id").where(F.col("node_id").between(F.col("low"), F.col("high"))).groupBy("c_custkey").agg(F.count("*").alias("n_lines"))


@operator(
    "o05_asof",
    "SELECT event_id, (SELECT max_by(e.event_id, (e.ts, e.event_id)) FROM events e WHERE e.user_id = p.user_id AND e.event_type = 'error' AND (e.ts, e.event_id) < (p.ts, p.event_id)) AS last_error FROM events p WHERE event_type = 'purchase'",
)
def _o05(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = table(s, d, "events")
    return e.withColumn("last_error", F.last(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "last_error")


@operator("o06_theta_minmax", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_extendedprice > o_totalprice / 2)")
def _o06(s, d):
    """An inequality join as a comparison with the extreme."""
    top = table(s, d, "lineitem").groupBy("l_orderkey").agg(F.max("l_extendedprice").alias("m"))
    return table(s, d, "orders").join(top, F.col("o_orderkey") == F.col("l_orderkey")).where(F.col("m") > F.col("o_totalprice") / 2).select("o_orderkey")


@operator("o07_group_distinct_having", "SELECT l_suppkey, count(*) AS n, count(DISTINCT l_partkey) AS parts, CAST(sum(CAST(l_quantity AS DECIMAL(18, 2))) AS DOUBLE) AS q FROM lineitem GROUP BY 1 HAVING count(DISTINCT l_partkey) >= 3")
def _o07(s, d):
    g = table(s, d, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"), F.countDistinct("l_partkey").alias("parts"), cents("l_quantity").alias("q"))
    return g.where("parts >= 3")


_GEO = "region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey"


def _geo(s, d) -> DataFrame:
    r, n, c = (table(s, d, t) for t in ("region", "nation", "customer"))
    return c.join(F.broadcast(n.join(r, n.n_regionkey == r.r_regionkey)), F.col("c_nationkey") == F.col("n_nationkey"))


@operator("o08_rollup", f"SELECT r_name, n_name, count(*) AS n FROM {_GEO} GROUP BY ROLLUP (r_name, n_name)")
def _o08(s, d):
    return _geo(s, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@operator("o08_cube", f"SELECT r_name, c_mktsegment, count(*) AS n FROM {_GEO} GROUP BY CUBE (r_name, c_mktsegment)")
def _o08c(s, d):
    return _geo(s, d).cube("r_name", "c_mktsegment").agg(F.count("*").alias("n"))


@operator("o08_grouping_sets", f"SELECT r_name, c_mktsegment, count(*) AS n FROM {_GEO} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def _o08g(s, d):
    return _geo(s, d).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(F.count("*").alias("n"))


@operator(
    "o09_rank_family",
    "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS r, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr, ntile(4) OVER w AS q FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority, o_orderkey)",
)
def _o09(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority", "o_orderkey")
    v = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    columns = (F.row_number().over(w).alias("rn"), F.rank().over(v).alias("r"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("q"))
    return table(s, d, "orders").select("o_orderkey", *columns).select("o_orderkey", *(F.col(c).cast("long").alias(c) for c in ("rn", "r", "dr", "q")))


@operator(
    "o10_frames",
    "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, max(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS m3, "
    "first_value(CASE WHEN event_type = 'error' THEN event_id END IGNORE NULLS) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS first_error FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
)
def _o10(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    first = F.first(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return table(s, d, "events").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"), F.max("value").over(w.rowsBetween(-2, 0)).alias("m3"), first.alias("first_error"))


_ALL = ", ".join(["l_extendedprice DESC", "l_orderkey", *LINE_ORDER])


@operator("o11_topk", f"SELECT l_orderkey, l_suppkey, l_extendedprice FROM lineitem ORDER BY {_ALL} LIMIT 25")
def _o11(s, d):
    return table(s, d, "lineitem").orderBy(F.desc("l_extendedprice"), "l_orderkey", *LINE_ORDER).limit(25).select("l_orderkey", "l_suppkey", "l_extendedprice")


@operator("o11_topk_per_group", f"SELECT l_returnflag, l_orderkey, l_extendedprice, CAST(k AS INTEGER) AS k FROM (SELECT *, row_number() OVER (PARTITION BY l_returnflag ORDER BY {_ALL}) AS k FROM lineitem) WHERE k <= 5")
def _o11g(s, d):
    w = Window.partitionBy("l_returnflag").orderBy(F.desc("l_extendedprice"), "l_orderkey", *LINE_ORDER)
    return table(s, d, "lineitem").withColumn("k", F.row_number().over(w)).where("k <= 5").select("l_returnflag", "l_orderkey", "l_extendedprice", "k")


_RICH, _BUSY = "SELECT c_custkey FROM customer WHERE c_acctbal > 5000", "SELECT o_custkey FROM orders GROUP BY 1 HAVING count(*) >= 10"


@operator("o12_setops", f"SELECT 'union' AS op, c_custkey FROM ({_RICH} UNION {_BUSY}) UNION ALL SELECT 'both', c_custkey FROM ({_RICH} INTERSECT {_BUSY}) UNION ALL SELECT 'only', c_custkey FROM ({_RICH} EXCEPT {_BUSY})")
def _o12(s, d):
    rich = table(s, d, "customer").where("c_acctbal > 5000").select("c_custkey")
    busy = table(s, d, "orders").groupBy("o_custkey").count().where("count >= 10").select(F.col("o_custkey").alias("c_custkey"))
    named = lambda op, df: df.select(F.lit(op).alias("op"), "c_custkey")
    return named("union", rich.union(busy).distinct()).union(named("both", rich.intersect(busy))).union(named("only", rich.subtract(busy)))


@operator("o13_strings", "SELECT doc_id, upper(source) || '-' || lang AS tag, substr(source, 2, 2) AS part, translate(source, 'src', 'SRC') AS t, sha256(source) AS h, length(trim(text)) AS n FROM documents")
def _o13(s, d):
    c = F.concat(F.upper("source"), F.lit("-"), F.col("lang"))
    x = table(s, d, "documents")
    return x.select("doc_id", c.alias("tag"), F.substring("source", 2, 2).alias("part"), F.translate("source", "src", "SRC").alias("t"), F.sha2("source", 256).alias("h"), F.length(F.trim("text")).cast("long").alias("n"))


@operator("o14_dates", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders")
def _o14(s, d):
    t = F.col("o_orderdate")
    return table(s, d, "orders").select("o_orderkey", F.year(t).alias("y"), F.date_format(F.trunc(t, "month"), "yyyy-MM-dd").alias("m"), F.datediff(F.to_date(t), F.lit("1995-01-01").cast("date")).alias("days"))


@operator("o15_math", "SELECT l_orderkey & 255 AS low, count(*) AS n, CAST(max(l_orderkey << 2) AS BIGINT) AS shifted, CAST(max(l_linenumber % 3) AS INTEGER) AS r, CAST(sum(CAST(floor(l_quantity) AS BIGINT)) AS BIGINT) AS q FROM lineitem GROUP BY 1")
def _o15(s, d):
    x = table(s, d, "lineitem").withColumn("low", F.col("l_orderkey").bitwiseAND(255))
    return x.groupBy("low").agg(F.count("*").alias("n"), F.max(F.shiftleft("l_orderkey", 2)).alias("shifted"), F.max(F.col("l_linenumber") % 3).alias("r"), F.sum(F.floor("l_quantity")).alias("q"))


@operator("o16_arrays_maps", "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive, list_sum(list_transform(embedding, lambda x: CAST(round(x * 1000) AS BIGINT)))::BIGINT AS total FROM embeddings")
def _o16(s, d):
    e = F.col("embedding")
    rounded = F.transform(e, lambda x: F.round(x * F.lit(1000).cast("float")).cast("long"))  # in single precision, as the SQL does
    total = F.aggregate(rounded, F.lit(0).cast("long"), lambda a, x: a + x)
    return table(s, d, "embeddings").select("vec_id", F.size(e).alias("n"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"), total.alias("total"))


@operator("o17_json", "SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def _o17(s, d):
    return table(s, d, "events").select(F.from_json("props", "k long").alias("p")).groupBy(F.col("p.k").alias("k")).agg(F.count("*").alias("n"))


_DAY = "strftime({0}, '%Y-%m-%d %H:%M:%S')"


@operator("o18_tumbling", f"SELECT {_DAY.format("date_trunc('day', ts)")} AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _o18(s, d):
    return streams.tumbling(table(s, d, "events")).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


@operator("o18_sliding", f"SELECT {_DAY.format("date_trunc('day', ts) - to_days(CAST(i AS INTEGER))")} AS start, count(*) AS n FROM events, range(7) r(i) GROUP BY ALL")
def _o18s(s, d):
    return streams.sliding(table(s, d, "events")).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@operator(
    "o18_sessions",
    "WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), "
    "h AS (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) "
    f"SELECT user_id, {_DAY.format('min(ts)')} AS start, {_DAY.format('max(ts) + INTERVAL 30 MINUTE')} AS \"end\", count(*) AS n FROM h GROUP BY user_id, k",
)
def _o18e(s, d):
    return streams.sessions(table(s, d, "events")).select("user_id", *(F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c) for c in ("start", "end")), "n")


@operator("o19_udtf_markup", "SELECT page_id, t AS name, count(*) AS n FROM (SELECT page_id, unnest(regexp_extract_all(regexp_replace(html, '<script>.*?</script>', '<script>', 'g'), '<([a-z][a-z0-9]*)', 1)) AS t FROM pages) GROUP BY ALL")
def _o19(s, d):
    """Elements of each name on each page."""
    n = markup_nodes(table(s, d, "pages"), "page_id", "html", unescape=False).where("kind = 'E' AND depth > 0")
    return n.groupBy(F.col("key").alias("page_id"), "name").agg(F.count("*").alias("n"))


@operator("o21_shred_roundtrip", f"SELECT l_orderkey, CAST(rn AS INTEGER) AS rn, l_partkey, CAST(l_quantity AS DOUBLE) AS l_quantity, l_returnflag FROM {RN}")
def _o21(s, d):
    """Rows to a tree and back."""
    n = ledger(s, d, line=["l_partkey", "l_quantity", "l_returnflag"]).nodes.where("name = 'line'")
    a = F.col("attrs")
    return n.select(F.col("key").alias("l_orderkey"), F.col("rank").alias("rn"), a["l_partkey"].cast("long").alias("l_partkey"), a["l_quantity"].cast("double").alias("l_quantity"), a["l_returnflag"].alias("l_returnflag"))


@operator(
    "o22_document_order",
    "SELECT o_orderkey, 2 + coalesce(sum(before), 0) AS node_id FROM (SELECT o_orderkey, o_custkey, sum(size) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before "
    "FROM (SELECT o_orderkey, o_custkey, 2 + 2 * count(l_orderkey) AS size FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY ALL)) GROUP BY o_orderkey",
)
def _o22(s, d):
    """Numbers in document order, from the sizes of what comes before."""
    f = ledger(s, d, customer=["c_acctbal"], order=["o_orderdate"], line=["l_partkey"])
    return f.nodes.where("name = 'order'").select(F.col("key").alias("o_orderkey"), "node_id")


@operator("o23_stream_equals_batch", "SELECT event_id FROM (SELECT event_id, value, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS m FROM events) WHERE m IS NULL OR value > m")
def _o23(s, d):
    """The running record from a stream with state, over the files that are there."""
    return streams.drained(streams.records(streams.stream_of(s, d, "events"))).select("event_id")


@operator("o23_stream_windows", f"SELECT {_DAY.format("date_trunc('day', ts)")} AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _o23w(s, d):
    out = streams.drained(streams.tumbling(streams.stream_of(s, d, "events"), late=None), "complete")
    return out.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")
