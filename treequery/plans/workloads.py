"""The experiment workloads on the given tables, each a query of the language, and the SQL that says the same."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treequery.lang import NEXT, PARENT, SELF, And, Cmp, Const, Name, Or, Test, attr, seq, step
from treequery.operators.forest import Forest
from treequery.sources.star import Level, tree_from_star
from treequery.sources.texts import lines_tree, web_forest, web_tree

LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
RN = f"(SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY {', '.join(LINE_ORDER)}) AS rn FROM lineitem)"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ledger(spark: SparkSession, sf_dir: str, by: str = "customer", supplier=(), customer=(), order=(), line=None) -> Forest:
    """Customers with orders with lines, keeping only the attributes that a query reads; line None: no lines at all."""
    get = lambda n: table(spark, sf_dir, n)
    levels = []
    if by == "nation":
        levels.append(Level("nation", get("nation"), ["n_nationkey"]))
        levels.append(Level("supplier", get("supplier"), ["s_suppkey"], ("nation", ["s_nationkey"]), attrs=list(supplier)))
    levels.append(Level("customer", get("customer"), ["c_custkey"], ("nation", ["c_nationkey"]) if by == "nation" else None, attrs=list(customer)))
    levels.append(Level("order", get("orders"), ["o_orderkey"], ("customer", ["o_custkey"]), attrs=list(order)))
    if line is not None:
        levels.append(Level("line", get("lineitem"), ["l_orderkey"], ("order", ["l_orderkey"]), LINE_ORDER, list(line)))
    return Forest(tree_from_star(levels)).staged()


def catalog(spark: SparkSession, sf_dir: str, *attrs: str) -> Forest:
    return Forest(tree_from_star([Level("part", table(spark, sf_dir, "part"), ["p_partkey"], attrs=list(attrs))], root="db"))


def trail(spark: SparkSession, sf_dir: str, *attrs: str) -> Forest:
    events = table(spark, sf_dir, "events").select("*", F.get_json_object("props", "$.k").alias("k"), F.col("event_type").alias("type"))
    users = events.select("user_id").distinct()
    return Forest(
        tree_from_star(
            [
                Level("user", users, ["user_id"]),
                Level("event", events, ["event_id"], ("user", ["user_id"]), ["ts", "event_id"], list(attrs)),
                Level("prop", events, ["event_id"], ("event", ["event_id"]), attrs=["k"]),
            ]
        )
    )


def session_trail(spark: SparkSession, sf_dir: str, *attrs: str, gap: int = 30) -> Forest:
    """Users with sessions (events at most `gap` minutes apart) with events."""
    by_time = Window.partitionBy("user_id").orderBy("ts", "event_id")
    events = table(spark, sf_dir, "events").withColumn("type", F.col("event_type"))
    opens = F.coalesce(F.col("ts") > F.lag("ts").over(by_time) + F.expr(f"INTERVAL {gap} MINUTES"), F.lit(True)).cast("long")
    events = events.withColumn("opens", opens).withColumn("session", F.sum("opens").over(by_time))
    users, found = events.select("user_id").distinct(), events.select("user_id", "session").distinct()
    return Forest(
        tree_from_star(
            [
                Level("user", users, ["user_id"]),
                Level("session", found, ["user_id", "session"], ("user", ["user_id"]), ["session"]),
                Level("event", events, ["event_id"], ("session", ["user_id", "session"]), ["ts", "event_id"], list(attrs)),
            ]
        )
    ).staged()


def chat(spark: SparkSession, sf_dir: str) -> Forest:
    return Forest(lines_tree(table(spark, sf_dir, "conversations"), "turn", "text", "turn", ["role"], F.col("conv_id"), ["turn"], "conv"))


def prose(spark: SparkSession, sf_dir: str, labels: bool = False) -> Forest:
    docs, attrs = table(spark, sf_dir, "documents"), ["lang", "source"]
    if labels:
        docs, attrs = docs.join(table(spark, sf_dir, "labels"), "doc_id", "left"), [*attrs, "quality", "toxic"]
    return Forest(lines_tree(docs, "doc_id", "text", "doc", attrs, F.lit(0).cast("long"), ["doc_id"], "corpus"))


def prose_and_bench(spark: SparkSession, sf_dir: str) -> Forest:
    """Benchmark items as later siblings of the documents."""
    from treequery.sources.star import fingerprint

    forest = prose(spark, sf_dir)
    far = 1 << 50
    items = table(spark, sf_dir, "benchmark").select(
        F.lit(0).cast("long").alias("doc_id"), (F.col("item_id") + far).alias("node_id"), F.lit(0).cast("long").alias("parent_id"), (F.col("item_id") + far).alias("end_id"),
        (F.col("item_id") + far).alias("ord"), F.lit(1).alias("depth"), F.lit("E").alias("kind"), F.lit("item").alias("name"), F.create_map().cast("map<string,string>").alias("attrs"),
        fingerprint(F.col("text")).alias("fp"), F.col("item_id").alias("key"), F.lit(1).alias("rank"), F.lit(None).cast("string").alias("text"),
    )
    return Forest(forest.nodes.unionByName(items))


Workload = tuple[Callable[[SparkSession, str], DataFrame], str]
WORKLOADS: dict[str, Workload] = {}


def workload(name: str, sql: str):
    def keep(f):
        WORKLOADS[name] = (f, sql)
        return f

    return keep


def keyed(df: DataFrame, **names: str) -> DataFrame:
    return df.select(*(F.col(c).alias(n) for n, c in names.items()))


def _orders(query: str, sql: str, name: str, order=(), line=(), customer=()):
    workload(name, sql)(lambda s, d: keyed(ledger(s, d, customer=customer, order=order, line=line).select(query), o_orderkey="key"))


def _customers(query: str, sql: str, name: str, customer=(), order=(), line=None):
    workload(name, sql)(lambda s, d: keyed(ledger(s, d, customer=customer, order=order, line=line).select(query), c_custkey="key"))


def _lines(query: str, sql: str, name: str, line=(), by="customer", supplier=()):
    workload(name, sql)(lambda s, d: keyed(ledger(s, d, by=by, supplier=supplier, line=line).select(query), l_orderkey="key", rn="rank"))


_orders(
    "order[line/@l_shipdate = @o_orderdate]", "SELECT DISTINCT o_orderkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey AND l_shipdate = o_orderdate",
    "w01_eq_ship_on_order_day", ["o_orderdate"], ["l_shipdate"],
)
_lines(
    "line[@l_suppkey = parent*[nation]/supplier/@s_suppkey]",
    f"SELECT l_orderkey, CAST(rn AS INTEGER) AS rn FROM {RN} JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE s_nationkey = c_nationkey",
    "w02_eq_local_supplier", ["l_suppkey"], "nation", ["s_suppkey"],
)
_customers(
    "customer[order/line/@l_shipdate = order/@o_orderdate]",
    "SELECT DISTINCT o.o_custkey AS c_custkey FROM orders o JOIN orders p USING (o_custkey) JOIN lineitem ON l_orderkey = o.o_orderkey AND l_shipdate = p.o_orderdate",
    "w03_eq_cust_dates", order=["o_orderdate"], line=["l_shipdate"],
)
_orders(
    "order[line[@l_suppkey = next/next*[line]/@l_suppkey]]",
    f"SELECT DISTINCT a.l_orderkey AS o_orderkey FROM {RN} a JOIN {RN} b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey = b.l_suppkey AND a.rn < b.rn",
    "w04_eq_repeat_supplier", line=["l_suppkey"],
)
SHARED_PART = "order[line/@l_partkey = next/next*[order]/line/@l_partkey]"
_SHARED = "FROM orders oa JOIN lineitem a ON a.l_orderkey = oa.o_orderkey JOIN lineitem b ON b.l_partkey = a.l_partkey JOIN orders ob ON ob.o_orderkey = b.l_orderkey AND ob.o_custkey = oa.o_custkey AND ob.o_orderkey > oa.o_orderkey"
_orders(SHARED_PART, f"SELECT DISTINCT oa.o_orderkey {_SHARED}", "w05_eq_shared_part_orders", line=["l_partkey"])
_customers(f"customer[{SHARED_PART}]", f"SELECT DISTINCT oa.o_custkey AS c_custkey {_SHARED}", "w05_eq_shared_part_customers", line=["l_partkey"])
_orders(
    "order[@o_totalprice < line/@l_extendedprice]",
    "SELECT o_orderkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey, o_totalprice HAVING o_totalprice < max(l_extendedprice)",
    "w06_lt_price_total", ["o_totalprice"], ["l_extendedprice"],
)
_customers(
    "customer[@c_acctbal > order/@o_totalprice]",
    "SELECT c_custkey FROM customer JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey, c_acctbal HAVING c_acctbal > min(o_totalprice)",
    "w07_gt_balance", ["c_acctbal"], ["o_totalprice"],
)
_orders("order[line/@l_returnflag != line/@l_returnflag]", "SELECT l_orderkey AS o_orderkey FROM lineitem GROUP BY 1 HAVING count(DISTINCT l_returnflag) > 1", "w08_ne_flags", line=["l_returnflag"])
_orders("order[not(line/@l_returnflag = 'R')]", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R')", "w09_not_eq", line=["l_returnflag"])
_orders("order[line/@l_returnflag != 'R']", "SELECT DISTINCT l_orderkey AS o_orderkey FROM lineitem WHERE l_returnflag <> 'R'", "w09_ne", line=["l_returnflag"])
_orders(
    "order[line/@l_returnflag != 'R' & line/@l_returnflag = 'R']",
    "SELECT l_orderkey AS o_orderkey FROM lineitem GROUP BY 1 HAVING count(*) FILTER (l_returnflag = 'R') > 0 AND count(*) FILTER (l_returnflag <> 'R') > 0",
    "w09_both", line=["l_returnflag"],
)
for _op, _name in (("<", "lt"), ("<=", "le"), (">", "gt"), (">=", "ge")):
    _lines(
        f"line[@l_quantity {_op} next/next*[line]/@l_quantity]",
        f"SELECT a.l_orderkey, CAST(a.rn AS INTEGER) AS rn FROM {RN} a WHERE EXISTS (SELECT 1 FROM {RN} b WHERE b.l_orderkey = a.l_orderkey AND b.rn > a.rn AND a.l_quantity {_op} b.l_quantity)",
        f"w10_rel_{_name}", ["l_quantity"],
    )
_orders(
    "order[sum(line/@l_extendedprice) > sum(@o_totalprice)]",
    "SELECT o_orderkey FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey, o_totalprice HAVING coalesce(sum(CAST(l_extendedprice AS DECIMAL(18, 2))), 0) > CAST(o_totalprice AS DECIMAL(18, 2))",
    "w11_sum_items_gt_total", ["o_totalprice"], ["l_extendedprice"],
)
_customers("customer[count(order) >= 15]", "SELECT o_custkey AS c_custkey FROM orders GROUP BY 1 HAVING count(*) >= 15", "w12_count_orders")


@workload(
    "w13_arith_net",
    "SELECT c_custkey, CAST(coalesce(sum(CAST(o_totalprice AS DECIMAL(18, 2))), 0) - 1000 * count(o_orderkey) AS DOUBLE) AS net FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey",
)
def _net(spark, sf_dir):
    f = ledger(spark, sf_dir, order=["o_totalprice"])
    return f.value("customer", "sum(order/@o_totalprice) - 1000*count(order)", "net").select(F.col("key").alias("c_custkey"), F.col("net").cast("double").alias("net"))


@workload(
    "w14_sum_ambiguous",
    "WITH t AS (SELECT o_custkey, sum(CAST(l_quantity AS DECIMAL(18, 2))) AS s FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1) "
    "SELECT o_orderkey, CAST(coalesce(s, 0) AS DOUBLE) AS direct, CAST(coalesce(s, 0) AS DOUBLE) AS wandering FROM orders LEFT JOIN t USING (o_custkey)",
)
def _ambiguous(spark, sf_dir):
    """One path with one way to each end, and one with two: the same sums."""
    f = ledger(spark, sf_dir, line=["l_quantity"])
    one = f.value("order", "sum(parent/order/line/@l_quantity)", "direct").select(F.col("key").alias("o_orderkey"), F.col("direct").cast("double").alias("direct"))
    two = f.value("order", "sum(parent*/child*/line/@l_quantity)", "wandering").select(F.col("key").alias("o_orderkey"), F.col("wandering").cast("double").alias("wandering"))
    return one.join(two, "o_orderkey")


_orders(
    "order[line/@l_linenumber = count(line)]",
    "SELECT o_orderkey FROM orders JOIN (SELECT l_orderkey, count(*) AS c, list(l_linenumber) AS n FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey WHERE list_contains(n, c)",
    "w15_eq_count_attr", line=["l_linenumber"],
)
_lines("line[position()=last() and position()>=6]", f"SELECT l_orderkey, CAST(max(rn) AS INTEGER) AS rn FROM {RN} GROUP BY l_orderkey HAVING max(rn) >= 6", "w16_position_last")


def _parts(query: str, sql: str, name: str, *attrs: str):
    workload(name, sql)(lambda s, d: keyed(catalog(s, d, *attrs).select(query), p_partkey="key"))


_parts("part[@p_brand = next/@p_brand]", "SELECT p_partkey FROM (SELECT p_partkey, p_brand, lead(p_brand) OVER (ORDER BY p_partkey) AS n FROM part) WHERE p_brand = n", "w17_adjacent_brand", "p_brand")
_parts(
    "part[not(@p_size <= prev/prev*/@p_size)]",
    "SELECT p_partkey FROM (SELECT p_partkey, p_size, max(p_size) OVER (ORDER BY p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS m FROM part) WHERE m IS NULL OR p_size > m",
    "w18_record_size", "p_size",
)
_parts("part[not(@p_name = next/next*/@p_name)]", "SELECT max(p_partkey) AS p_partkey FROM part GROUP BY p_name", "w19_last_of_name", "p_name")
_orders(
    "order[@o_orderdate = next/next*[order]/@o_orderdate]",
    "SELECT DISTINCT a.o_orderkey FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderdate = b.o_orderdate AND b.o_orderkey > a.o_orderkey",
    "w20_same_day_orders", ["o_orderdate"], None,
)


def _events(query: str, sql: str, name: str, *attrs: str):
    workload(name, sql)(lambda s, d: keyed(trail(s, d, *attrs).select(query), event_id="key"))


_LATER = "(b.ts, b.event_id) > (a.ts, a.event_id)"
_events(
    "event[@type='error' & prop/@k = next/next*[event & @type='purchase']/prop/@k]",
    f"SELECT event_id FROM events a WHERE event_type = 'error' AND EXISTS (SELECT 1 FROM events b WHERE b.user_id = a.user_id AND b.props = a.props AND b.event_type = 'purchase' AND {_LATER})",
    "w21_error_then_purchase", "type",
)
_events("event[prop/@k = next/next*[event]/prop/@k]", f"SELECT event_id FROM events a WHERE EXISTS (SELECT 1 FROM events b WHERE b.user_id = a.user_id AND b.props = a.props AND {_LATER})", "w22_repeat_prop")
_events(
    "event[not(@value <= prev/prev*/@value)]",
    "SELECT event_id FROM (SELECT event_id, CAST(value AS DECIMAL(38, 6)) AS v, max(CAST(value AS DECIMAL(38, 6))) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS m FROM events) WHERE m IS NULL OR v > m",
    "w23_value_record", "value",
)


@workload("w24_role_two_later", "SELECT a.conv_id, a.turn FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 2 AND a.role = b.role")
def _roles(spark, sf_dir):
    return keyed(chat(spark, sf_dir).select("turn[@role = next/next/@role]"), conv_id="doc_id", turn="key")


_FP = "CASE WHEN length({0}) <= 64 THEN '=' || {0} ELSE '#' || length({0}) || '#' || sha256({0}) END"


@workload("w25_turn_text_value", f"SELECT conv_id, turn, {_FP.format('t')} AS value_class FROM (SELECT conv_id, turn, replace(text, chr(10), '') AS t FROM conversations)")
def _turn_values(spark, sf_dir):
    return keyed(chat(spark, sf_dir).select("turn"), conv_id="doc_id", turn="key", value_class="fp")


def _pages(query: str, sql: str, name: str):
    workload(name, sql)(lambda s, d: keyed(Forest(web_tree(table(s, d, "pages"), unescape=False)).staged().select(query), page_id="key"))


_pages(
    "doc[exists(child*[html & child*/title = child*/h1])]",
    "SELECT page_id FROM pages WHERE regexp_extract(html, '<title>(.*?)</title>', 1) = regexp_extract(html, '<h1>(.*?)</h1>', 1)", "w26_title_equals_h1",
)
_pages(
    "doc[exists(child*[li & a = next/next*[li]/a])]",
    "SELECT DISTINCT page_id FROM (SELECT page_id, unnest(regexp_extract_all(html, '<li><a href=\"[^\"]*\">([^<]*)</a>', 1)) AS t FROM pages) GROUP BY page_id, t HAVING count(*) > 1", "w27_dup_link_text",
)
_pages(
    "doc[exists(child*[p & not(exists(b)) & self = next/next*[p & not(exists(b))]])]",
    "SELECT DISTINCT page_id FROM (SELECT page_id, unnest(regexp_extract_all(html, '<p>([^<]+)</p>', 1)) AS t FROM pages) GROUP BY page_id, t HAVING count(*) > 1", "w28_dup_paragraph",
)


@workload(
    "w29_ad_reused",
    "WITH a AS (SELECT page_id, unnest(regexp_extract_all(html, '<div[^>]*>([^<]*)</div>', 1)) AS t FROM pages) SELECT DISTINCT x.page_id FROM a x JOIN a y ON x.t = y.t AND y.page_id > x.page_id",
)
def _ads(spark, sf_dir):
    return keyed(Forest(web_forest(table(spark, sf_dir, "pages"), unescape=False)).staged().select("doc[child*/div = next/next*[doc]/child*/div]"), page_id="key")


def _docs(query: str, sql: str, name: str, labels: bool = False):
    workload(name, sql)(lambda s, d: keyed(prose(s, d, labels).select(query), doc_id="key"))


_PLAIN = "(SELECT doc_id, source, replace(text, chr(10), '') AS t FROM documents)"
_docs("doc[self = next/next*[doc]]", f"SELECT a.doc_id FROM {_PLAIN} a WHERE EXISTS (SELECT 1 FROM {_PLAIN} b WHERE b.t = a.t AND b.doc_id > a.doc_id)", "w30_later_exact_copy")


@workload("w31_copy_other_source", f"SELECT a.doc_id FROM {_PLAIN} a WHERE EXISTS (SELECT 1 FROM {_PLAIN} b WHERE b.t = a.t AND b.source <> a.source)")
def _copies(spark, sf_dir):
    """One alternative for each source there is: a query has no variables, so it is as long as the list of sources."""
    sources = sorted(r["source"] for r in table(spark, sf_dir, "documents").select("source").where("source IS NOT NULL").distinct().collect())
    own = [And(Cmp(attr("source"), "=", Const(s)), Cmp(SELF, "=", seq(PARENT, step("doc"), Test(Cmp(attr("source"), "!=", Const(s)))))) for s in sources]
    if not own:
        return table(spark, sf_dir, "documents").select("doc_id").limit(0)
    return keyed(prose(spark, sf_dir).staged().select(And(Name("doc"), reduce(Or, own))), doc_id="key")


_docs(
    "doc[line[text() = next/next*[line]/text()]]",
    "SELECT DISTINCT doc_id FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE l <> '' GROUP BY doc_id, l HAVING count(*) > 1", "w32_repeated_line",
)


@workload("w33_bench_line_leak", "SELECT DISTINCT doc_id FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) JOIN benchmark ON l = benchmark.text")
def _leaks(spark, sf_dir):
    return keyed(prose_and_bench(spark, sf_dir).select("doc[line = parent/item]"), doc_id="key")


_docs("doc[@quality='1' & not(@toxic='1')]", "SELECT doc_id FROM labels JOIN documents USING (doc_id) WHERE quality = 1 AND toxic = 0", "w34_quality_filter", labels=True)

_orders(
    "order[line/@l_linenumber != count(line)]",
    "SELECT DISTINCT l_orderkey AS o_orderkey FROM (SELECT l_orderkey, l_linenumber, count(*) OVER (PARTITION BY l_orderkey) AS c FROM lineitem) WHERE l_linenumber <> c",
    "w35_ne_count_attr", line=["l_linenumber"],
)
_lines(
    "line[next/@l_linenumber = count(prev*[line]) + 1]",
    f"SELECT a.l_orderkey, CAST(a.rn AS INTEGER) AS rn FROM {RN} a JOIN {RN} b ON a.l_orderkey = b.l_orderkey AND b.rn = a.rn + 1 WHERE b.l_linenumber = a.rn + 1",
    "w36_next_eq_count", ["l_linenumber"],
)
_orders(
    "order[parent/@c_nationkey = count(line)]",
    "SELECT o_orderkey FROM orders JOIN customer ON c_custkey = o_custkey LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey, c_nationkey HAVING c_nationkey = count(l_orderkey)",
    "w37_parent_eq_count", customer=["c_nationkey"],
)


@workload(
    "w38_text_order",
    "WITH t AS (SELECT conv_id, turn, replace(text, chr(10), '') AS v, lead(replace(text, chr(10), '')) OVER (PARTITION BY conv_id ORDER BY turn) AS n FROM conversations) SELECT conv_id, turn FROM t WHERE v < n",
)
def _text_order(spark, sf_dir):
    """Turns whose text sorts before the next turn's: an order of values that a fingerprint does not tell."""
    return keyed(chat(spark, sf_dir).staged().select(And(Name("turn"), Cmp(SELF, "<", NEXT, True))), conv_id="doc_id", turn="key")


_lines(
    "line[@l_returnflag/parent/next/@l_returnflag = 'R']",
    f"SELECT a.l_orderkey, CAST(a.rn AS INTEGER) AS rn FROM {RN} a JOIN {RN} b ON a.l_orderkey = b.l_orderkey AND b.rn = a.rn + 1 WHERE b.l_returnflag = 'R'",
    "w39_attribute_midway", ["l_returnflag"],
)


@workload(
    "w40_session_error_then_more",
    "WITH o AS (SELECT *, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), "
    "g AS (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM o) "
    "SELECT user_id, CAST(session AS INTEGER) AS session FROM g GROUP BY ALL HAVING count(DISTINCT event_type) > 1",
)
def _sessions(spark, sf_dir):
    """Sessions with events of different types: trees of what a stream's sessions hold."""
    return keyed(session_trail(spark, sf_dir, "type").select("session[event/@type != event/@type]"), user_id="key", session="rank")
