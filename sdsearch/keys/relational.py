"""One registered query for each relational operator, with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import relational as R
from ..sources import graphdb
from ..sources.tables import table
from . import sql

T = table


def _nation_region(s: SparkSession, d: str) -> DataFrame:
    return T(s, d, "nation").join(F.broadcast(T(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))


def _events(s: SparkSession, d: str) -> DataFrame:
    return T(s, d, "events")


def _basket_edges(s: SparkSession, d: str) -> DataFrame:
    return graphdb.basket(s, d).edges


QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def key(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[f"rel_{name}"] = f
        if oracle:
            ORACLES[f"rel_{name}"] = oracle
        return f

    return add


B = f"WITH {sql.BASKET} "


@key("project", "SELECT l_orderkey, CAST(l_quantity AS BIGINT) AS quantity, CASE WHEN l_quantity <= 40 THEN 'a' WHEN l_quantity <= 47 THEN 'b' ELSE 'c' END AS bucket FROM lineitem")
def _(s, d):
    return R.project(T(s, d, "lineitem"), ["l_orderkey", "CAST(l_quantity AS BIGINT) AS quantity", "CASE WHEN l_quantity <= 40 THEN 'a' WHEN l_quantity <= 47 THEN 'b' ELSE 'c' END AS bucket"])


@key("filter", "SELECT p_partkey, p_brand FROM part WHERE p_brand LIKE 'Brand#1%' AND p_size BETWEEN 5 AND 30 AND regexp_matches(p_name, '[a-z]') AND p_type IN (SELECT DISTINCT p_type FROM part) AND p_brand IS NOT DISTINCT FROM p_brand")
def _(s, d):
    p = T(s, d, "part")
    return R.where(p, F.col("p_brand").like("Brand#1%") & F.col("p_size").between(5, 30) & F.col("p_name").rlike("[a-z]") & F.col("p_brand").eqNullSafe(F.col("p_brand"))).select("p_partkey", "p_brand")


@key("join_broadcast", "SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def _(s, d):
    return R.join_broadcast(T(s, d, "supplier"), _nation_region(s, d), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name", "r_name")


@key("join_merge", "SELECT o_custkey, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey")
def _(s, d):
    j = R.join_merge(T(s, d, "lineitem").select("l_orderkey", "l_quantity"), T(s, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy("o_custkey").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


@key("join_shuffle_hash", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")
def _(s, d):
    return R.join_shuffle_hash(T(s, d, "lineitem").select("l_partkey"), T(s, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


@key("join_theta", "SELECT a.s_suppkey AS supplier, n_nationkey AS nation FROM supplier a JOIN nation ON s_nationkey + n_nationkey < 12")
def _(s, d):
    return R.join_theta(T(s, d, "supplier"), T(s, d, "nation"), F.col("s_nationkey") + F.col("n_nationkey") < 12).select(F.col("s_suppkey").alias("supplier"), F.col("n_nationkey").alias("nation"))


_BANDS = [(0, 1.0, 10.0), (1, 8.0, 25.0), (2, 40.0, 60.0)]


@key("join_range", "SELECT band, count(*) AS n FROM lineitem JOIN (VALUES (0, 1.0, 10.0), (1, 8.0, 25.0), (2, 40.0, 60.0)) AS b(band, lo, hi) ON l_quantity BETWEEN lo AND hi GROUP BY band")
def _(s, d):
    bands = s.createDataFrame(_BANDS, "band int, lo double, hi double")
    return R.join_range(T(s, d, "lineitem").select("l_quantity"), bands, "l_quantity", "lo", "hi", width=5.0).groupBy("band").agg(F.count("*").alias("n"))


@key("join_interval", "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND epoch_us(b.ts) - epoch_us(a.ts) BETWEEN 0 AND 3600000000")
def _(s, d):
    a = _events(s, d).select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("ta"))
    b = _events(s, d).select("user_id", F.col("event_id").alias("second_id"), F.col("ts").alias("tb"))
    return R.join_interval(a, b, "user_id", "ta", "tb", 3600).where("first_id <> second_id").select("first_id", "second_id")


@key("join_asof", """SELECT p.event_id, (SELECT arg_max(v.event_id, (v.ts, v.event_id)) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts < p.ts) AS view_id
     FROM events p WHERE p.event_type = 'purchase'""")
def _(s, d):
    e = _events(s, d)
    views = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("view_id"))
    return R.join_asof(e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), views, "user_id", "ts", "ts", "view_id").select("event_id", "view_id")


@key("keep_ids", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority LIKE '1%')")
def _(s, d):
    ids = T(s, d, "orders").where("o_orderpriority LIKE '1%'").select(F.col("o_custkey").alias("c_custkey"))
    return R.keep_ids(T(s, d, "customer").select("c_custkey"), ids, "c_custkey")


@key("drop_ids", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def _(s, d):
    return R.drop_ids(T(s, d, "orders").select("o_orderkey"), T(s, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey")


@key("join_outer", "SELECT c_custkey, coalesce(n, 0) AS n FROM customer FULL JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) ON c_custkey = o_custkey")
def _(s, d):
    orders = T(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    return R.join_outer(T(s, d, "customer"), orders, F.col("c_custkey") == F.col("o_custkey"), "full").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


@key("adjacent_edges", B + ", s AS (SELECT gid, src AS u, dst AS v FROM e UNION ALL SELECT gid, dst, src FROM e) SELECT a.gid, count(*) AS n FROM s a JOIN s b ON a.gid = b.gid AND a.u = b.u AND a.v < b.v GROUP BY a.gid")
def _(s, d):
    return R.adjacent_edges(_basket_edges(s, d)).groupBy("gid").agg(F.count("*").alias("n"))


@key("explode_edges", B + "SELECT gid, src, dst, elabel FROM e")
def _(s, d):
    return R.explode_edges(graphdb.pack(graphdb.basket(s, d))).select("gid", "src", "dst", "elabel")


@key("agg_min", B + "SELECT gid, elabel, min(eweight) AS least FROM e GROUP BY gid, elabel")
def _(s, d):
    return R.agg_min(_basket_edges(s, d), ["gid", "elabel"], "eweight")


@key("pack_sorted", B + "SELECT gid, string_agg(concat_ws('-', src, dst, elabel), ',' ORDER BY src, dst) AS listed FROM e GROUP BY gid")
def _(s, d):
    return R.pack_sorted(_basket_edges(s, d))


@key("support", B + "SELECT src, elabel, count(DISTINCT gid) AS support FROM e GROUP BY src, elabel")
def _(s, d):
    return R.support(_basket_edges(s, d), ["src", "elabel"], "gid")


@key("support_approx")
def _(s, d):
    return R.support_approx(_basket_edges(s, d), ["elabel"], "gid")


@key("agg_if", B + "SELECT gid, CAST(sum(eweight) FILTER (WHERE elabel = 'b') AS BIGINT) AS sum_if, count(*) FILTER (WHERE elabel = 'b') AS count_if FROM e GROUP BY gid")
def _(s, d):
    return R.agg_if(_basket_edges(s, d), ["gid"], "elabel = 'b'", "eweight").withColumn("sum_if", F.col("sum_if").cast("long"))


@key("best_image", B + "SELECT gid, arg_min(src * 1000 + dst, (eweight, src, dst)) AS least_at, arg_max(src * 1000 + dst, (eweight, src, dst)) AS greatest_at FROM e GROUP BY gid")
def _(s, d):
    e = _basket_edges(s, d).select("gid", (F.col("src") * 1000 + F.col("dst")).alias("at"), F.struct("eweight", "src", "dst").alias("o"))
    return R.best_image(e, ["gid"], "at", "o")


@key("dist_profile", B + "SELECT elabel, median(eweight) AS median, round(stddev_samp(eweight), 6) AS deviation, round(avg(eweight), 6) AS mean FROM e GROUP BY elabel")
def _(s, d):
    return R.dist_profile(_basket_edges(s, d), ["elabel"], "eweight")


_SUPPLIED = "FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _supplied(s, d):
    return T(s, d, "supplier").join(_nation_region(s, d), F.col("s_nationkey") == F.col("n_nationkey"))


@key("report_rollup", f"SELECT r_name, n_name, count(*) AS n {_SUPPLIED} GROUP BY ROLLUP (r_name, n_name)")
def _(s, d):
    return R.report_rollup(_supplied(s, d), ["r_name", "n_name"])


@key("report_cube", "SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY CUBE (c_mktsegment, c_nationkey)")
def _(s, d):
    return R.report_cube(T(s, d, "customer"), ["c_mktsegment", "c_nationkey"])


@key("report_sets", "SELECT l_linestatus, l_returnflag, count(*) AS n, CAST(grouping_id(l_linestatus, l_returnflag) AS BIGINT) AS level FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def _(s, d):
    return R.report_sets(T(s, d, "lineitem"), [["l_returnflag"], ["l_linestatus"], []])


@key("pivot", B + "SELECT gid, count(*) FILTER (WHERE elabel = 'a') AS a, count(*) FILTER (WHERE elabel = 'b') AS b, count(*) FILTER (WHERE elabel = 'c') AS c FROM e GROUP BY gid")
def _(s, d):
    return R.pivot(_basket_edges(s, d), ["gid"], "elabel", ["a", "b", "c"], F.count(F.lit(1))).fillna(0, ["a", "b", "c"])


@key("unpivot", "SELECT c_custkey, 'c_nationkey' AS name, CAST(c_nationkey AS BIGINT) AS value FROM customer UNION ALL SELECT c_custkey, 'twice', 2 * c_custkey FROM customer")
def _(s, d):
    c = T(s, d, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("c_nationkey"), (2 * F.col("c_custkey")).alias("twice"))
    return R.unpivot(c, ["c_custkey"], ["c_nationkey", "twice"], "name", "value")


@key("bucket_groups", B + ", g AS (SELECT gid, count(*) AS n FROM e GROUP BY gid) SELECT CASE WHEN n <= 20 THEN 0 WHEN n <= 40 THEN 1 WHEN n <= 60 THEN 2 ELSE 3 END AS bucket, count(*) AS graphs FROM g GROUP BY 1")
def _(s, d):
    n = _basket_edges(s, d).groupBy("gid").agg(F.count("*").alias("n"))
    return R.bucket_groups(n, "n", [20, 40, 60]).groupBy("bucket").agg(F.count("*").alias("graphs"))


@key("rank", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY c_mktsegment ORDER BY c_nationkey) AS rk, dense_rank() OVER (PARTITION BY c_mktsegment ORDER BY c_nationkey) AS dr FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_nationkey, c_custkey)")
def _(s, d):
    c = R.ranked(T(s, d, "customer"), ["c_mktsegment"], ["c_nationkey"]).select("c_custkey", "rk", "dr")
    return c.join(R.ranked(T(s, d, "customer"), ["c_mktsegment"], ["c_nationkey", "c_custkey"]).select("c_custkey", "rn"), "c_custkey").select("c_custkey", F.col("rn").cast("long"), F.col("rk").cast("long"), F.col("dr").cast("long"))


@key("pack_pages", "SELECT p_partkey, ntile(8) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS page FROM part")
def _(s, d):
    return R.pack_pages(T(s, d, "part"), ["p_brand"], ["p_size", "p_partkey"], 8).select("p_partkey", F.col("page").cast("long"))


@key("transitions", "SELECT event_id, lag(event_type) OVER w AS previous, lead(event_type) OVER w AS next FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(s, d):
    return R.transitions(_events(s, d), "user_id", ["ts", "event_id"], "event_type").select("event_id", "previous", "next")


@key("running", B + "SELECT gid, src, dst, CAST(sum(CASE WHEN elabel = 'a' THEN 0 ELSE 1 END) OVER (PARTITION BY gid ORDER BY src, dst ROWS UNBOUNDED PRECEDING) AS BIGINT) AS so_far FROM e")
def _(s, d):
    return R.running(_basket_edges(s, d), "gid", ["src", "dst"], F.when(F.col("elabel") == "a", 0).otherwise(1)).select("gid", "src", "dst", "so_far")


@key("rolling", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS recent FROM events")
def _(s, d):
    return R.rolling(_events(s, d), "user_id", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000), 3600).select("event_id", "recent")


@key("first_last", "SELECT user_id, arg_min(event_type, (ts, event_id)) AS first_value, arg_max(event_type, (ts, event_id)) AS last_value FROM events GROUP BY user_id")
def _(s, d):
    return R.first_last(_events(s, d), "user_id", ["ts", "event_id"], "event_type")


@key("top", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 20")
def _(s, d):
    return R.top(T(s, d, "customer").select("c_custkey", "c_acctbal"), [F.desc("c_acctbal"), "c_custkey"], 20)


@key("knn_edges", "SELECT p_partkey, p_brand FROM part QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) <= 2")
def _(s, d):
    return R.knn_edges(T(s, d, "part"), ["p_brand"], ["p_retailprice", "p_partkey"], 2).select("p_partkey", "p_brand")


@key("page", "SELECT o_orderkey FROM orders ORDER BY o_orderdate, o_orderkey LIMIT 25 OFFSET 50")
def _(s, d):
    return R.page(T(s, d, "orders"), ["o_orderdate", "o_orderkey"], 50, 25).select("o_orderkey")


@key("union", "SELECT l_partkey AS k FROM lineitem UNION SELECT p_partkey FROM part")
def _(s, d):
    return R.union_dbs(T(s, d, "lineitem").select(F.col("l_partkey").alias("k")), T(s, d, "part").select(F.col("p_partkey").alias("k")), True)


@key("union_all", "SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY k")
def _(s, d):
    return R.union_dbs(T(s, d, "customer").select(F.col("c_nationkey").alias("k")), T(s, d, "supplier").select(F.col("s_nationkey").alias("k"))).groupBy("k").agg(F.count("*").alias("n"))


@key("intersect", B + "SELECT gid FROM e WHERE elabel = 'b' INTERSECT SELECT gid FROM e WHERE elabel = 'c'")
def _(s, d):
    e = _basket_edges(s, d)
    return R.intersect_ids(e.where("elabel = 'b'").select("gid"), e.where("elabel = 'c'").select("gid"))


@key("intersect_all", B + "SELECT gid FROM e WHERE elabel = 'b' INTERSECT ALL SELECT gid FROM e WHERE elabel = 'c'")
def _(s, d):
    e = _basket_edges(s, d)
    return R.intersect_ids(e.where("elabel = 'b'").select("gid"), e.where("elabel = 'c'").select("gid"), True)


@key("except", B + "SELECT gid FROM e WHERE elabel = 'a' EXCEPT SELECT gid FROM e WHERE elabel = 'c'")
def _(s, d):
    e = _basket_edges(s, d)
    return R.except_ids(e.where("elabel = 'a'").select("gid"), e.where("elabel = 'c'").select("gid"))


@key("except_all", B + "SELECT gid FROM e WHERE elabel = 'b' EXCEPT ALL SELECT gid FROM e WHERE elabel = 'c'")
def _(s, d):
    e = _basket_edges(s, d)
    return R.except_ids(e.where("elabel = 'b'").select("gid"), e.where("elabel = 'c'").select("gid"), True)


@key("dedupe", "SELECT l_orderkey, l_linenumber, min(l_partkey) AS l_partkey FROM lineitem GROUP BY l_orderkey, l_linenumber")
def _(s, d):
    return R.dedupe_edges(T(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey"), ["l_orderkey", "l_linenumber"])


@key("strings", r"""SELECT p_partkey, lower(p_name) AS low, substring(p_brand, 7) AS num, length(p_name) AS len, regexp_extract(p_name, '([a-z]+)', 1) AS word, concat_ws('|', p_brand, p_type) AS joined,
     lpad(CAST(p_size AS VARCHAR), 4, '0') AS padded, replace(p_brand, '#', '-') AS swapped, levenshtein(p_brand, 'Brand#1') AS edits, trim('  ' || p_type) AS trimmed, len(string_split(p_name, ' ')) AS parts FROM part""")
def _(s, d):
    return R.project(T(s, d, "part"), ["p_partkey", "lower(p_name) AS low", "substring(p_brand, 7) AS num", "CAST(length(p_name) AS BIGINT) AS len", "regexp_extract(p_name, '([a-z]+)', 1) AS word", "concat_ws('|', p_brand, p_type) AS joined", "lpad(CAST(p_size AS STRING), 4, '0') AS padded", "replace(p_brand, '#', '-') AS swapped", "CAST(levenshtein(p_brand, 'Brand#1') AS BIGINT) AS edits", "trim(concat('  ', p_type)) AS trimmed", "CAST(size(split(p_name, ' ')) AS BIGINT) AS parts"])


@key("dates", """SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(month(o_orderdate) AS BIGINT) AS m, CAST(dayofweek(o_orderdate) + 1 AS BIGINT) AS dow, CAST(hour(o_orderdate) AS BIGINT) AS h,
     CAST(date_diff('day', CAST('1992-01-01' AS DATE), CAST(o_orderdate AS DATE)) AS BIGINT) AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS start FROM orders""")
def _(s, d):
    return R.project(T(s, d, "orders"), ["o_orderkey", "CAST(year(o_orderdate) AS BIGINT) AS y", "CAST(month(o_orderdate) AS BIGINT) AS m", "CAST(dayofweek(o_orderdate) AS BIGINT) AS dow", "CAST(hour(o_orderdate) AS BIGINT) AS h", "CAST(datediff(CAST(o_orderdate AS DATE), DATE '1992-01-01') AS BIGINT) AS days", "date_format(date_trunc('MONTH', o_orderdate), 'yyyy-MM-dd') AS start"])


@key("math", "SELECT l_orderkey, l_partkey, abs(l_quantity - 25) AS gap, floor(l_quantity / 10) AS tens, greatest(l_quantity, 10) AS hi, least(l_quantity, 40) AS lo, round(sqrt(l_quantity), 6) AS root, round(ln(l_quantity), 6) AS log, power(l_quantity, 2) AS sq FROM lineitem WHERE l_quantity > 0")
def _(s, d):
    return R.project(R.where(T(s, d, "lineitem"), "l_quantity > 0"), ["l_orderkey", "l_partkey", "abs(l_quantity - 25) AS gap", "CAST(floor(l_quantity / 10) AS DOUBLE) AS tens", "greatest(l_quantity, 10) AS hi", "least(l_quantity, 40) AS lo", "round(sqrt(l_quantity), 6) AS root", "round(ln(l_quantity), 6) AS log", "power(l_quantity, 2) AS sq"])


@key("arrays", B + """, g AS (SELECT gid, list(elabel ORDER BY src, dst) AS l FROM e GROUP BY gid)
     SELECT gid, len(list_filter(l, lambda x: x <> 'a')) AS other, list_min(l) AS least, len(list_distinct(l)) AS kinds, list_contains(l, 'c') AS has_c, array_to_string(l[1:3], '') AS begins, CAST(list_sum(list_transform(l[1:4], lambda x: CASE WHEN x = 'a' THEN 0 ELSE 1 END)) AS BIGINT) AS cost FROM g""")
def _(s, d):
    g = _basket_edges(s, d).groupBy("gid").agg(F.expr("transform(sort_array(collect_list(struct(src, dst, elabel))), x -> x.elabel)").alias("l"))
    return R.project(g, ["gid", "CAST(size(filter(l, x -> x <> 'a')) AS BIGINT) AS other", "array_min(l) AS least", "CAST(size(array_distinct(l)) AS BIGINT) AS kinds", "exists(l, x -> x = 'c') AS has_c", "array_join(slice(l, 1, 3), '') AS begins", "CAST(aggregate(zip_with(slice(l, 1, 4), array_repeat('a', least(4, size(l))), (x, y) -> IF(x = y, 0, 1)), 0, (s, x) -> s + x) AS BIGINT) AS cost"])


@key("maps", B + ", g AS (SELECT gid, elabel, count(*) AS n FROM e GROUP BY gid, elabel) SELECT gid, coalesce(max(n) FILTER (WHERE elabel = 'b'), 0) AS b, count(*) AS kinds, CAST(2 * max(n) FILTER (WHERE elabel = 'a') AS BIGINT) AS twice_a FROM g GROUP BY gid")
def _(s, d):
    g = _basket_edges(s, d).groupBy("gid", "elabel").agg(F.count("*").alias("n")).groupBy("gid").agg(F.map_from_entries(F.collect_list(F.struct("elabel", "n"))).alias("m"))
    return R.project(g, ["gid", "coalesce(try_element_at(m, 'b'), 0) AS b", "CAST(size(map_keys(m)) AS BIGINT) AS kinds", "try_element_at(transform_values(m, (k, v) -> 2 * v), 'a') AS twice_a"])


@key("json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(s, d):
    return R.project(_events(s, d), ["event_id", "CAST(get_json_object(props, '$.k') AS BIGINT) AS k"])


@key("bitmaps", B + "SELECT count(*) AS n FROM (SELECT gid FROM e WHERE elabel = 'b' INTERSECT SELECT gid FROM e WHERE elabel = 'c')")
def _(s, d):
    return R.bitmap_intersection(R.bitmap_ids(_basket_edges(s, d).where("elabel IN ('b', 'c')"), ["elabel"], "gid"), 2)


@key("sample", "SELECT c_custkey FROM customer WHERE c_custkey % 10 = 3")
def _(s, d):
    return R.sample_ids(T(s, d, "customer"), "c_custkey", 10, 3).select("c_custkey")


@key("sample_hash")
def _(s, d):
    return R.sample_hash(T(s, d, "customer"), "c_custkey", 0.1).select("c_custkey")


@key("subquery", B + "SELECT DISTINCT gid FROM e o WHERE EXISTS (SELECT 1 FROM e i WHERE i.gid = o.gid AND i.elabel = 'c' AND i.src = 3) AND o.gid IN (SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer))")
def _(s, d):
    view = f"sd_edges_{abs(hash(d))}"
    _basket_edges(s, d).createOrReplaceTempView(view)
    T(s, d, "customer").createOrReplaceTempView(f"{view}_c")
    return s.sql(f"SELECT DISTINCT gid FROM {view} o WHERE EXISTS (SELECT 1 FROM {view} i WHERE i.gid = o.gid AND i.elabel = 'c' AND i.src = 3) AND o.gid IN (SELECT c_custkey FROM {view}_c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM {view}_c))")


@key("reach", "WITH RECURSIVE " + sql.BASKET + ", near(gid, vid, hop) AS (SELECT gid, min(src), 0 FROM e GROUP BY gid UNION ALL SELECT n.gid, CASE WHEN e.src = n.vid THEN e.dst ELSE e.src END, n.hop + 1 FROM near n JOIN e ON e.gid = n.gid AND (e.src = n.vid OR e.dst = n.vid) WHERE n.hop < 3) SELECT DISTINCT gid, vid FROM near")
def _(s, d):
    from ..sources.store import stored

    view = f"sd_reach_{abs(hash(d))}"
    stored(_basket_edges(s, d), "reach").createOrReplaceTempView(view)
    return R.reach(s, view, 3)


@key("sql_entry", "SELECT elabel, count(*) AS n FROM (WITH " + sql.BASKET + " SELECT * FROM e) GROUP BY elabel")
def _(s, d):
    view = f"sd_sql_{abs(hash(d))}"
    _basket_edges(s, d).createOrReplaceTempView(view)
    return s.sql(f"WITH x AS (SELECT elabel FROM {view}) SELECT elabel, count(*) AS n FROM x GROUP BY elabel")


@key("layout", B + "SELECT gid, count(*) AS n FROM e GROUP BY gid")
def _(s, d):
    return R.layout(_basket_edges(s, d), "gid").groupBy("gid").agg(F.count("*").alias("n"))


@key("clean", "SELECT event_id, coalesce(nullif(event_type, 'view'), '?') AS label, coalesce(TRY_CAST(json_extract_string(props, '$.k') AS DOUBLE), 0.0) AS k FROM events")
def _(s, d):
    e = _events(s, d).select("event_id", F.expr("nullif(event_type, 'view')").alias("label"), F.get_json_object("props", "$.k").alias("k"))
    return R.clean(e, ["label"], ["k"])
