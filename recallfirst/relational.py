"""The relational operators around the methods, on the given star-schema tables, each with its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from recallfirst.sources.tables import load

REGISTRY: dict[str, tuple] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        REGISTRY[name] = (f, sql)
        return f

    return add


def cents(c):
    """Money as whole cents, so sums are exact in both engines."""
    return F.round(F.col(c) * 100).cast("long")


CENTS = "CAST(round({} * 100) AS BIGINT)"


@query("ops_scan_filter", f"SELECT l_orderkey, l_linenumber, {CENTS.format('l_extendedprice')} AS price FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01' AND l_quantity < 10")
def scan_filter(spark, d):
    rows = load(spark, d, "lineitem").filter((F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_quantity") < 10))
    return rows.select("l_orderkey", "l_linenumber", cents("l_extendedprice").alias("price"))


@query("ops_join_broadcast", "SELECT r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def join_broadcast(spark, d):
    c, n, r = (load(spark, d, t) for t in ("customer", "nation", "region"))
    small = n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"])  # 25 and 5 rows by definition of the tables
    return c.join(F.broadcast(small), c["c_nationkey"] == small["n_nationkey"]).groupBy("r_name").agg(F.count("*").alias("n"))


JOINED = "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority"


@query("ops_join_merge", JOINED)
def join_merge(spark, d):
    o, li = load(spark, d, "orders"), load(spark, d, "lineitem")
    return o.join(li.hint("merge"), o["o_orderkey"] == li["l_orderkey"]).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query("ops_join_hash", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_hash(spark, d):
    o, c = load(spark, d, "orders"), load(spark, d, "customer")
    return o.join(c.hint("shuffle_hash"), o["o_custkey"] == c["c_custkey"]).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("ops_join_left", "SELECT count(*) AS n, count(l_partkey) AS matched FROM part LEFT JOIN lineitem ON p_partkey = l_partkey AND l_quantity > 49")
def join_left(spark, d):
    p, li = load(spark, d, "part"), load(spark, d, "lineitem").filter("l_quantity > 49")
    return p.join(li, p["p_partkey"] == li["l_partkey"], "left").agg(F.count("*").alias("n"), F.count("l_partkey").alias("matched"))


@query("ops_join_full", "SELECT count(*) AS n, count(c_custkey) AS a, count(s_suppkey) AS b FROM customer FULL JOIN supplier ON c_custkey = s_suppkey * 17")
def join_full(spark, d):
    c, s = load(spark, d, "customer"), load(spark, d, "supplier")
    return c.join(s, c["c_custkey"] == s["s_suppkey"] * 17, "full").agg(F.count("*").alias("n"), F.count("c_custkey").alias("a"), F.count("s_suppkey").alias("b"))


for _kind, _word in (("semi", "EXISTS"), ("anti", "NOT EXISTS")):
    query(f"ops_{_kind}", f"SELECT c_custkey FROM customer WHERE {_word} (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")(
        lambda s, d, k=_kind: load(s, d, "customer").join(load(s, d, "orders").filter("o_orderstatus = 'F'").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", f"left_{k}").select("c_custkey")
    )


@query("ops_theta", "SELECT a.s_suppkey AS u, b.s_suppkey AS v FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND a.s_nationkey = b.s_nationkey")
def theta(spark, d):
    s = load(spark, d, "supplier")
    a, b = s.select(F.col("s_suppkey").alias("u"), "s_nationkey"), s.select(F.col("s_suppkey").alias("v"), "s_nationkey")
    return a.join(b, "s_nationkey").filter("u < v").select("u", "v")


BANDS = [(0, 3, "low"), (3, 7, "mid"), (7, 101, "high")]


@query("ops_range", "SELECT band, count(*) AS n FROM lineitem JOIN (VALUES (0, 3, 'low'), (3, 7, 'mid'), (7, 101, 'high')) t(lo, hi, band) ON CAST(round(l_discount * 100) AS BIGINT) >= lo AND CAST(round(l_discount * 100) AS BIGINT) < hi GROUP BY band")
def range_join(spark, d):
    bands = spark.createDataFrame(BANDS, "lo int, hi int, band string")
    rows = load(spark, d, "lineitem").withColumn("cent", cents("l_discount"))
    return rows.join(F.broadcast(bands), (F.col("cent") >= F.col("lo")) & (F.col("cent") < F.col("hi"))).groupBy("band").agg(F.count("*").alias("n"))


@query("ops_interval", "SELECT a.event_id AS u, b.event_id AS v FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL '1 hour'")
def interval(spark, d):
    """Equi-join on user and hour bucket, either this hour's or the next one's, with the exact bound as a residual."""
    e = load(spark, d, "events").withColumn("hour", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 3600))
    a = e.select("user_id", F.explode(F.array(F.col("hour"), F.col("hour") + 1)).alias("hour"), F.col("event_id").alias("u"), F.col("ts").alias("t"))
    b = e.select("user_id", "hour", F.col("event_id").alias("v"), "ts")
    return a.join(b, ["user_id", "hour"]).filter("ts > t and ts <= t + interval 1 hour").select("u", "v")


@query("ops_asof", "SELECT a.event_id, max(b.event_id) AS last_id FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.event_type = 'purchase' AND b.event_id < a.event_id WHERE a.event_type = 'error' GROUP BY a.event_id")
def asof(spark, d):
    """Latest purchase before each error: one window, no join."""
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return load(spark, d, "events").withColumn("last_id", last).filter("event_type = 'error'").select("event_id", "last_id")


@query("ops_lateral_topm", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def lateral_topm(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return load(spark, d, "orders").withColumn("r", F.row_number().over(w)).filter("r <= 3").select("o_custkey", "o_orderkey")


@query("ops_agg", f"SELECT l_returnflag, l_linestatus, CAST(sum({CENTS.format('l_quantity')}) AS BIGINT) AS qty, CAST(sum({CENTS.format('l_extendedprice')}) AS BIGINT) AS price, count(*) AS n, CAST(round(avg({CENTS.format('l_discount')}) * 1000) AS BIGINT) AS disc FROM lineitem GROUP BY ALL")
def agg(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum(cents("l_quantity")).alias("qty"), F.sum(cents("l_extendedprice")).alias("price"), F.count("*").alias("n"), F.round(F.avg(cents("l_discount")) * 1000).cast("long").alias("disc"))


@query("ops_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps FROM lineitem GROUP BY 1")
def distinct(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("supps"))


GROUPED = "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {}"
query("ops_rollup", GROUPED.format("ROLLUP (o_orderstatus, o_orderpriority)"))(lambda s, d: load(s, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
query("ops_cube", GROUPED.format("CUBE (o_orderstatus, o_orderpriority)"))(lambda s, d: load(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
query("ops_grouping_sets", GROUPED.format("GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"))(
    lambda s, d: load(s, d, "orders").groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))
)

TYPES = ("click", "error", "purchase", "signup", "view")
query("ops_pivot", "SELECT user_id, " + ", ".join(f"nullif(count(*) FILTER (WHERE event_type = '{t}'), 0) AS {t}" for t in TYPES) + " FROM events GROUP BY user_id")(
    lambda s, d: load(s, d, "events").groupBy("user_id").pivot("event_type", list(TYPES)).agg(F.count("event_id"))
)
query("ops_unpivot", "SELECT n_nationkey, 'n_regionkey' AS name, n_regionkey AS value FROM nation UNION ALL SELECT n_nationkey, 'twice', n_regionkey * 2 FROM nation")(
    lambda s, d: load(s, d, "nation").withColumn("twice", F.col("n_regionkey") * 2).unpivot("n_nationkey", ["n_regionkey", "twice"], "name", "value")
)


@query("ops_window_rank", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS q FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def window_rank(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return load(spark, d, "orders").select("o_orderkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.partitionBy("o_custkey").orderBy("o_orderkey")).alias("q"))


@query("ops_window_frame", f"SELECT o_orderkey, CAST(sum({CENTS.format('o_totalprice')}) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS s3, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 500 PRECEDING AND 500 FOLLOWING) AS near FROM orders")
def window_frame(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", F.sum(cents("o_totalprice")).over(w.rowsBetween(-2, 0)).alias("s3"), F.count("*").over(w.rangeBetween(-500, 500)).alias("near"))


@query("ops_window_lag", "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def window_lag(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"))


query("ops_topk", "SELECT p_partkey FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20")(lambda s, d: load(s, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(20).select("p_partkey"))
query("ops_sort_offset", "SELECT p_partkey FROM part ORDER BY p_size, p_partkey LIMIT 15 OFFSET 30")(lambda s, d: load(s, d, "part").orderBy("p_size", "p_partkey").offset(30).limit(15).select("p_partkey"))
_A, _B = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"


def _keys(s, d):
    return load(s, d, "customer").select(F.col("c_nationkey").alias("k")), load(s, d, "supplier").select(F.col("s_nationkey").alias("k"))


for _name, _op, _f in (("union", "UNION ALL", "union"), ("intersect", "INTERSECT ALL", "intersectAll"), ("except", "EXCEPT ALL", "exceptAll"), ("intersect_distinct", "INTERSECT", "intersect"), ("except_distinct", "EXCEPT", "subtract")):
    query(f"ops_{_name}", f"{_A} {_op} {_B}")(lambda s, d, f=_f: getattr(_keys(s, d)[0], f)(_keys(s, d)[1]))


@query("ops_strings", "SELECT p_partkey, upper(trim(p_name)) AS up, split_part(p_name, ' ', 1) AS first, length(p_type) AS len, substr(p_brand, 1, 5) AS head, md5(p_name) AS digest, levenshtein(p_name, p_type) AS dist, regexp_replace(p_brand, '[0-9]', 'x', 'g') AS masked FROM part")
def strings(spark, d):
    return load(spark, d, "part").select("p_partkey", F.upper(F.trim("p_name")).alias("up"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first"), F.length("p_type").alias("len"), F.substring("p_brand", 1, 5).alias("head"), F.md5("p_name").alias("digest"), F.levenshtein("p_name", "p_type").alias("dist"), F.regexp_replace("p_brand", "[0-9]", "x").alias("masked"))


@query("ops_dates", "SELECT o_orderkey, date_trunc('month', o_orderdate) AS month, CAST(year(o_orderdate) AS INT) AS y, o_orderdate + INTERVAL '10 days' AS later, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INT) AS days FROM orders")
def dates(spark, d):
    o = load(spark, d, "orders")
    return o.select("o_orderkey", F.date_trunc("month", F.col("o_orderdate").cast("timestamp")).cast("timestamp_ntz").alias("month"), F.year("o_orderdate").alias("y"), (F.col("o_orderdate") + F.expr("interval 10 days")).alias("later"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).alias("days"))


@query("ops_math", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(floor(log2(l_partkey + 1)) AS BIGINT) AS lg, CAST(ceil(l_quantity / 7) AS BIGINT) AS c, greatest(l_partkey, l_suppkey) AS g, l_partkey % 7 AS m, CASE WHEN l_suppkey % 5 = 0 THEN NULL ELSE l_partkey // (l_suppkey % 5) END AS q FROM lineitem")
def math(spark, d):
    five = F.col("l_suppkey") % 5
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.floor(F.log2(F.col("l_partkey") + 1)).alias("lg"), F.ceil(F.col("l_quantity") / 7).alias("c"), F.greatest("l_partkey", "l_suppkey").alias("g"), (F.col("l_partkey") % 7).alias("m"), F.when(five != 0, F.expr("l_partkey div nullif(l_suppkey % 5, 0)")).alias("q"))


@query("ops_arrays", "SELECT doc_id, len(w) AS n, len(list_distinct(w)) AS d, list_sort(list_distinct(w))[1] AS first FROM (SELECT doc_id, string_split(text, ' ') AS w FROM documents)")
def arrays(spark, d):
    w = F.col("w")
    return load(spark, d, "documents").select("doc_id", F.split("text", " ", -1).alias("w")).select("doc_id", F.size(w).alias("n"), F.size(F.array_distinct(w)).alias("d"), F.get(F.sort_array(F.array_distinct(w)), F.lit(0)).alias("first"))


@query("ops_maps", "SELECT doc_id, lang || ':' || source AS pair, doc_id % 3 AS bucket FROM documents")
def maps(spark, d):
    bag = F.create_map(F.lit("lang"), F.col("lang"), F.lit("source"), F.col("source")).alias("bag")
    return load(spark, d, "documents").select("doc_id", bag).select("doc_id", F.concat_ws(":", F.col("bag")["lang"], F.element_at("bag", "source")).alias("pair"), (F.col("doc_id") % 3).alias("bucket"))


@query("ops_json", "SELECT event_id, json_extract_string(props, '$.' || json_keys(props)[1]) AS first FROM events")
def json(spark, d):
    key = F.get(F.json_object_keys("props"), F.lit(0))
    parsed = F.from_json("props", "map<string,string>")
    return load(spark, d, "events").select("event_id", F.element_at(parsed, key).alias("first"))


@query("ops_approx")
def approx(spark, d):
    e = load(spark, d, "events").groupBy("event_type")
    return e.agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", [0.5, 0.9], 1000).alias("marks"), F.corr("value", "user_id").alias("corr"))


@query("ops_label_slice", "SELECT quality, toxic, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM labels JOIN documents USING (doc_id) GROUP BY ALL")
def label_slice(spark, d):
    return load(spark, d, "documents").select("doc_id", "source", "n_chars").join(load(spark, d, "labels"), "doc_id").groupBy("quality", "toxic", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query("ops_sample", "SELECT o_orderkey FROM orders WHERE (o_orderkey % 2147483647 * 48271) % 2147483647 * 10 < 2147483647")
def sample(spark, d):
    """A tenth of the rows by a portable hash, the same in every engine."""
    return load(spark, d, "orders").filter((F.col("o_orderkey") % 2_147_483_647 * 48_271) % 2_147_483_647 * 10 < 2_147_483_647).select("o_orderkey")


@query("ops_explode", "SELECT p_partkey, unnest(range(1, p_size % 4 + 1)) AS i FROM part")
def explode(spark, d):
    return load(spark, d, "part").filter("p_size % 4 > 0").select("p_partkey", F.explode(F.sequence(F.lit(1).cast("long"), (F.col("p_size") % 4).cast("long"))).alias("i"))
