"""Scans and relational operators that users of checkpoints slice, join and report with, each on a small task."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chunkgrid.config import GridConfig
from chunkgrid.operators import chunks, filters, grid, recovery, tracker
from chunkgrid.plans import oracle as o
from chunkgrid.plans.grid_queries import D1, D3, V1, V3, TRIO, deltas, last_of, layout, month_deltas
from chunkgrid.sources import access_log as al
from chunkgrid.sources.tables import table

QUERIES: dict = {}
SQL: dict[str, str] = {}
#: Sides up to so many bytes are broadcast where a hint asks for it; dimension tables of the schema stay far below.
BROADCAST_ROWS = 1_000_000


def register(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def small(df: DataFrame) -> DataFrame:
    """df with a broadcast hint if it has few enough rows."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


@register("scan_events", "SELECT event_id, user_id, event_type, value FROM events WHERE value > 50")
def _(spark, sf):
    return table(spark, sf, "events").where("value > 50").select("event_id", "user_id", "event_type", "value")


@register("scan_pruned", "SELECT min(vec_id) AS lo, max(vec_id) AS hi, count(vec_id) AS n FROM embeddings WHERE label IN (1, 2, 3)")
def _(spark, sf):
    return table(spark, sf, "embeddings").where(F.col("label").isin(1, 2, 3)).agg(F.min("vec_id").alias("lo"), F.max("vec_id").alias("hi"), F.count("vec_id").alias("n"))


@register("sql_asof", V1 + " SELECT key, max_by(val, col) AS val FROM d WHERE col <= 20 GROUP BY 1")
def _(spark, sf):
    layout(spark, sf, "user").createOrReplaceTempView("grid_versions")
    return spark.sql("SELECT key, val FROM grid_versions WHERE col <= 20 AND (died IS NULL OR died > 20)")


@register("op_o01_projection", "SELECT event_id, user_id * 100 + CAST(json_extract_string(props, '$.k') AS BIGINT) AS user_x_k, CAST(floor(value) AS BIGINT) AS valbucket, event_id // 160 AS col FROM events")
def _(spark, sf):
    e = table(spark, sf, "events")
    return e.withColumns({"user_x_k": F.col("user_id") * 100 + F.get_json_object("props", "$.k").cast("bigint"), "valbucket": F.floor("value").cast("bigint"), "col": F.expr("event_id div 160")}).select("event_id", "user_x_k", "valbucket", "col")


@register("op_o02_filter", V3 + " SELECT table_id, key, col FROM v WHERE (died IS NULL OR died IN (3, 5)) AND col BETWEEN 2 AND 40 AND key IS DISTINCT FROM 7")
def _(spark, sf):
    keep = (F.col("died").isNull() | F.col("died").isin(3, 5)) & F.col("col").between(2, 40) & ~F.col("key").eqNullSafe(7)
    return layout(spark, sf, *TRIO).where(keep).select("table_id", "key", "col")


M1 = "WITH " + o.months("supp")


@register("op_o03_broadcast_join", M1 + " SELECT n_name, col, count(*) AS keys FROM d JOIN supplier ON s_suppkey = key JOIN nation ON n_nationkey = s_nationkey GROUP BY ALL")
def _(spark, sf):
    s, n = table(spark, sf, "supplier").select("s_suppkey", "s_nationkey"), table(spark, sf, "nation").select("n_nationkey", "n_name")
    d = month_deltas(spark, sf, "supp")
    return d.join(s, F.col("key") == F.col("s_suppkey")).join(small(n), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name", "col").agg(F.count("*").alias("keys"))


@register("op_o04_shuffle_join", "SELECT o_orderpriority, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def _(spark, sf):
    li, od = table(spark, sf, "lineitem").select("l_orderkey", "l_quantity"), table(spark, sf, "orders").select("o_orderkey", "o_orderpriority")
    return li.join(od.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("bigint")).alias("qty"))


@register("op_o05_semi_anti", D1 + " SELECT 'again' AS kind, key FROM d WHERE col = 5 AND key IN (SELECT key FROM d WHERE col = 4) UNION ALL SELECT 'never', c_custkey FROM customer WHERE c_custkey NOT IN (SELECT key FROM d)")
def _(spark, sf):
    d = deltas(spark, sf, "user")
    again = d.where("col = 5").join(d.where("col = 4").select("key"), "key", "left_semi").select(F.lit("again").alias("kind"), "key")
    never = table(spark, sf, "customer").select(F.col("c_custkey").alias("key")).join(d.select("key"), "key", "left_anti").select(F.lit("never").alias("kind"), "key")
    return again.unionByName(never)


@register("op_o06_full_outer", D1 + " SELECT key, a.val AS val4, b.val AS val5 FROM (SELECT * FROM d WHERE col = 4) a FULL JOIN (SELECT * FROM d WHERE col = 5) b USING (key)")
def _(spark, sf):
    d = deltas(spark, sf, "user")
    return d.where("col = 4").select("key", F.col("val").alias("val4")).join(d.where("col = 5").select("key", F.col("val").alias("val5")), "key", "full_outer")


@register("op_o07_theta_join", D3 + ", s AS (SELECT table_id, col, count(*) AS n FROM d GROUP BY ALL) SELECT a.table_id, a.col AS i, b.col AS j, a.n + b.n AS keys FROM s a JOIN s b ON a.table_id = b.table_id AND a.col < b.col AND a.n > b.n")
def _(spark, sf):
    s = tracker.interval_sizes(deltas(spark, sf, *TRIO))
    a, b = s.select("table_id", F.col("col").alias("i"), F.col("n").alias("ni")), s.select("table_id", F.col("col").alias("j"), F.col("n").alias("nj"))
    return a.join(b, "table_id").where("i < j AND ni > nj").select("table_id", "i", "j", (F.col("ni") + F.col("nj")).alias("keys"))


@register("op_o08_interval_overlap", "WITH " + o.deltas("drift") + ", m AS (SELECT col, min(key) AS lo, max(key) AS hi FROM d GROUP BY 1) SELECT a.col AS i, b.col AS j FROM m a JOIN m b ON a.col < b.col AND a.lo <= b.hi AND b.lo <= a.hi")
def _(spark, sf):
    return filters.range_gate(chunks.metadata(deltas(spark, sf, "drift"))).select("i", "j")


@register("op_o09_asof_join", D1 + """, e AS (SELECT event_id, user_id, event_id // 160 AS col FROM events)
SELECT e.event_id, d.val AS prior_val, d.col AS prior_col FROM e ASOF LEFT JOIN d ON e.user_id = d.key AND e.col > d.col""")
def _(spark, sf):
    e = table(spark, sf, "events").select("event_id", F.col("user_id").alias("key"), F.expr("event_id div 160").alias("col"), F.lit(0).alias("side"))
    d = deltas(spark, sf, "user").select(F.lit(None).cast("bigint").alias("event_id"), "key", "col", F.lit(1).alias("side"), "val")
    both = e.withColumn("val", F.lit(None).cast("bigint")).unionByName(d)
    w = Window.partitionBy("key").orderBy("col", "side").rowsBetween(Window.unboundedPreceding, -1)
    state = F.last(F.when(F.col("side") == 1, F.struct("val", "col")), ignorenulls=True).over(w)
    return both.withColumn("prior", state).where("side = 0").select("event_id", F.col("prior.val").alias("prior_val"), F.col("prior.col").alias("prior_col"))


@register("op_o10_validity_join", V1 + " SELECT c.c, count(*) AS n, CAST(sum(val) AS BIGINT) AS total FROM v JOIN (SELECT unnest([0, 10, 31, 62]) AS c) c ON col <= c.c AND (died IS NULL OR died > c.c) GROUP BY 1")
def _(spark, sf):
    c = spark.createDataFrame([(0,), (10,), (31,), (62,)], "c int")
    v = layout(spark, sf, "user")
    return v.join(F.broadcast(c), (F.col("col") <= F.col("c")) & (F.col("died").isNull() | (F.col("died") > F.col("c")))).groupBy("c").agg(F.count("*").alias("n"), F.sum("val").alias("total"))


@register("op_o11_self_join", D1 + " SELECT a.col, count(*) AS shared FROM d a JOIN d b ON a.key = b.key AND b.col = a.col + 1 GROUP BY 1")
def _(spark, sf):
    d = deltas(spark, sf, "user").select("key", "col")
    return d.alias("a").join(d.select("key", (F.col("col") - 1).alias("col")), ["key", "col"]).groupBy("col").agg(F.count("*").alias("shared"))


@register("op_o12_aggregate", D3 + " SELECT table_id, col, count(*) AS n, CAST(sum(val) AS BIGINT) AS total, min(val) AS lo, max(val) AS hi, round(avg(val), 6) AS mean FROM d GROUP BY ALL")
def _(spark, sf):
    return deltas(spark, sf, *TRIO).groupBy("table_id", "col").agg(F.count("*").alias("n"), F.sum("val").alias("total"), F.min("val").alias("lo"), F.max("val").alias("hi"), F.round(F.avg("val"), 6).alias("mean"))


@register("op_o13_distinct_aggregate", D3 + " SELECT table_id, count(DISTINCT key) AS keys, count(DISTINCT col) AS cols FROM d GROUP BY 1")
def _(spark, sf):
    return deltas(spark, sf, *TRIO).groupBy("table_id").agg(F.count_distinct("key").alias("keys"), F.count_distinct("col").alias("cols"))


@register("op_o14_ordered_aggregate", "SELECT user_id, max_by(event_type, event_id) AS last_type, min_by(event_type, event_id) AS first_type FROM events GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "events").groupBy("user_id").agg(F.max_by("event_type", "event_id").alias("last_type"), F.min_by("event_type", "event_id").alias("first_type"))


@register("op_o15_approximate", D3 + " SELECT table_id, true AS distinct_close, true AS union_close, true AS median_close FROM d GROUP BY 1")
def _(spark, sf):
    d = deltas(spark, sf, *TRIO)
    per = d.groupBy("table_id", "col").agg(F.hll_sketch_agg("key", 14).alias("s"))
    u = per.groupBy("table_id").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("u"))
    a = d.groupBy("table_id").agg(F.approx_count_distinct("key", 0.02).alias("a"), F.count_distinct("key").alias("n"), F.percentile_approx("val", 0.5, 10000).alias("p"), F.percentile("val", 0.5).alias("m"), (F.max("val") - F.min("val")).alias("spread"))
    near = lambda x: F.abs(F.col(x) - F.col("n")) <= 0.1 * F.col("n") + 2
    return a.join(u, "table_id").select("table_id", near("a").alias("distinct_close"), near("u").alias("union_close"), (F.abs(F.col("p") - F.col("m")) <= 0.02 * F.col("spread") + 2).alias("median_close"))


@register("op_o16_grouping_sets", V3 + " SELECT table_id, CASE WHEN died IS NULL THEN 'live' ELSE 'dead' END AS kind, count(*) AS n, CAST(grouping_id(table_id, CASE WHEN died IS NULL THEN 'live' ELSE 'dead' END) AS BIGINT) AS gid FROM v GROUP BY CUBE (table_id, CASE WHEN died IS NULL THEN 'live' ELSE 'dead' END)")
def _(spark, sf):
    v = layout(spark, sf, *TRIO).withColumn("kind", F.when(F.col("died").isNull(), "live").otherwise("dead"))
    return v.cube("table_id", "kind").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@register("op_o17_pivot", D3 + " SELECT col, count(*) FILTER (table_id = 'user') AS \"user\", count(*) FILTER (table_id = 'user_x_k') AS user_x_k, count(*) FILTER (table_id = 'valbucket') AS valbucket FROM d GROUP BY 1")
def _(spark, sf):
    return deltas(spark, sf, *TRIO).groupBy("col").pivot("table_id", list(TRIO)).agg(F.count(F.lit(1))).na.fill(0)


@register("op_o17_unpivot", "SELECT n_nationkey AS id, 'region' AS field, CAST(n_regionkey AS BIGINT) AS amount FROM nation UNION ALL SELECT n_nationkey, 'letters', length(n_name) FROM nation")
def _(spark, sf):
    n = table(spark, sf, "nation").select(F.col("n_nationkey").alias("id"), F.col("n_regionkey").cast("bigint").alias("region"), F.length("n_name").cast("bigint").alias("letters"))
    return n.unpivot("id", ["region", "letters"], "field", "amount")


_TOUCHES = D3 + ", h AS (SELECT table_id, key, count(*) AS n FROM d GROUP BY ALL)"


@register("op_o18_ranking", _TOUCHES + """ SELECT table_id, key, n, row_number() OVER w AS rn, rank() OVER (PARTITION BY table_id ORDER BY n DESC) AS rk, dense_rank() OVER (PARTITION BY table_id ORDER BY n DESC) AS dr,
 ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM h WINDOW w AS (PARTITION BY table_id ORDER BY n DESC, key)""")
def _(spark, sf):
    h = deltas(spark, sf, *TRIO).groupBy("table_id", "key").agg(F.count("*").alias("n"))
    w, ties = Window.partitionBy("table_id").orderBy(F.col("n").desc(), "key"), Window.partitionBy("table_id").orderBy(F.col("n").desc())
    big = lambda c: c.cast("bigint")
    return h.select("table_id", "key", "n", big(F.row_number().over(w)).alias("rn"), big(F.rank().over(ties)).alias("rk"), big(F.dense_rank().over(ties)).alias("dr"), big(F.ntile(4).over(w)).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@register("op_o19_analytic", D1 + """ SELECT key, col, lag(col) OVER w AS prev, lead(col) OVER w AS next, first_value(val) OVER w AS first_val, last_value(val) OVER f AS last_val, nth_value(val, 2) OVER f AS second_val FROM d
WINDOW w AS (PARTITION BY key ORDER BY col), f AS (PARTITION BY key ORDER BY col ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""")
def _(spark, sf):
    w = Window.partitionBy("key").orderBy("col")
    f = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return deltas(spark, sf, "user").select("key", "col", F.lag("col").over(w).alias("prev"), F.lead("col").over(w).alias("next"), F.first_value("val").over(w).alias("first_val"), F.last_value("val").over(f).alias("last_val"), F.nth_value("val", 2).over(f).alias("second_val"))


@register("op_o20_frames", D3 + """, s AS (SELECT table_id, col, count(*) AS n FROM d GROUP BY ALL) SELECT table_id, col, CAST(sum(n) OVER (PARTITION BY table_id ORDER BY col ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running,
 round(avg(n) OVER (PARTITION BY table_id ORDER BY col ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS moving, CAST(sum(n) OVER (PARTITION BY table_id ORDER BY col RANGE BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT) AS ranged FROM s""")
def _(spark, sf):
    s = tracker.interval_sizes(deltas(spark, sf, *TRIO))
    w = Window.partitionBy("table_id").orderBy("col")
    return s.select("table_id", "col", F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.round(F.avg("n").over(w.rowsBetween(-4, 0)), 6).alias("moving"), F.sum("n").over(w.rangeBetween(-3, 0)).alias("ranged"))


@register("op_o21_top_k", _TOUCHES + " SELECT table_id, key, n FROM h ORDER BY n DESC, table_id, key LIMIT 25 OFFSET 5")
def _(spark, sf):
    h = deltas(spark, sf, *TRIO).groupBy("table_id", "key").agg(F.count("*").alias("n"))
    return h.orderBy(F.col("n").desc(), "table_id", "key").offset(5).limit(25)


@register("op_o22_set_ops", D1 + """, a AS (SELECT key FROM d WHERE col IN (1, 2)), b AS (SELECT key FROM d WHERE col IN (2, 3))
SELECT 'union' AS op, count(*) AS n FROM (SELECT key FROM a UNION SELECT key FROM b) UNION ALL SELECT 'union_all', count(*) FROM (SELECT key FROM a UNION ALL SELECT key FROM b)
UNION ALL SELECT 'intersect', count(*) FROM (SELECT key FROM a INTERSECT SELECT key FROM b) UNION ALL SELECT 'intersect_all', count(*) FROM (SELECT key FROM a INTERSECT ALL SELECT key FROM b)
UNION ALL SELECT 'except', count(*) FROM (SELECT key FROM a EXCEPT SELECT key FROM b) UNION ALL SELECT 'except_all', count(*) FROM (SELECT key FROM a EXCEPT ALL SELECT key FROM b)""")
def _(spark, sf):
    d = deltas(spark, sf, "user")
    a, b = d.where("col IN (1, 2)").select("key"), d.where("col IN (2, 3)").select("key")
    kinds = {"union": a.union(b).distinct(), "union_all": a.union(b), "intersect": a.intersect(b), "intersect_all": a.intersectAll(b), "except": a.subtract(b), "except_all": a.exceptAll(b)}
    out = None
    for k, df in kinds.items():
        one = df.agg(F.count("*").alias("n")).select(F.lit(k).alias("op"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@register("op_o23_string", "SELECT p_partkey, lower(p_name) AS low, upper(p_brand) AS up, replace(p_type, ' ', '_') AS under, lpad(CAST(p_partkey AS VARCHAR), 8, '0') AS padded, split_part(p_name, ' ', 1) AS word, concat_ws('/', p_brand, p_type) AS path, length(p_name) AS n FROM part")
def _(spark, sf):
    p = table(spark, sf, "part")
    return p.select("p_partkey", F.lower("p_name").alias("low"), F.upper("p_brand").alias("up"), F.regexp_replace("p_type", " ", "_").alias("under"), F.lpad(F.col("p_partkey").cast("string"), 8, "0").alias("padded"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("word"), F.concat_ws("/", "p_brand", "p_type").alias("path"), F.length("p_name").cast("bigint").alias("n"))


@register("op_o24_math_hash", "SELECT l_orderkey, l_linenumber, l_partkey, (1103515245 * (l_partkey % 1000003) + 12345) % 2147483647 % 4099 AS bit, l_suppkey % 7 AS shard, abs(l_orderkey - l_partkey) AS gap, greatest(l_orderkey, l_partkey) AS hi, least(l_orderkey, l_partkey) AS lo, l_partkey & 255 AS low_bits, xor(l_partkey, l_suppkey) AS mixed FROM lineitem")
def _(spark, sf):
    li = table(spark, sf, "lineitem")
    return li.select("l_orderkey", "l_linenumber", "l_partkey", filters.bits_of("l_partkey")[0].alias("bit"), F.pmod("l_suppkey", F.lit(7)).alias("shard"), F.abs(F.col("l_orderkey") - F.col("l_partkey")).alias("gap"), F.greatest("l_orderkey", "l_partkey").alias("hi"), F.least("l_orderkey", "l_partkey").alias("lo"), F.col("l_partkey").bitwiseAND(255).alias("low_bits"), F.col("l_partkey").bitwiseXOR(F.col("l_suppkey")).alias("mixed"))


@register("op_o25_arrays", D1 + ", g AS (SELECT key, list_sort(list(col)) AS cols FROM d GROUP BY 1) SELECT key, len(cols) AS n, cols[1] AS first_col, list_sum(list_filter(cols, lambda x: x % 2 = 0))::BIGINT AS even_sum, list_sum(list_transform(cols, lambda x: x * x))::BIGINT AS squares, len(list_slice(cols, 2, 4)) AS sliced FROM g")
def _(spark, sf):
    g = deltas(spark, sf, "user").groupBy("key").agg(F.array_sort(F.array_agg("col")).alias("cols"))
    total = lambda a: F.aggregate(a, F.lit(0).cast("bigint"), lambda x, y: x + y)
    even = F.filter("cols", lambda x: x % 2 == 0)
    return g.select("key", F.size("cols").cast("bigint").alias("n"), F.element_at("cols", 1).alias("first_col"), F.when(F.size(even) > 0, total(even)).alias("even_sum"), total(F.transform("cols", lambda x: x * x)).alias("squares"), F.size(F.slice("cols", 2, 3)).cast("bigint").alias("sliced"))


@register("op_o26_json_map", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, event_type, count(*) AS n FROM events GROUP BY ALL")
def _(spark, sf):
    e = table(spark, sf, "events").select(F.from_json("props", "struct<k: bigint>").alias("p"), F.create_map(F.lit("type"), "event_type").alias("m"))
    return e.groupBy(F.col("p.k").alias("k"), F.col("m")["type"].alias("event_type")).agg(F.count("*").alias("n"))


@register("op_o27_dates", "SELECT year(l_shipdate) AS y, month(l_shipdate) AS m, CAST(min(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))) AS BIGINT) AS first_day, count(*) AS n FROM lineitem GROUP BY ALL")
def _(spark, sf):
    li = table(spark, sf, "lineitem")
    day = F.date_diff(F.to_date("l_shipdate"), F.lit("1995-01-01").cast("date")).cast("bigint")
    return li.groupBy(F.year("l_shipdate").cast("bigint").alias("y"), F.month("l_shipdate").cast("bigint").alias("m")).agg(F.min(day).alias("first_day"), F.count("*").alias("n"))


@register("op_o28_conditional", V3 + " SELECT table_id, count(*) FILTER (died IS NULL) AS live, count(*) FILTER (died - col = 1) AS brief, CAST(sum(coalesce(died, 63) - col) AS BIGINT) AS lifetime, max(nullif(died, 62)) AS latest FROM v GROUP BY 1")
def _(spark, sf):
    v = layout(spark, sf, *TRIO)
    return v.groupBy("table_id").agg(F.count_if(F.col("died").isNull()).alias("live"), F.sum(F.when(F.col("died") - F.col("col") == 1, 1).otherwise(0)).alias("brief"), F.sum(F.coalesce("died", F.lit(63)) - F.col("col")).alias("lifetime"), F.max(F.nullif("died", F.lit(62).cast("bigint"))).alias("latest"))


@register("op_o29_casts", "SELECT o_orderstatus, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents, CAST(min(epoch_us(o_orderdate)) // 1000000 AS BIGINT) AS first_second FROM orders GROUP BY 1")
def _(spark, sf):
    od = table(spark, sf, "orders")
    cents = F.sum(F.round(F.col("o_totalprice") * 100).cast("bigint").cast("decimal(38,0)")).cast("bigint")
    return od.groupBy("o_orderstatus").agg(cents.alias("cents"), F.min(F.unix_micros(F.col("o_orderdate").cast("timestamp"))).alias("us")).select("o_orderstatus", "cents", F.expr("us div 1000000").alias("first_second"))


@register("op_o30_subqueries", D1 + " SELECT key, col FROM d WHERE val > (SELECT avg(val) FROM d) AND EXISTS (SELECT 1 FROM d x WHERE x.key = d.key AND x.col = d.col + 1) AND key IN (SELECT key FROM d WHERE col = 0)")
def _(spark, sf):
    deltas(spark, sf, "user").createOrReplaceTempView("o30_deltas")
    return spark.sql("""WITH a AS (SELECT avg(val) AS mean FROM o30_deltas) SELECT key, col FROM o30_deltas d WHERE val > (SELECT mean FROM a)
      AND EXISTS (SELECT 1 FROM o30_deltas x WHERE x.key = d.key AND x.col = d.col + 1) AND key IN (SELECT key FROM o30_deltas WHERE col = 0)""")


@register("op_o30_recursive", "WITH RECURSIVE r(i, files) AS (SELECT 1::BIGINT, 0::BIGINT UNION ALL SELECT i + 1, (63 - i) * i FROM r WHERE i < 63) SELECT * FROM r")
def _(spark, sf):
    return spark.sql("WITH RECURSIVE r(i, files) AS (SELECT 1L, 0L UNION ALL SELECT i + 1, (63 - i) * i FROM r WHERE i < 63) SELECT * FROM r")


@register("op_o31_statistics", V3 + o.PROFILE + " SELECT table_id, round(regr_slope(CAST(rows AS DOUBLE), CAST(c AS DOUBLE)), 4) AS slope, round(regr_r2(CAST(rows AS DOUBLE), CAST(c AS DOUBLE)), 4) AS r2, round(corr(CAST(rows AS DOUBLE), CAST(c AS DOUBLE)), 4) AS corr, round(stddev_samp(rows), 4) AS sd, round(quantile_cont(rows, 0.5), 4) AS median FROM pf GROUP BY 1")
def _(spark, sf):
    p = recovery.profile(layout(spark, sf, *TRIO)).select("table_id", F.col("rows").cast("double").alias("rows"), F.col("c").cast("double").alias("c"))
    r4 = lambda x, n: F.round(x, 4).alias(n)
    return p.groupBy("table_id").agg(r4(F.regr_slope("rows", "c"), "slope"), r4(F.regr_r2("rows", "c"), "r2"), r4(F.corr("rows", "c"), "corr"), r4(F.stddev_samp("rows"), "sd"), r4(F.percentile("rows", 0.5), "median"))


@register("op_o31_sampling")
def _(spark, sf):
    e = table(spark, sf, "events")
    kinds = [r.event_type for r in e.select("event_type").distinct().collect()]
    return e.sampleBy("event_type", {k: 0.1 for k in kinds}, seed=5).groupBy("event_type").agg(F.count("*").alias("n"))


@register("op_o32_vectors", "SELECT a.vec_id, round(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda p: CAST(p[1] AS DOUBLE) * p[2])), 4) AS dot, round(sqrt(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda p: (CAST(p[1] AS DOUBLE) - p[2]) * (CAST(p[1] AS DOUBLE) - p[2])))), 4) AS l2 FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def _(spark, sf):
    e = table(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("a"))
    b = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("a").alias("b"))
    total = lambda x: F.aggregate(x, F.lit(0.0), lambda s, y: s + y)
    return e.join(b, "vec_id").select("vec_id", F.round(total(F.zip_with("a", "b", lambda x, y: x * y)), 4).alias("dot"), F.round(F.sqrt(total(F.zip_with("a", "b", lambda x, y: (x - y) * (x - y)))), 4).alias("l2"))


@register("udtf_rectangle", V1 + """, g AS (SELECT c AS col, unnest(range(t - c)) AS row, t FROM ax) SELECT row, col, CASE WHEN row > 0 THEN t - row END AS died FROM g WHERE col <= 20 AND row <= t - 21""")
def _(spark, sf):
    from chunkgrid.functions import udfs

    udfs.register(spark)
    t = last_of(deltas(spark, sf, "user")) + 1
    return spark.sql(f"SELECT * FROM grid_rectangle({t}, 20)")


@register("udf_packed_bloom", D1 + " SELECT count(*) AS missed FROM d WHERE false")
def _(spark, sf):
    from chunkgrid.functions import udfs

    d = deltas(spark, sf, "user")
    packed = d.groupBy("table_id", "col").agg(udfs.bloom_pack()("key").alias("packed"))
    # a filter goes to its chunk, not to each of its rows
    chunk = ["table_id", "col"]
    found = d.select(*chunk, "key").groupBy(*chunk).cogroup(packed.groupBy(*chunk)).applyInPandas(udfs.missed, "missed bigint")
    return found.agg(F.coalesce(F.sum("missed"), F.lit(0).cast("bigint")).alias("missed"))
