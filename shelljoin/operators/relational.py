"""Relational queries around shell counts, on the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..geometry import morton3
from .catalog import halos, halos_sql, load, particles, points_sql
from .joins import asof_join, range_bucket_join

QUERIES: dict = {}
SQL: dict = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


query("box_filter", f"WITH p AS ({points_sql('u')}) SELECT * FROM p WHERE x BETWEEN 200000 AND 400000 AND y < 500000 AND z >= 250000")(lambda s, d: particles(s, d).filter("x BETWEEN 200000 AND 400000 AND y < 500000 AND z >= 250000"))
query("predicate_mix", "SELECT p_partkey, CASE WHEN p_size > 25 THEN 'large' ELSE 'small' END AS size_class FROM part WHERE p_brand IN (SELECT min(p_brand) FROM part UNION ALL SELECT max(p_brand) FROM part) OR (p_name LIKE '%1%' AND p_size BETWEEN 5 AND 20 AND p_type IS NOT NULL)")(
    lambda s, d: (lambda p: p.crossJoin(F.broadcast(p.agg(F.min("p_brand").alias("a"), F.max("p_brand").alias("b")))).filter(F.col("p_brand").isin(F.col("a"), F.col("b")) | (F.col("p_name").like("%1%") & F.col("p_size").between(5, 20) & F.col("p_type").isNotNull())).select("p_partkey", F.when(F.col("p_size") > 25, "large").otherwise("small").alias("size_class")))(load(s, d, "part"))
)
query("join_broadcast", "SELECT o_orderkey, n_name, r_name FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")(
    lambda s, d: load(s, d, "orders").join(load(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(load(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("o_orderkey", "n_name", "r_name")
)
query("join_shuffle_hash", "SELECT p_brand, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS lines FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")(
    lambda s, d: load(s, d, "lineitem").join(load(s, d, "part").hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("lines"))
)
query("join_sort_merge", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority")(
    lambda s, d: load(s, d, "lineitem").join(load(s, d, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))
)
query("join_band", f"WITH h AS ({halos_sql('u')}) SELECT a.halo_id AS a, b.halo_id AS b FROM h a JOIN h b ON abs(a.x - b.x) < 2000 AND a.halo_id < b.halo_id")(
    lambda s, d: (lambda h: range_bucket_join(h.select(F.col("halo_id").alias("a"), F.col("x").alias("ax")), h.select(F.col("halo_id").alias("b"), F.col("x").alias("bx")), "ax", "bx", 2000).filter("a < b").select("a", "b"))(halos(s, d))
)
_TS = "TIMESTAMP '2024-01-01 00:00:00' + (o_orderkey % 2592000) * INTERVAL 1 SECOND"
query("join_asof", f"WITH o AS (SELECT o_orderkey, {_TS} AS at FROM orders) SELECT o_orderkey, event_id FROM o ASOF LEFT JOIN events e ON o.at >= e.ts")(
    lambda s, d: asof_join(load(s, d, "orders").select("o_orderkey", F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, 0, 0, o_orderkey % 2592000)").alias("at")), load(s, d, "events"), "at", "ts", ["event_id"]).select("o_orderkey", "event_id")
)
query("join_semi", "SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 49)")(lambda s, d: load(s, d, "part").join(load(s, d, "lineitem").filter("l_quantity > 49"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey"))
query("join_anti", "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 49)")(lambda s, d: load(s, d, "part").join(load(s, d, "lineitem").filter("l_quantity > 49"), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey"))
query("join_full", "SELECT c_custkey, s_suppkey FROM (SELECT * FROM customer WHERE c_custkey < 60) FULL JOIN (SELECT * FROM supplier WHERE s_suppkey > 20) ON c_custkey = s_suppkey")(
    lambda s, d: load(s, d, "customer").filter("c_custkey < 60").join(load(s, d, "supplier").filter("s_suppkey > 20"), F.col("c_custkey") == F.col("s_suppkey"), "full").select("c_custkey", "s_suppkey")
)
query("agg_basic", "SELECT l_returnflag, count(*) AS n, min(l_partkey) AS lo, max(l_partkey) AS hi, CAST(sum(l_suppkey) AS BIGINT) AS total FROM lineitem GROUP BY l_returnflag")(
    lambda s, d: load(s, d, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.min("l_partkey").alias("lo"), F.max("l_partkey").alias("hi"), F.sum("l_suppkey").alias("total"))
)
query("agg_distinct", "SELECT l_linestatus, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_linestatus")(lambda s, d: load(s, d, "lineitem").groupBy("l_linestatus").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers")))
query("agg_conditional", "SELECT l_linenumber, count(*) FILTER (l_quantity > 25) AS many, CAST(sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS BIGINT) AS returned FROM lineitem GROUP BY l_linenumber")(
    lambda s, d: load(s, d, "lineitem").groupBy("l_linenumber").agg(F.count_if(F.col("l_quantity") > 25).alias("many"), F.sum(F.when(F.col("l_returnflag") == "R", 1).otherwise(0)).alias("returned"))
)
query("agg_box", f"WITH p AS ({points_sql('k')}) SELECT x // 100000 AS slab, min(y) AS lo_y, max(y) AS hi_y, min(z) AS lo_z, max(z) AS hi_z, count(*) AS n FROM p GROUP BY slab")(
    lambda s, d: particles(s, d, "k").groupBy(F.expr("x div 100000").alias("slab")).agg(F.min("y").alias("lo_y"), F.max("y").alias("hi_y"), F.min("z").alias("lo_z"), F.max("z").alias("hi_z"), F.count("*").alias("n"))
)
query("agg_having", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey HAVING count(*) > 35")(lambda s, d: load(s, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).filter("n > 35"))
query("agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag) AS INTEGER) AS g FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linestatus), ())")(
    lambda s, d: load(s, d, "lineitem").groupingSets([["l_returnflag", "l_linestatus"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping("l_returnflag").cast("int").alias("g"))
)
query("agg_pivot", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY l_returnflag")(
    lambda s, d: load(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count("l_orderkey")).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))
)
query("win_rank", "SELECT c_custkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)")(
    lambda s, d: (lambda w: load(s, d, "customer").select("c_custkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr")))(Window.partitionBy("c_nationkey").orderBy("c_mktsegment"))
)
query("win_lag_gap", "SELECT event_id, CAST(epoch(ts) - epoch(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS BIGINT) AS gap FROM events")(
    lambda s, d: load(s, d, "events").select("event_id", (F.col("ts").cast("timestamp").cast("double") - F.lag("ts").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).cast("timestamp").cast("double")).alias("gap")).select("event_id", F.rint("gap").cast("long").alias("gap"))  # halves to even, as SQL's cast
)
query("win_running", "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS n FROM events")(lambda s, d: load(s, d, "events").select("event_id", F.count("*").over(Window.partitionBy("event_type").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("n")))
query("topk_per_group", "SELECT n_nationkey, c_custkey FROM (SELECT c_nationkey AS n_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey DESC) AS r FROM customer) WHERE r <= 3")(
    lambda s, d: load(s, d, "customer").withColumn("r", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_custkey")))).filter("r <= 3").select(F.col("c_nationkey").alias("n_nationkey"), "c_custkey")
)
query("topk_orders", "SELECT o_orderkey, o_custkey FROM orders ORDER BY o_custkey DESC, o_orderkey LIMIT 10")(lambda s, d: load(s, d, "orders").select("o_orderkey", "o_custkey").orderBy(F.desc("o_custkey"), "o_orderkey").limit(10))
for _name, _op, _f in (("union", "UNION", lambda a, b: a.union(b).distinct()), ("union_all", "UNION ALL", lambda a, b: a.union(b)), ("intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("except", "EXCEPT", lambda a, b: a.subtract(b)), ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):
    query(f"set_{_name}", f"SELECT l_partkey AS k FROM lineitem WHERE l_linenumber = 1 {_op} SELECT l_partkey FROM lineitem WHERE l_linenumber = 2")(
        lambda s, d, f=_f: f(*(load(s, d, "lineitem").filter(f"l_linenumber = {i}").select(F.col("l_partkey").alias("k")) for i in (1, 2)))
    )
query("sub_scalar", "SELECT p_partkey FROM part WHERE p_size > (SELECT avg(p_size) FROM part)")(lambda s, d: (lambda p: p.join(F.broadcast(p.agg(F.avg("p_size").alias("m"))), F.col("p_size") > F.col("m")).select("p_partkey"))(load(s, d, "part")))
query("fn_morton", f"WITH p AS ({points_sql('u')}) SELECT x, y, z, CAST({' | '.join(f'(((({a} // 1024) >> {i}) & 1) << {3 * i + j})' for i in range(10) for j, a in enumerate('xyz'))} AS BIGINT) AS m FROM p")(
    lambda s, d: particles(s, d).select("x", "y", "z", morton3(*[F.expr(f"{a} div 1024") for a in "xyz"], bits=10).alias("m"))
)
query("fn_string", "SELECT p_partkey, upper(p_brand) AS b, length(p_name) AS n, lpad(CAST(p_size AS VARCHAR), 3, '0') AS s FROM part")(lambda s, d: load(s, d, "part").select("p_partkey", F.upper("p_brand").alias("b"), F.length("p_name").cast("long").alias("n"), F.lpad(F.col("p_size").cast("string"), 3, "0").alias("s")))
query("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, dayofyear(o_orderdate) AS dy FROM orders")(lambda s, d: load(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.dayofyear("o_orderdate").cast("long").alias("dy")))
query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(lambda s, d: load(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
query("agg_conversations", "SELECT role, count(*) AS n, count(DISTINCT conv_id) AS talks FROM conversations GROUP BY role")(lambda s, d: load(s, d, "conversations").groupBy("role").agg(F.count("*").alias("n"), F.countDistinct("conv_id").alias("talks")))
query("agg_documents", "SELECT lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, count(quality) AS labelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY lang")(
    lambda s, d: load(s, d, "documents").join(load(s, d, "labels"), "doc_id", "left").groupBy("lang").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"), F.count("quality").alias("labelled"))
)
query("sample_mod", "SELECT o_orderkey FROM orders WHERE o_orderkey % 97 = 0")(lambda s, d: load(s, d, "orders").filter("o_orderkey % 97 = 0").select("o_orderkey"))
