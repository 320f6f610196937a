"""Queries of the operators and functions around the methods."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from cubetrie.functions import bits, sqlfuncs
from cubetrie.operators import query as q
from cubetrie.operators import update
from cubetrie.queries.registry import PS, nodes_cte, part_supp, query, table
from cubetrie.sources import datasource, store
from cubetrie.sources.scratch import scratch_dir

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def parquet_scan(spark, sf):
    out = None
    for t in TABLES:
        x = table(spark, sf, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = x if out is None else out.unionByName(x)
    return out


@query("SELECT f AS format, CAST(n_nationkey AS BIGINT) AS n_nationkey, n_name, CAST(n_regionkey AS BIGINT) AS n_regionkey FROM nation, (VALUES ('csv'), ('json'), ('orc')) t(f)")
def csv_json_orc_roundtrip(spark, sf):
    n, out = table(spark, sf, "nation"), None
    for f in ("csv", "json", "orc"):
        path = f"{scratch_dir(spark)}/{f}_{uuid.uuid4().hex}"
        n.write.format(f).save(path)
        x = spark.read.schema(n.schema).format(f).load(path).select(F.lit(f).alias("format"), "*")
        out = x if out is None else out.unionByName(x)
    return out


@query(f"SELECT d0, d1 FROM ({PS}) WHERE d0 BETWEEN 100 AND 300 AND d1 <= 50")
def index_write(spark, sf):
    path = f"{scratch_dir(spark)}/index_{uuid.uuid4().hex}"
    store.save(part_supp(spark, sf), path)
    return q.range_query(store.load(spark, path), {0: 100}, {0: 300, 1: 50}).select("d0", "d1")


@query(f"SELECT d0, d1 FROM ({PS}) UNION SELECT d0 + 5000, d1 FROM ({PS}) WHERE d0 < 20")
def index_replace_touched(spark, sf):
    path = f"{scratch_dir(spark)}/index_{uuid.uuid4().hex}"
    store.save(part_supp(spark, sf), path, group_rows=5_000)
    there = store.load(spark, path)
    store.insert(there, there.entries.where("d0 < 20").select((F.col("d0") + 5000).alias("d0"), "d1"))
    return store.load(spark, path).entries.select("d0", "d1")


@query(f"SELECT d0, d1 FROM ({PS}) WHERE d0 BETWEEN 100 AND 300")
def datasource_cubetrie(spark, sf):
    path = f"{scratch_dir(spark)}/index_{uuid.uuid4().hex}"
    store.save(part_supp(spark, sf), path, group_rows=5_000)
    datasource.register(spark)
    return datasource.read(spark, path, {0: 100}, {0: 300}).select("d0", "d1")


@query("SELECT l_orderkey, l_extendedprice * (1 - l_discount) AS net, l_quantity AS qty FROM lineitem")
def select_dims(spark, sf):
    return table(spark, sf, "lineitem").withColumn("net", F.col("l_extendedprice") * (1 - F.col("l_discount"))).selectExpr("l_orderkey", "net", "l_quantity AS qty")


@query("SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_discount >= 0.05 AND l_tax < 0.04")
def box_filter(spark, sf):
    return table(spark, sf, "lineitem").where(F.col("l_quantity").between(10, 20) & (F.col("l_discount") >= 0.05) & (F.col("l_tax") < 0.04)).select("l_orderkey", "l_linenumber")


@query("SELECT doc_id FROM documents WHERE lang IN ('de', 'fr') AND text IS NOT NULL AND regexp_matches(source, '^src1') AND source IS DISTINCT FROM 'src11'")
def set_and_null_filters(spark, sf):
    return table(spark, sf, "documents").where(F.col("lang").isin("de", "fr") & F.col("text").isNotNull() & F.col("source").rlike("^src1") & ~F.col("source").eqNullSafe("src11")).select("doc_id")


_PARITY = "(l_orderkey & 1) * 8 + (l_partkey & 1) * 4 + (l_suppkey & 1) * 2 + (l_linenumber & 1)"


@query(f"SELECT l_orderkey, l_linenumber, addr FROM (SELECT l_orderkey, l_linenumber, {_PARITY} AS addr FROM lineitem) WHERE addr & 4 = 4 AND addr & 13 = addr")
def slot_filter(spark, sf):
    """Rows in slots of the last layer that two masks let through."""
    slot = bits.address(["l_orderkey", "l_partkey", "l_suppkey", F.col("l_linenumber").cast("long")], 15, 16)
    li = table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", slot.alias("addr"))
    return li.where(bits.slot_ok("addr", F.lit(4).cast("long"), F.lit(13).cast("long")))


@query("""SELECT m_low, m_high, n, addr, CAST(1 AS BIGINT) AS step FROM (SELECT l_partkey & l_suppkey & 15 AS m_low, (l_partkey | l_suppkey) & 15 AS m_high, count(*) AS n FROM lineitem GROUP BY ALL), generate_series(0, 15) g(addr)
WHERE addr & m_low = m_low AND addr & m_high = addr""")
def udtf_slots(spark, sf):
    """The slots between every two masks that rows have, and how many rows have them."""
    sqlfuncs.register(spark)
    p, s, low = F.col("l_partkey"), F.col("l_suppkey"), F.lit(15).cast("long")
    masks = table(spark, sf, "lineitem").groupBy(p.bitwiseAND(s).bitwiseAND(low).alias("m_low"), p.bitwiseOR(s).bitwiseAND(low).alias("m_high")).agg(F.count("*").alias("n"))
    masks.createOrReplaceTempView("cube_masks")
    return spark.sql("SELECT m_low, m_high, n, addr, 1L AS step FROM cube_masks, LATERAL cube_slots(m_low, m_high, 4)")


@query(f"SELECT d0, d1 FROM ({PS}) WHERE d0 BETWEEN 100 AND 355 AND d1 BETWEEN 0 AND 63")
def udtf_range(spark, sf):
    sqlfuncs.register(spark)
    part_supp(spark, sf).entries.createOrReplaceTempView("cube_entries")
    return spark.sql("SELECT d0, d1 FROM cube_entries JOIN cube_ranges(100L, 355L, 0L, 63L, 16, 12) r ON zkey BETWEEN r.zlow AND r.zhigh WHERE d0 BETWEEN 100 AND 355 AND d1 BETWEEN 0 AND 63")


@query("SELECT l_orderkey, l_linenumber, CASE WHEN xor(l_partkey, l_suppkey) | xor(l_orderkey, l_suppkey) = 0 THEN 32 ELSE 32 - length(bin(xor(l_partkey, l_suppkey) | xor(l_orderkey, l_suppkey))) END AS lcp FROM lineitem")
def sql_functions(spark, sf):
    sqlfuncs.register(spark)
    table(spark, sf, "lineitem").createOrReplaceTempView("cube_lineitem")
    return spark.sql("SELECT l_orderkey, l_linenumber, cube_lcp2(l_partkey, l_orderkey, l_suppkey, l_suppkey, 32) AS lcp FROM cube_lineitem")


@query("SELECT DISTINCT l_partkey AS d0, l_suppkey AS d1 FROM lineitem WHERE EXISTS (SELECT 1 FROM lineitem b WHERE b.l_linenumber = 1 AND b.l_partkey = lineitem.l_partkey AND b.l_suppkey = lineitem.l_suppkey)")
def semi_probe(spark, sf):
    li = table(spark, sf, "lineitem")
    probes = li.where("l_linenumber = 1").select(F.col("l_partkey").alias("d0"), F.col("l_suppkey").alias("d1"))
    return part_supp(spark, sf).entries.select("d0", "d1").join(probes, ["d0", "d1"], "left_semi")


@query("SELECT DISTINCT l_partkey AS d0, l_suppkey AS d1 FROM lineitem WHERE NOT EXISTS (SELECT 1 FROM lineitem b WHERE b.l_linenumber = 1 AND b.l_partkey = lineitem.l_partkey AND b.l_suppkey = lineitem.l_suppkey)")
def anti_probe(spark, sf):
    li = table(spark, sf, "lineitem")
    probes = li.where("l_linenumber = 1").select(F.col("l_partkey").alias("d0"), F.col("l_suppkey").alias("d1"))
    return part_supp(spark, sf).entries.select("d0", "d1").join(probes, ["d0", "d1"], "left_anti")


@query("SELECT o_orderkey, CAST(count(l_orderkey) AS BIGINT) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey AND l_quantity > 45 GROUP BY o_orderkey")
def probe_left(spark, sf):
    li = table(spark, sf, "lineitem").where("l_quantity > 45").groupBy("l_orderkey").agg(F.count("*").alias("n"))
    return table(spark, sf, "orders").join(li.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("n", F.lit(0)).alias("n"))


@query("""SELECT n_name, count(*) AS n, round(sum(l_extendedprice), 2) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
WHERE l_extendedprice BETWEEN 20000 AND 30000 AND o_totalprice BETWEEN 100000 AND 200000 GROUP BY n_name""")
def range_join_orders(spark, sf):
    li, o, c, n = (table(spark, sf, t) for t in ("lineitem", "orders", "customer", "nation"))
    j = li.where("l_extendedprice BETWEEN 20000 AND 30000").join(o.where("o_totalprice BETWEEN 100000 AND 200000"), F.col("l_orderkey") == F.col("o_orderkey"))
    j = j.join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))  # nations are few
    return j.groupBy("n_name").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("total"))


@query("SELECT l_orderkey, l_linenumber FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate BETWEEN o_orderdate AND o_orderdate + INTERVAL 30 DAY")
def interval_join(spark, sf):
    j = table(spark, sf, "lineitem").join(table(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.where(F.expr("l_shipdate BETWEEN o_orderdate AND o_orderdate + INTERVAL 30 DAY")).select("l_orderkey", "l_linenumber")


@query("""SELECT a.event_id, arg_max(b.value, (b.ts, b.event_id)) AS last_value FROM events a JOIN events b ON a.user_id = b.user_id AND b.event_type = 'purchase' AND b.ts < a.ts WHERE a.event_type = 'click' GROUP BY a.event_id""")
def asof_events(spark, sf):
    e = table(spark, sf, "events")
    order = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    micros = e.withColumn("ts", F.unix_micros(F.col("ts").cast("timestamp")))
    bought = F.max(F.when(F.col("event_type") == "purchase", F.struct("ts", "event_id", "value"))).over(order)
    return micros.withColumn("b", bought).where("event_type = 'click' AND b IS NOT NULL").select("event_id", F.col("b.value").alias("last_value"))


@query(f"SELECT coalesce(a.d0, b.d0) AS d0, coalesce(a.d1, b.d1) AS d1, CASE WHEN a.d0 IS NULL THEN 'added' WHEN b.d0 IS NULL THEN 'removed' ELSE 'kept' END AS state FROM (SELECT * FROM ({PS}) WHERE d1 < 60) a FULL JOIN (SELECT * FROM ({PS}) WHERE d1 > 40) b ON a.d0 = b.d0 AND a.d1 = b.d1")
def full_outer_diff(spark, sf):
    e = part_supp(spark, sf).entries.select("d0", "d1")
    a, b = e.where("d1 < 60").withColumn("a", F.lit(1)), e.where("d1 > 40").withColumn("b", F.lit(1))
    state = F.when(F.col("a").isNull(), "added").when(F.col("b").isNull(), "removed").otherwise("kept")
    return a.join(b, ["d0", "d1"], "full_outer").select("d0", "d1", state.alias("state"))


@query("SELECT r_name, n_name FROM region, nation")
def cross_small(spark, sf):
    return table(spark, sf, "region").crossJoin(table(spark, sf, "nation")).select("r_name", "n_name")


@query("SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS qty, round(avg(l_extendedprice), 4) AS price, min(l_discount) AS least, max(l_tax) AS most FROM lineitem WHERE l_quantity BETWEEN 5 AND 25 GROUP BY l_returnflag")
def range_agg(spark, sf):
    return table(spark, sf, "lineitem").where("l_quantity BETWEEN 5 AND 25").groupBy("l_returnflag").agg(
        F.count("*").alias("n"), F.sum("l_quantity").alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("price"), F.min("l_discount").alias("least"), F.max("l_tax").alias("most"))


@query(f"SELECT d0 >> 8 AS p0, d1 >> 8 AS p1, count(*) AS n, min(d0) AS lo0, max(d0) AS hi0, min(d1) AS lo1, max(d1) AS hi1 FROM ({PS}) GROUP BY ALL")
def agg_by_shard(spark, sf):
    return part_supp(spark, sf).shards.select("p0", "p1", "n", "lo0", "hi0", "lo1", "hi1")


@query(f"SELECT z AS layer, count(DISTINCT (d0 >> CAST(16 - z AS BIGINT), d1 >> CAST(16 - z AS BIGINT))) AS cells FROM ({PS}), generate_series(1, 16) g(z) GROUP BY z")
def distinct_prefixes(spark, sf):
    e = part_supp(spark, sf).entries
    got = e.agg(*[F.count_distinct(bits.prefix("d0", z, 16), bits.prefix("d1", z, 16)).alias(str(z)) for z in range(1, 17)])
    return got.unpivot([], [str(z) for z in range(1, 17)], "layer", "cells").select(F.col("layer").cast("long").alias("layer"), "cells")


@query()
def distinct_prefixes_approx(spark, sf):
    return part_supp(spark, sf).entries.agg(F.approx_count_distinct(F.struct(bits.prefix("d0", 12, 16), bits.prefix("d1", 12, 16))).alias("cells"))


@query(f"SELECT a1, a2, a3, count(*) AS n FROM (SELECT ((d0 >> 11) & 1) * 2 + ((d1 >> 11) & 1) AS a1, ((d0 >> 10) & 1) * 2 + ((d1 >> 10) & 1) AS a2, ((d0 >> 9) & 1) * 2 + ((d1 >> 9) & 1) AS a3 FROM ({PS})) GROUP BY ROLLUP (a1, a2, a3)")
def rollup_prefixes(spark, sf):
    e = part_supp(spark, sf).entries.select(*[bits.address(["d0", "d1"], z, 16).alias(f"a{z - 3}") for z in (4, 5, 6)])
    return e.rollup("a1", "a2", "a3").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, grouping(l_returnflag) * 2 + grouping(l_linestatus) AS g, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_grouping_sets(spark, sf):
    return table(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("g"), F.count("*").alias("n"))


@query("SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) AS median FROM lineitem GROUP BY l_returnflag")
def percentile_cells(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.5), 4).alias("median"))


@query("SELECT l_partkey, array_to_string(list_sort(list(l_suppkey)), ',') AS supps FROM lineitem GROUP BY l_partkey")
def collect_payload(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_partkey").agg(F.array_join(F.array_sort(F.collect_list("l_suppkey")).cast("array<string>"), ",").alias("supps"))


@query(f"SELECT bit_and(d0) AS and0, bit_or(d0) AS or0, bit_xor(d0) AS xor0, bit_and(d1) AS and1, bit_or(d1) AS or1, bit_xor(d1) AS xor1 FROM ({PS})")
def fingerprint(spark, sf):
    e = part_supp(spark, sf).entries
    return e.agg(*[f(c).alias(f"{n}{c[1]}") for c in ("d0", "d1") for n, f in (("and", F.bit_and), ("or", F.bit_or), ("xor", F.bit_xor))])


@query("SELECT round(regr_slope(l_extendedprice, l_quantity), 6) AS slope, round(corr(l_extendedprice, l_quantity), 6) AS correlation FROM lineitem")
def regr_trend(spark, sf):
    return table(spark, sf, "lineitem").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 6).alias("slope"), F.round(F.corr("l_extendedprice", "l_quantity"), 6).alias("correlation"))


@query("""SELECT l_orderkey, l_linenumber, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER v, 9) AS pr FROM lineitem
WINDOW w AS (PARTITION BY l_suppkey ORDER BY l_extendedprice, l_orderkey, l_linenumber), v AS (PARTITION BY l_suppkey ORDER BY l_quantity)""")
def load_order_rank(spark, sf):
    w = Window.partitionBy("l_suppkey").orderBy("l_extendedprice", "l_orderkey", "l_linenumber")
    v = Window.partitionBy("l_suppkey").orderBy("l_quantity")
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(v), 9).alias("pr"))


@query("""SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS so_far,
count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day FROM events""")
def window_running_count(spark, sf):
    e = table(spark, sf, "events").withColumn("s", F.unix_seconds(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.select("event_id", F.count("*").over(w).alias("so_far"), F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)).alias("day"))


_ZS = " + ".join(f"((d0 >> {b}) & 1) * {1 << (2 * b + 1)} + ((d1 >> {b}) & 1) * {1 << (2 * b)}" for b in range(16))


@query(f"SELECT DISTINCT p0, p1, first_value(d0) OVER w AS first0, last_value(d0) OVER w AS last0, nth_value(d1, 2) OVER w AS second1 FROM (SELECT d0 >> 8 AS p0, d1 >> 8 AS p1, d0, d1, {_ZS} AS k FROM ({PS})) WINDOW w AS (PARTITION BY p0, p1 ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def first_last_in_shard(spark, sf):
    e = part_supp(spark, sf).entries.select(bits.prefix("d0", 8, 16).alias("p0"), bits.prefix("d1", 8, 16).alias("p1"), "d0", "d1", "zkey")
    w = Window.partitionBy("p0", "p1").orderBy("zkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return e.select("p0", "p1", F.first_value("d0").over(w).alias("first0"), F.last_value("d0").over(w).alias("last0"), F.nth_value("d1", 2).over(w).alias("second1")).distinct()


@query(f"SELECT count(*) AS n, CAST(0 AS BIGINT) AS out_of_order FROM ({PS})")
def global_zsort(spark, sf):
    e = part_supp(spark, sf).entries.repartitionByRange(8, "zkey").sortWithinPartitions("zkey").withColumn("p", F.spark_partition_id())
    w = Window.partitionBy("p").orderBy(F.monotonically_increasing_id())
    inside = e.withColumn("bad", (F.col("zkey") < F.lag("zkey").over(w)).cast("long")).agg(F.count("*").alias("n"), F.coalesce(F.sum("bad"), F.lit(0)).alias("bad"))
    edges = e.groupBy("p").agg(F.min("zkey").alias("a"), F.max("zkey").alias("b")).withColumn("bad2", (F.col("a") <= F.lag("b").over(Window.orderBy("p"))).cast("long")).agg(F.coalesce(F.sum("bad2"), F.lit(0)).alias("bad2"))
    return inside.crossJoin(edges).select("n", (F.col("bad") + F.col("bad2")).alias("out_of_order"))


@query("SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber LIMIT 20 OFFSET 5")
def topk_prices(spark, sf):
    return table(spark, sf, "lineitem").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber").offset(5).limit(20).select("l_orderkey", "l_linenumber", "l_extendedprice")


def _flagged(spark, sf, flag):
    return table(spark, sf, "lineitem").where(F.col("l_returnflag") == flag).select(F.col("l_partkey").alias("d0"), F.col("l_suppkey").alias("d1"))


_FLAG = lambda f: f"SELECT l_partkey AS d0, l_suppkey AS d1 FROM lineitem WHERE l_returnflag = '{f}'"


@query(f"{_FLAG('A')} UNION {_FLAG('R')}")
def index_union(spark, sf):
    return _flagged(spark, sf, "A").union(_flagged(spark, sf, "R")).distinct()


@query(f"{_FLAG('A')} INTERSECT {_FLAG('R')}")
def index_intersect(spark, sf):
    return _flagged(spark, sf, "A").intersect(_flagged(spark, sf, "R"))


@query(f"{_FLAG('A')} EXCEPT ALL {_FLAG('R')}")
def index_except(spark, sf):
    return _flagged(spark, sf, "A").exceptAll(_flagged(spark, sf, "R"))


@query("SELECT l_orderkey, l_linenumber, l_partkey & l_suppkey AS a, l_partkey | l_suppkey AS o, xor(l_partkey, l_suppkey) AS x, l_partkey << 3 AS l, l_partkey >> 2 AS r, CAST(bit_count(l_partkey) AS BIGINT) AS c, bin(l_partkey) AS b, hex(l_partkey) AS h FROM lineitem")
def bit_functions(spark, sf):
    p, s = F.col("l_partkey"), F.col("l_suppkey")
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", p.bitwiseAND(s).alias("a"), p.bitwiseOR(s).alias("o"), p.bitwiseXOR(s).alias("x"), F.shiftleft(p, 3).alias("l"), F.shiftrightunsigned(p, 2).alias("r"), F.bit_count(p).alias("c"), F.bin(p).alias("b"), F.hex(p).alias("h"))


@query("SELECT c_custkey, floor(c_acctbal)::BIGINT AS f, round(abs(c_acctbal), 1) AS a, sign(c_acctbal)::DOUBLE AS s, greatest(c_acctbal, 0.0) AS g, least(c_acctbal, 100.0) AS l, round(sqrt(abs(c_acctbal)), 6) AS q FROM customer")
def math_functions(spark, sf):
    x = F.col("c_acctbal")
    return table(spark, sf, "customer").select("c_custkey", F.floor(x).alias("f"), F.round(F.abs(x), 1).alias("a"), F.signum(x).alias("s"), F.greatest(x, F.lit(0.0)).alias("g"), F.least(x, F.lit(100.0)).alias("l"), F.round(F.sqrt(F.abs(x)), 6).alias("q"))


@query("SELECT p_partkey, upper(p_name) AS u, substr(p_brand, 1, 5) AS s, reverse(p_type) AS r, lpad(CAST(p_size AS VARCHAR), 4, '0') AS z, md5(p_name) AS m, p_brand || '-' || p_size AS c FROM part")
def string_functions(spark, sf):
    return table(spark, sf, "part").select("p_partkey", F.upper("p_name").alias("u"), F.substring("p_brand", 1, 5).alias("s"), F.reverse("p_type").alias("r"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("z"), F.md5(F.col("p_name").cast("binary")).alias("m"), F.concat_ws("-", "p_brand", F.col("p_size").cast("string")).alias("c"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, epoch_us(date_trunc('month', o_orderdate)) AS m, epoch_us(o_orderdate + INTERVAL 10 DAY) AS p FROM orders")
def date_functions(spark, sf):
    d = F.col("o_orderdate").cast("timestamp")
    return table(spark, sf, "orders").select("o_orderkey", F.year(d).alias("y"), F.unix_micros(F.date_trunc("month", d)).alias("m"), F.unix_micros(d + F.expr("INTERVAL 10 DAYS")).alias("p"))


@query("SELECT vec_id, len(embedding) AS n, round(list_min(embedding)::DOUBLE, 6) AS least, round(list_max(embedding)::DOUBLE, 6) AS most, round(embedding[3]::DOUBLE, 6) AS third, len(list_filter(embedding, lambda x: x > 0)) AS pos FROM embeddings")
def array_functions(spark, sf):
    e = F.col("embedding")
    return table(spark, sf, "embeddings").select("vec_id", F.size(e).alias("n"), F.round(F.array_min(e).cast("double"), 6).alias("least"), F.round(F.array_max(e).cast("double"), 6).alias("most"), F.round(F.element_at(e, 3).cast("double"), 6).alias("third"), F.size(F.filter(e, lambda x: x > 0)).alias("pos"))


@query(f"WITH {nodes_cte(PS, 2, 16)} SELECT layer, CAST(sum(n_children) AS BIGINT) AS keys, CAST(sum(n_p) AS BIGINT) AS postfixes FROM n GROUP BY layer")
def map_functions(spark, sf):
    from cubetrie.operators import layout

    maps = layout.sparse_slots(layout.slots(part_supp(spark, sf)), ["p0", "p1"])
    return maps.groupBy("layer").agg(F.sum(F.size(F.map_keys("slots"))).alias("keys"), F.sum(F.size(F.map_filter("slots", lambda k, v: v == "postfix"))).alias("postfixes"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_props_dim(spark, sf):
    return table(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity < 10 THEN 'low' WHEN l_quantity < 40 THEN 'mid' ELSE 'high' END AS band, coalesce(nullif(l_returnflag, 'N'), '-') AS flag FROM lineitem")
def case_coalesce(spark, sf):
    n = F.col("l_quantity")
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", F.when(n < 10, "low").when(n < 40, "mid").otherwise("high").alias("band"), F.coalesce(F.nullif("l_returnflag", F.lit("N")), F.lit("-")).alias("flag"))


_SUB = "SELECT o_orderkey FROM {o} WHERE EXISTS (SELECT 1 FROM {l} WHERE l_orderkey = o_orderkey AND l_quantity > 48) AND o_totalprice > (SELECT avg(o_totalprice) FROM {o}) AND o_custkey IN (SELECT c_custkey FROM {c} WHERE c_acctbal > 0)"


@query(_SUB.format(o="orders", l="lineitem", c="customer"))
def exists_scalar_in(spark, sf):
    for t in ("orders", "lineitem", "customer"):
        table(spark, sf, t).createOrReplaceTempView(f"cube_{t}")
    return spark.sql(_SUB.format(o="cube_orders", l="cube_lineitem", c="cube_customer"))


# every key of six bits descends a bit at a time, while its prefix is 40 at most
_REC = """WITH RECURSIVE k AS (SELECT l_suppkey % 64 AS v, count(*) AS m FROM lineitem GROUP BY l_suppkey % 64),
t(layer, p, v, m) AS (SELECT CAST(0 AS BIGINT), CAST(0 AS BIGINT), v, m FROM k UNION ALL SELECT layer + 1, {p}, v, m FROM t WHERE layer < 6 AND {p} <= 40)
SELECT layer, count(DISTINCT p) AS n, CAST(sum(m) AS BIGINT) AS n_rows FROM t GROUP BY layer"""


@query(_REC.format(p="(v >> (5 - layer))"))
def cte_recursive(spark, sf):
    table(spark, sf, "lineitem").createOrReplaceTempView("cube_lineitem")
    return spark.sql(_REC.format(p="shiftright(v, CAST(5 - layer AS INT))").replace("FROM lineitem", "FROM cube_lineitem"))


@query()
def sample_cut(spark, sf):
    """A sample of all rows, and one with a share of its own for each flag."""
    li = table(spark, sf, "lineitem")
    by_flag = li.sampleBy("l_returnflag", {"A": 0.2, "N": 0.05, "R": 0.1}, 7).groupBy("l_returnflag").agg(F.count("*").alias("n"))
    return li.sample(0.1, 7).agg(F.count("*").alias("n")).select(F.lit("all").alias("part"), "n").unionByName(by_flag.select(F.col("l_returnflag").alias("part"), "n"))


@query("SELECT l_returnflag, 16 - length(bin(bit_or(l_partkey) - bit_and(l_partkey))) AS shared FROM lineitem GROUP BY l_returnflag")
def udaf_common_prefix(spark, sf):
    @F.pandas_udf("long")
    def shared(v: pd.Series) -> int:
        first = int(v.iloc[0])
        differing = 0
        for x in v.unique():
            differing |= int(x) ^ first
        return 16 - differing.bit_length()

    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(shared("l_partkey").alias("shared"))
