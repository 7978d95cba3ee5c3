"""Queries of the operators around the methods: scans, functions, joins, aggregates, windows, sets, SQL, UDFs, streams."""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from runwise.functions import formulas as FM
from runwise.functions import udx
from runwise.operators import chunks as C
from runwise.operators import encode, profile, rows
from runwise.operators import tuples as TU
from runwise.plans.estimate import independent_frame
from runwise.session import fresh_path
from runwise.sources import io, synth, zipf_source
from runwise.sources.io import table
from runwise.streaming import events as SE

QUERIES: dict = {}
ORACLES: dict = {}


def add(name: str, f, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        ORACLES[name] = sql


# ---- sources and sinks ----
add("scan_lineitem_pruned", lambda s, d: table(s, d, "lineitem", ["l_returnflag", "l_tax"], "l_quantity > 45").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("cnt")),
    "SELECT l_returnflag, count(*)::BIGINT AS cnt FROM lineitem WHERE l_quantity > 45 GROUP BY 1")


def _formats(s, d):
    """One table through ORC, CSV, JSON and text and back."""
    n, out = table(s, d, "nation"), None
    schema = "n_nationkey int, n_name string, n_regionkey int"
    for fmt in ("orc", "csv", "json"):
        path = fresh_path(s, fmt)
        n.select("n_nationkey", "n_name", "n_regionkey").write.format(fmt).save(path)
        x = io.read(s, fmt, path, None if fmt == "orc" else schema).select(F.lit(fmt).alias("fmt"), F.col("n_nationkey").cast("int").alias("n_nationkey"), "n_name", F.col("n_regionkey").cast("int").alias("n_regionkey"))
        out = x if out is None else out.unionByName(x)
    path = fresh_path(s, "text")
    n.select("n_name").write.text(path)
    names = io.read(s, "text", path).select(F.lit("text").alias("fmt"), F.lit(None).cast("int").alias("n_nationkey"), F.col("value").alias("n_name"), F.lit(None).cast("int").alias("n_regionkey"))
    return out.unionByName(names)


add("format_roundtrip", _formats, "SELECT f AS fmt, n_nationkey::INT AS n_nationkey, n_name, n_regionkey::INT AS n_regionkey FROM nation, (SELECT unnest(['orc', 'csv', 'json']) AS f) UNION ALL SELECT 'text', NULL, n_name, NULL FROM nation")
add("file_row_order", lambda s, d: io.with_position(s.read.parquet(f"{d}/orders.parquet")).groupBy().agg(F.max("row_index").alias("last_row"), F.count(F.lit(1)).alias("cnt")).select((F.col("last_row") + 1 == F.col("cnt")).alias("dense"), "cnt"),
    "SELECT TRUE AS dense, count(*)::BIGINT AS cnt FROM orders")


def _zipf_source(s, d):
    zipf_source.register(s)
    df = s.read.format("zipf").option("rows", 20000).option("spec", "10:1,20:0").option("seed", 3).load()
    return df.groupBy("c1").agg(F.count(F.lit(1)).alias("cnt"))


add("zipf_data_source", _zipf_source)
add("zipf_generated_rows", lambda s, d: synth.zipf_table(s, 50000, [(10, 0.0), (100, 1.0)]).groupBy("c1").agg(F.count(F.lit(1)).alias("cnt")))


def _bucketed(s, d):
    name = "rw_orders_bucketed"
    s.sql(f"DROP TABLE IF EXISTS {name}")
    io.save_table(table(s, d, "orders").withColumn("o_orderdate", F.col("o_orderdate").cast("timestamp")), name, ["o_custkey"], 4, ["o_custkey"])
    return s.table(name).groupBy("o_custkey").agg(F.count(F.lit(1)).alias("cnt"))


add("bucketed_table", _bucketed, "SELECT o_custkey, count(*)::BIGINT AS cnt FROM orders GROUP BY 1")


def _reported(s, d):
    path = fresh_path(s, "report")
    io.report(table(s, d, "customer").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("cnt")), path)
    io.drain(table(s, d, "region"))
    return io.read(s, "csv", path, "c_mktsegment string, cnt long", header=True)


add("report_sink", _reported, "SELECT c_mktsegment, count(*)::BIGINT AS cnt FROM customer GROUP BY 1")

# ---- projection, filter, functions ----
add("segment_pivot", lambda s, d: table(s, d, "customer").groupBy("c_nationkey").pivot("c_mktsegment", ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]).agg(F.count(F.lit(1))).na.fill(0),
    "SELECT c_nationkey, " + ", ".join(f"(count(*) FILTER (c_mktsegment = '{x}'))::BIGINT AS \"{x}\"" for x in ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")) + " FROM customer GROUP BY 1")
add("filter_mix", lambda s, d: table(s, d, "lineitem").where("l_quantity BETWEEN 5 AND 30 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_tax IS NOT NULL AND NOT (l_discount <=> 0.05)").agg(F.count(F.lit(1)).alias("cnt"), F.round(F.sum("l_extendedprice"), 2).alias("total")),
    "SELECT count(*)::BIGINT AS cnt, round(sum(l_extendedprice), 2) AS total FROM lineitem WHERE l_quantity BETWEEN 5 AND 30 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_tax IS NOT NULL AND l_discount IS DISTINCT FROM 0.05")
add("math_estimate_terms", lambda s, d: table(s, d, "lineitem").select(F.col("l_quantity").cast("long").alias("id")).distinct().select("id", F.round(FM.expected_distinct(F.col("id").cast("double") * 1000, 50000), 3).alias("expected"), F.round(F.pow(F.col("id"), -0.5), 9).alias("w"), F.round(F.log("id"), 9).alias("ln"), F.round(F.sqrt("id"), 9).alias("root"),
    F.pmod(-F.col("id"), F.lit(7)).alias("pm"), F.floor(F.col("id") / 7).alias("fl"), F.ceil(F.col("id") / 7).alias("ce"), F.least(F.col("id"), F.lit(50)).alias("le"), F.greatest(F.col("id"), F.lit(50)).alias("gr")),
    "SELECT id, round(id * 1000 * (1 - pow(1 - 1.0::DOUBLE / (id * 1000), 50000)), 3) AS expected, round(pow(id::DOUBLE, -0.5), 9) AS w, round(ln(id), 9) AS ln, round(sqrt(id), 9) AS root, ((-id) % 7 + 7) % 7 AS pm, floor(id / 7)::BIGINT AS fl, ceil(id / 7)::BIGINT AS ce, least(id, 50) AS le, greatest(id, 50) AS gr FROM (SELECT DISTINCT l_quantity::BIGINT AS id FROM lineitem)")
add("string_functions", lambda s, d: table(s, d, "part").select("p_partkey", F.concat_ws("-", "p_brand", "p_type").alias("a"), F.substring("p_name", 1, 5).alias("b"), F.upper("p_name").alias("c"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("dd"), F.regexp_replace("p_name", "[aeiou]", "").alias("e"),
    F.split("p_name", " ")[0].alias("f"), F.md5("p_brand").alias("g"), F.length("p_name").alias("h"), F.regexp_extract("p_brand", r"(\d+)", 1).alias("i"), F.trim(F.concat(F.lit(" "), "p_type", F.lit("  "))).alias("j"), F.conv(F.substring(F.md5("p_name"), 1, 6), 16, 10).cast("long").alias("k")),
    "SELECT p_partkey, concat_ws('-', p_brand, p_type) AS a, substr(p_name, 1, 5) AS b, upper(p_name) AS c, lpad(p_size::VARCHAR, 4, '0') AS dd, regexp_replace(p_name, '[aeiou]', '', 'g') AS e, string_split(p_name, ' ')[1] AS f, md5(p_brand) AS g, length(p_name)::INT AS h, regexp_extract(p_brand, '(\\d+)', 1) AS i, trim(' ' || p_type || '  ') AS j, cast('0x' || substr(md5(p_name), 1, 6) AS BIGINT) AS k FROM part")
add("date_functions", lambda s, d: table(s, d, "lineitem").select(F.year("l_shipdate").alias("y"), F.month("l_shipdate").alias("m"), F.date_trunc("month", "l_shipdate").cast("date").alias("mon"), F.datediff(F.col("l_shipdate").cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.date_add(F.col("l_shipdate").cast("date"), 30).alias("later"), F.dayofweek("l_shipdate").alias("dow"), F.quarter("l_shipdate").alias("q")).groupBy("y", "q").agg(F.count(F.lit(1)).alias("cnt"), F.sum("days").alias("days"), F.max("later").alias("later"), F.min("mon").alias("mon"), F.sum("dow").alias("dow")),
    "SELECT year(l_shipdate)::INT AS y, quarter(l_shipdate)::INT AS q, count(*)::BIGINT AS cnt, sum(date_diff('day', DATE '1992-01-01', l_shipdate::DATE))::BIGINT AS days, max(l_shipdate::DATE + 30) AS later, min(date_trunc('month', l_shipdate)::DATE) AS mon, sum(dayofweek(l_shipdate) + 1)::BIGINT AS dow FROM lineitem GROUP BY 1, 2")
add("array_functions", lambda s, d: table(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 4).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"),
    F.round(F.element_at("embedding", 1).cast("double"), 5).alias("first"), F.size(F.slice("embedding", 2, 3)).alias("three"), F.round(F.array_max("embedding").cast("double"), 5).alias("top")),
    "SELECT vec_id, len(embedding)::INT AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS sq, len(list_filter(embedding, lambda x: x > 0))::INT AS pos, round(embedding[1]::DOUBLE, 5) AS first, len(embedding[2:4])::INT AS three, round(list_max(embedding)::DOUBLE, 5) AS top FROM embeddings")
add("map_value_counts", lambda s, d: table(s, d, "customer").groupBy("c_nationkey", "c_mktsegment").agg(F.count(F.lit(1)).alias("n")).groupBy("c_nationkey").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("c_mktsegment", "n")))).alias("m")).select("c_nationkey", F.size("m").alias("keys"), F.coalesce(F.try_element_at("m", F.lit("BUILDING")), F.lit(0)).alias("building"), F.array_join(F.map_keys("m"), ",").alias("names")),
    "SELECT c_nationkey, count(DISTINCT c_mktsegment)::INT AS keys, (count(*) FILTER (c_mktsegment = 'BUILDING'))::BIGINT AS building, string_agg(DISTINCT c_mktsegment, ',' ORDER BY c_mktsegment) AS names FROM customer GROUP BY 1")
add("json_functions", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("k2"), F.variant_get(F.parse_json("props"), "$.k", "int").alias("k3"), F.to_json(F.struct(F.col("event_type").alias("t"))).alias("j")),
    "SELECT event_id, (props::JSON ->> '$.k')::INT AS k, (props::JSON ->> '$.k')::INT AS k2, (props::JSON ->> '$.k')::INT AS k3, '{\"t\":\"' || event_type || '\"}' AS j FROM events")
add("bit_functions", lambda s, d: table(s, d, "orders").select(F.col("o_orderkey").alias("id")).select("id", F.bit_count("id").alias("bits"), F.shiftleft("id", 2).alias("sl"), F.shiftright("id", 1).alias("sr"), F.col("id").bitwiseAND(F.lit(12)).alias("a"), F.col("id").bitwiseOR(F.lit(3)).alias("o"), F.col("id").bitwiseXOR(F.lit(5)).alias("x")),
    "SELECT id, bit_count(id)::INT AS bits, id << 2 AS sl, id >> 1 AS sr, id & 12 AS a, id | 3 AS o, xor(id, 5) AS x FROM (SELECT o_orderkey AS id FROM orders)")
add("conditional_functions", lambda s, d: table(s, d, "lineitem").select(F.when(F.col("l_quantity") < 10, "few").when(F.col("l_quantity") < 40, "some").otherwise("many").alias("q"), F.coalesce(F.nullif(F.col("l_tax"), F.lit(0.0)), F.lit(-1.0)).alias("t")).groupBy("q").agg(F.count(F.lit(1)).alias("cnt"), F.count_if(F.col("t") < 0).alias("untaxed")),
    "SELECT CASE WHEN l_quantity < 10 THEN 'few' WHEN l_quantity < 40 THEN 'some' ELSE 'many' END AS q, count(*)::BIGINT AS cnt, (count(*) FILTER (l_tax = 0))::BIGINT AS untaxed FROM lineitem GROUP BY 1")

# ---- joins ----


def _join_codes(s, d):
    p = table(s, d, "part")
    codes = encode.rank_codes(p, ["p_brand"]).select(F.col("value").alias("p_brand"), "code")
    return p.join(F.broadcast(codes), "p_brand").select("p_partkey", "code")


add("join_codes", _join_codes, "SELECT p_partkey, dense_rank() OVER (ORDER BY p_brand)::BIGINT AS code FROM part")
add("join_shuffle_hash", lambda s, d: table(s, d, "orders").join(table(s, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("cnt"), F.round(F.sum("o_totalprice"), 2).alias("total")),
    "SELECT c_mktsegment, count(*)::BIGINT AS cnt, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
add("join_sort_merge", lambda s, d: table(s, d, "lineitem").hint("merge").join(table(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus", "l_returnflag").agg(F.count(F.lit(1)).alias("cnt")),
    "SELECT o_orderstatus, l_returnflag, count(*)::BIGINT AS cnt FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2")


def _theta(s, d):
    """Range join against the ends of a Zipf distribution's parts, bucketed so that it is an equi-join."""
    t = synth.thresholds(20, 1.0)
    ends = s.createDataFrame([(j + 1, lo, hi) for j, (lo, hi) in enumerate(zip([0, *t[:-1]], t, strict=True))], "code int, lo long, hi long")
    width = synth.SPACE // 256
    parts = ends.select("code", "lo", "hi", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))).alias("b"))
    u = table(s, d, "events", ["event_id"]).withColumn("u", synth.draw(F.col("event_id"), "c1")).withColumn("b", F.floor(F.col("u") / width))
    return u.join(F.broadcast(parts), "b").where("u >= lo and u < hi").select("event_id", "code")


add("range_join_zipf", _theta, f"SELECT id AS event_id, c1 AS code FROM ({synth.derived_sql('events', 'event_id', [(20, 1.0)])})")


def _asof(s, d):
    """The last order dated at or before each event, by a union and a running last value per customer."""
    e = table(s, d, "events").select(F.col("user_id").alias("who"), F.col("ts").alias("at"), "event_id", F.lit(None).cast("long").alias("o_orderkey"), F.lit(1).alias("side"))
    o = table(s, d, "orders").select(F.col("o_custkey").alias("who"), F.col("o_orderdate").alias("at"), F.lit(None).cast("long").alias("event_id"), "o_orderkey", F.lit(0).alias("side"))
    w = Window.partitionBy("who").orderBy("at", "side", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return o.unionByName(e).withColumn("last_order", F.last("o_orderkey", ignorenulls=True).over(w)).where("side = 1").select("event_id", "last_order")


add("asof_event_order", _asof, "SELECT e.event_id, (SELECT o.o_orderkey FROM orders o WHERE o.o_custkey = e.user_id AND o.o_orderdate <= e.ts ORDER BY o.o_orderdate DESC, o.o_orderkey DESC LIMIT 1) AS last_order FROM events e")
add("outer_missing_values", lambda s, d: table(s, d, "nation").join(table(s, d, "supplier").groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("cnt")), F.col("n_nationkey") == F.col("s_nationkey"), "full_outer").select("n_nationkey", F.coalesce("cnt", F.lit(0)).alias("cnt")),
    "SELECT n_nationkey, coalesce(cnt, 0)::BIGINT AS cnt FROM nation FULL JOIN (SELECT s_nationkey, count(*) AS cnt FROM supplier GROUP BY 1) ON n_nationkey = s_nationkey")
add("left_right_outer", lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").agg(F.count(F.lit(1)).alias("l"), F.count("o_orderkey").alias("lo")).crossJoin(
    table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "right").agg(F.count(F.lit(1)).alias("r"), F.count("c_custkey").alias("rc"))),
    "SELECT * FROM (SELECT count(*)::BIGINT AS l, count(o_orderkey)::BIGINT AS lo FROM customer LEFT JOIN orders ON c_custkey = o_custkey), (SELECT count(*)::BIGINT AS r, count(c_custkey)::BIGINT AS rc FROM customer RIGHT JOIN orders ON c_custkey = o_custkey)")
add("semi_observed_tuples", lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("cnt")),
    "SELECT c_mktsegment, count(*)::BIGINT AS cnt FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders) GROUP BY 1")


def _possible(s, d):
    li = table(s, d, "lineitem")
    return li.select("l_tax").distinct().crossJoin(F.broadcast(li.select("l_discount").distinct())).crossJoin(F.broadcast(li.select("l_linenumber").distinct()))


add("anti_missing_tuples", lambda s, d: _possible(s, d).join(table(s, d, "lineitem").where("l_quantity < 3"), ["l_tax", "l_discount", "l_linenumber"], "left_anti").agg(F.count(F.lit(1)).alias("missing")),
    "SELECT count(*)::BIGINT AS missing FROM (SELECT DISTINCT l_tax t FROM lineitem), (SELECT DISTINCT l_discount di FROM lineitem), (SELECT DISTINCT l_linenumber n FROM lineitem) WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_quantity < 3 AND l_tax = t AND l_discount = di AND l_linenumber = n)")
add("star_join", lambda s, d: table(s, d, "orders").join(F.broadcast(table(s, d, "customer")), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "o_orderpriority").agg(F.count(F.lit(1)).alias("cnt")),
    "SELECT r_name, o_orderpriority, count(*)::BIGINT AS cnt FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")

# ---- aggregation ----
add("listagg_values", lambda s, d: table(s, d, "nation").join(table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names")),
    "SELECT r_name, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
add("cardinalities_lineitem", lambda s, d: table(s, d, "lineitem").agg(*[F.count_distinct(c).alias(c) for c in ("l_tax", "l_discount", "l_quantity", "l_suppkey")]),
    "SELECT " + ", ".join(f"count(DISTINCT {c})::BIGINT AS {c}" for c in ("l_tax", "l_discount", "l_quantity", "l_suppkey")) + " FROM lineitem")
add("approx_cardinalities", lambda s, d: table(s, d, "lineitem").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("hll"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey", F.lit(14))).alias("sketch"), F.theta_sketch_estimate(F.theta_sketch_agg("l_orderkey")).alias("theta"), F.count_distinct("l_orderkey").alias("exact")))
add("grouping_sets_tuples", lambda s, d: (table(s, d, "part").createOrReplaceTempView("rw_part"), s.sql("SELECT p_type, p_brand, grouping_id(p_type, p_brand) AS gid, count(*) AS cnt FROM rw_part GROUP BY GROUPING SETS ((p_type, p_brand), (p_type), (p_brand), ())"))[1],
    "SELECT p_type, p_brand, grouping_id(p_type, p_brand)::BIGINT AS gid, count(*)::BIGINT AS cnt FROM part GROUP BY GROUPING SETS ((p_type, p_brand), (p_type), (p_brand), ())")
add("rollup_tuples", lambda s, d: table(s, d, "lineitem").rollup("l_linestatus", "l_returnflag", "l_linenumber").agg(F.count(F.lit(1)).alias("cnt"), F.grouping_id().alias("gid")),
    "SELECT l_linestatus, l_returnflag, l_linenumber, count(*)::BIGINT AS cnt, grouping_id(l_linestatus, l_returnflag, l_linenumber)::BIGINT AS gid FROM lineitem GROUP BY ROLLUP (l_linestatus, l_returnflag, l_linenumber)")
add("cube_tuples", lambda s, d: table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("cnt")), "SELECT o_orderstatus, o_orderpriority, count(*)::BIGINT AS cnt FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
add("conditional_aggregates", lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_tax") > 0.04).alias("high"), F.sum(F.when(F.col("l_discount") == 0, 1).otherwise(0)).alias("undiscounted"), F.bool_or(F.col("l_quantity") > 49).alias("any50")),
    "SELECT l_returnflag, (count(*) FILTER (l_tax > 0.04))::BIGINT AS high, (count(*) FILTER (l_discount = 0))::BIGINT AS undiscounted, bool_or(l_quantity > 49) AS any50 FROM lineitem GROUP BY 1")
add("mode_values", lambda s, d: table(s, d, "documents").groupBy("lang").agg(F.min_by("doc_id", F.struct("n_chars", "doc_id")).alias("shortest"), F.max_by("doc_id", F.struct("n_chars", "doc_id")).alias("longest"), F.max("n_chars").alias("most")),
    "SELECT lang, arg_min(doc_id, {'a': n_chars, 'b': doc_id}) AS shortest, arg_max(doc_id, {'a': n_chars, 'b': doc_id}) AS longest, max(n_chars) AS most FROM documents GROUP BY 1")
add("mode_of_columns", lambda s, d: table(s, d, "documents").agg(F.mode("lang").alias("lang")), "SELECT mode(lang) AS lang FROM documents")
add("statistics", lambda s, d: table(s, d, "part").groupBy("p_type").agg(F.round(F.avg("p_retailprice"), 4).alias("mean"), F.round(F.stddev("p_retailprice"), 4).alias("sd"), F.round(F.var_pop("p_size"), 6).alias("var"), F.round(F.corr("p_size", "p_retailprice"), 6).alias("corr"), F.round(F.percentile("p_retailprice", F.lit(0.5)), 4).alias("med")),
    "SELECT p_type, round(avg(p_retailprice), 4) AS mean, round(stddev(p_retailprice), 4) AS sd, round(var_pop(p_size), 6) AS var, round(corr(p_size, p_retailprice), 6) AS corr, round(quantile_cont(p_retailprice, 0.5), 4) AS med FROM part GROUP BY 1")

# ---- windows, sorting, sets ----
_seg = lambda: Window.partitionBy("c_mktsegment").orderBy("c_custkey")
add("chunks_by_segment", lambda s, d: table(s, d, "customer").withColumn("p", F.lag("c_nationkey").over(_seg())).withColumn("nx", F.lead("c_nationkey").over(_seg())).groupBy("c_mktsegment").agg(F.count_if(F.col("p").isNull() | (F.col("p") != F.col("c_nationkey"))).alias("chunks"), F.count("nx").alias("followed")),
    "SELECT c_mktsegment, (count(*) FILTER (p IS NULL OR p <> c_nationkey))::BIGINT AS chunks, count(nx)::BIGINT AS followed FROM (SELECT *, lag(c_nationkey) OVER w AS p, lead(c_nationkey) OVER w AS nx FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_custkey)) GROUP BY 1")
_br = lambda: Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")
_bs = lambda: Window.partitionBy("p_brand").orderBy("p_size")
add("window_ranks", lambda s, d: table(s, d, "part").select("p_partkey", F.row_number().over(_br()).alias("rn"), F.rank().over(_bs()).alias("rk"), F.dense_rank().over(_bs()).alias("dr"), F.ntile(4).over(_br()).alias("nt"), F.round(F.percent_rank().over(_bs()), 9).alias("pr"), F.round(F.cume_dist().over(_bs()), 9).alias("cd")),
    "SELECT p_partkey, row_number() OVER a::INT AS rn, rank() OVER b::INT AS rk, dense_rank() OVER b::INT AS dr, ntile(4) OVER a::INT AS nt, round(percent_rank() OVER b, 9) AS pr, round(cume_dist() OVER b, 9) AS cd FROM part WINDOW a AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), b AS (PARTITION BY p_brand ORDER BY p_size)")


def _cdf(s, d):
    v = TU.marginals(table(s, d, "lineitem"), ["l_tax", "l_discount"])
    w = Window.partitionBy("column").orderBy(F.col("value").cast("double")).rowsBetween(Window.unboundedPreceding, 0)
    return v.select("column", F.col("value").cast("double").alias("value"), F.round(F.sum("p").over(w), 9).alias("f"))


add("value_cdf", _cdf, " UNION ALL ".join(f"SELECT '{c}' AS \"column\", {c} AS value, round(sum(n::DOUBLE / (SELECT count(*) FROM lineitem)) OVER (ORDER BY {c}), 9) AS f FROM (SELECT {c}, count(*) AS n FROM lineitem GROUP BY 1)" for c in ("l_tax", "l_discount")))
add("range_frame_events", lambda s, d: table(s, d, "events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.unix_seconds(F.col("ts").cast("timestamp"))).rangeBetween(-86400, 0)).alias("last_day")),
    "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts)) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW)::BIGINT AS last_day FROM events")
_fl = lambda: Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
_all = lambda: _fl().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
add("first_last_values", lambda s, d: table(s, d, "orders").select("o_orderkey", F.first("o_orderkey").over(_all()).alias("f"), F.last("o_orderkey").over(_all()).alias("l"), F.nth_value("o_orderkey", 2).over(_all()).alias("second"), F.last(F.when(F.col("o_orderstatus") == "F", F.col("o_orderkey")), ignorenulls=True).over(_fl()).alias("last_f")),
    "SELECT o_orderkey, first_value(o_orderkey) OVER a AS f, last_value(o_orderkey) OVER a AS l, nth_value(o_orderkey, 2) OVER a AS second, last_value(CASE WHEN o_orderstatus = 'F' THEN o_orderkey END IGNORE NULLS) OVER b AS last_f FROM orders WINDOW a AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), b AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
add("sort_lexicographic", lambda s, d: rows.with_positions(table(s, d, "orders", ["o_orderstatus", "o_orderpriority", "o_orderkey"]), ["o_orderstatus", "o_orderpriority", "o_orderkey"]).select("o_orderkey", "pos"),
    "SELECT o_orderkey, (row_number() OVER (ORDER BY o_orderstatus, o_orderpriority, o_orderkey) - 1)::BIGINT AS pos FROM orders")
add("topk_tuples", lambda s, d: table(s, d, "lineitem").groupBy("l_quantity", "l_tax").agg(F.count(F.lit(1)).alias("cnt")).orderBy(F.desc("cnt"), "l_quantity", "l_tax").limit(10), "SELECT l_quantity, l_tax, count(*)::BIGINT AS cnt FROM lineitem GROUP BY 1, 2 ORDER BY 3 DESC, 1, 2 LIMIT 10")
add("offset_page", lambda s, d: table(s, d, "customer", ["c_custkey"]).orderBy("c_custkey").offset(20).limit(5), "SELECT c_custkey FROM customer ORDER BY 1 LIMIT 5 OFFSET 20")
add("topk_values_per_column", lambda s, d: profile.ranked(table(s, d, "part"), ["p_type", "p_brand"]).where("rnk <= 3").select("column", "value", "cnt", "rnk"),
    " UNION ALL ".join(f"SELECT * FROM (SELECT '{c}' AS \"column\", {c} AS value, count(*)::BIGINT AS cnt, row_number() OVER (ORDER BY count(*) DESC, {c})::INT AS rnk FROM part GROUP BY {c}) WHERE rnk <= 3" for c in ("p_type", "p_brand")))
add("sample_rows", lambda s, d: table(s, d, "lineitem").sample(0.1, 7).agg(F.count(F.lit(1)).alias("cnt")))
add("sample_stratified", lambda s, d: table(s, d, "documents").sampleBy("lang", {"en": 0.1, "fr": 0.5, "de": 0.5, "es": 0.5}, 7).groupBy("lang").agg(F.count(F.lit(1)).alias("cnt")))


def _sample_extrapolated(s, d):
    """Distinct prefixes of the table from marginals of a tenth of it: approximate, rare values may be missing."""
    df = table(s, d, "lineitem", ["l_linestatus", "l_returnflag", "l_tax", "l_discount"])
    cols = df.columns
    m = TU.marginals(df.sample(0.1, 7), cols)
    cs = [r.c for r in m.groupBy("k").agg(F.count(F.lit(1)).alias("c")).orderBy("k").collect()]
    return independent_frame(m, cs, df.count()).withColumn("approx", F.lit(True))


add("sample_extrapolation", _sample_extrapolated)
add("union_columns", lambda s, d: table(s, d, "customer").select(F.lit("c").alias("src"), F.col("c_nationkey").alias("k"), F.col("c_mktsegment").alias("seg")).unionByName(table(s, d, "supplier").select(F.lit("s").alias("src"), F.col("s_nationkey").alias("k")), allowMissingColumns=True).groupBy("src", "seg").agg(F.count(F.lit(1)).alias("cnt")),
    "SELECT 'c' AS src, c_mktsegment AS seg, count(*)::BIGINT AS cnt FROM customer GROUP BY 2 UNION ALL SELECT 's', NULL, count(*)::BIGINT FROM supplier")
_early, _late = "l_shipdate < TIMESTAMP '1995-01-01'", "l_shipdate >= TIMESTAMP '1995-01-01'"
add("intersect_tuples", lambda s, d: table(s, d, "lineitem").where(_early).select("l_tax", "l_discount", "l_quantity").intersect(table(s, d, "lineitem").where(_late).select("l_tax", "l_discount", "l_quantity")).agg(F.count(F.lit(1)).alias("cnt")),
    f"SELECT count(*)::BIGINT AS cnt FROM (SELECT l_tax, l_discount, l_quantity FROM lineitem WHERE {_early} INTERSECT SELECT l_tax, l_discount, l_quantity FROM lineitem WHERE {_late})")
add("intersect_all_tuples", lambda s, d: table(s, d, "lineitem").where(_early).select("l_tax", "l_quantity").intersectAll(table(s, d, "lineitem").where(_late).select("l_tax", "l_quantity")).agg(F.count(F.lit(1)).alias("cnt")),
    f"SELECT count(*)::BIGINT AS cnt FROM (SELECT l_tax, l_quantity FROM lineitem WHERE {_early} INTERSECT ALL SELECT l_tax, l_quantity FROM lineitem WHERE {_late})")
add("except_missing_tuples", lambda s, d: _possible(s, d).select("l_tax", "l_discount", "l_linenumber").exceptAll(table(s, d, "lineitem").where("l_quantity < 3").select("l_tax", "l_discount", "l_linenumber").distinct()).agg(F.count(F.lit(1)).alias("missing")), ORACLES["anti_missing_tuples"])
add("except_tuples", lambda s, d: table(s, d, "lineitem").where(_early).select("l_tax", "l_quantity", "l_discount").subtract(table(s, d, "lineitem").where(_late).select("l_tax", "l_quantity", "l_discount")).agg(F.count(F.lit(1)).alias("cnt")),
    f"SELECT count(*)::BIGINT AS cnt FROM (SELECT l_tax, l_quantity, l_discount FROM lineitem WHERE {_early} EXCEPT SELECT l_tax, l_quantity, l_discount FROM lineitem WHERE {_late})")
add("distinct_prefixes", lambda s, d: table(s, d, "lineitem", ["l_linestatus", "l_returnflag", "l_tax"]).distinct(), "SELECT DISTINCT l_linestatus, l_returnflag, l_tax FROM lineitem")
add("drop_duplicates", lambda s, d: table(s, d, "lineitem").dropDuplicates(["l_orderkey", "l_linenumber"]).agg(F.count(F.lit(1)).alias("cnt")), "SELECT count(*)::BIGINT AS cnt FROM (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem)")

# ---- SQL text, UDFs ----


def _sql(views, text):
    def run(s, d):
        for v in views:
            table(s, d, v).createOrReplaceTempView(f"rw_{v}")
        return s.sql(text)

    return run


add("sql_estimate_recursive", lambda s, d: s.sql("""WITH RECURSIVE cards(k, c) AS (VALUES (1, 10), (2, 20), (3, 40), (4, 60), (5, 80), (6, 100)), pre(k, space) AS (
    SELECT 1, CAST(10 AS DOUBLE) UNION ALL SELECT p.k + 1, p.space * c.c FROM pre p JOIN cards c ON c.k = p.k + 1 WHERE p.k < 6)
    SELECT k, space, round(-expm1(1000000 * log1p(-1 / space)) * space, 2) AS t_k FROM pre"""),
    """WITH RECURSIVE cards(k, c) AS (VALUES (1, 10), (2, 20), (3, 40), (4, 60), (5, 80), (6, 100)), pre(k, space) AS (SELECT 1, 10::DOUBLE UNION ALL SELECT p.k + 1, p.space * c.c FROM pre p JOIN cards c ON c.k = p.k + 1)
    SELECT k, space, round(space * (1 - exp(1000000 * (-1 / space - 1 / (2 * space * space) - 1 / (3 * pow(space, 3)) - 1 / (4 * pow(space, 4)) - 1 / (5 * pow(space, 5)) - 1 / (6 * pow(space, 6)))))  , 2) AS t_k FROM pre""")
add("sql_subqueries", _sql(["orders", "customer"], """SELECT c_mktsegment, count(*) AS cnt FROM rw_customer c WHERE EXISTS (SELECT 1 FROM rw_orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'F')
    AND c_acctbal > (SELECT avg(c_acctbal) FROM rw_customer) AND c_nationkey IN (SELECT c_nationkey FROM rw_customer WHERE c_acctbal > 9000)
    AND (SELECT count(*) FROM rw_orders o WHERE o.o_custkey = c.c_custkey) > 3 GROUP BY c_mktsegment"""),
    """SELECT c_mktsegment, count(*)::BIGINT AS cnt FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'F')
    AND c_acctbal > (SELECT avg(c_acctbal) FROM customer) AND c_nationkey IN (SELECT c_nationkey FROM customer WHERE c_acctbal > 9000)
    AND (SELECT count(*) FROM orders o WHERE o.o_custkey = c.c_custkey) > 3 GROUP BY c_mktsegment""")


def _sql_udf(s, d):
    FM.register_sql(s)
    return s.sql("SELECT id, rw_runs(id * 10.0D, 7) AS runs, round(rw_expected_distinct(id * 1000.0D, 5000), 3) AS t, round(rw_mu(1 / (id + 1.0D)), 9) AS mu FROM range(1, 50)")


add("sql_udf_runs", _sql_udf, "SELECT id, 2 * id * 10.0::DOUBLE + 7 - 2 AS runs, round(id * 1000 * (1 - pow(1 - 1.0::DOUBLE / (id * 1000), 5000)), 3) AS t, round((1.0::DOUBLE / (id + 1)) / (1 - 1.0::DOUBLE / (id + 1)), 9) AS mu FROM range(1, 50) t(id)")


def _udtf(text):
    def run(s, d):
        udx.register(s)
        return s.sql(text)

    return run


add("udtf_zipf_pmf", _udtf("SELECT j, round(p, 9) AS p FROM zipf_pmf(20, 1.5D)"), "SELECT j::INT AS j, round(pow(j::DOUBLE, -1.5) / sum(pow(j::DOUBLE, -1.5)) OVER (), 9) AS p FROM range(1, 21) t(j)")
add("udtf_estimate_runs", _udtf("""SELECT k, `column`, round(t_k, 1) AS t_k, round(runs, 1) AS runs FROM estimate_runs('{"a": [10, 0], "b": [20, 0], "c": [40, 0]}', 1000000D, 'uniform', 'none')"""),
    "SELECT k, c AS \"column\", round(m * (1 - pow(1 - 1.0::DOUBLE / m, 1000000)), 1) AS t_k, round(2 * m * (1 - pow(1 - 1.0::DOUBLE / m, 1000000)) + n - 2, 1) AS runs FROM (VALUES (1, 'a', 10, 10), (2, 'b', 20, 200), (3, 'c', 40, 8000)) t(k, c, n, m)")
add("udtf_order_advice", _udtf("""SELECT * FROM order_advice('{"a": [100, 0], "b": [20, 2], "c": [20, 0]}', 100000D)"""))


def _udaf(s, d):
    udx.register(s)
    profile.ranked(table(s, d, "documents"), ["lang", "source"]).createOrReplaceTempView("rw_ranked")
    return s.sql("SELECT `column`, round(rw_zipf_mle(cast(cnt AS double)), 6) AS z FROM rw_ranked GROUP BY `column`")


add("udaf_zipf_mle", _udaf)


def _codec(s, d):
    """Real bytes of the word-aligned code, bitmap by bitmap: bounded interval lists of a small table."""
    udx.register(s)
    df = table(s, d, "orders", ["o_orderstatus", "o_orderpriority"])
    lists = C.list_chunks(df, ["o_orderstatus", "o_orderpriority"]).groupBy("column", "value").agg(F.sort_array(F.collect_list(F.struct("start", "len"))).alias("x"))
    lists.select("column", "value", F.col("x.start").alias("st"), F.col("x.len").alias("ln"), F.lit(df.count()).alias("n")).createOrReplaceTempView("rw_lists")
    return s.sql("SELECT `column`, value, octet_length(rw_word_encode(st, ln, n)) AS bytes FROM rw_lists")


add("codec_bytes", _codec)

# ---- streams over events, with batch twins ----


def _stream(s, d, files=4, watermark="1 hour"):
    return SE.stream(s, SE.split_events(table(s, d, "events"), files), watermark)


def _stream_windows(size, slide=None):
    def run(s, d):
        out = SE.finish(SE.window_profile(_stream(s, d), size, slide), "complete")
        return out.select(F.col("w_start").cast("timestamp_ntz").alias("w_start"), "event_type", "cnt")

    return run


add("stream_tumbling", _stream_windows("1 day"), "SELECT date_trunc('day', ts)::TIMESTAMP AS w_start, event_type, count(*)::BIGINT AS cnt FROM events GROUP BY 1, 2")
add("stream_sliding", _stream_windows("2 days", "1 day"), "SELECT date_trunc('day', ts)::TIMESTAMP - to_days(b) AS w_start, event_type, count(*)::BIGINT AS cnt FROM events, (SELECT unnest([0, 1]) AS b) GROUP BY 1, 2")
add("stream_window_runs", lambda s, d: _rounded_runs(SE.window_runs(SE.finish(SE.window_profile(_stream(s, d), "1 day"), "complete"))),
    """WITH p AS (SELECT date_trunc('day', ts)::TIMESTAMP AS w_start, event_type, count(*) AS cnt FROM events GROUP BY 1, 2), t AS (SELECT w_start, sum(cnt) AS n, count(*) AS c, sum(cnt * cnt) AS sq FROM p GROUP BY 1)
    SELECT w_start, n::BIGINT AS n, c, round(sq::DOUBLE / (n * n), 9) AS sum_p2, 3 * c - 2 AS sorted_runs, round(2 * (1 + (n - 1) * (1 - sq::DOUBLE / (n * n))) + c - 2, 3) AS random_runs FROM t""")


def _rounded_runs(df: DataFrame) -> DataFrame:
    return df.select(F.col("w_start").cast("timestamp_ntz").alias("w_start"), "n", "c", F.round("sum_p2", 9).alias("sum_p2"), "sorted_runs", F.round("random_runs", 3).alias("random_runs"))


add("stream_sessions", lambda s, d: SE.finish(SE.session_counts(_stream(s, d)), "complete").groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("cnt").alias("n")),
    "WITH e AS (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM events) SELECT user_id, (count(*) FILTER (p IS NULL OR ts - p >= INTERVAL 6 HOUR))::BIGINT AS sessions, count(*)::BIGINT AS n FROM e GROUP BY 1")


def _late_rows(s, d):
    """Rows per day when the second half of the stream starts with rows far behind the watermark: those are left out."""
    ev = table(s, d, "events")
    mid = ev.agg(F.expr("percentile_approx(unix_seconds(cast(ts as timestamp)), 0.5)").alias("m")).first().m
    path = fresh_path(s, "late")
    t = F.unix_seconds(F.col("ts").cast("timestamp"))
    on_time, late = ev.where(t >= mid), ev.where(t < mid)
    on_time.coalesce(1).write.parquet(path)
    q = SE.stream(s, path, "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("cnt")).select(F.col("w.start").alias("w_start"), "cnt")
    out, state = fresh_path(s, "late-out"), fresh_path(s, "late-state")
    for extra in (None, late):
        if extra is not None:
            extra.coalesce(1).write.mode("append").parquet(path)
        x = q.writeStream.outputMode("update").foreachBatch(lambda b, i: b.withColumn("batch", F.lit(i)).write.mode("append").parquet(out)).option("checkpointLocation", state).trigger(availableNow=True).start()
        x.awaitTermination()
    got = s.read.parquet(out)
    return got.groupBy("w_start").agg(F.max("cnt").alias("cnt")).agg(F.sum("cnt").alias("counted")).crossJoin(ev.agg(F.count(F.lit(1)).alias("all_rows"))).select((F.col("counted") < F.col("all_rows")).alias("late_left_out"), "counted")


add("stream_late_rows", _late_rows)
add("stream_arrival_runs", lambda s, d: SE.finish(SE.arrival_runs(_stream(s, d, watermark=None), ["event_type"]), "update").groupBy("column").agg(F.max("n").alias("n"), F.max("chunks").alias("chunks"), F.max("c").alias("c"), F.max("runs").alias("runs")),
    "WITH e AS (SELECT event_type AS x, lag(event_type) OVER (ORDER BY ts) AS p FROM events), k AS (SELECT count(*) AS n, count(*) FILTER (p IS NULL OR p <> x) AS chunks, count(DISTINCT x) AS c FROM e) SELECT 'event_type' AS \"column\", n, chunks, c, 2 * chunks + c - 2 AS runs FROM k")


def _incremental(s, d):
    """Running column profile, merged micro-batch by micro-batch."""
    root = fresh_path(s, "profile")
    at = {"n": -1}

    def merge(batch, i):
        b = profile.values(batch, ["event_type", "user_id"])
        prev = s.read.parquet(f"{root}/{at['n']}") if at["n"] >= 0 else None
        SE.merge_profiles(prev, b).write.mode("overwrite").parquet(f"{root}/{i}")
        at["n"] = i

    SE.finish(_stream(s, d, watermark=None), "append", merge)
    return s.read.parquet(f"{root}/{at['n']}")


add("stream_incremental_profile", _incremental, "SELECT 'event_type' AS \"column\", event_type AS value, count(*)::BIGINT AS cnt FROM events GROUP BY 2 UNION ALL SELECT 'user_id', user_id::VARCHAR, count(*)::BIGINT FROM events GROUP BY 2")
add("stream_static_join", lambda s, d: SE.finish(SE.with_dictionary(_stream(s, d), encode.rank_codes(table(s, d, "events"), ["event_type"])).select("event_id", "code")), "SELECT event_id, dense_rank() OVER (ORDER BY event_type)::BIGINT AS code FROM events")


def _stream_pairs(s, d):
    path = SE.split_events(table(s, d, "events"))
    return SE.finish(SE.pairs_within(SE.stream(s, path), SE.stream(s, path), 7200))


add("stream_stream_join", _stream_pairs, "SELECT a.user_id, a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 7200 SECOND")


def _stream_dedup(s, d):
    path = SE.split_events(table(s, d, "events"))
    return SE.finish(SE.deduplicated(SE.stream(s, path).unionByName(SE.stream(s, path))).select("event_id"))


add("stream_dedup", _stream_dedup, "SELECT event_id FROM events")


def _stream_source(s, d):
    zipf_source.register(s)
    df = s.readStream.format("zipf").option("rows_per_batch", 500).option("spec", "10:1").load()
    out = fresh_path(s, "zipf-stream")
    q = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", fresh_path(s, "zipf-state")).trigger(once=True).start()
    q.awaitTermination()
    return s.read.schema("id long, c1 int").parquet(out).groupBy("c1").agg(F.count(F.lit(1)).alias("cnt"))


add("stream_zipf_source", _stream_source)
