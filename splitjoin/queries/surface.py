"""Queries of the operators around joins: scans, selections, joins of other kinds, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..fixtures import mix, read
from ..functions.hashing import P
from ..operators import joins as J
from ..operators import ranges
from ..plans import chooser
from ..sources import formats
from ..sources.tables import SCHEMAS
from . import sqltext as q

QUERIES: dict[str, tuple] = {}
c, lit = F.col, F.lit


def add(name, sql, fn):
    QUERIES[name] = (fn, sql)


def on(name, table, sql, fn):
    """A query over one table; ``{t}`` in the SQL is its name."""
    QUERIES[name] = (lambda s, d: fn(read(s, d, table)), sql.replace("{t}", table))


def one(df, *aggs):
    return df.agg(*aggs)




def n_rows():
    return F.count(lit(1)).alias("n")



# scans and formats -------------------------------------------------------------------------------------------

_SCAN = {
    "orders": "o_orderkey, o_custkey, o_totalprice", "lineitem": "l_orderkey, l_linenumber, l_quantity", "customer": "c_custkey, c_name", "part": "p_partkey, p_brand", "supplier": "s_suppkey, s_name",
    "nation": "n_nationkey, n_name", "region": "r_regionkey, r_name", "events": "event_id, user_id, value", "documents": "doc_id, lang, n_chars", "labels": "doc_id, quality, toxic", "pages": "page_id, url",
    "benchmark": "item_id, text", "embeddings": "vec_id, label", "conversations": "conv_id, turn, role",
}
for _t, _cols in _SCAN.items():
    assert _t in SCHEMAS
    on(f"q_scan_{_t}", _t, f"SELECT {_cols} FROM {{t}}", lambda df, cols=_cols: df.select(*cols.split(", ")))
for _k in ("parquet", "orc", "csv", "json"):
    on(f"q_io_{_k}", "orders", "SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice FROM {t}", lambda df, k=_k: formats.round_trip(df.select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice"), k))
on("q_io_text", "part", "SELECT p_name AS value FROM {t}", lambda df: formats.round_trip(df.select(c("p_name").alias("value")), "text"))
on("q_io_partitioned", "lineitem", "SELECT l_orderkey, l_linenumber, year(l_shipdate)::INT AS ship_year FROM {t} WHERE year(l_shipdate) = 1995", lambda df: formats.partitioned(df.select("l_orderkey", "l_linenumber", F.year("l_shipdate").alias("ship_year")), "ship_year").where("ship_year = 1995"))
on("q_io_bucketed", "orders", "SELECT o_orderkey, o_custkey FROM {t}", lambda df: chooser.bucketed(df.select("o_orderkey", "o_custkey"), "o_orderkey", 8))
add("q_io_values", "SELECT * FROM (VALUES (1::BIGINT, 'a'), (2::BIGINT, 'b')) t(k, v)", lambda s, d: s.createDataFrame([(1, "a"), (2, "b")], "k long, v string"))


def _catalog(s, d):
    read(s, d, "orders").createOrReplaceTempView("orders_view")
    return s.sql("SELECT o_orderkey, o_totalprice FROM orders_view WHERE o_totalprice > :least", args={"least": 100000.0})


add("q_io_catalog", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 100000", _catalog)
add("q_io_datasource", None, lambda s, d: formats.bench_source(s, 1000, 4))
on("q_update_rewrite", "orders", "SELECT o_orderkey, CASE WHEN o_orderkey % 10 = 0 THEN 'X' ELSE o_orderstatus END AS o_orderstatus FROM {t}", lambda df: formats.round_trip(df.select("o_orderkey", F.when(c("o_orderkey") % 10 == 0, "X").otherwise(c("o_orderstatus")).alias("o_orderstatus")), "parquet"))

# selections and projections ---------------------------------------------------------------------------------------

on("q_project", "orders", "SELECT o_orderkey, o_totalprice FROM {t}", lambda df: df.select("o_orderkey", "o_totalprice"))
on("q_project_expr", "lineitem", "SELECT l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) AS net, l_quantity + 1 AS q1 FROM {t}", lambda df: df.select("l_orderkey", "l_linenumber", (c("l_extendedprice") * (1 - c("l_discount"))).alias("net"), (c("l_quantity") + 1).alias("q1")))
on("q_rename_drop", "nation", "SELECT n_nationkey AS id, n_name AS name FROM {t}", lambda df: df.withColumnsRenamed({"n_nationkey": "id", "n_name": "name"}).drop("n_regionkey"))
on("q_cast", "orders", "SELECT o_orderkey, CAST(o_orderkey AS VARCHAR) AS s, CAST(o_orderkey AS DOUBLE) AS x, CAST(floor(o_totalprice) AS BIGINT) AS whole FROM {t}", lambda df: df.select("o_orderkey", c("o_orderkey").cast("string").alias("s"), c("o_orderkey").cast("double").alias("x"), F.floor("o_totalprice").cast("long").alias("whole")))
on("q_case_when", "orders", "SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 50000 THEN 'mid' ELSE 'low' END AS band FROM {t}", lambda df: df.select("o_orderkey", F.when(c("o_totalprice") > 200000, "high").when(c("o_totalprice") > 50000, "mid").otherwise("low").alias("band")))
add("q_coalesce", "SELECT doc_id, COALESCE(quality, -1) AS quality FROM documents LEFT JOIN labels USING (doc_id)", lambda s, d: read(s, d, "documents").select("doc_id").join(read(s, d, "labels").select("doc_id", "quality"), "doc_id", "left").select("doc_id", F.coalesce("quality", lit(-1)).alias("quality")))
on("q_filter_cmp", "orders", "SELECT o_orderkey FROM {t} WHERE o_totalprice >= 150000", lambda df: df.where("o_totalprice >= 150000").select("o_orderkey"))
on("q_filter_between", "orders", "SELECT o_orderkey FROM {t} WHERE o_orderkey BETWEEN 10 AND 500", lambda df: df.where(c("o_orderkey").between(10, 500)).select("o_orderkey"))
on("q_filter_in", "orders", "SELECT o_orderkey FROM {t} WHERE o_orderstatus IN ('F', 'P')", lambda df: df.where(c("o_orderstatus").isin("F", "P")).select("o_orderkey"))
on("q_filter_bool", "lineitem", "SELECT l_orderkey, l_linenumber FROM {t} WHERE (l_quantity < 5 OR l_discount > 0.05) AND NOT l_returnflag = 'R'", lambda df: df.where(((c("l_quantity") < 5) | (c("l_discount") > 0.05)) & ~(c("l_returnflag") == "R")).select("l_orderkey", "l_linenumber"))
add("q_filter_null", "SELECT doc_id FROM documents LEFT JOIN labels USING (doc_id) WHERE quality IS NULL", lambda s, d: read(s, d, "documents").select("doc_id").join(read(s, d, "labels").select("doc_id", "quality"), "doc_id", "left").where(c("quality").isNull()).select("doc_id"))
on("q_filter_like", "part", "SELECT p_partkey FROM {t} WHERE p_type LIKE '%A%'", lambda df: df.where(c("p_type").like("%A%")).select("p_partkey"))
on("q_filter_rlike", "pages", "SELECT page_id FROM {t} WHERE regexp_matches(url, '[0-9]+')", lambda df: df.where(c("url").rlike("[0-9]+")).select("page_id"))
on("q_filter_startswith", "pages", "SELECT page_id FROM {t} WHERE starts_with(url, 'https')", lambda df: df.where(c("url").startswith("https")).select("page_id"))
on("q_select_1pct", "orders", "SELECT o_orderkey FROM {t} WHERE o_orderkey % 100 = 7", lambda df: df.where(c("o_orderkey") % 100 == 7).select("o_orderkey"))
on("q_select_10pct", "orders", "SELECT o_orderkey FROM {t} WHERE o_orderkey % 10 = 7", lambda df: df.where(c("o_orderkey") % 10 == 7).select("o_orderkey"))
on("q_sample_hash", "orders", f"SELECT o_orderkey FROM {{t}} WHERE {q.mix('o_orderkey', 3)} < {P // 20}", lambda df: df.where(mix("o_orderkey", 3) < P // 20).select("o_orderkey"))

# joins of other kinds --------------------------------------------------------------------------------------------

for _name, _hint in (("merge", "merge"), ("shuffle_hash", "shuffle_hash"), ("broadcast", "broadcast"), ("nl", None)):
    def _hinted(s, d, hint=_hint):
        cust, o = read(s, d, "customer").select("c_custkey", "c_mktsegment"), read(s, d, "orders").select("o_orderkey", "o_custkey")
        if hint is None:  # nested loops: Spark's hint while pairs are few, then loops within blocks
            return J.nested_loop(cust.withColumnRenamed("c_custkey", "o_custkey"), o, ["o_custkey"], most=None).select("o_orderkey", "c_mktsegment")
        return o.join(cust.hint(hint) if hint != "broadcast" or cust.count() < 100_000 else cust, c("o_custkey") == c("c_custkey")).select("o_orderkey", "c_mktsegment")

    add(f"q_join_hint_{_name}", "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey", _hinted)
add("q_join_cross", "SELECT n_name, r_name FROM nation, region", lambda s, d: read(s, d, "nation").select("n_name").crossJoin(read(s, d, "region").select("r_name")))
add("q_join_theta", "SELECT item_id, doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)", lambda s, d: ranges.contains_join(read(s, d, "documents").select("doc_id", "text"), read(s, d, "benchmark").withColumnRenamed("text", "passage"), "text", "passage").select("item_id", "doc_id"))
add("q_join_range", "SELECT event_id, b.band FROM events JOIN (SELECT i AS band, i * 50.0 AS low, i * 50.0 + 75 AS high FROM range(10) t(i)) b ON value >= low AND value < high", lambda s, d: ranges.band_join(read(s, d, "events").select("event_id", "value"), s.range(10).select(c("id").alias("band"), (c("id") * 50.0).alias("low"), (c("id") * 50.0 + 75).alias("high")), "value", "low", "high", 25.0).select("event_id", "band"))
add("q_join_interval", "SELECT a.event_id, b.event_id AS other FROM events a JOIN events b ON a.user_id = b.user_id AND abs(epoch(a.ts) - epoch(b.ts)) <= 3600 AND a.event_id < b.event_id", lambda s, d: (lambda e: ranges.interval_join(e.select("user_id", "ts", "event_id"), e.select("user_id", c("ts").alias("ts2"), c("event_id").alias("other")), ["user_id"], "ts", "ts2", 3600).where("event_id < other").select("event_id", "other"))(read(s, d, "events")))
add("q_join_asof", "SELECT user_id, event_id, lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS last_value FROM events", lambda s, d: (lambda e: ranges.asof_join(e, e, ["user_id"], "ts", "event_id", "value").select("user_id", "event_id", "last_value"))(read(s, d, "events")))
add("q_join_null_safe", "SELECT a.k, a.v, b.w FROM (VALUES (1, 'a'), (NULL, 'b'), (2, 'c')) a(k, v) JOIN (VALUES (1, 'x'), (NULL, 'y')) b(k, w) ON a.k IS NOT DISTINCT FROM b.k", lambda s, d: (lambda a, b: a.join(b, a.k.eqNullSafe(b.k)).select(a.k, "v", "w"))(s.createDataFrame([(1, "a"), (None, "b"), (2, "c")], "k int, v string"), s.createDataFrame([(1, "x"), (None, "y")], "k int, w string")))
add("q_join_composite", "SELECT l_orderkey, l_linenumber, n, total FROM (SELECT l_orderkey, l_linenumber, count(*) AS n FROM lineitem GROUP BY 1, 2) JOIN (SELECT l_orderkey, l_linenumber, sum(l_quantity) AS total FROM lineitem GROUP BY 1, 2) USING (l_orderkey, l_linenumber)", lambda s, d: (lambda li: J.staged_bucket(li.groupBy("l_orderkey", "l_linenumber").agg(F.sum("l_quantity").alias("total")), li.groupBy("l_orderkey", "l_linenumber").agg(n_rows()), ["l_orderkey", "l_linenumber"]))(read(s, d, "lineitem")))
add("q_join_using", "SELECT doc_id, lang, quality FROM documents JOIN labels USING (doc_id)", lambda s, d: read(s, d, "documents").select("doc_id", "lang").join(read(s, d, "labels").select("doc_id", "quality"), "doc_id"))
add("q_join_self", "SELECT a.conv_id, count(*) AS n FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn < b.turn GROUP BY 1", lambda s, d: (lambda t: t.alias("a").join(t.alias("b"), (c("a.conv_id") == c("b.conv_id")) & (c("a.turn") < c("b.turn"))).groupBy(c("a.conv_id").alias("conv_id")).agg(n_rows()))(read(s, d, "conversations")))


def _lateral(s, d):
    for t in ("nation", "customer"):
        read(s, d, t).createOrReplaceTempView(f"{t}_v")
    return s.sql("SELECT n_nationkey, c_custkey, c_acctbal FROM nation_v, LATERAL (SELECT c_custkey, c_acctbal FROM customer_v WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 1)")


add("q_join_lateral", "SELECT c_nationkey AS n_nationkey, c_custkey, c_acctbal FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) = 1", _lateral)
add("q_join_star", "SELECT r_name, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1", lambda s, d: ranges.star_join(read(s, d, "lineitem").select("l_orderkey", "l_quantity"), [(read(s, d, "orders").select("o_orderkey", "o_custkey"), "l_orderkey", "o_orderkey"), (read(s, d, "customer").select("c_custkey", "c_nationkey"), "o_custkey", "c_custkey"), (read(s, d, "nation"), "c_nationkey", "n_nationkey"), (read(s, d, "region"), "n_regionkey", "r_regionkey")]).groupBy("r_name").agg(n_rows(), F.round(F.sum("l_quantity"), 2).alias("quantity")))
add("q_exists", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49)", lambda s, d: read(s, d, "orders").join(read(s, d, "lineitem").where("l_quantity > 49"), c("o_orderkey") == c("l_orderkey"), "left_semi").select("o_orderkey"))
add("q_not_exists", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)", lambda s, d: read(s, d, "orders").join(read(s, d, "lineitem"), c("o_orderkey") == c("l_orderkey"), "left_anti").select("o_orderkey"))


def _sql(text, *tables):
    def run(s, d):
        for t in tables:
            read(s, d, t).createOrReplaceTempView(t)
        return s.sql(text)

    return run


for _name, _text, _tables in (
    ("q_in_subquery", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)", ("customer", "orders")),
    ("q_scalar_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT max(o_totalprice) * 0.9 FROM orders)", ("orders",)),
    ("q_agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, CAST(grouping_id(o_orderstatus, o_orderpriority) AS BIGINT) AS g, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus, o_orderpriority), (o_orderstatus), ())", ("orders",)),
):
    add(_name, _text, _sql(_text, *_tables))

# aggregates -----------------------------------------------------------------------------------------------------

on("q_agg_global", "lineitem", "SELECT count(*) AS n, min(l_quantity) AS low, max(l_quantity) AS high, sum(l_orderkey)::BIGINT AS keys FROM {t}", lambda df: df.agg(n_rows(), F.min("l_quantity").alias("low"), F.max("l_quantity").alias("high"), F.sum("l_orderkey").alias("keys")))
on("q_agg_group", "lineitem", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_extendedprice), 2) AS price FROM {t} GROUP BY 1, 2", lambda df: df.groupBy("l_returnflag", "l_linestatus").agg(n_rows(), F.round(F.sum("l_extendedprice"), 2).alias("price")))
on("q_agg_having", "orders", "SELECT o_custkey, count(*) AS n FROM {t} GROUP BY 1 HAVING count(*) > 12", lambda df: df.groupBy("o_custkey").agg(n_rows()).where("n > 12"))
on("q_agg_filter", "lineitem", "SELECT l_returnflag, count(*) FILTER (WHERE l_quantity > 25) AS big FROM {t} GROUP BY 1", lambda df: df.groupBy("l_returnflag").agg(F.expr("count(*) FILTER (WHERE l_quantity > 25)").alias("big")))
on("q_agg_distinct", "orders", "SELECT count(DISTINCT o_custkey) AS customers FROM {t}", lambda df: df.agg(F.count_distinct("o_custkey").alias("customers")))
on("q_agg_multi_distinct", "lineitem", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM {t} GROUP BY 1", lambda df: df.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers")))
on("q_agg_rollup", "orders", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {t} GROUP BY ROLLUP (o_orderstatus, o_orderpriority)", lambda df: df.rollup("o_orderstatus", "o_orderpriority").agg(n_rows()))
on("q_agg_cube", "orders", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {t} GROUP BY CUBE (o_orderstatus, o_orderpriority)", lambda df: df.cube("o_orderstatus", "o_orderpriority").agg(n_rows()))
add("q_agg_pivot", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS \"F\", count(*) FILTER (WHERE o_orderstatus = 'O') AS \"O\" FROM orders GROUP BY 1", lambda s, d: read(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(lit(1))).na.fill(0))
on("q_agg_unpivot", "labels", "SELECT doc_id, 'quality' AS what, quality AS v FROM {t} UNION ALL SELECT doc_id, 'toxic', toxic FROM {t}", lambda df: df.unpivot(["doc_id"], ["quality", "toxic"], "what", "v"))
on("q_agg_stddev_var", "lineitem", "SELECT l_returnflag, round(stddev_samp(l_quantity), 4) AS sd, round(var_pop(l_quantity), 4) AS vp FROM {t} GROUP BY 1", lambda df: df.groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 4).alias("sd"), F.round(F.var_pop("l_quantity"), 4).alias("vp")))
on("q_agg_corr", "lineitem", "SELECT round(corr(l_quantity, l_extendedprice), 4) AS r FROM {t}", lambda df: df.agg(F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("r")))
on("q_agg_percentile", "lineitem", "SELECT round(quantile_cont(l_extendedprice, 0.9), 2) AS p90 FROM {t}", lambda df: df.agg(F.round(F.percentile("l_extendedprice", 0.9), 2).alias("p90")))
on("q_agg_median", "lineitem", "SELECT l_returnflag, median(l_quantity) AS m FROM {t} GROUP BY 1", lambda df: df.groupBy("l_returnflag").agg(F.median("l_quantity").alias("m")))
on("q_agg_mode", "orders", "SELECT o_orderstatus AS m FROM {t} GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 1", lambda df: df.agg(F.mode("o_orderstatus", deterministic=True).alias("m")))
on("q_agg_approx_distinct", "lineitem", "", lambda df: df.agg(F.approx_count_distinct("l_partkey", 0.02).alias("n")))
on("q_agg_approx_percentile", "lineitem", "", lambda df: df.agg(F.percentile_approx("l_extendedprice", [0.1, 0.5, 0.9], 1000).alias("p")))
on("q_agg_hll", "lineitem", "", lambda df: df.agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", 12)).alias("n")))
on("q_agg_count_min", "lineitem", "", lambda df: df.agg(F.length(F.count_min_sketch("l_partkey", lit(0.01), lit(0.95), lit(1))).alias("bytes")))
on("q_agg_kll", "lineitem", "", lambda df: df.selectExpr("kll_sketch_agg_bigint(l_partkey) AS k").selectExpr("kll_sketch_get_quantile_bigint(k, 0.5D) AS median"))
on("q_agg_min_by_max_by", "orders", "SELECT o_orderstatus, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest FROM {t} GROUP BY 1", lambda df: df.groupBy("o_orderstatus").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest"), F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest")))
on("q_agg_collect_sorted", "nation", "SELECT n_regionkey, list_sort(list(n_nationkey)) AS keys FROM {t} GROUP BY 1", lambda df: df.groupBy("n_regionkey").agg(F.sort_array(F.collect_list("n_nationkey")).alias("keys")))
on("q_agg_string", "nation", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM {t} GROUP BY 1", lambda df: df.groupBy("n_regionkey").agg(F.expr("listagg(n_name, ',') WITHIN GROUP (ORDER BY n_name)").alias("names")))
on("q_agg_bool", "labels", "SELECT bool_and(quality >= 0) AS a, bool_or(toxic = 1) AS o FROM {t}", lambda df: df.agg(F.bool_and(c("quality") >= 0).alias("a"), F.bool_or(c("toxic") == 1).alias("o")))
on("q_agg_bit", "orders", "SELECT o_orderstatus, bit_or(o_custkey) AS o, bit_and(o_custkey) AS a, bit_xor(o_custkey) AS x FROM {t} GROUP BY 1", lambda df: df.groupBy("o_orderstatus").agg(F.bit_or("o_custkey").alias("o"), F.bit_and("o_custkey").alias("a"), F.bit_xor("o_custkey").alias("x")))
on("q_agg_bitmap", "orders", "SELECT count(DISTINCT o_custkey) AS n FROM {t}", lambda df: df.groupBy(F.bitmap_bucket_number("o_custkey").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("o_custkey")).alias("m")).agg(F.sum(F.bitmap_count("m")).alias("n")))
on("q_agg_sort_based", "part", "SELECT p_brand, min(p_name) AS a, max(p_name) AS z FROM {t} GROUP BY 1", lambda df: df.groupBy("p_brand").agg(F.min("p_name").alias("a"), F.max("p_name").alias("z")))
on("q_agg_two_phase", "lineitem", "SELECT l_partkey, count(*) AS n FROM {t} GROUP BY 1", lambda df: df.groupBy("l_partkey", F.pmod(F.xxhash64("l_orderkey"), lit(8)).alias("salt")).agg(n_rows()).groupBy("l_partkey").agg(F.sum("n").alias("n")))
add("q_agg_before_join", "SELECT o_orderpriority, sum(l_quantity) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1", lambda s, d: read(s, d, "orders").select("o_orderkey", "o_orderpriority").join(read(s, d, "lineitem").groupBy(c("l_orderkey").alias("o_orderkey")).agg(F.sum("l_quantity").alias("part")), "o_orderkey").groupBy("o_orderpriority").agg(F.sum("part").alias("quantity")))

# windows ---------------------------------------------------------------------------------------------------------

_W = "OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)"


def _w():
    return Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")


def _e():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")



for _name, _fn, _sqlfn in (("row_number", F.row_number, "row_number()"), ("rank", F.rank, "rank()"), ("dense_rank", F.dense_rank, "dense_rank()"), ("ntile", lambda: F.ntile(4), "ntile(4)")):
    on(f"q_win_{_name}", "orders", f"SELECT o_orderkey, ({_sqlfn} {_W})::INT AS r FROM {{t}}", lambda df, f=_fn: df.select("o_orderkey", f().over(_w()).alias("r")))
for _name, _fn in (("percent_rank", F.percent_rank), ("cume_dist", F.cume_dist)):
    on(f"q_win_{_name}", "orders", f"SELECT o_orderkey, round({_name}() {_W}, 6) AS r FROM {{t}}", lambda df, f=_fn: df.select("o_orderkey", F.round(f().over(_w()), 6).alias("r")))
_E = "(PARTITION BY user_id ORDER BY ts, event_id"
on("q_win_lag_lead", "events", f"SELECT event_id, lag(value) OVER {_E}) AS a, lead(value, 2) OVER {_E}) AS b FROM {{t}}", lambda df: df.select("event_id", F.lag("value").over(_e()).alias("a"), F.lead("value", 2).over(_e()).alias("b")))
on("q_win_first_last", "events", f"SELECT event_id, first_value(value) OVER {_E}) AS a, last_value(value) OVER {_E} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS b FROM {{t}}", lambda df: df.select("event_id", F.first("value").over(_e()).alias("a"), F.last("value").over(_e().rowsBetween(0, Window.unboundedFollowing)).alias("b")))
on("q_win_nth_value", "events", f"SELECT event_id, nth_value(value, 2) OVER {_E} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS a FROM {{t}}", lambda df: df.select("event_id", F.nth_value("value", 2).over(_e().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("a")))
on("q_win_running_sum", "orders", "SELECT o_orderkey, sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING)::BIGINT AS r FROM {t}", lambda df: df.select("o_orderkey", F.sum("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias("r")))
on("q_win_rows_frame", "events", f"SELECT event_id, count(value) OVER {_E} ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS n, max(value) OVER {_E} ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS m FROM {{t}}", lambda df: df.select("event_id", F.count("value").over(_e().rowsBetween(-2, 1)).alias("n"), F.max("value").over(_e().rowsBetween(-2, 1)).alias("m")))
on("q_win_range_frame", "orders", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS n FROM {t}", lambda df: df.select("o_orderkey", F.count(lit(1)).over(Window.partitionBy("o_orderstatus").orderBy("o_orderkey").rangeBetween(-50, 50)).alias("n")))
add("q_win_range_interval", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events", _sql("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events", "events"))

# sorts, limits, sets ------------------------------------------------------------------------------------------------

on("q_sort", "orders", "SELECT o_orderkey, o_totalprice FROM {t} ORDER BY o_totalprice DESC, o_orderkey", lambda df: df.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey"))
add("q_sort_nulls", "SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id) ORDER BY quality NULLS LAST, doc_id", lambda s, d: read(s, d, "documents").select("doc_id").join(read(s, d, "labels").select("doc_id", "quality"), "doc_id", "left").orderBy(c("quality").asc_nulls_last(), "doc_id"))
on("q_sort_within", "orders", "", lambda df: df.select("o_orderkey", "o_totalprice").repartition(8, "o_orderkey").sortWithinPartitions("o_totalprice"))
on("q_topk", "orders", "SELECT o_orderkey, o_totalprice FROM {t} ORDER BY o_totalprice DESC, o_orderkey LIMIT 10", lambda df: df.select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10))
on("q_topk_per_group", "orders", "SELECT o_custkey, o_orderkey FROM {t} QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) <= 2", lambda df: df.withColumn("r", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 2").select("o_custkey", "o_orderkey"))
on("q_offset_limit", "orders", "SELECT o_orderkey FROM {t} ORDER BY o_orderkey LIMIT 10 OFFSET 20", lambda df: df.select("o_orderkey").orderBy("o_orderkey").offset(20).limit(10))


def _sets(name, op, fn):
    add(name, f"SELECT c_nationkey AS k FROM customer {op} SELECT s_nationkey FROM supplier", lambda s, d: fn(read(s, d, "customer").select(c("c_nationkey").alias("k")), read(s, d, "supplier").select(c("s_nationkey").alias("k"))))


_sets("q_union_all", "UNION ALL", lambda a, b: a.unionAll(b))
_sets("q_union", "UNION", lambda a, b: a.union(b).distinct())
_sets("q_union_by_name", "UNION ALL", lambda a, b: a.unionByName(b))
_sets("q_intersect", "INTERSECT", lambda a, b: a.intersect(b))
_sets("q_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b))
_sets("q_except", "EXCEPT", lambda a, b: a.subtract(b))
_sets("q_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))

# scalar functions ----------------------------------------------------------------------------------------------------

on("q_fn_string", "part", "SELECT p_partkey, upper(p_name) AS u, concat(p_brand, '-', p_type) AS b, trim(substr(p_name, 1, 5)) AS t, length(p_name)::INT AS n FROM {t}", lambda df: df.select("p_partkey", F.upper("p_name").alias("u"), F.concat("p_brand", lit("-"), "p_type").alias("b"), F.trim(F.substring("p_name", 1, 5)).alias("t"), F.length("p_name").alias("n")))
on("q_fn_pad", "part", "SELECT p_partkey, lpad(CAST(p_partkey AS VARCHAR), 10, '0') AS l, rpad(CAST(p_partkey AS VARCHAR), 10, 'x') AS r FROM {t}", lambda df: df.select("p_partkey", F.lpad(c("p_partkey").cast("string"), 10, "0").alias("l"), F.rpad(c("p_partkey").cast("string"), 10, "x").alias("r")))
on("q_fn_split", "pages", "SELECT page_id, split_part(url, '/', 3) AS host, len(string_split(url, '/'))::INT AS parts FROM {t}", lambda df: df.select("page_id", F.split_part("url", lit("/"), lit(3)).alias("host"), F.size(F.split("url", "/")).alias("parts")))
on("q_fn_regex", "pages", "SELECT page_id, regexp_extract(url, '([a-z]+)://', 1) AS scheme, regexp_replace(url, '[0-9]', '#', 'g') AS masked FROM {t}", lambda df: df.select("page_id", F.regexp_extract("url", "([a-z]+)://", 1).alias("scheme"), F.regexp_replace("url", "[0-9]", "#").alias("masked")))
on("q_fn_digest", "documents", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM {t}", lambda df: df.select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s")))
on("q_fn_date_trunc", "orders", "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m FROM {t}", lambda df: df.select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m")))
on("q_fn_date_diff", "orders", "SELECT o_orderkey, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE))::INT AS n FROM {t}", lambda df: df.select("o_orderkey", F.date_diff("o_orderdate", lit("1990-01-01").cast("date")).alias("n")))
on("q_fn_date_add", "orders", "SELECT o_orderkey, strftime(CAST(o_orderdate AS DATE) + 30, '%Y-%m-%d') AS later FROM {t}", lambda df: df.select("o_orderkey", F.date_format(F.date_add("o_orderdate", 30), "yyyy-MM-dd").alias("later")))
on("q_fn_date_parts", "orders", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, day(o_orderdate)::INT AS d, quarter(o_orderdate)::INT AS q FROM {t}", lambda df: df.select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.dayofmonth("o_orderdate").alias("d"), F.quarter("o_orderdate").alias("q")))
on("q_fn_interval", "events", "SELECT event_id, strftime(ts + INTERVAL 90 MINUTE, '%Y-%m-%d %H:%M:%S') AS later FROM {t}", lambda df: df.select("event_id", F.date_format(c("ts") + F.make_dt_interval(lit(0), lit(1), lit(30)), "yyyy-MM-dd HH:mm:ss").alias("later")))
on("q_fn_math", "lineitem", "SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS r, floor(l_extendedprice)::BIGINT AS f, round(ln(l_quantity), 6) AS g FROM {t}", lambda df: df.select("l_orderkey", "l_linenumber", F.round(F.sqrt("l_quantity"), 6).alias("r"), F.floor("l_extendedprice").alias("f"), F.round(F.ln("l_quantity"), 6).alias("g")))
on("q_fn_bitwise", "orders", "SELECT o_orderkey, o_orderkey >> 2 AS r, o_orderkey & 255 AS a, o_orderkey | 1 AS o, xor(o_orderkey, 7) AS x, (o_orderkey >> 3) & 1 AS b FROM {t}", lambda df: df.select("o_orderkey", F.shiftright("o_orderkey", 2).alias("r"), c("o_orderkey").bitwiseAND(255).alias("a"), c("o_orderkey").bitwiseOR(1).alias("o"), c("o_orderkey").bitwiseXOR(7).alias("x"), F.bit_get("o_orderkey", lit(3)).cast("long").alias("b")))
on("q_fn_modular", "orders", "SELECT o_orderkey, ((o_orderkey - 100) % 7 + 7) % 7 AS m, o_orderkey // 7 AS q FROM {t}", lambda df: df.select("o_orderkey", F.pmod(c("o_orderkey") - 100, lit(7)).alias("m"), F.expr("o_orderkey div 7").alias("q")))
on("q_fn_width_bucket", "lineitem", "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity < 0 THEN 0 WHEN l_quantity >= 50 THEN 6 ELSE floor(l_quantity / 10) + 1 END::BIGINT AS b FROM {t}", lambda df: df.select("l_orderkey", "l_linenumber", F.width_bucket("l_quantity", lit(0.0), lit(50.0), lit(5)).alias("b")))
on("q_fn_decimal", "orders", "SELECT o_orderstatus, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS VARCHAR) AS total FROM {t} GROUP BY 1", lambda df: df.groupBy("o_orderstatus").agg(F.sum(c("o_totalprice").cast("decimal(18,2)")).cast("string").alias("total")))
on("q_fn_array", "embeddings", "SELECT vec_id, len(embedding)::INT AS n, embedding[1]::DOUBLE AS first, embedding[-1]::DOUBLE AS last FROM {t}", lambda df: df.select("vec_id", F.size("embedding").alias("n"), F.element_at("embedding", 1).cast("double").alias("first"), F.element_at("embedding", -1).cast("double").alias("last")))
on("q_fn_array_hof", "embeddings", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::INT AS positive FROM {t}", lambda df: df.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive")))
on("q_fn_cosine", "embeddings", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 6) AS square FROM {t}", lambda df: df.select("vec_id", F.round(F.aggregate(F.zip_with("embedding", "embedding", lambda x, y: x.cast("double") * y.cast("double")), lit(0.0), lambda s, x: s + x), 6).alias("square")))
on("q_fn_explode", "embeddings", "SELECT vec_id, i::INT AS pos, embedding[i + 1]::DOUBLE AS x FROM {t}, range(3) r(i)", lambda df: df.select("vec_id", F.posexplode(F.slice("embedding", 1, 3))).select("vec_id", "pos", c("col").cast("double").alias("x")))
on("q_fn_map", "labels", "SELECT doc_id, quality + toxic AS total FROM {t}", lambda df: df.select("doc_id", F.map_from_entries(F.array(F.struct(lit("q").alias("k"), c("quality").alias("v")), F.struct(lit("t").alias("k"), c("toxic").alias("v")))).alias("m")).select("doc_id", (c("m")["q"] + c("m")["t"]).alias("total")))
on("q_fn_struct", "labels", "SELECT doc_id, quality AS q FROM {t}", lambda df: df.select("doc_id", F.struct(c("quality").alias("q"), "toxic").alias("s")).select("doc_id", "s.q"))
on("q_fn_json", "events", "SELECT event_id, length(props)::INT AS n, json_valid(props) AS ok FROM {t}", lambda df: df.select("event_id", F.length("props").alias("n"), F.from_json("props", "map<string,string>").isNotNull().alias("ok")))
on("q_fn_xxhash", "orders", "", lambda df: df.select("o_orderkey", F.xxhash64("o_orderkey").alias("h")))
on("q_fn_mix", "orders", f"SELECT o_orderkey, {q.mix('o_orderkey', 5)} AS h FROM {{t}}", lambda df: df.select("o_orderkey", mix("o_orderkey", 5).alias("h")))
QUERIES.update({k: (fn, sql or None) for k, (fn, sql) in QUERIES.items()})
