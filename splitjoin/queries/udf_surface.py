"""Queries of user-defined functions: each equals its built-in form."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import fixtures as fx
from ..functions import udfs
from ..functions.hashing import mix
from ..plans import overflow, routing
from . import sqltext as q

_MIX = f"SELECT o_orderkey, {q.mix('o_orderkey', 7)} AS h FROM orders"


def _orders(s, d):
    return fx.read(s, d, "orders").select("o_orderkey")


def _sql_functions(s, d):
    udfs.register_sql_functions(s)
    _orders(s, d).createOrReplaceTempView("keys")
    return s.sql("SELECT o_orderkey, mix7(o_orderkey) AS h FROM keys")


def _udtf(s, d):
    s.udtf.register("split_table_rows", udfs.SplitTableRows)
    return s.sql("SELECT * FROM split_table_rows(3, 8, 8)")


def _polymorphic(s, d):
    s.udtf.register("repeated", udfs.Repeated)
    fx.read(s, d, "region").select("r_regionkey", "r_name").createOrReplaceTempView("regions")
    return s.sql("SELECT * FROM repeated(TABLE(regions), 2)")


def _packed(s, d):
    inner, outer = fx.pair(s, d)
    bits = 4096
    row = inner.select((mix("k", 9) % bits).alias("bit")).distinct().agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("bit") + 1)).alias("m")).collect()[0].m
    return udfs.packed_probe(outer.select("k", "s_b"), bytes(row)[: bits // 8], bits)


def _cogroup(s, d):
    inner, outer = (df.select("k").withColumn("site", mix("k", 7) % 64) for df in fx.pair(s, d))
    return udfs.merge_cogroups(inner, outer)


def _apply(s, d):
    """A site's rows replayed in one task, summed: fragments of the inner only."""
    inner = routing.route(fx.pair(s, d)[0], routing.joining_table(8), "k").withColumn("band", overflow.band_of(mix("k", 7))).withColumn("arrival", F.col("r_b"))
    return overflow.cutoff_replay(inner, 10**6).select("site", "arrived", "kept", "events")


QUERIES = {
    "q_udf_scalar": (lambda s, d: _orders(s, d).select("o_orderkey", udfs.scalar_mix(7)("o_orderkey").alias("h")), _MIX),
    "q_udf_pandas": (lambda s, d: _orders(s, d).select("o_orderkey", udfs.pandas_mix(7)("o_orderkey").alias("h")), _MIX),
    "q_udf_arrow": (lambda s, d: _orders(s, d).select("o_orderkey", udfs.arrow_mix(7)("o_orderkey").alias("h")), _MIX),
    "q_udf_sql": (_sql_functions, _MIX),
    "q_udaf_pandas": (
        lambda s, d: fx.read(s, d, "lineitem").groupBy("l_returnflag").agg(udfs.longest_chain()("l_suppkey").alias("longest")),
        "SELECT l_returnflag, max(n) AS longest FROM (SELECT l_returnflag, l_suppkey, count(*) AS n FROM lineitem GROUP BY 1, 2) GROUP BY 1",
    ),
    "q_udf_apply_in_pandas": (_apply, q.with_fixtures(f"SELECT {q.mix('key_a', 7)} % 8 AS site, count(*) AS arrived, count(*) AS kept, 0::BIGINT AS events FROM b GROUP BY 1")),
    "q_udf_map_in_arrow": (_packed, q.with_fixtures(f"SELECT key_a AS k, key_b AS s_b FROM a WHERE {q.mix('key_a', 9)} % 4096 IN (SELECT {q.mix('key_a', 9)} % 4096 FROM b)")),
    "q_udf_cogroup": (_cogroup, q.with_fixtures(f"SELECT site, COALESCE(matches, 0)::BIGINT AS matches FROM (SELECT DISTINCT {q.mix('key_a', 7)} % 64 AS site FROM a) LEFT JOIN (SELECT {q.mix('key_a', 7)} % 64 AS site, count(*) AS matches FROM b GROUP BY 1) USING (site)")),
    "q_udtf_split_table": (_udtf, "SELECT i AS entry, CASE WHEN i < 8 THEN 1 ELSE (i - 8) // 8 + 2 END::BIGINT AS bucket, i % 8 AS site, CASE WHEN i < 8 THEN 'join' ELSE 'disk' END AS kind FROM range(24) t(i)"),
    "q_udtf_polymorphic": (_polymorphic, "SELECT r_regionkey, r_name FROM region, range(2)"),
}
