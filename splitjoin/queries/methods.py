"""Queries of routing, placement, the four methods, filters, planning and baselines."""

from __future__ import annotations

from fractions import Fraction as Fr

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import fixtures as fx
from ..functions.hashing import key_hash, mix
from ..operators import auto
from ..operators import joins as J
from ..plans import budget, chooser, filters, overflow, placement, routing
from ..plans.context import JoinContext
from ..plans.scratch import scratch_path
from . import sqltext as q

CTX = JoinContext(slack=Fr(11, 10))
SIXTH = CTX.but(memory=Fr(1, 6), slack=Fr(135, 100))
QUERIES: dict[str, tuple] = {}


def query(name: str, sql: str | None):
    def add(fn):
        QUERIES[name] = (fn, sql)
        return fn

    return add


def _orders(spark, d):
    return fx.read(spark, d, "orders")


# routing -----------------------------------------------------------------------------------------------

query("q_hash_route", f"SELECT o_orderkey AS key, {q.mix('o_orderkey', 7)} AS h7, {q.mix('o_orderkey', 9)} AS h9, {q.mix('o_orderkey', 7)} % 8 AS site FROM orders")(
    lambda s, d: _orders(s, d).select(F.col("o_orderkey").alias("key"), mix("o_orderkey", 7).alias("h7"), mix("o_orderkey", 9).alias("h9"), (mix("o_orderkey", 7) % 8).alias("site"))
)
_TABLE = ["entry", "bucket", "site", "kind"]
query("q_joining_split", "SELECT i AS entry, 1::BIGINT AS bucket, i AS site, 'join' AS kind FROM range(8) t(i)")(lambda s, d: routing.joining_table(8).frame(s))
query("q_loading_split", "SELECT i AS entry, 1::BIGINT AS bucket, i AS site, 'disk' AS kind FROM range(8) t(i)")(lambda s, d: routing.loading_table(8).frame(s))
query("q_hybrid_split", "SELECT i AS entry, CASE WHEN i < 8 THEN 1 ELSE (i - 8) // 8 + 2 END::BIGINT AS bucket, i % 8 AS site, CASE WHEN i < 8 THEN 'join' ELSE 'disk' END AS kind FROM range(32) t(i)")(
    lambda s, d: routing.hybrid_table(4, 8, 8).frame(s)
)
#: Worked example of a partitioning table: three buckets, four disks, whole numbers as their own hash.
query("q_staged_split_tab1", "SELECT h AS value, (h % 12) // 4 + 1 AS bucket, (h % 12) % 4 AS disk, h % 4 AS join_site FROM range(36) t(h)")(
    lambda s, d: routing.route_by(s.range(36).withColumnRenamed("id", "value"), routing.staged_table(3, 4), F.col("value")).select(
        "value", "bucket", F.col("site").alias("disk"), (F.col("value") % 4).alias("join_site")
    )
)
query("q_resplit", f"SELECT o_orderkey AS key, ({q.mix('o_orderkey', 7)} % 24) // 8 + 1 AS bucket, {q.mix('o_orderkey', 7)} % 8 AS site FROM orders")(
    lambda s, d: routing.route(_orders(s, d).select(F.col("o_orderkey").alias("key")), routing.staged_table(3, 8), "key").select("key", "bucket", routing.resplit_site("key", 8).alias("site"))
)
_ALIGN = [(n, dd, j) for n, dd, j in ((1, 8, 8), (3, 8, 8), (6, 8, 8), (3, 4, 4), (2, 8, 16), (3, 8, 16), (2, 8, 4))]


def _moved(spark, d):
    keys = _orders(spark, d).select(F.col("o_orderkey").alias("key"))
    parts = []
    for n, dd, j in _ALIGN:
        r = routing.route(keys, routing.staged_table(n, dd), "key").withColumn("to", routing.resplit_site("key", j))
        parts.append(r.agg(F.count_if(~routing.is_local("site", "to")).alias("moved"), F.count(F.lit(1)).alias("tuples")).select(
            *[F.lit(x).cast("long").alias(c) for c, x in (("buckets", n), ("disks", dd), ("sites", j))], F.lit(routing.is_aligned(n, dd, j)).alias("aligned"), "moved", "tuples"))
    return J._united(parts)


query("q_fragment_alignment", " UNION ALL ".join(
    f"SELECT {n}::BIGINT AS buckets, {dd}::BIGINT AS disks, {j}::BIGINT AS sites, {str(dd == j).lower()} AS aligned, "
    f"count(*) FILTER (WHERE ({q.mix('o_orderkey', 7)} % {n * dd}) % {dd} <> {q.mix('o_orderkey', 7)} % {j}) AS moved, count(*) AS tuples FROM orders" for n, dd, j in _ALIGN))(_moved)  # fmt: skip
query("q_coverage", "SELECT n AS buckets, e // 8 + 1 AS bucket, count(DISTINCT h % 16) AS sites FROM range(1, 8) a(n), range(1680) b(h), range(56) c(e) WHERE e < n * 8 AND h % (n * 8) = e GROUP BY 1, 2")(
    lambda s, d: s.createDataFrame([(n, b, c) for n in range(1, 8) for b, c in routing.coverage(n, 8, 16).items()], "buckets long, bucket long, sites long")
)


def _disjoint(spark, d):
    inner, outer = fx.pair(spark, d)
    t = routing.staged_table(3, 8)
    r, s = (routing.route(x, t, "k") for x in (inner, outer))
    both = r.select("k", F.col("bucket").alias("rb"), F.col("site").alias("rs")).join(s.select("k", "bucket", "site"), "k")
    return both.groupBy("bucket", "site").agg(F.count(F.lit(1)).alias("matches"), F.count_if((F.col("rb") != F.col("bucket")) | (F.col("rs") != F.col("site"))).alias("strays"))


query("q_fragment_disjoint", q.with_fixtures(f"SELECT (h % 24) // 8 + 1 AS bucket, h % 8 AS site, count(*) AS matches, 0::BIGINT AS strays FROM (SELECT {q.mix('a.key_a', 7)} AS h FROM a JOIN b USING (key_a)) GROUP BY 1, 2"))(_disjoint)

# placement -----------------------------------------------------------------------------------------------


def _placed(rows: DataFrame) -> DataFrame:
    return rows.groupBy("disk").agg(F.count(F.lit(1)).alias("tuples"))


def _wide(s, d):
    return fx.bench_relation(s, d)


query("q_place_round_robin", q.with_fixtures("SELECT (rn - 1) % 8 AS disk, count(*) AS tuples FROM (SELECT row_number() OVER (ORDER BY key_a) AS rn FROM a) GROUP BY 1"))(
    lambda s, d: _placed(placement.place_round_robin(_wide(s, d), 8, "key_a")))
query("q_place_hashed", q.with_fixtures(f"SELECT {q.mix('key_a', 7)} % 8 AS disk, count(*) AS tuples FROM a GROUP BY 1"))(lambda s, d: _placed(placement.place_hashed(_wide(s, d), "key_a", 8)))
query("q_place_range_user", q.with_fixtures("SELECT (key_a >= 100)::BIGINT + (key_a >= 1000)::BIGINT + (key_a >= 5000)::BIGINT AS disk, count(*) AS tuples FROM a GROUP BY 1"))(
    lambda s, d: _placed(placement.place_range_user(_wide(s, d), "key_a", [100, 1000, 5000])))
query("q_place_range_uniform", q.with_fixtures("SELECT disk, count(*) AS tuples FROM (SELECT ntile(8) OVER (ORDER BY nk, key_a) - 1 AS disk FROM a) GROUP BY 1", True))(
    lambda s, d: _placed(placement.place_range_uniform(_wide(s, d), "nk", 8, "key_a", exact=True)))

# the four methods ----------------------------------------------------------------------------------------

_PLAIN = q.join_sql()


def _run(method: str, outer_key: str = "key_a", inner_key: str = "key_a", **options):
    def run(spark: SparkSession, d: str) -> DataFrame:
        inner, outer = fx.pair(spark, d, outer_key, inner_key)
        if "bits" in options and isinstance(options["bits"], filters.BitFilterSpec) and options["bits"].bits == 0:
            options["bits"] = filters.BitFilterSpec(budget.scaled_bits(inner.count()), options["bits"].scope, options["bits"].at)
        return J.METHODS[method](inner, outer, ["k"], **({"ctx": CTX} | options)).select("k", "s_a", "s_b", "ten", "r_a", "r_b")

    return run


_FORM, _AT_JOIN = filters.BitFilterSpec(0, "bucket", "form"), filters.BitFilterSpec(0, "bucket", "join")
_ONE = CTX.but(disks=1, join_sites=1)
_REMOTE = CTX.but(config="remote", memory=Fr(1, 3), slack=Fr(12, 10))
for _name, _method, _options in (
    ("q_sorted_merge", "sorted_merge", {}),
    ("q_sorted_merge_single", "sorted_merge", {"ctx": _ONE}),
    ("q_sorted_merge_inner_first", "sorted_merge", {"bits": _FORM, "order": "inner_first"}),
    ("q_sorted_merge_concurrent", "sorted_merge", {"bits": _FORM, "order": "concurrent"}),
    ("q_merge_range_cut", "sorted_merge", {"range_cut": True}),
    ("q_sorted_merge_filtered", "sorted_merge", {"bits": _FORM}),
    ("q_looping_filter_scope_join", "looping_hash", {"ctx": CTX.but(memory=Fr(1, 2)), "bits": filters.BitFilterSpec(0, "join")}),
    ("q_looping_site_spill", "looping_hash", {"ctx": CTX.but(memory=Fr(1, 2), spill_mode="site")}),
    ("q_looping_spread_spill", "looping_hash", {"ctx": CTX.but(memory=Fr(1, 2), spill_mode="spread")}),
    ("q_staged_filter_scope_join", "staged_bucket", {"ctx": CTX.but(memory=Fr(1, 3)), "bits": filters.BitFilterSpec(0, "join")}),
    ("q_staged_tuned", "staged_bucket", {"ctx": CTX.but(memory=Fr(1, 3)), "tune": 4}),
    ("q_looping_hash", "looping_hash", {"ctx": CTX.but(memory=Fr(1, 2))}),
    ("q_looping_hash_sixth", "looping_hash", {"ctx": SIXTH}),
    ("q_looping_single", "looping_hash", {"ctx": _ONE.but(memory=Fr(1, 2))}),
    ("q_looping_fits", "looping_hash", {"ctx": CTX.but(slack=Fr(2))}),
    ("q_looping_reseed", "looping_hash", {"ctx": CTX.but(memory=Fr(1, 3)), "reseed": True}),
    ("q_looping_noreseed", "looping_hash", {"ctx": CTX.but(memory=Fr(1, 3)), "reseed": False}),
    ("q_looping_remote", "looping_hash", {"ctx": _REMOTE}),
    ("q_looping_filtered", "looping_hash", {"ctx": CTX.but(memory=Fr(1, 2)), "bits": _FORM}),
    ("q_staged_bucket", "staged_bucket", {"ctx": SIXTH}),
    ("q_staged_serial", "staged_bucket", {"ctx": CTX.but(memory=Fr(1, 2), schedule="serial")}),
    ("q_staged_single", "staged_bucket", {"ctx": _ONE.but(memory=Fr(1, 3))}),
    ("q_staged_extra", "staged_bucket", {"ctx": SIXTH, "extra": 1}),
    ("q_staged_filtered", "staged_bucket", {"ctx": CTX.but(memory=Fr(1, 3)), "bits": _AT_JOIN}),
    ("q_staged_filter_form", "staged_bucket", {"ctx": SIXTH, "bits": _FORM}),
    ("q_staged_remote", "staged_bucket", {"ctx": _REMOTE}),
    ("q_hybrid_bucket", "hybrid_bucket", {"ctx": SIXTH}),
    ("q_hybrid_serial", "hybrid_bucket", {"ctx": CTX.but(memory=Fr(1, 2), schedule="serial")}),
    ("q_hybrid_uneven", "hybrid_bucket", {"ctx": CTX.but(memory=Fr(1, 4)), "first_share": Fr(1, 20)}),
    ("q_hybrid_single", "hybrid_bucket", {"ctx": _ONE.but(memory=Fr(1, 3))}),
    ("q_hybrid_fits", "hybrid_bucket", {}),
    ("q_hybrid_pessimistic", "hybrid_bucket", {"ctx": CTX.but(memory=Fr(7, 10)), "policy": "extra_bucket"}),
    ("q_hybrid_overflow", "hybrid_bucket", {"ctx": CTX.but(memory=Fr(7, 10)), "policy": "overflow"}),
    ("q_hybrid_remote", "hybrid_bucket", {"ctx": _REMOTE}),
    ("q_hybrid_filtered", "hybrid_bucket", {"ctx": CTX.but(memory=Fr(1, 3)), "bits": _AT_JOIN}),
    ("q_hybrid_filter_form", "hybrid_bucket", {"ctx": CTX.but(memory=Fr(1, 3)), "bits": _FORM}),
    ("q_mixed_sites", "hybrid_bucket", {"ctx": CTX.but(config="mixed", join_sites=16, memory=Fr(1, 3))}),
    ("q_ab_prime", "staged_bucket", {}),
    ("q_ab_prime_sorted_merge", "sorted_merge", {}),
    ("q_ab_prime_looping", "looping_hash", {"ctx": CTX.but(slack=Fr(3, 2))}),
    ("q_ab_prime_staged", "staged_bucket", {"ctx": SIXTH}),
    ("q_ab_prime_hybrid", "hybrid_bucket", {"ctx": SIXTH}),
):
    query(_name, _PLAIN)(_run(_method, **_options))

_BY_KEY = "SELECT k, count(*) AS n, sum(s_a)::BIGINT AS s_sum, sum(r_a)::BIGINT AS r_sum FROM ({}) GROUP BY k"


def _summed(run):
    return lambda s, d: run(s, d).groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.sum("s_a").alias("s_sum"), F.sum("r_a").alias("r_sum"))


def _skew_sql(sk: str, rk: str) -> str:
    return q.with_fixtures(_BY_KEY.format(q.JOIN.format(s=sk, r=rk)), True)


query("q_sorted_merge_dups", _skew_sql("nk", "nk"))(_summed(_run("sorted_merge", "nk", "nk")))
query("q_staged_nu", _skew_sql("key_a", "nk"))(_summed(_run("staged_bucket", "key_a", "nk", ctx=CTX.but(memory=Fr(1, 6)))))
query("q_hybrid_nu_stored", _skew_sql("key_a", "nk"))(_summed(_run("hybrid_bucket", "key_a", "nk", ctx=CTX.but(memory=Fr(1, 4)))))
query("q_hybrid_nu", _skew_sql("key_a", "nk"))(_summed(_run("hybrid_bucket", "key_a", "nk", ctx=CTX.but(memory=Fr(1, 2)), policy="overflow")))
for _n, _m, _s, _r in (("uu", "hybrid_bucket", "key_a", "key_a"), ("nu", "staged_bucket", "key_a", "nk"), ("un", "hybrid_bucket", "nk", "key_a"), ("nn", "sorted_merge", "nk", "nk")):
    query(f"q_skew_{_n}", _skew_sql(_s, _r))(_summed(_run(_m, _s, _r, ctx=SIXTH if _m != "sorted_merge" else CTX)))


def _agree(spark, d):
    """Rows, and sums over rows, of every method with and without a filter."""
    parts = []
    inner, outer = fx.pair(spark, d)
    spec = filters.BitFilterSpec(296)
    for name, method in J.METHODS.items():
        for bits in (None, spec):
            out = method(inner, outer, ["k"], "inner", CTX.but(memory=Fr(1, 2)), bits)
            parts.append(out.agg(F.count(F.lit(1)).alias("n"), F.sum("s_b").alias("s_sum"), F.sum("r_b").alias("r_sum")).select(F.lit(name).alias("method"), F.lit(bits is not None).alias("filtered"), "*"))
    return J._united(parts)


query("q_methods_agree", q.with_fixtures("SELECT m.method, f.filtered, j.* FROM (VALUES ('sorted_merge'), ('looping_hash'), ('staged_bucket'), ('hybrid_bucket')) m(method), (VALUES (true), (false)) f(filtered), (SELECT count(*) AS n, sum(s_b)::BIGINT AS s_sum, sum(r_b)::BIGINT AS r_sum FROM (" + q.JOIN.format(s="key_a", r="key_a") + ")) j"))(_agree)
query("q_spark_default", _PLAIN)(lambda s, d: J.spark_default(*fx.pair(s, d), ["k"]))
query("q_broadcast_join", _PLAIN)(lambda s, d: J.broadcast_join(*fx.pair(s, d), ["k"]))


query("q_nested_loop", _PLAIN)(lambda s, d: J.nested_loop(*fx.pair(s, d), ["k"], most=10**12).select("k", "s_a", "s_b", "ten", "r_a", "r_b"))


def _stall(spark, d):
    outer = fx.pair(spark, d)[1]
    out = J.looping_hash(fx.hot_inner(spark, d), outer, ["k"], "inner", CTX.but(memory=Fr(1, 4)))
    return out.groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.sum("s_a").alias("s_sum"), F.sum("r_a").alias("r_sum"))


_HOT = "SELECT CASE WHEN ten < 3 THEN 7 ELSE key_a END AS k, key_a AS r_a, key_b AS r_b FROM b"
_HOT_SQL = q.with_fixtures(f"SELECT r.k, count(*) AS n, sum(a.key_a)::BIGINT AS s_sum, sum(r_a)::BIGINT AS r_sum FROM ({_HOT}) r JOIN a ON a.key_a = r.k GROUP BY r.k")
query("q_looping_stall", _HOT_SQL)(_stall)
query("q_join_salted", _HOT_SQL)(
    lambda s, d: J.salted_join(fx.hot_inner(s, d), fx.pair(s, d)[1], ["k"], 4).groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.sum("s_a").alias("s_sum"), F.sum("r_a").alias("r_sum")))

# every kind of join by every method --------------------------------------------------------------------------

_HOWS = {"inner": "JOIN", "left": "LEFT JOIN", "right": "RIGHT JOIN", "full": "FULL JOIN", "semi": "SEMI JOIN", "anti": "ANTI JOIN"}


def _how(method: str, how: str):
    def run(spark, d):
        outer = fx.read(spark, d, "documents").select("doc_id", "lang", "n_chars")
        inner = fx.read(spark, d, "labels").select("doc_id", "quality", "toxic").unionByName(spark.range(1).select(F.lit(10**9).cast("long").alias("doc_id"), F.lit(1).alias("quality"), F.lit(0).alias("toxic")))
        return J.METHODS[method](inner, outer, ["doc_id"], how, CTX.but(memory=Fr(1, 2)), filters.BitFilterSpec(64))

    return run


for _h, _word in _HOWS.items():
    _cols = "doc_id, lang, n_chars" + ("" if _h in ("semi", "anti") else ", quality, toxic")
    for _m in J.METHODS:
        query(f"q_join_{_h}_{_m}", f"SELECT {_cols} FROM documents {_word} (SELECT * FROM labels UNION ALL SELECT 1000000000, 1, 0) l USING (doc_id)")(_how(_m, _h))
query("q_filter_outer", "SELECT doc_id, lang, n_chars, quality, toxic FROM documents LEFT JOIN labels USING (doc_id)")(
    lambda s, d: _how("staged_bucket", "left")(s, d))

# overflow ------------------------------------------------------------------------------------------------


def _banded(spark, d, bands=64, key="k", inner_key="nk_tight"):
    inner = fx.pair(spark, d, "key_a", inner_key)[0]
    r = routing.route(inner, routing.joining_table(8), key)
    return r.withColumn("band", overflow.band_of(key_hash(inner.schema, [key]), bands))


def _cap(spark, d, num=1, den=8):
    n = fx.read(spark, d, "orders").count() // 10
    return -(-n * num // den)


query("q_cutoff_prefix", q.with_fixtures(f"""SELECT site, sum(n)::BIGINT AS arrived, COALESCE(max(upto) FILTER (WHERE upto <= cap), 0)::BIGINT AS kept, (sum(n) - COALESCE(max(upto) FILTER (WHERE upto <= cap), 0))::BIGINT AS spilled,
COALESCE(min(band) FILTER (WHERE upto > cap), 64)::BIGINT AS cutoff FROM (SELECT *, sum(n) OVER (PARTITION BY site ORDER BY band) AS upto, (SELECT ceil(count(*) / 8.0) FROM b) AS cap FROM
(SELECT h % 8 AS site, CAST(floor(h * 64 / {q.P}) AS BIGINT) AS band, count(*) AS n FROM (SELECT {q.mix('nk_tight', 7)} AS h FROM b) GROUP BY 1, 2)) GROUP BY site""", True))(
    lambda s, d: overflow.cutoff_prefix(_banded(s, d), _cap(s, d)))
query("q_cutoff_replay", None)(lambda s, d: overflow.cutoff_replay(_banded(s, d).withColumn("arrival", F.col("r_b")), _cap(s, d)))
query("q_agg_histogram_bands", q.with_fixtures(f"SELECT h % 8 AS site, CAST(floor(h * 64 / {q.P}) AS BIGINT) AS band, count(*) AS n FROM (SELECT {q.mix('key_a', 7)} AS h FROM a) GROUP BY 1, 2"))(
    lambda s, d: routing.route(_wide(s, d), routing.joining_table(8), "key_a").withColumn("band", overflow.band_of(mix("key_a", 7))).groupBy("site", "band").agg(F.count(F.lit(1)).alias("n")))
query("q_spill_placement", q.with_fixtures(f"SELECT mode, disk, count(*) AS tuples FROM (SELECT 'site' AS mode, ({q.mix('key_a', 7)} % 16) % 8 AS disk FROM a UNION ALL SELECT 'spread', {q.mix('key_a', 8)} % 8 FROM a) GROUP BY 1, 2"))(
    lambda s, d: (lambda r: r.select(F.lit("site").alias("mode"), overflow.spill_disk("site", 8).alias("disk")).unionByName(r.select(F.lit("spread").alias("mode"), overflow.spill_disk("site", 8, "spread", mix("key_a", 8)).alias("disk"))))(
        routing.route(_wide(s, d), routing.joining_table(16), "key_a")).groupBy("mode", "disk").agg(F.count(F.lit(1)).alias("tuples")))

# filters -------------------------------------------------------------------------------------------------

_BITS = 296


def _bit_rows(spark, d, buckets=4, inner_key="key_a", bits=_BITS):
    inner, outer = fx.pair(spark, d, "key_a", inner_key)
    t = routing.staged_table(buckets, 8)
    return filters.build_filter(routing.route(inner, t, "k"), ["k"], bits), routing.route(outer, t, "k")


def _bits_sql(n: int, key: str = "key_a", bits: int = _BITS) -> str:
    return f"SELECT DISTINCT ({q.mix(key, 7)} % {8 * n}) // 8 + 1 AS bucket, {q.mix(key, 7)} % 8 AS site, {q.mix(key, 9)} % {bits} AS bit FROM b"


query("q_filter_build", q.with_fixtures(_bits_sql(4)))(lambda s, d: _bit_rows(s, d)[0])
query("q_filter_packed", q.with_fixtures(f"SELECT bucket, site, count(*) AS bits_set FROM ({_bits_sql(4)}) GROUP BY 1, 2"))(
    lambda s, d: filters.packed(_bit_rows(s, d)[0]).groupBy("bucket", "site").agg(F.sum(F.bitmap_count("bitmap")).alias("bits_set")))
_PROBE = "SELECT key_a AS k, key_a AS s_a, key_b AS s_b, ten FROM a SEMI JOIN ({f}) f ON ({h} % {m}) // 8 + 1 = f.bucket AND {h} % 8 = f.site AND {g} % {bits} = f.bit"
query("q_filter_probe", q.with_fixtures(_PROBE.format(f=_bits_sql(4), h=q.mix("key_a", 7), g=q.mix("key_a", 9), m=32, bits=_BITS)))(
    lambda s, d: (lambda b, o: filters.apply_filter(o, b, ["k"], _BITS).select("k", "s_a", "s_b", "ten"))(*_bit_rows(s, d)))
query("q_filter_budget", q.values([(2048, 8, 1973), (4096, 8, 4021), (2048, 16, 949)], ["packet_bytes", "sites", "bits"]))(
    lambda s, d: s.createDataFrame([(p, n, budget.bits_per_site(p, n)) for p, n in ((2048, 8), (4096, 8), (2048, 16))], "packet_bytes long, sites long, bits long"))


def _per_bucket(spark, d):
    return J._united([_bit_rows(spark, d, n)[0].agg(F.count(F.lit(1)).alias("bits_set")).select(F.lit(n).cast("long").alias("buckets"), "bits_set", F.lit(n * 8 * _BITS).cast("long").alias("bits")) for n in (1, 2, 4, 6)])


query("q_filter_per_bucket", q.with_fixtures(" UNION ALL ".join(f"SELECT {n}::BIGINT AS buckets, count(*) AS bits_set, {n * 8 * _BITS}::BIGINT AS bits FROM ({_bits_sql(n)})" for n in (1, 2, 4, 6))))(_per_bucket)


def _size_sweep(spark, d):
    parts = []
    for bits in (148, 296, 592, 2368):
        rows, outer = _bit_rows(spark, d, 1, bits=bits)
        parts.append(filters.apply_filter(outer, rows, ["k"], bits).agg(F.count(F.lit(1)).alias("survivors")).select(F.lit(bits).cast("long").alias("bits"), "survivors"))
    return J._united(parts)


query("q_filter_size_sweep", q.with_fixtures(" UNION ALL ".join(f"SELECT {n}::BIGINT AS bits, count(*) AS survivors FROM ({_PROBE.format(f=_bits_sql(1, bits=n), h=q.mix('key_a', 7), g=q.mix('key_a', 9), m=8, bits=n)})" for n in (148, 296, 592, 2368))))(_size_sweep)

# planning ------------------------------------------------------------------------------------------------

query("q_pick_inner", "SELECT 'customer' AS inner_name, (SELECT count(*) FROM customer) AS inner_rows, (SELECT count(*) FROM orders) AS outer_rows")(
    lambda s, d: chooser.pick_inner_report(s, {"orders": _orders(s, d), "customer": fx.read(s, d, "customer")}))
_MEM = [Fr(1), Fr(1, 2), Fr(1, 3), Fr(1, 4), Fr(1, 5), Fr(1, 6), Fr(17, 100), Fr(7, 10)]
query("q_bucket_count", "SELECT num, den, CAST(ceil(CAST(den AS DOUBLE) / num) AS BIGINT) AS buckets FROM (" + q.values([(m.numerator, m.denominator) for m in _MEM], ["num", "den"]) + ")")(
    lambda s, d: s.createDataFrame([(m.numerator, m.denominator, budget.bucket_count(m)) for m in _MEM], "num long, den long, buckets long"))


def _tuned(spark, d):
    r = routing.route(fx.pair(spark, d)[0], routing.staged_table(24, 8), "k")
    sizes = {x.bucket: x.n for x in r.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).collect()}
    total = sum(sizes.values())
    groups = budget.tune_buckets(sizes, -(-total // 4))
    return spark.createDataFrame([(b, sizes[b], groups[b] >= 1) for b in sizes], "bucket long, tuples long, placed boolean")


query("q_bucket_tuning", q.with_fixtures(f"SELECT ({q.mix('key_a', 7)} % 192) // 8 + 1 AS bucket, count(*) AS tuples, true AS placed FROM b GROUP BY 1"))(_tuned)
query("q_merge_passes", q.values([(256, 256, 0), (257, 256, 1), (2560, 32, 2), (100, 3, 6)], ["pages", "buffers", "passes"]))(
    lambda s, d: s.createDataFrame([(p, b, budget.merge_passes(p, b)) for p, b in ((256, 256), (257, 256), (2560, 32), (100, 3))], "pages long, buffers long, passes long"))
_FIG7 = [Fr(x, 10) for x in (5, 6, 7, 8, 9, 10)]
query("q_fig7_ideal", "SELECT i::BIGINT AS memory_tenths, 1.0 - (i - 5) / 5.0::DOUBLE AS cost FROM range(5, 11) t(i)")(
    lambda s, d: s.createDataFrame([(int(m * 10), float(budget.ideal_line(m, Fr(1), Fr(0)))) for m in _FIG7], "memory_tenths long, cost double"))
query("q_policy_choice", "SELECT m AS memory_hundredths, CASE WHEN m IN (50, 100) THEN 'fits' WHEN 1 - pow(0.9, ceil(ln(m / 100.0) / ln(0.9))) < 0.5 THEN 'overflow' ELSE 'extra_bucket' END AS policy FROM (SELECT unnest([50, 51, 52, 55, 60, 70, 80, 100])::BIGINT AS m)")(
    lambda s, d: s.createDataFrame([(m, budget.choose_policy(Fr(m, 100))) for m in (50, 51, 52, 55, 60, 70, 80, 100)], "memory_hundredths long, policy string"))
query("q_choose_method", q.with_fixtures("""SELECT input, memory, filtered, round(chain, 4) AS mean_chain, CASE WHEN chain >= 2 AND memory < 0.5 AND filtered THEN 'sorted_merge' ELSE 'hybrid_bucket' END AS method
FROM (SELECT 'uniform' AS input, count(*) / count(DISTINCT key_a) AS chain FROM b UNION ALL SELECT 'skewed_inner', count(*) / count(DISTINCT nk) FROM b UNION ALL SELECT 'skewed_outer', count(*) / count(DISTINCT key_a) FROM b),
(VALUES (1.0::DOUBLE), (0.17::DOUBLE)) m(memory), (VALUES (true), (false)) f(filtered)""", True))(
    lambda s, d: chooser.choice_report(s, d))


def _auto(spark, d, outer_key, inner_key, memory):
    inner, outer = fx.pair(spark, d, outer_key, inner_key)
    return auto.join(outer, inner, ["k"], "inner", CTX.but(memory=memory)).groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.sum("s_a").alias("s_sum"), F.sum("r_a").alias("r_sum"))


for _n, _s, _r, _mem in (("uniform", "key_a", "key_a", Fr(1)), ("skewed_inner", "key_a", "nk", Fr(17, 100)), ("skewed_outer", "nk", "key_a", Fr(17, 100))):
    query(f"q_join_auto_{_n}", _skew_sql(_s, _r))(lambda s, d, sk=_s, rk=_r, m=_mem: _auto(s, d, sk, rk, m))
_KINDS = {"long": "bigint", "int": "int", "string": "string", "decimal": "decimal(12,2)", "double": "double"}


def _key_types(spark, d):
    """Rows that each method finds when the inner's key is of another type than the outer's, by both hashes."""
    inner, outer = fx.pair(spark, d)
    parts = []
    for name, method in J.METHODS.items():
        for kind, sql in _KINDS.items():
            for hashed in ("mix", "fast"):
                out = method(inner.withColumn("k", F.col("k").cast(sql)), outer, ["k"], "inner", CTX.but(memory=Fr(1, 2), hash=hashed))
                parts.append(out.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("method"), F.lit(kind).alias("kind"), F.lit(hashed).alias("hash"), "n"))
    return J._united(parts)


query("q_join_key_types", q.with_fixtures("SELECT method, kind, hash, (SELECT count(*) FROM (" + q.JOIN.format(s="key_a", r="key_a") + ")) AS n FROM (VALUES ('sorted_merge'), ('looping_hash'), ('staged_bucket'), ('hybrid_bucket')) m(method), (VALUES ('long'), ('int'), ('string'), ('decimal'), ('double')) k(kind), (VALUES ('mix'), ('fast')) h(hash)"))(_key_types)


def _placed_methods(spark, d):
    """Rows of each method on tables that lie by their key, and whether its plan moves them."""
    inner, outer = (chooser.bucketed(x, "k", 6) for x in fx.pair(spark, d))
    parts = []
    for name, method in J.METHODS.items():
        out = method(inner, outer, ["k"], "inner", CTX.but(memory=Fr(1, 2) if name.endswith("bucket") else Fr(1), slack=Fr(2)))
        parts.append(out.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("method"), "n", F.lit(not chooser.colocated(out)).alias("moved")))
    return J._united(parts)


query("q_colocated_methods", q.with_fixtures("SELECT method, (SELECT count(*) FROM (" + q.JOIN.format(s="key_a", r="key_a") + ")) AS n, false AS moved FROM (VALUES ('sorted_merge'), ('looping_hash'), ('staged_bucket'), ('hybrid_bucket')) m(method)"))(_placed_methods)
query("q_choose_sites", q.values([("hybrid_bucket", "scattered", 1, "remote"), ("hybrid_bucket", "scattered", 6, "local"), ("looping_hash", "scattered", 1, "remote"), ("staged_bucket", "scattered", 1, "local"), ("hybrid_bucket", "colocated", 1, "local"), ("staged_bucket", "colocated", 6, "local")], ["method", "placement", "buckets", "config"]))(
    lambda s, d: s.createDataFrame([(m, p, n, chooser.choose_sites(m, p, Fr(1, n))) for m, p, n in (("hybrid_bucket", "scattered", 1), ("hybrid_bucket", "scattered", 6), ("looping_hash", "scattered", 1), ("staged_bucket", "scattered", 1), ("hybrid_bucket", "colocated", 1), ("staged_bucket", "colocated", 6))], "method string, placement string, buckets long, config string"))


def _colocated(spark, d):
    """Two bucketed tables joined without an exchange."""
    left, right = chooser.bucketed(fx.pair(spark, d)[1], "k", 8), chooser.bucketed(fx.pair(spark, d)[0], "k", 8)
    return left.join(right.hint("shuffle_hash"), ["k"]).select("k", "s_a", "s_b", "ten", "r_a", "r_b")


query("q_colocated", _PLAIN)(_colocated)

# workloads -----------------------------------------------------------------------------------------------


def _sel_join(spark, d):
    outer = fx.pair(spark, d)[1]
    picked = fx.bench_relation(spark, d).where("pct10 = 3").select(F.col("key_a").alias("k"), F.col("key_a").alias("r_a"), F.col("key_b").alias("r_b"))
    return J.hybrid_bucket(picked, outer, ["k"], "inner", CTX.but(memory=Fr(1, 2)))


query("q_sel_join", q.with_fixtures("SELECT s.key_a AS k, s.key_a AS s_a, s.key_b AS s_b, s.ten, r.key_a AS r_a, r.key_b AS r_b FROM a s JOIN a r ON s.key_a = r.key_a WHERE r.pct10 = 3"))(_sel_join)


def _sel_join3(spark, d):
    o = _orders(spark, d).where("o_orderstatus = 'F'").select(F.col("o_custkey").alias("c_custkey"), "o_orderkey")
    c = fx.read(spark, d, "customer").select("c_custkey", "c_mktsegment")
    li = fx.read(spark, d, "lineitem").where("l_quantity < 10").select(F.col("l_orderkey").alias("o_orderkey"), "l_quantity")
    two = J.hybrid_bucket(c, o, ["c_custkey"], "inner", CTX)
    return J.hybrid_bucket(two, li, ["o_orderkey"], "inner", CTX.but(memory=Fr(1, 2))).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("quantity"))


query("q_sel_join3", "SELECT c_mktsegment, count(*) AS n, sum(l_quantity) AS quantity FROM customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey WHERE o_orderstatus = 'F' AND l_quantity < 10 GROUP BY 1")(_sel_join3)


def _fk(inner: str, ikey: str, outer: str, okey: str, method: str):
    def run(spark, d):
        r = fx.read(spark, d, inner).select(F.col(ikey).alias("k")).withColumn("one", F.lit(1))
        s = fx.read(spark, d, outer).select(F.col(okey).alias("k"))
        return J.METHODS[method](r, s, ["k"], "inner", CTX.but(memory=Fr(1, 2))).groupBy("k").agg(F.count(F.lit(1)).alias("n"))

    return run


for _n, _i, _ik, _o, _ok, _m in (
    ("q_fk_customer_orders", "customer", "c_custkey", "orders", "o_custkey", "hybrid_bucket"),
    ("q_fk_orders_lineitem", "orders", "o_orderkey", "lineitem", "l_orderkey", "hybrid_bucket"),
    ("q_fk_part_lineitem", "part", "p_partkey", "lineitem", "l_partkey", "looping_hash"),
    ("q_fk_supplier_lineitem", "supplier", "s_suppkey", "lineitem", "l_suppkey", "staged_bucket"),
    ("q_events_customer", "customer", "c_custkey", "events", "user_id", "sorted_merge"),
):
    query(_n, f"SELECT {_ok} AS k, count(*) AS n FROM {_i} JOIN {_o} ON {_ik} = {_ok} GROUP BY 1")(_fk(_i, _ik, _o, _ok, _m))
query("q_docs_labels", "SELECT doc_id, lang, quality, toxic FROM documents JOIN labels USING (doc_id)")(
    lambda s, d: J.hybrid_bucket(fx.read(s, d, "labels").select("doc_id", "quality", "toxic"), fx.read(s, d, "documents").select("doc_id", "lang"), ["doc_id"], "inner", CTX))
query("q_conv_next_turn", "SELECT a.conv_id, a.turn, a.role, b.role AS next_role FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1")(
    lambda s, d: J.staged_bucket(fx.read(s, d, "conversations").select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("role").alias("next_role")), fx.read(s, d, "conversations").select("conv_id", "turn", "role"), ["conv_id", "turn"], "inner", CTX.but(memory=Fr(1, 2))))
query("q_pages_by_host", "SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS host, count(*) AS pages, sum(length(html))::BIGINT AS chars FROM pages GROUP BY 1")(
    lambda s, d: fx.read(s, d, "pages").groupBy(F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("pages"), F.sum(F.length("html")).cast("long").alias("chars")))
query("q_docs_exact_dups", "SELECT a.doc_id, count(*) AS copies FROM documents a JOIN documents b ON a.text = b.text GROUP BY 1")(
    lambda s, d: (lambda t: J.sorted_merge(t.select("text", F.lit(1).alias("one")), t.select("text", "doc_id"), ["text"], "inner", CTX).groupBy("doc_id").agg(F.count(F.lit(1)).alias("copies")))(fx.read(s, d, "documents")))


def _store(spark, d):
    path = scratch_path(spark, "result")
    placement.store_result(J.hybrid_bucket(*fx.pair(spark, d), ["k"], "inner", CTX), path, 8)
    return spark.read.parquet(path)


query("q_store_result", _PLAIN)(_store)
