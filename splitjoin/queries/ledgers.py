"""Queries of measures and of the experiment workloads, as counts."""

from __future__ import annotations

from fractions import Fraction as Fr

from pyspark.sql import functions as F

from .. import fixtures as fx
from ..operators.joins import METHODS, _united
from ..plans import budget, costmodel, ledger, placement
from ..plans.context import JoinContext
from ..plans.filters import BitFilterSpec
from . import sqltext as q

QUERIES: dict[str, tuple] = {}
CTX = JoinContext()
_N = range(1, 8)
_KINDS = ("sorted_merge", "looping_hash", "staged_bucket", "hybrid_bucket")


def query(name, sql):
    def add(fn):
        QUERIES[name] = (fn, sql)
        return fn

    return add


def _ab(s, d):
    return fx.pair(s, d)


# spill ------------------------------------------------------------------------------------------------------


def _bucket_sql(method: str, n: int, k: str = "key_a") -> str:
    h = q.mix(k, 7)
    if method == "hybrid_bucket":
        return f"(CASE WHEN {h} % {8 * n} < 8 THEN 1 ELSE ({h} % {8 * n} - 8) // 8 + 2 END)"
    return f"(({h} % {8 * n}) // 8 + 1)" if method == "staged_bucket" else "1"


def _spill_sql(cases) -> str:
    parts = []
    for method, n in cases:
        stored = {"hybrid_bucket": f"{_bucket_sql(method, n)} > 1", "looping_hash": "false"}.get(method, "true")
        for side, rel in (("inner", "b"), ("outer", "a")):
            parts.append(f"SELECT '{method}' AS method, {n}::BIGINT AS n_buckets, '{side}' AS side, count(*) FILTER (WHERE {stored}) AS t FROM {rel}")
    return "SELECT method, n_buckets, side, t AS tuples_written, t AS tuples_read, (t + 38) // 39 AS pages_written, (t + 38) // 39 AS pages_read FROM (" + " UNION ALL ".join(parts) + ")"


def _spills(cases):
    return lambda s, d: (lambda r, o: _united([ledger.spill_ledger(r, o, "k", m, n, CTX) for m, n in cases]))(*_ab(s, d))


_SPILL = [(m, n) for m in ("sorted_merge", "staged_bucket", "hybrid_bucket") for n in (1, 2, 6)]
query("q_spill_ledger", q.with_fixtures(_spill_sql(_SPILL)))(_spills(_SPILL))
_SWEEP = [(m, n) for m in ("staged_bucket", "hybrid_bucket") for n in _N]
query("q_mem_sweep", q.with_fixtures(_spill_sql(_SWEEP)))(_spills(_SWEEP))

# transfer --------------------------------------------------------------------------------------------------------


def _transfer_sql(cases) -> str:
    parts = []
    for method, n, placed, config, j in cases:
        h, first = q.mix("key_a", 7), 8 if config == "remote" else 0
        src = f"{q.mix(placed, 7)} % 8"
        if method == "hybrid_bucket":
            e = f"({h} % {j + (n - 1) * 8})"
            site, stored = f"(CASE WHEN {e} < {j} THEN {e} + {first} ELSE ({e} - {j}) % 8 END)", f"{e} >= {j}"
        elif method == "staged_bucket":
            site, stored = f"({h} % 8)", "true"
        elif method == "sorted_merge":
            site, stored = f"({h} % 8)", "false"
        else:
            site, stored = f"({h} % {j} + {first})", "false"
        to = f"({h} % {j} + {first})"
        for side, rel in (("inner", "b"), ("outer", "a")):
            tag = f"SELECT '{method}' AS method, '{config}' AS config, '{side}' AS side, {n}::BIGINT AS n_buckets, '{placed}' AS placed_by"
            parts.append(f"{tag}, 'form' AS phase, count(*) FILTER (WHERE {src} = {site}) AS tuples_local, count(*) FILTER (WHERE {src} <> {site}) AS tuples_shipped FROM {rel}")
            parts.append(f"{tag}, 'join' AS phase, count(*) FILTER (WHERE {stored} AND {site} = {to}) AS tuples_local, count(*) FILTER (WHERE {stored} AND {site} <> {to}) AS tuples_shipped FROM {rel}")
    return " UNION ALL ".join(parts)


def _transfers(cases):
    def run(s, d):
        a = fx.bench_relation(s, d)
        b, parts = fx.bench_inner(a), []
        for method, n, placed, config, j in cases:
            ctx = CTX.but(config=config, join_sites=j)
            for side, df in (("inner", b), ("outer", a)):
                out = ledger.transfer_ledger(df, "key_a", placed, method, n, ctx, side)
                parts.append(out.withColumns({"n_buckets": F.lit(n).cast("long"), "placed_by": F.lit(placed)}))
        return _united(parts)

    return run


def _transfer(name, cases):
    query(name, q.with_fixtures(_transfer_sql(cases)))(_transfers(cases))


_LOCAL = [(m, n, "local", 8) for m, n in (("sorted_merge", 1), ("looping_hash", 1), ("staged_bucket", 3), ("hybrid_bucket", 3))]
_FAR = [(m, n, "remote", 8) for m, n in (("looping_hash", 1), ("staged_bucket", 3), ("hybrid_bucket", 1), ("hybrid_bucket", 3))]


def _with(place, cases):
    return [(m, n, place, c, j) for m, n, c, j in cases]


_transfer("q_transfer_hpja", _with("key_a", _LOCAL))
_transfer("q_transfer_scattered", _with("key_b", _LOCAL))
_EVERY = [("sorted_merge", 1, "local", 8), ("looping_hash", 1, "local", 8)] + [(m, n, "local", 8) for m in ("staged_bucket", "hybrid_bucket") for n in range(1, 8)]
_transfer("q_fig5_ledger", _with("key_a", _EVERY))
_transfer("q_fig6_ledger", _with("key_b", _EVERY))
_transfer("q_fig14_ledger", _with("key_a", _FAR) + _with("key_b", _FAR))
_transfer("q_fig15_ledger", _with("key_a", _LOCAL[1:] + _FAR))
_transfer("q_fig16_ledger", _with("key_b", _LOCAL[1:] + _FAR))
_transfer("q_transfer_mixed", [("looping_hash", 1, "key_a", "mixed", 16), ("hybrid_bucket", 3, "key_a", "mixed", 16)])
_RULE = [(n, c) for n in _N for c in (True, False)]
query("q_tab2_rule", "SELECT n AS buckets, c AS colocated, (n - 1) AS numerator, CASE WHEN c THEN n ELSE 8 * n END AS denominator FROM range(1, 8) a(n), (VALUES (true), (false)) b(c)")(
    lambda s, d: s.createDataFrame([(n, c, *ledger.local_write_fraction(n, 8, c)) for n, c in _RULE], "buckets long, colocated boolean, numerator long, denominator long"))


def _tab2(s, d):
    a, parts = fx.bench_relation(s, d), []
    for n in _N:
        for placed in ("key_a", "key_b"):
            t = ledger.transfer_ledger(a, "key_a", placed, "hybrid_bucket", n, CTX.but(config="remote"), "outer").where("phase = 'form'")
            parts.append(t.select(F.lit(n).cast("long").alias("buckets"), F.lit(placed == "key_a").alias("colocated"), "tuples_local", (F.col("tuples_local") + F.col("tuples_shipped")).alias("tuples")))
    return _united(parts)


query("q_tab2_measured", q.with_fixtures(" UNION ALL ".join(
    f"SELECT {n}::BIGINT AS buckets, {str(p == 'key_a').lower()} AS colocated, count(*) FILTER (WHERE {q.mix('key_a', 7)} % {8 * n} >= 8 AND {q.mix(p, 7)} % 8 = {q.mix('key_a', 7)} % 8) AS tuples_local, count(*) AS tuples FROM a"
    for n in _N for p in ("key_a", "key_b"))))(_tab2)

# cardinality, overflow, skew -----------------------------------------------------------------------------------

_GRID = [("UU", "key_a", "key_a"), ("NU", "key_a", "nk"), ("UN", "nk", "key_a"), ("NN", "nk", "nk")]


def _cards(s, d):
    parts = []
    for name, ok, ik in _GRID:
        r, o = fx.pair(s, d, ok, ik)
        parts.append(METHODS["hybrid_bucket"](r, o, ["k"], "inner", CTX).agg(F.count(F.lit(1)).alias("tuples")).select(F.lit(name).alias("dist"), "tuples"))
    return _united(parts)


query("q_card_grid", q.with_fixtures(" UNION ALL ".join(f"SELECT '{n}' AS dist, count(*) AS tuples FROM a s JOIN b r ON s.{o} = r.{i}" for n, o, i in _GRID), True))(_cards)
query("q_memory_ratio", q.with_fixtures("SELECT m AS site_pages, 8 * m * 39 AS memory_tuples, count(*) AS inner_tuples, round(8.0 * m * 39 / count(*), 4)::DOUBLE AS memory FROM b, (VALUES (1::BIGINT), (2::BIGINT), (5::BIGINT)) t(m) GROUP BY m"))(
    lambda s, d: (lambda n: s.createDataFrame([(m, 8 * m * 39, n, round(float(budget.memory_ratio(m * 39, 8, n)), 4)) for m in (1, 2, 5)], "site_pages long, memory_tuples long, inner_tuples long, memory double"))(_ab(s, d)[0].count()))


def _overflow_sql(key: str, cap: str, passes: int) -> str:
    seeds = (7, 8, 10, 11)
    ctes, prev = [], "b"
    for p in range(passes):
        h = q.mix(key, seeds[p])
        ctes.append(f"r{p} AS (SELECT *, {h} % 8 AS site{p}, CAST(floor({h} * 64 / {q.P}) AS BIGINT) AS band{p} FROM {prev})")
        ctes.append(f"n{p} AS (SELECT *, sum(n) OVER (PARTITION BY site ORDER BY band) AS upto, {cap} AS cap FROM (SELECT site{p} AS site, band{p} AS band, count(*) AS n FROM r{p} GROUP BY 1, 2))")
        ctes.append(f"c{p} AS (SELECT site, cap, sum(n) AS arrived, COALESCE(max(upto) FILTER (WHERE upto <= cap), 0) AS kept, COALESCE(min(band) FILTER (WHERE upto > cap), 64) AS cutoff FROM n{p} GROUP BY 1, 2)")
        ctes.append(f"s{p} AS (SELECT r.* FROM r{p} r JOIN c{p} c ON r.site{p} = c.site WHERE band{p} >= c.cutoff)")
        prev = f"s{p}"
    body = " UNION ALL ".join(f"SELECT {p + 1}::BIGINT AS pass, site, cap::BIGINT AS capacity, arrived::BIGINT AS arrived, kept::BIGINT AS kept, (arrived - kept)::BIGINT AS spilled, cutoff::BIGINT AS cutoff FROM c{p}" for p in range(passes))
    return f"WITH {q.fixtures('nk' in key)}, {', '.join(ctes)} {body}"


def _overflows(key, den, passes):
    def run(s, d):
        r = fx.pair(s, d, "key_a", key)[0]
        return ledger.overflow_ledger(r, "k", -(-r.count() // den), CTX, passes)

    return run


def _looping_sql(key: str, den: int, passes: int) -> str:
    seeds, ctes, prev, body = (7, 8, 10, 11), [], ("b", "a"), []
    for p in range(passes):
        for side, rel, k in (("r", prev[0], key), ("s", prev[1], "key_a")):
            ctes.append(f"{side}{p} AS (SELECT {k if p == 0 else 'k'} AS k, {q.mix(k if p == 0 else 'k', seeds[p])} AS h FROM {rel})")
        ctes.append(f"n{p} AS (SELECT *, sum(n) OVER (PARTITION BY site ORDER BY band) AS upto FROM (SELECT h % 8 AS site, CAST(floor(h * 64 / {q.P}) AS BIGINT) AS band, count(*) AS n FROM r{p} GROUP BY 1, 2))")
        ctes.append(f"c{p} AS (SELECT site, COALESCE(min(band) FILTER (WHERE upto > (SELECT ceil(count(*) / {den}.0) FROM b)), 64) AS cutoff FROM n{p} GROUP BY 1)")
        for side in "rs":
            ctes.append(f"{side}{p}x AS (SELECT k FROM {side}{p} x LEFT JOIN c{p} ON x.h % 8 = c{p}.site WHERE CAST(floor(x.h * 64 / {q.P}) AS BIGINT) >= COALESCE(cutoff, 64))")
            name = "inner" if side == "r" else "outer"
            body.append(f"SELECT {p + 1}::BIGINT AS pass, '{name}' AS side, (SELECT count(*) FROM {side}{p}) AS tuples_read, (SELECT count(*) FROM {side}{p}x) AS tuples_written")
        prev = (f"r{p}x", f"s{p}x")
    return f"WITH {q.fixtures('nk' in key)}, {', '.join(ctes)} {' UNION ALL '.join(body)}"


def _looping_spills(key, den, passes):
    def run(s, d):
        r, o = fx.pair(s, d, "key_a", key)
        return ledger.looping_spills(r.select("k"), o.select("k"), "k", -(-r.count() // den), CTX, passes)

    return run


for _n in (2, 3, 4):
    query(f"q_looping_spills_{_n}", _looping_sql("key_a", 8 * _n, 3))(_looping_spills("key_a", 8 * _n, 3))
query("q_looping_spills_skewed", _looping_sql("nk", 48, 3))(_looping_spills("nk", 48, 3))


def _merge_spills(s, d):
    r, o = _ab(s, d)
    pages = -(-r.count() // (39 * 8))
    parts = [ledger.merge_spills(df, "k", max(3, pages // n), CTX, side).withColumn("n_buckets", F.lit(n).cast("long")) for n in _N for side, df in (("inner", r), ("outer", o))]
    return _united(parts)


query("q_merge_spills", q.with_fixtures(f"""SELECT n_buckets, side, site, tuples, pages, CASE WHEN runs > 1 THEN levels ELSE 0 END::BIGINT AS passes, CASE WHEN runs > 1 THEN pages * levels ELSE 0 END::BIGINT AS pages_written FROM
(SELECT *, CASE WHEN runs > 1 THEN CAST(ceil(round(ln(runs) / ln(greatest(2, buffers - 1)), 9)) AS BIGINT) ELSE 0 END AS levels FROM
(SELECT *, CAST(ceil(pages / buffers::DOUBLE) AS BIGINT) AS runs FROM
(SELECT n_buckets, side, site, tuples, CAST(ceil(tuples / 39.0) AS BIGINT) AS pages, greatest(3, (SELECT CAST(ceil(count(*) / 312.0) AS BIGINT) FROM b) // n_buckets) AS buffers FROM range(1, 8) t(n_buckets),
(SELECT 'inner' AS side, {q.mix('key_a', 7)} % 8 AS site, count(*) AS tuples FROM b GROUP BY 2 UNION ALL SELECT 'outer', {q.mix('key_a', 7)} % 8, count(*) FROM a GROUP BY 2))))"""))(_merge_spills)
query("q_overflow_ledger", _overflow_sql("key_a", "(SELECT ceil(count(*) / 16.0) FROM b)", 3))(_overflows("key_a", 16, 3))
query("q_overflow_skewed", _overflow_sql("nk", "(SELECT ceil(count(*) / 16.0) FROM b)", 2))(_overflows("nk", 16, 2))
query("q_fixed_memory", q.with_fixtures(" UNION ALL ".join(
    f"SELECT {p}::BIGINT AS percent, count(*) AS inner_tuples, CAST(ceil(count(*) / 200.0) AS BIGINT) AS buckets FROM a WHERE {q.mix('key_a', 3)} < {q.P // 100 * p}" for p in (2, 5, 10, 20))))(
    lambda s, d: (lambda a: _united([a.where(fx.mix("key_a", 3) < fx.P // 100 * p).agg(F.count(F.lit(1)).alias("inner_tuples")).select(F.lit(p).cast("long").alias("percent"), "inner_tuples", F.ceil(F.col("inner_tuples") / 200).alias("buckets")) for p in (2, 5, 10, 20)]))(fx.bench_relation(s, d)))

_FILTER_COLS = "bucket, site, {bits}::BIGINT AS bits, COALESCE(bits_set, 0) AS bits_set, outer_in, outer_dropped, joining_passed, false_passed"


def _filter_sql(n: int, bits: int, sk: str = "key_a", rk: str = "key_a") -> str:
    def routed(k):
        return f"({q.mix(k, 7)} % {8 * n}) // 8 + 1 AS bucket, {q.mix(k, 7)} % 8 AS site, {q.mix(k, 9)} % {bits} AS bit"

    return f"""(SELECT {_FILTER_COLS.format(bits=bits)} FROM
(SELECT s.bucket, s.site, count(*) AS outer_in, count(*) FILTER (WHERE f.bit IS NULL) AS outer_dropped, count(*) FILTER (WHERE r.{rk} IS NOT NULL) AS joining_passed, count(*) FILTER (WHERE f.bit IS NOT NULL AND r.{rk} IS NULL) AS false_passed
FROM (SELECT {sk} AS k, {routed(sk)} FROM a) s LEFT JOIN (SELECT DISTINCT {routed(rk)} FROM b) f USING (bucket, site, bit) LEFT JOIN (SELECT DISTINCT {rk} FROM b) r ON r.{rk} = s.k GROUP BY 1, 2)
LEFT JOIN (SELECT bucket, site, count(*) AS bits_set FROM (SELECT DISTINCT {routed(rk)} FROM b) GROUP BY 1, 2) USING (bucket, site))"""


def _filter_sums(cases):
    def run(s, d):
        parts = []
        for tag, sk, rk, n, bits in cases:
            r, o = fx.pair(s, d, sk, rk)
            led = ledger.filter_ledger(r, o, "k", n, bits, CTX)
            parts.append(led.agg(*[F.sum(c).alias(c) for c in ("bits", "bits_set", "outer_in", "outer_dropped", "joining_passed", "false_passed")]).select(F.lit(tag).alias("input"), F.lit(n).cast("long").alias("buckets"), "*"))
        return _united(parts)

    return run


def _filter_sums_sql(cases) -> str:
    sums = ", ".join(f"sum({c})::BIGINT AS {c}" for c in ("bits", "bits_set", "outer_in", "outer_dropped", "joining_passed", "false_passed"))
    return q.with_fixtures(" UNION ALL ".join(f"SELECT '{t}' AS input, {n}::BIGINT AS buckets, {sums} FROM {_filter_sql(n, b, sk, rk)}" for t, sk, rk, n, b in cases), any("nk" in c[1] + c[2] for c in cases))


query("q_filter_ledger", q.with_fixtures(f"SELECT * FROM {_filter_sql(4, 296)}"))(lambda s, d: ledger.filter_ledger(*_ab(s, d), "k", 4, 296, CTX))


def _filtered(name, cases):
    query(name, _filter_sums_sql(cases))(_filter_sums(cases))


_filtered("q_fig8_ledger", [("UU", "key_a", "key_a", n, 296) for n in (1, 2, 4, 6)])
_filtered("q_fig9_ledger", [("scattered", "key_a", "key_a", n, 296) for n in (1, 4)])
_filtered("q_fig10_13_ledger", [(m, "key_a", "key_a", n, 296) for m, n in (("sorted_merge", 1), ("looping_hash", 1), ("staged_bucket", 4), ("hybrid_bucket", 4))])
_filtered("q_tab3_ledger", [(n, o, i, 1, 296) for n, o, i in _GRID])
_filtered("q_tab3_ledger_short", [(n, o, i, 6, 296) for n, o, i in _GRID[:3]] + [("NU one bucket more", "key_a", "nk", 7, 296)])
_filtered("q_tab4_ledger", [(n, o, i, b, 296) for n, o, i in _GRID[:3] for b in (1, 6)])
query("q_chain_stats", q.with_fixtures("SELECT count(*) AS distinct_keys, sum(n)::BIGINT AS tuples, max(n) AS max_chain, round(sum(n) / count(*), 4)::DOUBLE AS mean_chain FROM (SELECT nk, count(*) AS n FROM b GROUP BY nk)", True))(
    lambda s, d: ledger.chain_stats(fx.pair(s, d, "key_a", "nk")[0], "k"))


def _balance_sql(sk, rk):
    return q.with_fixtures(" UNION ALL ".join(
        f"SELECT '{side}' AS side, site, tuples, round(max(tuples) OVER () * 8 / sum(tuples) OVER (), 4)::DOUBLE AS max_over_mean FROM (SELECT {q.mix(k, 7)} % 8 AS site, count(*) AS tuples FROM {rel} GROUP BY 1)"
        for side, rel, k in (("inner", "b", rk), ("outer", "a", sk))), "nk" in sk + rk)


query("q_site_balance", _balance_sql("key_a", "nk"))(lambda s, d: ledger.site_balance(*fx.pair(s, d, "key_a", "nk"), "k", CTX))
query("q_merge_read_share", q.with_fixtures(f"""SELECT m.site, side, tuples_total, tuples_read FROM (SELECT 'outer' AS side, s.site, count(*) AS tuples_total, count(*) FILTER (WHERE s.k <= t.top) AS tuples_read
FROM (SELECT {q.mix('key_a', 7)} % 8 AS site, key_a AS k FROM a) s LEFT JOIN (SELECT {q.mix('nk', 7)} % 8 AS site, max(nk) AS top FROM b GROUP BY 1) t USING (site) GROUP BY 1, 2
UNION ALL SELECT 'inner', s.site, count(*), count(*) FILTER (WHERE s.k <= t.top) FROM (SELECT {q.mix('nk', 7)} % 8 AS site, nk AS k FROM b) s LEFT JOIN (SELECT {q.mix('key_a', 7)} % 8 AS site, max(key_a) AS top FROM a GROUP BY 1) t USING (site) GROUP BY 1, 2) m""", True))(
    lambda s, d: ledger.merge_read_share(*fx.pair(s, d, "key_a", "nk"), "k", CTX))
query("q_skew_profile", q.with_fixtures("SELECT (SELECT max(c) FROM (SELECT count(*) AS c FROM a GROUP BY nk)) AS most, count(*) FILTER (WHERE nk BETWEEN n // 2 AND n // 2 + n * 243 // 100000) AS in_window, (SELECT max(nk) FROM b) AS largest_inner, count(*) AS tuples FROM a", True))(
    lambda s, d: (lambda a: a.groupBy().agg(F.count(F.lit(1)).alias("tuples")).crossJoin(a.groupBy("nk").count().agg(F.max("count").alias("most"))).crossJoin(fx.bench_inner(a).agg(F.max("nk").alias("largest_inner"))).crossJoin(
        a.crossJoin(F.broadcast(a.agg(F.count(F.lit(1)).alias("n")))).agg(F.count_if(F.col("nk").between(F.floor(F.col("n") / 2), F.floor(F.col("n") / 2) + F.floor(F.col("n") * 243 / 100000))).alias("in_window"))).select("most", "in_window", "largest_inner", "tuples"))(fx.bench_relation(s, d)))

# packets, scheduling, improvement, curves ------------------------------------------------------------------------

query("q_packets", "SELECT n AS n_buckets, n * 8 AS entries, n * 320 AS bytes, (n * 320 + 2047) // 2048 AS packets FROM range(1, 10) t(n)")(
    lambda s, d: s.createDataFrame([(n, *budget.table_packets(n, CTX)) for n in range(1, 10)], "n_buckets long, entries long, bytes long, packets long"))
query("q_schedule", "SELECT method, n AS n_buckets, p AS operators, 3 * p AS control_messages FROM (SELECT n, 'staged_bucket' AS method, 40 + 32 * n AS p FROM range(1, 8) a(n) UNION ALL SELECT n, 'hybrid_bucket', 40 + 32 * (n - 1) + CASE WHEN n > 1 THEN 16 ELSE 0 END FROM range(1, 8) b(n) UNION ALL SELECT 1, 'sorted_merge', 48 UNION ALL SELECT 1, 'looping_hash', 40)")(
    lambda s, d: s.createDataFrame([ledger.schedule_rows(m, n, CTX) for m, ns in (("staged_bucket", _N), ("hybrid_bucket", _N), ("sorted_merge", [1]), ("looping_hash", [1])) for n in ns], "method string, n_buckets long, operators long, control_messages long"))
#: Published response times in seconds: method, memory in percent, distribution, without and with filters.
TIMES = [
    ("hybrid_bucket", 100, "UU", 51.48, 36.84), ("hybrid_bucket", 100, "NU", 57.27, 30.04), ("hybrid_bucket", 100, "UN", 51.37, 37.74),
    ("hybrid_bucket", 17, "UU", 85.74, 73.60), ("hybrid_bucket", 17, "NU", 111.36, 89.39), ("hybrid_bucket", 17, "UN", 88.87, 78.20),
    ("staged_bucket", 100, "UU", 84.13, 79.37), ("staged_bucket", 100, "NU", 84.53, 76.07), ("staged_bucket", 100, "UN", 84.83, 79.93),
    ("staged_bucket", 17, "UU", 92.90, 83.20), ("staged_bucket", 17, "NU", 97.89, 87.89), ("staged_bucket", 17, "UN", 95.66, 87.28),
    ("sorted_merge", 100, "UU", 167.44, 101.27), ("sorted_merge", 100, "NU", 149.45, 66.24), ("sorted_merge", 100, "UN", 163.81, 99.03),
    ("sorted_merge", 17, "UU", 210.91, 125.06), ("sorted_merge", 17, "NU", 195.78, 70.91), ("sorted_merge", 17, "UN", 209.37, 124.88),
    ("looping_hash", 100, "UU", 51.13, 36.57), ("looping_hash", 100, "NU", 57.76, 30.53), ("looping_hash", 100, "UN", 51.63, 38.00),
    ("looping_hash", 17, "UU", 251.37, 167.08), ("looping_hash", 17, "NU", 259.30, 121.65), ("looping_hash", 17, "UN", 246.84, 164.41),
]
query("q_tab4_from_tab3", "SELECT method, memory_pct, dist, plain, filtered, round(100 * (plain - filtered) / plain, 1) AS pct FROM (" + q.values(TIMES, ["method", "memory_pct", "dist", "plain", "filtered"]) + ")")(
    lambda s, d: s.createDataFrame([(*t, ledger.improvement(t[3], t[4])) for t in TIMES], "method string, memory_pct long, dist string, plain double, filtered double, pct double"))
_GRID_M = [Fr(1, n) for n in _N]
query("q_cost_curves", """SELECT method, 1::BIGINT AS mem_num, n AS mem_den, round(CASE method WHEN 'hybrid_bucket' THEN 51.3 + 33.0 * (n - 1) / n + 1.2 * (n - 1) WHEN 'staged_bucket' THEN 84.3 + 1.75 * (n - 1)
WHEN 'looping_hash' THEN 51.3 + 60.0 * (n - 1) / n + 90.0 * ((n - 1) / 2 - (n - 1) / n) ELSE 167.4 + CASE WHEN n > 4 THEN 44 ELSE 0 END END, 6)::DOUBLE AS cost
FROM (SELECT n::DOUBLE AS nd, n FROM range(1, 8) t(n)), (VALUES ('sorted_merge'), ('looping_hash'), ('staged_bucket'), ('hybrid_bucket')) m(method)""")(
    lambda s, d: s.createDataFrame([(m, a, b, round(c, 6)) for m, a, b, c in costmodel.curves(_GRID_M)], "method string, mem_num long, mem_den long, cost double"))
_TENTHS = [Fr(x, 10) for x in range(5, 11)]
query("q_fig7_ledger", "SELECT policy, t AS memory_tenths, round(CASE policy WHEN 'ideal' THEN 1 - t / 10.0 WHEN 'extra_bucket' THEN CASE WHEN t = 10 THEN 0 ELSE 0.5 END ELSE CASE WHEN t = 10 THEN 0 WHEN t = 5 THEN 0.5 ELSE 1 - pow(0.9, ceil(ln(t / 10.0) / ln(0.9))) END END, 6)::DOUBLE AS spilled_share FROM range(5, 11) a(t), (VALUES ('ideal'), ('extra_bucket'), ('overflow')) p(policy)")(
    lambda s, d: s.createDataFrame([(p, int(m * 10), round(float(v), 6)) for m in _TENTHS for p, v in (("ideal", 1 - m), ("extra_bucket", budget.spill_share_hybrid(budget.bucket_count(m))), ("overflow", budget.spill_share_overflow(m)))], "policy string, memory_tenths long, spilled_share double"))


def _placements(s, d):
    a, parts = fx.bench_relation(s, d), []
    for name, placed in (
        ("round_robin", placement.place_round_robin(a, 8, "key_a")), ("hashed", placement.place_hashed(a, "key_a", 8)),
        ("range_user", placement.place_range_user(a, "key_a", [100, 1000, 5000])), ("range_uniform", placement.place_range_uniform(a, "key_a", 8, exact=True)),
    ):
        to = fx.mix("key_a", 7) % 8
        parts.append(placed.agg(F.count_if(F.col("disk") == to).alias("tuples_local"), F.count_if(F.col("disk") != to).alias("tuples_shipped")).select(F.lit(name).alias("placement"), "*"))
    return _united(parts)


_H8 = f"{q.mix('key_a', 7)} % 8"
query("q_placement_sweep", q.with_fixtures(" UNION ALL ".join(
    f"SELECT '{n}' AS placement, count(*) FILTER (WHERE disk = to_site) AS tuples_local, count(*) FILTER (WHERE disk <> to_site) AS tuples_shipped FROM (SELECT {x} AS disk, {_H8} AS to_site FROM a)"
    for n, x in (("round_robin", "(row_number() OVER (ORDER BY key_a) - 1) % 8"), ("hashed", _H8), ("range_user", "(key_a >= 100)::INT + (key_a >= 1000)::INT + (key_a >= 5000)::INT"), ("range_uniform", "ntile(8) OVER (ORDER BY key_a) - 1")))))(_placements)
_SPEC = BitFilterSpec(296)
