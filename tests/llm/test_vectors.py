"""Operators on vectors against brute force."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from splitjoin.llm import components, curve_search, embedding_dedup

SCHEMA = "vec_id long, embedding array<float>, label int, node int, rank int"


@pytest.fixture(scope="module")
def rows():
    rng = np.random.default_rng(4)
    base = rng.standard_normal((40, 24))
    out = [(i, (base[i % 40] + 0.02 * rng.standard_normal(24) * (i >= 40)).astype("f4").tolist(), int(i % 40 % 3), 1, 1) for i in range(400)]
    v = out[5][1]
    odd = [(1000, None, 1), (1001, [0.0] * 24, 1), (1002, [float("nan")] + [1.0] * 23, 2), (1003, v, out[5][2]), (1004, v, out[5][2]), (1100, v, None), (1200, [1.0, 2.0], 1), (1201, [1.0, 2.001], 1), (1202, [], 1), (1203, [None, 1.0], 1), (None, v, 1), (None, None, None)]
    return out + [(*r, 1, 1) for r in odd] + [(1300 + 100 * i, out[7][1], out[7][2], 1, 1) for i in range(25)]


def _ok(v):
    return v is not None and len(v) > 0 and all(x is not None and np.isfinite(x) for x in v) and any(v)


@pytest.mark.parametrize("tile", [1024, 16])
def test_near_duplicates(spark, rows, tile, monkeypatch):
    monkeypatch.setattr(embedding_dedup, "TILE", tile)
    got = embedding_dedup.near_duplicates(spark.createDataFrame(rows, SCHEMA)).collect()
    links, up = {r[0]: 0 for r in rows}, {r[0]: r[0] for r in rows}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    good = [r for r in rows if _ok(r[1]) and r[2] is not None and r[0] is not None]
    for i, a in enumerate(good):
        for b in good[:i]:
            if a[2] == b[2] and len(a[1]) == len(b[1]):
                x, y = np.array(a[1], "f8"), np.array(b[1], "f8")
                if x @ y / np.sqrt((x @ x) * (y @ y)) >= 0.98:
                    links[a[0]] += 1
                    links[b[0]] += 1
                    s, t = top(a[0]), top(b[0])
                    up[max(s, t)] = min(s, t)
    assert len(got) == len(rows)
    for r in got:
        if r.vec_id is None:
            assert (r.n_links, r.component_id, r.kept) == (0, None, True)
        else:
            assert (r.n_links, r.component_id, r.kept) == (links[r.vec_id], top(r.vec_id), top(r.vec_id) == r.vec_id)
    assert sum(links.values()) > 1000
    assert embedding_dedup.near_duplicates(spark.createDataFrame([], SCHEMA)).count() == 0


def test_nearest(spark, rows):
    got = curve_search.nearest(spark.createDataFrame(rows + rows[:3], SCHEMA), F.col("vec_id") % 100 == 0).collect()
    found = {}
    for r in got:
        found.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    good = {r[0]: np.array(r[1], "f4").astype("f8") for r in rows if _ok(r[1]) and r[0] is not None}
    hits = total = 0
    for q in (i for i in good if i % 100 == 0):
        near = sorted((float(np.sqrt(((good[q] - v) ** 2).sum())), i) for i, v in good.items() if i != q and len(v) == len(good[q]))[:10]
        mine = sorted(found.get(q, []))
        assert [m[0] for m in mine] == list(range(1, len(mine) + 1)) and len(mine) == len(near)
        assert mine == sorted(mine, key=lambda m: (m[2], m[1]))
        for _, i, score in mine:
            assert score == pytest.approx(float(np.sqrt(((good[q] - good[i]) ** 2).sum())), abs=1e-12)
        hits += len({i for _, i in near} & {m[1] for m in mine})
        total += len(near)
    assert hits / total >= 0.99
    assert curve_search.nearest(spark.createDataFrame([], SCHEMA), F.lit(True)).count() == 0


def test_recall_on_the_given_table(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    got = {}
    for r in curve_search.nearest(df, F.col("vec_id") % 100 == 0).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
        assert r.looked <= 40 * 129
    data = df.collect()
    ids, x = np.array([r.vec_id for r in data]), np.array([r.embedding for r in data], "f8")
    hits = 0
    for q in got:
        d = ((x - x[ids == q]) ** 2).sum(1)
        d[ids == q] = np.inf
        hits += len(set(ids[np.argsort(d, kind="stable")[:10]].tolist()) & got[q])
    assert hits / (10 * len(got)) >= 0.9


def test_recall_with_less_work_than_a_scan(spark):
    x = np.random.default_rng(9).standard_normal((12_000, 64)).astype("f4")
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    rows = curve_search.nearest(df, F.col("vec_id") % 400 == 0).collect()
    got = {q: {r.vec_id for r in rows if r.query_id == q} for q in range(0, 12_000, 400)}
    assert max(r.looked for r in rows) < 0.85 * len(x)
    hits = 0
    for q, mine in got.items():
        d = ((x.astype("f8") - x[q]) ** 2).sum(1)
        d[q] = np.inf
        hits += len(set(np.argsort(d, kind="stable")[:10].tolist()) & mine)
    assert hits / (10 * len(got)) >= 0.9


def test_recall_in_a_tight_group_and_beside_huge_vectors(spark):
    rng = np.random.default_rng(6)
    x = rng.standard_normal((6000, 32))
    x[:2000] = x[0] + 2e-4 * rng.standard_normal((2000, 6)) @ rng.standard_normal((6, 32))
    x[2000:2010] *= 1e4
    x = x.astype("f4")
    got = {}
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    for r in curve_search.nearest(df, F.col("vec_id") % 50 == 0).where("query_id < 2000").collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    hits = 0
    for q in range(0, 2000, 50):
        d = ((x.astype("f8") - x[q]) ** 2).sum(1)
        d[q] = np.inf
        hits += len(set(np.argsort(d, kind="stable")[:10].tolist()) & got[q])
    assert hits / 400 >= 0.9


def test_hilbert_neighbours_are_one_step_apart():
    bits, dims = 3, 3
    cells = np.stack(np.meshgrid(*[np.arange(1 << bits)] * dims), -1).reshape(-1, dims)
    keys = curve_search.hilbert_keys(cells, bits)
    assert sorted(keys.tolist()) == list(range(len(cells)))
    along = cells[np.argsort(keys)]
    assert (np.abs(np.diff(along, axis=0)).sum(1) == 1).all()


def test_components(spark):
    links = [(i, i + 1) for i in range(0, 30)] + [(100 + i, 100) for i in range(1, 20)] + [(7, 3), (200, 201), (201, 200), (5, 5)]
    got = {r.id: r.component for r in components.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(31)}, **{100 + i: 100 for i in range(20)}, 200: 200, 201: 200}
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0
