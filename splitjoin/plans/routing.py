"""Split tables: which entry of which table a hash value goes to.

A table is an ordered list of entries (bucket, site, kind); a hash h uses entry h mod its length. The whole
table is one array literal of an expression, so routing is a projection inside whole-stage code generation.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import gcd

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import hashed


@dataclass(frozen=True)
class SplitTable:
    buckets: tuple[int, ...]
    sites: tuple[int, ...]
    kinds: tuple[str, ...]

    def __len__(self) -> int:
        return len(self.sites)

    def rows(self) -> list[tuple[int, int, int, str]]:
        return [(e, b, s, k) for e, (b, s, k) in enumerate(zip(self.buckets, self.sites, self.kinds, strict=True))]

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame(self.rows(), "entry long, bucket long, site long, kind string")


def joining_table(sites: int, first: int = 0) -> SplitTable:
    """One entry for each joining site; everything is bucket 1."""
    return SplitTable((1,) * sites, tuple(range(first, first + sites)), ("join",) * sites)


def loading_table(disks: int) -> SplitTable:
    """Hash placement over disks at load."""
    return SplitTable((1,) * disks, tuple(range(disks)), ("disk",) * disks)


def staged_table(buckets: int, disks: int) -> SplitTable:
    """Every bucket spread over all disks, bucket after bucket."""
    entries = [(b, d) for b in range(1, buckets + 1) for d in range(disks)]
    return SplitTable(tuple(b for b, _ in entries), tuple(d for _, d in entries), ("disk",) * len(entries))


def hybrid_table(buckets: int, disks: int, sites: int, first: int = 0) -> SplitTable:
    """Bucket 1 goes straight to the joining sites, the others to disks."""
    now, rest = joining_table(sites, first), [(b, d) for b in range(2, buckets + 1) for d in range(disks)]
    return SplitTable(
        now.buckets + tuple(b for b, _ in rest), now.sites + tuple(d for _, d in rest), now.kinds + ("disk",) * len(rest)
    )


def route_by(df: DataFrame, table: SplitTable, h: Column, names: tuple[str, str] = ("bucket", "site")) -> DataFrame:
    """``df`` with columns bucket and site of a hash value, under these names."""
    entry = h % len(table)
    return df.withColumns({names[0]: _pick(table.buckets, entry), names[1]: _pick(table.sites, entry)})


def _pick(values: tuple[int, ...], entry: Column) -> Column:
    return F.element_at(F.array(*[F.lit(v) for v in values]), (entry + 1).cast("int")).cast("long")


def route(df: DataFrame, table: SplitTable, key: Column | str, seed: int = 7, kind: str = "mix") -> DataFrame:
    """``df`` with columns bucket and site of its key."""
    return route_by(df, table, F.coalesce(hashed(key, seed, kind), F.lit(0)))


def resplit_site(key: Column | str, sites: int, seed: int = 7, first: int = 0) -> Column:
    """Joining site of a tuple of a stored bucket."""
    return (hashed(key, seed) % sites + first).cast("long")


def is_local(source: Column | str, target: Column | str) -> Column:
    """Source and target are one site: the tuple does not use the network."""
    return (F.col(source) if isinstance(source, str) else source) == (F.col(target) if isinstance(target, str) else target)


def is_aligned(buckets: int, disks: int, sites: int) -> bool:
    """Whether fragment i of every stored bucket re-splits to joining site i alone."""
    return disks == sites and all(e % sites == e % disks for e in range(buckets * disks)) and (buckets * disks) % sites == 0


def coverage(buckets: int, disks: int, sites: int, hybrid: bool = False) -> dict[int, int]:
    """For each stored bucket, how many joining sites its tuples reach.

    Tuples of entry e have hash h = e mod T, with T entries in the table, so their site h mod J can be any
    number congruent to e modulo gcd(T, J).
    """
    table = hybrid_table(buckets, disks, sites) if hybrid else staged_table(buckets, disks)
    common = gcd(len(table), sites)
    reached: dict[int, set[int]] = {}
    for entry, bucket, _, kind in table.rows():
        if kind == "disk":
            reached.setdefault(bucket, set()).add(entry % common)
    return {b: len(r) * (sites // common) for b, r in reached.items()}


def adjust_buckets(buckets: int, disks: int, sites: int, hybrid: bool = False) -> int:
    """The next number of buckets with which every stored bucket uses all joining sites."""
    while any(n < sites for n in coverage(buckets, disks, sites, hybrid).values()):
        buckets += 1
    return buckets
