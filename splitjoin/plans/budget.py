"""Memory: bucket counts, bucket tuning, policies at fractional memory, packets, sort passes."""

from __future__ import annotations

from fractions import Fraction

from .context import JoinContext
from .routing import hybrid_table, staged_table


def memory_ratio(site_bytes: int, sites: int, inner_bytes: int) -> Fraction:
    return Fraction(site_bytes * sites, inner_bytes)


def bucket_count(memory: Fraction, extra: int = 0) -> int:
    """The smallest number of equal buckets that each fit in memory."""
    return max(1, -(-1 // Fraction(memory))) + extra


def bucket_floor(memory: Fraction) -> int:
    """As many buckets as are sure to be full: fewer than needed, the rest overflows."""
    return max(1, int(1 // Fraction(memory)))


def site_capacity(inner_rows: int, ctx: JoinContext) -> int:
    """Tuples that a joining site holds at a time."""
    share = Fraction(ctx.memory) * ctx.slack * inner_rows / ctx.join_sites
    return max(1, -(-share.numerator // share.denominator))


def tune_buckets(sizes: dict[int, int], capacity: int) -> dict[int, int]:
    """Combine small buckets, largest first, into as few groups as first fit finds: bucket -> group."""
    groups: list[int] = []
    out: dict[int, int] = {}
    for bucket, size in sorted(sizes.items(), key=lambda x: (-x[1], x[0])):
        at = next((g for g, held in enumerate(groups) if held + size <= capacity), None)
        if at is None:
            groups.append(0)
            at = len(groups) - 1
        groups[at] += size
        out[bucket] = at + 1
    return out


def spill_share_hybrid(buckets: int) -> Fraction:
    return Fraction(buckets - 1, buckets)


def spill_share_looping(memory: Fraction) -> Fraction:
    """Tuples rewritten over all passes, as a share of both inputs, for uniform keys."""
    total, left = Fraction(0), Fraction(1) - memory
    while left > 0:
        total += left
        left -= memory
    return total


def spill_share_overflow(memory: Fraction, step: Fraction = Fraction(1, 10)) -> Fraction:
    """As above for the hybrid with too few buckets.

    A table that is full gives up a tenth of its hash range, again and again until the rest of the bucket
    fits, so it ends up keeping a power of nine tenths: at a little over one half, less than half.
    """
    n = bucket_floor(memory)
    kept = Fraction(1)
    while kept > memory * n:
        kept *= 1 - step
    return Fraction(n - 1, n) + (1 - kept) / n


def ideal_line(memory: Fraction, at_half, at_one):
    """Between one half and one: what a join would cost that spills exactly what does not fit."""
    return at_half + (at_one - at_half) * (memory - Fraction(1, 2)) * 2


def choose_policy(memory: Fraction) -> str:
    """One more bucket, unless overflow spills less at this memory."""
    if Fraction(1) / memory == int(Fraction(1) / memory):
        return "fits"
    extra = spill_share_hybrid(bucket_count(memory))
    return "overflow" if spill_share_overflow(memory) < extra else "extra_bucket"


def table_entries(method: str, buckets: int, ctx: JoinContext) -> int:
    table = hybrid_table(buckets, ctx.disks, ctx.join_sites) if method == "hybrid_bucket" else staged_table(buckets, ctx.disks)
    return len(table)


def table_packets(buckets: int, ctx: JoinContext) -> tuple[int, int, int]:
    """(entries, bytes, packets) of a partitioning table."""
    entries = buckets * ctx.disks
    size = entries * ctx.entry_bytes
    return entries, size, -(-size // ctx.packet_bytes)


def bits_per_site(packet_bytes: int = 2048, sites: int = 8, overhead: int = 75) -> int:
    """Usable filter bits of each site when one packet holds the filters of all."""
    return (packet_bytes * 8 - sites * overhead) // sites


def scaled_bits(inner_rows: int, bits: int = 1973, for_rows: int = 10_000) -> int:
    """Bits a site for an inner of another size, at the same bits a tuple."""
    return max(1, (2 * bits * inner_rows + for_rows) // (2 * for_rows))


def merge_passes(pages: int, buffers: int) -> int:
    """Merge passes of an external sort: runs of ``buffers`` pages, merged ``buffers`` - 1 at a time."""
    runs, passes = -(-pages // buffers), 0
    while runs > 1:
        runs, passes = -(-runs // max(2, buffers - 1)), passes + 1
    return passes
